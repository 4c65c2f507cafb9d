"""Prefix cubes: build, look up, and range sums from corners."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cuberange.spec import Axis, CubeSpec, cols, inside

MOST_BROADCAST_POINTS = 200_000
#: Blocks a cube is cut into where only some of its prefix values are wanted.
MOST_BLOCKS = 1 << 15
#: Stripes of the first axis by which boxes and the cells in them meet, if there are more boxes than FEW_BOXES.
STRIPES = 64
FEW_BOXES = 64


def densify(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """All cells of the cube, 0 where the base cube holds nothing.  Coordinates come out of one distributed range of
    cell numbers, so no axis is multiplied out in a single task."""
    at, rest = [], F.col("id")
    for j in range(spec.d - 1, -1, -1):
        n = spec.sizes[j]
        at.append((rest % n).cast("int").alias(f"c{j}"))
        rest = F.floor(rest / n) if j else rest
    grid = cells.sparkSession.range(spec.cells).select(*reversed(at))
    return grid.join(cells, spec.coords, "left").select(*spec.coords, F.coalesce("m", F.lit(0)).cast("long").alias("m"))


def build_prefix(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Every cell with the sum of all cells at or below it on every axis: one running sum per axis, each partitioned
    by the other axes.  A single axis is scanned in chunks instead."""
    if spec.d == 1:
        return build_prefix_chunked(cells, spec)
    out = densify(cells, spec).withColumnRenamed("m", "ps")
    for c in spec.coords:
        others = [x for x in spec.coords if x != c]
        run = Window.partitionBy(*others).orderBy(c).rowsBetween(Window.unboundedPreceding, 0)
        out = out.withColumn("ps", F.sum("ps").over(run))
    return out


def build_prefix_chunked(cells: DataFrame, spec: CubeSpec, chunk: int = 1024) -> DataFrame:
    """As build_prefix, each axis in chunks: running sums inside a chunk, running sums over the chunks' totals, and
    the totals before a chunk added to it.  No task holds more than a chunk of one axis, or one axis' chunk totals."""
    out = densify(cells, spec).withColumnRenamed("m", "ps")
    for c in spec.coords:
        others = [x for x in spec.coords if x != c]
        out = out.withColumn("_k", F.floor(F.col(c) / chunk).cast("int"))
        inside = Window.partitionBy(*others, "_k").orderBy(c).rowsBetween(Window.unboundedPreceding, 0)
        local = out.withColumn("ps", F.sum("ps").over(inside))
        totals = out.groupBy(*others, "_k").agg(F.sum("ps").alias("_t"))
        before = Window.partitionBy(*others).orderBy("_k").rowsBetween(Window.unboundedPreceding, -1)
        totals = totals.withColumn("_b", F.coalesce(F.sum("_t").over(before), F.lit(0))).drop("_t")
        out = local.join(totals, [*others, "_k"]).withColumn("ps", F.col("ps") + F.col("_b")).drop("_b", "_k")
    return out.select(*spec.coords, "ps")


def corners(queries: DataFrame, spec: CubeSpec) -> DataFrame:
    """qid, sign and coordinates of the up to 2**d prefix cells of each query; those below the cube count as 0 and
    are left out, as are queries with an empty range."""
    real = reduce(lambda x, y: x & y, [F.col(f"l{j}") <= F.col(f"h{j}") for j in range(spec.d)])
    choices = F.array(*[F.struct(F.lit(-1 if bin(k).count("1") % 2 else 1).alias("sign"),
                                 *[(F.col(f"l{j}") - 1 if k >> j & 1 else F.col(f"h{j}")).cast("int").alias(f"c{j}") for j in range(spec.d)])
                        for k in range(1 << spec.d)])
    out = queries.where(real).select("qid", F.explode(choices).alias("x")).select("qid", "x.*")
    return out.where(reduce(lambda x, y: x & y, [F.col(c) >= 0 for c in spec.coords]))


def at_most(df: DataFrame, most: int) -> bool:
    return df.limit(most + 1).count() <= most


def small(df: DataFrame, most: int = MOST_BROADCAST_POINTS) -> DataFrame:
    """`df`, marked for broadcast if it has been found to have at most `most` rows."""
    return F.broadcast(df) if at_most(df, most) else df


def keep_all(queries: DataFrame, found: DataFrame, column: str = "total") -> DataFrame:
    """qid and `column`, 0 for queries that found nothing."""
    return queries.select("qid").join(found, "qid", "left").select("qid", F.coalesce(column, F.lit(0)).alias(column))


def striped(boxes: DataFrame, spec: CubeSpec, lo: str = "l0", hi: str = "h0") -> DataFrame:
    """Adds `_s`: one row per stripe of the first axis that a box crosses within the cube.  Empty boxes go."""
    side = -(-spec.sizes[0] // STRIPES)
    low, high = F.greatest(F.col(lo), F.lit(0)), F.least(F.col(hi), F.lit(spec.sizes[0] - 1))
    return boxes.where(low <= high).withColumn("_s", F.explode(F.sequence(F.floor(low / side).cast("int"), F.floor(high / side).cast("int"))))


def cells_in_boxes(queries: DataFrame, cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Every cell with every box that holds it.  A handful of boxes is compared with each cell as it is read; more meet
    the cells by stripes, so that the join has a key."""
    if at_most(queries, FEW_BOXES):
        return cells.join(F.broadcast(queries), inside(spec.d))
    side = -(-spec.sizes[0] // STRIPES)
    return cells.withColumn("_s", F.expr(f"cast(c0 div {side} as int)")).join(small(striped(queries, spec)), "_s").where(inside(spec.d)).drop("_s")


def signed_sum(queries: DataFrame, looked_up: DataFrame, name: str = "total") -> DataFrame:
    return keep_all(queries, looked_up.groupBy("qid").agg(F.sum(F.col("sign") * F.col("ps")).cast("long").alias(name)), name)


def pc_range_sum(queries: DataFrame, prefix: DataFrame, spec: CubeSpec) -> DataFrame:
    """qid and total, from at most 2**d prefix cells whatever the size of the box."""
    return signed_sum(queries, prefix.join(small(corners(queries, spec)), spec.coords))


def block_sides(spec: CubeSpec, most: int = MOST_BLOCKS) -> list[int]:
    """Side of a block on each axis, so that there are at most `most` blocks."""
    per_axis = 1
    while (per_axis + 1) ** spec.d <= most:
        per_axis += 1
    return [-(-n // per_axis) for n in spec.sizes]


def prefix_at(points: DataFrame, cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Prefix values at the given points alone, for cubes too large to be held densely.  Blocks that lie below a point
    on every axis come from a prefix cube of block totals.  The other cells share the point's block on some axis; they
    meet it by the first such axis and that block, so no cell is compared with points elsewhere."""
    d, sides = spec.d, block_sides(spec)
    blocks = CubeSpec(tuple(Axis(a.name, -(-n // k), c) for a, n, k, c in zip(spec.axes, spec.sizes, sides, spec.coords)), "m")
    at = points.select(*spec.coords).distinct()

    def block(name: str, j: int):
        return F.expr(f"cast({name}{j} div {sides[j]} as int)")

    totals = cells.select(*[block("c", j).alias(c) for j, c in enumerate(spec.coords)], "m").groupBy(*spec.coords).agg(F.sum("m").alias("m"))
    below = at.select(*[F.col(c).alias(f"p{j}") for j, c in enumerate(spec.coords)], *[(block("c", j) - 1).alias(c) for j, c in enumerate(spec.coords)])
    inner = build_prefix(totals, blocks).join(small(below), spec.coords).select(*cols("p", d), "ps")

    keys = F.explode(F.array(*[F.struct(F.lit(j).alias("_axis"), block("c", j).alias("_block")) for j in range(d)]))
    named = at.select("*", keys.alias("_k")).select("_k.*", *[F.col(c).alias(f"p{j}") for j, c in enumerate(spec.coords)])
    near = cells.select(*spec.coords, "m", keys.alias("_k")).select("_k.*", *spec.coords, "m")
    # Strictly lower blocks on the axes before the shared one, anything not above the point on the axes after it.
    lower = reduce(lambda x, y: x & y, [
        (F.col(f"c{j}") <= F.col(f"p{j}")) & ((F.col("_axis") <= j) | (block("c", j) < block("p", j))) for j in range(d)])
    border = near.join(small(named), ["_axis", "_block"]).where(lower).groupBy(*cols("p", d)).agg(F.sum("m").alias("ps"))
    sums = inner.unionByName(border).groupBy(*cols("p", d)).agg(F.sum("ps").alias("ps"))
    sums = sums.select(*[F.col(f"p{j}").alias(c) for j, c in enumerate(spec.coords)], "ps")
    return at.join(sums, spec.coords, "left").select(*spec.coords, F.coalesce("ps", F.lit(0)).cast("long").alias("ps"))


def sparse_range_sum(queries: DataFrame, cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Range sums from corner-only prefix values."""
    needed = corners(queries, spec)
    return signed_sum(queries, needed.join(prefix_at(needed, cells, spec), spec.coords))


def grand_total(prefix: DataFrame, spec: CubeSpec) -> DataFrame:
    last = reduce(lambda x, y: x & y, [F.col(c) == n - 1 for c, n in zip(spec.coords, spec.sizes)])
    return prefix.where(last).select(F.col("ps").alias("total"))


def full_queries(queries: DataFrame, spec: CubeSpec) -> DataFrame:
    """Bounds that are missing or null become the whole axis; half-open bounds their open side."""
    have = set(queries.columns)
    out = [F.col("qid")]
    for j, n in enumerate(spec.sizes):
        low = F.col(f"l{j}") if f"l{j}" in have else F.lit(None).cast("int")
        high = F.col(f"h{j}") if f"h{j}" in have else F.lit(None).cast("int")
        out += [F.coalesce(low, F.lit(0)).cast("int").alias(f"l{j}"), F.coalesce(high, F.lit(n - 1)).cast("int").alias(f"h{j}")]
    return queries.select(*out)
