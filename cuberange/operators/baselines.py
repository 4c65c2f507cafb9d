"""What the index is compared with: scans, eager prefix cubes, relative prefix sums, dyadic sums, sampling."""

from __future__ import annotations

from functools import reduce
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cuberange.operators.prefix import build_prefix, cells_in_boxes, corners, densify, keep_all, signed_sum, small
from cuberange.spec import CubeSpec, cols, encode_rows


def direct_range_sum(queries: DataFrame, cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Scan of the base cube."""
    return keep_all(queries, cells_in_boxes(queries, cells, spec).groupBy("qid").agg(F.sum("m").cast("long").alias("total")))


def fact_range_sum(queries: DataFrame, fact: DataFrame, spec: CubeSpec, pushed: str | None = None) -> DataFrame:
    """Scan of the fact table itself.  `pushed` is a condition on raw columns that holds for all wanted rows; unlike one
    on encoded coordinates it reaches the file scan."""
    rows = encode_rows(fact.where(pushed) if pushed else fact, spec)
    return direct_range_sum(queries, rows, spec)


def pc_touched(changes: DataFrame, spec: CubeSpec) -> DataFrame:
    """Prefix cells that an immediate update of each changed cell rewrites."""
    out = F.lit(1).cast("long")
    for c, n in zip(spec.coords, spec.sizes):
        out = out * (n - F.col(c))
    return changes.select(*spec.coords, out.alias("touched"))


def pc_apply(prefix: DataFrame, changes: DataFrame, spec: CubeSpec) -> DataFrame:
    """Prefix cube with the changes added at once to every cell that dominates them: what a cell gains is the prefix
    sum of the changes, so nothing is compared cell by cell."""
    net = changes.groupBy(*spec.coords).agg(F.sum("delta").alias("m"))
    more = build_prefix(net, spec).withColumnRenamed("ps", "_add")
    return prefix.join(more, spec.coords).select(*spec.coords, (F.col("ps") + F.col("_add")).cast("long").alias("ps"))


def side_of(n: int) -> int:
    """Box side near the root of an axis."""
    k = 1
    while k * k < n:
        k += 1
    return k


def rel_build(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Relative prefix tables, all in one: for each set of axes (mask) the sum over whole boxes strictly below on
    those axes, and over cells from the box's border on the others."""
    dense = densify(cells, spec)
    boxes = [F.expr(f"{c} div {side_of(n)}") for c, n in zip(spec.coords, spec.sizes)]
    tables = []
    for mask in range(1 << spec.d):
        keys = [boxes[j].alias(f"k{j}") if mask >> j & 1 else F.col(f"c{j}").cast("long").alias(f"k{j}") for j in range(spec.d)]
        out = dense.groupBy(*keys).agg(F.sum("m").alias("v"))
        for j in range(spec.d):
            others = [f"k{i}" for i in range(spec.d) if i != j]
            if mask >> j & 1:  # boxes strictly below
                run = Window.partitionBy(*others).orderBy(f"k{j}").rowsBetween(Window.unboundedPreceding, -1)
            else:  # cells of the same box up to here
                run = Window.partitionBy(*others, F.expr(f"k{j} div {side_of(spec.sizes[j])}")).orderBy(f"k{j}").rowsBetween(Window.unboundedPreceding, 0)
            out = out.withColumn("v", F.coalesce(F.sum("v").over(run), F.lit(0)))
        tables.append(out.withColumn("mask", F.lit(mask)))
    return reduce(DataFrame.unionByName, tables)


def rel_prefix_at(points: DataFrame, tables: DataFrame, spec: CubeSpec) -> DataFrame:
    """Prefix values from 2**d relative lookups each."""
    keys = [F.when(F.expr(f"(mask div {1 << j}) % 2 = 1"), F.expr(f"c{j} div {side_of(n)}")).otherwise(F.col(f"c{j}").cast("long")).alias(f"k{j}")
            for j, n in enumerate(spec.sizes)]
    at = points.select(*spec.coords).distinct()
    asked = at.withColumn("mask", F.explode(F.sequence(F.lit(0), F.lit((1 << spec.d) - 1)))).select(*spec.coords, "mask", *keys)
    return tables.join(small(asked), ["mask", *cols("k", spec.d)]).groupBy(*spec.coords).agg(F.sum("v").cast("long").alias("ps"))


def rel_range_sum(queries: DataFrame, tables: DataFrame, spec: CubeSpec) -> DataFrame:
    needed = corners(queries, spec)
    return signed_sum(queries, needed.join(rel_prefix_at(needed, tables, spec), spec.coords))


def _rel_axis(j: int, n: int, whole: bool) -> Column:
    """Table places on one axis that hold a given cell."""
    k = side_of(n)
    box = F.expr(f"c{j} div {k}")
    if whole:
        return F.lit(-(-n // k) - 1).cast("long") - box
    return F.least(F.lit(n).cast("long"), (box + 1) * k) - F.col(f"c{j}")


def rel_touched(changes: DataFrame, spec: CubeSpec) -> DataFrame:
    """Relative-prefix places that an update rewrites: over all axis sets, the places that hold the cell."""
    total = F.lit(0).cast("long")
    for mask in range(1 << spec.d):
        total = total + reduce(lambda x, y: x * y, [_rel_axis(j, n, bool(mask >> j & 1)) for j, n in enumerate(spec.sizes)])
    return changes.select(*spec.coords, total.cast("long").alias("touched"))


def bits_of(n: int) -> int:
    return max(1, (n - 1).bit_length())


def dyad_build(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Sums over products of dyadic intervals: levels e0.. and interval numbers i0.."""
    out = cells
    for j, n in enumerate(spec.sizes):
        out = out.withColumn(f"e{j}", F.explode(F.sequence(F.lit(0), F.lit(bits_of(n))))).withColumn(f"i{j}", F.expr(f"shiftright(c{j}, e{j})"))
    keys = [*cols("e", spec.d), *cols("i", spec.d)]
    return out.groupBy(*keys).agg(F.sum("m").cast("long").alias("v"))


def dyad_prefix_at(points: DataFrame, table: DataFrame, spec: CubeSpec) -> DataFrame:
    """Prefix values from the product of each axis' at most log n intervals that tile [0, c]."""
    at = points.select(*spec.coords).distinct()
    asked = at
    for j, n in enumerate(spec.sizes):
        # [0, c] = [0, c+1): one interval for each set bit of c+1.
        parts = [F.struct(F.lit(e).alias("e"), (F.expr(f"shiftright(c{j} + 1, {e})") - 1).alias("i"), (F.expr(f"shiftright(c{j} + 1, {e})") % 2 == 1).alias("on"))
                 for e in range(bits_of(n) + 1)]
        asked = asked.withColumn("_x", F.explode(F.filter(F.array(*parts), lambda x: x["on"]))).withColumn(f"e{j}", F.col("_x.e")).withColumn(f"i{j}", F.col("_x.i")).drop("_x")
    keys = [*cols("e", spec.d), *cols("i", spec.d)]
    got = table.join(small(asked), keys).groupBy(*spec.coords).agg(F.sum("v").cast("long").alias("ps"))
    return at.join(got, spec.coords, "left").select(*spec.coords, F.coalesce("ps", F.lit(0)).cast("long").alias("ps"))


def dyad_range_sum(queries: DataFrame, table: DataFrame, spec: CubeSpec) -> DataFrame:
    needed = corners(queries, spec)
    return signed_sum(queries, needed.join(dyad_prefix_at(needed, table, spec), spec.coords))


def dyad_touched(changes: DataFrame, spec: CubeSpec) -> DataFrame:
    n = 1
    for size in spec.sizes:
        n *= bits_of(size) + 1
    return changes.select(*spec.coords, F.lit(n).cast("long").alias("touched"))


def cell_mix(spec: CubeSpec) -> Column:
    """A fixed number from the coordinates, for choosing cells alike in any engine."""
    factors = (73856093, 19349663, 83492791, 50331653, 12582917, 6291469, 3145739, 1572869)
    return reduce(lambda x, y: x + y, [F.col(c).cast("long") * f for c, f in zip(spec.coords, factors)]) % 1000003


def sample_estimate(queries: DataFrame, cells: DataFrame, spec: CubeSpec, one_in: int = 10) -> DataFrame:
    """Sum over one cell in `one_in`, chosen by its coordinates, times `one_in`."""
    some = cells.where(cell_mix(spec) % one_in == 0)
    return direct_range_sum(queries, some, spec).withColumn("total", F.col("total") * one_in)
