"""The delta index: a balanced tree of boxes over the overlay, held as tables.

Points get a code whose leading digits name their ancestors: node of level k is code div cap**(k+1).  So the tree is
one sort, and all its levels are one aggregation.  Two ways to a code: `tile` splits the points into equal parts axis by
axis, from the top; `morton` (or `hilbert`) ranks them along a curve.

entries: c0.., delta, code, node0 (the data node).  nodes: level (0 = data nodes), node_id, parent_id (-1 for the root), lo0, hi0, ..,
sum_delta, wsum, mom0.., n_entry (points below), n_child.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cuberange.functions.geometry import hilbert_key, morton_key
from cuberange.spec import CubeSpec, cols

#: A window over all points of one part is used up to this many points; above it, parts are cut at sketched quantiles.
MOST_IN_WINDOW = 2_000_000


@dataclass
class DeltaIndex:
    spec: CubeSpec
    cap: int
    depth: int
    entries: DataFrame
    nodes: DataFrame
    #: What weighs a position in wsum and the moments: its signed or absolute difference, or 1.
    weighting: str = "signed"

    @property
    def root_level(self) -> int:
        return self.depth - 1


def depth_for(points: int, cap: int) -> int:
    depth = 1
    while cap ** depth < points:
        depth += 1
    return depth


def cap_for_depth(points: int, depth: int) -> int:
    """Least node size that gives the depth, raised to a number that splits into two factors."""
    cap = max(2, math.ceil(round(points ** (1 / depth), 9)))
    while cap ** depth < points:
        cap += 1
    while cap > 3 and all(cap % f for f in range(2, math.isqrt(cap) + 1)):
        cap += 1
    return cap


def two_factors(cap: int) -> tuple[int, int]:
    small = next((f for f in range(math.isqrt(cap), 0, -1) if cap % f == 0), 1)
    return cap // small, small


def tile_code(points: DataFrame, spec: CubeSpec, cap: int, depth: int, most_in_window: int = MOST_IN_WINDOW) -> DataFrame:
    """Adds `code`: per level two splits into equal parts, on the axes in turn.  The first splits of a large overlay
    are cut at sketched quantiles (a few numbers per part, broadcast); parts are exact from there on."""
    ways = two_factors(cap)
    n = points.count()
    out = points.withColumn("code", F.lit(0).cast("long"))
    parts = 1
    for i in range(2 * depth):
        b, axis = ways[i % 2], spec.coords[i % spec.d]
        if n / parts > most_in_window:
            cuts = out.groupBy("code").agg(F.percentile_approx(axis, [k / b for k in range(1, b)], 10_000).alias("_cuts")) if b > 1 else out.select("code").distinct().withColumn("_cuts", F.array().cast("array<int>"))
            out = out.join(F.broadcast(cuts), "code").withColumn("_k", F.size(F.filter("_cuts", lambda x: x < F.col(axis)))).drop("_cuts")
        else:
            order = [axis, *[c for c in spec.coords if c != axis]]
            out = out.withColumn("_k", F.ntile(b).over(Window.partitionBy("code").orderBy(*order)) - 1)
        out = out.withColumn("code", (F.col("code") * b + F.col("_k")).cast("long")).drop("_k")
        parts *= b
    return out


def curve_rank(points: DataFrame, spec: CubeSpec, order: str) -> DataFrame:
    """Adds `code`: the rank along a curve, in two phases, so that no task sees all points.  Positions are distinct,
    so ranks are too."""
    bits = max(1, max(n - 1 for n in spec.sizes).bit_length())
    make = {"morton": morton_key, "hilbert": hilbert_key}[order]
    keyed = points.withColumn("_key", make(spec.coords, bits))
    # The range a key falls in is fixed by cut points and not by a sampled exchange, so it is the same in both phases.
    cuts = keyed.agg(F.percentile_approx("_key", [k / 64 for k in range(1, 64)], 10_000)).first()[0] or []
    at = F.size(F.filter(F.array(*[F.lit(c).cast("long") for c in sorted(set(cuts))]), lambda x: x <= F.col("_key"))) if cuts else F.lit(0)
    keyed = keyed.withColumn("_part", at)
    before, shifts = 0, []
    for part, count in sorted(keyed.groupBy("_part").count().collect()):
        shifts.append((part, before))
        before += count
    shift = F.broadcast(points.sparkSession.createDataFrame(shifts, "_part int, _shift long"))
    rank = F.row_number().over(Window.partitionBy("_part").orderBy("_key")) - 1
    return (keyed.withColumn("code", rank).join(shift, "_part").withColumn("code", (F.col("code") + F.col("_shift")).cast("long"))
            .drop("_key", "_part", "_shift"))


def weight_of(weighting: str, delta: str = "delta") -> Column:
    return {"signed": F.col(delta), "abs": F.abs(delta), "count": F.lit(1).cast("long")}[weighting]


def build_nodes(entries: DataFrame, spec: CubeSpec, cap: int, depth: int, weighting: str = "signed") -> DataFrame:
    """All levels in one aggregation over the entries."""
    powers = F.array(*[F.lit(cap ** k).cast("long") for k in range(1, depth + 2)])
    w = weight_of(weighting)
    rows = entries.withColumn("_w", w).withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(depth - 1))))
    rows = rows.withColumn("_p", F.element_at(powers, F.col("level") + 1)).withColumn("node_id", F.expr("code div _p"))
    rows = rows.withColumn("_child", F.when(F.col("level") > 0, F.expr(f"code div (_p div {cap})")))
    aggs = []
    for c, j in zip(spec.coords, range(spec.d)):
        aggs += [F.min(c).alias(f"lo{j}"), F.max(c).alias(f"hi{j}")]
    aggs += [F.sum("delta").cast("long").alias("sum_delta"), F.sum("_w").cast("long").alias("wsum")]
    aggs += [F.sum(F.col("_w") * F.col(c)).cast("long").alias(f"mom{j}") for j, c in enumerate(spec.coords)]
    # At most cap numbers in a set.
    aggs += [F.count("*").alias("n_entry"), F.coalesce(F.size(F.collect_set("_child")), F.lit(0)).alias("_kids")]
    out = rows.groupBy("level", "node_id").agg(*aggs)
    return (out.withColumn("n_child", F.when(F.col("level") == 0, F.col("n_entry").cast("long")).otherwise(F.col("_kids").cast("long"))).drop("_kids")
            .withColumn("parent_id", F.when(F.col("level") < depth - 1, F.expr(f"node_id div {cap}")).otherwise(F.lit(-1).cast("long"))))


def pack_index(overlay: DataFrame, spec: CubeSpec, cap: int = 9, depth: int | None = None, order: str = "tile",
               weighting: str = "signed") -> DeltaIndex:
    """Bulk-packed index.  An empty overlay gives an empty index, whose sums are 0."""
    depth = depth or depth_for(overlay.count(), cap)
    points = overlay.select(*spec.coords, "delta")
    coded = tile_code(points, spec, cap, depth) if order == "tile" else curve_rank(points, spec, order)
    entries = coded.withColumn("node0", F.expr(f"code div {cap}"))
    return DeltaIndex(spec, cap, depth, entries, build_nodes(entries, spec, cap, depth, weighting), weighting)


def node_means(nodes: DataFrame, spec: CubeSpec) -> DataFrame:
    """Weighted mean position per node and axis, counted from 1 at the box's lower border; null where weights cancel."""
    return nodes.select("level", "node_id", *[
        F.round(F.try_divide(F.col(f"mom{j}").cast("double"), F.col("wsum").cast("double")) - F.col(f"lo{j}") + 1, 4).alias(f"mean{j}")
        for j in range(spec.d)])


def index_stats(index: DeltaIndex) -> DataFrame:
    """Nodes, entries and fan-out per level."""
    return index.nodes.groupBy("level").agg(
        F.count("*").alias("n_nodes"), F.max("n_child").alias("max_child"), F.round(F.avg("n_child"), 4).alias("avg_child"),
        F.sum("n_entry").cast("long").alias("n_points"))


def box_quality(index: DeltaIndex) -> DataFrame:
    """Per level: cells covered by boxes, cells shared by pairs of boxes, summed edge lengths.  Pairs meet on a grid
    cell of the first axis' extent, so boxes far apart are never compared."""
    d = index.spec.d
    edge = [(F.col(f"hi{j}") - F.col(f"lo{j}") + 1).cast("long") for j in range(d)]
    volume = edge[0]
    for e in edge[1:]:
        volume = volume * e
    sums = index.nodes.groupBy("level").agg(F.sum(volume).cast("long").alias("volume"), F.sum(sum(edge[1:], edge[0])).cast("long").alias("perimeter"))
    stripe = max(1, index.spec.sizes[0] // 16)
    boxes = index.nodes.select("level", "node_id", *cols("lo", d), *cols("hi", d), F.explode(
        F.sequence(F.expr(f"lo0 div {stripe}"), F.expr(f"hi0 div {stripe}"))).alias("_s"))
    a, b = boxes.alias("a"), boxes.alias("b")
    cover = None
    meets = (F.col("a.level") == F.col("b.level")) & (F.col("a._s") == F.col("b._s")) & (F.col("a.node_id") < F.col("b.node_id"))
    for j in range(d):
        lo, hi = F.greatest(f"a.lo{j}", f"b.lo{j}"), F.least(f"a.hi{j}", f"b.hi{j}")
        meets = meets & (lo <= hi)
        cover = (hi - lo + 1).cast("long") if cover is None else cover * (hi - lo + 1)
    # A pair that shares several stripes counts in the first they share.
    meets = meets & (F.col("a._s") == F.expr(f"greatest(a.lo0, b.lo0) div {stripe}"))
    overlap = a.join(b, meets).select(F.col("a.level").alias("level"), cover.alias("v")).groupBy("level").agg(F.sum("v").cast("long").alias("overlap"))
    return sums.join(overlap, "level", "left").withColumn("overlap", F.coalesce("overlap", F.lit(0)).cast("long"))
