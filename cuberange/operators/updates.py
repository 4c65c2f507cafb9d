"""Changes after the index is built: known positions, new positions, overflowing pages, and runs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cuberange.operators.index import DeltaIndex, build_nodes, pack_index, weight_of
from cuberange.operators.overlay import merge_changes
from cuberange.operators.walk import delta_sum_flat
from cuberange.spec import cols


def split_known_new(index: DeltaIndex, changes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Net changes at positions the index holds, with their code, and at positions it does not."""
    net = merge_changes(changes, index.spec).drop("n_upd")
    have = index.entries.select(*index.spec.coords, "code")
    return net.join(have, index.spec.coords), net.join(have, index.spec.coords, "left_anti")


def root_path(known: DataFrame, index: DeltaIndex) -> DataFrame:
    """One row per change and ancestor: (level, node_id)."""
    powers = F.array(*[F.lit(index.cap ** k).cast("long") for k in range(1, index.depth + 1)])
    return (known.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(index.root_level))))
            .withColumn("_p", F.element_at(powers, F.col("level") + 1)).withColumn("node_id", F.expr("code div _p")).drop("_p"))


def _raised(index: DeltaIndex, changed: DataFrame) -> DataFrame:
    """Per ancestor of `changed` (coordinates, code, _add to the sum, _w to the weight): what to add to its sums."""
    return root_path(changed, index).groupBy("level", "node_id").agg(
        F.sum("_add").cast("long").alias("_add"), F.sum("_w").cast("long").alias("_w"), F.count("*").alias("_n"),
        *[F.sum(F.col("_w") * F.col(c)).cast("long").alias(f"_m{j}") for j, c in enumerate(index.spec.coords)],
        *[f(c).alias(f"_{name}{j}") for j, c in enumerate(index.spec.coords) for name, f in (("lo", F.min), ("hi", F.max))])


def _lifted(nodes: DataFrame, d: int) -> DataFrame:
    """Nodes joined with _raised(), the sums, weights and moments added up."""
    added = {"sum_delta": "_add", "wsum": "_w", **{f"mom{j}": f"_m{j}" for j in range(d)}}
    return nodes.withColumns({c: (F.coalesce(c, F.lit(0)) + F.coalesce(a, F.lit(0))).cast("long") for c, a in added.items()})


def apply_known(index: DeltaIndex, known: DataFrame) -> DeltaIndex:
    """Adds changes at known positions to their entries and to every ancestor; boxes stay.  Weights and moments move by
    the difference of the positions' new and old weight."""
    step = known.select(*index.spec.coords, F.col("delta").alias("_add"))
    entries = (index.entries.join(step, index.spec.coords, "left")
               .withColumn("delta", F.col("delta") + F.coalesce("_add", F.lit(0))).drop("_add"))
    changed = (index.entries.join(step, index.spec.coords).withColumn("_new", F.col("delta") + F.col("_add"))
               .withColumn("_w", weight_of(index.weighting, "_new") - weight_of(index.weighting)))
    nodes = _lifted(index.nodes.join(_raised(index, changed), ["level", "node_id"], "left"), index.spec.d)
    return DeltaIndex(index.spec, index.cap, index.depth, entries, nodes.select(*index.nodes.columns), index.weighting)


def apply_new(index: DeltaIndex, new: DataFrame) -> DeltaIndex:
    """Places new positions into the data node with the nearest lower entry in coordinate order within the same first
    coordinate's stripe, or the first node.  Only the nodes above them change: their sums, and their boxes where these
    widen.  Pages may exceed cap until split_overflow()."""
    spec = index.spec
    order = spec.coords
    both = index.entries.select(*order, "delta", "code", F.lit(False).alias("_new")).unionByName(
        new.select(*order, "delta", F.lit(None).cast("long").alias("code"), F.lit(True).alias("_new")))
    before = Window.partitionBy(order[0]).orderBy(*order[1:], "_new").rowsBetween(Window.unboundedPreceding, 0)
    after = Window.partitionBy(order[0]).orderBy(*order[1:], "_new").rowsBetween(0, Window.unboundedFollowing)
    placed = both.withColumn("code", F.coalesce("code", F.last("code", True).over(before), F.first("code", True).over(after), F.lit(0).cast("long")))
    entries = placed.drop("_new").withColumn("node0", F.expr(f"code div {index.cap}"))
    fresh = placed.where("_new").withColumns({"_add": F.col("delta"), "_w": weight_of(index.weighting)})
    nodes = _lifted(index.nodes.join(_raised(index, fresh), ["level", "node_id"], "full_outer"), spec.d)
    for j in range(spec.d):
        nodes = nodes.withColumns({f"lo{j}": F.least(f"lo{j}", f"_lo{j}"), f"hi{j}": F.greatest(f"hi{j}", f"_hi{j}")})
    entered = F.coalesce("_n", F.lit(0))
    nodes = nodes.withColumns({
        "n_entry": F.coalesce("n_entry", F.lit(0)) + entered,
        # A node that only new positions made is one of an empty index: a chain from the root to the first page.
        "n_child": F.when(F.col("level") == 0, F.coalesce("n_child", F.lit(0)) + entered).otherwise(F.coalesce("n_child", F.lit(1))).cast("long"),
        "parent_id": F.coalesce("parent_id", F.when(F.col("level") < index.root_level, F.expr(f"node_id div {index.cap}")).otherwise(F.lit(-1))).cast("long")})
    return DeltaIndex(spec, index.cap, index.depth, entries, nodes.select(*index.nodes.columns), index.weighting)


def split_overflow(index: DeltaIndex) -> DeltaIndex:
    """Re-ranks the points of pages over cap by halves until none is; the halves take code numbers of a wider code, so
    every level above keeps its sums.  The tree is one level deeper afterwards if any page was split."""
    cap, spec = index.cap, index.spec
    widest = index.nodes.where(F.col("level") == 0).agg(F.max("n_entry")).first()[0] or 0
    if widest <= cap:
        return index
    extra = 1
    while cap ** (extra + 1) < widest:
        extra += 1
    axes = spec.coords
    page = Window.partitionBy("node0").orderBy(*axes)
    # Rank inside a page, spread over the wider page's code range so that sub-pages fill evenly.
    size = F.count("*").over(Window.partitionBy("node0"))
    rank = F.row_number().over(page) - 1
    pages = F.ceil(size / cap)
    sub = F.expr("cast(_rank * _pages div _size as long)")
    out = index.entries.withColumns({"_size": size, "_rank": rank}).withColumn("_pages", F.ceil(F.col("_size") / cap)).withColumn("_sub", sub)
    inside = F.row_number().over(Window.partitionBy("node0", "_sub").orderBy(*axes)) - 1
    out = out.withColumn("code", ((F.col("node0") * cap ** extra + F.col("_sub")) * cap + inside).cast("long")).drop("_size", "_rank", "_pages", "_sub")
    out = out.withColumn("node0", F.expr(f"code div {cap}"))
    depth = index.depth + extra
    return DeltaIndex(spec, cap, depth, out, build_nodes(out, spec, cap, depth, index.weighting), index.weighting)


class Runs:
    """A list of small packed runs, newest last; their sums add.  Compaction merges the runs of a size tier, so their
    number stays logarithmic in the number of batches."""

    def __init__(self, spec, cap: int = 9, tier: int = 4):
        self.spec, self.cap, self.tier = spec, cap, tier
        self.runs: list[tuple[int, DataFrame, DeltaIndex]] = []

    def add(self, changes: DataFrame, order: str = "tile") -> None:
        overlay = merge_changes(changes, self.spec)
        self.runs.append((0, overlay, pack_index(overlay, self.spec, self.cap, order=order)))
        self._compact(order)

    def _compact(self, order: str) -> None:
        while True:
            tiers: dict[int, list[int]] = {}
            for i, (t, _, _) in enumerate(self.runs):
                tiers.setdefault(t, []).append(i)
            full = next((t for t, which in sorted(tiers.items()) if len(which) >= self.tier), None)
            if full is None:
                return
            parts = [self.runs[i][1].select(*self.spec.coords, "delta") for i in tiers[full]]
            overlay = merge_changes(reduce(DataFrame.unionByName, parts), self.spec)
            self.runs = [r for i, r in enumerate(self.runs) if i not in set(tiers[full])]
            self.runs.append((full + 1, overlay, pack_index(overlay, self.spec, self.cap, order=order)))

    def delta_sum(self, queries: DataFrame) -> DataFrame:
        sums = [delta_sum_flat(queries, index) for _, _, index in self.runs]
        if not sums:
            return queries.select("qid", F.lit(0).cast("long").alias("total"))
        return reduce(DataFrame.unionByName, sums).groupBy("qid").agg(F.sum("total").cast("long").alias("total"))
