"""Range sums through the index: exact, estimated, and mixed.

Every walk is over all queries at once.  `delta_sum` goes down level by level with a frontier; the `flat` forms use
that relations are monotone (children of an inclusive box are inclusive, of a disjoint one disjoint), so whether an
entry contributes is decided by its own box and its holder's, in one join.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cuberange.functions.geometry import disjoint, inclusive, plain_share, stretched_share
from cuberange.operators.index import DeltaIndex
from cuberange.operators.prefix import FEW_BOXES, STRIPES, at_most, keep_all, small, striped
from cuberange.spec import CubeSpec, cols


def bounds(d: int) -> list[str]:
    return [*cols("l", d), *cols("h", d)]


def _points(index: DeltaIndex) -> DataFrame:
    """Points as boxes of one cell."""
    d = index.spec.d
    return index.entries.select("node0", "code", F.col("delta").alias("sum_delta"),
                                *[F.col(f"c{j}").alias(f"lo{j}") for j in range(d)], *[F.col(f"c{j}").alias(f"hi{j}") for j in range(d)])


def walk(queries: DataFrame, index: DeltaIndex) -> DataFrame:
    """qid, level, relation, n, sum_delta: what the descent met on each level (-1: points), root entries first.
    One join per level, each with the opened nodes of the level above only; the depth is known, so nothing returns
    to the driver between levels."""
    d = index.spec.d
    opened = small(queries).select("qid", *bounds(d), F.lit(0).cast("long").alias("holder"))
    met = []
    for level in range(index.root_level - 1, -2, -1):
        if level >= 0:
            here = index.nodes.where(F.col("level") == level).select(
                F.col("parent_id").alias("holder"), F.col("node_id").alias("id"), "sum_delta", *cols("lo", d), *cols("hi", d))
        else:
            here = _points(index).withColumnRenamed("node0", "holder").withColumnRenamed("code", "id")
        seen = here.join(opened, "holder").withColumn("relation", F.when(disjoint(d), "pruned").when(inclusive(d), "absorbed").otherwise("opened"))
        met.append(seen.groupBy("qid", "relation").agg(F.count("*").alias("n"), F.sum("sum_delta").cast("long").alias("sum_delta")).withColumn("level", F.lit(level)))
        opened = seen.where(F.col("relation") == "opened").select("qid", *bounds(d), F.col("id").alias("holder"))
    return reduce(DataFrame.unionByName, met)


def delta_sum(queries: DataFrame, index: DeltaIndex) -> DataFrame:
    """Exact overlay part by pruned descent."""
    got = walk(queries, index).where(F.col("relation") == "absorbed").groupBy("qid").agg(F.sum("sum_delta").cast("long").alias("total"))
    return keep_all(queries, got)


def visited(queries: DataFrame, index: DeltaIndex) -> DataFrame:
    """Per query: nodes and points pruned, absorbed, and nodes opened (the root is always opened)."""
    got = walk(queries, index).groupBy("qid").agg(*[
        F.sum(F.when(F.col("relation") == r, F.col("n")).otherwise(0)).cast("long").alias(r) for r in ("pruned", "absorbed", "opened")])
    return queries.select("qid").join(got, "qid", "left").select("qid", *[F.coalesce(r, F.lit(0)).alias(r) for r in ("pruned", "absorbed")],
                                                                 (F.coalesce("opened", F.lit(0)) + 1).alias("opened"))


def entry_rows(index: DeltaIndex, least_level: int = 0) -> DataFrame:
    """One row per node entry held at level `least_level` or above: hl (level of its holder), id, own box, sums, and
    the holder's box (plo.., phi..; null if the holder is the root)."""
    d, top = index.spec.d, index.root_level
    holder = index.nodes.where((F.col("level") >= least_level) & (F.col("level") < top)).select(
        F.col("level").alias("hl"), F.col("node_id").alias("_holder"), *[F.col(c).alias("p" + c) for c in [*cols("lo", d), *cols("hi", d)]])
    return _held_at(index, least_level).join(holder, ["hl", "_holder"], "left")


def _held_at(index: DeltaIndex, least: int) -> DataFrame:
    """Entries of the nodes at level `least` and above, without their holders' boxes: hl, _holder, own box and sums."""
    d = index.spec.d
    own = [*cols("lo", d), *cols("hi", d), "sum_delta", "wsum", *cols("mom", d)]
    rows = index.nodes.where((F.col("level") >= least - 1) & (F.col("level") < index.root_level)).select(
        (F.col("level") + 1).alias("hl"), F.col("parent_id").alias("_holder"), F.col("node_id").alias("id"), *own).where(F.col("hl") >= least)
    if least:
        return rows
    return rows.unionByName(_points(index).select(
        F.lit(0).alias("hl"), F.col("node0").alias("_holder"), F.col("code").alias("id"), *own[:2 * d], "sum_delta",
        F.lit(1).cast("long").alias("wsum"), *[F.col(f"lo{j}").cast("long").alias(f"mom{j}") for j in range(d)]))


def _met(queries: DataFrame, rows: DataFrame, spec: CubeSpec, reached: Column | None = None) -> DataFrame:
    """Entries that a walk down to their holder meets: not disjoint, holder opened.  A handful of queries is compared
    with each entry as it is read; more meet the entries by stripes of the first axis, in the first that both cross."""
    d, side = spec.d, -(-spec.sizes[0] // STRIPES)
    meets = ~disjoint(d) & (F.col("plo0").isNull() | ~inclusive(d, "plo", "phi"))
    meets = meets if reached is None else meets & reached
    if at_most(queries, FEW_BOXES):
        met = rows.join(F.broadcast(queries), meets)
    else:
        first = F.col("_s") == F.floor(F.greatest("lo0", "l0") / side)
        met = striped(rows, spec, "lo0", "hi0").join(small(striped(queries, spec)), "_s").where(first & meets).drop("_s")
    return met.withColumn("whole", inclusive(d))


def delta_sum_flat(queries: DataFrame, index: DeltaIndex) -> DataFrame:
    """Exact overlay part in one join."""
    got = _met(queries, entry_rows(index), index.spec).where("whole").groupBy("qid").agg(F.sum("sum_delta").cast("long").alias("total"))
    return keep_all(queries, got)


def shares(met: DataFrame, d: int) -> DataFrame:
    """Plain and stretched contributions in whole units, and the gap between them."""
    total = F.col("sum_delta").cast("double")
    plain, stretched = plain_share(d), stretched_share(d)
    return met.withColumns({"plain": F.round(total * plain, 0).cast("long"), "stretched": F.round(total * stretched, 0).cast("long"),
                            "gap": F.round(F.abs(stretched - plain) * F.abs(total), 0).cast("long")})


def plan_level(level, root_level: int) -> tuple[int, int]:
    """A decimal level such as 1.7 as (1, 700): whole level and thousandths; clamped to the root's level."""
    thousandths = round(float(level) * 1000)
    if thousandths < 0:
        raise ValueError("level is 0 or more")
    whole, part = divmod(thousandths, 1000)
    return (root_level, 0) if whole >= root_level else (whole, part)


def _chosen(partial: DataFrame, descend_k: int | None, rank: str, part: Column, among: Column | None = None) -> DataFrame:
    """Adds `descend`: whether an entry is opened, those with the largest gap first.  Of the rows, only those `among`
    the partly covered ones are ranked."""
    among = F.lit(True) if among is None else among
    by = [F.desc("gap"), F.col("id")] if rank == "gap" else [F.xxhash64("qid", "id"), F.col("id")]
    out = partial.withColumn("_in", among).withColumn("_rn", F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("_in"), *by)))
    if descend_k is not None:
        return out.withColumn("descend", F.col("_in") & (F.col("_rn") <= descend_k)).drop("_in", "_rn")
    many = F.sum(F.col("_in").cast("long")).over(Window.partitionBy("qid"))
    return out.withColumn("descend", F.col("_in") & (F.col("_rn") * 1000 <= many * (1000 - part) + 999)).drop("_in", "_rn")


def _judged(asked: DataFrame, index: DeltaIndex, least: int, fractions: bool, descend_k: int | None = None, rank: str = "gap") -> DataFrame:
    """Entries that queries with a whole level _w and thousandths _p are answered from, or that they open once more
    (`descend`).  A fraction of a level is reached from the level above it."""
    d = index.spec.d
    first = F.col("_w") + F.when(F.col("_p") > 0, 1).otherwise(0)
    met = shares(_met(asked, entry_rows(index, least), index.spec, F.col("hl") >= first), d).where(F.col("whole") | (F.col("hl") == first))
    if not fractions:
        return met.withColumn("descend", F.lit(False))
    return _chosen(met, descend_k, rank, F.col("_p"), ~F.col("whole") & (F.col("_p") > 0))


def _parts(asked: DataFrame, index: DeltaIndex, least: int, fractions: bool, descend_k: int | None = None, rank: str = "gap") -> DataFrame:
    d = index.spec.d
    out = ["qid", "whole", "sum_delta", "plain", "stretched"]
    judged = _judged(asked, index, least, fractions, descend_k, rank)
    if not fractions:
        return judged.select(*out)
    # The boxes that cut a query's border, a few per node opened: kept, since they are both answered from and opened.
    judged = judged.select(*out, "id", "descend", "_w", *bounds(d)).cache()
    opened = judged.where("descend").select("qid", F.col("id").alias("_holder"), F.col("_w").alias("hl"), *bounds(d))
    below = _held_at(index, max(least - 1, 0)).join(opened, ["hl", "_holder"]).where(~disjoint(d)).withColumn("whole", inclusive(d))
    return judged.where(~F.col("descend")).select(*out).unionByName(shares(below, d).select(*out))


def _asked(queries: DataFrame, index: DeltaIndex, level, descend_k: int | None) -> tuple[DataFrame, int, bool]:
    """Queries with their level, the least level whose entries they meet first, and whether they go half a step on."""
    whole, part = plan_level(level, index.root_level)
    if descend_k is not None:
        part = part or 1
    return queries.withColumns({"_w": F.lit(whole), "_p": F.lit(part)}), whole + (part > 0), part > 0


def estimate_parts(queries: DataFrame, index: DeltaIndex, level, descend_k: int | None = None, rank: str = "gap") -> DataFrame:
    """The entries an estimate at `level` is made of: qid, whole, sum_delta, plain, stretched.  Levels below the asked
    one are filtered out before any join, so their files are not read."""
    asked, least, fractions = _asked(queries, index, level, descend_k)
    return _parts(asked, index, least, fractions, descend_k, rank)


def approx_sum(queries: DataFrame, index: DeltaIndex, level, stretch: bool = True, descend_k: int | None = None, rank: str = "gap") -> DataFrame:
    """Estimated overlay part: inclusive entries whole, partly covered ones by covered share.  Level 0 is exact."""
    one = F.when(F.col("whole"), F.col("sum_delta")).otherwise(F.col("stretched" if stretch else "plain"))
    got = estimate_parts(queries, index, level, descend_k, rank).groupBy("qid").agg(F.sum(one).cast("long").alias("total"))
    return keep_all(queries, got)


def estimates_at(queries: DataFrame, index: DeltaIndex, levels, rank: str = "gap") -> DataFrame:
    """qid, level, plain and stretched totals at many levels, from one join of queries and entries: an entry that the
    walk meets is judged for every level at once."""
    met = shares(_met(queries, entry_rows(index), index.spec), index.spec.d).select(
        "qid", "hl", "_holder", "id", "whole", "sum_delta", "plain", "stretched", "gap").cache()
    out = []
    for level in levels:
        whole, part = plan_level(level, index.root_level)
        if not part:
            rows = met.where((F.col("hl") >= whole) & (F.col("whole") | (F.col("hl") == whole)))
        else:
            held = _chosen(met.where(~F.col("whole") & (F.col("hl") == whole + 1)), None, rank, F.lit(part))
            opened = held.where("descend").select("qid", F.col("id").alias("_holder"))
            rows = (met.where(F.col("whole") & (F.col("hl") > whole)).unionByName(held.where(~F.col("descend")).drop("descend"))
                    .unionByName(met.where(F.col("hl") == whole).join(opened, ["qid", "_holder"], "left_semi")))
        one = [F.sum(F.when(F.col("whole"), F.col("sum_delta")).otherwise(F.col(k))).alias(k) for k in ("plain", "stretched")]
        out.append(rows.groupBy("qid").agg(*one).withColumn("level", F.lit(float(level))))
    found = reduce(DataFrame.unionByName, out)
    grid = queries.select("qid").withColumn("level", F.explode(F.array(*[F.lit(float(x)) for x in levels])))
    return grid.join(found, ["qid", "level"], "left").select("qid", "level", *[F.coalesce(k, F.lit(0)).cast("long").alias(k) for k in ("plain", "stretched")])


def approx_by_own_box(queries: DataFrame, index: DeltaIndex, level: int) -> DataFrame:
    """The other reading of a level: nodes of the level count by their own box, and above it by absorption."""
    d = index.spec.d
    rows = entry_rows(index, level + 1)
    met = shares(_met(queries, rows, index.spec), d).where(F.col("whole") | (F.col("hl") == level + 1))
    got = met.groupBy("qid").agg(F.sum(F.when(F.col("whole"), F.col("sum_delta")).otherwise(F.col("plain"))).cast("long").alias("total"))
    return keep_all(queries, got)


def frontier_counts(queries: DataFrame, index: DeltaIndex, level: int) -> DataFrame:
    """Inclusive and partly covered boxes that an estimate at `level` uses."""
    got = estimate_parts(queries, index, level).groupBy("qid").agg(
        F.sum(F.col("whole").cast("long")).alias("n_inclusive"), F.sum((~F.col("whole")).cast("long")).alias("n_partial"))
    return queries.select("qid").join(got, "qid", "left").select("qid", *[F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("n_inclusive", "n_partial")])


def rank_gaps(queries: DataFrame, index: DeltaIndex, level: int) -> DataFrame:
    """Partly covered entries held at `level`, largest gap first."""
    rows = shares(_met(queries, entry_rows(index, level), index.spec).where(~F.col("whole") & (F.col("hl") == level)), index.spec.d)
    rn = F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("gap"), "id"))
    return rows.select("qid", "id", "gap", rn.alias("gap_rank"))


def opened_nodes(queries: DataFrame, index: DeltaIndex, level, descend_k: int | None = None) -> DataFrame:
    """Nodes an estimate at `level` opens: the root, every partly covered node above the level, and for a fraction of a
    level those opened once more."""
    asked, least, fractions = _asked(queries, index, level, descend_k)
    met = _met(queries, entry_rows(index, least + 1), index.spec).where(~F.col("whole")).select("qid")
    if fractions:
        met = met.unionByName(_judged(asked, index, least, True, descend_k).where("descend").select("qid"))
    got = met.groupBy("qid").agg(F.count("*").alias("n"))
    return queries.select("qid").join(got, "qid", "left").select("qid", (F.coalesce("n", F.lit(0)) + 1).cast("long").alias("opened"))


def answer(queries: DataFrame, index: DeltaIndex, stretch: bool = True) -> DataFrame:
    """Overlay parts of queries that each say how they want to be answered: `mode` exact or estimate, and for estimates
    `level`, whole or decimal.  Exact ones go down the tree; all estimates, whatever their levels, share one plan."""
    top = index.root_level
    rough = queries.where(F.col("mode") == "estimate")
    thousandths = F.least(F.greatest(F.round(F.coalesce("level", F.lit(0.0)) * 1000, 0), F.lit(0.0)), F.lit(top * 1000.0)).cast("int")
    rough = rough.withColumns({"_w": F.floor(thousandths / 1000).cast("int"), "_p": thousandths % 1000})
    asked = rough.agg(F.min(F.col("_w") + (F.col("_p") > 0).cast("int")), F.max("_p")).first()
    exact = delta_sum(queries.where(F.col("mode") == "exact"), index)
    if asked[0] is None:
        return exact
    one = F.when(F.col("whole"), F.col("sum_delta")).otherwise(F.col("stretched" if stretch else "plain"))
    got = _parts(rough, index, asked[0], asked[1] > 0).groupBy("qid").agg(F.sum(one).cast("long").alias("total"))
    return exact.unionByName(keep_all(rough, got))


def refine(queries: DataFrame, index: DeltaIndex) -> DataFrame:
    """qid, level, total: a coarse answer first, then level by level down to the exact one."""
    steps = [approx_sum(queries, index, level).withColumn("level", F.lit(level)) for level in range(index.root_level, -1, -1)]
    return reduce(DataFrame.unionByName, steps)


def add(queries: DataFrame, one: DataFrame, two: DataFrame, names=("pc_part", "delta_part")) -> DataFrame:
    """qid, both parts and their sum."""
    a, b = one.withColumnRenamed("total", names[0]), two.withColumnRenamed("total", names[1])
    return queries.select("qid").join(a, "qid", "left").join(b, "qid", "left").withColumn("total", (F.col(names[0]) + F.col(names[1])).cast("long"))
