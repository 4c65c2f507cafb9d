"""Every method, baseline, measure, workload and operator as a query over the given tables, with its SQL.

The SQL sides are in catalog_sql.py, written on their own.  States that many queries share are built once per session
and data folder and kept as cached DataFrames; a lost executor recomputes its part from the tables.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cuberange import catalog_more as _more
from cuberange.catalog_sql import ORACLES as _SQL
from cuberange.catalog_sql_more import ORACLES as _SQL_MORE
from cuberange.functions.geometry import box_relation, hilbert_key, morton_key, stretched_axis_share
from cuberange.operators import baselines as B
from cuberange.operators import cost as C
from cuberange.operators import flush as FL
from cuberange.operators import index as X
from cuberange.operators import overlay as O
from cuberange.operators import prefix as P
from cuberange.operators import rstar as R
from cuberange.operators import updates as U
from cuberange.operators import walk as K
from cuberange.sources import workload as W
from cuberange.sources.tables import label_axis, table
from cuberange.spec import CubeSpec, cols, encode_cells, encode_rows, inside
from cuberange.streaming import ledger as S

QUERIES: dict = {}
#: Tree depth and node size of the shared index; fixed so that the SQL side can spell the tree out.
DEPTH, CAP = 4, 9
_kept: dict = {}


def query(fn):
    QUERIES[fn.__name__] = fn
    return fn


def kept(spark: SparkSession, sf_dir: str, name: str, make):
    """One cached DataFrame (or tuple, or index) per session, folder and name."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _kept:
        for old in [k for k in _kept if k[0] != key[0]]:
            del _kept[old]
        made = make()
        if isinstance(made, X.DeltaIndex):
            made.entries, made.nodes = made.entries.cache(), made.nodes.cache()
        elif isinstance(made, tuple):
            made = tuple(m.cache() if isinstance(m, DataFrame) else m for m in made)
        else:
            made = made.cache()
        _kept[key] = made
    return _kept[key]


SPEC = W.SMALL3


def base_ledger(s, d):
    return kept(s, d, "base", lambda: W.base_and_ledger(s, d))


def overlay_of(s, d):
    return kept(s, d, "overlay", lambda: O.merge_changes(base_ledger(s, d)[1], SPEC))


def index_of(s, d, weighting="signed"):
    return kept(s, d, f"index-{weighting}", lambda: X.pack_index(overlay_of(s, d), SPEC, CAP, DEPTH, weighting=weighting))


def prefix_of(s, d):
    return kept(s, d, "prefix", lambda: P.build_prefix(base_ledger(s, d)[0], SPEC))


def boxes30(s, volume=0.1):
    return W.boxes(s, SPEC.sizes, volume)


# ---- cube, prefix cube, range sums -------------------------------------------------------------------------------

@query
def m01_cube_cells(s, d):
    return encode_cells(W.lines(s, d), SPEC)


@query
def m02_dense_cells(s, d):
    return P.densify(encode_cells(W.lines(s, d), W.SMALL2), W.SMALL2)


@query
def m03_prefix_2d(s, d):
    return P.build_prefix(encode_cells(W.lines(s, d), W.SMALL2), W.SMALL2)


@query
def m03_prefix_3d(s, d):
    return P.build_prefix(encode_cells(W.lines(s, d), SPEC), SPEC)


@query
def m03_prefix_4d(s, d):
    return P.build_prefix(encode_cells(W.lines(s, d), W.SMALL4), W.SMALL4)


@query
def m03b_prefix_chunked(s, d):
    return P.build_prefix_chunked(encode_cells(W.lines(s, d), W.SHIP_DAYS), W.SHIP_DAYS, chunk=64)


@query
def m03c_prefix_at(s, d):
    return P.prefix_at(P.corners(boxes30(s), SPEC), base_ledger(s, d)[0], SPEC)


@query
def m04_corners(s, d):
    """Corners of the orders' boxes."""
    return P.corners(W.order_boxes(s, d, SPEC), SPEC)


@query
def m05_pc_range_sum(s, d):
    return P.pc_range_sum(boxes30(s), prefix_of(s, d), SPEC)


@query
def m05_total(s, d):
    return P.grand_total(prefix_of(s, d), SPEC)


# ---- changes, overlay, index -------------------------------------------------------------------------------------

@query
def m06_cell_deltas(s, d):
    rows = encode_rows(W.lines(s, d), SPEC, keep=["mix"])
    old = rows.groupBy(*SPEC.coords).agg(F.sum("m").alias("m"))
    new = rows.where("mix % 7 = 0").groupBy(*SPEC.coords).agg(F.sum(F.expr("m * (100 + mix % 21 - 10) div 100")).alias("m"))
    return O.record_changes(new, old, SPEC)


@query
def m07_overlay(s, d):
    return O.merge_changes(base_ledger(s, d)[1], SPEC)


def _node_columns(nodes):
    return nodes.select("level", "node_id", "parent_id", *cols("lo", 3), *cols("hi", 3), "sum_delta", "wsum", *cols("mom", 3), "n_entry", "n_child")


@query
def m08_index_nodes_tile(s, d):
    return _node_columns(index_of(s, d).nodes)


@query
def m08_index_nodes_morton(s, d):
    return _node_columns(X.pack_index(overlay_of(s, d), SPEC, CAP, DEPTH, order="morton").nodes)


@query
def m08_index_entries(s, d):
    return index_of(s, d).entries.select(*SPEC.coords, "delta", "code", "node0")


@query
def m08_hilbert_sums(s, d):
    return K.delta_sum_flat(boxes30(s), X.pack_index(overlay_of(s, d), SPEC, CAP, DEPTH, order="hilbert"))


@query
def m09_rstar_nodes(s, d):
    return R.rstar_build(overlay_of(s, d), SPEC, CAP)


@query
def m09_rstar_reinsert(s, d):
    return R.rstar_build(overlay_of(s, d), SPEC, CAP, reinsert=0.3)


def grown_of(s, d):
    return kept(s, d, "grown", lambda: R.rstar_index(overlay_of(s, d), SPEC, CAP, parts=8))


@query
def m09_rstar_sums(s, d):
    return grown_of(s, d).nodes.where("parent_id = -1").select(F.col("sum_delta").alias("total"))


@query
def m09_range_sum(s, d):
    """Exact overlay sums by descent of an insertion-grown tree."""
    return K.delta_sum(boxes30(s), grown_of(s, d))


@query
def m09_approx(s, d):
    """Estimates from an insertion-grown tree; the decimal level opens the largest gaps."""
    index = grown_of(s, d)
    return K.estimates_at(boxes30(s), index, (0, 1, 1.5, 2))


@query
def m09_update(s, d):
    """Exact sums after known and new changes to an insertion-grown tree."""
    spec = SPEC
    index = grown_of(s, d)
    known = index.entries.where(B.cell_mix(spec) % 3 == 0).select(*spec.coords, (F.col("delta") % 11 + 1).alias("delta"))
    new = base_ledger(s, d)[0].join(index.entries.select(*spec.coords), spec.coords, "left_anti").where(B.cell_mix(spec) % 5 == 0).select(
        *spec.coords, F.lit(7).cast("long").alias("delta"))
    return K.delta_sum(boxes30(s), R.rstar_add(index, known.unionByName(new)))


@query
def m10_box_relation(s, d):
    nodes = index_of(s, d).nodes.where("level = 1").select("node_id", *cols("lo", 3), *cols("hi", 3))
    return nodes.join(P.small(boxes30(s)), F.lit(True)).select("qid", "node_id", box_relation(3).alias("relation"))


@query
def m11_delta_sum(s, d):
    return K.delta_sum(boxes30(s), index_of(s, d))


@query
def m11b_delta_sum_flat(s, d):
    return K.delta_sum_flat(boxes30(s), index_of(s, d))


@query
def m12_range_sum(s, d):
    q = boxes30(s)
    return K.add(q, P.pc_range_sum(q, prefix_of(s, d), SPEC), K.delta_sum(q, index_of(s, d)))


def _known_changes(s, d):
    """Every third changed position, changed again."""
    return overlay_of(s, d).where(B.cell_mix(SPEC) % 3 == 0).select(*SPEC.coords, (F.col("delta") % 1000 + 5).alias("delta"))


def _new_changes(s, d):
    rows = encode_rows(W.lines(s, d), SPEC, keep=["mix"]).where("mix % 10 = 1 and mix % 4 = 1")
    cells = rows.groupBy(*SPEC.coords).agg(F.sum("m").alias("delta"))
    return cells.join(overlay_of(s, d), SPEC.coords, "left_anti")


@query
def m13_update_known(s, d):
    known, _ = U.split_known_new(index_of(s, d), _known_changes(s, d))
    return U.apply_known(index_of(s, d), known).nodes.select("level", "node_id", "sum_delta", *cols("mom", 3))


def _weights_after_known(s, d, weighting):
    index = index_of(s, d, weighting)
    return U.apply_known(index, U.split_known_new(index, _known_changes(s, d))[0]).nodes.select("level", "node_id", "sum_delta", "wsum", *cols("mom", 3))


@query
def m13_update_abs(s, d):
    return _weights_after_known(s, d, "abs")


@query
def m13_update_count(s, d):
    return _weights_after_known(s, d, "count")


@query
def m14_update_new(s, d):
    return K.delta_sum_flat(boxes30(s), U.apply_new(index_of(s, d), _new_changes(s, d)))


@query
def m15_split_counts(s, d):
    index = U.split_overflow(U.apply_new(index_of(s, d), _new_changes(s, d)))
    return index.nodes.where("level = 0").agg((F.max("n_entry") <= CAP).alias("all_fit"), F.sum("n_entry").cast("long").alias("points"),
                                              F.sum("sum_delta").cast("long").alias("total"))


@query
def m15b_runs_equal(s, d):
    runs = U.Runs(SPEC, CAP, tier=3)
    for k in range(4):
        runs.add(base_ledger(s, d)[1].where(f"mix % 4 = {k}"))
    return runs.delta_sum(boxes30(s))


@query
def m16_node_means(s, d):
    return X.node_means(index_of(s, d).nodes, SPEC)


@query
def m16_means_abs(s, d):
    return X.node_means(index_of(s, d, "abs").nodes, SPEC)


@query
def m16_means_count(s, d):
    return X.node_means(index_of(s, d, "count").nodes, SPEC)


# ---- estimates ---------------------------------------------------------------------------------------------------

def _approx(name, level, **options):
    def run(s, d):
        return K.approx_sum(boxes30(s), index_of(s, d), level, **options)
    run.__name__ = name
    return query(run)


for _level in (1, 2, 3):
    _approx(f"m17_approx_level{_level}", _level, stretch=False)
_approx("m18_approx_stretch", 2)
_approx("m20_approx_0_4", 0.4)
_approx("m20_approx_1_4", 1.4)
_approx("m20_approx_1_7", 1.7)
_approx("m20_topk_descend", 1, descend_k=3)
_approx("m20r_random_descend", 1.7, rank="hash")


@query
def m17_own_box(s, d):
    return K.approx_by_own_box(boxes30(s), index_of(s, d), 1)


@query
def m17_frontier_counts(s, d):
    return K.frontier_counts(boxes30(s), index_of(s, d), 1)


@query
def m18_share_cases(s, d):
    """For every order a range of ten quantities and how much of the order's extent it covers, the extent stretched by
    the signed prices of its lines; 0 where they do not meet."""
    rows = encode_rows(W.lines(s, d), SPEC, keep=["l_orderkey", "mix"]).withColumn("v", F.expr("case when mix % 2 = 0 then -m else m end"))
    met = rows.groupBy(F.col("l_orderkey").alias("id")).agg(F.min("c0").alias("lo"), F.max("c0").alias("hi"), F.sum(F.col("c0") * F.col("v")).alias("mom"), F.sum("v").alias("w"))
    met = met.withColumn("l", W.low_corner(F.col("id"), 0, 50 - 10)).withColumn("h", F.col("l") + 9)
    share = stretched_axis_share(F.col("lo"), F.col("hi"), F.col("l"), F.col("h"), F.col("mom"), F.col("w"))
    return met.select("id", F.round(F.when((F.col("h") < F.col("lo")) | (F.col("l") > F.col("hi")), 0.0).otherwise(share), 6).alias("share"))


@query
def m19_gap_rank(s, d):
    return K.rank_gaps(boxes30(s), index_of(s, d), 2)


@query
def m21_hybrid_mixed(s, d):
    q = boxes30(s)
    rough = F.expr("qid % 3 = 0")
    asked = q.withColumns({"mode": F.when(rough, "estimate").otherwise("exact"), "level": F.when(rough, 1.7)})
    part = K.answer(asked, index_of(s, d)).join(asked.select("qid", "mode"), "qid")
    pc = P.pc_range_sum(q, prefix_of(s, d), SPEC).withColumnRenamed("total", "pc_part")
    return part.withColumnRenamed("total", "delta_part").join(pc, "qid").withColumn("total", F.col("pc_part") + F.col("delta_part"))


@query
def m21p_progressive(s, d):
    return K.refine(boxes30(s), index_of(s, d))


@query
def m22_flush_prefix(s, d):
    return FL.flush_prefix(prefix_of(s, d), overlay_of(s, d), SPEC)


@query
def m22p_flush_policy(s, d):
    ledger = base_ledger(s, d)[1].withColumn("epoch", F.expr("int(mix div 100000)"))
    stats = ledger.groupBy("epoch").agg(F.countDistinct(*SPEC.coords).alias("n_changed")).withColumns({"age": F.col("epoch") % 5, "n_cells": F.lit(SPEC.cells)})
    return FL.should_flush(stats.select("epoch", "age", "n_changed", "n_cells"), every=4, max_cells=5000)


@query
def m23_pinned_readers(s, d):
    """Answers of a reader that pinned its state before changes and a flush, and of one that came after."""
    import os
    import uuid

    from cuberange.sources.store import CubeStore

    shared = s.conf.get("spark.checkpoint.dir", None) or s.sparkContext.getCheckpointDir() or f"/tmp/checkpoints/{os.getpid()}"
    spec = W.SMALL2
    store = CubeStore(s, f"{shared.rstrip('/')}/cube-{uuid.uuid4().hex}", spec)
    base, ledger = W.base_and_ledger(s, d, spec)
    q = W.boxes(s, spec.sizes, 0.1, 10)
    store.create(base)
    store.append(ledger.where("mix % 2 = 0").drop("mix"), 0)
    early = store.snapshot()
    store.append(ledger.where("mix % 2 = 1").drop("mix"), 1)
    store.append(ledger.where("mix % 2 = 1").drop("mix"), 1)
    store.flush()
    late = store.snapshot()
    return store.range_sum(q, early).withColumn("reader", F.lit("pinned")).unionByName(store.range_sum(q, late).withColumn("reader", F.lit("after"))).select("qid", "reader", "total")


@query
def m24_partial_ranges(s, d):
    q = s.createDataFrame([(0, 3, 3, None, None, None), (1, None, None, 2, 5, 40), (2, 10, None, None, None, 20), (3, 7, 7, 4, 4, None), (4, 9, 3, None, None, None)],
                          "qid long, l0 int, h0 int, l1 int, h1 int, h2 int")
    return P.pc_range_sum(P.full_queries(q, SPEC), prefix_of(s, d), SPEC)


@query
def m25_range_avg(s, d):
    q, rows = boxes30(s), W.lines(s, d)
    n = CubeSpec(SPEC.axes, "1")
    sq = CubeSpec(SPEC.axes, "int(l_quantity) * int(l_quantity)")
    qty = CubeSpec(SPEC.axes, "int(l_quantity)")
    parts = {name: P.pc_range_sum(q, P.build_prefix(encode_cells(rows, sp), sp), sp).withColumnRenamed("total", name) for name, sp in (("n", n), ("s1", qty), ("s2", sq))}
    out = parts["n"].join(parts["s1"], "qid").join(parts["s2"], "qid")
    mean = F.try_divide(F.col("s1").cast("double"), F.col("n").cast("double"))
    return out.select("qid", "n", F.round(mean, 4).alias("avg"), F.round(F.try_divide(F.col("s2").cast("double"), F.col("n").cast("double")) - mean * mean, 4).alias("variance"))


# ---- baselines ---------------------------------------------------------------------------------------------------

@query
def b1_direct(s, d):
    return B.direct_range_sum(boxes30(s), base_ledger(s, d)[0], SPEC)


@query
def b1b_fact_scan(s, d):
    return B.fact_range_sum(boxes30(s), W.lines(s, d), SPEC)


@query
def b1b_fact_scan_pushed(s, d):
    q = s.createDataFrame([(0, 10, 20, 0, 10, 24, 35)], "qid long, l0 int, h0 int, l1 int, h1 int, l2 int, h2 int")
    raw = "l_quantity >= 11 and l_quantity <= 21 and l_shipdate >= timestamp_ntz'1997-01-01' and l_shipdate < timestamp_ntz'1998-01-01'"
    return B.fact_range_sum(q, W.lines(s, d), SPEC, raw)


def _few_changes(s, d):
    return O.merge_changes(W.base_and_ledger(s, d, W.SMALL2)[1], W.SMALL2).where(B.cell_mix(W.SMALL2) % 12 == 0)


@query
def b2_pc_update(s, d):
    spec = W.SMALL2
    return B.pc_apply(P.build_prefix(W.base_and_ledger(s, d, spec)[0], spec), _few_changes(s, d), spec)


@query
def b2_pc_touched(s, d):
    return B.pc_touched(_few_changes(s, d), W.SMALL2)


@query
def b3_rel_range_sum(s, d):
    return B.rel_range_sum(boxes30(s), B.rel_build(base_ledger(s, d)[0], SPEC), SPEC)


@query
def b3_rel_touched(s, d):
    return B.rel_touched(_few_changes(s, d), W.SMALL2)


@query
def b4_dyadic_range_sum(s, d):
    spec = W.SMALL2
    return B.dyad_range_sum(W.boxes(s, spec.sizes, 0.1), B.dyad_build(encode_cells(W.lines(s, d), spec), spec), spec)


@query
def b4_dyadic_touched(s, d):
    return B.dyad_touched(_few_changes(s, d), W.SMALL2)


@query
def b6_overlay_scan(s, d):
    return O.overlay_scan(boxes30(s), overlay_of(s, d), SPEC)


@query
def b8_stretch_ablation(s, d):
    q, index = boxes30(s), index_of(s, d)
    exact = K.delta_sum_flat(q, index).withColumnRenamed("total", "exact")
    plain = K.approx_sum(q, index, 1, stretch=False).withColumnRenamed("total", "plain")
    return exact.join(plain, "qid").join(K.approx_sum(q, index, 1).withColumnRenamed("total", "stretched"), "qid")


@query
def b9_sample_estimate(s, d):
    return B.sample_estimate(boxes30(s), base_ledger(s, d)[0], SPEC)


# ---- measures ----------------------------------------------------------------------------------------------------

@query
def c2_insert_accesses(s, d):
    return C.insert_accesses(index_of(s, d))


def _errors(s, d, spec, base, index, volumes, levels):
    """Mean percent errors and nodes opened by size and level."""
    out = []
    for name, volume in volumes:
        q = W.boxes(s, spec.sizes, volume)
        pc = B.direct_range_sum(q, base, spec).withColumnRenamed("total", "pc_part")
        exact = pc.join(K.delta_sum_flat(q, index).withColumnRenamed("total", "delta_part"), "qid")
        for level in levels:
            for stretch in (False, True):
                est = K.approx_sum(q, index, level, stretch).select("qid", "total", F.lit(name).alias("size"), F.lit(float(level)).alias("level"),
                                                                    F.lit("stretched" if stretch else "plain").alias("shares"))
                out.append(C.error_rows(est, exact))
    return C.error_report(reduce(DataFrame.unionByName, out), ["size", "level", "shares"])


@query
def c3_error_by_level(s, d):
    return _errors(s, d, SPEC, base_ledger(s, d)[0], index_of(s, d), [("large", 0.1)], (0, 1, 2, 3))


@query
def c4_table1(s, d):
    """Update costs on part, ship day, customer and order, for the cells that a tenth of the rows change."""
    changes = W.bucket_axes(s, d, 4, 100).where("mix % 10 = 0")
    return C.measured_costs(changes, 100, 4).select("method", "formula", "n", "d", "n_u", F.round("steps", 4).alias("steps"))


@query
def c5_table2(s, d):
    """Update costs by size and number of axes, for the cells that .1, 1 and 10 % of the rows change."""
    return C.measured_cost_table(W.bucket_axes(s, d, 8, 100).where("mix % 10 = 0"), 100, [10, 100], [2, 4, 8])


@query
def c6_touched_cells(s, d):
    return C.touched_cells(_few_changes(s, d), W.SMALL2, DEPTH)


@query
def c7_visited(s, d):
    return K.visited(boxes30(s), index_of(s, d))


@query
def c8_index_stats(s, d):
    return X.index_stats(index_of(s, d))


@query
def c9_corner_counts(s, d):
    return P.corners(W.order_boxes(s, d, SPEC), SPEC).groupBy("qid").agg(F.count("*").alias("corners"), (F.count("*") - 1).alias("additions"))


@query
def c10_density(s, d):
    return C.density(overlay_of(s, d), SPEC)


@query
def c11_box_quality(s, d):
    return X.box_quality(index_of(s, d))


@query
def c12_tradeoff(s, d):
    q, index = boxes30(s), index_of(s, d)
    opened = [K.opened_nodes(q, index, level).agg(F.round(F.avg("opened"), 4).alias("opened")).withColumn("level", F.lit(float(level))) for level in (0, 1, 2, 3)]
    errors = c3_error_by_level(s, d).where("shares = 'stretched'").select("level", "err_total_pct")
    return reduce(DataFrame.unionByName, opened).join(errors, "level")


QUERIES.update(_more.QUERIES)
ORACLES = {k: v for k, v in {**_SQL, **_SQL_MORE}.items() if k in QUERIES}
