"""Experiment workloads and the operators around the methods."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from cuberange.functions.geometry import morton_key
from cuberange.operators import baselines as B
from cuberange.operators import cost as C
from cuberange.operators import index as X
from cuberange.operators import overlay as O
from cuberange.operators import prefix as P
from cuberange.operators import rstar as R
from cuberange.operators import walk as K
from cuberange.sources import workload as W
from cuberange.sources.tables import read_csv_ledger, shared_path, table
from cuberange.spec import Axis, CubeSpec, cols, encode_cells, encode_rows, inside
from cuberange.streaming import ledger as S

QUERIES: dict = {}


def query(fn):
    QUERIES[fn.__name__] = fn
    return fn


def union(parts) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


# ---- worked example ----------------------------------------------------------------------------------------------

# The worked cube of six rows and eight columns, and its changed cells.
WORKED = ((4, 5, 2, 8, 3, 7, 5, 6), (2, 1, 5, 3, 7, 2, 4, 2), (5, 3, 9, 3, 4, 7, 1, 3), (3, 5, 6, 1, 8, 5, 1, 6), (3, 2, 1, 4, 7, 8, 6, 4), (6, 2, 2, 6, 1, 9, 5, 2))
WORKED_CHANGES = ((0, 0, 3), (0, 6, 7), (1, 1, 4), (2, 1, -2), (2, 3, 1), (2, 5, 6), (3, 2, 5), (3, 6, 3), (4, 7, -3), (5, 0, -1), (5, 2, 2), (5, 6, 2))
WORKED_SPEC = CubeSpec((Axis("row", 6, "c0"), Axis("column", 8, "c1")), "m")


def worked(s) -> tuple[DataFrame, DataFrame]:
    cells = s.createDataFrame([(i, j, v) for i, row in enumerate(WORKED) for j, v in enumerate(row)], "c0 int, c1 int, m long")
    return cells, s.createDataFrame(list(WORKED_CHANGES), "c0 int, c1 int, delta long")


@query
def w0_worked_example(s, d):
    cells, changes = worked(s)
    q = s.createDataFrame([(0, 1, 4, 2, 6), (1, 2, 5, 4, 7), (2, 0, 5, 0, 7)], "qid long, l0 int, h0 int, l1 int, h1 int")
    index = X.pack_index(O.merge_changes(changes, WORKED_SPEC), WORKED_SPEC, cap=4)
    return K.add(q, P.pc_range_sum(q, P.build_prefix(cells, WORKED_SPEC), WORKED_SPEC), K.delta_sum(q, index))


# ---- sales cube --------------------------------------------------------------------------------------------------

@query
def w1_sales_cube(s, d):
    return encode_cells(W.star(s, d), W.SALES)


@query
def w1_sales_query(s, d):
    """One nation, all brands, one type, a span of years."""
    q = s.createDataFrame([(0, 1, 5, 7, 7, 2, 2), (1, 0, 3, 12, 12, 4, 4)], "qid long, l1 int, h1 int, l2 int, h2 int, l3 int, h3 int")
    return P.pc_range_sum(P.full_queries(q, W.SALES), P.build_prefix(encode_cells(W.star(s, d), W.SALES), W.SALES), W.SALES)


@query
def w2_sql_range(s, d):
    """A range sum asked in SQL over a cube view."""
    encode_cells(W.lines(s, d), W.SMALL2).createOrReplaceTempView("cells_sql")
    return s.sql("SELECT cast(sum(m) as bigint) AS total FROM cells_sql WHERE c0 BETWEEN 9 AND 29 AND c1 BETWEEN 2 AND 6")


# ---- experiments -------------------------------------------------------------------------------------------------

PAPER_N = {2: 1024, 3: 512, 4: 128, 5: 64}


def _exact(s, d, axes, sizes, changed=10_000):
    """Exact answers over base and index, base parts from corner-only prefix values."""
    n = PAPER_N[axes]
    spec, base, overlay = W.bucket_cube(s, d, axes, n, changed)
    index = X.pack_index(overlay.cache(), spec, X.cap_for_depth(changed, 5), 5)
    index.entries, index.nodes = index.entries.cache(), index.nodes.cache()
    q = union([W.boxes(s, spec.sizes, W.VOLUMES[name]).withColumn("qid", F.col("qid") + 1000 * i) for i, name in enumerate(sizes)])
    size = F.get(F.array(*[F.lit(x) for x in sizes]), F.floor(F.col("qid") / 1000).cast("int"))
    got = K.add(q, P.sparse_range_sum(q, base.cache(), spec), K.delta_sum_flat(q, index))
    return got.withColumns({"size": size, "d": F.lit(axes)}).withColumn("qid", F.col("qid") % 1000)


@query
def w3_exact_sizes(s, d):
    return _exact(s, d, 3, ("large", "medium", "small"))


@query
def w4_exact_dims(s, d):
    return union([_exact(s, d, axes, ("medium",)) for axes in (3, 4, 5)])


@query
def w5_insert_accesses(s, d):
    """Accesses per insert that the cost model gives for the number of changed cells, at a fixed node size; counted ones
    are in w5_counted_accesses."""
    out = []
    for changed in range(10_000, 100_001, 10_000):
        spec, _, overlay = W.bucket_cube(s, d, 3, 512, changed)
        n = overlay.select(F.count("*").alias("n"))
        # The depth a packed tree of this fan-out needs: the length of a root path.
        out.append(n.select(F.lit(changed).alias("inserted"), F.col("n").alias("cells"), F.ceil(F.round(F.log(F.col("n").cast("double")) / F.log(F.lit(10.0)), 9)).cast("long").alias("accesses")))
    return union(out)


@query
def w5_counted_accesses(s, d):
    """Nodes opened per insert, by tenths of 100,000 changes (or of all there are) as the trees grow."""
    spec, _, overlay = W.bucket_cube(s, d, 3, 512, 100_000)
    counted = R.counted_accesses(overlay.cache(), spec, 10)
    tenth = F.expr("cast(place * 10 div points as int) + 1").alias("tenth")
    return counted.groupBy(tenth).agg(F.count("*").alias("inserts"), F.round(F.avg("accesses"), 4).alias("accesses"), F.max("accesses").alias("most"))


LEVELS = (0, 0.4, 1, 1.4, 1.7, 2, 3)


def errors_at(s, d, axes, n, changed, sizes, levels=LEVELS, zipf=False):
    """Mean percent errors by size, level and kind of shares; base parts by direct sums.  All sizes are asked at once."""
    spec, base, overlay = W.bucket_cube(s, d, axes, n, changed, zipf)
    base, overlay = base.cache(), overlay.cache()
    index = X.pack_index(overlay, spec, X.cap_for_depth(changed, 5), 5)
    index.entries, index.nodes = index.entries.cache(), index.nodes.cache()
    q = union([W.boxes(s, spec.sizes, W.VOLUMES[name]).withColumns({"qid": F.col("qid") + 1000 * i}) for i, name in enumerate(sizes)])
    exact = B.direct_range_sum(q, base, spec).withColumnRenamed("total", "pc_part").join(
        O.overlay_scan(q, overlay, spec).withColumnRenamed("total", "delta_part"), "qid")
    both = K.estimates_at(q, index, levels).select("qid", "level", F.explode(F.create_map(
        F.lit("plain"), "plain", F.lit("stretched"), "stretched")).alias("shares", "total"))
    size = F.get(F.array(*[F.lit(x) for x in sizes]), F.floor(F.col("qid") / 1000).cast("int"))
    return C.error_report(C.error_rows(both, exact).withColumns({"size": size, "d": F.lit(axes)}), ["d", "size", "level", "shares"])


@query
def w6_levels_10k(s, d):
    return errors_at(s, d, 4, 128, 10_000, ("large", "medium", "small"))


@query
def w7_levels_50k(s, d):
    return errors_at(s, d, 4, 128, 50_000, ("large", "medium", "small"))


@query
def w8_uniform_dims(s, d):
    return union([errors_at(s, d, axes, PAPER_N[axes], 50_000, ("large",)) for axes in (2, 3, 4, 5)])


@query
def w9_zipf_dims(s, d):
    return union([errors_at(s, d, axes, PAPER_N[axes], 50_000, ("large",), zipf=True) for axes in (2, 3, 4)])


@query
def w11_mixed(s, d):
    """30 updates, each followed by a query that sees it and those before."""
    spec = W.SMALL3
    base, ledger = W.base_and_ledger(s, d)
    overlay = O.merge_changes(ledger, spec)
    steps = overlay.orderBy(B.cell_mix(spec), *spec.coords).limit(30)
    steps = steps.select(*spec.coords, (F.col("delta") % 997 + 1).alias("delta"), (F.row_number().over(Window.orderBy(B.cell_mix(spec), *spec.coords)) - 1).cast("long").alias("step"))
    q = W.boxes(s, spec.sizes, 0.1)
    index = X.pack_index(overlay, spec, 9, 4)
    first = K.add(q, B.direct_range_sum(q, base, spec), K.delta_sum_flat(q, index)).select("qid", F.col("total").alias("before"))
    seen = steps.join(F.broadcast(q), (F.col("step") <= F.col("qid")) & inside(spec.d)).groupBy("qid").agg(F.sum("delta").alias("more"))
    return first.join(seen, "qid", "left").select("qid", (F.col("before") + F.coalesce("more", F.lit(0))).cast("long").alias("total"))


@query
def w12_stream_overlay(s, d):
    """The overlay of the events, grown by a stream."""
    spec, _ = W.events(s, d)
    return S.drain(S.stream_overlay(S.event_stream(s, d), spec), "overlay", "update", spec.coords)


@query
def w13_weekly_flush(s, d):
    """Per week: changed cells flushed, and the cube's total after the flush."""
    spec, events = W.events(s, d)
    rows = encode_rows(events.withColumn("week", F.expr("datediff(cast(ts as date), date'2024-01-01') div 7")), spec, keep=["week"])
    weekly = rows.groupBy("week").agg(F.countDistinct(*spec.coords).alias("cells"), F.sum("m").alias("net"))
    run = Window.orderBy("week").rowsBetween(Window.unboundedPreceding, 0)  # a handful of weeks
    return weekly.select("week", "cells", F.sum("net").over(run).cast("long").alias("total"))


# ---- operators around them ---------------------------------------------------------------------------------------

def small_cells(s, d):
    return encode_cells(W.lines(s, d), W.SMALL2)


def split2(s, d):
    base, ledger = W.base_and_ledger(s, d, W.SMALL3)
    return base, O.merge_changes(ledger, W.SMALL3)


@query
def o_scan_tables(s, d):
    names = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events")
    return union([table(s, d, n).agg(F.count("*").alias("n")).withColumn("name", F.lit(n)) for n in names])


@query
def o_csv_ledger(s, d):
    """Changes written as CSV among broken lines, read back."""
    path = shared_path(s, "csv")
    rows = small_cells(s, d).select(F.concat_ws(",", F.lit("1"), "c0", "c1", "m").alias("value"))
    broken = s.createDataFrame([("x,1,2,3",), ("1,2",), ("",)], "value string")
    rows.unionByName(broken).write.text(path)
    good, bad = read_csv_ledger(s, path, W.SMALL2, header=False)
    return good.agg(F.count("*").alias("n"), F.sum("delta").alias("total")).join(bad.agg((F.count("*") >= 2).alias("bad_kept")))


@query
def o_box_filter(s, d):
    return small_cells(s, d).where("c0 BETWEEN 5 AND 14 AND c1 IN (0, 3, 7) AND NOT (c0 <=> 9)")


@query
def o_star_join(s, d):
    return W.star(s, d).groupBy("c_nationkey", "p_brand").agg(F.count("*").alias("n"))


@query
def o_point_in_box(s, d):
    q = W.boxes(s, W.SMALL2.sizes, 0.05)
    return small_cells(s, d).join(P.small(q), inside(2)).groupBy("qid").agg(F.count("*").alias("n"))


@query
def o_box_overlap(s, d):
    """Pairs of one customer's orders whose boxes overlap, met on stripes of the first axis."""
    orders = table(s, d, "orders").select("o_orderkey", "o_custkey")
    q = W.order_boxes(s, d, W.SMALL2).join(orders, F.col("qid") == F.col("o_orderkey")).drop("o_orderkey")
    striped = q.withColumn("stripe", F.explode(F.sequence(F.expr("l0 div 8"), F.expr("h0 div 8"))))
    a, b = striped.alias("a"), striped.alias("b")
    meets = (F.col("a.o_custkey") == F.col("b.o_custkey")) & (F.col("a.stripe") == F.col("b.stripe")) & (F.col("a.qid") < F.col("b.qid")) & (F.col("a.stripe") == F.expr("greatest(a.l0, b.l0) div 8"))
    for j in range(2):
        meets = meets & (F.col(f"a.l{j}") <= F.col(f"b.h{j}")) & (F.col(f"b.l{j}") <= F.col(f"a.h{j}"))
    return a.join(b, meets).select(F.col("a.qid").alias("one"), F.col("b.qid").alias("two"))


@query
def o_asof_value(s, d):
    """For every error event the latest earlier click value of the same user."""
    e = table(s, d, "events").withColumn("click", F.when(F.col("event_type") == "click", F.col("value")))
    before = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("last_click", F.last("click", True).over(before)).where("event_type = 'error'").select("event_id", "last_click")


@query
def o_epoch_interval(s, d):
    """Events within half-open epochs of unequal length."""
    epochs = s.createDataFrame([(0, 0, 5), (1, 5, 6), (2, 6, 20), (3, 20, 40)], "epoch int, first int, beyond int")
    e = table(s, d, "events").select(F.expr("datediff(cast(ts as date), date'2024-01-01')").alias("day"))
    return e.join(F.broadcast(epochs), (F.col("day") >= F.col("first")) & (F.col("day") < F.col("beyond"))).groupBy("epoch").agg(F.count("*").alias("n"))


@query
def o_known_positions(s, d):
    base, overlay = split2(s, d)
    return overlay.join(base, W.SMALL3.coords, "left_semi").select(*W.SMALL3.coords)


@query
def o_new_positions(s, d):
    base, overlay = split2(s, d)
    return overlay.join(base, W.SMALL3.coords, "left_anti").select(*W.SMALL3.coords)


@query
def o_current_cube(s, d):
    return O.current_cells(*split2(s, d), W.SMALL3)


@query
def o_changed_cells(s, d):
    return W.base_and_ledger(s, d)[1].agg(F.countDistinct(F.struct(*W.SMALL3.coords)).alias("n_changed"))


@query
def o_approx_changed_cells(s, d):
    return W.base_and_ledger(s, d)[1].agg(F.approx_count_distinct(F.struct(*W.SMALL3.coords), 0.02).alias("n_changed"))


def sales_rows(s, d):
    return encode_rows(W.star(s, d), W.SALES).withColumnsRenamed({"c0": "brand", "c1": "year", "c2": "nation", "c3": "kind"})


@query
def o_cube(s, d):
    return sales_rows(s, d).cube("year", "kind").agg(F.sum("m").alias("m"), F.grouping_id().cast("long").alias("gid")).select(
        F.coalesce("year", F.lit(-1)).alias("year"), F.coalesce("kind", F.lit(-1)).alias("kind"), "m", "gid")


@query
def o_rollup(s, d):
    rows = W.lines(s, d).select(F.year("l_shipdate").alias("y"), F.month("l_shipdate").alias("mo"), F.expr(W.PRICE).cast("long").alias("m"))
    return rows.rollup("y", "mo").agg(F.sum("m").alias("m")).select(F.coalesce("y", F.lit(-1)).alias("y"), F.coalesce("mo", F.lit(-1)).alias("mo"), "m")


@query
def o_grouping_sets(s, d):
    sales_rows(s, d).createOrReplaceTempView("sales_rows")
    return s.sql("""SELECT coalesce(nation, -1) AS nation, coalesce(kind, -1) AS kind, sum(m) AS m FROM sales_rows
                    GROUP BY GROUPING SETS ((nation), (kind), ())""")


@query
def o_error_summary(s, d):
    """Cell sums per discount: extremes, where they are, and spread."""
    return small_cells(s, d).groupBy("c1").agg(
        F.min("m").alias("least"), F.max("m").alias("most"), F.min_by("c0", "m").alias("least_at"), F.max_by("c0", "m").alias("most_at"),
        F.round(F.avg("m"), 2).alias("mean"), F.percentile("m", 0.5).alias("median"))


@query
def o_error_pivot(s, d):
    return small_cells(s, d).where("c0 < 10").groupBy("c0").pivot("c1", [0, 1, 2]).agg(F.sum("m")).select("c0", F.col("0").alias("d0"), F.col("1").alias("d1"), F.col("2").alias("d2"))


@query
def o_gap_ranks(s, d):
    w = Window.partitionBy("c1").orderBy("band")
    rows = small_cells(s, d).withColumn("band", F.expr("c0 div 5"))
    return rows.select("c0", "c1", F.rank().over(w).alias("rank_"), F.dense_rank().over(w).alias("dense"), F.round(F.percent_rank().over(w), 6).alias("percent"),
                       F.ntile(4).over(Window.partitionBy("c1").orderBy("c0")).alias("quarter"))


@query
def o_lag_delta(s, d):
    w = Window.partitionBy("user_id").orderBy("event_id")
    cents = F.round(F.col("value") * 100).cast("long")
    return table(s, d, "events").select("event_id", (cents - F.lag(cents, 1, 0).over(w)).alias("delta"), F.coalesce(F.lead(cents).over(w), F.lit(-1)).alias("next"))


@query
def o_moving_sum(s, d):
    return small_cells(s, d).select("c0", "c1", F.sum("m").over(Window.partitionBy("c1").orderBy("c0").rowsBetween(-4, 0)).alias("last5"))


@query
def o_range_frame(s, d):
    w = Window.partitionBy("user_id").orderBy("day").rangeBetween(-3, 0)
    e = table(s, d, "events").select("event_id", "user_id", F.expr("datediff(cast(ts as date), date'2024-01-01')").alias("day"))
    return e.select("event_id", F.count("*").over(w).alias("last4days"))


@query
def o_top_changes(s, d):
    _, overlay = split2(s, d)
    return overlay.orderBy(F.desc(F.abs("delta")), *W.SMALL3.coords).limit(20)


@query
def o_union_runs(s, d):
    base, ledger = W.base_and_ledger(s, d)
    return O.merge_changes(union([ledger.where(f"mix % 3 = {k}").drop("mix") for k in range(3)]), W.SMALL3)


@query
def o_state_diff(s, d):
    base, overlay = split2(s, d)
    now = O.current_cells(base, overlay, W.SMALL3)
    return now.exceptAll(base).select(*W.SMALL3.coords, "m")


@query
def o_intersect_cells(s, d):
    base, overlay = split2(s, d)
    return base.select(*W.SMALL3.coords).intersect(overlay.select(*W.SMALL3.coords))


@query
def o_morton_key(s, d):
    return small_cells(s, d).select("c0", "c1", morton_key(["c0", "c1"], 6).alias("key"))


@query
def o_ship_axis(s, d):
    day = F.col("l_shipdate").cast("date")
    return (W.lines(s, d).select(F.date_format(F.trunc(day, "month"), "yyyy-MM").alias("month"), F.datediff(day, F.make_date(F.year(day), F.lit(1), F.lit(1))).alias("yday"))
            .groupBy("month").agg(F.count("*").alias("n"), F.min("yday").alias("first"), F.max("yday").alias("last")))


def parse_ranges(text, axes):
    """'2:5,4:7' as closed bounds; an empty side or axis is null."""
    parts = F.split(text, ",")
    out = []
    for j in range(axes):
        part = F.coalesce(F.get(parts, F.lit(j)), F.lit(""))
        for name, k in (("l", 1), ("h", 2)):
            out.append(F.regexp_extract(part, r"^\s*(\d*)\s*:\s*(\d*)\s*$", k).try_cast("int").alias(f"{name}{j}"))
    return out


@query
def o_parse_ranges(s, d):
    q = s.createDataFrame([(0, "2:5,4:7"), (1, ":9,3:3"), (2, "10:,"), (3, "0:49, 1 : 2")], "qid long, text string")
    return P.pc_range_sum(P.full_queries(q.select("qid", *parse_ranges(F.col("text"), 2)), W.SMALL2), P.build_prefix(small_cells(s, d), W.SMALL2), W.SMALL2)


@query
def o_map_bounds(s, d):
    """Bounds by axis name in a map."""
    q = s.createDataFrame([(0, {"quantity": [3, 9]}), (1, {"discount": [2, 4], "quantity": [0, 49]})], "qid long, bounds map<string,array<int>>")
    cols_ = [F.get(F.element_at("bounds", F.lit(a.name)), F.lit(k)).alias(f"{n}{j}") for j, a in enumerate(W.SMALL2.axes) for k, n in enumerate("lh")]
    return P.pc_range_sum(P.full_queries(q.select("qid", *cols_), W.SMALL2), P.build_prefix(small_cells(s, d), W.SMALL2), W.SMALL2)


@query
def o_json_axis(s, d):
    return table(s, d, "events").select(F.get_json_object("props", "$.k").cast("int").alias("k"), "value").groupBy("k").agg(F.count("*").alias("n"))


def _windows(rows):
    return rows.select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "n", "cents")


@query
def o_tumbling(s, d):
    return _windows(S.drain(S.windowed(S.event_stream(s, d), "1 day"), "tumbling", "complete"))


@query
def o_sliding(s, d):
    return _windows(S.drain(S.windowed(S.event_stream(s, d), "2 days", "1 day"), "sliding", "complete"))


@query
def o_session(s, d):
    e = table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return S.sessions(e).groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


@query
def o_dedup_changes(s, d):
    """Events replayed twice, counted once."""
    twice = S.event_stream(s, d).withColumn("again", F.explode(F.array(F.lit(0), F.lit(1))))
    out = S.once(twice, "60 days").select("event_id", F.round(F.col("value") * 100).cast("long").alias("cents"))
    return S.drain(out, "once", "append").agg(F.count("*").alias("n"), F.sum("cents").alias("cents"))


@query
def o_running_totals(s, d):
    return S.drain(S.running_totals(S.event_stream(s, d)), "running", "append")


@query
def o_sql_share(s, d):
    """Covered shares of a fixed box by the orders' boxes, through a SQL function."""
    s.sql("CREATE OR REPLACE TEMPORARY FUNCTION covered_share(lo INT, hi INT, l INT, h INT) RETURNS DOUBLE RETURN greatest(0, least(hi, h) - greatest(lo, l) + 1) / cast(hi - lo + 1 AS DOUBLE)")
    W.order_boxes(s, d, W.SMALL2).createOrReplaceTempView("boxes_sql")
    return s.sql("SELECT qid, round(covered_share(0, 19, l0, h0) * covered_share(0, 4, l1, h1), 6) AS share FROM boxes_sql")


@query
def o_box_union_udaf(s, d):
    """Box of a group by a grouped pandas aggregate, beside the built-in ones."""
    import pandas as pd

    def widest(v):
        return int(v.max() - v.min() + 1)

    extent = F.pandas_udf(widest, "long", F.PandasUDFType.GROUPED_AGG)
    return small_cells(s, d).groupBy("c1").agg(extent("c0").alias("extent"))


@query
def o_udtf_corners(s, d):
    """Corners of the orders' boxes by a table function, laterally joined."""
    @F.udtf(returnType="sign: int, c0: int, c1: int")
    class BoxCorners:
        def eval(self, l0: int, h0: int, l1: int, h1: int):
            for a, sa in ((h0, 1), (l0 - 1, -1)):
                for b, sb in ((h1, 1), (l1 - 1, -1)):
                    if a >= 0 and b >= 0:
                        yield sa * sb, a, b

    s.udtf.register("box_corners", BoxCorners)
    W.order_boxes(s, d, W.SMALL2).createOrReplaceTempView("boxes_sql")
    return s.sql("SELECT qid, c.sign, c.c0, c.c1 FROM boxes_sql, LATERAL box_corners(l0, h0, l1, h1) c")


@query
def o_text_cube(s, d):
    """Documents counted on language, source and length class."""
    rows = table(s, d, "documents").select("lang", "source", F.least(F.lit(9), F.length(F.col("n_chars").cast("string"))).alias("digits"), "n_chars")
    return rows.groupBy("lang", "source", "digits").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))
