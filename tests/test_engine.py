"""Worked examples, brute force and invariants of the range-sum engine."""

import itertools
import random

import duckdb
import pytest
from pyspark.sql import functions as F

from cuberange.catalog_more import WORKED_SPEC, worked
from cuberange.catalog_sql import stretched_one
from cuberange.functions.geometry import hilbert_index, stretched_axis_share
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
from cuberange.sources.tables import label_axis
from cuberange.spec import Axis, CubeSpec, encode_cells, rejected_rows


def spec_of(sizes):
    return CubeSpec(tuple(Axis(f"a{j}", n, f"c{j}") for j, n in enumerate(sizes)), "m")


def rows_of(spark, spec, points, value):
    return spark.createDataFrame([(*p, v) for p, v in points.items()], ", ".join(f"{c} int" for c in spec.coords) + f", {value} long")


def queries_of(spark, spec, boxes):
    fields = ", ".join(f"l{j} int, h{j} int" for j in range(spec.d))
    return spark.createDataFrame([(i, *itertools.chain(*b)) for i, b in enumerate(boxes)], f"qid long, {fields}")


def brute(points, box):
    return sum(v for p, v in points.items() if all(l <= c <= h for c, (l, h) in zip(p, box)))


def totals(df, column="total"):
    return {r.qid: r[column] for r in df.collect()}


def random_cube(seed, sizes, cells, changes):
    rng = random.Random(seed)
    def some(n, low, high):
        return {tuple(rng.randrange(s) for s in sizes): rng.randint(low, high) for _ in range(n)}
    boxes = []
    for _ in range(12):
        box = []
        for n in sizes:
            a, b = sorted((rng.randrange(n), rng.randrange(n)))
            box.append((a, b))
        boxes.append(tuple(box))
    boxes += [tuple((0, n - 1) for n in sizes), tuple((0, 0) for n in sizes), tuple((n - 1, n - 1) for n in sizes), ((1, 0),) + tuple((0, n - 1) for n in sizes[1:])]
    return some(cells, 0, 50), some(changes, -20, 40), boxes


def worked_index(spark, scale=1):
    """The worked tree: two root entries, three and two data nodes."""
    pages = [[(2, 1, -2), (2, 3, 1), (3, 2, 5)], [(0, 0, 3), (1, 1, 4)], [(5, 0, -1), (5, 2, 2)], [(0, 6, 7), (2, 5, 6)], [(3, 6, 3), (4, 7, -3), (5, 6, 2)]]
    rows = [(a, b, v * scale, page * 3 + i) for page, points in enumerate(pages) for i, (a, b, v) in enumerate(points)]
    entries = spark.createDataFrame(rows, "c0 int, c1 int, delta long, code long").withColumn("node0", F.expr("code div 3"))
    return X.DeltaIndex(WORKED_SPEC, 3, 3, entries, X.build_nodes(entries, WORKED_SPEC, 3, 3))


def test_worked_example(spark):
    cells, changes = worked(spark)
    prefix = P.build_prefix(cells, WORKED_SPEC)
    assert prefix.where("c0 = 5 and c1 = 7").first().ps == 204 and P.grand_total(prefix, WORKED_SPEC).first().total == 204
    q = queries_of(spark, WORKED_SPEC, [((1, 4), (2, 6)), ((2, 5), (4, 7))])
    assert totals(P.pc_range_sum(q, prefix, WORKED_SPEC)) == {0: 92, 1: 77}
    index = worked_index(spark)
    both = K.add(q, P.pc_range_sum(q, prefix, WORKED_SPEC), K.delta_sum(q, index)).where("qid = 1").first()
    assert (both.pc_part, both.delta_part, both.total) == (77, 8, 85)
    now = O.current_cells(cells, changes, WORKED_SPEC)
    assert totals(B.direct_range_sum(q, now, WORKED_SPEC))[1] == 85
    nodes = {(r.level, r.node_id): r for r in index.nodes.collect()}
    assert nodes[1, 0].sum_delta == 12 and nodes[1, 1].sum_delta == 15 and nodes[0, 0].sum_delta == 4
    step = spark.createDataFrame([(2, 3, 2)], "c0 int, c1 int, delta long")
    moved = {(r.level, r.node_id): r.sum_delta for r in U.apply_known(index, U.split_known_new(index, step)[0]).nodes.collect()}
    assert (moved[0, 0], moved[1, 0], moved[2, 0]) == (6, 14, 29)


@pytest.mark.parametrize("weighting", ["signed", "abs", "count"])
def test_updates_keep_every_weighting(spark, weighting):
    """An index that is changed equals one that is built from the changed entries."""
    first = worked_index(spark)
    index = X.DeltaIndex(WORKED_SPEC, 3, 3, first.entries, X.build_nodes(first.entries, WORKED_SPEC, 3, 3, weighting), weighting)
    changes = spark.createDataFrame([(2, 3, -5), (0, 0, 4), (1, 3, 9), (5, 5, -2)], "c0 int, c1 int, delta long")
    known, new = U.split_known_new(index, changes)
    grown = U.apply_new(U.apply_known(index, known), new)
    plain = X.build_nodes(grown.entries, WORKED_SPEC, 3, 3, weighting)
    sums = [c for c in plain.columns]
    assert sorted(map(tuple, grown.nodes.select(sums).collect())) == sorted(map(tuple, plain.collect()))
    assert grown.weighting == U.split_overflow(grown).weighting == weighting
    empty = X.DeltaIndex(WORKED_SPEC, 3, 3, first.entries.limit(0), index.nodes.limit(0), weighting)
    started = U.apply_new(empty, changes)
    assert started.nodes.where("level = 2").first().sum_delta == 6 and started.nodes.where("level = 2").first().parent_id == -1


def test_worked_estimates(spark):
    scale = 1_000_000
    index = worked_index(spark, scale)
    q = queries_of(spark, WORKED_SPEC, [((2, 5), (4, 7))])
    def at(level, stretch):
        return totals(K.approx_sum(q, index, level, stretch))[0] / scale
    assert at(0, False) == at(0, True) == 8
    assert at(1, False) == pytest.approx(19 / 3, abs=1e-5) and at(1, True) == pytest.approx(2 + 169 / 41, abs=1e-5)
    assert at(2, False) == pytest.approx(10, abs=1e-5) and at(2, True) == pytest.approx(900 / 127, abs=1e-5)
    assert at(7, True) == at(2, True)
    with pytest.raises(ValueError):
        K.approx_sum(q, index, -1)
    many = {r.level: (r.plain, r.stretched) for r in K.estimates_at(q, index, (0, 0.4, 1, 1.4, 2)).collect()}
    for level in (0, 0.4, 1, 1.4, 2):
        assert many[level] == tuple(totals(K.approx_sum(q, index, level, s))[0] for s in (False, True))


@pytest.mark.parametrize("sizes", [(40,), (9, 7), (6, 5, 8), (4, 3, 5, 4)])
def test_all_methods_equal_brute_force(spark, sizes):
    base, changes, boxes = random_cube(len(sizes), sizes, 120, 60)
    spec = spec_of(sizes)
    cells, ledger = rows_of(spark, spec, base, "m"), rows_of(spark, spec, changes, "delta")
    q = queries_of(spark, spec, boxes)
    want_base = {i: brute(base, b) for i, b in enumerate(boxes)}
    want = {i: brute(changes, b) for i, b in enumerate(boxes)}
    prefix = P.build_prefix(cells, spec).cache()
    chunked = P.build_prefix_chunked(cells, spec, chunk=3)
    assert prefix.exceptAll(chunked).count() == 0
    for got in (P.pc_range_sum(q, prefix, spec), P.sparse_range_sum(q, cells, spec), B.direct_range_sum(q, cells, spec),
                B.rel_range_sum(q, B.rel_build(cells, spec), spec), B.dyad_range_sum(q, B.dyad_build(cells, spec), spec)):
        assert totals(got) == want_base
    overlay = O.merge_changes(ledger, spec).cache()
    for order in ("tile", "morton", "hilbert"):
        index = X.pack_index(overlay, spec, cap=4, order=order)
        assert totals(K.delta_sum(q, index)) == want and totals(K.delta_sum_flat(q, index)) == want
        whole = {i for i, b in enumerate(boxes) if all((l, h) == (0, n - 1) for (l, h), n in zip(b, sizes))}
        for level in (0, 0.4, 1, 1.7, 2):
            got = totals(K.approx_sum(q, index, level))
            assert all(got[i] == want[i] for i in whole) and (level or got == want)
    assert totals(O.overlay_scan(q, overlay, spec)) == want
    flushed = FL.flush_prefix(prefix, overlay, spec)
    assert totals(P.pc_range_sum(q, flushed, spec)) == {i: want[i] + want_base[i] for i in want}
    if len(sizes) > 1:
        assert flushed.exceptAll(B.pc_apply(prefix, overlay, spec)).count() == 0


def test_tree_invariants(spark):
    sizes = (16, 16, 16)
    _, changes, boxes = random_cube(3, sizes, 1, 400)
    spec = spec_of(sizes)
    index = X.pack_index(O.merge_changes(rows_of(spark, spec, changes, "delta"), spec), spec, cap=6)
    nodes = {(r.level, r.node_id): r for r in index.nodes.collect()}
    entries = index.entries.collect()
    assert len(entries) == len(changes) == len({e.code for e in entries})
    root = nodes[index.root_level, 0]
    assert root.sum_delta == sum(changes.values()) and root.n_entry == len(changes)
    assert all(n.n_child <= 6 for n in nodes.values())
    for (level, _), n in nodes.items():
        if level < index.root_level:
            up = nodes[level + 1, n.parent_id]
            assert all(up[f"lo{j}"] <= n[f"lo{j}"] and n[f"hi{j}"] <= up[f"hi{j}"] for j in range(3))
    for (level, node), up in nodes.items():
        kids = [n for (k, _), n in nodes.items() if k == level - 1 and n.parent_id == node]
        if kids:
            assert up.sum_delta == sum(k.sum_delta for k in kids) and up.mom1 == sum(k.mom1 for k in kids) and up.n_child == len(kids)
    q = queries_of(spark, spec, boxes)
    opened = [totals(K.opened_nodes(q, index, level), "opened") for level in range(index.root_level + 1)]
    assert all(a[i] >= b[i] for a, b in itertools.pairwise(opened) for i in a)


def test_updates_overflow_and_runs(spark):
    sizes = (12, 12)
    _, changes, boxes = random_cube(5, sizes, 1, 60)
    more = random_cube(6, sizes, 1, 90)[1]
    spec = spec_of(sizes)
    index = X.pack_index(O.merge_changes(rows_of(spark, spec, changes, "delta"), spec), spec, cap=4)
    known, new = U.split_known_new(index, rows_of(spark, spec, more, "delta"))
    grown = U.split_overflow(U.apply_new(U.apply_known(index, known), new))
    both = dict(changes)
    for p, v in more.items():
        both[p] = both.get(p, 0) + v
    q = queries_of(spark, spec, boxes)
    want = {i: brute(both, b) for i, b in enumerate(boxes)}
    assert totals(K.delta_sum(q, grown)) == want
    assert grown.nodes.where("level = 0").agg(F.max("n_entry")).first()[0] <= 4
    runs = U.Runs(spec, cap=4, tier=2)
    parts = [dict(list(both.items())[k::5]) for k in range(5)]
    for p in parts:
        runs.add(rows_of(spark, spec, p, "delta"))
    assert totals(runs.delta_sum(q)) == want and len(runs.runs) <= 3


def test_empty_and_single(spark):
    spec = spec_of((5, 5))
    none = rows_of(spark, spec, {}, "delta")
    q = queries_of(spark, spec, [((0, 4), (0, 4)), ((2, 2), (2, 2))])
    empty = X.pack_index(O.merge_changes(none, spec), spec)
    assert totals(K.delta_sum(q, empty)) == totals(K.approx_sum(q, empty, 1)) == {0: 0, 1: 0}
    one = X.pack_index(O.merge_changes(rows_of(spark, spec, {(2, 2): 7}, "delta"), spec), spec)
    assert one.depth == 1 and totals(K.delta_sum(q, one)) == {0: 7, 1: 7}
    twice = rows_of(spark, spec, {(1, 1): 3}, "delta").unionByName(rows_of(spark, spec, {(1, 1): -3}, "delta"))
    assert O.merge_changes(twice, spec).count() == 1 and O.merge_changes(twice, spec, drop_zero=True).count() == 0


def test_grown_trees(spark):
    rng = random.Random(9)
    points = {(rng.randrange(32), rng.randrange(32)): rng.randint(-5, 9) for _ in range(300)}
    for reinsert in (0.0, 0.3):
        tree = R.RStarTree(6, reinsert=reinsert)
        for p, v in points.items():
            tree.insert(R.Point(p, v))
        listed = tree.nodes()
        held = [k for n, _ in listed for k in n.kids if isinstance(k, R.Point)]
        assert sorted((tuple(k.lo), k.total) for k in held) == sorted(points.items())
        for n, parent in listed:
            assert len(n.kids) <= 6 and n.total == sum(k.total for k in n.kids)
            assert parent is None or all(parent.lo[j] <= n.lo[j] and n.hi[j] <= parent.hi[j] for j in range(2))
    a, b = R.split_node([R.Point((0, i), 1) for i in range(4)] + [R.Point((30, i), 1) for i in range(4)])
    assert {k.lo[0] for k in a} == {0} and {k.lo[0] for k in b} == {30}
    spec = spec_of((32, 32))
    nodes = R.rstar_build(O.merge_changes(rows_of(spark, spec, points, "delta"), spec), spec, cap=6, parts=3)
    assert nodes.where("parent_id = -1").agg(F.sum("sum_delta")).first()[0] == sum(points.values())


def test_hilbert_curve_visits_neighbours():
    order = sorted(itertools.product(range(8), repeat=2), key=lambda p: hilbert_index(list(p), 3))
    assert all(abs(a - c) + abs(b - d) == 1 for (a, b), (c, d) in itertools.pairwise(order))


#: Axis length, first and last covered cell from the box's border, moment and weight: cut above, cut below, cut on both
#: sides, untouched, one cell, even spread, mean outside, no weight.
SHARE_CASES = [(0, 6, 0, 0, 3, 20, 4), (1, 6, 0, 2, 9, 8, 4), (2, 9, 0, 3, 6, 30, 7), (3, 4, 2, 0, 9, 12, 3), (4, 5, 5, 5, 5, 10, 2),
               (5, 9, 0, 2, 4, 45, 10), (6, 9, 0, 0, 4, 100, 2), (7, 9, 0, 0, 4, 5, 0)]


def test_stretched_shares(spark):
    rows = spark.createDataFrame(SHARE_CASES, "id int, hi int, lo int, l int, h int, mom long, w long")
    got = rows.select("id", stretched_axis_share(*[F.col(c) for c in ("lo", "hi", "l", "h", "mom", "w")]).alias("share")).collect()
    want = duckdb.connect().execute(f"SELECT id, {stretched_one('lo', 'hi', 'l', 'h', 'mom', 'w')} FROM (VALUES {', '.join(map(str, SHARE_CASES))}) v(id, hi, lo, l, h, mom, w)").fetchall()
    assert {r.id: round(r.share, 6) for r in got} == {k: round(v, 6) for k, v in want}


def test_cost_table(spark):
    got = {(r.n, r.d): tuple(r)[2:] for r in C.cost_table(spark).collect()}
    want = {(10, 2): (1e2, 1e1, 11, None, 1, 1), (10, 4): (1e4, 1e2, 118, 1, 2, 3), (10, 8): (1e8, 1e4, 14064, 5, 6, 7),
            (100, 2): (1e4, 1e2, 43, 1, 2, 3), (100, 4): (1e8, 1e4, 1897, 5, 6, 7), (100, 8): (1e16, 1e8, 3600406, 13, 14, 15)}
    for key, row in want.items():
        assert all(a == b or abs(a - b) <= 1 for a, b in zip(got[key], row)), (key, got[key])
    assert C.update_cost("log-cost dynamic", 100, 4, 0, dynamic_base=10) == 16
    assert [X.cap_for_depth(n, 5) for n in (10_000, 50_000)] == [8, 9] and X.depth_for(50_000, 9) == 5


def test_update_steps_equal_the_model(spark):
    rows = spark.createDataFrame([(n, d, u) for n in (10, 100) for d in (2, 4, 8) for u in (0.0, 1.0, 7.0, 4e6)], "n int, d int, u double")
    for base in (2.0, 10.0):
        steps = C.update_steps(F.col("n"), F.col("d"), F.col("u"), base)
        for r in rows.select("n", "d", "u", *[c.alias(m) for m, c in steps.items()]).collect():
            assert all(r[m] == C.update_cost(m, r.n, r.d, r.u, base) or abs(r[m] / C.update_cost(m, r.n, r.d, r.u, base) - 1) < 1e-9 for m in steps)
    cells = spark.createDataFrame([(1, 2), (1, 2), (3, 4)], "c0 int, c1 int")
    assert {r.method: (r.n_u, round(r.steps, 4)) for r in C.measured_costs(cells, 100, 2).collect()}["delta index"] == (2, 1)


def test_touched_cells_equal_a_count(spark):
    spec = spec_of((16, 16))
    changes = rows_of(spark, spec, {(0, 0): 1, (5, 9): 1, (15, 15): 1}, "delta")
    def of(f):
        return {(r.c0, r.c1): r.touched for r in f(changes, spec).collect()}
    assert of(B.pc_touched) == {(0, 0): 256, (5, 9): 77, (15, 15): 1}
    rel = of(B.rel_touched)
    assert rel[0, 0] == 49 and rel[15, 15] == 1
    assert set(of(B.dyad_touched).values()) == {25}


def test_rejected_rows_and_nulls(spark):
    df = spark.createDataFrame([(1, 5), (9, 5), (None, 5), (2, None)], "x int, v int")
    spec = CubeSpec((Axis("x", 4, "x"),), "v")
    assert sorted(map(tuple, encode_cells(df, spec).collect())) == [(1, 5), (2, 0)] and rejected_rows(df, spec).count() == 2
    with pytest.raises(ValueError):
        spec_of((2,) * 9)


def test_accuracy_follows_level_and_density(spark):
    """Error grows with the level, falls with more changed cells, and is larger for skewed data."""
    def mean_error(changed, zipf=False):
        spec, _, overlay = W.bucket_cube(spark, "/root/testdata/sf0.01", 2, 64, changed, zipf)
        index = X.pack_index(overlay.cache(), spec, 9, 3)
        q = W.boxes(spark, spec.sizes, 0.1)
        exact = O.overlay_scan(q, overlay, spec).withColumnRenamed("total", "exact")
        rows = K.estimates_at(q, index, (0, 1, 2)).join(exact, "qid").groupBy("level").agg(F.avg(F.abs(F.col("plain") - F.col("exact")) / F.col("exact"))).collect()
        return {r[0]: r[1] for r in rows}
    few, many, skewed = mean_error(600), mean_error(3000), mean_error(3000, True)
    assert few[0] == many[0] == 0 and few[1] < few[2] and many[1] < many[2]
    assert many[1] < few[1] and skewed[2] > many[2]


@pytest.mark.parametrize("weighting", ["signed", "count"])
def test_grown_tree_is_an_index(spark, weighting):
    """Exact sums and updates of an insertion-grown tree against brute force, its nodes against their entries."""
    sizes = (19, 8, 13)
    spec = spec_of(sizes)
    _, changes, boxes = random_cube(5, sizes, 5, 150)
    q = queries_of(spark, spec, boxes)
    index = R.rstar_index(rows_of(spark, spec, changes, "delta"), spec, cap=4, parts=3, weighting=weighting)
    want = {i: brute(changes, b) for i, b in enumerate(boxes)}
    assert totals(K.delta_sum(q, index)) == totals(K.approx_sum(q, index, 0)) == want
    rows = index.nodes.collect()
    roots = [r for r in rows if r.parent_id == -1]
    assert len(roots) == 1 and roots[0].level == index.root_level and roots[0].node_id == 0 and roots[0].n_entry == len(changes)
    assert roots[0].wsum == (sum(changes.values()) if weighting == "signed" else len(changes))
    assert roots[0].mom0 == sum(p[0] * (v if weighting == "signed" else 1) for p, v in changes.items())
    assert all(r.n_child <= 4 for r in rows) and all((r.level + 1, r.parent_id) in {(x.level, x.node_id) for x in rows} for r in rows if r.parent_id != -1)
    known = {p: 3 - i % 7 for i, p in enumerate(sorted(changes)) if i % 2}
    moved = R.rstar_add(index, rows_of(spark, spec, known, "delta"))
    now = {p: v + known.get(p, 0) for p, v in changes.items()}
    assert totals(K.delta_sum(q, moved)) == {i: brute(now, b) for i, b in enumerate(boxes)}
    root = moved.nodes.where("parent_id = -1").first()
    assert root.wsum == (sum(now.values()) if weighting == "signed" else len(now))
    fresh = {p: 5 for p in itertools.product((0, 18), (0, 7), (1, 6)) if p not in changes}
    more = R.rstar_add(index, rows_of(spark, spec, {**known, **fresh}, "delta"))
    assert totals(K.delta_sum(q, more)) == {i: brute({**now, **fresh}, b) for i, b in enumerate(boxes)}


def test_counted_accesses(spark):
    """Every insert opens one root path: one node while its part fits a page, never more than the final height."""
    spec = spec_of((30, 30))
    points = {(a, b): 1 for a in range(0, 30, 2) for b in range(0, 30, 3)}
    rows = rows_of(spark, spec, points, "delta")
    got = R.counted_accesses(rows, spec, cap=5, parts=1).collect()
    assert sorted(r.place for r in got) == list(range(150)) and {r.points for r in got} == {150}
    by_place = [r.accesses for r in sorted(got, key=lambda r: r.place)]
    assert by_place[0] == 1 and by_place[1:6] == [2] * 4 + [2] and by_place == sorted(by_place)
    assert by_place[-1] <= R.rstar_index(rows, spec, cap=5, parts=1).depth + 1


def test_answer_takes_mode_and_level_of_each_query(spark):
    index = worked_index(spark)
    boxes = [((1, 4), (2, 6)), ((2, 5), (4, 7)), ((0, 5), (0, 7)), ((0, 3), (1, 6)), ((1, 0), (0, 7))]
    q = queries_of(spark, WORKED_SPEC, boxes)
    modes = [("exact", None), ("estimate", 0.0), ("estimate", 1.0), ("estimate", 0.4), ("estimate", 1.5)]
    asked = q.join(spark.createDataFrame([(i, m, x) for i, (m, x) in enumerate(modes)], "qid long, mode string, level double"), "qid")
    got = totals(K.answer(asked, index))
    exact = totals(K.delta_sum(q, index))
    assert got[0] == exact[0] and got[1] == exact[1] and got[4] == 0
    for i in (2, 3):
        assert got[i] == totals(K.approx_sum(q, index, modes[i][1]))[i]


def test_corner_prefixes_by_blocks(spark, monkeypatch):
    sizes = (23, 9, 14)
    spec = spec_of(sizes)
    cells, _, boxes = random_cube(8, sizes, 300, 1)
    for most in (1, 30, 1 << 15):
        monkeypatch.setattr(P.block_sides, "__defaults__", (most,))
        assert totals(P.sparse_range_sum(queries_of(spark, spec, boxes), rows_of(spark, spec, cells, "m"), spec)) == {i: brute(cells, b) for i, b in enumerate(boxes)}


def test_label_ordinals(spark):
    labels = [f"Brand#{i}" for i in range(300)] + ["", "é", "z", "Z", "日本"]
    df = spark.createDataFrame([(x,) for x in labels * 2] + [(None,)], "name string")
    got = {r.label: r.ordinal for r in label_axis(df, "name").collect()}
    assert got == {x: i for i, x in enumerate(sorted(labels))}
    assert label_axis(df.limit(0), "name").count() == 0
