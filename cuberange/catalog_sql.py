"""SQL of the catalogue's queries, for DuckDB.  Exact answers are stated as direct sums over base and changed rows;
trees and estimates from their definitions."""

from __future__ import annotations

ORACLES: dict[str, str] = {}

N3 = (50, 11, 83)
MIX = "(l_orderkey * 73856093 + l_linenumber * 19349663 + l_partkey * 83492791 + l_suppkey * 50331653 + l_quantity::BIGINT * 12582917) % 1000003"
Q, DISC = "l_quantity::INT - 1", "round(l_discount * 100)::INT"
MONTH = "((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1)::INT"
DAY = "date_diff('day', DATE '1995-01-02', l_shipdate::DATE)"


def facts(*axes: str, measure: str = "round(l_extendedprice * 100)::BIGINT") -> str:
    listed = ", ".join(f"({a})::INT AS c{j}" for j, a in enumerate(axes))
    return f"li AS (SELECT {listed}, {measure} AS m, {MIX} AS mix FROM lineitem)"


def cs(d: int, t: str = "") -> str:
    return ", ".join(f"{t}c{j}" for j in range(d))


def split(d: int) -> str:
    return f"""base AS (SELECT {cs(d)}, sum(m)::BIGINT AS m FROM li WHERE mix % 10 <> 0 GROUP BY ALL),
ledger AS (SELECT {cs(d)}, CASE WHEN mix % 30 = 0 THEN -m ELSE m END AS delta, mix FROM li WHERE mix % 10 = 0),
overlay AS (SELECT {cs(d)}, sum(delta)::BIGINT AS delta, count(*)::BIGINT AS n_upd FROM ledger GROUP BY {cs(d)})"""


def side(n: int, d: int, volume: float) -> int:
    return max(1, round(n * volume ** (1 / d)))


def boxes(sizes, volume: float = 0.1, count: int = 30) -> str:
    d, out = len(sizes), []
    for j, n in enumerate(sizes):
        s = side(n, d, volume)
        low = f"((i * 7919 + {(j + 1) * 104729} + i * {(j + 1) * 611953}) % 1000003 % {n - s + 1})::INT"
        out += [f"{low} AS l{j}", f"({low} + {s - 1})::INT AS h{j}"]
    return f"q AS (SELECT i AS qid, {', '.join(out)} FROM range({count}) t(i))"


def order_boxes(*axes: str) -> str:
    ends = ", ".join(f"min({a})::INT AS l{j}, max({a})::INT AS h{j}" for j, a in enumerate(axes))
    return f"q AS (SELECT l_orderkey AS qid, {ends} FROM lineitem GROUP BY l_orderkey)"


def within(d: int, a: str = "x.", b: str = "q.") -> str:
    return " AND ".join(f"{a}c{j} BETWEEN {b}l{j} AND {b}h{j}" for j in range(d))


def direct(d: int, source: str, value: str, where: str = "") -> str:
    return f"SELECT q.qid, coalesce(sum(x.{value}), 0)::BIGINT AS total FROM q LEFT JOIN {source} x ON {within(d)} {where} GROUP BY q.qid"


F3 = facts(Q, DISC, MONTH)
S3 = f"WITH {F3}, {split(3)}, {boxes(N3)}"
F2 = facts(Q, DISC)
S2 = f"WITH {F2}, {split(2)}, {boxes(N3[:2])}"

ORACLES["m01_cube_cells"] = f"WITH {F3} SELECT c0, c1, c2, sum(m)::BIGINT AS m FROM li GROUP BY ALL"
ORACLES["m02_dense_cells"] = f"""WITH {F2} SELECT a.i::INT AS c0, b.i::INT AS c1, coalesce(sum(m), 0)::BIGINT AS m
FROM range(50) a(i) CROSS JOIN range(11) b(i) LEFT JOIN li ON c0 = a.i AND c1 = b.i GROUP BY ALL"""


def prefix(axes, sizes) -> str:
    d = len(sizes)
    grid = " CROSS JOIN ".join(f"(SELECT i::INT AS c{j} FROM range({n}) t(i))" for j, n in enumerate(sizes))
    # Running sums one axis after the other over the dense grid.
    steps = f"WITH {facts(*axes)}, g0 AS (SELECT {cs(d, 'g.')}, coalesce(sum(li.m), 0) AS v FROM (SELECT * FROM {grid}) g LEFT JOIN li ON {' AND '.join(f'li.c{j} = g.c{j}' for j in range(d))} GROUP BY ALL)"
    for j in range(d):
        others = ", ".join(f"c{i}" for i in range(d) if i != j)
        part = f"PARTITION BY {others} " if others else ""
        steps += f", g{j + 1} AS (SELECT {cs(d)}, sum(v) OVER ({part}ORDER BY c{j}) AS v FROM g{j})"
    return steps + f" SELECT {cs(d)}, v::BIGINT AS ps FROM g{d}"


ORACLES["m03_prefix_2d"] = prefix((Q, DISC), N3[:2])
ORACLES["m03_prefix_3d"] = prefix((Q, DISC, MONTH), N3)
ORACLES["m03_prefix_4d"] = prefix((f"({Q}) // 5", DISC, "round(l_tax * 100)", "year(l_shipdate) - 1995"), (10, 11, 9, 7))
ORACLES["m03b_prefix_chunked"] = prefix((DAY,), (2499,))

CORNERS3 = """k AS (SELECT qid, CASE WHEN (b0.i + b1.i + b2.i) % 2 = 1 THEN -1 ELSE 1 END AS sign,
  (CASE b0.i WHEN 1 THEN l0 - 1 ELSE h0 END)::INT AS c0, (CASE b1.i WHEN 1 THEN l1 - 1 ELSE h1 END)::INT AS c1, (CASE b2.i WHEN 1 THEN l2 - 1 ELSE h2 END)::INT AS c2
  FROM q CROSS JOIN range(2) b0(i) CROSS JOIN range(2) b1(i) CROSS JOIN range(2) b2(i)),
corner AS (SELECT * FROM k WHERE c0 >= 0 AND c1 >= 0 AND c2 >= 0)"""
ORACLES["m04_corners"] = f"WITH {order_boxes(Q, DISC, MONTH)}, {CORNERS3} SELECT * FROM corner"
ORACLES["m03c_prefix_at"] = f"""{S3}, {CORNERS3}, p AS (SELECT DISTINCT c0, c1, c2 FROM corner)
SELECT p.c0, p.c1, p.c2, coalesce(sum(x.m), 0)::BIGINT AS ps FROM p LEFT JOIN base x ON x.c0 <= p.c0 AND x.c1 <= p.c1 AND x.c2 <= p.c2 GROUP BY ALL"""
ORACLES["c9_corner_counts"] = f"WITH {order_boxes(Q, DISC, MONTH)}, {CORNERS3} SELECT qid, count(*)::BIGINT AS corners, (count(*) - 1)::BIGINT AS additions FROM corner GROUP BY qid"
ORACLES["m05_pc_range_sum"] = ORACLES["b1_direct"] = f"{S3} {direct(3, 'base', 'm')}"
ORACLES["b3_rel_range_sum"] = ORACLES["b1_direct"]
ORACLES["m05_total"] = f"{S3} SELECT sum(m)::BIGINT AS total FROM base"
ORACLES["b1b_fact_scan"] = f"WITH {F3}, {boxes(N3)}, x30 AS (SELECT * FROM q) SELECT qid, coalesce(sum(m), 0)::BIGINT AS total FROM x30 LEFT JOIN li ON {within(3, 'li.', 'x30.')} GROUP BY qid"
ORACLES["b1b_fact_scan_pushed"] = f"WITH {F3} SELECT 0::BIGINT AS qid, sum(m)::BIGINT AS total FROM li WHERE c0 BETWEEN 10 AND 20 AND c1 BETWEEN 0 AND 10 AND c2 BETWEEN 24 AND 35"
ORACLES["b4_dyadic_range_sum"] = f"WITH {F2}, {boxes(N3[:2])} {direct(2, 'li', 'm')}"
ORACLES["m06_cell_deltas"] = f"""WITH {F3}, o AS (SELECT c0, c1, c2, sum(m) AS m FROM li GROUP BY ALL),
n AS (SELECT c0, c1, c2, sum(m * (100 + mix % 21 - 10) // 100) AS m FROM li WHERE mix % 7 = 0 GROUP BY ALL)
SELECT c0, c1, c2, (n.m - coalesce(o.m, 0))::BIGINT AS delta FROM n LEFT JOIN o USING (c0, c1, c2)"""
ORACLES["m07_overlay"] = f"{S3} SELECT * FROM overlay"

for _k in ("m08_hilbert_sums", "m11_delta_sum", "m11b_delta_sum_flat", "m15b_runs_equal", "b6_overlay_scan"):
    ORACLES[_k] = f"{S3} {direct(3, 'overlay', 'delta')}"
ORACLES["m09_rstar_sums"] = f"{S3} SELECT sum(delta)::BIGINT AS total FROM overlay"
ORACLES["m12_range_sum"] = f"""{S3}, p AS ({direct(3, 'base', 'm')}), u AS ({direct(3, 'overlay', 'delta')})
SELECT qid, p.total AS pc_part, u.total AS delta_part, p.total + u.total AS total FROM p JOIN u USING (qid)"""

CELL_MIX = "(c0::BIGINT * 73856093 + c1::BIGINT * 19349663 + c2::BIGINT * 83492791) % 1000003"
CELL_MIX2 = "(c0::BIGINT * 73856093 + c1::BIGINT * 19349663) % 1000003"
ORACLES["m09_range_sum"] = f"{S3} {direct(3, 'overlay', 'delta')}"
ORACLES["m09_update"] = f"""{S3}, z AS (SELECT c0, c1, c2, delta + CASE WHEN {CELL_MIX} % 3 = 0 THEN delta % 11 + 1 ELSE 0 END AS delta FROM overlay
UNION ALL SELECT c0, c1, c2, 7 AS delta FROM base ANTI JOIN overlay USING (c0, c1, c2) WHERE {CELL_MIX} % 5 = 0) {direct(3, 'z', 'delta')}"""


def tree(order: str = "tile", weight: str = "delta", source: str = "overlay", d: int = 3, cap: int = 9, depth: int = 4, ways=(3, 3)) -> str:
    """e (entries: c.., delta, code), nodes, and rows (entries of nodes and points with their holder's box)."""
    b1, b2 = ways
    if order == "tile":
        out = f"t0 AS (SELECT {cs(d)}, delta, 0::BIGINT AS code FROM {source})"
        for i in range(2 * depth):
            b, axis = (b1, b2)[i % 2], f"c{i % d}"
            rest = ", ".join(f"c{j}" for j in range(d) if f"c{j}" != axis)
            out += f", t{i + 1} AS (SELECT {cs(d)}, delta, code * {b} + ntile({b}) OVER (PARTITION BY code ORDER BY {axis}, {rest}) - 1 AS code FROM t{i})"
        out += f", e AS (SELECT {cs(d)}, delta, code::BIGINT AS code FROM t{2 * depth})"
    else:
        bits = 7
        key = " | ".join(f"(((c{j} >> {b}) & 1)::BIGINT << {b * d + d - 1 - j})" for b in range(bits) for j in range(d))
        out = f"e AS (SELECT {cs(d)}, delta, row_number() OVER (ORDER BY {key}) - 1 AS code FROM {source})"
    agg = ", ".join(f"min(c{j}) AS lo{j}, max(c{j}) AS hi{j}" for j in range(d))
    mom = ", ".join(f"sum(w * c{j})::BIGINT AS mom{j}" for j in range(d))
    levels = f"(VALUES {', '.join(f'({k}, {cap ** (k + 1)}::BIGINT, {cap ** k}::BIGINT)' for k in range(depth))}) v(level, p, k)"
    out += f""", nodes AS (SELECT level::INT AS level, code // p AS node_id, CASE WHEN level < {depth - 1} THEN code // p // {cap} ELSE -1 END AS parent_id, {agg},
  sum(delta)::BIGINT AS sum_delta, sum(w)::BIGINT AS wsum, {mom}, count(*)::BIGINT AS n_entry,
  CASE WHEN level = 0 THEN count(*) ELSE count(DISTINCT code // k) END::BIGINT AS n_child
  FROM (SELECT *, {weight} AS w FROM e), {levels} GROUP BY level, p, code // p)"""
    own = ", ".join(f"n.lo{j}, n.hi{j}" for j in range(d))
    pts = ", ".join(f"c{j}, c{j}" for j in range(d))
    up = ", ".join(f"u.lo{j} AS plo{j}, u.hi{j} AS phi{j}" for j in range(d))
    out += f""", ent AS (SELECT n.level + 1 AS hl, n.parent_id AS holder, n.node_id AS id, {own}, n.sum_delta, n.wsum, {', '.join(f'n.mom{j}' for j in range(d))} FROM nodes n WHERE n.level < {depth - 1}
  UNION ALL SELECT 0, code // {cap}, code, {pts}, delta, 1, {', '.join(f'c{j}' for j in range(d))} FROM e),
rows_ AS (SELECT ent.*, {up} FROM ent LEFT JOIN nodes u ON u.level = ent.hl AND u.node_id = ent.holder AND u.level < {depth - 1}),
met AS (SELECT q.qid, r.*, {' AND '.join(f'r.lo{j} >= l{j} AND r.hi{j} <= h{j}' for j in range(d))} AS whole, {plain(d)} AS ps, {stretched(d)} AS ss,
  r.plo0 IS NULL OR NOT ({' AND '.join(f'r.plo{j} >= l{j} AND r.phi{j} <= h{j}' for j in range(d))}) AS opened
  FROM rows_ r JOIN q ON {' AND '.join(f'r.hi{j} >= l{j} AND r.lo{j} <= h{j}' for j in range(d))}),
share AS (SELECT *, round(sum_delta::DOUBLE * ps)::BIGINT AS plain, round(sum_delta::DOUBLE * ss)::BIGINT AS stretched,
  round(abs(ss - ps) * abs(sum_delta::DOUBLE))::BIGINT AS gap FROM met)"""
    return out


def plain(d: int) -> str:
    return " * ".join(f"((least(r.hi{j}, h{j}) - greatest(r.lo{j}, l{j}) + 1)::DOUBLE / (r.hi{j} - r.lo{j} + 1)::DOUBLE)" for j in range(d))


def stretched_one(lo, hi, l, h, mom, w) -> str:
    size = f"({hi} - {lo} + 1)::DOUBLE"
    raw = f"({mom}::DOUBLE / nullif({w}, 0)::DOUBLE - {lo}::DOUBLE + 0.5)"
    mean = f"(CASE WHEN {raw} > 0 AND {raw} < {size} THEN {raw} ELSE {size} / 2 END)"

    def g(t):
        return f"((CASE WHEN {t} <= {mean} THEN {t} / {mean} ELSE 1 + ({t} - {mean}) / ({size} - {mean}) END) / 2)"

    return f"({g(f'(least({hi}, {h}) - {lo} + 1)::DOUBLE')} - {g(f'(greatest({lo}, {l}) - {lo})::DOUBLE')})"


def stretched(d: int) -> str:
    return " * ".join(stretched_one(f"r.lo{j}", f"r.hi{j}", f"l{j}", f"h{j}", f"r.mom{j}", "r.wsum") for j in range(d))


T3 = f"{S3}, {tree()}"
NODE_COLUMNS = "level, node_id, parent_id, lo0, lo1, lo2, hi0, hi1, hi2, sum_delta, wsum, mom0, mom1, mom2, n_entry, n_child"
ORACLES["m08_index_nodes_tile"] = f"{T3} SELECT {NODE_COLUMNS} FROM nodes"
ORACLES["m08_index_nodes_morton"] = f"{S3}, {tree('morton')} SELECT {NODE_COLUMNS} FROM nodes"
ORACLES["m08_index_entries"] = f"{T3} SELECT c0, c1, c2, delta, code, code // 9 AS node0 FROM e"
ORACLES["m10_box_relation"] = f"""{T3} SELECT qid, node_id, CASE WHEN hi0 < l0 OR lo0 > h0 OR hi1 < l1 OR lo1 > h1 OR hi2 < l2 OR lo2 > h2 THEN 'disjoint'
 WHEN lo0 >= l0 AND hi0 <= h0 AND lo1 >= l1 AND hi1 <= h1 AND lo2 >= l2 AND hi2 <= h2 THEN 'inclusive' ELSE 'intersecting' END AS relation FROM q, nodes WHERE level = 1"""
ORACLES["m13_update_known"] = f"""{T3}, k AS (SELECT e.code, e.c0, e.c1, e.c2, e.delta % 1000 + 5 AS up FROM e WHERE {CELL_MIX} % 3 = 0),
z AS (SELECT n.level, n.node_id, sum(k.up) AS a, sum(k.up * k.c0) AS a0, sum(k.up * k.c1) AS a1, sum(k.up * k.c2) AS a2 FROM nodes n
  JOIN k ON k.code // (9 ** (n.level + 1))::BIGINT = n.node_id GROUP BY ALL)
SELECT n.level, n.node_id, (sum_delta + coalesce(a, 0))::BIGINT AS sum_delta, (mom0 + coalesce(a0, 0))::BIGINT AS mom0, (mom1 + coalesce(a1, 0))::BIGINT AS mom1,
 (mom2 + coalesce(a2, 0))::BIGINT AS mom2 FROM nodes n LEFT JOIN z ON z.level = n.level AND z.node_id = n.node_id"""
def after_known(weight: str, moved: str) -> str:
    return f"""{S3}, {tree(weight=weight)}, k AS (SELECT code, c0, c1, c2, up, {moved} AS w FROM (SELECT *, delta % 1000 + 5 AS up FROM e WHERE {CELL_MIX} % 3 = 0)),
z AS (SELECT n.level, n.node_id, sum(k.up) AS a, sum(k.w) AS w, sum(k.w * k.c0) AS a0, sum(k.w * k.c1) AS a1, sum(k.w * k.c2) AS a2 FROM nodes n
  JOIN k ON k.code // (9 ** (n.level + 1))::BIGINT = n.node_id GROUP BY ALL)
SELECT n.level, n.node_id, (sum_delta + coalesce(a, 0))::BIGINT AS sum_delta, (wsum + coalesce(w, 0))::BIGINT AS wsum, (mom0 + coalesce(a0, 0))::BIGINT AS mom0,
 (mom1 + coalesce(a1, 0))::BIGINT AS mom1, (mom2 + coalesce(a2, 0))::BIGINT AS mom2 FROM nodes n LEFT JOIN z ON z.level = n.level AND z.node_id = n.node_id"""


ORACLES["m13_update_abs"] = after_known("abs(delta)", "abs(delta + up) - abs(delta)")
ORACLES["m13_update_count"] = after_known("1", "0")
NEW = f"fresh AS (SELECT c0, c1, c2, sum(m)::BIGINT AS delta FROM li WHERE mix % 10 = 1 AND mix % 4 = 1 AND (c0, c1, c2) NOT IN (SELECT (c0, c1, c2) FROM overlay) GROUP BY c0, c1, c2), both_ AS (SELECT c0, c1, c2, delta FROM overlay UNION ALL SELECT * FROM fresh)"
ORACLES["m14_update_new"] = f"{S3}, {NEW} {direct(3, 'both_', 'delta')}"
ORACLES["m15_split_counts"] = f"{S3}, {NEW} SELECT true AS all_fit, count(*)::BIGINT AS points, sum(delta)::BIGINT AS total FROM both_"


def means(weight: str) -> str:
    listed = ", ".join(f"round(mom{j}::DOUBLE / nullif(wsum, 0)::DOUBLE - lo{j} + 1, 4) AS mean{j}" for j in range(3))
    return f"{S3}, {tree(weight=weight)} SELECT level, node_id, {listed} FROM nodes"


ORACLES["m16_node_means"] = means("delta")
ORACLES["m16_means_abs"] = means("abs(delta)")
ORACLES["m16_means_count"] = means("1")


def estimate(level: int, part: int = 0, kind: str = "stretched", k: int | None = None) -> str:
    """CTE est(qid, value): entries of an estimate at level + part/1000 with what each gives."""
    give = f"CASE WHEN whole THEN sum_delta ELSE {kind} END"
    if not part and k is None:
        return f"est AS (SELECT qid, whole, {give} AS value FROM share WHERE opened AND hl >= {level} AND (whole OR hl = {level}))"
    up = level + 1
    chosen = f"rn <= {k}" if k is not None else f"rn * 1000 <= many * {1000 - part} + 999"
    return f"""held AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY gap DESC, id) AS rn, count(*) OVER (PARTITION BY qid) AS many FROM share WHERE opened AND hl = {up} AND NOT whole),
est AS (SELECT qid, whole, sum_delta AS value FROM share WHERE opened AND hl >= {up} AND whole
  UNION ALL SELECT qid, whole, {kind} FROM held WHERE NOT ({chosen})
  UNION ALL SELECT s.qid, s.whole, CASE WHEN s.whole THEN s.sum_delta ELSE s.{kind} END FROM share s JOIN held ON held.qid = s.qid AND held.id = s.holder AND s.hl = {level} WHERE {chosen})"""


TOTAL = "SELECT q.qid, coalesce(sum(value), 0)::BIGINT AS total FROM q LEFT JOIN est USING (qid) GROUP BY q.qid"
for _l in (1, 2, 3):
    ORACLES[f"m17_approx_level{_l}"] = f"{T3}, {estimate(_l, kind='plain')} {TOTAL}"
ORACLES["m18_approx_stretch"] = f"{T3}, {estimate(2)} {TOTAL}"
ORACLES["m20_approx_0_4"] = f"{T3}, {estimate(0, 400)} {TOTAL}"
ORACLES["m20_approx_1_4"] = f"{T3}, {estimate(1, 400)} {TOTAL}"
ORACLES["m20_approx_1_7"] = f"{T3}, {estimate(1, 700)} {TOTAL}"
ORACLES["m20_topk_descend"] = f"{T3}, {estimate(1, k=3)} {TOTAL}"
ORACLES["m17_own_box"] = f"{T3}, est AS (SELECT qid, CASE WHEN whole THEN sum_delta ELSE plain END AS value FROM share WHERE opened AND hl >= 2 AND (whole OR hl = 2)) {TOTAL}"
ORACLES["m17_frontier_counts"] = f"{T3}, {estimate(1)} SELECT q.qid, count(*) FILTER (whole)::BIGINT AS n_inclusive, count(*) FILTER (NOT whole)::BIGINT AS n_partial FROM q LEFT JOIN est USING (qid) GROUP BY q.qid"
ORACLES["m18_share_cases"] = f"""WITH e AS (SELECT l_orderkey AS id, ({Q})::INT AS c0, round(l_extendedprice * 100)::BIGINT * (CASE WHEN {MIX} % 2 = 0 THEN -1 ELSE 1 END) AS v FROM lineitem),
b AS (SELECT id, min(c0) AS lo, max(c0) AS hi, sum(c0 * v) AS mom, sum(v) AS w, ((id * 7919 + 104729 + id * 611953) % 1000003 % 41)::INT AS l FROM e GROUP BY id), r AS (SELECT *, l + 9 AS h FROM b)
SELECT id, round(CASE WHEN h < lo OR l > hi THEN 0 ELSE {stretched_one('lo', 'hi', 'l', 'h', 'mom', 'w')} END, 6) AS share FROM r"""
ORACLES["m19_gap_rank"] = f"{T3} SELECT qid, id, gap, row_number() OVER (PARTITION BY qid ORDER BY gap DESC, id)::INT AS gap_rank FROM share WHERE opened AND hl = 2 AND NOT whole"
ORACLES["m21_hybrid_mixed"] = f"""{T3}, {estimate(1, 700)}, a AS ({TOTAL}), x AS ({direct(3, 'overlay', 'delta')}), p AS ({direct(3, 'base', 'm')}),
u AS (SELECT qid, CASE WHEN qid % 3 = 0 THEN 'estimate' ELSE 'exact' END AS mode, CASE WHEN qid % 3 = 0 THEN a.total ELSE x.total END AS delta_part FROM a JOIN x USING (qid))
SELECT qid, delta_part, mode, p.total AS pc_part, p.total + delta_part AS total FROM u JOIN p USING (qid)"""
ORACLES["m21p_progressive"] = f"""{T3}, lv AS (SELECT i::INT AS level FROM range(4) t(i))
SELECT q.qid, coalesce(sum(CASE WHEN whole THEN sum_delta ELSE stretched END), 0)::BIGINT AS total, lv.level FROM q CROSS JOIN lv
LEFT JOIN share s ON s.qid = q.qid AND opened AND hl >= lv.level AND (whole OR hl = lv.level) GROUP BY q.qid, lv.level"""
ORACLES["m22_flush_prefix"] = f"""{S3}, now AS (SELECT c0, c1, c2, m AS v FROM base UNION ALL SELECT c0, c1, c2, delta FROM overlay),
g0 AS (SELECT a.i::INT AS c0, b.i::INT AS c1, c.i::INT AS c2, coalesce(sum(v), 0) AS v FROM range(50) a(i) CROSS JOIN range(11) b(i) CROSS JOIN range(83) c(i)
  LEFT JOIN now ON now.c0 = a.i AND now.c1 = b.i AND now.c2 = c.i GROUP BY ALL),
g1 AS (SELECT c0, c1, c2, sum(v) OVER (PARTITION BY c1, c2 ORDER BY c0) AS v FROM g0), g2 AS (SELECT c0, c1, c2, sum(v) OVER (PARTITION BY c0, c2 ORDER BY c1) AS v FROM g1)
SELECT c0, c1, c2, (sum(v) OVER (PARTITION BY c0, c1 ORDER BY c2))::BIGINT AS ps FROM g2"""
ORACLES["m22p_flush_policy"] = f"""{S3} SELECT (mix // 100000)::INT AS epoch, count(DISTINCT (c0, c1, c2))::BIGINT AS n_changed, ((mix // 100000) % 5)::INT AS age, 45650 AS n_cells,
 (mix // 100000) % 5 >= 4 OR count(DISTINCT (c0, c1, c2)) >= 5000 OR count(DISTINCT (c0, c1, c2)) >= 45650 * 0.01 AS flush FROM ledger GROUP BY mix // 100000"""
ORACLES["m23_pinned_readers"] = f"""WITH {F2}, {split(2)}, {boxes(N3[:2], 0.1, 10)}, now AS (SELECT c0, c1, m, 0 AS late FROM base UNION ALL SELECT c0, c1, delta, mix % 2 FROM ledger),
w AS (SELECT * FROM (VALUES ('pinned', 0), ('after', 1)) v(reader, upto))
SELECT q.qid, w.reader, coalesce(sum(m), 0)::BIGINT AS total FROM q CROSS JOIN w LEFT JOIN now x ON {within(2)} AND x.late <= w.upto GROUP BY q.qid, w.reader"""
ORACLES["m24_partial_ranges"] = f"""{S3}, z(qid, l0, h0, l1, h1, h2) AS (VALUES (0::BIGINT, 3, 3, 0, 10, 82), (1, 0, 49, 2, 5, 40), (2, 10, 49, 0, 10, 20), (3, 7, 7, 4, 4, 82), (4, 9, 3, 0, 10, 82))
SELECT z.qid, coalesce(sum(m), 0)::BIGINT AS total FROM z LEFT JOIN base x ON x.c0 BETWEEN l0 AND h0 AND x.c1 BETWEEN l1 AND h1 AND x.c2 BETWEEN 0 AND h2 GROUP BY z.qid"""
ORACLES["m25_range_avg"] = f"""WITH li AS (SELECT ({Q})::INT AS c0, {DISC} AS c1, {MONTH} AS c2, l_quantity::INT AS v FROM lineitem), {boxes(N3)}
SELECT q.qid, count(v)::BIGINT AS n, round(avg(v), 4) AS avg, round(sum(v * v)::DOUBLE / count(v) - (sum(v)::DOUBLE / count(v)) * (sum(v)::DOUBLE / count(v)), 4) AS variance FROM q LEFT JOIN li x ON {within(3)} GROUP BY q.qid"""

FEW = f"few AS (SELECT * FROM overlay WHERE {CELL_MIX2} % 12 = 0)"
ORACLES["b2_pc_update"] = f"""{S2}, {FEW}, now AS (SELECT c0, c1, m AS v FROM base UNION ALL SELECT c0, c1, delta FROM few)
SELECT a.i::INT AS c0, b.i::INT AS c1, coalesce(sum(v), 0)::BIGINT AS ps FROM range(50) a(i) CROSS JOIN range(11) b(i) LEFT JOIN now ON now.c0 <= a.i AND now.c1 <= b.i GROUP BY ALL"""
ORACLES["b2_pc_touched"] = f"{S2}, {FEW} SELECT c0, c1, ((50 - c0) * (11 - c1))::BIGINT AS touched FROM few"
# Counted place by place: boxes of 8 and 4, all four tables.
REL = """(SELECT count(*) FROM (SELECT a.i AS x, b.i AS y FROM range(50) a(i), range(11) b(i)) g WHERE g.x // 8 = c0 // 8 AND g.x >= c0 AND g.y // 4 = c1 // 4 AND g.y >= c1)
 + (SELECT count(*) FROM range(7) a(i), range(11) b(i) WHERE a.i > c0 // 8 AND b.i // 4 = c1 // 4 AND b.i >= c1)
 + (SELECT count(*) FROM range(50) a(i), range(3) b(i) WHERE a.i // 8 = c0 // 8 AND a.i >= c0 AND b.i > c1 // 4)
 + (SELECT count(*) FROM range(7) a(i), range(3) b(i) WHERE a.i > c0 // 8 AND b.i > c1 // 4)"""
ORACLES["b3_rel_touched"] = f"{S2}, {FEW} SELECT c0, c1, ({REL})::BIGINT AS touched FROM few"
ORACLES["b4_dyadic_touched"] = f"{S2}, {FEW} SELECT c0, c1, ((6 + 1) * (4 + 1))::BIGINT AS touched FROM few"
ORACLES["b8_stretch_ablation"] = f"""{T3}, x AS ({direct(3, 'overlay', 'delta')}),
y AS (SELECT qid, sum(CASE WHEN whole THEN sum_delta ELSE plain END)::BIGINT AS a, sum(CASE WHEN whole THEN sum_delta ELSE stretched END)::BIGINT AS b FROM share WHERE opened AND (whole AND hl >= 1 OR hl = 1) GROUP BY qid)
SELECT x.qid, x.total AS exact, coalesce(a, 0) AS plain, coalesce(b, 0) AS stretched FROM x LEFT JOIN y USING (qid)"""
ORACLES["b9_sample_estimate"] = f"{S3}, smp AS (SELECT c0, c1, c2, m * 10 AS m FROM base WHERE {CELL_MIX} % 10 = 0) {direct(3, 'smp', 'm')}"

ORACLES["c2_insert_accesses"] = f"{T3} SELECT (max(level) + 1)::BIGINT AS accesses, count(*) FILTER (level = 0)::BIGINT AS pages FROM nodes"


def errors(levels, d: int = 3, sizes=("large",)) -> str:
    """Mean percent errors by size, level and shares; levels as (whole, thousandths)."""
    parts = []
    for whole, part in levels:
        for kind in ("plain", "stretched"):
            name = f"{float(whole) + part / 1000}"
            parts.append(f"SELECT size, {name}::DOUBLE AS level, '{kind}' AS shares, qid, v FROM (WITH {estimate(whole, part, kind)} SELECT qid, sum(value) AS v FROM est GROUP BY qid) CROSS JOIN (SELECT '{sizes[0]}' AS size)")
    return " UNION ALL ".join(parts)


def error_sql(cte: str, d: int, levels, size: str = "large") -> str:
    return f"""{cte}, p AS ({direct(d, 'base', 'm')}), x AS ({direct(d, 'overlay', 'delta')}),
lv AS (SELECT * FROM (VALUES {', '.join(f"({float(w) + p / 1000}::DOUBLE, '{k}')" for w, p in levels for k in ('plain', 'stretched'))}) v(level, shares)),
est_ AS ({errors(levels, d, (size,))}),
r AS (SELECT lv.level, lv.shares, abs(coalesce(v, 0) - x.total)::DOUBLE AS off, (p.total + x.total) AS full_, x.total AS part FROM p JOIN x USING (qid) CROSS JOIN lv
  LEFT JOIN est_ ON est_.qid = p.qid AND est_.level = lv.level AND est_.shares = lv.shares)
SELECT '{size}' AS size, level, shares, round(avg(100 * off / nullif(abs(full_), 0)::DOUBLE), 4) AS err_total_pct, round(avg(100 * off / nullif(abs(part), 0)::DOUBLE), 4) AS err_delta_pct,
 count(*) FILTER (full_ = 0)::BIGINT AS n_zero FROM r GROUP BY level, shares"""


ORACLES["c3_error_by_level"] = error_sql(T3, 3, [(0, 0), (1, 0), (2, 0), (3, 0)])
AXES8 = ("l_partkey * {n} // (SELECT count(*) FROM part)", "(" + DAY + ") * {n} // 2499", "o_custkey * {n} // (SELECT count(*) FROM customer)",
         "l_orderkey * {n} // (SELECT count(*) FROM orders)", "(" + Q + ") * {n} // 50", "(" + DISC + ") * {n} // 11", "round(l_tax * 100)::INT * {n} // 9",
         "l_suppkey * {n} // (SELECT count(*) FROM supplier)")
ORACLES["c4_table1"] = f"""WITH u AS (SELECT count(DISTINCT ({', '.join(a.format(n=100) for a in AXES8[:4])}))::DOUBLE AS n_u FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE {MIX} % 10 = 0)
SELECT method, formula, 100 AS n, 4 AS d, n_u, coalesce(steps, round(greatest(1, log10(n_u)), 4)) AS steps FROM u CROSS JOIN
 (VALUES ('prefix cube', 'n^d', 100000000.0::DOUBLE), ('relative prefix', 'n^(d/2)', 10000.0), ('log-cost dynamic', '(log n)^d', round((2 * 3.3) ** 4, 4)), ('delta index', 'log n_u', NULL)) v(method, formula, steps)"""
ORACLES["c5_table2"] = f"""WITH e AS (SELECT n::INT AS n, d::INT AS d, ({', '.join(f"CASE WHEN d > {j} THEN {a.replace('{n}', 'n')} END" for j, a in enumerate(AXES8))}) AS cell, {MIX} AS mix
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey CROSS JOIN (VALUES (10), (100)) a(n) CROSS JOIN (VALUES (2), (4), (8)) b(d)),
u AS (SELECT n, d, count(DISTINCT cell) FILTER (mix % 1000 = 0) AS u0, count(DISTINCT cell) FILTER (mix % 100 = 0) AS u1, count(DISTINCT cell) FILTER (mix % 10 = 0) AS u2 FROM e GROUP BY n, d)
SELECT n, d, pow(n, d)::DOUBLE AS prefix_cube, pow(n, d / 2)::DOUBLE AS relative_prefix, round(pow(log10(n) * 3.3, d)) AS log_cost,
 {', '.join(f"CASE WHEN u{i} >= 1 THEN greatest(1, round(log10(u{i}))) END::DOUBLE AS index_{name}" for i, name in enumerate(('0_1', '1', '10')))} FROM u"""
ORACLES["c6_touched_cells"] = f"""{S2}, {FEW}, t AS (SELECT 'prefix cube' AS method, (50 - c0) * (11 - c1) AS v FROM few UNION ALL SELECT 'relative prefix', {REL} FROM few
 UNION ALL SELECT 'log-cost dynamic', 35 FROM few UNION ALL SELECT 'delta index', 4 FROM few) SELECT method, sum(v)::BIGINT AS total, max(v)::BIGINT AS largest FROM t GROUP BY method"""
ORACLES["c7_visited"] = f"""{T3}, far AS (SELECT q.qid, count(*) AS n FROM q JOIN rows_ r ON NOT ({' AND '.join(f'r.hi{j} >= l{j} AND r.lo{j} <= h{j}' for j in range(3))})
  AND (plo0 IS NULL OR ({' AND '.join(f'phi{j} >= l{j} AND plo{j} <= h{j}' for j in range(3))} AND NOT ({' AND '.join(f'plo{j} >= l{j} AND phi{j} <= h{j}' for j in range(3))}))) GROUP BY q.qid)
SELECT q.qid, coalesce(any_value(far.n), 0)::BIGINT AS pruned, count(s.id) FILTER (whole)::BIGINT AS absorbed, (count(s.id) FILTER (NOT whole) + 1)::BIGINT AS opened
FROM q LEFT JOIN far ON far.qid = q.qid LEFT JOIN share s ON s.qid = q.qid AND s.opened GROUP BY q.qid"""
ORACLES["c8_index_stats"] = f"{T3} SELECT level, count(*)::BIGINT AS n_nodes, max(n_child) AS max_child, round(avg(n_child), 4) AS avg_child, sum(n_entry)::BIGINT AS n_points FROM nodes GROUP BY level"
ORACLES["c10_density"] = f"{S3} SELECT count(*)::BIGINT AS n_changed, 45650::BIGINT AS n_cells, round(count(*) / 45650, 6) AS ratio FROM overlay"
ORACLES["c11_box_quality"] = f"""{T3}, v AS (SELECT level, sum((hi0 - lo0 + 1)::BIGINT * (hi1 - lo1 + 1) * (hi2 - lo2 + 1))::BIGINT AS volume, sum(hi0 - lo0 + 1 + hi1 - lo1 + 1 + hi2 - lo2 + 1)::BIGINT AS perimeter FROM nodes GROUP BY level),
o AS (SELECT a.level, sum(greatest(0, least(a.hi0, b.hi0) - greatest(a.lo0, b.lo0) + 1)::BIGINT * greatest(0, least(a.hi1, b.hi1) - greatest(a.lo1, b.lo1) + 1) * greatest(0, least(a.hi2, b.hi2) - greatest(a.lo2, b.lo2) + 1)) AS overlap
  FROM nodes a JOIN nodes b ON a.level = b.level AND a.node_id < b.node_id GROUP BY a.level)
SELECT v.level, volume, perimeter, coalesce(overlap, 0)::BIGINT AS overlap FROM v LEFT JOIN o USING (level)"""
ORACLES["c12_tradeoff"] = f"""WITH err AS ({ORACLES['c3_error_by_level']}), op AS ({T3}, lv AS (SELECT i AS level FROM range(4) t(i)), c AS (SELECT q.qid, lv.level, count(s.id) + 1 AS n FROM q CROSS JOIN lv
  LEFT JOIN share s ON s.qid = q.qid AND s.opened AND NOT s.whole AND s.hl >= lv.level + 1 GROUP BY ALL) SELECT level::DOUBLE AS level, round(avg(n), 4) AS opened FROM c GROUP BY level)
SELECT opened, level, err_total_pct FROM op JOIN err USING (level) WHERE shares = 'stretched'"""
