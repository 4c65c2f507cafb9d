"""SQL of the workloads and surrounding operators."""

from __future__ import annotations

from cuberange.catalog_sql import DAY, DISC, F2, N3, Q, S3, boxes, cs, direct, error_sql, order_boxes, tree, within

ORACLES: dict[str, str] = {}

_GRID = ((4, 5, 2, 8, 3, 7, 5, 6), (2, 1, 5, 3, 7, 2, 4, 2), (5, 3, 9, 3, 4, 7, 1, 3), (3, 5, 6, 1, 8, 5, 1, 6), (3, 2, 1, 4, 7, 8, 6, 4), (6, 2, 2, 6, 1, 9, 5, 2))
_CHANGED = ((0, 0, 3), (0, 6, 7), (1, 1, 4), (2, 1, -2), (2, 3, 1), (2, 5, 6), (3, 2, 5), (3, 6, 3), (4, 7, -3), (5, 0, -1), (5, 2, 2), (5, 6, 2))
ORACLES["w0_worked_example"] = f"""WITH base(c0, c1, m) AS (VALUES {', '.join(f'({i}, {j}, {v})' for i, r in enumerate(_GRID) for j, v in enumerate(r))}),
overlay(c0, c1, delta) AS (VALUES {', '.join(map(str, _CHANGED))}), q(qid, l0, h0, l1, h1) AS (VALUES (0::BIGINT, 1, 4, 2, 6), (1, 2, 5, 4, 7), (2, 0, 5, 0, 7)),
p AS ({direct(2, 'base', 'm')}), u AS ({direct(2, 'overlay', 'delta')}) SELECT qid, p.total AS pc_part, u.total AS delta_part, p.total + u.total AS total FROM p JOIN u USING (qid)"""

# Ordinals are over the whole part table, so they are taken from it.
STAR = """b AS (SELECT p_brand, row_number() OVER (ORDER BY p_brand) - 1 AS i FROM (SELECT DISTINCT p_brand FROM part)), t AS (SELECT p_type, row_number() OVER (ORDER BY p_type) - 1 AS i FROM (SELECT DISTINCT p_type FROM part)),
st AS (SELECT b.i::INT AS c0, (year(l_shipdate) - 1995)::INT AS c1, c_nationkey::INT AS c2, t.i::INT AS c3, round(l_extendedprice * 100)::BIGINT AS m, part.p_brand
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN b ON b.p_brand = part.p_brand JOIN t ON t.p_type = part.p_type)"""
ORACLES["w1_sales_cube"] = f"WITH {STAR} SELECT c0, c1, c2, c3, sum(m)::BIGINT AS m FROM st GROUP BY ALL"
ORACLES["w1_sales_query"] = f"""WITH {STAR}, z(qid, a, b_, n, k) AS (VALUES (0::BIGINT, 1, 5, 7, 2), (1, 0, 3, 12, 4))
SELECT qid, coalesce(sum(m), 0)::BIGINT AS total FROM z LEFT JOIN st ON c1 BETWEEN a AND b_ AND c2 = n AND c3 = k GROUP BY qid"""
ORACLES["w2_sql_range"] = f"WITH {F2} SELECT sum(m)::BIGINT AS total FROM li WHERE c0 BETWEEN 9 AND 29 AND c1 BETWEEN 2 AND 6"

PAPER_N = {2: 1024, 3: 512, 4: 128, 5: 64}
VOLUMES = {"large": 0.1, "medium": 0.05, "small": 0.01}


def bucketed(d: int, n: int, changed: int, zipf: bool = False) -> str:
    """li (c.., m, mix), base and overlay of an experiment."""
    exprs = [f"l_partkey * {n} // (SELECT count(*) FROM part)", f"({DAY}) * {n} // 2499", f"o_custkey * {n} // (SELECT count(*) FROM customer)",
             f"l_orderkey * {n} // (SELECT count(*) FROM orders)", f"({Q}) * {n} // 50"][:d]
    listed = ", ".join(f"({e})::INT AS c{j}" for j, e in enumerate(exprs))
    mix = "(l_orderkey * 73856093 + l_linenumber * 19349663 + l_partkey * 83492791 + l_suppkey * 50331653 + l_quantity::BIGINT * 12582917) % 1000003"
    out = f"li AS (SELECT {listed}, round(l_extendedprice * 100)::BIGINT AS m, {mix} AS mix FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"
    if zipf:
        # Ranks whose cumulative weight ends at or before the middle of the even coordinate.
        out = out.replace("li AS", "even AS", 1)
        out += f""", zw AS (SELECT i, 1 / pow(i + 1, 0.9) AS w FROM range({n}) t(i)), zt AS (SELECT i, round(sum(w) OVER (ORDER BY i) / (SELECT sum(w) FROM zw) * 1000000) AS t FROM zw),
zm AS (SELECT c.i AS c, least({n - 1}, (SELECT count(*) FROM zt WHERE t <= (2 * c.i + 1) * 1000000 / {2 * n}))::INT AS z FROM range({n}) c(i)),
li AS (SELECT {', '.join(f'z{j}.z AS c{j}' for j in range(d))}, m, mix FROM even {' '.join(f'JOIN zm z{j} ON z{j}.c = even.c{j}' for j in range(d))})"""
    return out + f""", chg AS (SELECT * FROM li ORDER BY mix, {cs(d)}, m LIMIT {changed}), overlay AS (SELECT {cs(d)}, sum(m)::BIGINT AS delta FROM chg GROUP BY ALL),
base AS (SELECT {cs(d)}, sum(v)::BIGINT AS m FROM (SELECT {cs(d)}, m AS v FROM li UNION ALL SELECT {cs(d)}, -delta FROM overlay) GROUP BY ALL)"""


def exact(d: int, sizes, changed: int = 10_000) -> list[str]:
    n = PAPER_N[d]
    return [f"""SELECT * FROM (WITH {bucketed(d, n, changed)}, {boxes([n] * d, VOLUMES[s])}, p AS ({direct(d, 'base', 'm')}), u AS ({direct(d, 'overlay', 'delta')})
SELECT qid, p.total AS pc_part, u.total AS delta_part, p.total + u.total AS total, '{s}' AS size, {d} AS d FROM p JOIN u USING (qid))""" for s in sizes]


ORACLES["w3_exact_sizes"] = " UNION ALL ".join(exact(3, ("large", "medium", "small")))
ORACLES["w4_exact_dims"] = " UNION ALL ".join(x for d in (3, 4, 5) for x in exact(d, ("medium",)))
ORACLES["w5_insert_accesses"] = " UNION ALL ".join(f"SELECT * FROM (WITH {bucketed(3, 512, n)} SELECT {n} AS inserted, count(*)::BIGINT AS cells, ceil(round(log10(count(*)), 9))::BIGINT AS accesses FROM overlay)" for n in range(10_000, 100_001, 10_000))

LEVELS = ((0, 0), (0, 400), (1, 0), (1, 400), (1, 700), (2, 0), (3, 0))


def levels(d: int, n: int, changed: int, size: str, zipf: bool = False) -> str:
    """Depth 5 and the two-way splits of the node size that gives it: 7 becomes 8 = 4 x 2, 9 is 3 x 3."""
    cap, ways = (8, (4, 2)) if changed == 10_000 else (9, (3, 3))
    cte = f"WITH {bucketed(d, n, changed, zipf)}, {boxes([n] * d, VOLUMES[size])}, {tree(d=d, cap=cap, depth=5, ways=ways)}"
    return f"SELECT {d} AS d, * FROM ({error_sql(cte, d, LEVELS, size)})"


ORACLES["w6_levels_10k"] = " UNION ALL ".join(levels(4, 128, 10_000, s) for s in VOLUMES)
ORACLES["w7_levels_50k"] = " UNION ALL ".join(levels(4, 128, 50_000, s) for s in VOLUMES)
ORACLES["w8_uniform_dims"] = " UNION ALL ".join(levels(d, PAPER_N[d], 50_000, "large") for d in (2, 3, 4, 5))
ORACLES["w9_zipf_dims"] = " UNION ALL ".join(levels(d, PAPER_N[d], 50_000, "large", True) for d in (2, 3, 4))

CELL_MIX = "(c0::BIGINT * 73856093 + c1::BIGINT * 19349663 + c2::BIGINT * 83492791) % 1000003"
ORACLES["w11_mixed"] = f"""{S3}, st AS (SELECT c0, c1, c2, delta % 997 + 1 AS delta, row_number() OVER (ORDER BY {CELL_MIX}, c0, c1, c2) - 1 AS step FROM overlay),
now AS (SELECT c0, c1, c2, m AS v, -1 AS step FROM base UNION ALL SELECT c0, c1, c2, delta, -1 FROM overlay UNION ALL SELECT c0, c1, c2, delta, step FROM st WHERE step < 30)
SELECT q.qid, coalesce(sum(x.v), 0)::BIGINT AS total FROM q LEFT JOIN now x ON {within(3)} AND x.step <= q.qid GROUP BY q.qid"""

EDAY = "date_diff('day', DATE '2024-01-01', ts::DATE)"
KIND = "CASE event_type WHEN 'click' THEN 0 WHEN 'error' THEN 1 WHEN 'purchase' THEN 2 WHEN 'signup' THEN 3 WHEN 'view' THEN 4 END"
CENTS = "round(value * 100)::BIGINT"
ORACLES["w12_stream_overlay"] = f"SELECT user_id::INT AS c0, ({EDAY})::INT AS c1, ({KIND})::INT AS c2, sum(CASE WHEN event_type = 'error' THEN -{CENTS} ELSE {CENTS} END)::BIGINT AS delta, count(*)::BIGINT AS n_upd FROM events GROUP BY ALL"
ORACLES["w13_weekly_flush"] = f"""WITH w AS (SELECT ({EDAY} // 7)::BIGINT AS week, count(DISTINCT (user_id, {EDAY}, event_type))::BIGINT AS cells, sum(CASE WHEN event_type = 'error' THEN -{CENTS} ELSE {CENTS} END) AS net FROM events GROUP BY 1)
SELECT week, cells, (sum(net) OVER (ORDER BY week))::BIGINT AS total FROM w"""

CELLS2 = f"WITH {F2}, cells AS (SELECT c0, c1, sum(m)::BIGINT AS m FROM li GROUP BY ALL)"
B2 = boxes(N3[:2], 0.05)
ORACLES["o_scan_tables"] = " UNION ALL ".join(f"SELECT count(*)::BIGINT AS n, '{t}' AS name FROM {t}" for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events"))
ORACLES["o_csv_ledger"] = f"{CELLS2} SELECT count(*)::BIGINT AS n, sum(m)::BIGINT AS total, true AS bad_kept FROM cells"
ORACLES["o_box_filter"] = f"{CELLS2} SELECT * FROM cells WHERE c0 BETWEEN 5 AND 14 AND c1 IN (0, 3, 7) AND c0 <> 9"
ORACLES["o_star_join"] = f"WITH {STAR} SELECT c2 AS c_nationkey, p_brand, count(*)::BIGINT AS n FROM st GROUP BY ALL"
ORACLES["o_point_in_box"] = f"{CELLS2}, {B2} SELECT qid, count(*)::BIGINT AS n FROM cells x JOIN q ON {within(2)} GROUP BY qid"
ORACLES["o_box_overlap"] = f"""WITH {order_boxes(Q, DISC)}, k AS (SELECT q.*, o_custkey FROM q JOIN orders ON qid = o_orderkey)
SELECT a.qid AS one, b.qid AS two FROM k a JOIN k b ON a.o_custkey = b.o_custkey AND a.qid < b.qid AND a.l0 <= b.h0 AND b.l0 <= a.h0 AND a.l1 <= b.h1 AND b.l1 <= a.h1"""
ORACLES["o_asof_value"] = """SELECT event_id, last_click FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'click' THEN value END IGNORE NULLS)
 OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_click FROM events) WHERE event_type = 'error'"""
ORACLES["o_epoch_interval"] = f"SELECT CASE WHEN d < 5 THEN 0 WHEN d < 6 THEN 1 WHEN d < 20 THEN 2 ELSE 3 END AS epoch, count(*)::BIGINT AS n FROM (SELECT {EDAY} AS d FROM events) GROUP BY 1"
ORACLES["o_known_positions"] = f"{S3} SELECT c0, c1, c2 FROM overlay WHERE (c0, c1, c2) IN (SELECT (c0, c1, c2) FROM base)"
ORACLES["o_new_positions"] = f"{S3} SELECT c0, c1, c2 FROM overlay WHERE (c0, c1, c2) NOT IN (SELECT (c0, c1, c2) FROM base)"
NOW = "now AS (SELECT c0, c1, c2, sum(v)::BIGINT AS m FROM (SELECT c0, c1, c2, m AS v FROM base UNION ALL SELECT c0, c1, c2, delta FROM overlay) GROUP BY c0, c1, c2)"
ORACLES["o_current_cube"] = f"{S3}, {NOW} SELECT * FROM now"
ORACLES["o_changed_cells"] = f"{S3} SELECT count(*)::BIGINT AS n_changed FROM overlay"
ORACLES["o_cube"] = f"WITH {STAR} SELECT coalesce(c1, -1) AS year, coalesce(c3, -1) AS kind, sum(m)::BIGINT AS m, grouping(c1, c3)::BIGINT AS gid FROM st GROUP BY CUBE (c1, c3)"
ORACLES["o_rollup"] = "SELECT coalesce(y, -1)::INT AS y, coalesce(mo, -1)::INT AS mo, sum(m)::BIGINT AS m FROM (SELECT year(l_shipdate) AS y, month(l_shipdate) AS mo, round(l_extendedprice * 100)::BIGINT AS m FROM lineitem) GROUP BY ROLLUP (y, mo)"
ORACLES["o_grouping_sets"] = f"WITH {STAR} SELECT coalesce(c2, -1) AS nation, coalesce(c3, -1) AS kind, sum(m)::BIGINT AS m FROM st GROUP BY GROUPING SETS ((c2), (c3), ())"
ORACLES["o_error_summary"] = f"{CELLS2} SELECT c1, min(m) AS least, max(m) AS most, arg_min(c0, m) AS least_at, arg_max(c0, m) AS most_at, round(avg(m), 2) AS mean, quantile_cont(m, 0.5)::DOUBLE AS median FROM cells GROUP BY c1"
ORACLES["o_error_pivot"] = f"{CELLS2} SELECT c0, sum(m) FILTER (c1 = 0)::BIGINT AS d0, sum(m) FILTER (c1 = 1)::BIGINT AS d1, sum(m) FILTER (c1 = 2)::BIGINT AS d2 FROM cells WHERE c0 < 10 GROUP BY c0"
ORACLES["o_gap_ranks"] = f"""{CELLS2} SELECT c0, c1, rank() OVER w::INT AS rank_, dense_rank() OVER w::INT AS dense, round(percent_rank() OVER w, 6) AS percent,
 ntile(4) OVER (PARTITION BY c1 ORDER BY c0)::INT AS quarter FROM (SELECT *, c0 // 5 AS band FROM cells) WINDOW w AS (PARTITION BY c1 ORDER BY band)"""
ORACLES["o_lag_delta"] = f"SELECT event_id, (c - lag(c, 1, 0) OVER w)::BIGINT AS delta, coalesce(lead(c) OVER w, -1)::BIGINT AS next FROM (SELECT event_id, user_id, {CENTS} AS c FROM events) WINDOW w AS (PARTITION BY user_id ORDER BY event_id)"
ORACLES["o_moving_sum"] = f"{CELLS2} SELECT c0, c1, (sum(m) OVER (PARTITION BY c1 ORDER BY c0 ROWS BETWEEN 4 PRECEDING AND CURRENT ROW))::BIGINT AS last5 FROM cells"
ORACLES["o_range_frame"] = f"SELECT event_id, (count(*) OVER (PARTITION BY user_id ORDER BY {EDAY} RANGE BETWEEN 3 PRECEDING AND CURRENT ROW))::BIGINT AS last4days FROM events"
ORACLES["o_top_changes"] = f"{S3} SELECT * FROM overlay ORDER BY abs(delta) DESC, c0, c1, c2 LIMIT 20"
ORACLES["o_union_runs"] = f"{S3} SELECT * FROM overlay"
ORACLES["o_state_diff"] = f"{S3}, {NOW} SELECT c0, c1, c2, m FROM now EXCEPT SELECT c0, c1, c2, m FROM base"
ORACLES["o_intersect_cells"] = f"{S3} SELECT c0, c1, c2 FROM base INTERSECT SELECT c0, c1, c2 FROM overlay"
ORACLES["o_morton_key"] = f"{CELLS2} SELECT c0, c1, ({' + '.join(f'((c0 >> {b}) & 1) * {2 ** (2 * b + 1)} + ((c1 >> {b}) & 1) * {2 ** (2 * b)}' for b in range(6))})::BIGINT AS key FROM cells"
ORACLES["o_ship_axis"] = "SELECT strftime(l_shipdate, '%Y-%m') AS month, count(*)::BIGINT AS n, min(dayofyear(l_shipdate) - 1)::INT AS first, max(dayofyear(l_shipdate) - 1)::INT AS last FROM lineitem GROUP BY 1"


def listed(rows) -> str:
    return f"{CELLS2}, q(qid, l0, h0, l1, h1) AS (VALUES {', '.join(rows)}) {direct(2, 'cells', 'm')}"


ORACLES["o_parse_ranges"] = listed(("(0::BIGINT, 2, 5, 4, 7)", "(1, 0, 9, 3, 3)", "(2, 10, 49, 0, 10)", "(3, 0, 49, 1, 2)"))
ORACLES["o_map_bounds"] = listed(("(0::BIGINT, 3, 9, 0, 10)", "(1, 0, 49, 2, 4)"))
ORACLES["o_json_axis"] = "SELECT json_extract_string(props, '$.k')::INT AS k, count(*)::BIGINT AS n FROM events GROUP BY 1"
ORACLES["o_tumbling"] = f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M') AS start, count(*)::BIGINT AS n, sum({CENTS})::BIGINT AS cents FROM events GROUP BY 1"
# Two-day windows start on even days since 1970 with a slide of one day: each event is in the one that starts on its day and in the one before.
ORACLES["o_sliding"] = f"SELECT strftime(date_trunc('day', ts) - to_days(k.i::INT), '%Y-%m-%d %H:%M') AS start, count(*)::BIGINT AS n, sum({CENTS})::BIGINT AS cents FROM events CROSS JOIN range(2) k(i) GROUP BY 1"
ORACLES["o_session"] = """WITH g AS (SELECT user_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events)
SELECT user_id, sum(fresh)::BIGINT AS sessions, count(*)::BIGINT AS events FROM g GROUP BY 1"""
ORACLES["o_dedup_changes"] = f"SELECT count(*)::BIGINT AS n, sum({CENTS})::BIGINT AS cents FROM events"
ORACLES["o_running_totals"] = f"SELECT user_id, count(*)::BIGINT AS n, sum({CENTS})::BIGINT AS total FROM events GROUP BY 1"
ORACLES["o_sql_share"] = f"WITH {order_boxes(Q, DISC)} SELECT qid, round(greatest(0, least(19, h0) - l0 + 1) / 20.0::DOUBLE * (greatest(0, least(4, h1) - l1 + 1) / 5.0::DOUBLE), 6) AS share FROM q"
ORACLES["o_box_union_udaf"] = f"{CELLS2} SELECT c1, (max(c0) - min(c0) + 1)::BIGINT AS extent FROM cells GROUP BY c1"
ORACLES["o_udtf_corners"] = f"""WITH {order_boxes(Q, DISC)}, k AS (SELECT qid, (CASE WHEN (a.i + b.i) % 2 = 1 THEN -1 ELSE 1 END)::INT AS sign, (CASE a.i WHEN 1 THEN l0 - 1 ELSE h0 END)::INT AS c0, (CASE b.i WHEN 1 THEN l1 - 1 ELSE h1 END)::INT AS c1
 FROM q CROSS JOIN range(2) a(i) CROSS JOIN range(2) b(i)) SELECT * FROM k WHERE c0 >= 0 AND c1 >= 0"""
ORACLES["o_text_cube"] = "SELECT lang, source, least(9, length(n_chars::VARCHAR))::INT AS digits, count(*)::BIGINT AS n, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY ALL"
