"""Every catalogue query against its SQL on the smallest tables, and the shapes of plans."""

import math

import duckdb
import pytest

from cuberange import catalog
from cuberange.operators import baselines as B
from cuberange.operators import index as X
from cuberange.operators import overlay as O
from cuberange.operators import prefix as P
from cuberange.operators import walk as K
from cuberange.plans import explain as E
from cuberange.sources import workload as W

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents".split()
#: The largest experiments run in bench.py and in the driver's comparison.
LONG = {"w6_levels_10k", "w7_levels_50k", "w8_uniform_dims", "w9_zipf_dims", "w4_exact_dims", "w5_insert_accesses"}


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def plain(v):
    if v is None or isinstance(v, float) and math.isnan(v):
        return "null"
    return f"{v:.4f}" if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", [k for k in catalog.QUERIES if k not in LONG])
def test_query_equals_sql(spark, duck, name):
    df = catalog.QUERIES[name](spark, SF)
    got = [tuple(r) for r in df.select(*sorted(df.columns)).collect()]
    assert got
    if name in catalog.ORACLES:
        rel = duck.execute(catalog.ORACLES[name])
        names = [c[0] for c in rel.description]
        order = sorted(range(len(names)), key=lambda i: names[i])
        assert [names[i] for i in order] == sorted(df.columns)
        want = [tuple(r[i] for i in order) for r in rel.fetchall()]
        assert sorted(tuple(map(plain, r)) for r in got) == sorted(tuple(map(plain, r)) for r in want)


def test_every_key_has_sql_or_a_reason():
    rows_only = {"m09_rstar_nodes", "m09_rstar_reinsert", "m09_approx", "w5_counted_accesses", "m20r_random_descend", "o_approx_changed_cells"}
    assert set(catalog.QUERIES) - set(catalog.ORACLES) == rows_only


def test_plans(spark):
    spec = W.SMALL3
    base, ledger = W.base_and_ledger(spark, SF)
    q = W.boxes(spark, spec.sizes, 0.1)
    index = X.pack_index(O.merge_changes(ledger, spec), spec, 9, 4)
    prefix = P.build_prefix(base, spec)
    for df in (prefix, P.pc_range_sum(q, prefix, spec), K.delta_sum(q, index), K.approx_sum(q, index, 1.7)):
        assert not E.has_cartesian(df)
    many = W.boxes(spark, spec.sizes, 0.1, 100)
    for df in (P.sparse_range_sum(many, base, spec), K.delta_sum_flat(many, index), K.approx_sum(many, index, 1.7), B.direct_range_sum(many, base, spec)):
        assert not E.has_nested_loop(df) and not E.has_cartesian(df)
    # The same boxes in handfuls give the same answers.
    for ask in (K.delta_sum_flat, lambda q, i: K.approx_sum(q, i, 1.7), lambda q, i: B.direct_range_sum(q, base, spec)):
        assert {tuple(r) for r in ask(q, index).collect()} <= {tuple(r) for r in ask(many, index).collect()}
    assert E.single_partition_windows(prefix) == 0
    raw = spark.read.parquet(f"{SF}/lineitem.parquet").where("l_quantity >= 11").select("l_quantity", "l_discount")
    assert any("l_quantity" in f for f in E.pushed_filters(raw)) and E.read_columns(raw) == ["l_quantity:double,l_discount:double"]


def test_estimates_do_not_read_lower_levels(spark, tmp_path):
    spec = W.SMALL3
    index = X.pack_index(O.merge_changes(W.base_and_ledger(spark, SF)[1], spec), spec, 9, 4)
    index.nodes.write.partitionBy("level").parquet(f"{tmp_path}/nodes")
    stored = X.DeltaIndex(spec, 9, 4, index.entries, spark.read.parquet(f"{tmp_path}/nodes"))
    text = E.plan_text(K.approx_sum(W.boxes(spark, spec.sizes, 0.1), stored, 2))
    assert "PartitionFilters" in text and "level" in text and "ntile" not in text


READS_TABLES = ["c4_table1", "c5_table2", "m04_corners", "c9_corner_counts", "m18_share_cases", "o_box_overlap", "o_sql_share", "o_udtf_corners"]


@pytest.mark.parametrize("name", READS_TABLES)
def test_query_reads_a_table(spark, name):
    assert any(f.endswith("lineitem.parquet") for f in catalog.QUERIES[name](spark, SF).inputFiles())
