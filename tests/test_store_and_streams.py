"""Versioned storage, change files and streams."""

import pytest
from pyspark.sql import functions as F

from cuberange.operators import baselines as B
from cuberange.operators import overlay as O
from cuberange.sources import workload as W
from cuberange.sources.store import CubeStore, Manifest, write_bucketed
from cuberange.sources.tables import read_csv_ledger, read_json_ledger
from cuberange.spec import Axis, CubeSpec
from cuberange.streaming import ledger as S

SF = "/root/testdata/sf0.001"
SPEC = W.SMALL2


def totals(df):
    return {r.qid: r.total for r in df.collect()}


def test_pinned_readers_replays_and_flush(spark, tmp_path):
    base, ledger = W.base_and_ledger(spark, SF, SPEC)
    ledger = ledger.drop("mix")
    store = CubeStore(spark, str(tmp_path), SPEC)
    assert store.snapshot() == Manifest()
    first = store.create(base)
    q = W.boxes(spark, SPEC.sizes, 0.1, 8)
    before = totals(store.range_sum(q, first))
    store.append(ledger, 0)
    store.append(ledger, 0)
    now = store.snapshot()
    after = totals(O.current_cells(base, O.merge_changes(ledger, SPEC), SPEC).transform(lambda c: B.direct_range_sum(q, c, SPEC)))
    assert len(now.runs) == 1 and totals(store.range_sum(q, now)) == after
    assert totals(store.range_sum(q, now, indexed=False)) == after
    store.flush()
    last = store.snapshot()
    assert last.runs == [] and last.epoch == 1 and totals(store.range_sum(q, last)) == after
    store.flush()
    assert totals(store.range_sum(q, store.snapshot())) == after
    assert totals(store.range_sum(q, first)) == before
    store.append(ledger, 0)  # replayed after a flush
    assert totals(store.range_sum(q, store.snapshot())) == after and totals(store.range_sum(q, now)) == after
    store.append(ledger, 2)
    store.append(ledger, 1)
    assert store.snapshot().applied == [[0, 2]] and len(store.snapshot().runs) == 2
    narrow = store.prefix_for(q.where("qid = 0"), first)
    plan = narrow._jdf.queryExecution().toString()
    assert "PartitionFilters: [blk" in plan and narrow.count() < store.prefix(first).count()
    with pytest.raises(RuntimeError):
        store.publish(Manifest(1, 0, "x"))


def test_change_files(spark, tmp_path):
    (tmp_path / "a.csv").write_text("batch_id,c0,c1,delta\n1,2,3,40\nx,1,1,1\n1,2\n2,5,6,-7\n")
    good, bad = read_csv_ledger(spark, f"{tmp_path}/a.csv", SPEC)
    assert sorted(map(tuple, good.collect())) == [(1, 2, 3, 40), (2, 5, 6, -7)] and bad.count() == 2
    (tmp_path / "a.json").write_text('{"batch_id": 1, "c0": 2, "c1": 3, "delta": 4}\n{"batch_id": 1, "c0": 2}\nnot json\n')
    good, bad = read_json_ledger(spark, f"{tmp_path}/a.json", SPEC)
    assert good.count() == 1 and bad.count() == 2


def test_bucketed_overlay(spark, tmp_path):
    overlay = O.merge_changes(W.base_and_ledger(spark, SF, SPEC)[1], SPEC)
    spark.sql("DROP TABLE IF EXISTS overlay_buckets")
    write_bucketed(overlay, SPEC, "overlay_buckets", 4)
    assert spark.table("overlay_buckets").count() == overlay.count()
    spark.sql("DROP TABLE overlay_buckets")


def write_files(spark, path, order):
    e = spark.read.parquet(f"{SF}/events.parquet")
    for k in order:
        e.where(F.col("event_id") % 3 == k).coalesce(1).write.mode("append").parquet(path)


def test_stream_ingest_is_exact_with_late_and_replayed_files(spark, tmp_path):
    spec, events = W.events(spark, SF)
    path, again = f"{tmp_path}/events", f"{tmp_path}/store"
    write_files(spark, path, (2, 0, 1))
    stream = spark.readStream.schema(S.EVENTS).option("maxFilesPerTrigger", 1).parquet(path)
    from cuberange.spec import encode_rows
    small = CubeSpec((Axis("user", 15, "user_id"), spec.axes[2]), spec.measure)
    store = CubeStore(spark, again, small)
    store.create(encode_rows(events.limit(0), small).groupBy(*small.coords).agg(F.sum("m").alias("m")))
    rows = encode_rows(stream, small).select(*small.coords, F.col("m").alias("delta"))
    S.ingest(rows, store, f"{tmp_path}/checkpoint").awaitTermination()
    now = store.snapshot()
    want = encode_rows(events, small).groupBy(*small.coords).agg(F.sum("m").alias("delta"))
    assert len(now.runs) == 3
    assert store.overlay(now).select(*small.coords, "delta").exceptAll(want).count() == 0 and store.overlay(now).count() == want.count()


def test_reports_with_a_watermark_may_drop_late_rows_exact_path_never(spark, tmp_path):
    path = f"{tmp_path}/events"
    e = spark.read.parquet(f"{SF}/events.parquet")
    e.where("event_id >= 500").coalesce(1).write.mode("append").parquet(path)
    e.where("event_id < 500").coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(S.EVENTS).option("maxFilesPerTrigger", 1).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
    exact = S.drain(S.windowed(stream, "1 day"), "exact_days", "complete").agg(F.sum("n")).first()[0]
    assert exact == e.count()
    late = S.drain(S.windowed(stream, "1 day", delay="1 hour"), "late_days", "append").agg(F.sum("n")).first()[0]
    assert late <= e.count()


def test_drained_rows_lie_in_files(spark, tmp_path):
    spec, events = W.events(spark, SF)
    path = f"{tmp_path}/events"
    write_files(spark, path, (2, 0, 1))
    stream = spark.readStream.schema(S.EVENTS).option("maxFilesPerTrigger", 1).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
    want = S.stream_overlay(events, spec)
    for mode, keys in (("update", spec.coords), ("complete", ())):
        got = S.drain(S.stream_overlay(stream, spec), f"files_{mode}", mode, keys)
        assert got.columns == want.columns and got.inputFiles()
        assert got.count() == want.count() and got.exceptAll(want).count() == 0
    once = S.drain(S.once(stream.unionByName(stream), "60 days").select("event_id"), "files_append", "append")
    assert once.inputFiles() and sorted(r[0] for r in once.collect()) == sorted(r[0] for r in events.select("event_id").collect())
    (tmp_path / "none").mkdir()
    none = spark.readStream.schema(S.EVENTS).parquet(f"{tmp_path}/none")
    for mode, keys in (("update", spec.coords), ("complete", ())):
        assert S.drain(S.stream_overlay(none, spec), "files_none", mode, keys).count() == 0
    assert S.drain(none.select("event_id"), "files_none", "append").count() == 0
