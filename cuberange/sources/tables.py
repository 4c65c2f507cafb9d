"""Reading tables and change files."""

from __future__ import annotations

import os
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cuberange.spec import CubeSpec

#: Labels looked at to cut a dictionary into ranges, and about how many ranges.
CUT_SAMPLE = 4096
RANGES = 64


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path in the folder that the driver and all executors share."""
    shared = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir() or f"/tmp/checkpoints/{os.getpid()}"
    return f"{shared.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def ledger_schema(spec: CubeSpec) -> str:
    return "batch_id long, " + ", ".join(f"{c} int" for c in spec.coords) + ", delta long"


def read_csv_ledger(spark: SparkSession, path: str, spec: CubeSpec, header: bool = True) -> tuple[DataFrame, DataFrame]:
    """(changes, bad lines) of CSV change files; nothing is inferred, lines that do not fit are kept apart whole."""
    rows = spark.read.schema(ledger_schema(spec) + ", _corrupt_record string").option("header", header).option("mode", "PERMISSIVE").option(
        "columnNameOfCorruptRecord", "_corrupt_record").csv(path)
    return _split(rows)


def read_json_ledger(spark: SparkSession, path: str, spec: CubeSpec) -> tuple[DataFrame, DataFrame]:
    rows = spark.read.schema(ledger_schema(spec) + ", _corrupt_record string").option("columnNameOfCorruptRecord", "_corrupt_record").json(path)
    return _split(rows)


def _split(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    fields = [c for c in rows.columns if c != "_corrupt_record"]
    whole = F.lit(True)
    for c in fields:
        whole = whole & F.col(c).isNotNull()
    ok = F.col("_corrupt_record").isNull() & whole
    return rows.where(ok).select(*fields), rows.where(~ok)


def label_axis(df: DataFrame, column: str) -> DataFrame:
    """Dictionary of a categorical column: label -> dense ordinal in sorted order.  Numbered in two phases over ranges
    of labels, cut at evenly spaced ones of CUT_SAMPLE labels chosen by hash; the numbers do not depend on the cuts."""
    labels = df.select(F.col(column).alias("label")).where(F.col("label").isNotNull()).distinct()
    some = sorted(r[0] for r in labels.orderBy(F.xxhash64("label"), "label").limit(CUT_SAMPLE).collect())
    cuts = some[::max(1, len(some) // RANGES)][1:]
    at = F.size(F.filter(F.array(*[F.lit(c) for c in cuts]), lambda x: x <= F.col("label"))) if cuts else F.lit(0)
    keyed = labels.withColumn("_part", at)
    shifts, before = [], 0
    for part, count in sorted(keyed.groupBy("_part").count().collect()):  # one row per range
        shifts.append((part, before))
        before += count
    shift = F.broadcast(df.sparkSession.createDataFrame(shifts, "_part int, _shift long"))
    rank = F.row_number().over(Window.partitionBy("_part").orderBy("label")) - 1
    return keyed.withColumn("_rank", rank).join(shift, "_part").select("label", (F.col("_rank") + F.col("_shift")).cast("int").alias("ordinal"))
