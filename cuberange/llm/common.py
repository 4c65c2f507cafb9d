"""Helpers shared by the training-data operators."""

from __future__ import annotations

import os
import pickle
import uuid

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One input table of a data folder; any store Spark reads will do."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir.  Only where Spark runs on one machine may it be unset."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir has to name a folder that all executors share")
        named = f"/tmp/checkpoints/{os.getpid()}"
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def settle(df: DataFrame, name: str) -> DataFrame:
    """Write `df` once to the shared folder and read it back: lineage ends there, so a lost executor
    costs no recomputation of what came before.  The files go when the driver's JVM ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    return spark.read.schema(df.schema).parquet(path)


def send(spark: SparkSession, value):
    """Broadcast of any object of ours, pickled with its class; received() gives it back on an executor."""
    return spark.sparkContext.broadcast(cloudpickle.dumps(value))


def received(sent):
    return pickle.loads(sent.value)


def id_hash_mod(column: str, modulus: int) -> Column:
    """crc32 of the id written as decimal text, modulo `modulus`; the folds of the labelled data use it."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % modulus


def fits_broadcast(df: DataFrame, most_rows: int) -> bool:
    """Whether `df` has at most `most_rows` rows; reads no more than that many and one."""
    return df.limit(most_rows + 1).count() <= most_rows
