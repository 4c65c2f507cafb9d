"""Bulk flush: the overlay goes into the prefix cube, and the index starts empty."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cuberange.operators.prefix import build_prefix
from cuberange.spec import CubeSpec


def flush_prefix(prefix: DataFrame, overlay: DataFrame, spec: CubeSpec) -> DataFrame:
    """New prefix cube.  Prefix sums are linear, so the overlay's own prefix is added cell by cell."""
    more = build_prefix(overlay.select(*spec.coords, F.col("delta").alias("m")), spec).withColumnRenamed("ps", "_add")
    return prefix.join(more, spec.coords).select(*spec.coords, (F.col("ps") + F.col("_add")).cast("long").alias("ps"))


def should_flush(stats: DataFrame, every: int | None = None, max_cells: int | None = None, max_ratio: float | None = 0.01) -> DataFrame:
    """stats (epoch, age, n_changed, n_cells) with flush: whether a period is over, or the overlay too large by number
    or by share."""
    due = F.lit(False)
    if every is not None:
        due = due | (F.col("age") >= every)
    if max_cells is not None:
        due = due | (F.col("n_changed") >= max_cells)
    if max_ratio is not None:
        due = due | (F.col("n_changed") >= F.col("n_cells") * F.lit(max_ratio))
    return stats.withColumn("flush", due)
