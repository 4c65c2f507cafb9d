"""Changes: captured as differences, kept in a ledger, merged into a sparse overlay."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cuberange.operators.prefix import cells_in_boxes, keep_all
from cuberange.spec import CubeSpec


def record_changes(new_values: DataFrame, cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """delta = new - old per cell; a cell that held nothing held 0."""
    old = cells.select(*spec.coords, F.col("m").alias("_old"))
    return (new_values.join(old, spec.coords, "left")
            .select(*spec.coords, (F.col("m") - F.coalesce("_old", F.lit(0))).cast("long").alias("delta")))


def merge_changes(ledger: DataFrame, spec: CubeSpec, drop_zero: bool = False) -> DataFrame:
    """Net change per position.  Changes add up in any order, so late and repeated batches need no special care
    beyond their batch id (see streaming)."""
    out = ledger.groupBy(*spec.coords).agg(F.sum("delta").cast("long").alias("delta"), F.count("*").alias("n_upd"))
    return out.where(F.col("delta") != 0) if drop_zero else out


def overlay_scan(queries: DataFrame, overlay: DataFrame, spec: CubeSpec) -> DataFrame:
    """The overlay's part of each range without any index: every changed cell meets every query."""
    found = cells_in_boxes(queries, overlay, spec).groupBy("qid").agg(F.sum("delta").cast("long").alias("total"))
    return keep_all(queries, found)


def current_cells(cells: DataFrame, overlay: DataFrame, spec: CubeSpec) -> DataFrame:
    """The cube as it stands: base and overlay side by side."""
    return (cells.join(overlay.select(*spec.coords, "delta"), spec.coords, "full_outer")
            .select(*spec.coords, (F.coalesce("m", F.lit(0)) + F.coalesce("delta", F.lit(0))).cast("long").alias("m")))
