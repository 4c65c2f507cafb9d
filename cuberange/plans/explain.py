"""Reading physical plans: what a test or a user wants to know about one."""

from __future__ import annotations

import re
from contextlib import redirect_stdout
from io import StringIO

from pyspark.sql import DataFrame


def plan_text(df: DataFrame) -> str:
    out = StringIO()
    with redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def has_cartesian(df: DataFrame) -> bool:
    return "CartesianProduct" in plan_text(df)


def has_nested_loop(df: DataFrame) -> bool:
    """Whether a join compares all rows with all rows of a broadcast side, for want of an equal key."""
    return "BroadcastNestedLoopJoin" in plan_text(df)


def single_partition_windows(df: DataFrame) -> int:
    """Windows whose rows all meet in one task."""
    text = plan_text(df)
    return len(re.findall(r"Exchange SinglePartition", text)) if "Window" in text else 0


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[(.*?)\]", plan_text(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<(.*?)>", plan_text(df))
