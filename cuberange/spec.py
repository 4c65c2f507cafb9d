"""Axes and cubes: how columns of a fact table become integer coordinates."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MOST_AXES = 8


@dataclass(frozen=True)
class Axis:
    """One dimension: `size` ordered positions, and the Spark SQL expression that gives a row's position."""

    name: str
    size: int
    expr: str

    def __post_init__(self):
        if self.size < 1:
            raise ValueError(f"axis {self.name} needs at least one position")


@dataclass(frozen=True)
class CubeSpec:
    axes: tuple[Axis, ...]
    measure: str

    def __post_init__(self):
        if not 1 <= len(self.axes) <= MOST_AXES:
            raise ValueError(f"a cube has 1 to {MOST_AXES} axes: a range sum reads 2**d corners")

    @property
    def d(self) -> int:
        return len(self.axes)

    @property
    def sizes(self) -> list[int]:
        return [a.size for a in self.axes]

    @property
    def coords(self) -> list[str]:
        return [f"c{j}" for j in range(self.d)]

    @property
    def cells(self) -> int:
        out = 1
        for n in self.sizes:
            out *= n
        return out


def cols(prefix: str, d: int) -> list[str]:
    return [f"{prefix}{j}" for j in range(d)]


def encode_rows(df: DataFrame, spec: CubeSpec, keep: list[str] = (), clip: bool = False) -> DataFrame:
    """c0.. and m per fact row.  Rows with a null or outside coordinate are left to rejected_rows(), unless `clip`
    moves outside ones to the border; a null measure counts as 0."""
    out = df.select(*[F.expr(a.expr).cast("int").alias(c) for a, c in zip(spec.axes, spec.coords)],
                    F.coalesce(F.expr(spec.measure).cast("long"), F.lit(0).cast("long")).alias("m"), *keep)
    for c, n in zip(spec.coords, spec.sizes):
        if clip:
            out = out.withColumn(c, F.greatest(F.lit(0), F.least(F.col(c), F.lit(n - 1)))).where(F.col(c).isNotNull())
        else:
            out = out.where(F.col(c).between(0, n - 1))
    return out


def rejected_rows(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Fact rows that have no cell."""
    bad = F.lit(False)
    for a in spec.axes:
        c = F.expr(a.expr).cast("int")
        bad = bad | c.isNull() | (c < 0) | (c >= a.size)
    return df.where(bad)


def encode_cells(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Base cube, sparse: one row per cell that holds anything."""
    return encode_rows(df, spec).groupBy(*spec.coords).agg(F.sum("m").alias("m"))


def inside(d: int, at: str = "c", lo: str = "l", hi: str = "h") -> Column:
    """Point `at`0.. within the closed box `lo`0.., `hi`0.."""
    out = F.lit(True)
    for j in range(d):
        out = out & (F.col(f"{at}{j}") >= F.col(f"{lo}{j}")) & (F.col(f"{at}{j}") <= F.col(f"{hi}{j}"))
    return out
