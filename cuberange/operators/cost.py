"""Cost models and accuracy measures."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cuberange.operators.baselines import dyad_touched, pc_touched, rel_touched
from cuberange.operators.index import DeltaIndex
from cuberange.spec import CubeSpec, cols

MODEL = "method string, formula string, n int, d int, n_u double, steps double"
METHODS = (("prefix cube", "n^d"), ("relative prefix", "n^(d/2)"), ("log-cost dynamic", "(log n)^d"), ("delta index", "log n_u"))


def update_cost(method: str, n: int, d: int, n_u: float, dynamic_base: float = 2.0, fan_out: float = 10.0) -> float | None:
    """Steps of one update.  The dynamic cube's logarithm is to base 2 by default, the index's to its fan-out; an
    index over less than one cell has no cost, over one cell one step."""
    if method == "prefix cube":
        return float(n) ** d
    if method == "relative prefix":
        return float(n) ** (d / 2)
    if method == "log-cost dynamic":
        return round(math.log10(n), 12) ** d * round(1 / math.log10(dynamic_base), 1) ** d if dynamic_base != 10 else round(math.log10(n), 12) ** d
    return None if n_u < 1 else max(1.0, round(math.log(n_u) / math.log(fan_out), 9))


def update_cost_model(spark: SparkSession, n: int = 100, d: int = 4, n_u: float = 1e6, dynamic_base: float = 2.0) -> DataFrame:
    return spark.createDataFrame([(m, f, n, d, n_u, update_cost(m, n, d, n_u, dynamic_base)) for m, f in METHODS], MODEL)


def update_steps(n: Column, d: Column, n_u: Column, dynamic_base: float = 2.0, fan_out: float = 10.0) -> dict[str, Column]:
    """update_cost() of each method as a column."""
    known = [F.pow(n.cast("double"), d), F.pow(n.cast("double"), d / 2),
             F.pow(F.round(F.log10(n.cast("double")), 12), d) * (F.pow(F.lit(round(1 / math.log10(dynamic_base), 1)), d) if dynamic_base != 10 else 1.0)]
    index = F.when(n_u >= 1, F.greatest(F.lit(1.0), F.round(F.log(n_u.cast("double")) / math.log(fan_out), 9)))
    return dict(zip([m for m, _ in METHODS], [*known, index]))


def measured_costs(changes: DataFrame, n: int, d: int) -> DataFrame:
    """The four methods' update costs on a cube of d axes of n positions, for as many changed cells as `changes` has."""
    counted = changes.select(*cols("c", d)).distinct().agg(F.count("*").cast("double").alias("n_u")).select(F.lit(n).alias("n"), F.lit(d).alias("d"), "n_u")
    steps = update_steps(F.col("n"), F.col("d"), F.col("n_u"))
    rows = [F.struct(F.lit(m).alias("method"), F.lit(f).alias("formula"), "n", "d", "n_u", steps[m].alias("steps")) for m, f in METHODS]
    return counted.select(F.inline(F.array(*rows)))


def cost_table(spark: SparkSession, dynamic_base: float = 2.0) -> DataFrame:
    """n, d, cells, steps of the three cubes, and of the index at .1, 1 and 10 % changed cells; whole numbers."""
    rows = []
    for n in (10, 100):
        for d in (2, 4, 8):
            shares = [update_cost("delta index", n, d, float(n) ** d / s) for s in (1000, 100, 10)]
            rows.append((n, d, *[float(round(update_cost(m, n, d, 0, dynamic_base))) for m, _ in METHODS[:3]], *[None if s is None else float(round(s)) for s in shares]))
    return spark.createDataFrame(rows, "n int, d int, prefix_cube double, relative_prefix double, log_cost double, index_0_1 double, index_1 double, index_10 double")


def measured_cost_table(changes: DataFrame, n: int, sizes: list[int], dims: list[int], dynamic_base: float = 2.0) -> DataFrame:
    """As cost_table(), with the index over the cells that .1, 1 and 10 % of the rows change.  `changes` has the
    coordinates of the changed tenth on axes of n positions, of which each size is a part, and their mix."""
    cubes = changes.sparkSession.createDataFrame([(a, b) for a in sizes for b in dims], "n int, d int")
    at = F.array(*[F.struct(F.lit(a).alias("n"), F.lit(b).alias("d"), F.array(*[F.expr(f"{c} div {n // a}") for c in cols("c", b)]).alias("cell")) for a in sizes for b in dims])
    cells = changes.select(F.explode(at).alias("x"), "mix").groupBy("x.n", "x.d", "x.cell").agg(
        *[F.max((F.col("mix") % k == 0).cast("long")).alias(name) for k, name in ((1000, "u0_1"), (100, "u1"), (10, "u10"))])
    counted = cubes.join(cells.groupBy("n", "d").agg(*[F.sum(u).alias(u) for u in ("u0_1", "u1", "u10")]), ["n", "d"], "left")
    steps = {u: update_steps(F.col("n"), F.col("d"), F.coalesce(u, F.lit(0)), dynamic_base) for u in ("u0_1", "u1", "u10")}
    return counted.select("n", "d", *[F.round(steps["u10"][m]).alias(name) for (m, _), name in zip(METHODS, ("prefix_cube", "relative_prefix", "log_cost"))],
                          *[F.round(steps[u]["delta index"]).alias(name) for u, name in (("u0_1", "index_0_1"), ("u1", "index_1"), ("u10", "index_10"))])


def insert_accesses(index: DeltaIndex) -> DataFrame:
    """Node accesses to insert one value: the length of a root path."""
    return index.nodes.agg(F.coalesce(F.max("level") + 1, F.lit(0)).cast("long").alias("accesses"), F.count(F.when(F.col("level") == 0, 1)).alias("pages"))


def touched_cells(changes: DataFrame, spec: CubeSpec, depth: int) -> DataFrame:
    """Cells or nodes written for the same changes by each method: total and largest."""
    def total(df, name):
        return df.agg(F.lit(name).alias("method"), F.sum("touched").cast("long").alias("total"), F.max("touched").cast("long").alias("largest"))

    mine = changes.select(*spec.coords, F.lit(depth).cast("long").alias("touched"))
    return (total(pc_touched(changes, spec), "prefix cube").unionByName(total(rel_touched(changes, spec), "relative prefix"))
            .unionByName(total(dyad_touched(changes, spec), "log-cost dynamic")).unionByName(total(mine, "delta index")))


def error_rows(estimates: DataFrame, exact: DataFrame) -> DataFrame:
    """estimates (keys.., qid, total) and exact (qid, pc_part, delta_part) -> absolute percent errors of the full answer
    and of the overlay part; null where the exact value is 0."""
    both = estimates.withColumnRenamed("total", "_est").join(exact, "qid")
    full = F.col("pc_part") + F.col("delta_part")
    off = F.abs(F.col("_est") - F.col("delta_part")).cast("double")
    return both.withColumns({"err_total_pct": 100 * F.try_divide(off, F.abs(full).cast("double")),
                             "err_delta_pct": 100 * F.try_divide(off, F.abs("delta_part").cast("double"))})


def error_report(rows: DataFrame, keys: list[str]) -> DataFrame:
    """Mean percent errors by `keys`; answers of 0 are left out and counted."""
    return rows.groupBy(*keys).agg(
        F.round(F.avg("err_total_pct"), 4).alias("err_total_pct"), F.round(F.avg("err_delta_pct"), 4).alias("err_delta_pct"),
        F.sum(F.col("err_total_pct").isNull().cast("long")).alias("n_zero"))


def density(overlay: DataFrame, spec: CubeSpec) -> DataFrame:
    return overlay.agg(F.count("*").alias("n_changed"), F.lit(spec.cells).cast("long").alias("n_cells"),
                       F.round(F.count("*") / F.lit(spec.cells), 6).alias("ratio"))
