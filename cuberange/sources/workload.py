"""Cubes, changes and query boxes on the given tables."""

from __future__ import annotations

import bisect

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cuberange.operators.prefix import small
from cuberange.sources.tables import label_axis, table
from cuberange.spec import Axis, CubeSpec, encode_cells, encode_rows

PRICE = "round(l_extendedprice * 100)"
QUANTITY = Axis("quantity", 50, "int(l_quantity) - 1")
DISCOUNT = Axis("discount", 11, "int(round(l_discount * 100))")
SHIP_MONTH = Axis("ship month", 83, "(year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1")
SHIP_DAY = Axis("ship day", 2499, "datediff(cast(l_shipdate as date), date'1995-01-02')")

SHIP_DAYS = CubeSpec((SHIP_DAY,), PRICE)
SMALL2 = CubeSpec((QUANTITY, DISCOUNT), PRICE)
SMALL3 = CubeSpec((QUANTITY, DISCOUNT, SHIP_MONTH), PRICE)
SMALL4 = CubeSpec((Axis("quantity", 10, "(int(l_quantity) - 1) div 5"), DISCOUNT, Axis("tax", 9, "int(round(l_tax * 100))"),
                   Axis("ship year", 7, "year(l_shipdate) - 1995")), PRICE)
SALES = CubeSpec((Axis("brand", 25, "brand"), Axis("ship year", 7, "year(l_shipdate) - 1995"), Axis("nation", 25, "c_nationkey"),
                  Axis("part type", 6, "type")), PRICE)

#: A whole number from a row's columns, the same in any engine.
ROW_MIX = "(l_orderkey * 73856093 + l_linenumber * 19349663 + l_partkey * 83492791 + l_suppkey * 50331653 + int(l_quantity) * 12582917) % 1000003"


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").withColumn("mix", F.expr(ROW_MIX).cast("long"))


def base_and_ledger(spark: SparkSession, sf_dir: str, spec: CubeSpec = SMALL3) -> tuple[DataFrame, DataFrame]:
    """Cells of nine tenths of the rows, and changes from the others; a third of the changes is negative."""
    rows = encode_rows(lines(spark, sf_dir), spec, keep=["mix"])
    base = rows.where("mix % 10 <> 0").groupBy(*spec.coords).agg(F.sum("m").alias("m"))
    ledger = rows.where("mix % 10 = 0").select(*spec.coords, F.expr("case when mix % 30 = 0 then -m else m end").alias("delta"), "mix")
    return base, ledger


def side(n: int, d: int, volume: float) -> int:
    return max(1, round(n * volume ** (1 / d)))


def low_corner(qid: Column, j: int, most: int) -> Column:
    """A position from 0 to `most` on axis j, mixed from (qid, axis)."""
    return ((qid * 7919 + (j + 1) * 104729 + qid * (j + 1) * 611953) % 1000003 % (most + 1)).cast("int")


def boxes(spark: SparkSession, sizes: list[int], volume: float, count: int = 30, first: int = 0) -> DataFrame:
    """`count` boxes with about the given share of the cube; lower corners mixed from (qid, axis)."""
    d = len(sizes)
    out = [F.col("id").alias("qid")]
    for j, n in enumerate(sizes):
        s = side(n, d, volume)
        low = low_corner(F.col("id"), j, n - s)
        out += [low.alias(f"l{j}"), (low + (s - 1)).cast("int").alias(f"h{j}")]
    return spark.range(first, first + count).select(*out)


def order_boxes(spark: SparkSession, sf_dir: str, spec: CubeSpec) -> DataFrame:
    """The box of every order, the smallest one that holds the cells of its lines; qid is the order's key."""
    rows = encode_rows(lines(spark, sf_dir), spec, keep=["l_orderkey"])
    ends = [f(c).alias(f"{name}{j}") for j, c in enumerate(spec.coords) for name, f in (("l", F.min), ("h", F.max))]
    return rows.groupBy(F.col("l_orderkey").alias("qid")).agg(*ends)


EVENT_TYPES = ("click", "error", "purchase", "signup", "view")
VOLUMES = {"large": 0.1, "medium": 0.05, "small": 0.01}


def bucket_axes(spark: SparkSession, sf_dir: str, d: int, n: int) -> DataFrame:
    """lineitem with up to eight bucketed axes of n positions: part, ship day, customer, order, quantity, discount, tax,
    supplier; m is the price in cents, mix a whole number per row.  Table sizes come from footers, one number each."""
    parts, customers, orders = (table(spark, sf_dir, t).count() for t in ("part", "customer", "orders"))
    li = lines(spark, sf_dir)
    if d >= 3:
        li = li.join(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    exprs = [f"l_partkey * {n} div {parts}", f"datediff(cast(l_shipdate as date), date'1995-01-02') * {n} div 2499",
             f"o_custkey * {n} div {customers}", f"l_orderkey * {n} div {orders}", f"(int(l_quantity) - 1) * {n} div 50",
             f"int(round(l_discount * 100)) * {n} div 11", f"int(round(l_tax * 100)) * {n} div 9"][:d]
    if d == 8:
        exprs.append(f"l_suppkey * {n} div {table(spark, sf_dir, 'supplier').count()}")
    return li.select(*[F.expr(e).cast("int").alias(f"c{j}") for j, e in enumerate(exprs)], F.expr(PRICE).cast("long").alias("m"), "mix")


def zipf_thresholds(n: int, z: float = 0.9, scale: int = 1_000_000) -> list[int]:
    """Cumulative Zipf weights of n ranks in whole parts of `scale`."""
    weights = [1 / (k + 1) ** z for k in range(n)]
    total, running, out = sum(weights), 0.0, []
    for w in weights:
        running += w
        out.append(round(running / total * scale))
    return out


def zipf_axis(c: Column, n: int, z: float = 0.9) -> Column:
    """An even coordinate pushed through the inverse Zipf distribution: how many ranks end at or before its middle.
    The n answers are looked up in a literal array."""
    ends = zipf_thresholds(n, z)
    ranks = [min(n - 1, bisect.bisect_right(ends, (2 * i + 1) * 1_000_000 / (2 * n))) for i in range(n)]
    return F.get(F.array(*[F.lit(r) for r in ranks]), c)


def bucket_spec(d: int, n: int) -> CubeSpec:
    return CubeSpec(tuple(Axis(f"a{j}", n, f"c{j}") for j in range(d)), "m")


def bucket_cube(spark: SparkSession, sf_dir: str, d: int, n: int, changed: int, zipf: bool = False) -> tuple[CubeSpec, DataFrame, DataFrame]:
    """(spec, base cells, overlay) of the experiments: the first `changed` rows by mix are the changes."""
    rows = bucket_axes(spark, sf_dir, d, n)
    coords = [f"c{j}" for j in range(d)]
    if zipf:
        rows = rows.select(*[zipf_axis(F.col(c), n).alias(c) for c in coords], "m", "mix")
    ordered = rows.orderBy("mix", *coords, "m").limit(changed)
    overlay = ordered.groupBy(*coords).agg(F.sum("m").alias("delta"), F.count("*").alias("n_upd"))
    whole = rows.groupBy(*coords).agg(F.sum("m").alias("m"))
    base = (whole.join(overlay, coords, "left").select(*coords, (F.col("m") - F.coalesce("delta", F.lit(0))).cast("long").alias("m")))
    return bucket_spec(d, n), base, overlay


def star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with customer nation, part brand and part type as dense ordinals; dimensions join as Spark sees fit."""
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type")
    for column, name in (("p_brand", "brand"), ("p_type", "type")):
        labels = label_axis(part, column).withColumnRenamed("ordinal", name)
        part = part.join(small(labels), F.col(column) == F.col("label")).drop("label")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    return (lines(spark, sf_dir).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
            .join(customer, F.col("o_custkey") == F.col("c_custkey")).join(part, F.col("l_partkey") == F.col("p_partkey")))


def events(spark: SparkSession, sf_dir: str) -> tuple[CubeSpec, DataFrame]:
    """Events as changes on user, day and type; an error takes its value back."""
    users = 15 * max(1, table(spark, sf_dir, "events").count() // 1000)
    kind = "case event_type " + " ".join(f"when '{t}' then {i}" for i, t in enumerate(EVENT_TYPES)) + " end"
    spec = CubeSpec((Axis("user", users, "user_id"), Axis("day", 31, "datediff(cast(ts as date), date'2024-01-01')"), Axis("type", 5, kind)),
                    "round(value * 100) * (case when event_type = 'error' then -1 else 1 end)")
    return spec, table(spark, sf_dir, "events")
