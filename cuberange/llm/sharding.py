"""Balanced shards by histogram sort (JVM side only).

Rows are ordered by a hexadecimal key: CRC-32 of the text, then a 64-bit hash of the id, so equal texts are
neighbours and a large group of copies can still be cut between two ids.  The sort never happens globally.  Instead
the exact bytes below candidate borders are counted over all partitions, candidates inside which a wanted border
falls are refined by further key digits, and this repeats until each border is within tolerance.  Then every row
knows its cell from the borders alone and one exchange brings the cells together.

A shard is a run of cells of nearly equal bytes; cells are what one task sorts, so no task grows with the shard.

Defined cases: null text -> size 1 and the CRC of an empty text; null id -> its own hash value; repeated rows (same
id and text) share one key and stay in one cell, in any order among themselves; an empty table -> no rows.
"""

from __future__ import annotations

import bisect
import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import settle, table

KEY_DIGITS = 24
#: Most bins that one round of counting brings to the driver, whatever the input.
BINS_PER_ROUND = 65_536
ROWS_PER_CELL = 200_000
#: Tolerances, as a share of a cell's bytes: at shard borders, and at the cell borders between them.
SHARD_TOLERANCE, CELL_TOLERANCE = 0.002, 0.1


def text_size(text: Column) -> Column:
    return (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long")


def text_crc(text: Column) -> Column:
    return F.crc32(F.coalesce(text, F.lit("")).cast("binary"))


def sort_key(crc: Column, ident: Column) -> Column:
    return F.concat(F.lpad(F.hex(crc), 8, "0"), F.lpad(F.hex(F.xxhash64(ident)), 16, "0"))


def find_splitters(sized: DataFrame, wanted: list[tuple[float, float]]) -> list[str]:
    """For each (bytes below, tolerance) of `wanted`, ascending, a key prefix such that about so many bytes lie
    in keys below it.  `sized` has columns key and size."""
    found: dict[int, str] = {}
    #: prefix -> (bytes below it, the wanted borders inside)
    open_bins: dict[str, tuple[int, list[int]]] = {"": (0, list(range(len(wanted))))}
    width = 0
    while open_bins and width < KEY_DIGITS:
        step = max(1, int(math.log(BINS_PER_ROUND / len(open_bins), 16)))
        wider = min(KEY_DIGITS, width + step)
        rows = sized
        if width:
            live = sized.sparkSession.createDataFrame([(p,) for p in open_bins], "_prefix string")
            rows = sized.join(F.broadcast(live), F.substring("key", 1, width) == F.col("_prefix"), "left_semi")
        bins = sorted((r[0], r[1]) for r in rows.groupBy(F.substring("key", 1, wider).alias("bin"))
                      .agg(F.sum("size").alias("bytes")).collect())
        children: dict[str, list[tuple[str, int]]] = {}
        for name, amount in bins:
            children.setdefault(name[:width], []).append((name, amount))
        narrower: dict[str, tuple[int, list[int]]] = {}
        for prefix, (below, inside) in open_bins.items():
            kids = children.get(prefix, [])
            edges = [below]
            for _, amount in kids:
                edges.append(edges[-1] + amount)
            for j in inside:
                target, tolerance = wanted[j]
                at = min(max(bisect.bisect_right(edges, target) - 1, 0), len(kids) - 1)
                name, amount = kids[at]
                if min(target - edges[at], edges[at + 1] - target) <= tolerance or wider == KEY_DIGITS:
                    found[j] = name if target - edges[at] <= edges[at + 1] - target else name + "~"
                else:
                    narrower.setdefault(name, (edges[at], []))[1].append(j)
        open_bins, width = narrower, wider
    return [found[j] for j in range(len(wanted))]


def cell_of(key: Column, splitters: list[str]) -> Column:
    """How many splitters are not above the key: looked up in two steps, each over about the root of their number."""
    if not splitters:
        return F.lit(0)
    stride = math.isqrt(len(splitters) - 1) + 1
    groups = [splitters[i:i + stride] for i in range(0, len(splitters), stride)]
    heads = F.array(*[F.lit(g[0]) for g in groups[1:]]) if len(groups) > 1 else F.array().cast("array<string>")
    group = F.size(F.filter(heads, lambda s: s <= key))
    rest = F.array(*[F.array(*[F.lit(s) for s in g]) for g in groups])
    return (group * stride + F.size(F.filter(F.get(rest, group), lambda s: s <= key))).cast("int")


def shard(rows: DataFrame, n_shards: int, rows_per_cell: int = ROWS_PER_CELL) -> DataFrame:
    """`rows` has columns key and size beside any others; adds shard and slot, gapless from 0 in each shard."""
    total, count = rows.agg(F.coalesce(F.sum("size"), F.lit(0)), F.count("*")).first()
    per_shard = max(4, math.ceil(count / (n_shards * rows_per_cell)))
    cells = n_shards * per_shard
    each = total / cells
    wanted = [(each * j, each * (CELL_TOLERANCE if j % per_shard else SHARD_TOLERANCE)) for j in range(1, cells)]
    splitters = find_splitters(rows.select("key", "size"), wanted) if count else []
    celled = rows.withColumn("_cell", cell_of(F.col("key"), splitters))
    held = dict(celled.groupBy("_cell").count().collect())  # at most one row for each cell
    offsets, running = [], 0
    for c in range(cells):
        running = 0 if c % per_shard == 0 else running
        offsets.append(running)
        running += held.get(c, 0)
    order = [F.col(c) for c in ("key", *(["doc_id"] if "doc_id" in rows.columns else []))]
    place = F.row_number().over(Window.partitionBy("_cell").orderBy(*order)) - 1
    start = F.get(F.array(*[F.lit(n).cast("long") for n in offsets]), F.col("_cell"))
    return (celled.withColumn("slot", (place + start).cast("long"))
            .withColumn("shard", F.floor(F.col("_cell") / per_shard).cast("int")).drop("_cell"))


def shard_documents(docs: DataFrame, n_shards: int = 16) -> DataFrame:
    """All columns of the documents with shard and slot added; clashing columns of the input are replaced."""
    own = docs.drop("shard", "slot", "key", "size")
    keyed = own.withColumns({"key": sort_key(text_crc(F.col("text")), F.col("doc_id")), "size": text_size(F.col("text"))})
    return shard(keyed, n_shards).drop("key", "size")


def op6_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(
        "doc_id", text_size(F.col("text")).alias("size"), text_crc(F.col("text")).alias("text_crc32"))
    slim = settle(docs, "sharding").withColumn("key", sort_key(F.col("text_crc32"), F.col("doc_id")))
    return shard(slim, 16).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot",
        F.lit(None).cast("int").alias("grown_shard"))
