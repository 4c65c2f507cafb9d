"""Repeated runs of lines, found through a distributed suffix array and deleted but for the first copy
(JVM side only).

Each text is a sequence of line ids.  Only lines that occur twice or more matter; unique ones cut a text into
islands.  Prefix doubling ranks the suffixes: level k holds, for every place, the rank of its first 2**k lines among
all such stretches that occur at least twice; level k+1 ranks pairs of level-k ranks.  Ranks come from a range-sorted
table of the distinct pairs, so a stretch with a third of all rows behind it is one key there.  Places with equal
rank at a level are one interval of the suffix array with that much common prefix.

A run is deleted when it has MIN_WORDS words or more and an earlier copy (by id, then line number).  A maximal run
is the union of its shortest stretches of MIN_WORDS words, counted forward from each of its lines and backward from
each; a stretch of m lines is one interval, named by the ranks of the two halves of a power of two that cover it.
All places of an interval but its first lose their lines.

Defined cases: null text stays null; lines are compared byte for byte, without the line feed; empty lines have no words
but belong to the runs around them; rows with the same id and text are one document and share its fate; a document
all of whose lines go keeps an empty text; null ids sort first; very long texts are rows of lines like others; columns
of any name are kept, but n_lines and lines_removed, which dedup_lines replaces.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import settle, table

MIN_WORDS = 50
WORD = r"[^\x20\x09-\x0D]+"
DOC = ["_d", "_t"]


def _keyed(docs: DataFrame) -> DataFrame:
    return docs.withColumns({"_d": F.coalesce(F.col("doc_id"), F.lit(-(1 << 63)).cast("long")), "_t": F.xxhash64("text")})


def _ranked(keys: DataFrame, columns: list[str]) -> DataFrame:
    """`keys`, distinct rows, with their rank r from 0 in the order of `columns`: sorted by ranges, numbered inside
    each range, shifted by the sizes of the ranges before."""
    spark = keys.sparkSession
    dealt = settle(keys.repartitionByRange(*columns).withColumn("_p", F.spark_partition_id()), "lines-ranges")
    shifts, before = [], 0
    for p, n in sorted(dealt.groupBy("_p").count().collect()):
        shifts.append((p, before))
        before += n
    shift = F.broadcast(spark.createDataFrame(shifts, "_p int, _shift long"))
    inside = F.row_number().over(Window.partitionBy("_p").orderBy(*columns)) - 1
    return dealt.withColumn("r", inside).join(shift, "_p").withColumn("r", F.col("r") + F.col("_shift")).select(*columns, "r")


def _stretches(rows: DataFrame, min_words: int) -> DataFrame:
    """Shortest stretches of at least `min_words` words: _d, _t, s (first line), m (number of lines)."""
    longest = rows.agg(F.coalesce(F.max("w"), F.lit(0))).first()[0]
    by_line = Window.partitionBy(*DOC).orderBy("n")
    island = Window.partitionBy(*DOC, "_i")
    out = rows.withColumn("_i", F.col("n") - F.row_number().over(by_line))
    out = out.withColumn("_s", F.sum("w").over(island.orderBy("n").rowsBetween(Window.unboundedPreceding, 0)))
    out = out.withColumns({"_p": F.col("_s") - F.col("w"), "_first": F.min("n").over(island), "_last": F.max("n").over(island),
                           "_total": F.sum("w").over(island)})
    out = out.withColumn("_q", F.col("_total") - F.col("_s"))
    ahead = (min_words, min_words + longest)
    out = out.withColumn("_end", F.min("n").over(island.orderBy("_p").rangeBetween(*ahead)))
    out = out.withColumn("_begin", F.max("n").over(island.orderBy("_q").rangeBetween(*ahead)))
    end = F.coalesce("_end", F.when(F.col("_total") - F.col("_p") >= min_words, F.col("_last") + 1))
    begin = F.coalesce(F.col("_begin") + 1, F.when(F.col("_s") >= min_words, F.col("_first")))
    both = F.array(F.struct(F.col("n").alias("s"), (end - F.col("n")).alias("m")),
                   F.struct(begin.alias("s"), (F.col("n") + 1 - begin).alias("m")))
    return (out.select(*DOC, F.explode(both).alias("x")).select(*DOC, "x.s", "x.m")
            .where(F.col("s").isNotNull() & F.col("m").isNotNull()).distinct())


def repeated_lines(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """_d, _t and the array of line numbers to delete, for documents that have any."""
    lines = _keyed(docs.where(F.col("text").isNotNull()).select("doc_id", "text")).select(*DOC, F.posexplode(F.split("text", "\n", -1)).alias("n", "line"))
    lines = settle(lines.select(*DOC, "n", F.size(F.regexp_extract_all("line", F.lit(WORD), F.lit(0))).cast("long").alias("w"),
                                F.unhex(F.md5("line")).alias("h")), "lines")
    # Identical rows would otherwise count as copies of one another.
    lines = lines.dropDuplicates([*DOC, "n"])
    again = lines.groupBy("h").count().where(F.col("count") > 1).select("h")
    rows = settle(lines.join(_ranked(again, ["h"]), "h").select(*DOC, "n", "w", "r"), "lines-repeated")
    wanted = settle(_stretches(rows, min_words).withColumn("k", F.length(F.bin("m")) - 1), "lines-stretches")
    top = wanted.agg(F.max("k")).first()[0]
    if top is None:
        return rows.select(*DOC, F.array("n").alias("gone")).limit(0)
    levels = [rows.select(*DOC, "n", "r")]
    for k in range(top):
        at = Window.partitionBy(*DOC).orderBy("n").rangeBetween(1 << k, 1 << k)
        pairs = levels[-1].withColumn("r2", F.first("r").over(at)).where(F.col("r2").isNotNull()).withColumnRenamed("r", "r1")
        pairs = settle(pairs, "lines-pairs")
        twice = pairs.groupBy("r1", "r2").count().where(F.col("count") > 1).select("r1", "r2")
        levels.append(settle(pairs.join(_ranked(twice, ["r1", "r2"]), ["r1", "r2"]).select(*DOC, "n", "r"), "lines-level"))
    ranks = reduce(DataFrame.unionByName, [x.withColumn("k", F.lit(k)) for k, x in enumerate(levels)])
    head = ranks.select(*DOC, "k", F.col("n").alias("s"), F.col("r").alias("r1"))
    tail = ranks.select(*DOC, "k", F.col("n").alias("_at"), F.col("r").alias("r2"))
    half = F.element_at(F.array(*[F.lit(1 << k) for k in range(top + 1)]), F.col("k") + 1)
    named = (wanted.withColumn("_at", F.col("s") + F.col("m") - half)
             .join(head, [*DOC, "k", "s"]).join(tail, [*DOC, "k", "_at"]).select(*DOC, "s", "m", "r1", "r2"))
    named = settle(named, "lines-named")
    place = F.struct(*DOC, "s")
    first = named.groupBy("m", "r1", "r2").agg(F.min(place).alias("_first"), F.count("*").alias("_n")).where(F.col("_n") > 1).drop("_n")
    later = named.join(first, ["m", "r1", "r2"]).where(place != F.col("_first"))
    return (later.select(*DOC, F.explode(F.sequence("s", F.col("s") + F.col("m") - 1)).alias("n")).distinct()
            .groupBy(*DOC).agg(F.collect_list(F.col("n").cast("int")).alias("gone")))


def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """All columns of `docs` with text less later copies, n_lines and lines_removed added (clashing ones replaced)."""
    kept = [c for c in docs.columns if c not in ("n_lines", "lines_removed")]
    rows = _dedup(docs, min_words)
    return rows.select(*[F.col("text") if c == "text" else F.col("_row").getField(c).alias(c) for c in kept], "n_lines", "lines_removed")


def _dedup(docs: DataFrame, min_words: int) -> DataFrame:
    """_row (all columns as they were), text less later copies, n_lines and lines_removed.  Packed into one column, what
    `docs` has beside id and text cannot clash with names used here."""
    own = _keyed(docs.select("doc_id", "text", F.struct(*docs.columns).alias("_row")))
    gone = repeated_lines(docs, min_words)
    lines = F.split("text", "\n", -1)
    kept = F.transform(F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), F.col("gone")), lambda i: F.get(lines, i))
    return (own.join(gone, DOC, "left")
            .withColumns({"n_lines": F.coalesce(F.size(lines), F.lit(0)).cast("long"), "lines_removed": F.coalesce(F.size("gone"), F.lit(0)).cast("long")})
            .withColumn("n_lines", F.when(F.col("text").isNull(), F.lit(0).cast("long")).otherwise(F.col("n_lines")))
            .withColumn("lines_removed", F.when(F.col("gone").isNull(), F.lit(0).cast("long")).otherwise(F.col("lines_removed")))
            .withColumn("text", F.when(F.col("gone").isNull(), F.col("text")).otherwise(F.array_join(kept, "\n")))
            .select("_row", "text", "n_lines", "lines_removed"))


def cleaned(docs: DataFrame) -> DataFrame:
    """The columns of `docs` with later copies of runs gone and n_chars following; documents that lose all their
    lines are gone too."""
    rows = _dedup(docs, MIN_WORDS).where((F.col("lines_removed") == 0) | (F.col("lines_removed") < F.col("n_lines")))

    def column(name):
        was = F.col("_row").getField(name)
        if name == "text":
            return F.col("text")
        if name == "n_chars":
            return F.when(F.col("lines_removed") > 0, F.length("text").cast(docs.schema[name].dataType)).otherwise(was).alias(name)
        return was.alias(name)

    return rows.select(*[column(c) for c in docs.columns])


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))


ORACLE = r"""
WITH l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS n
  FROM documents WHERE text IS NOT NULL),
w AS (SELECT *, len(regexp_extract_all(line, '[^\x20\x09-\x0D]+')) AS w, count(*) OVER (PARTITION BY line) AS c FROM l),
s AS (SELECT *, sum(w) OVER (PARTITION BY doc_id ORDER BY n) AS t,
  sum(CASE WHEN c = 1 THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY n) AS cuts FROM w),
x AS (
  SELECT a.doc_id, a.n AS s, min(b.n) AS e FROM s a JOIN s b ON a.doc_id = b.doc_id AND b.n >= a.n AND a.cuts = b.cuts AND a.c > 1 AND b.c > 1
    AND b.t - a.t + a.w >= 50 GROUP BY ALL
  UNION
  SELECT b.doc_id, max(a.n) AS s, b.n AS e FROM s a JOIN s b ON a.doc_id = b.doc_id AND b.n >= a.n AND a.cuts = b.cuts AND a.c > 1 AND b.c > 1
    AND b.t - a.t + a.w >= 50 GROUP BY b.doc_id, b.n),
y AS (SELECT x.doc_id, x.s, x.e, string_agg(l.line, chr(10) ORDER BY l.n) AS body FROM x JOIN l ON l.doc_id = x.doc_id AND l.n BETWEEN x.s AND x.e GROUP BY ALL),
z AS (SELECT *, row_number() OVER (PARTITION BY body ORDER BY doc_id, s) AS k FROM y),
g AS (SELECT DISTINCT l.doc_id, l.n FROM z JOIN l ON l.doc_id = z.doc_id AND l.n BETWEEN z.s AND z.e WHERE k > 1)
SELECT d.doc_id,
  CASE WHEN d.text IS NULL THEN NULL ELSE coalesce((SELECT string_agg(l.line, chr(10) ORDER BY l.n) FROM l WHERE l.doc_id = d.doc_id
    AND NOT EXISTS (SELECT 1 FROM g WHERE g.doc_id = l.doc_id AND g.n = l.n)), '') END AS text,
  (SELECT count(*) FROM l WHERE l.doc_id = d.doc_id)::BIGINT AS n_lines,
  (SELECT count(*) FROM g WHERE g.doc_id = d.doc_id)::BIGINT AS lines_removed
FROM documents d
"""
