"""Approximate nearest neighbours by cross-polytope hashing.

Vectors are turned by fast pseudo-rotations (three rounds of random signs and a Hadamard transform) and go to the
bucket of the nearest signed axis, once per table.  A query looks into several buckets of each table, those whose
axes are nearest to it; candidates found there are ranked exactly, by inner product in double precision on the
original vectors.  Buckets and query groups beyond a size are split by a hash of the id, so no task grows with them.
A query that finds fewer than k candidates then looks into all buckets of one table, which hold every vector.

Defined cases: vectors that are null, zero, or hold null or non-finite components take no part, neither do rows with a
null id or of another than the commonest length; rows that repeat an id count once, with the least vector; an empty
table gives no rows; ties go to the smaller id.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import settle, table

TABLES, PROBES, SEED = 8, 16, 7
SPLIT_ROWS = 4096
FOUND = "query_id long, vec_id long, score double"


def clean_vectors(df: DataFrame, vector: str = "embedding") -> DataFrame:
    """vec_id and v (array<double>) of the rows that take part."""
    v = F.col(vector).cast("array<double>")
    big = F.lit(float("inf"))
    fine = (F.col("vec_id").isNotNull() & v.isNotNull() & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < big))
            & F.exists(v, lambda x: x != 0))
    rows = df.where(fine).select("vec_id", v.alias("v"))
    size = rows.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), F.desc("d")).first()
    rows = rows.where(F.size("v") == (size.d if size else 0))
    return rows.groupBy("vec_id").agg(F.min("v").alias("v"))


def matrix(column, size: int) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, size)


def rotated(x: np.ndarray, signs: np.ndarray) -> np.ndarray:
    """Pseudo-rotations of the rows of `x`, padded to a power of two, for one table's three sign vectors."""
    width = signs.shape[1]
    out = np.zeros((len(x), width))
    out[:, :x.shape[1]] = x / np.linalg.norm(x, axis=1, keepdims=True)
    for s in signs:
        out = out * s
        h = 1
        while h < width:
            out = out.reshape(len(x), -1, 2, h)
            out = np.stack([out[:, :, 0] + out[:, :, 1], out[:, :, 0] - out[:, :, 1]], axis=2).reshape(len(x), width)
            h *= 2
        out /= np.sqrt(width)
    return out


def sign_tables(size: int, tables: int, seed: int) -> np.ndarray:
    width = 1 << max(1, (size - 1).bit_length())
    return np.random.default_rng(seed).choice([-1.0, 1.0], size=(tables, 3, width))


def bucketed(rows: DataFrame, signs: np.ndarray, probes: int, name: str, size: int) -> DataFrame:
    """(tab, bucket, <name>, v): each vector's `probes` nearest signed axes in every table."""
    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            x = matrix(batch.column("v"), size)
            tabs, buckets, at = [], [], []
            for t, s in enumerate(signs):
                y = rotated(x, s)
                y = np.concatenate([y, -y], axis=1)
                many = min(probes, y.shape[1])
                near = y.argmax(axis=1)[:, None] if many == 1 else np.argpartition(-y, many - 1, axis=1)[:, :many]
                buckets.append(near.ravel())
                tabs.append(np.full(near.size, t))
                at.append(np.repeat(np.arange(len(x)), many))
            rows_ = pa.array(np.concatenate(at))
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.concatenate(tabs).astype(np.int32)), pa.array(np.concatenate(buckets).astype(np.int32)),
                 batch.column(0).take(rows_), batch.column(1).take(rows_)], ["tab", "bucket", name, "v"])

    return rows.select(F.col(rows.columns[0]).alias(name), "v").mapInArrow(run, f"tab int, bucket int, {name} long, v array<double>")


def ranked_in_bucket(size: int, k: int):
    def run(queries: pa.Table, vectors: pa.Table) -> pa.Table:
        out = [[], [], []]
        if queries.num_rows and vectors.num_rows:
            qid, y = queries.column("query_id").to_numpy(), matrix(queries.column("v"), size)
            vid, x = vectors.column("vec_id").to_numpy(), matrix(vectors.column("v"), size)
            step = max(1, 2_000_000 // len(x))
            for a in range(0, len(y), step):
                block = y[a:a + step] @ x.T
                block[qid[a:a + step, None] == vid[None, :]] = -np.inf
                if len(vid) > k:
                    least = -np.partition(-block, k - 1, axis=1)[:, k - 1]
                else:
                    least = np.full(len(block), -np.inf)
                # Ties at the edge all stay until they are ranked on exactly computed products.
                edge = np.where(np.isfinite(least), least - 1e-9 * (1 + np.abs(least)), -np.inf)
                for i in range(len(block)):
                    kept = np.flatnonzero((block[i] >= edge[i]) & (block[i] > -np.inf))
                    score = (x[kept] * y[a + i]).sum(axis=1)
                    order = np.lexsort((vid[kept], -score))[:k]
                    out[0].append(np.full(len(order), qid[a + i]))
                    out[1].append(vid[kept][order])
                    out[2].append(score[order])
        parts = [np.concatenate(o) if o else np.zeros(0) for o in out]
        return pa.table({"query_id": pa.array(parts[0].astype(np.int64)), "vec_id": pa.array(parts[1].astype(np.int64)), "score": pa.array(parts[2])})
    return run


def _candidates(queries: DataFrame, vectors: DataFrame, size: int, k: int) -> DataFrame:
    """Best k of each query in each bucket it looks into; both sides are (tab, bucket, id, v)."""
    def parts(side: DataFrame, name: str) -> DataFrame:  # a fixed number of buckets
        return side.groupBy("tab", "bucket").agg(F.ceil(F.count("*") / SPLIT_ROWS).alias(name))

    grid = parts(vectors, "vs").join(parts(queries, "qs"), ["tab", "bucket"])
    vectors = (vectors.join(F.broadcast(grid), ["tab", "bucket"]).withColumn("i", F.pmod(F.xxhash64("vec_id"), "vs"))
               .select("tab", "bucket", "i", F.explode(F.sequence(F.lit(0), F.col("qs") - 1)).alias("j"), "vec_id", "v"))
    queries = (queries.join(F.broadcast(grid), ["tab", "bucket"]).withColumn("j", F.pmod(F.xxhash64("query_id"), "qs"))
               .select("tab", "bucket", F.explode(F.sequence(F.lit(0), F.col("vs") - 1)).alias("i"), "j", "query_id", "v"))
    keys = ["tab", "bucket", "i", "j"]
    return queries.groupBy(*keys).cogroup(vectors.groupBy(*keys)).applyInArrow(ranked_in_bucket(size, k), FOUND)


def _best(found: DataFrame, k: int) -> DataFrame:
    once = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return once.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 20, tables: int = TABLES, probes: int = PROBES, seed: int = SEED) -> DataFrame:
    """query_id, rank, vec_id, score.  `vectors` and `queries` have vec_id and v, as clean_vectors() gives them; a
    query is not its own neighbour."""
    first = vectors.select(F.size("v").alias("d")).first()
    if first is None:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    size = first.d
    signs = sign_tables(size, tables, seed)
    indexed = settle(bucketed(vectors, signs, 1, "vec_id", size), "ann-index")
    best = settle(_best(_candidates(bucketed(queries, signs, probes, "query_id", size), indexed, size, k), k), "ann-best")
    enough = min(k, vectors.count() - 1)
    short = queries.join(best.where(F.col("rank") >= enough).select(F.col("query_id").alias("vec_id")), "vec_id", "left_anti")
    if enough > 0 and not short.isEmpty():
        rest = bucketed(short, signs[:1], 2 * signs.shape[2], "query_id", size)
        rest = _best(_candidates(rest, indexed.where(F.col("tab") == 0), size, k), k)
        done = best.join(short.select(F.col("vec_id").alias("query_id")), "query_id", "left_anti")
        best = done.unionByName(rest)
    return best.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op2_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = settle(clean_vectors(table(spark, sf_dir, "embeddings")), "ann-vectors")
    return nearest(vectors, vectors.where(F.col("vec_id") % 20 == 0))
