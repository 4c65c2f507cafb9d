"""Best-fit packing of token sequences in bounded space.

Documents become token ids plus an end id; longer ones are cut into full pieces from the back, so only a first
piece may be short.  Pieces (a few numbers each, no text) are dealt out at random by a hash and packed online: a
fixed number of bins is open, a bitset keyed by free space finds the tightest bin that fits, and when none fits and
all places are taken the fullest bin closes.  Bins still open at the end of a task are handed to a second, much
smaller round, which packs the leftovers of 32 tasks together.

Defined cases: null text counts as empty and gives one piece, the end id; repeated rows are packed each for
itself; an empty table gives no rows.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import settle, table
from .words import large_strings, rebatch

CAPACITY = 1024
END_ID = 2
OPEN_BINS = 8192
TASKS_TOGETHER = 32
SPECIAL = "<|endoftext|>"
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def encoder(vocabulary: str = "byte_bpe_50k"):
    """text -> ids.  The same vocabulary and splitting rule serve two libraries with equal ids; the faster one
    takes ordinary text, the other texts that hold a special token's string or that the first refuses."""
    import base64

    from cuberange import _tokenizer_assets
    import tiktoken

    with open(_tokenizer_assets.path(f"{vocabulary}.tiktoken"), "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    slow = []

    def encode(text: str):
        if SPECIAL not in text:
            try:
                return fast.encode_ordinary(text)
            except BaseException as error:  # its engine reports refusals as panics
                if isinstance(error, (KeyboardInterrupt, SystemExit, MemoryError)):
                    raise
        if not slow:
            from tokenizers import Tokenizer
            slow.append(Tokenizer.from_file(_tokenizer_assets.path(f"{vocabulary}.json")))
        return slow[0].encode(text, add_special_tokens=False).ids

    return encode


def token_pieces(docs: DataFrame, capacity: int = CAPACITY, vocabulary: str = "byte_bpe_50k") -> DataFrame:
    def run(batches):
        encode = None
        for batch in rebatch(batches):
            encode = encode or encoder(vocabulary)
            rows, piece, start, length, crc = [], [], [], [], []
            for i, text in enumerate(large_strings(batch.column("text")).to_pylist()):
                ids = np.array([*encode(text), END_ID], dtype="<u4")
                first = len(ids) % capacity or capacity
                cuts = [0, *range(first, len(ids) + 1, capacity)]
                for k in range(len(cuts) - 1):
                    rows.append(i)
                    piece.append(k)
                    start.append(cuts[k])
                    length.append(cuts[k + 1] - cuts[k])
                    crc.append(zlib.crc32(ids[cuts[k]:cuts[k + 1]].tobytes()))
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id").take(pa.array(rows, pa.int64())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()),
                 pa.array(length, pa.int64()), pa.array(crc, pa.int64())], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select("doc_id", "text").mapInArrow(run, PIECES)


class OpenBins:
    """At most `places` open bins; free space -> stack of bins, and one bit per free space in use."""

    def __init__(self, capacity: int, places: int):
        self.capacity, self.places = capacity, places
        self.stacks: list[list[int]] = [[] for _ in range(capacity + 1)]
        self.bits, self.open, self.made = 0, 0, 0

    def _take(self, free: int) -> int:
        stack = self.stacks[free]
        name = stack.pop()
        if not stack:
            self.bits ^= 1 << free
        self.open -= 1
        return name

    def put(self, size: int) -> tuple[int, int]:
        """(bin, offset) of a piece."""
        fitting = self.bits >> size
        if fitting:
            free = size + (fitting & -fitting).bit_length() - 1
            name = self._take(free)
        else:
            if self.open == self.places:
                self._take((self.bits & -self.bits).bit_length() - 1)
            free, name = self.capacity, self.made
            self.made += 1
        left = free - size
        if left:
            self.stacks[left].append(name)
            self.bits |= 1 << left
            self.open += 1
        return name, self.capacity - free

    def still_open(self) -> set[int]:
        return {name for stack in self.stacks for name in stack}


PACKED = PIECES + ", sequence_id long, offset long, task int"


def _pack(pieces: DataFrame, round_no: int, capacity: int, places: int) -> DataFrame:
    """Packs each partition as it is.  In round 0 pieces of bins that stay open come back without a sequence."""
    columns = ["doc_id", "piece", "start", "length", "ids_crc32"]

    def run(batches):
        from pyspark import TaskContext

        task = TaskContext.get().partitionId()
        bins, names, offsets, kept = OpenBins(capacity, places), [], [], []
        for batch in batches:
            batch = batch.select(columns)
            placed = [bins.put(n) for n in batch.column("length").to_pylist()]
            names.append(np.array([p[0] for p in placed], dtype=np.int64))
            offsets.append(np.array([p[1] for p in placed], dtype=np.int64))
            kept.append(batch)
        left = np.array(sorted(bins.still_open()) if round_no == 0 else [], dtype=np.int64)
        for batch, name, offset in zip(kept, names, offsets):
            gone = np.isin(name, left)
            sequence = (np.int64(round_no) << 62) | (np.int64(task) << 36) | name
            yield pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array(sequence, mask=gone), pa.array(offset, mask=gone),
                 pa.array(np.full(len(name), task, dtype=np.int32))], [*columns, "sequence_id", "offset", "task"])

    return pieces.select(*columns).mapInArrow(run, PACKED)


def pack(pieces: DataFrame, capacity: int = CAPACITY, open_bins: int = OPEN_BINS) -> DataFrame:
    """Adds sequence_id and offset to pieces (doc_id, piece, start, length, ids_crc32)."""
    order = F.xxhash64("doc_id", "piece", "ids_crc32")
    dealt = pieces.withColumn("_h", order).repartition("_h").sortWithinPartitions("_h", "doc_id", "piece").drop("_h")
    first = settle(_pack(dealt, 0, capacity, open_bins), "packing")
    left = (first.where(F.col("sequence_id").isNull()).withColumn("_g", (F.col("task") / TASKS_TOGETHER).cast("int"))
            .repartition("_g").sortWithinPartitions(F.desc("length"), "doc_id", "piece", "ids_crc32"))
    second = _pack(left, 1, capacity, 16 * open_bins)
    return first.where(F.col("sequence_id").isNotNull()).unionByName(second).drop("task")


def pack_documents(docs: DataFrame, capacity: int = CAPACITY, open_bins: int = OPEN_BINS) -> DataFrame:
    return pack(token_pieces(docs, capacity), capacity, open_bins)


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))
