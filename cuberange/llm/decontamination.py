"""Benchmark decontamination: BM25 retrieval by block-max WAND, then overlap checks.

An inverted index holds the test items.  Each text is cut into overlapping passages, twice the longest item long, so
every occurrence of an item lies whole in some passage.  A passage is a query; its BM25 score against an item is
divided by the item's score for its own words, so one threshold serves short and long items.  Passages of a whole
batch go through three steps together, which find exactly the pairs at or above the threshold, each on what the
step before could not rule out:

* essential words: for no item do all other words reach the threshold, so passages without an essential one are out;
  short and common words become inessential first;
* upper bounds: the best impacts of the passage's words over all items first; then the blocks that its essential
  words' lists lead to, each with the best impacts inside it, so that blocks that cannot hold an item at the threshold
  are skipped, and blocks that only other words know are never looked at;
* exact scores of the items of the blocks that are left.

Lists are sparse: a word has an entry for each block of items that holds it, no more.  Word statistics are those of all
items, however many indexes these are spread over.

A pair counts as a leak when word triples of both parts of the item, question (all but the last sentence) and answer
(the last), are found in the passage.

Defined cases: null, empty and wordless texts are clean; items without words match nothing; an empty benchmark
leaves all clean; repeated items are reported each under its own id, those without an id under null, which comes last;
repeated rows are judged each for itself; very long texts are read whole, passage by passage; other columns are not read,
or kept as they are where rows are filtered.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import received, send, settle, table
from .words import large_strings, letters_only, rebatch, split_words

K1, B = 1.2, 0.75
THRESHOLD = 0.7
OVERLAP = 0.6
BLOCK = 8
#: Block entries that are looked at together.
ENTRIES_AT_ONCE = 1_000_000
#: Items in one index; a larger benchmark is searched index by index.
ITEMS_PER_INDEX = 20_000
RESULT = "doc_id long, item_id long, score double"
_WORD = re.compile(r"[^\W_]+")


def words_of(text: str | None) -> list[str]:
    return _WORD.findall((text or "").lower())


def parts(text: str) -> tuple[list[str], list[str]]:
    """(question, answer) words: the last sentence is the answer; a lone sentence is cut after two thirds.  Each
    part has three words at least where the item has; they may then share some."""
    sentences = [w for w in (words_of(s) for s in re.split(r"(?<=[.!?])\s+", text or "")) if w]
    words = [w for s in sentences for w in s]
    cut = len(words) - len(sentences[-1]) if len(sentences) > 1 else (2 * len(words) + 2) // 3
    return words[:max(3, cut)], words[min(cut, max(0, len(words) - 3)):]


def triples(words: list[str], size: int = 3) -> set[tuple[str, ...]]:
    size = min(size, len(words))
    return {tuple(words[i:i + size]) for i in range(len(words) - size + 1)} if words else set()


class ItemIndex:
    """`statistics`: number of items, their mean length in words, and in how many each word occurs; those of `items`
    if there are no others."""

    def __init__(self, items: list[tuple[int, str]], threshold: float = THRESHOLD, statistics: tuple[int, float, dict[str, int]] | None = None):
        self.threshold = threshold
        kept = [(i, w, parts(t)) for i, t in items if (w := words_of(t))]
        kept.sort(key=lambda x: (x[0] is None, x[0]))
        self.ids = [k[0] for k in kept]
        self.parts = [tuple(triples(p) for p in k[2]) for k in kept]
        self.short = any(len(k[1]) < 3 for k in kept)
        self.passage = 2 * max((len(k[1]) for k in kept), default=1)
        self.vocabulary: dict[str, int] = {}
        counts = []
        for _, words, _ in kept:
            tf: dict[int, int] = {}
            for w in words:
                t = self.vocabulary.setdefault(w, len(self.vocabulary))
                tf[t] = tf.get(t, 0) + 1
            counts.append(tf)
        n = len(kept)
        if statistics is None:
            of_all, mean = n, sum(len(k[1]) for k in kept) / max(1, n)
            df = np.zeros(len(self.vocabulary))
            for tf in counts:
                df[list(tf)] += 1
        else:
            of_all, mean = statistics[:2]
            df = np.array([statistics[2][w] for w in self.vocabulary], dtype=float)
        idf = np.log1p((of_all - df + 0.5) / (df + 0.5))
        self.postings: list[list[tuple[int, float]]] = [[] for _ in self.vocabulary]
        self.blocks = -(-n // BLOCK)
        tiles: dict[int, np.ndarray] = {}
        for item, (tf, (_, words, _)) in enumerate(zip(counts, kept)):
            raw = {t: idf[t] * f * (K1 + 1) / (f + K1 * (1 - B + B * len(words) / mean)) for t, f in tf.items()}
            own, block = sum(raw.values()), item // BLOCK
            for t, v in raw.items():
                self.postings[t].append((item, v / own))
                tiles.setdefault(t * self.blocks + block, np.zeros(BLOCK))[item % BLOCK] = v / own
        self.best = np.array([max(v for _, v in p) for p in self.postings])
        #: The impacts of one word on one block of items; the last tile stands for none.
        self.tile_keys = np.array(sorted(tiles), dtype=np.int64)
        self.tiles = np.array([*(tiles[k] for k in self.tile_keys.tolist()), np.zeros(BLOCK)])
        self.tile_max = self.tiles.max(axis=1)
        #: Where the blocks of each word begin among the tiles.
        self.first = np.searchsorted(self.tile_keys, np.arange(len(self.vocabulary) + 1) * self.blocks)
        # Commonest and shortest words stay inessential while, for every item, they sum to less than the threshold.
        self.essential = np.ones(len(self.vocabulary), dtype=bool)
        slack = np.full(n, threshold * (1 - 1e-9))
        for w, t in sorted(self.vocabulary.items(), key=lambda x: (-df[x[1]], len(x[0]), x[0])):
            if all(slack[i] > v for i, v in self.postings[t]):
                for i, v in self.postings[t]:
                    slack[i] -= v
                self.essential[t] = False
        self.words = pa.array(list(self.vocabulary), pa.large_string())

    def search(self, terms: np.ndarray, starts: np.ndarray) -> list[tuple[int, int, float]]:
        """(passage, item, score) of all pairs at or above the threshold.  `terms` holds the distinct words of all
        passages, laid end to end; `starts` says where each begins."""
        out: list[tuple[int, int, float]] = []
        need = self.threshold - 1e-9
        sizes = np.diff(np.append(starts, len(terms)))
        rough = np.flatnonzero(np.add.reduceat(self.best[terms], starts) >= need) if len(starts) else starts
        # Passages at a time, by how many block entries their essential words lead to.
        leads = np.where(self.essential, np.diff(self.first), 0)[terms]
        load = np.cumsum(np.add.reduceat(leads, starts)[rough]) if len(rough) else rough
        for chunk in np.split(rough, np.flatnonzero(np.diff(load // ENTRIES_AT_ONCE)) + 1):
            if not len(chunk):
                continue
            flat, _ = self._laid(starts[chunk], sizes[chunk])
            passage = np.repeat(np.arange(len(chunk)), sizes[chunk])
            lead = self.essential[terms[flat]]
            word, passage = terms[flat][lead], passage[lead]
            entry, _ = self._laid(self.first[word], self.first[word + 1] - self.first[word])
            block = self.tile_keys[entry] - np.repeat(word, self.first[word + 1] - self.first[word]) * self.blocks
            pairs = np.unique(np.repeat(passage, self.first[word + 1] - self.first[word]) * self.blocks + block)
            which, block = chunk[pairs // self.blocks], pairs % self.blocks
            bound = np.zeros(0)
            for part in np.array_split(np.arange(len(pairs)), max(1, -(-int(sizes[which].sum()) // ENTRIES_AT_ONCE))):
                if len(part):
                    at, begin = self._tiles_of(terms, starts[which[part]], sizes[which[part]], block[part])
                    bound = np.append(bound, np.add.reduceat(self.tile_max[at], begin))
            which, block = which[bound >= need], block[bound >= need]
            if not len(which):
                continue
            at, begin = self._tiles_of(terms, starts[which], sizes[which], block)
            score = np.add.reduceat(self.tiles[at], begin, axis=0)
            for i, j in zip(*np.nonzero(score >= need)):
                out.append((int(which[i]), int(block[i]) * BLOCK + int(j), float(score[i, j])))
        return out

    def _tiles_of(self, terms: np.ndarray, starts: np.ndarray, sizes: np.ndarray, block: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The tiles of all words of some passages, each on its block, and where each passage's begin."""
        flat, begin = self._laid(starts, sizes)
        keys = terms[flat] * self.blocks + np.repeat(block, sizes)
        at = np.minimum(np.searchsorted(self.tile_keys, keys), len(self.tile_keys) - 1)
        return np.where(self.tile_keys[at] == keys, at, len(self.tile_keys)), begin

    @staticmethod
    def _laid(starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Indexes of several stretches end to end, and where each begins among them."""
        begin = np.cumsum(sizes) - sizes
        return np.arange(sizes.sum()) + np.repeat(starts - begin, sizes), begin

    def leaks(self, texts: pa.Array) -> list[tuple[int, int, float]]:
        """(row, item number, best score) of every verified pair in a batch of texts."""
        if not self.ids:
            return []
        codes, distinct, offsets = split_words(letters_only(texts, digits=True))
        if not len(codes):
            return []
        term_of = pc.index_in(distinct, value_set=self.words).fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
        terms = term_of[codes]
        row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
        half = self.passage // 2
        # Halves are numbered over the batch; passage h is halves h and h+1 of one text.
        halves = np.maximum(1, -(-np.diff(offsets) // half))
        first_half = np.concatenate([[0], np.cumsum(halves)])
        half_no = first_half[row] + (np.arange(len(codes)) - offsets[row]) // half
        known = terms >= 0
        if not known.any():
            return []
        hot = np.zeros(first_half[-1] + 1, dtype=bool)
        hot[half_no[known][self.essential[terms[known]]]] = True
        live = hot | np.concatenate([hot[1:], [False]])
        if not live.any():
            return []
        pair_half = np.concatenate([half_no[known], half_no[known] - 1])
        pair_term = np.concatenate([terms[known]] * 2)
        owner = np.concatenate([row[known]] * 2)
        ok = (pair_half >= first_half[owner]) & live[np.maximum(pair_half, 0)]
        if not ok.any():
            return []
        keys = np.sort(pair_half[ok] * len(self.vocabulary) + pair_term[ok])
        keys = keys[np.concatenate([[True], keys[1:] != keys[:-1]])]
        passage, term = keys // len(self.vocabulary), keys % len(self.vocabulary)
        starts = np.flatnonzero(np.concatenate([[True], passage[1:] != passage[:-1]]))
        best: dict[tuple[int, int], float] = {}
        seen: dict[int, set] = {}
        for number, item, score in self.search(term, starts):
            h = int(passage[starts[number]])
            r = int(np.searchsorted(first_half, h, side="right") - 1)
            if h not in seen:
                a = offsets[r] + (h - first_half[r]) * half
                span = distinct.take(pa.array(codes[a:min(a + 2 * half, offsets[r + 1])])).to_pylist()
                seen[h] = triples(span) | (triples(span, 1) | triples(span, 2) if self.short else set())
            if all(not p or len(p & seen[h]) >= OVERLAP * len(p) for p in self.parts[item]):
                best[r, item] = max(best.get((r, item), 0.0), score)
        return [(r, i, s) for (r, i), s in sorted(best.items())]


def item_indexes(benchmark: DataFrame, threshold: float = THRESHOLD, items_per_index: int = ITEMS_PER_INDEX) -> list:
    """Broadcast indexes over all items.  An index goes to every task, so each is built from a bounded number of
    items; a benchmark of any size is searched in as many indexes as that takes, with the words' statistics over all."""
    spark = benchmark.sparkSession
    out, after = [], None
    ordered = benchmark.groupBy("item_id", "text").count().orderBy("item_id", "text")
    totals = counted = None

    def split(batches):
        for batch in batches:
            for text in batch.column("text").to_pylist():
                if words := words_of(text):
                    yield pa.RecordBatch.from_pydict({"word": [None, *sorted(set(words))], "n": [len(words), *[1] * len(set(words))]}, schema=pa.schema([("word", pa.string()), ("n", pa.int64())]))

    while True:
        part = ordered if after is None else ordered.where(_beyond(*after))
        rows = [(r[0], r[1]) for r in part.limit(items_per_index).collect()]
        statistics = None
        if after is not None or len(rows) == items_per_index:
            if counted is None:
                counted = settle(ordered.select("text").mapInArrow(split, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"), F.count("*").alias("k")), "benchmark-words")
                whole = counted.where(F.col("word").isNull()).first()
                totals = (whole.k, whole.n / whole.k) if whole else (0, 0.0)
            mine = {w for _, text in rows for w in words_of(text)}
            if mine:
                held = spark.createDataFrame([(w,) for w in sorted(mine)], "word string")
                statistics = (*totals, {r.word: r.n for r in counted.join(held, "word").collect()})
        if rows or not out:
            out.append(send(spark, ItemIndex(rows, threshold, statistics)))
        if len(rows) < items_per_index:
            return out
        after = rows[-1]


def _beyond(item_id: int | None, text: str | None) -> Column:
    """Items after this one by id and text, nulls first; an id may have more texts than a page holds."""
    def later(name, value):
        return F.col(name).isNotNull() if value is None else F.col(name) > value
    return later("item_id", item_id) | (F.col("item_id").eqNullSafe(F.lit(item_id)) & later("text", text))


def _found(indexes: list, batch: pa.RecordBatch) -> list[dict[int, float]]:
    """For each row of a batch the leaked items with their scores."""
    texts = large_strings(batch.column("text"))
    found: list[dict[int, float]] = [{} for _ in range(len(texts))]
    for index in indexes:
        for r, item, score in index.leaks(texts):
            found[r][index.ids[item]] = max(score, found[r].get(index.ids[item], 0.0))
    return found


def contaminated(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD,
                 items_per_index: int = ITEMS_PER_INDEX) -> DataFrame:
    """doc_id, contaminated (0 or 1), item_ids (ascending), n_items and score (best) for every row of `docs`."""
    indexes = item_indexes(benchmark, threshold, items_per_index)

    def run(batches):
        mine = [received(i) for i in indexes]
        for batch in rebatch(batches):
            found = _found(mine, batch)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array([int(bool(f)) for f in found], pa.int32()), pa.array([len(f) for f in found], pa.int64()),
                 pa.array([sorted(f, key=lambda i: (i is None, i)) for f in found], pa.list_(pa.int64())), pa.array([max(f.values(), default=0.0) for f in found], pa.float64())],
                ["doc_id", "contaminated", "n_items", "item_ids", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, contaminated int, n_items long, item_ids array<long>, score double")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of `docs`, all columns, that hold no test item; decided row by row, so nothing is shuffled."""
    indexes = item_indexes(benchmark)

    def run(batches):
        mine = [received(i) for i in indexes]
        for batch in rebatch(batches):
            yield batch.filter(pa.array([not f for f in _found(mine, batch)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
