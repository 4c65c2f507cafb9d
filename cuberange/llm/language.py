"""Language identification by unigram pieces, summed over all segmentations.

Every language has a probability for each piece of a fixed public vocabulary.  A word's probability is the sum over
all ways to write it as pieces, by a forward pass; a text's is the product over its words.  Training runs
expectation-maximisation with forward and backward passes over word counts of a bounded sample: at most
ROWS_PER_LANGUAGE labelled rows of each language outside the held-out fold, chosen by a hash of the id, with all
their words.  Prediction reads every whole text.

Words are lower-cased runs of letters; those of over LONGEST letters go through the same passes in logarithms, whole.
Very long texts count whole; columns beside doc_id, text and lang are not read.  Defined cases: text null or without a
letter -> `und`, score 0; no training rows -> `und` everywhere; repeated rows get equal answers; of equally likely
languages the first by name wins.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import id_hash_mod, received, send, table
from .words import large_strings, letters_only, rebatch, split_words

ROWS_PER_LANGUAGE = 300
#: Words that go through the passes of training together.
WORDS_AT_ONCE = 20_000
LONGEST = 24
ROUNDS = 3
UNKNOWN = 1e-7
SMOOTHING = 0.01
WORD_START = "▁"


def public_pieces(vocabulary: str = "piece_bpe_32k.model") -> list[str]:
    """The vocabulary's pieces that are lower-case letters, with or without the word-start mark."""
    from cuberange import _tokenizer_assets
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(vocabulary))
    pieces = {model.id_to_piece(i) for i in range(model.get_piece_size())}
    return sorted(p for p in pieces if (b := p.removeprefix(WORD_START)).isalpha() and b == b.lower())


class PieceModel:
    """languages, and per piece (rows) and language (columns) a probability; two more rows stand for an unknown
    letter and for no piece at all."""

    def __init__(self, pieces: list[str], languages: list[str]):
        self.languages = languages
        self.number = {p: i for i, p in enumerate(pieces)}
        self.longest = max(map(len, pieces), default=1)
        self.unknown, self.nothing = len(pieces), len(pieces) + 1
        self.p = np.zeros((len(pieces) + 2, len(languages)))

    def lattice(self, words: list[str]) -> np.ndarray:
        """Piece numbers [word, start, length - 1] of words of one length."""
        size = len(words[0])
        out = np.full((len(words), size, min(self.longest, size)), self.nothing, dtype=np.int32)
        get, none, unknown = self.number.get, self.nothing, self.unknown
        for i in range(size):
            out[:, i, 0] = [get(w[i], unknown) for w in words]
            for n in range(2, min(self.longest, size - i) + 1):
                out[:, i, n - 1] = [get(w[i:i + n], none) for w in words]
        return out

    def forward(self, ids: np.ndarray) -> np.ndarray:
        """[word, end, language]: probability mass of all segmentations up to each place."""
        n, size, most = ids.shape
        a = np.zeros((size + 1, n, len(self.languages)))
        a[0] = 1.0
        for i in range(size):
            for k in range(min(most, size - i)):
                a[i + k + 1] += a[i] * self.p[ids[:, i, k]]
        return a

    def backward(self, ids: np.ndarray) -> np.ndarray:
        n, size, most = ids.shape
        b = np.zeros((size + 1, n, len(self.languages)))
        b[size] = 1.0
        for i in range(size - 1, -1, -1):
            for k in range(min(most, size - i)):
                b[i] += self.p[ids[:, i, k]] * b[i + k + 1]
        return b

    def in_logs(self, ids: np.ndarray, back: bool = False) -> np.ndarray:
        """forward() or backward() of words of any length, as logarithms."""
        n, size, most = ids.shape
        with np.errstate(divide="ignore"):
            p = np.log(self.p)
        out = np.full((size + 1, n, len(self.languages)), -np.inf)
        out[size if back else 0] = 0.0
        for i in range(size - 1, -1, -1) if back else range(size):
            for k in range(min(most, size - i)):
                here, there = (i, i + k + 1) if back else (i + k + 1, i)
                out[here] = np.logaddexp(out[here], out[there] + p[ids[:, i, k]])
        return out

    def shares(self, ids: np.ndarray):
        """(start, length - 1, share of the words' mass [word, language]) of each piece place."""
        with np.errstate(divide="ignore"):
            logs = ids.shape[1] > LONGEST + 1
            a, b = (self.in_logs(ids), self.in_logs(ids, True)) if logs else (self.forward(ids), self.backward(ids))
            for i in range(ids.shape[1]):
                for k in range(min(ids.shape[2], ids.shape[1] - i)):
                    p = self.p[ids[:, i, k]]
                    yield i, k, np.exp(a[i] + np.log(p) + b[i + k + 1] - a[-1]) if logs else a[i] * p * b[i + k + 1] / a[-1]

    def fit(self, words: list[str], counts: np.ndarray) -> None:
        """counts [word, language]."""
        by_size: dict[int, list[int]] = {}
        names = [WORD_START + w for w in words]
        for i, w in enumerate(names):
            by_size.setdefault(len(w), []).append(i)
        parts = [rows[s:s + WORDS_AT_ONCE] for rows in by_size.values() for s in range(0, len(rows), WORDS_AT_ONCE)]
        groups = [(self.lattice([names[i] for i in rows]), counts[rows]) for rows in parts]
        rows = len(self.p)

        def settle(c):
            c[self.unknown] = c[self.nothing] = 0
            c[:self.unknown] += SMOOTHING
            self.p = c / c.sum(axis=0)
            self.p[self.unknown], self.p[self.nothing] = UNKNOWN, 0.0

        c = np.zeros_like(self.p)
        for ids, weight in groups:  # first guess: every piece in reach, longer ones more
            for i in range(ids.shape[1]):
                for k in range(ids.shape[2]):
                    for j in range(c.shape[1]):
                        c[:, j] += np.bincount(ids[:, i, k], weight[:, j] * (k + 1.0), rows)
        settle(c)
        for _ in range(ROUNDS):
            c = np.zeros_like(self.p)
            for ids, weight in groups:
                for i, k, share in self.shares(ids):
                    for j in range(c.shape[1]):
                        c[:, j] += np.bincount(ids[:, i, k], share[:, j] * weight[:, j], rows)
            settle(c)

    def word_scores(self, words: list[str]) -> np.ndarray:
        """Log probability [word, language]."""
        out = np.zeros((len(words), len(self.languages)))
        by_size: dict[int, list[int]] = {}
        names = [WORD_START + w for w in words]
        for i, w in enumerate(names):
            by_size.setdefault(len(w), []).append(i)
        for size, rows in by_size.items():
            step = max(1, 1_000_000 // size)
            for s in range(0, len(rows), step):
                part = rows[s:s + step]
                ids = self.lattice([names[i] for i in part])
                out[part] = self.in_logs(ids)[-1] if size > LONGEST + 1 else np.log(self.forward(ids)[-1])
        return out

    def predict(self, texts: pa.Array) -> tuple[list[str], np.ndarray]:
        codes, words, offsets = split_words(letters_only(texts))
        n = np.diff(offsets)
        if not self.languages or not len(codes):
            return ["und"] * len(n), np.zeros(len(n))
        sums = np.zeros((len(n), len(self.languages)))
        scores = self.word_scores(words.to_pylist())
        some = n > 0
        sums[some] = np.add.reduceat(scores[codes], offsets[:-1][some], axis=0)
        # Words of a text are far from independent: evidence grows with the root of their number.
        flat = sums / np.sqrt(np.maximum(n, 1))[:, None]
        odds = np.exp(flat - flat.max(axis=1, keepdims=True))
        best = sums.argmax(axis=1)
        share = odds[np.arange(len(n)), best] / odds.sum(axis=1)
        return [self.languages[b] if s else "und" for b, s in zip(best, some)], np.where(some, share, 0.0)


def learn(docs: DataFrame, rows_per_language: int = ROWS_PER_LANGUAGE) -> PieceModel:
    order = Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id")
    chosen = (docs.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & F.col("text").isNotNull() & (id_hash_mod("doc_id", 4) != 2))
              .select("doc_id", "lang").withColumn("_n", F.row_number().over(order)).where(F.col("_n") <= rows_per_language)
              .select("doc_id", "lang"))
    sample = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    counts = (sample.select("lang", F.explode(F.split(F.lower("text"), r"[^\p{L}]+")).alias("word"))
              .where(F.col("word") != "").groupBy("word", "lang").agg(F.count("*").alias("n")).collect())
    languages = sorted({r.lang for r in counts})
    model = PieceModel(public_pieces() if languages else [], languages)
    if languages:
        words = sorted({r.word for r in counts})
        at, col = {w: i for i, w in enumerate(words)}, {x: i for i, x in enumerate(languages)}
        table_ = np.zeros((len(words), len(languages)))
        for r in counts:
            table_[at[r.word], col[r.lang]] += r.n
        model.fit(words, table_)
    return model


def predict(docs: DataFrame, model: PieceModel) -> DataFrame:
    """doc_id, lang_pred, score for every row of `docs`; only the text decides."""
    sent = send(docs.sparkSession, model)

    def run(batches):
        mine = received(sent)
        for batch in rebatch(batches):
            names, score = mine.predict(large_strings(batch.column("text")))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(names, pa.string()), pa.array(score)],
                                             ["doc_id", "lang_pred", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, lang_pred string, score double")


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return predict(docs, learn(docs)).select(
        "doc_id", (F.coalesce(id_hash_mod("doc_id", 4), F.lit(0)) == 2).alias("held_out"), "lang_pred", "score")
