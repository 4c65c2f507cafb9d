"""Toxicity by a weighted lexicon.

Texts are folded first: lower case, look-alike letters to Latin, digit substitutions to letters, i and l to one
letter.  The lexicon is learned from labelled rows: whole words and word beginnings whose presence marks toxic
documents, each with its log-odds as weight, beside given ones.  An Aho-Corasick automaton finds all entries in one
pass; words and phrases known to be harmless cancel the hits inside them.  Weights are summed, once as they are and
once per length of the text, and a logistic curve fitted on labelled rows turns both into a score.

Learning uses a bounded sample of labelled rows, MOST_LABELLED at most, chosen by a hash of the id: one in CURVE_SHARE
fits the curve, the others, which the curve never sees, give the lexicon with all entries that qualify.  Scoring covers
every whole text, and its time is linear in the text.  Columns beside doc_id, text, toxic are not read, or kept as they
are where rows are filtered.  Defined cases: null and empty texts have no hits and get the curve's lowest score; without usable
labels there are only the given entries and a fixed curve; repeated rows get equal scores; unlabelled rows are
scored like others; label rows with a null or without a document are ignored.
"""

from __future__ import annotations

import bisect
import itertools
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import id_hash_mod, received, send, table
from .words import large_strings, rebatch

# Letters that look like Latin ones, and digits or signs that stand for letters.
LOOKALIKE = ("аеорсухіјѕԁһкмтвнгαεορντικυχѵ", "aeopcyxijsdhkmtbhraeopvtikuxv")
LEET = ("013457@$|", "oieastasi")
FOLD_FROM = LOOKALIKE[0] + LEET[0] + "l" + "".join(chr(0xFF41 + i) for i in range(26))
FOLD_TO = LOOKALIKE[1] + LEET[1] + "i" + "abcdefghijklmnopqrstuvwxyz".replace("l", "i")
#: Given entries and harmless phrases, beside those that are learned.
GIVEN = {w: 6.0 for w in ("idiot", "moron", "scum", "stupid", "worthless", "pathetic", "disgusting", "trash", "loser")}
HARMLESS = ("trash can", "trash bin", "trash collection", "pathetic fallacy")

MOST_LABELLED = 40_000
MIN_TOXIC_DOCS = 8
MIN_ODDS = math.log(20.0)
BEGINNINGS = (4, 5, 6, 7)
MIN_FORMS = 6
#: One in so many labelled rows, chosen by a hash of the id, fits the curve; the lexicon is learned from the others.
CURVE_SHARE = 4
FALLBACK_CURVE = (-4.0, 1.5, 0.5)
PREDICT_AT = 0.7


def fold(text: str) -> str:
    return text.lower().translate(_FOLD)


_FOLD = str.maketrans(FOLD_FROM, FOLD_TO)


class Lexicon:
    """entries: (string, whole word?) -> weight; harmless: strings whose stretch cancels hits inside."""

    def __init__(self, entries: dict[tuple[str, bool], float], harmless=HARMLESS):
        self.entries = dict(entries)
        self.harmless = sorted({fold(h) for h in harmless})
        self._automaton = None

    def __getstate__(self):
        return {"entries": self.entries, "harmless": self.harmless, "_automaton": None}

    def automaton(self):
        if self._automaton is None:
            import ahocorasick

            by_text: dict[str, list] = {}
            for (s, whole), weight in self.entries.items():
                slot = by_text.setdefault(s, [len(s), None, None, False])
                slot[1 if whole else 2] = weight
            for s in self.harmless:
                by_text.setdefault(s, [len(s), None, None, False])[3] = True
            a = ahocorasick.Automaton()
            for s, slot in by_text.items():
                a.add_word(s, tuple(slot))
            if by_text:
                a.make_automaton()
            self._automaton = a
        return self._automaton

    def hits(self, text: str) -> list[tuple[int, int, float]]:
        """(start, end, weight) in the folded text; of hits in one word the heaviest, none inside harmless stretches."""
        a, t = self.automaton(), fold(text)
        if not len(a):
            return []
        found, safe = [], [(-1, -1)]
        for last, (size, whole, beginning, harmless) in a.iter(t):
            start, end = last - size + 1, last + 1
            left = start == 0 or not t[start - 1].isalpha()
            right = end == len(t) or not t[end].isalpha()
            if harmless and left and right:
                safe.append((start, end))
            weights = [w for w, ok in ((whole, left and right), (beginning, left)) if w is not None and ok]
            if weights:
                found.append((start, end, max(weights)))
        # A hit lies in a harmless stretch if one that starts no later ends no sooner.
        safe.sort()
        starts, reach = [a for a, _ in safe], list(itertools.accumulate((b for _, b in safe), max))
        best: dict[int, tuple[int, int, float]] = {}
        for s, e, w in found:
            if reach[bisect.bisect_right(starts, s) - 1] < e and w > best.get(s, (0, 0, -1.0))[2]:
                best[s] = (s, e, w)
        return [best[s] for s in sorted(best)]

    def features(self, text: str) -> tuple[float, float]:
        hits = self.hits(text) if text else []
        total = sum(w for _, _, w in hits)
        return math.log1p(total), math.log1p(1000.0 * total / (len(text) + 200.0)) if text else 0.0

    def probability(self, text: str, curve: tuple[float, ...]) -> float:
        a, b = self.features(text)
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, curve[0] + curve[1] * a + curve[2] * b))))


def labelled(docs: DataFrame, labels: DataFrame, most: int) -> DataFrame:
    """doc_id, text, toxic of a bounded, hash-chosen sample of labelled rows outside the held-out fold."""
    chosen = (labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & (id_hash_mod("doc_id", 3) != 1))
              .groupBy("doc_id").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most))
    return docs.where(F.col("text").isNotNull()).select("doc_id", "text").join(F.broadcast(chosen), "doc_id")


def _for_curve() -> Column:
    return F.pmod(F.xxhash64(F.lit("curve"), "doc_id"), F.lit(CURVE_SHARE)) == 0


def learn_lexicon(docs: DataFrame, labels: DataFrame, most: int = MOST_LABELLED) -> Lexicon:
    rows = labelled(docs, labels, most).where(~_for_curve())
    folded = F.translate(F.lower("text"), FOLD_FROM, FOLD_TO)
    texts = rows.groupBy(F.xxhash64("text").alias("copy")).agg(F.first("text").alias("text"), F.max("toxic").alias("toxic"))
    toxic_docs, clean_docs = texts.agg(F.coalesce(F.sum("toxic"), F.lit(0)), F.count("*") - F.coalesce(F.sum("toxic"), F.lit(0))).first()
    entries = {(fold(w), True): weight for w, weight in GIVEN.items()}
    if not toxic_docs or not clean_docs:
        return Lexicon(entries)
    words = (texts.select("toxic", F.explode(F.array_distinct(F.split(folded, r"[^\p{L}]+"))).alias("word"))
             .where(F.col("word") != "").groupBy("word")
             .agg(F.sum("toxic").alias("t"), F.sum(1 - F.col("toxic")).alias("c")))
    forms = F.array(F.struct(F.col("word").alias("s"), F.lit(True).alias("whole")),
                    *[F.struct(F.substring("word", 1, n).alias("s"), F.lit(False).alias("whole")) for n in BEGINNINGS])
    odds = F.log((F.col("t") + 0.5) / (toxic_docs + 1)) - F.log((F.col("c") + 0.5) / (clean_docs + 1))
    found = (words.select("t", "c", F.explode(forms).alias("e"), F.length("word").alias("n"))
             .where(F.col("e.whole") | (F.length("e.s") <= F.col("n"))).groupBy("e.s", "e.whole")
             .agg(F.sum("t").alias("t"), F.sum("c").alias("c"), F.sum((F.col("t") > 0).cast("int")).alias("forms"))
             .where((F.col("t") >= MIN_TOXIC_DOCS) & (F.col("whole") | (F.col("forms") >= MIN_FORMS)))
             .withColumn("odds", odds).where(F.col("odds") >= MIN_ODDS)
             .collect())
    begins = {r.s for r in found if not r.whole}
    for r in found:
        # A longer beginning of a beginning that is an entry already adds nothing.
        if r.whole or not any(r.s[:n] in begins for n in BEGINNINGS if n < len(r.s)):
            entries[r.s, r.whole] = float(r.odds)
    # Whole words below an entry's beginning that mostly occur in clean texts are harmless.
    harmless = set(HARMLESS)
    if begins:
        inside = F.coalesce(*[F.when(F.substring("word", 1, n).isin(sorted(b for b in begins if len(b) == n)), True)
                              for n in BEGINNINGS], F.lit(False)) if any(begins) else F.lit(False)
        harmless |= {r[0] for r in words.where(inside & (F.col("c") >= 3) & (odds < 0)).select("word").collect()}
    return Lexicon(entries, harmless)


def _fit(x: np.ndarray, y: np.ndarray) -> tuple[float, ...]:
    """Logistic curve by Newton steps with a small ridge; slopes are kept from turning negative."""
    if len(set(y.tolist())) < 2:
        return FALLBACK_CURVE
    a = np.column_stack([np.ones(len(y)), x])
    for keep in ([0, 1, 2], [0, 1]):
        b, w = a[:, keep], np.zeros(len(keep))
        for _ in range(30):
            p = 1 / (1 + np.exp(-np.clip(b @ w, -30, 30)))
            h = b.T @ (b * (p * (1 - p))[:, None]) + 0.05 * np.eye(len(keep))
            w = w + np.linalg.solve(h, b.T @ (y - p) - 0.05 * w)
        if (w[1:] >= 0).all():
            break
    return tuple([*w, 0.0])[:3]


def learn(docs: DataFrame, labels: DataFrame, most: int = MOST_LABELLED) -> tuple[Lexicon, tuple[float, ...]]:
    lexicon = learn_lexicon(docs, labels, most)

    def measure(batches):
        for batch in rebatch(batches):
            f = [lexicon.features(t) for t in large_strings(batch.column("text")).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("toxic").cast(pa.float64()), pa.array([v[0] for v in f], pa.float64()),
                                              pa.array([v[1] for v in f], pa.float64())], ["toxic", "a", "b"])

    rows = labelled(docs, labels, most).where(_for_curve()).select("text", "toxic").mapInArrow(measure, "toxic double, a double, b double").collect()
    if not rows:
        return lexicon, FALLBACK_CURVE
    m = np.array([tuple(r) for r in rows])
    return lexicon, _fit(m[:, 1:], m[:, 0])


def score(docs: DataFrame, lexicon: Lexicon, curve: tuple[float, ...]) -> DataFrame:
    """doc_id and score for every row of `docs`."""
    sent = send(docs.sparkSession, lexicon)

    def run(batches):
        lex = received(sent)
        for batch in rebatch(batches):
            out = [lex.probability(t, curve) for t in large_strings(batch.column("text")).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(out, pa.float64())], ["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, score double")


def drop_toxic(docs: DataFrame, lexicon: Lexicon, curve: tuple[float, ...], at: float = PREDICT_AT) -> DataFrame:
    """The rows of `docs`, all columns, that score below `at`; decided row by row, so nothing is shuffled."""
    sent = send(docs.sparkSession, lexicon)

    def run(batches):
        lex = received(sent)
        for batch in rebatch(batches):
            keep = [lex.probability(t, curve) < at for t in large_strings(batch.column("text")).to_pylist()]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    return score(docs, *learn(docs, labels)).select(
        "doc_id", (F.coalesce(id_hash_mod("doc_id", 3), F.lit(0)) == 1).alias("held_out"), "score",
        (F.col("score") >= PREDICT_AT).cast("int").alias("predicted"))
