"""Forward sums against explicit enumeration, and held-out accuracy."""

import itertools
import math
import zlib

import numpy as np
import pytest

from cuberange.llm import language

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def segmentations(word):
    for cuts in itertools.product((0, 1), repeat=len(word) - 1):
        at = [0, *[i + 1 for i, c in enumerate(cuts) if c], len(word)]
        yield [word[a:b] for a, b in itertools.pairwise(at)]


def test_forward_sums_all_segmentations():
    pieces = ["▁a", "▁ab", "b", "c", "bc", "abc", "▁", "a", "▁abc"]
    model = language.PieceModel(pieces, ["x", "y"])
    rng = np.random.default_rng(1)
    model.p[:len(pieces)] = rng.random((len(pieces), 2))
    model.p[model.unknown] = 0.001
    for word in ("a", "abc", "cab", "zab", "abcabc", "abcabcab"):
        language.LONGEST = 5  # longer ones go through logarithms
        truth = np.zeros(2)
        for seg in segmentations("▁" + word):
            ids = [model.number.get(s, model.unknown if len(s) == 1 else model.nothing) for s in seg]
            truth += np.prod(model.p[ids], axis=0)
        assert np.allclose(np.exp(model.word_scores([word])[0]), truth)
        language.LONGEST = 24


def test_training_raises_likelihood():
    pieces = ["▁", "a", "b", "ab", "▁ab", "ba"]
    words, counts = ["ab", "abab", "b"], np.array([[5.0], [3.0], [1.0]])
    seen = []
    for rounds in (0, 1, 3):
        before, language.ROUNDS = language.ROUNDS, rounds
        model = language.PieceModel(pieces, ["x"])
        model.fit(words, counts)
        language.ROUNDS = before
        seen.append(float((model.word_scores(words) * counts).sum()))
    assert seen[0] < seen[1] <= seen[2] + 1e-6


def test_long_words_train_and_score_like_short_ones(monkeypatch):
    pieces, words, counts = ["▁", "a", "b", "ab", "▁ab", "ba"], ["ab", "abab", "bababab"], np.array([[5.0, 1.0], [3.0, 0.0], [1.0, 4.0]])
    out = []
    for longest in (24, 2):
        monkeypatch.setattr(language, "LONGEST", longest)
        model = language.PieceModel(pieces, ["x", "y"])
        model.fit(words, counts)
        out.append(model.p)
    assert np.allclose(*out)
    assert np.isfinite(model.word_scores(["ab" * 3000])).all()


def test_registered_predictions_equal_a_plain_forward_sum(spark):
    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    model = language.learn(docs)
    logs = {}

    def log_probability(word):
        if word not in logs:
            w = language.WORD_START + word
            mass = [np.ones(len(model.languages))]
            for end in range(1, len(w) + 1):
                ways = [(b, model.number.get(w[b:end], model.unknown if b == end - 1 else None)) for b in range(end)]
                mass.append(sum(mass[b] * model.p[n] for b, n in ways if n is not None))
            logs[word] = np.log(mass[-1])
        return logs[word]

    got = {r.doc_id: r for r in language.op3_language_id(spark, d).collect()}
    rows = docs.collect()
    assert sorted(got) == sorted(r.doc_id for r in rows)
    for r in rows:
        words = "".join(c if c.isalpha() else " " for c in (r.text or "").lower()).split()
        mine = got[r.doc_id]
        assert mine.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2)
        if not words:
            assert (mine.lang_pred, mine.score) == ("und", 0.0)
            continue
        sums = sum(log_probability(w) for w in words)
        share = np.exp((sums - sums.max()) / math.sqrt(len(words)))
        assert mine.lang_pred == model.languages[sums.argmax()]
        assert mine.score == pytest.approx(share.max() / share.sum(), abs=1e-6)


def test_held_out_accuracy_and_odd_rows(spark):
    d = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    truth = {r.doc_id: r.lang for r in docs.collect()}
    rows = [r for r in language.op3_language_id(spark, d).collect() if r.held_out]
    assert sum(truth[r.doc_id] == r.lang_pred for r in rows) >= 0.97 * len(rows)
    odd = spark.createDataFrame([(1, None, None, None, None), (2, "123 !?", None, "", 0), (3, "the " + "x" * 5000, None, "", 0), (None, "é", "fr", "", 1)], DOCS)
    got = {r.doc_id: r for r in language.predict(odd, language.learn(docs)).collect()}
    assert got[1].lang_pred == got[2].lang_pred == "und" and got[3].lang_pred in set(truth.values())
    assert all(0 <= r.score <= 1 and not math.isnan(r.score) for r in got.values())
    assert {r.lang_pred for r in language.predict(odd, language.learn(odd.limit(0))).collect()} == {"und"}


def test_a_language_of_single_words_is_learned_beside_many_common_ones(spark):
    common = ["".join(w) for w in itertools.islice(itertools.product("abcdefgh", repeat=6), 500 * 210)]
    rows = [(i, " ".join(common[210 * i:210 * (i + 1)] * 2), "aa", None, 0) for i in range(500)]
    rare = [f"{x}uxwo v{x}tpk zy{x}op" for x in "klmnopqr"]
    rows += [(1000 + i, t, "zz", None, 0) for i, t in enumerate(rare)]
    model = language.learn(spark.createDataFrame(rows, DOCS))
    assert model.languages == ["aa", "zz"]
    odd = spark.createDataFrame([(1, "kuxwo zymop", None, None, 0), (2, "abcdef hgfeda", None, None, 0)], DOCS)
    assert {r.doc_id: r.lang_pred for r in language.predict(odd, model).collect()} == {1: "zz", 2: "aa"}
