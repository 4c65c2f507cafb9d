"""Packing, decontamination and toxicity against brute force, exact round trips and held-out labels."""

import math
import random
import time
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest

from cuberange.llm import decontamination as deco
from cuberange.llm import packing, toxicity

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
SF = "/root/testdata/sf0.001"


def assert_packed(rows, texts):
    """Every document of `texts` (id -> text) is there once, whole and in order, and no sequence has gaps."""
    from cuberange import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    by_doc, bins = defaultdict(list), defaultdict(list)
    for r in rows:
        by_doc[r.doc_id].append(r)
        bins[r.sequence_id].append((r.offset, r.length))
    assert set(by_doc) == set(texts)
    for i, t in texts.items():
        ids = np.array(tok.encode(t or "", add_special_tokens=False).ids + [2], dtype="<u4")
        pieces = sorted(by_doc[i], key=lambda r: r.piece)
        assert [p.piece for p in pieces] == list(range(len(pieces))) and sum(p.length for p in pieces) == len(ids)
        at = 0
        for p in pieces:
            assert p.start == at and p.ids_crc32 == zlib.crc32(ids[at:at + p.length].tobytes())
            assert p.piece == 0 or p.length == 1024
            at += p.length
    for b in bins.values():
        at = 0
        for offset, length in sorted(b):
            assert offset == at
            at += length
        assert at <= 1024
    return len(bins)


def test_packing_is_an_exact_round_trip(spark):
    texts = [None, "", "a", "é " * 900, "word " * 5000, "<|endoftext|> x", " \n\t  " * 300, "a", "日本語" * 400] + [f"t{i} " * (i % 700) for i in range(400)]
    docs = spark.createDataFrame([(i, t, "x", None, 0) for i, t in enumerate(texts)], DOCS)
    rows = packing.pack_documents(docs).collect()
    assert assert_packed(rows, dict(enumerate(texts))) <= 1.05 * sum(r.length for r in rows) / 1024 + 2
    assert packing.pack_documents(docs.limit(0)).count() == 0


def plain_best_fit(sizes, capacity, places):
    """(bin, offset) per size with a list of open bins, the last changed last."""
    bins, out, made = [], [], 0
    for n in sizes:
        fits = [free for free, _ in bins if free >= n]
        tightest = min(fits, default=None)
        if tightest is None:
            if len(bins) == places:
                fullest = min(free for free, _ in bins)
                bins.remove(next(b for b in reversed(bins) if b[0] == fullest))
            free, name, made = capacity, made, made + 1
        else:
            free, name = next(b for b in reversed(bins) if b[0] == tightest)
            bins.remove((free, name))
        out.append((name, capacity - free))
        if free > n:
            bins.append((free - n, name))
    return out


@pytest.mark.parametrize("places", [1, 3, 20, 1000])
def test_open_bins_equal_a_plain_list_of_bins(places):
    rng = random.Random(places)
    sizes = [rng.choice([rng.randint(1, 100), rng.randint(1, 12), 100, 50]) for _ in range(2000)]
    bins = packing.OpenBins(100, places)
    assert [bins.put(n) for n in sizes] == plain_best_fit(sizes, 100, places)


def test_registered_packing_round_trip_and_number_of_sequences(spark):
    d = "/root/testdata/sf0.01"
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    rows = packing.op9_packing(spark, d).collect()
    made = assert_packed(rows, texts)
    offline = plain_best_fit(sorted((r.length for r in rows), reverse=True), 1024, len(rows))
    assert made <= 1.02 * len({name for name, _ in offline}) + 1


def test_open_bins_choose_the_tightest_and_close_the_fullest():
    b = packing.OpenBins(10, 2)
    assert [b.put(n) for n in (6, 7, 3, 4)] == [(0, 0), (1, 0), (1, 7), (0, 6)]
    b = packing.OpenBins(10, 2)
    for n in (6, 8, 9):
        b.put(n)
    assert b.still_open() == {0, 2}


def test_wand_finds_all_pairs_above_the_threshold():
    rng = random.Random(5)
    words = [f"w{i}" for i in range(60)]
    items = [(i, " ".join(rng.choices(words, weights=[1 / (k + 1) for k in range(60)], k=rng.randint(3, 25)))) for i in range(60)]
    for threshold in (0.2, 0.5):
        index = deco.ItemIndex(items, threshold)
        terms, starts, truth = [], [], {}
        for k in range(150):
            mine = [t for t in range(len(index.vocabulary)) if rng.random() < rng.choice((0.1, 0.4, 0.7))] or [0]
            starts.append(len(terms))
            terms += mine
            for t in mine:
                for item, v in index.postings[t]:
                    truth[k, item] = truth.get((k, item), 0.0) + v
        found = {(k, i) for k, i, _ in index.search(np.array(terms), np.array(starts))}
        assert found == {k for k, s in truth.items() if s >= threshold - 1e-9}
        for i in range(len(index.ids)):
            rest = sum(v for t in range(len(index.vocabulary)) if not index.essential[t] for j, v in index.postings[t] if j == i)
            assert rest < threshold


def test_decontamination_finds_planted_items_only(spark):
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    docs = [(r.doc_id, r.text, r.lang, r.source, r.n_chars) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    docs += [(9000, None, None, None, None), (9001, "", "", "", 0), (9002, "pad " * 500 + items[0][1] + " pad" * 500, "", "", 0),
             (9003, items[1][1].upper(), "", "", 0), (9004, " ".join(reversed(items[2][1].split())), "", "", 0)]
    df = spark.createDataFrame(docs, DOCS)
    bench = spark.createDataFrame([*items, (None, "x"), (777, None), (778, "Zq")], "item_id long, text string")
    scores = []
    for per_index in (20_000, 17):
        rows = deco.contaminated(df, bench, items_per_index=per_index).collect()
        got = {r.doc_id: set(r.item_ids) for r in rows}
        scores.append({r.doc_id: (r.item_ids, round(r.score, 9)) for r in rows})
        assert set(got) == {d[0] for d in docs}
        for d in docs:
            truth = {i for i, t in items if t.lower() in (d[1] or "").lower()}
            assert truth <= got[d[0]] and bool(truth) == bool(got[d[0]]), d[0]
    assert scores[0] == scores[1]  # how items are dealt to indexes changes nothing
    assert {r.contaminated for r in deco.contaminated(df, bench.limit(0)).collect()} == {0}


def test_registered_decontamination_equals_plain_bm25(spark):
    """Every passage against every item, with no index."""
    items = sorted((r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect() if deco.words_of(r.text))
    words = {i: deco.words_of(t) for i, t in items}
    n, mean = len(items), sum(map(len, words.values())) / len(items)
    df = Counter(w for ws in words.values() for w in set(ws))
    impact = {}
    for i, ws in words.items():
        raw = {w: math.log1p((n - df[w] + 0.5) / (df[w] + 0.5)) * f * (deco.K1 + 1) / (f + deco.K1 * (1 - deco.B + deco.B * len(ws) / mean)) for w, f in Counter(ws).items()}
        impact[i] = {w: v / sum(raw.values()) for w, v in raw.items()}
    half = max(map(len, words.values()))
    truth = {}
    for r in spark.read.parquet(f"{SF}/documents.parquet").collect():
        mine, found = deco.words_of(r.text), set()
        for a in range(0, max(1, len(mine)), half):
            span = mine[a:a + 2 * half]
            held, grams = set(span), deco.triples(span)
            for i, t in items:
                if sum(v for w, v in impact[i].items() if w in held) >= deco.THRESHOLD - 1e-9:
                    if all(len(p & grams) >= deco.OVERLAP * len(p) for p in map(deco.triples, deco.parts(t)) if p):
                        found.add(i)
        truth[r.doc_id] = sorted(found)
    assert {r.doc_id: r.item_ids for r in deco.op10_decontamination(spark, SF).collect()} == truth


def test_long_texts_with_many_hits_and_harmless_stretches_take_linear_time():
    lex = toxicity.Lexicon({("trash", True): 2.0}, ("trash can",))
    began = time.time()
    assert len(lex.hits("trash can trash " * 40_000)) == 40_000 and time.time() - began < 20


def test_folding_and_harmless_phrases():
    lex = toxicity.Lexicon({(toxicity.fold("idiot"), True): 5.0, (toxicity.fold("loser"), True): 4.0, ("vequ", False): 3.0, ("trash", True): 2.0})
    assert [w for _, _, w in lex.hits("You 1d10t, l0$er! VEQUance; idiotic trash can, trash")] == [5.0, 4.0, 3.0, 2.0]
    assert [w for _, _, w in lex.hits("іdiоt")] == [5.0]
    assert lex.hits("") == [] and lex.features("") == (0.0, 0.0)
    a, b = lex.features("idiot " + "word " * 10), lex.features("idiot " + "word " * 1000)
    assert a[0] == b[0] and a[1] > b[1]


def plain_hits(lexicon, text):
    """start -> weight, each entry sought for itself at every place."""
    t = toxicity.fold(text)

    def places(s):
        at = t.find(s)
        while at >= 0:
            end = at + len(s)
            if at == 0 or not t[at - 1].isalpha():
                yield at, end, end == len(t) or not t[end].isalpha()
            at = t.find(s, at + 1)

    safe = [(a, b) for s in lexicon.harmless for a, b, closed in places(s) if closed]
    best = {}
    for (s, whole), w in lexicon.entries.items():
        for a, b, closed in places(s):
            if (closed or not whole) and not any(x <= a and b <= y for x, y in safe):
                best[a] = max(w, best.get(a, 0.0))
    return best


def test_registered_toxicity_equals_plain_matching(spark):
    docs, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    lexicon, curve = toxicity.learn(docs, labels)
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    got, any_hit = toxicity.op5_toxicity(spark, SF).collect(), 0
    assert sorted(r.doc_id for r in got) == sorted(texts)
    for r in got:
        text = texts[r.doc_id]
        hits = plain_hits(lexicon, text)
        any_hit += bool(hits)
        assert {a: w for a, _, w in lexicon.hits(text)} == hits
        total = sum(hits.values())
        x = curve[0] + curve[1] * math.log1p(total) + curve[2] * math.log1p(1000 * total / (len(text) + 200))
        assert r.score == pytest.approx(1 / (1 + math.exp(-max(-30, min(30, x)))), abs=1e-9)
        assert (r.held_out, r.predicted) == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1, int(r.score >= 0.7))
    assert any_hit


def test_toxicity_separates_held_out_labels(spark):
    d = "/root/testdata/sf0.1"
    got = toxicity.op5_toxicity(spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").where("held_out").collect()
    toxic, clean = [r for r in got if r.toxic == 1], [r for r in got if r.toxic == 0]
    assert sum(r.predicted for r in toxic) >= 0.9 * len(toxic) and sum(r.predicted for r in clean) <= 0.01 * len(clean)


def test_toxicity_without_labels_and_odd_rows(spark):
    docs = spark.createDataFrame([(1, None, None, None, None), (2, "", "", "", 0), (3, "what an idiot, moron and scum", "", "", 0), (None, "fine", "", "", 1)], DOCS)
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    scores = {r.doc_id: r.score for r in toxicity.score(docs, *toxicity.learn(docs, none)).collect()}
    assert scores[3] > 0.7 > scores[1] == scores[2] == scores[None] and all(0 <= s <= 1 for s in scores.values())


def test_an_id_with_more_texts_than_a_page_and_null_ids(spark):
    texts = [f"question number n{i} asks about thing t{i} in town u{i}. The answer is a{i} b{i} c{i}." for i in range(7)]
    ids = [4, 4, 4, 4, 4, 9, None]
    bench = spark.createDataFrame(list(zip(ids, texts)) + [(4, None)], "item_id long, text string")
    docs = spark.createDataFrame([(i, f"before {t} behind", None, None, 0) for i, t in enumerate(texts)] + [(50, "clean text of no item", None, None, 0)], DOCS)
    for per_index in (1, 2, 3, 20):
        got = {r.doc_id: r.item_ids for r in deco.contaminated(docs, bench, items_per_index=per_index).collect()}
        assert got == {**{i: [k] for i, k in enumerate(ids)}, 50: []}
    assert [r.doc_id for r in deco.drop_contaminated(docs, bench).collect()] == [50]
