"""Jaccard join and line dedup against brute force."""

import random
import re

import pyarrow as pa
import pytest

from cuberange.llm import jaccard_join, line_dedup

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def shingles(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[i:i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def truth(rows):
    sets = [shingles(t) for _, t in rows]
    parent = list(range(len(rows)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= 80 * (len(sets[i]) + len(sets[j]) - both):
                parent[root(i)] = root(j)
    low = {}
    for i, (d, _) in enumerate(rows):
        low.setdefault(root(i), []).append(d)
    return sorted((d, len(sets[i]), min(low[root(i)])) for i, (d, _) in enumerate(rows))


def corpus(seed):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(400)]
    boiler = " ".join(rng.choices(vocabulary, k=14))
    rows = []
    for family in range(14):
        base = rng.choices(vocabulary, k=rng.choice((5, 6, 9, 30, 80, 160)))
        for _ in range(rng.choice((1, 2, 3, 12))):
            words = list(base)
            for _ in range(rng.choice((0, 0, 1, 1, 2, 4))):
                at = rng.randrange(len(words))
                words[at:at + rng.choice((0, 1))] = [rng.choice(vocabulary)]
            if rng.random() < 0.4:
                words += boiler.split()
            rows.append((len(rows), rng.choice((" ", "\n", "\t ")).join(words).replace("w1", rng.choice(("w1", "W1")))))
    rows += [(len(rows) + i, t) for i, t in enumerate(("", None, "  \n", "one two", "One Two", "one two three", "é É x y z", boiler, boiler, "a b c d e", "a b c d e f"))]
    rng.shuffle(rows)
    return rows


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_components_equal_brute_force(spark, seed, monkeypatch):
    if seed == 2:  # sieves that know nothing, and few heads, must not change the answer
        monkeypatch.setattr(jaccard_join, "shared_sieves", lambda docs: [])
        monkeypatch.setattr(jaccard_join, "HEADS", 1)
    if seed == 3:  # what no sieve can hold is joined
        monkeypatch.setattr(jaccard_join, "sieve_bits", lambda values, each=8: None if values else 1 << 16)
    rows = corpus(seed)
    docs = spark.createDataFrame([(i, t, "x", "y", 0) for i, t in rows], DOCS).repartition(3)
    got = jaccard_join.linked_components(docs).collect()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got) == truth(rows)


def test_near_copies_about_the_limit(spark, monkeypatch):
    """A family whose members are about as far from one another as links reach: heads leave pairs, which blocks bring
    together and known overlaps decide."""
    rng = random.Random(5)
    base = [f"w{i}" for i in range(150)]
    rows = [(i, " ".join(w if rng.random() > 0.02 else f"x{rng.randrange(10 ** 6)}" for w in base)) for i in range(60)]
    rows += [(100 + i, f"y{i} " * 30 + " ".join(base[:120])) for i in range(8)]
    monkeypatch.setattr(jaccard_join, "HEADS", 2)
    derived = []
    plain = jaccard_join.measured

    def spied(pairs, facts, docs, rows, name, led=None):
        out = plain(pairs, facts, docs, rows, name, led)
        if led is not None:
            derived.append((out.count(), led.count()))
        return out

    monkeypatch.setattr(jaccard_join, "measured", spied)
    docs = spark.createDataFrame([(i, t, "x", "y", 0) for i, t in rows], DOCS).repartition(3)
    got = jaccard_join.linked_components(docs.withColumn("c", docs.doc_id)).collect()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got) == truth(rows)
    assert derived and min(derived[0]) > 0


def test_chains_and_empty_tables(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101)], "a long, b long")
    assert {r.node: r.label for r in jaccard_join.components(links).collect()} == {**dict.fromkeys(range(41), 0), 100: 100, 101: 100}
    assert jaccard_join.linked_components(spark.createDataFrame([], DOCS)).count() == 0


def test_sketches_never_exceed_the_difference():
    rng = random.Random(3)
    for _ in range(50):
        a = [str(rng.randrange(300)) for _ in range(rng.choice((5, 50, 200, 1020, 1030, 5000)))]
        b = a[:]
        b[rng.randrange(len(b))] = "x"
        sa, sb = jaccard_join.shingle_sets(pa.array([" ".join(a), " ".join(b)], pa.large_string()))
        ka, kb = jaccard_join.sketch(sa), jaccard_join.sketch(sb)
        size = min(len(ka), len(kb))
        apart = sum(bin((int(x) ^ int(y)) & (1 << 64) - 1).count("1") for x, y in zip(jaccard_join.folded(ka, size), jaccard_join.folded(kb, size)))
        assert apart <= len(set(sa.tolist()) ^ set(sb.tolist()))


def lines_truth(rows, least):
    """Longest earlier copy from every line on; the stretch goes if it has enough words."""
    docs = [(d, t.split("\n")) for d, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)) if t is not None]
    gone = {d: set() for d, _ in docs}
    places = [(k, i) for k, (_, ls) in enumerate(docs) for i in range(len(ls))]
    for k, i in places:
        d, ls = docs[k]
        best = 0
        for k2, j in places:
            if (k2, j) >= (k, i):
                break
            n = 0
            while i + n < len(ls) and j + n < len(docs[k2][1]) and ls[i + n] == docs[k2][1][j + n]:
                n += 1
            best = max(best, n)
        if sum(len(x.split()) for x in ls[i:i + best]) >= least:
            gone[d] |= set(range(i, i + best))
    return {d: "\n".join(x for i, x in enumerate(ls) if i not in gone[d]) for d, ls in docs}


@pytest.mark.parametrize("seed", range(3))
def test_line_runs_equal_brute_force(spark, seed):
    rng = random.Random(seed)
    alphabet = ["", "a", "b c", "d e f", "g h i j k l", "m " * 9, "n o p q"]
    rows = [(i, "\n".join(rng.choices(alphabet, k=rng.randrange(1, 25)))) for i in range(25)]
    rows += [(50 + i, rows[i][1] + "\nunique tail") for i in range(4)] + [(60, rows[0][1]), (61, None), (62, ""), (None, "\n".join(alphabet))]
    docs = spark.createDataFrame([(d, t, None, None, None) for d, t in rows], DOCS)
    got = {r.doc_id: r.text for r in line_dedup.dedup_lines(docs, min_words=10).collect()}
    want = lines_truth(rows, 10)
    assert got.pop(61) is None and {d: t for d, t in got.items()} == want


def test_repeated_rows_clashing_columns_and_empty_tables(spark):
    long = " ".join(f"w{i}" for i in range(60))
    docs = spark.createDataFrame([(1, long, 7), (1, long, 8), (2, long, 9), (3, "short\n" + long, 9)], "doc_id long, text string, n_lines long")
    got = sorted((r.doc_id, r.text, r.lines_removed) for r in line_dedup.dedup_lines(docs).collect())
    assert got == [(1, long, 0), (1, long, 0), (2, "", 1), (3, "short", 1)]
    assert line_dedup.dedup_lines(docs.limit(0)).count() == 0


def test_columns_named_like_the_operators_own(spark):
    long = " ".join(f"w{i}" for i in range(60))
    docs = spark.createDataFrame([(1, long, 5, "a", 1, 2, 3), (2, "short\n" + long, 6, "b", 4, 5, 6)], "doc_id long, text string, n_chars int, gone string, _d int, _t int, n_lines long")
    got = sorted(tuple(r) for r in line_dedup.cleaned(docs).collect())
    assert line_dedup.cleaned(docs).columns == docs.columns and got == [(1, long, 5, "a", 1, 2, 3), (2, "short", 5, "b", 4, 5, 6)]


def test_other_texts_under_a_repeated_id_are_judged_for_themselves(spark):
    def text(name, last=""):
        return " ".join(f"{name}{i}" for i in range(60)) + last

    rows = [(1, text("a")), (2, text("a", " x")), (2, text("b")), (5, text("c")), (5, text("c", " y")), (6, text("c", " z")), (7, ""), (7, None), (7, text("d")), (7, text("d"))]
    docs = spark.createDataFrame([(d, t, "x", "y", 0) for d, t in rows], DOCS).repartition(3)
    got = [(r.doc_id, r.text) for r in jaccard_join.one_of_each(docs).collect()]
    of_five = [t for d, t in got if d == 5]
    assert len(of_five) == 1 and of_five[0] in (text("c"), text("c", " y"))
    assert sorted(map(str, (x for x in got if x[0] != 5))) == sorted(map(str, [rows[0], rows[2], rows[6], rows[7], rows[8]]))
