"""URL filter, sharding and personal data against plain Python."""

import collections
import hashlib
import math
import re
import zlib

import pytest

from cuberange.llm import pii, sharding, url_filter

DOCS = "doc_id long, text string, lang string, source string, n_chars long"

URLS = ["http://a.example.org/es/1", "https://example.org/en/1?x#y", "http://Foo.COM/de/x", "http://foo.com/fr/", "nourl",
        None, "", "http://org", "http://org/", "x://example.org/en/15", "http://notexample.org/es/", "http://com/de/?q",
        "://com/de/", "http://a.b.c.com/de/#x", "http://a.example.org/es/1"]


def url_truth(url):
    if url is None or "://" not in url:
        return "", "", None, "allow"
    rest = url.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest)[0]
    path = re.match(r"[^?#]*", rest[len(host):])[0]
    host = host.translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
    fit = [(len(h + p), h + p, v) for v, h, p in url_filter.RULES
           if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(fit, default=(0, None, "allow"))
    return host, path, best[1], best[2]


@pytest.mark.parametrize("most", [200_000, 2])
def test_url_rules(spark, most):
    pages = spark.createDataFrame([(i, u, "x") for i, u in enumerate(URLS)], "page_id long, url string, host string")
    got = url_filter.judge(pages, url_filter.rule_table(spark), most_broadcast=most).collect()
    assert {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in got} == {i: url_truth(u) for i, u in enumerate(URLS)}
    assert len(got) == len(URLS)
    none = spark.createDataFrame([], "verdict string, rule_host string, rule_path string")
    assert {r.verdict for r in url_filter.judge(pages, none).collect()} == {"allow"}
    assert url_filter.judge(pages.limit(0), url_filter.rule_table(spark)).count() == 0


def test_shards_are_even_whole_and_gapless(spark):
    rows = [(i, "hot text " * 30, "en", "s", 1) for i in range(700)] + [(i + 700, f"text {i} " * (i % 40), "en", "s", 1) for i in range(900)]
    rows += [(5000, None, None, None, None), (5001, "", "", "", 0), (5001, "", "", "", 0), (None, "é" * 50, "fr", "s", 2)]
    docs = spark.createDataFrame(rows, DOCS)
    got = sharding.shard_documents(docs, 16).collect()
    assert sorted(map(str, ((r.doc_id, r.text) for r in got))) == sorted(map(str, ((r[0], r[1]) for r in rows)))
    size = {}
    for s in range(16):
        mine = [r for r in got if r.shard == s]
        assert sorted(r.slot for r in mine) == list(range(len(mine)))
        size[s] = sum(len((r.text or "").encode()) + 1 for r in mine)
    mean = sum(size.values()) / 16
    assert max(size.values()) - min(size.values()) <= 0.05 * mean
    assert sharding.shard_documents(docs.limit(0), 4).count() == 0


def test_sharding_query_on_the_table(spark):
    d = "/root/testdata/sf0.01"
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    got = sharding.op6_sharding(spark, d).collect()
    assert got[0].asDict().keys() == {"doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard"}
    assert sorted(r.doc_id for r in got) == sorted(texts)
    shards = collections.defaultdict(list)
    for r in got:
        raw = texts[r.doc_id].encode()
        assert (r.size, r.text_crc32, r.law, r.grown_shard) == (len(raw) + 1, zlib.crc32(raw), "bytes", None)
        shards[r.shard].append(r)
    assert sorted(shards) == list(range(16))
    mean, largest = sum(r.size for r in got) / 16, max(r.size for r in got)
    for rows in shards.values():
        assert sorted(r.slot for r in rows) == list(range(len(rows)))
        assert abs(sum(r.size for r in rows) - mean) <= 2 * sharding.SHARD_TOLERANCE * mean + largest
    # One order over all rows is cut: equal texts lie together, in one shard or in neighbours.
    by_text = collections.defaultdict(set)
    for r in got:
        by_text[r.text_crc32].add(r.shard)
    assert all(max(s) - min(s) == len(s) - 1 for s in by_text.values())


def test_splitters_refine_inside_one_hot_prefix(spark):
    keys = spark.range(4000).selectExpr("concat('00000000', lpad(hex(xxhash64(id)), 16, '0')) AS key", "3L AS size")
    cuts = sharding.find_splitters(keys, [(3000.0, 1.0), (6000.0, 1.0), (9000.0, 1.0)])
    below = [sum(r.size for r in keys.collect() if r.key < c) for c in cuts]
    assert all(abs(b - w) <= 3 for b, w in zip(below, (3000, 6000, 9000)))


PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
            "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(d):
    return sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(d))) % 10 == 0


def base_truth(text):
    out = []
    for kind, p in PATTERNS.items():
        for m in re.finditer(p, text or ""):
            d = re.sub("[^0-9]", "", m[0])
            if kind == "ip" and any(int(x) > 255 for x in m[0].split(".")):
                continue
            if kind == "card" and not (16 <= len(d) <= 19 and luhn(d)):
                continue
            if kind == "phone" and not 8 <= len(d) <= 15:
                continue
            out.append((kind, m.start(), m.end()))
    return out


TEXTS = ["", None, "mail a.b@c.de, x@y and é ü a@b.c_d@e.f-g.h.", "ip 1.2.3.4.5 999.1.1.1 0255.000001.3.4 12.34.56.78", "a@b.c@d.e",
         "card 4512357872779712 and 4111 1111 1111 1111, 4111-1111-1111-1112; 1" + "2" * 30, "+1 (988) 555-2485 and +12 +1-2-3-4-5-6-7-8 ++49 30 123456-",
         "𝒳𝒴 +1 (619) 555-1368 née 8.8.8.8 " + "word " * 3000 + "z@z.zz", "9" * 5000, "a" * 20000 + "@", "1 " * 4000]


def test_personal_data_base_spans(spark):
    docs = spark.createDataFrame([(i, t, None, None, 0) for i, t in enumerate(TEXTS)], DOCS)
    got = {r.doc_id: r for r in pii.find(docs).collect()}
    for i, t in enumerate(TEXTS):
        assert [(k, s.start, s.end) for k in pii.KINDS for s in got[i][f"_{k}"]] == base_truth(t), t
    assert pii.find(docs.limit(0)).count() == 0


def test_personal_data_query_on_the_table(spark):
    d = "/root/testdata/sf0.01"
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    for r in pii.op8_pii(spark, d).collect():
        spans = base_truth(texts[r.doc_id])
        joined = ",".join(f"{k}:{a}:{b}" for k, a, b in spans)
        assert r.base_sha256 == hashlib.sha256(joined.encode()).hexdigest()
        assert r.spans.startswith(joined)
        assert r.n_spans == sum((r.n_email, r.n_ip, r.n_card, r.n_phone, r.n_secret, r.n_term)) == (r.spans.count(",") + 1 if r.spans else 0)
        assert (r.n_secret > 0) == bool(re.search(r"AKIA[0-9A-Z]{16}|(password|token|key) ?[=:] ?\"?[0-9a-f]{8}", texts[r.doc_id] or ""))
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(sum(s[0] == k for s in spans) for k in PATTERNS)


def test_disclosing_terms_follow_cooccurrence(spark):
    rows = [(i, f"Story {i} common words about Wintermute contact joe@x.org today number{i}", None, None, 0) for i in range(4)]
    rows += [(i, f"common words about nothing today filler{i}", None, None, 0) for i in range(10, 60)]
    docs = spark.createDataFrame(rows, DOCS)
    got = {r.doc_id: [s.value for s in r["_term"]] for r in pii.find(docs).collect()}
    assert all("Wintermute" in got[i] and "common" not in got[i] for i in range(4))
    assert all(not got[i] for i in range(10, 60))
    clean = {r.doc_id: r.text for r in pii.sanitise(docs).collect()}
    assert "<EMAIL>" in clean[0] and "joe" not in clean[0] and "Wintermute" not in clean[0]


CREDENTIALS = ["AKIA" + "Q7" * 8, "password=b7db7aa4a5fcc78305", 'api_key: "k3y-value-9"', "ghp_" + "a1" * 18, "-----BEGIN RSA PRIVATE KEY-----",
               "Token = 12345678abc"]
NO_CREDENTIALS = ["the password: required for login", "AKIA short", "xAKIA" + "Q7" * 8, "token=short1", "secret garden 2024-11-01", "password=",
                  "token=" * 3000 + "x", "A" * 5000 + "=1"]


def test_credentials_are_protected_too(spark):
    texts = [f"words before {c} words after" for c in CREDENTIALS] + NO_CREDENTIALS + ["", None, "é𝒳 " + CREDENTIALS[1] + " a@b.cc"]
    docs = spark.createDataFrame([(i, t, None, None, 0) for i, t in enumerate(texts)], DOCS)
    got = {r.doc_id: [(s.start, s.end) for s in r["_secret"]] for r in pii.find(docs).collect()}
    for i, c in enumerate(CREDENTIALS):
        (a, b), = got[i]
        assert texts[i][a:b] == c.rstrip('"') and a == 13
    assert not any(got[i] for i in range(len(CREDENTIALS), len(texts) - 1))
    assert got[len(texts) - 1] == [(3, 3 + len(CREDENTIALS[1]))]
    clean = {r.doc_id: r.text for r in pii.sanitise(docs).collect()}
    assert all("<SECRET>" in clean[i] and CREDENTIALS[i].rstrip('"') not in clean[i] for i in range(len(CREDENTIALS)))


def test_entities_of_one_text_have_disclosing_terms(spark):
    rows = [(1, "common words about Wintermute contact joe@x.org today", None, None, 0)]
    rows += [(i, f"common words about nothing today filler{i}", None, None, 0) for i in range(10, 60)]
    got = {r.doc_id: [s.value for s in r["_term"]] for r in pii.find(spark.createDataFrame(rows, DOCS)).collect()}
    assert "Wintermute" in got.pop(1) and not any(got.values())
    found = pii.op8_pii(spark, "/root/testdata/sf0.01").collect()
    assert sum("term:" in r.spans for r in found) > 0


def terms_truth(texts, alpha=1.25):
    """Spans of disclosing terms of every text: whole texts, whatever the distance and the length of a word."""
    words = [{w for w in re.findall(r"[^\W_]+", (t or "").lower()) if re.search(r"[^\W\d_]", w)} for t in texts]
    base = [base_truth(t) for t in texts]
    held = [{(k, texts[i][a:b].lower()) for k, a, b in s} for i, s in enumerate(base)]
    n_term, n_entity, n_both = collections.Counter(), collections.Counter(), collections.Counter()
    for w, h in zip(words, held):
        n_term.update(w)
        n_entity.update(h)
        n_both.update((e, t) for e in h for t in w)
    n, out = len(texts), []
    for t, h, s in zip(texts, held, base):
        told = {w for e in h for w in n_term if n_both[e, w] and 0 < (x := math.log(n_both[e, w] * n / (n_entity[e] * n_term[w]))) and x >= math.log(n / n_entity[e]) / alpha}
        out.append([m[0] for m in re.finditer(r"[^\W_]+", t or "") if m[0].lower() in told and not any(a < m.end() and m.start() < b for _, a, b in s)])
    return out


def test_terms_are_sought_in_whole_documents(spark):
    far = "common words about nothing today " * 20
    texts = [f"Wintermute {far} contact joe@x.org {far} Lee" for i in range(3)] + [f"{far} joe@x.org x@y.zz and Lee x@y.zz zz"]
    texts += [f"common words about nothing today filler{i} and" for i in range(50)] + ["Lee", "", None, "ann@b.cc bob@b.cc Ü " + far]
    docs = spark.createDataFrame([(i, t, None, None, 0) for i, t in enumerate(texts)], DOCS)
    got = {r.doc_id: [s.value for s in r["_term"]] for r in pii.find(docs).collect()}
    want = terms_truth(texts)
    assert [got[i] for i in range(len(texts))] == want
    assert {"Wintermute", "Lee"} <= set(want[0]) and "Ü" in want[-1] and not want[55]


def test_sanitising_keeps_every_row_and_hosts_of_many_labels_are_cheap(spark):
    docs = spark.createDataFrame([(1, "mail a@b.org now"), (2, "nothing here"), (3, None), (4, "")], "doc_id long, text string")
    got = {r.doc_id: r.text for r in pii.sanitise(docs).collect()}
    assert set(got) == {1, 2, 3, 4} and "<EMAIL>" in got[1] and (got[2], got[3], got[4]) == ("nothing here", None, "")
    pages = spark.createDataFrame([(1, "http://" + "a." * 60_000 + "example.org/es/x", "kept")], "page_id long, url string, _head string")
    row = url_filter.judge(pages, url_filter.rule_table(spark)).first()
    assert (row.rule, row.verdict, row._head) == ("example.org/es/", "block", "kept")
