"""Exact Jaccard self-join of word-shingle sets, with skipping by set relations.

Sets are made of 64-bit hashes of five-word shingles; equal sets count once under a 64-bit set id.  One global order
(by classes of how many sets a first pass found them in, rarer ones first, then by hash) gives each set a prefix so long that linked sets
share a shingle of both prefixes: the inverted lists over prefixes miss no link.  The lists are then used in two ways,
and never squared:

* Answers from answers.  A few sets of each list answer for the list: every other member is compared with those only.
  Members found similar to one, directly or through other lists, fall into one component; a list whose members are all
  in one component is skipped whole.  Rounds with other answering sets follow while they lower the pairs left.  A member
  similar to an answering set also keeps what it has more and less than that set: two such members are then judged from
  the known overlaps, by bounds or from the two small differences, without their whole sets.
* Block skipping.  What is left of a list is cut into blocks by the place of the entries (the prefix shingle before
  this one) and the size of their sets.  Blocks meet, not entries: two blocks after the same shingle were met in that
  shingle's list, and blocks of sizes, positions or a component that leave no link are skipped whole.  Only entries of
  blocks that are left meet, in the first lists they share.

Pairs then pass parity sketches that grow with the set: bits that differ between two sketches count distinct shingles
held by one set alone, so a pair beyond the allowed difference is out for certain.  What is left is compared exactly.

Defined cases: null text and texts without words have the empty set (size 0) and link with nothing; with fewer than
five words the whole sequence is the one shingle; very long texts are sets like others, their sketches grow; rows that
repeat an id keep their own rows; an empty table gives no rows; null ids get a component of the least id among what
they link with, null if there is none; columns other than doc_id and text are not read.
"""

from __future__ import annotations

import hashlib
from functools import reduce
from operator import or_

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fits_broadcast, settle, table
from .words import large_strings, rebatch, split_words

SHINGLE = 5
#: Longs of the least sketch.
SKETCH_LONGS = 16
#: Longs of the small sketch that travels with list entries.
SMALL = tuple(f"k{k}" for k in range(8))
#: Sets that answer for a list in one round; entry pairs of blocks, to an entry, above which there is another round.
HEADS, PAIRS_PER_ENTRY = 4, 32
#: Prefix shingles before its own that a list entry knows.
BEFORE = ("q1", "q2", "q3")
#: Characters of text that a task turns into sets at a time.
BATCH_CHARS = 2_000_000
#: Most bits of a sieve; what would need more is joined instead.
SIEVE_BITS = 1 << 27
#: Frequency classes of shingles, as powers of two, and the share of a set's larger hashes that is counted for them.
CLASSES = (1, 3, 5, 7, 9, 12, 15, 18, 22, 26, 30)
PICKED = 16
#: Components sent to every executor at most; more are joined.
MOST_BROADCAST = 200_000

_FACTOR = np.uint64(0x9E3779B97F4A7C15)


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def shingle_sets(texts: pa.Array) -> list[np.ndarray]:
    """Ascending distinct shingle hashes (uint64) of every text."""
    codes, words, offsets = split_words(pc.ascii_lower(texts))
    hashed = np.array([xxhash.xxh3_64_intdigest(w) for w in words.to_pylist()], dtype=np.uint64)
    flat = hashed[codes] if len(codes) else np.zeros(0, dtype=np.uint64)
    n = len(flat)
    rolled = np.zeros(max(0, n - SHINGLE + 1), dtype=np.uint64)
    for k in range(SHINGLE):
        rolled = rolled * _FACTOR + flat[k:k + len(rolled)]
    rolled = _mix(rolled)
    out = []
    for a, b in zip(offsets[:-1], offsets[1:]):
        if b - a >= SHINGLE:
            s = np.sort(rolled[a:b - SHINGLE + 1])
            out.append(s[np.concatenate([[True], s[1:] != s[:-1]])])
        elif b > a:
            h = np.array([b - a], dtype=np.uint64)
            for i in range(a, b):
                h = h * _FACTOR + flat[i]
            out.append(_mix(h))
        else:
            out.append(np.zeros(0, dtype=np.uint64))
    return out


def set_id(s: np.ndarray) -> int:
    return int.from_bytes(hashlib.blake2b(s.tobytes(), digest_size=8).digest(), "little", signed=True)


def sketch(s: np.ndarray) -> np.ndarray:
    """Parity of the number of shingles in each of some classes: two to four bits a shingle, a power of two of longs and
    SKETCH_LONGS at least.  Folding the halves of a sketch onto each other gives the one of half the length."""
    longs = max(SKETCH_LONGS, 1 << max(0, (len(s) - 1) // 32).bit_length())
    odd = np.bincount((s >> np.uint64(8)).astype(np.int64) % (64 * longs), minlength=64 * longs) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def folded(k: np.ndarray, longs: int) -> np.ndarray:
    while len(k) > longs:
        k = k[:len(k) // 2] ^ k[len(k) // 2:]
    return k


def prefix_length(n: int) -> int:
    return n - -(-4 * n // 5) + 1


def shared_sieves(docs: DataFrame) -> list[np.ndarray]:
    """Sieves of shingles by how many sets hold them, for frequency classes from CLASSES on.  Counted over all documents:
    the least hashes of each set, and of its others those that a hash of shingle and set picks, one in PICKED, which
    stand for as many.  It only sets the order of prefixes, so what the sieves do not know costs time and no link."""

    def run(batches):
        for batch in rebatch(batches, BATCH_CHARS):
            seen: dict[int, np.ndarray] = {}
            for s in shingle_sets(large_strings(batch.column("text"))):
                if len(s):
                    seen.setdefault(set_id(s), s)
            if not seen:
                continue
            least = [s[:prefix_length(len(s))] for s in seen.values()]
            rest = [s[prefix_length(len(s)):] for s in seen.values()]
            picked = [s[((s ^ np.uint64(i & (1 << 64) - 1)) * _FACTOR) % np.uint64(PICKED << 32) < np.uint64(1 << 32)] for i, s in zip(seen, rest)]
            values = np.concatenate(least + picked)
            weight = np.repeat(np.array([1, PICKED]), [sum(map(len, least)), sum(map(len, picked))])
            order = np.argsort(values, kind="stable")
            values = values[order]
            edge = np.flatnonzero(np.concatenate([[True], values[1:] != values[:-1]]))
            yield pa.RecordBatch.from_arrays([pa.array(values[edge].view(np.int64)), pa.array(np.diff(np.append(edge, len(values)))),
                                              pa.array(np.add.reduceat(weight[order], edge))], ["x", "m", "k"])

    counted = (docs.select("text").mapInArrow(run, "x long, m long, k long").groupBy("x").agg(F.sum("m").alias("m"), F.sum("k").alias("k"))
               .where(F.col("m") > 1).select("x", (F.length(F.bin("k")) - 1).cast("int").alias("k")))
    counted = settle(counted, "jaccard-shared")
    sizes = {r.k: r["count"] for r in counted.groupBy("k").count().collect()}
    out = []
    for least in CLASSES:
        total = sum(n for k, n in sizes.items() if k >= least)
        n_bits = sieve_bits(total, 16)
        if total and n_bits is not None:
            out.append(sieve(counted.where(F.col("k") >= least).select("x"), n_bits))
    return out


def prefixes(docs: DataFrame, shared: list[np.ndarray]) -> DataFrame:
    """doc_id, copy (hash of the text), n, sid, sketch and prefix; the last two only with the first copy of a set in a batch."""
    sent = docs.sparkSession.sparkContext.broadcast(shared)

    def run(batches):
        for batch in rebatch(batches, BATCH_CHARS):
            sets = shingle_sets(large_strings(batch.column("text")))
            flat = np.concatenate([np.zeros(0, dtype=np.uint64), *sets]).view(np.int64)
            rank = np.zeros(len(flat), dtype=np.int8)
            for bits in sent.value:
                rank += passes(bits, flat)
            sizes, ids, sketches, heads, seen, at = [], [], [], [], set(), 0
            for s in sets:
                n = len(s)
                own, at = slice(at, at + n), at + n
                sid = set_id(s) if n else None
                sizes.append(n)
                ids.append(sid)
                if not n or sid in seen:
                    sketches.append(None)
                    heads.append(None)
                    continue
                seen.add(sid)
                sketches.append(sketch(s))
                heads.append(flat[own][np.argsort(rank[own], kind="stable")[:prefix_length(n)]])
            longs = pa.list_(pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("copy"), pa.array(sizes, pa.int64()), pa.array(ids, pa.int64()),
                                              pa.array(sketches, longs), pa.array(heads, longs)], ["doc_id", "copy", "n", "sid", "sketch", "prefix"])

    return docs.select("doc_id", "text", F.xxhash64("text").alias("copy")).mapInArrow(run, "doc_id long, copy long, n long, sid long, sketch array<long>, prefix array<long>")


def sieve_bits(values: int, each: int = 8) -> int | None:
    """Bits for so many values, a power of two; None beyond the most."""
    bits = max(1 << 16, 1 << (each * values).bit_length())
    return bits if bits <= SIEVE_BITS else None


def sieve(values: DataFrame, n_bits: int) -> np.ndarray:
    """A bit for each value (column x, long) modulo `n_bits`."""
    slot = values.select(F.pmod("x", F.lit(n_bits)).alias("x"))
    parts = slot.groupBy(F.expr("x div 32768").alias("part")).agg(F.expr("bitmap_construct_agg(x % 32768)").alias("bits")).collect()
    bits = np.zeros(n_bits // 8, dtype=np.uint8)
    for r in parts:
        bits[r.part * 4096:(r.part + 1) * 4096] = np.frombuffer(bytes(r.bits), dtype=np.uint8)
    return bits


def passes(bits: np.ndarray, values: np.ndarray) -> np.ndarray:
    at = values & (8 * len(bits) - 1)
    return (bits[at >> 3] >> (at & 7).astype(np.uint8) & 1).astype(bool)


def whole_sets(docs: DataFrame, rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """sid and set of the sets whose id is in `wanted` (column sid, distinct), of a few more that share a sieve bit, and
    of rows without an id.  Documents are picked by id first, so few are shingled again."""
    bearers = settle(rows.join(wanted, "sid", "left_semi").groupBy("sid").agg(F.min("doc_id").alias("x")).where(F.col("x").isNotNull()).select("x"), "jaccard-bearers")
    n_bits = sieve_bits(bearers.count(), 64)
    docs = docs.select("doc_id", "text")
    if n_bits is None:
        docs = docs.join(bearers.withColumnRenamed("x", "doc_id"), "doc_id", "left_semi").unionByName(docs.where(F.col("doc_id").isNull()))
    sent = None if n_bits is None else docs.sparkSession.sparkContext.broadcast(sieve(bearers, n_bits))

    def run(batches):
        for batch in batches:
            if sent is not None:
                ids = batch.column("doc_id")
                keep = passes(sent.value, pc.fill_null(ids, 0).to_numpy(zero_copy_only=False)) | ids.is_null().to_numpy(zero_copy_only=False)
                batch = batch.filter(pa.array(keep))
            for part in rebatch([batch], BATCH_CHARS):
                sets = [s for s in shingle_sets(large_strings(part.column("text"))) if len(s)]
                yield pa.RecordBatch.from_arrays([pa.array([set_id(s) for s in sets], pa.int64()),
                                                  pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))], ["sid", "set"])

    return docs.mapInArrow(run, "sid long, set array<long>").dropDuplicates(["sid"])


def shared_postings(rows: DataFrame) -> DataFrame:
    """s, sid, n, p and q1 to q3: prefix entries whose shingle is in two prefixes or more, with the shingles before it
    (0: none).  Shingles are counted alone; what is in one prefix only is then sieved out before entries move."""
    headed = rows.where(F.col("prefix").isNotNull()).select("sid", "n", "prefix")
    counted = settle(headed.select(F.explode("prefix").alias("s")).groupBy("s").count().where(F.col("count") > 1).select(F.col("s").alias("x")), "jaccard-counted")
    n_bits = sieve_bits(counted.count())
    if n_bits is None:
        near = [F.coalesce(F.get("prefix", F.col("p") - k), F.lit(0)).cast("long").alias(q) for k, q in enumerate(BEFORE, 1)]
        return (headed.select("sid", "n", "prefix", F.posexplode("prefix").alias("p", "s")).select("s", "sid", "n", "p", *near)
                .join(counted.withColumnRenamed("x", "s"), "s", "left_semi"))
    sent = rows.sparkSession.sparkContext.broadcast(sieve(counted, n_bits))

    def run(batches):
        for batch in batches:
            heads = batch.column("prefix")
            flat = heads.flatten().to_numpy(zero_copy_only=False)
            sizes = pc.list_value_length(heads).to_numpy(zero_copy_only=False).astype(np.int64)
            at = np.flatnonzero(passes(sent.value, flat))
            row = np.repeat(np.arange(len(sizes)), sizes)[at]
            p = at - (np.cumsum(sizes) - sizes)[row]
            kept = flat[at]
            near = []
            for k in range(1, len(BEFORE) + 1):
                q = np.zeros(len(kept), dtype=np.int64)
                q[k:] = np.where(row[k:] == row[:-k], kept[:-k], 0)
                near.append(pa.array(q))
            some = pa.array(row)
            yield pa.RecordBatch.from_arrays([pa.array(kept), batch.column("sid").take(some), batch.column("n").take(some), pa.array(p.astype(np.int32)), *near],
                                             ["s", "sid", "n", "p", *BEFORE])

    return headed.mapInArrow(run, "s long, sid long, n long, p int, " + ", ".join(f"{q} long" for q in BEFORE))


def _fits(na: Column, nb: Column) -> Column:
    """Sizes that allow a link."""
    return (5 * na >= 4 * nb) & (5 * nb >= 4 * na)


def _reach(na: Column, pa_: Column, nb: Column, pb: Column) -> Column:
    """Whether sets sharing the shingles at these positions can reach the overlap a link needs."""
    return 9 * (F.least(pa_, pb) + 1 + F.least(na - pa_ - 1, nb - pb - 1)) >= 4 * (na + nb)




def _linked(both: Column, na: Column, nb: Column) -> Column:
    return 9 * both >= 4 * (na + nb)


def measured(pairs: DataFrame, facts: DataFrame, docs: DataFrame, rows: DataFrame, name: str, led: DataFrame | None = None) -> DataFrame:
    """pairs (a, b distinct) -> a, b, na, nb and both (the exact overlap) of those that sketches and known answers leave
    in doubt, and of those that known answers settle as links (both is then a lower bound that suffices).  Pairs with whole sets
    compared also have minus (in b only) and plus (in a only) where they are similar, else null."""
    fact = facts.select("sid", "n", "sketch")
    if led is not None:
        fact = fact.join(led.select("sid", "h", "nh", "i"), "sid", "left")
    one, two = ([F.col("sid").alias(x), *[F.col(c).alias(c + x) for c in fact.columns[1:]]] for x in "ab")
    # Sets that fit in size have sketches of equal length, or one twice the other's, which is then folded.
    def fold(k, other):
        half = F.size(other)
        return F.when(F.size(k) > half, F.zip_with(F.slice(k, F.lit(1), half), F.slice(k, half + 1, half), lambda x, y: x.bitwiseXOR(y))).otherwise(k)

    ka, kb = fold(F.col("sketcha"), F.col("sketchb")), fold(F.col("sketchb"), F.col("sketcha"))
    apart = F.aggregate(F.zip_with(ka, kb, lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda t, x: t + x)
    na, nb = F.col("na"), F.col("nb")
    met = pairs.join(fact.select(one), "a").join(fact.select(two), "b").where(9 * apart <= na + nb)
    nothing = [F.lit(None).cast("array<long>").alias(c) for c in ("minus", "plus")]
    if led is None:
        near = settle(met.select("a", "b", "na", "nb"), f"{name}-near")
        settled = None
    else:
        ia, ib = F.col("ia"), F.col("ib")
        same = F.coalesce(F.col("ha") == F.col("hb"), F.lit(False))
        most = F.least(ia, ib) + F.least(na - ia, nb - ib)
        least = ia + ib - F.col("nha")
        near = settle(met.where(~same | _linked(most, na, nb)).select("a", "b", "na", "nb", same.alias("same"), F.when(same & _linked(least, na, nb), least).alias("sure")), f"{name}-near")
        settled = near.where(F.col("sure").isNotNull()).select("a", "b", "na", "nb", F.col("sure").alias("both"), *nothing)
        # Overlap of two sets led by h: what is left of h in both, and what both have beside it.
        own, other = ([F.col("sid").alias(x), F.col("nh"), F.col("minus").alias("minus" + x), F.col("plus").alias("plus" + x)] for x in "ab")
        derived = F.col("nh") - F.size("minusa") - F.size("minusb") + F.size(F.array_intersect("minusa", "minusb")) + F.size(F.array_intersect("plusa", "plusb"))
        settled = settled.unionByName(near.where(F.col("same") & F.col("sure").isNull()).join(led.select(own), "a").join(led.select(other).drop("nh"), "b")
                                      .select("a", "b", "na", "nb", derived.cast("long").alias("both"), *nothing))
        near = near.where(~F.col("same")).select("a", "b", "na", "nb")
    if near.isEmpty():
        whole = near.select("a", "b", "na", "nb", F.lit(0).cast("long").alias("both"), *nothing)
    else:
        sets = whole_sets(docs, rows, near.select(F.col("a").alias("sid")).union(near.select("b")).distinct())
        whole = (near.join(sets.select(F.col("sid").alias("a"), F.col("set").alias("sa")), "a")
                 .join(sets.select(F.col("sid").alias("b"), F.col("set").alias("sb")), "b")
                 .select("a", "b", "na", "nb", F.size(F.array_intersect("sa", "sb")).cast("long").alias("both"), "sa", "sb"))
        if led is None:
            similar = 3 * F.col("both") >= 2 * F.greatest("na", "nb")
            whole = whole.select("a", "b", "na", "nb", "both", F.when(similar, F.array_except("sb", "sa")).alias("minus"), F.when(similar, F.array_except("sa", "sb")).alias("plus"))
        else:
            whole = whole.select("a", "b", "na", "nb", "both", *nothing)
    return settle(whole if settled is None else whole.unionByName(settled), f"{name}-measured")


def components(links: DataFrame) -> DataFrame:
    """(node, label) for all ends of `links` (a, b): labels spread to neighbours and jump to their own label, so a
    chain takes as many rounds as its length has binary digits."""
    edges = settle(links.select("a", "b").union(links.select("b", "a")).distinct().select(F.col("a").alias("node"), F.col("b").alias("other")), "cc-edges")
    labels = settle(edges.groupBy("node").agg(F.least("node", F.min("other")).alias("label")), "cc-labels")
    while True:
        other = labels.select(F.col("node").alias("other"), F.col("label").alias("theirs"))
        spread = edges.join(other, "other").groupBy("node").agg(F.min("theirs").alias("theirs"))
        lower = labels.join(spread, "node").select("node", F.least("label", "theirs").alias("next"), F.col("label").alias("was"))
        jump = labels.select(F.col("node").alias("next"), F.col("label").alias("beyond"))
        stepped = settle(lower.join(jump, "next").select("node", F.least("next", "beyond").alias("label"), "was"), "cc-labels")
        if stepped.where(F.col("label") != F.col("was")).isEmpty():
            return stepped.select("node", "label")
        labels = stepped.select("node", "label")


def _small(k: int) -> Column:
    """Long `k` of the small sketch, to which every sketch folds."""
    return F.aggregate(F.filter("sketch", lambda x, i: i % len(SMALL) == k), F.lit(0).cast("long"), lambda t, x: t.bitwiseXOR(x))


def _met_before() -> Column:
    """Whether entries x and y have one of the shingles just before in common: they met in that one's list."""
    return reduce(or_, [(F.col(f"x.{i}") == F.col(f"y.{j}")) & (F.col(f"x.{i}") != 0) for i in BEFORE for j in BEFORE])


def _sketches_allow(sizes: Column | None = None) -> Column:
    """Whether the small sketches of entries x and y, or of blocks of one entry, leave a link possible."""
    apart = sum((F.bit_count(F.col(f"x.{k}").bitwiseXOR(F.col(f"y.{k}"))) for k in SMALL), F.lit(0))
    return 9 * apart <= (F.col("x.min_n") + F.col("y.min_n") if sizes is None else sizes)


def _blocks(lists: DataFrame, facts: DataFrame) -> DataFrame:
    """Pairs of blocks of a list whose entries have to meet: s, q1 and z of either block (second ones with 2), and the
    number of entry pairs.  A block has the entries of a list after the same shingle (q1) and of one size class (z).  Of
    two blocks the one with fewer entries comes first; two of one entry each are judged like the entries."""
    spans = [f(c).alias(f"{f.__name__}_{c}") for c in ("n", "p", "c") for f in (F.min, F.max)]
    lone = [F.min(c).alias(c) for c in ("sid", *BEFORE[1:])]
    blocks = lists.groupBy("s", "q1", "z").agg(F.count("*").alias("k"), *spans, *lone).join(facts.select("sid", *[_small(k).alias(c) for k, c in enumerate(SMALL)]), "sid")
    x, y = blocks.alias("x"), blocks.alias("y")
    # Both after the same shingle: they met in its list.  Entries after none meet one another.
    place = [F.struct(f"{b}.k", f"{b}.q1", f"{b}.z") for b in "xy"]
    ordered = ((F.col("x.q1") != F.col("y.q1")) | (F.col("x.q1") == 0)) & (place[0] <= place[1])
    differ = (F.col("x.k") > 1) | (F.col("y.k") > 1) | (~_met_before() & _sketches_allow())
    sizes = (5 * F.col("x.max_n") >= 4 * F.col("y.min_n")) & (5 * F.col("y.max_n") >= 4 * F.col("x.min_n"))
    reach = 9 * F.least(F.col("x.max_n") - F.col("x.min_p"), F.col("y.max_n") - F.col("y.min_p")) >= 4 * (F.col("x.min_n") + F.col("y.min_n"))
    several = (F.col("x.min_c") != F.col("y.max_c")) | (F.col("x.max_c") != F.col("y.min_c"))
    alike = (F.col("x.q1") == F.col("y.q1")) & (F.col("x.z") == F.col("y.z"))
    met = x.join(y, (F.col("x.s") == F.col("y.s")) & ordered & sizes & reach & several & differ)
    return met.select("x.s", "x.q1", "x.z", F.col("y.q1").alias("q1_2"), F.col("y.z").alias("z_2"),
                      F.when(alike, F.col("x.k") * (F.col("x.k") - 1) / 2).otherwise(F.col("x.k") * F.col("y.k")).alias("pairs"))


def _crossed(lists: DataFrame, blocks: DataFrame) -> DataFrame:
    """Distinct pairs a < b of sets in different components that meet in blocks.  A pair is taken where none of the
    shingles just before is common to both, so once for most pairs and at their first common shingle for all.  `lists`
    carries small sketches, so what they rule out never leaves the join."""
    x, y = lists.alias("x"), lists.alias("y")
    b = blocks.select("s", "q1", "z", "q1_2", "z_2").alias("b")
    alike = (F.col("x.q1") == F.col("y.q1")) & (F.col("x.z") == F.col("y.z"))
    # Nothing before the first common shingle is common, so what comes from there on has to do.
    reach = 9 * F.least(F.col("x.n") - F.col("x.p"), F.col("y.n") - F.col("y.p")) >= 4 * (F.col("x.n") + F.col("y.n"))
    met = (x.join(b, (F.col("x.s") == F.col("b.s")) & (F.col("x.q1") == F.col("b.q1")) & (F.col("x.z") == F.col("b.z")))
           .join(y, (F.col("b.s") == F.col("y.s")) & (F.col("b.q1_2") == F.col("y.q1")) & (F.col("b.z_2") == F.col("y.z"))
                 & (F.col("x.c") != F.col("y.c")) & (~alike | (F.col("x.sid") < F.col("y.sid")))
                 & _fits(F.col("x.n"), F.col("y.n")) & reach & ~_met_before() & _sketches_allow(F.col("x.n") + F.col("y.n"))))
    return met.select(F.least("x.sid", "y.sid").alias("a"), F.greatest("x.sid", "y.sid").alias("b")).distinct()


def grouped(docs: DataFrame) -> DataFrame:
    """doc_id, copy (hash of the text), n and c (the same for all sets of a component) for every row of `docs`."""
    docs = docs.select("doc_id", "text")
    rows = settle(prefixes(docs, shared_sieves(docs)), "jaccard-prefixes")
    facts = settle(rows.where(F.col("prefix").isNotNull()).dropDuplicates(["sid"]).select("sid", "n", "sketch"), "jaccard-facts")
    posted = settle(shared_postings(rows), "jaccard-postings")
    shared = posted.groupBy("s").agg(F.min("sid").alias("least"), F.max("sid").alias("most")).where(F.col("least") != F.col("most")).select("s")
    # Sizes that fit are in the same class or in neighbouring ones.
    size_class = F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(1.25))).cast("int")
    lists = settle(posted.join(shared, "s").dropDuplicates(["s", "sid"]).withColumns({"z": size_class, "c": F.col("sid")}), "jaccard-lists")
    links = known = led = None
    step, before = 0, None

    def mixed(rows_):
        return rows_.groupBy("s").agg(F.min("c").alias("_low"), F.max("c").alias("_high")).where(F.col("_low") != F.col("_high")).select("s")

    def place(labels):
        own = F.coalesce("label", "sid")
        now = lists.drop("c").join(labels.withColumnRenamed("node", "sid"), "sid", "left").select("s", "sid", "n", "p", *BEFORE, "z", own.alias("c"))
        return settle(now.join(mixed(now), "s", "left_semi"), "jaccard-lists")

    link = _linked(F.col("both"), F.col("na"), F.col("nb"))
    while True:
        # Heads by hashes of the set id, so the same few sets answer for all lists they are in.
        heads = lists.groupBy("s").agg(*[F.min(F.struct(F.xxhash64(F.lit(step * HEADS + i), "sid").alias("o"), "sid", "n", "p", "c")).alias(f"h{i}") for i in range(HEADS)])
        heads = heads.select("s", F.explode(F.array_distinct(F.array(*[F.col(f"h{i}").dropFields("o") for i in range(HEADS)]))).alias("h"))
        stars = (lists.join(heads, "s").where((F.col("sid") != F.col("h.sid")) & (F.col("c") != F.col("h.c")) & _fits(F.col("n"), F.col("h.n"))
                                              & _reach(F.col("n"), F.col("p"), F.col("h.n"), F.col("h.p")))
                 .select(F.col("sid").alias("a"), F.col("h.sid").alias("b")).distinct())
        if known is not None:
            stars = stars.join(known, ["a", "b"], "left_anti")
        got = measured(stars, facts, docs, rows, f"jaccard-round{step}")
        pairs = got.where(link).select("a", "b")
        links = pairs if links is None else links.unionByName(pairs)
        some = got.select("a", "b")
        known = some if known is None else known.unionByName(some)
        more = got.where(F.col("minus").isNotNull()).select(F.col("a").alias("sid"), F.col("b").alias("h"), F.col("nb").alias("nh"), F.col("both").alias("i"), "minus", "plus")
        led = more if led is None else led.unionByName(more)
        labels = components(links)
        lists = place(labels)
        blocks = settle(_blocks(lists, facts), "jaccard-blocks")
        left, entries = blocks.agg(F.coalesce(F.sum("pairs"), F.lit(0.0))).first()[0], lists.count()
        step += 1
        if left <= PAIRS_PER_ENTRY * entries or (before is not None and left > 0.8 * before):
            break
        before = left
    near = lists.join(blocks.select("s").distinct(), "s", "left_semi").join(facts.select("sid", *[_small(k).alias(c) for k, c in enumerate(SMALL)]), "sid")
    crossed = settle(_crossed(near, blocks), "jaccard-crossed")
    if crossed.isEmpty():
        final = labels
    else:
        # A set led by several keeps one, the same for all that have it.
        chosen = led.groupBy("sid").agg(F.min(F.struct(F.xxhash64("h").alias("o"), *[F.col(c) for c in ("h", "nh", "i", "minus", "plus")])).alias("x"))
        chosen = settle(chosen.select("sid", "x.h", "x.nh", "x.i", "x.minus", "x.plus"), "jaccard-led")
        either = known.unionByName(known.select(F.col("b").alias("a"), F.col("a").alias("b")))
        last = measured(crossed.join(either, ["a", "b"], "left_anti"), facts, docs, rows, "jaccard-rest", chosen).where(link).select("a", "b")
        final = labels if last.isEmpty() else components(links.unionByName(last))
    label = F.coalesce("label", "sid")
    return rows.select("doc_id", "copy", "n", "sid").join(final.withColumnRenamed("node", "sid"), "sid", "left").select("doc_id", "copy", "n", label.alias("c"))


def linked_components(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of `docs`."""
    named = settle(grouped(docs), "jaccard-components")
    smallest = (named.where(F.col("c").isNotNull()).groupBy("c").agg(F.min("doc_id").alias("component_id"), F.count("*").alias("k"))
                .where(F.col("k") > 1).drop("k"))
    small = fits_broadcast(smallest, MOST_BROADCAST)
    # Rows without a set stay out of the join: they would all meet under one null key.
    found = named.where(F.col("c").isNotNull()).join(F.broadcast(smallest) if small else smallest, "c", "left")
    return found.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id")).unionByName(
        named.where(F.col("c").isNull()).select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id")))


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of `docs`, all columns, that come first in their component by id, then by hash of the text, so one of
    each group stays.  A document is an id with a text: rows that repeat both stay once, and other texts under the same
    id are judged for themselves.  Rows without an id cannot be told apart and stay."""
    found = settle(grouped(docs).where(F.col("doc_id").isNotNull()), "jaccard-components")
    ids, repeated = found.agg(F.count("*"), F.count("*") - F.countDistinct("doc_id")).first()
    if ids and repeated:
        named = docs.where(F.col("doc_id").isNotNull()).dropDuplicates(["doc_id", "text"])
        docs = named.unionByName(docs.where(F.col("doc_id").isNull()))
    first = found.groupBy("c").agg(F.min(F.struct("doc_id", "copy")).alias("first"))
    gone = found.join(first, "c").where(F.struct("doc_id", "copy") != F.col("first")).select("doc_id", F.col("copy").alias("_copy"))
    return docs.withColumn("_copy", F.xxhash64("text")).join(gone, ["doc_id", "_copy"], "left_anti").select(*docs.columns)


def op1_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linked_components(table(spark, sf_dir, "documents"))


ORACLE = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(w) >= 5 THEN unnest(list_transform(range(1, greatest(2, len(w) - 3)), lambda i: array_to_string(w[i:i+4], ' ')))
  ELSE array_to_string(w, ' ') END AS s FROM w WHERE len(w) > 0),
z AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS i FROM s a JOIN s b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
e AS (SELECT x, y FROM p JOIN z u ON u.doc_id = x JOIN z v ON v.doc_id = y WHERE 100 * i >= 80 * (u.n + v.n - i)),
c AS (WITH RECURSIVE r(a, b) AS (SELECT doc_id, doc_id FROM documents UNION
  SELECT r.a, f.y FROM r JOIN (SELECT x, y FROM e UNION ALL SELECT y, x FROM e) f ON f.x = r.b) SELECT a, min(b) AS m FROM r GROUP BY a)
SELECT d.doc_id, coalesce(z.n, 0)::BIGINT AS n_shingles, c.m AS component_id FROM documents d LEFT JOIN z USING (doc_id) JOIN c ON c.a = d.doc_id
"""
