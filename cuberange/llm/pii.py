"""Personal data: patterns first, then terms that give them away (JVM side only).

Base spans are the leftmost non-overlapping matches of four patterns, each kind for itself, less those that fail its
check. Credentials (public key formats, and values with a digit set after a name like password or token) are found
beside them as spans of kind `secret` (the digit is sought in the first 256 characters, the value taken whole). Every
distinct value found is a protected entity, in however few texts it occurs. A term is a run of letters and digits with
a letter, of any length. For each term anywhere in a document of an entity, the corpus tells how much the term
discloses it: pointwise mutual information of "document holds the term" and "document holds the entity", against the
entity's own information content. Where it reaches 1/alpha of that content the term is a disclosing term; its
occurrences in documents of the entity, outside the spans found before, become spans of kind `term`.

Positions are code points from 0, the end exclusive.  Defined cases: null text counts as empty; without any span
the string is empty and the digest that of the empty string; repeated rows are judged alike, row by row.
"""

from __future__ import annotations

from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import settle, table

# The patterns of the contract.  A leading guard (start of a run, or the end of the previous match)
# and possessive repeats make the search linear in the text; the matches are the same.
_LOCAL = "[A-Za-z0-9._%+-]"
PATTERNS = {
    "email": rf"(?:\G|(?<!{_LOCAL})){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++){3}",
    "card": r"(?<![0-9])[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
KINDS = tuple(PATTERNS)
# Public formats of credentials.
_KEYS = ("A[KS]IA[0-9A-Z]{16}", "gh[pousr]_[0-9A-Za-z]{36,}+", "xox[abprs]-[0-9A-Za-z-]{10,}+", "AIza[0-9A-Za-z_-]{35}",
         "sk_live_[0-9A-Za-z]{16,}+", r"eyJ[0-9A-Za-z_-]{8,}+\.[0-9A-Za-z_-]{8,}+\.[0-9A-Za-z_-]*+")
_NAMES = "password|passwd|passphrase|pwd|secret|token|api[_-]?key|access[_-]?key|private[_-]?key"
_MARKS = ("AKIA", "ASIA", "ghp_", "gho_", "ghu_", "ghs_", "ghr_", "xox", "AIza", "sk_live_", "eyJ", "PRIVATE KEY-----")  # one in each of them
_NAMED = rf"""(?=[apstAPST])(?i:{_NAMES})["']?\s?"""
_VALUE = r"""[^\s"'<>,;&]"""
PATTERNS["secret"] = (rf"""(?<![0-9A-Za-z])(?:{"|".join(_KEYS)})(?![0-9A-Za-z])"""
                      rf"""|{_NAMED}[=:]\s?["']?(?={_VALUE}{{0,255}}[0-9]){_VALUE}{{8,}}+"""
                      r"|-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----")
FOUND = (*KINDS, "secret")  # kinds found by pattern: those of the contract, then credentials
_NEEDS = {"email": lambda t: F.contains(t, F.lit("@")), "ip": lambda t: t.rlike(r"[0-9]\.[0-9]"),
          "card": lambda t: t.rlike(r"[0-9][\x20-]?[0-9]"), "phone": lambda t: t.rlike(r"\+[0-9]"),
          "secret": lambda t: (reduce(or_, [F.contains(t, F.lit(m)) for m in _MARKS])
                               | ((F.contains(t, F.lit("=")) | F.contains(t, F.lit(":"))) & t.rlike(rf"{_NAMED}[=:]")))}

ALPHA = 1.25


def _digits(match: Column) -> Column:
    return F.regexp_replace(match, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    def add(total, i):
        d = F.substring(digits, F.length(digits) - i, F.lit(1)).cast("int")
        d = F.when(i % 2 == 1, F.when(d >= 5, d * 2 - 9).otherwise(d * 2)).otherwise(d)
        return total + d
    return F.aggregate(F.sequence(F.lit(0), F.length(digits) - 1), F.lit(0), add) % 10 == 0


def _holds(kind: str, match: Column) -> Column:
    if kind == "ip":
        short = F.transform(F.split(match, r"\."), lambda p: F.regexp_replace(p, "^0+(?=.)", ""))
        return F.forall(short, lambda p: (F.length(p) <= 3) & (p.try_cast("int") <= 255))
    if kind == "card":
        d = _digits(match)
        return F.length(d).between(16, 19) & _luhn(d)
    if kind == "phone":
        return F.length(_digits(match)).between(8, 15)
    return F.lit(True)


_SPANS = "array<struct<start:long,end:long,value:string>>"


def located(text: Column, pattern: str) -> Column:
    """All matches with their places: the pieces between matches and the matches, laid end to end."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    between = F.split(text, pattern, -1)
    both = F.zip_with(F.slice(between, F.lit(1), F.size(found)), found, lambda b, m: F.struct(b.alias("b"), m.alias("m")))
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast(_SPANS).alias("out"))

    def step(acc, x):
        s = acc["at"] + F.length(x["b"])
        e = s + F.length(x["m"])
        one = F.struct(s.alias("start"), e.alias("end"), x["m"].alias("value"))
        return F.struct(e.alias("at"), F.concat(acc["out"], F.array(one)).alias("out"))

    return F.aggregate(both, start, step, lambda acc: acc["out"])


def base_spans(text: Column, kind: str) -> Column:
    spans = F.filter(located(text, PATTERNS[kind]), lambda s: _holds(kind, s["value"]))
    return F.when(_NEEDS[kind](text), spans).otherwise(F.array().cast(_SPANS))


def scan(docs: DataFrame) -> DataFrame:
    """One pass over all texts: columns of `docs` but the text, spans per kind, and the text where there are any."""
    text = F.coalesce(F.col("text"), F.lit(""))
    out = docs.withColumn("text", text).withColumns({f"_{k}": base_spans(F.col("text"), k) for k in FOUND})
    any_span = sum((F.size(f"_{k}") for k in FOUND), F.lit(0)) > 0
    return out.withColumn("text", F.when(any_span, F.col("text")))


def _of_kinds(kinds, make) -> Column:
    """One array over the spans of all `kinds`, kind by kind."""
    def part(kind):
        return F.transform(F.col(f"_{kind}"), lambda s: make(kind, s))
    return F.concat(*[part(k) for k in kinds])


def _entity(kind: str, span: Column) -> Column:
    return F.concat(F.lit(kind + ":"), F.lower(span["value"]))


def _words(text: Column) -> Column:
    return F.filter(F.array_distinct(F.split(F.lower(text), r"[^\p{L}\p{N}]+")), lambda w: w.rlike(r"\p{L}"))


def disclosing_terms(docs: DataFrame, scanned: DataFrame, alpha: float = ALPHA) -> DataFrame:
    """(_row, term) pairs whose term gives an entity of the row away.  `scanned` is scan() of `docs`, settled."""
    marked = scanned.where(F.col("text").isNotNull())
    held = marked.select("_row", F.explode(F.array_distinct(_of_kinds(FOUND, _entity))).alias("entity"))
    # Entities of the same rows have the same answers: they are judged once, known by count, least and hash of the rows.
    same = ["n_entity", "least", "rows"]
    alike = held.groupBy("entity").agg(F.count("*").alias("n_entity"), F.min("_row").alias("least"), F.bit_xor(F.xxhash64("_row")).alias("rows"))
    of_row = held.join(alike, "entity").select("_row", *same).distinct()
    words = of_row.join(marked.select("_row", _words(F.col("text")).alias("words")), "_row").select("_row", *same, F.explode("words").alias("term"))
    together = settle(words.groupBy(*same, "term").agg(F.count("*").alias("n_both")), "pii-together")
    # Every word of every text is counted, partly before the shuffle; only then do the few candidates join.
    counts = docs.select(F.explode(_words(F.col("text"))).alias("term")).groupBy("term").agg(F.count("*").alias("n_term"))
    n_docs = docs.agg(F.count("*").alias("n_docs"))
    n = F.col("n_docs").cast("double")
    information = F.log(n / F.col("n_entity"))
    shared = F.log(F.col("n_both") * n / (F.col("n_entity") * F.col("n_term")))
    telling = (together.join(counts, "term").join(F.broadcast(n_docs))
               .where((shared > 0) & (shared >= information / alpha)).select(*same, "term"))
    # Each row meets the terms by its own words, so a term is never laid beside rows that do not hold it.
    return words.join(telling, [*same, "term"], "left_semi").select("_row", "term").distinct()


def find(docs: DataFrame, alpha: float = ALPHA, whole: bool = False) -> DataFrame:
    """Every row of `docs` (doc_id and text used) with _email.._phone (base spans), _secret and _term (added spans);
    text is kept where there are spans, and as it was in _whole if `whole`."""
    docs = docs.select("doc_id", "text", *[F.col("text").alias("_whole")] * whole)
    numbered = scan(docs).withColumn("_row", F.monotonically_increasing_id())
    scanned = settle(numbered, "pii-scan")
    terms = settle(disclosing_terms(docs, scanned, alpha), "pii-terms")
    marked = scanned.where(F.col("text").isNotNull())
    wanted = terms.select("_row").distinct()
    word = r"[\p{L}\p{N}]+"
    found = F.regexp_extract_all("text", F.lit(word), F.lit(0))
    between = F.split("text", word, -1)
    tokens = (marked.join(wanted, "_row", "left_semi")
              .select("_row", F.posexplode(F.arrays_zip(F.slice(between, F.lit(1), F.size(found)).alias("b"), found.alias("m"))).alias("n", "x"))
              .select("_row", "n", F.length("x.b").alias("gap"), F.col("x.m").alias("value")))
    run = Window.partitionBy("_row").orderBy("n").rowsBetween(Window.unboundedPreceding, 0)
    placed = (tokens.withColumn("end", F.sum(F.col("gap") + F.length("value")).over(run).cast("long"))
              .withColumn("start", F.col("end") - F.length("value")).withColumn("term", F.lower("value"))
              .join(terms, ["_row", "term"], "left_semi"))
    added = placed.groupBy("_row").agg(F.sort_array(F.collect_list(F.struct("start", "end", "value"))).alias("_term"))
    base = _of_kinds(FOUND, lambda k, s: s)
    outside = F.filter("_term", lambda t: ~F.exists(base, lambda s: (s["start"] < t["end"]) & (t["start"] < s["end"])))
    return scanned.join(added, "_row", "left").withColumn("_term", F.coalesce(outside, F.array().cast(_SPANS)))


def _listed(kinds) -> Column:
    return F.array_join(_of_kinds(kinds, lambda k, s: F.concat_ws(
        ":", F.lit(k), s["start"].cast("string"), s["end"].cast("string"))), ",")


def sanitise(docs: DataFrame) -> DataFrame:
    """doc_id and text of every row, each span replaced by its kind in angle brackets; overlapping spans merge under
    the kind that starts first.  Texts without spans stay as they are, null ones null."""
    found = find(docs, whole=True)
    spans = F.array_sort(_of_kinds((*FOUND, "term"), lambda k, s: F.struct(
        s["start"].alias("start"), s["end"].alias("end"), F.lit(k).alias("kind"))))
    text = F.col("text")

    def step(acc, s):
        fresh = s["start"] >= acc["at"]
        piece = F.concat(F.substring(text, (acc["at"] + 1).cast("int"), (s["start"] - acc["at"]).cast("int")),
                         F.lit("<"), F.upper(s["kind"]), F.lit(">"))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(fresh, F.concat(acc["out"], piece)).otherwise(acc["out"]).alias("out"))

    clean = F.aggregate(spans, F.struct(F.lit(0).cast("long").alias("at"), F.lit("").alias("out")), step,
                        lambda acc: F.concat(acc["out"], F.substring(text, (acc["at"] + 1).cast("int"), F.length(text))))
    return found.select("doc_id", F.when(F.size(spans) > 0, clean).otherwise(F.col("_whole")).alias("text"))


def op8_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The contract's columns; n_secret and n_term count the added spans, n_spans all of them."""
    found = find(table(spark, sf_dir, "documents"))
    number = {k: F.size(f"_{k}").cast("long") for k in (*FOUND, "term")}
    return found.select("doc_id", *[number[k].alias(f"n_{k}") for k in KINDS],
                        F.sha2(_listed(KINDS), 256).alias("base_sha256"), _listed((*FOUND, "term")).alias("spans"),
                        *[number[k].alias(f"n_{k}") for k in ("secret", "term")], sum(number.values(), F.lit(0)).alias("n_spans"))
