"""PII: pattern spans, and terms that give protected values away.  DataFrame functions only.

E-mail addresses, IP addresses, card and phone numbers are found by pattern and checked (part sizes, Luhn sum, digit
counts).  Corpus co-occurrence then tells which other terms reveal a protected value: a term t that stands with value
v discloses the share ``PMI(t; v) / IC(v)`` of v's information, where ``PMI = log2(N df(t,v) / (df(t) df(v)))`` and
``IC = log2(N / df(v))``.  A term whose share reaches ``threshold`` in at least ``support`` documents is a span of kind
``term``; the query asks for one document, so values of any frequency count.  With ``context="document"``, as in the query, t stands with v in every document that holds both, all four
counts are of rows, and each occurrence in these documents is a span; with ``context="line"`` only occurrences on a
line with the value count and are spans.  Sanitising replaces values by their kind, and such terms by their own
placeholder or by nothing.

Values that stand in the same documents have the same terms, so documents are scored against such classes of values:
one class holds all values of a document that no other document has.  A term that is too frequent for a class, even
if it stood in all its documents, leaves before pairs are counted.  Each count is a hash aggregate over (class or
value, term) or term rows; a value or term that a third of all documents share is combined before it is shuffled.
Nothing is collected but counts.

Defined results: a null text is empty; a null id and repeated rows are kept, each row with its own result; spans are
in code points, end exclusive; equal starts are in the order of the kinds; empty tables give no rows; other columns
are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import written

KINDS = ("email", "ip", "card", "phone")
#: The four patterns.  Possessive loops and the guards in front change no match; they keep the search linear on long runs.
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]++)(?:\.[0-9]++)(?:\.[0-9]++)",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Texts without this have no match and are spared the search.
HINTS = {"email": "[^ ]@[A-Za-z0-9-]", "ip": r"[0-9]\.[0-9]", "card": "(?:[0-9][ -]?){13}[0-9]", "phone": r"\+[0-9]"}
TERM = r"[\p{L}][\p{L}\p{M}'-]{2,}+"
BLOCK = 256


def _ok(kind: str, m: Column) -> Column:
    if kind == "email":
        return F.lit(True)
    digits = F.regexp_replace(m, "[^0-9]", "")
    n = F.length(digits)
    if kind == "phone":
        return n.between(10, 15)
    if kind == "ip":
        return F.forall(F.split(m, r"\."), lambda p: F.length(F.ltrim(p, F.lit("0"))).between(0, 2) | ((F.length(F.ltrim(p, F.lit("0"))) == 3) & (F.ltrim(p, F.lit("0")) <= "255")))
    value = lambda i: F.substring(digits, i, F.lit(1)).cast("int")
    doubled = lambda v: F.when(v > 4, 2 * v - 9).otherwise(2 * v)
    terms = F.transform(F.sequence(F.lit(1), F.least(n, F.lit(19))), lambda i: F.when((n - i) % 2 == 1, doubled(value(i))).otherwise(value(i)))
    return F.when(n.between(14, 19), F.aggregate(terms, F.lit(0), lambda a, b: a + b) % 10 == 0).otherwise(False)


def _pieces(df: DataFrame, text: str, name: str, pattern: str, hint: Column) -> DataFrame:
    """Add ``<name>_hits``, the matches in order, and ``<name>_gaps``, the lengths of what stands between them."""
    nothing = F.array().cast("array<string>")
    hits = F.when(hint, F.regexp_extract_all(F.col(text), F.lit(pattern), F.lit(0))).otherwise(nothing)
    df = df.withColumn(f"{name}_hits", hits)
    gaps = F.when(F.size(f"{name}_hits") > 0, F.split(F.col(text), pattern, -1)).otherwise(nothing)
    return df.withColumn(f"{name}_gaps", F.transform(gaps, F.length))


def _placed(name: str, make) -> Column:
    """An array of ``make(match, start, end)`` over the matches of ``_pieces``.

    Starts are summed up in blocks of BLOCK matches, so the work on a text with very many matches stays nearly linear.
    """
    hits, gaps = F.col(f"{name}_hits"), F.col(f"{name}_gaps")
    both = F.zip_with(hits, F.slice(gaps, 1, F.size(hits)), lambda h, g: F.struct(F.length(h).alias("h"), g.alias("g")))
    blocks = F.transform(F.sequence(F.lit(0), F.floor(F.size(hits) / BLOCK).cast("int")), lambda b: F.slice(both, b * BLOCK + 1, F.lit(BLOCK)))
    none = F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("starts"))
    walked = F.transform(blocks, lambda block: F.aggregate(block, none, lambda a, x: F.struct((a["at"] + x["g"] + x["h"]).alias("at"), F.concat(a["starts"], F.array(a["at"] + x["g"])).alias("starts"))))
    heads = F.aggregate(walked, none, lambda a, w: F.struct((a["at"] + w["at"]).alias("at"), F.concat(a["starts"], F.array(a["at"])).alias("starts")))["starts"]
    starts = F.flatten(F.zip_with(walked, heads, lambda w, o: F.transform(w["starts"], lambda x: x + o)))
    return F.zip_with(hits, starts, lambda h, s: make(h, s, s + F.length(h)))


def _checked(kind: str, order: int) -> Column:
    spans = _placed(kind, lambda h, s, e: F.struct(s.alias("start"), F.lit(order).alias("order"), e.alias("end"), F.lit(kind).alias("kind"), h.alias("value")))
    return F.filter(spans, lambda x: _ok(kind, x["value"]))


def base_spans(docs: DataFrame) -> DataFrame:
    """``docs`` (text never null) with ``base``: array of (start, order, end, kind, value), in order."""
    for kind in KINDS:
        docs = _pieces(docs, "text", kind, PATTERNS[kind], F.col("text").rlike(HINTS[kind]))
    found = [_checked(kind, order) for order, kind in enumerate(KINDS)]
    helpers = [f"{kind}_{x}" for kind in KINDS for x in ("hits", "gaps")]
    return docs.withColumn("base", F.array_sort(F.concat(*found))).drop(*helpers)


def line_terms(rows: DataFrame, pattern: str = TERM) -> DataFrame:
    """One row for each base span and each term on its line: (k, value, term, start, end)."""
    spans = rows.where(F.size("base") > 0).select("k", "text", F.explode("base").alias("b")).select("k", "b.value", "text", F.col("b.start").alias("s"), F.col("b.end").alias("e"))
    before = F.substring_index(F.substring(F.col("text"), F.lit(1), F.col("s")), "\n", -1)
    after = F.substring_index(F.substring(F.col("text"), F.col("e") + 1, F.length("text")), "\n", 1)
    sides = spans.select("k", "value", F.explode(F.array(F.struct((F.col("s") - F.length(before)).alias("at"), before.alias("part")), F.struct(F.col("e").alias("at"), after.alias("part")))).alias("x"))
    sides = _pieces(sides.select("k", "value", "x.at", "x.part"), "part", "t", pattern, F.col("part") != "")
    term = lambda h, s, e: F.struct(F.lower(h).alias("term"), (F.col("at") + s).alias("start"), (F.col("at") + e).alias("end"))
    return sides.select("k", "value", F.explode(_placed("t", term)).alias("x")).select("k", "value", "x.term", "x.start", "x.end").distinct()


def disclosing(texts: DataFrame, near: DataFrame, values: DataFrame, threshold: float, support: int, pattern: str = TERM) -> DataFrame:
    """(value, term) pairs that reach the threshold, with the share.  ``texts`` (text), ``near`` from :func:`line_terms`, ``values`` (k, value)."""
    n = texts.agg(F.count("*").alias("n"))
    pair = near.select("k", "value", "term").distinct().groupBy("value", "term").agg(F.count("*").alias("df_pair")).where(F.col("df_pair") >= support)
    pair = written(pair, "pairs")
    wanted = pair.select("term").distinct()
    words = texts.select(F.explode(F.array_distinct(F.transform(F.regexp_extract_all("text", F.lit(pattern), F.lit(0)), F.lower))).alias("term"))
    few = wanted.count() <= 200_000
    df_term = words.join(F.broadcast(wanted) if few else wanted, "term", "left_semi").groupBy("term").agg(F.count("*").alias("df_term"))
    df_value = values.select("k", "value").distinct().groupBy("value").agg(F.count("*").alias("df_value"))
    scored = pair.join(df_term, "term").join(df_value, "value").crossJoin(F.broadcast(n))  # n is one row
    pmi = F.log2(F.col("n") * F.col("df_pair") / (F.col("df_term") * F.col("df_value")))
    return scored.withColumn("share", pmi / F.log2(F.col("n") / F.col("df_value"))).where((F.col("df_value") < F.col("n")) & (F.col("share") >= threshold)).select("value", "term", "share")


def classes_of(slim: DataFrame) -> DataFrame:
    """(k, classes): the classes of values that each document holds, as structs of a key and ``df_value``."""
    values = slim.where(F.size("base") > 0).select("k", F.explode(F.array_distinct("base.value")).alias("value"))
    h = F.xxhash64("k")
    half = lambda shift: F.sum(F.shiftrightunsigned(h, shift).bitwiseAND(F.lit(0xFFFFFFFF)))
    same = values.groupBy("value").agg(F.count("*").alias("df_value"), half(0).alias("low"), half(32).alias("high"))
    named = values.join(same, "value").select("k", F.struct("low", "high", "df_value").alias("c"))
    return named.groupBy("k").agg(F.collect_set("c").alias("classes"))


def document_terms(texts: DataFrame, slim: DataFrame, threshold: float, support: int, pattern: str = TERM) -> DataFrame:
    """(k, term): the terms of each document that disclose one of its values, over whole documents."""
    n = texts.count()
    found = F.array_distinct(F.transform(F.regexp_extract_all("text", F.lit(pattern), F.lit(0)), F.lower))
    held = slim.where(F.size("base") > 0).select("k", found.alias("terms"))
    wanted = written(held.select(F.explode("terms").alias("term")).distinct(), "wanted")
    words = texts.select(F.explode(found).alias("term"))
    if wanted.count() <= 200_000:
        df_term = words.join(F.broadcast(wanted), "term", "left_semi").groupBy("term").agg(F.count("*").alias("df_term"))
    else:
        df_term = words.groupBy("term").agg(F.count("*").alias("df_term")).join(wanted, "term", "left_semi")
    df_term = written(df_term, "df-term")
    rows = held.join(classes_of(slim), "k").select("k", "classes", F.explode("terms").alias("term"))
    rows = rows.join(df_term, "term").select("k", "term", "df_term", F.explode("classes").alias("c"))
    share = lambda pair: F.log2(n * pair / (F.col("df_term") * F.col("c.df_value"))) / F.log2(n / F.col("c.df_value"))
    most = F.least(F.col("df_term"), F.col("c.df_value"))
    near = written(rows.where((F.col("c.df_value") < n) & (most >= support)).where(share(most) >= threshold), "near")
    pair = near.groupBy("c", "term").agg(F.count("*").alias("df_pair"), F.max("df_term").alias("df_term"))
    told = written(pair.where((F.col("df_pair") >= support) & (share(F.col("df_pair")) >= threshold)).select("c", "term"), "told")
    return near.join(told, ["c", "term"]).select("k", "term").distinct()


def find(docs: DataFrame, threshold: float = 0.9, support: int = 3, context: str = "line") -> DataFrame:
    """All rows with ``spans``: array of (start, order, end, kind, value), base kinds first at equal starts."""
    if context not in ("line", "document"):
        raise ValueError("context is line or document")
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    keyed = texts.withColumn("k", F.concat_ws(":", F.coalesce(F.col("doc_id").cast("string"), F.lit("none")), F.md5("text")))
    based = base_spans(keyed)
    slim = written(based.select("doc_id", "k", "base", F.when(F.size("base") > 0, F.col("text")).alias("text")), "base")
    span = lambda start, end, term: F.struct(start.alias("start"), F.lit(len(KINDS)).alias("order"), end.alias("end"), F.lit("term").alias("kind"), term.alias("value"))
    if context == "document":
        held = _pieces(slim.where(F.size("base") > 0).select("k", "text").dropDuplicates(["k"]), "text", "t", TERM, F.lit(True))
        term = lambda h, s, e: F.struct(F.lower(h).alias("term"), s.alias("start"), e.alias("end"))
        spots = held.select("k", F.explode(_placed("t", term)).alias("x")).select("k", "x.*")
        told = spots.join(document_terms(texts, slim, threshold, support), ["k", "term"])
    else:
        near = written(line_terms(slim), "near")
        values = slim.select("k", F.explode("base.value").alias("value"))
        told = near.join(disclosing(texts, near, values, threshold, support), ["value", "term"])
    whole = slim.join(told.groupBy("k").agg(F.collect_set(span(F.col("start"), F.col("end"), F.col("term"))).alias("terms")), "k", "left")
    clear = lambda t: ~F.exists("base", lambda b: (b["start"] < t["end"]) & (t["start"] < b["end"]))
    added = F.coalesce(F.filter("terms", clear), F.array().cast("array<struct<start:int,order:int,end:int,kind:string,value:string>>"))
    return whole.select("doc_id", "k", "base", F.array_sort(F.concat("base", added)).alias("spans"))


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")


def digest(found: DataFrame) -> DataFrame:
    """Counts, the digest of the base spans and all spans as text."""
    n = lambda kind: F.size(F.filter("base", lambda b: b["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", *map(n, KINDS), F.sha2(joined(F.col("base")), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))


def sanitise(docs: DataFrame, found: DataFrame, generalise: bool = True) -> DataFrame:
    """(doc_id, clean_text): every span replaced by ``[KIND]``; terms are removed where ``generalise`` is false.  Where spans overlap, the earlier one stands."""
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    keyed = texts.withColumn("k", F.concat_ws(":", F.coalesce(F.col("doc_id").cast("string"), F.lit("none")), F.md5("text")))
    spans = found.where(F.size("spans") > 0).groupBy("k").agg(F.first("spans").alias("spans"))
    mark = lambda x: F.when((x["kind"] == "term") & F.lit(not generalise), "").otherwise(F.concat(F.lit("["), F.upper(x["kind"]), F.lit("]")))
    cut = lambda a, b: F.substring(F.col("text"), a + 1, b - a)
    step = lambda a, x: F.when(x["start"] < a["at"], a).otherwise(F.struct(x["end"].alias("at"), F.concat(a["out"], F.array(F.concat(cut(a["at"], x["start"]), mark(x)))).alias("out")))
    walk = F.aggregate("spans", F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out")), step)
    whole = keyed.join(spans, "k", "left").withColumn("w", F.when(F.col("spans").isNotNull(), walk))
    clean = F.when(F.col("w").isNull(), F.col("text")).otherwise(F.concat(F.array_join("w.out", ""), cut(F.col("w.at"), F.length("text"))))
    return whole.select("doc_id", clean.alias("clean_text"))
