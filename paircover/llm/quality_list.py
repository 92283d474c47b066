"""Quality rules: a decision list learned by sequential covering.

Whole texts are reduced to a row of statistics.  A bounded sample of labelled rows (``MAX_LABELLED``, the smallest id
hashes) trains an ordered list of threshold conjunctions: a rule grows condition by condition by information gain on
two thirds of the sample, is pruned on the other third, and its covered rows leave before the next rule grows.  The
list is then emitted as one Spark conditional expression over the statistics, so judging a corpus is a projection.

Defined results: a null or empty text has no words and fails the base rule; a null id is kept as null; repeated rows
are judged one by one; without labelled rows of both classes the list is empty and only the base rule rejects;
columns other than the id, the text and the label are not looked at.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import U64, releasing, window_hashes

MAX_LABELLED = 8000
REPEAT_WINDOW = 8
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
FEATURES = (
    "mean_word", "symbol_rate", "dup_line_rate", "repeat_rate", "upper_rate", "letter_rate",
    "distinct_rate", "top_word_rate", "bar_rate", "doubled_mark_rate", "words_per_line", "n_words_f",
)
STATS_SCHEMA = "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS) + ", " + ", ".join(f"{c} double" for c in FEATURES)

#: Characters that count as symbols.
SYMBOLS = b"#*$%&|<>"
_KIND = np.zeros(256, np.uint8)
_KIND[list(SYMBOLS)] |= 1
_KIND[ord("A") : ord("Z") + 1] |= 2
_KIND[ord("a") : ord("z") + 1] |= 4
_KIND[128:192] |= 8  # continuation bytes of UTF-8
_KIND[[9, 10, 11, 12, 13, 32]] |= 16
_KIND[192:] |= 4
_PUNCT = np.zeros(256, bool)
_PUNCT[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True


def text_stats(text: bytes) -> tuple:
    """The statistics of one text, in the order of COUNTS and FEATURES."""
    words = text.split()  # bytes are split at the six ASCII white-space characters only
    n = len(words)
    kinds = np.bincount(_KIND[np.frombuffer(text, np.uint8)], minlength=32) if text else np.zeros(32, np.int64)
    bit = lambda k: int(kinds[[i for i in range(32) if i & k]].sum())
    chars = len(text) - bit(8) - bit(16)
    lines = [x for x in text.split(b"\n") if x.strip()]
    dups = len(lines) - len(set(lines))
    ids: dict[bytes, int] = {}
    codes = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.int64, n)
    repeated = repeat_words(codes)
    per = 1.0 / max(n, 1)
    top = int(np.bincount(codes).max()) if n else 0
    raw = np.frombuffer(text, np.uint8)
    doubled = int(((raw[1:] == raw[:-1]) & _PUNCT[raw[1:]]).sum())
    letters = bit(2) + bit(4)
    features = (
        chars * per, bit(1) / max(chars, 1), dups / max(len(lines), 1), repeated * per, bit(2) / max(letters, 1), letters / max(chars, 1),
        len(ids) * per, top * per, text.count(b"|") * per, doubled * per, n / max(len(lines), 1), float(n),
    )
    return (n, chars, bit(1), dups, repeated, *features)


def repeat_words(codes: np.ndarray, window: int = REPEAT_WINDOW) -> int:
    """How many words lie in a window of ``window`` words that is found twice or more."""
    hashes = window_hashes(codes, window)
    if len(hashes) < 2:
        return 0
    order = np.argsort(hashes, kind="stable")
    same = hashes[order][1:] == hashes[order][:-1]
    if not same.any():
        return 0
    hit = np.zeros(len(hashes), bool)
    hit[order[1:][same]] = True
    hit[order[:-1][same]] = True
    edges = np.zeros(len(codes) + 1, np.int64)
    at = np.flatnonzero(hit)
    np.add.at(edges, at, 1)
    np.add.at(edges, at + window, -1)
    return int((np.cumsum(edges[:-1]) > 0).sum())


def document_stats(docs: DataFrame, *carry: str) -> DataFrame:
    """One row of statistics for each document; ``carry`` names further columns of ``docs`` to pass through."""
    from pyspark.sql.types import StructType

    source = docs.select("doc_id", "text", *carry)
    schema = StructType.fromDDL(STATS_SCHEMA)
    for c in carry:
        schema = schema.add(source.schema[c])
    names = [*COUNTS, *FEATURES]

    def run(batches):
        for batch in batches:
            texts = batch.column("text").cast(pa.large_binary())
            rows = [text_stats(x.as_buffer().to_pybytes() if x.is_valid else b"") for x in texts]
            columns = [batch.column("doc_id"), *(pa.array([r[k] for r in rows], pa.int64() if k < len(COUNTS) else pa.float64()) for k in range(len(names)))]
            yield pa.RecordBatch.from_arrays([*columns, *(batch.column(c) for c in carry)], names=["doc_id", *names, *carry])

    return source.mapInArrow(releasing(run), schema)


@dataclass(frozen=True)
class Rule:
    """Reject where every condition (feature, "<=" or ">", threshold) holds."""

    conditions: tuple[tuple[str, str, float], ...]

    def column(self) -> Column:
        tests = [F.col(f) <= F.lit(v) if op == "<=" else F.col(f) > F.lit(v) for f, op, v in self.conditions]
        out = tests[0]
        for t in tests[1:]:
            out = out & t
        return out

    def mask(self, x: np.ndarray, names=FEATURES) -> np.ndarray:
        out = np.ones(len(x), bool)
        for f, op, v in self.conditions:
            c = x[:, names.index(f)]
            out &= c <= v if op == "<=" else c > v
        return out


def _grow(x: np.ndarray, y: np.ndarray, names, most: int, cuts: int) -> list[tuple[str, str, float]]:
    """Add the condition of the greatest information gain until only bad rows are covered."""
    live, found = np.ones(len(x), bool), []
    while len(found) < most:
        p0, n0 = int(y[live].sum()), int((~y[live]).sum())
        if not p0 or not n0:
            break
        base, best = math.log2(p0 / (p0 + n0)), (1e-9, None, None)
        for k, name in enumerate(names):
            values = x[live, k]
            for v in np.unique(np.quantile(values, np.linspace(0.01, 0.99, cuts), method="lower")):
                low = values <= v
                for op, hit in (("<=", low), (">", ~low)):
                    p = int(y[live][hit].sum())
                    total = int(hit.sum())
                    if p and total < p0 + n0:
                        gain = p * (math.log2(p / total) - base)
                        if gain > best[0]:
                            best = (gain, (name, op, float(v)), k)
        if best[1] is None:
            break
        found.append(best[1])
        live &= Rule((best[1],)).mask(x, names)
    return found


def _prune(conditions, x, y, names) -> tuple[list, float]:
    """The prefix of the conditions that does best on held-out rows, and its precision there."""
    best = (-2.0, conditions, 0.0)
    for k in range(1, len(conditions) + 1):
        hit = Rule(tuple(conditions[:k])).mask(x, names)
        p, n = int((y & hit).sum()), int((~y & hit).sum())
        worth = (p - n) / (p + n) if p + n else -1.0
        if worth > best[0]:
            best = (worth, conditions[:k], p / (p + n) if p + n else 0.0)
    return best[1], best[2]


def learn_rules(x: np.ndarray, bad: np.ndarray, names=FEATURES, most_rules: int = 12, most_conditions: int = 4, precision: float = 0.9, cuts: int = 48, seed: int = 7) -> list[Rule]:
    """Sequential covering: each rule must keep at least ``precision`` on held-out rows, else learning ends."""
    rules: list[Rule] = []
    left = np.ones(len(x), bool)
    rng = np.random.default_rng(seed)
    while len(rules) < most_rules and (bad & left).sum() >= 3:
        at = rng.permutation(np.flatnonzero(left))
        grow, hold = at[: 2 * len(at) // 3], at[2 * len(at) // 3 :]
        conditions = _grow(x[grow], bad[grow], names, most_conditions, cuts)
        if not conditions:
            break
        conditions, held = _prune(conditions, x[hold], bad[hold], names)
        rule = Rule(tuple(conditions))
        hit = rule.mask(x, names) & left
        if held < precision or not (bad & hit).any() or bad[hit].mean() < precision:
            break
        rules.append(rule)
        left &= ~hit
    return rules


def verdict(rules: list[Rule]) -> Column:
    """The ordered list as one conditional expression: false where a rule rejects."""
    out = None
    for r in rules:
        out = F.when(r.column(), False) if out is None else out.when(r.column(), False)
    return F.lit(True) if out is None else out.otherwise(True)


def base_failed() -> Column:
    return (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))


def train(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> list[Rule]:
    """Learn from at most ``max_labelled`` labelled documents; the sample is small by that bound, so it may be broadcast."""
    sample = labels.where("doc_id is not null and quality is not null").select("doc_id", "quality").distinct().orderBy(F.xxhash64("doc_id"), "doc_id", "quality").limit(max_labelled)
    rows = document_stats(docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id"), "quality").select("quality", *FEATURES, "doc_id")
    rows = rows.orderBy(F.xxhash64("doc_id"), "doc_id", *FEATURES).limit(max_labelled).collect()
    if not rows:
        return []
    data = np.array([tuple(r)[:-1] for r in rows], float)
    return learn_rules(data[:, 1:], data[:, 0] < 0.5)


def judge(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> DataFrame:
    """Statistics of every document with ``base_failed`` and ``kept``."""
    rules = train(docs, labels, max_labelled)
    return document_stats(docs).withColumn("base_failed", base_failed()).withColumn("kept", ~F.col("base_failed") & verdict(rules))


def filter_documents(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> DataFrame:
    """The rows of ``docs`` that the rules keep, with all their columns."""
    names = docs.columns
    hidden = [f"__{k}" for k in range(len(names))]
    rules = train(docs, labels, max_labelled)
    plain = docs.toDF(*hidden)
    plain = plain.select(F.col(hidden[names.index("doc_id")]).alias("doc_id"), F.col(hidden[names.index("text")]).alias("text"), *hidden)
    judged = document_stats(plain, *hidden).where(~base_failed() & verdict(rules))
    return judged.select(*(F.col(h).alias(n) for h, n in zip(hidden, names, strict=True)))
