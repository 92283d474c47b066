"""URL filters: block and allow rules, and logistic regression on hashed character n-grams for the rest.

A rule names a host and a path prefix; it fits that host and its subdomains where the path starts with the prefix, and
the longest fitting rule decides.  URLs without a rule are judged by a logistic model over hashed character 3- to
5-grams of host and path.  The model is fitted on the driver from a small labelled URL table (at most ``MAX_LABELLED``
rows, the smallest URL hashes); its weights are one vector of ``2**BITS`` numbers, whatever the input.  Where none is
given, :func:`labelled_urls` is one: addresses made of telling words by a rule, which has nothing to do with the rules.

Defined results: a null URL or one without ``://`` has an empty host and path, fits no rule and scores the bias only;
repeated rows are judged alike; with no labelled rows of both classes the verdict is "allow"; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from .common import U64, ascii_lower, window_hashes

BITS = 14
GRAMS = (3, 4, 5)
MAX_LABELLED = 4000


#: Words that tell unwanted addresses, and words of ordinary ones.
UNWANTED = ("ads", "adserver", "track", "tracker", "casino", "poker", "bet", "slots", "porn", "xxx", "sex", "escort", "viagra", "pills", "pharma", "loan", "payday", "warez", "torrent", "crack", "keygen", "clickbait", "popup", "banner", "affiliate", "spam", "phish", "malware")
ORDINARY = ("news", "blog", "docs", "wiki", "forum", "shop", "store", "library", "school", "museum", "city", "health", "science", "travel", "recipes", "garden", "music", "books", "history", "weather", "sports", "photo", "maps", "jobs", "help", "support", "about", "archive")
_FORMS = ("http://{w}.{o}.example.com/{n}", "https://www.{w}-{o}.net/{l}/{n}", "https://{o}{n}.example.org/{w}/{n}.html", "http://m.{o}.example.net/{l}/{n}?from={w}", "https://{w}{n}.org/{o}?page={n}")


def labelled_urls(n: int = 1400) -> list[tuple[str, int]]:
    """(url, block 0/1), half of them each: every form with telling words of its class beside neutral ones."""
    out = []
    for k in range(n):
        block, j = k % 2, k // 2
        words = UNWANTED if block else ORDINARY
        form = _FORMS[j % len(_FORMS)].replace("?from={w}", "/{w}")
        other = ("example", "site", "web", "page", "home", "one", "net")[j // 5 % 7]
        out.append((form.format(w=words[j % len(words)], o=other, l=("en", "de", "fr", "es")[j // 3 % 4], n=17 + j * 31 % 9973), block))
    return out


def url_parts(url: Column) -> tuple[Column, Column]:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")
    host = ascii_lower(F.regexp_extract(rest, r"^[^/?#]*", 0))
    return F.coalesce(host, F.lit("")), F.coalesce(F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1), F.lit(""))


def fits(host: Column, path: Column, rule_host: str, rule_path: str) -> Column:
    return ((host == rule_host) | host.endswith("." + rule_host)) & path.startswith(rule_path)


def rule_of(host: Column, path: Column, rules: Sequence[tuple[str, str, str]]) -> tuple[Column, Column]:
    """For a short list of (action, host, path) rules: the text of the longest fitting one and its action."""
    name, action = F.lit(None).cast("string"), F.lit(None).cast("string")
    for act, h, p in sorted(rules, key=lambda r: (len(r[1] + r[2]), r[1] + r[2])):
        hit = fits(host, path, h, p)
        name, action = F.when(hit, h + p).otherwise(name), F.when(hit, act).otherwise(action)
    return name, action


def match_rule_table(urls: DataFrame, rules: DataFrame, key: str = "page_id") -> DataFrame:
    """For rule lists of any length: ``urls`` (key, host, path) meet ``rules`` (action, host, path) on each suffix of the host, an equi-join."""
    labels = F.split("host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    rules = rules.select(F.col("host").alias("rule_host"), F.col("path").alias("rule_path"), "action")
    found = urls.select(key, "host", "path", F.explode(suffixes).alias("rule_host")).join(rules, "rule_host").where(F.expr("startswith(path, rule_path)"))
    text = F.concat("rule_host", "rule_path")
    best = found.groupBy(key).agg(F.max_by(F.struct(text.alias("rule"), "action"), F.struct(F.length(text), text)).alias("b"))
    return urls.join(best.select(key, "b.rule", "b.action"), key, "left")


def gram_rows(texts: Sequence[bytes], bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """(row, bucket) of every n-gram of every text; each text is bracketed by a separator byte."""
    joined = b"\x00" + b"\x00".join(texts) + b"\x00"
    data = np.frombuffer(joined, np.uint8).astype(np.int64)
    row = np.cumsum(data == 0) - 1
    rows, buckets = [], []
    for n in GRAMS:
        h = window_hashes(data, n)
        if not len(h):
            continue
        inside = row[: len(h)] == row[n - 2 : n - 2 + len(h)]  # a closing separator belongs to the gram, an opening one too
        rows.append(row[: len(h)][inside])
        buckets.append((h[inside] >> U64(64 - bits)).astype(np.int64))
    if not rows:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    rows, buckets = np.concatenate(rows), np.concatenate(buckets)
    keep = rows < len(texts)
    return rows[keep], buckets[keep]


def _bytes(host, path) -> bytes:
    return f"{host or ''} {path or ''}".replace("\x00", " ").encode()


def fit(texts: Sequence[bytes], labels: np.ndarray, bits: int = BITS, rounds: int = 80, rate: float = 1.0, l2: float = 1e-4) -> np.ndarray | None:
    """Weights and, last, the bias; classes weigh alike.  None where a class is missing."""
    y = np.asarray(labels, float)
    if not len(y) or y.min() == y.max():
        return None
    rows, buckets = gram_rows(texts, bits)
    scale = 1 / np.sqrt(np.maximum(np.bincount(rows, minlength=len(y)), 1))
    value = scale[rows]
    w, bias = np.zeros(1 << bits), 0.0
    weight = np.where(y > 0, 0.5 / y.sum(), 0.5 / (1 - y).sum())
    heat = np.full(1 << bits, 1e-8)
    for _ in range(rounds):
        z = np.bincount(rows, w[buckets] * value, len(y)) + bias
        g = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) * weight
        grad = np.bincount(buckets, g[rows] * value, 1 << bits) + l2 * w
        heat += grad * grad
        w -= rate * grad / np.sqrt(heat)
        bias -= rate * g.sum()
    return np.append(w, bias)


def score_column(host: Column, path: Column, weights: np.ndarray, bits: int = BITS) -> Column:
    """The probability of "block"."""

    @F.pandas_udf(DoubleType())
    def score(hosts: pd.Series, paths: pd.Series) -> pd.Series:
        texts = [_bytes(h, p) for h, p in zip(hosts, paths, strict=True)]
        rows, buckets = gram_rows(texts, bits)
        scale = 1 / np.sqrt(np.maximum(np.bincount(rows, minlength=len(texts)), 1))
        z = np.bincount(rows, weights[buckets], len(texts)) * scale + weights[-1]
        return pd.Series(1 / (1 + np.exp(-np.clip(z, -30, 30))))

    return score(host, path)


def train(labelled: DataFrame, max_labelled: int = MAX_LABELLED) -> np.ndarray | None:
    """``labelled``: (host, path, block 0/1)."""
    rows = labelled.where("block is not null").select("host", "path", "block").distinct().orderBy(F.xxhash64("host", "path"), "host", "path", "block").limit(max_labelled).collect()
    return fit([_bytes(r[0], r[1]) for r in rows], np.array([r[2] for r in rows], float))


def judge(pages: DataFrame, rules: Sequence[tuple[str, str, str]], labelled: DataFrame | None = None, threshold: float = 0.5) -> DataFrame:
    """Host, path, deciding rule and verdict of each page.  ``labelled`` is (url, block 0/1), :func:`labelled_urls` where it is missing."""
    host, path = url_parts(F.col("url"))
    parted = pages.select("page_id", host.alias("host"), path.alias("path"))
    name, action = rule_of(F.col("host"), F.col("path"), rules)
    ruled = parted.select("*", name.alias("rule"), action.alias("action"))
    if labelled is None:
        labelled = pages.sparkSession.createDataFrame(labelled_urls(), "url string, block int")
    table = labelled.select(host.alias("host"), path.alias("path"), "block")
    weights = train(table)
    if weights is None:
        return ruled.select("page_id", "host", "path", "rule", F.coalesce("action", F.lit("allow")).alias("verdict"), F.lit(None).cast("double").alias("score"))
    scored = ruled.withColumn("score", score_column(F.col("host"), F.col("path"), weights))
    return scored.select("page_id", "host", "path", "rule", F.coalesce("action", F.when(F.col("score") > threshold, "block").otherwise("allow")).alias("verdict"), "score")
