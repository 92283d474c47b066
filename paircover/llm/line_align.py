"""Line dedup by pairwise alignment.

Lines are 64-bit hashes.  Copies of a text are one class, which its smallest id stands for; a later copy shares every
line with it and loses them all.  The keys of a class are its shortest runs of lines with at least ``min_words`` words,
from each line on and back from each line.  A block of ``min_words`` words that two documents share consists of such
runs, whichever of its lines other documents hold alone.  Each key that several classes share names its first holder,
and a later class is paired with it: one pair for each shared key at most, rare or frequent, so no key has to be left
out for being frequent, and a run that a third of all documents hold costs one match a document.

Matches travel as line numbers on both sides and meet the later document's lines once; the shared lines of the earlier
one follow from them, so no pair carries the lines of two documents.  Each pair's shared lines are aligned with a
patience diff: lines that are unique on both sides and in order anchor the alignment, which is refined between anchors.
Aligned runs with at least ``min_words`` words are deleted from the later document.  Runs that stand in another order
than the rest of what a pair shares are not aligned.

Earlier and later go by (doc_id, digest of the text), null ids last.  Alignment is judged on the input, not on what is
left, so the result doesn't depend on the order of work.

Defined results: a null text is empty; rows with equal id and text are one document and are trimmed alike; lines without
words don't count, but are deleted inside a block; an empty table gives no rows; other columns pass through, but for
those named like the three counts, which the counts replace.
"""

from __future__ import annotations

import bisect

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U64, free_name, mix64, powers, releasing, written

MIN_WORDS = 10
COUNTS = ("n_lines", "n_removed", "n_words_left")


def _anchors(a: list, b: list) -> list[tuple[int, int]]:
    """Longest increasing chain of (i, j) over lines unique on both sides; where none is unique, the n-th of a line meets the n-th."""

    def places(x):
        seen: dict = {}
        for i, v in enumerate(x):
            seen.setdefault(v, []).append(i)
        return seen

    left, right = places(a), places(b)
    pairs = [(i[0], right[v][0]) for v, i in left.items() if len(i) == 1 and len(right.get(v, ())) == 1]
    if not pairs:
        pairs = [p for v, i in left.items() if v in right for p in zip(i, right[v], strict=False)]
    pairs.sort()
    tops: list[int] = []
    ends: list[int] = []
    back = [-1] * len(pairs)
    for n, (_, j) in enumerate(pairs):
        k = bisect.bisect_left(tops, j)
        back[n] = ends[k - 1] if k else -1
        tops[k : k + 1] = [j]
        ends[k : k + 1] = [n]
    chain, n = [], ends[-1] if ends else -1
    while n >= 0:
        chain.append(pairs[n])
        n = back[n]
    return chain[::-1]


def patience(a: list, b: list) -> list[tuple[int, int, int]]:
    """Aligned runs (start in a, start in b, length), ascending."""
    matched: list[tuple[int, int]] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        i, m, j, n = todo.pop()
        while i < m and j < n and a[i] == b[j]:
            matched.append((i, j))
            i, j = i + 1, j + 1
        while i < m and j < n and a[m - 1] == b[n - 1]:
            m, n = m - 1, n - 1
            matched.append((m, n))
        if i >= m or j >= n:
            continue
        p, q = i, j
        chain = _anchors(a[i:m], b[j:n])
        for x, y in chain:
            if p < i + x and q < j + y:
                todo.append((p, i + x, q, j + y))
            matched.append((i + x, j + y))
            p, q = i + x + 1, j + y + 1
        if chain and p < m and q < n:
            todo.append((p, m, q, n))
    matched.sort()
    runs: list[tuple[int, int, int]] = []
    for i, j in matched:
        if runs and runs[-1][0] + runs[-1][2] == i and runs[-1][1] + runs[-1][2] == j:
            runs[-1] = (*runs[-1][:2], runs[-1][2] + 1)
        else:
            runs.append((i, j, 1))
    return runs


LAST = (1 << 63) - 1


def text_key(text: str = "text"):
    """128 bits of a text."""
    return F.unhex(F.md5(text))


def document_lines(docs: DataFrame) -> DataFrame:
    """(m, d, n, lines, words): hashes and word counts of the lines of each different text, and its rows; (d, m) orders the texts."""
    parts = docs.select(text_key().alias("m"), F.coalesce("doc_id", F.lit(LAST)).alias("d"), F.split("text", "\n", -1).alias("parts"))
    count = lambda x: F.size(F.filter(F.split(x, r"[ \t-\r]+"), lambda w: w != ""))
    lined = parts.select("m", "d", F.transform("parts", lambda x: F.xxhash64(x)).alias("lines"), F.transform("parts", count).alias("words"))
    return lined.groupBy("m").agg(F.min("d").alias("d"), F.count("*").alias("n"), F.first("lines").alias("lines"), F.first("words").alias("words"))


def run_keys(lines: np.ndarray, words: np.ndarray, sizes: np.ndarray, min_words: int) -> tuple[np.ndarray, ...]:
    """(document, key, first line, lines) of all shortest runs of documents laid end to end, by document and key."""
    n = len(lines)
    owner = np.repeat(np.arange(len(sizes)), sizes)
    ends = np.cumsum(sizes)
    heads, stops = (ends - sizes)[owner], ends[owner]
    sums = np.concatenate([[0], np.cumsum(words)])
    up, down = powers(n + 1)
    total = np.zeros(n + 1, U64)
    np.cumsum((lines.astype(np.int64).view(U64) + U64(1)) * up[:n], out=total[1:])
    at = np.flatnonzero(words > 0)
    forth = np.searchsorted(sums, sums[at] + min_words, "left")
    back = np.searchsorted(sums, sums[at + 1] - min_words, "right") - 1
    ahead, behind = forth <= stops[at], back >= heads[at]
    first = np.concatenate([at[ahead], back[behind]])
    last = np.concatenate([forth[ahead], at[behind] + 1])
    keys, docs = mix64((total[last] - total[first]) * down[first]), owner[first]
    order = np.lexsort((first, keys, docs))
    keys, docs, first, size = keys[order], docs[order], first[order], (last - first)[order]
    new = np.ones(len(keys), bool)
    new[1:] = (keys[1:] != keys[:-1]) | (first[1:] != first[:-1])
    return docs[new], keys[new], (first - heads[first])[new], size[new]


def keys_of(lines: DataFrame, min_words: int) -> DataFrame:
    """(m, d, h, n, at): the keys of each text, the lines of their run and the numbers of the first lines."""

    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 1024):
                part = batch.slice(start, 1024)
                sizes = part.column("lines").value_lengths().to_numpy().astype(np.int64)
                found = run_keys(part.column("lines").flatten().to_numpy(), part.column("words").flatten().to_numpy().astype(np.int64), sizes, min_words)
                docs, keys, first, size = found
                new = np.flatnonzero(np.concatenate([np.ones(min(len(keys), 1), bool), (keys[1:] != keys[:-1]) | (docs[1:] != docs[:-1])]))
                at = pa.ListArray.from_arrays(pa.array(np.append(new, len(keys)), pa.int32()), pa.array(first, pa.int32()))
                rows = pa.array(docs[new])
                arrays = [part.column("m").take(rows), part.column("d").take(rows), pa.array(keys[new].view(np.int64)), pa.array(size[new], pa.int32()), at]
                yield pa.RecordBatch.from_arrays(arrays, names=["m", "d", "h", "n", "at"])

    return lines.mapInArrow(releasing(run), "m binary, d long, h long, n int, at array<int>")


def matches(lines: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """(m, d, first, n, at, early): shared runs of each text with their first holder: lines of the run, places here and there."""
    single = written(keys_of(lines, min_words), "line-keys")
    holders = single.groupBy("h").agg(F.min(F.struct("d", "m", "at")).alias("f"), F.count("*").alias("df")).where("df > 1")
    holders = written(holders.select("h", "f.d", "f.m", "f.at").toDF("h", "first_d", "first", "early"), "holders")
    return single.join(holders, "h").where("m <> first").select("m", "first", "n", "at", "early")


def shared_blocks(lines: np.ndarray, hits: list[dict]) -> list[tuple[int, int]]:
    """(first line, lines) here of the aligned runs with one earlier document; ``hits``: its (n, at, early) matches."""
    here, there = {}, {}
    for hit in hits:
        for starts, lined in ((hit["at"], here), (hit["early"], there)):
            for x in starts:
                for t in range(hit["n"]):
                    lined[x + t] = lines[hit["at"][0] + t]
    a, b = sorted(there), sorted(here)
    blocks: list[list[int]] = []
    for i, j, n in patience([there[x] for x in a], [here[x] for x in b]):
        for x, y in zip(a[i : i + n], b[j : j + n], strict=True):
            if blocks and blocks[-1][0] + blocks[-1][2] == x and blocks[-1][1] + blocks[-1][2] == y:
                blocks[-1][2] += 1
            else:
                blocks.append([x, y, 1])
    return [(y, n) for _, y, n in blocks]


def deletions(lines: DataFrame, min_words: int) -> DataFrame:
    """(m, gone): the numbers of the lines to delete."""
    hits = matches(lines, min_words).groupBy("m").agg(F.collect_list(F.struct("first", "n", "at", "early")).alias("hits"))
    both = hits.join(lines, "m").select("m", "lines", "words", "hits")

    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 64):
                part = batch.slice(start, 64)
                keep, found = [], []
                for at, (lined, words, hits) in enumerate(zip(part.column("lines"), part.column("words"), part.column("hits").to_pylist(), strict=True)):
                    lined, sums = lined.values.to_pylist(), np.concatenate([[0], np.cumsum(words.values.to_numpy())])
                    pairs: dict[bytes, list[dict]] = {}
                    for hit in hits:
                        pairs.setdefault(hit["first"], []).append(hit)
                    gone = {x for pair in pairs.values() for j, n in shared_blocks(lined, pair) if sums[j + n] - sums[j] >= min_words for x in range(j, j + n)}
                    if gone:
                        keep.append(at)
                        found.append(sorted(gone))
                yield pa.RecordBatch.from_arrays([part.column("m").take(pa.array(keep, pa.int64())), pa.array(found, pa.list_(pa.int32()))], names=["m", "gone"])

    return both.mapInArrow(releasing(run), "m binary, gone array<int>")


def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """All rows of ``docs`` with their columns, the trimmed ``text``, and ``n_lines``, ``n_removed`` and ``n_words_left``."""
    columns = [c for c in docs.columns if c not in COUNTS]
    docs = docs.select(*columns).withColumn("text", F.coalesce("text", F.lit("")))
    key, first, full, gone = (free_name(columns, c) for c in ("key", "first", "full", "gone"))
    lines = written(document_lines(docs), "lines")
    whole = F.aggregate("words", F.lit(0).cast("long"), lambda a, x: a + x) >= min_words
    marks = lines.select(F.col("m").alias(key), F.col("d").alias(first), (whole & (F.col("n") > 1)).alias(full))
    marks = marks.join(deletions(lines, min_words).toDF(key, gone), key, "left").where(F.col(full) | F.col(gone).isNotNull())
    # a written table on one side, so that Spark can split the copies of one text among tasks
    marked = docs.withColumn(key, text_key()).join(written(marks, "marks"), key, "left")
    copy = F.coalesce(full, F.lit(False)) & (F.coalesce("doc_id", F.lit(LAST)) > F.col(first))
    schema = docs.schema
    for name in COUNTS:
        schema = schema.add(name, "long")

    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 512):
                part = batch.slice(start, 512)
                texts, counts = [], []
                for text, copied, spots in zip(part.column("text").to_pylist(), part.column(full).to_pylist(), part.column(gone), strict=True):
                    parts = text.split("\n")
                    n = len(parts)
                    if copied:
                        parts, text = [], ""
                    elif spots.is_valid:
                        drop = np.zeros(n, bool)
                        drop[spots.values.to_numpy()] = True
                        parts = [x for x, d in zip(parts, drop, strict=True) if not d]
                        text = "\n".join(parts)
                    texts.append(text)
                    counts.append((n, n - len(parts), len(text.encode().split())))
                arrays = [pa.array(texts, pa.string()) if c == "text" else part.column(c) for c in columns]
                yield pa.RecordBatch.from_arrays([*arrays, *(pa.array([c[i] for c in counts], pa.int64()) for i in range(3))], names=schema.names)

    return marked.withColumn(full, copy).select(*columns, full, gone).mapInArrow(releasing(run), schema)
