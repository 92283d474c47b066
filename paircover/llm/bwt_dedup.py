"""Suffix-array dedup: bytes that lie in a string of ``width`` bytes found elsewhere too are removed.

Partitioning.  Each window of ``width`` bytes has a least ``gram``-byte hash.  A run of windows whose least hash
stands at the same place is a *stretch*; equal windows have equal least hashes, so every repeat is found among the stretches of one hash.
Stretches of equal content are counted, not compared: all their windows are repeats.  Only different stretches of one
hash can repeat in part, and only their bytes are fetched.

Threshold-bounded interval expansion.  The fetched stretches of a batch of hashes are joined with separators, sorted
by their first ``width`` bytes and turned into a Burrows-Wheeler transform.  Intervals are then extended to the left,
breadth first: at level L, an interval whose right boundary is still open gives that boundary the common prefix L.
Boundaries that are open after level ``width - 1`` separate suffixes that share ``width`` bytes or more: the repeats.

A hash with more than ``CROWD`` different stretches (a passage that a large share of all documents hold, each in its
own context) is split first: its windows are halved by their distance from the hash's place, and each half is keyed by
the bytes that all its windows have in common, so only stretches that agree on longer and longer strings stay together.
Equal halves are counted and leave; groups that are small enough go to the transform; the rest is halved again.  After
at most nine rounds a half is one window, and equal windows are equal halves.

Defined results: a null text is empty; texts shorter than ``width`` lose nothing; rows with equal id and text count as
different documents (so both are repeats); null ids are kept; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U64, discard, mix64, powers, releasing, written

WIDTH, GRAM, CROWD = 400, 128, 128
#: Bytes that one transform takes at once.
BATCH_BYTES = 4 << 20
BROADCAST_KEYS = 500_000
PIECE, PLACE = 1 << 20, U64((1 << 24) - 1)


def sliding_min(h: np.ndarray, w: int) -> np.ndarray:
    m, size = h, 1
    while size * 2 <= w:
        m = np.minimum(m[:-size], m[size:])
        size *= 2
    return m if size == w else np.minimum(m[: len(h) - w + 1], m[w - size : w - size + len(h) - w + 1])


def prefix_sums(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    n = len(data)
    up, down = powers(n + 1)
    total = np.zeros(n + 1, U64)
    np.cumsum((np.frombuffer(data, np.uint8).astype(U64) + U64(1)) * up[:n], out=total[1:])
    return total, down


def stretches(data: bytes, width: int, gram: int):
    """(hash, content, first window, last window, the hash's place) of every stretch; long texts are walked in pieces of PIECE windows."""
    found = []
    for start in range(0, len(data) - width + 1, PIECE):
        part = data[start : start + PIECE + width - 1]
        total, down = prefix_sums(part)
        n = len(part) - gram + 1
        grams = mix64((total[gram:] - total[:-gram]) * down[:n])
        # the place in the low bits: of equal hashes the first one counts, so a stretch has one place and no repeat inside
        least = sliding_min((grams & ~PLACE) | np.arange(n, dtype=U64), width - gram + 1)
        first = np.flatnonzero(np.concatenate([[True], least[1:] != least[:-1]]))
        last = np.concatenate([first[1:], [len(least)]]) - 1
        content = mix64(mix64((total[last + width] - total[first]) * down[first]) + (last - first).astype(U64))
        place = (least[first] & PLACE).astype(np.int64)
        found.append((grams[place], content, first + start, last + start, place + start))
    return [np.concatenate(c) for c in zip(*found, strict=True)]


def find_stretches(docs: DataFrame, width: int, gram: int) -> DataFrame:
    """``docs``: (k, text) with k a document key."""

    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 256):
                part = batch.slice(start, 256)
                found = []
                for k, x in zip(part.column("k").to_numpy(), part.column("text").cast(pa.large_binary()), strict=True):
                    data = x.as_py() or b""
                    if len(data) >= width:
                        h, g, a, b, p = stretches(data, width, gram)
                        found.append((h.view(np.int64), g.view(np.int64), np.full(len(h), k), a, b, p))
                if found:
                    columns = [pa.array(np.concatenate(c)) for c in zip(*found, strict=True)]
                    yield pa.RecordBatch.from_arrays(columns, names=["h", "g", "k", "a", "b", "p"])

    return docs.mapInArrow(releasing(run), "h long, g long, k long, a long, b long, p long")


def order_by_prefix(text: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes of a byte array (cyclic) in the order of their first ``depth`` or more bytes, by prefix doubling from eight."""
    n = len(text)
    wide = np.concatenate([text, np.resize(text, 8)])
    key = np.zeros(n, U64)
    for k in range(8):
        key = (key << U64(8)) | wide[k : k + n].astype(U64)
    order = np.argsort(key)
    sorted_key, reach = key[order], 8
    new = np.concatenate([[True], sorted_key[1:] != sorted_key[:-1]])
    while reach < depth and not new.all():
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(new)
        # only places whose neighbour has the same rank are sorted again; a rank's places stay together
        tied = ~new
        tied[:-1] |= ~new[1:]
        slots = np.flatnonzero(tied)
        at = order[slots]
        key = (rank[at].astype(U64) << U64(32)) | rank[(at + reach) % n].astype(U64)
        by = np.argsort(key)
        order[slots] = at[by]
        key = key[by]
        new[slots] |= np.concatenate([[True], key[1:] != key[:-1]])
        reach *= 2
    return order


def repeats(text: np.ndarray, width: int) -> np.ndarray:
    """Mask of the positions whose first ``width`` bytes (cyclic) stand at another position too."""
    n = len(text)
    order = order_by_prefix(text, width)
    bwt = text[order - 1]
    by_symbol = np.argsort(bwt, kind="stable")
    back = np.empty(n, np.int64)  # where the suffix one byte longer stands
    back[by_symbol] = np.arange(n)
    symbol = bwt[by_symbol]
    after, before = np.full(n, n), np.full(n, -1)  # next and last place of the same symbol in the transform
    same = symbol[1:] == symbol[:-1]
    after[by_symbol[:-1][same]] = by_symbol[1:][same]
    before[by_symbol[1:][same]] = by_symbol[:-1][same]
    closed = np.zeros(n + 1, bool)
    closed[[0, n]] = True
    low, high = np.array([0]), np.array([n - 1])
    for _ in range(width):
        size = high - low + 1
        at = np.repeat(low - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum())
        new_high = np.sort(back[at[after[at] > np.repeat(high, size)]])
        new_low = np.sort(back[at[before[at] < np.repeat(low, size)]])
        fresh = ~closed[new_high + 1] | ((new_high == n - 1) & (new_low >= 0))
        low, high = new_low[fresh], new_high[fresh]
        if not len(low) or (len(low) == 1 and high[0] == n - 1 and low[0] == n - 1):
            break
        closed[high + 1] = True
    found = np.zeros(n, bool)
    found[order] = ~closed[:n] | ~closed[1:]
    return found


def _ranges(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    edges = np.diff(np.concatenate([[False], mask, [False]]).astype(np.int8))
    return np.flatnonzero(edges == 1), np.flatnonzero(edges == -1) - 1


def partial_repeats(fragments: DataFrame, width: int, parts: int) -> DataFrame:
    """``fragments`` (h, g, k, a, piece) to window ranges (h, g, k, a, b): the repeats among the stretches of each hash."""

    def expand(rows):
        pieces = [r[4] for r in rows]
        text = np.frombuffer(b"\xff".join(pieces) + b"\xff", np.uint8)
        mask = repeats(text, width)
        at = 0
        for h, g, k, a, piece in rows:
            for x, y in zip(*_ranges(mask[at : at + len(piece) - width + 1]), strict=True):
                yield h, g, k, a + int(x), a + int(y)
            at += len(piece) + 1

    def flush(rows):
        found = list(zip(*expand(rows), strict=True)) or [[]] * 5
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in found], names=["h", "g", "k", "a", "b"])

    def run(batches):
        rows, size, last = [], 0, None
        for batch in batches:
            for row in zip(*(batch.column(c).to_pylist() for c in ("h", "g", "k", "a", "piece")), strict=True):
                if size >= BATCH_BYTES and row[0] != last:
                    yield flush(rows)
                    rows, size = [], 0
                rows.append(row)
                size += len(row[4])
                last = row[0]
        if rows:
            yield flush(rows)

    dealt = fragments.repartition(parts, "h").sortWithinPartitions("h", "g", "k", "a")
    return dealt.mapInArrow(releasing(run), "h long, g long, k long, a long, b long")


FRAGMENT = "h long, g long, k long, a long, b long, p long, far int, reach int, piece binary"


def halves(fragments: DataFrame, width: int) -> DataFrame:
    """Each fragment in two, by the distance of a window's start before the place ``p``: ``far`` is the least distance of the range, ``reach`` its size.

    ``h`` becomes the hash of the old one, the range and the bytes that all windows of the range share; ``g`` that of the piece.
    """

    def hashed(data: bytes) -> int:
        return int.from_bytes(hashlib.blake2b(data, digest_size=8).digest(), "little", signed=True)

    def split(h, g, k, a, b, p, far, reach, piece):
        half = (reach + 1) // 2
        for low, size in ((far, half), (far + half, reach - half)):
            first, last = max(a, p - low - size + 1), min(b, p - low)
            if first <= last:
                core = piece[p - low - a : p - low - size + 1 + width - a] if size else b""
                part = piece[first - a : last - a + width]
                yield hashed(b"%d:%d:%d:" % (h, low, size) + core), hashed(part), k, first, last, p, low, size, part

    names = [x.split(" ")[0] for x in FRAGMENT.split(", ")]
    kinds = [pa.int64()] * 6 + [pa.int32()] * 2 + [pa.binary()]

    def run(batches):
        for batch in batches:
            rows = [x for row in zip(*(batch.column(c).to_pylist() for c in names), strict=True) for x in split(*row)]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], names=names)

    return fragments.select(*names).mapInArrow(releasing(run), FRAGMENT)


def thin_out(loud: DataFrame, width: int, gram: int, crowd: int) -> tuple[list[DataFrame], list[DataFrame]]:
    """(ranges that are repeats as a whole, fragments for the transform) of the fragments of crowded hashes."""
    loud = loud.select("h", "g", "k", "a", "b", "p", F.lit(0).alias("far"), F.lit(width - gram + 1).alias("reach"), "piece")
    whole, quiet = [], []
    while loud.limit(1).count():
        parts = written(halves(loud, width), "halves")
        kinds = written(parts.groupBy("h", "g").agg(F.count("*").alias("n"), F.min(F.struct("k", "a")).alias("at")), "kinds")
        twice = written(kinds.where("n > 1").select("h", "g"), "whole")
        whole.append(written(parts.join(twice, ["h", "g"]).select("k", "a", "b"), "repeats"))
        shared = written(kinds.groupBy("h").agg(F.count("*").alias("c")).where("c > 1"), "shared-hashes")
        # the first of equal parts stands for all of them
        firsts = parts.join(kinds.select("h", "g", F.col("at.k").alias("k"), F.col("at.a").alias("a")), ["h", "g", "k", "a"]).dropDuplicates(["h", "g"])
        left = written(firsts.join(shared, "h"), "left")
        quiet.append(left.where(F.col("c") <= crowd).select("h", "g", "k", "a", "piece"))
        loud = left.where(F.col("c") > crowd).drop("c")
        discard(parts, kinds, twice, shared)
    return whole, quiet


def fetch(docs: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """The bytes of the wanted stretches (h, g, k, a, b, p, c): one row for each, with ``piece``."""
    by_doc = wanted.groupBy("k").agg(F.collect_list(F.struct("h", "g", "a", "b", "p", "c")).alias("parts"))
    by_doc = written(by_doc, "wanted")
    if by_doc.count() <= BROADCAST_KEYS:
        docs = docs.join(F.broadcast(by_doc.select("k")), "k", "left_semi")

    def run(batches):
        for batch in batches:
            for k, text, parts in zip(batch.column("k").to_pylist(), batch.column("text").cast(pa.large_binary()), batch.column("parts").to_pylist(), strict=True):
                data = text.as_py()
                columns = [[p["h"] for p in parts], [p["g"] for p in parts], [k] * len(parts), *([p[c] for p in parts] for c in "abpc")]
                pieces = [data[p["a"] : p["b"] + width] for p in parts]
                yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in columns), pa.array(pieces, pa.binary())], names=["h", "g", "k", "a", "b", "p", "c", "piece"])

    return docs.join(by_doc, "k").select("k", "text", "parts").mapInArrow(releasing(run), "h long, g long, k long, a long, b long, p long, c long, piece binary")


def repeated_windows(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, crowd: int = CROWD) -> DataFrame:
    """(k, a, b): ranges of window starts that are repeats.  ``docs``: (k, text)."""
    spark = docs.sparkSession
    found = written(find_stretches(docs, width, gram), "stretches")
    kinds = found.groupBy("h", "g").agg(F.count("*").alias("n"), F.min(F.struct("k", "a", "b", "p")).alias("at"))
    kinds = written(kinds.select("h", "g", "n", "at.k", "at.a", "at.b", "at.p"), "kinds")
    shared = written(kinds.groupBy("h").agg(F.count("*").alias("c")).where("c > 1"), "shared-hashes")
    whole = written(kinds.where("n > 1").select("h", "g"), "whole")
    everywhere = found.join(whole, ["h", "g"]).select("k", "a", "b")
    pieces = written(fetch(docs, kinds.join(shared, "h").select("h", "g", "k", "a", "b", "p", "c"), width), "pieces")
    repeats_, quiet = thin_out(pieces.where(F.col("c") > crowd), width, gram, crowd)
    for_transform = pieces.where(F.col("c") <= crowd).select("h", "g", "k", "a", "piece")
    for fragments in quiet:
        for_transform = for_transform.unionByName(fragments)
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 2)
    out = everywhere.unionByName(written(partial_repeats(for_transform, width, parts).select("k", "a", "b"), "part"))
    for ranges in repeats_:
        out = out.unionByName(ranges)
    return out


def remove_repeats(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, crowd: int = CROWD) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and ``kept``, the remaining bytes, of each document."""
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("k", F.xxhash64("doc_id", "text"))
    ranges = repeated_windows(texts.select("k", "text"), width, gram, crowd)
    ranges = written(ranges.groupBy("k").agg(F.collect_set(F.struct("a", "b")).alias("ranges")), "ranges")

    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 256):
                part = batch.slice(start, 256)
                rows = []
                for text, spots in zip(part.column("text").cast(pa.large_binary()), part.column("ranges"), strict=True):
                    data = text.as_py()
                    if not spots.is_valid:
                        rows.append((len(data), 0, 0, hashlib.sha256(data).hexdigest(), data))
                        continue
                    a, b = spots.values.field("a").to_numpy(), spots.values.field("b").to_numpy()
                    edge = np.zeros(len(data) + 1, np.int64)
                    np.add.at(edge, a, 1)
                    np.add.at(edge, b + width, -1)
                    gone = np.cumsum(edge[:-1]) > 0
                    kept = np.frombuffer(data, np.uint8)[~gone].tobytes()
                    rows.append((len(data), int(gone.sum()), len(_ranges(gone)[0]), hashlib.sha256(kept).hexdigest(), kept))
                kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *(pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds))], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

    return texts.join(ranges, "k", "left").select("doc_id", "text", "ranges").mapInArrow(releasing(run), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
