"""N-gram Jaccard join by partition-and-enumerate signatures.

A document is the set of its word shingles.  Sizes fall into bands whose ends differ by the factor ``1/g**2``; a set
works in its band, and in the next one too where a similar set could lie there.  In a band, similar sets differ in at
most ``k`` shingles.  The shingle domain (64-bit hashes) is cut into ``n1`` ranges of ``n2`` parts; for each range, each
choice of ``n2 - k2`` parts gives a signature, the hash of the set's shingles there.  With ``n1 (k2 + 1) > k`` two
similar sets share at least one signature.  A set of ``s`` shingles differs from a similar one in ``s (100 - per) / per`` at most, so
of any so many ranges and one more, one is equal in both.  Where ``n2`` is 1 (``n1 = k + 1 + e``), a set sends the ranges that
are as full as the last of its so many fullest; of two similar sets the one that asks for more sends a range that the other
sends too.  Empty ranges, whose keys would hold a share of all sets, are sent only by sets that lie in no more ranges than
they may differ; the choices of small sets follow the same rule.

Copies are one class.  For each signature the smallest class is a hub; the members are verified against it.  Linked
classes form components; members of one signature that still lie in different components are compared by size and
sketch, and the few that could be similar are gathered into candidate clusters.  Within a cluster, cut into pairs of
blocks, sets of different components are compared exactly.  A pair inside one component needs no check, and tasks
return a link only where it joins two components, so rows stay in proportion to members and no join is missed.

Defined results: a null or wordless text has no shingles, links with nothing and is its own component; a text of fewer
words than a shingle is one shingle; repeated ids are separate rows; a null id gets the component of its class, null where no
copy has an id (such a class links with nothing); an empty table gives no rows; other columns are ignored unless named to be carried.  Shingles and classes are told apart by 64-bit hashes.
"""

from __future__ import annotations

from itertools import combinations
from math import floor

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .common import U64, discard, mix64, releasing, window_hashes, word_hashes, written
from .components import components

_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
#: Up to so many rows a key list is broadcast (8 bytes each); beyond it the join shuffles.
BROADCAST_KEYS = 500_000
SKETCH, MOST_BINS = 256, 1 << 14
#: Pairs of members whose sketches are compared in one step; their differences stay in a processor's cache.
PAIRS_AT_ONCE = 1 << 14


def shingle_set(text: bytes, width: int) -> np.ndarray:
    """Sorted distinct shingle hashes."""
    data = np.frombuffer(text.lower(), np.uint8)
    words = word_hashes(data, ~_SPACE[data])
    if not len(words):
        return words
    return np.unique(window_hashes(words, min(width, len(words))))


class Bands:
    """Size bands and the partition plan of each for similarity ``per`` / 100."""

    def __init__(self, per: int):
        self.per = per
        self.lows = [1]

    def top(self, size: int) -> int:
        """The largest size that a similar set can have."""
        return size * 100 // self.per

    def of(self, size: int) -> int:
        while self.lows[-1] <= size:
            self.lows.append(self.lows[-1] * 10_000 // self.per**2 + 1)
        return int(np.searchsorted(self.lows, size, "right")) - 1

    def differing(self, band: int) -> int:
        """The most shingles in which similar sets of the band differ: one set may come from the band below."""
        high = self.lows[band + 1] - 1
        return floor(2 * high * (100 - self.per) / (100 + self.per))

    @staticmethod
    def plan(k: int) -> tuple[int, int, int, int]:
        """(n1, n2, k2, e)."""
        if not k:
            return 1, 1, 0, 0
        if k <= 2:
            return 1, 2 * k + 1, k, 0
        spare = 1 + k // 12
        return k + 1 + spare, 1, 0, spare


def signatures(hashes: np.ndarray, bands: Bands) -> np.ndarray:
    if not len(hashes):
        return np.zeros(0, U64)
    size, out = len(hashes), []
    sums = np.zeros(size + 1, U64)
    np.cumsum(mix64(hashes + U64(0x632BE59BD9B4E019)), out=sums[1:])
    high = hashes >> U64(32)
    own = bands.of(size)
    for band in {own, bands.of(bands.top(size))}:
        bands.of(bands.lows[band] + 1)
        k = bands.differing(band)
        n1, n2, k2, _ = bands.plan(k)
        parts, most = n1 * n2, min(k, bands.top(size) - size)
        cuts = np.searchsorted((high * U64(parts)) >> U64(32), np.arange(parts + 1).astype(U64))
        part_sums, fill = sums[cuts[1:]] - sums[cuts[:-1]], np.diff(cuts)
        # any most + 1 parts hold one that is equal in a similar set: the fullest do
        least = np.sort(fill)[parts - 1 - most]
        if n2 == 1:
            which = np.flatnonzero(fill >= least)
            values = part_sums[which]
        else:
            choices = [c for r in range(n1) for c in combinations(range(r * n2, r * n2 + n2), n2 - k2)]
            which = np.array([w for w, c in enumerate(choices) if not least or fill[list(c)].any()])
            values = np.array([mix64(part_sums[list(choices[w])] + np.array(choices[w], U64)).sum(dtype=U64) for w in which], U64)
        out.append(mix64(mix64(values) + mix64((U64(band) << U64(32)) + which.astype(U64))))
    return np.concatenate(out)


def sketch(hashes: np.ndarray, bins: int = SKETCH) -> bytes:
    """How many shingles fall into each of ``bins`` (a power of two) ranges of some bits, 255 at most: sets differ in at least the sum of these differences."""
    shift = U64(36 - bins.bit_length() + 1)
    return np.minimum(np.bincount(((hashes & U64((1 << 36) - 1)) >> shift).astype(np.int64), minlength=bins), 255).astype(np.uint8).tobytes()


def fine_bins(size: int) -> int:
    """Ranges of the fine sketch of a set: one to four shingles fall into each."""
    return min(max(SKETCH, 1 << size.bit_length()), MOST_BINS)


def least_difference(x: bytes, y: bytes) -> int:
    """A lower bound of the number of shingles in which two sets differ, from their sketches; the finer one is summed up to the ranges of the other."""
    a, b = np.frombuffer(x, np.uint8).astype(np.int64), np.frombuffer(y, np.uint8).astype(np.int64)
    if len(a) < len(b):
        a, b = b, a
    return int(np.abs(np.minimum(a.reshape(len(b), -1).sum(axis=1), 255) - b).sum())


def class_id(hashes: np.ndarray) -> int:
    """63-bit identity of a set."""
    return int(mix64(mix64(hashes) * U64(2) + U64(1)).sum(dtype=U64) >> U64(1)) if len(hashes) else -1


def document_sets(docs: DataFrame, width: int, per: int, *carry: str) -> DataFrame:
    """(doc_id, n_shingles, c, sketch, sigs) and the columns to carry; ``c`` is null for the empty set."""
    source = docs.select("doc_id", "text", *carry)
    schema = StructType.fromDDL("doc_id long, n_shingles long, c long, sketch binary, sigs array<long>")
    for name in carry:
        schema = schema.add(source.schema[name])

    def run(batches):
        bands = Bands(per)
        for batch in batches:
            for start in range(0, batch.num_rows, 512):
                part = batch.slice(start, 512)
                n, c, sketches, sigs = [], [], [], []
                for x in part.column("text").cast(pa.large_binary()):
                    hashes = shingle_set(x.as_py() or b"", width)
                    n.append(len(hashes))
                    c.append(class_id(hashes) if len(hashes) else None)
                    sketches.append(sketch(hashes))
                    sigs.append(signatures(hashes, bands).view(np.int64))
                offsets = pa.array(np.concatenate([[0], np.cumsum([len(s) for s in sigs])]), pa.int32())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(n, pa.int64()), pa.array(c, pa.int64()), pa.array(sketches, pa.binary()), pa.ListArray.from_arrays(offsets, pa.array(np.concatenate(sigs))), *map(part.column, carry)], names=schema.names)

    return source.mapInArrow(releasing(run), schema)


def _with_keys(rows: DataFrame, keys: DataFrame, on: str) -> DataFrame:
    few = keys.count() <= BROADCAST_KEYS
    return rows.join(F.broadcast(keys) if few else keys, on)


def _with_sketches(pairs: DataFrame, info: DataFrame, per: int, kind: str) -> DataFrame:
    left = info.select(F.col("c").alias("a"), F.col("n_shingles").alias("n"), F.col(kind).alias("x"))
    right = info.select(F.col("c").alias("b"), F.col("n_shingles").alias("m"), F.col(kind).alias("y"))
    sized = pairs.join(left, "a").join(right, "b").where(100 * F.least("n", "m") >= per * F.greatest("n", "m"))
    return sized.select("a", "b", (F.col("n") + F.col("m")).alias("total"), "x", "y")


def near_enough(pairs: DataFrame, info: DataFrame, per: int) -> DataFrame:
    """Drop the (a, b) pairs that their sizes or sketches show to be too different; no similar pair is dropped."""

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(-1, SKETCH).astype(np.int16) for c in "xy")
            near = pa.array(np.abs(x - y).sum(axis=1, dtype=np.int64) * (100 + per) <= batch.column("total").to_numpy() * (100 - per))
            yield batch.select(["a", "b"]).filter(near)

    return _with_sketches(pairs, info, per, "sketch").mapInArrow(releasing(run), "a long, b long")


def finely_near(pairs: DataFrame, sets: DataFrame, per: int) -> DataFrame:
    """The same by the fine sketches of :func:`class_sets`, before sets are sent."""

    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 512):
                part = batch.slice(start, 512)
                near = [least_difference(*p) * (100 + per) <= total * (100 - per) for *p, total in zip(part.column("x").to_pylist(), part.column("y").to_pylist(), part.column("total").to_pylist(), strict=True)]
                yield part.select(["a", "b"]).filter(pa.array(near, pa.bool_()))

    return _with_sketches(pairs, sets, per, "fine").mapInArrow(releasing(run), "a long, b long")


def _blocked(members: DataFrame, by: str, block: int, *columns: str) -> DataFrame:
    """Deal the rows of each ``by`` into pairs of blocks of about ``block`` rows: (by, low, high, own, columns)."""
    sizes = members.groupBy(by).agg(F.ceil(F.count("*") / block).cast("int").alias("blocks"))
    sizes = written(sizes.where("blocks > 1"), "crowded")
    rows = members.join(F.broadcast(sizes) if sizes.count() <= BROADCAST_KEYS else sizes, by, "left")
    rows = rows.withColumn("blocks", F.coalesce("blocks", F.lit(1))).withColumn("own", F.pmod(F.xxhash64("c"), F.col("blocks")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rows = rows.select(by, F.least("own", "other").alias("low"), F.greatest("own", "other").alias("high"), "own", *columns)
    parts = max(int(members.sparkSession.conf.get("spark.sql.shuffle.partitions")), 2)
    return rows.repartition(parts, by, "low", "high").sortWithinPartitions(by, "low", "high", "c")


def _apart(bins: np.ndarray, one: slice, near: slice) -> np.ndarray:
    """Sums of the differences in ``bins`` (a row each) of members of one stretch to those of another; at most 255 * SKETCH."""
    if (one.stop - one.start) * (near.stop - near.start) <= 1024:
        return np.abs(bins[:, one, None] - bins[:, None, near]).sum(axis=0)
    total = np.zeros((one.stop - one.start, near.stop - near.start), np.uint16)
    gap = np.empty(total.shape, np.int16)
    for row in bins:
        np.subtract(row[one, None], row[near], out=gap)
        np.abs(gap, out=gap)
        total += gap.view(np.uint16)
    return total


def _joining(own, c, l, n, x, sets, per: int):
    """(a, b) pairs that join different labels ``l`` of a group of members, as sizes and sketches ``x`` allow, or exactly where their ``sets`` are given.

    Members in order of size are held against those after them, some rows of such pairs at a time.
    """
    order = np.argsort(n, kind="stable")
    own, c, l, n, x = own[order], c[order], l[order], n[order], x[order].astype(np.int16)
    reach = np.searchsorted(n, n * 100 // per, "right")
    rough = x.reshape(len(x), -1, 8).sum(axis=2, dtype=np.int16)
    coarse = np.ascontiguousarray(rough.reshape(len(x), -1, 4).sum(axis=2, dtype=np.int16).T)
    # what is joined so far: by verified links whole labels, by possible ones single members
    joined, mixed = np.arange(len(c)) if sets is None else l.copy(), own.min() != own.max()
    rows = max(1, PAIRS_AT_ONCE // len(c))
    for start in range(0, len(c) - 1, rows):
        stop = min(start + rows, len(c) - 1)
        one, near = slice(start, stop), slice(start + 1, max(int(reach[stop - 1]), start + 1))
        most = (n[one, None] + n[near]) * (100 - per) // (100 + per)
        i, j = np.nonzero(_apart(coarse, one, near) <= most)
        able = (j >= i) & (j + start + 1 < reach[i + start])
        i, j = i[able] + start, j[able] + start + 1
        able = (l[i] != l[j]) & (joined[i] != joined[j])
        if mixed:
            able &= own[i] != own[j]
        i, j = i[able], j[able]
        able = np.abs(rough[i] - rough[j]).view(np.uint16).sum(axis=1, dtype=np.uint16) <= (n[i] + n[j]) * (100 - per) // (100 + per)
        i, j = i[able], j[able]
        for k in range(0, len(i), 1024):
            u, v = i[k : k + 1024], j[k : k + 1024]
            close = np.abs(x[u] - x[v]).view(np.uint16).sum(axis=1, dtype=np.uint16) <= (n[u] + n[v]) * (100 - per) // (100 + per)
            u, v = u[close], v[close]
            for first in np.unique(u).tolist():
                others = v[u == first]
                others = others[joined[others] != joined[first]]
                if len(others) and sets is not None:
                    others = others[_alike(sets[order[first]], [sets[order[m]] for m in others], per)]
                for m in others.tolist():
                    if joined[m] != joined[first]:
                        yield int(min(c[first], c[m])), int(max(c[first], c[m]))
                        joined[joined == joined[m]] = joined[first]


def _alike(one: np.ndarray, others: list[np.ndarray], per: int) -> np.ndarray:
    """Which of the other sets are similar enough to the one."""
    sizes = np.array([len(s) for s in others])
    ends, every = np.cumsum(sizes), np.concatenate(others)
    at = np.searchsorted(one, every)
    hit = np.concatenate([[0], np.cumsum(one[np.minimum(at, len(one) - 1)] == every)])
    common = hit[ends] - hit[ends - sizes]
    return 100 * common >= per * (len(one) + sizes - common)


def _grouped(dealt: DataFrame, by: str, per: int, exact: bool) -> DataFrame:
    def run(batches):
        key, group, found = None, [], set()

        def settled():
            if sum(len(g[1]) for g in group) > 1:
                *columns, sets = zip(*group, strict=True)
                found.update(_joining(*map(np.concatenate, columns), [s for part in sets for s in part] if exact else None, per))

        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.stack([batch.column(k).to_numpy() for k in (by, "low", "high")])
            columns = [batch.column(k).to_numpy() for k in ("own", "c", "l", "n")]
            columns.append(np.frombuffer(b"".join(batch.column("sketch").to_pylist()), np.uint8).reshape(-1, SKETCH))
            sets = [np.frombuffer(h, U64) for h in batch.column("hashes").to_pylist()] if exact else None
            heads = np.append(0, np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(axis=0)) + 1).tolist()
            for start, stop in zip(heads, [*heads[1:], batch.num_rows], strict=True):
                if (at := tuple(keys[:, start].tolist())) != key:
                    settled()
                    key, group = at, []
                group.append((*(v[start:stop] for v in columns), sets and sets[start:stop]))
            if len(found) > 50_000:
                yield _pairs(found)
                found.clear()
        settled()
        yield _pairs(found)

    return dealt.mapInArrow(releasing(run), "a long, b long").distinct()


def clusters(members: DataFrame, info: DataFrame, per: int, block: int = 8192) -> DataFrame:
    """(node, label): candidate clusters of a signature's members (sig, c, l) with different labels ``l``, by sizes and sketches."""
    rows = members.join(info.select("c", F.col("n_shingles").alias("n"), "sketch"), "c")
    found = _grouped(_blocked(rows, "sig", block, "c", "l", "n", "sketch"), "sig", per, False)
    return components(written(found, "candidates"))


def settle(docs: DataFrame, info: DataFrame, near: DataFrame, labels: DataFrame, width: int, per: int, block: int = 2048) -> DataFrame:
    """Links that join different labels inside the candidate clusters ``near`` (node, label), by exact comparison."""
    ids = near.select(F.col("node").alias("a"), F.col("label").alias("b"))
    hashes = class_sets(docs, info, ids, width)
    rows = near.select(F.col("node").alias("c"), F.col("label").alias("cluster")).join(hashes.select("c", "hashes"), "c").join(info.select("c", F.col("n_shingles").alias("n"), "sketch"), "c")
    rows = rows.join(labels.select(F.col("node").alias("c"), F.col("label").alias("l")), "c", "left").withColumn("l", F.coalesce("l", "c"))
    links = written(_grouped(_blocked(rows, "cluster", block, "c", "l", "n", "sketch", "hashes"), "cluster", per, True), "links")
    discard(hashes)
    return links


def _pairs(found) -> pa.RecordBatch:
    a, b = zip(*found, strict=True) if found else ((), ())
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])


def class_sets(docs: DataFrame, info: DataFrame, pairs: DataFrame, width: int) -> DataFrame:
    """(c, n_shingles, fine, hashes) of the classes in the pairs, from one document of each; ``fine`` is a sketch with more ranges for larger sets."""
    classes = pairs.select(F.col("a").alias("c")).union(pairs.select(F.col("b").alias("c"))).distinct()
    reps = written(info.join(classes, "c", "left_semi").select("c", "doc_id"), "reps")

    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 256):
                part = batch.slice(start, 256)
                found = [shingle_set(x.as_py() or b"", width) for x in part.column("text").cast(pa.large_binary())]
                keep = [k for k, (h, c) in enumerate(zip(found, part.column("c").to_pylist(), strict=True)) if len(h) and class_id(h) == c]
                arrays = [part.column("c").take(pa.array(keep, pa.int64())), pa.array([len(found[k]) for k in keep], pa.int64()), pa.array([sketch(found[k], fine_bins(len(found[k]))) for k in keep], pa.binary()), pa.array([found[k].tobytes() for k in keep], pa.binary())]
                yield pa.RecordBatch.from_arrays(arrays, names=["c", "n_shingles", "fine", "hashes"])

    text = _with_keys(docs.select("doc_id", "text"), reps, "doc_id").select("c", "text")
    return written(text.mapInArrow(releasing(run), "c long, n_shingles long, fine binary, hashes binary").dropDuplicates(["c"]), "class-sets")


def similar(pairs: DataFrame, sets: DataFrame, per: int) -> DataFrame:
    """The (a, b) pairs whose sets are similar enough."""
    left, right = sets.select(F.col("c").alias("a"), F.col("hashes").alias("x")), sets.select(F.col("c").alias("b"), F.col("hashes").alias("y"))

    def run(batches):
        for batch in batches:
            keep = []
            for k, (x, y) in enumerate(zip(batch.column("x"), batch.column("y"), strict=True)):
                x, y = np.frombuffer(x.as_buffer(), U64), np.frombuffer(y.as_buffer(), U64)
                if 100 * min(len(x), len(y)) < per * max(len(x), len(y)):
                    continue
                both = np.concatenate([x, y])
                both.sort(kind="stable")
                common = int((both[1:] == both[:-1]).sum())
                if 100 * common >= per * (len(both) - common):
                    keep.append(k)
            at = pa.array(keep, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("a").take(at), batch.column("b").take(at)], names=["a", "b"])

    return pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(releasing(run), "a long, b long")


def verified(docs: DataFrame, info: DataFrame, pairs: DataFrame, width: int, per: int) -> DataFrame:
    """The linked ones of candidate (a, b) pairs, written."""
    pairs = written(near_enough(pairs, info, per), "pairs")
    hashes = class_sets(docs, info, pairs, width)
    few = written(finely_near(pairs, hashes, per), "near-pairs")
    links = written(similar(few, hashes, per), "links")
    discard(hashes, pairs, few)
    return links


def link_components(docs: DataFrame, width: int = 4, per: int = 85, *carry: str) -> DataFrame:
    """One row for each document: doc_id, n_shingles, component_id, and the columns of ``docs`` to carry."""
    docs = docs.select("doc_id", "text", *carry)
    sets = written(document_sets(docs, width, per, *carry), "sets")
    rows = sets.where("c is not null").select("c", F.explode("sigs").alias("sig"))
    shared = written(rows.groupBy("sig").agg(F.min("c").alias("hub"), F.max("c").alias("last")).where("hub < last").select("sig", "hub"), "shared")
    members = written(rows.join(shared, "sig").where("c <> hub").distinct(), "members")
    discard(shared)
    pairs = members.select(F.col("hub").alias("a"), F.col("c").alias("b")).distinct()
    known = members.select("c").union(members.select("hub")).distinct()
    info = written(sets.where("doc_id is not null").join(known, "c", "left_semi").groupBy("c").agg(F.min("doc_id").alias("doc_id"), F.first("n_shingles").alias("n_shingles"), F.first("sketch").alias("sketch")), "classes")
    links = verified(docs, info, pairs, width, per)
    labels = components(links)

    # a signature whose members are still in several components: those of different components meet each other
    labelled = members.join(labels.select(F.col("node").alias("c"), F.col("label").alias("l")), "c", "left").withColumn("l", F.coalesce("l", "c"))
    hubs = labels.select(F.col("node").alias("hub"), F.col("label").alias("hub_l"))
    labelled = labelled.join(hubs, "hub", "left").withColumn("hub_l", F.coalesce("hub_l", "hub"))
    outside = written(labelled.where("l <> hub_l").select("sig", "c", "l"), "outside")
    inside = labelled.join(outside.select("sig").distinct(), "sig", "left_semi").where("l = hub_l").select("sig", "c", "l")
    all_ = written(outside.union(inside), "unsettled")
    links = written(links.union(settle(docs, info, clusters(all_, info, per), labels, width, per)), "links")
    labels = components(links)

    named = sets.select("doc_id", "n_shingles", "c", *carry).join(labels.withColumnRenamed("node", "c"), "c", "left").withColumn("label", F.coalesce("label", "c"))
    named = written(named, "named")
    least = written(named.where("label is not null").groupBy("label").agg(F.min("doc_id").alias("least")), "least")
    return named.join(least, "label", "left").select("doc_id", "n_shingles", F.coalesce("least", "doc_id").alias("component_id"), *carry)
