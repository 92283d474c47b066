"""Benchmark decontamination: edit-similar benchmark items inside documents, by CGK embedding and bit sampling.

Texts and items are sequences of word hashes (runs of letters and digits, lower-cased).  An item of ``n`` words leaks
where a stretch of a text is within ``floor(rate * n)`` word edits of it.

The CGK random walk reads a sequence one output step at a time and moves on by a random bit of the step and the word
just read, so sequences at a small edit distance give outputs at a small Hamming distance.  The walk of a window reads
forward from its start, so one walk serves every item of a length band.  Each repetition samples a few output steps of
a walk of its own and looks the sampled words up among the items' samples; repetitions are added until items under as
many random edits as are allowed are found at the target recall by the very repetitions that the search will use.  The
hit rate falls with the number of edits, so an item with more than ``PIECE_EDITS`` allowed edits is embedded as several
pieces: of ``t`` edits one of ``p`` pieces has ``floor(t / p)`` at most, and a hit of any piece names the whole item.
Hits are verified by exact edit distance of the whole item (bit-parallel, free start and end), and the best match of
each document and item is returned.

Before the walk, windows that cannot match leave: ``t`` edits cut an item of ``n`` words into at most ``t + 1`` intact
runs, so a matching window holds some ``ceil((n - t) / (t + 1))`` consecutive words of an item.  Windows around such a
run are embedded, all others are out of reach of the edit bound; nothing is lost.

Defined results: null or empty texts and items match nothing; items of fewer than ``1 / rate`` words match exactly;
repeated items each match; repeated documents are judged one by one; a null item id or doc id is kept; an empty table
gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U64, mix64, releasing, window_hashes, word_hashes

RATE, RECALL, SAMPLES = 0.2, 0.98, 3
#: Most edits in a piece; about 60 words at the usual rate.
PIECE_EDITS = 12
#: Items go to the workers in blocks of about so many; a larger benchmark takes several passes.
BLOCK_ITEMS = 20_000
SCHEMA = "doc_id long, item_id long, edits long, item_words long, first_word long, last_word long, similarity double"

_LETTER = np.zeros(256, bool)
_LETTER[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True


def word_sequence(text: str) -> np.ndarray:
    """Hashes of the words in order."""
    data = np.frombuffer(text.lower().encode("utf-8", "replace"), np.uint8)
    return word_hashes(data, _LETTER[data])


def least_edits(item: list, text: list) -> tuple[int, int]:
    """(edits, end) of the best match of the whole item anywhere in the text; the earliest end of equal ones."""
    m = len(item)
    full, top = (1 << m) - 1, 1 << (m - 1)
    masks: dict = {}
    for k, w in enumerate(item):
        masks[w] = masks.get(w, 0) | 1 << k
    plus, minus, score, best = full, 0, m, (m, 0)
    for j, w in enumerate(text, 1):
        eq = masks.get(w, 0)
        x = eq | minus
        zero = ((((x & plus) + plus) ^ plus) | x) & full
        rise = minus | (~(zero | plus) & full)
        fall = plus & zero
        score += (1 if rise & top else 0) - (1 if fall & top else 0)
        if score < best[0]:
            best = (score, j)
        rise, fall = (rise << 1) & full, (fall << 1) & full
        plus, minus = fall | (~(zero | rise) & full), rise & zero
    return best


def match(item: list, text: list) -> tuple[int, int, int]:
    """(edits, first, last) of the best match: the end by the forward search, the start by the same search backwards."""
    edits, end = least_edits(item, text)
    _, back = least_edits(item[::-1], text[:end][::-1])
    return edits, end - back, end - 1


@dataclass
class Band:
    """Items of similar length with their sampled signatures."""

    high: int
    slack: int  # most edits of any member
    gram: int  # consecutive words that every match holds
    grams: np.ndarray
    steps: list[list[int]]  # sampled output steps by repetition
    seeds: np.ndarray
    prefixes: list[list[np.ndarray]]  # by repetition and sample, the signatures of the samples so far
    keys: list[np.ndarray]  # sorted whole signatures by repetition
    owners: list[np.ndarray]


def walk(words: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int, steps: list[int], prefixes=None) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """(windows, signature, signatures after each sample): the words that the walk of each window reads at the sampled steps.

    Past its end a window reads nothing.  With ``prefixes``, a window whose samples so far are no item's leaves.
    """
    which, at, sign = np.arange(len(starts)), starts.copy(), np.full(len(starts), seed, U64)
    turns = mix64(np.arange(steps[-1] + 1, dtype=U64) + U64(seed))
    sampled, after = {s: k for k, s in enumerate(steps)}, []
    for step in range(steps[-1] + 1):
        read = words[np.minimum(at, len(words) - 1)]
        read[at >= ends] = 0
        if step in sampled:
            sign = mix64(sign ^ (read + U64(step)))
            if prefixes is None:
                after.append(sign)
            else:
                live = np.flatnonzero(np.isin(sign, prefixes[sampled[step]]))
                which, at, sign, ends, read = which[live], at[live], sign[live], ends[live], read[live]
                if not len(which):
                    break
        at = at + ((read * turns[step] ^ turns[step]) >> U64(63)).astype(np.int64)
    return which, sign, after


class Items:
    """Benchmark items prepared for the search of one pass."""

    def __init__(self, items: list[tuple], rate: float = RATE, recall: float = RECALL, samples: int = SAMPLES, seed: int = 11):
        self.rate, self.seed = rate, seed
        found = [(i, word_sequence(t or "")) for i, t in items]
        self.items = [(i, w) for i, w in found if len(w)]
        self.edits = [int(math.floor(rate * len(w) + 1e-9)) for _, w in self.items]
        #: (item, first word, words, edits) of each piece; most items are one piece.
        self.pieces = [piece for k in range(len(self.items)) for piece in self._pieces(k)]
        self.split = {k for k, at, _, _ in self.pieces if at}
        self.bands = [self._band(m, recall, samples) for m in self._lengths()]

    def _pieces(self, k: int) -> list[tuple[int, int, np.ndarray, int]]:
        words, t = self.items[k][1], self.edits[k]
        p = -(-(t + 1) // (PIECE_EDITS + 1))
        cuts = [len(words) * j // p for j in range(p + 1)]
        return [(k, a, words[a:b], t // p) for a, b in zip(cuts, cuts[1:], strict=False)]

    def _lengths(self) -> list[list[int]]:
        order = sorted(range(len(self.pieces)), key=lambda k: len(self.pieces[k][2]))
        groups: list[list[int]] = []
        for k in order:
            n = len(self.pieces[k][2])
            if groups and n <= max(1.25 * len(self.pieces[groups[-1][0]][2]), 4):
                groups[-1].append(k)
            else:
                groups.append([k])
        return groups

    def _band(self, members: list[int], recall: float, samples: int) -> Band:
        words = [self.pieces[k][2] for k in members]
        edits = [self.pieces[k][3] for k in members]
        sizes = [len(w) for w in words]
        gram = min(-(-(n - t) // (t + 1)) for n, t in zip(sizes, edits, strict=True))
        rng = np.random.default_rng(self.seed + sizes[0])
        low, reach = min(sizes), max(1, int(1.6 * min(sizes)))
        plan = lambda: (int(rng.integers(1, 1 << 62)), sorted(rng.choice(reach, min(samples, low), replace=False).tolist()))
        seeds, steps = zip(*self._repeats(words, edits, plan, recall), strict=True)
        line, starts, ends = _laid_out(words)
        signs = [walk(line, starts, ends, s, t) for s, t in zip(seeds, steps, strict=True)]
        orders = [np.argsort(sign, kind="stable") for _, sign, _ in signs]
        prefixes = [[np.unique(x) for x in after] for _, _, after in signs]
        keys = [sign[o] for (_, sign, _), o in zip(signs, orders, strict=True)]
        owners = [np.array(members)[o] for o in orders]
        grams = np.unique(np.concatenate([window_hashes(w, gram) for w in words]))
        return Band(max(sizes), max(edits), gram, grams, list(steps), np.array(seeds), prefixes, keys, owners)

    def _repeats(self, words, edits, plan, recall: float) -> list[tuple[int, list[int]]]:
        """Repetitions (seed, steps), as many as find the recall of items under as many random edits as are allowed.

        The bound on the misses is one of 95 % confidence, so chance on a few tries doesn't end the search early.
        """
        rng = np.random.default_rng(self.seed)
        tries = math.ceil(8 / max(1 - recall, 0.001))
        picks = rng.integers(len(words), size=tries)
        changed = [self._perturbed(words[p], edits[p], rng) for p in picks]
        line, starts, _ = _laid_out(changed)
        stops = np.append(starts[1:], len(line))
        ends = np.minimum(starts + np.array([len(words[p]) for p in picks]), stops)
        whole, heads, tails = _laid_out([words[p] for p in picks])
        found, repeats = np.zeros(tries, bool), []
        while (missed := tries - int(found.sum())) + 1.65 * math.sqrt(missed + 1) + 1.35 > 8:
            seed, steps = plan()
            repeats.append((seed, steps))
            _, want, _ = walk(whole, heads, tails, seed, steps)
            for shift in range(3):  # a match is as good from a start next to it
                found |= walk(line, np.minimum(starts + shift, stops - 1), ends, seed, steps)[1] == want
        return repeats

    @staticmethod
    def _perturbed(words: np.ndarray, edits: int, rng) -> np.ndarray:
        out = words.tolist()
        for _ in range(edits):
            at, kind, new = int(rng.integers(len(out))), int(rng.integers(3)), int(rng.integers(1, 1 << 62))
            out[at : at + (kind != 2)] = [new] if kind else []
            out = out or [new]
        return np.array(out, U64)

    def search(self, texts: list[str]) -> list[tuple]:
        """(row, item id, edits, item words, first, last word) of every leaking item of each text, best match each."""
        if not self.items or not texts:
            return []
        sequences = [word_sequence(t or "") for t in texts]
        line, starts, ends = _laid_out(sequences)
        if not len(line):
            return []
        row = np.repeat(np.arange(len(texts)), [len(s) for s in sequences])
        hashed: dict[int, np.ndarray] = {}
        spots: dict[tuple[int, int], set[int]] = {}
        for band in self.bands:
            if len(line) < band.gram:
                continue
            if band.gram not in hashed:
                hashed[band.gram] = window_hashes(line, band.gram)
            grams = hashed[band.gram]
            table = np.zeros(1 << 20, bool)
            table[(band.grams >> U64(44)).astype(np.int64)] = True
            at = np.flatnonzero(table[(grams >> U64(44)).astype(np.int64)])
            at = at[np.isin(grams[at], band.grams) & (row[at] == row[at + band.gram - 1])]
            if not len(at):
                continue
            edge = np.zeros(len(line) + 1, np.int64)
            np.add.at(edge, np.maximum(at + band.gram - band.high - band.slack, starts[row[at]]), 1)
            np.add.at(edge, at + 1, -1)
            windows = np.flatnonzero(np.cumsum(edge[:-1]))
            stops = np.minimum(windows + band.high, ends[row[windows]])
            for r, (seed, steps) in enumerate(zip(band.seeds, band.steps, strict=True)):
                which, sign, _ = walk(line, windows, stops, int(seed), steps, band.prefixes[r])
                left, right = np.searchsorted(band.keys[r], sign, "left"), np.searchsorted(band.keys[r], sign, "right")
                for s in np.flatnonzero(right > left):
                    start = int(windows[which[s]])
                    for piece in band.owners[r][left[s] : right[s]]:
                        k, offset, _, _ = self.pieces[piece]
                        spots.setdefault((int(row[start]), k), set()).add(start - int(starts[row[start]]) - offset)
        found = []
        for (i, k), at in sorted(spots.items()):
            best = self._verify(k, sorted(at), sequences[i])
            if best:
                found.append((i, *best))
        return found

    def _verify(self, k: int, at: list[int], words: np.ndarray):
        item_id, item = self.items[k]
        m, most, best = len(item), self.edits[k], None
        room = 2 * most if k in self.split else most  # edits before a piece shift its start
        item_list, p = item.tolist(), 0
        while p < len(at):
            first, reach = max(0, at[p] - room), at[p]
            while p < len(at) and at[p] <= reach + room:
                reach, p = at[p], p + 1
            part = words[first : max(0, reach + m + most + room)].tolist()
            edits, a, b = match(item_list, part)
            if edits <= most and (best is None or edits < best[0]):
                best = (edits, first + a, first + b)
        return None if best is None else (item_id, best[0], m, best[1], best[2])


def _laid_out(sequences: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All sequences in one line, with the start and end of each."""
    ends = np.cumsum([len(s) for s in sequences])
    return np.concatenate([np.zeros(0, U64), *sequences]), ends - np.array([len(s) for s in sequences]), ends


def find_leaks(docs: DataFrame, benchmark: DataFrame, rate: float = RATE, recall: float = RECALL, block_items: int = BLOCK_ITEMS) -> DataFrame:
    """(doc_id, item_id, edits, item_words, first_word, last_word, similarity) of every leak."""
    docs, benchmark = docs.select("doc_id", "text"), benchmark.select("item_id", "text")
    blocks = max(1, math.ceil(benchmark.count() / block_items))
    out = None
    for b in range(blocks):
        rows = benchmark.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b).collect()
        prepared = Items(sorted(((r[0], r[1]) for r in rows), key=lambda r: (r[0] is None, r[0] or 0, r[1] or "")), rate, recall)
        shared = docs.sparkSession.sparkContext.broadcast(prepared)
        found = docs.mapInArrow(_searcher(shared), SCHEMA)
        out = found if out is None else out.unionByName(found)
    return out


def _searcher(shared):
    def rows_of(items, part):
        ids, texts = part.column("doc_id").to_pylist(), part.column("text").to_pylist()
        return [(ids[i], item, e, m, a, b, 1 - e / m) for i, item, e, m, a, b in items.search(texts)]

    def run(batches):
        items = shared.value
        kinds = [pa.int64()] * 6 + [pa.float64()]
        names = [x.split(" ")[0] for x in SCHEMA.split(", ")]
        for batch in batches:
            for start in range(0, batch.num_rows, 512):
                rows = rows_of(items, batch.slice(start, 512))
                yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)], names=names)

    return releasing(run)


def clean(docs: DataFrame, leaks: DataFrame) -> DataFrame:
    """The documents without a leak; rows with a null id stay only where no null id leaks."""
    dirty = leaks.select(F.col("doc_id").alias("__id")).distinct()
    return docs.join(dirty, docs["doc_id"].eqNullSafe(dirty["__id"]), "left_anti")
