"""SentencePiece encoding and decoding with exact N-best segmentation.

A text is normalised the SentencePiece way (one leading space mark, spaces written as the mark), and a character
outside the vocabulary is spelt in bytes.  Where two characters stand next to each other in no piece, the piece lattice
of a text splits without loss, so it falls into short *units*.  For each unit a forward Viterbi pass gives
the best score of every prefix; those scores are the exact heuristic of a backward A-star search, which therefore pops
complete segmentations in order of their score; its first result is the path back through the forward pass, which is
all that most units need.  The N best of a whole text combine the N best of its units: only the N-1 units whose second
choice costs least can differ from their best segmentation, and the search lists theirs.  Rows hold the best
segmentation in full and the others as changes to it (:func:`changed` spells them out).

Texts are encoded in groups of about ``GROUP`` characters: each different unit of a group is looked up once, and what
belongs to its occurrences is gathered in Arrow.  Units of a group are told apart by 64-bit hashes; every text is decoded
again and compared, and a group in which two units had one hash is done over by the units themselves.  Units are
remembered in two generations, so frequent ones stay.

Scores are integers (micro-nats), so sums are exact and the same in any order: a piece of rank r among the file's own
scores costs ``ln(r + 1)``, a byte more than any piece.  Decoding is the inverse on every text: a literal space mark
is spelt in bytes, and bytes are joined before they are read as UTF-8.

Defined results: a null or empty text has no pieces, score 0 and one segmentation; a text with fewer than N
segmentations lists those it has; of equal scores, that with the longest last differing piece comes first; repeated
rows are encoded alike; other columns are ignored.
"""

from __future__ import annotations

import heapq
import math
from collections import defaultdict
from dataclasses import dataclass, field
from functools import lru_cache
from itertools import chain, count

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from .common import U64, powers, releasing

MARK = "▁"
#: Stands for a literal mark; no Arrow string holds a surrogate.
LITERAL = "\udfff"
MODEL = "/opt/tokenizers/piece_bpe_32k.model"
CHANGES = "array<struct<first:int,n:int,ids:array<int>>>"
SCHEMA = f"doc_id long, n_pieces long, score long, nbest_scores array<long>, ids array<int>, nbest_changes array<{CHANGES}>, round_trip boolean"
CHANGE_TYPE = pa.list_(pa.list_(pa.struct([("first", pa.int32()), ("n", pa.int32()), ("ids", pa.list_(pa.int32()))])))
#: A generation of units; a worker forgets them all at the end of a task, and never keeps a unit longer than LONG.
KEEP_UNITS, LONG = 80_000, 64
GROUP = 1 << 20


@dataclass
class PieceModel:
    """Pieces with integer costs; ``cost`` maps a piece to (id, cost), ``byte_ids`` has 256 ids or is empty."""

    pieces: list[bytes]
    cost: dict[str, tuple[int, int]]
    byte_ids: list[int]
    byte_cost: int
    longest: int = field(init=False)
    heads: frozenset = field(init=False)
    letter: np.ndarray = field(init=False)  # by code point, the number of a letter of the vocabulary or 0
    joined: np.ndarray = field(init=False)  # whether some piece has one letter right before another
    back: dict = field(init=False)  # pieces from their ends: letter to (what stands before, piece or -1, cost)
    known: dict = field(init=False, default_factory=dict)
    before: dict = field(init=False, default_factory=dict)  # the generation before ``known``
    searched: dict = field(init=False, default_factory=dict)
    bytes_of: pa.Array = field(init=False)

    def __post_init__(self):
        self.bytes_of = pa.array(self.pieces, pa.binary())
        self.longest = max(map(len, self.cost), default=1)
        self.heads = frozenset(p[:k] for p in self.cost for k in range(1, len(p)))
        self.back = {}
        for piece, (k, c) in self.cost.items():
            node = self.back
            for letter in piece[:0:-1]:
                node = node.setdefault(letter, ({}, -1, 0))[0]
            node[piece[0]] = (node.get(piece[0], ({},))[0], k, c)
        letters = sorted({c for p in self.cost for c in p})
        number = {c: k for k, c in enumerate(letters, 1)}
        self.letter = np.zeros(0x110000, np.uint16)
        self.letter[[ord(c) for c in letters]] = np.arange(1, len(letters) + 1)
        self.joined = np.zeros((len(letters) + 1, len(letters) + 1), bool)
        for x, y in {p[k : k + 2] for p in self.cost for k in range(len(p) - 1)}:
            self.joined[number[x], number[y]] = True

    # -- one unit ---------------------------------------------------------

    def lattice(self, unit: str) -> list[list[tuple[int, int, int]]]:
        """For each end position the edges (start, id, cost); a character without a piece of its own is a chain of bytes with id -1."""
        n, cost, heads = len(unit), self.cost, self.heads
        ends: list[list[tuple[int, int, int]]] = [[] for _ in range(n + 1)]
        for i in range(n):
            alone = True
            for j in range(i + 1, min(n, i + self.longest) + 1):
                part = unit[i:j]
                found = cost.get(part)
                if found is not None:
                    ends[j].append((i, *found))
                    alone = alone and j > i + 1
                if part not in heads:
                    break
            if alone:
                ends[i + 1].append((i, -1, self.byte_cost * len(_bytes(unit[i]))))
        return ends

    def forward(self, ends) -> list[int]:
        best = [0] * len(ends)
        for j in range(1, len(ends)):
            best[j] = min([best[i] + c for i, _, c in ends[j]])
        return best

    def search(self, unit: str, n: int) -> list[tuple[int, tuple[int, ...]]]:
        """The ``n`` cheapest segmentations: backward A-star whose heuristic is the forward cost."""
        ends = self.lattice(unit)
        ahead = self.forward(ends)
        turn = count()
        heap = [(ahead[-1], 0, 0, len(unit), 0, None)]
        out = []
        while heap and len(out) < n:
            total, _, _, at, behind, path = heapq.heappop(heap)
            if not at:
                ids: list[int] = []
                while path is not None:
                    (i, j, piece), path = path
                    ids.extend([self.byte_ids[b] for b in _bytes(unit[i])] if piece < 0 else (piece,))
                out.append((total, tuple(ids)))
                continue
            for i, piece, c in ends[at]:
                heapq.heappush(heap, (behind + c + ahead[i], i, next(turn), i, behind + c, ((i, at, piece), path)))
        return out

    def solve(self, units: list[str]) -> list[tuple[int, tuple[int, ...], int]]:
        """Cost and ids of the best segmentation of each unit, and how much more the second costs (-1: there is none).

        A forward pass that keeps the two least costs of each prefix; ``units`` are sorted, and a unit starts from what
        the one before it has for the letters that both begin with.
        """
        far, spelt, last = 1 << 60, self.cost, ""
        best, other, via, out = [0], [far], [None], []
        for unit in units:
            same = 0
            for x, y in zip(unit, last):  # noqa: B905
                if x != y:
                    break
                same += 1
            del best[same + 1 :], other[same + 1 :], via[same + 1 :]
            last = unit
            for j in range(same, len(unit)):
                one, two, start, found, node = far, far, j, -1, self.back
                if unit[j] not in spelt:
                    c = self.byte_cost * len(_bytes(unit[j]))
                    one, two = best[j] + c, other[j] + c
                for i in range(j, -1, -1):
                    step = node.get(unit[i])
                    if step is None:
                        break
                    node, piece, c = step
                    if piece >= 0:
                        v = best[i] + c
                        if v <= one:
                            w = other[i] + c
                            two = w if w < one else one
                            one, start, found = v, i, piece
                        elif v < two:
                            two = v
                best.append(one)
                other.append(two)
                via.append((start, found))
            ids, at = [], len(unit)
            while at:
                start, found = via[at]
                ids.extend((found,) if found >= 0 else [self.byte_ids[x] for x in reversed(_bytes(unit[start]))])
                at = start
            out.append((best[-1], tuple(ids[::-1]), other[-1] - best[-1] if other[-1] < far else -1))
        return out

    def recall(self, units: list[str]) -> list[tuple[int, tuple[int, ...], int]]:
        """:meth:`solve` for different units in any order, with a memory: what is asked for again stays for another generation."""
        found = [self.known.get(u) or self.before.get(u) for u in units]
        new = sorted([(u, k) for k, (u, f) in enumerate(zip(units, found, strict=True)) if f is None])
        for (_, k), f in zip(new, self.solve([u for u, _ in new]), strict=True):
            found[k] = f
        for u, f in zip(units, found, strict=True):
            if len(u) <= LONG and u not in self.known:
                if len(self.known) >= KEEP_UNITS:
                    self.before, self.known = self.known, {}
                self.known[u] = f
        return found

    def forget(self) -> None:
        self.known, self.before, self.searched = {}, {}, {}

    def ways(self, unit: str, n: int) -> list[tuple[int, tuple[int, ...]]]:
        """:meth:`search` with a memory for short units."""
        found = self.searched.get((unit, n))
        if found is None:
            found = self.search(unit, n)
            if len(unit) <= LONG:
                if len(self.searched) >= KEEP_UNITS // 8:
                    self.searched.clear()
                self.searched[unit, n] = found
        return found

    # -- whole texts --------------------------------------------------------

    def units(self, texts: list[str]) -> tuple[str, np.ndarray, np.ndarray, np.ndarray]:
        """(all texts in one line, code points, first letter of each unit, units up to the end of each text)."""
        parts = [MARK + t.replace(MARK, LITERAL).replace(" ", MARK) if t else "" for t in texts]
        line, stops = "".join(parts), np.cumsum([len(p) for p in parts])
        codes = np.frombuffer(line.encode("utf-32-le", "surrogatepass"), np.uint32)
        letters = self.letter[codes].astype(np.int64)
        cut = np.ones(len(codes), bool)
        cut[1:] = ~self.joined.ravel()[letters[:-1] * len(self.joined) + letters[1:]]
        cut[stops[stops < len(codes)]] = True
        heads = np.flatnonzero(cut)
        return line, codes, heads, np.searchsorted(heads, stops)

    def encode(self, texts: list[str], n: int, hashed: bool = True) -> dict[str, pa.Array]:
        """The columns of SCHEMA but for doc_id, one row for each text."""
        line, codes, heads, ends = self.units(texts)
        tails = np.append(heads[1:], len(codes)) if len(heads) else heads
        if hashed:
            up, down = powers(len(codes) + 1)
            total = np.zeros(len(codes) + 1, U64)
            np.cumsum((codes.astype(U64) + U64(1)) * up[: len(codes)], out=total[1:])
            _, first, at = np.unique((total[tails] - total[heads]) * down[heads], return_index=True, return_inverse=True)
            different = [line[a:b] for a, b in zip(heads[first].tolist(), tails[first].tolist(), strict=True)]
        else:
            number = defaultdict(count().__next__)
            at = np.array([number[line[a:b]] for a, b in zip(heads.tolist(), tails.tolist(), strict=True)], np.int64)
            different = list(number)
        known = self.recall(different)
        spelt = [k[1] for k in known]
        sizes = np.fromiter(map(len, spelt), np.int64, len(spelt))
        flat = pa.array(chain.from_iterable(spelt), pa.int32())
        ids = pa.LargeListArray.from_arrays(pa.array(np.append(0, np.cumsum(sizes)), pa.int64()), flat).take(pa.array(at)).flatten()
        places = np.append(0, np.cumsum(sizes[at]))  # of the pieces of each unit
        totals = np.append(0, np.cumsum(np.array([k[0] for k in known], np.int64)[at]))
        extra = np.array([k[2] for k in known], np.int64)[at]
        data = self.bytes_of.take(ids)
        offsets, blob = np.frombuffer(data.buffers()[1], np.int32, len(data) + 1, data.offset * 4), data.buffers()[2]
        scores, changes, whole, start = [], [], [], 0
        for text, end in zip(texts, ends.tolist(), strict=True):
            total, first = int(totals[start] - totals[end]), int(places[start])
            ways = self._combine(lambda k, start=start: different[at[start + k]], extra[start:end], n)
            scores.append([total - d for d, _ in ways])
            changes.append([[{"first": int(places[start + k]) - first, "n": int(places[start + k + 1] - places[start + k]), "ids": ids_} for k, ids_ in sorted(picked.items())] for _, picked in ways[1:]])
            a, b = int(offsets[first]), int(offsets[places[end]])
            whole.append((blob.slice(a, b - a).to_pybytes() if b > a else b"") == (b" " + text.encode() if text else b""))
            start = end
        if hashed and not all(whole):
            return self.encode(texts, n, hashed=False)
        rows = pa.array(places[np.append(0, ends)], pa.int32())
        return {
            "n_pieces": pa.array(np.diff(places[np.append(0, ends)]), pa.int64()), "score": pa.array([x[0] for x in scores], pa.int64()), "nbest_scores": pa.array(scores, pa.list_(pa.int64())),
            "ids": pa.ListArray.from_arrays(rows, ids), "nbest_changes": pa.array(changes, CHANGE_TYPE), "round_trip": pa.array(whole, pa.bool_()),
        }

    def segmentations(self, text: str, n: int = 4) -> list[tuple[int, list[int]]]:
        """The ``n`` best segmentations of a text with their scores (negative costs)."""
        row = pa.RecordBatch.from_pydict(self.encode([text], n)).to_pylist()[0]
        return list(zip(row["nbest_scores"], [row["ids"], *(changed(row["ids"], c) for c in row["nbest_changes"])], strict=True))

    def _combine(self, unit_at, extra: np.ndarray, n: int) -> list[tuple[int, dict]]:
        """The ``n`` least (cost above the best, ids of the units that differ) of a text; ``extra``: what each unit's second choice costs more, -1 for none."""
        best = [(0, {})]
        if n < 2:
            return best
        able = np.flatnonzero(extra >= 0)
        if len(able) >= n:
            able = able[extra[able] <= np.partition(extra[able], n - 2)[n - 2]]
        for k in able[np.argsort(extra[able], kind="stable")][: n - 1].tolist():
            ways = self.ways(unit_at(k), n)
            base = ways[0][0]
            best = heapq.nsmallest(n, [(d + w - base, {**p, k: ids} if r else p) for d, p in best for r, (w, ids) in enumerate(ways)], key=lambda x: x[0])
        return best

    def decode(self, ids) -> str:
        data = b"".join(map(self.pieces.__getitem__, ids))
        return data.decode("utf-8", "replace")[1:]


def _bytes(letter: str) -> bytes:
    return (MARK if letter == LITERAL else letter).encode()


def changed(ids: list[int], changes: list[dict]) -> list[int]:
    """Another segmentation: ``ids`` with ``changes`` (first piece, pieces, their ids instead), in order."""
    out, at = [], 0
    for c in changes:
        out += [*ids[at : c["first"]], *c["ids"]]
        at = c["first"] + c["n"]
    return out + list(ids[at:])


def model_of(pieces: list[tuple[str, float, str]]) -> PieceModel:
    """``pieces``: (piece, score of the file, kind), kind one of "piece", "byte", "other"."""
    ranked = sorted((-s, k) for k, (_, s, kind) in enumerate(pieces) if kind == "piece")
    cost = {pieces[k][0]: (k, round(1e6 * math.log(r + 2))) for r, (_, k) in enumerate(ranked)}
    data = [bytes([int(p[3:5], 16)]) if kind == "byte" else b"" if kind == "other" else p.replace(MARK, " ").encode() for p, _, kind in pieces]
    byte_ids = [k for k, (_, _, kind) in enumerate(pieces) if kind == "byte"]
    if sorted(data[k] for k in byte_ids) != [bytes([b]) for b in range(256)]:
        raise ValueError("the vocabulary must have all 256 bytes")
    byte_ids.sort(key=lambda k: data[k])
    return PieceModel(data, cost, byte_ids, round(1e6 * (math.log(len(ranked) + 2) + 1)))


@lru_cache(maxsize=2)
def load(path: str = MODEL) -> PieceModel:
    """Read the vocabulary of a SentencePiece file; one copy a worker."""
    import sentencepiece

    p = sentencepiece.SentencePieceProcessor(model_file=path)
    kind = lambda k: "byte" if p.is_byte(k) else "other" if p.is_control(k) or p.is_unknown(k) or p.is_unused(k) else "piece"
    return model_of([(p.id_to_piece(k), p.get_score(k), kind(k)) for k in range(p.get_piece_size())])


def encode(docs: DataFrame, n: int = 4, path: str = MODEL) -> DataFrame:
    """Ids of the best segmentation, the scores of the ``n`` best and how the others differ, and whether decoding gives the text back."""

    def run(batches):
        model = load(path)
        for batch in batches:
            lengths = np.cumsum(pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy(zero_copy_only=False))
            start = 0
            while start < batch.num_rows:
                stop = int(np.searchsorted(lengths, (lengths[start - 1] if start else 0) + GROUP, "right"))
                part = batch.slice(start, max(stop, start + 1) - start)
                found = model.encode([t or "" for t in part.column("text").to_pylist()], n)
                yield pa.RecordBatch.from_pydict({"doc_id": part.column("doc_id"), **found})
                start += part.num_rows
        model.forget()

    return docs.select("doc_id", "text").mapInArrow(releasing(run), SCHEMA)


def decode(encoded: DataFrame, path: str = MODEL) -> DataFrame:
    """(doc_id, ids) to (doc_id, text)."""

    def run(batches):
        model = load(path)
        for batch in batches:
            texts = [model.decode(x.as_py() or ()) for x in batch.column("ids")]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(releasing(run), "doc_id long, text string")
