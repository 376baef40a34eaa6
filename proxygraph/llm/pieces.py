"""Piece segmentation: the n best paths of the piece lattice, and decoding.

A text becomes its pieces' ids so that the sum of piece scores is greatest.  The lattice of a text falls apart at the
places no piece crosses (before blanks, around characters that occur in no longer piece), so every unit between such places is solved by
itself and remembered.  All new units of a slice of texts are solved together: one forward Viterbi pass over arrays gives the best path of
each, and how much its second-best path loses.  A segmentation among the n best of a text differs from the best one in at most n - 1 units, and
only in those of least loss; for these a backward A* search, with the forward scores as exact heuristics, pops paths in order of
score.  The n best of a text are combined from its units' losses.

Scores are log-probabilities.  A vocabulary file of merges holds ranks instead; these become log-probabilities by the rank-frequency law
1 / (rank + 2.7), so nothing is fitted to a corpus.  The vocabulary is read on the driver from a model file given by path.
"""

from __future__ import annotations

import hashlib
import heapq
import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import anchors, repeats
from .common import packed, trimmed

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
N_BEST = 4
#: Units and ids that a worker remembers, the longest unit solved by arrays, and characters in one such pass.
MEMORY, MEMORY_IDS, ARRAY_UNIT, PASS = 150_000, 2_000_000, 64, 50_000
#: Offset of the rank-frequency law.
OFFSET = 2.7
#: Bytes of text whose results are held at a time.
SLICE = 1 << 20
_BAR = "▁"
#: Stands for a literal bar of the text, which must not turn into a blank; no valid text holds it.
_LITERAL = "\udfff"


@dataclass
class Vocabulary:
    pieces: list[str]
    scores: list[float]
    normal: dict[str, int]
    bytes_: list[int]
    unknown: float
    longest: int
    units: re.Pattern
    memory: Memory | None = field(default=None, repr=False, compare=False)
    table: tuple | None = field(default=None, repr=False, compare=False)
    raw: list[bytes] | None = field(default=None, repr=False, compare=False)
    sizes: np.ndarray | None = field(default=None, repr=False, compare=False)

    def __getstate__(self):
        return self.__dict__ | {"memory": None, "table": None, "raw": None, "sizes": None}


def vocabulary(pieces: list[str], scores: list[float], kinds: list[str]) -> Vocabulary:
    """``kinds``: normal, byte or control, one for each piece.  ``scores``: log-probabilities."""
    normal = {p: i for i, (p, k) in enumerate(zip(pieces, kinds, strict=True)) if k == "normal"}
    at = {p: i for i, (p, k) in enumerate(zip(pieces, kinds, strict=True)) if k == "byte"}
    bytes_ = [at.get(f"<0x{b:02X}>", -1) for b in range(256)]
    if -1 in bytes_:
        raise ValueError("a byte has no piece")
    inside = {c for p in normal if len(p) > 1 for c in p}
    lone = "".join(re.escape(c) for c in "\n\t\r\x0b\x0c" if c not in inside)
    crosses = any(_BAR in p.lstrip(_BAR) for p in normal)
    if crosses:
        unit = r"[\s\S]+"
    elif lone:
        unit = f"[{lone}]|{_BAR}*[^{_BAR}{lone}]+|{_BAR}+"
    else:
        unit = f"{_BAR}*[^{_BAR}]+|{_BAR}+"
    return Vocabulary(pieces, scores, normal, bytes_, min(scores) - 10, max(map(len, normal)), re.compile(unit))


def log_probabilities(scores: list[float], kinds: list[str]) -> list[float]:
    """Scores of a vocabulary of merges (minus the rank; hugely negative: not merged) to log-probabilities of its pieces."""
    size = len(scores)
    weight = [1 / (min(-s, size) + OFFSET) if k == "normal" else 0.0 for s, k in zip(scores, kinds, strict=True)]
    total = math.log(sum(weight))
    return [math.log(w) - total if w else 0.0 for w in weight]


def load_vocabulary(path: str = MODEL) -> Vocabulary:
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    ids = range(sp.get_piece_size())
    kinds = ["byte" if sp.is_byte(i) else "control" if sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) else "normal" for i in ids]
    scores = [sp.get_score(i) for i in ids]
    # ranks are whole numbers from 0 down; log-probabilities are not
    ranks = all(x <= 0 and x == int(x) for x in scores)
    return vocabulary([sp.id_to_piece(i) for i in ids], log_probabilities(scores, kinds) if ranks else scores, kinds)


def _fallback(v: Vocabulary, c: str) -> tuple[int, ...]:
    return tuple(v.bytes_[b] for b in (_BAR if c == _LITERAL else c).encode())


def n_best_paths(v: Vocabulary, unit: str, n: int) -> list[tuple[float, tuple[int, ...]]]:
    """Up to ``n`` segmentations of a unit, best first: (score, ids).  A character without a piece falls back to its bytes."""
    size, normal, scores, longest = len(unit), v.normal, v.scores, v.longest

    def into(j: int) -> list[tuple[int, float, int | None]]:
        """Edges that end at j, from the farthest start on."""
        found = [(i, scores[k], k) for i in range(max(0, j - longest), j) if (k := normal.get(unit[i:j])) is not None]
        if not found or found[-1][0] != j - 1:
            found.append((j - 1, v.unknown, None))
        return found

    # edges of a long unit are looked up again rather than held
    held: list = [into(j) for j in range(size + 1)] if size <= ARRAY_UNIT else []
    best = [0.0] * (size + 1)
    for j in range(1, size + 1):
        best[j] = max([best[i] + s for i, s, _ in (held[j] if held else into(j))])
    # (negative score of the best whole path through here, place, tie, score behind, ids behind as a linked list);
    # among equal scores the entry nearest the start goes first, so ties never widen the search
    heap, tie, out, seen = [(-best[size], size, 0, 0.0, None)], 0, [], [0] * (size + 1)
    while heap and len(out) < n:
        f, j, _, g, tail = heapq.heappop(heap)
        if j == 0:
            ids: list[int] = []
            while tail is not None:
                head, tail = tail
                ids.extend(_fallback(v, head) if isinstance(head, str) else (head,))
            out.append((-f, tuple(ids)))
            continue
        seen[j] += 1
        if seen[j] > n:  # n better ways from here to the end are known
            continue
        for i, s, k in held[j] if held else into(j):
            tie += 1
            heapq.heappush(heap, (-(best[i] + g + s), i, tie, g + s, (unit[j - 1] if k is None else k, tail)))
    return out


def _hashes(codes: np.ndarray) -> anchors.Rolling:
    return anchors.Rolling(anchors.mix(codes.astype(np.uint64) + np.uint64(1)))


#: Bits of a slot number; small enough for the tables to stay in a core's cache.
_SLOTS = 17


def _lookup(v: Vocabulary) -> tuple:
    """(tables, hash of every piece, scores): pieces by the hash of their characters."""
    keys = np.zeros(len(v.pieces), np.uint64)
    by_size: dict[int, list[int]] = {}
    for p, i in v.normal.items():
        by_size.setdefault(len(p), []).append(i)
    for size, ids in by_size.items():
        codes = np.frombuffer("".join(v.pieces[i] for i in ids).encode("utf-32-le"), np.uint32)
        begin = np.arange(len(ids)) * size
        keys[ids] = _hashes(codes).stretch(begin, begin + size)
    left, tables = np.array(sorted(v.normal.values())), []
    while len(left):
        table = np.zeros(1 << _SLOTS, np.int32)
        slot = _slot(keys[left], len(tables))
        table[slot] = left
        tables.append(table)
        left = left[table[slot] != left]
        if len(tables) > 12:
            raise ValueError("two pieces share their hashes")
    return tables, keys, np.array(v.scores)


def _slot(keys: np.ndarray, table: int) -> np.ndarray:
    """Slots of keys in one of the tables: each takes other bits."""
    return ((keys >> np.uint64(47 - 4 * table)) & np.uint64((1 << _SLOTS) - 1)).astype(np.int64)


def _find(v: Vocabulary, key: np.ndarray) -> np.ndarray:
    """Pieces by hash, 0 where there is none.  A piece is in a later table only if another one holds its slot in the earlier."""
    tables, keys, _ = v.table
    hit = tables[0][_slot(key, 0)]
    open_ = np.flatnonzero((keys[hit] != key) & (hit > 0))
    for t in range(1, len(tables)):
        other = tables[t][_slot(key[open_], t)]
        hit[open_] = other
        open_ = open_[(keys[other] != key[open_]) & (other > 0)]
    hit[open_] = 0
    return hit


def _solve(v: Vocabulary, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Forward pass over units of one length, ``codes`` (units, characters).

    (whether every character has a piece; and for the units where it is so: best score, loss of the second best, ids, number of ids).
    """
    scores = v.table[2]
    m, size = codes.shape
    reach = min(v.longest, size)
    roll = _hashes(codes.ravel())
    edge = np.zeros((size + 1, reach, m), np.int32)
    row = np.arange(m) * size
    for step in range(1, reach + 1):
        a = (np.arange(size - step + 1)[:, None] + row).ravel()
        edge[step:, step - 1] = _find(v, roll.stretch(a, a + step)).reshape(-1, m)
    ok = (edge[1:, 0] > 0).all(0)
    edge, m = edge[:, :, ok], int(ok.sum())
    weight = np.where(edge > 0, scores[edge], -np.inf)
    best, next_ = np.zeros((size + 1, m)), np.full((size + 1, m), -np.inf)
    arg = np.zeros((size + 1, m), np.int64)
    column = np.arange(m)
    for j in range(1, size + 1):
        k = min(j, reach)
        w = weight[j, :k]
        way = best[j - k : j][::-1] + w
        pick = way.argmax(0)
        arg[j] = pick
        best[j] = way[pick, column]
        way[pick, column] = -np.inf
        next_[j] = np.maximum(way.max(0), (next_[j - k : j][::-1] + w).max(0))
    ids = np.zeros((size, m), np.int32)
    at, n = np.full(m, size), np.zeros(m, np.int64)
    while (live := np.flatnonzero(at > 0)).size:
        pick = arg[at[live], live]
        ids[size - 1 - n[live], live] = edge[at[live], pick, live]
        n[live] += 1
        at[live] -= pick + 1
    order = ids.T.ravel()
    return ok, best[size], best[size] - next_[size], order[order > 0], n


class Memory:
    """Solved units of a worker: row of a unit, and by row its score, loss, ids, and whether they decode to it."""

    def __init__(self):
        self.rows: dict[str, int] = {}
        self.others: dict[str, list] = {}
        self.n_ids = 0
        self.score, self.loss, self.fine, self.end, self.ids = np.empty(0), np.empty(0), np.empty(0, bool), np.zeros(1, np.int64), np.empty(0, np.int32)

    def _add(self, v: Vocabulary, units: list[str], score, loss, ids, n) -> None:
        if not units:
            return
        at, upto = len(self.rows), len(self.rows) + len(units)
        flat, end = ids.tolist(), np.cumsum(n)
        raw = v.raw
        if b"".join([raw[i] for i in flat]) == _bytes("".join(units)) :
            # the pieces spell the whole list; they spell every unit if they also end where it ends
            spelt = np.concatenate(([0], np.cumsum(v.sizes[ids])))[end] if len(flat) else end
            fine = spelt == _ends(units)
        else:
            begin = np.concatenate(([0], end[:-1])).tolist()
            fine = [b"".join([raw[i] for i in flat[x:y]]) == _bytes(u) for u, x, y in zip(units, begin, end.tolist(), strict=True)]
        self.score, self.loss, self.fine = _room(self.score, upto), _room(self.loss, upto), _room(self.fine, upto)
        self.end, self.ids = _room(self.end, upto + 1), _room(self.ids, self.n_ids + len(ids))
        self.score[at:upto], self.loss[at:upto], self.fine[at:upto] = score, loss, fine
        self.end[at + 1 : upto + 1] = self.n_ids + end
        self.ids[self.n_ids : self.n_ids + len(ids)] = ids
        self.rows.update(zip(units, range(at, upto), strict=True))
        self.n_ids += len(ids)

    def look(self, v: Vocabulary, units: list[str], n: int) -> tuple:
        """(rows of the units, score, loss, decodes, where ids begin, ids): arrays but the first by row; a row's ids end where the next one's begin."""
        if len(self.rows) > MEMORY or self.n_ids > MEMORY_IDS:
            self.__init__()
        get = self.rows.get
        rows = np.array([get(u, -1) for u in units])
        unknown = np.flatnonzero(rows < 0).tolist()
        if unknown:
            new = {units[i] for i in unknown}
            by_size: dict[int, list[str]] = {}
            for u in new:
                by_size.setdefault(len(u) if len(u) <= ARRAY_UNIT else 0, []).append(u)
            odd = by_size.pop(0, [])
            for size, group in by_size.items():
                for at in range(0, len(group), step := max(1, PASS // size)):
                    part = group[at : at + step]
                    codes = np.frombuffer("".join(part).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(-1, size)
                    ok, score, loss, ids, count = _solve(v, codes)
                    odd += [u for u, good in zip(part, ok, strict=True) if not good]
                    self._add(v, [u for u, good in zip(part, ok, strict=True) if good], score, loss, ids, count)
            if odd:
                found = [n_best_paths(v, u, max(n, 2)) for u in odd]
                flat = [i for paths in found for i in paths[0][1]]
                self._add(v, odd, [x[0][0] for x in found], [x[0][0] - x[1][0] if len(x) > 1 else math.inf for x in found], np.array(flat, np.int32), [len(x[0][1]) for x in found])
            rows[unknown] = [self.rows[units[i]] for i in unknown]
        return rows, self.score, self.loss, self.fine, self.end, self.ids

    def ways(self, v: Vocabulary, unit: str, n: int, best: tuple[int, ...]) -> list[tuple[float, np.ndarray, bool]]:
        """[(loss, ids, decodes)] of up to n - 1 paths other than the best one, by loss."""
        known = self.others.get(unit)
        if known is None:
            paths = n_best_paths(v, unit, n)
            top = paths[0][0]
            rest = [x for x in paths if x[1] != best][: n - 1]
            want = _bytes(unit)
            known = [(max(top - s, 0.0), np.array(ids, np.int32), b"".join([v.raw[i] for i in ids]) == want) for s, ids in rest]
            if len(unit) <= ARRAY_UNIT:
                self.others[unit] = known
        return known


def _room(x: np.ndarray, size: int) -> np.ndarray:
    """``x``, or a copy at least twice as long where it is shorter than ``size``."""
    return x if len(x) >= size else np.concatenate((x, np.zeros(max(size - len(x), len(x), 1024), x.dtype)))


def _ends(units: list[str]) -> np.ndarray:
    """Where the units end in the bytes that they stand for."""
    codes = np.frombuffer("".join(units).encode("utf-32-le", "surrogatepass"), np.uint32)
    size = 1 + (codes >= 0x80).astype(np.int64) + (codes >= 0x800) + (codes >= 0x10000)
    size[codes == ord(_BAR)] = 1
    return np.cumsum(size)[np.cumsum([len(u) for u in units], dtype=np.int64) - 1]


def _bytes(unit: str) -> bytes:
    return unit.replace(_BAR, " ").replace(_LITERAL, _BAR).encode()


@dataclass
class Encoded:
    """The best segmentation of a text, the others of its n best as changes to it, and whether all decode to the text.

    A change (at, n, ids) puts ids in the place of the n ids from ``at`` on; the changes of one segmentation ascend.
    """

    score: float
    ids: np.ndarray
    others: list[tuple[float, list[tuple[int, int, np.ndarray]]]] = field(default_factory=list)
    decodes: bool = True

    def paths(self) -> list[tuple[float, np.ndarray]]:
        return [(self.score, self.ids), *((s, changed(self.ids, c)) for s, c in self.others)]


def changed(ids: np.ndarray, changes: list[tuple[int, int, np.ndarray]]) -> np.ndarray:
    """``ids`` with changes made; null or no changes: as they are."""
    parts, last = [], 0
    for at, n, other in changes or ():
        parts += [ids[last:at], other]
        last = at + n
    return np.concatenate([*parts, ids[last:]]).astype(np.int32)


def encode_many(v: Vocabulary, texts: list[str], n: int = N_BEST) -> list[Encoded]:
    """The ``n`` best segmentations of every text.  The empty text has one, empty."""
    if v.raw is None:
        v.raw, v.table, v.memory = _raw(v), _lookup(v), Memory()
        v.sizes = np.array([len(x) for x in v.raw])
    bars = [_BAR + (t.replace(_BAR, _LITERAL) if _BAR in t else t).replace(" ", _BAR) if t else "" for t in texts]
    split = [v.units.findall(b) for b in bars]
    units = [u for part in split for u in part]
    if not units:
        return [Encoded(0.0, np.empty(0, np.int32)) for _ in texts]
    rows, score, loss, fine, begin, ids = v.memory.look(v, units, n)
    count = begin[rows + 1] - begin[rows]
    to = np.cumsum(count)
    flat = ids[np.arange(to[-1]) + np.repeat(begin[rows] - (to - count), count)]
    out, at = [], 0
    for bar, part in zip(bars, split, strict=True):
        if not part:
            out.append(Encoded(0.0, np.empty(0, np.int32), decodes=not bar))
            continue
        mine = rows[at : at + len(part)]
        stop = to[at : at + len(part)]
        start = stop - count[at : at + len(part)]
        whole = flat[start[0] : stop[-1]]
        total = math.fsum(score[mine].tolist())
        good = bool(fine[mine].all()) and "".join(part) == bar
        done = Encoded(total, whole)
        loose = loss[mine]
        combos: list[tuple[float, tuple]] = [(0.0, ())]
        least = np.sort(np.argsort(loose, kind="stable")[: n - 1]) if n > 1 else ()
        for i in least:
            if loose[i] == math.inf:
                continue
            own = tuple(ids[begin[mine[i]] : begin[mine[i] + 1]].tolist())
            ways = v.memory.ways(v, part[i], n, own)
            options = [(0.0, None), *((x[0], k) for k, x in enumerate(ways))]
            combos = heapq.nsmallest(n, ((a + b, c if k is None else (*c, (int(i), *ways[k][1:]))) for a, c in combos for b, k in options), key=lambda x: x[0])
        for less, change in combos[1:]:
            done.others.append((total - less, [(int(start[i] - start[0]), int(stop[i] - start[i]), other) for i, other, _ in change]))
            good &= all(ok for _, _, ok in change)
        done.decodes = good
        out.append(done)
        at += len(part)
    return out


def encode(v: Vocabulary, text: str, n: int = N_BEST) -> list[tuple[float, np.ndarray]]:
    """The ``n`` best segmentations of a text, best first: (score, int32 ids).  One empty one for the empty text."""
    return encode_many(v, [text], n)[0].paths()


def decode(v: Vocabulary, ids) -> str:
    """Text of piece ids; inverse of every segmentation that ``encode`` gives."""
    if v.raw is None:
        v.raw = _raw(v)
    raw = b"".join([v.raw[i] for i in ids])
    return raw[1:].decode("utf-8", "replace") if raw[:1] == b" " else raw.decode("utf-8", "replace")


def _raw(v: Vocabulary) -> list[bytes]:
    out = [p.replace(_BAR, " ").encode() for p in v.pieces]
    for b, i in enumerate(v.bytes_):
        out[i] = bytes([b])
    return out


CHANGES = "array<array<struct<at:int,n:int,ids:array<int>>>>"
ENCODED = f"n_pieces long, pieces array<int>, score double, n_best_scores array<double>, n_best array<array<int>>, n_best_changes {CHANGES}, ids_sha256 string, n_best_sha256 string, round_trip boolean"


def _lists(parts: list[np.ndarray], kind) -> pa.ListArray:
    offsets = np.concatenate(([0], np.cumsum([len(x) for x in parts]))).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(parts) if parts else np.empty(0), kind))


def encode_column(docs: DataFrame, text_col: str = "text", path: str = MODEL, n: int = N_BEST, keep: tuple[str, ...] = ("pieces", "n_best", "n_best_changes"), keep_text: bool = True) -> DataFrame:
    """Columns of ``docs`` (without the text unless ``keep_text``) plus those of ENCODED; lists of ids that ``keep`` does not name are null.

    n_best holds all segmentations in full, n_best_changes (as many entries) each as changes to ``pieces`` (see ``Encoded``), which is as
    much in a fraction of the bytes.  ids_sha256 is over the best ids as little-endian int32; n_best_sha256 over all segmentations, each preceded
    by its length; round_trip tells whether every segmentation decodes to the text.  Null text counts as empty and stays null; very
    long texts, ties, repeated rows and empty tables need no care.  Own names replace columns of the same name; any other name is safe.
    """
    import pyspark.sql.types as T

    own = T._parse_datatype_string(ENCODED)
    names = [c for c in docs.columns if c not in own.names and c != text_col]
    held = docs.select(packed(names), F.col(f"`{text_col}`").alias("text"))
    through = held.schema.names if keep_text else ["row"]
    schema = T.StructType([held.schema[c] for c in through] + own.fields)
    v = load_vocabulary(path)
    change = pa.list_(pa.list_(pa.struct([("at", pa.int32()), ("n", pa.int32()), ("ids", pa.list_(pa.int32()))])))

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, _, _ in repeats.small_batches(batches, repeats.text_of("text"), SLICE):
            done = encode_many(v, [t or "" for t in batch.column("text").to_pylist()], n)
            best = [x.ids for x in done]
            every = [[ids for _, ids in x.paths()] for x in done]
            outer = pa.array(np.concatenate(([0], np.cumsum([len(x) for x in every]))).astype(np.int32))
            edits = [[[], *([{"at": at, "n": m, "ids": ids} for at, m, ids in c] for _, c in x.others)] for x in done]
            lists = {"pieces": lambda: _lists(best, pa.int32()), "n_best": lambda: pa.ListArray.from_arrays(outer, _lists([x for paths in every for x in paths], pa.int32())), "n_best_changes": lambda: pa.array(edits, change)}
            kinds = {"pieces": pa.list_(pa.int32()), "n_best": pa.list_(pa.list_(pa.int32())), "n_best_changes": change}
            cols = {k: lists[k]() if k in keep else pa.nulls(len(done)).cast(kinds[k]) for k in lists} | {
                "n_pieces": pa.array([len(x) for x in best], pa.int64()),
                "score": pa.array([x.score for x in done], pa.float64()),
                "n_best_scores": pa.array([[x.score, *(s for s, _ in x.others)] for x in done], pa.list_(pa.float64())),
                "ids_sha256": pa.array([hashlib.sha256(x.tobytes()).hexdigest() for x in best], pa.string()),
                "n_best_sha256": pa.array([hashlib.sha256(b"".join(np.int32(len(x)).tobytes() + x.tobytes() for x in paths)).hexdigest() for paths in every], pa.string()),
                "round_trip": pa.array([x.decodes for x in done], pa.bool_()),
            }
            yield pa.record_batch([batch.column(c) if c in through else cols[c] for c in schema.names], names=schema.names)

    order = [c for c in docs.columns if c in names or (keep_text and c == text_col)]
    return held.mapInArrow(trimmed(scan), schema).select(*(F.col("text").alias(c) if c == text_col else F.col("row")[c].alias(c) for c in order), *own.names)
