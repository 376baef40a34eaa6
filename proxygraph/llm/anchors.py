"""Content-anchored runs of fixed-length windows (winnowing; minimiser runs).

A document is a sequence of units (bytes, or hashes of words).  A *window* is ``width`` consecutive
units.  Every window picks one anchor inside itself: the leftmost ``gram``-unit substring of least
mixed hash.  The choice depends on the window's content alone, so equal windows pick equal anchors at
equal offsets.  A *run* is a maximal stretch of consecutive windows that share one anchor occurrence;
runs partition the windows of a document.  Repeats can only sit in runs whose anchor occurs twice, which
lets exact repeat finding shuffle a few hashes per hundred units instead of one per unit.

Everything is vectorised over a whole Arrow batch; there is no Python loop over units.
"""

from __future__ import annotations

import numpy as np

_M1 = np.uint64(0xFF51AFD7ED558CCD)
_M2 = np.uint64(0xC4CEB9FE1A85EC53)
_S = np.uint64(33)
#: Odd multiplier of the polynomial hashes, and of a second, independent one.
_P = 0x9E3779B97F4A7C15
SECOND = 0xD1342543DE82EF95
_TABLE = np.random.default_rng(20240607).integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)


def mix(x: np.ndarray) -> np.ndarray:
    """Finalising bit mixer on uint64 (in place on a copy)."""
    x = x ^ (x >> _S)
    x *= _M1
    x ^= x >> _S
    x *= _M2
    x ^= x >> _S
    return x


def _powers(n: int, base: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, by doubling."""
    out = np.empty(max(n, 1), np.uint64)
    out[0] = 1
    done = 1
    while done < n:
        take = min(done, n - done)
        np.multiply(out[:take], np.uint64(pow(base, done, 1 << 64)), out=out[done : done + take])
        done += take
    return out[:n]


_KNOWN: dict[int, np.ndarray] = {}


def powers(n: int, base: int) -> np.ndarray:
    """The first n powers of base; a worker keeps the longest list it has needed."""
    if len(_KNOWN.get(base, ())) < n:
        _KNOWN[base] = _powers(n, base)
    return _KNOWN[base][:n]


class Rolling:
    """Hash of any stretch [a, b) of a unit sequence in O(1), vectorised."""

    def __init__(self, units: np.ndarray, base: int = _P):
        n = len(units)
        self.inv = powers(n + 1, pow(base, -1, 1 << 64))
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(units * powers(n, base), out=self.sums[1:])

    def raw(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return (self.sums[b] - self.sums[a]) * self.inv[a]

    def grams(self, q: int) -> np.ndarray:
        return mix((self.sums[q:] - self.sums[: len(self.sums) - q]) * self.inv[: len(self.sums) - q])

    def stretch(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return mix(self.raw(a, b) + (b - a).astype(np.uint64) * _M1)


def byte_units(data: np.ndarray) -> np.ndarray:
    """uint64 units of a uint8 array; a random table keeps the polynomial hash free of structure."""
    return _TABLE[data]


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every w consecutive entries, by doubling."""
    have, out = 1, x
    while have < w:
        step = min(have, w - have)
        out = np.minimum(out[: len(out) - step], out[step:])
        have += step
    return out


def runs(units: np.ndarray, offsets: np.ndarray, width: int, gram: int) -> dict[str, np.ndarray]:
    """Runs of a batch.  ``offsets``: len(docs)+1 unit offsets.

    Returns arrays of equal length: doc (index in the batch), start (unit offset inside the document),
    n_win, anchor (uint64), rel (start minus the anchor's position, <= 0), content (uint64 hash of
    the run's width + n_win - 1 units).  Documents shorter than ``width`` give none.
    """
    empty = {k: np.empty(0, t) for k, t in (("doc", np.int64), ("start", np.int64), ("n_win", np.int64), ("anchor", np.uint64), ("rel", np.int64), ("content", np.uint64))}
    n = len(units)
    if n < width:
        return empty
    roll = Rolling(units)
    grams = roll.grams(gram)
    keys = (grams & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(grams), dtype=np.uint64)
    at = (sliding_min(keys, width - gram + 1) & np.uint64(0xFFFFFFFF)).astype(np.int64)
    starts, ends = offsets[:-1], offsets[1:]
    first = np.concatenate(([True], at[1:] != at[:-1]))
    lo = starts[(ends - starts) >= width]
    hi = ends[(ends - starts) >= width] - width + 1
    if not len(lo):
        return empty
    first[lo] = True
    cuts = np.flatnonzero(first)
    doc = np.searchsorted(offsets, cuts, "right") - 1  # empty documents share an offset; "right" takes the last
    last = ends[doc] - width
    ok = cuts <= last
    nxt = np.append(cuts[1:], len(at))
    cuts, doc, last, nxt = cuts[ok], doc[ok], last[ok], nxt[ok]
    n_win = np.minimum(nxt, last + 1) - cuts
    return {
        "doc": doc, "start": cuts - starts[doc], "n_win": n_win, "anchor": grams[at[cuts]], "rel": cuts - at[cuts],
        "content": roll.stretch(cuts, cuts + n_win - 1 + width),
    }


_BLANK = np.zeros(256, bool)
_BLANK[[0x20, 9, 10, 11, 12, 13]] = True


def word_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Byte starts and ends of the blank-separated words of a batch, and the word offsets of its documents."""
    if not len(data):
        z = np.empty(0, np.int64)
        return z, z, np.zeros(len(offsets), np.int64)
    blank = _BLANK[data]
    begin = ~blank
    begin[1:] &= blank[:-1]
    inner = offsets[:-1]
    inner = inner[inner < len(data)]
    begin[inner] |= ~blank[inner]
    stop = ~blank
    stop[:-1] &= blank[1:]
    fin = offsets[1:] - 1
    fin = fin[fin >= 0]
    stop[fin] |= ~blank[fin]
    s = np.flatnonzero(begin)
    return s, np.flatnonzero(stop) + 1, np.searchsorted(s, offsets, "left")


def word_units(data: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """One uint64 hash per word."""
    return Rolling(byte_units(data)).stretch(s, e) if len(s) else np.empty(0, np.uint64)


def word_hashes(data: np.ndarray, offsets: np.ndarray, limit: int) -> tuple[np.ndarray, np.ndarray]:
    """(one hash per word, word offsets); a text longer than ``limit`` is hashed in pieces that end at blanks."""
    if len(data) <= limit or len(offsets) != 2:
        s, e, word_offsets = word_bounds(data, offsets)
        return word_units(data, s, e), word_offsets
    out, at = [], 0
    while at < len(data):
        end = at + limit
        while end < len(data) and not _BLANK[data[end]]:  # to the next blank, block by block
            block = _BLANK[data[end : end + limit]]
            end += int(block.argmax()) if block.any() else len(block)
        piece = data[at : min(end, len(data))]
        s, e, _ = word_bounds(piece, np.array([0, len(piece)]))
        out.append(word_units(piece, s, e) if len(piece) <= 2 * limit else np.array([_long_word(piece[x:y], limit) for x, y in zip(s, e, strict=True)], np.uint64))
        at = end
    units = np.concatenate(out)
    return units, np.array([0, len(units)])


def _long_word(word: np.ndarray, limit: int) -> int:
    """What ``word_units`` gives for one word, piece by piece."""
    total = 0
    for at in range(0, len(word), limit):
        piece = Rolling(byte_units(word[at : at + limit]))
        total += int(piece.sums[-1]) * pow(_P, at, 1 << 64)
    return int(mix(np.array([(total + len(word) * int(_M1)) % (1 << 64)], np.uint64))[0])


def arrow_text(column) -> tuple[np.ndarray, np.ndarray]:
    """(uint8 data, int64 offsets) of an Arrow string or binary array; nulls read as empty."""
    import pyarrow as pa
    import pyarrow.compute as pc

    col = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    binary = pa.types.is_binary(col.type) or pa.types.is_large_binary(col.type)
    col = pc.fill_null(col, b"" if binary else "").cast(pa.large_binary() if binary else pa.large_string())
    _, off, dat = col.buffers()
    offs = np.frombuffer(off, np.int64)[col.offset : col.offset + len(col) + 1] if off is not None else np.zeros(len(col) + 1, np.int64)
    data = np.frombuffer(dat, np.uint8) if dat is not None else np.empty(0, np.uint8)
    return data[offs[0] : offs[-1]] if len(offs) else data[:0], offs - (offs[0] if len(offs) else 0)
