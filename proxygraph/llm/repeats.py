"""Shared plan of the two exact repeat removers: anchored runs, their types, and the way back to documents.

1. ``run_table``: one row per run (anchors.py) of every document, written once.
2. ``live_runs``: anchors are counted alone, as eight bytes a run combined before the shuffle; a run whose anchor occurs once
   in the corpus cannot hold a repeat and goes.
3. ``run_types``: distinct (anchor, content) of the live runs with their number of occurrences and one of them; a passage
   shared by a third of the corpus is one row per task.
4. ``fetch``: the occurrence of every wanted type is cut out of its document.
5. the method itself (suffix arrays, or the de Bruijn graph) flags ranges of types.
6. ``covered``: ranges go back to all occurrences and are gathered per document.

Python holds ``SLICE`` bytes of text and the arrays over them at a time; a longer text is tiled, so that only its own bytes
(and eight bytes a word) grow with it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import anchors
from .common import Written, packed, row_keys, trimmed, with_row_keys

RUN_SCHEMA = "k1 long, k2 long, start int, n_win int, anchor long, content long"
#: Bytes of text (or units) handled by one round of array operations.
SLICE = 1 << 20


def small_batches(batches, text: Callable[[pa.RecordBatch], tuple], limit: int = SLICE) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """(slice, bytes, offsets) of record batches with at most ``limit`` bytes of text (a longer text is a slice by itself)."""
    for batch in batches:
        if batch.num_rows == 0:
            continue
        data, offsets = text(batch)
        begin = 0
        while begin < batch.num_rows:
            end = int(np.searchsorted(offsets, offsets[begin] + limit, "right")) - 1
            end = min(max(end, begin + 1), batch.num_rows)
            part = offsets[begin : end + 1]
            yield batch.slice(begin, end - begin), data[part[0] : part[-1]], part - part[0]
            begin = end


def text_of(name: str) -> Callable[[pa.RecordBatch], tuple]:
    return lambda batch: anchors.arrow_text(batch.column(name))


def units_of(data: np.ndarray, offsets: np.ndarray, mode: str) -> tuple[np.ndarray, np.ndarray]:
    """(what a unit is hashed from, unit offsets): bytes as they are, or one hash per word."""
    return (data, offsets) if mode == "bytes" else anchors.word_hashes(data, offsets, SLICE)


def tiles(units: np.ndarray, offsets: np.ndarray, width: int, limit: int = SLICE) -> Iterator[tuple[np.ndarray, np.ndarray, int]]:
    """(units, offsets, shift): the whole slice, or overlapping pieces of the one long text it holds."""
    if len(units) <= limit + width:
        yield units, offsets, 0
        return
    for at in range(0, len(units) - width + 1, limit):
        piece = units[at : at + limit + width - 1]
        yield piece, np.array([0, len(piece)]), at


def run_table(docs: DataFrame, mode: str, width: int, gram: int) -> DataFrame:
    """docs: (k1, k2, text)."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, offsets in small_batches(batches, text_of("text")):
            whole, bounds = units_of(data, offsets, mode)
            for piece, part, shift in tiles(whole, bounds, width):
                units = anchors.byte_units(piece) if mode == "bytes" else piece
                r = anchors.runs(units, part, width, gram)
                doc = pa.array(r["doc"])
                yield pa.record_batch([
                    batch.column("k1").take(doc), batch.column("k2").take(doc),
                    pa.array((r["start"] + shift).astype(np.int32)), pa.array(r["n_win"].astype(np.int32)),
                    pa.array(r["anchor"].view(np.int64)), pa.array(r["content"].view(np.int64)),
                ], names=["k1", "k2", "start", "n_win", "anchor", "content"])

    return docs.mapInArrow(trimmed(scan), RUN_SCHEMA)


def live_runs(runs: DataFrame) -> Written:
    """Runs whose anchor occurs more than once."""
    # written, so that both sides of the join are plain shuffles, whose hot anchors the adaptive planner can split
    busy = Written(runs.groupBy("anchor").agg(F.count("*").alias("c")).where("c > 1").select("anchor"))
    live = Written(runs.join(busy.df, "anchor", "left_semi"))
    busy.drop()
    return live


def run_types(live: DataFrame) -> tuple[DataFrame, Written]:
    """(anchor, content, n, k1, k2, start, n_win, types, least): types with one occurrence each, how many share the anchor, and the rarest one's count.

    The second value is the written table behind it, to drop when it is used up.
    """
    one = Written(live.groupBy("anchor", "content").agg(F.count("*").alias("n"), *(F.first(c).alias(c) for c in ("k1", "k2", "start", "n_win"))))
    of_anchor = one.df.groupBy("anchor").agg(F.count("*").alias("types"), F.min("n").alias("least"))
    return one.df.join(of_anchor, "anchor"), one


def fetch(docs: DataFrame, types: DataFrame, cut: Callable, schema: str) -> DataFrame:
    """Bring each document's wanted types to its text and apply ``cut(batches) -> record batches``.

    The list per document is bounded by the document's own length.
    """
    wanted = types.groupBy("k1", "k2").agg(F.collect_list(F.struct("start", "n_win", "anchor", "content", "n", "types")).alias("wanted"))
    return docs.join(wanted, ["k1", "k2"]).mapInArrow(trimmed(cut), schema)


def wanted_pieces(batches, mode: str, width: int, limit: int = SLICE) -> Iterator[tuple[pa.StructArray, np.ndarray, np.ndarray]]:
    """(wanted types, their units one after the other, offsets), some at a time; repeated rows of the input count once."""
    last = None
    for batch, data, offsets in small_batches(batches, text_of("text")):
        keep, last = first_copies(batch, last)
        units, bounds = units_of(data, offsets, mode)
        col = batch.column("wanted")
        lens = np.where(keep, np.diff(np.asarray(col.offsets)), 0)
        flat = col.filter(pa.array(keep)).flatten()
        doc = np.repeat(np.arange(batch.num_rows), lens)
        want = pa.StructArray.from_arrays([*flat.flatten(), batch.column("k1").take(pa.array(doc))], [*(f.name for f in flat.type), "k1"])
        begin = bounds[doc] + np.asarray(want.field("start"))
        size = np.asarray(want.field("n_win")).astype(np.int64) + width - 1
        total = np.concatenate(([0], np.cumsum(size)))
        at = 0
        while at < len(size):
            end = max(int(np.searchsorted(total, total[at] + limit, "right")) - 1, at + 1)
            pos = total[at : end + 1] - total[at]
            index = np.arange(pos[-1]) + np.repeat(begin[at:end] - pos[:-1], size[at:end])
            yield want.slice(at, end - at), units[index], pos
            at = end


def covered(live: DataFrame, flagged: DataFrame) -> DataFrame:
    """(k1, k2, spans): covered unit ranges of every document.  ``flagged``: (anchor, content, lo, hi), relative to a run's start.

    Ranges of one type come as one list, so a run meets one row; a hot type's runs are split by the adaptive skew join.
    """
    ranges = flagged.groupBy("anchor", "content").agg(F.collect_set(F.struct("lo", "hi")).alias("ranges"))
    hit = live.join(ranges, ["anchor", "content"]).select("k1", "k2", F.expr("transform(ranges, r -> struct(start + r.lo as lo, start + r.hi as hi))").alias("s"))
    return hit.groupBy("k1", "k2").agg(F.flatten(F.collect_set("s")).alias("spans"))


def first_copies(batch: pa.RecordBatch, last: tuple | None) -> tuple[np.ndarray, tuple]:
    """False where a row's key equals that of the row before (repeated rows of the input); also the last key."""
    k1, k2 = np.asarray(batch.column("k1")), np.asarray(batch.column("k2"))
    new = np.concatenate(([last != (k1[0], k2[0])], (k1[1:] != k1[:-1]) | (k2[1:] != k2[:-1])))
    return new, (k1[-1], k2[-1])


def merge_spans(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Union of half-open ranges as disjoint, maximal, ascending ranges."""
    if not len(lo):
        return lo, hi
    order = np.argsort(lo, kind="stable")
    lo, hi = lo[order], np.maximum.accumulate(hi[order])
    new = np.concatenate(([True], lo[1:] > hi[:-1]))
    at = np.flatnonzero(new)
    return lo[at], hi[np.append(at[1:], len(lo)) - 1]


def span_arrays(column) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(offsets, lo, hi) of an Arrow list<struct<lo,hi>> column; null lists are empty."""
    import pyarrow.compute as pc

    col = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    lens = np.asarray(pc.fill_null(pc.list_value_length(col), 0)).astype(np.int64)
    flat = col.flatten()
    return np.concatenate(([0], np.cumsum(lens))), np.asarray(flat.field("lo")).astype(np.int64), np.asarray(flat.field("hi")).astype(np.int64)


def attach(docs: DataFrame, spans: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(row, spans): the rows of docs as structs, so that no name of theirs can clash, and their spans (null: none)."""
    rows = docs.select(*row_keys(id_col, text_col), packed(docs.columns))
    return rows.join(spans, ["k1", "k2"], "left").select("row", "spans")


def row_text(text_col: str) -> Callable[[pa.RecordBatch], tuple]:
    return lambda batch: anchors.arrow_text(batch.column("row").field(text_col))


def keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return with_row_keys(docs, id_col, text_col)
