"""Exact removal of repeated byte strings with suffix arrays built by induced sorting.

``remove_repeated_bytes`` removes every byte that a ``width``-byte string covers which starts anywhere else
too, in the same or another document; strings are judged on the input.  Matches never cross documents.

Plan: anchored runs (anchors.py) cut the corpus into stretches of windows; only stretches whose anchor occurs
twice go on, once per distinct content with the number of its copies.  They are dealt by anchor to shards; every shard's
text is suffix-sorted (induced.py) and permuted common prefixes of at least ``width`` flag the windows that occur twice.  Equal
windows have equal anchors, so they always meet in one shard.  Contents of an anchor all of which have copies are
repeats by themselves and need no sorting.

An anchor with more than ``hot`` contents would make a shard too large.  Its contents are anchored again by longer substrings (the
next of ``grams``), which deals their windows to smaller groups; a substring as long as the window is the window itself, so every group is
bounded in the end, and every group is suffix-sorted.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import anchors, induced, repeats
from .common import Written, trimmed

#: Bytes of text in one suffix array, at least one anchor's group.
SHARD_BYTES = 1 << 19
#: Distinct contents of one anchor beyond which they are anchored again.
HOT_TYPES = 2000

FRAGMENT = "anchor long, content long, n long, types long, frag binary"
FLAGGED = "anchor long, content long, lo int, hi int"


def _cut(width: int):
    """Texts with wanted types to fragments."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for want, data, pos in repeats.wanted_pieces(batches, "bytes", width):
            yield pa.record_batch([*(want.field(k) for k in ("anchor", "content", "n", "types")), _binary(data, pos)], names=["anchor", "content", "n", "types", "frag"])

    return run


def _binary(data: np.ndarray, pos: np.ndarray) -> pa.Array:
    return pa.BinaryArray.from_buffers(pa.binary(), len(pos) - 1, [None, pa.py_buffer(pos.astype(np.int32)), pa.py_buffer(data)])


PART = "anchor long, content long, n long, at int, sub_anchor long, sub_content long, frag binary"


def _anchor_again(width: int, gram: int):
    """Fragments to their runs under a longer anchor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, offsets in repeats.small_batches(batches, lambda b: anchors.arrow_text(b.column("frag"))):
            r = anchors.runs(anchors.byte_units(data), offsets, width, gram)
            size = r["n_win"] + width - 1
            pos = np.concatenate(([0], np.cumsum(size)))
            index = np.arange(pos[-1]) + np.repeat(offsets[r["doc"]] + r["start"] - pos[:-1], size)
            doc = pa.array(r["doc"])
            yield pa.record_batch([
                *(batch.column(k).take(doc) for k in ("anchor", "content", "n")), pa.array(r["start"].astype(np.int32)),
                pa.array(r["anchor"].view(np.int64)), pa.array(r["content"].view(np.int64)), _binary(data[index], pos),
            ], names=["anchor", "content", "n", "at", "sub_anchor", "sub_content", "frag"])

    return run


def flagged_ranges(frags: DataFrame, width: int, grams: tuple[int, ...], hot: int = HOT_TYPES) -> DataFrame:
    """(anchor, content, lo, hi): repeated ranges of types.  ``frags``: FRAGMENT, written; ``grams``: lengths of the anchors still to try."""
    cold = frags.where(F.col("types") <= hot) if grams else frags
    shards = cold.select("anchor", "content", "n", "frag").repartition("anchor").sortWithinPartitions("anchor", "content")
    found = shards.mapInArrow(trimmed(_sort_shards(width)), FLAGGED)
    much = frags.where(F.col("types") > hot)
    if not grams or not much.limit(1).count():
        return found
    parts = Written(much.select("anchor", "content", "n", "frag").mapInArrow(trimmed(_anchor_again(width, grams[0])), PART))
    one = Written(parts.df.groupBy("sub_anchor", "sub_content").agg(F.sum("n").alias("n"), F.max("frag").alias("frag")))
    few = one.df.groupBy("sub_anchor").agg(F.count("*").alias("types"), F.min("n").alias("least"))
    subs = Written(one.df.join(few, "sub_anchor").select(F.col("sub_anchor").alias("anchor"), F.col("sub_content").alias("content"), "n", "types", "frag", "least"))
    one.drop()
    copies = subs.df.where("least > 1").select("anchor", "content", F.lit(0).alias("lo"), F.octet_length("frag").alias("hi"))
    below = copies.union(flagged_ranges(subs.df.where("least = 1 and types > 1").drop("least"), width, grams[1:], hot))
    below = below.select(F.col("anchor").alias("sub_anchor"), F.col("content").alias("sub_content"), "lo", "hi")
    back = parts.df.select("anchor", "content", "at", "sub_anchor", "sub_content").join(below, ["sub_anchor", "sub_content"])
    return found.union(back.select("anchor", "content", (F.col("at") + F.col("lo")).alias("lo"), (F.col("at") + F.col("hi")).alias("hi")))


def repeated_windows(frags: list[bytes], weights: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(fragment index, offset) of every window that occurs twice among the fragments, each counted ``weights`` times."""
    sizes = np.array([len(f) for f in frags])
    begin = np.concatenate(([0], np.cumsum(sizes + 1)))[:-1]
    s = np.frombuffer(b"\x00".join(frags) + b"\x00", np.uint8).astype(np.uint16) + np.uint16(1)
    s[begin + sizes] = 0
    sa = induced.suffix_array(s, 257)
    plcp, phi = induced.common_prefixes(s, np.asarray(sa, np.int64), width)
    owner = np.repeat(np.arange(len(frags)), sizes + 1)
    room = np.repeat(begin + sizes, sizes + 1) - np.arange(len(s))
    whole = room >= width
    twice = (plcp >= width) & whole
    flag = twice | (whole & (weights[owner] > 1))
    flag[phi[twice]] = True
    at = np.flatnonzero(flag)
    return owner[at], at - begin[owner[at]]


def _ranges(owner: np.ndarray, at: np.ndarray, width: int):
    """Maximal stretches of flagged window starts, as covered unit ranges."""
    new = np.concatenate(([True], (owner[1:] != owner[:-1]) | (at[1:] != at[:-1] + 1)))
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(at)) - 1
    return owner[first], at[first], at[last] + width


def _sort_shards(width: int):
    def solve(rows):
        owner, at = repeated_windows([r[2] for r in rows], np.array([r[3] for r in rows]), width)
        if not len(owner):
            return None
        o, lo, hi = _ranges(owner, at, width)
        return pa.record_batch([
            pa.array([rows[i][0] for i in o], pa.int64()), pa.array([rows[i][1] for i in o], pa.int64()),
            pa.array(lo.astype(np.int32)), pa.array(hi.astype(np.int32)),
        ], names=["anchor", "content", "lo", "hi"])

    def run(batches):
        rows, size = [], 0
        for batch in batches:
            cols = [batch.column(k).to_pylist() for k in ("anchor", "content", "frag", "n")]
            for row in zip(*cols, strict=True):
                if size >= SHARD_BYTES and row[0] != rows[-1][0]:
                    if (out := solve(rows)) is not None:
                        yield out
                    rows, size = [], 0
                rows.append(row)
                size += len(row[2])
        if rows and (out := solve(rows)) is not None:
            yield out

    return run


OWN = "n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept_bytes binary"


def _apply(schema: T.StructType, text_col: str, keep_bytes: bool):
    def run(batches):
        for batch, data, offsets in repeats.small_batches(batches, repeats.row_text(text_col)):
            so, lo, hi = repeats.span_arrays(batch.column("spans"))
            n_bytes, n_removed, n_spans, digest, kept = [], [], [], [], []
            for i in range(batch.num_rows):
                raw = data[offsets[i] : offsets[i + 1]]
                a, b = repeats.merge_spans(lo[so[i] : so[i + 1]], hi[so[i] : so[i + 1]])
                edges = [0, *np.column_stack((a, b)).ravel().tolist(), len(raw)]
                rest = b"".join(raw[edges[k] : edges[k + 1]].tobytes() for k in range(0, len(edges), 2))
                n_bytes.append(len(raw))
                n_removed.append(len(raw) - len(rest))
                n_spans.append(len(a))
                digest.append(hashlib.sha256(rest).hexdigest())
                kept.append(rest if keep_bytes else None)
            own = [pa.array(n_bytes, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(n_spans, pa.int64()), pa.array(digest, pa.string()), pa.array(kept, pa.binary())]
            yield pa.record_batch([batch.column("row"), *own], names=schema.names)

    return run


def remove_repeated_bytes(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 200, grams: tuple[int, ...] = (64, 128, 200), hot: int = HOT_TYPES, keep_bytes: bool = True
) -> DataFrame:
    """Columns of ``docs`` plus n_bytes, n_removed, n_spans (long), kept_sha256 (hex) and kept_bytes (binary, null unless ``keep_bytes``).

    Own output names replace columns of the same name; any other name is safe.  Null text counts as empty; repeated rows are occurrences of
    each other; a null id is a value like any other; an empty table gives an empty table; texts shorter than ``width`` bytes lose
    nothing.  ``grams``: lengths of the anchors, ascending, the last one ``width``.
    """
    own = T._parse_datatype_string(OWN)
    docs = docs.drop(*own.names)
    flat = repeats.keyed(docs, id_col, text_col)
    runs = Written(repeats.run_table(flat, "bytes", width, grams[0]))
    live = repeats.live_runs(runs.df)
    runs.drop()
    types, one = repeats.run_types(live.df)
    types = Written(types)
    one.drop()
    frags = Written(repeats.fetch(flat, types.df.where("least = 1 and types > 1"), _cut(width), FRAGMENT))
    copies = types.df.where("least > 1").select("anchor", "content", F.lit(0).alias("lo"), (F.col("n_win") + (width - 1)).alias("hi"))
    flagged = Written(copies.union(flagged_ranges(frags.df, width, grams[1:], hot)))
    frags.drop()
    types.drop()
    spans = Written(repeats.covered(live.df, flagged.df))
    live.drop()
    flagged.drop()
    out = T.StructType([T.StructField("row", docs.schema), *own.fields])
    return repeats.attach(docs, spans.df, id_col, text_col).mapInArrow(trimmed(_apply(out, text_col, keep_bytes)), out).select("row.*", *own.names)
