"""Exact removal of repeated word windows through a compacted de Bruijn graph of token k-mers.

``remove_repeated_windows`` removes every word covered by a window of ``width`` words whose word sequence starts
anywhere else too.  Token k-mers (k = ``width``) are the edges of the graph, their (k-1)-mers its nodes.  Edges that
occur once in the corpus are no edges of the repeat graph.

Plan: anchored runs (anchors.py) stand for stretches of consecutive k-mers.  A run whose anchor has no other content is
a nonbranching path inside the text and enters the graph as one edge stretch; runs that share an anchor are spelled out
into k-mers.  A node with one way in and one way out, as often taken in as out, is no junction: the edges around it belong to one path.
Paths are compacted first along the source text that every edge names (a window over one document's edges), then by
pointer jumping with Spark joins over what is left.  All edges of a path occur equally often, so its first edge stands for it: a path is
a repeat if that one is.  Occurrences of a path are spans of the source texts on which coordinates and places on the path advance
together.  Edges are joined on two independent hashes of their words, taken at the source coordinates, so an occurrence whose
words disagree with the path's drops out.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import anchors, repeats
from .common import Written, trimmed

STRETCH = "anchor long, content long, n long, at int, len int, source long, edge long, proof long, p long, s long"
#: Low bits of a source coordinate: the word's place in its text; the bits above name the text.
PLACE_BITS = 28


def _cut(width: int):
    """Wanted runs to graph stretches: whole where the anchor has one content, else one row per k-mer.

    ``source`` packs the text and the place.  It only orders edges for compaction, so a clash costs nothing but time.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for want, units, pos in repeats.wanted_pieces(batches, "words", width):
            roll, second = anchors.Rolling(units), anchors.Rolling(anchors.mix(units), anchors.SECOND)
            n_win = np.asarray(want.field("n_win")).astype(np.int64)
            spell = np.asarray(want.field("types")) > 1
            rows = np.where(spell, n_win, 1)
            row = np.concatenate(([0], np.cumsum(rows)))
            which = np.repeat(np.arange(len(rows)), rows)
            at = np.arange(row[-1]) - row[:-1][which]
            length = np.where(spell, 1, n_win)[which]
            a = pos[:-1][which] + at
            b = a + length - 1 + width
            place = (np.asarray(want.field("start"))[which] + at) & ((1 << PLACE_BITS) - 1)
            source = (np.asarray(want.field("k1"))[which] << PLACE_BITS) | place
            take = pa.array(which)
            yield pa.record_batch([
                *(want.field(k).take(take) for k in ("anchor", "content", "n")),
                pa.array(at.astype(np.int32)), pa.array(length.astype(np.int32)), pa.array(source),
                pa.array(roll.stretch(a, b).view(np.int64)), pa.array(second.stretch(a, b).view(np.int64)),
                pa.array(roll.stretch(a, a + width - 1).view(np.int64)), pa.array(roll.stretch(b - width + 1, b).view(np.int64)),
            ], names=["anchor", "content", "n", "at", "len", "source", "edge", "proof", "p", "s"])

    return run


def compact(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(edge, proof, path, place, c): nonbranching paths.  ``edges``: distinct (edge, proof, p, s, len, c, source), written.

    ``path`` is the path's first edge, ``place`` the number of k-mers on it before this edge.  An edge on a closed
    nonbranching loop has no first edge; the stretch of it that follows one source text is a path by itself.
    """
    into = edges.groupBy(F.col("s").alias("node")).agg(F.count("*").alias("n_in"), F.first("edge").alias("up"), F.first("c").alias("c_in"))
    out = edges.groupBy(F.col("p").alias("node")).agg(F.count("*").alias("n_out"), F.first("edge").alias("edge"), F.first("c").alias("c_out"))
    links = into.join(out, "node").where("n_in = 1 and n_out = 1 and c_in = c_out").select("edge", "up")
    text = W.partitionBy(F.shiftright("source", PLACE_BITS)).orderBy("source", "edge", "proof")
    before = F.lag("edge").over(text)
    first = F.when(F.col("up").isNull() | before.isNull() | (before != F.col("up")), F.struct("edge", "up", (F.sum("len").over(text.rowsBetween(W.unboundedPreceding, 0)) - F.col("len")).alias("sum")))
    chained = edges.join(links, "edge", "left").withColumn("first", first).withColumn("sum", F.sum("len").over(text.rowsBetween(W.unboundedPreceding, 0)) - F.col("len"))
    isles = chained.withColumn("isle", F.last("first", ignorenulls=True).over(text.rowsBetween(W.unboundedPreceding, 0)))
    on = Written(isles.select("edge", "proof", "c", "len", F.col("isle.edge").alias("isle"), F.col("isle.up").alias("up"), (F.col("sum") - F.col("isle.sum")).alias("place")))
    heads = on.df.where("edge = isle and place = 0").select(F.col("edge").alias("isle"), "up")
    tails = on.df.select(F.col("edge").alias("up"), F.col("isle").alias("up_isle"), (F.col("place") + F.col("len")).alias("dist"))
    state = Written(heads.join(tails, "up", "left").groupBy("isle").agg(F.first("up_isle").alias("up"), F.coalesce(F.first("dist"), F.lit(0)).alias("dist")).withColumn("head", F.col("isle")))
    open_before = -1
    for _ in range(max_rounds):
        n_open = state.df.where("up is not null").count()
        if n_open in (0, open_before):
            break
        open_before = n_open
        step = state.df.select(F.col("isle").alias("up"), F.col("up").alias("up2"), F.col("dist").alias("dist2"), F.col("head").alias("head2"))
        moved = state.df.where("up is not null").join(step, "up").select("isle", F.col("up2").alias("up"), (F.col("dist") + F.col("dist2")).alias("dist"), F.col("head2").alias("head"))
        new = Written(moved.union(state.df.where("up is null").select("isle", "up", "dist", "head")))
        state.drop()
        state = new
    loop = F.col("up").isNotNull()
    whole = state.df.select("isle", F.when(loop, F.col("isle")).otherwise(F.col("head")).alias("path"), F.when(loop, F.lit(0)).otherwise(F.col("dist")).alias("shift"))
    return on.df.join(whole, "isle").select("edge", "proof", "path", (F.col("place") + F.col("shift")).alias("place"), "c")


def repeat_paths(paths: DataFrame) -> DataFrame:
    """(path): those whose first edge occurs more than once."""
    return paths.where("place = 0 and edge = path and c > 1").select("path").distinct()


def occurrences(stretches: DataFrame, paths: DataFrame, width: int) -> DataFrame:
    """(anchor, content, path, place, lo, hi): where runs follow a path: words [lo, hi) of the run, from ``place`` on the path on."""
    on = stretches.select("anchor", "content", "at", "len", "edge", "proof").join(paths.select("edge", "proof", "path", "place"), ["edge", "proof"])
    run = W.partitionBy("anchor", "content").orderBy("at")
    broken = (F.lag("path").over(run) != F.col("path")) | (F.lag(F.col("at") + F.col("len")).over(run) != F.col("at")) | (F.lag(F.col("place") - F.col("at")).over(run) != F.col("place") - F.col("at"))
    isle = on.withColumn("broken", F.coalesce(broken, F.lit(True)).cast("int")).withColumn("isle", F.sum("broken").over(run))
    return isle.groupBy("anchor", "content", "isle").agg(
        F.first("path").alias("path"), F.min("place").alias("place"), F.min("at").alias("lo"), (F.max(F.col("at") + F.col("len")) - 1 + width).cast("int").alias("hi")
    ).drop("isle")


OWN = "n_words long, n_removed long, kept_sha256 string, kept_text string"


def _apply(schema: T.StructType, text_col: str, keep_text: bool):
    def run(batches):
        for batch, data, offsets in repeats.small_batches(batches, repeats.row_text(text_col)):
            so, lo, hi = repeats.span_arrays(batch.column("spans"))
            n_words, n_removed, digest, kept = [], [], [], []
            for i in range(batch.num_rows):
                words = data[offsets[i] : offsets[i + 1]].tobytes().split()
                a, b = repeats.merge_spans(lo[so[i] : so[i + 1]], hi[so[i] : so[i + 1]])
                rest, at = [], 0
                for x, y in zip(a.tolist(), b.tolist(), strict=True):
                    rest += words[at:x]
                    at = y
                rest += words[at:]
                text = b" ".join(rest)
                n_words.append(len(words))
                n_removed.append(len(words) - len(rest))
                digest.append(hashlib.sha256(text).hexdigest())
                kept.append(text.decode() if keep_text else None)
            own = [pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(digest, pa.string()), pa.array(kept, pa.string())]
            yield pa.record_batch([batch.column("row"), *own], names=schema.names)

    return run


def find_spans(flat: DataFrame, width: int = 35, gram: int = 12) -> tuple[Written, Written]:
    """Live runs, and the written occurrences of repeated paths among their types (see ``occurrences``).  ``flat``: (k1, k2, text)."""
    runs = Written(repeats.run_table(flat, "words", width, gram))
    live = repeats.live_runs(runs.df)
    runs.drop()
    types, one = repeats.run_types(live.df)
    stretches = Written(repeats.fetch(flat, types, _cut(width), STRETCH))
    one.drop()
    # an edge that occurs once is not in the repeat graph; its neighbours may be
    edges = Written(
        stretches.df.groupBy("edge", "proof").agg(F.sum("n").alias("c"), F.min("source").alias("source"), *(F.first(x).alias(x) for x in ("p", "s", "len"))).where("c > 1")
    )
    paths = Written(compact(edges.df))
    edges.drop()
    repeated = paths.df.join(repeat_paths(paths.df), "path", "left_semi")
    spans = Written(occurrences(stretches.df, repeated, width))
    stretches.drop()
    paths.drop()
    return live, spans


def remove_repeated_windows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 35, gram: int = 12, keep_text: bool = True) -> DataFrame:
    """Columns of ``docs`` plus n_words, n_removed (long), kept_sha256 (hex) and kept_text (null unless ``keep_text``).

    Own output names replace columns of the same name; any other name is safe.  Null text counts as empty; repeated rows are occurrences of
    each other; a null id is a value like any other; an empty table gives an empty table; texts shorter than ``width`` words lose nothing.
    """
    own = T._parse_datatype_string(OWN)
    docs = docs.drop(*own.names)
    live, found = find_spans(repeats.keyed(docs, id_col, text_col), width, gram)
    spans = Written(repeats.covered(live.df, found.df.select("anchor", "content", "lo", "hi")))
    live.drop()
    found.drop()
    out = T.StructType([T.StructField("row", docs.schema), *own.fields])
    return repeats.attach(docs, spans.df, id_col, text_col).mapInArrow(trimmed(_apply(out, text_col, keep_text)), out).select("row.*", *own.names)
