"""SimHash near-duplicates, linked by pigeonring filtering.

Fingerprints: 64-bit majority of the XXH64 hashes of word shingles.  Links: fingerprints at ``max_bits`` or fewer differing
bits.  A ring of ``SEGMENTS`` bit segments whose differences sum to at most t has a start from which, for every l, the first l
segments differ in at most floor(l * t / SEGMENTS) bits.  So every linked pair agrees wholly on the leading segments of
some start (the index key) and stays within the proportional budget along the whole chain, which prunes candidates
before the full Hamming test.

A key held by more than ``BUCKET`` distinct fingerprints is not paired: each of its fingerprints is written under itself and
under each one-bit neighbour in the remaining bits; fingerprints that meet under one value are within two bits of each
other, and two that are within two bits always meet.  That costs a fixed number of rows per fingerprint, whatever
the size of the group (for ``max_bits`` up to 2).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import anchors, repeats
from .common import Written, connected_components, trimmed

SEGMENTS = 9
BUCKET = 64
SEED = 42
_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


def majority(lanes: np.ndarray) -> int:
    """The bits set in over half of the hashes, as an unsigned int.  ``lanes``: eight bytes a hash."""
    n = len(lanes)
    if n < 2000:
        ones = np.unpackbits(lanes, axis=1).sum(0, dtype=np.int64)
    else:
        table = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1).astype(np.int64)
        ones = np.concatenate([np.bincount(lanes[:, k], minlength=256) @ table for k in range(8)])
    return int.from_bytes(np.packbits(2 * ones > n).tobytes(), "big")


def fingerprint(text: bytes, shingle: int = 3) -> int:
    """64-bit SimHash as an unsigned int; 0 without words."""
    words = text.translate(_LOWER).split()
    if not words:
        return 0
    if len(words) <= shingle:
        return xxhash.xxh64_intdigest(b" ".join(words), SEED)
    h = xxhash.xxh64_digest
    n = len(words) - shingle + 1
    raw = b"".join([h(b" ".join(x), SEED) for x in zip(*(words[k:] for k in range(shingle)), strict=False)])
    return majority(np.frombuffer(raw, np.uint8).reshape(n, 8))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3) -> DataFrame:
    """(id_col, fp long): the fingerprint's bits as a signed long."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, off = anchors.arrow_text(batch.column("t"))
            fps = np.array([fingerprint(data[off[i] : off[i + 1]].tobytes(), shingle) for i in range(batch.num_rows)], np.uint64)
            yield pa.record_batch([batch.column(id_col), pa.array(fps.view(np.int64))], names=[id_col, "fp"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, F.col(text_col).alias("t")).mapInArrow(trimmed(scan), f"`{id_col}` {kind}, fp long")


def segment_masks(segments: int = SEGMENTS) -> list[int]:
    edges = [64 * i // segments for i in range(segments + 1)]
    return [((1 << edges[i + 1]) - 1) ^ ((1 << edges[i]) - 1) for i in range(segments)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def chain_masks(start: int, max_bits: int, segments: int = SEGMENTS) -> list[tuple[int, int]]:
    """(mask, budget) of the chain's prefixes from ``start``, the least prefix of each budget's longest reach only."""
    seg = segment_masks(segments)
    out, mask = [], 0
    for step in range(1, segments + 1):
        mask |= seg[(start + step - 1) % segments]
        out.append((mask, step * max_bits // segments))
    return [x for i, x in enumerate(out) if i + 1 == len(out) or out[i + 1][1] != x[1]]


def links(fps: DataFrame, max_bits: int = 2) -> DataFrame:
    """(a, b): edges between distinct fingerprints (column fp) that connect all pairs within ``max_bits``.

    In large keys a chain of links through the least member stands for all pairs of a clique.
    """
    if not 0 <= max_bits <= 2:
        raise ValueError("max_bits must be 0, 1 or 2")
    if max_bits == 0:
        return fps.select(F.col("fp").alias("a"), F.col("fp").alias("b")).limit(0)
    chains = [chain_masks(i, max_bits) for i in range(SEGMENTS)]
    keys = F.array(*(F.struct(F.lit(i).alias("ring"), F.col("fp").bitwiseAND(F.lit(_signed(c[0][0]))).alias("key")) for i, c in enumerate(chains)))
    rows = Written(fps.select("fp", F.explode(keys).alias("k")).select("fp", "k.ring", "k.key"))
    size = rows.df.groupBy("ring", "key").agg(F.count("*").alias("size")).where("size > 1")
    near = Written(rows.df.join(size, ["ring", "key"]))
    rows.drop()
    few = near.df.where(F.col("size") <= BUCKET).select("ring", "key", "fp")
    diff = F.col("a").bitwiseXOR(F.col("b"))

    def within(mask: int, budget: int) -> Column:
        return F.bit_count(diff.bitwiseAND(F.lit(_signed(mask)))) <= budget

    chain = F.lit(False)
    for i, c in enumerate(chains):
        ok = F.col("ring") == i
        for mask, budget in c[1:]:
            ok = ok & within(mask, budget)
        chain = chain | ok
    pairs = few.withColumnRenamed("fp", "a").join(few.withColumnRenamed("fp", "b"), ["ring", "key"]).where("a < b").where(chain).where(F.bit_count(diff) <= max_bits).select("a", "b")

    rest = F.array(*(F.lit(0).cast("long"), *(F.lit(_signed(1 << j)).cast("long") for j in range(64))))
    many = near.df.where(F.col("size") > BUCKET)
    variants = many.select("ring", "key", "fp", F.explode(rest).alias("flip"))
    for i, c in enumerate(chains):  # a flip inside the key's own bits would leave the key
        variants = variants.where((F.col("ring") != i) | (F.col("flip").bitwiseAND(F.lit(_signed(c[0][0]))) == 0))
    if max_bits == 2:
        variants = variants.withColumn("v", F.col("fp").bitwiseXOR(F.col("flip")))
        least = variants.groupBy("ring", "key", "v").agg(F.min("fp").alias("a"), F.count("*").alias("c")).where("c > 1").select("ring", "key", "v", "a")
        star = variants.join(least, ["ring", "key", "v"]).where("fp <> a").select("a", F.col("fp").alias("b"))
    else:
        flipped = variants.where("flip <> 0").select("ring", "key", "fp", F.col("fp").bitwiseXOR(F.col("flip")).alias("v"))
        star = flipped.join(many.select("ring", "key", F.col("fp").alias("v")), ["ring", "key", "v"]).where("fp < v").select(F.col("fp").alias("a"), F.col("v").alias("b"))
    return pairs.union(star).distinct()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_bits: int = 2, shingle: int = 3) -> DataFrame:
    """(id_col, fp long, component_id): least id reachable over links, the document itself included.

    Null and empty texts have fingerprint 0, linked like any other.  A null id keeps its row; its component is the least
    non-null id of its class, or null if there is none.  Repeated rows stay.  Empty in, empty out.
    """
    f = Written(fingerprints(docs, id_col, text_col, shingle))
    classes = Written(f.df.groupBy("fp").agg(F.min(id_col).alias("least_id")))
    comps = connected_components(links(classes.df.select("fp"), max_bits))
    named = classes.df.join(comps, F.col("fp") == F.col("node"), "left").select("fp", F.coalesce("component", "fp").alias("comp"), "least_id")
    whole = named.groupBy("comp").agg(F.min("least_id").alias("component_id"))
    by_fp = named.join(whole, "comp").select("fp", "component_id")
    return f.df.join(by_fp, "fp").select(id_col, "fp", "component_id")


def hex_fp(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))
