"""Near-duplicates by the resemblance of five-word shingles: every pair of similarity 0.8 or more is found.

Similarity is |A and B| / |A or B| over the sets of hashed shingles; it is compared in whole numbers, so nothing rests on an
estimate (two shingles are one if their 64-bit hashes clash).  Candidates: all shingles have one fixed order, in which those counted often
in the corpus come last.  Two sets of n shingles that are similar enough share one of the first n - ceil(0.8 n) + 1 of either, so these are the
index keys.  The order decides the cost of the search only, never its result.

Sets first meet by SimHash: fingerprints of their shingles at ``BITS`` or fewer differing bits, found by pigeonring chains (``simhash.links``).
Sets so found are compared exactly, and the links give the first components.  The index keys then find what fingerprints miss.  Only
components matter, so two sets of one component are never compared, and a key all of whose sets are in one component is settled.

Candidates meet in the parities of 256 counts and in small histograms of their shingles' hashes (one count per ``PER_COUNT`` shingles): two
sets differ by at least as much as these do, so most pairs that only share a passage are told apart, and nothing else, before any set is moved.
The place of the first common shingle in either set bounds what both may have; a row of a key that leaves no room for any set of the key is
dropped.  A key held by more than ``BUCKET`` distinct sets is not paired at once: its sets are compared with a few leads, those with the
fewest shingles rarer than their first crowded key, which of near copies are the least changed ones; a lead that has met all others is done.
What ``LEADS`` leave is paired across components.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import repeats, simhash
from .common import Written, connected_components, row_keys, trimmed

SHINGLE = 5
BUCKET = 4
#: Leads of a crowded key, by round; fingerprints' greatest distance.
LEADS = (1, 4, 16)
BITS = 2
PASSES = 3
PER_COUNT = 6
#: Shingles counted at a time for their order, least sum of counts that makes a shingle frequent, and most frequent shingles.
CHUNK, OFTEN, FREQUENT = 1 << 21, 4, 100_000
SEED = 43
_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


def shingle_set(text: bytes) -> np.ndarray:
    """Distinct XXH64 hashes of the word shingles, ascending; texts of fewer words are one shingle, without words none."""
    words = text.translate(_LOWER).split()
    if not words:
        return np.empty(0, np.int64)
    h = xxhash.xxh64_digest
    k = min(SHINGLE, len(words))
    raw = b"".join([h(b" ".join(x), SEED) for x in zip(*(words[i:] for i in range(k)), strict=False)])
    return np.unique(np.frombuffer(raw, np.int64))


def _content(s: np.ndarray) -> int:
    return int(np.uint64(xxhash.xxh64_intdigest(s.tobytes(), SEED)).view(np.int64))


def _prefix(s: np.ndarray, often: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """The first n - ceil(0.8 n) + 1 shingles in the order of (frequency, hash)."""
    n = len(s)
    size = n - (4 * n + 4) // 5 + 1 if n else 0
    weight = np.zeros(n, np.int64)
    if len(often):
        at = np.minimum(np.searchsorted(often, s), len(often) - 1)
        weight = np.where(often[at] == s, rank[at], 0)
    return s[np.lexsort((s, weight))[:size]]


def histogram(s: np.ndarray) -> bytes:
    """Counts of the shingles by the leading bits of their hashes; empty if one does not fit a byte."""
    bits = max(0, int(np.ceil(np.log2(max(len(s), 1) / PER_COUNT))))
    counts = np.bincount((s.view(np.uint64) >> np.uint64(64 - bits)).astype(np.int64), minlength=1 << bits) if bits else np.array([len(s)])
    return counts.astype(np.uint8).tobytes() if counts.max() < 256 else b""


def parity(s: np.ndarray) -> list[int]:
    """256 bits, each the parity of the shingles it stands for: sketches of two sets differ in no more bits than the sets differ in shingles."""
    odd = np.bincount((s.view(np.uint64) >> np.uint64(56)).astype(np.int64), minlength=256) & 1
    return np.packbits(odd.astype(bool)).view(np.int64).tolist()


def differ(x: bytes, y: bytes) -> int:
    """Least size of the symmetric difference of two sets, by their histograms."""
    if not x or not y:
        return 0
    a, b = np.frombuffer(x, np.uint8).astype(np.int64), np.frombuffer(y, np.uint8).astype(np.int64)
    size = min(len(a), len(b))
    return int(np.abs(a.reshape(size, -1).sum(1) - b.reshape(size, -1).sum(1)).sum())


def _bounds(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs with the most shingles that both sets may have, and the fewest that either has."""
    for batch in batches:
        n = np.asarray(batch.column("n_a")).astype(np.int64) + np.asarray(batch.column("n_b"))
        least = np.array([differ(x, y) for x, y in zip(batch.column("h_a").to_pylist(), batch.column("h_b").to_pylist(), strict=True)], np.int64)
        both = (n - least) // 2
        yield pa.record_batch([batch.column("a"), batch.column("b"), pa.array(both), pa.array(n - both)], names=["a", "b", "both", "either"])


def _sets(docs: DataFrame, keys: list[str], often=None, rank=None) -> DataFrame:
    """(keys, c, n, s, h, p, f): content key, number of shingles, the shingles (all without ``often``, else the prefix), histogram, parities, fingerprint.  ``docs``: (keys, t)."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, off in repeats.small_batches(batches, repeats.text_of("t")):
            all_ = [shingle_set(data[off[i] : off[i + 1]].tobytes()) for i in range(batch.num_rows)]
            out = all_ if often is None else [_prefix(s, often, rank) for s in all_]
            yield pa.record_batch([
                *(batch.column(k) for k in keys), pa.array([_content(s) for s in all_], pa.int64()), pa.array([len(s) for s in all_], pa.int32()),
                pa.array(out, pa.list_(pa.int64())), pa.array([histogram(s) for s in all_], pa.binary()), pa.array([parity(s) for s in all_], pa.list_(pa.int64())),
                pa.array(np.array([simhash.majority(s.view(np.uint8).reshape(-1, 8)) for s in all_], np.uint64).view(np.int64)),
            ], names=[*keys, "c", "n", "s", "h", "p", "f"])

    held = docs.select(*keys, "t")
    out = T.StructType([*(held.schema[k] for k in keys), *T._parse_datatype_string("c long, n int, s array<long>, h binary, p array<long>, f long").fields])
    return held.mapInArrow(trimmed(scan), out)


def _order(docs: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Frequent shingles, ascending, and their counts.  ``docs``: (t).

    Every set is counted, ``CHUNK`` shingles at a time; a count of one stays where it was made.  A shingle that is rare in each chunk
    still repeats in some of many chunks, so what goes unseen grows as the root of the corpus at most.
    """

    def repeated(sets: list[np.ndarray]) -> pa.RecordBatch:
        h, k = np.unique(np.concatenate(sets), return_counts=True)
        return pa.record_batch([pa.array(h[k > 1]), pa.array(k[k > 1])], names=["h", "k"])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, seen, size = [], set(), 0
        for batch, data, off in repeats.small_batches(batches, repeats.text_of("t")):
            for i in range(batch.num_rows):
                s = shingle_set(data[off[i] : off[i + 1]].tobytes())
                if (c := _content(s)) not in seen:
                    seen.add(c)
                    sets.append(s)
                    size += len(s)
                if size >= CHUNK:
                    yield repeated(sets)
                    sets, seen, size = [], set(), 0
        if sets:
            yield repeated(sets)

    counts = docs.select("t").mapInArrow(trimmed(scan), "h long, k long").groupBy("h").agg(F.sum("k").alias("k"))
    found = counts.where(F.col("k") >= OFTEN).orderBy(F.desc("k"), "h").limit(FREQUENT).collect()
    h, k = np.array([r["h"] for r in found], np.int64), np.array([r["k"] for r in found], np.int64)
    by = np.argsort(h)
    return h[by], k[by]


def _part(name: str, i: int, passes: int) -> Column:
    """Rows of one pass."""
    return F.pmod(F.xxhash64(name), F.lit(passes)) == i


def _union(tables: list[Written]) -> DataFrame:
    out = tables[0].df
    for t in tables[1:]:
        out = out.union(t.df)
    return out


def _drop(tables: list[Written]) -> None:
    for t in tables:
        t.drop()


LINKED = "5 * both >= 4 * either"


def _compared(pairs: DataFrame, sets: DataFrame, passes: int) -> list[Written]:
    """(a, b): the linked of distinct pairs, by their whole sets, written.  Usually many b meet few a."""
    b, a = sets.select(F.col("c").alias("b"), F.col("s").alias("s_b")), sets.select(F.col("c").alias("a"), F.col("s").alias("s_a"))
    leads = Written(a.join(pairs.select("a").distinct(), "a", "left_semi"))
    both = F.size(F.array_intersect("s_a", "s_b")).cast("long")
    out = []
    for i in range(passes):
        met = pairs.where(_part("b", i, passes)).join(b.where(_part("b", i, passes)), "b").join(leads.df, "a")
        found = met.select("a", "b", both.alias("both"), (F.size("s_a") + F.size("s_b")).alias("sum"))
        out.append(Written(found.withColumn("either", F.col("sum") - F.col("both")).where(LINKED).select("a", "b")))
    leads.drop()
    return out


def _shared(rows: DataFrame, passes: int = 1) -> list[Written]:
    """``rows`` whose key has more than one, in passes over the keys."""
    out = []
    for i in range(passes):
        part = rows.where(_part("key", i, passes))
        out.append(Written(part.join(part.groupBy("key").agg(F.count("*").alias("size")).where("size > 1").select("key"), "key")))
    return out


def sketched(prefixes: DataFrame) -> DataFrame:
    """(a, b): candidates by fingerprints; sets of one fingerprint meet its least, least sets of near fingerprints meet."""
    least = Written(prefixes.groupBy("f").agg(F.min("c").alias("least")))
    same = prefixes.select("f", "c").join(least.df, "f").where("c <> least").select(F.col("least").alias("a"), F.col("c").alias("b"))
    ends = [least.df.select(F.col("f").alias(x), F.col("least").alias(f"c_{x}")) for x in "ab"]
    near = simhash.links(least.df.select(F.col("f").alias("fp")), BITS).join(ends[0], "a").join(ends[1], "b").select("c_a", "c_b")
    return same.union(near.select(F.least("c_a", "c_b").alias("a"), F.greatest("c_a", "c_b").alias("b")))


def links(prefixes: DataFrame, sets_of) -> DataFrame:
    """(a, b): pairs of similarity 0.8 or more that connect all such pairs.  ``prefixes``: (c, n, s, h, p, f), distinct c, written.

    ``sets_of``: from (c) to (c, s), the whole sets.
    """
    bits = [f"p{k}" for k in range(4)]
    facts = [prefixes.select(F.col("c").alias(x), F.col("n").alias(f"n_{x}"), F.col("h").alias(f"h_{x}")) for x in "ab"]
    found: list[Written] = []
    sets = None

    def compare(pairs: Written, passes: int) -> bool:
        """Adds the linked of ``pairs`` to ``found`` and says whether there are any; drops ``pairs``."""
        nonlocal sets
        met = pairs.df.join(facts[0], "a").join(facts[1], "b")
        close = Written(met.mapInArrow(trimmed(_bounds), "a long, b long, both long, either long").where(LINKED).select("a", "b"))
        pairs.drop()
        wanted = close.df.select(F.explode(F.array("a", "b")).alias("c")).distinct()
        if sets is None:
            sets = Written(sets_of(wanted))
        else:  # sets that no earlier comparison has met
            missing = Written(wanted.join(sets.df.select("c"), "c", "left_anti"))
            if missing.df.limit(1).count():
                old, sets = sets, Written(sets.df.union(sets_of(missing.df)))
                old.drop()
            missing.drop()
        new = _compared(close.df, sets.df, passes)
        close.drop()
        found.extend(new)
        return bool(_union(new).limit(1).count())

    def side(rows: DataFrame, x: str) -> DataFrame:
        return rows.select("key", *(F.col(y).alias(f"{y}_{x}") for y in ("c", "n", "i", "g", *bits)))

    def paired(l: DataFrame, r: DataFrame, which: str) -> DataFrame:
        """Pairs within keys, across components, whose parities, lengths, and places of their first common key, leave room for a link."""
        room = F.least(F.col("n_a") - F.col("i_a"), F.col("n_b") - F.col("i_b"))
        odd = sum((F.bit_count(F.col(f"{p}_a").bitwiseXOR(F.col(f"{p}_b"))) for p in bits), F.lit(0))
        both = F.col("n_a") + F.col("n_b")
        met = side(l, "a").join(side(r, "b"), "key").where("g_a <> g_b").where(which).where(9 * room >= 4 * both).where(9 * odd <= both)
        return met.select(F.least("c_a", "c_b").alias("a"), F.greatest("c_a", "c_b").alias("b"))

    linked, comps = compare(Written(sketched(prefixes).distinct()), 1), None
    state = _shared(prefixes.select("c", "n", F.posexplode("s").alias("i", "key")), PASSES)
    for step in range(len(LEADS) + 1):
        last = step == len(LEADS)
        if linked or comps is None:
            comps = connected_components(_union(found))
        rows = _union(state).select("key", "c", "n", "i").join(comps.withColumnRenamed("node", "c"), "c", "left").withColumn("g", F.coalesce("component", "c")).drop("component")
        keys = rows.groupBy("key").agg(F.min("n").alias("least"), F.min("g").alias("lo"), F.max("g").alias("hi")).where("lo <> hi").select("key", "least")
        live = Written(rows.join(keys, "key").where("4 * least <= 5 * n - 9 * i").drop("least"))
        _drop(state)
        sizes = live.df.groupBy("key").agg(F.count("*").alias("size"), F.min("g").alias("lo"), F.max("g").alias("hi")).where("lo <> hi").select("key", "size")
        marks = prefixes.select("c", *(F.col("p")[k].alias(b) for k, b in enumerate(bits)))
        held = Written(live.df.join(sizes, "key").join(marks, "c"))
        live.drop()
        if not held.df.limit(1).count():
            state = [held]
            break
        few = held.df if last else held.df.where(F.col("size") <= BUCKET)
        many = held.df.where(F.lit(False) if last else F.col("size") > BUCKET)
        first = many.groupBy("c").agg(F.min("i").alias("rarer"))
        lot = F.pmod(F.xxhash64("c"), F.lit(1 if last else LEADS[step]))
        leads = many.select("key", "c").join(first, "c").groupBy("key", lot.alias("lot")).agg(F.min(F.struct("rarer", "c")).alias("lead")).select("key", F.col("lead.c").alias("c"))
        leads = Written(leads)
        star = paired(many.join(leads.df, ["key", "c"]), many, "c_a <> c_b")
        linked = compare(Written(paired(few, few, "c_a < c_b").union(star).distinct()), 1 if step else PASSES)
        state = [] if last else [Written(many.join(leads.df, ["key", "c"], "left_anti").select("key", "c", "n", "i"))]
        leads.drop()
        held.drop()
        if last or not state[0].df.limit(1).count():
            break
    _drop(state)
    sets.drop()
    return _union(found).distinct()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, component_id): least id reachable over pairs of similarity 0.8 or more, the document itself included.

    Repeated rows stay.  Texts without words (nulls too) have the empty set and are one class.  Empty in, empty out.
    """
    keyed = docs.select(F.col(id_col).alias("id"), *row_keys(id_col, text_col), F.col(text_col).alias("t"))
    often, rank = _order(keyed)
    scanned = Written(_sets(keyed, ["id", "k1", "k2"], often, rank))
    classes = Written(scanned.df.groupBy("c").agg(F.min(F.struct("id", "k1", "k2")).alias("least"), F.max("n").alias("n"), F.first("s").alias("s"), F.first("h").alias("h"), F.first("p").alias("p"), F.first("f").alias("f")))
    f = Written(scanned.df.select("id", "c"))
    scanned.drop()

    def sets_of(wanted: DataFrame) -> DataFrame:
        ids = classes.df.join(wanted, "c", "left_semi").select("least.k1", "least.k2")
        one = keyed.select("k1", "k2", "t").join(ids, ["k1", "k2"], "left_semi").dropDuplicates(["k1", "k2"])
        return _sets(one, []).select("c", "s")

    comps = connected_components(links(classes.df, sets_of))
    named = classes.df.join(comps, F.col("c") == F.col("node"), "left").select("c", F.coalesce("component", "c").alias("comp"), F.col("least.id").alias("least_id"))
    whole = named.groupBy("comp").agg(F.min("least_id").alias("component_id"))
    return f.df.join(named.join(whole, "comp").select("c", "component_id"), "c").select(F.col("id").alias(id_col), "component_id")
