"""Language identification by rank-order n-gram profiles.

A language's profile is its ``profile_size`` most frequent letter n-grams, in order.  A document's most frequent n-grams are
compared with every profile: an n-gram costs the difference of its two ranks, or ``profile_size`` if the profile lacks it.
The language of least out-of-place distance wins.  Whole texts are read; the work is vectorised over Arrow batches.

Profiles may be learned on a bounded sample of labelled rows (``train_rows`` per language in expectation, chosen by a hash of the
id); their n-gram counts are combined in Spark and only the profiles reach the driver (languages x profile_size rows).
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import anchors
from .common import trimmed

PROFILE_SIZE = 400
MAX_N = 3
TRAIN_ROWS = 3000
#: Documents of one vectorised step, and its most text.
STEP_DOCS, STEP_BYTES = 1024, 1 << 20


@cache
def _fold() -> np.ndarray:
    """Lower-case code point of every letter (first one of its folding), 0 for the rest."""
    out = np.zeros(0x110000, np.int32)
    for c in range(0x32000):
        x = chr(c)
        if x.isalpha():
            out[c] = ord(unicodedata.normalize("NFC", x.lower())[0])
    return out


def _code_points(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Code points of UTF-8 bytes and the code point offsets of the documents."""
    lead = (data & 0xC0) != 0x80
    pts = np.frombuffer(data.tobytes().decode("utf-8", "surrogatepass").encode("utf-32-le", "surrogatepass"), np.uint32)
    seen = np.concatenate(([0], np.cumsum(lead)))
    return pts, seen[offsets]


def top_grams(data: np.ndarray, offsets: np.ndarray, size: int | None, max_n: int = MAX_N):
    """Per document its n-grams by falling frequency (ties: by code): (doc, gram, count, rank).

    A gram is an int64 of up to three 21-bit code points; words are padded with a blank (code 1) on both sides.
    ``size``: keep so many per document; None: all.
    """
    docs = len(offsets) - 1
    pts, off = _code_points(data, offsets)
    letters = _fold()[pts].astype(np.int64)
    letters[letters == 0] = 1
    # one blank between documents; runs of blanks shrink to one
    doc = np.repeat(np.arange(docs), np.diff(off))
    seq = np.insert(letters, off[1:], 1)
    who = np.insert(doc, off[1:], np.arange(docs))
    seq, who = np.concatenate(([1], seq)), np.concatenate(([0], who))
    keep = np.concatenate(([True], (seq[1:] != 1) | (seq[:-1] != 1)))
    seq, who = seq[keep], who[keep]
    out_d, out_g, out_c = [], [], []
    alphabet, dense = np.unique(seq, return_inverse=True)
    a = len(alphabet)
    for n in range(1, max_n + 1):
        m = len(seq) - n + 1
        if m <= 0:
            break
        code = np.zeros(m, np.int64)
        inner = np.ones(m, bool)
        for k in range(n):
            code = code * a + dense[k : k + m]
            if 0 < k < n - 1:
                inner &= seq[k : k + m] != 1
        inner &= (seq[:m] != 1) | (n > 1)
        inner &= ~((seq[:m] == 1) & (seq[n - 1 : n - 1 + m] == 1))
        if n == 1:
            inner = seq[:m] != 1
        # an n-gram belongs to the document of its last letter; a leading blank may be the end of the document before
        d = np.where(seq[n - 1 : n - 1 + m] == 1, who[max(n - 2, 0) : max(n - 2, 0) + m], who[n - 1 : n - 1 + m])
        key, count = np.unique(d[inner] * a**n + code[inner], return_counts=True)
        d, code = key // a**n, key % a**n
        gram = np.zeros(len(code), np.int64)
        for k in range(n):
            gram |= alphabet[code // a ** (n - 1 - k) % a] << (21 * (n - 1 - k))
        out_d.append(d)
        out_g.append(gram)
        out_c.append(count)
    if not out_d:
        z = np.empty(0, np.int64)
        return z, z, z, z
    d, g, c = (np.concatenate(x) for x in (out_d, out_g, out_c))
    order = np.lexsort((g, -c, d))
    d, g, c = d[order], g[order], c[order]
    first = np.searchsorted(d, np.arange(docs), "left")
    rank = np.arange(len(d)) - first[d]
    if size is not None:
        ok = rank < size
        d, g, c, rank = d[ok], g[ok], c[ok], rank[ok]
    return d, g, c, rank


def _steps(offsets: np.ndarray):
    begin, n = 0, len(offsets) - 1
    while begin < n:
        end = int(np.searchsorted(offsets, offsets[begin] + STEP_BYTES, "right")) - 1
        end = min(max(end, begin + 1), begin + STEP_DOCS, n)
        yield begin, end
        begin = end


def learn_profiles(docs: DataFrame, text_col: str, lang_col: str, id_col: str, train: Column, train_rows: int = TRAIN_ROWS, profile_size: int = PROFILE_SIZE, max_n: int = MAX_N) -> dict[str, np.ndarray]:
    """language -> grams by falling frequency.  Rows with null text or language never train.

    ``train`` selects the rows that may be learned from; about ``train_rows`` of them per language are, by a hash of the id.
    """
    rows = docs.where(train & F.col(text_col).isNotNull() & F.col(lang_col).isNotNull()).select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text"), F.pmod(F.xxhash64(F.col(id_col)), F.lit(1_000_000)).alias("u"))
    sizes = rows.groupBy("lang").count()
    share = sizes.select("lang", (F.lit(1e6 * train_rows) / F.col("count")).alias("share"))
    # one row a language, fewer than the profiles that reach the driver; a shuffle would move whole texts to a task per language
    sample = rows.join(F.broadcast(share), "lang").where(F.col("u") < F.col("share")).select("lang", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            langs, data, off = batch.column("lang").to_pylist(), *anchors.arrow_text(batch.column("text"))
            for a, b in _steps(off):
                names = sorted(set(langs[a:b]))
                which = np.array([names.index(x) for x in langs[a:b]])
                d, g, c, _ = top_grams(data[off[a] : off[b]], off[a : b + 1] - off[a], None, max_n)
                order = np.lexsort((g, which[d]))
                lang, g, c = which[d][order], g[order], c[order]
                if len(g):
                    at = np.flatnonzero(np.concatenate(([True], (lang[1:] != lang[:-1]) | (g[1:] != g[:-1]))))
                    yield pa.record_batch([pa.array(names).take(pa.array(lang[at])), pa.array(g[at]), pa.array(np.add.reduceat(c, at))], names=["lang", "gram", "n"])

    grams = sample.mapInArrow(trimmed(count), "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    best = grams.withColumn("rank", F.row_number().over(W.partitionBy("lang").orderBy(F.desc("n"), "gram"))).where(F.col("rank") <= profile_size)
    out: dict[str, list] = {}
    for r in best.select("lang", "rank", "gram").orderBy("lang", "rank").toLocalIterator():
        out.setdefault(r["lang"], []).append(r["gram"])
    return {k: np.array(v, np.int64) for k, v in out.items()}


def classify(data: np.ndarray, offsets: np.ndarray, profiles: dict[str, np.ndarray], profile_size: int = PROFILE_SIZE, max_n: int = MAX_N):
    """(language index or -1, score) of every document.  Ties: the language first in order of name."""
    docs = len(offsets) - 1
    best, score = np.full(docs, -1), np.zeros(docs)
    names = sorted(profiles)
    if not names:
        return best, score
    sorted_profiles = []
    for x in names:
        order = np.argsort(profiles[x])
        sorted_profiles.append((profiles[x][order], order))
    for a, b in _steps(offsets):
        d, g, _, rank = top_grams(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], profile_size, max_n)
        n = b - a
        total = np.bincount(d, minlength=n)
        dist = np.empty((len(names), n))
        for i, (grams, ranks) in enumerate(sorted_profiles):
            at = np.minimum(np.searchsorted(grams, g), len(grams) - 1)
            cost = np.where(grams[at] == g, np.abs(ranks[at] - rank), profile_size)
            dist[i] = np.bincount(d, weights=np.minimum(cost, profile_size), minlength=n)
        win = dist.argmin(0)
        some = total > 0
        best[a:b] = np.where(some, win, -1)
        score[a:b] = np.where(some, 1 - dist[win, np.arange(n)] / np.maximum(total * profile_size, 1), 0)
    return best, score


def identify(docs: DataFrame, profiles: dict[str, np.ndarray], text_col: str = "text", lang_out: str = "lang_pred", score_out: str = "score", profile_size: int = PROFILE_SIZE, max_n: int = MAX_N) -> DataFrame:
    """``docs`` plus the predicted language and a score from 0 (nothing in common) to 1 (same ranks).

    ``und`` with score 0 if the text is null or has no letter (or nothing was learned).  Own names replace columns of the same name.
    """
    rest = [c for c in docs.columns if c not in (lang_out, score_out)]
    names = [*sorted(profiles), "und"]
    out = docs.select(*rest, F.lit("").alias(lang_out), F.lit(0.0).alias(score_out)).schema

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.array(names)
        for batch in batches:
            data, off = anchors.arrow_text(batch.column(text_col))
            best, score = classify(data, off, profiles, profile_size, max_n)
            yield pa.record_batch([*(batch.column(c) for c in rest), table.take(pa.array(np.where(best < 0, len(names) - 1, best))), pa.array(score)], names=[*rest, lang_out, score_out])

    return docs.mapInArrow(trimmed(scan), out)


def held_out(id_col: Column) -> Column:
    """Rows whose crc32 of the id's text leaves 2 on division by 4; a null id counts as the empty text."""
    return F.crc32(F.coalesce(id_col.cast("string"), F.lit("")).cast("binary")) % 4 == 2
