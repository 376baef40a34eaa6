"""A large group of near copies: found whole, by fingerprints first, without pairing the group."""

import random

import corpus_pipeline
import numpy as np
import xxhash

from proxygraph.llm import resemblance, simhash
from tests.llm.test_pipeline import DOCS, shingles, survivors


def group(size: int = 300, seed: int = 5) -> list[tuple[int, str]]:
    """Copies of one text of 130 words with one to five changed words each."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(5))
    base, rows = [word() for _ in range(130)], []
    for i in range(size):
        copy = list(base)
        for k in r.sample(range(130), 1 + i % 5):
            copy[k] = word()
        rows.append((i, " ".join(copy)))
    return rows


def fingerprint(text: str) -> int:
    hashes = [xxhash.xxh64_intdigest(" ".join(x), resemblance.SEED) for x in shingles(text)]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_near_dedup_of_one_large_group(spark, monkeypatch):
    rows, met, prints = group(), [], []
    compared, near = resemblance._compared, simhash.links

    def counted(pairs, sets, passes):
        met.append(pairs.count())
        return compared(pairs, sets, passes)

    def seen(fps, max_bits=2):
        prints.extend(int(np.int64(r["fp"]).view(np.uint64)) for r in fps.collect())
        return near(fps, max_bits)

    monkeypatch.setattr(resemblance, "_compared", counted)
    monkeypatch.setattr(simhash, "links", seen)
    docs = spark.createDataFrame([(i, t, "en", "web", len(t)) for i, t in rows], DOCS)
    got = sorted(r["doc_id"] for r in corpus_pipeline.near_dedup(spark, docs, "").select("doc_id").collect())
    assert got == survivors(rows)
    assert sorted(prints) == sorted({fingerprint(t) for _, t in rows})
    assert sum(met) <= 10 * len(rows)
