"""Stages of the corpus pipeline against brute force."""

import random

import corpus_pipeline
from proxygraph.llm import resemblance

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def shingles(text: str) -> frozenset:
    w = text.lower().split()
    k = min(5, len(w))
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if w else frozenset()


def survivors(rows) -> list[int]:
    sets = [shingles(t or "") for _, t in rows]
    group = list(range(len(rows)))

    def top(i):
        while group[i] != i:
            i = group[i]
        return i

    for i, a in enumerate(sets):
        for j, b in enumerate(sets[:i]):
            if a == b or 5 * len(a & b) >= 4 * len(a | b):
                group[top(i)] = top(j)
    least = {}
    for i, (doc, _) in enumerate(rows):
        least[top(i)] = min(doc, least.get(top(i), doc))
    return sorted(least.values())


def near_copies(seed: int = 7) -> list[tuple[int, str]]:
    """Texts with 0 to 12 changed words of 100, one large group, and a passage that most texts share."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(4))
    say = lambda n: [word() for _ in range(n)]
    passage, texts = say(30), []
    for _ in range(25):
        base = say(100)
        texts.append(base)
        for changes in range(0, 13, 2):
            copy = list(base)
            for i in r.sample(range(100), changes):
                copy[i] = word()
            texts.append(copy)
    base = say(120)
    for n in range(150):
        copy = list(base)
        for i in r.sample(range(120), n % 8):
            copy[i] = word()
        texts.append(copy)
    texts += [passage + say(40) for _ in range(100)] + [say(3), say(3)[:2], []]
    texts += [texts[0], texts[-2]]
    r.shuffle(texts)
    return [(i, " ".join(t)) for i, t in enumerate(texts)]


def test_near_dedup_finds_all_similar_pairs(spark):
    rows = near_copies()
    docs = spark.createDataFrame([(i, t, "en", "web", len(t)) for i, t in rows], DOCS)
    got = sorted(r["doc_id"] for r in corpus_pipeline.near_dedup(spark, docs, "").select("doc_id").collect())
    assert got == survivors(rows)


def test_near_dedup_of_crowded_keys(spark, monkeypatch):
    """All keys crowded, so that every link comes from the rounds of comparisons with one set."""
    monkeypatch.setattr(resemblance, "BUCKET", 2)
    rows = near_copies(8)[:250]
    docs = spark.createDataFrame([(i, t, "en", "web", len(t)) for i, t in rows], DOCS)
    got = sorted(r["doc_id"] for r in corpus_pipeline.near_dedup(spark, docs, "").select("doc_id").collect())
    assert got == survivors(rows)
