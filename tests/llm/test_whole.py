"""Whole runs against brute force: the pipeline from documents to pieces, and the stored media."""

import hashlib
import random
import zlib
from collections import Counter

import corpus_pipeline
import numpy as np
import pytest

from proxygraph.llm import media, pieces, queries
from tests.llm.test_pipeline import DOCS, survivors

SF = "/root/testdata/sf0.001"


def corpus() -> list[tuple]:
    """Letterless rows, copies, near copies, shared passages, three sources and a null one, of unlike sizes."""
    r = random.Random(11)
    word = lambda: "".join(r.choice("abcdefghijé") for _ in range(r.randint(2, 6)))
    say = lambda n: [word() for _ in range(n)]
    passage, texts = say(60), []
    for i in range(50):
        base = say(r.randint(30, 160))
        texts.append(base)
        if i % 3 == 0:
            near = list(base)
            near[r.randrange(len(near))] = "changed"
            texts += [near, base]
        if i % 4 == 0:
            texts.append([*say(40), *passage, *say(25)])
    texts += [["123", "!"], [], say(2)]
    r.shuffle(texts)
    sources = ["web", "web", "web", "web", "forum", "books", None]
    rows = [(i, " ".join(t), r.choice(["en", "de", None]), r.choice(sources), len(" ".join(t))) for i, t in enumerate(texts)]
    return [*rows, (len(rows), None, "en", "web", None)]


def without_repeats(texts: list[str], width: int = 200) -> list[str]:
    data = [t.encode() for t in texts]
    count = Counter(b[k : k + width] for b in data for k in range(len(b) - width + 1))
    out = []
    for b in data:
        gone = bytearray(len(b))
        for k in range(len(b) - width + 1):
            if count[b[k : k + width]] > 1:
                gone[k : k + width] = b"\1" * width
        out.append(bytes(x for x, g in zip(b, gone, strict=True) if not g).decode(errors="replace"))
    return out


def targets(sizes: dict) -> dict:
    """Shares of the sum of all sizes by weight; full sources leave, one pass after another."""
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    full: set = set()
    while True:
        left = sum(sizes.values()) - 3 * sum(sizes[s] for s in full)
        over = {s for s in order if s not in full and left * weight[s] > 3 * sizes[s] * sum(weight[x] for x in order if x not in full)}
        if not over:
            return {s: 3 * sizes[s] if s in full else left * weight[s] / sum(weight[x] for x in order if x not in full) for s in order}
        full |= over


def scheduled(rows: list[tuple]) -> list[tuple]:
    """(doc_id, source, text) as often as the queue serves it, one document after another."""
    size = {i: len(t.split()) for i, t, _ in rows}
    total = Counter()
    for i, _, s in rows:
        total[s] += size[i]
    goal, rank = targets(dict(total)), {s: k for k, s in enumerate(sorted(total, key=lambda s: (s is None, s or "")))}
    token = {i: hashlib.md5(f"7:{i}".encode()).hexdigest()[:16] for i in size}
    queue = []
    for s in total:
        cum = 0
        for i, t, _ in sorted((x for x in rows if x[2] == s), key=lambda x: token[x[0]]):
            cum += size[i]
            ends = [(e, e * total[s] + cum) for e in range(3)]
            queue += [(end / goal[s], rank[s], token[i], e, (i, s, t)) for e, end in ends if size[i] and 2 * end - size[i] <= 2 * goal[s]]
    out, served = [], 0
    for *_, row in sorted(queue, key=lambda x: x[:4]):
        if served < sum(total.values()):
            out.append(row)
        served += size[row[0]]
    return out


def best_score(v, text: str) -> float:
    """Score of the best path through the lattice of the whole text, place by place."""
    bars = "▁" + text.replace(" ", "▁")
    best = [0.0] + [-np.inf] * len(bars)
    for i, c in enumerate(bars):
        for j in range(i + 1, min(len(bars), i + v.longest) + 1):
            if (k := v.normal.get(bars[i:j])) is not None:
                best[j] = max(best[j], best[i] + v.scores[k])
        if c not in v.normal:
            best[i + 1] = max(best[i + 1], best[i] + v.unknown)
    return best[-1]


def test_pipeline_against_brute_force(spark, tmp_path):
    docs = corpus()
    spark.createDataFrame(docs, DOCS).write.parquet(f"{tmp_path}/documents.parquet")
    rows = [(i, t, s) for i, t, _, s, _ in docs if t and any(c.isalpha() for c in t)]
    ids = set(survivors([(i, t) for i, t, _ in rows]))
    rows = [x for x in rows if x[0] in ids]
    assert len(docs) - len(ids) > 30
    kept = without_repeats([t for _, t, _ in rows])
    assert sum(a != b for a, (_, b, _) in zip(kept, rows, strict=True)) >= 10
    want = scheduled([(i, t, s) for (i, _, s), t in zip(rows, kept, strict=True)])
    assert len(want) > len(set(want))

    v = pieces.load_vocabulary()
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    key = lambda x: (x[0], x[1] or "", x[2])
    assert sorted(((r["doc_id"], r["source"], pieces.decode(v, r["pieces"])) for r in got), key=key) == sorted(want, key=key)
    score = {t: best_score(v, t) for _, _, t in want}
    assert np.allclose([r["score"] for r in got], [score[pieces.decode(v, r["pieces"])] for r in got])
    assert all(r["n_pieces"] == len(r["pieces"]) and r["round_trip"] for r in got)


def cosine_hash(payload: bytes, width: int = 576) -> str:
    """The hash from its definition: area means to 32 x 32, then each coefficient as a sum over all of them."""
    img = np.frombuffer(payload, np.uint8).reshape(-1, width).astype(float)

    def means(m):
        out = np.zeros((32, m))
        for k in range(32):
            lo, hi = k * m / 32, (k + 1) * m / 32
            for i in range(int(lo), min(m, int(np.ceil(hi)))):
                out[k, i] = (min(hi, i + 1) - max(lo, i)) / (hi - lo)
        return out

    small = means(img.shape[0]) @ img @ means(width).T
    wave = lambda u: np.cos(np.pi * (2 * np.arange(32) + 1) * u / 64)
    low = [round(float((small * np.outer(wave(u), wave(w))).sum()), 6) for u in range(8) for w in range(8)]
    middle = sorted(low)
    middle = (middle[31] + middle[32]) / 2
    return f"{int(''.join('1' if x > middle else '0' for x in low), 2):016x}"


def test_media_query_against_brute_force(spark):
    texts = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    got = queries.op1_media_columns(spark, SF).collect()
    assert len(got) == len(texts)
    same = 0
    for r in got:
        raw = texts[r["doc_id"]].encode()
        payload = raw + b"\xff" * (-len(raw) % 576 if raw else 576)
        want = len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:])
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == want
        same += r["feature"] == cosine_hash(payload)
    # means in another order of summation may move a coefficient that ties with the median
    assert same >= 0.98 * len(got)


@pytest.mark.parametrize("colour,channels", [(0, 1), (2, 3), (4, 2), (6, 4)])
def test_all_row_filters(colour, channels):
    """Rows stored by each of the five filters, written one sample at a time."""
    import struct

    r = np.random.default_rng(channels)
    width, height = 7, 15
    img = r.integers(0, 256, (height, width * channels)).tolist()
    raw = bytearray()
    for y, row in enumerate(img):
        kind = y * 7 % 5
        raw.append(kind)
        for x, value in enumerate(row):
            a = row[x - channels] if x >= channels else 0
            b = img[y - 1][x] if y else 0
            c = img[y - 1][x - channels] if y and x >= channels else 0
            near = min((a, b, c), key=lambda p: abs(a + b - c - p))
            raw.append((value - (0, a, b, (a + b) // 2, near)[kind]) % 256)
    chunk = lambda k, d: struct.pack(">I", len(d)) + k + d + struct.pack(">I", zlib.crc32(k + d))
    head = struct.pack(">IIBBBBB", width, height, 8, colour, 0, 0, 0)
    png = b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", head) + chunk(b"IDAT", zlib.compress(bytes(raw))) + chunk(b"IEND", b"")
    assert media.unpack(png).tolist() == img
