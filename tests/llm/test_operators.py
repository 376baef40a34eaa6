import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from proxygraph.llm import debruijn, html, langid, media, pieces, simhash, substrings

COLS = "doc_id long, text string"


@pytest.fixture(scope="module")
def rows():
    r = random.Random(3)
    say = lambda n: " ".join(r.choice(["alpha", "beta", "gamma", "delta", "épsilon", "zeta"]) + str(r.randint(0, 40)) for _ in range(n))
    shared = say(80)
    texts = [say(60) + " " + shared, shared + " " + say(50), say(70), None, "", "short text"]
    texts += [texts[0], texts[2], "ab" * 300, say(40) + "\n" + shared + "\t" + shared]
    return list(enumerate(texts))


def test_bytes_against_brute_force(spark, rows):
    width, count = 200, Counter()
    data = [(i, (t or "").encode()) for i, t in rows]
    for _, b in data:
        count.update(b[k : k + width] for k in range(len(b) - width + 1))
    want = {}
    for i, b in data:
        gone = bytearray(len(b))
        for k in range(len(b) - width + 1):
            if count[b[k : k + width]] > 1:
                gone[k : k + width] = b"\1" * width
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        spans = sum(g and (k == 0 or not gone[k - 1]) for k, g in enumerate(gone))
        want[i] = (len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest())
    got = substrings.remove_repeated_bytes(spark.createDataFrame(rows, COLS)).collect()
    assert {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in got} == want


def test_windows_against_brute_force(spark, rows):
    width, count = 35, Counter()
    data = [(i, (t or "").split()) for i, t in rows]
    for _, w in data:
        count.update(tuple(w[k : k + width]) for k in range(len(w) - width + 1))
    want = {}
    for i, w in data:
        gone = set()
        for k in range(len(w) - width + 1):
            if count[tuple(w[k : k + width])] > 1:
                gone.update(range(k, k + width))
        kept = " ".join(x for j, x in enumerate(w) if j not in gone)
        want[i] = (len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest())
    got = debruijn.remove_repeated_windows(spark.createDataFrame(rows, COLS)).collect()
    assert {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in got} == want


def test_simhash_links_against_brute_force(spark):
    r = random.Random(5)
    seeds = [r.getrandbits(63) for _ in range(40)]
    fps = {s ^ (1 << r.randrange(63)) ^ (1 << r.randrange(63)) for s in seeds for _ in range(4)} | set(seeds)
    want = {(a, b) for a in fps for b in fps if a < b and (a ^ b).bit_count() <= 2}
    got = {tuple(sorted((x["a"], x["b"]))) for x in simhash.links(spark.createDataFrame([(x,) for x in fps], "fp long")).collect()}
    assert got == want


def test_media_round_trip():
    for text in (b"", b"x", bytes(range(256)) * 9):
        payload = media.payload_of(text)
        assert media.unpack(media.pack(payload)).tobytes() == payload
    broken = bytearray(media.pack(media.payload_of(b"abc")))
    broken[-20] ^= 1
    with pytest.raises(media.MediaError):
        media.unpack(bytes(broken))


def test_segmentation_round_trip_and_order():
    v = pieces.load_vocabulary()
    for text in ("", " a  b ", "Ünïcode ▁ text\n\n\tx", "aaaaaaaaaaaaaaaaaaaaaaaa" * 20, "-" * 500):
        paths = pieces.encode(v, text)
        scores = [s for s, _ in paths]
        assert scores == sorted(scores, reverse=True)
        assert all(pieces.decode(v, ids) == text for _, ids in paths)


def test_main_text():
    page = '<html><body><nav><ul><li><a href="/a">menu</a></li></ul></nav><div class="ad">buy this.</div><article><h1>Head &amp; all</h1><p><b>One two.<br><p>Three  four, five.</p></article><footer>&copy; x</footer></body></html>'
    assert html.extract_many([page, ""], html.classifier()) == ["Head & all One two. Three four, five.", ""]


def test_main_text_without_end_tags():
    """Omitted end tags cost no article text; only skipped elements lose theirs."""
    nav, foot = '<nav><ul><li><a href="/a">menu</a></ul></nav>', "<footer>&copy; x</footer></body></html>"
    body = "<h1>Head</h1><p>One two, three.</p>{}<p>Four five, six.</p>"
    art = f"<article>{body}</article>"
    pages = [
        f"<html><head><title>t</title><meta charset=utf-8><body>{nav}{art.format('')}{foot}",
        f"<html><head><title>t</title>{nav}{art.format('')}{foot}",
        f"<html><head><title>t</title></head><body>{nav}{art.format('<select><option>no')}{foot}",
        f"<html><head><title>t</title></head><body>{nav}{art.format('<svg><g><text>no</text>')}{foot}",
        f"<html><head><title>t</title></head><body>{nav}{art.format('<div><template><p>no</div>')}{foot}",
        f"<html><head><title>t</title></head><body>{nav}{art.format('<svg><foreignObject><div>no</div></foreignObject></svg>')}{foot}",
    ]
    assert html.extract_many(pages, html.classifier()) == ["Head One two, three. Four five, six."] * len(pages)
    kept = art.format("<p>a <math><mi>x</mi></math> <object>y</object> <canvas>z</canvas> <noscript>w</noscript></p>")
    assert html.extract_many([f"<html><head><title>t<body>{nav}{kept}{foot}"], html.classifier()) == ["Head One two, three. a x y z w Four five, six."]


def test_main_text_of_pages(spark):
    """Pages of the given tables: all text of the article element, nothing else."""
    rows = spark.read.parquet("/root/testdata/sf0.001/pages.parquet").select("html").collect()
    got = html.extract_many([r["html"] for r in rows], html.classifier())
    for r, text in zip(rows, got, strict=True):
        inner = r["html"].split("<article>")[1].split("</article>")[0]
        tree = html.parse(inner)
        assert text == html.render(tree, [True] * len(tree.tag))


def test_language_of_letterless_texts(spark):
    docs = spark.createDataFrame([(0, "the cat and the dog", "en"), (1, "le chat et le chien", "fr"), (2, None, "en"), (3, "123 !", None), (4, "", None)], "doc_id long, text string, lang string")
    import pyspark.sql.functions as F

    profiles = langid.learn_profiles(docs, "text", "lang", "doc_id", F.lit(True))
    got = {r["doc_id"]: r["lang_pred"] for r in langid.identify(docs, profiles).collect()}
    assert got == {0: "en", 1: "fr", 2: "und", 3: "und", 4: "und"}


def test_segmentation_query_returns_its_pieces(spark):
    """pieces and n_best_changes spell out all segmentations whose digest the query gives."""
    from proxygraph.llm import queries

    for r in queries.op9_piece_segmentation(spark, "/root/testdata/sf0.001").limit(20).collect():
        best = np.array(r["pieces"], np.int32)
        paths = [pieces.changed(best, c) for c in r["n_best_changes"]]
        assert len(best) == r["n_pieces"] and len(paths) == len(r["n_best_scores"]) and list(paths[0]) == r["pieces"]
        assert hashlib.sha256(b"".join(np.int32(len(x)).tobytes() + x.tobytes() for x in paths)).hexdigest() == r["n_best_sha256"]


def all_segmentations(v, unit):
    """(score, ids) of every path of the lattice, best first."""
    out = []

    def go(i, ids, score):
        if i == len(unit):
            out.append((score, tuple(ids)))
            return
        for j in range(i + 1, min(len(unit), i + v.longest) + 1):
            if (k := v.normal.get(unit[i:j])) is not None:
                go(j, [*ids, k], score + v.scores[k])
        if unit[i] not in v.normal:
            go(i + 1, [*ids, *pieces._fallback(v, unit[i])], score + v.unknown)

    go(0, [], 0.0)
    return sorted(out, key=lambda x: -x[0])


def test_n_best_against_enumeration():
    v, r = pieces.load_vocabulary(), random.Random(1)
    for _ in range(300):
        text = "".join(r.choice("the anie▁日x ") for _ in range(r.randint(0, 11)))
        bars = "▁" + text.replace("▁", "\udfff").replace(" ", "▁") if text else ""
        want = [s for s, _ in all_segmentations(v, bars)[: pieces.N_BEST]]
        got = pieces.encode_many(v, [text])[0]
        assert np.allclose([s for s, _ in got.paths()], want) and got.decodes
        assert all(pieces.decode(v, ids) == text for _, ids in got.paths())


def test_segmentation_is_near_the_files_own(spark):
    import sentencepiece

    own = sentencepiece.SentencePieceProcessor(model_file=pieces.MODEL)
    texts = [r["text"] or "" for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("text").collect()]
    v = pieces.load_vocabulary()
    n = sum(len(x.ids) for x in pieces.encode_many(v, texts))
    assert abs(n / sum(map(len, own.encode(texts))) - 1) < 0.03


def test_suffix_array_of_large_alphabets(monkeypatch):
    """Both inducing passes, at every level."""
    from proxygraph.llm import induced

    r = np.random.default_rng(4)
    for share in (0, 200, 10**9):
        monkeypatch.setattr(induced, "WAVE_SHARE", share)
        for _ in range(200):
            s = r.integers(0, int(r.integers(1, 6)), int(r.integers(0, 80)))
            raw = bytes(s.astype(np.uint8))
            assert list(induced.suffix_array(s)) == sorted(range(len(s)), key=lambda i: raw[i:])
        s = r.integers(0, 5000, 20_000)
        s[8000:14_000] = s[1000:7000]
        order = induced.suffix_array(s, 5000).tolist()
        key = s.astype(">u2").tobytes()
        assert order == sorted(range(len(s)), key=lambda i: key[2 * i :])


def test_long_passages_are_single_paths(spark):
    """A passage of 100 words in two texts is one compacted path of 66 k-mers, met whole in both runs of places."""
    from proxygraph.llm import repeats

    r = random.Random(9)
    say = lambda n: " ".join(f"{r.choice('abcdef')}{r.randint(0, 9999)}" for _ in range(n))
    passage = say(100)
    docs = spark.createDataFrame([(0, f"{say(80)} {passage} {say(80)}"), (1, f"{passage} {say(60)}"), (2, say(300))], COLS)
    live, found = debruijn.find_spans(repeats.keyed(docs, "doc_id", "text"))
    spans = found.df.collect()
    assert len({x["path"] for x in spans}) == 1
    covered = sorted((x["place"], x["place"] + x["hi"] - x["lo"] - 34) for x in spans)
    assert covered[0][0] == 0 and max(hi for _, hi in covered) == 66


def test_bytes_of_crowded_anchors(spark, rows):
    """With few contents allowed an anchor, every group is anchored again, down to single windows."""
    docs = spark.createDataFrame([*rows, *((100 + i, (rows[0][1] or "")[: 150 + i] + f" {i} " + (rows[0][1] or "")[150 + i :]) for i in range(30))], COLS)
    cols = ["doc_id", "n_removed", "n_spans", "kept_sha256"]
    got = substrings.remove_repeated_bytes(docs, hot=2).select(*cols).collect()
    assert sorted(got) == sorted(substrings.remove_repeated_bytes(docs).select(*cols).collect())


def test_long_texts_are_tiled(monkeypatch):
    """Slices far shorter than the texts give the same windows."""
    from proxygraph.llm import anchors, repeats

    r = random.Random(2)
    text = " ".join(r.choice(["aa", "b", "cccc" * 30]) for _ in range(500)).encode()
    data, off = np.frombuffer(text, np.uint8), np.array([0, len(text)])
    whole, _ = anchors.word_hashes(data, off, 1 << 20)
    parts, _ = anchors.word_hashes(data, off, 64)
    assert (whole == parts).all()
    tiles = list(repeats.tiles(whole, np.array([0, len(whole)]), 35, 50))
    assert len(tiles) > 5 and all((p == whole[at : at + len(p)]).all() for p, _, at in tiles)
    assert [i for p, _, at in tiles for i in range(at, at + len(p) - 34)] == list(range(len(whole) - 34))


def test_main_text_under_foreign_names():
    """Names of articles may hold boilerplate words or say nothing; structure decides."""
    nav, foot = '<nav><ul><li><a href="/a">menu</a><li><a href="/b">news</a></ul></nav>', "<footer>&copy; x</footer></body></html>"
    prose = "<h1>Head</h1><p>The river rose early in the spring, and people moved their boats to the upper bank.</p><p>Nobody had seen such water, said the miller.</p>"
    want = "Head The river rose early in the spring, and people moved their boats to the upper bank. Nobody had seen such water, said the miller."
    names = ["social-history", "main-alert-story", "content", "story-nav-guide", "post comment-free", "sidebar-of-life", "q7"]
    pages = [f'<html><head><title>t</title></head><body>{nav}<{tag} class="{name}">{prose}</{tag}>{foot}' for name in names for tag in ("article", "div")]
    assert html.extract_many(pages, html.classifier()) == [want] * len(pages)
