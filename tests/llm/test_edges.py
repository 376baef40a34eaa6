"""Defined results of degenerate inputs: nulls, blanks, repeated rows, empty tables, clashing names."""

import glob

import duckdb
import pytest
from pyspark.sql import functions as F

from proxygraph.llm import chat, debruijn, langid, media, mixing, oracles, pieces, quality, queries, simhash, substrings

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
ROWS = [
    (1, "the quick brown fox jumps over the lazy dog " * 6, "en", "web", 5), (1, "the quick brown fox jumps over the lazy dog " * 6, "en", "web", 5),
    (2, None, None, None, None), (3, "", "en", "web", 0), (4, " \t\n ", "fr", None, 4), (None, "one two", None, "web", 7), (5, "x" * 100_000, "en", "forum", 100_000), (6, "a b " * 50_000, None, "forum", 200_000),
]

OPERATORS = {
    "media": lambda d: media.decode_features(media.encode_column(d)),
    "quality": quality.quality_filter,
    "language": lambda d: langid.identify(d, langid.learn_profiles(d, "text", "lang", "doc_id", F.lit(True))),
    "simhash": simhash.near_duplicates,
    "bytes": substrings.remove_repeated_bytes,
    "mix": lambda d: mixing.plan_mix(d)[0],
    "pieces": pieces.encode_column,
    "windows": debruijn.remove_repeated_windows,
}


@pytest.mark.parametrize("name", OPERATORS)
def test_degenerate_rows(spark, name):
    got = OPERATORS[name](spark.createDataFrame(ROWS, DOCS))
    assert got.count() == len(ROWS)
    assert OPERATORS[name](spark.createDataFrame([], DOCS)).count() == 0


@pytest.mark.parametrize("name", OPERATORS)
def test_equal_rows_equal_results(spark, name):
    got = OPERATORS[name](spark.createDataFrame(ROWS[:2], DOCS)).drop("__row", "taken")
    a, b = got.collect()
    assert a == b


def test_mix_of_degenerate_rows(spark):
    got = mixing.plan_mix(spark.createDataFrame(ROWS, DOCS))[0].collect()
    assert all(r["taken"] <= 3 * r["size"] for r in got)
    assert sum(r["taken"] for r in got if r["doc_id"] == 6) > 0


def test_chat_of_degenerate_rows(spark):
    rows = [(1, 0, "system", "s"), (1, 1, "ann", "hi <|im_end|>"), (1, 1, "ann", "hi <|im_end|>"), (1, None, None, None), (2, 0, "system", "alone"), (None, 0, "bob", "x")]
    kind = "conv_id long, turn long, role string, text string"
    got = {(r["conv_id"], r["perspective"]): r for r in chat.rotate_perspectives(spark.createDataFrame(rows, kind)).collect()}
    assert set(got) == {(1, "ann"), (1, "unknown"), (None, "bob")}
    one = got[1, "ann"]
    spans = [tuple(map(int, x.split("-"))) for x in one["mask"].split()]
    assert [one["text"][a:b] for a, b in spans] == ["hi < |im_end|><|im_end|>"] * 2
    assert chat.rotate_perspectives(spark.createDataFrame([], kind)).count() == 0


def test_quality_repeats_against_brute_force(spark):
    texts = ["a b c d e f g h " * 5, " ".join(map(str, range(40))), "p q r s t u v w x y z " + "1 2 3 4 5 6 7 8 9 " * 2, "z " * 30]
    got = {r["doc_id"]: r["n_repeat_words"] for r in quality.base_metrics(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    for i, t in enumerate(texts):
        w = t.split()
        win = [tuple(w[k : k + 8]) for k in range(len(w) - 7)]
        assert got[i] == len({k + j for k, x in enumerate(win) if win.count(x) > 1 for j in range(8)})


def test_quality_rules_reject_beyond_the_base_rules(spark):
    """In a group of plain texts: half the lines repeated, a fifth of the words in repeated windows, and a fifth of symbols."""
    plain = lambda i, n: [f"w{i}x{k}" for k in range(n)]
    rows = [(i, "\n".join(" ".join(plain(i, 60)[k : k + 6]) for k in range(0, 60, 6))) for i in range(250)]
    unique = [" ".join(plain(300, 100)[k : k + 10]) for k in range(0, 100, 10)]
    rows.append((300, "\n".join(f"{line}\nread more" for line in unique)))
    again = plain(301, 10)
    rows.append((301, " ".join(again + plain(302, 80) + again)))
    rows.append((302, " ".join(plain(303, 80) + ["#"] * 4 + plain(304, 10) + ["$"] * 4 + plain(305, 10) + ["|"] * 4 + plain(306, 20) + ["%"] * 4 + plain(307, 10) + ["&"] * 8)))
    docs = spark.createDataFrame([(i, t, "en", "web") for i, t in rows], "doc_id long, text string, lang string, source string")
    got = {r["doc_id"]: r for r in quality.quality_filter(docs).collect()}
    assert not any(r["base_failed"] for r in got.values())
    assert sorted(i for i, r in got.items() if not r["kept"]) == [300, 301, 302]


@pytest.mark.parametrize("name", oracles.SQL)
def test_oracle(spark, name):
    con = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        con.sql(f"create view {f.split('/')[-1][:-8]} as select * from '{f}'")
    got, want = queries.queries()[name](spark, SF), con.sql(oracles.SQL[name])
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    assert sorted(map(repr, map(tuple, got.select(*cols).collect()))) == sorted(map(repr, want.select(*cols).fetchall()))
