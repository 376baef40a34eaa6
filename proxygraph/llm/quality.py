"""Quality rules with adaptive thresholds, in DataFrame expressions only.

Word counts and ratios of every document feed mergeable quantile sketches per language and source.  A sketch is a table of
log-linear buckets (the ``SKETCH_BITS`` leading bits of an integer) with counts: merging is adding, the result does not depend on
the order or number of merges, and a quantile is off by less than one part in 2**(SKETCH_BITS-1).  A document fails a
rule when its value lies beyond the outer fences of its group's sketch; groups of fewer than ``MIN_GROUP`` documents use the
merged sketch of their language, and failing that the whole corpus's.  The fences replace fixed cutoffs.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import BLANK_CHARS, BLANKS, Written, bound, packed, unpacked, words_of

SKETCH_BITS = 6
MIN_GROUP = 200
#: Outer fence in interquartile ranges.
REACH = 3
WINDOW = 8
SYMBOLS = "#*$%&|<>"
#: rule -> (value per mille or per cent, least spread, whether low values fail too); REACH * spread must leave room above q3
#: for values to fail (repeats: below the 300 per mille of base_failed)
RULES = {
    "word_length": ("word_chars * 100 div n_words", 50, True),
    "symbols": ("n_symbols * 1000 div n_words", 50, False),
    "dup_lines": ("n_dup_lines * 1000 div greatest(n_lines, 1)", 120, False),
    "repeats": ("n_repeat_words * 1000 div n_words", 50, False),
}
SALTS = 16


def repeat_words(words: Column, window: int = WINDOW) -> Column:
    """Words inside windows of ``window`` words found twice or more in the text, the first included (long)."""

    def count(h: Column) -> Column:
        def covered(pos: Column) -> Column:
            steps = F.zip_with(F.slice(pos, F.lit(1), F.size(pos) - 1), F.slice(pos, F.lit(2), F.size(pos) - 1), lambda a, b: F.least(b - a, F.lit(window)))
            return F.aggregate(steps, F.lit(window).cast("long"), lambda acc, x: acc + x)

        def twice(s: Column) -> Column:
            n = F.size(s) - 1
            both = F.zip_with(F.slice(s, F.lit(1), n), F.slice(s, F.lit(2), n), lambda a, b: F.when(a["h"] == b["h"], F.array(a["i"], b["i"])).otherwise(F.array().cast("array<int>")))
            return F.array_sort(F.array_distinct(F.flatten(both)))

        indexed = F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0).cast("long")).otherwise(bound(bound(indexed, twice), covered))

    def windows(w: Column) -> Column:
        return F.transform(F.sequence(F.lit(1), F.size(w) - (window - 1)), lambda i: F.xxhash64(F.slice(w, i, F.lit(window))))

    return bound(words, lambda w: F.when(F.size(w) < window + 1, F.lit(0).cast("long")).otherwise(bound(windows(w), count)))


def base_metrics(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` without its text, plus n_words, word_chars, n_symbols, n_lines, n_dup_lines, n_repeat_words (long) and base_failed.

    n_lines counts the lines that hold a word.  Null text counts as empty.  Own names replace columns of the same name.
    """
    own = ["n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "base_failed"]
    rest = [c for c in docs.columns if c not in own and c != text_col]
    t = F.coalesce(F.col(text_col), F.lit(""))
    lines = F.filter(F.split(t, "\n"), lambda x: x.rlike(f"[^{BLANKS}]"))
    facts = bound(lines, lambda x: F.struct(F.size(x).cast("long").alias("n"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("dup")))
    words = bound(words_of(F.col(text_col)), lambda w: F.struct(F.size(w).cast("long").alias("n"), repeat_words(w).alias("rep")))
    out = docs.select(
        packed(rest),
        words.alias("w"), facts.alias("l"),
        F.length(F.translate(t, BLANK_CHARS, "")).cast("long").alias("word_chars"),
        (F.length(t) - F.length(F.translate(t, SYMBOLS, ""))).cast("long").alias("n_symbols"),
    )
    out = out.select(*unpacked(rest), F.col("w.n").alias("n_words"), "word_chars", "n_symbols", F.col("l.n").alias("n_lines"), F.col("l.dup").alias("n_dup_lines"), F.col("w.rep").alias("n_repeat_words"))
    return out.withColumn("base_failed", (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words")))


def bucket(v: Column) -> Column:
    """Lower edge of the log-linear bucket of a non-negative long."""
    drop = F.greatest(F.length(F.bin(v)) - SKETCH_BITS, F.lit(0))
    return F.call_function("shiftleft", F.call_function("shiftright", v, drop), drop)


def sketches(metrics: DataFrame, lang_col: str, source_col: str) -> DataFrame:
    """(lang, source, rule, bucket, n): mergeable quantile sketches of the documents that passed the base rules."""
    values = F.array(*(F.struct(F.lit(k).alias("rule"), bucket(F.expr(e)).alias("bucket")) for k, (e, _, _) in RULES.items()))
    return metrics.where(~F.col("base_failed")).select(F.col(lang_col).alias("lang"), F.col(source_col).alias("source"), F.explode(values).alias("v")).groupBy("lang", "source", "v.rule", "v.bucket").agg(F.count("*").alias("n"))


def merge_sketches(sk: DataFrame, *keys: str) -> DataFrame:
    return sk.groupBy(*keys, "rule", "bucket").agg(F.sum("n").alias("n"))


def fences(sk: DataFrame, *keys: str) -> DataFrame:
    """(keys, rule, docs, lo, hi) of every merged sketch; a sketch has a bounded number of buckets."""
    group = W.partitionBy(*keys, "rule")
    cum = sk.withColumn("cum", F.sum("n").over(group.orderBy("bucket"))).withColumn("docs", F.sum("n").over(group))
    q = cum.groupBy(*keys, "rule").agg(
        F.max("docs").alias("docs"),
        F.min(F.when(F.col("cum") * 4 >= F.col("docs"), F.col("bucket"))).alias("q1"),
        F.min(F.when(F.col("cum") * 4 >= F.col("docs") * 3, F.col("bucket"))).alias("q3"),
    )
    slack, low = F.lit(0), F.lit(False)
    for k, (_, s, both) in RULES.items():
        slack = F.when(F.col("rule") == k, s).otherwise(slack)
        low = F.when(F.col("rule") == k, F.lit(both)).otherwise(low)
    wide = REACH * F.greatest(F.col("q3") - F.col("q1"), slack)
    return q.select(*keys, "rule", "docs", F.when(low, F.col("q1") - wide).otherwise(F.lit(-1)).cast("long").alias("lo"), (F.col("q3") + wide).cast("long").alias("hi"))


def thresholds(sk: DataFrame) -> DataFrame:
    """One row per (lang, source) with lo_<rule> and hi_<rule>, by the smallest group that is large enough."""
    levels = [fences(sk, "lang", "source"), fences(merge_sketches(sk, "lang"), "lang"), fences(merge_sketches(sk))]
    base = sk.select("lang", "source", "rule").distinct()
    a = levels[0].select("lang", "source", "rule", F.struct("docs", "lo", "hi").alias("a"))
    b = levels[1].select(F.col("lang").alias("lang_b"), F.col("rule").alias("rule_b"), F.struct("docs", "lo", "hi").alias("b"))
    c = levels[2].select(F.col("rule").alias("rule_c"), F.struct("docs", "lo", "hi").alias("c"))
    same = base["lang"].eqNullSafe(a["lang"]) & base["source"].eqNullSafe(a["source"]) & (base["rule"] == a["rule"])
    j = base.join(a, same).select(base["lang"], base["source"], base["rule"], "a")
    j = j.join(b, j["lang"].eqNullSafe(b["lang_b"]) & (j["rule"] == b["rule_b"])).join(c, F.col("rule") == F.col("rule_c"))
    pick = F.when(F.col("a.docs") >= MIN_GROUP, F.col("a")).when(F.col("b.docs") >= MIN_GROUP, F.col("b")).otherwise(F.col("c"))
    chosen = j.select("lang", "source", "rule", pick.alias("f"))
    return chosen.groupBy("lang", "source").agg(*(F.max(F.when(F.col("rule") == k, F.col(f"f.{x}"))).alias(f"{x}_{k}") for k in RULES for x in ("lo", "hi")))


def quality_filter(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """Columns of ``docs`` without the text, plus the base metrics, base_failed and kept.

    kept is false if base_failed, else whether every rule's value lies inside the fences.  Null languages and sources are groups of
    their own.  Rows are joined with thresholds on a salted key, so one group may hold most rows.  Own names replace columns of the same
    name; any other name is safe.  Repeated rows stay; empty in, empty out.
    """
    own = ["n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    rest = [c for c in docs.columns if c not in own and c != text_col]
    held = docs.select(packed(rest), *(F.col(f"`{c}`").alias(x) for c, x in ((text_col, "text"), (lang_col, "lang"), (source_col, "source"))))
    m = Written(base_metrics(held)).df
    t = thresholds(Written(sketches(m, "lang", "source")).df)
    t = t.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))).withColumnsRenamed({"lang": "lang_t", "source": "source_t"})
    # equal rows may be a third of all, so the salt is of the place, not of the row; it decides nothing
    passing = m.where(~F.col("base_failed")).withColumn("spread", F.pmod(F.monotonically_increasing_id(), F.lit(SALTS)).cast("int"))
    on = passing["lang"].eqNullSafe(t["lang_t"]) & passing["source"].eqNullSafe(t["source_t"]) & (F.col("spread") == F.col("salt"))
    ok = F.lit(True)
    for k, (e, _, _) in RULES.items():
        ok = ok & F.expr(e).between(F.col(f"lo_{k}"), F.col(f"hi_{k}"))
    judged = passing.join(t, on, "left").select(*m.columns, F.coalesce(ok, F.lit(False)).alias("kept"))
    return judged.unionByName(m.where("base_failed").withColumn("kept", F.lit(False))).select(*unpacked(rest), *own)
