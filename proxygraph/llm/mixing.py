"""Mixing sources to target weights by weighted fair queueing, in DataFrame expressions only.

Every source gets a target share of the budget.  Its documents, shuffled by a hash and repeated up to ``MAX_EPOCHS`` times, queue up;
each copy has the virtual finish time (cumulative words of its source) / (the source's target).  A copy whose middle lies beyond
virtual time 1 is not scheduled.  The schedule is globally range-sorted by finish time and cut at the total budget.
Prefix sums are two-level: rows are range-partitioned, partitions give totals, and totals give each partition its
offset, so a source with a third of all rows is spread over many tasks.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import Written, n_words_of, packed, unpacked

WEIGHTS = (5, 2, 1)
MAX_EPOCHS = 3


def source_targets(sizes: DataFrame) -> DataFrame:
    """(source, source_size, rank, target) from (source, source_size): one small row per source.

    Sources by code point, null last, weigh 5, 2, 1, repeating, and share the sum of all sizes; no target exceeds MAX_EPOCHS
    times its source's size, and what exceeds is shared again by weight.  The level at which that settles is found by sorting.
    """
    order = W.orderBy(F.asc_nulls_last("source"))
    w = sizes.withColumn("rank", F.row_number().over(order))
    pick = F.lit(WEIGHTS[-1])
    for i, x in enumerate(WEIGHTS[:-1]):
        pick = F.when((F.col("rank") - 1) % len(WEIGHTS) == i, x).otherwise(pick)
    w = w.withColumn("weight", pick.cast("double"))
    by_ratio = W.orderBy(F.col("source_size") / F.col("weight"), "rank")
    before = by_ratio.rowsBetween(W.unboundedPreceding, -1)
    after = by_ratio.rowsBetween(0, W.unboundedFollowing)
    total = F.sum("source_size").over(W.partitionBy())
    w = w.withColumn("left", (total - MAX_EPOCHS * F.coalesce(F.sum("source_size").over(before), F.lit(0))).cast("double")).withColumn("level", F.col("left") / F.sum("weight").over(after))
    fits = F.col("level") * F.col("weight") <= MAX_EPOCHS * F.col("source_size")
    place = F.row_number().over(by_ratio)
    w = w.withColumn("place", place).withColumn("settled", F.min(F.when(fits, F.struct("place", "level"))).over(W.partitionBy())["level"])
    target = F.least((MAX_EPOCHS * F.col("source_size")).cast("double"), F.col("settled") * F.col("weight"))
    return w.select("source", "source_size", "rank", F.coalesce(target, F.lit(0.0)).alias("target"))


def two_level_sum(ranged: DataFrame, group: list[str], order: list, value: str, out: str) -> DataFrame:
    """Running sum (inclusive) of ``value`` within ``group`` over a range-partitioned, written frame with its partition id in ``pid``."""
    totals = ranged.groupBy("pid", *group).agg(F.sum(value).alias("__total"))
    seq = W.partitionBy(*group).orderBy("pid").rowsBetween(W.unboundedPreceding, -1)
    offsets = totals.select("pid", *group, F.coalesce(F.sum("__total").over(seq), F.lit(0)).alias("__offset"))
    local = W.partitionBy("pid", *group).orderBy(*order).rowsBetween(W.unboundedPreceding, 0)
    return ranged.withColumn("__local", F.sum(value).over(local)).join(offsets, ["pid", *group]).withColumn(out, F.col("__local") + F.col("__offset")).drop("__local", "__offset")


def _parts(df: DataFrame) -> int:
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def plan_mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: int = 7, row_col: str | None = None) -> tuple[DataFrame, DataFrame]:
    """(documents, schedule).

    documents: __row (long, identity of an input row: ``row_col`` if given, which must be unique), doc_id, size, source_size, target, taken.
    schedule: __row, copy (0, 1, 2), finish, running: the copies taken, in global order of ``running``.

    Null text has size 0; null sources are one source, last in order; null ids shuffle as the empty text; repeated rows are rows
    of their own; an empty table gives empty results; documents without words are never scheduled.
    """
    token = F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(id_col).cast("string"), F.lit("")))), 1, 16)
    row = F.col(row_col) if row_col else F.monotonically_increasing_id()
    sized = docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), n_words_of(F.col(text_col)).alias("size"), row.alias("__row"), token.alias("token"))
    sized = Written(sized).df
    targets = Written(source_targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")))).df
    t = targets.withColumnRenamed("source", "__source")
    full = sized.join(t, sized["source"].eqNullSafe(t["__source"])).drop("__source", "source")
    order = ["token", F.asc_nulls_first("doc_id"), "size"]
    ranged = Written(full.repartitionByRange(_parts(docs), "rank", *order, "__row").withColumn("pid", F.spark_partition_id())).df
    cum = two_level_sum(ranged, ["rank"], order, "size", "cum")
    # cum: words of the source up to and with this document; copy e ends at e * source_size + cum
    ends = F.transform(F.sequence(F.lit(0), F.lit(MAX_EPOCHS - 1)), lambda e: F.struct(e.alias("copy"), (e * F.col("source_size") + F.col("cum")).alias("end")))
    fits = F.filter(ends, lambda x: (2 * x["end"] - F.col("size")) <= 2 * F.col("target"))
    copies = cum.where("size > 0").select("__row", "rank", "token", "doc_id", "size", "target", F.explode(fits).alias("c"))
    queue = copies.select("__row", "rank", "token", "doc_id", "size", "c.copy", (F.col("c.end") / F.col("target")).alias("finish"))
    line = ["finish", "rank", "token", F.asc_nulls_first("doc_id"), "size", "copy"]
    queued = Written(queue.repartitionByRange(_parts(docs), *line).withColumn("pid", F.spark_partition_id())).df
    budget = targets.agg(F.sum("source_size")).first()[0] or 0
    schedule = two_level_sum(queued, [], line, "size", "running").where(F.col("running") - F.col("size") < budget)
    schedule = schedule.select("__row", "copy", "finish", "size", "running")
    took = schedule.groupBy("__row").agg(F.sum("size").alias("taken"))
    documents = ranged.join(took, "__row", "left").select("__row", "doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))
    return documents, schedule


def mix_sources(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: int = 7) -> DataFrame:
    """The mix itself: rows of ``docs``, each as often as the schedule takes it.  Their order lies in the schedule (plan_mix)."""
    base = Written(docs.select(packed(docs.columns), F.monotonically_increasing_id().alias("__row"))).df
    facts = base.select(*(F.col("row")[c].alias(x) for c, x in ((id_col, "id"), (text_col, "text"), (source_col, "source"))), "__row")
    plan, _ = plan_mix(facts, "id", "text", "source", seed, "__row")
    times = plan.where("taken > 0").select("__row", F.explode(F.sequence(F.lit(1).cast("long"), F.expr("taken div size"))).alias("__n"))
    return base.join(times, "__row").select(*unpacked(docs.columns))
