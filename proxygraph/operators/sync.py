"""Synchronisation of proxies, counted relationally from a trace of changed nodes.

aware: in-mirrors with a candidate reduce, out-mirrors of changed nodes receive.  gas: all mirrors of a touched node reduce, all mirrors of
a changed node receive.  full: every mirror takes part in both phases of every round.  Moves inside a host cost nothing.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import model
from ..plans.lineage import settle
from .policies import Partitioned, by_policy
from .programs import Run
from .proxies import proxies

SYNCS = ("aware", "gas", "full")


def routes(pg: Partitioned) -> DataFrame:
    """(id, host, owner, has_in, has_out) of every mirror: built once a partition."""
    return proxies(pg).where("not is_master").join(pg.owners.withColumnRenamed("host", "owner"), "id").drop("is_master")


def messages(pg: Partitioned, changed: DataFrame, sync: str = "aware", mirrors: DataFrame | None = None) -> DataFrame:
    """(round, phase, from_host, to_host, n): values that leave a host.  A mirror sends in every round in which it has a candidate."""
    mirrors = routes(pg) if mirrors is None else mirrors
    ways = {"reduce": ("host", "owner"), "broadcast": ("owner", "host")}
    if sync == "full":
        last = changed.agg(F.max("round").alias("last"))
        pairs = mirrors.groupBy("host", "owner").agg(F.count("*").alias("n")).join(F.broadcast(last)).select("host", "owner", "n", F.explode(F.sequence(F.lit(0), "last")).alias("round"))
        sent = {p: pairs for p in ways}
    else:
        held = pg.edges.join(changed.withColumnRenamed("id", "src"), "src").select((F.col("round") + 1).alias("round"), F.col("dst").alias("id"), "host").distinct()
        if sync == "gas":
            red = held.select("round", "id").distinct().join(mirrors, "id")
            out = changed.join(mirrors, "id")
        else:
            red = held.join(mirrors, ["id", "host"])
            out = changed.join(mirrors.where("has_out"), "id")
        sent = {"reduce": red.withColumn("n", F.lit(1)), "broadcast": out.withColumn("n", F.lit(1))}
    parts = [sent[p].groupBy("round", F.lit(p).alias("phase"), F.col(a).alias("from_host"), F.col(b).alias("to_host")).agg(F.sum("n").alias("n")) for p, (a, b) in ways.items()]
    return parts[0].union(parts[1])


def summary(msgs: DataFrame) -> DataFrame:
    """(phase, messages, pairs)."""
    return msgs.groupBy("phase", "from_host", "to_host").agg(F.sum("n").alias("n")).groupBy("phase").agg(F.sum("n").alias("messages"), F.count("*").alias("pairs"))


def message_bytes(n: Column, shared: Column, b: int = 8, encoding: str = "auto") -> Column:
    """Bytes of ``n`` values of a pair that shares ``shared`` proxies: explicit ids, a bitset, all values, or the least of them."""
    kinds = {"ids": n * (8 + b), "bitset": F.ceil(shared / 8) + n * b, "dense": shared * b}
    return F.least(*kinds.values()) if encoding == "auto" else kinds[encoding]


def volume(pg: Partitioned, msgs: DataFrame, mirrors: DataFrame, encoding: str = "auto", b: int = 8) -> DataFrame:
    """(round, phase, bytes)."""
    red = mirrors.where("has_in").groupBy(F.lit("reduce").alias("phase"), F.col("host").alias("from_host"), F.col("owner").alias("to_host")).agg(F.count("*").alias("shared"))
    out = mirrors.where("has_out").groupBy(F.lit("broadcast").alias("phase"), F.col("owner").alias("from_host"), F.col("host").alias("to_host")).agg(F.count("*").alias("shared"))
    sized = msgs.join(red.union(out), ["phase", "from_host", "to_host"])
    return sized.groupBy("round", "phase").agg(F.sum(message_bytes(F.col("n"), F.col("shared"), b, encoding)).cast("long").alias("bytes"))


def volume_classes(per_round: DataFrame, low: int, high: int) -> DataFrame:
    """(class, rounds, percent): rounds of at most ``low`` bytes, at most ``high`` bytes, above."""
    total = per_round.groupBy("round").agg(F.sum("bytes").alias("bytes"))
    kind = F.when(F.col("bytes") <= low, "low").when(F.col("bytes") <= high, "medium").otherwise("high")
    per = total.groupBy(kind.alias("class")).agg(F.count("*").alias("rounds"))
    return per.join(F.broadcast(per.agg(F.sum("rounds").alias("all")))).select("class", "rounds", F.round(100 * F.col("rounds") / F.col("all"), 2).alias("percent"))


def dynamic_balance(pg: Partitioned, changed: DataFrame) -> DataFrame:
    """One row: edges_touched and balance, the sum over rounds of the busiest host's edges over the sum of the means."""
    work = pg.edges.join(changed.withColumnRenamed("id", "src"), "src").groupBy("round", "host").agg(F.count("*").alias("c"))
    per = work.groupBy("round").agg(F.max("c").alias("most"), F.sum("c").alias("c"))
    return per.agg(F.sum("c").alias("edges_touched"), F.round(F.sum("most") * pg.hosts / F.sum("c"), 6).alias("balance"))


def dynamic_balances(edges: DataFrame, names: tuple[str, ...], hosts: int, changed: DataFrame) -> DataFrame:
    """(policy, edges_touched, balance): ``dynamic_balance`` of several cuts in one pass.  ``edges``: as of ``place_all``."""
    work = edges.join(changed.withColumnRenamed("id", "src"), "src").select("round", by_policy(names)).groupBy("policy", "round", "host").agg(F.count("*").alias("c"))
    per = work.groupBy("policy", "round").agg(F.max("c").alias("most"), F.sum("c").alias("c"))
    return per.groupBy("policy").agg(F.sum("c").alias("edges_touched"), F.round(F.sum("most") * hosts / F.sum("c"), 6).alias("balance"))


def totals(pg: Partitioned, run: Run, along) -> DataFrame:
    """(sync, messages) of the host-by-host run of ``run``'s program, aware and gas, from the trace of its values.

    Values do not depend on the cut or the synchronisation, so the trace tells what every host finds in every round.  gas: all mirrors of a node that
    any host found a value for, and all mirrors of a changed node.  aware: a mirror reduces what improves on the best value it has seen (all earlier values of
    the node if it hears of changes, else its own host's), and mirrors with outgoing edges hear of changes.
    """
    mirrors = settle(routes(pg).select("id", "host", "has_out"))
    per = settle(mirrors.groupBy("id").agg(F.count("*").alias("all"), F.count(F.when(F.col("has_out"), 1)).alias("out")))
    came = run.trace.select(F.col("id").alias("src"), "round", "value")
    held = settle(pg.edges.join(came, "src").groupBy("host", F.col("dst").alias("id"), (F.col("round") + 1).alias("round")).agg(F.min(along(F.col("value"), F.col("w"))).alias("x")))
    earlier = lambda *by: W.partitionBy(*by).orderBy("round").rowsBetween(W.unboundedPreceding, -1)  # noqa: E731  as many rows as rounds
    at = held.join(mirrors, ["id", "host"])
    deaf = at.where("not has_out").withColumn("seen", F.min("x").over(earlier("id", "host"))).where("seen is null or x < seen")
    news = run.trace.select("id", "round", F.min("value").over(earlier("id")).alias("seen"))
    told = at.where("has_out").join(news, ["id", "round"]).where("seen is null or x < seen")
    touched, changed = held.select("id", "round").distinct().join(per, "id"), run.changed.join(per, "id")
    parts = [("aware", deaf, F.lit(1)), ("aware", told, F.lit(1)), ("aware", changed, F.col("out")), ("gas", touched, F.col("all")), ("gas", changed, F.col("all"))]
    rows = [d.agg(F.coalesce(F.sum(n), F.lit(0)).alias("n")).select(F.lit(k).alias("sync"), "n") for k, d, n in parts]
    out = rows[0]
    for r in rows[1:]:
        out = out.union(r)
    return out.groupBy("sync").agg(F.sum("n").alias("messages"))


def model_check(pg: Partitioned, changed: DataFrame, b: int = 8) -> DataFrame:
    """One row: policy, r, updates, f, f2, estimated and observed bytes; f and f2 are the active shares of the updated nodes' mirrors."""
    mirrors = routes(pg)
    count = summary(messages(pg, changed, "aware", mirrors)).agg(*(F.coalesce(F.sum(F.when(F.col("phase") == p, F.col("messages"))), F.lit(0)).alias(p) for p in ("reduce", "broadcast")))
    shape = mirrors.agg((F.lit(1) + F.count("*") / F.lit(pg.graph.n)).alias("r"))
    reach = changed.join(mirrors, "id").agg(F.count("*").alias("reach"))
    ups = changed.agg(F.count("*").alias("updates"))
    one = count.join(F.broadcast(shape)).join(F.broadcast(reach)).join(F.broadcast(ups))  # four one-row tables
    one = one.withColumn("f", F.coalesce(F.try_divide("reduce", "reach"), F.lit(0.0))).withColumn("f2", F.coalesce(F.try_divide("broadcast", "reach"), F.lit(0.0)))
    est = model.model_volume(pg.policy, F.col("r"), F.col("updates"), b, F.col("f"), F.col("f2"), "mirrors")
    return one.select(F.lit(pg.policy).alias("policy"), F.round("r", 6).alias("r"), "updates", F.round("f", 6).alias("f"), F.round("f2", 6).alias("f2"), F.round(est, 0).cast("long").alias("estimated"), ((F.col("reduce") + F.col("broadcast")) * b).alias("observed"))
