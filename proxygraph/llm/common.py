"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

import gc
import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The six blank characters that separate words, as a Java/RE2 class body and as a literal for trim().
BLANKS = r"\x20\x09-\x0D"
BLANK_CHARS = " \t\n\x0b\x0c\r"


def scratch_root(spark: SparkSession) -> str:
    """Shared folder for written intermediates: the session's checkpoint folder; a local one only under a local master."""
    sc = spark.sparkContext
    root = sc.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not re.match(r"local(\[|$)", sc.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="proxygraph-"))
        root = sc.getCheckpointDir()
    return root.rstrip("/")


class Written:
    """A DataFrame written once to the shared folder and read back: lineage cut that survives lost executors."""

    def __init__(self, df: DataFrame, spark: SparkSession | None = None):
        self.spark = spark or df.sparkSession
        self.path = f"{scratch_root(self.spark)}/w-{uuid.uuid4().hex}"
        df.write.parquet(self.path)
        self.schema = df.schema
        self.df = self.spark.read.schema(df.schema).parquet(self.path)
        # shuffle files of the finished step go once nothing refers to them; ask for that now
        del df
        gc.collect()
        self.spark._jvm.System.gc()

    def drop(self) -> None:
        """Delete the files; only when no result still reads them."""
        path = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def row_keys(id_col: str, text_col: str) -> tuple[Column, Column]:
    """k1, k2: a 128-bit key of (id, text), equal for repeated rows only; null text reads as empty."""
    text, id_ = F.coalesce(F.col(text_col), F.lit("")), F.col(id_col)
    return F.xxhash64(id_, text).alias("k1"), F.xxhash64(F.lit("second"), text, id_).alias("k2")


def with_row_keys(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(k1, k2, text), null text as empty."""
    return docs.select(*row_keys(id_col, text_col), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def trimmed(scan):
    """An Arrow scan that hands freed memory back to the system when its partition ends; workers live on between stages."""

    def run(batches):
        yield from scan(batches)
        import ctypes

        import pyarrow as pa

        gc.collect()
        pa.default_memory_pool().release_unused()
        if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
            libc.malloc_trim(0)

    return run


def packed(names: list[str]) -> Column:
    """The named columns as one struct ``row``, so that no name of theirs can clash with an operator's own."""
    return F.struct(*[F.col(f"`{c}`") for c in names] or [F.lit(0).alias("none")]).alias("row")


def unpacked(names: list[str]) -> list[Column]:
    return [F.col("row")[c].alias(c) for c in names]


def words_of(text: Column) -> Column:
    """array<string> of blank-separated words; [] for null."""
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(BLANK_CHARS))
    return F.when(F.length(trimmed) == 0, F.array().cast("array<string>")).otherwise(F.split(trimmed, f"[{BLANKS}]+"))


def n_words_of(text: Column) -> Column:
    """Number of blank-separated words (long); 0 for null."""
    return F.size(words_of(text)).cast("long")


def bound(value: Column, body) -> Column:
    """Evaluate ``value`` once and use it in ``body`` (a lambda variable is not re-evaluated per use)."""
    return F.transform(F.array(value), body)[0]


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def connected_components(edges: DataFrame, max_rounds: int = 200) -> DataFrame:
    """(node, component): least node reachable, for the nodes that have an edge.  ``edges``: (a long, b long).

    Least labels travel along edges and are then shortened by pointer jumping, so rounds grow with the
    logarithm of the diameter.  Each round is one written table.  Joins are plain equi-joins, whose hot keys
    the adaptive planner splits; nothing is collected but one counter a round.
    """
    sym = Written(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct())
    lab = Written(sym.df.groupBy(F.col("a").alias("node")).agg(F.least(F.col("a"), F.min("b")).alias("label")))
    for _ in range(max_rounds):
        near = sym.df.join(lab.df, sym.df.b == lab.df.node).groupBy(F.col("a").alias("node")).agg(F.min("label").alias("near"))
        step = lab.df.join(near, "node").select("node", F.least("label", "near").alias("target"), F.col("label").alias("old"))
        jump = lab.df.select(F.col("node").alias("target"), F.col("label").alias("via"))
        new = Written(step.join(jump, "target").select("node", F.least("target", "via").alias("label"), "old"))
        changed = new.df.where("label <> old").limit(1).count()
        lab.drop()
        lab = new
        if not changed:
            break
    else:
        raise RuntimeError("components did not settle")
    sym.drop()
    return lab.df.select("node", F.col("label").alias("component"))
