"""Shared helpers: tables, cut points in the shared folder, distributed connected components."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


#: Spark's own switch (of a session, not fixed at its start) that removes a query's shuffle files at its end.
CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir; a temporary one only where that is unset."""
    path = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        kept = spark.sparkContext._jsc.sc().getCheckpointDir()
        if kept.isDefined():
            path = kept.get()
        else:
            path = tempfile.mkdtemp(prefix="graphfold-shared-")
            spark.sparkContext.setCheckpointDir(path)
    return path.rstrip("/")


class Scratch:
    """Intermediate tables in the shared folder. cut() writes one and returns it as read back, so its lineage ends
    at files that survive the loss of any executor; free() removes those no longer read."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/graphfold-{uuid.uuid4().hex}"
        self.n = 0

    def cut(self, df: DataFrame) -> DataFrame:
        self.n += 1
        path = f"{self.root}/{self.n}"
        # the query's shuffle files go as soon as it is written; nothing runs its plan again
        conf, old = self.spark.conf, self.spark.conf.get(CLEAN, None)
        conf.set(CLEAN, "true")
        try:
            df.write.option("compression", "zstd").parquet(path)
        finally:
            conf.set(CLEAN, old) if old is not None else conf.unset(CLEAN)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._cut_path = path
        return out

    def free(self, *dfs: DataFrame | None) -> None:
        for df in dfs:
            path = getattr(df, "_cut_path", None)
            if path:
                jvm = self.spark._jvm
                p = jvm.org.apache.hadoop.fs.Path(path)
                p.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(p, True)

    def sweep(self) -> None:
        """Lets Spark drop the shuffle files of plans that nothing refers to any more."""
        gc.collect()
        self.spark._jvm.System.gc()


def components(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """Connected components of an undirected graph: edges (a, b) of any orderable type -> (id, root), one row per id
    that has an edge to another id; root is the smallest id of its component.

    Each round hooks every node to its neighbour of smallest hashed priority (or to itself), follows the hooks once
    more, replaces the ends of all edges by what they hook to and drops what has become a loop or a repeat. Hashed
    priorities make an expected constant share of the remaining nodes vanish in a round, whatever the graph's shape;
    minima are combined before the shuffle, so a hub costs one row per task. Nulls are never linked."""
    pr = lambda c: F.struct(F.xxhash64(c).alias("p"), F.col(c).alias("v"))
    e = scratch.cut(edges.where(F.col("a") != F.col("b")).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    at = None
    while e.count():
        both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        hook = scratch.cut(both.groupBy("a").agg(F.min(pr("b")).alias("m")).select(F.col("a").alias("id"), F.least(pr("a"), "m")["v"].alias("to")))
        far = hook.select(F.col("id").alias("to"), F.col("to").alias("far"))
        jump = scratch.cut(hook.join(far, "to").select("id", F.col("far").alias("to")))
        move = lambda c: jump.select(F.col("id").alias(c), F.col("to").alias(f"{c}_"))  # noqa: E731, B023
        nxt = scratch.cut(
            e.join(move("a"), "a").join(move("b"), "b").where(F.col("a_") != F.col("b_"))
            .select(F.least("a_", "b_").alias("a"), F.greatest("a_", "b_").alias("b")).distinct()
        )
        if at is None:
            new = jump
        else:
            new = scratch.cut(at.join(move("to"), "to", "left").select("id", F.coalesce("to_", "to").alias("to")))
            scratch.free(at, jump)
        scratch.free(e, hook)
        e, at = nxt, new
    if at is None:
        return e.select(F.col("a").alias("id"), F.col("b").alias("root"))
    least = at.groupBy("to").agg(F.min("id").alias("root"))
    return at.join(least, "to").select("id", "root")


def sha256_hex(c: Column) -> Column:
    return F.sha2(c.cast("binary"), 256)
