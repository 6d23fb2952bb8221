"""Folds: the vertices of each label are dealt at random into slots, a slot becomes one vertex, equal edges become one."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphfold.model import GraphDB, both_ways


def label_counts(db: GraphDB) -> DataFrame:
    return db.vertices.groupBy("gid", "vl").agg(F.count("*").alias("n"))


def clamp(x: Column, least: int = 1) -> Column:
    """At least `least` slots, and no more than vertices."""
    return F.greatest(F.lit(1), F.least(F.col("n"), F.greatest(F.lit(least), x))).cast("long")


def quota_proportional(db: GraphDB, alpha: float, least: int = 1) -> DataFrame:
    """gid, vl, n, x: each graph keeps its vertices / alpha, shared by label; that is n / alpha of every label."""
    if alpha < 1:
        raise ValueError("alpha is at least 1")
    return label_counts(db).withColumn("x", clamp(F.round(F.col("n") / F.lit(float(alpha))), least))


def quota_constant(db: GraphDB, keep: int, least: int = 1) -> DataFrame:
    """Every graph keeps the same number of vertices, shared by label."""
    total = F.sum("n").over(Window.partitionBy("gid"))
    return label_counts(db).withColumn("total", total).withColumn("x", clamp(F.round(F.lit(float(keep)) * F.col("n") / F.col("total")), least)).drop("total")


def quota_fixed(db: GraphDB, quota: dict[int, int]) -> DataFrame:
    """A number of slots for each label; labels not named keep all their vertices."""
    x = F.coalesce(*[F.when(F.col("vl") == k, F.lit(v)) for k, v in sorted(quota.items())], F.col("n")) if quota else F.col("n")
    return label_counts(db).withColumn("x", clamp(x))


def portable_hash(seed: int, rnd: Column, gid: Column, vid: Column) -> Column:
    """60 bits of md5, the same number in every engine and under every partitioning."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), rnd.cast("string"), gid.cast("string"), vid.cast("string"))), 1, 15), 16, 10).cast("long")


def members(db: GraphDB, quota: DataFrame, rounds: list[int], seed: int = 42, assign: str = "independent") -> DataFrame:
    """rnd, gid, vid, vl, slot: a slot for every vertex in every round.

    independent: each vertex draws its slot by hash. balanced: vertices are dealt in hash order, so no slot is empty."""
    rnds = F.explode(F.array(*[F.lit(r) for r in rounds])).alias("rnd")
    v = db.vertices.join(quota.select("gid", "vl", "x"), ["gid", "vl"]).select(rnds, "gid", "vid", "vl", "x")
    h = portable_hash(seed, F.col("rnd"), F.col("gid"), F.col("vid"))
    if assign == "independent":
        slot = F.pmod(h, F.col("x"))
    elif assign == "balanced":
        slot = F.pmod(F.row_number().over(Window.partitionBy("rnd", "gid", "vl").orderBy("h", "vid")) - 1, F.col("x"))
    else:
        raise ValueError(f"unknown assignment {assign}")
    return v.withColumn("h", h).withColumn("slot", slot.cast("int")).select("rnd", "gid", "vid", "vl", "slot")


@dataclass(frozen=True)
class Folded:
    """members (rnd, gid, vid, vl, slot, sid), snodes, sedges and arcs of the folds of some rounds; sid is a slot's smallest vertex."""

    members: DataFrame
    snodes: DataFrame
    sedges: DataFrame
    directed: bool = False

    def arcs(self) -> DataFrame:
        """rnd, gid, u, v, lu, el, lv of both directions, one row per label of an edge's list."""
        lab = lambda s, c: self.snodes.select("rnd", "gid", F.col("sid").alias(s), F.col("vl").alias(c))
        e = self.sedges.select("rnd", "gid", "ssrc", "sdst", F.explode("els").alias("el"))
        one = e.join(lab("ssrc", "lu"), ["rnd", "gid", "ssrc"]).join(lab("sdst", "lv"), ["rnd", "gid", "sdst"])
        return both_ways(one.select("rnd", "gid", F.col("ssrc").alias("u"), F.col("sdst").alias("v"), "lu", (F.col("el") * 2).alias("el"), "lv"), self.directed)


def fold(db: GraphDB, slots: DataFrame, keep_loops: bool = False) -> Folded:
    """The folded graphs of members(): a slot's vertices glued, parallel edges merged into one with a list of labels.

    Loops, which gluing neighbours makes, are dropped unless asked for: no simple pattern uses them."""
    sid = F.min("vid").over(Window.partitionBy("rnd", "gid", "vl", "slot"))
    m = slots.withColumn("sid", sid)
    nodes = m.groupBy("rnd", "gid", "sid").agg(F.first("vl").alias("vl"), F.first("slot").alias("slot"), F.count("*").alias("weight"))
    at = lambda v, s: m.select("rnd", "gid", F.col("vid").alias(v), F.col("sid").alias(s))
    e = db.edges.join(at("src", "a"), ["gid", "src"]).join(at("dst", "b"), ["rnd", "gid", "dst"])
    if not keep_loops:
        e = e.where("a <> b")
    lo, hi = (F.col("a"), F.col("b")) if db.directed else (F.least("a", "b"), F.greatest("a", "b"))
    edges = e.select("rnd", "gid", lo.alias("ssrc"), hi.alias("sdst"), "el").groupBy("rnd", "gid", "ssrc", "sdst").agg(F.sort_array(F.collect_set("el")).alias("els"), F.count("*").alias("weight"))
    return Folded(m, nodes, edges, db.directed)


def fold_database(db: GraphDB, quota: DataFrame, rounds: list[int], seed: int = 42, assign: str = "independent", store=None) -> Folded:
    """members() and fold() of all rounds in one pass; with a store the three tables are written and read back."""
    f = fold(db, members(db, quota, rounds, seed, assign))
    if store is None:
        return f
    m = store.cut(f.members)
    g = fold(db, m.drop("sid"))
    return Folded(m, store.cut(g.snodes), store.cut(g.sedges), db.directed)
