"""Embeddings of many patterns at once, as chains of equi-joins on (round, graph, vertex).

Step k of the chain matches the k-th edge of every pattern that has one; the patterns' edges are a small broadcast
table, so the number of joins is the number of edges of the largest pattern, however many patterns there are.
"""

from __future__ import annotations

from collections.abc import Iterable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphfold.functions.codes import Code

#: Patterns in one broadcast table at most; longer lists are matched in several chains.
BATCH = 20_000


def _batches(patterns: dict[int, Code]) -> list[dict[int, Code]]:
    every = list(patterns.items())
    return [dict(every[k : k + BATCH]) for k in range(0, len(every), BATCH)]


def _steps(spark: SparkSession, patterns: dict[int, Code], existence: bool) -> dict[int, DataFrame]:
    """For each step a table of what the patterns' edges demand there; `dead`: positions that nothing later looks at."""
    rows: dict[int, list[tuple]] = {}
    for pid, code in patterns.items():
        for k, (i, j, li, le, lj) in enumerate(code.edges):
            later = code.edges[k + 1 :]
            so_far = max(max(e[:2]) for e in code.edges[: k + 1])
            used = {x for e in later for x in e[:2]}
            coming = {code.labels[x] for e in later for x in e[:2] if x > so_far}
            dead = [x for x in range(so_far + 1) if existence and x not in used and code.labels[x] not in coming]
            rows.setdefault(k, []).append((pid, i, j, li, le, lj, i < j, dead, not later))
    kinds = "pid int, i int, j int, li int, le int, lj int, forward boolean, dead array<int>, over boolean"
    return {k: F.broadcast(spark.createDataFrame(r, kinds)) for k, r in rows.items()}


def _forget() -> F.Column:
    """vmap with -1 in dead positions."""
    return F.when(F.size("dead") == 0, F.col("vmap")).otherwise(F.transform("vmap", lambda x, k: F.when(F.array_contains("dead", k), F.lit(-1).cast("long")).otherwise(x)))


def embeddings(arcs: DataFrame, patterns: dict[int, Code], existence: bool = False, within: DataFrame | None = None, induced: bool = False) -> DataFrame:
    """rnd, gid, pid, vmap of all injective label-preserving maps of the patterns into the graphs behind arcs.

    existence: positions that nothing later depends on are forgotten and equal rows merged after each step, so tree
    patterns shrink to semi-joins. within: (pid, gid) pairs outside which nothing is looked for. induced: vertices that
    the pattern does not join must not be joined in the graph."""
    spark = arcs.sparkSession
    if not patterns:
        return spark.createDataFrame([], "rnd int, gid long, pid int, vmap array<long>")
    if len(patterns) > BATCH:
        parts = [embeddings(arcs, p, existence, within, induced) for p in _batches(patterns)]
        return reduce(DataFrame.unionByName, parts)
    steps = _steps(spark, patterns, existence)
    first = steps[0].select("pid", F.col("li").alias("lu"), F.col("le").alias("el"), F.col("lj").alias("lv"), "dead", "over")
    if within is not None:
        at = arcs.join(within.select("pid", "gid").join(first, "pid"), ["gid", "lu", "el", "lv"])
    else:
        at = arcs.join(first, ["lu", "el", "lv"])
    at = at.select("rnd", "gid", "pid", F.array("u", "v").alias("vmap"), "dead", "over")
    out = []
    links = arcs.select("rnd", "gid", F.col("u").alias("from_"), F.col("v").alias("to_"), F.col("el").alias("le"), F.col("lv").alias("lj"))
    for k in range(len(steps)):
        at = at.withColumn("vmap", _forget())
        if existence:
            at = at.dropDuplicates(["rnd", "gid", "pid", "vmap"])
        out.append(at.where("over").select("rnd", "gid", "pid", "vmap"))
        if k + 1 == len(steps):
            break
        more = at.where("not over").select("rnd", "gid", "pid", "vmap").join(steps[k + 1], "pid").withColumn("from_", F.get("vmap", F.col("i")))
        ways, parts = {c.edges[k + 1][0] < c.edges[k + 1][1] for c in patterns.values() if c.size > k + 1}, []
        if True in ways:
            met = more.where("forward").join(links, ["rnd", "gid", "from_", "le", "lj"]).where(~F.array_contains("vmap", F.col("to_")))
            parts.append(met.select("rnd", "gid", "pid", F.concat("vmap", F.array("to_")).alias("vmap"), "dead", "over"))
        if False in ways:  # an edge between two vertices that are there is looked up by both, not among all edges of one
            met = more.where("not forward").withColumn("to_", F.get("vmap", F.col("j"))).join(links, ["rnd", "gid", "from_", "to_", "le", "lj"])
            parts.append(met.select("rnd", "gid", "pid", "vmap", "dead", "over"))
        at = parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])
    whole = out[0]
    for o in out[1:]:
        whole = whole.unionByName(o)
    return _induced(whole, arcs, patterns) if induced else whole


def _induced(emb: DataFrame, arcs: DataFrame, patterns: dict[int, Code]) -> DataFrame:
    """Without embeddings that have an edge between vertices which the pattern does not join."""
    apart = [(p, a, b) for p, c in patterns.items() for b in range(len(c.labels)) for a in range(b) if frozenset((a, b)) not in c.links]
    if not apart:
        return emb
    pairs = F.broadcast(emb.sparkSession.createDataFrame(apart, "pid int, a int, b int"))
    ends = emb.join(pairs, "pid").withColumns({"u": F.get("vmap", F.col("a")), "v": F.get("vmap", F.col("b"))})
    bad = ends.join(arcs.select("rnd", "gid", "u", "v").distinct(), ["rnd", "gid", "u", "v"], "left_semi").select("rnd", "gid", "pid", "vmap").distinct()
    return emb.join(bad, ["rnd", "gid", "pid", "vmap"], "left_anti")


def contains(arcs: DataFrame, patterns: dict[int, Code], within: DataFrame | None = None) -> DataFrame:
    """rnd, pid, gid of graphs that hold a pattern at least once."""
    return embeddings(arcs, patterns, existence=True, within=within).select("rnd", "pid", "gid").distinct()


def lifted(arcs: DataFrame, members: DataFrame, emb: DataFrame, patterns: dict[int, Code]) -> DataFrame:
    """pid, gid of graphs in which an embedding in a fold has members with the same edges between them.

    emb: embeddings in folds (rnd, gid, pid, vmap of slots). Members of different slots are different vertices, so the
    maps are injective without a test, and what nothing later looks at is forgotten after each step."""
    spark = arcs.sparkSession
    if not patterns:
        return spark.createDataFrame([], "pid int, gid long")
    if len(patterns) > BATCH:
        return reduce(DataFrame.unionByName, [lifted(arcs, members, emb, p) for p in _batches(patterns)])
    steps = _steps(spark, patterns, existence=True)
    slot = lambda v, s: members.select("rnd", "gid", F.col("vid").alias(v), F.col("sid").alias(s))
    placed = arcs.drop("rnd").join(slot("u", "su"), ["gid", "u"]).join(slot("v", "sv"), ["rnd", "gid", "v"])
    links = placed.select("rnd", "gid", F.col("u").alias("from_"), F.col("v").alias("to_"), F.col("el").alias("le"), "su", "sv")
    known = {p: c for p, c in patterns.items()}
    slots = emb.where(F.col("pid").isin(list(known))).withColumnRenamed("vmap", "slots")
    first = steps[0].select("pid", "le", "dead", "over")
    at = slots.join(first, "pid").withColumns({"su": F.get("slots", F.lit(0)), "sv": F.get("slots", F.lit(1))}).join(links, ["rnd", "gid", "su", "sv", "le"])
    at = at.select("rnd", "gid", "pid", "slots", F.array("from_", "to_").alias("vmap"), "dead", "over")
    out = []
    for k in range(len(steps)):
        at = at.withColumn("vmap", _forget()).dropDuplicates(["rnd", "gid", "pid", "slots", "vmap"])
        out.append(at.where("over").select("pid", "gid"))
        if k + 1 == len(steps):
            break
        more = at.where("not over").drop("dead", "over").join(steps[k + 1], "pid")
        more = more.withColumns({"from_": F.get("vmap", F.col("i")), "su": F.get("slots", F.col("i")), "sv": F.get("slots", F.col("j"))})
        met = more.join(links, ["rnd", "gid", "from_", "su", "sv", "le"])
        closes = F.col("forward") | (F.get("vmap", F.col("j")) == F.col("to_"))
        at = met.where(closes).select("rnd", "gid", "pid", "slots", F.when(F.col("forward"), F.concat("vmap", F.array("to_"))).otherwise(F.col("vmap")).alias("vmap"), "dead", "over")
    whole = out[0]
    for o in out[1:]:
        whole = whole.unionByName(o)
    return whole.distinct()


def covers(el: Iterable[int] | F.Column, els: F.Column) -> F.Column:
    """Whether a folded edge's list of labels holds a pattern's label."""
    return F.array_contains(els, el)


def support(ids: DataFrame) -> DataFrame:
    """pid, sup: distinct graphs, once each however many embeddings."""
    return ids.select("pid", "gid").distinct().groupBy("pid").agg(F.count("*").alias("sup"))
