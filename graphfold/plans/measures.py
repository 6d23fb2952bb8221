"""Accuracy and cost of a run: what was lost, what was false, how much was looked at, how long it took."""

from __future__ import annotations

import threading
import time
from collections.abc import Callable
from dataclasses import replace
from decimal import Decimal

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphfold.functions import bounds
from graphfold.functions.codes import Code
from graphfold.model import GraphDB, Store
from graphfold.operators import fold as folds
from graphfold.operators import match, packed
from graphfold.sources.adapters import micros


def false_negatives(exact: DataFrame, folded: DataFrame) -> DataFrame:
    """Patterns frequent in the originals that a round's folds do not show."""
    return exact.join(folded.select("code_txt"), "code_txt", "left_anti")


def false_positives(exact: DataFrame, folded: DataFrame) -> DataFrame:
    """Patterns frequent in the folds that are not in the originals."""
    return folded.join(exact.select("code_txt"), "code_txt", "left_anti")


def errors(exact: DataFrame, folded: DataFrame) -> DataFrame:
    """One row: mined, n_fn, n_fp, fn_rate, discarded_share."""
    both = exact.select("code_txt", F.lit(1).alias("e")).join(folded.select("code_txt", F.lit(1).alias("f")), "code_txt", "full_outer")
    n = both.agg(F.count("f").alias("mined"), F.count(F.when(F.col("f").isNull(), 1)).alias("n_fn"), F.count(F.when(F.col("e").isNull(), 1)).alias("n_fp"), F.count("e").alias("n_true"))
    return n.select("mined", "n_fn", "n_fp", F.when(F.col("n_true") > 0, F.col("n_fn") / F.col("n_true")).alias("fn_rate"), F.when(F.col("mined") > 0, F.col("n_fp") / F.col("mined")).alias("discarded_share"))


def precision_recall(result: DataFrame, exact: DataFrame) -> DataFrame:
    both = exact.select("code_txt", F.lit(1).alias("e")).join(result.select("code_txt", F.lit(1).alias("r")), "code_txt", "full_outer")
    hit = F.count(F.when(F.col("e").isNotNull() & F.col("r").isNotNull(), 1))
    return both.agg(hit.alias("n_hit"), F.count("r").alias("n_result"), F.count("e").alias("n_exact")).select("n_hit", "n_result", "n_exact", (F.col("n_hit") / F.greatest("n_result", F.lit(1))).alias("prec"), (F.col("n_hit") / F.greatest("n_exact", F.lit(1))).alias("recall"))


def fold_ratio(db: GraphDB, folded: folds.Folded) -> DataFrame:
    """rnd, and vertices and edges of originals and folds: what the folds really keep."""
    v, e = db.vertices.agg(F.count("*").alias("v")), db.edges.select("gid", "src", "dst").distinct().agg(F.count("*").alias("e"))
    nodes = folded.snodes.groupBy("rnd").agg(F.count("*").alias("v_fold"))
    edges = folded.sedges.groupBy("rnd").agg(F.count("*").alias("e_fold"))
    return nodes.join(edges, "rnd", "left").crossJoin(F.broadcast(v)).crossJoin(F.broadcast(e)).select("rnd", "v", "v_fold", "e", F.coalesce("e_fold", F.lit(0)).alias("e_fold"), (F.col("v") / F.col("v_fold")).alias("alpha_v"))


def embedding_count(emb: DataFrame) -> DataFrame:
    """pid, n_emb, n_graphs, most: embeddings in all, graphs, and the largest number in one graph."""
    per = emb.groupBy("pid", "gid").agg(F.count("*").alias("n"))
    return per.groupBy("pid").agg(F.sum("n").alias("n_emb"), F.count("*").alias("n_graphs"), F.max("n").alias("most"))


def profile(db: GraphDB) -> DataFrame:
    """One row: graphs, and smallest, average and largest numbers of vertices, edges and labels of a graph."""
    lab = db.vertices.groupBy("gid").agg(F.countDistinct("vl").alias("n_l"))
    g = db.graphs().join(lab, "gid")
    return g.agg(
        F.count("*").alias("n"), F.min("n_v").alias("min_v"), F.round(F.avg("n_v"), 4).alias("avg_v"), F.max("n_v").alias("max_v"),
        F.min("n_e").alias("min_e"), F.round(F.avg("n_e"), 4).alias("avg_e"), F.max("n_e").alias("max_e"), F.max("n_l").alias("max_l"),
    )


def spread(db: GraphDB) -> DataFrame:
    """One row: quartiles, medians and standard deviations of the numbers of vertices and edges of a graph."""
    one = lambda c: [F.percentile(c, 0.25).alias(f"q1_{c}"), F.median(c).alias(f"median_{c}"), F.percentile(c, 0.75).alias(f"q3_{c}"), F.round(F.stddev(c), 6).alias(f"sd_{c}")]
    return db.graphs().agg(*one("n_v"), *one("n_e"))


def estimate(db: GraphDB) -> DataFrame:
    """One row of sketches for planning alone: graphs, labels, and the median and 99th percentile of a graph's vertices, about."""
    v = db.vertices.agg(F.approx_count_distinct("gid").alias("graphs"), F.approx_count_distinct("vl").alias("labels"))
    n = db.vertices.groupBy("gid").agg(F.count("*").alias("n")).agg(F.approx_percentile("n", [0.5, 0.99]).alias("p"))
    return v.crossJoin(n).select("graphs", "labels", F.col("p")[0].alias("median_v"), F.col("p")[1].alias("p99_v"))  # one row each


def linear_fit(df: DataFrame, y: str, x: str) -> DataFrame:
    """slope, intercept and r2 of y over x."""
    return df.agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"))


def density(events: DataFrame, hours: int) -> DataFrame:
    """gid, vid, n_before: events of the same graph in the hours before, itself included."""
    w = Window.partitionBy("gid").orderBy(micros(F.col("ts"))).rangeBetween(-hours * 3600 * 1_000_000, 0)
    return events.select("gid", "vid", F.count("*").over(w).alias("n_before"))


def bound_vs_observed(db: GraphDB, patterns: list[Code], alpha: float, copies: int = 100, share: float = 0.7, seed: int = 42, store=None) -> DataFrame:
    """code_txt, sup, s_low, q, bound, observed: how often, over independent folds of all graphs, a pattern's support
    falls to share x sup or less, beside the closed-form bound at the graphs' smallest keep-probability. Folds in which a
    pattern has no support at all count too."""
    spark = db.spark
    pats = dict(enumerate(patterns))
    ids = match.contains(db.arcs(), pats).select("pid", "gid")
    quota = folds.quota_proportional(db, alpha)
    hist = F.broadcast(spark.createDataFrame([(p, k, m) for p, c in pats.items() for k, m in c.histogram.items()], "pid int, vl int, m int"))
    # the product over a pattern's few labels
    f = ids.join(hist, "pid").join(quota.select("gid", "vl", "x"), ["gid", "vl"]).withColumn("f", bounds.keep_probability_col(F.col("m"), F.col("x")))
    q = f.groupBy("pid", "gid").agg(F.aggregate(F.array_sort(F.collect_list("f")), F.lit(1.0), lambda a, b: a * b).alias("q")).groupBy("pid").agg(F.min("q").alias("q"), F.count("*").alias("sup"))
    every_round = list(range(1, copies + 1))
    table = packed.pack(db, store or Store(spark), seed)
    if table is not None:
        seen = packed.contains(table, pats, every_round, packed.Quota(alpha)).withColumnRenamed("sup", "sup_fold")
    else:
        fold_arcs = folds.fold_database(db, quota, every_round, seed, store=store).arcs()
        seen = match.contains(fold_arcs, pats).groupBy("rnd", "pid").agg(F.count("*").alias("sup_fold"))
    rnds = spark.range(1, copies + 1).select(F.col("id").cast("int").alias("rnd"))
    names = F.broadcast(spark.createDataFrame([(p, c.text) for p, c in pats.items()], "pid int, code_txt string"))
    every = q.join(names, "pid").crossJoin(F.broadcast(rnds)).join(seen, ["rnd", "pid"], "left")
    # the share as it is written: in doubles 0.7 x 90 lies under 63
    low = F.floor(F.col("sup").cast("decimal(19,0)") * F.lit(Decimal(str(share)))).cast("long")
    obs = every.groupBy("code_txt", "sup", "q").agg(F.avg(F.when(F.coalesce("sup_fold", F.lit(0)) <= low, 1.0).otherwise(0.0)).alias("observed"))
    # the bound first: in one select with a rounded q, the name inside the sum would mean the rounded one
    obs = obs.withColumn("bound", F.round(bounds.cdf_column(low, F.col("sup"), F.col("q")), 9))
    return obs.select("code_txt", "sup", low.alias("s_low"), F.round("q", 9).alias("q"), "bound", F.round("observed", 9).alias("observed"))


def timed(run: Callable[[], object], spark=None, budget_s: float | None = None) -> dict:
    """seconds, result and timed_out of a run; beyond the budget its Spark jobs are cancelled."""
    began, box = time.time(), {"timed_out": False}

    def go() -> None:
        try:
            box["result"] = run()
        except Exception as e:  # the run's own failure, or the cancellation below
            box["error"] = e

    if budget_s is None or spark is None:
        box["result"] = run()
        return box | {"seconds": time.time() - began}
    tag = f"timed-{id(box)}"

    def tagged() -> None:
        spark.addTag(tag)
        go()

    t = threading.Thread(target=tagged, daemon=True)
    t.start()
    t.join(budget_s)
    if t.is_alive():
        box["timed_out"] = True
        while t.is_alive():  # a driver loop starts job after job
            spark.interruptTag(tag)
            t.join(0.5)
    elif "error" in box:
        raise box["error"]
    return box | {"seconds": time.time() - began}


def guarantee(patterns: DataFrame, quota: DataFrame, hi: int, lo: int, eps: float, rounds: int, ids: DataFrame | None = None) -> DataFrame:
    """code_txt, q, miss, total_miss, guaranteed: what the closed form says about each pattern at the smallest quotas.

    patterns need code_txt; quota has gid, vl, x. Labels' smallest quota over the graphs is a lower bound for all."""
    from graphfold.functions.codes import parse

    least = {r["vl"]: r["x"] for r in quota.groupBy("vl").agg(F.min("x").alias("x")).collect()}
    rows = []
    for r in patterns.select("code_txt").collect():  # one row per pattern of the result
        q = bounds.keep_probability(parse(r["code_txt"]).histogram, least)
        miss = bounds.miss_bound(hi, lo, q)
        rows.append((r["code_txt"], q, miss, bounds.overall_miss(miss, rounds), bounds.overall_miss(miss, rounds) <= eps))
    return patterns.sparkSession.createDataFrame(rows, "code_txt string, q double, miss double, total_miss double, guaranteed boolean")


def contrast(db: GraphDB, codes: dict[int, Code], classes: DataFrame) -> DataFrame:
    """pid, cls, sup, n: class-conditional support of given patterns."""
    ids = match.contains(db.arcs(), codes).select("pid", "gid")
    n = classes.groupBy("cls").agg(F.count("*").alias("n"))
    got = ids.join(classes, "gid").groupBy("pid", "cls").agg(F.count("*").alias("sup"))
    every = F.broadcast(db.spark.createDataFrame([(p,) for p in codes], "pid int")).crossJoin(n)
    return every.join(got, ["pid", "cls"], "left").select("pid", "cls", F.coalesce("sup", F.lit(0)).alias("sup"), "n")


def contrast_patterns(db: GraphDB, pos: str, neg: str, min_pos: float, max_neg: float, max_edges: int = 2, cfg=None, store=None) -> DataFrame:
    """code_txt, sup_pos, sup_neg: patterns in at least min_pos of one class and at most max_neg of the other.

    Mined in the class of interest (with folds if a config is given), then counted once in the other."""
    from graphfold.plans.engine import direct_mine, mine_patterns, threshold

    own, other = db.with_class(pos), db.with_class(neg)
    r = direct_mine(own, min_pos, max_edges, store=store) if cfg is None else mine_patterns(own, replace(cfg, min_sup=min_pos), store)
    codes = {n.pid: n.code for n in r.accepted}
    if not codes:
        return db.spark.createDataFrame([], "code_txt string, sup_pos long, sup_neg long")
    sup = match.support(match.contains(own.arcs(), codes)).withColumnRenamed("sup", "sup_pos")
    neg_sup = match.support(match.contains(other.arcs(), codes)).withColumnRenamed("sup", "sup_neg")
    names = F.broadcast(db.spark.createDataFrame([(p, c.text) for p, c in codes.items()], "pid int, code_txt string"))
    most = int(max_neg * other.count() + 1e-9)
    out = names.join(sup, "pid").join(neg_sup, "pid", "left").select("code_txt", "sup_pos", F.coalesce("sup_neg", F.lit(0)).alias("sup_neg"))
    return out.where((F.col("sup_neg") <= most) & (F.col("sup_pos") >= threshold(r.n, min_pos)))


def support_cube(supports: DataFrame, dims: list[str], how: str = "cube") -> DataFrame:
    """n and total support over cube, rollup or grouping sets of dimension columns; level_ is the grouping id."""
    g = {"cube": supports.cube, "rollup": supports.rollup}[how](*dims)
    return g.agg(F.count("*").alias("n"), F.sum("sup").alias("total"), F.grouping_id().alias("level_"))


def fold_gain(db: GraphDB, alpha: float, share: float = 1.0, seed: int = 42) -> DataFrame:
    """wedges, wedges_fold, gain: length-2 embeddings before and after a fold. Below 1 folding makes mining dearer.

    share < 1 looks at that share of the graphs, by hash: an estimate for planning."""
    if share < 1:
        h = F.pmod(F.xxhash64(F.lit(seed), "gid"), F.lit(1_000_000))
        db = db.filter_graphs(db.vertices.where(h < int(share * 1_000_000)).select("gid").distinct())
    f = folds.fold_database(db, folds.quota_proportional(db, alpha), [1], seed)
    count = lambda e, a, b: (
        e.select("gid", F.explode(F.array(a, b)).alias("v")).groupBy("gid", "v").agg(F.count("*").alias("d")).agg(F.coalesce(F.sum(F.col("d") * (F.col("d") - 1)), F.lit(0)))
    )
    before = count(db.edges.select("gid", "src", "dst").distinct(), "src", "dst").first()[0]
    after = count(f.sedges, "ssrc", "sdst").first()[0]
    return db.spark.createDataFrame([(before, after, before / after if after else None)], "wedges long, wedges_fold long, gain double")
