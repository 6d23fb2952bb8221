"""Tuning loops, baselines and the experiment series, each returning a small table of counters and seconds."""

from __future__ import annotations

import time
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphfold.functions import bounds
from graphfold.model import GraphDB, Store
from graphfold.operators.packed import Table, connected_parts, pack
from graphfold.plans import engine, measures, packed
from graphfold.plans.engine import MineConfig, mine_patterns
from graphfold.sources import adapters

RUN = "setting string, strategy string, lo_sup int, alpha double, rounds int, n_result int, n_refuted int, embeddings long, verifications long, seconds double"


def _row(setting: str, cfg: MineConfig, r: engine.MineResult, rounds: int) -> tuple:
    lo = engine.threshold(r.n, cfg.lo_sup if cfg.lo_sup is not None else cfg.min_sup)
    refuted = sum(n.status == "refuted" for n in r.lattice.values())
    return (setting, cfg.strategy, lo, cfg.alpha, rounds, len(r.accepted), refuted, int(r.counters["embeddings"]), int(r.counters["verifications"]), round(r.seconds["total"], 3))


def packed_for(db: GraphDB, cfg: MineConfig, store: Store) -> Table | None:
    """The graphs packed once for all runs over them; none where a graph is too large for a task, which the joins take."""
    return pack(db, store, cfg.seed, cfg.rounds if isinstance(cfg.rounds, int) else 0)


def strategies(db: GraphDB, cfg: MineConfig, los: list[float], names: tuple[str, ...] = engine.STRATEGIES, alphas: tuple[float, ...] = (), exact: bool = True) -> DataFrame:
    """Every strategy at every lowered threshold, at one ratio or several; the graphs are packed once. Without `exact`
    embeddings are not counted, only the graphs that hold some."""
    rows, table = [], packed_for(db, cfg, Store(db.spark))
    for a in alphas or (cfg.alpha,):
        for lo in los:
            for s in names:
                c = replace(cfg, strategy=s, lo_sup=lo, alpha=a)
                r = packed.mine_patterns(db, table, c, exact)
                rows.append(_row(f"lo={lo}", c, r, engine.plan_rounds(c, r.n)))
    return db.spark.createDataFrame(rows, RUN)


def output_curve(db: GraphDB, cfg: MineConfig, los: list[float]) -> DataFrame:
    """lo_sup, mined, discarded, accepted: how many patterns the folds show, and what verification leaves of them."""
    runs = strategies(db, cfg, los, (cfg.strategy,), exact=False)
    return runs.select("lo_sup", (F.col("n_result") + F.col("n_refuted")).alias("mined"), F.col("n_refuted").alias("discarded"), F.col("n_result").alias("accepted"))


def size_sweep(db: GraphDB, cfg: MineConfig, sizes: list[int | None], budget_s: float | None = None) -> DataFrame:
    """Graphs cut into connected parts of at most each size (None: not cut), mined directly and with folds; every size
    takes all vertices of all graphs. A direct run over its budget is cut short."""
    rows, store, one = [], Store(db.spark), replace(cfg, rounds=1)
    whole = packed_for(db, one, store)
    for size in sizes:
        part, table = db, whole
        own = None
        if size is not None and whole is None:
            part = adapters.connected_parts(db, size, cfg.seed)
            own = store.cut(part.edges)
            part = replace(part, edges=own)
        elif size is not None:
            table = connected_parts(whole, size, cfg.seed, store)
            own = table.rows
        d = measures.timed(lambda p=part, t=table: packed.direct_mine(p, t, cfg.min_sup, cfg.max_edges), db.spark, budget_s)
        f = measures.timed(lambda p=part, t=table: packed.mine_patterns(p, t, one))
        emb = lambda x: int(x["result"].counters["embeddings"]) if x.get("result") else None
        rows.append((size, round(d["seconds"], 3), d["timed_out"], emb(d), round(f["seconds"], 3), emb(f), len(f["result"].accepted)))
        store.free(own)
    return db.spark.createDataFrame(rows, "size int, direct_s double, direct_timed_out boolean, direct_embeddings long, folded_s double, folded_embeddings long, n_result int")


def lo_sup_schedule(spark, min_sup: float | int, n: int, eps: float, theta: float, grid: list[float | int]) -> DataFrame:
    """lo_sup, miss, rounds by the closed form."""
    rows = [(lo, round(m, 9), t) for lo, m, t in bounds.schedule(min_sup, n, eps, theta, grid)]
    return spark.createDataFrame(rows, "lo_sup int, miss double, rounds int")


def tune_lo_sup(db: GraphDB, cfg: MineConfig, grid: list[float], most_rounds: int = 8) -> DataFrame:
    """Seconds over the lowered threshold, with the rounds that the guarantee takes at each; the first row is best.

    Settings that take more than most_rounds are listed with their rounds and without a time."""
    rows, n = [], db.count()
    for lo, _, t in bounds.schedule(cfg.min_sup, n, cfg.eps, cfg.theta, grid):
        s = None
        if t is not None and t <= most_rounds:
            began = time.time()
            mine_patterns(db, replace(cfg, lo_sup=lo, rounds=t))
            s = round(time.time() - began, 3)
        rows.append((lo, t, s))
    return db.spark.createDataFrame(rows, "lo_sup int, rounds int, seconds double").orderBy(F.asc_nulls_last("seconds"))


def tune_alpha(db: GraphDB, cfg: MineConfig, alphas: list[float], grid: list[float]) -> DataFrame:
    """The best time of tune_lo_sup for each ratio."""
    rows = []
    for a in alphas:
        best = tune_lo_sup(db, replace(cfg, alpha=a), grid).first()
        rows.append((float(a), best["lo_sup"], best["rounds"], best["seconds"]))
    return db.spark.createDataFrame(rows, "alpha double, lo_sup int, rounds int, seconds double").orderBy(F.asc_nulls_last("seconds"))


def scalability(spark, sizes: list[int], cfg: MineConfig, t: int = 100, seeds: int = 50, i: int = 5, v: int = 5, e: int = 1) -> tuple[DataFrame, DataFrame]:
    """Seconds over the number of generated graphs, and the straight line through them."""
    from graphfold.sources import synthetic

    rows = []
    for n in sizes:
        db = synthetic.synthetic(spark, n, t, seeds, i, v, e)
        r = mine_patterns(db, cfg)
        rows.append((n, len(r.accepted), round(r.seconds["total"], 3)))
    df = spark.createDataFrame(rows, "n int, n_result int, seconds double")
    return df, measures.linear_fit(df, "seconds", "n")


def sample_transactions(db: GraphDB, share: float, seed: int = 42) -> GraphDB:
    """The baseline that reduces across graphs: a hash sample of whole graphs."""
    h = F.pmod(F.xxhash64(F.lit(seed), F.col("gid")), F.lit(1_000_000))
    return db.filter_graphs(db.vertices.where(h < int(share * 1_000_000)).select("gid").distinct())


def label_itemsets(db: GraphDB, min_share: float) -> DataFrame:
    """The baseline that compresses across graphs: frequent sets of labels, by a prefix tree over graphs."""
    from pyspark.ml.fpm import FPGrowth

    sets = db.vertices.groupBy("gid").agg(F.sort_array(F.collect_set("vl")).alias("items"))
    return FPGrowth(minSupport=min_share, minConfidence=1.0, itemsCol="items").fit(sets).freqItemsets.select(F.sort_array("items").alias("items"), "freq")


def combine_sorted(rounds: list[DataFrame]) -> DataFrame:
    """Independent rounds' results as one: each code once, in order."""
    whole = rounds[0]
    for r in rounds[1:]:
        whole = whole.unionByName(r)
    return whole.dropDuplicates(["code_txt"]).orderBy("code_txt")


def independent_rounds(db: GraphDB, cfg: MineConfig) -> list[DataFrame]:
    """Each round on its own with the seed moved on, nothing shared: the baseline of the shared lattice."""
    out = []
    for r in range(1, engine.plan_rounds(cfg, db.count()) + 1):
        out.append(mine_patterns(db, replace(cfg, rounds=1, seed=cfg.seed + r - 1)).patterns.withColumn("rnd", F.lit(r)))
    return out


def pattern_report(db: GraphDB, code_txt: str) -> DataFrame:
    """A pattern as its list of edges with label names."""
    from graphfold.functions.codes import parse

    c = parse(code_txt, db.directed)
    name = lambda x: db.vlabels[x - 1] if 0 < x <= len(db.vlabels) else str(x)
    edge = lambda x: db.elabels[x // 2 - 1] if 0 < x // 2 <= len(db.elabels) else str(x)
    rows = [(k, f"{i}:{name(li)}", edge(le), f"{j}:{name(lj)}") for k, (i, j, li, le, lj) in enumerate(c.edges)]
    return db.spark.createDataFrame(rows, "step int, from_vertex string, edge string, to_vertex string")
