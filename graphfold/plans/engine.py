"""Mining with folds: level by level over folded graphs, exact verification on the originals, several rounds.

A node's fate depends on its ancestors and on stored flags alone, so a level-synchronous sweep visits the nodes that a
depth-first walk would, with a few jobs per level in place of one per pattern. The driver holds the lattice of codes;
embeddings, id-lists and memberships stay in tables.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation, Window
from pyspark.sql import functions as F

from graphfold.functions import bounds
from graphfold.functions.codes import Code, all_cores, distinct_core, is_min, relabelled
from graphfold.model import GraphDB, Store
from graphfold.operators import fold as folds
from graphfold.operators import match

STRATEGIES = ("ids_topdown", "ids_bottomup", "noids_bottomup", "noids_topdown")


@dataclass(frozen=True)
class MineConfig:
    """Thresholds are shares of the graphs (float) or counts (int); one of alpha, keep and quota sets the folds' size."""

    min_sup: float | int
    lo_sup: float | int | None = None
    alpha: float | None = None
    keep: int | None = None
    quota: dict[int, int] | None = None
    rounds: int | str = "auto"
    eps: float = 0.05
    theta: float = 0.8
    seed: int = 42
    strategy: str = "ids_topdown"
    round_mode: str = "sequential"
    assign: str = "independent"
    #: verify by lifting folded embeddings and by cores; else by existence on the originals, where all that nothing later
    #: looks at is forgotten after each edge, which has been the faster on every carrier measured
    guided: bool = False
    cores: str = "best"
    #: 0: patterns of one vertex are reported too, as level 0
    min_edges: int = 1
    max_edges: int = 4
    max_vertices: int = 20
    max_embeddings: int | None = None

    def __post_init__(self):
        if self.strategy not in STRATEGIES:
            raise ValueError(f"strategy is one of {STRATEGIES}")
        if sum(x is not None for x in (self.alpha, self.keep, self.quota)) != 1:
            raise ValueError("exactly one of alpha, keep and quota")
        if self.alpha is not None and self.alpha < 1:
            raise ValueError("alpha is at least 1")
        if self.round_mode not in ("sequential", "parallel"):
            raise ValueError("round_mode is sequential or parallel")
        if self.min_edges not in (0, 1):
            raise ValueError("min_edges is 0 or 1")
        if self.cores not in ("best", "all"):
            raise ValueError("cores is best or all")


def threshold(n: int, sup: float | int) -> int:
    """A share of n graphs, rounded up; counts stay."""
    return sup if isinstance(sup, int) else max(1, int(-(-(sup * n - 1e-9) // 1)))


@dataclass
class Node:
    pid: int
    parent: int | None
    code: Code
    status: str = "candidate"
    sup: int | None = None
    first_rnd: int | None = None


@dataclass
class MineResult:
    lattice: dict[str, Node]
    idlists: DataFrame | None
    counters: dict[str, int]
    n: int
    min_sup: int
    spark: object
    seconds: dict[str, float] = field(default_factory=dict)
    found: dict[int, list[str]] = field(default_factory=dict)
    singles: DataFrame | None = None

    @property
    def accepted(self) -> list[Node]:
        return sorted((n for n in self.lattice.values() if n.status in ("accepted", "implied")), key=lambda n: n.code.order)

    def _frame(self, nodes: list[Node]) -> DataFrame:
        parent = {n.pid: n.code.text for n in self.lattice.values()}
        rows = [(n.code.text, parent.get(n.parent), n.code.size, n.status, n.sup, n.first_rnd) for n in nodes]
        return self.spark.createDataFrame(rows, "code_txt string, parent string, level int, status string, sup long, first_rnd int")

    @property
    def patterns(self) -> DataFrame:
        p = self._frame(self.accepted)
        return p if self.singles is None else p.unionByName(self.singles)

    @property
    def table(self) -> DataFrame:
        """The whole lattice: code_txt, parent, level, status, sup, first_rnd."""
        return self._frame(sorted(self.lattice.values(), key=lambda n: n.code.order))

    def leaves(self) -> DataFrame:
        """Accepted patterns of an edge or more without an accepted child."""
        p = self._frame(self.accepted)
        return p.join(p.select(F.col("parent").alias("code_txt")), "code_txt", "left_anti")

    def top(self, k: int, per_level: bool = False) -> DataFrame:
        p = self.patterns
        if not per_level:
            return p.orderBy(F.desc("sup"), "code_txt").limit(k)
        w = Window.partitionBy("level").orderBy(F.desc("sup"), "code_txt")
        return p.withColumn("rn", F.row_number().over(w)).where(F.col("rn") <= k).drop("rn")


def quota_of(db: GraphDB, cfg: MineConfig) -> DataFrame:
    if cfg.alpha is not None:
        return folds.quota_proportional(db, cfg.alpha)
    return folds.quota_constant(db, cfg.keep) if cfg.keep is not None else folds.quota_fixed(db, cfg.quota)


def plan_rounds(cfg: MineConfig, n: int) -> int:
    if isinstance(cfg.rounds, int):
        return cfg.rounds
    hi, lo = threshold(n, cfg.min_sup), threshold(n, cfg.lo_sup if cfg.lo_sup is not None else cfg.min_sup)
    return bounds.rounds_needed(cfg.eps, bounds.miss_bound(hi, lo, cfg.theta))


def single_vertices(db: GraphDB, least: int) -> DataFrame:
    """Patterns of one vertex, like MineResult.patterns: a fold keeps every label of a graph, so they need no fold and no verification."""
    sup = db.vertices.select("gid", "vl").distinct().groupBy("vl").agg(F.count("*").alias("sup")).where(F.col("sup") >= least)
    one = F.concat(F.lit("0:"), F.col("vl")).alias("code_txt")
    return sup.select(one, F.lit(None).cast("string").alias("parent"), F.lit(0).alias("level"), F.lit("accepted").alias("status"), "sup", F.lit(0).alias("first_rnd"))


class Miner:
    """Grows patterns over arcs. Every strategy and the direct miner share it."""

    def __init__(self, db: GraphDB, store: Store, max_edges: int, max_vertices: int, max_embeddings: int | None = None):
        self.db, self.store, self.max_edges, self.max_vertices, self.max_embeddings = db, store, max_edges, max_vertices, max_embeddings
        self.lattice: dict[str, Node] = {}
        self.by_pid: dict[int, Node] = {}
        self.counters = dict.fromkeys(("embeddings", "verifications", "known", "refuted_again", "implied", "by_lift", "by_core", "by_fallback", "mined", "levels"), 0)

    def node(self, code: Code, parent: int | None, rnd: int) -> Node:
        n = self.lattice.get(code.text)
        if n is None:
            n = self.lattice[code.text] = Node(len(self.lattice), parent, code, first_rnd=rnd)
            self.by_pid[n.pid] = n
        return n

    def seed(self, arcs: DataFrame) -> DataFrame:
        """Each arc as a step from nothing: rnd, gid, pid -1, vmap, i, j, li, le, lj."""
        one = "lu < lv or (lu = lv and el % 2 = 0)" if self.db.directed else "lu <= lv"
        return arcs.where(F.expr(one)).select("rnd", "gid", F.lit(-1).alias("pid"), F.array("u", "v").alias("vmap"), F.lit(0).alias("i"), F.lit(1).alias("j"), F.col("lu").alias("li"), F.col("el").alias("le"), F.col("lv").alias("lj"))

    def extend(self, emb: DataFrame, arcs: DataFrame, frontier: list[Node]) -> DataFrame:
        """Embeddings with every one-edge step that the frontier's rightmost paths allow."""
        ways = []
        for n in frontier:
            c = n.code
            ways += [(n.pid, i, j, False) for i, j in c.closing()]
            if len(c.labels) < self.max_vertices:
                ways += [(n.pid, i, len(c.labels), True) for i in c.path]
        parts = []
        for forward in (True, False):
            own = [w[:3] for w in ways if w[3] == forward]
            if not own:
                continue
            more = emb.join(F.broadcast(self.db.spark.createDataFrame(own, "pid int, i int, j int")), "pid").withColumn("u", F.get("vmap", F.col("i")))
            if forward:
                met = more.join(arcs, ["rnd", "gid", "u"]).where(~F.array_contains("vmap", F.col("v"))).withColumn("vmap", F.concat("vmap", F.array("v")))
            else:  # an edge between two vertices that are there is looked up by both, not among all edges of one
                met = more.withColumn("v", F.get("vmap", F.col("j"))).join(arcs, ["rnd", "gid", "u", "v"])
            parts.append(met.select("rnd", "gid", "pid", "vmap", "i", "j", F.col("lu").alias("li"), F.col("el").alias("le"), F.col("lv").alias("lj")))
        return _union(parts)

    def tuples(self, steps: DataFrame, least: int) -> list:
        """Distinct steps with `least` graphs or more in a round: what the driver gets of a level. The rest is counted."""
        key, seen = ["rnd", "pid", "i", "j", "li", "le", "lj"], Observation()
        per = steps.groupBy(*key, "gid").agg(F.count("*").alias("e")).groupBy(*key).agg(F.count("*").alias("sup"), F.sum("e").alias("emb"))
        rows = per.observe(seen, F.sum("emb").alias("emb")).where(F.col("sup") >= least).drop("emb").collect()
        total = seen.get["emb"] or 0
        self.counters["embeddings"] += total
        if self.max_embeddings is not None and total > self.max_embeddings:
            raise RuntimeError(f"a level has {total} embeddings, more than max_embeddings = {self.max_embeddings}; fold harder or raise the thresholds")
        return rows

    def named(self, steps: DataFrame, keep: dict[tuple, int]) -> DataFrame:
        """Steps whose (parent, i, j, li, le, lj) got a pid, as embeddings of it."""
        rows = [(*k, p) for k, p in keep.items()]
        table = F.broadcast(self.db.spark.createDataFrame(rows, "pid int, i int, j int, li int, le int, lj int, new int"))
        return steps.join(table, ["pid", "i", "j", "li", "le", "lj"]).select("rnd", "gid", F.col("new").alias("pid"), "vmap")

    def candidates(self, rows: list, rnd: int) -> tuple[dict[tuple, int], dict[int, dict[int, int]]]:
        """Of a level's frequent steps: those with minimal codes; support by pid and round."""
        keep, sups = {}, {}
        for r in rows:
            key = tuple(r[c] for c in ("pid", "i", "j", "li", "le", "lj"))
            code = (self.by_pid[r["pid"]].code if r["pid"] >= 0 else Code((), self.db.directed)).grown(key[1:])
            if not is_min(code):
                continue
            n = self.node(code, r["pid"] if r["pid"] >= 0 else None, r["rnd"] or rnd)
            n.first_rnd = min(n.first_rnd, r["rnd"])
            keep[key] = n.pid
            sups.setdefault(n.pid, {})[r["rnd"]] = r["sup"]
        return keep, sups


def mine(db: GraphDB, arcs: DataFrame, least: int, max_edges: int, max_vertices: int = 20, store: Store | None = None, max_embeddings: int | None = None) -> tuple[Miner, list[tuple[int, dict[int, dict[int, int]], DataFrame]]]:
    """All patterns of support `least` in any round of arcs, without verification: the miner and (level, supports, embeddings)."""
    m = Miner(db, store or Store(db.spark), max_edges, max_vertices, max_embeddings)
    levels, steps = [], m.seed(arcs)
    for level in range(1, max_edges + 1):
        steps = m.store.cut(steps)
        rows = m.tuples(steps, least)
        keep, sups = m.candidates(rows, 0)
        m.counters["levels"] = level
        if not keep:
            break
        emb = _frequent(m, m.named(steps, keep), sups, least)
        for p, by in sups.items():
            m.by_pid[p].status, m.by_pid[p].sup = "mined", max(by.values())
        levels.append((level, sups, emb))
        if level < max_edges:
            steps = m.extend(emb, arcs, [m.by_pid[p] for p in sups])
    m.counters["mined"] = len(m.lattice)
    return m, levels


def _frequent(m: Miner, emb: DataFrame, sups: dict[int, dict[int, int]], least: int) -> DataFrame:
    """Only (round, pattern) pairs that reach the threshold; with one round all do."""
    rounds = {r for by in sups.values() for r in by}
    if len(rounds) < 2:
        return emb
    ok = F.broadcast(m.db.spark.createDataFrame([(r, p) for p, by in sups.items() for r, s in by.items() if s >= least], "rnd int, pid int"))
    return emb.join(ok, ["rnd", "pid"], "left_semi").select("rnd", "gid", "pid", "vmap")


def direct_mine(db: GraphDB, min_sup: float | int, max_edges: int, max_vertices: int = 20, store: Store | None = None, max_embeddings: int | None = None, min_edges: int = 1) -> MineResult:
    """The miner on the original graphs: the exact answer, and the baseline that folds are compared with."""
    began, n = time.time(), db.count()
    least, store = threshold(n, min_sup), store or Store(db.spark)
    m, _ = mine(db, store.cut(db.arcs()), least, max_edges, max_vertices, store, max_embeddings)
    for node in m.lattice.values():
        node.status, node.first_rnd = "accepted", 0
    return MineResult(m.lattice, None, m.counters, n, least, db.spark, {"mine": time.time() - began}, singles=None if min_edges else single_vertices(db, least))


class Verifier:
    """Exact supports of patterns on the originals, with or without the folds as guides."""

    def __init__(self, m: Miner, arcs: DataFrame, fold_arcs: DataFrame | None, members: DataFrame | None, cfg: MineConfig, min_sup: int):
        self.m, self.arcs, self.fold_arcs, self.members, self.cfg, self.least = m, arcs, fold_arcs, members, cfg, min_sup

    def ids(self, nodes: list[Node], emb: DataFrame | None, within: DataFrame | None = None) -> DataFrame:
        """pid, gid: all graphs that hold the patterns. within: exact id-lists (pid = the parents') that bound them."""
        patterns = {n.pid: n.code for n in nodes}
        spark, store = self.m.db.spark, self.m.store
        bound = None
        if within is not None and all(n.parent is not None for n in nodes):
            parents = F.broadcast(spark.createDataFrame([(n.pid, n.parent) for n in nodes], "new int, pid int"))
            bound = within.join(parents, "pid").select(F.col("new").alias("pid"), "gid")
        if not self.cfg.guided or emb is None or self.fold_arcs is None:
            return match.contains(self.arcs, patterns, bound).select("pid", "gid")
        own = emb.where(F.col("pid").isin(list(patterns)))
        maybe = self.not_absent(patterns)
        if bound is not None:
            maybe = maybe.join(bound, ["pid", "gid"], "left_semi")
        yes = match.lifted(self.arcs, self.members, own, patterns).withColumn("lifted", F.lit(True))
        both = store.cut(maybe.select("pid", "gid").join(yes, ["pid", "gid"], "full_outer").select("pid", "gid", F.coalesce("lifted", F.lit(False)).alias("lifted")))
        n = {r["lifted"]: r["count"] for r in both.groupBy("lifted").count().collect()}
        # pairs that a core settles are those looked at less what is lifted or left
        self.m.counters["by_lift"] += n.get(True, 0)
        self.m.counters["by_fallback"] += n.get(False, 0)
        self.m.counters["by_core"] += (len(patterns) * self.m.n if bound is None else bound.count()) - n.get(True, 0) - n.get(False, 0)
        sure = both.where("lifted").select("pid", "gid")
        return sure.union(match.contains(self.arcs, patterns, both.where("not lifted")).select("pid", "gid")).distinct() if n.get(False) else sure

    def not_absent(self, patterns: dict[int, Code]) -> DataFrame:
        """pid, gid of graphs whose folds hold the pattern's core(s) without repeated labels; in all other graphs the
        pattern can't be, since such a core survives every fold."""
        spark, cores, of = self.m.db.spark, {}, []
        for p, c in patterns.items():
            for vs, es in [distinct_core(c)] if self.cfg.cores == "best" else all_cores(c):
                if es:
                    core = relabelled(c, vs, es)
                    of.append((p, cores.setdefault(core.text, (len(cores), core))[0], -1))
                else:
                    of.append((p, -1, c.labels[vs[0]]))
        need = F.broadcast(spark.createDataFrame(of, "pid int, core int, vl int"))
        edges = match.contains(self.fold_arcs, dict(cores.values())).select(F.col("pid").alias("core"), "gid").distinct()
        single = self.m.db.vertices.join(F.broadcast(need.where("core < 0").select("vl").distinct()), "vl", "left_semi").select("vl", "gid").distinct()
        met = need.where("core >= 0").join(edges, "core").select("pid", "gid").unionByName(need.where("core < 0").join(single, "vl").select("pid", "gid"))
        want = F.broadcast(need.groupBy("pid").agg(F.count("*").alias("want")))
        return met.groupBy("pid", "gid").agg(F.count("*").alias("got")).join(want, "pid").where("got >= want").select("pid", "gid")

    def decide(self, nodes: list[Node], emb: DataFrame | None, within: DataFrame | None, rnd: int) -> DataFrame | None:
        """Verifies, sets status and support; returns the id-lists of what was accepted."""
        if not nodes:
            return None
        self.m.counters["verifications"] += len(nodes)
        ids = self.m.store.cut(self.ids(nodes, emb, within))
        sup = {r["pid"]: r["sup"] for r in match.support(ids).collect()}
        for n in nodes:
            n.sup = sup.get(n.pid, 0)
            n.status = "accepted" if n.sup >= self.least else "refuted"
        good = [n.pid for n in nodes if n.status == "accepted"]
        return ids.where(F.col("pid").isin(good)) if good else None


def _union(parts: list[DataFrame]) -> DataFrame | None:
    whole = None
    for p in parts:
        whole = p if whole is None else whole.unionByName(p)
    return whole


def mine_patterns(db: GraphDB, cfg: MineConfig, store: Store | None = None) -> MineResult:
    """Frequent patterns by folds. Each is verified exactly, so none is false; each true pattern whose keep-probability
    is theta or more is missed with probability eps at most if rounds is 'auto'."""
    began, store = time.time(), store or Store(db.spark)
    n = db.count()
    hi = threshold(n, cfg.min_sup)
    lo = threshold(n, cfg.lo_sup) if cfg.lo_sup is not None else hi
    if lo > hi:
        raise ValueError("lo_sup is at most min_sup")
    t = plan_rounds(cfg, n)
    m = Miner(db, store, cfg.max_edges, cfg.max_vertices, cfg.max_embeddings)
    m.n = n
    arcs = store.cut(db.arcs())
    quota = store.cut(quota_of(db, cfg))
    idlists: list[DataFrame] = []
    result = MineResult(m.lattice, None, m.counters, n, hi, db.spark, singles=None if cfg.min_edges else single_vertices(db, hi))
    groups = [[r] for r in range(1, t + 1)] if cfg.round_mode == "sequential" else [list(range(1, t + 1))]
    for rounds in groups:
        f = folds.fold_database(db, quota, rounds, cfg.seed, cfg.assign, store)
        fold_arcs = store.cut(f.arcs())
        v = Verifier(m, arcs, fold_arcs, f.members, cfg, hi)
        if cfg.strategy.endswith("topdown"):
            _sweep(m, v, fold_arcs, lo, rounds, idlists, use_ids=cfg.strategy == "ids_topdown")
        else:
            _mine_then_verify(m, v, fold_arcs, lo, rounds, idlists, use_ids=cfg.strategy == "ids_bottomup")
        result.found[rounds[-1]] = [x.code.text for x in result.accepted]
    result.idlists = _union(idlists)
    result.seconds["total"] = time.time() - began
    return result


def _sweep(m: Miner, v: Verifier, arcs: DataFrame, lo: int, rounds: list[int], idlists: list[DataFrame], use_ids: bool) -> None:
    """Top-down: a pattern is verified where it is found; refuted ones are neither grown nor tried again; with id-lists
    its graphs are cut down to the exact list, at once and in later rounds before support is counted."""
    steps, last = m.seed(arcs), None
    for level in range(1, m.max_edges + 1):
        steps = m.store.cut(steps)
        m.store.free(last)
        last = steps
        rows = m.tuples(steps, lo)
        keep, sups = m.candidates(rows, rounds[0])
        m.counters["levels"] = max(m.counters["levels"], level)
        known = {p for p in sups if m.by_pid[p].status == "accepted"}
        m.counters["refuted_again"] += sum(m.by_pid[p].status == "refuted" for p in sups)
        m.counters["known"] += len(known)
        new = [m.by_pid[p] for p in sups if m.by_pid[p].status == "candidate"]
        keep = {k: p for k, p in keep.items() if m.by_pid[p].status != "refuted"}
        if not keep:
            return
        # named by a small table from what is written already, so it is not written again
        emb = _frequent(m, m.named(steps, keep), {p: s for p, s in sups.items() if p in set(keep.values())}, lo)
        own = _union(idlists) if use_ids else None
        if known and use_ids:
            # stored lists first: what lies outside them can't hold a descendant either
            old = emb.where(F.col("pid").isin(list(known))).join(own.where(F.col("pid").isin(list(known))), ["pid", "gid"], "left_semi")
            left = {(r["rnd"], r["pid"]) for r in old.select("rnd", "pid", "gid").distinct().groupBy("rnd", "pid").count().where(F.col("count") >= lo).collect()}
            if left:
                ok = F.broadcast(m.db.spark.createDataFrame(list(left), "rnd int, pid int"))
                old = old.join(ok, ["rnd", "pid"], "left_semi").select("rnd", "gid", "pid", "vmap")
            known = {p for _, p in left}
        else:
            old = emb.where(F.col("pid").isin(list(known)))
        got = v.decide(new, emb, own, rounds[0]) if new else None
        fresh = [n.pid for n in new if n.status == "accepted"]
        cur = emb.where(F.col("pid").isin(fresh))
        if got is not None and use_ids:
            idlists.append(got)
            cur = cur.join(got, ["pid", "gid"], "left_semi").select("rnd", "gid", "pid", "vmap")
        elif got is not None:
            idlists.append(got)
        frontier = [m.by_pid[p] for p in sorted(known | set(fresh))]
        if not frontier or level == m.max_edges:
            m.store.free(steps)
            return
        nxt = old.select("rnd", "gid", "pid", "vmap").unionByName(cur.select("rnd", "gid", "pid", "vmap")) if known else cur.select("rnd", "gid", "pid", "vmap")
        steps = m.extend(nxt, arcs, frontier)


def _mine_then_verify(m: Miner, v: Verifier, arcs: DataFrame, lo: int, rounds: list[int], idlists: list[DataFrame], use_ids: bool) -> None:
    """Bottom-up: a round's folds are mined in full, then the deepest patterns are verified first. An accepted pattern
    certifies its ancestors; with id-lists these are verified too, for their lists help in the next round."""
    steps, levels = m.seed(arcs), []
    for level in range(1, m.max_edges + 1):
        steps = m.store.cut(steps)
        rows = m.tuples(steps, lo)
        keep, sups = m.candidates(rows, rounds[0])
        m.counters["levels"] = max(m.counters["levels"], level)
        if use_ids:
            keep = {k: p for k, p in keep.items() if m.by_pid[p].status != "refuted"}
        if not keep:
            break
        pids = set(keep.values())
        emb = m.store.cut(_frequent(m, m.named(steps, keep), {p: s for p, s in sups.items() if p in pids}, lo))
        listed = [p for p in pids if m.by_pid[p].status == "accepted"] if use_ids else []
        nxt = emb
        if listed:
            own = _union(idlists).where(F.col("pid").isin(listed))
            nxt = emb.where(~F.col("pid").isin(listed)).unionByName(emb.where(F.col("pid").isin(listed)).join(own, ["pid", "gid"], "left_semi").select("rnd", "gid", "pid", "vmap"))
        levels.append((pids, emb))
        m.store.free(steps)
        if level < m.max_edges:
            steps = m.extend(nxt, arcs, [m.by_pid[p] for p in pids])
    for pids, emb in reversed(levels):
        nodes = [m.by_pid[p] for p in sorted(pids)]
        m.counters["known"] += sum(n.status in ("accepted", "implied") for n in nodes)
        m.counters["refuted_again"] += sum(n.status == "refuted" for n in nodes)
        todo = [n for n in nodes if n.status == "candidate" or (use_ids and n.status == "implied")]
        got = v.decide(todo, emb, None, rounds[0])
        if got is not None:
            idlists.append(got)
        for n in nodes:
            if n.status in ("accepted", "implied") and not use_ids:
                p = n.parent
                while p is not None and m.by_pid[p].status == "candidate":
                    m.by_pid[p].status = "implied"
                    m.counters["implied"] += 1
                    p = m.by_pid[p].parent


def verify_patterns(db: GraphDB, codes: list[Code], min_sup: float | int, order: str = "top_down", guided: bool = False, folded: folds.Folded | None = None, cores: str = "best", store: Store | None = None) -> tuple[dict[str, Node], dict[str, int]]:
    """Verdicts on given patterns after mining. top_down: one that fails takes all patterns grown from it along;
    bottom_up: one that passes certifies the patterns it was grown from. Statuses: accepted, implied, refuted."""
    store = store or Store(db.spark)
    m = Miner(db, store, max((c.size for c in codes), default=1), 20)
    m.n = db.count()
    for c in sorted(codes, key=lambda c: c.size):
        up = m.lattice.get(Code(c.edges[:-1], c.directed).text) if c.size > 1 else None
        m.node(c, up.pid if up else None, 0)
    cfg = MineConfig(min_sup, alpha=1.0, guided=guided, cores=cores, rounds=1)
    arcs = store.cut(db.arcs())
    fold_arcs = store.cut(folded.arcs()) if folded else None
    v = Verifier(m, arcs, fold_arcs, folded.members if folded else None, cfg, threshold(m.n, min_sup))
    sizes = sorted({n.code.size for n in m.lattice.values()}, reverse=order == "bottom_up")
    for size in sizes:
        nodes = [n for n in m.lattice.values() if n.code.size == size]
        if order == "top_down":
            for n in nodes:
                if n.parent is not None and m.by_pid[n.parent].status == "refuted":
                    n.status = "refuted"
        todo = [n for n in nodes if n.status == "candidate"]
        emb = match.embeddings(fold_arcs, {n.pid: n.code for n in todo}) if guided and folded and todo else None
        v.decide(todo, emb, None, 0)
        if order == "bottom_up":
            for n in nodes:
                p = n.parent if n.status in ("accepted", "implied") else None
                while p is not None and m.by_pid[p].status == "candidate":
                    m.by_pid[p].status = "implied"
                    m.counters["implied"] += 1
                    p = m.by_pid[p].parent
    return m.lattice, m.counters
