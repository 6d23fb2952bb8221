"""The miners of `engine` over packed graphs: the same lattice, statuses and counters, with counts alone leaving the tasks.

A level takes one pass over the packed table, in which the embeddings of the levels before are made anew; nothing but
the packed table is written."""

from __future__ import annotations

import time

from pyspark.sql import Observation
from pyspark.sql import functions as F

from graphfold.model import GraphDB
from graphfold.operators.packed import Level, Quota, Table, Walk, contains, trie
from graphfold.plans import engine
from graphfold.plans.engine import MineConfig, Miner, MineResult, Node, threshold


class PackedMiner(Miner):
    def __init__(self, db: GraphDB, table: Table, quota: Quota | None, max_edges: int, max_vertices: int, max_embeddings: int | None = None, exact: bool = True):
        super().__init__(db, None, max_edges, max_vertices, max_embeddings)
        self.table, self.quota, self.n, self.exact = table, quota, table.n, exact or max_embeddings is not None

    def ways(self, frontier: list[Node]) -> list[tuple[int, int, int, bool]]:
        out = []
        for n in frontier:
            c = n.code
            out += [(n.pid, i, j, False) for i, j in c.closing()]
            if len(c.labels) < self.max_vertices:
                out += [(n.pid, i, len(c.labels), True) for i in c.path]
        return out

    def lists(self, levels: list[Level]) -> tuple[list[Level], dict[int, int]] | None:
        pids = {p for level in levels for p in level.listed}
        return trie({p: self.by_pid[p].code for p in pids}) if pids else None

    def frequent(self, rounds: list[int], levels: list[Level], ways: list | None, least: int) -> list[dict]:
        """Miner.tuples of the steps after some levels."""
        walk, seen = Walk(self.table, rounds, self.quota, levels, ways, ways is None, lists=self.lists(levels), exact=self.exact), Observation()
        rows = walk.counts().observe(seen, F.sum("emb").alias("emb")).where(F.col("sup") >= least).collect()
        total = seen.get["emb"] or 0
        self.counters["embeddings"] += total if self.exact else 0
        if self.max_embeddings is not None and total > self.max_embeddings:
            raise RuntimeError(f"a level has {total} embeddings, more than max_embeddings = {self.max_embeddings}; fold harder or raise the thresholds")
        out = []
        for r in rows:
            w, le, lj = walk.split(r["key"])
            pid, i, j = (-1, 0, 1) if ways is None else ways[w][:3]
            out.append({"rnd": r["rnd"], "pid": pid, "i": i, "j": j, "li": w if ways is None else self.by_pid[pid].code.labels[i], "le": le, "lj": lj, "sup": r["sup"]})
        return out

    def level(self, ways: list | None, keep: dict[tuple, int], allow: dict[int, set[int]] | None, listed: set[int]) -> Level:
        way = {w[:3]: k for k, w in enumerate(ways or ())}
        return Level(ways, {(way[p, i, j] if ways is not None else li, le, lj): new for (p, i, j, li, le, lj), new in keep.items()}, allow, frozenset(listed))

    def within(self, rounds: list[int], levels: list[Level], pids: set[int], least: int) -> set[tuple[int, int]]:
        """(round, pattern) with `least` graphs that hold the pattern at the end of the levels."""
        walk = Walk(self.table, rounds, self.quota, levels, ends=frozenset(pids), lists=self.lists(levels))
        return {(r["rnd"], r["key"]) for r in walk.counts().where(F.col("sup") >= least).collect()}

    def supports(self, nodes: list[Node]) -> dict[int, int]:
        known = self.table.known
        new = {n.pid: n.code for n in nodes if n.code.text not in known}
        if new:
            sup = {r["pid"]: r["sup"] for r in contains(self.table, new, [0], None).collect()}
            known.update({c.text: sup.get(p, 0) for p, c in new.items()})
        return {n.pid: known[n.code.text] for n in nodes}

    def decide(self, nodes: list[Node], sup: dict[int, int], least: int) -> None:
        self.counters["verifications"] += len(nodes)
        for n in nodes:
            n.sup = sup.get(n.pid, 0)
            n.status = "accepted" if n.sup >= least else "refuted"


def _allowed(rounds: list[int], sups: dict[int, dict[int, int]]) -> dict[int, set[int]]:
    """Patterns by round; where one round alone has any, the others are not looked at (engine._frequent)."""
    if len({r for by in sups.values() for r in by}) < 2:
        return {r: set(sups) for r in rounds}
    return {r: {p for p, by in sups.items() if r in by} for r in rounds}


def direct_mine(db: GraphDB, table: Table | None, min_sup: float | int, max_edges: int, max_vertices: int = 20) -> MineResult:
    """engine.direct_mine over packed graphs; without a table by the joins."""
    if table is None:
        return engine.direct_mine(db, min_sup, max_edges, max_vertices)
    began = time.time()
    least = threshold(table.n, min_sup)
    m, levels, ways = PackedMiner(db, table, None, max_edges, max_vertices), [], None
    for level in range(1, max_edges + 1):
        keep, sups = m.candidates(m.frequent([0], levels, ways, least), 0)
        m.counters["levels"] = level
        if not keep:
            break
        for p, by in sups.items():
            m.by_pid[p].status, m.by_pid[p].sup, m.by_pid[p].first_rnd = "accepted", max(by.values()), 0
        levels.append(m.level(ways, keep, None, set()))
        ways = m.ways([m.by_pid[p] for p in sups])
    m.counters["mined"] = len(m.lattice)
    return MineResult(m.lattice, None, m.counters, table.n, least, db.spark, {"mine": time.time() - began})


def mine_patterns(db: GraphDB, table: Table | None, cfg: MineConfig, exact: bool = True) -> MineResult:
    """engine.mine_patterns over packed graphs, without id-lists in the result. No table, or lifting: by the joins.

    exact: embeddings are counted, and not only the graphs that hold some."""
    if table is None or cfg.guided or cfg.min_edges == 0:
        return engine.mine_patterns(db, cfg)
    began, n = time.time(), table.n
    hi = threshold(n, cfg.min_sup)
    lo = threshold(n, cfg.lo_sup) if cfg.lo_sup is not None else hi
    if lo > hi:
        raise ValueError("lo_sup is at most min_sup")
    if cfg.seed != table.seed:
        raise ValueError("the table is packed for another seed")
    t = engine.plan_rounds(cfg, n)
    m = PackedMiner(db, table, Quota(cfg.alpha, cfg.keep, cfg.quota, cfg.assign), cfg.max_edges, cfg.max_vertices, cfg.max_embeddings, exact)
    result = MineResult(m.lattice, None, m.counters, n, hi, db.spark)
    for rounds in [[r] for r in range(1, t + 1)] if cfg.round_mode == "sequential" else [list(range(1, t + 1))]:
        if cfg.strategy.endswith("topdown"):
            _sweep(m, lo, hi, rounds, cfg.strategy == "ids_topdown")
        else:
            _mine_then_verify(m, lo, hi, rounds, cfg.strategy == "ids_bottomup")
        result.found[rounds[-1]] = [x.code.text for x in result.accepted]
    result.seconds["total"] = time.time() - began
    return result


def _sweep(m: PackedMiner, lo: int, hi: int, rounds: list[int], use_ids: bool) -> None:
    """engine._sweep."""
    levels, ways = [], None
    for level in range(1, m.max_edges + 1):
        keep, sups = m.candidates(m.frequent(rounds, levels, ways, lo), rounds[0])
        m.counters["levels"] = max(m.counters["levels"], level)
        known = {p for p in sups if m.by_pid[p].status == "accepted"}
        m.counters["refuted_again"] += sum(m.by_pid[p].status == "refuted" for p in sups)
        m.counters["known"] += len(known)
        new = [m.by_pid[p] for p in sups if m.by_pid[p].status == "candidate"]
        keep = {k: p for k, p in keep.items() if m.by_pid[p].status != "refuted"}
        if not keep:
            return
        allow = _allowed(rounds, {p: s for p, s in sups.items() if p in set(keep.values())})
        if known and use_ids and level < m.max_edges:
            old = m.level(ways, {k: p for k, p in keep.items() if p in known}, allow, known)
            left = m.within(rounds, [*levels, old], known, lo)
            known = {p for _, p in left}
            allow = {r: {p for p in own if m.by_pid[p].status == "candidate" or (r, p) in left} for r, own in allow.items()}
        m.decide(new, m.supports(new), hi) if new else None
        going = known | {n.pid for n in new if n.status == "accepted"}
        if not going or level == m.max_edges:
            return
        levels.append(m.level(ways, {k: p for k, p in keep.items() if p in going}, allow, going if use_ids else set()))
        ways = m.ways([m.by_pid[p] for p in sorted(going)])


def _mine_then_verify(m: PackedMiner, lo: int, hi: int, rounds: list[int], use_ids: bool) -> None:
    """engine._mine_then_verify; the supports of all levels are counted in one pass."""
    levels, ways, found = [], None, []
    for level in range(1, m.max_edges + 1):
        keep, sups = m.candidates(m.frequent(rounds, levels, ways, lo), rounds[0])
        m.counters["levels"] = max(m.counters["levels"], level)
        if use_ids:
            keep = {k: p for k, p in keep.items() if m.by_pid[p].status != "refuted"}
        if not keep:
            break
        pids = set(keep.values())
        listed = {p for p in pids if m.by_pid[p].status == "accepted"} if use_ids else set()
        found.append(pids)
        levels.append(m.level(ways, keep, _allowed(rounds, {p: s for p, s in sups.items() if p in pids}), listed))
        ways = m.ways([m.by_pid[p] for p in pids])
    open_ = lambda n: n.status == "candidate" or (use_ids and n.status == "implied")
    sup = m.supports([m.by_pid[p] for pids in found for p in sorted(pids) if open_(m.by_pid[p])])
    for pids in reversed(found):
        nodes = [m.by_pid[p] for p in sorted(pids)]
        m.counters["known"] += sum(n.status in ("accepted", "implied") for n in nodes)
        m.counters["refuted_again"] += sum(n.status == "refuted" for n in nodes)
        m.decide([n for n in nodes if open_(n)], sup, hi)
        for n in nodes:
            if n.status in ("accepted", "implied") and not use_ids:
                p = n.parent
                while p is not None and m.by_pid[p].status == "candidate":
                    m.by_pid[p].status = "implied"
                    m.counters["implied"] += 1
                    p = m.by_pid[p].parent
