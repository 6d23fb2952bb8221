import random

import pytest
from pyspark.sql import functions as F

from graphfold.functions.codes import min_code, parse
from graphfold.model import GraphDB
from graphfold.operators import fold as folds
from graphfold.operators import idlist, match
from graphfold.plans import engine, measures
from graphfold.plans.engine import STRATEGIES, MineConfig, direct_mine, mine_patterns
from graphfold.sources import adapters, synthetic
from tests import brute


def make(spark, graphs: dict, directed=False) -> GraphDB:
    """graphs: gid -> (labels by vertex, edges (a, b, label))"""
    v = [(g, x, lab) for g, (labels, _) in graphs.items() for x, lab in labels.items()]
    e = [(g, *((a, b) if directed else sorted((a, b))), el) for g, (_, edges) in graphs.items() for a, b, el in edges]
    return GraphDB(spark.createDataFrame(v, "gid long, vid long, vl int"), spark.createDataFrame(e, "gid long, src long, dst long, el int"), ("a", "b", "c"), ("r", "s"), directed)


def tiny(seed: int, n: int = 4) -> dict:
    rng, out = random.Random(seed), {}
    for g in range(n):
        size = rng.randint(3, 6)
        labels = {v: rng.randint(1, 2) for v in range(size)}
        edges = {(rng.randint(0, v - 1), v): rng.randint(1, 2) for v in range(1, size)}
        a, b = sorted(rng.sample(range(size), 2))
        edges.setdefault((a, b), 1)
        out[g] = (labels, [(a, b, x) for (a, b), x in edges.items()])
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_direct_miner_is_brute_force(spark, seed):
    graphs = tiny(seed)
    want = brute.supports({g: (lab, [(a, b, 2 * x) for a, b, x in e]) for g, (lab, e) in graphs.items()}, 3)
    r = direct_mine(make(spark, graphs), 1, 3)
    assert {n.code.text: r2.sup for n in r.accepted for r2 in [n]}.keys() == want.keys()
    arcs = make(spark, graphs).arcs()
    codes = {n.pid: n.code for n in r.accepted}
    sup = {codes[x["pid"]].text: x["sup"] for x in match.support(match.contains(arcs, codes)).collect()}
    assert sup == want


def test_lost_and_fake_patterns(spark):
    """Gluing both ends of a path loses it; gluing two vertices makes a path that no graph has."""
    lost = make(spark, {1: ({1: 1, 2: 2, 3: 1}, [(1, 2, 1), (3, 2, 1)])})
    quota = folds.quota_fixed(lost, {1: 2, 2: 1})
    aba = {0: min_code((1, 2, 1), ((0, 1, 2), (1, 2, 2)))}
    seen = match.contains(folds.fold_database(lost, quota, list(range(1, 41))).arcs(), aba).select("rnd").distinct().count()
    assert 8 <= seen <= 32  # survives with chance 1/2
    fake = make(spark, {1: ({1: 1, 2: 2, 3: 1, 4: 3}, [(1, 2, 1), (3, 4, 1)])})
    bac = {0: min_code((2, 1, 3), ((0, 1, 2), (1, 2, 2)))}
    f = folds.fold_database(fake, folds.quota_fixed(fake, {1: 1}), [1])
    assert match.contains(f.arcs(), bac).count() == 1 and match.contains(fake.arcs(), bac).count() == 0
    assert match.lifted(fake.arcs(), f.members, match.embeddings(f.arcs(), bac), bac).count() == 0
    r = mine_patterns(fake, MineConfig(min_sup=1, quota={1: 1}, rounds=2, max_edges=2))
    assert r.lattice[bac[0].text].status == "refuted" and r.counters["refuted_again"] >= 1
    assert {n.code.text for n in r.accepted} == {"0-1:1.2.2", "0-1:1.2.3"}


def test_label_lists_loops_and_clamp(spark):
    db = make(spark, {1: ({1: 1, 2: 1, 3: 2}, [(1, 3, 1), (2, 3, 2), (1, 2, 1)])})
    f = folds.fold_database(db, folds.quota_fixed(db, {1: 1}), [1])
    rows = f.sedges.collect()
    assert [(r["els"], r["weight"]) for r in rows] == [([1, 2], 2)]
    assert {r["weight"] for r in f.snodes.collect()} == {1, 2}
    assert f.sedges.where(match.covers(F.lit(2), F.col("els"))).count() == 1
    loops = folds.fold(db, folds.members(db, folds.quota_fixed(db, {1: 1}), [1]), keep_loops=True)
    assert loops.sedges.where("ssrc = sdst").count() == 1
    assert {r["x"] for r in folds.quota_proportional(db, 100.0).collect()} == {1}


def test_identity_fold_changes_nothing(spark):
    db = make(spark, tiny(3))
    f = folds.fold_database(db, folds.quota_fixed(db, {}), [1], assign="balanced")
    want = {(r["gid"], r["src"], r["dst"]) for r in db.edges.collect()}
    assert {(r["gid"], r["ssrc"], r["sdst"]) for r in f.sedges.collect()} == want


def test_fold_does_not_depend_on_partitions(spark):
    db = make(spark, tiny(4, 8))
    got = []
    for k in (1, 7, 23):
        d = GraphDB(db.vertices.repartition(k), db.edges.repartition(k))
        got.append(sorted(tuple(r) for r in folds.members(d, folds.quota_proportional(d, 2.0), [1, 2]).collect()))
    assert got[0] == got[1] == got[2]


def test_lift_needs_the_full_test(spark):
    """The fold holds a-b-a through slots whose members are not joined that way; the graph holds it elsewhere."""
    db = make(spark, {1: ({1: 1, 2: 1, 3: 1, 11: 2, 12: 2}, [(1, 11, 1), (2, 11, 1), (3, 12, 1)])})
    slots = spark.createDataFrame([(1, 1, 1, 1, 0), (1, 1, 2, 1, 0), (1, 1, 3, 1, 1), (1, 1, 11, 2, 0), (1, 1, 12, 2, 0)], "rnd int, gid long, vid long, vl int, slot int")
    f = folds.fold(db, slots)
    aba = {0: min_code((1, 2, 1), ((0, 1, 2), (1, 2, 2)))}
    emb = match.embeddings(f.arcs(), aba)
    assert emb.count() > 0 and match.lifted(db.arcs(), f.members, emb, aba).count() == 0
    lattice, counters = engine.verify_patterns(db, [parse("0-1:1.2.2"), aba[0]], 1, guided=True, folded=f)
    assert lattice[aba[0].text].status == "accepted" and counters["by_fallback"] >= 1


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_strategies_find_no_false_pattern(spark, strategy):
    db = make(spark, tiny(5, 6))
    exact = {n.code.text: n for n in direct_mine(db, 3, 3).accepted}
    r = mine_patterns(db, MineConfig(min_sup=3, lo_sup=2, alpha=1.5, rounds=2, max_edges=3, strategy=strategy))
    found = {n.code.text for n in r.accepted}
    assert found <= exact.keys() and len(found) >= 0.5 * len(exact)
    safe = {c for c, n in exact.items() if all(m == 1 for m in n.code.histogram.values())}
    assert safe <= found  # never lost
    par = mine_patterns(db, MineConfig(min_sup=3, lo_sup=2, alpha=1.5, rounds=2, max_edges=3, strategy=strategy, round_mode="parallel"))
    if strategy == "ids_topdown":
        assert {n.code.text for n in par.accepted} == found


def test_directed_mining(spark):
    graphs = {g: ({1: 1, 2: 2, 3: 1}, [(1, 2, 1), (3, 2, 1)]) for g in range(3)} | {9: ({1: 1, 2: 2, 3: 1}, [(2, 1, 1), (2, 3, 1)])}
    db = make(spark, graphs, directed=True)
    r = direct_mine(db, 3, 2)
    assert len(r.accepted) == 2 and all(n.code.directed for n in r.accepted)
    assert len(direct_mine(make(spark, graphs), 4, 2).accepted) == 2


def test_verification_orders(spark):
    db = make(spark, {g: ({1: 1, 2: 1, 3: 1, 4: 1}, [(1, 2, 1), (2, 3, 1), (3, 4, 1)]) for g in range(3)})
    chain = [parse("0-1:1.2.1"), parse("0-1:1.2.1 1-2:1.2.1"), parse("0-1:1.2.1 1-2:1.2.1 2-3:1.2.1")]
    lattice, c = engine.verify_patterns(db, chain, 3, order="bottom_up")
    assert c["verifications"] == 1 and [lattice[x.text].status for x in chain] == ["implied", "implied", "accepted"]
    lattice, c = engine.verify_patterns(db, chain, 4, order="top_down")
    assert c["verifications"] == 1 and {n.status for n in lattice.values()} == {"refuted"}


def test_induced_and_local_rules(spark):
    tri = make(spark, {1: ({1: 1, 2: 1, 3: 1}, [(1, 2, 1), (2, 3, 1), (1, 3, 1)])})
    path = {0: parse("0-1:1.2.1 1-2:1.2.1")}
    assert match.embeddings(tri.arcs(), path).count() == 6
    assert match.embeddings(tri.arcs(), path, induced=True).count() == 0


def test_empty_database(spark):
    v, e = spark.createDataFrame([], "gid long, vid long, vl int"), spark.createDataFrame([], "gid long, src long, dst long, el int")
    assert direct_mine(GraphDB(v, e), 1, 2).accepted == []
    assert mine_patterns(GraphDB(v, e), MineConfig(min_sup=1, alpha=2.0, rounds=1)).accepted == []


def test_bitmaps(spark):
    ids = spark.createDataFrame([(1, 1), (1, 2), (1, 40_000), (2, 2)], "pid int, gid long")
    other = spark.createDataFrame([(1, 2), (1, 40_000), (3, 5)], "pid int, gid long")
    a, b = idlist.pack(ids), idlist.pack(other)
    assert {tuple(r) for r in idlist.unpack(a).collect()} == {(1, 1), (1, 2), (1, 40_000), (2, 2)}
    assert {tuple(r) for r in idlist.cardinality(idlist.intersect(a, b)).collect()} == {(1, 2)}
    assert {tuple(r) for r in idlist.unpack(idlist.union(a, b)).collect()} == {(1, 1), (1, 2), (1, 40_000), (2, 2), (3, 5)}


def test_validate_and_text_format(spark, tmp_path):
    p = tmp_path / "g.txt"
    p.write_text("t # 1\nv 0 1\nv 1 2\ne 1 0 5\nt # 2\nv 0 1\n")
    db = adapters.read_tve(spark, str(p))
    assert {tuple(r) for r in db.edges.collect()} == {(1, 0, 1, 5)} and db.vertices.count() == 3
    adapters.save(db, str(tmp_path / "out"))
    assert adapters.read_graphdb(spark, str(tmp_path / "out")).edges.count() == 1
    bad = GraphDB(db.vertices, db.edges.union(spark.createDataFrame([(1, 1, 1, 1), (1, 1, 0, 5), (1, 0, 99, 1)], db.edges.schema)))
    assert bad.validate().edges.count() == 1


def test_dom_parser():
    rows = adapters.dom_rows("<html><body><p>a<p>b<br><script>'<b>'</script><!-- <i> --><ul><li>x<li>y</ul></body></html>")
    assert [t for _, _, t in rows] == ["html", "body", "p", "p", "br", "script", "ul", "li", "li"]
    assert [p for _, p, _ in rows] == [None, 0, 1, 1, 3, 3, 1, 6, 6]
    assert adapters.dom_rows(None) == []


def test_generator_is_the_same_in_any_partitioning(spark):
    a, b = synthetic.synthetic(spark, 10, 20, partitions=1), synthetic.synthetic(spark, 10, 20, partitions=5)
    assert sorted(map(tuple, a.edges.collect())) == sorted(map(tuple, b.edges.collect()))
    assert a.edges.where("src >= dst").count() == 0


def test_budget_and_measures(spark):
    db = make(spark, tiny(6))
    with pytest.raises(RuntimeError):
        direct_mine(db, 1, 3, max_embeddings=3)
    exact = direct_mine(db, 2, 2).patterns
    e = measures.errors(exact, exact).first()
    assert (e["n_fn"], e["n_fp"]) == (0, 0)
    assert measures.precision_recall(exact, exact).first()["recall"] == 1.0


def test_bound_holds(spark):
    """Observed losses stay below the closed form, up to chance."""
    db = make(spark, {g: ({v: 1 for v in range(6)}, [(v, v + 1, 1) for v in range(5)]) for g in range(20)})
    r = measures.bound_vs_observed(db, [parse("0-1:1.2.1")], 1.5, copies=20).first()
    assert r["observed"] <= r["bound"] + 0.3 and r["sup"] == 20


def test_a_share_of_a_support_is_exact(spark):
    """0.7 x 90 is 63, in doubles a little less."""
    db = make(spark, {g: ({0: 1, 1: 1}, [(0, 1, 1)]) for g in range(90)})
    got = measures.bound_vs_observed(db, [parse("0-1:1.2.1")], 1.0, 1).first()
    assert (got["sup"], got["s_low"]) == (90, 63)
