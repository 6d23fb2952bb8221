"""Packed graphs, functions and table functions for SQL, maps and JSON, single vertices, trees."""

from collections import Counter

import pytest
from pyspark.sql import functions as F

from graphfold.functions import bounds, surface
from graphfold.functions.codes import distinct_core, parse, relabelled
from graphfold.operators import fold as folds
from graphfold.operators import local, match
from graphfold.plans import engine, measures
from graphfold.plans.engine import MineConfig, direct_mine, mine_patterns
from graphfold.sources import adapters
from tests.test_engine import make, tiny


def codes_of(db, level):
    m, _ = engine.mine(db, db.arcs(), 1, level)
    return {n.pid: n.code for n in m.lattice.values()}


@pytest.mark.parametrize("directed", [False, True])
def test_local_counts_are_those_of_the_joins(spark, directed):
    graphs = tiny(5) | {90: ({0: 1}, []), 91: ({}, [])}
    db = make(spark, {g: x for g, x in graphs.items() if x[0]}, directed)
    codes = codes_of(db, 3)
    want = Counter((r["pid"], r["gid"]) for r in match.embeddings(db.arcs(), codes).collect())
    got = {(r["pid"], r["gid"]): r["n"] for r in local.count_batch(db, codes).collect()}
    assert got == dict(want) and any(len(c.labels) == c.size for c in codes.values())  # some close a cycle


def test_local_counts_of_nothing(spark):
    db = make(spark, {1: ({0: 1}, [(0, 7, 1)])})  # an edge without its other end
    assert local.count_batch(db, {0: parse("0-1:1.2.1")}).count() == 0
    assert local.count_batch(db, {}).count() == 0


def test_sql_functions(spark):
    surface.register(spark)
    bounds.register(spark)
    db = make(spark, tiny(7))
    quota = folds.quota_proportional(db, 2.0)
    db.vertices.join(quota.select("gid", "vl", "x"), ["gid", "vl"]).createOrReplaceTempView("dealt")
    got = {tuple(r) for r in spark.sql("SELECT gid, vid, slot_of(3, 1, gid, vid, x) FROM dealt").collect()}
    assert got == {(r["gid"], r["vid"], r["slot"]) for r in folds.members(db, quota, [1], 3).collect()}
    text = "0-1:1.2.1 1-2:1.2.2 2-0:2.2.1"
    c = parse(text)
    row = spark.sql(f"SELECT pattern_distinct_core(t) AS core, is_min_code('{text}') AS least, canonical_code('0-1:2.2.1') AS canon, binom_cdf(1, 2, 0.5D) AS p FROM VALUES ('{text}') AS v(t)").first()
    assert row["core"] == relabelled(c, *distinct_core(c)).text
    assert row["canon"] == "0-1:1.2.2" and row["p"] == pytest.approx(0.75)
    assert spark.sql("SELECT pattern_distinct_core(CAST(NULL AS STRING)) AS c").first()["c"] is None


def test_table_functions(spark):
    surface.register(spark)
    html = "<ul><li>a<li>b</ul><p>c<br>"
    got = [tuple(r) for r in spark.sql(f"SELECT * FROM dom_nodes('{html}')").collect()]
    assert got == adapters.dom_rows(html) and len(got) == 5
    assert spark.sql("SELECT * FROM dom_nodes(CAST(NULL AS STRING))").count() == 0
    db = make(spark, tiny(9))
    local.pack(db).createOrReplaceTempView("packed")
    text = "0-1:1.2.1"
    got = Counter(tuple(r["vmap"]) for r in spark.sql(f"SELECT e.vmap FROM packed AS p, LATERAL enumerate_embeddings(p.vs, p.es, '{text}') AS e").collect())
    assert got == Counter(tuple(r["vmap"]) for r in match.embeddings(db.arcs(), {0: parse(text)}).collect())


def test_maps_of_labels(spark):
    quota = spark.createDataFrame([(1, {1: 2, 2: 1}), (2, {1: 1, 2: 5}), (3, {1: 9}), (4, {}), (5, None)], "gid int, quota map<int,bigint>")
    hist = surface.histogram_map(parse("0-1:1.2.1 1-2:1.2.2"))
    rows = quota.select("gid", surface.fits(hist, F.col("quota")).alias("ok"), surface.least_slack(hist, F.col("quota")).alias("left"))
    assert {r["gid"]: (r["ok"], r["left"]) for r in rows.collect()} == {1: (True, 0), 2: (False, -1), 3: (False, -1), 4: (False, -2), 5: (None, None)}


def test_json_of_patterns(spark):
    r = direct_mine(make(spark, tiny(11)), 1, 2)
    want = {(x["code_txt"], x["level"], x["sup"]) for x in r.patterns.collect()}
    back = surface.from_pattern_json(surface.pattern_json(r.patterns)).collect()
    assert {tuple(x) for x in back} == want and len(back) == len(want)
    bad = spark.createDataFrame([("no json",), (None,)], "json string")
    assert all(x["sup"] is None for x in surface.from_pattern_json(bad).collect())


def test_single_vertices_and_leaves(spark):
    db = make(spark, {1: ({0: 1, 1: 2}, [(0, 1, 1)]), 2: ({0: 1, 1: 1}, [(0, 1, 1)]), 3: ({0: 3}, [])})
    r = direct_mine(db, 2, 2, min_edges=0)
    assert {(x["code_txt"], x["level"], x["sup"]) for x in r.patterns.collect()} == {("0:1", 0, 2)}
    # dealt in turn, two vertices never share one of two slots
    folded = mine_patterns(db, MineConfig(min_sup=1, alpha=1.0, rounds=1, max_edges=1, min_edges=0, assign="balanced"))
    assert {x["code_txt"] for x in folded.patterns.collect()} == {"0:1", "0:2", "0:3", "0-1:1.2.1", "0-1:1.2.2"}
    assert {x["code_txt"] for x in folded.leaves().collect()} == {"0-1:1.2.1", "0-1:1.2.2"}
    with pytest.raises(ValueError, match="min_edges"):
        MineConfig(min_sup=1, alpha=1.0, min_edges=2)


def test_trees_by_folds_are_trees_by_the_direct_miner(spark):
    db = adapters.dom_tree(spark, "/root/testdata/sf0.001")
    exact = {(x["code_txt"], x["sup"]) for x in direct_mine(db, 0.95, 1).patterns.collect()}
    r = mine_patterns(db, MineConfig(min_sup=0.95, lo_sup=0.9, alpha=1.0, rounds=1, max_edges=1))
    assert exact and {(x["code_txt"], x["sup"]) for x in r.patterns.collect()} == exact


def test_spread_and_estimate(spark):
    db = make(spark, {g: ({v: 1 + v % 2 for v in range(n)}, [(v, v + 1, 1) for v in range(n - 1)]) for g, n in enumerate([2, 4, 6, 8])})
    s, e = measures.spread(db).first(), measures.estimate(db).first()
    assert (s["q1_n_v"], s["median_n_v"], s["q3_n_v"], s["median_n_e"]) == (3.5, 5.0, 6.5, 4.0)
    assert s["sd_n_v"] == pytest.approx(2.581989)
    assert (e["graphs"], e["labels"], e["p99_v"]) == (4, 2, 8)
