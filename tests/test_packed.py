from dataclasses import replace

import pytest

from graphfold.functions.codes import parse
from graphfold.model import Store
from graphfold.operators import fold as folds
from graphfold.operators import match, packed
from graphfold.plans import engine, experiments
from graphfold.plans import packed as miner
from graphfold.plans.engine import STRATEGIES, MineConfig
from graphfold.sources import adapters
from tests.test_engine import make, tiny


def lattice(r):
    return sorted((n.code.text, n.status, n.sup, n.first_rnd) for n in r.lattice.values())


@pytest.mark.parametrize("directed", [False, True])
def test_packed_runs_are_those_of_the_joins(spark, directed):
    """Patterns and all counters, with cycles that patterns grow on from."""
    db = make(spark, tiny(5, 6), directed)
    table = packed.pack(db, Store(spark), 42, 1)
    cfg = MineConfig(0.5, 0.34, alpha=1.5, rounds=2, max_edges=4)
    for s in STRATEGIES if not directed else STRATEGIES[:1]:
        c = replace(cfg, strategy=s)
        a, b = engine.mine_patterns(db, c), miner.mine_patterns(db, table, c)
        assert lattice(a) == lattice(b) and a.counters == b.counters and a.found == b.found
    a, b = engine.direct_mine(db, 0.5, 4), miner.direct_mine(db, table, 0.5, 4)
    assert lattice(a) == lattice(b) and a.counters == b.counters


def test_a_grid_packs_once_and_writes_nothing_else(spark, monkeypatch):
    """Before, every run wrote its arcs, folds and the embeddings of all its levels."""
    cuts, cut = [], Store.cut
    monkeypatch.setattr(Store, "cut", lambda self, df: cuts.append(df.columns) or cut(self, df))
    rows = experiments.strategies(make(spark, tiny(3)), MineConfig(0.5, alpha=1.5, rounds=2, max_edges=2), [0.25, 0.5], ("ids_topdown",), (1.5, 2.0)).collect()
    assert len(rows) == 4 and len(cuts) == 1


def test_packed_parts_are_connected_samples(spark):
    db = make(spark, tiny(7, 8))
    whole = packed.pack(db, Store(spark), 42, 1)
    for size in (1, 3, 100):
        got = packed.connected_sample(whole, size, 42, Store(spark)).rows.selectExpr("gid", "explode(vid) as vid").collect()
        want = adapters.connected_sample(db, size, 42).vertices.select("gid", "vid").collect()
        assert sorted(map(tuple, got)) == sorted(map(tuple, want))


def test_packed_folds_hold_what_folds_hold(spark):
    db = make(spark, tiny(9, 8))
    codes = {7: parse("0-1:1.2.1"), 3: parse("0-1:1.2.2 1-2:2.2.2"), 5: parse("0-1:1.2.1 1-2:1.4.2")}
    arcs = folds.fold_database(db, folds.quota_proportional(db, 1.5), [1, 2], 42).arcs()
    want = match.contains(arcs, codes).groupBy("rnd", "pid").count().collect()
    got = packed.contains(packed.pack(db, Store(spark), 42, 1), codes, [1, 2], packed.Quota(1.5)).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want)) and got


def test_what_is_not_packed(spark, monkeypatch):
    db = make(spark, tiny(1))
    assert packed.pack(replace(db, vertices=db.vertices.union(db.vertices.limit(1))), Store(spark)) is None
    monkeypatch.setattr(packed, "LARGEST", 2)
    assert packed.pack(db, Store(spark)) is None


def test_blocks_change_nothing(spark, monkeypatch):
    """Here, not in the workers, where the sizes can't be set."""
    table = packed.pack(make(spark, tiny(4, 9)), Store(spark), 42, 1)
    rows, levels = table.rows.toArrow().to_batches(), packed.trie({0: parse("0-1:1.2.1"), 1: parse("0-1:1.2.2")})[0]
    walk = packed.Walk(replace(table, rows=None), [0, 1], packed.Quota(1.5), levels, [(0, 0, 2, True), (0, 1, 2, True), (1, 0, 2, True), (1, 1, 2, True)])

    def counts():
        out = {}
        for b in walk(iter(rows)):
            for r in b.to_pylist():
                at = out.setdefault((r["rnd"], r["key"]), [0, 0])
                at[0] += r["sup"]
                at[1] += r["emb"]
        return out

    want = counts()
    monkeypatch.setattr(packed, "TOGETHER", 20)
    monkeypatch.setattr(packed, "BLOCK", 2)
    assert counts() == want and want


def crowd(tmp_path, users=3, n=40, minutes=20, busy=30):
    """Events of users, some of them dense; a vertex has no time, and a user no edge."""
    import random
    from datetime import datetime, timedelta

    import pyarrow as pa
    import pyarrow.parquet as pq

    rnd, rows = random.Random(7), []
    for u in range(users):
        for k in range(n):
            step = minutes if k < busy else 400
            rows.append((u * 1000 + k, datetime(2024, 1, 1) + timedelta(minutes=step * rnd.randrange(n)), u, rnd.choice("aabcd"), 1.0, "{}"))
    rows += [(90_000, None, 0, "a", 1.0, "{}"), (90_001, datetime(2024, 1, 1), 77, "b", 1.0, "{}")]
    cols = [pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (pa.int64(), pa.timestamp("us"), pa.int64(), pa.string(), pa.float64(), pa.string()), strict=True)]
    pq.write_table(pa.table(cols, names=["event_id", "ts", "user_id", "event_type", "value", "props"]), tmp_path / "events.parquet")
    return str(tmp_path)


def test_dense_window_graphs_are_packed_without_edges(spark, tmp_path):
    """Before, every edge was shuffled and written, and graphs of many edges went by the joins, which write embeddings."""
    db = adapters.events_window(spark, crowd(tmp_path), 6)
    assert db.edges.groupBy("gid").count().agg({"count": "max"}).first()[0] > packed.FEW
    table = packed.pack(db, Store(spark), 42, 2)
    assert table.width and not table.rows.where("size(src) > 0").count()
    assert table.rows.agg({"pairs": "sum"}).first()[0] == db.edges.count()
    assert packed.pack(db.filter_labels([1, 2]), Store(spark), 42, 2).width is None
    cfg = MineConfig(0.5, 0.4, alpha=3.0, rounds=2, max_edges=2)
    for s in STRATEGIES[:1] + STRATEGIES[-1:]:
        c = replace(cfg, strategy=s)
        table.known.clear()
        a, b, few = engine.mine_patterns(db, c), miner.mine_patterns(db, table, c), miner.mine_patterns(db, table, c, exact=False)
        assert lattice(a) == lattice(b) == lattice(few) and a.counters == b.counters and a.found == few.found
    a, b = engine.direct_mine(db, 0.5, 2), miner.direct_mine(db, table, 0.5, 2)
    assert lattice(a) == lattice(b) and a.counters == b.counters
    for size in (5, 17, 100):
        part, own = adapters.connected_sample(db, size, 42), packed.connected_sample(table, size, 42, Store(spark))
        assert {(r["gid"], v) for r in own.rows.collect() for v in r["vid"]} == {(r["gid"], r["vid"]) for r in part.vertices.collect()}
        assert own.rows.agg({"pairs": "sum"}).first()[0] == part.edges.count()


def test_supports_need_no_embeddings_of_dense_graphs(spark, tmp_path, monkeypatch):
    """Three edges with cycles; parts and blocks of any size show what all embeddings show. Before, every one was made."""
    db = adapters.events_window(spark, crowd(tmp_path, 2, 18, 40, 14), 6)
    table = packed.pack(db, Store(spark), 42, 1)
    cfg = MineConfig(0.6, 0.3, alpha=1.5, rounds=1, max_edges=3)
    whole, seen = miner.mine_patterns(db, table, cfg), []
    assert lattice(whole) == lattice(engine.mine_patterns(db, cfg))
    batches, counts = table.rows.toArrow().to_batches(), packed.Walk.counts

    def here(walk):
        out = [b for b in replace(walk, table=replace(walk.table, rows=None))(iter(batches))]
        rows = [tuple(x.values()) for b in out for x in b.to_pylist()]
        seen.append(len(rows))
        return spark.createDataFrame(rows or [(0, -1, 0, 0)], packed.COUNTS).groupBy("rnd", "key").agg({"sup": "sum", "emb": "sum"}).toDF("rnd", "key", "sup", "emb") if rows else counts(walk)

    monkeypatch.setattr(packed.Walk, "counts", here)
    for few, parts, block in ((0, (), 1), (5, (4, 8), 50)):
        for name, value in (("FEW", few), ("PARTS", parts), ("BLOCK", block)):
            monkeypatch.setattr(packed, name, value)
        table.known.clear()
        assert lattice(miner.mine_patterns(db, table, cfg, exact=False)) == lattice(whole)
    assert seen
