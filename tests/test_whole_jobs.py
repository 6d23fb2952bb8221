"""Queries that did less than their whole job."""

import datetime as dt
import random
from dataclasses import replace

import pytest

from graphfold import workloads
from graphfold.model import Store
from graphfold.operators import packed
from graphfold.plans import engine, experiments
from graphfold.plans.engine import MineConfig
from graphfold.sources import adapters


@pytest.fixture(scope="module")
def events(spark, tmp_path_factory):
    """Graphs of several components, far apart in time, of up to 15 vertices."""
    d, rnd = str(tmp_path_factory.mktemp("sf")), random.Random(3)
    rows = [(u * 1000 + 100 * c + k, dt.datetime(2024, 1, 1 + 2 * c) + dt.timedelta(hours=k), u, rnd.choice("abc"), 1.0, "") for u in range(12) for c in range(4) for k in range(15 - 4 * c)]
    spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string, value double, props string").write.parquet(f"{d}/events.parquet")
    return d


def test_the_bound_is_held_against_a_hundred_folds(spark, events):
    """Before, against 20: shares were multiples of 0.05."""
    got = [r["observed"] for r in workloads.queries()["bound_vs_observed"](spark, events).collect()]
    assert all(abs(100 * x - round(100 * x)) < 1e-6 for x in got)
    assert any(abs(20 * x - round(20 * x)) > 1e-6 for x in got)


def test_every_size_takes_all_vertices(spark, events):
    """Before, the component of one vertex of each graph stood for it at all sizes, and at most 1,000 vertices."""
    rows = {r["size"]: r for r in workloads.queries()["size_sweep"](spark, events).collect()}
    db = adapters.events_window(spark, events, workloads.HOURS)
    want = engine.direct_mine(db, workloads.MIN_SUP, 2)
    assert rows[None]["direct_embeddings"] == want.counters["embeddings"]
    assert rows[40].asDict() | {"size": None} == rows[None].asDict() == rows[20].asDict() | {"size": None}  # no component is larger
    part = adapters.connected_parts(db, 10, workloads.SEED)
    assert rows[10]["direct_embeddings"] == engine.direct_mine(part, workloads.MIN_SUP, 2).counters["embeddings"] < rows[None]["direct_embeddings"]


def test_parts_are_connected_and_whole(spark, events):
    """Packed with times, packed with edges, and by the joins."""
    db = adapters.events_window(spark, events, 3)
    plain = replace(db, window=None)
    edges = {(r["gid"], r["src"], r["dst"]) for r in db.edges.collect()}
    label = {(r["gid"], r["vid"]): r["vl"] for r in db.vertices.collect()}
    for size in (1, 4, 10, 100):
        cut = adapters.connected_parts(db, size, 42)
        kept = {(r["gid"], r["src"], r["dst"]) for r in cut.edges.collect()}
        assert cut.vertices.count() == len(label) and kept <= edges
        near = {v: set() for v in label}
        for g, a, b in kept:
            near[g, a].add((g, b))
            near[g, b].add((g, a))
        part = {}
        for v in label:
            todo = [v] if v not in part else []
            while todo:
                u = todo.pop()
                if u not in part:
                    part[u] = v
                    todo += near[u]
        sizes = {p: list(part.values()).count(p) for p in set(part.values())}
        assert max(sizes.values()) == min(size, 15)
        assert kept == {(g, a, b) for g, a, b in edges if part[g, a] == part[g, b]}
        # two parts that meet: one of them is full
        assert all(max(sizes[part[g, a]], sizes[part[g, b]]) == size for g, a, b in edges - kept)
        for x in (db, plain):
            rows = packed.connected_parts(packed.pack(x, Store(spark), 42, 1), size, 42, Store(spark)).rows.collect()
            got = set()
            for r in rows:
                assert r["vl"] == [label[r["gid"], v] for v in r["vid"]] and len(r["hashes"]) == len(r["vid"])
                a, b = packed._pairs(packed.np.array(r["t"]), 3 * 3_600_000_000) if r["t"] else (r["src"], r["dst"])
                own = {(r["gid"], r["vid"][i], r["vid"][j]) for i, j in zip(a, b, strict=True)}
                assert len(own) == r["pairs"]
                got |= own
            assert got == kept and sum(len(r["vid"]) for r in rows) == len(label)


def test_sizes_by_the_joins_are_those_of_packed_graphs(spark, events, monkeypatch):
    db = adapters.events_window(spark, events, 3)
    cfg = MineConfig(0.55, 0.45, alpha=8.0, rounds=1, max_edges=2)
    want = experiments.size_sweep(db, cfg, [4, None]).drop("direct_s", "folded_s").collect()
    monkeypatch.setattr(packed, "LARGEST", 2)
    assert experiments.size_sweep(db, cfg, [4, None]).drop("direct_s", "folded_s").collect() == want and want[0]["n_result"]
