import numpy as np

from graphfold.sources import adapters


def test_neighbours_in_blocks(spark, tmp_path, monkeypatch):
    """A group dealt in blocks, with copies that tie, against all pairs; no join of all pairs is planned."""
    rng = np.random.default_rng(3)
    x = rng.standard_normal((40, 4)).astype(np.float32)
    rows = [(i, [float(c) for c in x[i % 30]], i % 2) for i in range(60)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    monkeypatch.setattr(adapters, "KNN_BLOCK", 7)
    df = adapters.knn_graph(spark, str(tmp_path)).edges
    want = set()
    for i, u, g in rows:
        sims = []
        for j, v, h in rows:
            if i != j and g == h:
                dot = lambda p, q: sum(s * t for s, t in zip(p, q, strict=True))
                sims.append((-round(dot(u, v) / (dot(u, u) ** 0.5 * dot(v, v) ** 0.5), 6), j))
        want |= {(g, min(i, j), max(i, j)) for _, j in sorted(sims)[:3]}
    assert {tuple(r) for r in df.select("gid", "src", "dst").collect()} == want
    assert "FlatMapCoGroupsInPandas" in df._jdf.queryExecution().toString()
