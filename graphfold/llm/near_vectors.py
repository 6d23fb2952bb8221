"""Embedding near-duplicates by a random-projection forest with spill overlap.

Vectors of one label are compared in the leaves that they share; a row within BAND of a cut goes to both sides, so a
pair at cosine 0.98 (0.2 apart on the unit sphere, 0.025 on a random direction of 64) is cut off in a tree rarely, and
in all trees practically never. Every leaf is compared in full, in blocks of BLOCK rows, so no leaf has to fit a task.
A leaf gives no pairs: each vector gets the count of those links that this leaf owns (the smallest leaf that both ends
share) and one edge to the smallest vector of its component in the block, so what is shuffled grows with the rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphfold.llm.common import Scratch, components
from graphfold.llm.forest import Forest, depth_for, fit, sample, usable

TREES, LEAF, BAND, COSINE, BLOCK = 4, 256, 0.03, 0.98, 1024


class _Route:
    def __init__(self, forest: Forest):
        self.forest = forest

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f, size = self.forest, 1 << self.forest.depth
        for b in batches:
            if not b.num_rows:
                continue
            x = b.column("vec").flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)
            rows, leaves = zip(*(f.spilled(x, t) for t in range(f.trees)), strict=True)
            rows, leaves = np.concatenate(rows), np.concatenate([lv + t * size for t, lv in enumerate(leaves)])
            by = np.argsort(rows, kind="stable")
            ends = np.cumsum(np.bincount(rows, minlength=b.num_rows))
            lists = pa.ListArray.from_arrays(pa.array(np.r_[0, ends].astype(np.int32)), pa.array(leaves[by].astype(np.int32)))
            yield pa.RecordBatch.from_arrays([b.column(n) for n in ("label", "rep", "w", "vec")] + [lists], names=["label", "rep", "w", "vec", "leaves"])


def _compare(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
    """One pair of blocks of one leaf: counts of the links it owns, and edges that connect what is linked in it."""
    leaf, i, j = int(key[1]), int(key[2]), int(key[3])
    x = np.stack(rows["vec"].to_numpy())
    rep, w, blk = rows["rep"].to_numpy(), rows["w"].to_numpy(), rows["blk"].to_numpy()
    linked = (x @ x.T) >= COSINE
    if i != j:  # pairs within a block belong to that block's own turn
        linked &= blk[:, None] != blk[None, :]
    np.fill_diagonal(linked, False)
    active = np.flatnonzero(linked.any(axis=1))
    if not len(active):
        return pd.DataFrame({"rep": np.zeros(0, np.int64), "top": np.zeros(0, np.int64), "cnt": np.zeros(0, np.int64)})
    linked, rep, w = linked[np.ix_(active, active)], rep[active], w[active]
    before = [[v for v in rows["leaves"].iloc[k] if v < leaf] for k in active]
    known = {v: c for c, v in enumerate(sorted({v for r in before for v in r}))}
    owned = linked
    if known:
        m = np.zeros((len(active), len(known)), np.float32)
        for k, r in enumerate(before):
            m[k, [known[v] for v in r]] = 1
        owned = linked & ((m @ m.T) == 0)
    cnt = owned @ w
    order = np.argsort(rep, kind="stable")
    rank = np.empty_like(order)
    rank[order] = np.arange(len(order))
    low = rank.copy()
    while True:
        new = np.minimum(low, np.where(linked, low[None, :], len(low)).min(axis=1))
        if (new == low).all():
            break
        low = new
    top = rep[order[low]]
    return pd.DataFrame({"rep": rep, "top": top, "cnt": cnt.astype(np.int64)})


def near_vectors(vectors: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row of vectors (vec_id, embedding, label, ...).

    Links: cosine of COSINE or more in double precision, labels equal and not null. Vectors that are null, empty, zero
    or hold a null, NaN or infinite component, and rows without vec_id or label, link with nothing: 0 links, their own
    component, kept. Rows that repeat a vec_id with the same vector and label count as one vector. Vectors of different
    length are never linked. Equal vectors are one node of the forest that carries their number."""
    scratch = scratch or Scratch(vectors.sparkSession)
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label"), F.col("embedding").cast("array<double>").alias("raw"))
    good = v.where(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & usable(F.col("raw"))).select(
        "vec_id", F.struct("label", F.size("raw").alias("dim")).alias("label"), F.transform("raw", lambda c: F.when(c == 0, F.lit(0.0)).otherwise(c)).alias("raw")
    )
    nodes = scratch.cut(good.groupBy("label", "raw").agg(F.min("vec_id").alias("rep"), F.countDistinct("vec_id").alias("w")))
    largest = F.array_max(F.transform("raw", F.abs))
    scaled = F.transform("raw", lambda c: c / largest)  # keeps squares of very large and small components finite
    unit = nodes.withColumn("s", scaled).withColumn("norm", F.sqrt(F.aggregate("s", F.lit(0.0), lambda a, c: a + c * c)))
    unit = scratch.cut(unit.select("label", "rep", "w", F.transform("s", lambda c: c / F.col("norm")).alias("vec")))
    parts = []
    for (dim,) in unit.select(F.col("label")["dim"]).distinct().collect():
        own = unit.where(F.col("label")["dim"] == dim)
        x, _ = sample(own, "rep", "vec")
        forest = fit(x, TREES, depth_for(own.count(), LEAF * 8), BAND)
        parts.append(own.mapInArrow(_Route(forest), unit.schema.simpleString().removeprefix("struct<").removesuffix(">") + ", leaves:array<int>"))
    empty = [F.col("vec_id"), F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept")]
    if not parts:
        return vectors.select(F.col("vec_id").cast("long").alias("vec_id")).select(*empty)
    routed = parts[0]
    for p in parts[1:]:
        routed = routed.unionByName(p)
    routed = scratch.cut(routed)
    spread = routed.select("*", F.explode("leaves").alias("leaf"))
    # one row per leaf: labels x trees x 2^depth, however many vectors
    sizes = spread.groupBy("label", "leaf").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
    placed = spread.join(sizes, ["label", "leaf"]).withColumn("blk", F.pmod(F.xxhash64("rep"), F.col("blocks").cast("long")).cast("int"))
    turns = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select(
        F.to_json("label").alias("lab"), "leaf", F.least("blk", "other").alias("i"), F.greatest("blk", "other").alias("j"), "blk", "rep", "w", "vec", "leaves"
    )
    found = scratch.cut(turns.groupBy("lab", "leaf", "i", "j").applyInPandas(_compare, "rep long, top long, cnt long"))
    whole = components(found.select(F.col("rep").alias("a"), F.col("top").alias("b")), scratch).select(F.col("id").alias("rep"), F.col("root").alias("comp"))
    counts = found.groupBy("rep").agg(F.sum("cnt").alias("cnt"))
    told = nodes.join(counts, "rep", "left").join(whole, "rep", "left").select(
        "label", "raw", F.coalesce("comp", "rep").alias("comp"), (F.coalesce("cnt", F.lit(0)) + F.col("w") - 1).alias("links")
    )
    per = good.join(told, ["label", "raw"]).groupBy("vec_id").agg(F.max("links").alias("n_links"), F.min("comp").alias("component_id"))
    return (
        vectors.select(F.col("vec_id").cast("long").alias("vec_id")).join(per, "vec_id", "left")
        .select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
        .withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))
    )
