"""Nearest neighbours by inner product: a forest of random-projection trees that is searched through one priority
queue, and exact ranking of what the leaves hold.

The forest is fitted on a bounded sample; every row is filed in one leaf of every tree. Largest inner product becomes
nearest direction by one more coordinate, sqrt(M^2 - |x|^2), with M the largest norm, and 0 for a query. How many
leaves a query visits is a share of all leaves that is measured on the sample: the least share with which its own
rows find RECALL of their true neighbours there. Candidates come from the leaves alone. The K-th best score of a
query's FIRST leaves is a floor under which rows of its other leaves can't be among the K best. What meets in a leaf is
dealt in blocks, QUERIES of the queries against ROWS of the rows, so that no task gathers an unbounded group.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphfold.llm.common import Scratch
from graphfold.llm.forest import Forest, depth_for, fit, sample, usable

TREES, LEAF, K, RECALL, FIRST, QUERIES, ROWS = 12, 512, 20, 0.93, 8, 2048, 8192
#: Visits of leaves, and rows dealt with their vectors, that a task holds at once.
PAIRS = 32_768


def _lifted(x: np.ndarray, norm: float) -> np.ndarray:
    x = x / norm
    return np.c_[x, np.sqrt(np.maximum(1 - (x * x).sum(axis=1), 0))]


def _asked(x: np.ndarray) -> np.ndarray:
    return np.c_[x / np.linalg.norm(x, axis=1, keepdims=True), np.zeros(len(x))]


def _matrix(column: pa.Array, n: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(n, -1)


class _File:
    """Every row in one leaf of each tree."""

    def __init__(self, forest: Forest, norm: float):
        self.forest, self.norm = forest, norm

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = self.forest
        for b in batches:
            if b.num_rows:
                x = _lifted(_matrix(b.column("vec"), b.num_rows), self.norm)
                leaves = np.stack([f.leaves(x, t) + (t << f.depth) for t in range(f.trees)], axis=1)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, leaves.size + 1, f.trees, dtype=np.int32)), pa.array(leaves.ravel()))
                yield pa.RecordBatch.from_arrays([b.column("vec_id"), b.column("vec"), lists], names=["vec_id", "vec", "leaves"])


class _Ask:
    """For each query the leaves to visit, in order."""

    def __init__(self, forest: Forest, visits: int):
        self.forest, self.visits = forest, visits

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = self.forest
        for b in batches:
            # few queries at a time: a query's visits grow with the table
            step = max(1, PAIRS // self.visits)
            for part in (b.slice(lo, step) for lo in range(0, b.num_rows, step)):
                asked = _asked(_matrix(part.column("vec"), part.num_rows))
                lists = [np.array([(t << f.depth) + leaf for t, leaf in f.probe(q, self.visits)]) for q in asked]
                yield pa.RecordBatch.from_arrays([part.column("vec_id"), part.column("vec"), pa.array(lists, pa.list_(pa.int64()))], names=["query_id", "q", "leaves"])


def _tally(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows (leaves): leaf, n."""
    for b in batches:
        leaf, n = np.unique(b.column(0).flatten().to_numpy(zero_copy_only=False), return_counts=True)
        yield pa.RecordBatch.from_arrays([pa.array(leaf, pa.int64()), pa.array(n, pa.int64())], names=["leaf", "n"])


def _large(leaves: DataFrame, most: int) -> dict[int, int]:
    """Number of blocks of `most` rows for each leaf that takes more than one: no more than there are leaves."""
    per = leaves.select("leaves").mapInArrow(_tally, "leaf long, n long").groupBy("leaf").agg(F.sum("n").alias("n"))
    return {r["leaf"]: -(-r["n"] // most) for r in per.where(F.col("n") > most).collect()}


class _Deal:
    """Of rows (id, vector, leaves, ...): leaf, i, j and the row, for each of its leaves; its own block of the leaf's on
    one side, all blocks on the other."""

    def __init__(self, queries: dict[int, int], rows: dict[int, int], asks: bool):
        self.own, self.other, self.asks = (queries, rows, True) if asks else (rows, queries, False)

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds, (own_n, other_n) = self.asks, (self._table(self.own), self._table(self.other))
        for b in batches:
            size = pc.list_value_length(b.column(2)).to_numpy(zero_copy_only=False)
            leaf = b.column(2).flatten().to_numpy(zero_copy_only=False)
            at, id_ = np.repeat(np.arange(b.num_rows), size), b.column(0).to_numpy(zero_copy_only=False)
            n = self._of(other_n, leaf)
            ends = np.cumsum(n)
            lo = 0
            while lo < len(leaf):  # some PAIRS rows at a time, each with its vector
                hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + PAIRS, side="right")))
                m = n[lo:hi]
                k = np.repeat(np.arange(lo, hi), m)
                other = np.arange(len(k)) - np.repeat(np.cumsum(m) - m, m)
                # in unsigned numbers, as whole ones would be taken: 2^32 divides their range
                h = (id_[at[k]].astype(np.uint64) * np.uint64(0x9E3779B1)) % np.uint64(2**32)
                own = (h % self._of(own_n, leaf[k]).astype(np.uint64)).astype(np.int64)
                i, j = (own, other) if kinds else (other, own)
                row = b.take(pa.array(at[k], pa.int64()))
                cols = [pa.array(leaf[k], pa.int64()), pa.array(i, pa.int32()), pa.array(j, pa.int32()), row.column(0), row.column(1)]
                names = ["leaf", "i", "j", b.schema.names[0], b.schema.names[1]]
                if kinds:
                    cols, names = [*cols, row.column(3)], [*names, "floor"]
                yield pa.RecordBatch.from_arrays(cols, names=names)
                lo = hi

    @staticmethod
    def _table(blocks: dict[int, int]) -> tuple[np.ndarray, np.ndarray]:
        leaves = np.array(sorted(blocks), np.int64)
        return leaves, np.array([blocks[v] for v in leaves.tolist()], np.int64)

    @staticmethod
    def _of(table: tuple[np.ndarray, np.ndarray], leaf: np.ndarray) -> np.ndarray:
        """Blocks of each leaf: 1 for those not named."""
        leaves, n = table
        if not len(leaves):
            return np.ones(len(leaf), np.int64)
        at = np.minimum(np.searchsorted(leaves, leaf), len(leaves) - 1)
        return np.where(leaves[at] == leaf, n[at], 1)


def _rank(key: tuple, queries: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
    out = []
    if len(rows) and len(queries):
        x, ids = np.stack(rows["vec"].to_numpy()), rows["vec_id"].to_numpy()
        for lo in range(0, len(queries), 256):
            part = queries.iloc[lo : lo + 256]
            s = np.stack(part["q"].to_numpy()) @ x.T
            own, floor = part["query_id"].to_numpy(), part["floor"].to_numpy()
            s[own[:, None] == ids[None, :]] = -np.inf
            # all that reach the K-th best here or the floor: ties stay until ids decide. The margin covers the
            # rounding of a product of matrices, whose order of summation is not that of the exact score
            kth = np.partition(s, -K, axis=1)[:, -K] if s.shape[1] > K else np.full(len(s), -np.inf)
            least = np.maximum(kth, floor)
            least = least - 1e-9 * (1 + np.abs(np.where(np.isfinite(least), least, 0)))
            i, j = np.nonzero((s >= least[:, None]) & np.isfinite(s))
            out.append(pd.DataFrame({"query_id": own[i], "vec_id": ids[j]}))
    return pd.concat(out) if out else pd.DataFrame({"query_id": np.zeros(0, np.int64), "vec_id": np.zeros(0, np.int64)})


def share_of_leaves(forest: Forest, x: np.ndarray, norm: float, tries: int = 256) -> float:
    """The least share of leaves with which `tries` rows of the sample find RECALL of their K best in it."""
    n, size = len(x), 1 << forest.depth
    total = forest.trees * size
    if n <= K + 1 or total == 1:
        return 1.0
    lifted = _lifted(x, norm)
    leaf = np.stack([forest.leaves(lifted, t) for t in range(forest.trees)])
    asked = _asked(x)
    need = []
    for i in range(0, n, max(1, n // tries)):
        s = x @ x[i]
        s[i] = -np.inf
        best = np.argpartition(-s, K)[:K]
        order = {at: r for r, at in enumerate(forest.probe(asked[i], total))}
        need += [min(order[t, int(leaf[t, j])] for t in range(forest.trees)) + 1 for j in best]
    return min(1.0, float(np.quantile(need, RECALL)) / total)


def nearest(vectors: DataFrame, every: int = 20, scratch: Scratch | None = None) -> DataFrame:
    """query_id, rank, vec_id, score: for each row whose vec_id is divisible by `every` the K rows of largest inner product found.

    A row never finds its own vec_id. Ties go to the smaller vec_id. Vectors that are null, empty, zero or hold a null,
    NaN or infinite component, those without vec_id and those of another length than the most common take no part.
    Rows that repeat a vec_id count once, with the vector that sorts first. Fewer than K candidates: all."""
    scratch = scratch or Scratch(vectors.sparkSession)
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("vec"))
    v = v.where(F.col("vec_id").isNotNull() & usable(F.col("vec"))).groupBy("vec_id").agg(F.min("vec").alias("vec"))
    empty = "query_id long, rank int, vec_id long, score double"
    v = scratch.cut(v)
    dims = v.groupBy(F.size("vec").alias("dim")).count().orderBy(F.desc("count"), "dim").limit(1).collect()
    if not dims:
        return vectors.sparkSession.createDataFrame([], empty)
    v = v.where(F.size("vec") == dims[0]["dim"])
    n, norm = v.agg(F.count("*"), F.max(F.sqrt(F.aggregate("vec", F.lit(0.0), lambda a, c: a + c * c)))).first()
    asked = v.where(F.col("vec_id") % every == 0)
    x, _ = sample(v, "vec_id", "vec")
    forest = fit(_lifted(x, norm), TREES, depth_for(n, LEAF))
    leaves = TREES << forest.depth
    visits = max(1, int(np.ceil(share_of_leaves(forest, x, norm) * leaves)))
    probes = scratch.cut(asked.mapInArrow(_Ask(forest, visits), "query_id long, q array<double>, leaves array<long>"))
    filed = scratch.cut(v.mapInArrow(_File(forest, norm), "vec_id long, vec array<double>, leaves array<long>"))
    many = _large(filed, ROWS)

    def met(ask: DataFrame) -> DataFrame:
        """query_id, vec_id of the best of every leaf for queries (query_id, q, leaves, floor)."""
        some = _large(ask, QUERIES)
        a = ask.mapInArrow(_Deal(some, many, True), "leaf long, i int, j int, query_id long, q array<double>, floor double")
        b = filed.mapInArrow(_Deal(some, many, False), "leaf long, i int, j int, vec_id long, vec array<double>")
        return a.groupBy("leaf", "i", "j").cogroup(b.groupBy("leaf", "i", "j")).applyInPandas(_rank, "query_id long, vec_id long").distinct()

    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    dot = F.aggregate(F.zip_with("q", "vec", lambda a, b: a * b), F.lit(0.0), lambda a, c: a + c)

    def best(found: DataFrame) -> DataFrame:
        pair = found.join(v, "vec_id").join(probes.select("query_id", "q"), "query_id").select("query_id", "vec_id", dot.alias("score"))
        return pair.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= K)

    none = F.lit(float("-inf"))
    first = scratch.cut(best(met(probes.select("query_id", "q", F.slice("leaves", 1, FIRST).alias("leaves"), none.alias("floor")))).select("query_id", "vec_id", "score", "rank"))
    floor = first.where(F.col("rank") == K).select("query_id", F.col("score").alias("floor"))
    more = probes.select("query_id", "q", F.slice("leaves", FIRST + 1, leaves).alias("leaves")).where(F.size("leaves") > 0).join(floor, "query_id", "left")
    more = scratch.cut(more.select("query_id", "q", "leaves", F.coalesce("floor", none).alias("floor")))
    # a batch's lists of visits are bounded too
    conf, name = v.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    old = conf.get(name)
    conf.set(name, str(min(int(old) if int(old) > 0 else 10_000, max(1, 64 * PAIRS // visits))))
    try:
        rest = scratch.cut(met(more))
    finally:
        conf.set(name, old)
    return best(first.select("query_id", "vec_id").union(rest).distinct()).select("query_id", "rank", "vec_id", "score")
