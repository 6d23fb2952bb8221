"""Random-projection trees that are fitted on a bounded sample. What travels is a seed and the cuts: 8 bytes a node; the
directions are drawn anew, the same ones, by each worker."""

from __future__ import annotations

import heapq
from dataclasses import dataclass
from functools import cache

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Rows a forest is fitted on at most, taken by hash of the id.
SAMPLE = 32_768
#: Levels that the sample fits. Below them a row's leaf is split further by hash of its id, which bounds tasks and not work.
DEEPEST = 13


@cache
def directions(trees: int, depth: int, dim: int, seed: int) -> np.ndarray:
    """A unit normal for each inner node of each tree: tree, node, dimension."""
    normals = np.random.default_rng(seed).standard_normal((trees, (1 << depth) - 1, dim), dtype=np.float32)
    normals /= np.maximum(np.linalg.norm(normals, axis=2, keepdims=True), 1e-12)
    return normals


def usable(v: Column) -> Column:
    """A vector that is not null or empty, has no null, NaN or infinite component and is not zero."""
    d = v.cast("array<double>")
    good = ~F.exists(d, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return d.isNotNull() & (F.size(d) > 0) & good & F.exists(d, lambda x: x != 0)


def sample(vectors: DataFrame, id_: str, vec: str) -> np.ndarray:
    """SAMPLE rows of smallest hashed id, as a matrix of doubles: the only rows that reach the driver."""
    rows = vectors.select(F.xxhash64(F.col(id_)).alias("h"), id_, vec).orderBy("h", id_).limit(SAMPLE).collect()
    return np.array([r[2] for r in rows], dtype=np.float64), [r[1] for r in rows]


@dataclass(frozen=True)
class Forest:
    """Complete binary trees: node i of a tree has children 2i+1 and 2i+2; leaves follow the inner nodes."""

    cuts: np.ndarray  # tree, node
    depth: int
    dim: int
    seed: int
    band: float

    @property
    def normals(self) -> np.ndarray:
        return directions(self.trees, self.depth, self.dim, self.seed)

    @property
    def trees(self) -> int:
        return len(self.cuts)

    def spilled(self, x: np.ndarray, tree: int) -> tuple[np.ndarray, np.ndarray]:
        """Rows and leaves of a tree; a row within the band of a cut goes to both sides."""
        rows, nodes, normals = np.arange(len(x)), np.zeros(len(x), np.int64), self.normals
        for _ in range(self.depth):
            side = np.einsum("ij,ij->i", x[rows], normals[tree, nodes]) - self.cuts[tree, nodes]
            left, right = side <= self.band, side > -self.band
            rows, nodes = np.r_[rows[left], rows[right]], np.r_[2 * nodes[left] + 1, 2 * nodes[right] + 2]
        return rows, nodes - ((1 << self.depth) - 1)

    def leaves(self, x: np.ndarray, tree: int) -> np.ndarray:
        nodes, normals = np.zeros(len(x), np.int64), self.normals
        for _ in range(self.depth):
            right = np.einsum("ij,ij->i", x, normals[tree, nodes]) > self.cuts[tree, nodes]
            nodes = 2 * nodes + 1 + right
        return nodes - ((1 << self.depth) - 1)

    def probe(self, q: np.ndarray, most: int) -> list[tuple[int, int]]:
        """(tree, leaf) in the order of one queue that all trees share: by the smallest margin on the way to a leaf."""
        inner = (1 << self.depth) - 1
        side = self.normals @ q - self.cuts if inner else np.zeros((self.trees, 0))
        queue, out = [(-np.inf, t, 0) for t in range(self.trees)], []
        while queue and len(out) < most:
            bound, t, node = heapq.heappop(queue)
            while node < inner:
                s = side[t, node]
                near, far = (2 * node + 2, 2 * node + 1) if s > 0 else (2 * node + 1, 2 * node + 2)
                heapq.heappush(queue, (max(bound, abs(s)), t, far))
                node = near
            out.append((t, node - inner))
        return out


def fit(x: np.ndarray, trees: int, depth: int, band: float = 0.0, seed: int = 42) -> Forest:
    """Recursive random splits at the sample's medians, level by level; nodes that no sample row reaches cut at 0."""
    inner, dim = (1 << depth) - 1, x.shape[1] if x.ndim == 2 else 0
    normals, cuts = directions(trees, depth, dim, seed), np.zeros((trees, inner))
    for t in range(trees):
        at = np.zeros(len(x), np.int64)
        for _ in range(depth):
            p = np.einsum("ij,ij->i", x, normals[t, at])
            order = np.lexsort((p, at))
            nodes, start = np.unique(at[order], return_index=True)
            size = np.diff(np.r_[start, len(x)])
            low, high = p[order[start + (size - 1) // 2]], p[order[start + size // 2]]
            cuts[t, nodes] = (low + high) / 2
            at = 2 * at + 1 + (p > cuts[t, at])
    return Forest(cuts, depth, dim, seed, band)


def depth_for(n: int, leaf: int) -> int:
    """Levels after which a leaf holds some `leaf` rows of n, as far as the sample can fit them."""
    return min(DEEPEST, max(0, int(np.ceil(np.log2(max(n, 1) / leaf)))))
