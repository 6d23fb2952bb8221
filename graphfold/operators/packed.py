"""Many packed graphs at once: folds, extensions and existence over batches of small graphs as numpy arrays.

A packed table has one row per graph; a task works on whole graphs, so nothing is shuffled after packing, and embeddings
are made anew where they are counted: only counts leave a task. The last step of a walk is taken in blocks of BLOCK rows.
Counts are those of the joins in `match` and `engine`. Graphs of more than LARGEST vertices or edges are for the joins.

Window graphs are packed as vertices with times, and a task makes their edges: up to DENSEST a graph, none is written or
shuffled. Where only supports are asked for, a graph of more than FEW edges is searched part by part (PARTS), the whole
graph last and in blocks of first steps, until everything that its labels allow is found.
"""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphfold.functions.codes import Code
from graphfold.model import GraphDB, Store
from graphfold.operators import local

#: Vertices and edges of the largest graph that is packed; rows of a block; vertices and edges of graphs walked together.
LARGEST, BLOCK, TOGETHER = 20_000, 1 << 20, 1 << 18
#: Edges of the largest window graph that is packed; edges above which a graph is searched in parts; vertices of the parts.
DENSEST, FEW, PARTS = 1 << 21, 256, (24, 64, 160)
#: t: times of the vertices of window graphs, whose src, dst and el are empty; pairs: edges.
FIELDS = "gid long, vid array<long>, vl array<int>, src array<int>, dst array<int>, el array<int>, hashes array<long>, twice boolean, t array<long>, pairs long"
#: A vertex without a time, which has no edges.
NEVER = np.iinfo(np.int64).min
COUNTS = "rnd int, key long, sup long, emb long"


def _names(gid: np.ndarray, vid: np.ndarray) -> list[bytes]:
    """Vertices as they are hashed, the same in all rounds."""
    return [f"{g}|{v}".encode() for g, v in zip(gid.tolist(), vid.tolist(), strict=True)]


def _hashes(seed: int, rnd: int, names: list[bytes]) -> np.ndarray:
    """fold.portable_hash: the first 60 bits of md5."""
    md5, start = hashlib.md5, f"{seed}|{rnd}|".encode()
    return (np.frombuffer(b"".join([md5(start + x).digest() for x in names]), ">u8")[::2] >> 4).astype(np.int64)


@dataclass(frozen=True)
class Quota:
    """Slots of each label of a graph, one of the rules of `fold`, and how vertices draw them."""

    alpha: float | None = None
    keep: int | None = None
    fixed: dict[int, int] | None = None
    assign: str = "independent"

    def slots(self, label: np.ndarray, graph: np.ndarray, n: np.ndarray) -> np.ndarray:
        if self.alpha is not None:
            x = np.floor(n / self.alpha + 0.5)
        elif self.keep is not None:
            x = np.floor(float(self.keep) * n / np.bincount(graph, n)[graph] + 0.5)
        else:
            x = np.array([self.fixed.get(k, m) for k, m in zip(label.tolist(), n.tolist(), strict=True)])
        return np.maximum(1, np.minimum(n, x)).astype(np.int64)


@dataclass
class Arcs:
    """Both directions of all edges by their first vertex; graph and label of every vertex."""

    graph: np.ndarray
    label: np.ndarray
    at: np.ndarray
    u: np.ndarray
    v: np.ndarray
    el: np.ndarray

    @staticmethod
    def of(graph: np.ndarray, label: np.ndarray, a: np.ndarray, b: np.ndarray, el: np.ndarray, directed: bool) -> Arcs:
        u, v, e = np.r_[a, b], np.r_[b, a], np.r_[2 * el, 2 * el + (1 if directed else 0)]
        order = np.argsort(u, kind="stable")
        return Arcs(graph, label, np.r_[0, np.cumsum(np.bincount(u, minlength=len(graph)))].astype(np.int64), u[order], v[order], e[order])


def _span(t: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Vertices with a time in order of (time, id), and for each how many later ones are within the width."""
    order = np.nonzero(t != NEVER)[0]
    order = order[np.argsort(t[order], kind="stable")]
    at = t[order]
    return order, np.searchsorted(at, at + width, side="right") - np.arange(len(at)) - 1


def _pairs(t: np.ndarray, width: int, first: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Ends of the edges of a window graph, by places of vertices in order of ids; only among the `first` earliest vertices, if given."""
    order, n = _span(t, width)
    if first is not None:
        order = order[:first]
        n = np.minimum(n[:first], len(order) - np.arange(len(order)) - 1)
    k = np.repeat(np.arange(len(order)), n)
    a, b = order[k], order[k + 1 + np.arange(len(k)) - np.repeat(np.cumsum(n) - n, n)]
    return np.minimum(a, b), np.maximum(a, b)


@dataclass
class Graphs:
    gid: np.ndarray
    graph: np.ndarray
    vid: np.ndarray
    label: np.ndarray
    a: np.ndarray
    b: np.ndarray
    el: np.ndarray
    hashes: np.ndarray  # round, vertex
    #: Times of a window graph that stands alone and whose edges are not made yet.
    t: np.ndarray | None = None
    width: int | None = None
    n_edges: int = 0
    #: _names of all vertices, once they are asked for.
    names: list[bytes] = field(default_factory=list)

    def hashed(self, seed: int, rnd: int) -> np.ndarray:
        if not self.names:
            self.names.extend(_names(self.gid[self.graph], self.vid))
        return _hashes(seed, rnd, self.names)

    def part(self, first: int | None) -> Graphs:
        """The graph with the edges among some vertices; None: with all."""
        if self.t is not None:
            a, b = _pairs(self.t, self.width, first)
            return replace(self, a=a, b=b, el=np.ones(len(a), np.int64))
        if first is None:
            return self
        ok = np.maximum(self.a, self.b) < first
        return replace(self, a=self.a[ok], b=self.b[ok], el=self.el[ok])

    def folded(self, quota: Quota, h: np.ndarray, directed: bool) -> Arcs:
        kinds = int(self.label.max()) + 1
        own, at, n = np.unique(self.graph * kinds + self.label, return_inverse=True, return_counts=True)
        x = quota.slots(own % kinds, own // kinds, n)
        if quota.assign == "balanced":
            order = np.lexsort((self.vid, h, at))
            h = np.empty(len(at), np.int64)
            h[order] = np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n)
        first = np.cumsum(x) - x
        used, slot = np.unique(first[at] + h % x[at], return_inverse=True)
        of = np.searchsorted(first, used, side="right") - 1
        a, b = slot[self.a], slot[self.b]
        met = a != b
        a, b, el = a[met], b[met], self.el[met]
        if not directed:
            a, b = np.minimum(a, b), np.maximum(a, b)
        most = int(el.max()) + 1 if len(el) else 1
        once = np.unique((a * len(used) + b) * most + el)
        ends = once // most
        return Arcs.of(own[of] // kinds, own[of] % kinds, ends // max(1, len(used)), ends % max(1, len(used)), once % most, directed)


def _graphs(b: pa.RecordBatch, width: int | None = None, alone: bool = False) -> Iterator[Graphs]:
    """Graphs of a batch, some TOGETHER; if asked, those of more than FEW edges alone."""
    flat = lambda c, lo, hi: c.slice(lo, hi - lo).flatten().to_numpy(zero_copy_only=False)
    size = lambda name: pc.list_value_length(b.column(name)).to_numpy(zero_copy_only=False)
    nv, ne = size("vid"), b.column("pairs").to_numpy(zero_copy_only=False)
    part, big = np.cumsum(nv + ne) // TOGETHER, (ne > FEW) if alone else np.zeros(len(ne), bool)
    cuts = [0, *(np.nonzero((np.diff(part) != 0) | big[1:] | big[:-1])[0] + 1).tolist(), b.num_rows]
    for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
        if lo == hi:
            continue
        v, e = nv[lo:hi], size("src")[lo:hi]
        first = np.repeat(np.cumsum(v) - v, e)
        col = {k: flat(b.column(k), lo, hi).astype(np.int64) for k in ("vid", "vl", "src", "dst", "el", "hashes", "t")}
        graph, total = np.repeat(np.arange(hi - lo), v), int(v.sum())
        if total:
            # a graph's hashes lie round by round
            rounds, start = len(col["hashes"]) // total, np.repeat(np.cumsum(v) - v, v)
            place = start * rounds + np.arange(total) - start
            hashes = np.stack([col["hashes"][place + r * v[graph]] for r in range(rounds)]) if rounds else np.zeros((0, total), np.int64)
            ends, el, lone = (col["src"] + first, col["dst"] + first), col["el"], bool(big[lo])
            if width is not None and not lone:
                at = np.r_[0, np.cumsum(v)]
                made = [np.stack(_pairs(col["t"][x:y], width)) + x for x, y in zip(at[:-1], at[1:], strict=True)]
                ends = np.concatenate(made, axis=1)
                el = np.ones(ends.shape[1], np.int64)
            yield Graphs(b.column("gid").slice(lo, hi - lo).to_numpy(zero_copy_only=False), graph, col["vid"], col["vl"], *ends, el, hashes, col["t"] if width is not None and lone else None, width, int(ne[lo:hi].sum()))


class _Index:
    """Rows of local.pack() with edges by places of vertices, hashes of some rounds, and whether a vertex comes twice."""

    def __init__(self, seed: int, rounds: int, width: int | None = None):
        self.seed, self.rounds, self.width = seed, rounds, width

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = (pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.list_(pa.int64()), pa.bool_(), pa.list_(pa.int64()), pa.int64())
        names = [f.split()[0] for f in FIELDS.split(", ")]
        for b in batches:
            out = []
            for gid, vs, es in zip(b.column("gid").to_pylist(), b.column("vs"), b.column("es"), strict=True):
                v, e = vs.values, es.values
                vid = v.field("vid").to_numpy(zero_copy_only=False)
                order = np.argsort(vid, kind="stable")
                vid, vl = vid[order], v.field("vl").to_numpy(zero_copy_only=False)[order]
                ends = [e.field(c).to_numpy(zero_copy_only=False) for c in ("src", "dst", "el")]
                at = [np.minimum(np.searchsorted(vid, x), len(vid) - 1) for x in ends[:2]]
                there = (vid[at[0]] == ends[0]) & (vid[at[1]] == ends[1])
                own = _names(np.full(len(vid), gid), vid) if self.rounds else []
                h = [_hashes(self.seed, r, own) for r in range(1, self.rounds + 1)]
                t = np.zeros(0, np.int64) if self.width is None else v.field("t").fill_null(NEVER).to_numpy(zero_copy_only=False)[order]
                n = int(there.sum()) if self.width is None else int(_span(t, self.width)[1].sum())
                out.append((gid, vid, vl, at[0][there], at[1][there], ends[2][there], np.concatenate(h) if h else np.zeros(0, np.int64), bool((np.diff(vid) == 0).any()), t, n))
            cols = list(zip(*out, strict=True)) or [()] * len(kinds)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=names)


@dataclass(frozen=True)
class Table:
    rows: DataFrame
    n: int
    labels: int
    elabels: int
    seed: int
    hashed: int
    directed: bool
    #: Of window graphs: the longest time between the ends of an edge.
    width: int | None = None
    #: Supports in the originals that were counted already, by code.
    known: dict[str, int] = field(default_factory=dict, compare=False)

    def hashes_of(self, g: Graphs, rnd: int) -> np.ndarray:
        return g.hashes[rnd - 1] if rnd <= self.hashed else g.hashed(self.seed, rnd)


def pack(db: GraphDB, store: Store, seed: int = 42, rounds: int = 0) -> Table | None:
    """The graphs as a packed table with hashes for folds of some rounds; none if a graph is too large, a vertex comes
    twice or a key is missing, which the joins take as they are."""
    null = lambda *c: F.max(F.when(F.greatest(*[F.col(x).isNull() for x in c]), 1).otherwise(0)).alias("gaps")
    if db.window is not None and db.window.of(db):
        return _pack_windows(db, store, seed, rounds)
    v = db.vertices.groupBy("gid").agg(F.count("*").alias("n"), F.max("vl").alias("top"), F.min("vl").alias("low"), null("gid", "vid", "vl"))
    e = db.edges.groupBy("gid").agg(F.count("*").alias("n"), F.max("el").alias("top"), F.min("el").alias("low"), null("gid", "src", "dst", "el"))
    v, e = (x.agg(F.count("*").alias("graphs"), F.max("n").alias("n"), F.max("top").alias("top"), F.min("low").alias("low"), F.max("gaps").alias("gaps")).first() for x in (v, e))
    if not v["graphs"] or v["gaps"] or e["gaps"] or max(v["n"], e["n"] or 0) > LARGEST or min(v["low"], e["low"] or 0) < 0:
        return None
    # files enough for all cores, however small the table
    files = 4 * db.spark.sparkContext.defaultParallelism
    rows = store.cut(local.pack(db).repartition(files, "gid").mapInArrow(_Index(seed, rounds), FIELDS))
    if rows.where("twice").limit(1).count():
        store.free(rows)
        return None
    return Table(rows, v["graphs"], v["top"] + 1, 2 * (e["top"] or 0) + 2, seed, rounds, db.directed)


def _pack_windows(db: GraphDB, store: Store, seed: int, rounds: int) -> Table | None:
    """pack() from vertices and times alone."""
    gaps = F.max(F.when(F.greatest(*[F.col(x).isNull() for x in ("gid", "vid", "vl")]), 1).otherwise(0)).alias("gaps")
    w = db.window.rows
    v = w.groupBy("gid").agg(F.count("*").alias("n"), F.max("vl").alias("top"), F.min("vl").alias("low"), gaps)
    v = v.agg(F.count("*").alias("graphs"), F.max("n").alias("n"), F.max("top").alias("top"), F.min("low").alias("low"), F.max("gaps").alias("gaps")).first()
    if not v["graphs"] or v["gaps"] or v["n"] > LARGEST or v["low"] < 0:
        return None
    none = F.expr("array()").cast("array<struct<src:bigint,dst:bigint,el:int>>")
    whole = w.groupBy("gid").agg(F.collect_list(F.struct("vid", "vl", "t")).alias("vs")).select("gid", "vs", none.alias("es"))
    rows = store.cut(whole.repartition(4 * db.spark.sparkContext.defaultParallelism, "gid").mapInArrow(_Index(seed, rounds, db.window.width), FIELDS))
    if rows.where(F.col("twice") | (F.col("pairs") > DENSEST)).limit(1).count():
        store.free(rows)
        return None
    return Table(rows, v["graphs"], v["top"] + 1, 4, seed, rounds, db.directed, db.window.width)


class _Part:
    """adapters.connected_sample of every packed graph."""

    def __init__(self, size: int, seed: int, width: int | None):
        self.size, self.seed, self.width = size, seed, width

    def near(self, row: dict, n: int) -> Callable[[np.ndarray], np.ndarray]:
        """Of some vertices all neighbours."""
        if self.width is None:
            u, v = np.array(row["src"] + row["dst"], np.int64), np.array(row["dst"] + row["src"], np.int64)
            order = np.argsort(u, kind="stable")
            v, at = v[order], np.r_[0, np.cumsum(np.bincount(u, minlength=n))]
            return lambda layer: np.unique(np.concatenate([v[at[x] : at[x + 1]] for x in layer.tolist()]))
        t = np.array(row["t"], np.int64)
        order, later = _span(t, self.width)
        at = t[order]
        low, high, place = np.searchsorted(at, at - self.width), np.arange(len(at)) + later + 1, np.full(n, -1)
        place[order] = np.arange(len(order))

        def met(layer: np.ndarray) -> np.ndarray:
            k = np.sort(place[layer])
            k = k[k >= 0]
            # neighbours of each in order of time, from where those of the one before end
            start = np.maximum(low[k], np.r_[0, high[k[:-1]]]) if len(k) else k
            m = np.maximum(high[k] - start, 0)
            return order[np.arange(int(m.sum())) + np.repeat(start - (np.cumsum(m) - m), m)]

        return met

    def taken(self, row: dict) -> np.ndarray:
        gid, vid = row["gid"], row["vid"]
        h = [hashlib.md5(f"{self.seed}|{gid}|{v}".encode()).digest() for v in vid]
        near, got = self.near(row, len(vid)), np.zeros(len(vid), bool)
        layer = order = [min(range(len(vid)), key=lambda k: (h[k], vid[k]))]
        got[layer] = True
        while layer and len(order) < self.size:
            new = near(np.array(layer))
            layer = sorted(new[~got[new]].tolist(), key=lambda k: (h[k], vid[k]))
            got[layer] = True
            order = order + layer
        return np.sort(np.array(order[: self.size]))

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for row in b.to_pylist():
                kept = self.taken(row)
                place = np.full(len(row["vid"]), -1)
                place[kept] = np.arange(len(kept))
                src, dst = place[np.array(row["src"], np.int64)], place[np.array(row["dst"], np.int64)]
                both = (src >= 0) & (dst >= 0)
                h = np.array(row["hashes"], np.int64).reshape(-1, len(row["vid"]))[:, kept].ravel()
                t = np.zeros(0, np.int64) if self.width is None else np.array(row["t"], np.int64)[kept]
                n = int(both.sum()) if self.width is None else int(_span(t, self.width)[1].sum())
                out.append((row["gid"], np.array(row["vid"])[kept], np.array(row["vl"])[kept], src[both], dst[both], np.array(row["el"], np.int64)[both], h, False, t, n))
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True) if out else [()] * len(b.schema), b.schema, strict=True)], names=b.schema.names)


def connected_sample(table: Table, size: int, seed: int, store: Store) -> Table:
    """A connected part of `size` vertices of every graph, or its whole start component; see adapters.connected_sample."""
    return replace(table, rows=store.cut(table.rows.repartition(4 * table.rows.sparkSession.sparkContext.defaultParallelism).mapInArrow(_Part(size, seed, table.width), FIELDS)), known={})


def deal_parts(part: np.ndarray, order: list[int], size: int, near: Callable[[np.ndarray], np.ndarray]) -> np.ndarray:
    """A part's number for every vertex that has none (-1), in connected parts of at most `size` vertices.

    Breadth-first from the first vertex in order that is left, whole layers at a time, and of the last layer the first in
    order; again until no vertex is left."""
    part, rank, k = part.copy(), np.empty(len(part), np.int64), int(part.max(initial=-1)) + 1
    rank[order] = np.arange(len(order))
    for first in order:
        if part[first] >= 0:
            continue
        part[first], left, layer = k, size - 1, np.array([first])
        while left and len(layer):
            new = near(layer)
            new = new[part[new] < 0]
            layer = new[np.argsort(rank[new])][:left]
            part[layer] = k
            left -= len(layer)
        k += 1
    return part


def hash_order(seed: int, gid: int, vid: list[int]) -> list[int]:
    """Places of a graph's vertices by hash, then id."""
    h = [hashlib.md5(f"{seed}|{gid}|{v}".encode()).digest() for v in vid]
    return sorted(range(len(vid)), key=lambda k: (h[k], vid[k]))


class _Parts(_Part):
    """adapters.connected_parts of every packed graph. In a window graph the times of parts are moved away from each other,
    so that no edge is left between them."""

    def moved(self, gid: int, vid: np.ndarray, t: np.ndarray) -> np.ndarray:
        order, _ = _span(t, self.width)
        part = np.full(len(t), -1)
        part[t == NEVER] = 0
        run = np.cumsum(np.diff(t[order], prepend=t[order[:1]]) > self.width)
        small = np.bincount(run)[run] <= self.size if len(run) else np.zeros(0, bool)
        part[order[small]] = run[small] + 1
        if small.all():
            return t
        part = deal_parts(part, hash_order(self.seed, gid, vid.tolist()), self.size, self.near({"t": t}, len(t)))
        by = order[np.lexsort((t[order], part[order]))]
        own = np.diff(part[by], prepend=part[by[0]]) != 0
        out = t.copy()
        out[by] = np.cumsum(np.where(own, self.width + 1, np.diff(t[by], prepend=t[by[0]])))
        return out

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            of = lambda c, k, b=b: b.column(c)[k].values.to_numpy(zero_copy_only=False)
            new = {c: [] for c in (("t", "pairs") if self.width is not None else ("src", "dst", "el", "pairs"))}
            for k, gid in enumerate(b.column("gid").to_pylist()):
                vid = of("vid", k)
                if self.width is not None:
                    t = self.moved(gid, vid, of("t", k))
                    row = (t, int(_span(t, self.width)[1].sum()))
                else:
                    src, dst, el = of("src", k), of("dst", k), of("el", k)
                    part = deal_parts(np.full(len(vid), -1), hash_order(self.seed, gid, vid.tolist()), self.size, self.near({"src": src.tolist(), "dst": dst.tolist()}, len(vid)))
                    both = part[src] == part[dst]
                    row = (src[both], dst[both], el[both], int(both.sum()))
                for c, x in zip(new, row, strict=True):
                    new[c].append(x)
            yield pa.RecordBatch.from_arrays([pa.array(new[f.name], f.type) if f.name in new else b.column(f.name) for f in b.schema], schema=b.schema)


def connected_parts(table: Table, size: int, seed: int, store: Store) -> Table:
    """Every graph cut into connected parts of at most `size` vertices, none of them left out; see adapters.connected_parts."""
    return replace(table, rows=store.cut(table.rows.mapInArrow(_Parts(size, seed, table.width), FIELDS)), known={})


# ---- walks ----------------------------------------------------------------------------------------------------------------


@dataclass
class Level:
    """One step of a walk: ways (pattern, i, j, forward) to go on, none for the first; keep: (way, el, lv) to the pattern
    made, for the first with the label lu as way; allow: patterns that go on by round, None for all; listed: patterns
    that go on only in graphs whose originals hold them."""

    ways: list[tuple[int, int, int, bool]] | None = None
    keep: dict[tuple[int, int, int], int] = field(default_factory=dict)
    allow: dict[int, set[int]] | None = None
    listed: frozenset[int] = frozenset()


def trie(codes: dict[int, Code]) -> tuple[list[Level], dict[int, int]]:
    """The walk through all prefixes of some codes, and for each code its pattern number in it."""
    ids, levels = {}, []
    for code in codes.values():
        for k, (i, j, li, le, lj) in enumerate(code.edges):
            own = code.edges[: k + 1]
            if own in ids:
                continue
            ids[own] = len(ids)
            if k == len(levels):
                levels.append(Level([] if k else None))
            level = levels[k]
            if k:
                way = (ids[own[:-1]], i, j, i < j)
                if way not in level.ways:
                    level.ways.append(way)
                level.keep[level.ways.index(way), le, lj] = ids[own]
            else:
                level.keep[li, le, lj] = ids[own]
    return levels, {p: ids[c.edges] for p, c in codes.items()}


def _towards(levels: list[Level], need: set[int]) -> list[Level]:
    """The levels with nothing but the steps to some patterns."""
    out = []
    for level in reversed(levels):
        keep = {k: p for k, p in level.keep.items() if p in need}
        listed, ways = level.listed & need, level.ways
        if ways is not None:
            used = sorted({k[0] for k in keep})
            place = {w: i for i, w in enumerate(used)}
            keep = {(place[w], el, lv): p for (w, el, lv), p in keep.items()}
            ways = [ways[w] for w in used]
            need = need | {w[0] for w in ways}
        if keep or out:
            out.append(replace(level, ways=ways, keep=keep, listed=listed))
    return out[::-1]


@dataclass(frozen=True)
class Walk:
    """Counts at the end of a walk over the folds of some rounds, or over the originals (round 0).

    ways: keys of the steps that they allow, by graphs and embeddings; seed: keys of single arcs; else the patterns in
    `ends`, by graphs. lists: a walk to all listed patterns over the originals. exact: embeddings are counted as well;
    else `emb` is the number of graphs."""

    table: Table
    rounds: list[int]
    quota: Quota | None
    levels: list[Level]
    ways: list[tuple[int, int, int, bool]] | None = None
    seed: bool = False
    ends: frozenset[int] = frozenset()
    lists: tuple[list[Level], dict[int, int]] | None = None
    exact: bool = True

    def key(self, way, el, lv):
        return (way * self.table.elabels + el) * self.table.labels + lv

    def split(self, key: int) -> tuple[int, int, int]:
        rest, lv = divmod(key, self.table.labels)
        return (*divmod(rest, self.table.elabels), lv)

    def _arcs(self, g: Graphs, rnd: int) -> Arcs:
        t = self.table
        return g.folded(self.quota, t.hashes_of(g, rnd), t.directed) if rnd else Arcs.of(g.graph, g.label, g.a, g.b, g.el, t.directed)

    def _first(self, arcs: Arcs, some: slice = slice(None)) -> Iterator[tuple]:
        """Steps (rows, vertex, way, el, lv, columns)."""
        lu, lv = arcs.label[arcs.u], arcs.label[arcs.v]
        own = (lu < lv) | ((lu == lv) & ((arcs.el % 2 == 0) | (not self.table.directed)))
        k = np.nonzero(own)[0][some]
        yield k, arcs.v[k], lu[k], arcs.el[k], lv[k]

    def _steps(self, arcs: Arcs, at: list[np.ndarray], pid: np.ndarray, ways: list[tuple[int, int, int, bool]]) -> Iterator[tuple]:
        top = max((w[0] for w in ways), default=-1) + 1
        for turn in sorted({(i, -1 if forward else j) for _, i, j, forward in ways}):
            of = np.full(max(top, int(pid.max()) + 1 if len(pid) else 0), -1)
            for w, (p, i, j, forward) in enumerate(ways):
                if (i, -1 if forward else j) == turn:
                    of[p] = w
            rows = np.nonzero(of[pid] >= 0)[0]
            u = at[turn[0]][rows]
            n = arcs.at[u + 1] - arcs.at[u]
            part = np.cumsum(n) // BLOCK
            cuts = [0, *(np.nonzero(np.diff(part))[0] + 1).tolist(), len(rows)]
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                m = n[lo:hi]
                r = np.repeat(rows[lo:hi], m)
                k = np.arange(len(r)) + np.repeat(arcs.at[u[lo:hi]] - (np.cumsum(m) - m), m)
                v = arcs.v[k]
                if turn[1] < 0:
                    ok = np.ones(len(r), bool)
                    for c in at:
                        ok &= c[r] != v
                else:
                    ok = at[turn[1]][r] == v
                r, k, v = r[ok], k[ok], v[ok]
                yield r, v, of[pid[r]], arcs.el[k], arcs.label[v]

    def _named(self, level: Level, way: np.ndarray, el: np.ndarray, lv: np.ndarray) -> np.ndarray:
        if not level.keep:
            return np.full(len(way), -1)
        keys, pids = np.array([self.key(*k) for k in level.keep]), np.array(list(level.keep.values()))
        order = np.argsort(keys)
        keys, pids = keys[order], pids[order]
        k = self.key(way, el, lv)
        at = np.minimum(np.searchsorted(keys, k), len(keys) - 1)
        return np.where(keys[at] == k, pids[at], -1)

    def _embeddings(self, arcs: Arcs, levels: list[Level], rnd: int, there: dict[int, np.ndarray], seen: set[int] | None = None, some: slice = slice(None)) -> tuple:
        """Columns of vertices and the pattern of every embedding of the last level; with `seen`, (pattern, graphs) of
        all levels instead, where the last one is not kept."""
        at, pid, met = [], np.zeros(0, np.int64), []
        for k, level in enumerate(levels):
            parts = []
            for r, v, way, el, lv in self._first(arcs, some) if level.ways is None else self._steps(arcs, at, pid, level.ways):
                new = self._named(level, way, el, lv)
                ok = new >= 0
                if level.allow is not None:
                    ok &= np.isin(new, list(level.allow.get(rnd, ())))
                graph = arcs.graph[arcs.u[r] if level.ways is None else at[0][r]]
                for p in level.listed:
                    ok &= (new != p) | there[p][graph]
                if seen is not None:
                    # one number for pattern and graph
                    own = ok & np.isin(new, list(seen))
                    met.append(np.unique(new[own] * (len(arcs.graph) + 1) + graph[own]))
                if seen is None or k + 1 < len(levels):
                    r, v, way, new = r[ok], v[ok], way[ok], new[ok]
                    if level.ways is None:
                        cols = [arcs.u[r], v]
                    else:  # a closing edge adds no vertex, so the place of a new one is its pattern's
                        cols, place = [*(c[r] for c in at), np.full(len(r), -1)], np.array([w[2] if w[3] else -1 for w in level.ways])[way]
                        for x in np.unique(place[place >= 0]).tolist():
                            cols[x] = np.where(place == x, v, cols[x])
                    parts.append([*cols, new])
            if seen is not None and k + 1 == len(levels):
                break
            cols = [np.concatenate(c) for c in zip(*parts, strict=True)] if parts else [np.zeros(0, np.int64)] * (k + 3)
            order = np.argsort(arcs.graph[cols[0]], kind="stable")
            at, pid = [c[order] for c in cols[:-1]], cols[-1][order]
        if seen is None:
            return at, pid
        both = np.unique(np.concatenate(met)) if met else np.zeros(0, np.int64)
        return both // (len(arcs.graph) + 1), both % (len(arcs.graph) + 1)

    def _counted(self, arcs: Arcs, steps: Iterator[tuple], first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """key, graphs, embeddings."""
        most, pairs, keys = len(arcs.graph) + 1, [], []
        for r, _, way, el, lv in steps:
            key = self.key(way, el, lv)
            keys.append(np.unique(key, return_counts=True))
            graph = arcs.graph[first[r]]
            low, wide = (int(graph.min()), int(graph.max()) - int(graph.min()) + 1) if len(graph) else (0, 1)
            own, place = keys[-1][0], np.searchsorted(keys[-1][0], key)
            if len(own) * wide <= 4 * len(key):
                k = np.nonzero(np.bincount(place * wide + graph - low, minlength=1))[0]
                pairs.append(own[k // wide] * most + k % wide + low if len(own) else np.zeros(0, np.int64))
            else:
                pairs.append(np.unique(key * most + graph))
        if not keys:
            return (np.zeros(0, np.int64),) * 3
        own, at = np.unique(np.concatenate([k for k, _ in keys]), return_inverse=True)
        emb = np.bincount(at, np.concatenate([n for _, n in keys]), minlength=len(own)).astype(np.int64)
        pair = np.unique(np.concatenate(pairs))
        return own, np.bincount(np.searchsorted(own, pair // most), minlength=len(own)), emb

    def _degrees(self, arcs: Arcs, at: list[np.ndarray], pid: np.ndarray, ways: list[tuple[int, int, int, bool]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """_counted of all steps, which are counted without being taken: arcs of a vertex less those to the embedding's own."""
        labels, n, graphs = self.table.labels, len(arcs.graph), int(arcs.graph.max()) + 1 if len(arcs.graph) else 1
        codes, code = np.unique(arcs.el * labels + arcs.label[arcs.v], return_inverse=True)
        if not len(codes) or not len(pid) or not ways:
            return (np.zeros(0, np.int64),) * 3
        degree = np.bincount(arcs.u * len(codes) + code, minlength=n * len(codes)).reshape(n, len(codes))
        order = np.argsort(arcs.u * n + arcs.v, kind="stable")
        pair, code = (arcs.u * n + arcs.v)[order], code[order]
        by = np.argsort(pid, kind="stable")
        bounds, total = np.searchsorted(pid[by], np.arange(max(int(pid.max()), max(w[0] for w in ways)) + 2)), {}
        for w, (p, i, j, forward) in enumerate(ways):
            rows = by[bounds[p] : bounds[p + 1]]
            u, m = at[i][rows], np.zeros((graphs, len(codes)), np.int64)
            if forward:
                times = np.bincount(u, minlength=n)
                used = np.nonzero(times)[0]
                np.add.at(m, arcs.graph[used], times[used, None] * degree[used])
            for c in range(len(at)) if forward else (j,):
                v = at[c][rows]
                there = v >= 0
                k = u[there] * n + v[there]
                lo = np.searchsorted(pair, k)
                met = np.searchsorted(pair, k, side="right") - lo
                where = np.repeat(lo, met) + np.arange(int(met.sum())) - np.repeat(np.cumsum(met) - met, met)
                own = np.bincount(np.repeat(arcs.graph[u[there]], met) * len(codes) + code[where], minlength=graphs * len(codes)).reshape(graphs, len(codes))
                m += -own if forward else own
            for k in np.nonzero(m.any(axis=0))[0].tolist():
                total[int(self.key(w, codes[k] // labels, codes[k] % labels))] = (int((m[:, k] > 0).sum()), int(m[:, k].sum()))
        return tuple(np.array(x, np.int64) for x in (list(total), [s for s, _ in total.values()], [e for _, e in total.values()]))

    def _possible(self, levels: list[Level], rnd: int, there: dict[int, np.ndarray], n: Counter, els: list[int]) -> tuple[dict[int, tuple], set[int]]:
        """Of a graph with n vertices of each label: patterns that the walk may reach with their labels, and keys of steps that may follow."""
        fits = lambda ls: all(n[x] >= m for x, m in Counter(ls).items())
        seen: dict[int, tuple] = {}
        for level in levels:
            for (way, _, lv), new in level.keep.items():
                if level.ways is None:
                    ls = (way, lv)
                else:
                    p, _, _, forward = level.ways[way]
                    if p not in seen:
                        continue
                    ls = (*seen[p], lv) if forward else seen[p]
                ok = (level.allow is None or new in level.allow.get(rnd, ())) and (new not in level.listed or there[new][0])
                if ok and fits(ls):
                    seen[new] = ls
        if self.seed:
            return seen, {self.key(x, el, y) for x in n for y in n for el in els if (x < y or (x == y and (el % 2 == 0 or not self.table.directed))) and fits((x, y))}
        keys = set()
        for w, (p, _, j, forward) in enumerate(self.ways or ()):
            if p in seen:
                keys |= {self.key(w, el, lv) for el in els for lv in (n if forward else (seen[p][j],)) if not forward or fits((*seen[p], lv))}
        return seen, keys

    def _open(self, arcs: Arcs, at: list[np.ndarray], pid: np.ndarray, ways: list[tuple[int, int, int, bool]]) -> set[tuple[int, int, int]]:
        """(way, el, lv) of all steps that some embedding allows; few embeddings take their steps, of many they are counted."""
        if len(pid) and len(pid) * int(np.diff(arcs.at).max()) <= BLOCK:
            parts = [np.unique(self.key(way, el, lv)) for _, _, way, el, lv in self._steps(arcs, at, pid, ways)]
            return {self.split(k) for part in parts for k in part.tolist()}
        return {self.split(k) for k in self._degrees(arcs, at, pid, ways)[0].tolist()}

    def _held(self, arcs: Arcs, levels: list[Level], rnd: int, there: dict[int, np.ndarray], need: set[int], some: slice) -> set[int]:
        """Of one graph the patterns of the last level that some first steps lead to, with those on the way."""
        if not need:
            return set()
        levels = _towards(levels, need)
        if len(levels) == 1:
            return set(self._embeddings(arcs, levels, rnd, there, need, some)[0].tolist())
        at, pid = self._embeddings(arcs, levels[:-1], rnd, there, some=some)
        last = levels[-1]
        own = {last.keep[k] for k in self._open(arcs, at, pid, last.ways) & set(last.keep)}
        return {p for p in own if (last.allow is None or p in last.allow.get(rnd, ())) and (p not in last.listed or there[p][0])} | set(np.unique(pid).tolist())

    def _shown(self, g: Graphs, rnd: int, levels: list[Level], there: dict[int, np.ndarray], ends: set[int] | None) -> set[int]:
        """Of one graph the patterns of `ends` (and some on the way to them), or else the keys of steps, that it holds.

        A part's embeddings are the graph's, and so are those from some first steps: what one shows need not be looked for again."""
        found, goal = set(), None
        for first in (*[k for k in PARTS if 2 * k < len(g.vid)], None):
            part = g.part(first)
            arcs = self._arcs(part, rnd)
            if goal is None:
                els = [1] if g.t is not None else np.unique(g.el).tolist()
                els = [2 * e for e in els] + ([2 * e + 1 for e in els] if self.table.directed else [])
                seen, goal = self._possible(levels, rnd, there, Counter(arcs.label.tolist()), els)
                goal = goal if ends is None else ends & set(seen)
            top = int(np.diff(arcs.at).max()) if len(arcs.u) else 1
            step = max(1, BLOCK // max(1, top) ** max(0, len(levels) - (1 if ends is None else 2)))
            for lo in range(0, max(1, len(arcs.u)), step):
                left = goal - found
                if not left:
                    return found
                some = slice(lo, lo + step)
                if ends is not None:
                    for depth in range(len(levels), 0, -1):
                        found |= self._held(arcs, levels[:depth], rnd, there, {p for p in levels[depth - 1].keep.values() if p in left} - found, some)
                elif self.seed:
                    found.update(self._counted(arcs, self._first(arcs, some), arcs.u)[0].tolist())
                else:
                    open_ = sorted({k // (self.table.labels * self.table.elabels) for k in left})
                    ways = [self.ways[w] for w in open_]
                    at, pid = self._embeddings(arcs, _towards(levels, {w[0] for w in ways}), rnd, there, some=some)
                    for w, el, lv in self._open(arcs, at, pid, ways):
                        found.add(self.key(open_[w], el, lv))
        return found

    def _alone(self, g: Graphs) -> Iterator[tuple]:
        """Counts of one graph by round, without embeddings."""
        there = {}
        if self.lists:
            levels, of = self.lists
            held = replace(self, ways=None, seed=False)._shown(g, 0, levels, {}, set(of.values()))
            there = {pid: np.array([k in held]) for pid, k in of.items()}
        for rnd in self.rounds:
            ends = None if self.seed or self.ways is not None else set(self.ends)
            shown = self._shown(g, rnd, self.levels, there, ends)
            key = np.array(sorted(shown if ends is None else shown & ends), np.int64)
            yield rnd, key, np.ones(len(key), np.int64), np.ones(len(key), np.int64)

    def _together(self, g: Graphs) -> Iterator[tuple]:
        """Counts of some graphs by round."""
        there = {}
        if self.lists:
            levels, of = self.lists
            p, at = self._embeddings(self._arcs(g, 0), levels, 0, {}, set(of.values()))
            for pid, k in of.items():
                there[pid] = np.zeros(len(g.gid), bool)
                there[pid][at[p == k]] = True
        for rnd in self.rounds:
            arcs = self._arcs(g, rnd)
            if self.seed:
                key, sup, emb = self._counted(arcs, self._first(arcs), arcs.u)
            elif self.ways is not None:
                at, pid = self._embeddings(arcs, self.levels, rnd, there)
                key, sup, emb = self._degrees(arcs, at, pid, self.ways)
            else:
                p, _ = self._embeddings(arcs, self.levels, rnd, there, set(self.ends))
                key, sup = np.unique(p, return_counts=True)
                emb = sup
            yield rnd, key, sup, emb

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        exact = self.exact and (self.seed or self.ways is not None)
        for b in batches:
            for g in _graphs(b, self.table.width, not exact):
                for rnd, key, sup, emb in self._alone(g) if not exact and len(g.gid) == 1 and g.n_edges > FEW else self._together(g):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(key), rnd), pa.int32()), pa.array(key, pa.int64()), pa.array(sup, pa.int64()), pa.array(emb, pa.int64())], names=["rnd", "key", "sup", "emb"])

    def counts(self) -> DataFrame:
        """rnd, key, sup, emb over all graphs."""
        task = replace(self, table=replace(self.table, rows=None, known={}))
        return self.table.rows.mapInArrow(task, COUNTS).groupBy("rnd", "key").agg(F.sum("sup").alias("sup"), F.sum("emb").alias("emb"))


def contains(table: Table, codes: dict[int, Code], rounds: list[int], quota: Quota | None) -> DataFrame:
    """rnd, pid, sup: graphs whose folds of a round (0: originals) hold a pattern; pairs without any are missing."""
    levels, of = trie(codes)
    names = F.broadcast(table.rows.sparkSession.createDataFrame([(k, p) for p, k in of.items()], "key long, pid int"))
    return Walk(table, rounds, quota, levels, ends=frozenset(of.values())).counts().join(names, "key").select("rnd", "pid", "sup")
