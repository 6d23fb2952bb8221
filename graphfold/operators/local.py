"""Matching inside one packed graph: a cross-check of the joins in `match`, and the cheaper way for many small graphs.

A packed graph is one row with its vertices and edges as arrays, so a task needs no shuffle after packing. It must fit in
a task's memory; graphs that may not are for `match`.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphfold.functions.codes import Code
from graphfold.model import GraphDB


def pack(db: GraphDB) -> DataFrame:
    """gid, vs (vid, vl), es (src, dst, el): a row for every graph that has a vertex."""
    v = db.vertices.groupBy("gid").agg(F.collect_list(F.struct("vid", "vl")).alias("vs"))
    e = db.edges.groupBy("gid").agg(F.collect_list(F.struct("src", "dst", "el")).alias("es"))
    none = F.expr("array()").cast("array<struct<src:bigint,dst:bigint,el:int>>")
    return v.join(e, "gid", "left").select("gid", "vs", F.coalesce("es", none).alias("es"))


class Packed:
    """One graph's vertices by label and arcs by vertex; edge labels doubled as in GraphDB.arcs()."""

    def __init__(self, vs: list[tuple[int, int]], es: list[tuple[int, int, int]], directed: bool):
        self.label = dict(vs)
        self.near: dict[int, dict[tuple[int, int], list[int]]] = {}
        self.joined: set[tuple[int, int, int]] = set()
        self.starts: dict[tuple[int, int, int], list[tuple[int, int]]] = {}
        flip = 1 if directed else 0
        for a, b, el in es:
            if a in self.label and b in self.label:
                self._arc(a, b, 2 * el)
                self._arc(b, a, 2 * el + flip)

    def _arc(self, u: int, v: int, el: int) -> None:
        self.near.setdefault(u, {}).setdefault((el, self.label[v]), []).append(v)
        self.joined.add((u, v, el))
        self.starts.setdefault((self.label[u], el, self.label[v]), []).append((u, v))

    def maps(self, code: Code) -> Iterator[tuple[int, ...]]:
        """Every injective map of a pattern that keeps its labels, one after the other: only the way to the present one is held."""
        if not code.edges:
            return
        _, _, li, le, lj = code.edges[0]
        for u, v in self.starts.get((li, le, lj), ()):
            at, todo = [u, v], [self._ways(code, 1, [u, v])]
            while todo:
                step = next(todo[-1], None)
                if step is None:
                    todo.pop()
                    del at[self._size(code, len(todo)) :]
                    continue
                if len(todo) == code.size:
                    yield tuple(at)
                    continue
                at += step
                todo.append(self._ways(code, len(todo) + 1, at))

    @staticmethod
    def _size(code: Code, edges: int) -> int:
        """Vertices that the first edges of a code reach."""
        return 1 + max((max(e[:2]) for e in code.edges[:edges]), default=0)

    def _ways(self, code: Code, k: int, at: list[int]) -> Iterator[list[int]]:
        """Vertices to add for edge k: a new one each, none for an edge that closes; one empty way at the end."""
        if k == code.size:
            yield []
            return
        i, j, _, le, lj = code.edges[k]
        if i > j:
            if (at[i], at[j], le) in self.joined:
                yield []
            return
        used = set(at)
        for v in self.near.get(at[i], {}).get((le, lj), ()):
            if v not in used:
                yield [v]


def count_batch(db: GraphDB, patterns: dict[int, Code]) -> DataFrame:
    """pid, gid, n: embeddings of each pattern in each graph that has any. A graph without edges has none."""
    directed, codes = db.directed, dict(patterns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for row in b.to_pylist():
                g = Packed([(v["vid"], v["vl"]) for v in row["vs"]], [(e["src"], e["dst"], e["el"]) for e in row["es"]], directed)
                for pid, code in codes.items():
                    n = sum(1 for _ in g.maps(code))
                    if n:
                        out.append((pid, row["gid"], n))
            cols = list(zip(*out, strict=True)) or [(), (), ()]
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int32()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.int64())], ["pid", "gid", "n"])

    return pack(db).mapInArrow(run, "pid int, gid long, n long")
