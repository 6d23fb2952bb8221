"""Generated graph databases: random seed patterns are put together until a graph has its size.

Parameters: graphs, average size in vertices, number of seed patterns, average size of a seed, vertex labels, edge
labels. A seed is a random tree with some extra edges. A graph draws its size, then seeds until it is reached; each is
joined to what is there by identifying a random vertex of the same label if there is one, else by a random edge.
All numbers come from md5, so a graph is the same in every partitioning. Also a data source, `graphfold_synth`.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from graphfold.model import GraphDB

SCHEMA = "gid long, kind string, a long, b long, label int"


class _Dice:
    def __init__(self, *key):
        self.key, self.n = "|".join(map(str, key)), 0

    def unit(self) -> float:
        self.n += 1
        return int(hashlib.md5(f"{self.key}|{self.n}".encode()).hexdigest()[:13], 16) / 16**13

    def below(self, n: int) -> int:
        return min(n - 1, int(self.unit() * n))

    def poisson(self, mean: float) -> int:
        """By inversion, in pieces that keep exp(-mean) above underflow."""
        total = 0
        while mean > 0:
            part = min(mean, 200.0)
            u, p, k = self.unit(), math.exp(-part), 0
            acc = p
            while u > acc and k < 10 * part + 50:
                k += 1
                p *= part / k
                acc += p
            total, mean = total + k, mean - part
        return total


@dataclass(frozen=True)
class Spec:
    graphs: int = 100
    size: int = 100
    seeds: int = 50
    seed_size: int = 5
    vlabels: int = 5
    elabels: int = 1
    seed: int = 42

    def pattern(self, k: int) -> tuple[list[int], list[tuple[int, int, int]]]:
        d = _Dice(self.seed, "pattern", k)
        n = max(2, d.poisson(self.seed_size))
        labels = [1 + d.below(self.vlabels) for _ in range(n)]
        edges = {(d.below(v), v): 1 + d.below(self.elabels) for v in range(1, n)}
        for _ in range(n // 3):
            a, b = sorted((d.below(n), d.below(n)))
            if a != b:
                edges.setdefault((a, b), 1 + d.below(self.elabels))
        return labels, [(a, b, e) for (a, b), e in edges.items()]

    def graph(self, gid: int, patterns: list) -> tuple[list[int], dict[tuple[int, int], int]]:
        d = _Dice(self.seed, "graph", gid)
        want, labels, edges = max(2, d.poisson(self.size)), [], {}
        while len(labels) < want:
            own, links = patterns[d.below(len(patterns))]
            at, base = {}, len(labels)
            if base:
                v = d.below(len(own))
                same = [u for u in range(base) if labels[u] == own[v]]
                if same:
                    at[v] = same[d.below(len(same))]
            for v, x in enumerate(own):
                if v not in at:
                    at[v] = len(labels)
                    labels.append(x)
            for a, b, e in links:
                edges.setdefault((min(at[a], at[b]), max(at[a], at[b])), e)
            if base and all(u >= base for u in at.values()):
                edges[d.below(base), base + d.below(len(labels) - base)] = 1 + d.below(self.elabels)
        return labels, edges


class _Part(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, spec: Spec, parts: int):
        self.spec, self.parts = spec, parts

    def partitions(self) -> list[_Part]:
        n, k = self.spec.graphs, max(1, min(self.parts, self.spec.graphs))
        return [_Part(i * n // k, (i + 1) * n // k) for i in range(k)]

    def read(self, partition: _Part) -> Iterator[tuple]:
        patterns = [self.spec.pattern(k) for k in range(self.spec.seeds)]
        for gid in range(partition.lo, partition.hi):
            labels, edges = self.spec.graph(gid, patterns)
            yield from ((gid, "v", v, None, x) for v, x in enumerate(labels))
            yield from ((gid, "e", a, b, x) for (a, b), x in sorted(edges.items()))


class SyntheticSource(DataSource):
    """spark.read.format("graphfold_synth").options(graphs=..., size=..., partitions=...)"""

    @classmethod
    def name(cls) -> str:
        return "graphfold_synth"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> _Reader:
        o = self.options
        return _Reader(Spec(**{k: int(o[k.lower()]) for k in Spec.__dataclass_fields__ if k.lower() in o}), int(o.get("partitions", 8)))


def synthetic(spark: SparkSession, graphs: int, size: int, seeds: int = 50, seed_size: int = 5, vlabels: int = 5, elabels: int = 1, seed: int = 42, partitions: int = 8) -> GraphDB:
    spark.dataSource.register(SyntheticSource)
    o = {"graphs": graphs, "size": size, "seeds": seeds, "seed_size": seed_size, "vlabels": vlabels, "elabels": elabels, "seed": seed, "partitions": partitions}
    rows = spark.read.format("graphfold_synth").options(**o).load()
    v = rows.where("kind = 'v'").selectExpr("gid", "a as vid", "label as vl")
    e = rows.where("kind = 'e'").selectExpr("gid", "a as src", "b as dst", "label as el")
    return GraphDB(v, e, tuple(f"v{k + 1}" for k in range(vlabels)), tuple(f"e{k + 1}" for k in range(elabels)))
