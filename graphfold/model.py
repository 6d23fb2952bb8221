"""Tables that make up a graph database, and intermediate tables in a folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed schemas; readers never infer.
VERTICES = "gid long, vid long, vl int"
EDGES = "gid long, src long, dst long, el int"
ARCS = "rnd int, gid long, u long, v long, lu int, el int, lv int"
EMBEDDINGS = "rnd int, gid long, pid int, vmap array<long>"


class Store:
    """Writes intermediate tables to spark.checkpoint.dir (a temporary folder only where that is unset) and reads them
    back, which ends their lineage at files that survive a lost executor."""

    def __init__(self, spark: SparkSession, path: str | None = None):
        self.spark = spark
        base = path or spark.sparkContext.getConf().get("spark.checkpoint.dir") or tempfile.gettempdir()
        self.root = f"{base.rstrip('/')}/graphfold-{uuid.uuid4().hex}"
        self.n = 0

    def cut(self, df: DataFrame) -> DataFrame:
        self.n += 1
        path = f"{self.root}/{self.n}"
        df.write.option("compression", "zstd").parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._cut_path = path
        return out

    def free(self, *dfs: DataFrame | None) -> None:
        for df in dfs:
            if path := getattr(df, "_cut_path", None):
                p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
                p.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(p, True)


@dataclass(frozen=True)
class TimeWindow:
    """What makes up undirected window graphs: rows (gid, vid, vl, t), with an edge where times differ by `width` at most.

    It stands for the vertices and edges that it came with; a database with others of them is no window database."""

    rows: DataFrame
    width: int
    vertices: DataFrame
    edges: DataFrame

    def of(self, db: GraphDB) -> bool:
        return db.vertices is self.vertices and db.edges is self.edges and not db.directed


@dataclass(frozen=True)
class GraphDB:
    """Labelled graphs as flat tables: vertices (gid, vid, vl), edges (gid, src, dst, el), optional classes (gid, cls).

    Undirected edges are stored once with src < dst. vlabels and elabels name the labels 1, 2, ... in order."""

    vertices: DataFrame
    edges: DataFrame
    vlabels: tuple[str, ...] = ()
    elabels: tuple[str, ...] = ("e",)
    directed: bool = False
    classes: DataFrame | None = None
    window: TimeWindow | None = None

    @property
    def spark(self) -> SparkSession:
        return self.vertices.sparkSession

    def graphs(self) -> DataFrame:
        """gid, n_v, n_e of every graph that has a vertex."""
        v = self.vertices.groupBy("gid").agg(F.count("*").alias("n_v"))
        e = self.edges.groupBy("gid").agg(F.count("*").alias("n_e"))
        return v.join(e, "gid", "left").select("gid", "n_v", F.coalesce("n_e", F.lit(0)).alias("n_e"))

    def count(self) -> int:
        return self.vertices.select("gid").distinct().count()

    def validate(self) -> GraphDB:
        """A simple graph: loops and edges without both ends dropped, equal edges once, undirected ends in order."""
        ends = self.edges.where("src <> dst")
        if not self.directed:
            ends = ends.select("gid", F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "el")
        v = self.vertices.select("gid", "vid").distinct()
        e = ends.distinct().join(v.withColumnRenamed("vid", "src"), ["gid", "src"], "left_semi").join(v.withColumnRenamed("vid", "dst"), ["gid", "dst"], "left_semi")
        return replace(self, vertices=self.vertices.dropDuplicates(["gid", "vid"]), edges=e.select("gid", "src", "dst", "el"))

    def induced(self, keep: Column) -> GraphDB:
        """Vertices that meet a condition, and the edges between them."""
        v = self.vertices.where(keep)
        ids = v.select("gid", "vid")
        e = self.edges.join(ids.withColumnRenamed("vid", "src"), ["gid", "src"], "left_semi").join(ids.withColumnRenamed("vid", "dst"), ["gid", "dst"], "left_semi")
        return replace(self, vertices=v, edges=e.select("gid", "src", "dst", "el"))

    def filter_labels(self, vertex: list[int] | None = None, edge: list[int] | None = None) -> GraphDB:
        db = self.induced(F.col("vl").isin(vertex)) if vertex is not None else self
        return replace(db, edges=db.edges.where(F.col("el").isin(edge))) if edge is not None else db

    def filter_graphs(self, gids: DataFrame) -> GraphDB:
        return replace(self, vertices=self.vertices.join(gids.select("gid"), "gid", "left_semi"), edges=self.edges.join(gids.select("gid"), "gid", "left_semi"))

    def filter_size(self, least: int, most: int) -> GraphDB:
        return self.filter_graphs(self.graphs().where(F.col("n_v").between(least, most)))

    def with_class(self, cls: str) -> GraphDB:
        if self.classes is None:
            raise ValueError("this database has no classes")
        return self.filter_graphs(self.classes.where(F.col("cls") == cls))

    def prune_labels(self, min_count: int) -> GraphDB:
        """Without vertices whose label occurs in fewer graphs than min_count: no pattern of that support holds them."""
        often = self.vertices.select("gid", "vl").distinct().groupBy("vl").count().where(F.col("count") >= min_count)
        v = self.vertices.join(F.broadcast(often.select("vl")), "vl", "left_semi").select("gid", "vid", "vl")
        return replace(self, vertices=v).induced(F.lit(True))

    def arcs(self) -> DataFrame:
        """Both directions of every edge with the labels of its ends: rnd (0), gid, u, v, lu, el, lv.

        Labels of edges are doubled; a directed edge has the odd one where it is walked against its direction."""
        l = self.vertices.select("gid", F.col("vid").alias("src"), F.col("vl").alias("lu"))  # noqa: E741
        r = self.vertices.select("gid", F.col("vid").alias("dst"), F.col("vl").alias("lv"))
        e = self.edges.join(l, ["gid", "src"]).join(r, ["gid", "dst"])
        one = e.select(F.lit(0).alias("rnd"), "gid", F.col("src").alias("u"), F.col("dst").alias("v"), "lu", (F.col("el") * 2).alias("el"), "lv")
        return both_ways(one, self.directed)


def both_ways(one: DataFrame, directed: bool) -> DataFrame:
    """arcs with each row's reverse; one explode instead of reading the input twice."""
    fields = lambda u, v, lu, el, lv: F.struct(F.col(u).alias("u"), F.col(v).alias("v"), F.col(lu).alias("lu"), el.alias("el"), F.col(lv).alias("lv"))
    pair = F.array(fields("u", "v", "lu", F.col("el"), "lv"), fields("v", "u", "lv", F.col("el") + (1 if directed else 0), "lu"))
    return one.select("rnd", "gid", F.inline(pair))
