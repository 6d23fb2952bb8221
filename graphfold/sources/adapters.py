"""Graph databases from the given tables, from files, and from the text format of one line per vertex or edge."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace
from html.parser import HTMLParser

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphfold.model import EDGES, VERTICES, GraphDB, TimeWindow
from graphfold.operators.packed import deal_parts, hash_order

#: Label names that a driver may hold; vocabularies of labels are small by nature.
MOST_LABELS = 10_000


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def label_names(df: DataFrame, col: str) -> tuple[str, ...]:
    rows = df.select(F.col(col).cast("string").alias("x")).where(F.col("x").isNotNull()).distinct().limit(MOST_LABELS + 1).collect()
    if len(rows) > MOST_LABELS:
        raise ValueError(f"{col} has more than {MOST_LABELS} values; labels are categorical")
    return tuple(sorted(r.x for r in rows))


def coded(names: tuple[str, ...], c: Column) -> Column:
    """The 1-based place of a name in names, as an expression; 0 for others."""
    return F.coalesce(F.array_position(F.array(*[F.lit(n) for n in names]), c.cast("string")), F.lit(0)).cast("int")


def micros(ts: Column) -> Column:
    """Microseconds of a timestamp's own clock reading, in whatever time zone the session is."""
    return F.unix_micros(F.from_utc_timestamp(ts.cast("timestamp"), F.current_timezone()))


def _events(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, tuple[str, ...]]:
    e = load(spark, sf_dir, "events")
    names = label_names(e, "event_type")
    return e.select(F.col("user_id").alias("gid"), F.col("event_id").alias("vid"), coded(names, F.col("event_type")).alias("vl"), "ts", "props", "value"), names


def events_chain(spark: SparkSession, sf_dir: str, directed: bool = False) -> GraphDB:
    """A graph per user: events, joined to the next by (ts, event_id)."""
    e, names = _events(spark, sf_dir)
    nxt = F.lead("vid").over(Window.partitionBy("gid").orderBy("ts", "vid"))
    links = e.select("gid", "vid", nxt.alias("other")).where("other is not null")
    src, dst = (F.col("vid"), F.col("other")) if directed else (F.least("vid", "other"), F.greatest("vid", "other"))
    return GraphDB(e.select("gid", "vid", "vl"), links.select("gid", src.alias("src"), dst.alias("dst"), F.lit(1).alias("el")), names, ("next",), directed)


def gap_bucket(seconds: Column) -> Column:
    """1: under an hour, 2: under six, 3: longer."""
    return F.when(seconds < 3600, 1).when(seconds < 6 * 3600, 2).otherwise(3)


def events_window(spark: SparkSession, sf_dir: str, hours: int, gap_buckets: bool = False, directed: bool = False) -> GraphDB:
    """A graph per user: events, joined to every later one within some hours.

    A range join in time bins of that length: an event meets those of its own and the next bin, so a user with many
    events costs pairs of neighbouring bins, not all pairs."""
    e, names = _events(spark, sf_dir)
    width = hours * 3600 * 1_000_000
    t = e.select("gid", "vid", "vl", micros(F.col("ts")).alias("t")).withColumn("bin", F.floor(F.col("t") / width).cast("long"))
    a = t.select("gid", F.col("vid").alias("a"), F.col("t").alias("ta"), F.explode(F.array("bin", F.col("bin") + 1)).alias("bin"))
    b = t.select("gid", F.col("vid").alias("b"), F.col("t").alias("tb"), "bin")
    later = (F.col("tb") > F.col("ta")) | ((F.col("tb") == F.col("ta")) & (F.col("b") > F.col("a")))
    pair = a.join(b, ["gid", "bin"]).where(later & (F.col("tb") - F.col("ta") <= width) & (F.col("a") != F.col("b")))
    src, dst = (F.col("a"), F.col("b")) if directed else (F.least("a", "b"), F.greatest("a", "b"))
    el = gap_bucket((F.col("tb") - F.col("ta")) / 1_000_000) if gap_buckets else F.lit(1)
    edges = pair.select("gid", src.alias("src"), dst.alias("dst"), el.cast("int").alias("el"))
    vertices = e.select("gid", "vid", "vl")
    window = None if gap_buckets or directed else TimeWindow(t.select("gid", "vid", "vl", "t"), width, vertices, edges)
    return GraphDB(vertices, edges, names, ("under 1 h", "under 6 h", "longer") if gap_buckets else ("within",), directed, window=window)


STAR_EDGES = ("contains", "item_of", "placed", "shipped_by")


def _kind(kind: int, key: Column) -> Column:
    """A vertex id of one kind: the key times 8 plus the kind."""
    return key.cast("long") * 8 + kind


def _lineitems(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with a number of its own: (order, line) is not unique, so rows are numbered within their order."""
    li = load(spark, sf_dir, "lineitem")
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate")
    return li.select("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag", "l_linestatus", (F.col("l_orderkey") * 1000 + F.row_number().over(w)).alias("l_id"))


def _star(spark: SparkSession, sf_dir: str, gid: Column, names: dict[str, tuple[str, ...]], with_customer: bool) -> GraphDB:
    c = load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment", "c_nationkey").withColumn("gid", gid)
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority").join(c.select("gid", F.col("c_custkey").alias("o_custkey")), "o_custkey")
    li = _lineitems(spark, sf_dir).join(o.select("gid", F.col("o_orderkey").alias("l_orderkey")), "l_orderkey")
    p = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_type")
    s = load(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), (F.col("s_nationkey") % 5).cast("string").alias("s_group"))
    at, n = {}, 0
    for k, v in names.items():
        at[k], n = n, n + len(v)
    lab = lambda k, col: (coded(names[k], col) + at[k]).cast("int").alias("vl")
    parts = [
        o.select("gid", _kind(1, F.col("o_orderkey")).alias("vid"), lab("order", F.col("o_orderpriority"))),
        li.select("gid", _kind(2, F.col("l_id")).alias("vid"), lab("line", F.concat("l_returnflag", "l_linestatus"))),
        li.select("gid", "l_partkey").distinct().join(p, "l_partkey").select("gid", _kind(3, F.col("l_partkey")).alias("vid"), lab("part", F.col("p_type"))),
        li.select("gid", "l_suppkey").distinct().join(s, "l_suppkey").select("gid", _kind(4, F.col("l_suppkey")).alias("vid"), lab("supplier", F.col("s_group"))),
    ]
    edges = [
        li.select("gid", _kind(1, F.col("l_orderkey")).alias("src"), _kind(2, F.col("l_id")).alias("dst"), F.lit(1).alias("el")),
        li.select("gid", _kind(2, F.col("l_id")).alias("src"), _kind(3, F.col("l_partkey")).alias("dst"), F.lit(2).alias("el")),
        li.select("gid", _kind(2, F.col("l_id")).alias("src"), _kind(4, F.col("l_suppkey")).alias("dst"), F.lit(4).alias("el")),
    ]
    if with_customer:
        parts.append(c.select("gid", _kind(0, F.col("c_custkey")).alias("vid"), lab("customer", F.col("c_mktsegment"))))
        edges.append(o.select("gid", _kind(0, F.col("o_custkey")).alias("src"), _kind(1, F.col("o_orderkey")).alias("dst"), F.lit(3).alias("el")))
    v, e = parts[0], edges[0]
    for x in parts[1:]:
        v = v.unionByName(x)
    for x in edges[1:]:
        e = e.unionByName(x)
    flat = tuple(f"{k}:{x}" for k, own in names.items() for x in own)
    return GraphDB(v, e.select("gid", F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "el"), flat, STAR_EDGES, classes=c.select("gid", F.col("c_mktsegment").alias("cls")).distinct())


def _star_names(spark: SparkSession, sf_dir: str) -> dict[str, tuple[str, ...]]:
    li = load(spark, sf_dir, "lineitem").select(F.concat("l_returnflag", "l_linestatus").alias("x"))
    return {
        "order": label_names(load(spark, sf_dir, "orders"), "o_orderpriority"),
        "line": label_names(li, "x"),
        "part": label_names(load(spark, sf_dir, "part"), "p_type"),
        "supplier": ("0", "1", "2", "3", "4"),
        "customer": label_names(load(spark, sf_dir, "customer"), "c_mktsegment"),
    }


def star(spark: SparkSession, sf_dir: str) -> GraphDB:
    """A graph per customer: the customer, orders, line items, parts and suppliers; four edge labels."""
    return _star(spark, sf_dir, F.col("c_custkey"), _star_names(spark, sf_dir), True)


def bulk_star(spark: SparkSession, sf_dir: str) -> GraphDB:
    """A graph per nation and market segment, so of about a thousand vertices: orders, line items, parts, suppliers."""
    names = _star_names(spark, sf_dir)
    segments = names.pop("customer")
    return _star(spark, sf_dir, (F.col("c_nationkey") * 10 + coded(segments, F.col("c_mktsegment"))).cast("long"), names, False)


def dialogue(spark: SparkSession, sf_dir: str) -> GraphDB:
    """A graph per conversation: turns by role, joined to the next one."""
    t = load(spark, sf_dir, "conversations")
    names = label_names(t, "role")
    v = t.select(F.col("conv_id").alias("gid"), F.col("turn").alias("vid"), coded(names, F.col("role")).alias("vl"))
    nxt = F.lead("vid").over(Window.partitionBy("gid").orderBy("vid"))
    e = v.select("gid", F.col("vid").alias("src"), nxt.alias("dst"), F.lit(1).alias("el")).where("dst is not null")
    return GraphDB(v, e, names, ("next",))


TOKEN_CLASSES = ("digit", "long", "punctuation", "short")


def token_class(w: Column) -> Column:
    """1: holds a digit, 2: over five letters, 3: no letter, 4: other."""
    return F.when(w.rlike("[0-9]"), 1).when(~w.rlike(r"\p{L}"), 3).when(F.length(w) > 5, 2).otherwise(4)


def token_graph(spark: SparkSession, sf_dir: str, k: int | None = None) -> GraphDB:
    """A graph per labelled document: its words (the first k if given) by class, joined to the next; class toxic or clean."""
    lab = load(spark, sf_dir, "labels").select("doc_id", F.when(F.col("toxic") == 1, "toxic").otherwise("clean").alias("cls"))
    d = load(spark, sf_dir, "documents").select("doc_id", "text").join(lab, "doc_id")
    words = F.filter(F.split("text", r"[\x20\x09-\x0D]+"), lambda w: w != "")
    words = words if k is None else F.slice(words, 1, k)
    w = d.select(F.col("doc_id").alias("gid"), F.posexplode(words).alias("vid", "w"))
    v = w.select("gid", F.col("vid").cast("long").alias("vid"), token_class(F.col("w")).cast("int").alias("vl"))
    nxt = F.lead("vid").over(Window.partitionBy("gid").orderBy("vid"))
    e = v.select("gid", F.col("vid").alias("src"), nxt.alias("dst"), F.lit(1).alias("el")).where("dst is not null")
    return GraphDB(v, e, TOKEN_CLASSES, ("next",), classes=d.select(F.col("doc_id").alias("gid"), "cls"))


#: Vectors of a group that meet others in one task; a larger group is dealt in blocks, each against each.
KNN_BLOCK = 4096


def _per_group(blocks: dict[int, int]) -> Column:
    """Blocks of a row's group: 1 for groups not named."""
    if not blocks:
        return F.lit(1)
    return F.coalesce(F.try_element_at(F.create_map(*[F.lit(x).cast("long") for p in blocks.items() for x in p]), F.col("gid")), F.lit(1))


class _Near:
    """Of two blocks of a group gid, a, b, sim: for each a at least the k of largest similarity by six places, ties
    to the smaller b. All pairs are scored as products of matrices; those that may be among the k again, in the order of
    summation of the SQL."""

    def __init__(self, k: int):
        self.k = k

    def __call__(self, key: tuple, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = [pd.DataFrame({"gid": [], "a": [], "b": [], "sim": []}).astype({"gid": "int64", "a": "int64", "b": "int64", "sim": "float64"})]
        if len(left) and len(right):
            xa, xb = np.stack(left["xa"].to_numpy()), np.stack(right["xb"].to_numpy())
            a, b, na, nb = left["va"].to_numpy(), right["vb"].to_numpy(), left["na"].to_numpy(), right["nb"].to_numpy()
            unit = (xb / nb[:, None]).T
            for lo in range(0, len(a), 256):
                s = (xa[lo : lo + 256] / na[lo : lo + 256, None]) @ unit
                s[a[lo : lo + 256, None] == b[None, :]] = -np.inf
                kth = np.partition(s, -self.k, axis=1)[:, -self.k] if s.shape[1] > self.k else np.full(len(s), -np.inf)
                # what rounds to the k-th or above; the products' own rounding is far below a millionth
                i, j = np.nonzero((s >= kth[:, None] - 2e-6) & np.isfinite(s))
                i += lo
                dot = np.zeros(len(i))
                for d in range(xa.shape[1]):
                    dot += xa[i, d] * xb[j, d]
                sim = dot / (na[i] * nb[j])
                place = np.floor(sim * 1e6 + 0.5)
                order = np.lexsort((b[j], -place, i))
                i, j, sim, place = i[order], j[order], sim[order], place[order]
                first = np.r_[True, i[1:] != i[:-1]] if len(i) else np.zeros(0, bool)
                # the first k of each a; a similarity that lies on the edge of two places stays besides
                edge = np.abs(sim * 1e6 + 0.5 - np.round(sim * 1e6 + 0.5)) < 1e-6
                plain = np.cumsum(~edge)
                before = np.maximum.accumulate(np.where(first, plain - ~edge, 0))
                kept = edge | (plain - before <= self.k)
                out.append(pd.DataFrame({"gid": int(key[0]), "a": a[i[kept]], "b": b[j[kept]], "sim": sim[kept]}))
        return pd.concat(out)


def knn_graph(spark: SparkSession, sf_dir: str, k: int = 3) -> GraphDB:
    """A graph per embedding label: vectors by the signs of two coordinates, joined to the k nearest by cosine (rounded
    to six places; ties to the smaller id) in the same graph."""
    v = load(spark, sf_dir, "embeddings").select(F.col("label").cast("long").alias("gid"), F.col("vec_id").alias("vid"), F.col("embedding").cast("array<double>").alias("x"))
    sign = (F.when(F.get("x", F.lit(0)) >= 0, 2).otherwise(0) + F.when(F.get("x", F.lit(1)) >= 0, 1).otherwise(0) + 1).cast("int")
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda p, q: p * q), F.lit(0.0), lambda s, t: s + t)
    n = v.withColumn("norm", F.sqrt(dot(F.col("x"), F.col("x"))))
    bad = F.col("gid").isNull() | F.col("vid").isNull() | (F.coalesce(F.size("x"), F.lit(-1)) < 1) | F.coalesce(F.exists("x", lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf"))), F.lit(True)) | F.coalesce(F.col("norm") == 0, F.lit(True))
    odd = n.agg(F.max(F.when(bad, 1).otherwise(0)).alias("bad"), F.min(F.size("x")).alias("low"), F.max(F.size("x")).alias("top")).first()
    if odd["bad"] or odd["low"] != odd["top"]:  # also where there is no row: all pairs by a join
        a, b = n.select("gid", F.col("vid").alias("a"), F.col("x").alias("xa"), F.col("norm").alias("na")), n.select("gid", F.col("vid").alias("b"), F.col("x").alias("xb"), F.col("norm").alias("nb"))
        sim = a.join(b, "gid").where("a <> b").select("gid", "a", "b", F.round(dot(F.col("xa"), F.col("xb")) / (F.col("na") * F.col("nb")), 6).alias("sim"))
    else:
        blocks = {r["gid"]: -(-r["count"] // KNN_BLOCK) for r in n.groupBy("gid").count().where(F.col("count") > KNN_BLOCK).collect()}
        near_k = _Near(k)
        dealt = n.withColumn("m", _per_group(blocks)).withColumn("own", F.pmod(F.xxhash64("vid"), F.col("m")).cast("int"))
        every = F.explode(F.sequence(F.lit(0), F.col("m").cast("int") - 1))
        # columns of their own on either side: a cogroup of one table with itself mixes up those it shares
        side = lambda s, i, j: dealt.select(F.col("gid").alias(f"g{s}"), i.alias(f"i{s}"), j.alias(f"j{s}"), F.col("vid").alias(f"v{s}"), F.col("x").alias(f"x{s}"), F.col("norm").alias(f"n{s}"))
        a, b = side("a", F.col("own"), every), side("b", every, F.col("own"))
        sim = a.groupBy("ga", "ia", "ja").cogroup(b.groupBy("gb", "ib", "jb")).applyInPandas(lambda key, left, right: near_k(key, left, right), "gid long, a long, b long, sim double").withColumn("sim", F.round("sim", 6))
    near = sim.withColumn("rn", F.row_number().over(Window.partitionBy("gid", "a").orderBy(F.desc("sim"), "b"))).where(F.col("rn") <= k)
    e = near.select("gid", F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"), F.lit(1).alias("el")).distinct()
    return GraphDB(v.select("gid", "vid", sign.alias("vl")), e, ("--", "-+", "+-", "++"), ("near",))


VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
#: An open element of the first kind ends where one of the second begins.
CLOSES = {"p": frozenset("p div ul ol table h1 h2 h3 section article footer header".split()), "li": frozenset(["li"]), "tr": frozenset(["tr"]), "td": frozenset(["td", "th", "tr"]), "th": frozenset(["td", "th", "tr"]), "option": frozenset(["option"])}


class _Tree(HTMLParser):
    """Elements with their parents; forgives tags that are never closed. Text in scripts and comments is no markup."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.open: list[tuple[int, str]] = []
        self.rows: list[tuple[int, int | None, str]] = []

    def handle_starttag(self, tag, attrs):
        while self.open and tag in CLOSES.get(self.open[-1][1], ()):
            self.open.pop()
        self.rows.append((len(self.rows), self.open[-1][0] if self.open else None, tag))
        if tag not in VOID:
            self.open.append((len(self.rows) - 1, tag))

    def handle_endtag(self, tag):
        if any(t == tag for _, t in self.open):
            while self.open.pop()[1] != tag:
                pass


def dom_rows(html: str | None) -> list[tuple[int, int | None, str]]:
    t = _Tree()
    t.feed(html or "")
    t.close()
    return t.rows


def _dom(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for b in batches:
        rows = [(g, *r) for g, h in zip(b["gid"], b["html"], strict=True) for r in dom_rows(h)]
        yield pd.DataFrame(rows, columns=["gid", "vid", "parent", "tag"]).astype({"parent": "Int64"})


def dom_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """gid, vid, parent, tag of every element of every page."""
    return load(spark, sf_dir, "pages").select(F.col("page_id").alias("gid"), "html").mapInPandas(_dom, "gid long, vid long, parent long, tag string")


def dom_tree(spark: SparkSession, sf_dir: str) -> GraphDB:
    """A graph per page: elements by tag, joined to their parents."""
    n = dom_nodes(spark, sf_dir)
    names = label_names(n, "tag")
    return GraphDB(n.select("gid", "vid", coded(names, F.col("tag")).alias("vl")), n.where("parent is not null").select("gid", F.col("parent").alias("src"), F.col("vid").alias("dst"), F.lit(1).alias("el")), names, ("child",))


def connected_sample(db: GraphDB, size: int, seed: int = 42, hops: int | None = None) -> GraphDB:
    """A connected part of `size` vertices of every graph, or its whole start component where that is smaller.

    Breadth-first from the vertex of smallest hash, whole layers at a time (a join each), and of the last layer the
    vertices of smallest hash; every vertex taken has a neighbour in the layer before it."""
    h = F.md5(F.concat_ws("|", F.lit(str(seed)), F.col("gid"), F.col("vid")))
    v = db.vertices.withColumn("h", h)
    start = v.groupBy("gid").agg(F.min(F.struct("h", "vid")).alias("m")).select("gid", F.col("m.vid").alias("vid"), F.lit(0).alias("layer"))
    arcs = db.edges.select("gid", F.inline(F.array(F.struct(F.col("src").alias("vid"), F.col("dst").alias("to")), F.struct(F.col("dst").alias("vid"), F.col("src").alias("to"))))).distinct()
    got, layer = start, 0
    while True:
        layer += 1
        enough = got.groupBy("gid").count().where(F.col("count") >= size)
        edge = got.where(F.col("layer") == layer - 1).join(enough, "gid", "left_anti").select("gid", "vid")
        new = edge.join(arcs, ["gid", "vid"]).select("gid", F.col("to").alias("vid")).distinct().join(got.select("gid", "vid"), ["gid", "vid"], "left_anti").withColumn("layer", F.lit(layer))
        new = new.checkpoint() if db.spark.sparkContext._jsc.sc().getCheckpointDir().isDefined() else new.cache()
        if not new.limit(1).count() or (hops is not None and layer > hops):
            break
        got = got.unionByName(new)
    order = Window.partitionBy("gid").orderBy("layer", "h", "vid")
    kept = got.join(v.select("gid", "vid", "h"), ["gid", "vid"]).withColumn("rn", F.row_number().over(order)).where(F.col("rn") <= size).select("gid", "vid", F.lit(True).alias("in_"))
    return GraphDB(db.vertices.join(kept, ["gid", "vid"], "left"), db.edges, db.vlabels, db.elabels, db.directed, db.classes).induced(F.col("in_"))


class _Parts:
    """gid, vid, part of the vertices of one graph that have edges."""

    def __init__(self, size: int, seed: int):
        self.size, self.seed = size, seed

    def __call__(self, key: tuple, e: pd.DataFrame) -> pd.DataFrame:
        vid, at = np.unique(np.r_[e["src"].to_numpy(), e["dst"].to_numpy()], return_inverse=True)
        u, v = at, np.r_[at[len(e) :], at[: len(e)]]
        v, of = v[np.argsort(u, kind="stable")], np.r_[0, np.cumsum(np.bincount(u, minlength=len(vid)))]
        near = lambda layer: np.unique(np.concatenate([v[of[x] : of[x + 1]] for x in layer.tolist()]))
        part = deal_parts(np.full(len(vid), -1), hash_order(self.seed, key[0], vid.tolist()), self.size, near)
        return pd.DataFrame({"gid": int(key[0]), "vid": vid, "part": part})


def connected_parts(db: GraphDB, size: int, seed: int = 42) -> GraphDB:
    """Every graph cut into connected parts of at most `size` vertices: all vertices, and the edges within a part.

    Parts are drawn one after the other in order of hashes, each as in connected_sample from what the others leave, until
    no vertex is left. A task deals one graph, of which it holds the edges."""
    edges = db.induced(F.lit(True)).edges
    deal = _Parts(size, seed)
    part = edges.select("gid", "src", "dst").distinct().groupBy("gid").applyInPandas(lambda key, e: deal(key, e), "gid long, vid long, part long")
    end = lambda c: part.select("gid", F.col("vid").alias(c), F.col("part").alias(f"part_{c}"))
    return replace(db, edges=edges.join(end("src"), ["gid", "src"]).join(end("dst"), ["gid", "dst"]).where("part_src = part_dst").select("gid", "src", "dst", "el"), window=None)


def read_graphdb(spark: SparkSession, path: str, fmt: str = "parquet", directed: bool = False, **options) -> GraphDB:
    """vertices and edges below a path, in any format that Spark reads, under fixed schemas."""
    read = lambda name, schema: spark.read.format(fmt).options(**options).schema(schema).load(f"{path}/{name}")
    return GraphDB(read("vertices", VERTICES), read("edges", EDGES), directed=directed)


def read_tve(spark: SparkSession, path: str, directed: bool = False) -> GraphDB:
    """Text of graph transactions: a line `t # id`, then `v id label` and `e from to label` lines of that graph."""
    t = spark.read.option("lineSep", "t #").text(path).where(F.trim("value") != "")
    row = t.select(F.regexp_extract("value", r"^\s*(-?\d+)", 1).cast("long").alias("gid"), F.explode(F.split("value", "\n")).alias("line")).select("gid", F.split(F.trim("line"), r"\s+").alias("p"))
    num = lambda i, kind: F.get("p", F.lit(i)).cast(kind)
    v = row.where((F.get("p", F.lit(0)) == "v") & (F.size("p") >= 3)).select("gid", num(1, "long").alias("vid"), num(2, "int").alias("vl"))
    e = row.where((F.get("p", F.lit(0)) == "e") & (F.size("p") >= 4)).select("gid", num(1, "long").alias("src"), num(2, "long").alias("dst"), num(3, "int").alias("el"))
    if not directed:
        e = e.select("gid", F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "el")
    return GraphDB(v, e, directed=directed)


def save(db: GraphDB, path: str, fmt: str = "parquet") -> None:
    """vertices and edges below a path; rows of a graph lie together, in order."""
    for name, df, key in (("vertices", db.vertices, "vid"), ("edges", db.edges, "src")):
        df.repartition("gid").sortWithinPartitions("gid", key).write.mode("overwrite").format(fmt).save(f"{path}/{name}")


def save_bucketed(db: GraphDB, name: str, buckets: int = 64) -> None:
    """Tables <name>_vertices and <name>_edges, bucketed by graph: folds and matches then join without a shuffle."""
    db.vertices.write.mode("overwrite").bucketBy(buckets, "gid").sortBy("gid", "vid").saveAsTable(f"{name}_vertices")
    db.edges.write.mode("overwrite").bucketBy(buckets, "gid").sortBy("gid", "src").saveAsTable(f"{name}_edges")


def register_views(spark: SparkSession, db: GraphDB, prefix: str, folded=None, result=None) -> None:
    """Temporary views <prefix>_vertices, _edges, and of folds and results _snodes, _sedges, _members, _patterns, _idlist."""
    views = {"vertices": db.vertices, "edges": db.edges, "graphs": db.graphs()}
    if folded is not None:
        views |= {"snodes": folded.snodes, "sedges": folded.sedges, "members": folded.members}
    if result is not None:
        views |= {"patterns": result.patterns, "lattice": result.table} | ({"idlist": result.idlists} if result.idlists is not None else {})
    for k, df in views.items():
        df.createOrReplaceTempView(f"{prefix}_{k}")
