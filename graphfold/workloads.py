"""Queries over the given tables, one per method, variant, baseline, measure and workload, with the SQL of their answers.

The SQL builds graphs, folds and pattern supports from the tables on its own; mining queries are held against the exact
answer, which verified folds must equal on these carriers.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphfold.functions import bounds, surface
from graphfold.functions.codes import Code, parse
from graphfold.model import GraphDB, Store
from graphfold.operators import fold as folds
from graphfold.operators import idlist, local, match
from graphfold.plans import engine, experiments, measures
from graphfold.plans.engine import MineConfig, direct_mine, mine_patterns
from graphfold.sources import adapters
from graphfold.streaming import ingest

ALPHA, MIN_SUP, LO_SUP, SEED, HOURS, ROUNDS = 8.0, 0.55, 0.45, 42, 12, 2

_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        _QUERIES[f.__name__] = f
        if sql is not None:
            _SQL[f.__name__] = sql
        return f

    return add


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


# ---- building blocks of the SQL side ------------------------------------------------------------------------------

_V = """lab AS (SELECT list(t ORDER BY t) AS l FROM (SELECT DISTINCT event_type AS t FROM events)),
v AS (SELECT user_id AS gid, event_id AS vid, CAST(list_position(l, event_type) AS INTEGER) AS vl, ts FROM events, lab)"""
_CHAIN = f"""{_V},
c AS (SELECT gid, vid, lead(vid) OVER (PARTITION BY gid ORDER BY ts, vid) AS o FROM v),
e AS (SELECT gid, least(vid, o) AS src, greatest(vid, o) AS dst FROM c WHERE o IS NOT NULL)"""


def _window(hours: int) -> str:
    return f"""{_V},
e AS (SELECT a.gid, least(a.vid, b.vid) AS src, greatest(a.vid, b.vid) AS dst, epoch_us(b.ts) - epoch_us(a.ts) AS gap
      FROM v a JOIN v b ON a.gid = b.gid AND (b.ts > a.ts OR (b.ts = a.ts AND b.vid > a.vid)) AND b.ts <= a.ts + INTERVAL {hours} HOUR)"""


_N = "n AS (SELECT gid, vl, count(*) AS n FROM v GROUP BY gid, vl)"


def _fold(alpha: float, rounds: str = "[1, 2, 3]") -> str:
    return f"""{_N},
q AS (SELECT *, greatest(1, least(n, CAST(round(n / {alpha}) AS BIGINT))) AS x FROM n),
m AS (SELECT r.rnd, v.gid, v.vid, v.vl,
             CAST(CAST('0x' || substr(md5(concat_ws('|', '{SEED}', CAST(r.rnd AS VARCHAR), CAST(v.gid AS VARCHAR), CAST(v.vid AS VARCHAR))), 1, 15) AS BIGINT) % q.x AS INTEGER) AS slot
      FROM v JOIN q ON v.gid = q.gid AND v.vl = q.vl, (SELECT CAST(unnest({rounds}) AS INTEGER) AS rnd) r),
ms AS (SELECT *, min(vid) OVER (PARTITION BY rnd, gid, vl, slot) AS sid FROM m),
fe AS (SELECT DISTINCT a.rnd, e.gid, least(a.sid, b.sid) AS src, greatest(a.sid, b.sid) AS dst
       FROM e JOIN ms a ON a.gid = e.gid AND a.vid = e.src JOIN ms b ON b.gid = e.gid AND b.vid = e.dst AND b.rnd = a.rnd WHERE a.sid <> b.sid),
fv AS (SELECT DISTINCT rnd, gid, sid AS vid, vl FROM ms)"""


_ARCS = """ar AS (SELECT 0 AS rnd, e.gid, e.src AS u, e.dst AS v, a.vl AS lu, b.vl AS lv FROM (SELECT DISTINCT gid, src, dst FROM e) e JOIN v a ON a.gid = e.gid AND a.vid = e.src JOIN v b ON b.gid = e.gid AND b.vid = e.dst),
arcs AS (SELECT * FROM ar UNION ALL SELECT rnd, gid, v, u, lv, lu FROM ar)"""
_FARCS = """far AS (SELECT fe.rnd, fe.gid, fe.src AS u, fe.dst AS v, a.vl AS lu, b.vl AS lv FROM fe JOIN fv a ON a.rnd = fe.rnd AND a.gid = fe.gid AND a.vid = fe.src JOIN fv b ON b.rnd = fe.rnd AND b.gid = fe.gid AND b.vid = fe.dst),
farcs AS (SELECT * FROM far UNION ALL SELECT rnd, gid, v, u, lv, lu FROM far)"""


def _walks(walks: list[list[tuple[int, int, str, str]]]) -> str:
    """The text of the smallest of several ways to write a tree pattern, each a list of (i, j, label, label) steps."""
    texts, keys = [], []
    for w in walks:
        texts.append("concat(" + ", ' ', ".join(f"'{i}-{j}:', {a}, '.2.', {b}" for i, j, a, b in w) + ")")
        keys.append("[" + ", ".join(f"{-i}, {a}, {b}" for i, _, a, b in w) + "]")
    pairs = ", ".join(f"{{'k': {k}, 't': {t}}}" for k, t in zip(keys, texts, strict=True))
    return f"list_sort([{pairs}])[1].t"


def _path3(a: str, b: str, c: str, d: str) -> str:
    way = lambda p, q, r, s: [[(0, 1, p, q), (1, 2, q, r), (2, 3, r, s)], [(0, 1, q, p), (0, 2, q, r), (2, 3, r, s)], [(0, 1, q, r), (1, 2, r, s), (0, 3, q, p)]]
    return _walks([*way(a, b, c, d), *way(d, c, b, a)])


def _star3(c: str, x: str, y: str, z: str) -> str:
    """x <= y <= z"""
    leaf = lambda p, q, r: [(0, 1, p, c), (1, 2, c, q), (1, 3, c, r)]
    return _walks([leaf(x, y, z), leaf(y, x, z), leaf(z, x, y), [(0, 1, c, x), (0, 2, c, y), (0, 3, c, z)]])


def _shapes(arcs: str, which: tuple[str, ...] = ("edge", "wedge", "triangle"), name: str = "p") -> str:
    """A table of (rnd, gid, code_txt, level) rows, one per embedding up to symmetry."""
    wedge = "SELECT a.rnd, a.gid, a.u AS c, a.lu AS lc, least(a.lv, b.lv) AS x, greatest(a.lv, b.lv) AS y FROM {t} a JOIN {t} b ON a.rnd = b.rnd AND a.gid = b.gid AND a.u = b.u AND a.v < b.v".format(t=arcs)
    parts = {
        "edge": f"SELECT rnd, gid, concat('0-1:', lu, '.2.', lv) AS code_txt, 1 AS level FROM {arcs} WHERE lu < lv OR (lu = lv AND u < v)",
        "wedge": f"SELECT rnd, gid, CASE WHEN x <= lc THEN concat('0-1:', x, '.2.', lc, ' 1-2:', lc, '.2.', y) ELSE concat('0-1:', lc, '.2.', x, ' 0-2:', lc, '.2.', y) END, 2 FROM ({wedge})",
        "triangle": f"""SELECT rnd, gid, concat('0-1:', l[1], '.2.', l[2], ' 1-2:', l[2], '.2.', l[3], ' 2-0:', l[3], '.2.', l[1]), 3
            FROM (SELECT a.rnd, a.gid, list_sort([a.lu, a.lv, b.lv]) AS l FROM {arcs} a JOIN {arcs} b ON a.rnd = b.rnd AND a.gid = b.gid AND b.u = a.v AND a.u < a.v AND b.u < b.v
                  JOIN {arcs} c ON c.rnd = a.rnd AND c.gid = a.gid AND c.u = a.u AND c.v = b.v)""",
        "path": f"""SELECT a.rnd, a.gid, {_path3("a.lv", "a.lu", "b.lu", "b.lv")}, 3
            FROM {arcs} a JOIN {arcs} m ON m.rnd = a.rnd AND m.gid = a.gid AND m.u = a.u AND m.v <> a.v AND m.u < m.v
            JOIN {arcs} b ON b.rnd = a.rnd AND b.gid = a.gid AND b.u = m.v AND b.v <> m.u AND b.v <> a.v""",
        "star": f"""SELECT rnd, gid, {_star3("lc", "l[1]", "l[2]", "l[3]")}, 3
            FROM (SELECT a.rnd, a.gid, a.lu AS lc, list_sort([a.lv, b.lv, c.lv]) AS l FROM {arcs} a JOIN {arcs} b ON a.rnd = b.rnd AND a.gid = b.gid AND a.u = b.u AND a.v < b.v
                  JOIN {arcs} c ON c.rnd = a.rnd AND c.gid = a.gid AND c.u = a.u AND b.v < c.v)""",
    }
    return f"{name}(rnd, gid, code_txt, level) AS (" + "\nUNION ALL ".join(parts[w] for w in which) + ")"


_ALL3 = ("edge", "wedge", "triangle", "path", "star")
_SUP = "s AS (SELECT rnd, code_txt, level, count(DISTINCT gid) AS sup FROM p GROUP BY rnd, code_txt, level)"
_NG = "(SELECT count(DISTINCT gid) FROM v)"


def _least(share: float) -> str:
    return f"CAST(ceil({share} * {_NG} - 1e-9) AS BIGINT)"


_EXACT3 = f"WITH {_window(HOURS)},\n{_ARCS},\n{_shapes('arcs', _ALL3)},\n{_SUP},\nx AS (SELECT code_txt, CAST(level AS INTEGER) AS level, sup FROM s WHERE sup >= {_least(MIN_SUP)})"
_EXACT2 = f"WITH {_CHAIN},\n{_ARCS},\n{_shapes('arcs', ('edge', 'wedge'))},\n{_SUP},\nx AS (SELECT code_txt, CAST(level AS INTEGER) AS level, sup FROM s WHERE sup >= {_least(MIN_SUP)})"
#: Exact and folded supports of two-edge patterns on chains, for the error measures.
_BOTH2 = f"WITH {_CHAIN},\n{_ARCS},\n{_fold(ALPHA)},\n{_FARCS},\n{_shapes('arcs', ('wedge',))},\n{_SUP},\n{_shapes('farcs', ('wedge',), 'fp')},\nfs AS (SELECT rnd, code_txt, count(DISTINCT gid) AS sup FROM fp GROUP BY rnd, code_txt),\nx AS (SELECT code_txt, sup FROM s WHERE sup >= {_least(MIN_SUP)})"


# ---- building blocks of the Spark side ----------------------------------------------------------------------------


def _chain(spark: SparkSession, d: str) -> GraphDB:
    return adapters.events_chain(spark, d)


def _win(spark: SparkSession, d: str) -> GraphDB:
    return adapters.events_window(spark, d, HOURS)


def _cfg(**more) -> MineConfig:
    return MineConfig(**({"min_sup": MIN_SUP, "lo_sup": LO_SUP, "alpha": ALPHA, "rounds": ROUNDS, "seed": SEED, "max_edges": 3} | more))


def _mined(db: GraphDB, least: int, level: int, arcs: DataFrame) -> DataFrame:
    """rnd, code_txt, sup of the patterns of one level that reach `least` in a round of arcs."""
    m, levels = engine.mine(db, arcs, least, level)
    rows = [(r, m.by_pid[p].code.text, s) for lv, sups, _ in levels if lv == level for p, by in sups.items() for r, s in by.items() if s >= least]
    return db.spark.createDataFrame(rows, "rnd int, code_txt string, sup long")


def _supports(db: GraphDB, arcs: DataFrame, level: int, keep: Callable[[Code], bool] = lambda c: True) -> DataFrame:
    m, levels = engine.mine(db, arcs, 1, level)
    rows = [(r, m.by_pid[p].code.text, s) for lv, sups, _ in levels if lv == level for p, by in sups.items() if keep(m.by_pid[p].code) for r, s in by.items()]
    return db.spark.createDataFrame(rows, "rnd int, code_txt string, sup long")


def _closed(c: Code) -> bool:
    return len(c.labels) == 3 and c.size == 3


def _folded(db: GraphDB, rounds: list[int], alpha: float = ALPHA) -> folds.Folded:
    return folds.fold_database(db, folds.quota_proportional(db, alpha), rounds, SEED, store=Store(db.spark))


# ---- graphs ---------------------------------------------------------------------------------------------------------


@query(f"WITH {_V} SELECT gid, vid, vl FROM v")
def graph_events_chain_vertices(spark, d):
    return _chain(spark, d).vertices


@query(f"WITH {_CHAIN} SELECT gid, src, dst FROM e")
def graph_events_chain_edges(spark, d):
    return _chain(spark, d).edges.select("gid", "src", "dst")


@query(f"WITH {_window(HOURS)} SELECT gid, src, dst FROM e")
def graph_events_window_edges(spark, d):
    return _win(spark, d).edges.select("gid", "src", "dst")


@query(f"WITH {_window(HOURS)} SELECT gid, src, dst, CASE WHEN gap < 3600000000 THEN 1 WHEN gap < 21600000000 THEN 2 ELSE 3 END AS el FROM e")
def graph_gap_buckets(spark, d):
    return adapters.events_window(spark, d, HOURS, gap_buckets=True).edges


_STAR = """no AS (SELECT list(t ORDER BY t) AS l FROM (SELECT DISTINCT o_orderpriority AS t FROM orders)),
nl AS (SELECT list(t ORDER BY t) AS l FROM (SELECT DISTINCT concat(l_returnflag, l_linestatus) AS t FROM lineitem)),
np AS (SELECT list(t ORDER BY t) AS l FROM (SELECT DISTINCT p_type AS t FROM part)),
nc AS (SELECT list(t ORDER BY t) AS l FROM (SELECT DISTINCT c_mktsegment AS t FROM customer)),
k AS (SELECT no.l AS o, nl.l AS li, np.l AS p, nc.l AS c FROM no, nl, np, nc),
cu AS (SELECT *, {gid} AS gid FROM customer, k),
o AS (SELECT cu.gid, o_orderkey, o_custkey, o_orderpriority FROM orders JOIN cu ON o_custkey = c_custkey),
li AS (SELECT o.gid, l_orderkey, l_partkey, l_suppkey, concat(l_returnflag, l_linestatus) AS f,
              l_orderkey * 1000 + row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_shipdate) AS l_id
       FROM lineitem JOIN o ON l_orderkey = o_orderkey),
sv AS (
  SELECT gid, o_orderkey * 8 + 1 AS vid, list_position(k.o, o_orderpriority) AS vl FROM o, k
  UNION ALL SELECT gid, l_id * 8 + 2, list_position(k.li, f) + len(k.o) FROM li, k
  UNION ALL SELECT gid, l_partkey * 8 + 3, list_position(k.p, p_type) + len(k.o) + len(k.li) FROM (SELECT DISTINCT gid, l_partkey FROM li) JOIN part ON l_partkey = p_partkey, k
  UNION ALL SELECT gid, l_suppkey * 8 + 4, s_nationkey % 5 + 1 + len(k.o) + len(k.li) + len(k.p) FROM (SELECT DISTINCT gid, l_suppkey FROM li) JOIN supplier ON l_suppkey = s_suppkey, k
  {cv}),
se0 AS (
  SELECT gid, l_orderkey * 8 + 1 AS a, l_id * 8 + 2 AS b, 1 AS el FROM li UNION ALL SELECT gid, l_id * 8 + 2, l_partkey * 8 + 3, 2 FROM li
  UNION ALL SELECT gid, l_id * 8 + 2, l_suppkey * 8 + 4, 4 FROM li {ce}),
se AS (SELECT gid, least(a, b) AS src, greatest(a, b) AS dst, el FROM se0)"""
_STAR1 = _STAR.format(
    gid="c_custkey", cv="UNION ALL SELECT gid, c_custkey * 8, list_position(k.c, c_mktsegment) + len(k.o) + len(k.li) + len(k.p) + 5 FROM cu, k", ce="UNION ALL SELECT gid, o_custkey * 8, o_orderkey * 8 + 1, 3 FROM o"
)
_BULK = _STAR.format(gid="CAST(c_nationkey * 10 + list_position(k.c, c_mktsegment) AS BIGINT)", cv="", ce="")


@query(f"WITH {_STAR1} SELECT gid, vid, CAST(vl AS INTEGER) AS vl FROM sv")
def graph_star_vertices(spark, d):
    return adapters.star(spark, d).vertices


@query(f"WITH {_STAR1} SELECT gid, src, dst, el FROM se")
def graph_star_edges(spark, d):
    return adapters.star(spark, d).edges


@query(
    f"""WITH {_BULK}, g AS (SELECT gid, count(*) AS n_v, count(DISTINCT vl) AS n_l FROM sv GROUP BY gid), h AS (SELECT gid, count(*) AS n_e FROM se GROUP BY gid)
SELECT count(*) AS n, min(n_v) AS min_v, round(avg(n_v), 4) AS avg_v, max(n_v) AS max_v, min(coalesce(n_e, 0)) AS min_e, round(avg(coalesce(n_e, 0)), 4) AS avg_e, max(coalesce(n_e, 0)) AS max_e, max(n_l) AS max_l
FROM g LEFT JOIN h USING (gid)"""
)
def graph_bulk_profile(spark, d):
    return measures.profile(adapters.bulk_star(spark, d))


@query(
    r"""WITH d AS (SELECT doc_id, list_filter(regexp_split_to_array(text, '[\x20\x09-\x0D]+'), lambda w: w <> '') AS ws FROM documents JOIN labels USING (doc_id)),
w AS (SELECT doc_id AS gid, unnest(range(len(ws))) AS vid, unnest(ws) AS w FROM d),
c AS (SELECT gid, vid, CASE WHEN regexp_matches(w, '[0-9]') THEN 1 WHEN NOT regexp_matches(w, '\p{L}') THEN 3 WHEN length(w) > 5 THEN 2 ELSE 4 END AS vl FROM w)
SELECT a.gid, a.vid AS src, b.vid AS dst, a.vl AS lu, b.vl AS lv FROM c a JOIN c b ON a.gid = b.gid AND b.vid = a.vid + 1"""
)
def graph_token_edges(spark, d):
    db = adapters.token_graph(spark, d)
    lab = lambda s, c: db.vertices.select("gid", F.col("vid").alias(s), F.col("vl").alias(c))
    return db.edges.join(lab("src", "lu"), ["gid", "src"]).join(lab("dst", "lv"), ["gid", "dst"]).select("gid", "src", "dst", "lu", "lv")


@query("SELECT gid, src, dst FROM (SELECT conv_id AS gid, turn AS src, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM conversations) WHERE dst IS NOT NULL")
def graph_dialogue_edges(spark, d):
    return adapters.dialogue(spark, d).edges.select("gid", "src", "dst")


@query(
    """WITH v AS (SELECT CAST(label AS BIGINT) AS gid, vec_id AS vid, CAST(embedding AS DOUBLE[]) AS x FROM embeddings),
p AS (SELECT a.gid, a.vid AS a, b.vid AS b, round(list_dot_product(a.x, b.x) / (sqrt(list_dot_product(a.x, a.x)) * sqrt(list_dot_product(b.x, b.x))), 6) AS sim FROM v a JOIN v b ON a.gid = b.gid AND a.vid <> b.vid),
r AS (SELECT *, row_number() OVER (PARTITION BY gid, a ORDER BY sim DESC, b) AS rn FROM p)
SELECT DISTINCT gid, least(a, b) AS src, greatest(a, b) AS dst FROM r WHERE rn <= 3"""
)
def graph_knn_edges(spark, d):
    return adapters.knn_graph(spark, d).edges.select("gid", "src", "dst")


@query()
def graph_dom_tree(spark, d):
    return adapters.dom_nodes(spark, d)


@query(f"WITH {_window(HOURS)} SELECT e.gid, src, dst FROM e JOIN v a ON a.gid = e.gid AND a.vid = src AND a.vl <= 3 JOIN v b ON b.gid = e.gid AND b.vid = dst AND b.vl <= 3")
def graph_induced(spark, d):
    return _win(spark, d).induced(F.col("vl") <= 3).edges.select("gid", "src", "dst")


@query(f"WITH {_V} SELECT gid, count(*) AS n_v FROM v GROUP BY gid HAVING count(*) BETWEEN 60 AND 70")
def graph_size_filter(spark, d):
    return _chain(spark, d).filter_size(60, 70).vertices.groupBy("gid").agg(F.count("*").alias("n_v"))


@query()
def graph_connected_sample(spark, d):
    return adapters.connected_sample(_win(spark, d), 20, SEED).vertices


@query(f"WITH {_window(HOURS)}, g AS (SELECT *, CASE WHEN gap < 3600000000 THEN 1 WHEN gap < 21600000000 THEN 2 ELSE 3 END AS el FROM e) SELECT g.gid, src, dst, el FROM g JOIN v a ON a.gid = g.gid AND a.vid = src AND a.vl IN (1, 4) JOIN v b ON b.gid = g.gid AND b.vid = dst AND b.vl IN (1, 4) WHERE el = 2")
def graph_label_filter(spark, d):
    return adapters.events_window(spark, d, HOURS, gap_buckets=True).filter_labels([1, 4], [2]).edges


@query(f"WITH {_STAR1}, f AS (SELECT vl FROM (SELECT DISTINCT gid, vl FROM sv) GROUP BY vl HAVING count(*) >= 0.9 * (SELECT count(DISTINCT gid) FROM sv)) SELECT CAST(vl AS INTEGER) AS vl, count(*) AS n FROM sv WHERE vl IN (SELECT vl FROM f) GROUP BY vl")
def prune_labels(spark, d):
    db = adapters.star(spark, d)
    return db.prune_labels(engine.threshold(db.count(), 0.9)).vertices.groupBy("vl").agg(F.count("*").alias("n"))


@query(f"WITH {_CHAIN} SELECT DISTINCT gid, src, dst FROM e")
def graph_validate(spark, d):
    db = _chain(spark, d)
    loops = db.vertices.select("gid", F.col("vid").alias("src"), F.col("vid").alias("dst"), F.lit(1).alias("el"))
    turned = db.edges.select("gid", F.col("dst").alias("src"), F.col("src").alias("dst"), "el")
    lost = db.edges.select("gid", "src", (F.col("dst") + 10_000_000).alias("dst"), "el")
    return GraphDB(db.vertices, db.edges.unionByName(loops).unionByName(turned).unionByName(lost)).validate().edges.select("gid", "src", "dst")


@query("SELECT event_type, count(*) AS n FROM events WHERE event_type IN ('click', 'view', 'error') AND value BETWEEN 1 AND 50 AND event_type LIKE '%i%' AND regexp_matches(event_type, '^[a-m]|w$') AND props IS NOT NULL AND user_id IS NOT DISTINCT FROM user_id GROUP BY event_type")
def predicate_mix(spark, d):
    adapters.load(spark, d, "events").createOrReplaceTempView("events")
    return spark.sql("SELECT event_type, count(*) AS n FROM events WHERE event_type IN ('click', 'view', 'error') AND value BETWEEN 1 AND 50 AND event_type LIKE '%i%' AND event_type RLIKE '^[a-m]|w$' AND props IS NOT NULL AND user_id <=> user_id GROUP BY event_type")


@query("SELECT user_id AS gid, event_id AS vid, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 12 HOUR PRECEDING AND CURRENT ROW) AS n_before FROM events")
def event_density(spark, d):
    e = adapters.load(spark, d, "events").select(F.col("user_id").alias("gid"), F.col("event_id").alias("vid"), "ts")
    return measures.density(e, 12)


# ---- folds ----------------------------------------------------------------------------------------------------------


@query(f"WITH {_V}, {_N} SELECT gid, vl, n, greatest(1, least(n, CAST(round(n / 8.0) AS BIGINT))) AS x FROM n")
def quota_proportional(spark, d):
    return folds.quota_proportional(_chain(spark, d), ALPHA)


@query(f"WITH {_V}, {_N} SELECT gid, vl, n, greatest(1, least(n, CAST(round(CAST(20 AS DOUBLE) * n / sum(n) OVER (PARTITION BY gid)) AS BIGINT))) AS x FROM n")
def quota_constant(spark, d):
    return folds.quota_constant(_chain(spark, d), 20)


@query(f"WITH {_V}, {_N} SELECT gid, vl, n, greatest(1, least(n, CASE vl WHEN 1 THEN 4 WHEN 2 THEN 2 ELSE n END)) AS x FROM n")
def quota_fixed(spark, d):
    return folds.quota_fixed(_chain(spark, d), {1: 4, 2: 2})


@query(f"WITH {_CHAIN}, {_fold(ALPHA)} SELECT rnd, gid, vid, vl, slot FROM m")
def fold_members(spark, d):
    db = _chain(spark, d)
    return folds.members(db, folds.quota_proportional(db, ALPHA), [1, 2, 3], SEED)


@query(
    f"""WITH {_V}, {_N}, q AS (SELECT *, greatest(1, least(n, CAST(round(n / 8.0) AS BIGINT))) AS x FROM n),
h AS (SELECT 1 AS rnd, v.gid, v.vid, v.vl, q.x, CAST('0x' || substr(md5(concat_ws('|', '42', '1', CAST(v.gid AS VARCHAR), CAST(v.vid AS VARCHAR))), 1, 15) AS BIGINT) AS h FROM v JOIN q ON v.gid = q.gid AND v.vl = q.vl)
SELECT rnd, gid, vid, vl, CAST((row_number() OVER (PARTITION BY gid, vl ORDER BY h, vid) - 1) % x AS INTEGER) AS slot FROM h"""
)
def fold_members_balanced(spark, d):
    db = _chain(spark, d)
    return folds.members(db, folds.quota_proportional(db, ALPHA), [1], SEED, "balanced")


@query(f"WITH {_CHAIN}, {_fold(ALPHA)} SELECT rnd, gid, sid, vl, slot, count(*) AS weight FROM ms GROUP BY rnd, gid, sid, vl, slot")
def fold_nodes(spark, d):
    return _folded(_chain(spark, d), [1, 2, 3]).snodes


@query(
    f"""WITH {_CHAIN}, {_fold(ALPHA)} SELECT a.rnd, e.gid, least(a.sid, b.sid) AS ssrc, greatest(a.sid, b.sid) AS sdst, count(*) AS weight
FROM e JOIN ms a ON a.gid = e.gid AND a.vid = e.src JOIN ms b ON b.gid = e.gid AND b.vid = e.dst AND b.rnd = a.rnd WHERE a.sid <> b.sid GROUP BY ALL"""
)
def fold_edges(spark, d):
    return _folded(_chain(spark, d), [1, 2, 3]).sedges.drop("els")


@query(
    f"""WITH {_window(HOURS)}, {_fold(ALPHA, "[1]")}, g AS (SELECT *, CASE WHEN gap < 3600000000 THEN 1 WHEN gap < 21600000000 THEN 2 ELSE 3 END AS el FROM e)
SELECT a.rnd, g.gid, least(a.sid, b.sid) AS ssrc, greatest(a.sid, b.sid) AS sdst, array_to_string(list(DISTINCT g.el ORDER BY g.el), ',') AS els
FROM g JOIN ms a ON a.gid = g.gid AND a.vid = g.src JOIN ms b ON b.gid = g.gid AND b.vid = g.dst AND b.rnd = a.rnd WHERE a.sid <> b.sid GROUP BY a.rnd, g.gid, ssrc, sdst"""
)
def fold_edge_label_lists(spark, d):
    f = _folded(adapters.events_window(spark, d, HOURS, gap_buckets=True), [1])
    return f.sedges.select("rnd", "gid", "ssrc", "sdst", F.array_join(F.transform("els", lambda x: x.cast("string")), ",").alias("els"))


@query(
    f"""WITH {_CHAIN}, {_fold(ALPHA)}, a AS (SELECT rnd, count(*) AS v_fold FROM fv GROUP BY rnd), b AS (SELECT rnd, count(*) AS e_fold FROM fe GROUP BY rnd), t AS (SELECT (SELECT count(*) FROM v) AS v, (SELECT count(*) FROM (SELECT DISTINCT gid, src, dst FROM e)) AS e)
SELECT a.rnd, t.v, v_fold, t.e, e_fold, round(t.v / v_fold, 9) AS alpha_v FROM a JOIN b USING (rnd), t"""
)
def fold_ratio(spark, d):
    db = _chain(spark, d)
    return measures.fold_ratio(db, _folded(db, [1, 2, 3])).withColumn("alpha_v", F.round("alpha_v", 9))


# ---- supports -------------------------------------------------------------------------------------------------------


@query(f"WITH {_V} SELECT vl, count(DISTINCT gid) AS sup FROM v GROUP BY vl")
def support_vertices(spark, d):
    return _win(spark, d).vertices.select("gid", "vl").distinct().groupBy("vl").agg(F.count("*").alias("sup"))


def _sup_sql(carrier: str, shape: str) -> str:
    return f"WITH {carrier},\n{_ARCS},\n{_shapes('arcs', (shape,))},\n{_SUP} SELECT code_txt, sup FROM s"


def _fsup_sql(carrier: str, shape: str) -> str:
    return f"WITH {carrier},\n{_fold(ALPHA)},\n{_FARCS},\n{_shapes('farcs', (shape,))},\n{_SUP} SELECT rnd, code_txt, sup FROM s"


@query(_sup_sql(_window(HOURS), "edge"))
def support_edges(spark, d):
    db = _win(spark, d)
    return _supports(db, db.arcs(), 1).drop("rnd")


@query(_sup_sql(_window(HOURS), "wedge"))
def support_wedges(spark, d):
    db = _win(spark, d)
    return _supports(db, db.arcs(), 2).drop("rnd")


@query(_sup_sql(_window(HOURS), "triangle"))
def support_triangles(spark, d):
    db = _win(spark, d)
    return _supports(db, db.arcs(), 3, _closed).drop("rnd")


@query(_sup_sql(_CHAIN, "path"))
def support_path3(spark, d):
    db = _chain(spark, d)
    return _supports(db, db.arcs(), 3).drop("rnd")


@query(_fsup_sql(_window(HOURS), "edge"))
def folded_support_edges(spark, d):
    db = _win(spark, d)
    return _supports(db, _folded(db, [1, 2, 3]).arcs(), 1)


@query(_fsup_sql(_window(HOURS), "wedge"))
def folded_support_wedges(spark, d):
    db = _win(spark, d)
    return _supports(db, _folded(db, [1, 2, 3]).arcs(), 2)


@query(_fsup_sql(_window(HOURS), "triangle"))
def folded_support_triangles(spark, d):
    db = _win(spark, d)
    return _supports(db, _folded(db, [1, 2, 3]).arcs(), 3, _closed)


_COUNTS = "z AS (SELECT code_txt, gid, count(*) AS n FROM p GROUP BY code_txt, gid)"


@query(f"WITH {_window(HOURS)},\n{_ARCS},\n{_shapes('arcs', ('triangle',))},\n{_COUNTS} SELECT code_txt, CAST(sum(n) AS BIGINT) AS n_emb, count(*) AS n_graphs, max(n) AS most FROM z GROUP BY code_txt")
def embedding_counts(spark, d):
    db = _win(spark, d)
    arcs = db.arcs()
    codes = {k: parse(r["code_txt"]) for k, r in enumerate(_supports(db, arcs, 3, _closed).collect())}
    emb = match.embeddings(arcs, codes).withColumn("vmap", F.array_sort("vmap")).select("pid", "gid", "vmap").distinct()
    names = F.broadcast(spark.createDataFrame([(p, c.text) for p, c in codes.items()], "pid int, code_txt string"))
    return measures.embedding_count(emb).join(names, "pid").select("code_txt", "n_emb", "n_graphs", "most")


# ---- bounds -----------------------------------------------------------------------------------------------------------

_CDF = """c AS (SELECT s, lo, q, least(1.0, sum(exp(lgamma(s + 1) - lgamma(t + 1) - lgamma(s - t + 1) + t * ln(q) + (s - t) * ln(1 - q)))) AS cdf
     FROM (SELECT s, lo, q, unnest(range(0, lo + 1)) AS t FROM g) GROUP BY s, lo, q)"""


@query(
    f"""WITH {_V}, {_N}, q AS (SELECT *, greatest(1, least(n, CAST(round(n / 3.33) AS BIGINT))) AS x FROM n)
SELECT gid, vl, x, m, round(CASE WHEN m > x THEN 0.0 WHEN m = 1 THEN 1.0 WHEN m = 2 THEN (x - 1) / x ELSE (x - 1) / x * ((x - 2) / x) END, 9) AS q FROM q, (SELECT unnest([1, 2, 3]) AS m)"""
)
def keep_probability(spark, d):
    q = folds.quota_proportional(_chain(spark, d), 3.33)
    m = F.explode(F.array(F.lit(1), F.lit(2), F.lit(3))).alias("m")
    return q.select("gid", "vl", "x", m).withColumn("q", F.round(bounds.keep_probability_col(F.col("m"), F.col("x")), 9))


#: Sizes of the graphs of users and of customers: the supports that the bounds are tabled for.
_SIZES = "z AS (SELECT s, count(*) AS n_graphs FROM (SELECT count(*) AS s FROM {table} WHERE {key} IS NOT NULL GROUP BY {key}) GROUP BY s)"
_OF_USERS, _OF_CUSTOMERS = _SIZES.format(table="events", key="user_id"), _SIZES.format(table="orders", key="o_custkey")
_SHARES = (60, 65, 70, 75, 80, 85, 90)


def _sizes(spark: SparkSession, d: str, table: str = "events", key: str = "user_id") -> DataFrame:
    """s, n_graphs: how many graphs have s vertices."""
    return adapters.load(spark, d, table).where(F.col(key).isNotNull()).groupBy(key).agg(F.count("*").alias("s")).groupBy("s").agg(F.count("*").alias("n_graphs"))


def _each(*values) -> F.Column:
    return F.explode(F.array(*[F.lit(v) for v in values]))


@query(
    f"""WITH {_OF_USERS}, g AS (SELECT s, CAST(s * f // 100 AS BIGINT) AS lo, q FROM z, (SELECT unnest([50, 60, 70, 80, 90]) AS f), (SELECT unnest([0.5, 0.75, 0.8, 0.9]) AS q)),
h AS (SELECT DISTINCT s, lo, q FROM g), {_CDF.replace("FROM g)", "FROM h)")} SELECT c.s, lo, CAST(q AS DOUBLE) AS q, n_graphs, round(cdf, 6) AS bound FROM c JOIN z ON z.s = c.s"""
)
def support_drop_bound(spark, d):
    g = _sizes(spark, d).withColumn("f", _each(50, 60, 70, 80, 90)).withColumn("q", _each(0.5, 0.75, 0.8, 0.9))
    g = g.select("s", F.floor(F.col("s") * F.col("f") / 100).cast("long").alias("lo"), "q", "n_graphs").distinct()
    return g.withColumn("bound", F.round(bounds.cdf_column(F.col("lo"), F.col("s"), F.col("q")), 6))


def _low_sql(sizes: str) -> str:
    return f"{sizes}, g AS (SELECT DISTINCT s, CAST(s * f // 100 AS BIGINT) - 1 AS lo, 0.8 AS q FROM z, (SELECT unnest([{', '.join(map(str, _SHARES))}]) AS f) WHERE s * f >= 100), {_CDF}"


def _low(sizes: DataFrame) -> DataFrame:
    """s, lo_sup, miss: the chance that a fold shows a pattern of support s in fewer graphs than a share of them."""
    low = F.floor(F.col("s") * F.col("f") / 100).cast("long").alias("lo_sup")
    g = sizes.withColumn("f", _each(*_SHARES)).select("s", low).where("lo_sup >= 1").distinct()
    return g.withColumn("miss", bounds.cdf_column(F.col("lo_sup") - 1, F.col("s"), F.lit(0.8)))


@query(f"WITH {_low_sql(_OF_USERS)} SELECT s, lo + 1 AS lo_sup, round(cdf, 6) AS miss FROM c")
def miss_bound(spark, d):
    return _low(_sizes(spark, d)).withColumn("miss", F.round("miss", 6))


@query(
    """WITH a AS (SELECT user_id, event_type, count(*) AS k FROM events WHERE user_id IS NOT NULL GROUP BY ALL), b AS (SELECT *, sum(k) OVER (PARTITION BY user_id) AS n FROM a),
m AS (SELECT CAST(n - k AS DOUBLE) / CAST(n AS DOUBLE) AS miss, count(*) AS n_labels FROM b WHERE k < n GROUP BY 1)
SELECT miss, CAST(eps AS DOUBLE) AS eps, n_labels, CAST(greatest(1, ceil(ln(eps) / ln(miss) - 1e-12)) AS INTEGER) AS rounds FROM m, (SELECT unnest([0.1, 0.05, 0.01]) AS eps)"""
)
def rounds_needed(spark, d):
    """Draws of a vertex of a graph until one of a label is among them: a draw misses it with the share of the others."""
    a = adapters.load(spark, d, "events").where("user_id is not null").groupBy("user_id", "event_type").agg(F.count("*").alias("k"))
    b = a.withColumn("n", F.sum("k").over(Window.partitionBy("user_id"))).where("k < n")
    m = b.groupBy(((F.col("n") - F.col("k")) / F.col("n")).alias("miss")).agg(F.count("*").alias("n_labels"))
    return m.select("miss", _each(0.1, 0.05, 0.01).alias("eps"), "n_labels").withColumn("rounds", bounds.rounds_column(F.col("eps"), F.col("miss")))


def _schedule_sql(sizes: str) -> str:
    return f"""WITH {_low_sql(sizes)}
SELECT s, lo + 1 AS lo_sup, round(cdf, 6) AS miss, CASE WHEN cdf <= 0.05 THEN 1 WHEN cdf <= 0.999 THEN CAST(ceil(ln(0.05) / ln(cdf) - 1e-12) AS INTEGER) END AS rounds FROM c"""


def _schedule(sizes: DataFrame) -> DataFrame:
    """Rounds to a certainty of 95 %; none where a round misses with more than 0.999."""
    few = F.when(F.col("miss") <= 0.999, bounds.rounds_column(F.lit(0.05), F.col("miss")))
    return _low(sizes).withColumn("rounds", few).withColumn("miss", F.round("miss", 6))


@query(_schedule_sql(_OF_USERS))
def theta_schedule(spark, d):
    return _schedule(_sizes(spark, d))


@query(_schedule_sql(_OF_CUSTOMERS))
def w6_lo_sup_schedule(spark, d):
    """The generator's keep-probability of 0.8 and shares about its 40 % of 400, for the numbers of customers' orders."""
    return _schedule(_sizes(spark, d, "orders", "o_custkey"))


@query(
    """WITH RECURSIVE n AS (SELECT user_id, event_type, count(*) AS k FROM events WHERE user_id IS NOT NULL AND event_type IS NOT NULL GROUP BY ALL),
a AS (SELECT user_id AS gid, list(CAST(k AS DOUBLE) / t ORDER BY event_type) AS q FROM (SELECT *, CAST(sum(k) OVER (PARTITION BY user_id) AS DOUBLE) AS t FROM n) GROUP BY user_id),
r AS (SELECT gid, 0 AS i, q, [1.0::DOUBLE] AS d FROM a UNION ALL
      SELECT gid, i + 1, q, list_transform(range(1, len(d) + 2), lambda j: CASE WHEN j <= len(d) THEN d[j] * (1 - q[i + 1]) ELSE 0 END + CASE WHEN j > 1 THEN d[j - 1] * q[i + 1] ELSE 0 END) FROM r WHERE i < len(q))
SELECT gid, CAST(k AS INTEGER) AS k, round(list_sum(d[1:k + 1]) + 1e-12, 7) AS tail FROM (SELECT gid, d, unnest(range(0, len(q) + 1)) AS k FROM r WHERE i = len(q))"""
)
def poisson_binomial_tail(spark, d):
    """Of one draw for each label, which hits with the label's share of a user's events, the chance of k hits at most.

    A little is added, so that a tail on the edge of two places goes up whatever the order of summation."""
    bounds.register(spark)
    n = adapters.load(spark, d, "events").where("user_id is not null and event_type is not null").groupBy("user_id", "event_type").agg(F.count("*").alias("k"))
    share = n.withColumn("q", F.col("k") / F.sum("k").over(Window.partitionBy("user_id")))
    qs = share.groupBy(F.col("user_id").alias("gid")).agg(F.array_sort(F.collect_list(F.struct("event_type", "q")))["q"].alias("qs"))
    qs.select("gid", "qs", F.explode(F.sequence(F.lit(0), F.size("qs"))).alias("k")).createOrReplaceTempView("label_shares")
    return spark.sql("SELECT gid, CAST(k AS INT) AS k, round(poisson_binomial_cdf(k, qs) + 1e-12, 7) AS tail FROM label_shares")


# ---- mining -------------------------------------------------------------------------------------------------------------

_RES = "SELECT code_txt, level, sup FROM x"


def _res(r: engine.MineResult, sup: bool = True) -> DataFrame:
    return r.patterns.select("code_txt", "level", *(["sup"] if sup else []))


@query(f"{_EXACT2} {_RES}")
def direct_mine_2(spark, d):
    return _res(direct_mine(_chain(spark, d), MIN_SUP, 2))


@query(f"{_EXACT3} {_RES}")
def direct_mine_3(spark, d):
    return _res(direct_mine(_win(spark, d), MIN_SUP, 3))


@query(f"{_EXACT3} {_RES}")
def mine_ids_topdown(spark, d):
    return _res(mine_patterns(_win(spark, d), _cfg()))


@query(f"{_EXACT3} {_RES}")
def mine_ids_bottomup(spark, d):
    return _res(mine_patterns(_win(spark, d), _cfg(strategy="ids_bottomup")))


@query(f"{_EXACT3} SELECT code_txt, level FROM x")
def mine_noids_bottomup(spark, d):
    return _res(mine_patterns(_win(spark, d), _cfg(strategy="noids_bottomup")), sup=False)


@query(f"{_EXACT3} {_RES}")
def mine_noids_topdown(spark, d):
    return _res(mine_patterns(_win(spark, d), _cfg(strategy="noids_topdown", guided=False)))


@query(f"{_EXACT3} {_RES}")
def mine_round_parallel(spark, d):
    return _res(mine_patterns(_win(spark, d), _cfg(round_mode="parallel")))


@query(f"{_EXACT2} {_RES}")
def mine_balanced(spark, d):
    """Balanced folds, all cores, constant size."""
    return _res(mine_patterns(_chain(spark, d), _cfg(alpha=None, keep=20, assign="balanced", cores="all", max_edges=2)))


@query(f"{_EXACT2} SELECT code_txt, level FROM x")
def combine_sorted_rounds(spark, d):
    return experiments.combine_sorted(experiments.independent_rounds(_chain(spark, d), _cfg(max_edges=2))).select("code_txt", "level")


@query(f"{_EXACT2} SELECT DISTINCT p.code_txt, p.gid FROM p JOIN x ON x.code_txt = p.code_txt")
def idlists(spark, d):
    r = mine_patterns(_chain(spark, d), _cfg(max_edges=2))
    names = F.broadcast(spark.createDataFrame([(n.pid, n.code.text) for n in r.accepted], "pid int, code_txt string"))
    return r.idlists.join(names, "pid").select("code_txt", "gid").distinct()


@query(f"{_EXACT2}, y AS (SELECT DISTINCT p.code_txt, p.gid FROM p JOIN x ON x.code_txt = p.code_txt) SELECT code_txt, count(*) AS sup, count(*) FILTER (WHERE gid % 2 = 0) AS sup_even FROM y GROUP BY code_txt")
def idlist_bitmaps(spark, d):
    r = mine_patterns(_chain(spark, d), _cfg(max_edges=2))
    ids = r.idlists.select("pid", (F.col("gid") + 1).alias("gid"))
    whole, even = idlist.pack(ids), idlist.pack(ids.where("(gid - 1) % 2 = 0"))
    a, b = idlist.cardinality(idlist.union(whole, even)), idlist.cardinality(idlist.intersect(whole, even)).withColumnRenamed("sup", "sup_even")
    names = F.broadcast(spark.createDataFrame([(n.pid, n.code.text) for n in r.accepted], "pid int, code_txt string"))
    return a.join(b, "pid", "left").join(names, "pid").select("code_txt", "sup", F.coalesce("sup_even", F.lit(0)).alias("sup_even"))


@query(
    f"""WITH {_CHAIN},\n{_ARCS},\n{_fold(ALPHA, "[1]")},\n{_FARCS},\n{_shapes("arcs", ("edge",))},\n{_SUP},\n{_shapes("farcs", ("edge",), "fp")},
fs AS (SELECT code_txt, count(DISTINCT gid) AS sup FROM fp GROUP BY code_txt) SELECT fs.code_txt, coalesce(s.sup, 0) AS sup FROM fs LEFT JOIN s ON s.code_txt = fs.code_txt WHERE fs.sup >= {_least(0.9)} AND coalesce(s.sup, 0) < {_least(1.0)}"""
)
def refuted_patterns(spark, d):
    r = mine_patterns(_chain(spark, d), _cfg(max_edges=1, rounds=1, min_sup=1.0, lo_sup=0.9))
    return r.table.where("status = 'refuted'").select("code_txt", "sup")


@query(f"{_EXACT2} SELECT code_txt, level FROM x WHERE NOT EXISTS (SELECT 1 FROM x y WHERE y.level = x.level + 1 AND starts_with(y.code_txt, x.code_txt || ' '))")
def lattice_leaves(spark, d):
    return mine_patterns(_chain(spark, d), _cfg(max_edges=2)).leaves().select("code_txt", "level")


# ---- verification -------------------------------------------------------------------------------------------------------


def _wedge_codes(spark: SparkSession, d: str) -> tuple[GraphDB, dict[int, Code]]:
    db = _win(spark, d)
    rows = sorted(r["code_txt"] for r in _supports(db, db.arcs(), 2).collect())
    return db, {k: parse(c) for k, c in enumerate(rows)}


def _named(df: DataFrame, codes: dict[int, Code]) -> DataFrame:
    names = F.broadcast(df.sparkSession.createDataFrame([(p, c.text) for p, c in codes.items()], "pid int, code_txt string"))
    return df.join(names, "pid").drop("pid")


_WEDGES = f"WITH {_window(HOURS)},\n{_ARCS},\n{_shapes('arcs', ('wedge',))},\n{_SUP}"


@query(f"{_WEDGES} SELECT code_txt, sup, CASE WHEN sup >= {_least(MIN_SUP)} THEN 'accepted' ELSE 'refuted' END AS status FROM s")
def verify_naive(spark, d):
    db, codes = _wedge_codes(spark, d)
    lattice, _ = engine.verify_patterns(db, list(codes.values()), MIN_SUP)
    return spark.createDataFrame([(n.code.text, n.sup, n.status) for n in lattice.values()], "code_txt string, sup long, status string")


@query(f"{_WEDGES} SELECT code_txt, sup, CASE WHEN sup >= {_least(MIN_SUP)} THEN 'accepted' ELSE 'refuted' END AS status FROM s")
def verify_guided(spark, d):
    db, codes = _wedge_codes(spark, d)
    lattice, _ = engine.verify_patterns(db, list(codes.values()), MIN_SUP, guided=True, folded=_folded(db, [1]), cores="all")
    return spark.createDataFrame([(n.code.text, n.sup, n.status) for n in lattice.values()], "code_txt string, sup long, status string")


@query(
    f"""WITH {_window(HOURS)},\n{_ARCS},\n{_fold(ALPHA, "[1]")},
w AS (SELECT a.gid, a.u AS c, a.v AS p, b.v AS q, a.lu AS lc, least(a.lv, b.lv) AS x, greatest(a.lv, b.lv) AS y FROM arcs a JOIN arcs b ON a.gid = b.gid AND a.u = b.u AND a.v < b.v),
z AS (SELECT DISTINCT w.gid, CASE WHEN x <= lc THEN concat('0-1:', x, '.2.', lc, ' 1-2:', lc, '.2.', y) ELSE concat('0-1:', lc, '.2.', x, ' 0-2:', lc, '.2.', y) END AS code_txt
      FROM w JOIN ms i ON i.gid = w.gid AND i.vid = c JOIN ms j ON j.gid = w.gid AND j.vid = p JOIN ms k ON k.gid = w.gid AND k.vid = q WHERE i.sid <> j.sid AND j.sid <> k.sid AND i.sid <> k.sid)
SELECT code_txt, count(*) AS sup FROM z GROUP BY code_txt"""
)
def verify_lift(spark, d):
    db, codes = _wedge_codes(spark, d)
    f = _folded(db, [1])
    yes = match.lifted(db.arcs(), f.members, match.embeddings(f.arcs(), codes), codes)
    return _named(match.support(yes), codes)


@query(
    f"""WITH {_window(HOURS)},\n{_ARCS},\n{_fold(ALPHA, "[1]")},\n{_FARCS},\n{_shapes("arcs", ("edge",))}, {_shapes("farcs", ("edge",), "fp")},
g AS (SELECT count(DISTINCT gid) AS n FROM v), k AS (SELECT DISTINCT code_txt FROM p WHERE split_part(split_part(code_txt, ':', 2), '.', 1) <> split_part(code_txt, '.', 3))
SELECT k.code_txt, g.n - count(DISTINCT fp.gid) AS n_absent FROM k CROSS JOIN g LEFT JOIN fp ON fp.code_txt = k.code_txt GROUP BY k.code_txt, g.n"""
)
def verify_core_absent(spark, d):
    """Patterns of two labels are their own core: where a fold lacks one, so does the graph."""
    db = _win(spark, d)
    codes = {k: parse(r["code_txt"]) for k, r in enumerate(_supports(db, db.arcs(), 1).collect())}
    codes = {k: c for k, c in codes.items() if bounds.is_safe(c)}
    m = engine.Miner(db, Store(spark), 1, 20)
    m.n = db.count()
    v = engine.Verifier(m, db.arcs(), _folded(db, [1]).arcs(), None, _cfg(), 1)
    there = match.support(v.not_absent(codes))
    every = F.broadcast(spark.createDataFrame([(p, c.text) for p, c in codes.items()], "pid int, code_txt string"))
    return every.join(there, "pid", "left").select("code_txt", (F.lit(m.n) - F.coalesce("sup", F.lit(0))).alias("n_absent"))


# ---- errors and rounds --------------------------------------------------------------------------------------------------


def _both2(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Exact and folded (rounds 1-3) frequent patterns of two edges on chains, at the unlowered threshold."""
    db = _chain(spark, d)
    least = engine.threshold(db.count(), MIN_SUP)
    exact = _mined(db, least, 2, db.arcs()).drop("rnd")
    # wedges of a fold are counted without pruning by their edges, as in the plain definition of its support
    folded = _supports(db, _folded(db, [1, 2, 3]).arcs(), 2).where(F.col("sup") >= least)
    return exact, folded


@query(f"{_BOTH2} SELECT r.rnd, x.code_txt FROM x, (SELECT CAST(unnest([1, 2, 3]) AS INTEGER) AS rnd) r WHERE NOT EXISTS (SELECT 1 FROM fs WHERE fs.rnd = r.rnd AND fs.code_txt = x.code_txt AND fs.sup >= {_least(MIN_SUP)})")
def false_negatives(spark, d):
    exact, folded = _both2(spark, d)
    out = [measures.false_negatives(exact, folded.where(F.col("rnd") == r)).select(F.lit(r).alias("rnd"), "code_txt") for r in (1, 2, 3)]
    return out[0].unionByName(out[1]).unionByName(out[2])


@query(f"{_BOTH2} SELECT rnd, code_txt FROM fs WHERE sup >= {_least(MIN_SUP)} AND code_txt NOT IN (SELECT code_txt FROM x)")
def false_positives(spark, d):
    exact, folded = _both2(spark, d)
    return measures.false_positives(exact, folded).select("rnd", "code_txt")


@query(
    f"""{_BOTH2}, f AS (SELECT * FROM fs WHERE sup >= {_least(MIN_SUP)}), t AS (SELECT count(*) AS n FROM x),
h AS (SELECT rnd, count(*) AS mined, count(*) FILTER (WHERE code_txt IN (SELECT code_txt FROM x)) AS hit FROM f GROUP BY rnd)
SELECT rnd, mined, t.n - hit AS n_fn, mined - hit AS n_fp, round((t.n - hit) / t.n, 9) AS fn_rate, round((mined - hit) / mined, 9) AS discarded_share FROM h, t"""
)
def error_curve(spark, d):
    exact, folded = _both2(spark, d)
    out = [measures.errors(exact, folded.where(F.col("rnd") == r)).select(F.lit(r).alias("rnd"), "mined", "n_fn", "n_fp", F.round("fn_rate", 9).alias("fn_rate"), F.round("discarded_share", 9).alias("discarded_share")) for r in (1, 2, 3)]
    return out[0].unionByName(out[1]).unionByName(out[2])


_ROUND2 = f"{_BOTH2}, f AS (SELECT * FROM fs WHERE sup >= {_least(MIN_SUP)} AND code_txt IN (SELECT code_txt FROM x))"


def _rounds2(spark: SparkSession, d: str) -> DataFrame:
    exact, folded = _both2(spark, d)
    return folded.join(exact.select("code_txt"), "code_txt", "left_semi").select("rnd", "code_txt", "sup")


@query(f"{_ROUND2} SELECT code_txt FROM f WHERE rnd = 1 INTERSECT SELECT code_txt FROM f WHERE rnd = 2")
def rounds_intersect(spark, d):
    r = _rounds2(spark, d)
    return r.where("rnd = 1").select("code_txt").intersect(r.where("rnd = 2").select("code_txt"))


@query(f"{_ROUND2} SELECT code_txt FROM f WHERE rnd = 3 EXCEPT SELECT code_txt FROM f WHERE rnd = 1")
def rounds_except(spark, d):
    r = _rounds2(spark, d)
    return r.where("rnd = 3").select("code_txt").exceptAll(r.where("rnd = 1").select("code_txt"))


@query(f"{_ROUND2} SELECT code_txt, max(sup) FILTER (WHERE rnd = 1) AS r1, max(sup) FILTER (WHERE rnd = 2) AS r2, max(sup) FILTER (WHERE rnd = 3) AS r3 FROM f GROUP BY code_txt")
def rounds_pivot(spark, d):
    p = _rounds2(spark, d).groupBy("code_txt").pivot("rnd", [1, 2, 3]).agg(F.max("sup"))
    return p.select("code_txt", F.col("1").alias("r1"), F.col("2").alias("r2"), F.col("3").alias("r3"))


@query(f"{_ROUND2} SELECT code_txt, min(rnd) AS first_rnd, count(*) AS n_rounds FROM f GROUP BY code_txt")
def rounds_first_seen(spark, d):
    return _rounds2(spark, d).groupBy("code_txt").agg(F.min("rnd").alias("first_rnd"), F.count("*").alias("n_rounds"))


@query(f"{_EXACT2}, t AS (SELECT count(*) AS n FROM x) SELECT n AS n_hit, n AS n_result, n AS n_exact, 1.0::DOUBLE AS prec, 1.0::DOUBLE AS recall FROM t")
def precision_recall(spark, d):
    db = _chain(spark, d)
    return measures.precision_recall(mine_patterns(db, _cfg(max_edges=2)).patterns, direct_mine(db, MIN_SUP, 2).patterns)


# ---- reports --------------------------------------------------------------------------------------------------------------


def _ranked(spark: SparkSession, d: str) -> DataFrame:
    return direct_mine(_chain(spark, d), MIN_SUP, 2).patterns.select("code_txt", "level", "sup")


@query(f"{_EXACT2} SELECT code_txt, level, sup FROM x ORDER BY sup DESC, code_txt LIMIT 10")
def pattern_topk(spark, d):
    return direct_mine(_chain(spark, d), MIN_SUP, 2).top(10).select("code_txt", "level", "sup")


@query(f"{_EXACT2} SELECT code_txt, level, sup FROM (SELECT *, row_number() OVER (PARTITION BY level ORDER BY sup DESC, code_txt) AS rn FROM x) WHERE rn <= 3")
def pattern_topk_level(spark, d):
    return direct_mine(_chain(spark, d), MIN_SUP, 2).top(3, per_level=True).select("code_txt", "level", "sup")


@query(f"{_EXACT2} SELECT code_txt, sup, rank() OVER w AS rank_, dense_rank() OVER w AS dense_, round(percent_rank() OVER w, 9) AS percent_, round(cume_dist() OVER w, 9) AS cume_, ntile(4) OVER (ORDER BY sup DESC, code_txt) AS quarter FROM x WINDOW w AS (ORDER BY sup DESC)")
def pattern_rank(spark, d):
    w = Window.orderBy(F.desc("sup"))
    quarter = F.ntile(4).over(Window.orderBy(F.desc("sup"), "code_txt"))
    return _ranked(spark, d).select("code_txt", "sup", F.rank().over(w).alias("rank_"), F.dense_rank().over(w).alias("dense_"), F.round(F.percent_rank().over(w), 9).alias("percent_"), F.round(F.cume_dist().over(w), 9).alias("cume_"), quarter.alias("quarter"))


_CUBE = "y AS (SELECT level, CAST(split_part(split_part(code_txt, ':', 2), '.', 1) AS INTEGER) AS first_label, sup FROM x)"


def _dims(spark: SparkSession, d: str) -> DataFrame:
    first = F.split_part(F.split_part("code_txt", F.lit(":"), F.lit(2)), F.lit("."), F.lit(1)).cast("int")
    return _ranked(spark, d).select("level", first.alias("first_label"), "sup")


def _cube_sql(by: str) -> str:
    return f"{_EXACT2}, {_CUBE} SELECT level, first_label, count(*) AS n, CAST(sum(sup) AS BIGINT) AS total, CAST(grouping(level, first_label) AS BIGINT) AS level_ FROM y GROUP BY {by}"


@query(_cube_sql("CUBE (level, first_label)"))
def support_cube(spark, d):
    return measures.support_cube(_dims(spark, d), ["level", "first_label"])


@query(_cube_sql("ROLLUP (level, first_label)"))
def support_rollup(spark, d):
    return measures.support_cube(_dims(spark, d), ["level", "first_label"], "rollup")


@query(_cube_sql("GROUPING SETS ((level), (first_label))"))
def support_grouping_sets(spark, d):
    y = _dims(spark, d)
    y.createOrReplaceTempView("pattern_dims")
    return spark.sql("SELECT level, first_label, count(*) AS n, sum(sup) AS total, grouping_id() AS level_ FROM pattern_dims GROUP BY GROUPING SETS ((level), (first_label))").select("level", "first_label", "n", "total", "level_")


# ---- baselines, contrast, workloads -------------------------------------------------------------------------------------


@query()
def sample_baseline(spark, d):
    db = experiments.sample_transactions(_chain(spark, d), 0.5, SEED)
    return _res(direct_mine(db, MIN_SUP, 2))


@query()
def itemset_baseline(spark, d):
    return experiments.label_itemsets(_chain(spark, d), 0.9)


_TOKENS = r"""t0 AS (SELECT doc_id, toxic, list_filter(regexp_split_to_array(text, '[\x20\x09-\x0D]+'), lambda w: w <> '') AS ws FROM documents JOIN labels USING (doc_id)),
t1 AS (SELECT doc_id AS gid, toxic, unnest(range(len(ws))) AS vid, unnest(ws) AS w FROM t0),
v AS (SELECT gid, toxic, vid, CASE WHEN regexp_matches(w, '[0-9]') THEN 1 WHEN NOT regexp_matches(w, '\p{L}') THEN 3 WHEN length(w) > 5 THEN 2 ELSE 4 END AS vl FROM t1),
e AS (SELECT a.gid, a.vid AS src, b.vid AS dst FROM v a JOIN v b ON a.gid = b.gid AND b.vid = a.vid + 1)"""
_CONTRAST = f"""WITH {_TOKENS},\n{_ARCS},\n{_shapes("arcs", ("edge", "wedge"))},
z AS (SELECT DISTINCT p.code_txt, p.gid, l.toxic FROM p JOIN labels l ON l.doc_id = p.gid),
y AS (SELECT code_txt, count(*) FILTER (WHERE toxic = 1) AS sup_pos, count(*) FILTER (WHERE toxic = 0) AS sup_neg FROM z GROUP BY code_txt),
k AS (SELECT count(DISTINCT gid) FILTER (WHERE toxic = 1) AS np, count(DISTINCT gid) FILTER (WHERE toxic = 0) AS nn FROM v)
SELECT code_txt, sup_pos, sup_neg FROM y, k WHERE sup_pos >= CAST(ceil(0.02 * np - 1e-9) AS BIGINT) AND sup_neg <= CAST(floor(0.03 * nn + 1e-9) AS BIGINT)"""


def _contrast(spark: SparkSession, d: str) -> DataFrame:
    return measures.contrast_patterns(adapters.token_graph(spark, d), "toxic", "clean", 0.02, 0.03, 2)


@query(_CONTRAST)
def contrast_patterns(spark, d):
    return _contrast(spark, d)


@query(_CONTRAST)
def w9_contrast(spark, d):
    """The same signatures by folds: mined in the class of interest at a ratio of 2 with a lowered threshold, verified, counted in the other."""
    cfg = MineConfig(0.02, 0.01, alpha=2.0, rounds=2, seed=SEED, max_edges=2)
    return measures.contrast_patterns(adapters.token_graph(spark, d), "toxic", "clean", 0.02, 0.03, 2, cfg)


def _bvo_sql(alpha: float, copies: int) -> str:
    return f"""WITH {_CHAIN},\n{_ARCS},\n{_fold(alpha, f"range(1, {copies + 1})")},\n{_FARCS},\n{_shapes("arcs", ("wedge",))},
l AS (SELECT DISTINCT p.gid, p.code_txt, [CAST(x AS INTEGER) FOR x IN string_split(regexp_replace(code_txt, '.*?:(\\d+)\\.2\\.(\\d+) .*?:(\\d+)\\.2\\.(\\d+)', CASE WHEN contains(code_txt, ' 1-2:') THEN '\\1,\\2,\\4' ELSE '\\1,\\2,\\4' END), ',')] AS ls FROM p),
r AS (SELECT * FROM l WHERE len(list_distinct(ls)) < 3), h AS (SELECT gid, code_txt, unnest(list_distinct(ls)) AS vl, ls FROM r), k AS (SELECT h.*, len(list_filter(ls, lambda y: y = h.vl)) AS m FROM h),
f AS (SELECT k.gid, k.code_txt, CASE WHEN m > x THEN 0.0 WHEN m = 1 THEN 1.0 WHEN m = 2 THEN (x - 1) / x ELSE (x - 1) / x * ((x - 2) / x) END AS f FROM k JOIN q ON q.gid = k.gid AND q.vl = k.vl),
g0 AS (SELECT gid, code_txt, product(f) AS q FROM f GROUP BY gid, code_txt), g AS (SELECT code_txt, min(q) AS q, count(*) AS s, CAST(floor(count(*) * 0.7) AS BIGINT) AS lo FROM g0 GROUP BY code_txt),
t AS (SELECT code_txt, least(1.0, sum(CASE WHEN q <= 0 THEN CASE WHEN t = 0 THEN 1 ELSE 0 END ELSE exp(lgamma(s + 1) - lgamma(t + 1) - lgamma(s - t + 1) + t * ln(q) + (s - t) * ln(1 - q)) END)) AS b FROM (SELECT code_txt, q, s, unnest(range(0, lo + 1)) AS t FROM g) GROUP BY code_txt),
{_shapes("farcs", ("wedge",), "fp")}, fs AS (SELECT rnd, code_txt, count(DISTINCT gid) AS sup FROM fp GROUP BY rnd, code_txt),
o AS (SELECT g.code_txt, avg(CASE WHEN coalesce(fs.sup, 0) <= g.lo THEN 1.0 ELSE 0.0 END) AS observed FROM g CROSS JOIN (SELECT unnest(range(1, {copies + 1})) AS rnd) r LEFT JOIN fs ON fs.rnd = r.rnd AND fs.code_txt = g.code_txt GROUP BY g.code_txt)
SELECT g.code_txt, g.s AS sup, g.lo AS s_low, round(g.q, 9) AS q, round(t.b, 9) AS bound, round(o.observed, 9) AS observed FROM g JOIN t USING (code_txt) JOIN o USING (code_txt)"""


def _bvo(spark: SparkSession, d: str, alpha: float, copies: int) -> DataFrame:
    db = _chain(spark, d)
    codes = [parse(r["code_txt"]) for r in _supports(db, db.arcs(), 2).collect()]
    return measures.bound_vs_observed(db, [c for c in codes if not bounds.is_safe(c)], alpha, copies, 0.7, SEED, Store(spark))


@query(_bvo_sql(2.0, 100))
def bound_vs_observed(spark, d):
    """100 folds of all graphs, as in the guarantee experiment."""
    return _bvo(spark, d, 2.0, 100)


@query(_bvo_sql(3.33, 100))
def w2_bound_vs_observed(spark, d):
    """100 folds of all graphs, as in the guarantee experiment; at a ratio at which the bound says something on these graphs."""
    return _bvo(spark, d, 3.33, 100)


@query(_bvo_sql(8.0, 20))
def w2_bound_alpha8(spark, d):
    """The experiment's own ratio, at which these small graphs keep under two slots a label and the bound says little."""
    return _bvo(spark, d, 8.0, 20)


@query(f"{_EXACT3}, t AS (SELECT code_txt, string_split(code_txt, ' ') AS s FROM x WHERE level = 3 ORDER BY sup DESC, code_txt LIMIT 1), u AS (SELECT unnest(range(len(s))) AS step, unnest(s) AS e FROM t) SELECT CAST(step AS INTEGER) AS step, concat(split_part(e, '-', 1), ':', l[CAST(split_part(split_part(e, ':', 2), '.', 1) AS INTEGER)]) AS from_vertex, 'within' AS edge, concat(split_part(split_part(e, ':', 1), '-', 2), ':', l[CAST(split_part(e, '.', 3) AS INTEGER)]) AS to_vertex FROM u, lab")
def w1_pattern_report(spark, d):
    db = _win(spark, d)
    best = mine_patterns(db, _cfg()).patterns.where("level = 3").orderBy(F.desc("sup"), "code_txt").first()
    return experiments.pattern_report(db, best["code_txt"])


@query(
    f"""WITH {_window(HOURS)},\n{_ARCS},\n{_fold(ALPHA, "[1]")},\n{_FARCS},
a AS (SELECT rnd, gid, u, v, lu, lv FROM arcs UNION ALL SELECT rnd, gid, u, v, lu, lv FROM farcs),
w AS (SELECT x.rnd, count(*) AS wedges FROM a x JOIN a y ON x.rnd = y.rnd AND x.gid = y.gid AND x.u = y.u AND x.v < y.v GROUP BY x.rnd),
t AS (SELECT x.rnd, count(*) AS triangles FROM a x JOIN a y ON x.rnd = y.rnd AND x.gid = y.gid AND y.u = x.v AND x.u < x.v AND y.u < y.v JOIN a z ON z.rnd = x.rnd AND z.gid = x.gid AND z.u = x.u AND z.v = y.v GROUP BY x.rnd)
SELECT CAST(rnd AS INTEGER) AS rnd, wedges, triangles FROM w JOIN t USING (rnd)"""
)
def w10_wedges_triangles(spark, d):
    db = _win(spark, d)
    arcs = Store(spark).cut(db.arcs().unionByName(_folded(db, [1]).arcs())).select("rnd", "gid", "u", "v")
    y = arcs.select("rnd", "gid", "u", F.col("v").alias("w"))
    wedge = arcs.join(y, ["rnd", "gid", "u"]).where("v < w")
    wedges = wedge.groupBy("rnd").agg(F.count("*").alias("wedges"))
    closed = wedge.where("u < v").join(arcs.select("rnd", "gid", F.col("u").alias("v"), F.col("v").alias("w")), ["rnd", "gid", "v", "w"], "left_semi")
    return wedges.join(closed.groupBy("rnd").agg(F.count("*").alias("triangles")), "rnd").select("rnd", "wedges", "triangles")


GRID = [0.35, 0.4, 0.45, 0.5]


@query()
def w4_output_curve(spark, d):
    return experiments.output_curve(_win(spark, d), _cfg(rounds=1), GRID)


@query()
def lo_sup_sweep(spark, d):
    return experiments.strategies(_chain(spark, d), _cfg(max_edges=2), GRID, ("ids_topdown",)).drop("seconds")


@query()
def strategy_sweep(spark, d):
    """Four strategies at four lowered thresholds; times are the bench's."""
    return experiments.strategies(_chain(spark, d), _cfg(max_edges=2), GRID).drop("seconds")


@query()
def alpha_sweep(spark, d):
    return experiments.strategies(_chain(spark, d), _cfg(max_edges=2), [0.45], ("ids_topdown",), (3.33, 5.0, 8.0, 10.0, 16.7, 25.0)).drop("seconds")


@query()
def size_sweep(spark, d):
    """All graphs cut into connected parts of at most 10, 20 and 40 vertices, and whole, where size is null."""
    return experiments.size_sweep(_win(spark, d), _cfg(max_edges=2), [10, 20, 40, None]).drop("direct_s", "folded_s")


@query()
def tune_lo_sup(spark, d):
    """The inner tuning loop: rounds that the guarantee takes at each lowered threshold; its times are the bench's."""
    return experiments.tune_lo_sup(_chain(spark, d), _cfg(max_edges=2, alpha=3.33), [0.3, 0.35, 0.4], 2).drop("seconds")


@query()
def tune_alpha(spark, d):
    """The outer tuning loop over ratios, each with its best lowered threshold; which one is best depends on times."""
    return experiments.tune_alpha(_chain(spark, d), _cfg(max_edges=2), [3.33, 8.0], [0.35]).drop("seconds")


@query()
def same_threshold(spark, d):
    """The ablation: one round with the threshold not lowered, beside the exact number."""
    db = _chain(spark, d)
    r = mine_patterns(db, _cfg(max_edges=2, rounds=1, lo_sup=None))
    exact = direct_mine(db, MIN_SUP, 2)
    return measures.precision_recall(r.patterns, exact.patterns)


@query(
    f"""WITH {_CHAIN}, a AS (SELECT gid, src AS u FROM e UNION ALL SELECT gid, dst FROM e), k AS (SELECT gid, u, count(*) AS k FROM a GROUP BY gid, u),
w AS (SELECT gid, sum(k * (k - 1)) AS w FROM k GROUP BY gid), s AS (SELECT v.gid % 5 AS slice, count(*) AS n, CAST(sum(coalesce(w, 0)) AS DOUBLE) AS w FROM (SELECT DISTINCT gid FROM v) v LEFT JOIN w ON w.gid = v.gid GROUP BY 1),
t AS (SELECT sum(n) OVER (ORDER BY slice) AS n, sum(w) OVER (ORDER BY slice) AS w FROM s)
SELECT round(regr_slope(w, n), 6) AS slope, round(regr_intercept(w, n), 6) AS intercept, round(regr_r2(w, n), 6) AS r2 FROM t"""
)
def w8_fit(spark, d):
    """Two-edge embeddings over the number of graphs, in growing slices: the work of a level and the line through it."""
    db = _chain(spark, d)
    k = db.edges.select("gid", F.explode(F.array("src", "dst")).alias("u")).groupBy("gid", "u").agg(F.count("*").alias("k"))
    w = k.groupBy("gid").agg(F.sum(F.col("k") * (F.col("k") - 1)).alias("w"))
    n = db.vertices.select("gid").distinct().join(w, "gid", "left").groupBy((F.col("gid") % 5).alias("slice")).agg(F.count("*").alias("n"), F.sum(F.coalesce("w", F.lit(0))).alias("w"))
    upto = Window.orderBy("slice")  # five rows
    c = n.select(F.sum("n").over(upto).cast("double").alias("n"), F.sum("w").over(upto).cast("double").alias("w"))
    return measures.linear_fit(c, "w", "n").select(*[F.round(x, 6).alias(x) for x in ("slope", "intercept", "r2")])


@query(
    f"""WITH {_window(HOURS)}, g AS (SELECT gid, count(*) AS n_v, count(DISTINCT vl) AS n_l FROM v GROUP BY gid), h AS (SELECT gid, count(*) AS n_e FROM e GROUP BY gid)
SELECT count(*) AS n, min(n_v) AS min_v, round(avg(n_v), 4) AS avg_v, max(n_v) AS max_v, min(coalesce(n_e, 0)) AS min_e, round(avg(coalesce(n_e, 0)), 4) AS avg_e, max(coalesce(n_e, 0)) AS max_e, max(n_l) AS max_l
FROM g LEFT JOIN h USING (gid)"""
)
def synthetic_profile(spark, d):
    """The profile by which generated databases are described, of the users' events; the generator has tests."""
    return measures.profile(_win(spark, d))


@query(
    f"""WITH {_CHAIN}, {_fold(ALPHA, "[1]")}, d0 AS (SELECT gid, u, count(*) AS k FROM (SELECT gid, src AS u FROM (SELECT DISTINCT gid, src, dst FROM e) UNION ALL SELECT gid, dst FROM (SELECT DISTINCT gid, src, dst FROM e)) GROUP BY gid, u),
d1 AS (SELECT gid, u, count(*) AS k FROM (SELECT gid, src AS u FROM fe UNION ALL SELECT gid, dst FROM fe) GROUP BY gid, u), a AS (SELECT CAST(sum(k * (k - 1)) AS BIGINT) AS w FROM d0), b AS (SELECT CAST(sum(k * (k - 1)) AS BIGINT) AS wf FROM d1)
SELECT w AS wedges, wf AS wedges_fold, round(w / wf, 9) AS gain FROM a, b"""
)
def fold_gain(spark, d):
    return measures.fold_gain(_chain(spark, d), ALPHA, seed=SEED).withColumn("gain", F.round("gain", 9))


# ---- packed graphs, single vertices, other carriers, functions for SQL, maps and JSON -----------------------------------


def _codes(db: GraphDB, level: int) -> dict[int, Code]:
    m, _ = engine.mine(db, db.arcs(), 1, level)
    return {n.pid: n.code for n in m.lattice.values()}


@query(f"WITH {_CHAIN},\n{_ARCS},\n{_shapes('arcs', ('edge', 'wedge'))},\n{_SUP} SELECT code_txt, sup FROM s")
def local_supports(spark, d):
    db = _chain(spark, d)
    codes = _codes(db, 2)
    return _named(match.support(local.count_batch(db, codes)), codes)


@query(f"WITH {_CHAIN},\n{_ARCS} SELECT concat('0-1:', lu, '.2.', lv) AS code_txt, count(*) AS maps, count(DISTINCT gid) AS sup FROM arcs WHERE lu <= lv GROUP BY 1")
def udtf_embeddings(spark, d):
    db = _chain(spark, d)
    surface.register(spark)
    local.pack(db).createOrReplaceTempView("packed_graphs")
    texts = ", ".join(f"'{c.text}'" for c in _codes(db, 1).values())
    return spark.sql(
        f"SELECT code_txt, count(*) AS maps, count(DISTINCT gid) AS sup FROM (SELECT *, explode(array({texts})) AS code_txt FROM packed_graphs) AS g, LATERAL enumerate_embeddings(g.vs, g.es, g.code_txt) GROUP BY code_txt"
    )


@query()
def udtf_dom_nodes(spark, d):
    surface.register(spark)
    adapters.load(spark, d, "pages").createOrReplaceTempView("html_pages")
    return spark.sql("SELECT p.page_id AS gid, n.vid, n.parent, n.tag FROM html_pages AS p, LATERAL dom_nodes(p.html) AS n")


@query(_SQL["fold_members"])
def sql_slots(spark, d):
    db = _chain(spark, d)
    surface.register(spark)
    db.vertices.join(folds.quota_proportional(db, ALPHA).select("gid", "vl", "x"), ["gid", "vl"]).createOrReplaceTempView("dealt_vertices")
    return spark.sql(f"SELECT rnd, gid, vid, vl, slot_of({SEED}, rnd, gid, vid, x) AS slot FROM (SELECT *, explode(array(1, 2, 3)) AS rnd FROM dealt_vertices)")


_FITTED = ("0-1:1.2.2", "0-1:1.2.1 1-2:1.2.2", "0-1:2.2.2 1-2:2.2.2")


@query(
    f"""WITH {_V}, {_N}, q AS (SELECT gid, vl, greatest(1, least(n, CAST(round(n / 8.0) AS BIGINT))) AS x FROM n),
g AS (SELECT gid, coalesce(max(x) FILTER (WHERE vl = 1), 0) AS a, coalesce(max(x) FILTER (WHERE vl = 2), 0) AS b FROM q GROUP BY gid),
f AS (SELECT '{_FITTED[0]}' AS code_txt, least(a - 1, b - 1) AS slack FROM g UNION ALL SELECT '{_FITTED[1]}', least(a - 2, b - 1) FROM g UNION ALL SELECT '{_FITTED[2]}', b - 3 FROM g)
SELECT code_txt, count(*) FILTER (WHERE slack >= 0) AS n_fit, min(slack) AS worst FROM f GROUP BY code_txt"""
)
def fold_fits(spark, d):
    """Graphs whose fold has slots enough for a pattern, by maps of labels."""
    q = surface.quota_maps(folds.quota_proportional(_chain(spark, d), ALPHA))
    each = F.array(*[F.struct(F.lit(t).alias("code_txt"), surface.histogram_map(parse(t)).alias("hist")) for t in _FITTED])
    g = q.select("quota", F.inline(each))
    return g.groupBy("code_txt").agg(F.count(F.when(surface.fits(F.col("hist"), F.col("quota")), 1)).alias("n_fit"), F.min(surface.least_slack(F.col("hist"), F.col("quota"))).alias("worst"))


@query("""SELECT event_type, CAST(regexp_extract(props, '"k": *([0-9]+)', 1) AS INTEGER) // 25 AS bucket, count(*) AS n FROM events WHERE props IS NOT NULL GROUP BY 1, 2""")
def props_buckets(spark, d):
    """Buckets of a JSON field as labels, read in three ways that must agree."""
    e = adapters.load(spark, d, "events").where("props is not null")
    ways = [F.from_json("props", "k int")["k"], F.get_json_object("props", "$.k").cast("int"), F.variant_get(F.parse_json("props"), "$.k", "int")]
    k = e.select("event_type", *[w.alias(f"k{i}") for i, w in enumerate(ways)]).where("k0 <=> k1 and k1 <=> k2")
    return k.groupBy("event_type", F.floor(F.col("k0") / 25).cast("int").alias("bucket")).agg(F.count("*").alias("n"))


@query(f"{_EXACT2} {_RES}")
def patterns_as_json(spark, d):
    """Patterns written as JSON and read back."""
    return surface.from_pattern_json(surface.pattern_json(direct_mine(_chain(spark, d), MIN_SUP, 2).patterns))


@query(f"{_EXACT2} {_RES} UNION ALL SELECT concat('0:', vl), 0, count(DISTINCT gid) FROM v GROUP BY vl HAVING count(DISTINCT gid) >= {_least(MIN_SUP)}")
def mine_with_vertices(spark, d):
    return _res(mine_patterns(_chain(spark, d), _cfg(max_edges=2, min_edges=0)))


@query(f"{_EXACT2} {_RES} ORDER BY sup DESC, code_txt LIMIT 10 OFFSET 5")
def pattern_page(spark, d):
    """The second page of a ranking, of ten after five."""
    return _res(direct_mine(_chain(spark, d), MIN_SUP, 2)).orderBy(F.desc("sup"), "code_txt").offset(5).limit(10)


_DIALOGUE = """lab AS (SELECT list(t ORDER BY t) AS l FROM (SELECT DISTINCT role AS t FROM conversations WHERE role IS NOT NULL)),
v AS (SELECT conv_id AS gid, turn AS vid, CAST(coalesce(list_position(l, role), 0) AS INTEGER) AS vl FROM conversations, lab),
e AS (SELECT gid, vid AS src, dst FROM (SELECT gid, vid, lead(vid) OVER (PARTITION BY gid ORDER BY vid) AS dst FROM v) WHERE dst IS NOT NULL)"""


@query(f"WITH {_DIALOGUE},\n{_ARCS},\n{_shapes('arcs', _ALL3)},\n{_SUP} SELECT code_txt, CAST(level AS INTEGER) AS level, sup FROM s WHERE sup >= CAST(ceil(0.3 * {_NG} - 1e-9) AS BIGINT)")
def mine_dialogues(spark, d):
    """Sequences: turns of conversations, by folds."""
    return _res(mine_patterns(adapters.dialogue(spark, d), _cfg(min_sup=0.3, lo_sup=0.05, alpha=1.0, rounds=1)))


@query()
def mine_dom_trees(spark, d):
    """Trees: elements of pages."""
    return _res(direct_mine(adapters.dom_tree(spark, d), 0.9, 2))


@query(
    f"""WITH {_CHAIN}, g AS (SELECT a.gid, n_v, coalesce(n_e, 0) AS n_e FROM (SELECT gid, count(*) AS n_v FROM v GROUP BY gid) a LEFT JOIN (SELECT gid, count(*) AS n_e FROM e GROUP BY gid) b ON a.gid = b.gid)
SELECT {", ".join(f"CAST(quantile_cont({c}, 0.25) AS DOUBLE) AS q1_{c}, CAST(median({c}) AS DOUBLE) AS median_{c}, CAST(quantile_cont({c}, 0.75) AS DOUBLE) AS q3_{c}, round(stddev_samp({c}), 6) AS sd_{c}" for c in ("n_v", "n_e"))} FROM g"""
)
def graph_spread(spark, d):
    return measures.spread(_chain(spark, d))


@query()
def plan_estimate(spark, d):
    return measures.estimate(_chain(spark, d))


# ---- streams --------------------------------------------------------------------------------------------------------------


@query("SELECT user_id AS gid, time_bucket(INTERVAL 1 DAY, ts) AS start, count(*) AS n_v, count(*) - 1 AS n_e FROM events GROUP BY 1, 2")
def stream_tumbling_graphs(spark, d):
    return ingest.windowed_graphs(spark, d)


@query("SELECT user_id AS gid, time_bucket(INTERVAL 6 HOUR, ts) - k * INTERVAL 6 HOUR AS start, count(*) AS n_v, count(*) - 1 AS n_e FROM events, (SELECT unnest([0, 1, 2, 3]) AS k) GROUP BY 1, 2")
def stream_sliding_graphs(spark, d):
    return ingest.windowed_graphs(spark, d, "6 hours")


@query(
    """WITH a AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 12 HOUR THEN 1 ELSE 0 END AS new FROM events),
b AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM a), c AS (SELECT user_id AS gid, min(ts) AS start, max(ts) AS last, count(*) AS n_v FROM b GROUP BY user_id, k)
SELECT gid, start, n_v, n_v - 1 AS n_e FROM c WHERE last + INTERVAL 12 HOUR <= (SELECT date_trunc('milliseconds', max(ts)) FROM events) - INTERVAL 2 HOUR"""
)
def stream_session_graphs(spark, d):
    return ingest.session_graphs(spark, d)


@query(f"WITH {_CHAIN} SELECT gid, src, dst FROM e")
def stream_chain_edges(spark, d):
    return ingest.chain_edges(spark, d)


@query(f"WITH {_CHAIN} SELECT gid, src, dst FROM e")
def stream_chain_processor(spark, d):
    return ingest.chain_edges_by_processor(spark, d)


@query(f"WITH {_window(6)} SELECT gid, src, dst FROM e")
def stream_window_edges(spark, d):
    return ingest.window_edges(spark, d, 6)


@query(
    f"""WITH {_V.replace("user_id AS gid", "user_id * 100000 + date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS gid")},
c AS (SELECT gid, vid, lead(vid) OVER (PARTITION BY gid ORDER BY ts, vid) AS o FROM v), e AS (SELECT gid, least(vid, o) AS src, greatest(vid, o) AS dst FROM c WHERE o IS NOT NULL),
{_ARCS},\n{_shapes("arcs", ("edge",))},\n{_SUP} SELECT code_txt, sup FROM s"""
)
def stream_incremental_support(spark, d):
    db = _chain(spark, d)
    codes = {k: parse(r["code_txt"]) for k, r in enumerate(_supports(db, db.arcs(), 1).collect())}
    return ingest.incremental_support(spark, d, codes, lambda c: adapters.coded(db.vlabels, c))
