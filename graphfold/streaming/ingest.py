"""Graphs from a stream of events: windows and sessions per user as transactions, chain edges with state, supports of a
given lattice. Each query reads what is there (availableNow), keeps its state and offsets in the shared folder and
writes every batch under its number, so that a repeated batch replaces itself."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from graphfold.functions.codes import Code
from graphfold.model import GraphDB, Store
from graphfold.operators import match

LATE = "2 hours"
STORE = "spark.sql.streaming.stateStore.providerClass"


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int = 64) -> DataFrame:
    """events as a stream; the pattern in the path lets the table be a file or a folder. Event times are instants."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(f"{sf_dir}/events.parque[t]")
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def _ran(df: DataFrame, mode: str, keys: list[str]) -> DataFrame:
    """What a streaming query has told of each key last, after it has read all there is."""
    spark = df.sparkSession
    store = Store(spark)
    out, schema, names = f"{store.root}/out", df.schema, list(df.columns)

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    q = df.writeStream.outputMode(mode).option("checkpointLocation", f"{store.root}/checkpoint").trigger(availableNow=True).foreachBatch(put).start()
    q.awaitTermination()
    cols = [c for c in names if c not in keys]
    rows = spark.read.option("basePath", out).schema(schema.add("batch", "integer")).parquet(out)
    last = rows.groupBy(*keys).agg(F.max_by(F.struct(*cols), "batch").alias("last")) if cols else rows.select(*keys).distinct()
    return last.select(*keys, *([F.col("last")[c].alias(c) for c in cols]))


def _deduped(events: DataFrame) -> DataFrame:
    """Replayed events once, as long as they come within the watermark."""
    return events.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"])


def windowed_graphs(spark: SparkSession, sf_dir: str, slide: str | None = None) -> DataFrame:
    """gid, start, n_v, n_e: the chain of a user's events in each day, or in each window of a day that slides."""
    w = F.window("ts", "1 day", slide) if slide else F.window("ts", "1 day")
    g = event_stream(spark, sf_dir).withWatermark("ts", LATE).groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n_v"))
    flat = g.select(F.col("user_id").alias("gid"), F.col("w.start").cast("timestamp_ntz").alias("start"), "n_v", (F.col("n_v") - 1).alias("n_e"))
    return _ran(flat, "update", ["gid", "start"])


def session_graphs(spark: SparkSession, sf_dir: str, gap: str = "12 hours") -> DataFrame:
    """gid, start, n_v, n_e of sessions that are over: their end lies before the watermark."""
    g = event_stream(spark, sf_dir).withWatermark("ts", LATE).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n_v"))
    flat = g.select(F.col("user_id").alias("gid"), F.col("w.start").cast("timestamp_ntz").alias("start"), "n_v", (F.col("n_v") - 1).alias("n_e"))
    return _ran(flat, "append", ["gid", "start"])


def _pairs(gid: int, rows: pd.DataFrame, last: tuple[int, int] | None) -> tuple[pd.DataFrame, tuple[int, int] | None]:
    """Edges from each event to the next of its user, and the newest event, which waits in the state. Events behind the
    one that waits are late and are not linked."""
    rows = rows.sort_values(["ts", "event_id"])
    if last is not None:
        rows = rows[rows["ts"].map(lambda t: t.value) >= last[1]]
    ids, times = rows["event_id"].tolist(), rows["ts"].map(lambda t: t.value).tolist()
    before = ([last[0]] if last is not None else []) + ids
    pairs = list(zip(before, before[1:], strict=False))
    edges = pd.DataFrame({"gid": [gid] * len(pairs), "src": [min(p) for p in pairs], "dst": [max(p) for p in pairs]}).astype("int64")
    return edges, (ids[-1], times[-1]) if ids else None


def _link(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    edges, newest = _pairs(key[0], pd.concat(list(batches)), state.get if state.exists else None)
    if newest is not None:
        state.update(newest)
    yield edges


class ChainLinks(StatefulProcessor):
    """The same edges by a processor with a named state variable."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.last = handle.getValueState("last", "id long, at long")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        edges, newest = _pairs(key[0], pd.concat(list(rows)), tuple(self.last.get()) if self.last.exists() else None)
        if newest is not None:
            self.last.update(newest)
        yield edges

    def close(self) -> None:
        pass


def chain_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """gid, src, dst: the edges of events_chain, as the events come in."""
    e = _deduped(event_stream(spark, sf_dir)).select("user_id", "event_id", "ts")
    links = e.groupBy("user_id").applyInPandasWithState(_link, "gid long, src long, dst long", "id long, at long", "append", GroupStateTimeout.NoTimeout)
    return _ran(links, "append", ["gid", "src", "dst"])


def chain_edges_by_processor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """chain_edges with transformWithState, whose state lies in the store that it asks for."""
    e = _deduped(event_stream(spark, sf_dir)).select("user_id", "event_id", "ts")
    links = e.groupBy("user_id").transformWithStateInPandas(ChainLinks(), "gid long, src long, dst long", "Append", "None")
    old = spark.conf.get(STORE, None)
    spark.conf.set(STORE, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        return _ran(links, "append", ["gid", "src", "dst"])
    finally:
        spark.conf.set(STORE, old) if old is not None else spark.conf.unset(STORE)


def window_edges(spark: SparkSession, sf_dir: str, hours: int) -> DataFrame:
    """gid, src, dst: the edges of events_window as a join of the stream with itself within a time range."""
    a = event_stream(spark, sf_dir).select(F.col("user_id").alias("gid"), F.col("event_id").alias("a"), F.col("ts").alias("ta")).withWatermark("ta", LATE)
    b = event_stream(spark, sf_dir).select(F.col("user_id").alias("gid_b"), F.col("event_id").alias("b"), F.col("ts").alias("tb")).withWatermark("tb", LATE)
    near = F.expr(f"gid = gid_b and tb >= ta and tb <= ta + interval {hours} hours and (tb > ta or b > a)")
    return _ran(a.join(b, near).select("gid", F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")), "append", ["gid", "src", "dst"])


def incremental_support(spark: SparkSession, sf_dir: str, codes: dict[int, Code], labels: Callable[[Column], Column], files_per_trigger: int = 64) -> DataFrame:
    """code_txt, sup: over the graphs of users' days, how many hold each pattern of a lattice that is not grown here.

    A day is counted once the newest event is past its end by the allowed lateness; until then its events wait in a table
    of the shared folder, so a day that several batches bring is one graph. At the end of the input all days are over."""
    from pyspark.sql.window import Window

    store = Store(spark)
    out, waiting = f"{store.root}/out", {}
    names = F.broadcast(spark.createDataFrame([(p, c.text) for p, c in codes.items()], "pid int, code_txt string"))

    def count(e: DataFrame, number: int) -> None:
        nxt = F.lead("vid").over(Window.partitionBy("gid").orderBy("ts", "vid"))
        links = e.select("gid", "vid", nxt.alias("o")).where("o is not null").select("gid", F.least("vid", "o").alias("src"), F.greatest("vid", "o").alias("dst"), F.lit(1).alias("el"))
        db = GraphDB(e.select("gid", "vid", "vl"), links)
        match.contains(db.arcs(), codes).select("pid", "gid").write.mode("overwrite").parquet(f"{out}/batch={number}")

    def take(batch: DataFrame, number: int) -> None:
        day = F.datediff(F.col("ts"), F.lit("1970-01-01")).cast("long")
        e = batch.select((F.col("user_id") * 100_000 + day).alias("gid"), F.col("event_id").alias("vid"), labels(F.col("event_type")).alias("vl"), "ts")
        old = waiting.get("open")
        e = store.cut(e if old is None else e.unionByName(old))
        newest = e.agg(F.max("ts").alias("m")).first()["m"]
        if newest is not None:
            waiting["newest"] = max(newest, waiting.get("newest", newest))
        over = F.date_trunc("day", "ts") + F.expr("interval 1 day") + F.expr(f"interval {LATE}") <= F.lit(waiting.get("newest"))
        count(e.where(over), number)
        waiting["open"], waiting["number"] = store.cut(e.where(~over)), number

    q = event_stream(spark, sf_dir, files_per_trigger).writeStream.option("checkpointLocation", f"{store.root}/checkpoint").trigger(availableNow=True).foreachBatch(take).start()
    q.awaitTermination()
    if "open" in waiting:
        count(waiting["open"], waiting["number"] + 1)
    ids = spark.read.option("basePath", out).schema("pid int, gid long, batch int").parquet(out)
    return match.support(ids).join(names, "pid").select("code_txt", "sup")
