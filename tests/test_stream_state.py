"""State of streams over several batches."""

from __future__ import annotations

import glob
import os

import pytest
from pyspark.sql import functions as F

from graphfold import workloads
from graphfold.functions.codes import parse
from graphfold.sources import adapters
from graphfold.streaming import ingest

SF = "/root/testdata/sf0.001"


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
def test_days_that_several_batches_bring_are_one_graph(spark, tmp_path):
    """The events dealt over three files, one to a batch, give the supports of one batch."""
    events = spark.read.parquet(f"{SF}/events.parquet")
    part = F.ntile(3).over(__import__("pyspark.sql.window", fromlist=["Window"]).Window.orderBy("ts", "event_id"))
    for k in range(1, 4):
        events.withColumn("part", part).where(F.col("part") == k).drop("part").coalesce(1).write.parquet(str(tmp_path / f"p{k}"))
    os.makedirs(tmp_path / "in" / "events.parquet")
    for k in range(1, 4):
        (own,) = glob.glob(str(tmp_path / f"p{k}" / "*.parquet"))
        os.rename(own, tmp_path / "in" / "events.parquet" / f"{k}.parquet")
    db = adapters.events_chain(spark, SF)
    codes = {k: parse(r["code_txt"]) for k, r in enumerate(workloads._supports(db, db.arcs(), 1).collect())}
    label = lambda c: adapters.coded(db.vlabels, c)
    want = {(r["code_txt"], r["sup"]) for r in ingest.incremental_support(spark, SF, codes, label).collect()}
    got = {(r["code_txt"], r["sup"]) for r in ingest.incremental_support(spark, str(tmp_path / "in"), codes, label, 1).collect()}
    assert got == want and want
