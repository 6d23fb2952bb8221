"""Mixing sources to target weights: hash-random order, distributed prefix sums, a cut at each source's budget."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WEIGHTS, SHARE, MOST, SEED = (5, 2, 1), (3, 2), 2, "mix-1"
#: Documents per range of hash keys that a task sorts, on average.
RANGE = 4096


def words(text: Column) -> Column:
    """Number of runs of anything but ASCII white space; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def targets(sizes: DataFrame) -> DataFrame:
    """sizes (source, source_size) -> with target. A row per source, so one task holds them.

    A budget shared by weight, with what exceeds MOST times a source's size shared again, is a level L with targets
    min(MOST * size, L * weight). In order of size / weight the capped sources come first: the first whose cap is above
    the level that its predecessors leave ends them. Numbers stay integers up to one division."""
    by_name = Window.orderBy(F.col("source").isNull().cast("int"), F.col("source"))
    weight = F.element_at(F.array(*[F.lit(w).cast("long") for w in WEIGHTS]), F.pmod(F.row_number().over(by_name) - 1, F.lit(len(WEIGHTS))).cast("int") + 1)
    w = sizes.withColumn("weight", weight)
    # the order of size / weight without a division: weights divide their product
    unit = 1
    for x in WEIGHTS:
        unit *= x
    fill = F.expr(f"source_size * ({unit} div weight)")
    order = Window.orderBy("fill", F.col("source").isNull().cast("int"), "source").rowsBetween(Window.unboundedPreceding, -1)
    every = Window.partitionBy(F.lit(1))
    w = w.withColumn("fill", fill).withColumns(
        {"all_": F.sum("source_size").over(every), "weights": F.sum("weight").over(every), "size_before": F.coalesce(F.sum("source_size").over(order), F.lit(0)), "weight_before": F.coalesce(F.sum("weight").over(order), F.lit(0))}
    )
    num, den = SHARE
    left = F.col("all_") * num - F.col("size_before") * (MOST * den)  # den times what the sources before leave
    open_ = F.col("weights") - F.col("weight_before")
    w = w.withColumns({"left": left, "open": open_})
    w = w.withColumn("capped", F.col("source_size") * MOST * den * F.col("open") <= F.col("left") * F.col("weight"))
    level = F.struct(F.col("fill").alias("f"), F.col("source").isNull().cast("int").alias("n"), F.col("source").alias("s"), F.col("left").alias("l"), F.col("open").alias("o"))
    w = w.withColumn("level", F.min(F.when(~F.col("capped"), level)).over(every))
    shared = (F.col("weight") * F.col("level")["l"]).cast("double") / (F.col("level")["o"] * den).cast("double")
    target = F.when(F.col("capped"), (F.col("source_size") * MOST).cast("double")).otherwise(shared)
    return w.select("source", "source_size", "weight", target.alias("target"))


def mix(docs: DataFrame, seed: str = SEED) -> DataFrame:
    """doc_id, source, size, source_size, target, taken for every row of docs (doc_id, text, source, ...).

    Documents of a source come in the order of md5(seed | doc_id), which no partitioning changes. A source's whole
    budget, its target rounded down, is dealt as whole passes over it and the rest by prefix sums: the document at the
    cut gives what is missing and no more. Null sources are a source; null texts have size 0; equal keys (repeated
    rows, null doc_ids) are ordered by the text's hash and size, so they take the same whichever comes first."""
    key = F.md5(F.concat_ws("|", F.lit(seed), F.col("doc_id").cast("string")))
    d = docs.select("doc_id", "source", words(F.col("text")).alias("size"), key.alias("key"), F.coalesce(F.xxhash64("text"), F.lit(0)).alias("tie"))
    # ranges of hash keys, RANGE documents or so in each of the largest source's, the same for all sources: documents
    # meet their plan by source and range, so no source has to fit a task
    bits = min(28, max(0, math.ceil(math.log2(max(d.count(), 1) / RANGE))))
    e = d.withColumn("src", F.struct("source")).withColumn("range", F.expr(f"shiftright(cast(conv(substr(key, 1, 7), 16, 10) as bigint), {28 - bits})"))
    sums = e.groupBy("src", "range").agg(F.sum("size").alias("in_range"))
    totals = sums.groupBy(F.col("src.source").alias("source")).agg(F.sum("in_range").alias("source_size"))
    plan = targets(totals).select(F.struct("source").alias("src"), "source_size", "target", F.floor("target").cast("long").alias("budget"))
    upto = Window.partitionBy("src").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select("src", "range", F.coalesce(F.sum("in_range").over(upto), F.lit(0)).alias("before")).join(plan, "src")
    within = Window.partitionBy("src", "range").orderBy("key", "tie", "size").rowsBetween(Window.unboundedPreceding, -1)
    f = e.join(sums, ["src", "range"]).withColumn("start", F.col("before") + F.coalesce(F.sum("size").over(within), F.lit(0)))
    passes = F.expr("case when source_size > 0 then budget div source_size else 0 end")
    rest = F.col("budget") - F.col("passes") * F.col("source_size")
    taken = F.col("passes") * F.col("size") + F.greatest(F.lit(0), F.least(F.col("size"), F.col("rest") - F.col("start")))
    return f.withColumn("passes", passes).withColumn("rest", rest).select("doc_id", "source", "size", "source_size", "target", taken.cast("long").alias("taken"), "tie")


def mixed_documents(docs: DataFrame) -> DataFrame:
    """The rows of docs as often as the mix takes them: once for each pass and once where the rest takes any of its
    words, whole (so a source exceeds its budget by less than one document). Documents without words stay, once."""
    plan = mix(docs).select(F.struct("doc_id", "tie", "source").alias("row_"), F.when(F.col("size") > 0, F.ceil(F.col("taken") / F.greatest("size", F.lit(1)))).otherwise(1).cast("int").alias("copies_"))
    # rows that agree in all three get the sum of their copies, once
    plan = plan.groupBy("row_").agg(F.sum("copies_").cast("int").alias("copies_"), F.count("*").alias("rows_"))
    # the row travels whole in one column, so no name of its own can clash
    key = F.struct("doc_id", F.coalesce(F.xxhash64("text"), F.lit(0)).alias("tie"), "source")
    out = docs.select(F.struct(*docs.columns).alias("whole"), key.alias("row_")).join(plan, "row_")
    nth = Window.partitionBy("row_").orderBy(F.lit(0))
    once = out.where("rows_ = 1").withColumn("nth_", F.lit(1))
    more = out.where("rows_ > 1").withColumn("nth_", F.row_number().over(nth))
    own = F.expr("copies_ div rows_ + case when nth_ <= copies_ % rows_ then 1 else 0 end").cast("int")
    both = once.unionByName(more).withColumn("own_", own).where("own_ > 0")
    return both.select("whole", F.explode(F.sequence(F.lit(1), F.col("own_")))).select("whole.*")
