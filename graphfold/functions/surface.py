"""Functions and table functions for SQL, beside those of `bounds.register`: slots, cores, embeddings, elements of pages;
and native expressions over label maps and JSON."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from graphfold.functions.codes import Code, distinct_core, parse, relabelled
from graphfold.operators.local import Packed
from graphfold.sources.adapters import dom_rows


def histogram_map(code: Code) -> Column:
    """A pattern's label histogram as a map."""
    return F.map_from_entries(F.array(*[F.struct(F.lit(k).alias("key"), F.lit(n).alias("value")) for k, n in sorted(code.histogram.items())]))


def fits(histogram: Column, quota: Column) -> Column:
    """Whether a fold has slots enough for a pattern: of every label of the histogram as many as it asks for.

    A label that the quota lacks has no slots; null maps give null."""
    need = F.map_zip_with(histogram, quota, lambda k, want, have: F.coalesce(have.cast("long"), F.lit(0)) >= F.coalesce(want.cast("long"), F.lit(0)))
    return F.forall(F.map_values(need), lambda ok: ok)


def least_slack(histogram: Column, quota: Column) -> Column:
    """Slots left of the scarcest label of the pattern; negative where the pattern can't survive."""
    own = F.map_filter(quota, lambda k, v: F.array_contains(F.map_keys(histogram), k))
    left = F.map_zip_with(histogram, own, lambda k, want, have: F.coalesce(have.cast("long"), F.lit(0)) - want.cast("long"))
    return F.array_min(F.map_values(left))


def quota_maps(quota: DataFrame) -> DataFrame:
    """gid, quota: slots by label of every graph; a map has as many entries as there are labels."""
    return quota.groupBy("gid").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct(F.col("vl").alias("key"), F.col("x").cast("long").alias("value"))))).alias("quota"))


def pattern_json(patterns: DataFrame) -> DataFrame:
    """code_txt, json: each pattern of a result as a JSON object with its support, level and edges."""
    edge = lambda e: F.struct(*[F.split(e, "[-:.]")[k].cast("int").alias(name) for k, name in enumerate(("i", "j", "li", "le", "lj"))])
    return patterns.select("code_txt", F.to_json(F.struct("level", "sup", F.transform(F.split("code_txt", " "), edge).alias("edges"))).alias("json"))


def from_pattern_json(rows: DataFrame) -> DataFrame:
    """code_txt, level, sup read back from pattern_json(); text that is no such object gives nulls."""
    kind = "level int, sup long, edges array<struct<i:int,j:int,li:int,le:int,lj:int>>"
    p = rows.select(F.from_json("json", kind).alias("p"))
    one = lambda e: F.concat(e["i"], F.lit("-"), e["j"], F.lit(":"), e["li"], F.lit("."), e["le"], F.lit("."), e["lj"])
    return p.select(F.array_join(F.transform("p.edges", one), " ").alias("code_txt"), "p.level", "p.sup")


@udtf(returnType="vid bigint, parent bigint, tag string")
class DomNodes:
    """Elements of a page with their parents; a null page has none."""

    def eval(self, html: str):
        yield from dom_rows(html)


@udtf(returnType="vmap array<bigint>")
class EnumerateEmbeddings:
    """All embeddings of a pattern in a packed graph (see local.pack), undirected."""

    def eval(self, vs: list, es: list, code_txt: str):
        g = Packed([(v["vid"], v["vl"]) for v in vs or []], [(e["src"], e["dst"], e["el"]) for e in es or []], False)
        for m in g.maps(parse(code_txt or "")):
            yield (list(m),)


def register(spark: SparkSession) -> None:
    """For SQL: slot_of(seed, rnd, gid, vid, x), pattern_distinct_core(code_txt), dom_nodes(html), enumerate_embeddings(vs, es, code_txt)."""
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION slot_of(seed BIGINT, rnd INT, gid BIGINT, vid BIGINT, x BIGINT) RETURNS INT "
        "RETURN cast(pmod(cast(conv(substring(md5(concat_ws('|', cast(seed AS STRING), cast(rnd AS STRING), cast(gid AS STRING), cast(vid AS STRING))), 1, 15), 16, 10) AS BIGINT), x) AS INT)"
    )

    @F.pandas_udf("string")
    def core(text: pd.Series) -> pd.Series:
        def one(t: str | None) -> str | None:
            if not t:
                return None
            c = parse(t)
            return relabelled(c, *distinct_core(c)).text

        return text.map(one)

    spark.udf.register("pattern_distinct_core", core)
    spark.udtf.register("dom_nodes", DomNodes)
    spark.udtf.register("enumerate_embeddings", EnumerateEmbeddings)
