"""Counts that describe nets and runs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def pages(df: DataFrame, page_rows: int = 100) -> DataFrame:
    """rows, pages: size as the cost model counts it."""
    return df.agg(F.count(F.lit(1)).alias("rows")).select("rows", F.ceil(F.col("rows") / page_rows).cast("long").alias("pages"))


def retrieval_ratio(relevant: DataFrame, arcs: DataFrame) -> DataFrame:
    """kept and all arcs and rules, and the kept share of arcs in parts per million."""
    a = arcs.agg(F.count(F.lit(1)).alias("arcs"), F.countDistinct("trans").alias("rules"))
    r = relevant.agg(F.count(F.lit(1)).alias("kept_arcs"), F.countDistinct("trans").alias("kept_rules"))
    return a.crossJoin(r).withColumn("kept_ppm", F.floor(F.col("kept_arcs") * 1_000_000 / F.greatest("arcs", F.lit(1))).cast("long"))


def fit_cylinder(arcs: DataFrame) -> DataFrame:
    """places, arcs, mean out- and in-degree (thousandths) of the places that have any."""
    out = arcs.groupBy("preplace").agg(F.count(F.lit(1)).alias("n")).agg(F.count(F.lit(1)).alias("sources"), F.sum("n").alias("arcs"))
    into = arcs.groupBy("postplace").agg(F.count(F.lit(1)).alias("n")).agg(F.count(F.lit(1)).alias("targets"))
    return out.crossJoin(into).select("sources", "targets", "arcs", F.floor(F.col("arcs") * 1000 / F.col("sources")).cast("long").alias("d_milli"), F.floor(F.col("arcs") * 1000 / F.col("targets")).cast("long").alias("s_milli"))


def degrees(arcs: DataFrame) -> DataFrame:
    """place, n_in, n_out: kept with the net as pre-compiled information."""
    ends = arcs.select(F.col("preplace").alias("place"), F.lit(0).alias("i"), F.lit(1).alias("o")).union(arcs.select("postplace", F.lit(1), F.lit(0)))
    return ends.groupBy("place").agg(F.sum("i").alias("n_in"), F.sum("o").alias("n_out"))


def dedup_rows(found: DataFrame, delta: DataFrame) -> DataFrame:
    """pre_bucket, rows: what duplicate removal handles in each bucket."""
    return found.select("pre_bucket").unionAll(delta.select("pre_bucket")).groupBy("pre_bucket").agg(F.count(F.lit(1)).alias("rows"))
