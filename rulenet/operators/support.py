"""Operators around the loop: reports on nets, range and as-of joins for rule conditions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rulenet.plans.layout import bucket


def census(arcs: DataFrame, n: int = 8, how: str = "rollup") -> DataFrame:
    """Arc counts by pre and post bucket with totals (rollup, cube or the grouping sets of each alone and none)."""
    b = arcs.select(bucket("post", n).alias("post_bucket"), bucket("pre", n).alias("pre_bucket")) if "post" in arcs.columns else arcs.select(bucket("postplace", n).alias("post_bucket"), bucket("preplace", n).alias("pre_bucket"))
    columns = ["post_bucket", "pre_bucket"]
    grouped = b.rollup(*columns) if how == "rollup" else b.cube(*columns) if how == "cube" else b.groupingSets([["post_bucket"], ["pre_bucket"], []], *columns)
    return grouped.agg(F.count(F.lit(1)).alias("arcs"))


def place_kinds(arcs: DataFrame) -> DataFrame:
    """Numbers of places that are written and read, only read (sources), only written (sinks)."""
    read, written = arcs.select(F.col("preplace").alias("place")), arcs.select(F.col("postplace").alias("place"))
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return count(read.intersect(written), "inner_places").crossJoin(count(read.subtract(written), "sources")).crossJoin(count(written.subtract(read), "sinks"))


def by_month(rows: DataFrame, at: str) -> DataFrame:
    """month, arcs, last_day: rows of each month and the last day of it that has one, counted from 0."""
    month = F.date_trunc("month", F.col(at))
    return rows.groupBy(month.cast("date").alias("month")).agg(F.count(F.lit(1)).alias("arcs"), F.max(F.date_diff(F.col(at), month)).alias("last_day"))


def top_places(arcs: DataFrame, k: int = 10, end: str = "postplace") -> DataFrame:
    """The k places with most arcs: partial sums, then a top-k without a full sort."""
    return arcs.groupBy(F.col(end).alias("place")).agg(F.count(F.lit(1)).alias("arcs")).orderBy(F.desc("arcs"), "place").limit(k)


def rank_places(arcs: DataFrame, n: int = 8) -> DataFrame:
    """place, arcs, bucket, rank within its bucket."""
    counted = arcs.groupBy(F.col("postplace").alias("place")).agg(F.count(F.lit(1)).alias("arcs")).withColumn("bucket", bucket("place", n))
    return counted.withColumn("rank", F.dense_rank().over(Window.partitionBy("bucket").orderBy(F.desc("arcs"))))


def approx_places(arcs: DataFrame) -> DataFrame:
    """Approximate number of places, for sizing."""
    return arcs.agg(F.approx_count_distinct("preplace").alias("sources"), F.approx_count_distinct("postplace").alias("targets"))


def cumulative(log: DataFrame) -> DataFrame:
    """Generation log with the running number of relevant arcs; one row a generation and method."""
    w = Window.partitionBy("method").orderBy("generation").rowsBetween(Window.unboundedPreceding, 0)
    return log.withColumn("found", F.sum("new_rows").over(w))


def compare_methods(logs: DataFrame, measure: str = "compares") -> DataFrame:
    """generation x method table of a measure."""
    return logs.groupBy("generation").pivot("method").agg(F.sum(measure))


def range_join(left: DataFrame, right: DataFrame, at: str, low: str, high: str, width: int) -> DataFrame:
    """Rows of left whose ``at`` lies in [low, high] of a row of right: equal bins of ``width``, then the exact test."""
    bins = F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width)))
    a = left.withColumn("__bin", F.floor(F.col(at) / width))
    b = right.where(F.col(low) <= F.col(high)).withColumn("__bin", bins)
    return a.join(b, "__bin").where(F.col(at).between(F.col(low), F.col(high))).drop("__bin")


def asof_join(left: DataFrame, right: DataFrame, key: str, left_at: str, right_at: str, value: str) -> DataFrame:
    """left with the latest ``value`` of right at or before ``left_at``, by key; null if there is none."""
    a = left.select(F.col(key).alias("__k"), F.col(left_at).alias("__t"), F.lit(1).alias("__left"), F.lit(None).cast(dict(right.dtypes)[value]).alias("__v"), F.struct(*left.columns).alias("__row"))
    b = right.select(F.col(key).alias("__k"), F.col(right_at).alias("__t"), F.lit(0).alias("__left"), F.col(value).alias("__v"), F.lit(None).cast(a.schema["__row"].dataType).alias("__row"))
    w = Window.partitionBy("__k").orderBy("__t", "__left").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b).withColumn(value, F.last("__v", ignorenulls=True).over(w)).where("__left = 1").select("__row.*", value)
