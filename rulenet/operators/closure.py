"""Linear recursive closure over the grid: bound, full, with hop counts and carried attributes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulenet.operators.retrieve import materialise
from rulenet.plans.layout import Grid, bucket, scratch, view_by_post

PAIR = ["source", "target"]


def closure(grid: Grid, bind: dict[str, int] | None = None, max_hops: int | None = None, agg: tuple[str, str] | None = None, regime: str = "one_read_per_iteration") -> DataFrame:
    """source, target, hops (least number) of all pairs joined by a path of one arc or more.

    ``bind={'target': c}`` or ``{'source': c}`` pushes the constant to the start.
    ``agg=('min'|'sum', column)`` carries an arc attribute along the shortest
    paths ('sum' asks for an acyclic net) and adds it as ``value``.
    """
    bind = bind or {}
    forward = "source" in bind
    walked = grid.swapped() if forward else grid
    far = "target" if forward else "source"
    near = "source" if forward else "target"
    extra = [F.col(agg[1]).cast("double").alias("value")] if agg else []
    arcs = walked.df
    if bind:
        constant = int(next(iter(bind.values())))
        arcs = view_by_post(walked, [constant % walked.n_post]).where(F.col("postplace") == constant)
    first = arcs.select(F.col("preplace").alias(far), F.col("postplace").alias(near), F.lit(1).alias("hops"), *extra)
    spark, paths = grid.spark, [scratch(grid.spark, "closure")]
    delta, n, hot = materialise(_once(first, agg).withColumn("pre_bucket", bucket(far, walked.n_pre)), walked.n_pre, regime, path=paths[0])
    found, hops, schema = delta, 1, delta.schema
    while n and (max_hops is None or hops < max_hops):
        hops += 1
        held = view_by_post(walked, hot if walked.n_pre == walked.n_post else list(range(walked.n_post)))
        stored = held.select("postplace", "preplace", *([F.col(agg[1]).cast("double").alias("own")] if agg else []))
        moved = delta.select(F.col(far).alias("postplace"), near, *(["value"] if agg else []))
        value = [(F.least("value", "own") if agg[0] == "min" else F.col("value") + F.col("own")).alias("value")] if agg else []
        joined = stored.join(moved, "postplace").select(F.col("preplace").alias(far), near, F.lit(hops).alias("hops"), *value)
        new = _once(joined, agg).join(found.select(*PAIR), PAIR, "left_anti")
        paths.append(scratch(spark, "closure"))
        delta, n, hot = materialise(new.withColumn("pre_bucket", bucket(far, walked.n_pre)), walked.n_pre, regime, path=paths[-1])
        found = spark.read.schema(schema).parquet(*paths)  # one scan, however many hops
    return found.select("source", "target", "hops", *(["value"] if agg else []))


def _once(pairs: DataFrame, agg: tuple[str, str] | None) -> DataFrame:
    return pairs.groupBy(*PAIR, "hops").agg(F.min("value").alias("value")) if agg else pairs.distinct()


def closure_squaring(arcs: DataFrame, regime: str = "one_read_per_iteration") -> tuple[DataFrame, int]:
    """(source, target of all pairs; number of passes): each pass joins the pairs with themselves."""
    pairs, n, _ = materialise(arcs.select(F.col("preplace").alias("source"), F.col("postplace").alias("target")).distinct().withColumn("pre_bucket", F.lit(0)), 1, regime, "squares")
    passes = 0
    while True:
        passes += 1
        left = pairs.select("source", F.col("target").alias("mid"))
        right = pairs.select(F.col("source").alias("mid"), "target")
        grown = pairs.select(*PAIR).union(left.join(right, "mid").select(*PAIR)).distinct().withColumn("pre_bucket", F.lit(0))
        pairs, m, _ = materialise(grown, 1, regime, "squares")
        if m == n:
            return pairs.select(*PAIR), passes
        n = m
