"""Parallel form: placement, transfer schedules and their contention.

Spark's shuffle orders its own fetches, so the two orders are measured as
schedules; the loop itself uses an ordinary shuffle.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def placement(spark: SparkSession, n: int, workers: int) -> DataFrame:
    """bucket, worker: bucket k of the stored relation and of the frontier lie on one worker."""
    return spark.range(n).select(F.col("id").cast("int").alias("bucket"), F.pmod("id", F.lit(workers)).cast("int").alias("worker"))


def transfer_schedule(spark: SparkSession, workers: int, order: str = "cyclic") -> DataFrame:
    """step, sender, receiver of workers * workers transfers.

    ``cyclic``: each worker starts with its own part and goes on round the ring;
    ``same_order``: all workers send part 0 first, then part 1, and so on.
    """
    pairs = spark.range(workers * workers).select(F.floor(F.col("id") / workers).cast("int").alias("step"), (F.col("id") % workers).cast("int").alias("sender"))
    receiver = F.pmod(F.col("sender") + F.col("step"), F.lit(workers)) if order == "cyclic" else F.col("step")
    return pairs.withColumn("receiver", receiver.cast("int"))


def contention(schedule: DataFrame) -> DataFrame:
    """step, receiver, senders."""
    return schedule.groupBy("step", "receiver").agg(F.count(F.lit(1)).alias("senders"))


def simulate_transfers(z_sizes: DataFrame, schedule: DataFrame) -> DataFrame:
    """makespan, moved, kept: a step lasts as long as its busiest receiver; a worker's own part doesn't move.

    ``z_sizes``: sender, receiver, rows.
    """
    sized = schedule.join(z_sizes, ["sender", "receiver"], "left").withColumn("rows", F.coalesce("rows", F.lit(0)))
    per_step = sized.withColumn("sent", F.when(F.col("sender") == F.col("receiver"), 0).otherwise(F.col("rows"))).groupBy("step", "receiver").agg(F.sum("sent").alias("load"), F.sum(F.col("rows") - F.col("sent")).alias("own"))
    steps = per_step.groupBy("step").agg(F.max("load").alias("longest"), F.sum("load").alias("moved"), F.sum("own").alias("kept"))
    return steps.agg(F.sum("longest").alias("makespan"), F.sum("moved").alias("moved"), F.sum("kept").alias("kept"))
