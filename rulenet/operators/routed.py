"""Retrieval whose generations lie in the buckets of the stored grid, so that neither side of a join moves.

The grid is a table bucketed by postplace.  Every generation is appended to one
table bucketed in the same way by preplace, with the generation as a partition
column.  Frontier, visited places and stored arcs then meet bucket by bucket:
the join of a generation has no exchange.  What moves is the result, once, when
it is routed to the buckets of its preplaces for the next pass.
"""

from __future__ import annotations

import contextlib
import io
import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulenet.plans.layout import ARC_COLUMNS, Grid


def exchanges(df: DataFrame) -> int:
    """Number of shuffles in a DataFrame's plan, from its explanation."""
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain()
    return out.getvalue().count("Exchange hashpartitioning") + out.getvalue().count("Exchange rangepartitioning")


def write_generation(arcs: DataFrame, generation: int, table: str, n: int) -> int:
    """Route arcs to the buckets of their preplaces and append them; returns their number."""
    spark, out = arcs.sparkSession, arcs.select(*ARC_COLUMNS).withColumn("generation", F.lit(generation))
    out.repartition(n, "preplace").write.mode("append").partitionBy("generation").bucketBy(n, "preplace").sortBy("preplace").saveAsTable(table)
    return spark.table(table).where(F.col("generation") == generation).count()  # from the files' footers


def expand(grid: Grid, table: str, generation: int) -> DataFrame:
    """Arcs that write a place which generation ``generation`` leaves and no earlier one did; no exchange on either side."""
    found = grid.spark.table(table)
    keys = found.where(F.col("generation") == generation).select(F.col("preplace").alias("postplace")).distinct()
    visited = found.where(F.col("generation") < generation).select(F.col("preplace").alias("postplace"))
    fresh = keys.hint("merge").join(visited.hint("merge"), "postplace", "left_anti") if generation > 0 else keys
    return grid.df.join(fresh.hint("merge"), "postplace", "left_semi")


def retrieve_routed(grid: Grid, goals: list[int], max_generations: int = 10_000, log: list | None = None) -> DataFrame:
    """preplace, trans, postplace, generation, as ``retrieve`` gives them; ``grid`` is in bucketed form.

    A goal that an arc of the result leaves has been expanded by the start, so
    its arcs are taken out of later generations.  ``log`` gets (generation, new
    arcs, exchanges in the join's plan) of each pass.
    """
    if grid.form != "bucketed":
        raise ValueError("generations are routed to the buckets of a grid in bucketed form")
    known = sorted({int(g) for g in goals})
    table = f"generations_{uuid.uuid4().hex}"
    start = grid.df.where(F.col("postplace").isin(*known)) if known else grid.df.limit(0)
    n, generation = write_generation(start, 0, table, grid.n_post), 0
    while n:
        if generation >= max_generations:
            raise RuntimeError(f"not complete after {max_generations} generations")
        z = expand(grid, table, generation).where(~F.col("postplace").isin(*known))
        if log is not None:
            log.append((generation + 1, exchanges(z)))
        generation += 1
        n = write_generation(z, generation, table, grid.n_post)
    return grid.spark.table(table).select(*ARC_COLUMNS, "generation")
