"""Retrieval of the relevant arcs: a semi-naive loop of semi-joins over the double-hash grid.

A generation's arcs are those whose postplace is the preplace of an arc of the
generation before.  The stored side is read in the buckets that the frontier's
stored pre-hash names.  Up to ``BROADCAST_ROWS`` frontier rows, a checked count,
the frontier's distinct places go to it and it doesn't move.  Beyond, a grid in
bucketed form meets them by its own buckets (``routed.retrieve_routed`` keeps the
generations in the same buckets, so that neither side moves); other forms are
shuffled by Spark.  All arcs of a postplace are found in one generation, so
remembering visited places is enough to stop (``dedup='place'``); ``'arc'``
subtracts found arcs bucket by bucket instead.

Each generation is one job: it writes its arcs to the shared folder, which cuts
the lineage and survives lost executors, and an observation in the same job
gives the row count and the frontier's bucket numbers as bit masks.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from rulenet.model import LOG, RELEVANT
from rulenet.plans.layout import ARC_COLUMNS, Grid, bucket, scratch, view_by_post

#: Frontier rows up to which its places are broadcast (8 bytes a place and bucket number).
BROADCAST_ROWS = 500_000
_WORD = 62


@dataclass
class IterLog:
    """One row a generation; ``frame`` gives them as a DataFrame."""

    method: str = "grid"
    page_rows: int = 100
    rows: list[tuple] = field(default_factory=list)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, LOG)


def bucket_masks(n: int):
    """Aggregates that tell which bucket numbers occur, 62 a word."""
    return [F.bit_or(F.when(F.floor(F.col("pre_bucket") / _WORD) == w, F.expr(f"shiftleft(1L, pre_bucket % {_WORD})")).otherwise(F.lit(0).cast("long"))).alias(f"m{w}") for w in range(-(-n // _WORD))]


def buckets_of(masks: list[int | None]) -> list[int]:
    return [w * _WORD + b for w, m in enumerate(masks) for b in range(_WORD) if (m or 0) >> b & 1]


def materialise(df: DataFrame, n_pre: int, regime: str, label: str = "generation", path: str | None = None) -> tuple[DataFrame, int, list[int]]:
    """Run one job: (the stored rows, their number, their pre-buckets).

    ``one_read_per_iteration`` reads the written generation back;
    ``all_in_memory`` also keeps it cached, so the next pass reads memory.
    """
    spark, seen = df.sparkSession, Observation()
    path = path or scratch(spark, label)
    df.observe(seen, F.count(F.lit(1)).alias("n"), *bucket_masks(n_pre)).write.parquet(path)
    got = seen.get
    out = spark.read.schema(df.schema).parquet(path)
    if regime == "all_in_memory":
        out = out.persist(StorageLevel.MEMORY_AND_DISK)
    return out, got["n"], buckets_of([got[f"m{w}"] for w in range(-(-n_pre // _WORD))]) if got["n"] else []


def seed(grid: Grid, goals: list[int] | DataFrame) -> DataFrame:
    """Arcs that write a goal; the goals' hashes prune buckets before the exact filter."""
    if isinstance(goals, DataFrame):
        keys = goals.toDF("postplace").select(F.col("postplace").cast("long")).distinct()
        return grid.df.join(keys.withColumn("post_bucket", bucket("postplace", grid.n_post)), ["post_bucket", "postplace"], "left_semi")
    known = sorted({int(g) for g in goals})
    if not known:
        return grid.df.limit(0)
    return view_by_post(grid, sorted({g % grid.n_post for g in known})).where(F.col("postplace").isin(*known))


def frontier_keys(delta: DataFrame, n_post: int) -> DataFrame:
    """Distinct places of a generation as join keys; the bucket number was stored with the arc."""
    same = F.col("pre_bucket") if "pre_bucket" in delta.columns else bucket("preplace", n_post)
    return delta.select(same.alias("post_bucket"), F.col("preplace").alias("postplace")).distinct()


def _hinted(keys: DataFrame, how: str, rows: int) -> DataFrame:
    if how == "broadcast" or (how == "auto" and rows <= BROADCAST_ROWS):
        return F.broadcast(keys)
    return keys.hint({"hash": "shuffle_hash", "merge": "merge"}.get(how, "merge")) if how in ("hash", "merge") else keys


def step(grid: Grid, keys: DataFrame, hot: list[int], how: str = "auto", rows: int = 0) -> DataFrame:
    """Arcs of the hot buckets that write a place of the frontier."""
    stored = view_by_post(grid, hot)
    on = ["postplace"] if grid.form in ("bucketed", "cached") else ["post_bucket", "postplace"]
    return stored.join(_hinted(keys.select(*on), how, rows), on, "left_semi")


def retrieve(
    grid: Grid,
    goals: list[int] | DataFrame,
    dedup: str = "place",
    join: str = "auto",
    follow_negative: bool = True,
    hops_per_job: int = 1,
    max_generations: int = 10_000,
    regime: str = "one_read_per_iteration",
    log: IterLog | None = None,
    stop_at: int | None = None,
) -> DataFrame:
    """preplace, trans, postplace, generation of every arc that can contribute to a goal.

    Unknown goals and goals that are base relations give no rows.  ``hops_per_job``
    unrolls several hops in a job (the last generation numbers are then found
    from the hops).  ``stop_at`` ends the loop once an arc leaves that place.
    Raises RuntimeError if there is more to find after ``max_generations``.
    """
    spark = grid.spark
    if not follow_negative and "kind" in grid.df.columns:
        grid = Grid(grid.df.where("kind = 'pos'"), grid.n_pre, grid.n_post, "memory")
    columns = [*ARC_COLUMNS, "pre_bucket"]
    same_n = grid.n_pre == grid.n_post
    counts = _bucket_counts(grid) if log is not None else {}
    began = time.time()
    paths = [scratch(spark, "generation")]
    delta, n, hot = materialise(seed(grid, goals).select(*columns).withColumn("generation", F.lit(0)), grid.n_pre, regime, path=paths[0])
    schema = delta.schema

    def stored(some: list[str]) -> DataFrame:
        """All arcs of some generations as one scan, so plans don't grow with their number."""
        return spark.read.schema(schema).parquet(*some)

    found, older = delta, None
    if log is not None:
        _log(log, grid, counts, 0, n, n, sorted({int(g) % grid.n_post for g in goals}) if not isinstance(goals, DataFrame) else list(range(grid.n_post)), {}, began)
    generation = 0
    while n:
        if generation >= max_generations:
            raise RuntimeError(f"not complete after {max_generations} generations")
        if stop_at is not None and delta.where(F.col("preplace") == stop_at).limit(1).count():
            break
        began = time.time()
        width = max(1, min(hops_per_job, max_generations - generation))
        reach = hot if same_n else list(range(grid.n_post))
        keys = frontier_keys(delta if same_n else delta.drop("pre_bucket"), grid.n_post)
        if dedup == "place":
            # places expanded so far: the goals, and those that the arcs before this frontier leave
            visited = _goal_places(spark, goals) if older is None else _goal_places(spark, goals).union(older.select("preplace"))
            keys = keys.join(visited.toDF("postplace"), "postplace", "left_anti")
        sizes = dict(delta.groupBy("pre_bucket").count().collect()) if log is not None else {}
        z = step(grid, keys, reach, join, n).select(*columns)
        new = z.withColumn("generation", F.lit(generation + 1))
        for hop in range(2, width + 1):
            # the size of a hop inside the job isn't known, so it isn't broadcast on our word
            z = step(grid, frontier_keys(z if same_n else z.drop("pre_bucket"), grid.n_post), list(range(grid.n_post)), "merge" if join == "auto" else join).select(*columns)
            new = new.unionByName(z.withColumn("generation", F.lit(generation + hop)))
        if width > 1:
            new = new.groupBy(*columns).agg(F.min("generation").alias("generation"))
        if width > 1 or dedup == "arc":
            new = new.join(found.select(*columns), columns, "left_anti")
        z_rows = step(grid, frontier_keys(delta if same_n else delta.drop("pre_bucket"), grid.n_post), reach, join, n).count() if log is not None else 0
        paths.append(scratch(spark, "generation"))
        layer, n, hot = materialise(new, grid.n_pre, regime, path=paths[-1])
        generation += width
        older = stored(paths[:-1])
        if width > 1:
            older = older.unionByName(layer.where(F.col("generation") < generation))
            delta = layer.where(F.col("generation") == generation)
        else:
            delta = layer
        found = stored(paths)
        if log is not None and n:
            _log(log, grid, counts, generation, n, z_rows, reach, sizes, began)
    return found.select(*ARC_COLUMNS, "generation")


def _goal_places(spark: SparkSession, goals: list[int] | DataFrame) -> DataFrame:
    if isinstance(goals, DataFrame):
        return goals.toDF("postplace").select(F.col("postplace").cast("long").alias("postplace")).distinct()
    return spark.createDataFrame([(int(g),) for g in goals], "postplace long")


def _bucket_counts(grid: Grid) -> dict[tuple[int, int], int]:
    """Rows of each bucket: n * n numbers."""
    return {(r["post_bucket"], r["pre_bucket"]): r["count"] for r in grid.df.groupBy("post_bucket", "pre_bucket").count().collect()}


def _log(log: IterLog, grid: Grid, counts: dict, generation: int, new: int, z_rows: int, reach: list[int], sizes: dict, began: float) -> None:
    read = [c for (post, _), c in counts.items() if post in set(reach)]
    pages = sum(-(-c // log.page_rows) for c in read)
    per_post: dict[int, int] = {}
    for (post, _), c in counts.items():
        per_post[post] = per_post.get(post, 0) + c
    compares = sum(size * per_post.get(k, 0) for k, size in sizes.items())
    largest = max(sizes.values(), default=0)
    log.rows.append((log.method, generation, new, z_rows, new, len(read), pages, 1 if pages else 0, compares, 0, -(-largest // log.page_rows) + 1 + grid.n_pre, int(1000 * (time.time() - began))))


def impact(grid: Grid, bases: list[int] | DataFrame, **options) -> DataFrame:
    """Forward view: arcs that a base relation can influence, by the same loop on the preplace view."""
    out = retrieve(grid.swapped(), bases, **options)
    return out.select(F.col("postplace").alias("preplace"), "trans", F.col("preplace").alias("postplace"), "generation")


def relevant_rules(relevant: DataFrame, transition: DataFrame) -> DataFrame:
    """Stored rules that own a relevant arc."""
    return transition.join(relevant.select(F.col("trans").alias("trans_id")).distinct(), "trans_id", "left_semi")


def is_relevant(grid: Grid, goal: int, base: int, **options) -> bool:
    """Whether a goal depends on a relation; the loop ends when the relation is met."""
    return retrieve(grid, [goal], stop_at=base, **options).where(F.col("preplace") == base).limit(1).count() > 0


def prune_unproductive(relevant: DataFrame, bases: DataFrame, max_rounds: int = 10_000) -> DataFrame:
    """Relevant arcs of rules whose every input can hold facts.

    ``bases``: one column, the places that hold facts.  A rule is productive
    once all its inputs are; then its outputs are.  Ends when nothing is added.
    """
    spark = relevant.sparkSession
    arcs, arity = relevant, relevant.groupBy("trans").agg(F.countDistinct("preplace").alias("arity"))
    live, n, _ = materialise(bases.toDF("place").select(F.col("place").cast("long").alias("place")).distinct().withColumn("pre_bucket", F.lit(0)), 1, "one_read_per_iteration")
    for _ in range(max_rounds):
        fed = arcs.join(live.select(F.col("place").alias("preplace")), "preplace", "left_semi").groupBy("trans").agg(F.countDistinct("preplace").alias("have"))
        ready = fed.join(arity, "trans").where("have = arity").select("trans")
        grown = live.select("place").union(arcs.join(ready, "trans", "left_semi").select(F.col("postplace").alias("place"))).distinct().withColumn("pre_bucket", F.lit(0))
        live, m, _ = materialise(grown, 1, "one_read_per_iteration")
        if m == n:
            break
        n = m
    else:
        raise RuntimeError(f"not complete after {max_rounds} rounds")
    return arcs.join(ready, "trans", "left_semi") if n else spark.createDataFrame([], RELEVANT)


def retrieval_program() -> str:
    """The retrieval as rules of its own: a start rule with the goal, and a linear recursive one; ``evaluate`` runs it over arc and goal."""
    return (
        "module retrieval target relevant(pre, post)\n"
        "rule start: arc(x), goal(g) where x.postplace = g.place => + relevant(pre = x.preplace, post = x.postplace)\n"
        "rule next: arc(x), relevant(r) where x.postplace = r.pre => + relevant(pre = x.preplace, post = x.postplace)\n"
    )
