"""Double-hash layout of the arc relation and its two partitioned views."""

from __future__ import annotations

import uuid
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ARC_COLUMNS = ["preplace", "trans", "postplace"]


def bucket(column: Column | str, n: int) -> Column:
    """The hash of both attributes: modulo n, also for negative ids."""
    return F.pmod(F.col(column) if isinstance(column, str) else column, F.lit(n)).cast("int")


@dataclass(frozen=True)
class Grid:
    """Arcs with pre_bucket and post_bucket, in memory, as Parquet partitions or as a bucketed table."""

    df: DataFrame
    n_pre: int
    n_post: int
    form: str = "memory"
    path: str | None = None

    @property
    def spark(self) -> SparkSession:
        return self.df.sparkSession

    def swapped(self) -> Grid:
        """The same grid with the two attributes' roles exchanged, for walks against the arcs."""
        names = {"preplace": "postplace", "postplace": "preplace", "pre_bucket": "post_bucket", "post_bucket": "pre_bucket"}
        df = self.df.select(*[F.col(c).alias(names.get(c, c)) for c in self.df.columns])
        return replace(self, df=df, n_pre=self.n_post, n_post=self.n_pre, form="memory" if self.form == "bucketed" else self.form)


def route(arcs: DataFrame, n_pre: int, n_post: int) -> DataFrame:
    """Both bucket numbers; null end points are rejected, equal arcs are one."""
    good = arcs.where("preplace is not null and postplace is not null")
    return good.withColumn("pre_bucket", bucket("preplace", n_pre)).withColumn("post_bucket", bucket("postplace", n_post))


def shared_dir(spark: SparkSession) -> str:
    """Folder that all executors share, from the session's setting; a temporary one only where none is set."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        import tempfile

        named = tempfile.mkdtemp(prefix="rulenet-")
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def scratch(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


def build_grid(arcs: DataFrame, n: int = 8, n_pre: int | None = None, n_post: int | None = None, path: str | None = None, form: str = "memory") -> Grid:
    """Lay arcs out by both hashes.

    ``memory``: only the bucket columns (the planner moves what a join needs).
    ``parquet``: one shuffle, then directories by post and pre bucket, so the
    loop's bucket predicates prune files.  Directories number n_post * n_pre;
    for a large store take n_pre = 1, the stored pre_bucket column still routes.
    ``bucketed``: a table bucketed and sorted by postplace, which semi-joins on
    postplace read without an exchange (``path`` names the table).
    ``cached``: partitioned by postplace and cached.
    """
    spark, n_pre, n_post = arcs.sparkSession, n_pre or n, n_post or n
    routed = route(arcs, n_pre, n_post).dropDuplicates(ARC_COLUMNS)
    if form == "memory":
        return Grid(routed, n_pre, n_post)
    if form == "parquet":
        path = path or scratch(spark, "grid")
        # ranges of places within a bucket: a bucket with a hot postplace is written by several tasks
        placed = routed.repartitionByRange("post_bucket", "pre_bucket", "postplace", "preplace", "trans")
        placed.sortWithinPartitions("post_bucket", "pre_bucket", "postplace", "preplace").write.mode("overwrite").partitionBy("post_bucket", "pre_bucket").parquet(path)
        return open_grid(spark, path, n_pre, n_post)
    if form == "bucketed":
        name = path or f"grid_{uuid.uuid4().hex}"
        routed.repartition(n_post, "postplace").write.mode("overwrite").bucketBy(n_post, "postplace").sortBy("postplace").saveAsTable(name)
        return Grid(spark.table(name), n_pre, n_post, "bucketed", name)
    if form == "cached":
        return Grid(routed.repartition(n_post, "postplace").cache(), n_pre, n_post, "cached")
    raise ValueError(f"unknown form {form!r}")


def open_grid(spark: SparkSession, path: str, n_pre: int, n_post: int) -> Grid:
    """A stored grid; bucket columns come from the directories."""
    df = spark.read.parquet(path)
    return Grid(df.withColumn("pre_bucket", F.col("pre_bucket").cast("int")).withColumn("post_bucket", F.col("post_bucket").cast("int")), n_pre, n_post, "parquet", path)


def view_by_post(grid: Grid, buckets: list[int]) -> DataFrame:
    """Join view: the stored buckets whose post number is given; a partition filter on stored grids."""
    return grid.df.where(F.col("post_bucket").isin(*buckets)) if len(buckets) < grid.n_post else grid.df


def view_by_pre(grid: Grid, buckets: list[int]) -> DataFrame:
    """Routing view: the same by pre number."""
    return grid.df.where(F.col("pre_bucket").isin(*buckets)) if len(buckets) < grid.n_pre else grid.df


def refine_grid(grid: Grid, factor: int = 2, path: str | None = None) -> Grid:
    """n becomes factor * n: every bucket splits, no row changes its old bucket modulo n.

    A stored grid is rewritten bucket by bucket: rows of an old bucket only go
    to its own new ones, so nothing but the split itself moves.
    """
    n_pre, n_post = grid.n_pre * factor, grid.n_post * factor
    routed = route(grid.df.drop("pre_bucket", "post_bucket"), n_pre, n_post)
    if grid.form != "parquet":
        return Grid(routed, n_pre, n_post)
    path = path or scratch(grid.spark, "grid")
    routed.sortWithinPartitions("post_bucket", "pre_bucket", "postplace").write.mode("overwrite").partitionBy("post_bucket", "pre_bucket").parquet(path)
    return open_grid(grid.spark, path, n_pre, n_post)


def build_tree_layout(arcs: DataFrame, levels: list[tuple[str, int]], path: str | None = None) -> tuple[str, DataFrame]:
    """General form: a level of hash predicates for each (attribute, n), in the order given, as nested directories."""
    names = [f"level{k}_{column}" for k, (column, _) in enumerate(levels)]
    out = arcs
    for name, (column, n) in zip(names, levels):
        out = out.withColumn(name, bucket(column, n))
    path = path or scratch(arcs.sparkSession, "tree")
    out.repartition(*names).write.mode("overwrite").partitionBy(*names).parquet(path)
    return path, arcs.sparkSession.read.parquet(path)


def append_arcs(grid: Grid, arcs: DataFrame) -> Grid:
    """Add arcs that the grid doesn't hold; only buckets that they touch are read."""
    new = route(arcs, grid.n_pre, grid.n_post).dropDuplicates(ARC_COLUMNS)
    touched = [r["post_bucket"] for r in new.select("post_bucket").distinct().collect()]  # n_post at most
    if not touched:
        return grid
    held = view_by_post(grid, touched).select("post_bucket", *ARC_COLUMNS)
    fresh = new.join(held, ["post_bucket", *ARC_COLUMNS], "left_anti")
    if grid.form != "parquet":
        return Grid(grid.df.unionByName(fresh, allowMissingColumns=True), grid.n_pre, grid.n_post)
    fresh.repartition("post_bucket", "pre_bucket").write.mode("append").partitionBy("post_bucket", "pre_bucket").parquet(grid.path)
    return open_grid(grid.spark, grid.path, grid.n_pre, grid.n_post)


def replace_buckets(grid: Grid, arcs: DataFrame) -> Grid:
    """Overwrite the directories of the buckets that the given arcs fall in, and no others."""
    routed = route(arcs, grid.n_pre, grid.n_post).dropDuplicates(ARC_COLUMNS)
    routed.repartition("post_bucket", "pre_bucket").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("post_bucket", "pre_bucket").parquet(grid.path)
    return open_grid(grid.spark, grid.path, grid.n_pre, grid.n_post)


def histogram(arcs: DataFrame, column: str, n: int) -> DataFrame:
    """bucket, rows: one row a bucket at most."""
    return arcs.groupBy(bucket(column, n).alias("bucket")).agg(F.count(F.lit(1)).alias("rows"))


def uniformity(arcs: DataFrame, column: str, n: int) -> DataFrame:
    """n, max_rows, rows, f_ppm: the largest bucket against the mean, in parts per million."""
    h = histogram(arcs, column, n)
    return h.agg(F.max("rows").alias("max_rows"), F.sum("rows").alias("rows")).select(F.lit(n).alias("n"), F.col("max_rows"), F.col("rows"), F.floor(F.col("max_rows") * n * 1_000_000 / F.col("rows")).cast("long").alias("f_ppm"))


def encode_places(names: DataFrame, column: str = "name") -> DataFrame:
    """name, place_id: a 64-bit hash of each distinct name; raises ValueError if two share one.

    No global numbering, so no single task sees all names.
    """
    coded = names.select(F.col(column).alias("name")).distinct().withColumn("place_id", F.xxhash64("name"))
    if coded.groupBy("place_id").count().where("count > 1").limit(1).count():
        raise ValueError("two names share a hash")
    return coded
