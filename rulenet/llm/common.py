"""Helpers shared by the training-data operators.

Every operator takes a DataFrame with at least ``doc_id`` and ``text``; it
selects these two by name first, so further columns, whatever they are called,
never clash.  A null text counts as the empty text.  A null doc_id is the least
one; it is null again in results.  A repeated row is a row of its own; rows that
share a doc_id and have different texts are told apart by ``VERSION``.
"""

from __future__ import annotations

import ctypes
import functools
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table, read by Spark only (the path may be in any store)."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Stands for a null doc_id within an operator.
NULL_ID = -(1 << 63)
VERSION = "version"


def own_id(docs: DataFrame) -> Column:
    """The column doc_id as a number, null as the least one."""
    return F.coalesce(docs["doc_id"].cast("long"), F.lit(NULL_ID))


def id_text(docs: DataFrame) -> DataFrame:
    """The two columns that the operators read; null text becomes empty, a null id the least one."""
    return docs.select(own_id(docs).alias("doc_id"), F.coalesce(docs["text"], F.lit("")).alias("text"))


def versions(docs: DataFrame) -> DataFrame:
    """doc_id, version (hash of the text), text."""
    return id_text(docs).select("doc_id", F.xxhash64("text").alias(VERSION), "text")


def null_ids(df: DataFrame, *columns: str) -> DataFrame:
    """The result with the least id as null again, in doc_id or the columns named."""
    named = columns or ("doc_id",)
    return df.select(*[F.when(F.col(c) != NULL_ID, F.col(c)).alias(c) if c in named else F.col(f"`{c}`") for c in df.columns])


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster names for checkpoints; a temporary one only where none is set (tests)."""
    set_dir = spark.conf.get("spark.checkpoint.dir", None)
    if set_dir:
        return set_dir
    own = spark.sparkContext.getCheckpointDir()
    if own:
        return own
    folder = tempfile.mkdtemp(prefix="rulenet-checkpoint-")
    spark.sparkContext.setCheckpointDir(folder)
    return folder


def stored(df: DataFrame, label: str, release: bool = False) -> DataFrame:
    """Write a table to the shared folder and read it back: lineage ends here and survives lost executors.

    ``release``: also let the driver collect its garbage, upon which Spark
    deletes the shuffle files of the finished job; for jobs that moved much.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    schema = df.schema
    if release:
        del df
        gc.collect()
        spark.sparkContext._jvm.System.gc()  # noqa: SLF001
    return spark.read.schema(schema).parquet(path)


def discard(df: DataFrame) -> None:
    """Empty the folder of a stored table that no later step reads."""
    files = df.inputFiles()
    if files:
        df.sparkSession.createDataFrame([], df.schema).write.mode("overwrite").parquet(files[0].rsplit("/", 1)[0])


#: Rows from which a key is joined apart; such keys that are broadcast at most; tasks that one spreads over beyond that.
HOT, BROADCAST_KEYS, SALTS = 10_000, 500_000, 64


def join_counted(rows: DataFrame, keys: DataFrame, on: list[str], spread: list[str], hot: int = HOT, broadcast_keys: int = BROADCAST_KEYS) -> DataFrame:
    """Inner join of rows with a stored table of keys, whose column ``n`` tells how many rows have each.

    No key sends more than ``hot`` rows to a task: more frequent ones are
    broadcast, or, if there are more than ``broadcast_keys`` of them, joined on
    the key and a salt from the columns ``spread``.
    """
    common, rare = keys.where(F.col("n") > hot).drop("n"), keys.where(F.col("n") <= hot).drop("n")
    found = common.count()
    if not found:
        return rows.join(rare, on)
    if found <= broadcast_keys:
        hit = rows.join(F.broadcast(common), on)
        rest = rows.join(F.broadcast(common.select(*on)), on, "left_anti")
    else:
        salted = common.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        marked = rows.withColumn("salt", F.pmod(F.xxhash64(*spread), F.lit(SALTS)).cast("int"))
        hit = marked.join(salted, [*on, "salt"]).drop("salt")
        rest = marked.join(salted.select(*on, "salt"), [*on, "salt"], "left_anti").drop("salt")
    return hit.unionByName(rest.join(rare, on))


def slices(n_partitions_hint: int, spark: SparkSession) -> int:
    """Number of ordered slices: the session's shuffle partitions unless a hint is given."""
    return n_partitions_hint or int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def id_bounds(docs: DataFrame, n: int, column: str = "doc_id") -> list[int]:
    """Upper bounds of n slices of about equal row counts; reads the id column alone.

    The result has n - 1 numbers at most, whatever the data.
    """
    if n <= 1:
        return []
    cuts = [i / n for i in range(1, n)]
    got = docs.agg(F.percentile_approx(F.coalesce(F.col(column).cast("long"), F.lit(NULL_ID)), cuts, 100 * n).alias("cuts")).first()
    return sorted({int(x) for x in (got["cuts"] or [])}) if got else []


def slice_of(column: str, bounds: list[int]):
    """Column: the number of bounds below the id, so slices are in ascending id order."""
    if not bounds:
        return F.lit(0)
    known = F.array(*[F.lit(b).cast("long") for b in bounds]) if len(bounds) <= 64 else F.lit(bounds).cast("array<long>")
    return F.aggregate(known, F.lit(0), lambda acc, b: acc + F.when(F.col(column) > b, 1).otherwise(0))


def to_slices(df: DataFrame, bounds: list[int], column: str = "slice") -> DataFrame:
    """Slice k to partition k."""
    return df.repartitionById(len(bounds) + 1, F.col(column).cast("int"))


#: By operator: what empties the tables that it keeps in a Python worker from task to task; and who worked there last.
KEPT: dict[str, Callable[[], None]] = {}
_LAST: list[str] = []


@functools.cache
def _trim() -> Callable[[int], int]:
    """The C library's function that gives freed memory back, if it has one."""
    return getattr(ctypes.CDLL(None), "malloc_trim", lambda _: 0)


def begin_work(operator: str) -> None:
    """Tables that other operators keep in this Python worker go."""
    if _LAST != [operator]:
        _LAST[:] = [operator]
        for name, empty in KEPT.items():
            if name != operator:
                empty()


def end_work() -> None:
    """What a task has freed returns to the system, as Spark's workers stay for later stages."""
    pa.default_memory_pool().release_unused()
    _trim()(0)


def tidy(operator: str, work: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The work of a task in a Python worker that other operators use as well."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin_work(operator)  # by name, so that the worker's own tables are meant
        yield from work(batches)
        end_work()

    return run


def map_arrow(df: DataFrame, work: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    return df.mapInArrow(work, schema)


def pieces(batches: Iterator[pa.RecordBatch], rows: int = 256, chars: int = 4_000_000) -> Iterator[tuple[list, list[str]]]:
    """Ids and texts in small lots, bounded in rows and about in characters, in the order given."""
    for batch in batches:
        ids, texts = batch.column(0), batch.column(1)
        lot_i: list = []
        lot_t: list[str] = []
        size = 0
        for k in range(batch.num_rows):
            text = texts[k].as_py() or ""
            lot_i.append(ids[k].as_py())
            lot_t.append(text)
            size += len(text)
            if len(lot_t) >= rows or size >= chars:
                yield lot_i, lot_t
                lot_i, lot_t, size = [], [], 0
        if lot_t:
            yield lot_i, lot_t


def lots(batches: Iterator[pa.RecordBatch], chars: int = 16_000_000) -> Iterator[tuple[pa.Array, pa.Array]]:
    """Ids and texts as Arrow arrays, batches put together up to about that many bytes, in the order given."""
    held: list[pa.RecordBatch] = []
    size = 0

    def together() -> tuple[pa.Array, pa.Array]:
        return tuple(pa.concat_arrays([b.column(i) for b in held]) for i in (0, 1))

    for batch in batches:
        if held and size + batch.nbytes > chars:
            yield together()
            held, size = [], 0
        held.append(batch)
        size += batch.nbytes
    if held:
        yield together()


def vocabulary_path(name: str) -> str:
    """Place of a public tokenizer's file; imported late as only two operators need it."""
    from rulenet import _tokenizer_assets

    return _tokenizer_assets.path(name)


