"""Operator 4: line dedup with compressed per-document keep bitmaps, DataFrame functions only.

A line's key is the line without white space at both ends and with A-Z in lower
case; it is known by two 64-bit hashes.  Line records (hashes, document,
position) are written once, then range-partitioned by hash and document, so a
line that is everywhere spreads over several partitions, and sorted by hash,
document and position.  Each task streams its sorted run into one row a key
(documents, first occurrence); rows of keys that cross a border meet in the
final aggregation, at most one a key and task.

What is returned is no text but, for each document that loses a line, a keep
bitmap of 62-bit words, compressed: words of lines that all stay are left out.
Applying it is a separate step.

Frequent keys are broadcast up to ``BROADCAST_KEYS`` of them, a checked count.
Beyond it they are joined on salted hashes, so that a frequent line's records
spread over ``SALTS`` tasks.

Edge cases: a null or empty text is one empty line.  A key shorter than
``min_key`` code points is never dropped.  A document that repeats a line counts
once for it, and so do repeated rows and rows with the same doc_id; rows of one
doc_id with different texts each have a bitmap of their own.  A null doc_id is
a document, the first of all.  Columns of any name pass through unchanged.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulenet.llm.common import null_ids, own_id, stored, versions

WORD = 62
#: Frequent keys (two hashes each) that are broadcast at most; tasks a frequent line spreads over beyond that.
BROADCAST_KEYS, SALTS = 500_000, 16
_ALL = (1 << WORD) - 1
_SPACE = " \t\n\x0b\f\r"
_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
_KEY = ["h1", "h2"]
_DOCUMENT = ["doc_id", "version"]


def line_key(line: Column) -> Column:
    return F.translate(F.btrim(line, F.lit(_SPACE)), _UPPER, _UPPER.lower())


def line_records(docs: DataFrame, min_key: int = 1) -> DataFrame:
    """h1, h2, doc_id, version, pos of every line whose key is long enough."""
    lines = versions(docs).select(*_DOCUMENT, F.posexplode(F.split("text", "\n", -1)).alias("pos", "line")).withColumn("key", line_key(F.col("line")))
    return lines.where(F.char_length("key") >= min_key).select(F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(7), "key").alias("h2"), *_DOCUMENT, "pos")


def key_table(records: DataFrame) -> DataFrame:
    """h1, h2, n_docs, first (doc_id, pos): streamed from the range-partitioned, sorted records."""
    placed = records.select(*_KEY, "doc_id", "pos").repartitionByRange(*_KEY, "doc_id").sortWithinPartitions(*_KEY, "doc_id", "pos")
    # a document's occurrences of a line lie in one task, so no exchange is needed to count it once
    per_doc = placed.groupBy(*_KEY, "doc_id").agg(F.first("pos").alias("pos"))
    return per_doc.groupBy(*_KEY).agg(F.count(F.lit(1)).alias("n_docs"), F.min(F.struct("doc_id", "pos")).alias("first"))


def _of_keys(records: DataFrame, keys: DataFrame, n: int, broadcast_keys: int) -> DataFrame:
    """Records joined with their keys' rows."""
    if n <= broadcast_keys:
        return records.join(F.broadcast(keys), _KEY)
    salted = keys.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return records.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")).join(salted, [*_KEY, "salt"]).drop("salt")


def keep_bitmaps(docs: DataFrame, mode: str = "all", min_docs: int = 10, min_key: int = 1, broadcast_keys: int = BROADCAST_KEYS) -> DataFrame:
    """doc_id, version, keep (map of word number to bits, a set bit for each line that stays; no word: all stay).

    ``mode='all'``: keys in ``min_docs`` documents or more lose every line.
    ``mode='first'``: they keep their first line, by document and position.
    """
    if mode not in ("all", "first"):
        raise ValueError(f"unknown mode {mode!r}")
    records = stored(line_records(docs, min_key), "lines")
    keys = stored(key_table(records).where(F.col("n_docs") >= min_docs).select(*_KEY, F.col("first.doc_id").alias("first_doc"), F.col("first.pos").alias("first_pos")), "frequent")
    hit = _of_keys(records, keys, keys.count(), broadcast_keys)
    if mode == "first":
        hit = hit.where((F.col("doc_id") != F.col("first_doc")) | (F.col("pos") != F.col("first_pos")))
    word, bit = (F.col("pos") / WORD).cast("int"), F.expr(f"shiftleft(1L, pos % {WORD})")
    words = hit.groupBy(*_DOCUMENT, word.alias("word")).agg(F.bit_or(bit).alias("gone"))
    kept = F.bitwise_not("gone").bitwiseAND(F.lit(_ALL).cast("long"))
    return words.groupBy(*_DOCUMENT).agg(F.map_from_entries(F.collect_list(F.struct("word", kept.alias("bits")))).alias("keep"))


def _stays(words: Column, i: Column) -> Column:
    word = F.get(words, (i / WORD).cast("int"))
    return F.call_function("shiftright", word, i % WORD).bitwiseAND(F.lit(1).cast("long")) == 1


def apply_bitmaps(docs: DataFrame, bitmaps: DataFrame) -> DataFrame:
    """row (the document's own columns), kept (text), n_lines, n_dropped of every document."""
    text = F.coalesce(docs["text"], F.lit(""))
    rows = docs.select(F.struct(*[docs[f"`{c}`"].alias(c) for c in docs.columns]).alias("row"), own_id(docs).alias("doc_id"), F.xxhash64(text).alias("version"))
    joined = rows.join(bitmaps.select(*_DOCUMENT, "keep"), _DOCUMENT, "left")
    split = joined.select("row", "keep", F.split(F.coalesce(F.col("row")["text"], F.lit("")), "\n", -1).alias("lines"))
    words = F.transform(F.sequence(F.lit(0), (F.size("lines") / WORD).cast("int")), lambda w: F.coalesce(F.element_at("keep", w), F.lit(_ALL).cast("long")))
    marked = split.select("row", "lines", F.when(F.col("keep").isNotNull(), words).alias("words"))
    left = F.when(F.col("words").isNull(), F.col("lines")).otherwise(F.filter("lines", lambda line, i: _stays(F.col("words"), i)))
    out = marked.select("row", F.size("lines").cast("long").alias("n_lines"), left.alias("left"))
    return out.select("row", F.array_join("left", "\n").alias("kept"), "n_lines", (F.col("n_lines") - F.size("left")).cast("long").alias("n_dropped"))


def dedup_lines(docs: DataFrame, mode: str = "all", min_docs: int = 10, min_key: int = 1, broadcast_keys: int = BROADCAST_KEYS) -> DataFrame:
    """doc_id, n_lines, n_dropped, kept_sha256."""
    out = apply_bitmaps(docs.select("doc_id", "text"), keep_bitmaps(docs, mode, min_docs, min_key, broadcast_keys))
    return out.select(F.col("row.doc_id").cast("long").alias("doc_id"), "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept_sha256"))


def frequent_keys(docs: DataFrame, min_docs: int = 10, min_key: int = 1) -> DataFrame:
    """h1, h2, n_docs and first occurrence of the keys that ``min_docs`` documents or more have."""
    keys = key_table(line_records(docs, min_key)).where(F.col("n_docs") >= min_docs)
    return null_ids(keys.select(*_KEY, "n_docs", F.col("first.doc_id").alias("doc_id"), F.col("first.pos").alias("pos")))


def without_frequent_lines(docs: DataFrame, min_docs: int = 10, min_key: int = 1) -> DataFrame:
    """The documents with the frequent lines taken out of ``text``; ``n_chars``, if there, is counted anew."""
    out = apply_bitmaps(docs, keep_bitmaps(docs, "all", min_docs, min_key))
    text = F.when(F.col("n_dropped") == 0, F.col("row")["text"]).otherwise(F.col("kept"))

    def column(c: str) -> Column:
        if c == "text":
            return text
        return F.char_length(F.coalesce(text, F.lit(""))).cast("long") if c == "n_chars" else F.col("row").getField(c)

    return out.select(*[column(c).alias(c) for c in docs.columns])
