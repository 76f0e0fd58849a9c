"""Operator 1: Lempel-Ziv phrase fingerprints.

A text is cut into dictionary phrases (each phrase is the shortest prefix of
the rest that is not yet in the dictionary).  A phrase is known by a 61-bit
polynomial hash, built up character by character, so the dictionary is a set of
integers.  The fingerprint keeps the ``SIZE`` smallest mixed hashes of the
phrase set, and two fingerprints are compared by the bottom-k estimate of the
phrase sets' Jaccard similarity: texts that compress each other well agree.

Edge cases: null text is the empty text; empty texts have the empty
fingerprint, two of which have likeness 1, and likeness 0 to any other.  Rows
with the same doc_id are ordered by text, repeated rows follow one another; a
null doc_id is the least and stays null in the result.  The table's last document is
followed by its first; a single document follows itself.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulenet.llm.common import id_bounds, id_text, null_ids, slice_of, slices, to_slices

SIZE = 128
_PRIME = (1 << 61) - 1
_BASE = 1_000_003


def phrases(text: str) -> set[int]:
    """Hashes of the text's dictionary phrases; the last, open phrase counts too."""
    seen: set[int] = set()
    end = _open_phrases(text, seen, 0)
    if end:
        seen.add(end)
    return seen


def _open_phrases(text: str, seen: set[int], h: int) -> int:
    """Go on parsing into ``seen`` from open phrase ``h``; returns the new open phrase."""
    add, base, prime = seen.add, _BASE, _PRIME
    for c in map(ord, text):
        h = (h * base + c + 1) % prime
        if h not in seen:
            add(h)
            h = 0
    return h


def _mix(x: np.ndarray) -> np.ndarray:
    x = x.copy()
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def sketch(seen: set[int], size: int = SIZE) -> np.ndarray:
    """The ``size`` smallest 32-bit values of the phrase set, sorted, without repeats."""
    if not seen:
        return np.empty(0, np.uint32)
    values = np.unique((_mix(np.fromiter(seen, np.uint64, len(seen))) >> np.uint64(32)).astype(np.uint32))
    return values[:size]


def likeness(a: np.ndarray, b: np.ndarray, size: int = SIZE) -> float:
    """Bottom-k estimate of Jaccard similarity of the sets behind two sketches."""
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    both = np.concatenate([a, b])
    both.sort()
    twice = both[1:][both[1:] == both[:-1]]
    union = len(both) - len(twice)
    if union <= size:
        return len(twice) / union
    kept = np.unique(both)[:size]
    return float(np.searchsorted(twice, kept[-1], "right")) / size


def fingerprint(text: str, size: int = SIZE) -> np.ndarray:
    return sketch(phrases(text), size)


def text_form(values: np.ndarray) -> str:
    return values.astype(">u4").tobytes().hex()


def edited(text: str, following: str) -> str:
    """The last floor(n/2) characters replaced by as many first ones of the following text, or all."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def _both(text: str) -> tuple[np.ndarray, set[int], int]:
    """Sketch of a text, and the parse of the part that its edited text keeps."""
    cut = len(text) - len(text) // 2
    seen: set[int] = set()
    h = _open_phrases(text[:cut], seen, 0)
    kept = set(seen)
    end = _open_phrases(text[cut:], seen, h)
    if end:
        seen.add(end)
    return sketch(seen), kept, h


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, fingerprint of every text; no shuffle."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = b.column(1).to_pylist()
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(t) for t in texts], pa.int64()), pa.array([text_form(fingerprint(t)) for t in texts], pa.string())], ["doc_id", "n_chars", "fingerprint"])

    return null_ids(id_text(docs).mapInArrow(work, "doc_id long, n_chars long, fingerprint string"))


def compare_with_edit(docs: DataFrame, n_slices: int = 0) -> DataFrame:
    """Fingerprints of each text and of its edited text, and their likeness; the text moves once.

    The id column alone gives slice bounds and each slice's first id.  The
    first document of a slice goes to the slice before it too (the very first
    to the last slice), so each task sees every pair of neighbours of its own
    documents, whatever the number of slices.
    """
    spark = docs.sparkSession
    rows = id_text(docs)
    bounds = id_bounds(docs, slices(n_slices, spark))
    cut = rows.withColumn("slice", slice_of("doc_id", bounds))
    firsts = sorted((r["slice"], r["first"]) for r in cut.select("slice", "doc_id").groupBy("slice").agg(F.min("doc_id").alias("first")).collect() if r["first"] is not None)
    before = [(first, firsts[k - 1][0]) for k, (_, first) in enumerate(firsts)]
    goes = spark.createDataFrame(before or [(-1, -1)], "doc_id long, before int")
    lead = cut.select("doc_id", "text", "slice").join(F.broadcast(goes), "doc_id", "left")
    both = lead.select("doc_id", "text", F.explode(F.when(F.col("before").isNull(), F.array(F.struct(F.col("slice").alias("slice"), F.lit(0).alias("lent")))).otherwise(F.array(F.struct(F.col("slice").alias("slice"), F.lit(0).alias("lent")), F.struct(F.col("before").alias("slice"), F.lit(1).alias("lent"))))).alias("to"))
    placed = to_slices(both.select("doc_id", "text", "to.slice", "to.lent"), bounds).sortWithinPartitions("slice", "lent", "doc_id", "text")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
        for b in batches:
            out: list[tuple] = []
            for k in range(b.num_rows):
                doc_id, text, part, lent = (b.column(i)[k].as_py() for i in range(4))
                own, kept, state = _both(text)
                if held is not None and held[4] == part:
                    h_id, h_text, h_own, (h_kept, h_state) = held[:4]
                    half = len(h_text) // 2
                    end = _open_phrases(text[:half], h_kept, h_state)
                    if end:
                        h_kept.add(end)
                    new = sketch(h_kept)
                    full = h_text[: len(h_text) - half] + text[:half]
                    out.append((h_id, len(h_text), hashlib.sha256(full.encode("utf-8", "surrogatepass")).hexdigest(), text_form(h_own), text_form(new), likeness(h_own, new), likeness(h_own, own)))
                held = None if lent else (doc_id, text, own, (kept, state), part)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names)

    return null_ids(placed.mapInArrow(work, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"))
