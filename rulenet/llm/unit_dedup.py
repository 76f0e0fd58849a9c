"""Operator 6: substring dedup by hashes of lines, paragraphs or the sentences of lines.

A text is cut into units that follow one another: paragraphs, lines, or (the
default) the sentences of each line.  A unit's key is its words, lower-cased,
joined by one space; below ``SHORT`` words all its signs count.  128-bit digests
of the keys are grouped over the whole corpus.  The occurrence of lowest rank
(document, then offset) stays.  All others are later ones, and a passage of
later units in a row goes if its units of ``SHORT`` words or more have
``min_words`` words together; so a passage goes whole, with the short sentences
in it, and a phrase or notice that many documents share by itself stays (lines
of that kind are operator 4's).  Offsets count code points of the original text
and are returned as removed runs.

Units are written once.  Grouping combines within each task before it shuffles
(a key's least rank and count).  Frequent keys are joined apart from the rest, so
none sends more than ``HOT`` rows to a task.

Edge cases: null, empty and blank texts have no unit.  A unit repeated within a
document counts too.  A null doc_id is the least and stays null in the result.
Rows with the same doc_id are ordered by text hash; rows equal in id and text
are one document and get the same result, each.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulenet.llm.common import BROADCAST_KEYS, HOT, join_counted, null_ids, stored, versions

#: A unit with its end, by kind.
SHAPES = {
    "line": re.compile(r"[^\n]+\n?|\n"),
    "paragraph": re.compile(r"(?:[^\n]|\n(?!\n))+\n*|\n+"),
    "sentence": re.compile(r"[^\n.!?。！？]*(?:[.!?](?!\s)[^\n.!?。！？]*)*(?:[.!?。！？]+\s?|\n|$)"),
}
#: Words from which a unit counts towards a passage, and words of a passage that goes.
SHORT, MIN_WORDS = 6, 18
_WORDS = re.compile(r"\w+").findall
_UNIT = "doc_id long, version long, start long, stop long, words int, d1 long, d2 long"
_RANK = ["doc_id", "version", "start"]


def unit_spans(text: str, kind: str = "sentence") -> list[tuple[int, int, int, int, int]]:
    """(start, end, words, two halves of the key's digest) of the units that aren't blank."""
    found = []
    for m in SHAPES[kind].finditer(text):
        unit = m[0]
        if unit and not unit.isspace():
            words = _WORDS(unit)
            d = xxhash.xxh3_128_intdigest(" ".join(words if len(words) >= SHORT else unit.split()).lower().encode("utf-8", "surrogatepass"))
            found.append((*m.span(), len(words), (d >> 64) - (1 << 63), (d & (1 << 64) - 1) - (1 << 63)))
    return found


def units(docs: DataFrame, kind: str = "sentence") -> DataFrame:
    """doc_id, version, start, stop, words, d1, d2 of every unit."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in _UNIT.split(", ")]
        kinds = [pa.int64()] * 4 + [pa.int32()] + [pa.int64()] * 2
        for whole in batches:
            for s in range(0, whole.num_rows, 64):
                b = whole.slice(s, 64)
                rows = [(i, v, *u) for i, v, t in zip(*(b.column(k).to_pylist() for k in range(3))) for u in unit_spans(t, kind)]
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names)

    return versions(docs).mapInArrow(work, _UNIT)


def later_units(found: DataFrame, hot: int = HOT, broadcast_keys: int = BROADCAST_KEYS) -> DataFrame:
    """doc_id, version, start, stop, words of the units whose key occurs at a lower rank."""
    key = ["d1", "d2"]
    firsts = found.groupBy(*key).agg(F.count(F.lit(1)).alias("n"), F.min(F.struct(*_RANK)).alias("first")).where("n > 1")
    joined = join_counted(found, stored(firsts, "repeated-units"), key, ["doc_id", "start"], hot, broadcast_keys)
    return joined.where(F.struct(*_RANK) != F.col("first")).select(*_RANK, "stop", "words")


def passages(text: str, later: list[tuple[int, int, int]], min_words: int = MIN_WORDS) -> list[tuple[int, int]]:
    """Runs of later units (start, stop, words) in a row, with at most blanks between, that have enough words."""
    out, counted = [], 0
    for start, stop, words in sorted(later):
        if out and (start <= out[-1][1] or text[out[-1][1] : start].isspace()):
            out[-1] = (out[-1][0], max(stop, out[-1][1]), out[-1][2])
        else:
            out.append((start, stop, 0))
        counted = words if words >= SHORT else 0
        out[-1] = (*out[-1][:2], out[-1][2] + counted)
    return [(start, stop) for start, stop, words in out if words >= min_words]


def dedup_units(docs: DataFrame, kind: str = "sentence", min_words: int = MIN_WORDS, hot: int = HOT, broadcast_keys: int = BROADCAST_KEYS) -> DataFrame:
    """doc_id, n_chars, n_removed, n_spans, spans, kept_sha256 of every document."""
    document = ["doc_id", "version"]
    found = stored(units(docs, kind), "units")
    # units of one row only: rows equal in id and text have the same
    gone = later_units(found, hot, broadcast_keys).groupBy(*document).agg(F.collect_set(F.struct("start", "stop", "words")).alias("later"))
    joined = versions(docs).join(gone, document, "left").select("doc_id", "text", "later")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64()] * 4 + [pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])), pa.string()]
        for whole in batches:
            for lot in range(0, whole.num_rows, 128):  # few texts at a time as Python objects
                b = whole.slice(lot, 128)
                out = []
                for doc_id, text, later in zip(*(b.column(i).to_pylist() for i in range(3))):
                    spans = passages(text, [(u["start"], u["stop"], u["words"]) for u in later or []], min_words)
                    kept, at = [], 0
                    for start, stop in spans:
                        kept.append(text[at:start])
                        at = stop
                    kept.append(text[at:])
                    out.append((doc_id, len(text), sum(e - s for s, e in spans), len(spans), [{"start": s, "stop": e} for s, e in spans], hashlib.sha256("".join(kept).encode("utf-8", "surrogatepass")).hexdigest()))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], ["doc_id", "n_chars", "n_removed", "n_spans", "spans", "kept_sha256"])

    return null_ids(joined.mapInArrow(work, "doc_id long, n_chars long, n_removed long, n_spans long, spans array<struct<start:long,stop:long>>, kept_sha256 string"))
