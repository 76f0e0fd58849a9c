"""Operator 2: exact substring dedup by suffix sorting with external induced sorting.

A byte goes if it lies in a string of ``length`` bytes that also starts earlier
in the corpus.  To send equal strings to one shard without moving the corpus,
every string has an anchor, the leftmost least hash of ``GRAM`` bytes in it, a
function of its content alone.  Anchors that occur once in the corpus can't
belong to a repeated string; around the others the strings that have this
anchor form a short segment.  Segments of an anchor that occurs more than
``HOT`` times are cut into pieces by the anchor's offset in the string.  Strings
whose offsets differ by less than ``OFFSETS`` share all but so many bytes around
the anchor; a hash of these is the piece's anchor from then on, so segments that
merely have a frequent phrase in common go to different tasks.  Equal segments
fold to their first occurrence (the others are repeats throughout).  The rest
goes by anchor and piece to tasks.  A task leaves out what can't have a string in common with
another segment of its anchor and cuts the rest between anchors or pieces into
shards of ``SHARD`` bytes, whatever the number of tasks, for a byte of a
shard too large for the sort's end in memory takes nearly three times as long.
A shard streams its segments into scratch files and sorts the suffixes of all by
external induced sorting; in every group of suffixes with ``length`` bytes in
common all but the earliest are repeats.  A shard is larger only if one anchor
or piece is; scratch space bounds it, memory does not.  No string is dropped,
capped or sampled on the way.

Equal whole texts are settled first: a later copy of ``length`` bytes or more
goes entirely, and takes no further part.

Edge cases: null and empty texts have nothing to remove.  A null doc_id is the
least and stays null in the result.  Rows with the same doc_id are ordered by
text hash where their texts differ; rows equal in id and text are one document
and get the same result, each.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulenet.llm.common import discard, join_counted, null_ids, stored, versions
from rulenet.llm.hashing import prefix_sums, spans, windows
from rulenet.llm.induced_sort import Column, Lists, sorted_suffixes

LENGTH, GRAM = 100, 32
#: Bytes that a sort's arrays and queues hold in memory before they go to scratch files.
BUDGET = 128_000_000
#: Occurrences from which an anchor's segments are cut, and offsets of the anchor a piece.
HOT, OFFSETS = 4096, 12
#: Bytes that fill a shard.  With the last anchor's segments it mostly has less than the 2**20 names that the sort orders in memory.
SHARD = 1_400_000
_CHUNK = 1 << 20
#: Bytes of texts that are hashed together: their arrays stay in a core's cache.  Rows of segments that are compared together.
_GROUP, _ROWS = 1 << 17, 1024
_BLOCK = 1 << 20
_SEGMENT = "anchor long, piece int, doc_id long, version long, start long, segment binary"


def _leftmost_least(data: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all grams, and for every string of ``length`` bytes the place of the leftmost least gram in it."""
    h = windows(prefix_sums(data), gram)
    span = length - gram + 1
    key = (h & ~np.uint64((1 << 23) - 1)) | np.arange(len(h), dtype=np.uint64)
    low, have = key, 1
    while have < span:  # least key of every stretch of ``span`` grams, by doubling
        step = min(have, span - have)
        low = np.minimum(low[: len(low) - step], low[step:])
        have += step
    return h, (low & np.uint64((1 << 23) - 1)).astype(np.int64)


Anchors = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]


def _chunk_anchors(data: np.ndarray, length: int, gram: int) -> Anchors:
    """(hash, first string's start, last string's start, place) of each anchor, for all strings of ``length`` bytes in data."""
    h, at = _leftmost_least(data, length, gram)
    first = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
    last = np.append(first[1:] - 1, len(at) - 1)
    return h[at[first]], first, last, at[first]


def anchors(data: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> Anchors:
    """Anchors of a text in order.  Texts longer than a chunk go chunk by chunk; strings of one anchor that meet a border make two segments."""
    n = len(data) - length + 1
    if n <= 0:
        empty = np.empty(0, np.int64)
        return empty.astype(np.uint64), empty, empty, empty
    parts = []
    for s in range(0, n, _CHUNK):
        h, *places = _chunk_anchors(data[s : min(len(data), s + _CHUNK + length - 1)], length, gram)
        parts.append((h, *(x + s for x in places)))
    return tuple(np.concatenate(x) for x in zip(*parts))


def lot_anchors(raws: list[bytes], length: int = LENGTH, gram: int = GRAM) -> list[Anchors]:
    """``anchors`` of every text, several texts by one set of array operations; the same whatever the lot."""
    out: list[Anchors] = []
    group: list[bytes] = []
    size = 0
    for raw in [*raws, None]:
        if group and (raw is None or size + len(raw) > _GROUP):
            out.extend(_group_anchors(group, length, gram))
            group, size = [], 0
        if raw is not None and len(raw) > _CHUNK:
            out.append(anchors(np.frombuffer(raw, np.uint8), length, gram))
        elif raw is not None:
            group.append(raw)
            size += len(raw)
    return out


def _group_anchors(raws: list[bytes], length: int, gram: int) -> list[Anchors]:
    data = np.frombuffer(b"".join(raws), np.uint8)
    sizes = np.array([len(r) for r in raws])
    begins = np.cumsum(sizes) - sizes
    if len(data) < length:
        return [anchors(data[:0], length, gram)] * len(raws)
    h, at = _leftmost_least(data, length, gram)
    doc = np.repeat(np.arange(len(raws)), sizes)[: len(at)]
    inside = np.flatnonzero(np.arange(len(at)) + length <= (begins + sizes)[doc])
    at, doc = at[inside], doc[inside]
    if not len(at):
        return [anchors(data[:0], length, gram)] * len(raws)
    edge = np.flatnonzero(np.append(True, (at[1:] != at[:-1]) | (doc[1:] != doc[:-1])))
    last = inside[np.append(edge[1:] - 1, len(at) - 1)]
    first, doc, h, place = inside[edge], doc[edge], h[at[edge]], at[edge]
    cuts = np.searchsorted(doc, np.arange(len(raws) + 1))
    return [(h[a:b], first[a:b] - begins[k], last[a:b] - begins[k], place[a:b] - begins[k]) for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:]))]


def _lots(batch: pa.RecordBatch, column: int, chars: int = 4_000_000) -> Iterator[pa.RecordBatch]:
    """The batch in slices of 256 rows at most and about so many bytes of a column."""
    sizes = np.cumsum(pa.compute.binary_length(batch.column(column)).to_numpy(zero_copy_only=False))
    s = 0
    while s < batch.num_rows:
        e = int(np.searchsorted(sizes, (sizes[s - 1] if s else 0) + chars, "right"))
        e = min(max(e, s + 1), s + 256, batch.num_rows)
        yield batch.slice(s, e - s)
        s = e


def scan(docs: DataFrame, length: int, gram: int) -> DataFrame:
    """doc_id, version, h1, h2 (whole text's hash), n_bytes, anchors (hashes in order)."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole_batch in batches:
            for b in _lots(whole_batch, 2):
                raw = [t.encode("utf-8", "surrogatepass") for t in b.column(2).to_pylist()]
                whole = [xxhash.xxh3_128_intdigest(r) for r in raw]
                lists = [np.ascontiguousarray(h).view(np.int64) for h, *_ in lot_anchors(raw, length, gram)]
                offsets = np.concatenate([[0], np.cumsum([len(x) for x in lists])])
                found = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.concatenate(lists)))
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([(w >> 64) - (1 << 63) for w in whole], pa.int64()), pa.array([(w & (1 << 64) - 1) - (1 << 63) for w in whole], pa.int64()), pa.array([len(r) for r in raw], pa.int64()), found], ["doc_id", "version", "h1", "h2", "n_bytes", "anchors"])

    return versions(docs).mapInArrow(work, "doc_id long, version long, h1 long, h2 long, n_bytes long, anchors array<long>")


def _segments(texts: DataFrame, length: int, gram: int) -> DataFrame:
    """Segments of the anchors whose numbers are given; a negative number -1 - k asks for anchor k in pieces.

    A piece's anchor is the hash of what all of its strings have in common.
    """

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        for whole in batches:
            for lot in range(0, whole.num_rows, 128):
                b = whole.slice(lot, 128)
                columns: list[list] = [[] for _ in range(6)]
                raws = [unpack.decompress(x) for x in b.column(2).to_pylist()]
                for doc_id, version, raw, asked, (h, first, last, place) in zip(*(b.column(i).to_pylist() for i in (0, 1)), raws, b.column(3).to_pylist(), lot_anchors(raws, length, gram)):
                    asked = np.unique(np.array(asked, np.int64))
                    hot = asked < 0
                    number = np.where(hot, -1 - asked, asked)
                    span = length - gram + 1
                    turns = -(-span // OFFSETS)
                    number, piece = np.repeat(number, np.where(hot, turns, 1)), np.concatenate([np.arange(turns) if x else [-1] for x in hot.tolist()])
                    # a string's offset is the anchor's place less its start; a piece has the offsets from OFFSETS * piece on
                    lo = np.where(piece < 0, first[number], np.maximum(first[number], place[number] - OFFSETS * (piece + 1) + 1))
                    hi = np.where(piece < 0, last[number], np.minimum(last[number], place[number] - OFFSETS * piece))
                    good = np.flatnonzero(lo <= hi)
                    lo, hi, number, piece = lo[good], hi[good], number[good], piece[good]
                    # all strings of a piece have the bytes from the least offset's start to the largest one's stop in common
                    key = h[number]
                    for k in np.flatnonzero(piece >= 0).tolist():
                        least = OFFSETS * int(piece[k])
                        at = int(place[number[k]])
                        key[k] = xxhash.xxh3_64_intdigest(raw[at - least : at - min(least + OFFSETS, span) + 1 + length])
                    for column, values in zip(columns, (key.view(np.int64), piece.astype(np.int32), np.full(len(good), doc_id, np.int64), np.full(len(good), version, np.int64), lo)):
                        column.append(values)
                    columns[5].extend([raw[x:y] for x, y in zip(lo.tolist(), (hi + length).tolist())])
                if columns[5]:
                    yield pa.RecordBatch.from_arrays([*(pa.array(np.concatenate(c)) for c in columns[:5]), pa.array(columns[5], pa.binary())], [x.split()[0] for x in _SEGMENT.split(", ")])

    return texts.mapInArrow(work, _SEGMENT)


class _Shard:
    """The segments of a shard in the order in which they come, in scratch files: text and where each segment lies."""

    def __init__(self, length: int, budget: int):
        self.length, self.budget, self.n = length, budget, 0
        room = budget // 64
        self.ids, self.versions, self.starts, self.begins = (Column("<i8", room) for _ in range(4))
        self.first: list[int] = []  # first segment that ends in or after each block of the text
        self.text = Column("u1", budget // 16)

    def add(self, ids: np.ndarray, versions_: np.ndarray, starts: np.ndarray, segments: pa.Array) -> None:
        raws = segments.to_pylist()
        sizes = np.array([len(r) for r in raws], np.int64) + 1
        ends = self.n + np.cumsum(sizes)
        for column, values in ((self.ids, ids), (self.versions, versions_), (self.starts, starts), (self.begins, ends - sizes)):
            column.append(values)
        while len(self.first) * _BLOCK < int(ends[-1]):
            self.first.append(len(self.ids) - len(ends) + int(np.searchsorted(ends, len(self.first) * _BLOCK, "right")))
        self.text.append(np.frombuffer(b"\xff".join(raws) + b"\xff", np.uint8))  # no byte of UTF-8 is 0xff
        self.n = int(ends[-1])

    def _later(self) -> Iterator[np.ndarray]:
        """Positions of suffixes that aren't the earliest of their group."""
        least = -1
        for positions, common in sorted_suffixes((self.text.read(s, s + _BLOCK) for s in range(0, self.n, _BLOCK)), self.length, self.budget):
            edge = common < self.length
            goes_on = not edge[0]
            edge[0] = True
            at = np.flatnonzero(edge)
            lows = np.minimum.reduceat(positions, at)
            if goes_on and least >= 0:
                if lows[0] < least:
                    yield np.array([least])
                lows[0] = min(lows[0], least)
            later = positions[positions != np.repeat(lows, np.diff(np.append(at, len(positions))))]
            if len(later):
                yield later
            least = int(lows[-1])

    def repeats(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """(doc_id, version, start, stop) of the stretches of strings that also start earlier, by blocks of the text."""
        if not self.n:
            return
        found = Lists(-(-self.n // _BLOCK), np.dtype("<i8"), self.budget // 4, groups=False)
        for later in self._later():
            block = later // _BLOCK
            order = np.argsort(block, kind="stable")
            found.push(block[order], later[order])
        for k, first in enumerate(self.first):
            positions = np.sort(np.concatenate([np.empty(0, np.int64), *found.take(k)]))
            if not len(positions):
                continue
            last = self.first[k + 1] + 1 if k + 1 < len(self.first) else len(self.ids)
            begins = self.begins.read(first, last + 1)
            ends = np.append(begins[1:], self.n)[: last - first]
            which = np.searchsorted(begins[: last - first], positions, "right") - 1
            inside = positions + self.length < ends[which]  # a string that reaches into the next segment is none
            which, positions = which[inside], positions[inside]
            if not len(which):
                continue
            new = np.append(True, (which[1:] != which[:-1]) | (positions[1:] > positions[:-1] + self.length))
            head = np.flatnonzero(new)
            tail = np.append(head[1:] - 1, len(which) - 1)
            own = which[head]
            start = self.starts.read(first, last)[own] - begins[own]
            yield self.ids.read(first, last)[own], self.versions.read(first, last)[own], start + positions[head], start + positions[tail] + self.length


def _may_repeat(anchors_: np.ndarray, segments: pa.Array, length: int, gram: int) -> np.ndarray:
    """Whether some string of a segment may also be in another segment of its anchor; the rows hold whole anchors.

    Equal strings have the anchor at the same offset.  All strings whose offsets
    differ by less than ``OFFSETS`` have a stretch around the anchor in common,
    so segments none of whose stretches is another's have no string in common
    with any.
    """
    raws = segments.to_pylist()
    sizes = np.array([len(r) for r in raws], np.int64)
    ends = np.cumsum(sizes)
    begins = ends - sizes
    sums = prefix_sums(np.frombuffer(b"".join(raws), np.uint8))
    keep = np.ones(len(raws), bool)
    if len(sums) <= gram:
        return keep
    grams = windows(sums, gram).view(np.int64)
    own = np.repeat(np.arange(len(raws)), sizes)[: len(grams)]
    found = np.flatnonzero(grams == anchors_[own])
    found = found[np.append(True, own[found][1:] != own[found][:-1])] if len(found) else found  # the leftmost one is the anchor
    rows = own[found]
    keep[rows] = False  # a segment without its anchor stays
    span = length - gram + 1
    for least in range(0, span, OFFSETS):
        start = found - least
        stop = start + length - min(OFFSETS, span - least) + 1
        whole = np.flatnonzero((start >= begins[rows]) & (stop <= ends[rows]))
        key = spans(sums, start[whole], stop[whole])
        order = np.argsort(key)
        same = np.flatnonzero(key[order[1:]] == key[order[:-1]])
        keep[rows[whole[order[same]]]] = True
        keep[rows[whole[order[same + 1]]]] = True
    return keep


def _sort_shards(segments: DataFrame, length: int, budget: int, gram: int = GRAM) -> DataFrame:
    """doc_id, version, start, stop of repeated stretches; a task's rows, sorted by anchor, piece, document and start, make shards."""

    def several(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Without the segments that have their anchor to themselves: they equal nothing, and no string occurs twice in one."""
        held = None
        for b in batches:
            if not b.num_rows:
                continue
            rows = pa.Table.from_batches([b] if held is None else [held, b]).combine_chunks().to_batches()[0]
            keep = np.zeros(rows.num_rows, bool)
            anchor, piece = (rows.column(i).to_numpy() for i in (0, 1))
            same = (anchor[1:] == anchor[:-1]) & (piece[1:] == piece[:-1])
            keep[1:] |= same
            keep[:-1] |= same
            if held is not None and twin:
                keep[0] = True
            yield rows.slice(0, rows.num_rows - 1).filter(pa.array(keep[:-1]))
            held, twin = rows.slice(rows.num_rows - 1), bool(keep[-1])  # the last row awaits the next batch
        if held is not None and twin:
            yield held

    def sharing(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Without the segments that can't have a string in common with another one; those in pieces stay."""
        held = None
        for b in several(batches):
            if not b.num_rows:
                continue
            rows = b if held is None else pa.Table.from_batches([held, b]).combine_chunks().to_batches()[0]
            anchor, piece = (rows.column(i).to_numpy() for i in (0, 1))
            borders = np.flatnonzero(np.append(True, (anchor[1:] != anchor[:-1]) | (piece[1:] != piece[:-1])))
            # the last anchor may go on in the next batch; it has HOT segments at most, unless in pieces
            last = rows.num_rows if piece[-1] >= 0 else int(borders[-1])
            yield from compared(rows.slice(0, last), borders)
            held = rows.slice(last) if last < rows.num_rows else None
        if held is not None:
            yield from compared(held, np.zeros(1, np.int64))

    def compared(rows: pa.RecordBatch, borders: np.ndarray) -> Iterator[pa.RecordBatch]:
        s = 0
        while s < rows.num_rows:
            cut = int(np.searchsorted(borders, s + _ROWS))
            e = min(int(borders[cut]), rows.num_rows) if cut < len(borders) else rows.num_rows
            part = rows.slice(s, e - s)
            anchor, piece = (part.column(i).to_numpy() for i in (0, 1))
            keep = piece >= 0
            single = np.flatnonzero(~keep)
            if len(single):
                keep[single] = _may_repeat(anchor[single], part.column(5).take(pa.array(single)), length, gram)
            if keep.any():
                yield part.filter(pa.array(keep))
            s = e

    def shards(batches: Iterator[pa.RecordBatch]) -> Iterator[_Shard]:
        """Shards that end with the first anchor and piece that fill them; equal strings have these in common."""
        shard, before = _Shard(length, budget), (0, -2)
        for b in sharing(batches):
            for lot in range(0, b.num_rows, 4096):
                part = b.slice(lot, 4096)
                anchor, piece, *places = (part.column(i).to_numpy(zero_copy_only=False) for i in range(5))
                ends = np.cumsum(pa.compute.binary_length(part.column(5)).to_numpy(zero_copy_only=False) + 1)
                borders = np.flatnonzero((anchor != np.append(before[0], anchor[:-1])) | (piece != np.append(before[1], piece[:-1])))
                before, s = (anchor[-1], piece[-1]), 0
                while s < len(ends):
                    full = int(np.searchsorted(ends - (ends[s - 1] if s else 0) + shard.n, SHARD)) + 1 if shard.n < SHARD else s
                    cut = int(np.searchsorted(borders, full))
                    e = int(borders[cut]) if cut < len(borders) else len(ends)
                    if e > s:
                        shard.add(*(x[s:e] for x in places), part.column(5).slice(s, e - s))
                    if cut < len(borders):
                        yield shard
                        shard = _Shard(length, budget)
                    s = e
        yield shard

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for shard in shards(batches):
            for columns in shard.repeats():
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["doc_id", "version", "start", "stop"])

    ordered = segments.select("anchor", "piece", "doc_id", "version", "start", "segment")
    return ordered.mapInArrow(work, "doc_id long, version long, start long, stop long")


def repeated_stretches(docs: DataFrame, scanned: DataFrame, copies: DataFrame, length: int = LENGTH, gram: int = GRAM, budget: int = BUDGET) -> DataFrame:
    """doc_id, version, start, stop (bytes) of what also occurs earlier, for documents that aren't later copies; empties ``scanned``."""
    document = ["doc_id", "version"]
    own = scanned.join(copies.select(*document), document, "left_anti")
    placed = own.select(*document, F.posexplode("anchors").alias("number", "anchor"))
    repeated = stored(placed.groupBy("anchor").agg(F.count(F.lit(1)).alias("n")).where("n > 1").withColumn("hot", F.col("n") > HOT), "repeated", release=True)
    asked = F.when(F.col("hot"), -1 - F.col("number")).otherwise(F.col("number")).alias("number")
    numbers = join_counted(placed, repeated, ["anchor"], ["doc_id", "number"], HOT).select(*document, asked).groupBy(*document).agg(F.collect_list("number").alias("numbers"))
    numbers = stored(numbers, "numbers", release=True)
    discard(scanned)
    discard(repeated)
    found = stored(_segments(packed_texts(docs).join(numbers, document).select(*document, "packed", "numbers"), length, gram), "segments", release=True)
    discard(numbers)
    content = ["anchor", "piece", "s1", "s2"]
    keyed = found.select("anchor", "piece", F.xxhash64("segment").alias("s1"), F.xxhash64(F.lit(3), "segment").alias("s2"), *document, "start", F.octet_length("segment").alias("size"), "segment")
    firsts = stored(keyed.groupBy(*content).agg(F.count(F.lit(1)).alias("n"), F.min(F.struct(*document, "start", "segment")).alias("first")), "firsts", release=True)
    known = firsts.where("n > 1").select(*content, "n", F.col("first.doc_id").alias("d"), F.col("first.version").alias("v"), F.col("first.start").alias("p"))
    again = join_counted(keyed.select(*content, *document, "start", "size"), known, content, ["doc_id", "start"], HOT)
    folded = again.where("doc_id != d or version != v or start != p").select(*document, "start", (F.col("start") + F.col("size")).alias("stop"))
    sharded = firsts.select("anchor", "piece", "first.doc_id", "first.version", "first.start", "first.segment").repartition("anchor", "piece").sortWithinPartitions("anchor", "piece", *document, "start")
    out = stored(_sort_shards(sharded, length, budget, gram).unionByName(folded), "stretches", release=True)
    discard(found)
    discard(firsts)
    return out


def packed_texts(docs: DataFrame) -> DataFrame:
    """doc_id, version, packed (Zstandard): texts take less when they move."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=1)
        for whole in batches:
            for b in _lots(whole, 2):
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([pack.compress(t.encode("utf-8", "surrogatepass")) for t in b.column(2).to_pylist()], pa.binary())], ["doc_id", "version", "packed"])

    return versions(docs).mapInArrow(work, "doc_id long, version long, packed binary")


def dedup_substrings(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, budget: int = BUDGET) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, spans (start, stop), kept_sha256 of every document."""
    document = ["doc_id", "version"]
    scanned = stored(scan(docs, length, gram), "anchors")
    heads = scanned.select(*document, "h1", "h2", "n_bytes")
    classes = heads.groupBy("h1", "h2").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last")).where("first != last")
    copies = stored(heads.join(classes, ["h1", "h2"]).where("doc_id != first").select(*document, "n_bytes").distinct(), "copies")
    stretches = repeated_stretches(docs, scanned, copies, length, gram, budget)
    entire = copies.where(F.col("n_bytes") >= length).select(*document, F.lit(0).cast("long").alias("start"), F.col("n_bytes").alias("stop"))
    runs = stretches.unionByName(entire).groupBy(*document).agg(F.collect_list(F.struct("start", "stop")).alias("runs"))
    joined = packed_texts(docs).join(runs, document, "left").select("doc_id", "packed", "runs")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        for whole in batches:
            for lot in range(0, whole.num_rows, 128):
                b = whole.slice(lot, 128)
                rows = []
                for doc_id, packed, given in zip(*(b.column(i).to_pylist() for i in range(3))):
                    raw = unpack.decompress(packed)
                    spans = merged([(r["start"], r["stop"]) for r in given or []])
                    kept, at = [], 0
                    for start, stop in spans:
                        kept.append(raw[at:start])
                        at = stop
                    kept.append(raw[at:])
                    rows.append((doc_id, len(raw), sum(e - s for s, e in spans), len(spans), [{"start": s, "stop": e} for s, e in spans], hashlib.sha256(b"".join(kept)).hexdigest()))
                if rows:
                    kinds = [pa.int64()] * 4 + [pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])), pa.string()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], ["doc_id", "n_bytes", "n_removed", "n_spans", "spans", "kept_sha256"])

    return null_ids(joined.mapInArrow(work, "doc_id long, n_bytes long, n_removed long, n_spans long, spans array<struct<start:long,stop:long>>, kept_sha256 string"))


def merged(runs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Runs as maximal ones: those that overlap or touch are one."""
    out: list[tuple[int, int]] = []
    for start, stop in sorted(runs):
        if out and start <= out[-1][1]:
            if stop > out[-1][1]:
                out[-1] = (out[-1][0], stop)
        else:
            out.append((start, stop))
    return out
