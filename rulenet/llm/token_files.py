"""Operator 10: token-id files written by an adaptive context-mixing range coder.

Ids of a run of whole documents form a segment.  A segment is cut into
``LANES`` blocks, each coded from a fresh model and carrying the CRC-32 of its
ids, so any block can be decoded, checked or repaired alone.  As the blocks of
a segment are independent, they are coded in lockstep, one lane a block, by
numpy operations over all lanes: step k codes id k of every block.

The model mixes predictions of order 2, 1 and 0.  Hashed contexts of the last
two ids and of the last id each name one likely next id with a confidence.  The
chance that such a named id comes is learned for each pair of confidences (the
mixing weights adapt within the block); the rest of the probability goes to
order 0, a distribution of whole ids.  It adapts from segment to segment: its
table is measured on the segment's ids and stored with them, so that a block
starts with it and needs no other block.  Every id is coded by one range-coder
step; no bit goes past the coder.

Segments are rows of a Spark table (the container is Parquet, one file a slice
of ascending doc_id), so writing goes through Spark's commit protocol, in any
store, and a lost executor costs only its tasks.

Edge cases: null is the empty text; it still gets the end id.  A null doc_id is
the least and stays null.  Rows with the same doc_id are ordered by their ids,
repeated rows are written each.  A document longer than a segment makes a
longer segment.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulenet.llm.common import id_bounds, id_text, lots, null_ids, slice_of, slices, stored, to_slices, vocabulary_path
from rulenet.llm.word_bpe import LONGEST, WordMerges

#: Ids a segment gets before the next one starts, and the blocks that it is cut into.
SEGMENT = 4_000_000
LANES = 2048
SHORTEST_BLOCK = 1024
#: Parts of chunks that the library encoded and a worker remembers before it starts afresh.
REMEMBERED = 500_000
_CONTEXTS = 1024  # hashed contexts a lane, of either order
_TABLE = 18  # order 0: bits of its scale
_SCALE = 26  # bits of the coder's scale: the least share of order 0, 168 of 2**15, leaves every id of it one part
_FULL = np.int64(0xFFFFFFFF)


def measured_table(ids: np.ndarray) -> np.ndarray:
    """Shares of 2**_TABLE of the ids 0, 1, ..., in proportion to their counts, 1 at least where an id occurs."""
    counts = np.bincount(ids)
    present = np.flatnonzero(counts)
    shares = np.maximum(1, (counts[present] * ((1 << _TABLE) - len(present)) // len(ids)))
    shares[np.argmax(shares)] += (1 << _TABLE) - shares.sum()
    out = np.zeros(len(counts), np.int64)
    out[present] = shares
    return out


def pack_table(shares: np.ndarray) -> bytes:
    """Gaps between the ids that occur (16 bits), and their shares in three planes of bytes, deflated."""
    present = np.flatnonzero(shares)
    planes = shares[present].astype("<u4").view(np.uint8).reshape(-1, 4)[:, :3]
    return zlib.compress(np.diff(present, prepend=0).astype("<u2").tobytes() + np.ascontiguousarray(planes.T).tobytes(), 9)


def unpack_table(packed: bytes) -> np.ndarray:
    raw = zlib.decompress(packed)
    n = len(raw) // 5
    present = np.cumsum(np.frombuffer(raw, "<u2", n).astype(np.int64))
    planes = np.zeros((n, 4), np.uint8)
    planes[:, :3] = np.frombuffer(raw, np.uint8, 3 * n, 2 * n).reshape(3, n).T
    out = np.zeros(int(present[-1]) + 1, np.int64)
    out[present] = planes.view("<u4")[:, 0]
    return out


class LaneModel:
    """Adaptive model of many blocks at once, a lane each.

    A symbol is an id plus one.  The bounds between the orders are of 15 bits,
    all others in the coder's scale.
    """

    def __init__(self, lanes: int, shares: np.ndarray):
        self.lane = np.arange(lanes)
        self.row, self.cell0 = self.lane * _CONTEXTS, self.lane * 16
        self.named = [np.zeros(lanes * _CONTEXTS, np.int32) for _ in range(2)]  # symbol * 4 + confidence; 0: none
        # two edges a cell: an order with nothing to name has nearly no share, one with a sure name a large one
        first = np.empty((4, 4, 2), np.int16)
        first[..., 0] = np.array([100, 2500, 9000, 20000])[:, None]
        first[..., 1] = first[..., 0] + np.array([100, 1500, 5000, 9000])
        self.edges = np.tile(first.reshape(-1), lanes).view(np.int32)
        self.goals = np.array([[32400, 32600], [150, 32600], [150, 350]], np.int16).reshape(-1).view(np.int32)
        self.below = np.concatenate([[0, 0], np.cumsum(shares)])  # by symbol; no id has symbol 0
        self.last = [np.zeros(lanes, np.int64), np.zeros(lanes, np.int64)]

    def slots(self) -> np.ndarray:
        """The symbol of each part of order 0's scale."""
        return np.repeat(np.arange(len(self.below) - 1, dtype=np.int32), np.diff(self.below))

    def look(self) -> None:
        """Named symbols of order 1 and 2, and the bounds between order 2, order 1 and order 0."""
        one, two = self.last
        h = one * 40503
        self.at = [((h >> 5) & (_CONTEXTS - 1)) + self.row, (((h + two * 30011) >> 5) & (_CONTEXTS - 1)) + self.row]
        e1, e2 = self.entry = [self.named[0].take(self.at[0]), self.named[1].take(self.at[1])]
        self.conf = [e1 & 3, e2 & 3]
        self.cell = ((self.conf[1] << 2) | self.conf[0]) + self.cell0
        self.pair = self.edges.take(self.cell).view(np.int16).reshape(-1, 2)
        both = self.pair.astype(np.int64) << (_SCALE - 15)
        self.edge1, self.edge2 = both[:, 0], both[:, 1]
        self.rest = (1 << _SCALE) - self.edge2
        self.one, self.two = e1 >> 2, e2 >> 2

    def slot_at(self, t: np.ndarray) -> np.ndarray:
        """The part of order 0's scale that holds t; quotients of such numbers are exact in double precision."""
        v = ((((t - self.edge2 + 1) << _TABLE) - 1) / self.rest).astype(np.int64)
        return np.clip(v, 0, (1 << _TABLE) - 1)

    def interval(self, hit2: np.ndarray, hit1: np.ndarray, symbols: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(start, size) of a symbol that order 2 named, else order 1, else by order 0."""
        start = self.edge2 + ((self.rest * self.below.take(symbols)) >> _TABLE)
        stop = self.edge2 + ((self.rest * self.below.take(symbols + 1, mode="clip")) >> _TABLE)
        start = np.where(hit2, 0, np.where(hit1, self.edge1, start))
        return start, np.where(hit2, self.edge1, np.where(hit1, self.edge2, stop)) - start

    def learn(self, symbols: np.ndarray, kind: np.ndarray, hits: list[np.ndarray]) -> None:
        """``hits``: whether the names of order 1 and 2 were right."""
        self.pair += (self.goals.take(kind).view(np.int16).reshape(-1, 2) - self.pair) >> 5
        self.edges[self.cell] = self.pair.reshape(-1).view(np.int32)
        new = ((symbols << 2) | 1).astype(np.int32)
        for table, at, e, conf, hit in zip(self.named, self.at, self.entry, self.conf, hits):
            table[at] = np.where(hit, e + (conf < 3), np.where(conf > 1, e - 1, new))
        self.last = [symbols, self.last[0]]


class _Writer:
    """Range coder of many lanes: 48-bit intervals, 16-bit digits, carries settled at the end."""

    def __init__(self, lanes: int, room: int):
        self.low = np.zeros(lanes, np.int64)
        self.range = np.full(lanes, (1 << 48) - 1, np.int64)
        self.out = np.zeros((lanes, room), np.int32)
        self.flat = self.out.reshape(-1)
        self.base = np.arange(lanes) * room
        self.at = self.base.copy()

    def widen(self) -> None:
        """Twice the room, if some lane has used nearly all of it."""
        used, room = self.at - self.base, self.out.shape[1]
        if int(used.max()) + 256 > room:
            self.out = np.concatenate([self.out, np.zeros_like(self.out)], axis=1)
            self.flat = self.out.reshape(-1)
            self.base = np.arange(len(used)) * 2 * room
            self.at = self.base + used

    def put(self, start: np.ndarray, size: np.ndarray) -> None:
        r = self.range >> _SCALE
        self.low += r * start
        np.multiply(r, size, out=self.range)
        short = np.flatnonzero(self.range <= _FULL)
        while len(short):
            low, at, rng = self.low[short], self.at[short], self.range[short] << 16
            self.flat[at] = low >> 32
            self.at[short] = at + 1
            self.low[short] = (low & _FULL) << 16
            self.range[short] = rng
            short = short[rng <= _FULL]

    def finish(self) -> list[np.ndarray]:
        for shift in (32, 16, 0):
            self.flat[self.at] = (self.low >> shift) & (0x1FFFF if shift == 32 else 0xFFFF)
            self.at += 1
        n = self.at - self.base
        carry = np.zeros(len(n), np.int32)
        columns = np.ascontiguousarray(self.out[:, : int(n.max())].T)
        for digits in columns[::-1]:
            digits += carry
            carry = digits >> 16
            digits &= 0xFFFF
        words = np.ascontiguousarray(columns.T.astype("<u2"))
        return [words[i, :k] for i, k in enumerate(n.tolist())]


class _Reader:
    def __init__(self, payloads: list[bytes]):
        lanes = len(payloads)
        lengths = [len(p) // 2 for p in payloads]
        room = max(lengths) + 4
        words = np.zeros((lanes, room), np.uint16)
        for i, (p, k) in enumerate(zip(payloads, lengths)):
            words[i, :k] = np.frombuffer(p, "<u2")
        self.words = words.reshape(-1)
        first = words[:, :3].astype(np.int64)
        self.code = (first[:, 0] << 32) | (first[:, 1] << 16) | first[:, 2]
        self.range = np.full(lanes, (1 << 48) - 1, np.int64)
        self.at = np.arange(lanes) * room + 3

    def peek(self) -> np.ndarray:
        """Place in the coder's scale; the quotient of such numbers is exact in double precision."""
        self.r = self.range >> _SCALE
        return np.minimum((self.code / self.r).astype(np.int64), (1 << _SCALE) - 1)

    def take(self, start: np.ndarray, size: np.ndarray) -> None:
        self.code -= self.r * start
        np.multiply(self.r, size, out=self.range)
        short = np.flatnonzero(self.range <= _FULL)
        while len(short):
            at, rng = self.at[short], np.maximum(self.range[short], 1) << 16  # a damaged block may run on
            self.code[short] = (self.code[short] << 16) | self.words.take(at, mode="clip")
            self.at[short] = at + 1
            self.range[short] = rng
            short = short[rng <= _FULL]


def block_length(n: int) -> int:
    return max(SHORTEST_BLOCK, -(-n // LANES))


def encode_ids(ids: np.ndarray) -> tuple[int, bytes, list[bytes], list[int]]:
    """(ids a block, order 0's table, payload of each block, CRC-32 of each block's ids)."""
    n = len(ids)
    if not n:
        return SHORTEST_BLOCK, b"", [], []
    length = block_length(n)
    lanes = -(-n // length)
    grid = np.full(lanes * length, ids[-1], np.uint16)
    grid[:n] = ids
    shares = measured_table(grid)
    columns = np.ascontiguousarray(grid.reshape(lanes, length).T)
    model, coder = LaneModel(lanes, shares), _Writer(lanes, length + 272)
    for k, column in enumerate(columns):
        if k % 64 == 0:
            coder.widen()  # an id takes less than two words
        row = np.add(column, 1, dtype=np.int64)
        model.look()
        hit1, hit2 = row == model.one, row == model.two
        coder.put(*model.interval(hit2, hit1, row))
        model.learn(row, np.where(hit2, 0, 2 - hit1), [hit1, hit2])
    sums = [zlib.crc32(ids[k : k + length].astype("<u4").tobytes()) for k in range(0, n, length)]
    return length, pack_table(shares), [words.tobytes() for words in coder.finish()], sums


def decode_ids(n: int, length: int, table: bytes, payloads: list[bytes], sums: list[int]) -> np.ndarray:
    """The ids of a segment, or of some of its blocks; raises ValueError if a block fails its checksum."""
    if not n:
        return np.empty(0, np.uint32)
    lanes = len(payloads)
    model, coder = LaneModel(lanes, unpack_table(table)), _Reader(payloads)
    slots = model.slots()
    columns = np.empty((length, lanes), np.uint16)
    for column in columns:
        model.look()
        t = coder.peek()
        named2, named1 = t < model.edge1, t < model.edge2
        named1 &= ~named2
        row = np.where(named2, model.two, np.where(named1, model.one, slots.take(model.slot_at(t)))).astype(np.int64)
        coder.take(*model.interval(named2, named1, row))
        model.learn(row, np.where(named2, 0, 2 - named1), [row == model.one, row == model.two])
        np.subtract(row, 1, out=column, casting="unsafe")
    ids = np.ascontiguousarray(columns.T).reshape(-1)[:n].astype("<u4")
    for k, want in enumerate(sums):
        if zlib.crc32(ids[k * length : (k + 1) * length].tobytes()) != want:
            raise ValueError(f"block {k}: checksum differs")
    return ids


class ChunkTokenizer:
    """Ids of whole texts as the tokenizers library gives them, with each distinct chunk between spaces encoded once.

    The vocabulary's pre-tokens hold no white space, its normaliser acts within
    a chunk, and its special tokens hold none either, so a text's ids are those
    of its chunks in turn.  A word of Latin letters is one pre-token; all such
    words of a lot are merged at once (``WordMerges``).  The library encodes the
    rest, which a worker remembers.
    """

    #: ASCII marks that end many words; with no apostrophe or angle bracket a run of them is a pre-token of its own.
    MARKS = ".,;:!?$%&*#)]}\""
    #: Composed letters up to U+0233, without U+0130, whose lower case is a letter and a mark: no two tables of Unicode in use differ on them.
    LATIN = "^[A-Za-z\u00aa\u00b5\u00ba\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0131-\u0233]+$"

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.merges = WordMerges(path)
        self.memory: dict[str, bytes] = {"": b""}
        vocabulary = self.library.get_vocab()
        if max(vocabulary.values(), default=0) >= 1 << 16:
            raise ValueError("ids of more than 16 bits")
        self.ends_word = np.zeros(1 << 16, bool)
        self.ends_word[[number for token, number in vocabulary.items() if token.endswith("</w>")]] = True

    def whole(self, text: str) -> np.ndarray:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, "<u2")

    def _learn_words(self, words: list[str]) -> None:
        """Words of letters alone, many to a call, parted at the ids that end a word."""
        for k in range(0, len(words), 500):
            some = words[k : k + 500]
            ids = np.array(self.library.encode_batch_fast([" ".join(some)], add_special_tokens=False)[0].ids, "<u2")
            stops = (np.flatnonzero(self.ends_word[ids]) + 1) * 2
            if len(stops) != len(some):  # every word has one end at least, so some word has several pre-tokens
                self._learn_each(some)
                continue
            data, stops = ids.tobytes(), stops.tolist()
            self.memory.update(zip(some, map(data.__getitem__, map(slice, [0, *stops[:-1]], stops))))

    def _learn_each(self, chunks: list[str]) -> None:
        for chunk, e in zip(chunks, self.library.encode_batch_fast(chunks, add_special_tokens=False)):
            self.memory[chunk] = np.array(e.ids, "<u2").tobytes()

    def _remembered(self, parts: list[str]) -> list[bytes]:
        """Ids of distinct parts of chunks by the library, each encoded when first met."""
        memory = self.memory
        if len(memory) > REMEMBERED:
            memory = self.memory = {"": b""}
        new = [part for part in parts if part not in memory]
        self._learn_each([part for part in new if not part.isalpha()])
        self._learn_words([part for part in new if part.isalpha()])
        return list(map(memory.__getitem__, parts))

    def _encoded(self, parts: pa.Array, latin: np.ndarray) -> tuple[np.ndarray, pa.Array]:
        """Ids of distinct parts of chunks, and the place of each part among them; ``latin`` ones are in lower case."""
        at = np.frombuffer(parts.buffers()[1], np.int64)[: len(parts) + 1]
        merged = np.flatnonzero(latin & (np.diff(at) <= LONGEST))
        other = np.ones(len(parts), bool)
        other[merged] = False
        data = np.frombuffer(parts.buffers()[2], np.uint8) if parts.buffers()[2] else np.empty(0, np.uint8)
        order, ids, counts = self.merges.encode(data, at[merged], np.diff(at)[merged])
        rest = self._remembered(parts.filter(pa.array(other)).to_pylist())
        ends = 2 * np.cumsum([0, *counts, *(len(x) // 2 for x in rest)], dtype=np.int64)
        place = np.empty(len(parts), np.int64)
        place[merged[order]], place[other] = np.arange(len(order)), np.arange(len(order), len(parts))
        return place, pa.Array.from_buffers(pa.large_binary(), len(parts), [None, pa.py_buffer(ends), pa.py_buffer(ids.astype("<u2").tobytes() + b"".join(rest))])

    def _chunk_ids(self, chunks: pa.Array) -> pa.Array:
        """Ids of distinct chunks; a word of letters alone and the marks after it are two pre-tokens, looked up apart."""
        bare = pc.ascii_rtrim(chunks, " ")
        stem = pc.ascii_rtrim(bare, self.MARKS)
        plain = pc.string_is_ascii(stem)
        accented = pc.match_substring_regex(pc.if_else(plain, "", stem), self.LATIN)
        bare = pc.if_else(accented, pc.utf8_lower(pc.if_else(accented, bare, "")), bare)
        stem = pc.ascii_rtrim(bare, self.MARKS)
        latin = pc.or_(plain, accented)
        whole = pc.utf8_is_alpha(pc.utf8_lower(pc.utf8_normalize(pc.if_else(latin, "a", stem), "NFC")))  # some letters come apart into marks
        apart = pc.and_(pc.utf8_is_alpha(stem), whole)
        bare = pc.if_else(apart, pc.ascii_lower(bare), bare)
        size = pc.if_else(apart, pc.binary_length(stem), pc.binary_length(bare)).to_numpy(zero_copy_only=False)
        at = np.frombuffer(bare.buffers()[1], np.int64)[bare.offset : bare.offset + len(bare) + 1]
        cuts = np.empty(2 * len(bare) + 1, np.int64)
        cuts[::2], cuts[1::2] = at, at[:-1] + size
        parts = pa.Array.from_buffers(pa.large_string(), 2 * len(bare), [None, pa.py_buffer(cuts), bare.buffers()[2]]).dictionary_encode()
        number = parts.indices.to_numpy()
        merged = np.zeros(len(parts.dictionary), bool)
        merged[number[::2][pc.and_(apart, latin).to_numpy(zero_copy_only=False)]] = True
        place, known = self._encoded(parts.dictionary, merged)
        ids = known.take(pa.array(place[number]))
        ends = np.ascontiguousarray(np.frombuffer(ids.buffers()[1], np.int64)[: len(ids) + 1 : 2])
        return pa.Array.from_buffers(pa.large_binary(), len(bare), [None, pa.py_buffer(ends), ids.buffers()[2]])

    def lot(self, texts: pa.Array, end: bytes) -> pa.Array:
        """Ids of each text, then ``end``: distinct chunks are encoded, the rest is taken by their numbers in Arrow."""
        texts = texts.cast(pa.large_string())
        spans = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1] if len(texts) else np.zeros(1, np.int64)
        data = np.frombuffer(texts.buffers()[2], np.uint8)[spans[0] : spans[-1]].copy() if spans[-1] > spans[0] else np.empty(0, np.uint8)
        spans = spans - spans[0]
        data[data == 10] = 32
        # a chunk starts at a text's start or just after a space, which stays at the end of the one before
        cut = np.zeros(len(data) + 1, bool)
        np.equal(data, 32, out=cut[1:])
        cut[spans] = True
        starts = np.flatnonzero(cut)
        chunks = pa.Array.from_buffers(pa.large_string(), len(starts) - 1, [None, pa.py_buffer(starts), pa.py_buffer(data)]).dictionary_encode()
        ids = self._chunk_ids(chunks.dictionary).take(chunks.indices) if len(chunks) else []
        at = np.frombuffer(ids.buffers()[1], np.int64)[: len(ids) + 1] if len(ids) else np.zeros(1, np.int64)
        bounds = np.ascontiguousarray(at[np.searchsorted(starts, spans)])
        own = pa.Array.from_buffers(pa.large_binary(), len(texts), [None, pa.py_buffer(bounds), ids.buffers()[2] if len(ids) else pa.py_buffer(b"")])
        return pc.binary_join_element_wise(own, pa.scalar(end, pa.large_binary()), pa.scalar(b"", pa.large_binary())).cast(pa.binary())


_TOKENIZERS: dict[str, ChunkTokenizer] = {}


def tokenizer(path: str) -> ChunkTokenizer:
    if path not in _TOKENIZERS:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        _TOKENIZERS[path] = ChunkTokenizer(path)
    return _TOKENIZERS[path]


def tokenize(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", end_id: int = 1) -> DataFrame:
    """doc_id, ids (binary, little-endian 16-bit, with the end id) of every whole text; no shuffle."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = tokenizer(vocabulary_path(vocabulary))
        end = np.array([end_id], "<u2").tobytes()
        for ids, texts in lots(batches, 8_000_000):
            yield pa.RecordBatch.from_arrays([ids, t.lot(texts, end)], ["doc_id", "ids"])

    return id_text(docs).mapInArrow(work, "doc_id long, ids binary")


_SEGMENT_SCHEMA = "slice int, number int, ids_before long, n_ids long, block_ids int, order0 binary, doc_ids binary, doc_lengths binary, payload binary, payload_lengths binary, checksums binary"


def write_token_files(tokens: DataFrame, ids: DataFrame, n_slices: int = 0) -> DataFrame:
    """Segments of ids in ascending doc_id order, written to the shared folder as one table; returns it as read back.

    The ids move once.  ``ids`` is any table with the same doc_id column, from
    which alone the slice bounds come, so texts are tokenized once.
    """
    bounds = id_bounds(ids, slices(n_slices, tokens.sparkSession))
    placed = to_slices(tokens.withColumn("slice", slice_of("doc_id", bounds)), bounds).sortWithinPartitions("slice", "doc_id", "ids")

    def segment(part: int, number: int, before: int, doc_ids: list[int], ids: list[bytes]) -> pa.RecordBatch:
        every = np.frombuffer(b"".join(ids), "<u2")
        length, table, payloads, sums = encode_ids(every)
        row = [part, number, before, len(every), length, table, np.array(doc_ids, "<i8").tobytes(), np.array([len(x) // 2 for x in ids], "<i8").tobytes(), b"".join(payloads), np.array([len(p) for p in payloads], "<i4").tobytes(), np.array(sums, "<u4").tobytes()]
        kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int32()] + [pa.binary()] * 6
        return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, kinds)], [x.split()[0] for x in _SEGMENT_SCHEMA.split(", ")])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, number, before, size = -1, 0, 0, 0
        doc_ids: list[int] = []
        ids: list[bytes] = []
        for b in batches:
            for k in range(b.num_rows):
                doc_id, own, here = (b.column(i)[k].as_py() for i in range(3))
                if doc_ids and (size >= SEGMENT or here != part):
                    yield segment(part, number, before, doc_ids, ids)
                    number, before = number + 1, before + size
                    doc_ids, ids, size = [], [], 0
                if here != part:
                    part, number, before = here, 0, 0
                doc_ids.append(doc_id)
                ids.append(own)
                size += len(own) // 2
        if doc_ids:
            yield segment(part, number, before, doc_ids, ids)

    return stored(placed.select("doc_id", "ids", "slice").mapInArrow(work, _SEGMENT_SCHEMA), "token-files")


def read_token_files(files: DataFrame) -> DataFrame:
    """doc_id, start, ids (binary, little-endian 32-bit) of every document, from the files alone."""
    spark = files.sparkSession
    totals = sorted((r["slice"], r["n"]) for r in files.groupBy("slice").agg(F.sum("n_ids").alias("n")).collect())
    begins, at = [], 0
    for part, n in totals:  # one row a slice
        begins.append((part, at))
        at += n
    offsets = spark.createDataFrame(begins or [(0, 0)], "slice int, begins long")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(b.num_rows):
                x = {name: b.column(i)[k].as_py() for i, name in enumerate(b.schema.names)}
                ends = np.cumsum(np.frombuffer(x["payload_lengths"], "<i4"))
                payloads = [x["payload"][e - n : e] for e, n in zip(ends, np.frombuffer(x["payload_lengths"], "<i4"))]
                ids = decode_ids(x["n_ids"], x["block_ids"], x["order0"], payloads, list(np.frombuffer(x["checksums"], "<u4")))
                lengths = np.frombuffer(x["doc_lengths"], "<i8")
                stops = np.cumsum(lengths)
                starts = x["begins"] + x["ids_before"] + stops - lengths
                yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(x["doc_ids"], "<i8")), pa.array(starts), pa.array([ids[e - n : e].tobytes() for e, n in zip(stops, lengths)], pa.binary())], ["doc_id", "start", "ids"])

    return null_ids(files.join(F.broadcast(offsets), "slice").mapInArrow(work, "doc_id long, start long, ids binary"))


def digests(read: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of what was read back."""
    return read.select("doc_id", "start", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.crc32("ids").alias("ids_crc32"))
