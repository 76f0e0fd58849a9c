"""Operator 9: byte-level BPE encoding and decoding.

Pre-tokens are resolved in two tiers.  First a minimal perfect hash over the
vocabulary finds those that are tokens themselves.  The others are merged from
bytes: a doubly linked list of pieces and a heap of (rank, place) candidates,
so a pre-token of n bytes takes O(n log n).  Each worker remembers pre-tokens
it has met, in a table of bounded size.

Edge cases: null is the empty text, which has no ids and the digest of the
empty string.  A lone surrogate can't occur in Spark strings.  Any text, of any
length, decodes to its own UTF-8 bytes.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections.abc import Iterator
from itertools import chain

import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame

from rulenet.llm.common import KEPT, id_text, null_ids, pieces, tidy, vocabulary_path

#: Pre-tokens remembered by a worker before it starts afresh.
REMEMBERED = 400_000


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


class PerfectHash:
    """Minimal perfect hash of byte strings: as many slots as keys, two probes a lookup.

    Keys fall into buckets by the hash's low part.  A bucket with several keys
    gets the first displacement that sends all of them to free slots, largest
    buckets first; a bucket with one key then takes any free slot, written as a
    negative number.
    """

    def __init__(self, ranks: dict[bytes, int]):
        self.n = max(1, len(ranks))
        self.n_buckets = self.n // 3 + 1
        buckets: dict[int, list[tuple[int, bytes]]] = {}
        for key in ranks:
            h = xxhash.xxh3_64_intdigest(key)
            buckets.setdefault(h % self.n_buckets, []).append((h, key))
        self.moves = [0] * self.n_buckets
        self.keys: list[bytes | None] = [None] * self.n
        self.values = [-1] * self.n
        free = bytearray(b"\1") * self.n
        for b, members in sorted(buckets.items(), key=lambda x: -len(x[1])):
            if len(members) == 1:
                break
            d = 1
            while True:
                slots = [self._slot(h, d) for h, _ in members]
                if len(set(slots)) == len(slots) and all(free[s] for s in slots):
                    break
                d += 1
            self.moves[b] = d
            for s, (_, key) in zip(slots, members):
                free[s], self.keys[s], self.values[s] = 0, key, ranks[key]
        left = iter([s for s in range(self.n) if free[s]])
        for b, members in buckets.items():
            if len(members) == 1:
                s = next(left)
                self.moves[b], self.keys[s], self.values[s] = -1 - s, members[0][1], ranks[members[0][1]]

    def _slot(self, h: int, d: int) -> int:
        return ((h >> 17) * (2 * d + 1) ^ (h >> 9) + d) % self.n

    def get(self, key: bytes) -> int:
        """The key's value, or -1."""
        h = xxhash.xxh3_64_intdigest(key)
        d = self.moves[h % self.n_buckets]
        s = -1 - d if d < 0 else self._slot(h, d)
        return self.values[s] if self.keys[s] == key else -1


def merge_bytes(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of a pre-token: neighbours of lowest rank merge first, leftmost on a tie."""
    n = len(word)
    ends = list(range(1, n + 1))  # a piece is word[start:ends[start]]; 0 marks one merged away
    before = list(range(-1, n - 1))
    rank = ranks.get
    heap = [(r, i, i + 2) for i in range(n - 1) if (r := rank(word[i : i + 2])) is not None]
    heapq.heapify(heap)
    while heap:
        _, i, stop = heapq.heappop(heap)
        middle = ends[i]
        if not middle or middle >= stop or middle >= n or ends[middle] != stop:
            continue  # one of the two has changed since
        ends[i], ends[middle] = stop, 0
        if stop < n:
            before[stop] = i
            after = ends[stop]
            if (r := rank(word[i:after])) is not None:
                heapq.heappush(heap, (r, i, after))
        p = before[i]
        if p >= 0 and (r := rank(word[p:stop])) is not None:
            heapq.heappush(heap, (r, p, stop))
    out, i = [], 0
    while i < n:
        out.append(ranks[word[i : ends[i]]])
        i = ends[i]
    return out


class _Memory(dict):
    """Pre-token -> ids; fills itself."""

    def __init__(self, codec: ByteBpe):
        super().__init__()
        self.codec = codec

    def __missing__(self, token: str) -> tuple[int, ...]:
        self[token] = ids = tuple(self.codec.encode_piece(token.encode("utf-8")))
        return ids


class ByteBpe:
    """Encoder and decoder for a rank file and a pre-token pattern."""

    def __init__(self, path: str, pattern: str):
        self.ranks = read_ranks(path)
        self.table = PerfectHash(self.ranks)
        self.split = regex.compile(pattern).findall
        self.bytes_of = [b""] * (max(self.ranks.values(), default=-1) + 1)
        for key, i in self.ranks.items():
            self.bytes_of[i] = key
        self.decimal = list(map(str, range(len(self.bytes_of))))
        self.memory = _Memory(self)

    def encode_piece(self, word: bytes) -> list[int]:
        whole = self.table.get(word)
        return [whole] if whole >= 0 else merge_bytes(word, self.ranks)

    def encode(self, text: str) -> list[int]:
        if len(self.memory) > REMEMBERED:
            self.memory.clear()
        return list(chain.from_iterable(map(self.memory.__getitem__, self.split(text))))

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))


_CODECS: dict[tuple[str, str], ByteBpe] = {}


def forget() -> None:
    """Empty the workers' memories of pre-tokens."""
    for c in _CODECS.values():
        c.memory.clear()


KEPT["byte_bpe"] = forget


def codec(path: str, pattern: str) -> ByteBpe:
    """One codec a worker process and file."""
    key = (path, pattern)
    if key not in _CODECS:
        _CODECS[key] = ByteBpe(path, pattern)
    return _CODECS[key]


def _source(name: str) -> tuple[str, str]:
    from rulenet import _tokenizer_assets

    return vocabulary_path(name), _tokenizer_assets.PATTERN


def encode_documents(docs: DataFrame, vocabulary: str = "byte_bpe_50k.tiktoken") -> DataFrame:
    """doc_id, ids (array<int>) of every whole text; no shuffle."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(*_source(vocabulary))
        for ids, texts in pieces(batches):
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([c.encode(t) for t in texts], pa.list_(pa.int32()))], ["doc_id", "ids"])

    return null_ids(id_text(docs).mapInArrow(tidy("byte_bpe", work), "doc_id long, ids array<int>"))


def decode_documents(encoded: DataFrame, vocabulary: str = "byte_bpe_50k.tiktoken") -> DataFrame:
    """doc_id, content (binary) from doc_id, ids."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(*_source(vocabulary))
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([c.decode(x or []) for x in b.column(1).to_pylist()], pa.binary())], ["doc_id", "content"])

    return encoded.select("doc_id", "ids").mapInArrow(tidy("byte_bpe", work), "doc_id long, content binary")


def round_trip(docs: DataFrame, vocabulary: str = "byte_bpe_50k.tiktoken") -> DataFrame:
    """Encode and decode every text in one pass; digests of the ids and of the decoded bytes."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(*_source(vocabulary))
        for doc_ids, texts in pieces(batches):
            counts, of_ids, of_bytes = [], [], []
            for text in texts:
                ids = c.encode(text)
                counts.append(len(ids))
                of_ids.append(hashlib.sha256(" ".join(map(c.decimal.__getitem__, ids)).encode("ascii")).hexdigest())
                of_bytes.append(hashlib.sha256(c.decode(ids)).hexdigest())
            yield pa.RecordBatch.from_arrays([pa.array(doc_ids, pa.int64()), pa.array(counts, pa.int64()), pa.array(of_ids, pa.string()), pa.array(of_bytes, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return null_ids(id_text(docs).mapInArrow(tidy("byte_bpe", work), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"))
