"""Operator 8: benchmark decontamination by BM25 retrieval and overlap check.

The benchmark's items form an inverted index with postings in blocks.  A
posting holds the term's BM25 impact divided by the item's score against
itself, so one threshold serves all items.  Every document is read as
overlapping passages, each of which is a query.  An item's most common terms,
``SLACK`` of its score at most, can't bring it to the threshold alone; its other
terms' impacts are summed for all passages of a lot at once, and only passages
where such a sum and the slack reach the threshold for some item go on to
block-max WAND.  The sums count a repeated word each time, so they are bounds.  Every item at or above the threshold is then verified: the
share of word trigrams of its question part and of its answer part that the
passage holds.

The index is built in parts of at most ``PART_CHARS`` characters of items, so
what is broadcast is bounded; documents are read once a part.

Edge cases: null and empty documents and items match nothing.  Items of fewer
than ``min_words`` words match where all their words stand in a row.  Passages are twice as
long as the part's longest item, so an item always lies whole in one.  Repeated
items are reported each.  No documents or no items: no rows.  Null ids of
documents and items stay null in the result; rows are judged by their own text,
repeated ones and those that share a doc_id too.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from rulenet.llm.common import NULL_ID, id_text, null_ids, pieces, tidy

PART_CHARS = 8_000_000
K1, B = 1.2, 0.75
BLOCK = 16
#: Share of an item's score that its most common terms may make up to be left out of the first bound.
SLACK = 0.15
_WORDS = re.compile(r"\w+").findall


def words_of(text: str) -> list[str]:
    return _WORDS(text.lower())


def _grams(words: list[str]) -> set[tuple[str, ...]]:
    n = min(3, len(words))
    return {tuple(words[i : i + n]) for i in range(len(words) - n + 1)} if n else set()


def question_and_answer(text: str) -> tuple[list[str], list[str]]:
    """The last sentence is the answer; without another, the last two fifths of the words."""
    whole = words_of(text)
    sentences = [s for s in map(words_of, re.split(r"(?<=[.!?])\s+|\n", text)) if s]
    n = len(sentences[-1]) if len(sentences) > 1 else 0
    if not 3 <= n <= len(whole) - 3:
        n = max(1, 2 * len(whole) // 5)
    return whole[: len(whole) - n], whole[len(whole) - n :]


class ItemIndex:
    """Inverted index of items with impacts relative to an item's own score."""

    def __init__(self, items: list[tuple[int, str]], min_words: int = 8):
        self.items = [(i, words_of(t), *map(_grams, question_and_answer(t))) for i, t in items if len(words_of(t or "")) >= min_words]
        self.short: dict[tuple[str, ...], list[int]] = {}
        for i, t in items:
            if 0 < len(w := words_of(t or "")) < min_words:
                self.short.setdefault(tuple(w), []).append(i)
        self.short_sizes = sorted({len(w) for w in self.short})
        self.longest = max((len(x[1]) for x in self.items), default=1)
        n = len(self.items)
        df = Counter(w for x in self.items for w in set(x[1]))
        idf = {w: math.log(1 + (n - d + 0.5) / (d + 0.5)) for w, d in df.items()}
        mean = sum(len(x[1]) for x in self.items) / max(1, n)
        self.term_of = {w: k for k, w in enumerate(df)}
        self.postings: list[list[tuple[int, float]]] = [[] for _ in df]
        for k, x in enumerate(self.items):
            tf = Counter(x[1])
            impact = {w: idf[w] * c * (K1 + 1) / (c + K1 * (1 - B + B * len(x[1]) / mean)) for w, c in tf.items()}
            own = sum(impact.values())
            for w, v in impact.items():
                self.postings[self.term_of[w]].append((k, v / own))
        self.block_max = [[max(v for _, v in p[s : s + BLOCK]) for s in range(0, len(p), BLOCK)] for p in self.postings]
        self.most = np.array([max(b) for b in self.block_max] + [0.0])  # the last: no such term
        self._set_bounds(df)

    def _set_bounds(self, df: Counter) -> None:
        """Postings of the terms outside each item's slack, as flat arrays by term, and each item's slack."""
        by_item: list[list[tuple[int, int, float]]] = [[] for _ in self.items]
        for (w, t), p in zip(self.term_of.items(), self.postings):
            for k, v in p:
                by_item[k].append((-df[w], t, v))
        self.slack = np.zeros(len(self.items) + 1)
        kept: list[tuple[int, int, float]] = []
        for k, terms in enumerate(by_item):
            for _, t, v in sorted(terms):
                if self.slack[k] + v <= SLACK:
                    self.slack[k] += v
                else:
                    kept.append((t, k, v))
        kept.sort()
        self.first = np.searchsorted(np.array([t for t, _, _ in kept], np.int64), np.arange(len(self.term_of) + 2))
        self.bound_item = np.array([k for _, k, _ in kept], np.int64)
        self.bound_value = np.array([v for _, _, v in kept])

    def passages(self, terms: np.ndarray, lengths: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
        """(document, passage number) of the passages that some item's bound lets through."""
        stride = self.longest
        n_passages = np.maximum(1, -(-(lengths - stride) // stride))
        base = np.concatenate([[0], np.cumsum(n_passages)])
        counts = np.diff(self.first)[terms]
        at = np.flatnonzero(counts)
        doc = np.repeat(np.arange(len(lengths)), lengths)[at]
        place = (at - np.concatenate([[0], np.cumsum(lengths)])[doc]) // stride
        keys, values = [], []
        for number in (place, place - 1):  # a word lies in two passages, save at the ends
            good = np.flatnonzero((number >= 0) & (number < n_passages[doc]))
            c = counts[at[good]]
            offset = np.arange(int(c.sum())) - np.repeat(np.cumsum(c) - c, c)
            which = np.repeat(self.first[terms[at[good]]], c) + offset
            keys.append(np.repeat(base[doc[good]] + number[good], c) * (len(self.items) + 1) + self.bound_item[which])
            values.append(self.bound_value[which])
        key, value = np.concatenate(keys), np.concatenate(values)
        if not len(key):
            return key, key
        order = np.argsort(key, kind="stable")
        key = key[order]
        edge = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
        sums = np.add.reduceat(value[order], edge)
        passage, item = np.divmod(key[edge], len(self.items) + 1)
        hit = np.unique(passage[sums + self.slack[item] >= threshold - 1e-6])
        d = np.searchsorted(base, hit, "right") - 1
        return d, hit - base[d]

    def search(self, terms: list[int], threshold: float) -> list[tuple[int, float]]:
        """Items that score ``threshold`` or more for the distinct terms: block-max WAND."""
        cursors = [[self.postings[t][0][0], 0, t] for t in terms]  # item at the cursor, place, term
        found = []
        while True:
            cursors.sort()
            bound, pivot = 0.0, -1
            for c, (_, _, t) in enumerate(cursors):
                bound += self.most[t]
                if bound >= threshold - 1e-9:
                    pivot = c
                    break
            if pivot < 0:
                return found
            item = cursors[pivot][0]
            while pivot + 1 < len(cursors) and cursors[pivot + 1][0] == item:
                pivot += 1
            block_bound, border = 0.0, math.inf
            for c in cursors[: pivot + 1]:
                p, place = self.postings[c[2]], c[1]
                while place // BLOCK + 1 < len(self.block_max[c[2]]) and p[min(len(p), (place // BLOCK + 1) * BLOCK) - 1][0] < item:
                    place = (place // BLOCK + 1) * BLOCK  # shallow move: the block that may hold the item
                block_bound += self.block_max[c[2]][place // BLOCK]
                border = min(border, p[min(len(p), (place // BLOCK + 1) * BLOCK) - 1][0] + 1)
            if block_bound < threshold - 1e-9:
                ahead = min([border] + [c[0] for c in cursors[pivot + 1 : pivot + 2]])
                target = max(ahead, item + 1)
            elif cursors[0][0] == item:
                score = sum(self.postings[t][place][1] for _, place, t in cursors[: pivot + 1])
                if score >= threshold - 1e-9:
                    found.append((item, float(score)))
                target = item + 1
            else:
                target = item
            left = []
            for c in cursors:
                if c[0] < target:
                    p, place = self.postings[c[2]], c[1]
                    while place < len(p) and p[place][0] < target:
                        place += 1
                    if place == len(p):
                        continue
                    c[0], c[1] = p[place][0], place
                left.append(c)
            cursors = left
            if not cursors:
                return found

    def verify(self, item: int, grams: set[tuple[str, ...]]) -> tuple[float, float]:
        _, _, question, answer = self.items[item]
        return tuple(len(part & grams) / len(part) if part else 1.0 for part in (question, answer))


def _lot_matches(index: ItemIndex, ids: list[int], texts: list[str], threshold: float, overlap: float) -> list[tuple]:
    split = [words_of(t) for t in texts]
    found = _short_matches(index, ids, split)
    if not index.items:
        return found
    lengths = np.array([len(w) for w in split])
    if not lengths.sum():
        return []
    get, none = index.term_of.get, len(index.term_of)
    terms = np.array([get(w, none) for words in split for w in words], np.int64)
    begins = np.concatenate([[0], np.cumsum(lengths)])
    best: dict[tuple[int, int], tuple] = {}
    for doc, number in zip(*(x.tolist() for x in index.passages(terms, lengths, threshold))):
        s = number * index.longest
        e = min(s + 2 * index.longest, int(lengths[doc]))
        here = np.unique(terms[begins[doc] + s : begins[doc] + e])
        hits = index.search([t for t in here.tolist() if t != none], threshold)
        grams = _passage_grams(split[doc][s:e]) if hits else set()
        for item, score in hits:
            q, a = index.verify(item, grams)
            if q >= overlap and a >= overlap and ((doc, item) not in best or score > best[doc, item][4]):
                best[doc, item] = (ids[doc], index.items[item][0], s, e, score, q, a)
    return found + list(best.values())


def _short_matches(index: ItemIndex, ids: list[int], split: list[list[str]]) -> list[tuple]:
    """The first exact, contiguous match of each short item in each document."""
    found = []
    for doc_id, words in zip(ids, split):
        seen = set()
        for n in index.short_sizes:
            for s in range(len(words) - n + 1):
                key = tuple(words[s : s + n])
                if key in index.short and key not in seen:
                    seen.add(key)
                    found += [(doc_id, item, s, s + n, 1.0, 1.0, 1.0) for item in index.short[key]]
    return found


def _passage_grams(words: list[str]) -> set[tuple[str, ...]]:
    return {tuple(words[i : i + n]) for n in (1, 2, 3) for i in range(len(words) - n + 1)}


_OUT = "doc_id long, item_id long, first_word long, end_word long, score double, question_overlap double, answer_overlap double"


def _parts(items: DataFrame) -> list[list[tuple[int, str]]]:
    """The items in lots of bounded size, each fetched by itself."""
    rows = items.select(F.coalesce(F.col("item_id").cast("long"), F.lit(NULL_ID)).alias("item_id"), F.coalesce("text", F.lit("")).alias("text"))
    total = rows.agg(F.sum(F.char_length("text")).alias("n")).first()["n"] or 0
    n = -(-total // PART_CHARS)
    if n <= 1:
        return [[(r["item_id"], r["text"]) for r in rows.collect()]]
    return [[(r["item_id"], r["text"]) for r in rows.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k).collect()] for k in range(n)]


def contaminated(docs: DataFrame, items: DataFrame, threshold: float = 0.5, overlap: float = 0.5, min_words: int = 8) -> DataFrame:
    """One row for each document and item of which a passage holds question and answer."""
    spark = docs.sparkSession
    rows, out = id_text(docs), None
    for part in _parts(items):
        index = ItemIndex(sorted(part), min_words)
        if not index.items and not index.short:
            continue
        held = spark.sparkContext.broadcast(index)

        def work(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            names = [x.split()[0] for x in _OUT.split(", ")]
            kinds = [pa.int64()] * 4 + [pa.float64()] * 3
            for ids, texts in pieces(batches):
                found = _lot_matches(held.value, ids, texts, threshold, overlap)
                if found:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found), kinds)], names)

        one = rows.mapInArrow(tidy("decontamination", work), _OUT)
        out = one if out is None else out.unionByName(one)
    return null_ids(out, "doc_id", "item_id") if out is not None else spark.createDataFrame([], _OUT)


def without_contaminated(docs: DataFrame, items: DataFrame, threshold: float = 0.5, overlap: float = 0.5, min_words: int = 8) -> DataFrame:
    """The documents, all columns, that hold no benchmark item; each row is judged by its own text and texts don't move."""
    out, position = docs, docs.columns.index("text")
    for part in _parts(items):
        index = ItemIndex(sorted(part), min_words)
        if not index.items and not index.short:
            continue
        held = docs.sparkSession.sparkContext.broadcast(index)

        def work(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            for b in batches:
                keep = np.ones(b.num_rows, bool)
                numbers = pa.RecordBatch.from_arrays([pa.array(np.arange(b.num_rows)), b.column(position)], ["row", "text"])
                for rows, texts in pieces([numbers]):
                    keep[[found[0] for found in _lot_matches(held.value, rows, texts, threshold, overlap)]] = False
                yield b.filter(pa.array(keep))

        out = out.mapInArrow(tidy("decontamination", work), StructType(docs.schema.fields))
    return out
