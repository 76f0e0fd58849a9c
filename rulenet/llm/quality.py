"""Operator 3: ordinal cumulative-link regression on graded ratings.

One weight vector over hashed text features is shared by all grades; ordered
thresholds t_1 < t_2 < ... cut its line: P(grade >= k) = s(w.x - t_k).  From it
come the expected grade and the tail probability that selection uses.

Features are hashed n-grams of the text and of its shape (runs of letters,
capitals, digits, spaces and each other sign) with square-root scaling, and the
share of repeated stretches.  The fit uses ``MAX_LABELLED`` labelled rows at
most (the first by a hash of the id), is convex up to the thresholds' order and
runs on the driver over that bounded sample.

Edge cases: null and empty texts have the features of no content; with fewer
than two grades among the labels nothing can be told apart and every document
is selected.  Labels that are null, or of a null doc_id, are left out.  A row is
scored by its own text alone, whatever its doc_id, which may be null; a label
of a doc_id with several texts counts for each.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulenet.llm.common import id_text, null_ids, pieces, tidy

#: Most labelled rows that are fitted.
MAX_LABELLED = 5_000
SHAPE_DIMS, TEXT_DIMS, REPEAT_DIMS = 1024, 512, 32
DIMS = SHAPE_DIMS + TEXT_DIMS + REPEAT_DIMS

_CLASS = np.arange(256, dtype=np.uint8)
_CLASS[ord("a") : ord("z") + 1] = 1
_CLASS[128:] = 1
_CLASS[ord("A") : ord("Z") + 1] = 2
_CLASS[ord("0") : ord("9") + 1] = 3


def _hashed(codes: np.ndarray, n: int, dims: int) -> np.ndarray:
    if len(codes) < n:
        return np.zeros(dims, np.float32)
    h = np.zeros(len(codes) - n + 1, np.uint32)
    for k in range(n):
        h = h * np.uint32(0x01000193) + codes[k : len(codes) - n + 1 + k].astype(np.uint32) + np.uint32(1)
    h ^= h >> np.uint32(15)
    h *= np.uint32(0x2C1B3C6D)
    h ^= h >> np.uint32(13)
    return np.bincount(h & np.uint32(dims - 1), minlength=dims).astype(np.float32)


def features(text: str) -> np.ndarray:
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    out = np.zeros(DIMS, np.float32)
    if not len(raw):
        return out
    shape = _CLASS[raw]
    new = np.empty(len(shape), bool)
    new[0] = True
    np.not_equal(shape[1:], shape[:-1], out=new[1:])
    at = np.flatnonzero(new)
    runs = shape[at]
    out[:SHAPE_DIMS] = _hashed(runs, 3, SHAPE_DIMS) + _hashed(runs, 5, SHAPE_DIMS)
    out[SHAPE_DIMS : SHAPE_DIMS + TEXT_DIMS] = _hashed(raw, 3, TEXT_DIMS)
    for part in (slice(0, SHAPE_DIMS), slice(SHAPE_DIMS, SHAPE_DIMS + TEXT_DIMS)):
        total = out[part].sum()
        if total:
            out[part] = np.sqrt(out[part] / total)
    if len(raw) >= 12:
        starts = at[at < len(raw) - 11]
        h = np.zeros(len(starts), np.uint64)
        for k in range(12):
            h = h * np.uint64(0x100000001B3) + raw[starts + k]
        fresh = len(np.unique(h)) / max(1, len(h)) if len(h) else 1.0
        out[SHAPE_DIMS + TEXT_DIMS + min(REPEAT_DIMS // 2 - 1, int(fresh * REPEAT_DIMS / 2))] = 1.0
    out[DIMS - 1 - min(15, len(raw).bit_length() // 2)] = 1.0
    return out


class OrdinalModel:
    """Shared weights and ordered thresholds."""

    def __init__(self, weights: np.ndarray, thresholds: np.ndarray):
        self.weights, self.thresholds = weights, thresholds

    def tails(self, x: np.ndarray) -> np.ndarray:
        """P(grade >= 1), P(grade >= 2), ... for rows of features."""
        z = (x @ self.weights)[:, None] - self.thresholds[None, :]
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def fit(x: np.ndarray, grades: np.ndarray, steps: int = 300, ridge: float = 1e-4, rate: float = 0.1) -> OrdinalModel:
    """Maximum likelihood of the cumulative-link model by Adam on the whole sample."""
    n_cuts = int(grades.max()) if len(grades) else 0
    if n_cuts < 1 or len(np.unique(grades)) < 2:
        return OrdinalModel(np.zeros(x.shape[1], np.float32), np.full(max(1, n_cuts), -30.0))
    w = np.zeros(x.shape[1], np.float32)
    shares = np.array([(grades >= k).mean() for k in range(1, n_cuts + 1)]).clip(1e-3, 1 - 1e-3)
    t = np.sort(-np.log(shares / (1 - shares)))
    m_w, v_w, m_t, v_t = np.zeros_like(w), np.zeros_like(w), np.zeros_like(t), np.zeros_like(t)
    for step in range(1, steps + 1):
        edges = np.concatenate([[-np.inf], t, [np.inf]])  # grade g lies between edges g and g + 1
        z = x @ w
        low = 1 / (1 + np.exp(-np.clip(z - edges[grades], -30, 30)))
        high = 1 / (1 + np.exp(-np.clip(z - edges[grades + 1], -30, 30)))
        low[grades == 0], high[grades == n_cuts] = 1.0, 0.0
        mass = np.maximum(low - high, 1e-9)
        d_low, d_high = low * (1 - low) / mass, high * (1 - high) / mass
        g_z = (d_low - d_high) / len(z)
        g_w = -(x.T @ g_z.astype(np.float32)) + ridge * w
        g_t = np.array([(d_low[grades == k].sum() - d_high[grades == k - 1].sum()) / len(z) for k in range(1, n_cuts + 1)])
        for g, m, v, p in ((g_w, m_w, v_w, w), (g_t, m_t, v_t, t)):
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            p -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        t.sort()
    return OrdinalModel(w, t)


def graded(labels: DataFrame) -> DataFrame:
    """doc_id, grade of the labels table: 0 poor, 1 good but toxic, 2 good and clean."""
    q, x = F.col("quality"), F.col("toxic")
    grade: Column = F.when(q == 0, 0).when(q.isNotNull() & (F.coalesce(x, F.lit(0)) == 1), 1).when(q.isNotNull(), 2)
    return labels.select(F.col("doc_id").cast("long").alias("doc_id"), grade.alias("grade")).where("grade is not null")


def train(docs: DataFrame, grades: DataFrame, limit: int = MAX_LABELLED, folds: tuple[int, ...] = (0, 1, 3)) -> OrdinalModel:
    """Fit on at most ``limit`` graded rows whose crc32(doc_id) mod 4 is in ``folds``."""
    usable = grades.where((F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4).isin(*folds))
    chosen = usable.orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit)
    rows = id_text(docs).join(F.broadcast(chosen), "doc_id").select("text", "grade")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([features(t).astype(np.float16).tobytes() for t in b.column(0).to_pylist()], pa.binary()), b.column(1)], ["x", "grade"])

    got = rows.mapInArrow(tidy("quality", work), "x binary, grade int").toArrow()
    n = got.num_rows
    x = np.frombuffer(b"".join(got.column(0).to_pylist()), np.float16).astype(np.float32).reshape(n, DIMS) if n else np.zeros((0, DIMS), np.float32)
    return fit(x, np.array(got.column(1).to_pylist(), np.int64))


def score_documents(docs: DataFrame, model: OrdinalModel, tail: int = 1, least: float = 0.5) -> DataFrame:
    """doc_id, expected_grade, tail_probability (of grade >= ``tail``), selected; no shuffle."""
    at = min(tail, len(model.thresholds)) - 1

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, texts in pieces(batches):
            tails = model.tails(np.stack([features(t) for t in texts]))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(tails.sum(1).astype(np.float64)), pa.array(tails[:, at].astype(np.float64)), pa.array(tails[:, at] >= least)], ["doc_id", "expected_grade", "tail_probability", "selected"])

    return null_ids(id_text(docs).mapInArrow(tidy("quality", work), "doc_id long, expected_grade double, tail_probability double, selected boolean"))


def select_documents(docs: DataFrame, model: OrdinalModel, tail: int = 1, least: float = 0.5) -> DataFrame:
    """The documents, all columns, whose tail probability is ``least`` or more; texts stay where they are."""
    from pyspark.sql.types import StructType

    at = min(tail, len(model.thresholds)) - 1
    position = docs.columns.index("text")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = b.column(position)
            keep: list[bool] = []
            for s in range(0, b.num_rows, 256):
                lot = [t or "" for t in texts.slice(s, 256).to_pylist()]
                keep.extend((model.tails(np.stack([features(t) for t in lot]))[:, at] >= least).tolist())
            yield b.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(tidy("quality", work), StructType(docs.schema.fields))
