"""Operator 5: similarity join on word shingles with Bayesian candidate pruning.

Documents are sets of hashed five-word shingles.  Equal sets form one class
first.  MinHash values of a class, in bands, give buckets of candidates.  A pair
of candidates compares MinHash values a chunk at a time; with a uniform prior
the posterior of the similarity after m equal values of n is Beta(m+1, n-m+1),
and the pair is dropped as soon as P(similarity >= threshold) falls below
``TOLERANCE``.  Pairs that survive are verified exactly on the sets.

No bucket's pairs are all made.  Every document meets the first member of one of
its buckets, then the first members of the others if they are in another
component by then; the verified links give components.  Then, in buckets that
still hold several components, members outside the largest one meet all of it, in blocks
that are compared inside one task and give one link at most.  Members that this
leaves apart meet one another in the same way, two blocks a task.  A bucket of
near copies so costs a few rows a member, and every candidate pair is either
verified or already inside one component.

The number of links of a document counts all documents with a similarity of the
threshold or more.  Links join documents of one component only, so components
are cut into blocks and each pair of blocks is one small task that counts from a
product of membership matrices; no list of pairs is made.

Edge cases: null, empty and wordless texts are copies of one another.  Texts of
one to four words have one shingle, all their words.  Rows with the same doc_id
count as one document (the text with the least set hash stands for it); all get
its class.  A null doc_id is a document, the least; it stays null, and so does
the class_id of its class.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulenet.llm.common import id_text, null_ids, own_id, pieces, stored, tidy
from rulenet.llm.hashing import MinHash, mix, prefix_sums, spans

WORDS, THRESHOLD = 5, 0.8
ROWS, BANDS = 8, 60
CHUNK = 32
#: A pair is dropped when the posterior probability of reaching the threshold is below this.
TOLERANCE = 1e-6
BLOCK = 256
#: Rounds in which members outside a bucket's largest component meet all of it.
MEETINGS = 2
_WORDS = re.compile(r"\w+").findall
_FAMILY = MinHash(ROWS * BANDS)


def shingle_sets(texts: list[str], words: int = WORDS) -> list[np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text."""
    split = [_WORDS(t.lower()) for t in texts]
    joined = [" ".join(w).encode("utf-8", "surrogatepass") for w in split]
    data = np.frombuffer(b" ".join(joined) + b" ", np.uint8)
    sums = prefix_sums(data)
    ends = np.flatnonzero(data == 32)
    out, at, base = [], 0, 0
    for w, j in zip(split, joined):
        n = len(w)
        if not n:
            out.append(np.empty(0, np.uint64))
            base += 1
            at += 1
            continue
        stops = ends[at : at + n]
        starts = np.empty(n, np.int64)
        starts[0], starts[1:] = base, stops[:-1] + 1
        k = min(words, n)
        out.append(np.unique(spans(sums, starts[: n - k + 1], stops[k - 1 :])))
        at += n
        base += len(j) + 1
    return out


def posterior(m: int, n: int, threshold: float = THRESHOLD) -> float:
    """P(similarity >= threshold) after m equal MinHash values of n, uniform prior."""
    logs = [math.lgamma(n + 2) - math.lgamma(k + 1) - math.lgamma(n + 2 - k) + k * math.log(threshold) + (n + 1 - k) * math.log1p(-threshold) for k in range(m + 1)]
    return min(1.0, math.fsum(map(math.exp, logs)))


def least_equal(size: int, chunk: int = CHUNK, threshold: float = THRESHOLD, tolerance: float = TOLERANCE) -> list[tuple[int, int]]:
    """(values compared, fewest equal ones with which a pair goes on)."""
    return [(n, next(m for m in range(n + 1) if posterior(m, n, threshold) >= tolerance)) for n in range(chunk, size + 1, chunk)]


_STEPS = least_equal(ROWS * BANDS)


def surviving(a: np.ndarray, b: np.ndarray, x: np.ndarray | None = None, y: np.ndarray | None = None) -> np.ndarray:
    """Indices of the pairs that are not dropped: signature rows k of ``a`` and ``b``, or a[x[k]] and b[y[k]]."""
    x = np.arange(len(a)) if x is None else x
    y = np.arange(len(b)) if y is None else y
    live = np.arange(len(x))
    equal = np.zeros(len(x), np.int64)
    before = 0
    for n, least in _STEPS:
        equal[live] += (a[x[live], before:n] == b[y[live], before:n]).sum(1)
        live = live[equal[live] >= least]
        before = n
        if not len(live):
            break
    return live


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    common = len(a) + len(b) - len(np.union1d(a, b))
    return common / (len(a) + len(b) - common)


def _set_hashes(sets: list[np.ndarray]) -> tuple[pa.Array, pa.Array]:
    sums = [(int(s.sum(dtype=np.uint64)), int(mix(s).sum(dtype=np.uint64))) for s in sets]
    return tuple(pa.array([x[k] - (1 << 63) for x in sums], pa.int64()) for k in (0, 1))


def sketches(docs: DataFrame) -> DataFrame:
    """doc_id, n, s1, s2 (hash of the set), bands (array<bigint>) of every row."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, texts in pieces(batches):
            sets = shingle_sets(texts)
            signatures = np.stack([_FAMILY(s) for s in sets])
            grid = signatures.reshape(len(sets), BANDS, ROWS).astype(np.uint64)
            keys = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64) << np.uint64(40), grid.shape[:2]).copy()
            for r in range(ROWS):
                keys = mix(keys * np.uint64(0x9E3779B97F4A7C15) + grid[:, :, r])
            flat = pa.array(keys.view(np.int64).reshape(-1))
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, BANDS * len(sets) + 1, BANDS), pa.int32()), flat)
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([len(s) for s in sets], pa.int64()), *_set_hashes(sets), lists], ["doc_id", "n", "s1", "s2", "bands"])

    return id_text(docs).mapInArrow(tidy("ngram_join", work), "doc_id long, n long, s1 long, s2 long, bands array<long>")


def _full_sets(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """id, signature, hashes of the documents named in ``ids`` (id, and s1, s2 of the text that stands for it)."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for doc_ids, texts in pieces(batches):
            sets = shingle_sets(texts)
            one, two = _set_hashes(sets)
            yield pa.RecordBatch.from_arrays([pa.array(doc_ids, pa.int64()), one, two, pa.array([_FAMILY(s).tobytes() for s in sets], pa.binary()), pa.array([s.tobytes() for s in sets], pa.binary())], ["id", "s1", "s2", "signature", "hashes"])

    chosen = id_text(docs).join(ids.select("id"), F.col("doc_id") == F.col("id"), "left_semi")
    made = chosen.mapInArrow(tidy("ngram_join", work), "id long, s1 long, s2 long, signature binary, hashes binary")
    wanted = ids.select("id", F.col("s1").alias("w1"), F.col("s2").alias("w2"))  # joined by id alone, as duplicates are dropped next
    return made.join(wanted, "id").where("s1 = w1 and s2 = w2").select("id", "signature", "hashes")


def verify(pairs: DataFrame, sets: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """a, b, similarity of the pairs that reach the threshold; prunes first, then counts exactly."""
    one = sets.select(F.col("id").alias("a"), F.col("signature").alias("sa"), F.col("hashes").alias("ha"))
    two = sets.select(F.col("id").alias("b"), F.col("signature").alias("sb"), F.col("hashes").alias("hb"))
    joined = pairs.join(one, "a").join(two, "b").select("a", "b", "sa", "sb", "ha", "hb")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for s in range(0, whole.num_rows, 512):
                b = whole.slice(s, 512)
                left, right = (np.stack([np.frombuffer(x, np.uint32) for x in b.column(c).to_pylist()]) for c in (2, 3))
                rows = []
                for k in surviving(left, right):
                    x, y = (np.frombuffer(b.column(c)[int(k)].as_py(), np.uint64) for c in (4, 5))
                    if min(len(x), len(y)) >= threshold * max(len(x), len(y)) - 1e-9 and (j := jaccard(x, y)) >= threshold - 1e-12:
                        rows.append((b.column(0)[int(k)].as_py(), b.column(1)[int(k)].as_py(), j))
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.int64(), pa.float64()))], ["a", "b", "similarity"])

    return joined.mapInArrow(tidy("ngram_join", work), "a long, b long, similarity double")


def components(edges: DataFrame) -> DataFrame:
    """id, label (least id of its component) of every end of an edge.

    Each round hangs every root on the least root among its neighbours, if that
    is less, follows the parents to their roots by doubling, and keeps the edges
    between different roots only.  A root that hangs on no other gets another
    one below it or stands next to a lesser root in the next round, so the roots
    of unfinished components at least halve in two rounds, whatever the shape
    and the order of ids; the loops end when nothing is left to change.
    """
    between = stored(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "links")
    labels = None
    while True:
        both = between.union(between.select(F.col("b").alias("a"), F.col("a").alias("b")))
        roots = _roots(stored(both.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("id"), F.least("a", "b").alias("label")), "labels"))
        if labels is None:
            labels = roots
        else:
            over = roots.select(F.col("id").alias("via"), F.col("label").alias("further"))
            labels = stored(labels.join(over, labels["label"] == over["via"], "left").select("id", F.coalesce("further", "label").alias("label")), "labels")
        one, two = (roots.select(F.col("id").alias(c), F.col("label").alias("l" + c)) for c in "ab")
        joined = between.join(one, "a").join(two, "b").where("la != lb")
        between = stored(joined.select(F.least("la", "lb").alias("a"), F.greatest("la", "lb").alias("b")).distinct(), "links")
        if not between.limit(1).count():
            return labels


def _roots(parents: DataFrame) -> DataFrame:
    """id, label (its root) from id, label (its parent, never greater; a root is its own): doubling halves every depth."""
    while parents.join(parents.select(F.col("id").alias("via"), F.col("label").alias("further")), F.col("label") == F.col("via")).where("label != further").limit(1).count():
        over = parents.select(F.col("id").alias("via"), F.col("label").alias("further"))
        parents = stored(parents.join(over, F.col("label") == F.col("via")).select("id", F.col("further").alias("label")), "labels")
    return parents


def _outside(tagged: DataFrame) -> DataFrame:
    """key, id, label, largest of the members whose component isn't the largest of their bucket, and the further columns."""
    parts = tagged.groupBy("key", "label").agg(F.count(F.lit(1)).alias("n"))
    mixed = parts.groupBy("key").agg(F.max(F.struct("n", "label")).alias("most"), F.count(F.lit(1)).alias("labels")).where("labels > 1").select("key", F.col("most.label").alias("largest"))
    return tagged.join(mixed, "key").where("label != largest")


def _similarities(sets: list[np.ndarray], rows: np.ndarray, cols: np.ndarray) -> np.ndarray:
    """Exact Jaccard similarities of chosen sets, from products of membership matrices."""
    sizes = np.array([len(s) for s in sets], np.float64)
    every, inverse = np.unique(np.concatenate(sets), return_inverse=True)
    owner = np.repeat(np.arange(len(sets)), sizes.astype(np.int64))
    order = np.argsort(inverse, kind="stable")
    inverse, owner = inverse[order], owner[order]
    common = np.zeros((len(rows), len(cols)))
    for s in range(0, len(every), 4096):
        lo, hi = np.searchsorted(inverse, [s, s + 4096])
        m = np.zeros((len(sets), min(4096, len(every) - s)), np.float32)
        m[owner[lo:hi], inverse[lo:hi] - s] = 1
        common += m[rows] @ m[cols].T
    return common / np.maximum(sizes[rows][:, None] + sizes[cols][None, :] - common, 1)


def _meet_components(asked: DataFrame, labelled: DataFrame, sets: DataFrame, threshold: float) -> DataFrame:
    """a, b: for each (id, label) asked for, one link to each block of the component that has one."""
    sized = labelled.join(asked.select("label").distinct(), "label").join(labelled.groupBy("label").agg(F.count(F.lit(1)).alias("size")), "label")
    blocks = sized.select("id", "label", F.ceil(F.col("size") / BLOCK).cast("int").alias("blocks"))
    home = blocks.select("id", "label", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int").alias("block"), F.lit(0).alias("guest"), F.lit(0).alias("part"))
    guests = asked.join(blocks.select("label", "blocks").distinct(), "label").select("id", "label", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), F.lit(1).alias("guest"))
    # many guests of one block make several tasks of it
    counted = guests.groupBy("label", "block").agg(F.count(F.lit(1)).alias("guests"))
    shares = counted.select("label", "block", F.ceil(F.col("guests") / BLOCK).cast("int").alias("parts"))
    guests = guests.join(shares, ["label", "block"]).select("id", "label", "block", "guest", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int").alias("part"))
    hosts = home.drop("part").join(shares, ["label", "block"]).select("id", "label", "block", "guest", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"))
    full = hosts.unionByName(guests).join(sets.select("id", "hashes"), "id")

    def meet(pdf: pd.DataFrame) -> pd.DataFrame:
        guest = pdf["guest"].to_numpy() == 1
        rows, cols = np.flatnonzero(guest), np.flatnonzero(~guest)
        ids = pdf["id"].to_numpy()
        if not len(rows) or not len(cols):
            return pd.DataFrame({"a": ids[:0], "b": ids[:0]})
        near = _similarities([np.frombuffer(x, np.uint64) for x in pdf["hashes"]], rows, cols)
        best = near.argmax(1)
        good = near[np.arange(len(rows)), best] >= threshold - 1e-9
        return pd.DataFrame({"a": ids[rows[good]], "b": ids[cols[best[good]]]})

    return full.groupBy("label", "block", "part").applyInPandas(meet, "a long, b long")


def _meet_one_another(members: DataFrame, sets: DataFrame, threshold: float) -> DataFrame:
    """a, b: links that join the components within each bucket (key, id, label), found block by block.

    Buckets of the same members are compared once.  A task compares two blocks
    of a bucket and gives no more links than it joins components.
    """
    kinds = members.groupBy("key").agg(F.count(F.lit(1)).alias("size"), F.bit_xor(F.xxhash64("id")).alias("x1"), F.bit_xor(F.xxhash64("id", F.lit(1))).alias("x2"), F.min("label").alias("low"), F.max("label").alias("high"))
    once = kinds.where("low != high").groupBy("size", "x1", "x2").agg(F.min("key").alias("key")).select("key", F.ceil(F.col("size") / BLOCK).cast("int").alias("blocks"))
    placed = members.join(once, "key").withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    paired = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    tasks = paired.select("key", "id", "label", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block")
    full = tasks.join(sets.select("id", "signature", "hashes"), "id")

    def meet(pdf: pd.DataFrame) -> pd.DataFrame:
        ids, label, block = (pdf[c].to_numpy() for c in ("id", "label", "block"))
        rows, cols = np.flatnonzero(block == pdf["i"].iloc[0]), np.flatnonzero(block == pdf["j"].iloc[0])
        x, y = (g.reshape(-1) for g in np.meshgrid(rows, cols, indexing="ij"))
        new = label[x] != label[y]
        if pdf["i"].iloc[0] == pdf["j"].iloc[0]:
            new &= x < y
        x, y = x[new], y[new]
        signatures = np.stack([np.frombuffer(s, np.uint32) for s in pdf["signature"]])
        live = surviving(signatures, signatures, x, y)
        x, y = x[live], y[live]
        links: list[tuple[int, int]] = []
        if len(x):
            left, at_x = np.unique(x, return_inverse=True)
            right, at_y = np.unique(y, return_inverse=True)
            near = _similarities([np.frombuffer(h, np.uint64) for h in pdf["hashes"]], left, right)
            good = near[at_x, at_y] >= threshold - 1e-9
            root = {int(k): int(k) for k in label}

            def top(k: int) -> int:
                while root[k] != k:
                    root[k] = k = root[root[k]]
                return k

            for p, q in zip(x[good].tolist(), y[good].tolist()):
                one, two = top(int(label[p])), top(int(label[q]))
                if one != two:
                    root[two] = one
                    links.append((int(ids[p]), int(ids[q])))
        return pd.DataFrame(links, columns=["a", "b"], dtype="int64")

    return full.groupBy("key", "i", "j").applyInPandas(meet, "a long, b long")


def _count_links(members: DataFrame, sets: DataFrame, threshold: float) -> DataFrame:
    """id, links: documents linked to each class of a component, counted block by block."""
    sized = members.join(members.groupBy("label").agg(F.count(F.lit(1)).alias("size")), "label")
    n_blocks = F.ceil(F.col("size") / BLOCK).cast("int")
    placed = sized.withColumn("n_blocks", n_blocks).withColumn("block", F.pmod(F.xxhash64("id"), F.col("n_blocks")).cast("int"))
    pairs = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("n_blocks") - 1)))
    tasks = pairs.select("id", "copies", "label", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block")
    full = tasks.join(sets.select("id", "hashes"), "id")

    def count(pdf: pd.DataFrame) -> pd.DataFrame:
        sets_ = [np.frombuffer(x, np.uint64) for x in pdf["hashes"]]
        copies = pdf["copies"].to_numpy(np.float64)
        block = pdf["block"].to_numpy()
        rows, cols = np.flatnonzero(block == pdf["i"].iloc[0]), np.flatnonzero(block == pdf["j"].iloc[0])
        linked = _similarities(sets_, rows, cols) >= threshold - 1e-9
        linked &= pdf["id"].to_numpy()[rows][:, None] != pdf["id"].to_numpy()[cols][None, :]
        out = np.zeros(len(pdf))
        out[rows] += linked @ copies[cols]
        if pdf["i"].iloc[0] != pdf["j"].iloc[0]:
            out[cols] += linked.T @ copies[rows]
        return pd.DataFrame({"id": pdf["id"], "links": out.astype(np.int64)})

    parts = full.groupBy("label", "i", "j").applyInPandas(count, "id long, links long")
    return parts.groupBy("id").agg(F.sum("links").alias("links"))


def similarity_classes(docs: DataFrame, threshold: float = THRESHOLD, with_links: bool = True) -> DataFrame:
    """doc_id, class_id (least doc_id of the component), n_links (other documents at the threshold or more)."""
    sketched = stored(sketches(docs), "sketches")
    once = sketched.groupBy("doc_id").agg(F.min(F.struct("s1", "s2", "n")).alias("set")).select("doc_id", "set.s1", "set.s2", "set.n")
    classes = stored(once.groupBy("s1", "s2", "n").agg(F.min("doc_id").alias("id"), F.count(F.lit(1)).alias("copies")), "classes")
    firsts = sketched.join(classes.select("id", "s1", "s2"), (F.col("doc_id") == F.col("id")) & (sketched["s1"] == classes["s1"]) & (sketched["s2"] == classes["s2"]), "left_semi").where("n > 0")
    bands = firsts.select(F.col("doc_id").alias("id"), F.explode("bands").alias("key"))
    shared = bands.groupBy("key").agg(F.min("id").alias("pivot"), F.count(F.lit(1)).alias("size")).where("size > 1").select("key", "pivot")
    members = stored(bands.join(shared, "key"), "buckets")
    chosen = members.select("id").distinct().join(classes.select("id", "s1", "s2"), "id")
    sets = stored(_full_sets(docs, chosen).dropDuplicates(["id"]), "sets")
    nearest = members.groupBy("id").agg(F.min("pivot").alias("pivot")).where("id != pivot")
    done = stored(nearest.select(F.col("id").alias("a"), F.col("pivot").alias("b")), "candidates")
    links = stored(verify(done, sets, threshold).select("a", "b"), "verified")
    labels = components(links)
    # the other first members, where the two are not in one component already
    pivots = members.where("id != pivot").select(F.col("id").alias("a"), F.col("pivot").alias("b")).distinct()
    left = pivots.join(labels.select(F.col("id").alias("a"), F.col("label").alias("la")), "a", "left").join(labels.select(F.col("id").alias("b"), F.col("label").alias("lb")), "b", "left")
    apart = stored(left.where(F.coalesce("la", "a") != F.coalesce("lb", "b")).select("a", "b").join(done, ["a", "b"], "left_anti"), "candidates")
    done = done.union(apart)
    links = links.union(stored(verify(apart, sets, threshold).select("a", "b"), "verified"))
    labels = components(links)
    # buckets that still hold several components: members outside the largest meet all of it, block by block
    for _ in range(MEETINGS):
        tagged = stored(members.select("key", "id").join(labels, "id", "left").select("key", "id", F.coalesce("label", "id").alias("label")), "tagged")
        asked = stored(_outside(tagged).select("id", F.col("largest").alias("label")).distinct(), "asked")
        links = links.union(stored(_meet_components(asked, tagged.select("id", "label").distinct(), sets, threshold), "verified"))
        labels = components(links)
    # what was outside in the last round has met the largest component, not yet one another
    rest = stored(_outside(tagged).select("key", "id").join(labels, "id", "left").select("key", "id", F.coalesce("label", "id").alias("label")), "rest")
    links = links.union(stored(_meet_one_another(rest, sets, threshold), "verified"))
    labels = stored(components(links), "labels")
    grouped = classes.select("s1", "s2", F.col("n").alias("size"), "id", "copies").join(labels, "id", "left").withColumn("label", F.coalesce("label", "id"))
    if with_links:
        joined = grouped.join(_count_links(labels.join(classes.select("id", "copies"), "id"), sets, threshold), "id", "left")
        grouped = joined.withColumn("n_links", F.col("copies") - 1 + F.coalesce("links", F.lit(0).cast("long")))
    else:
        grouped = grouped.withColumn("n_links", F.lit(None).cast("long"))
    return null_ids(_every_row(docs, once, grouped), "doc_id", "class_id")


def _every_row(docs: DataFrame, once: DataFrame, grouped: DataFrame) -> DataFrame:
    rows = id_text(docs).select("doc_id")
    keyed = once.select("doc_id", "s1", "s2").join(grouped.select("s1", "s2", F.col("label").alias("class_id"), "n_links"), ["s1", "s2"])
    return rows.join(keyed.select("doc_id", "class_id", "n_links"), "doc_id")


def one_of_each_class(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The documents, all columns, with the least doc_id of each class; repeated rows of it all stay."""
    classes = similarity_classes(docs, threshold, with_links=False)
    gone = classes.where(~F.col("doc_id").eqNullSafe(F.col("class_id"))).select(own_id(classes).alias("gone")).distinct()
    return docs.join(gone, own_id(docs) == gone["gone"], "left_anti")
