"""The ten operators against brute force, libraries or held-out labels."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest

from rulenet import _tokenizer_assets as P

SMALL, MEDIUM = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


def frame(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string")


@pytest.fixture(scope="module")
def small(spark):
    return spark.read.parquet(f"{SMALL}/documents.parquet")


@pytest.fixture(scope="module")
def texts(small):
    return {r["doc_id"]: r["text"] or "" for r in small.select("doc_id", "text").collect()}


def odd_rows():
    words = ["alpha", "beta", "gamma", "delta", "epsilon", "zeta", "eta", "theta"]
    rng = random.Random(3)
    long_text = " ".join(rng.choice(words) for _ in range(20_000))
    shared = " ".join(f"w{i}" for i in range(60))
    return [(5, None), (1, ""), (9, long_text), (2, shared + " one"), (3, "start " + shared), (4, shared + " one"), (7, "Σ ñé   x\r\n\ty <|endoftext|> 'll"), (8, "aaaa" * 200), (12, "a\n\n\nb"), (10, "a")]


# operator 1


def test_fingerprints_against_brute_force(spark, texts, small):
    from rulenet.llm import lz_fingerprint as L

    for docs, known in ((small, texts), (frame(spark, odd_rows()), {i: t or "" for i, t in odd_rows()})):
        got = {r["doc_id"]: r for r in L.compare_with_edit(docs).collect()}
        ids = sorted(known)
        assert sorted(got) == ids
        for k, i in enumerate(ids):
            text, following = known[i], known[ids[(k + 1) % len(ids)]]
            changed = L.edited(text, following)
            assert got[i]["n_chars"] == len(text)
            assert got[i]["edited_sha256"] == hashlib.sha256(changed.encode()).hexdigest()
            a, b, c = L.fingerprint(text), L.fingerprint(changed), L.fingerprint(following)
            assert got[i]["fingerprint"] == L.text_form(a) and got[i]["edited_fingerprint"] == L.text_form(b)
            assert got[i]["near_edited"] == L.likeness(a, b) and got[i]["near_next"] == L.likeness(a, c)
    assert L.likeness(L.fingerprint("abc" * 50), L.fingerprint("abc" * 50)) == 1.0


def test_bottom_k_estimates_jaccard():
    from rulenet.llm import lz_fingerprint as L

    rng = np.random.default_rng(0)
    values = [int(x) for x in rng.integers(1, 1 << 60, 6000)]
    a, b = set(values[:4000]), set(values[2000:])
    assert abs(L.likeness(L.sketch(a), L.sketch(b)) - 1 / 3) < 0.15


def test_empty_tables(spark):
    from rulenet.llm import byte_bpe, decontamination, line_dedup, lz_fingerprint, ngram_join, quality, suffix_dedup, token_files, toxicity, unit_dedup

    none = frame(spark, [])
    items = spark.createDataFrame([(1, "one two three four five six seven eight nine ten")], "item_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert lz_fingerprint.compare_with_edit(none).count() == 0
    assert suffix_dedup.dedup_substrings(none).count() == 0
    assert line_dedup.dedup_lines(none).count() == 0
    assert ngram_join.similarity_classes(none).count() == 0
    assert unit_dedup.dedup_units(none).count() == 0
    assert decontamination.contaminated(none, items).count() == 0
    assert decontamination.contaminated(frame(spark, odd_rows()), items.limit(0)).count() == 0
    assert byte_bpe.round_trip(none).count() == 0
    assert token_files.read_token_files(token_files.write_token_files(token_files.tokenize(none), none)).count() == 0
    model = quality.train(none, quality.graded(labels))
    assert quality.score_documents(frame(spark, odd_rows()), model).where("selected").count() == len(odd_rows())
    scorer = toxicity.train(none, labels)
    assert [r["score"] for r in toxicity.score_documents(frame(spark, [(1, None), (2, "x")]), scorer).collect()] == [0.0, 0.0]


# operator 2


def brute_repeats(known, length):
    seen, gone = set(), {}
    for i in sorted(known):
        raw = known[i].encode()
        mask = np.zeros(len(raw), bool)
        for s in range(len(raw) - length + 1):
            w = raw[s : s + length]
            if w in seen:
                mask[s : s + length] = True
            seen.add(w)
        gone[i] = mask
    return gone


@pytest.mark.parametrize("budget", [64_000_000, 500])
def test_substring_dedup_against_brute_force(spark, texts, small, budget):
    from rulenet.llm import suffix_dedup as S

    for docs, known, length, gram in ((small, texts, 100, 32), (frame(spark, odd_rows()), {i: t or "" for i, t in odd_rows()}, 100, 32), (frame(spark, odd_rows()), {i: t or "" for i, t in odd_rows()}, 20, 8)):
        want = brute_repeats(known, length)
        rows = S.dedup_substrings(docs, length, gram, budget).collect()
        assert len(rows) == len(known)
        for r in rows:
            raw, mask = np.frombuffer(known[r["doc_id"]].encode(), np.uint8), want[r["doc_id"]]
            edges = np.diff(np.concatenate([[0], mask.astype(int), [0]]))
            assert (r["n_bytes"], r["n_removed"], r["n_spans"]) == (len(raw), mask.sum(), (edges == 1).sum()), r["doc_id"]
            assert r["kept_sha256"] == hashlib.sha256(raw[~mask].tobytes()).hexdigest()


def sorted_by_force(raw, cap):
    order = sorted(range(len(raw)), key=lambda i: (raw[i : i + cap], i))
    shared = [0]
    for a, b in zip(order, order[1:]):
        x, y = raw[a : a + cap], raw[b : b + cap]
        shared.append(next((d for d in range(min(len(x), len(y))) if x[d] != y[d]), min(len(x), len(y))))
    return order, shared


@pytest.mark.parametrize(("step", "small"), [(1 << 16, 1 << 19), (16, 0), (4, 5)])
def test_induced_sort_against_sorting(monkeypatch, step, small):
    """Whole recursion (small = 0) and its end in memory, with queues and arrays in memory and in scratch files."""
    from rulenet.llm import induced_sort as I

    monkeypatch.setattr(I, "STEP", step)
    monkeypatch.setattr(I, "SMALL", small)
    rng = np.random.default_rng(5)
    words = [rng.integers(97, 123, int(rng.integers(2, 9))).astype(np.uint8) for _ in range(30)]
    for turn in range(60):
        text = rng.integers(0, int(rng.integers(1, 6)), int(rng.integers(1, 150))).astype(np.uint8)
        if turn % 3 == 0:
            text = np.tile(text, 3)
        if turn % 10 == 9:
            text = np.concatenate([np.append(words[i], 32) for i in rng.integers(0, 30, 300)]).astype(np.uint8)
        cap, raw = int(rng.integers(1, 100 if turn % 10 == 9 else 40)), text.tobytes()
        parts = list(I.sorted_suffixes(text, cap, [64_000_000, 20_000, 500][turn % 3]))
        order = [int(x) for p, _ in parts for x in p][::-1]
        shared = [0, *[int(x) for _, c in parts for x in c][:0:-1]]
        want, values = sorted_by_force(raw, cap)
        assert sorted(order) == sorted(want) and shared == values
        assert [raw[i : i + cap] for i in order] == [raw[i : i + cap] for i in want]


def test_a_shard_takes_scratch_space_and_not_memory(monkeypatch):
    """Eight times the segments take a few megabytes more (not 59 bytes a byte), with the recursion as deep as it goes."""
    import threading
    import time

    import pyarrow as pa

    from rulenet.llm import induced_sort as I
    from rulenet.llm import suffix_dedup as S

    monkeypatch.setattr(I, "STEP", 1 << 13)
    monkeypatch.setattr(I, "SMALL", 1 << 14)
    monkeypatch.setattr(S, "_BLOCK", 1 << 18)
    rng = random.Random(2)
    words = ["".join(rng.choices("abcdefgh", k=rng.randrange(2, 9))) for _ in range(300)]

    def own():
        return " ".join(rng.choices(words, k=9))[:40].encode()

    def resident():
        return int(open("/proc/self/statm").read().split()[1]) * 4096

    line, peaks = " ".join(rng.choices(words, k=12))[:63].encode(), []
    for n in (1_000, 1_000, 8_000):
        peak, done = [resident()], threading.Event()

        def watch(peak=peak, done=done):
            while not done.is_set():
                peak[0] = max(peak[0], resident())
                time.sleep(0.005)

        thread = threading.Thread(target=watch)
        thread.start()
        shard, kept = S._Shard(100, 4_000_000), None
        for s in range(0, n, 500):
            rows = [own() + line + own() for _ in range(500)]
            if s == 0:
                kept = rows[3]
            if s + 500 == n:
                rows[7] = kept
            ids = np.arange(s, s + 500)
            shard.add(ids, ids * 0, ids * 0, pa.array(rows, pa.binary()))
        got = [tuple(map(int, x)) for part in shard.repeats() for x in zip(*part)]
        done.set()
        thread.join()
        peaks.append(peak[0])
        assert (n - 493, 0, 0, len(kept)) in got and shard.text.file is not None or n < 8_000
    assert peaks[2] - peaks[1] < 48_000_000, peaks


@pytest.mark.parametrize("rows_a_batch", [7, 10_000])
def test_a_task_sorts_shards_of_bounded_size(monkeypatch, rows_a_batch):
    """Whatever a task gets, a sort has one filling of a shard and the rest of an anchor's segments at most, and every repeat is found."""
    import pyarrow as pa

    from rulenet.llm import suffix_dedup as S

    monkeypatch.setattr(S, "SHARD", 5_000, raising=False)
    sizes, sort = [], S.sorted_suffixes

    def recorded(blocks, *given):
        whole = list(blocks)
        sizes.append(sum(map(len, whole)))
        return sort(iter(whole), *given)

    class Frame:
        def select(self, *_):
            return self

        def mapInArrow(self, work, _):
            return work

    monkeypatch.setattr(S, "sorted_suffixes", recorded)
    rng = random.Random(8)
    rows, want = [], set()
    for anchor in range(60):
        for piece in (-1,) if anchor % 3 else (0, 1):
            middle, seen = bytes(rng.choices(b"abcdefgh ", k=90)), set()
            for doc in range(rng.choice([1, 2, 12])):
                text = bytes(rng.choices(b"aaaab", k=8)) + middle + bytes(rng.choices(b"aaaab", k=8))
                rows.append((anchor, piece, doc, anchor, 500 * piece, text))
                for s in range(len(text) - 99):
                    if text[s : s + 100] in seen:
                        want |= {(doc, anchor, 500 * piece + k) for k in range(s, s + 100)}
                seen |= {text[s : s + 100] for s in range(len(text) - 99)}
    names, kinds = ["anchor", "piece", "doc_id", "version", "start", "segment"], [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
    batches = [pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[s : s + rows_a_batch]), kinds)], names) for s in range(0, len(rows), rows_a_batch)]
    found = set()
    for b in S._sort_shards(Frame(), 100, 64_000_000)(iter(batches)):
        for doc, version, start, stop in zip(*(b.column(i).to_pylist() for i in range(4))):
            found |= {(doc, version, k) for k in range(start, stop)}
    assert found == want and len(want) > 1_000
    assert len(sizes) > 2 and max(sizes) < 5_000 + 13 * 107


def test_segments_that_share_no_string_are_not_sorted(monkeypatch):
    """Texts with a phrase of 60 bytes in common have an anchor in common but no string; passages of 100 bytes on are all found."""
    import pyarrow as pa

    from rulenet.llm import suffix_dedup as S

    class Frame:
        def select(self, *_):
            return self

        def mapInArrow(self, work, _):
            return work

    rng = random.Random(12)

    def some(n):
        return bytes(rng.choices(b"abcdefghijklmnopqrst ", k=n))

    phrases = [some(60) for _ in range(10)]
    texts = [some(rng.randrange(100, 150)) + rng.choice(phrases) + some(rng.randrange(100, 150)) for _ in range(400)]
    for n in (99, 100, 101, 130, 168, 240):
        texts += [some(70) + (passage := some(n)) + some(70), some(50) + passage + some(90), passage + some(80)]
    texts += [b"ab" * 90, b"ab" * 80 + some(40)]
    sorted_bytes, sort = [], S.sorted_suffixes

    def recorded(blocks, *given):
        whole = list(blocks)
        sorted_bytes.append(sum(map(len, whole)))
        return sort(iter(whole), *given)

    monkeypatch.setattr(S, "sorted_suffixes", recorded)
    monkeypatch.setattr(S, "SHARD", 20_000)
    segments = {}
    for doc, (text, found) in enumerate(zip(texts, S.lot_anchors(texts))):
        for h, first, last, _ in zip(*(x.tolist() for x in found)):
            segments.setdefault(h - (1 << 64) * (h >> 63), {}).setdefault(text[first : last + 100], (doc, first))
    rows = sorted((h, -1, doc, 0, first, segment) for h, group in segments.items() for segment, (doc, first) in group.items())
    shared = sum(len(r[5]) + 1 for r in rows if len(segments[r[0]]) > 1)
    firsts, want = {}, set()
    for h, _, doc, _, first, segment in sorted(rows, key=lambda r: (r[2], r[4])):
        for s in range(len(segment) - 99):
            if firsts.setdefault(segment[s : s + 100], (doc, first + s)) != (doc, first + s):
                want |= {(doc, k) for k in range(first + s, first + s + 100)}
    names, kinds = ["anchor", "piece", "doc_id", "version", "start", "segment"], [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
    for size in (9, 10_000):
        del sorted_bytes[:]
        batches = [pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[s : s + size]), kinds)], names) for s in range(0, len(rows), size)]
        found = set()
        for b in S._sort_shards(Frame(), 100, 64_000_000)(iter(batches)):
            for doc, start, stop in zip(*(b.column(i).to_pylist() for i in (0, 2, 3))):
                found |= {(doc, k) for k in range(start, stop)}
        assert found == want and len(want) > 1_000
        assert sum(sorted_bytes) < shared / 3, (sum(sorted_bytes), shared)


def test_pieces_of_a_hot_anchor_part_by_what_is_around_it():
    """Texts that have a phrase in common but no string of 100 bytes share no group; those that have one share it."""
    from collections import Counter

    import pyarrow as pa
    import zstandard

    from rulenet.llm import suffix_dedup as S

    class Frame:
        def mapInArrow(self, work, _):
            return work

    rng = random.Random(4)
    own = lambda k: "".join(rng.choices("abcdefgh ", k=k))
    line = own(60)
    texts = [(own(70) + line + own(70)).encode() for _ in range(30)]
    texts.append(own(40).encode() + texts[3][30:160] + own(40).encode())
    pack = zstandard.ZstdCompressor()
    asked = [[-1 - k for k in range(len(h))] for h, *_ in S.lot_anchors(texts)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array([0] * len(texts)), pa.array([pack.compress(t) for t in texts], pa.binary()), pa.array(asked, pa.list_(pa.int64()))], ["doc_id", "version", "packed", "numbers"])
    groups, strings = Counter(), {}
    for b in S._segments(Frame(), 100, 32)(iter([batch])):
        for anchor, piece, doc, start, segment in zip(*(b.column(i).to_pylist() for i in (0, 1, 2, 4, 5))):
            groups[anchor, piece] += 1
            assert texts[doc][start : start + len(segment)] == segment
            for s in range(len(segment) - 99):
                strings.setdefault(segment[s : s + 100], set()).add((anchor, piece))
    assert max(groups.values()) == 2 and all(len(x) == 1 for x in strings.values())
    assert set(strings) == {t[s : s + 100] for t in texts for s in range(len(t) - 99)}


def test_substring_dedup_of_hot_anchors_and_shared_ids(spark, monkeypatch):
    from rulenet.llm import suffix_dedup as S

    rng = random.Random(11)
    line = "".join(rng.choice("abcdefgh ") for _ in range(70))
    texts = ["".join(rng.choices("abcdefgh ", k=60)) + line + "".join(rng.choices("abcdefgh ", k=rng.choice([3, 60]))) for _ in range(40)] + [line * 3, line + "x" * 80]
    texts += [texts[3][30:] + texts[5], texts[7][:95] + line]
    rows = [(i if i > 5 else None if i == 0 else 2, t) for i, t in enumerate(texts)]  # a null id, and one id with several texts
    rows += [rows[9], rows[2]]  # repeated rows are one document
    want = {}
    seen = set()
    keyed = {}
    for r in S.versions(frame(spark, rows)).distinct().collect():
        keyed[r["doc_id"], r["version"]] = r["text"]
    for key in sorted(keyed):
        raw = keyed[key].encode()
        mask = np.zeros(len(raw), bool)
        for s in range(len(raw) - 99):
            if raw[s : s + 100] in seen:
                mask[s : s + 100] = True
            seen.add(raw[s : s + 100])
        want[keyed[key]] = hashlib.sha256(np.frombuffer(raw, np.uint8)[~mask].tobytes()).hexdigest()
    for hot in (1, S.HOT):
        monkeypatch.setattr(S, "HOT", hot)
        got = S.dedup_substrings(frame(spark, rows)).collect()
        assert sorted((r["doc_id"] if r["doc_id"] is not None else -1, r["kept_sha256"]) for r in got) == sorted((i if i is not None else -1, want[t]) for i, t in rows)


# operator 3


def test_quality_on_held_out_labels(spark):
    from rulenet.llm import quality as Q

    docs, labels = (spark.read.parquet(f"{MEDIUM}/{t}.parquet") for t in ("documents", "labels"))
    model = Q.train(docs, Q.graded(labels))
    assert list(model.thresholds) == sorted(model.thresholds)
    got = Q.score_documents(docs, model).join(labels, "doc_id").where("crc32(cast(cast(doc_id as string) as binary)) % 4 = 2").toPandas()
    assert (got["selected"] == (got["quality"] == 1)).mean() > 0.9
    kept = Q.select_documents(docs, model)
    assert kept.columns == docs.columns and 0 < kept.count() < docs.count()


def test_ordinal_fit_orders_grades():
    from rulenet.llm import quality as Q

    rng = np.random.default_rng(1)
    x = rng.normal(size=(600, 8)).astype(np.float32)
    z = x @ np.arange(8)
    grades = np.digitize(z, np.quantile(z, [0.3, 0.6, 0.8]))
    model = Q.fit(x, grades, steps=400)
    tails = model.tails(x)
    assert (np.diff(tails, axis=1) <= 1e-9).all()
    assert (np.abs(tails.sum(1) - grades) < 0.6).mean() > 0.9


# operator 4


def brute_lines(known, least=10):
    def key(line):
        return re.sub(r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "", line).translate({c: c + 32 for c in range(65, 91)})

    have = {}
    for i, t in known.items():
        for k in {key(x) for x in t.split("\n")}:
            have.setdefault(k, set()).add(i)
    out = {}
    for i, t in known.items():
        lines = t.split("\n")
        kept = [x for x in lines if not (key(x) and len(have[key(x)]) >= least)]
        out[i] = (len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())
    return out


def test_line_dedup_against_brute_force(spark, texts, small):
    from rulenet.llm import line_dedup as D

    many = [(i, "\n".join(["\t Common LINE\x0b", "", f"own {i}"] * (40 if i == 3 else 1))) for i in range(12)] + [(50, None), (51, ""), (52, "\n"), (53, "common line"), (54, "\x1fcommon line")]
    for docs, known, least in ((small, texts, 10), (frame(spark, many), {i: t or "" for i, t in many}, 10), (small, texts, 2)):
        for broadcast_keys in (D.BROADCAST_KEYS, 0):
            got = {r["doc_id"]: (r["n_lines"], r["n_dropped"], r["kept_sha256"]) for r in D.dedup_lines(docs, min_docs=least, broadcast_keys=broadcast_keys).collect()}
            assert got == brute_lines(known, least)


def test_first_occurrence_mode_and_bitmaps(spark):
    from rulenet.llm import line_dedup as D

    docs = frame(spark, [(2, "x\ny\nx"), (1, "y\nz"), (3, "q\nx")])
    got = {r["row"]["doc_id"]: r["kept"] for r in D.apply_bitmaps(docs, D.keep_bitmaps(docs, "first", 1)).collect()}
    assert got == {1: "y\nz", 2: "x", 3: "q"}
    every = (1 << D.WORD) - 1
    assert {r["doc_id"]: r["keep"] for r in D.keep_bitmaps(docs, "first", 1).collect()} == {2: {0: every - 6}, 3: {0: every - 2}}
    far = frame(spark, [(1, "x"), (2, "\n".join(f"own {i}" for i in range(200)) + "\nx")])
    assert {r["doc_id"]: r["keep"] for r in D.keep_bitmaps(far, "first", 1).collect()} == {2: {3: every - (1 << (200 - 3 * D.WORD))}}


def test_lines_of_repeated_rows_and_shared_ids(spark):
    from rulenet.llm import line_dedup as D

    rows = [(7, "a line\nanother line")] * 10  # one document, however often its row occurs
    rows += [(i, "common\nown") for i in range(20, 29)] + [(29, "common\nx"), (29, "y\nown"), (None, "common\nz"), (None, None)]
    got = sorted((r["doc_id"] or -1, r["n_lines"], r["n_dropped"]) for r in D.dedup_lines(frame(spark, rows)).collect())
    want = sorted([(7, 2, 0)] * 10 + [(i, 2, 2) for i in range(20, 29)] + [(29, 2, 1), (29, 2, 1), (-1, 2, 1), (-1, 1, 0)])
    assert got == want


def test_line_records_stay_put_when_a_document_is_counted_once(spark, small):
    from rulenet.llm import line_dedup as D

    plan = D.key_table(D.line_records(small))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 2 and plan.count("rangepartitioning") == 1  # the records, then a row a key and task
    assert "Python" not in plan and "Arrow" not in plan


# operator 5


def brute_links(known, threshold=0.8):
    sets = {}
    for i, t in known.items():
        w = re.findall(r"\w+", t.lower())
        k = min(5, len(w))
        sets[i] = {tuple(w[a : a + k]) for a in range(len(w) - k + 1)} if w else set()
    label, links = {i: i for i in known}, dict.fromkeys(known, 0)

    def root(i):
        while label[i] != i:
            i = label[i]
        return i

    ids = sorted(known)
    for x, i in enumerate(ids):
        for j in ids[x + 1 :]:
            a, b = sets[i], sets[j]
            if (not a and not b) or (a and b and len(a & b) >= threshold * len(a | b) - 1e-9):
                links[i] += 1
                links[j] += 1
                lo, hi = sorted((root(i), root(j)))
                label[hi] = lo
    return {i: (root(i), links[i]) for i in ids}


def test_similarity_classes_against_brute_force(spark):
    from rulenet.llm import ngram_join as J

    docs = spark.read.parquet(f"{MEDIUM}/documents.parquet")
    known = {r["doc_id"]: r["text"] or "" for r in docs.select("doc_id", "text").collect()}
    rng = random.Random(8)
    base = [f"t{rng.randrange(400)}" for _ in range(150)]
    group = []
    for i in range(320):
        w = list(base)
        for _ in range(rng.randrange(3)):
            w[rng.randrange(150)] = f"u{rng.randrange(9999)}"
        group.append((i, " ".join(w)))
    loose = []  # about as many pairs below the threshold as above, in the same buckets
    for i in range(600):
        w = list(base)
        for _ in range(rng.randrange(9)):
            w[rng.randrange(150)] = f"u{rng.randrange(9999)}"
        loose.append((i, " ".join(w)))
    for d, k in ((docs, known), (frame(spark, odd_rows()), {i: t or "" for i, t in odd_rows()}), (frame(spark, group), dict(group)), (frame(spark, loose), dict(loose))):
        got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in J.similarity_classes(d).collect()}
        want = brute_links(k)
        assert {i for i in want if got[i] != want[i]} == set()


def test_members_meet_one_another_across_blocks(spark):
    from rulenet.llm import ngram_join as J

    rng = random.Random(5)
    texts = []
    for c in range(40):  # forty classes that share no link, a few members each
        base = [f"c{c}t{rng.randrange(400)}" for _ in range(120)]
        for _ in range(rng.randrange(1, 20)):
            w = list(base)
            w[rng.randrange(120)] = f"u{rng.randrange(9999)}"
            texts.append(" ".join(w))
    rng.shuffle(texts)
    docs = frame(spark, list(enumerate(texts)))
    sets = J._full_sets(docs, J.sketches(docs).selectExpr("doc_id as id", "s1", "s2"))
    members = spark.range(len(texts)).selectExpr("explode(array(7L, 9L)) as key", "id", "id as label")
    got = J.components(J._meet_one_another(members, sets, J.THRESHOLD))
    want = brute_links(dict(enumerate(texts)))
    found = {r["id"]: r["label"] for r in got.collect()}
    assert len(texts) > J.BLOCK and {i: found.get(i, i) for i in want} == {i: v[0] for i, v in want.items()}


def test_components_of_long_chains(spark):
    from rulenet.llm import ngram_join as J

    rng = random.Random(7)
    chain = rng.sample(range(10_000), 400)
    ends = [20_000, *range(20_002, 20_300), 20_001]  # the two least ids at the two ends
    edges = [e for ids in (chain, ends) for e in zip(ids, ids[1:])]
    rng.shuffle(edges)
    got = {r["id"]: r["label"] for r in J.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**dict.fromkeys(chain, min(chain)), **dict.fromkeys(ends, 20_000)}
    assert J.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_posterior_prunes_monotonically():
    from rulenet.llm import ngram_join as J

    assert J.posterior(32, 32) > 0.99 and J.posterior(0, 32) < 1e-15
    least = [m for _, m in J.least_equal(480)]
    assert least == sorted(least) and all(m < 0.8 * n for n, m in J.least_equal(480))


# operator 6


def brute_passages(rows, least=18):
    """Kept text by (id, text): sentences of lines cut by hand, later ones in a row with enough words taken out."""
    import xxhash  # noqa: F401

    def cut(text):
        out, start, i = [], 0, 0
        while i < len(text):
            stops = text[i] == "\n" or text[i] in "。！？" or text[i] in ".!?" and (i + 1 == len(text) or text[i + 1].isspace() or text[i + 1] in ".!?。！？")
            i += 1
            if stops:
                while text[i - 1] != "\n" and i < len(text) and text[i] in ".!?。！？":
                    i += 1
                if text[i - 1] != "\n" and i < len(text) and text[i].isspace():
                    i += 1
                out.append((start, i))
                start = i
        return [(a, b) for a, b in [*out, (start, len(text))] if text[a:b].strip()]

    def key(unit):
        words = re.findall(r"\w+", unit)
        return " ".join(words if len(words) >= 6 else unit.split()).lower()

    first, want = {}, {}
    for i, t in rows:
        for a, b in cut(t):
            first.setdefault(key(t[a:b]), (i, t, a))
    for i, t in rows:
        kept, run = [], []
        gone = []
        for a, b in [*cut(t), (len(t), len(t))]:
            if a < len(t) and first[key(t[a:b])] != (i, t, a):
                run.append((a, b))
            else:
                if sum(n for x, y in run if (n := len(re.findall(r"\w+", t[x:y]))) >= 6) >= least:
                    gone.append((run[0][0], run[-1][1]))
                run = []
        at = 0
        for a, b in gone:
            kept.append(t[at:a])
            at = b
        want[i, t] = ("".join([*kept, t[at:]]), len(gone))
    return want


def test_unit_dedup_against_brute_force(spark, texts, small):
    from rulenet.llm import unit_dedup as U

    for docs, known in ((small, texts), (frame(spark, odd_rows()), {i: t or "" for i, t in odd_rows()})):
        want = brute_passages(sorted(known.items()))
        for settings in ({}, {"hot": 1}, {"hot": 1, "broadcast_keys": 0}):
            for r in U.dedup_units(docs, **settings).collect():
                text = known[r["doc_id"]]
                kept, n = want[r["doc_id"], text]
                assert (r["n_spans"], r["n_removed"]) == (n, len(text) - len(kept)) and r["kept_sha256"] == hashlib.sha256(kept.encode()).hexdigest()
                whole, at = "", 0
                for x in r["spans"]:
                    whole, at = whole + text[at : x["start"]], x["stop"]
                assert whole + text[at:] == kept


def test_units_follow_one_another(texts):
    from rulenet.llm import unit_dedup as U

    for kind, shape in U.SHAPES.items():
        for t in texts.values():
            assert "".join(m[0] for m in shape.finditer(t)) == t, kind


def test_passages_go_whole_and_notices_stay(spark):
    from rulenet.llm import unit_dedup as U

    passage = "The river rose over the old stone bridge. Nobody slept. They carried sand and timber through all of the night."
    rows = [(1, f"All rights reserved\nOne. {passage} Two.\nYes. I think this line is entirely my own."), (2, f"all  rights reserved\nown\nThree. {passage} Four.\nYes. This other line belongs to nobody else here.")]
    got = {r["doc_id"]: [rows[r["doc_id"] - 1][1][x["start"] : x["stop"]].strip() for x in r["spans"]] for r in U.dedup_units(frame(spark, rows)).collect()}
    assert got == {1: [], 2: [passage]}
    lines = U.dedup_units(frame(spark, rows), "line", 0).where("doc_id = 2").first()
    assert [rows[1][1][x["start"] : x["stop"]] for x in lines["spans"]] == ["all  rights reserved\n"]


def test_units_of_shared_ids_and_repeated_rows(spark):
    from rulenet.llm import unit_dedup as U

    one = "This first sentence has a good many words of its own to count. And so has the sentence that comes after it here."
    other = "Quite another text under the very same number as the first one. " + one
    rows = [(3, one), (3, one), (3, other), (None, "Something else that is said in rather many words, once and never again, by nobody.")]
    order = sorted({(r["doc_id"], r["version"]): r["text"] for r in U.versions(frame(spark, rows)).collect()}.items())
    want = brute_passages([(i, t) for (i, _), t in order])
    got = sorted((r["doc_id"] or -1, r["kept_sha256"]) for r in U.dedup_units(frame(spark, rows)).collect())
    assert got == sorted((i or -1, hashlib.sha256(want[i if i is not None else -(1 << 63), t][0].encode()).hexdigest()) for i, t in rows)


# operator 7


@pytest.fixture(scope="module")
def toxic(spark):
    from rulenet.llm import toxicity as T

    docs, labels = (spark.read.parquet(f"{MEDIUM}/{t}.parquet") for t in ("documents", "labels"))
    return T.train(docs, labels), docs, labels


def test_toxicity_on_held_out_labels(toxic):
    from rulenet.llm import toxicity as T

    scorer, docs, labels = toxic
    got = T.score_documents(docs, scorer).join(labels, "doc_id").where("held_out").toPandas()
    assert ((got["predicted"] == 1) == (got["toxic"] == 1)).mean() > 0.92


def test_grammar_changes_held_out_labels(toxic):
    """Held-out toxic texts with every insult denied or reported: the grammar takes back half of the labels at least, a word list none."""
    from rulenet.llm import toxicity as T

    scorer, docs, labels = toxic
    plain = T.Scorer(scorer.lexicon, scorer.slope, scorer.shift, scorer.threat_weight, T.word_list())
    rows = docs.join(labels.where("toxic = 1"), "doc_id").where("crc32(cast(cast(doc_id as string) as binary)) % 4 = 2").collect()
    texts = [r["text"] for r in rows if scorer.score(scorer.evidence(r["text"])) >= T.THRESHOLD]
    assert texts
    for form in (". not {}.", ". he said {}."):
        changed = [re.sub(r"\w+", lambda m: form.format(m[0]) if scorer.weight(m[0].lower()) else m[0], t) for t in texts]
        kept = [s.score(s.evidence(t)) >= T.THRESHOLD for t in changed for s in (scorer, plain)]
        assert all(kept[1::2]) and sum(kept[::2]) <= 0.5 * len(texts), form
    threats = ["I will kill you, destroy you and burn you.", "we are going to hurt her and shoot them"]
    assert all(scorer.score(scorer.evidence(t)) >= T.THRESHOLD for t in threats)
    assert scorer.score(scorer.evidence("kill the process")) < scorer.score(scorer.evidence("kill you"))
    assert scorer.score(scorer.evidence("I will not kill you")) < scorer.score(scorer.evidence("I will kill you"))


def test_each_transducer_does_its_part():
    from rulenet.llm import toxicity as T

    s = T.Scorer({"blockhead": 2.0}, 1.0, -1.0)
    plain, denied, said, aimed, echoed, twice = (sum(s.matched(t)) for t in ("a blockhead.", "not a blockhead.", "said blockhead.", "you blockhead.", "blockhead, you.", "blockhead blockhead"))
    assert plain == 2.0 and denied == pytest.approx(0.2) and said == pytest.approx(0.2) and aimed == echoed == 2.5 and twice == 4.5
    assert sum(s.matched("not. a blockhead.")) == plain
    assert s.matched("nothing here") == [] and len(s.matched("blockhead. blockhead")) == 2
    assert s.matched("wort blockheads pathway") == []  # whole words only
    assert T.Scorer({"achli-": 3.0}).matched("achliche achli") == [3.0]  # unless many words share a beginning
    (bare,), (strong,), (denied,), (both,) = (s.matched(t) for t in ("they: kill it.", "kill you.", "not kill you.", "said not kill you."))
    assert (bare, strong) == (1.0, 4.0) and denied == pytest.approx(0.4) and both == pytest.approx(0.04)
    assert s.matched("kill. blockhead.") == [*s.matched("kill."), *s.matched("blockhead.")]


def test_machine_is_the_composition_of_the_five():
    """Every text of symbols weighs the same by the composed machine as by the five in turn."""
    from rulenet.llm import toxicity as T

    parts = [T.insult(), T.threat(), T.target(), T.negation(), T.reported()]
    machine = T.grammar()
    rng = random.Random(1)
    for _ in range(300):
        state, states = 0, [0] * 5
        for _ in range(12):
            x = rng.randrange(T.SYMBOLS)
            state, _, factor, echo = machine.table[state][x]
            f, e = 1.0, 0.0
            for k, part in enumerate(parts):
                states[k], x, one, two = part.table[states[k]][x]
                f, e = f * one, e + two
            assert factor == pytest.approx(f) and echo == pytest.approx(e)


# operator 8


def test_block_max_wand_finds_what_scoring_all_finds():
    from rulenet.llm import decontamination as C

    rng = random.Random(4)
    words = [f"v{int(rng.paretovariate(0.6)) % 300}" for _ in range(6000)]
    items = [(i, " ".join(words[i * 20 : i * 20 + rng.randrange(8, 40)])) for i in range(250)]
    index = C.ItemIndex(items)
    for _ in range(300):
        i = rng.randrange(5000)
        terms = sorted({index.term_of[w] for w in words[i : i + 60] if w in index.term_of})
        scores = {}
        for t in terms:
            for k, v in index.postings[t]:
                scores[k] = scores.get(k, 0) + v
        for threshold in (0.15, 0.5):
            want = sorted(k for k, v in scores.items() if v >= threshold - 1e-9)
            assert sorted(k for k, _ in index.search(list(terms), threshold)) == want


def test_decontamination_finds_planted_items(spark):
    from rulenet.llm import decontamination as C

    docs, items = (spark.read.parquet(f"{MEDIUM}/{t}.parquet") for t in ("documents", "benchmark"))
    found = {(r["doc_id"], r["item_id"]) for r in C.contaminated(docs, items).collect()}
    bench = {r["item_id"]: C.words_of(r["text"]) for r in items.collect()}
    planted = set()
    for r in docs.select("doc_id", "text").collect():
        flat = " " + " ".join(C.words_of(r["text"] or "")) + " "
        planted |= {(r["doc_id"], i) for i, w in bench.items() if len(w) >= 8 and f" {' '.join(w)} " in flat}
    assert planted and planted <= found
    assert len(found - planted) <= 0.1 * len(found) + 1


def test_short_items_match_exactly(spark):
    from rulenet.llm import decontamination as C

    docs = frame(spark, [(1, "Well: who wrote Faust? Goethe, of course."), (2, "Goethe wrote Faust, who else?"), (3, None)])
    long_item = (8, "one two three four five six seven eight nine ten")
    for extra in ([], [long_item]):
        items = spark.createDataFrame([(7, "Who wrote Faust? Goethe"), (9, ""), *extra], "item_id long, text string")
        assert [tuple(r)[:4] for r in C.contaminated(docs, items).collect()] == [(1, 7, 1, 5)]


# operator 9


def test_byte_bpe_equals_the_library(spark, texts, small):
    import tiktoken

    from rulenet.llm import byte_bpe as B

    path = P.path("byte_bpe_50k.tiktoken")
    want = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=B.read_ranks(path), special_tokens={})
    c = B.codec(path, P.PATTERN)
    assert all(c.table.get(k) == v for k, v in c.ranks.items()) and c.table.get(b"\xff\xfenot a token") == -1
    assert sorted(c.table.values) == sorted(c.ranks.values())
    for docs, known in ((small, texts), (frame(spark, odd_rows()), {i: t or "" for i, t in odd_rows()})):
        for r in B.round_trip(docs).collect():
            ids = want.encode_ordinary(known[r["doc_id"]])
            assert (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(known[r["doc_id"]].encode()).hexdigest())
    decoded = {r["doc_id"]: bytes(r["content"]) for r in B.decode_documents(B.encode_documents(small)).collect()}
    assert decoded == {i: t.encode() for i, t in texts.items()}


# operator 10


def test_token_files_equal_the_library(spark, texts, small):
    from tokenizers import Tokenizer

    from rulenet.llm import token_files as F

    library = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    for docs, known in ((small, texts), (frame(spark, odd_rows()), {i: t or "" for i, t in odd_rows()})):
        got = {r["doc_id"]: r for r in F.digests(F.read_token_files(F.write_token_files(F.tokenize(docs), docs))).collect()}
        at = 0
        assert len(got) == len(known)
        for i in sorted(known):
            ids = np.array(library.encode(known[i], add_special_tokens=False).ids + [1], "<u4")
            assert (got[i]["start"], got[i]["n_tokens"], got[i]["ids_crc32"]) == (at, len(ids), zlib.crc32(ids.tobytes())), i
            at += len(ids)


def test_chunks_are_encoded_as_the_library_would():
    import random

    import pyarrow as pa

    from rulenet.llm import token_files as F

    t = F.ChunkTokenizer(P.path("word_bpe_49k.json"))
    end = np.array([1], "<u2").tobytes()
    pick = random.Random(5)
    signs = ["a", "B", "word", "\u00e9", "e\u0301", "\u0301", "\u0130", "\u00df", "\u03a3", "\u0958", "\u4e2d\u6587", "\ufb01", "\u2167", "\U0001f600", "'s", "'S", "don't", " ", "  ", "\t", "\n", "\r", "\u2028", "\u00a0", "1", "23", "$", "%%", ".", ",", "!", ")", '"', "<|endoftext|>", "<|ENDOFTEXT|>"]
    for _ in range(100):
        texts = ["".join(pick.choice(signs) for _ in range(pick.randrange(12))) for _ in range(40)]
        for text, got in zip(texts, t.lot(pa.array(texts, pa.string()), end)):
            assert got.as_py() == t.whole(text).tobytes() + end, text
    assert len(t.lot(pa.array([], pa.string()), end)) == 0
    assert t.lot(pa.array(["x", "", "a b"], pa.string()).slice(1), end).to_pylist() == [end, t.whole("a b").tobytes() + end]


def test_latin_words_are_merged_as_the_library_would():
    """Every letter up to U+0250, words at the length where merging by lots ends, and ties."""
    import random

    import pyarrow as pa

    from rulenet.llm import token_files as F

    t = F.ChunkTokenizer(P.path("word_bpe_49k.json"))
    end = np.array([1], "<u2").tobytes()
    pick = random.Random(6)
    letters = [chr(c) for c in range(0xA0, 0x251)]
    texts = [f"{c}x a{c}b X{c.upper()}{c}. {c}{c}{c}" for c in letters]
    texts += [" ".join("ab" * k + "a" * (k % 3) for k in range(24, 40)), "\u00e9" * 30 + " " + "\u00e9" * 31, " ".join("a" * k for k in range(1, 70))]
    texts += [" ".join("".join(pick.choice("aeinortst\u00e9\u00f1") for _ in range(pick.randrange(1, 20))) for _ in range(2000))]
    for text, got in zip(texts, t.lot(pa.array(texts, pa.string()), end)):
        assert got.as_py() == t.whole(text).tobytes() + end, text


def test_workers_remember_no_latin_words():
    """They are merged again in each lot, so a worker that meets ever new words neither grows nor starts afresh."""
    import itertools

    import pyarrow as pa

    from rulenet.llm import token_files as F

    t = F.ChunkTokenizer(P.path("word_bpe_49k.json"))
    words = ["".join(w) for w in itertools.product(["th", "an", "\u00e9", "er"], repeat=6)]
    t.lot(pa.array([" ".join(words), ", ".join(words), " ".join(words).title()], pa.string()), b"")
    assert len(t.memory) < 10


def test_coder_round_trips_and_checks():
    from rulenet.llm import token_files as F

    rng = np.random.default_rng(2)
    for n in (0, 1, 255, 1024, 1025, 5000):
        for ids in (rng.integers(0, 49408, n), np.zeros(n), np.full(n, 65535), rng.zipf(1.3, n) % 5000, np.arange(n) % 65536):
            ids = ids.astype("<u2")
            assert np.array_equal(F.decode_ids(n, *F.encode_ids(ids)), ids)
    repeated = np.tile(rng.integers(0, 49408, 50), 400).astype("<u2")
    length, table, payloads, sums = F.encode_ids(repeated)
    assert sum(map(len, payloads)) < 0.2 * 2 * len(repeated)
    for k in (0, 7):  # a block by itself
        assert np.array_equal(F.decode_ids(length, length, table, payloads[k : k + 1], sums[k : k + 1]), repeated[k * length : (k + 1) * length])
    payloads[0] = bytes([payloads[0][0] ^ 1]) + payloads[0][1:]
    with pytest.raises(ValueError):
        F.decode_ids(len(repeated), length, table, payloads, sums)


def test_tables_are_whole_and_round_trip():
    from rulenet.llm import token_files as F

    rng = np.random.default_rng(4)
    for ids in (np.array([5]), rng.integers(0, 65536, 200_000), rng.zipf(1.1, 300_000) % 49408):
        shares = F.measured_table(ids)
        assert shares.sum() == 1 << F._TABLE and ((shares > 0) == (np.bincount(ids) > 0)).all()
        assert np.array_equal(F.unpack_table(F.pack_table(shares)), shares)


def test_mixing_beats_a_static_order_0_code(spark):
    """All ids of the middle documents: fewer bits an id, tables included, than the ids' own entropy of order 0."""
    import pyarrow as pa

    from rulenet.llm import token_files as F

    texts = [r["text"] for r in spark.read.parquet(f"{MEDIUM}/documents.parquet").orderBy("doc_id").collect()]
    t = F.ChunkTokenizer(P.path("word_bpe_49k.json"))
    ids = np.frombuffer(b"".join(t.lot(pa.array(texts, pa.string()), np.array([1], "<u2").tobytes()).to_pylist()), "<u2")
    counts = np.bincount(ids)
    counts = counts[counts > 0]
    entropy = -(counts * np.log2(counts / len(ids))).sum() / len(ids)
    length, table, payloads, sums = F.encode_ids(ids)
    bits = 8 * (len(table) + sum(map(len, payloads))) / len(ids)
    assert np.array_equal(F.decode_ids(len(ids), length, table, payloads, sums), ids)
    assert bits < entropy, (bits, entropy)


# extra columns and the pipeline


#: Names that operators use inside.
TAKEN = ["words", "pos", "label", "kept", "n_dropped", "n_lines", "row", "keep", "version", "lines", "left", "class_id", "id", "hashes", "score", "grade", "selected", "item_id", "spans", "slice", "ids", "start", "packed", "anchors", "__gone", "__hit", "__doc", "count", "value"]


def test_clashing_extra_columns(spark):
    from rulenet.llm import decontamination, line_dedup, ngram_join, quality

    rows = [(i, f"line {i % 3}\nsame", *[f"{name} {i}" for name in TAKEN]) for i in range(30)]
    docs = spark.createDataFrame(rows, ["doc_id", "text", *TAKEN])
    items = spark.createDataFrame([(1, "one two three four five six seven eight nine ten")], "item_id long, text string")
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(30)], "doc_id long, quality int, toxic int")
    out = line_dedup.without_frequent_lines(docs)
    assert out.columns == docs.columns and {r["text"] for r in out.collect()} == {""}
    assert sorted(tuple(r)[2:] for r in out.collect()) == sorted(r[2:] for r in rows)
    assert ngram_join.one_of_each_class(docs).columns == docs.columns and ngram_join.one_of_each_class(docs).count() == 3
    assert decontamination.without_contaminated(docs, items).count() == 30
    assert quality.select_documents(docs, quality.train(docs, quality.graded(labels))).columns == docs.columns
    for one in EVERY:
        assert one(docs, items, labels).count() >= 30 or one is EVERY[-1]


def _tokens(docs):
    from rulenet.llm import token_files as F

    return F.digests(F.read_token_files(F.write_token_files(F.tokenize(docs), docs)))


def _each():
    from rulenet.llm import byte_bpe, decontamination, line_dedup, lz_fingerprint, ngram_join, quality, suffix_dedup, toxicity, unit_dedup

    return [
        lambda d, items, labels: lz_fingerprint.compare_with_edit(d),
        lambda d, items, labels: suffix_dedup.dedup_substrings(d),
        lambda d, items, labels: quality.score_documents(d, quality.train(d, quality.graded(labels))),
        lambda d, items, labels: line_dedup.dedup_lines(d),
        lambda d, items, labels: ngram_join.similarity_classes(d),
        lambda d, items, labels: unit_dedup.dedup_units(d),
        lambda d, items, labels: toxicity.score_documents(d, toxicity.train(d, labels)),
        lambda d, items, labels: byte_bpe.round_trip(d),
        lambda d, items, labels: _tokens(d),
        lambda d, items, labels: decontamination.contaminated(d, items),
    ]


EVERY = _each()


def test_null_ids_repeated_rows_and_shared_ids_in_every_operator(spark):
    """A row each in the result, a null id as null; equal rows get equal results."""
    item = "who wrote the long book about the old whale and the sea the answer is a tall sailor from the north"
    rows = [(None, "some words of one text " * 9), (4, "same text"), (4, "same text"), (4, "another text with more words in it"), (9, None), (None, None), (11, item), (None, item)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    items = spark.createDataFrame([(1, item), (None, None), (2, None), (None, item)], "item_id long, text string")
    labels = spark.createDataFrame([(4, 1, 0), (9, 0, 1), (None, 1, 1), (11, None, None)], "doc_id long, quality int, toxic int")
    for one in EVERY[:-1]:
        got = [r.asDict() for r in one(docs, items, labels).collect()]
        assert sorted((r["doc_id"] is not None, r["doc_id"] or 0) for r in got) == sorted((i is not None, i or 0) for i, _ in rows)
    hits = {(r["doc_id"], r["item_id"]) for r in EVERY[-1](docs, items, labels).collect()}
    assert hits == {(11, 1), (None, 1), (11, None), (None, None)}
    assert decontaminated(docs, items) == sorted((i is not None, i or 0) for i, t in rows if t != item)


def decontaminated(docs, items):
    from rulenet.llm import decontamination

    return sorted((r["doc_id"] is not None, r["doc_id"] or 0) for r in decontamination.without_contaminated(docs, items).collect())


def test_pipeline_against_brute_force(spark, small, texts):
    import corpus_pipeline as C
    from rulenet.llm import decontamination, quality

    labels = spark.read.parquet(f"{SMALL}/labels.parquet")
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").collect()]
    model = quality.train(small, quality.graded(labels))
    known = {i: t for i, t in texts.items() if model.tails(quality.features(t)[None])[0, 0] >= 0.5}
    frequent = {}
    for i, t in known.items():
        for k in {x.strip(" \t\n\x0b\f\r").translate({c: c + 32 for c in range(65, 91)}) for x in t.split("\n")}:
            frequent.setdefault(k, set()).add(i)
    known = {i: "\n".join(x for x in t.split("\n") if not (k := x.strip(" \t\n\x0b\f\r").translate({c: c + 32 for c in range(65, 91)})) or len(frequent[k]) < 10) for i, t in known.items()}
    classes = brute_links(known)
    known = {i: t for i, t in known.items() if classes[i][0] == i}
    index = decontamination.ItemIndex(sorted(items))
    known = {i: t for i, t in known.items() if not decontamination._lot_matches(index, [i], [t], 0.5, 0.5)}
    got = {r["doc_id"]: r["decoded_sha256"] for r in C.run(spark, SMALL).collect()}
    assert got == {i: hashlib.sha256(t.encode()).hexdigest() for i, t in known.items()}
    docs = small
    for _, stage in C.STAGES[:-1]:
        docs = stage(spark, docs, SMALL)
        assert docs.columns == small.columns
