"""External induced sorting of suffixes with common-prefix values.

The order of the leftmost-S suffixes (a position whose suffix is smaller than
the next one's, after one that is larger) induces the order of all.  A sweep
over the symbols in ascending order finds the suffixes of type L: each suffix
that it meets pushes the one that starts a symbol earlier, if that is of type L.
A sweep in descending order does the same for type S.

What is pushed is a tuple: position, first symbol, the symbols before the
position (so the text need not be looked at), and the length of the prefix that
it shares with the tuple pushed to the same symbol before it.  The queues are
monotone priority queues: priority is (first symbol, turn), tuples are pushed in
the order of turns, so a first-in-first-out list for each range of symbols that
is sorted by symbol when its turn comes is in priority order.  Lists are held in
memory up to a budget and go to scratch files beyond it.

The order of the leftmost-S suffixes comes from the same code: the strings
between them are sorted and named, and the text of names, a third as long or
less, is the smaller problem.  A name stands for two symbols or more of the text
before, so the recursion ends when names differ or stand for ``cap`` symbols,
which is as deep as callers look.  Common-prefix values are in symbols of the
first text on every level and are cut at ``cap``.

Texts, positions, names, sorted suffixes and queues live in scratch files once
they exceed their share of the budget; a level holds two bytes a distinct name
and otherwise nothing that grows with the text.  Scratch files are private to
the task, as Spark's own spills are, and deleted with it; no other task reads
them, so a lost executor costs its tasks only.
"""

from __future__ import annotations

import mmap
import tempfile
from collections.abc import Callable, Iterator

import numpy as np

#: Tuples that a sweep handles at a time, and entries of other arrays.
STEP = 1 << 16
#: Texts of names up to this length are sorted in memory (some 40 bytes a name), longer ones by induction again.
SMALL = 1 << 20
_TUPLE = np.dtype([("pos", "<i8"), ("win", "<u8"), ("sym", "<i4"), ("com", "u1"), ("left", "u1")], align=True)
_KEYED = np.dtype([("key", "<u8"), ("index", "<i8"), ("pos", "<i8"), ("size", "<i4")], align=True)
_FAR = np.uint8(255)
#: Symbols whose strings share a sorting key of 63 bits, by width of a symbol.
_PER_KEY = {1: 7, 4: 2}
_BITS = {1: 9, 4: 31}


class Column:
    """A flat array that is appended to, then read by slices or gathered; in a scratch file beyond ``room`` bytes.

    Gathering maps the file; its pages are let go after each call, so they are the kernel's and not the task's.
    """

    def __init__(self, dtype, room: int):
        self.dtype, self.room = np.dtype(dtype), room
        self.parts: list[np.ndarray] = []
        self.held, self.stored, self.file, self.mapped = 0, 0, None, None

    def __len__(self) -> int:
        return self.stored + self.held

    def append(self, values: np.ndarray) -> None:
        values = np.ascontiguousarray(values, self.dtype)
        self.parts.append(values)
        self.held += len(values)
        if self.held * self.dtype.itemsize > self.room:
            self._write()

    def _write(self) -> None:
        if self.file is None:
            self.file = tempfile.TemporaryFile(buffering=0)
        self.file.seek(0, 2)
        for part in self.parts:
            self.file.write(part.view(np.uint8) if len(part) else b"")
        self.stored, self.held, self.parts, self.mapped = self.stored + self.held, 0, [], None

    def read(self, lo: int, hi: int) -> np.ndarray:
        """Entries lo to hi, fewer at the end."""
        hi = min(hi, len(self))
        if len(self.parts) > 1:
            self.parts = [np.concatenate(self.parts)]
        tail = self.parts[0][max(0, lo - self.stored) : max(0, hi - self.stored)] if self.parts else np.empty(0, self.dtype)
        if lo >= min(hi, self.stored):
            return tail
        width = self.dtype.itemsize
        self.file.seek(lo * width)
        block = np.frombuffer(self.file.read((min(hi, self.stored) - lo) * width), self.dtype)
        return np.concatenate([block, tail]) if len(tail) else block

    def gather(self, index: np.ndarray, width: int = 1) -> np.ndarray:
        """Entries at each index, or rows of ``width`` entries from each."""
        if not len(index):
            return np.empty((0, width) if width > 1 else 0, self.dtype)
        if self.file is None:
            whole = self.read(0, len(self))
        else:
            if self.held:
                self._write()
            if self.mapped is None:
                self.mapped = mmap.mmap(self.file.fileno(), self.stored * self.dtype.itemsize, prot=mmap.PROT_READ)
            whole = np.frombuffer(self.mapped, self.dtype)
        if width == 1:
            out = whole[index]
        else:
            out = np.lib.stride_tricks.as_strided(whole, (len(whole) - width + 1, width), whole.strides * 2, writeable=False)[index]
        if self.mapped is not None:
            self.mapped.madvise(mmap.MADV_DONTNEED)
        return out


class Lists:
    """First-in-first-out lists of records for numbered buckets, in memory up to a budget, then in a scratch file.

    Buckets are grouped by ``fan``; a record goes to its group's list until the
    group is opened, and to its bucket's from then on, so a push touches few lists.
    """

    def __init__(self, n: int, dtype, budget: int, groups: bool = True):
        self.dtype, self.budget = dtype, budget
        self.fan = max(1, int(n**0.5)) if groups and n > 300 else 1
        self.memory: dict[tuple[int, int], list[np.ndarray]] = {}
        self.extents: dict[tuple[int, int], list[tuple[int, int]]] = {}
        self.held, self.file, self.open, self.spilled = 0, None, -1, 0

    def push(self, buckets: np.ndarray, records: np.ndarray) -> None:
        """``buckets`` ascend."""
        if not len(records):
            return
        if self.fan == 1:
            places = buckets
        else:
            group = buckets // self.fan
            places = np.where(group == self.open, buckets, -1 - group)
        cuts = np.flatnonzero(np.append(True, places[1:] != places[:-1])).tolist()
        names = places[cuts].tolist()
        for name, s, e in zip(names, cuts, [*cuts[1:], len(records)]):
            self.memory.setdefault((0, name), []).append(records[s:e])
        self.held += records.nbytes
        if self.held > self.budget:
            self._spill()

    def _spill(self) -> None:
        if self.file is None:
            self.file = tempfile.TemporaryFile(buffering=0)
        at = self.file.seek(0, 2)
        for name, parts in self.memory.items():
            whole = np.concatenate(parts)
            self.file.write(whole.view(np.uint8))
            self.extents.setdefault(name, []).append((at, len(whole)))
            at += whole.nbytes
            self.spilled += len(whole)
        self.memory, self.held = {}, 0

    def _take(self, name: tuple[int, int]) -> Iterator[np.ndarray]:
        """The list's records in order; those that are pushed meanwhile follow."""
        while name in self.extents or name in self.memory:
            if name in self.extents:
                at, n = self.extents[name].pop(0)
                if not self.extents[name]:
                    del self.extents[name]
                for s in range(0, n, STEP):
                    k = min(STEP, n - s)
                    self.file.seek(at + s * self.dtype.itemsize)
                    yield np.frombuffer(self.file.read(k * self.dtype.itemsize), self.dtype)
            else:
                parts = self.memory.pop(name)
                whole = parts[0] if len(parts) == 1 else np.concatenate(parts)
                self.held -= whole.nbytes
                for s in range(0, len(whole), STEP):
                    yield whole[s : s + STEP]

    def take(self, bucket: int, bucket_of: Callable[[np.ndarray], np.ndarray] | None = None) -> Iterator[np.ndarray]:
        if self.fan > 1 and bucket // self.fan != self.open:
            self.open = bucket // self.fan
            for part in self._take((0, -1 - self.open)):
                where = bucket_of(part)
                order = np.argsort(where, kind="stable")
                self.push(where[order], part[order])
        yield from self._take((0, bucket))


class Level:
    """A text of symbols with what induction needs to know of them; ``base`` gives the first text's position of each symbol."""

    def __init__(self, width: int, room: int, cap: int):
        self.width, self.room, self.cap = width, room, cap
        self.pad = 8 // width
        self.symbols = Column("u1" if width == 1 else "<i4", room)
        self.symbols.append(np.zeros(self.pad, self.symbols.dtype))
        self.base: Column | None = None
        self.first: Level = self
        self.bits = np.uint64(8 * width)
        self.mask = np.uint64((1 << 8 * width) - 1)
        # symbols of the first text that each symbol stands for, first symbol of each bucket
        self.weights = np.ones(256, np.uint8)
        self.bounds = np.arange(256)

    def __len__(self) -> int:
        return len(self.symbols) - self.pad

    def at(self, pos: np.ndarray) -> np.ndarray:
        return self.symbols.gather(pos + self.pad)

    def windows(self, pos: np.ndarray) -> np.ndarray:
        """The symbols before each position, the nearest one in the lowest bits."""
        rows = self.symbols.gather(pos, self.pad)
        if self.width == 1:
            return np.ascontiguousarray(rows).view(">u8")[:, 0].astype(np.uint64)
        return (rows[:, 0].astype(np.uint64) << np.uint64(32)) | rows[:, 1].astype(np.uint64)

    def origin(self, pos: np.ndarray) -> np.ndarray:
        return pos if self.base is None else self.base.gather(pos)

    def _shared_at_end(self, one: np.ndarray, two: np.ndarray, width: int) -> np.ndarray:
        """Up to ``width`` bytes that stretches of the first text share, where some may run past its end, which is no symbol."""
        first, n = self.first, len(self.first)
        rows = [np.full((len(one), width), -1, np.int16) for _ in range(2)]
        for fill, at in zip(rows, (one, two)):
            for k, start in enumerate(at.tolist()):
                if start < n:
                    own = first.symbols.read(start + first.pad, start + first.pad + width)
                    fill[k, : len(own)] = own
        differ = (rows[0] != rows[1]) | (rows[0] < 0)
        return np.where(differ.any(1), differ.argmax(1), width)

    def shared(self, one: np.ndarray, two: np.ndarray) -> np.ndarray:
        """Prefix that pairs of suffixes share, by comparison in the first text."""
        a, b = self.origin(one), self.origin(two)
        first, n = self.first, len(self.first)
        out = np.zeros(len(a), np.uint8)
        live, done = np.arange(len(a)), 0
        while len(live) and done < self.cap:
            for s in range(0, len(live), max(1, STEP // 8)):
                some = live[s : s + max(1, STEP // 8)]
                width = min(16, self.cap - done)
                x, y = a[some] + done, b[some] + done
                inside = np.maximum(x, y) + 16 <= n
                if not inside.all():
                    out[some[~inside]] = done + self._shared_at_end(x[~inside], y[~inside], width)
                    some, x, y = some[inside], x[inside], y[inside]
                differ = (first.symbols.gather(x + first.pad, 16) ^ first.symbols.gather(y + first.pad, 16)).reshape(-1, 16).view("<u8")
                early = differ[:, 0] != 0
                word = np.where(early, differ[:, 0], differ[:, 1])
                lowest = np.frexp((word & (~word + np.uint64(1))).astype(np.float64))[1]  # bit of the first byte that differs, from 1; 0: none
                out[some] = done + np.minimum(np.where(lowest == 0, 16, np.where(early, 0, 8) + ((lowest - 1) >> 3)), width)
            done += min(16, self.cap - done)
            live = live[out[live] == done]
        return out


def _range_least(values: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """Least value of each stretch first..last, by a table of stretches of powers of two."""
    n = len(values)
    depth = max(1, int(n).bit_length())
    table = np.empty((depth, n), values.dtype)
    table[0] = values
    for k in range(1, depth):
        half, prior = 1 << (k - 1), table[k - 1]
        table[k] = prior
        if half < n:
            np.minimum(prior[: n - half], prior[half:], out=table[k, : n - half])
    k = _LOGS[np.minimum(last - first + 1, len(_LOGS) - 1)]
    flat = table.reshape(-1)
    row = k * n
    return np.minimum(flat[row + first], flat[row + last + 1 - (1 << k)])


_LOGS = np.concatenate([[0], np.frexp(np.arange(1, 4 * STEP + 2, dtype=np.float64))[1] - 1]).astype(np.int64)


class _Sweep:
    """One direction of induction over a level; keys are symbols, or their mirror images when it goes down."""

    def __init__(self, level: Level, down: bool, budget: int):
        self.level, self.down = level, down
        n_symbols = len(level.weights)
        self.top = n_symbols - 1
        if down:
            self.weights = level.weights[::-1]
            ends = np.append(level.bounds[1:], n_symbols) - 1
            self.bounds = (self.top - ends)[::-1]
        else:
            self.weights, self.bounds = level.weights, level.bounds
        self.own = Lists(len(self.bounds), _TUPLE, budget // 2)
        self.given = Lists(len(self.bounds), _TUPLE, budget // 2)
        self.least = np.zeros(n_symbols, np.uint8)
        self.last = (-1, 0, -1)  # key, kind and position of the suffix met last

    def bucket(self, records: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.bounds, records["sym"], "right") - 1

    def give(self, pos: np.ndarray, symbols: np.ndarray, common: np.ndarray, windows: np.ndarray, left: np.ndarray, own: bool = False) -> None:
        """Suffixes in the order in which the sweep is to meet them."""
        records = np.empty(len(pos), _TUPLE)
        records["pos"], records["win"], records["com"], records["left"] = pos, windows, common, left
        records["sym"] = self.top - symbols.astype(np.int64) if self.down else symbols
        (self.own if own else self.given).push(self.bucket(records), records)

    def _refill(self, records: np.ndarray) -> np.ndarray:
        """Tuples that have used up the symbols they carry get new ones."""
        dry = np.flatnonzero((records["left"] == 0) & (records["pos"] > 0))
        if len(dry):
            records = records.copy()
            pos = records["pos"][dry]
            records["win"][dry] = self.level.windows(pos)
            records["left"][dry] = np.minimum(pos, self.level.pad)
        return records

    def _before(self, records: np.ndarray) -> np.ndarray:
        """Key of the symbol before each suffix; -1 where there is none."""
        key = (records["win"] & self.level.mask).astype(np.int64)
        if self.down:
            key = self.top - key
        key[records["pos"] == 0] = -1
        return key

    def _values(self, records: np.ndarray, kind: np.ndarray) -> np.ndarray:
        """Prefix that each suffix shares with the one met before it."""
        key = records["sym"]
        common = records["com"].copy()
        before_key = np.append(self.last[0], key[:-1])
        before_kind = np.append(self.last[1], kind[:-1])
        first = (key != before_key) | (kind != before_kind)
        if self.level.width == 1:
            common[key != before_key] = 0
            first &= key == before_key
        first[0] &= self.last[2] >= 0
        at = np.flatnonzero(first)
        if len(at):  # the first of its symbol and kind: what its tuple carries tells of others
            common[at] = self.level.shared(np.append(self.last[2], records["pos"][:-1])[at], records["pos"][at])
        if self.last[2] < 0:
            common[0] = 0
        self.last = (int(key[-1]), int(kind[-1]), int(records["pos"][-1]))
        return common

    def _scan(self, records: np.ndarray, kind: np.ndarray, before: np.ndarray, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray]:
        """Meet suffixes in order: (their values, tuples pushed to the bucket lo..hi, the others went to their lists)."""
        common = self._values(records, kind)
        at = np.flatnonzero(before >= records["sym"] + kind)
        overall = common.min()
        if not len(at):
            np.minimum(self.least, overall, out=self.least)
            return common, records[:0]
        keys = before[at]
        order = np.argsort(keys.astype(np.uint8) if self.level.width == 1 else keys, kind="stable")
        at, keys = at[order], keys[order]
        fresh = np.append(True, keys[1:] != keys[:-1])
        begin = np.where(fresh, 0, np.append(0, at[:-1] + 1))
        value = _range_least(common, begin, at)
        heads = np.flatnonzero(fresh)
        value[heads] = np.minimum(value[heads], self.least[keys[heads]])
        tails = np.append(heads[1:], len(keys)) - 1
        behind = np.append(np.minimum.accumulate(common[::-1])[::-1], _FAR)
        np.minimum(self.least, overall, out=self.least)
        self.least[keys[tails]] = behind[at[tails] + 1]
        pushed = records[at]
        pushed["pos"] -= 1
        pushed["win"] >>= self.level.bits
        pushed["sym"] = keys
        pushed["left"] -= 1
        pushed["com"] = np.minimum(value.astype(np.int16) + self.weights[keys], self.level.cap)
        a, b = np.searchsorted(keys, [lo, hi])
        if a == b:
            self.own.push(self.bucket(pushed), pushed)
            return common, records[:0]
        for part in (pushed[:a], pushed[b:]):
            self.own.push(self.bucket(part), part)
        return common, pushed[a:b]

    def run(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(tuples, kinds, values) of all suffixes that it meets, in order; kind 1 was given, kind 0 pushed."""
        ends = np.append(self.bounds[1:], self.top + 1)
        for bucket, (lo, hi) in enumerate(zip(self.bounds.tolist(), ends.tolist())):
            if hi - lo == 1:
                # one symbol: its tuples come in order, those pushed meanwhile last
                for kind, lists in ((0, self.own), (1, self.given)):
                    for part in lists.take(bucket, self.bucket):
                        part = self._refill(part)
                        kinds = np.full(len(part), kind, np.int8)
                        common, _ = self._scan(part, kinds, self._before(part), 0, 0)
                        yield part, kinds, common
                continue
            held = [[*lists.take(bucket, self.bucket)] for lists in (self.own, self.given)]
            sizes = [sum(map(len, parts)) for parts in held]
            if not sum(sizes):
                continue
            rest = self._refill(np.concatenate([p for parts in held for p in parts]))
            kinds = np.repeat(np.array([0, 1], np.int8), sizes)
            order = np.argsort(rest["sym"].astype(np.int64) * 2 + kinds, kind="stable")
            rest, kinds = rest[order], kinds[order]
            before = self._before(rest)
            while len(rest):
                # everything below the least symbol that is pushed within the bucket can be met at once
                inside = before[(before >= rest["sym"] + kinds) & (before < hi)]
                n = int(np.searchsorted(rest["sym"], inside.min())) if len(inside) else len(rest)
                if not n:
                    n = int(np.searchsorted(rest["sym"].astype(np.int64) * 2 + kinds, 2 * int(rest["sym"][0]) + 1))
                n = min(n, STEP)
                common, pushed = self._scan(rest[:n], kinds[:n], before[:n], lo, hi)
                yield rest[:n], kinds[:n], common
                rest, kinds, before = rest[n:], kinds[n:], before[n:]
                if len(pushed):
                    pushed = self._refill(pushed)
                    rest, kinds = np.concatenate([rest, pushed]), np.append(kinds, np.zeros(len(pushed), np.int8))
                    before = np.append(before, self._before(pushed))
                    order = np.argsort(rest["sym"].astype(np.int64) * 2 + kinds, kind="stable")
                    rest, kinds, before = rest[order], kinds[order], before[order]


def _leftmost(level: Level) -> Column:
    """Positions of the leftmost-S suffixes in ascending order; reads the text once, from its end."""
    n = len(level)
    found = Column("<i8", level.room)
    block = 1 << 20
    after, after_s = -1, False  # the text's end is less than all symbols
    for lo in range((n - 1) // block * block, -1, -block):
        text = level.symbols.read(lo + level.pad - 1, lo + level.pad + block).astype(np.int64)
        own = text[1:]
        step = np.sign(np.append(own[1:], after) - own)
        decided = np.flatnonzero(step)
        s_type = np.empty(len(own), bool)
        end = int(decided[-1]) + 1 if len(decided) else 0
        s_type[:end] = np.repeat(step[decided] > 0, np.diff(decided, prepend=-1))
        s_type[end:] = after_s
        is_first = s_type & (text[:-1] > own)
        if lo == 0:
            is_first[0] = False
        found.append(np.flatnonzero(is_first)[::-1] + lo)
        after, after_s = int(own[0]), bool(s_type[0])
    out, m = Column("<i8", level.room), len(found)
    for s in range(0, m, STEP):
        out.append(found.read(max(0, m - s - STEP), m - s)[::-1])
    return out


class _Names:
    """Names of the strings between leftmost-S suffixes, given in the strings' order."""

    def __init__(self, level: Level, lms: Column, budget: int):
        self.level, self.lms, self.budget = level, lms, budget
        self.per, self.bits = _PER_KEY[level.width], _BITS[level.width]
        self.end = (1 << self.bits) - 1  # after a string's last symbol: greater than all
        self.limit = max(1 << 14, budget // 256)  # strings that are sorted in memory
        self.count = 0
        self.weights = []
        self.sizes = Column("<i4", level.room)
        self.by_index = Lists(-(-len(lms) // STEP), np.dtype([("index", "<i8"), ("name", "<i8")]), budget // 2)
        self.order = [Column("<i8", level.room), Column("u1", level.room)]  # numbers in order, whether the name is new
        self.carry = None  # strings that have this name so far

    def _keys(self, pos: np.ndarray, size: np.ndarray, turn: int) -> np.ndarray:
        """Sorting keys of the symbols turn * per onwards; symbols count from 1, the text's end is 0."""
        n, out = len(self.level), np.zeros(len(pos), np.uint64)
        for k in range(turn * self.per, (turn + 1) * self.per):
            at = pos + k
            code = np.where(k < size, 0, self.end)
            inside = np.flatnonzero((k < size) & (at < n))
            code[inside] = self.level.at(at[inside]).astype(np.int64) + 1
            out = (out << np.uint64(self.bits)) | code.astype(np.uint64)
        return out

    def records(self) -> Iterator[np.ndarray]:
        m, n = len(self.lms), len(self.level)
        for s in range(0, m, STEP):
            pos = self.lms.read(s, s + STEP + 1)
            own = pos[: min(STEP, m - s)]
            out = np.empty(len(own), _KEYED)
            out["pos"], out["index"] = own, np.arange(s, s + len(own))
            out["size"] = np.minimum(np.append(pos, n)[1 : len(own) + 1] - own + 1, self.level.cap + 1)
            out["key"] = self._keys(own, out["size"], 0)
            yield out

    def sort(self) -> None:
        self._sort(self.records(), len(self.lms), 0)

    def _sort(self, parts: Iterator[np.ndarray], count: int, turn: int) -> None:
        if count <= self.limit:
            held = list(parts)
            if held:
                self._sort_held(np.concatenate(held), turn)
            return
        # too many for memory: deal them out by key, or by the next key where all are equal
        whole = Column(_KEYED, self.level.room)
        for part in parts:
            whole.append(part)
        sample = np.sort(whole.gather(np.linspace(0, count - 1, 4096).astype(np.int64))["key"])
        cuts = np.unique(sample[:: max(1, 4096 * self.limit // (4 * count))])
        low, high = cuts[0], cuts[-1]
        if low == high:
            low, high = (f([f(whole.read(s, s + STEP)["key"]) for s in range(0, count, STEP)]) for f in (np.min, np.max))
        if low == high:
            first = whole.read(0, 1)
            if int(first["size"][0]) < (turn + 1) * self.per or (turn + 1) * self.per >= self.level.cap:
                for s in range(0, count, STEP):
                    part = whole.read(s, s + STEP)
                    self._give(part, np.append(s == 0, np.zeros(len(part) - 1, bool)))
                return
            self._sort(self._next(whole, count, turn + 1), count, turn + 1)
            return
        # a frequent key has a bucket to itself
        edges = np.unique(np.concatenate([cuts, cuts + np.uint64(1)]))
        lists = Lists(len(edges) + 1, _KEYED, self.budget // 2, groups=False)
        counts = np.zeros(len(edges) + 1, np.int64)
        for s in range(0, count, STEP):
            part = whole.read(s, s + STEP)
            where = np.searchsorted(edges, part["key"], "right")
            order = np.argsort(where, kind="stable")
            lists.push(where[order], part[order])
            counts += np.bincount(where, minlength=len(counts))
        del whole
        for k, n in enumerate(counts.tolist()):
            if n:
                self._sort(lists.take(k), n, turn)

    def _next(self, whole: Column, count: int, turn: int) -> Iterator[np.ndarray]:
        for s in range(0, count, STEP):
            part = whole.read(s, s + STEP).copy()
            part["key"] = self._keys(part["pos"], part["size"], turn)
            yield part

    def _sort_held(self, held: np.ndarray, turn: int) -> None:
        held = held[np.argsort(held["key"], kind="stable")]
        new = np.append(True, held["key"][1:] != held["key"][:-1])
        while True:
            turn += 1
            tied = ~(new & np.append(new[1:], True))
            live = np.flatnonzero(tied & (held["size"] >= turn * self.per))  # an end is a symbol too
            if not len(live) or turn * self.per >= self.level.cap:
                break
            group = np.cumsum(new)[live]
            some = held[live]
            some["key"] = self._keys(some["pos"], some["size"], turn)
            order = np.lexsort((some["key"], group))
            some, group = some[order], group[order]
            held[live] = some
            new[live] |= np.append(True, (some["key"][1:] != some["key"][:-1]) | (group[1:] != group[:-1]))
        for s in range(0, len(held), STEP):
            self._give(held[s : s + STEP], new[s : s + STEP])

    def _give(self, held: np.ndarray, new: np.ndarray) -> None:
        """The next strings in order, with whether each differs from the one before."""
        names = self.count - 1 + np.cumsum(new)
        heads = np.flatnonzero(new)
        if len(heads):
            self.weights.append(self._weight(held["pos"][heads], held["index"][heads]))
            self.count += len(heads)
        self.order[0].append(held["index"])
        self.order[1].append(new)
        counts = np.bincount(names - names[0])
        if self.carry is not None:
            if new[0]:
                self.sizes.append(np.array([self.carry]))
            else:
                counts[0] += self.carry
        self.sizes.append(counts[:-1])
        self.carry = int(counts[-1])
        pairs = np.empty(len(held), self.by_index.dtype)
        pairs["index"], pairs["name"] = held["index"], names
        order = np.argsort(pairs["index"] // STEP, kind="stable")
        self.by_index.push(pairs["index"][order] // STEP, pairs[order])

    def _weight(self, pos: np.ndarray, index: np.ndarray) -> np.ndarray:
        """Symbols of the first text from a string's start to the next one's."""
        follows = np.minimum(index + 1, len(self.lms) - 1)
        there = self.lms.gather(follows)
        far = self.level.origin(there) - self.level.origin(pos)
        far[index == len(self.lms) - 1] = self.level.cap
        return np.minimum(far, self.level.cap).astype(np.uint8)


def _smaller(level: Level, lms: Column, names: _Names) -> Level:
    """The text of names."""
    out = Level(4, level.room, level.cap)
    out.first, out.base = level.first, Column("<i8", level.room)
    m = len(lms)
    for k in range(-(-m // STEP)):
        text = np.empty(min(STEP, m - k * STEP), np.int32)
        for part in names.by_index.take(k, lambda r: r["index"] // STEP):
            text[part["index"] - k * STEP] = part["name"]
        out.symbols.append(text)
        out.base.append(level.origin(lms.read(k * STEP, (k + 1) * STEP)))
    out.weights = np.concatenate(names.weights)
    # ranges of symbols of about as many suffixes each, frequent symbols by themselves
    target = max(1, int(m / max(1.0, (m / 2) ** 0.5)))
    bounds, seen, previous = [], 0, -1
    for s in range(0, names.count, STEP):
        counts = names.sizes.read(s, s + STEP).astype(np.int64)
        before = seen + np.cumsum(counts) - counts
        number = before // target * 2 + (counts >= target)
        new = np.append(number[0] != previous, number[1:] != number[:-1])
        bounds.append(np.flatnonzero(new) + s)
        seen, previous = seen + int(counts.sum()), int(number[-1])
    out.bounds = np.concatenate(bounds)
    return out


def _order_in_memory(names: _Names, m: int, depth: int) -> np.ndarray:
    """Suffix order of a short text of names by doubling, exact to ``depth`` names at least."""
    order = names.order[0].read(0, m)
    new = names.order[1].read(0, m).astype(bool)
    rank = np.empty(m, np.int64)
    done = 1
    while True:
        # a suffix's rank is the place of the first one that is like it; those alone in their rank stay
        at = np.flatnonzero(new)
        rank[order] = np.repeat(at, np.diff(np.append(at, m)))
        live = np.flatnonzero(~(new & np.append(new[1:], True)))
        if done >= depth or not len(live):
            return order
        some = order[live]
        behind = np.where(some + done < m, rank[np.minimum(some + done, m - 1)] + 1, 0)
        key = rank[some] * (m + 1) + behind
        turn = np.argsort(key, kind="stable")
        order = order.copy()
        order[live] = some[turn]
        key = key[turn]
        new[live] = np.append(True, key[1:] != key[:-1])
        done *= 2


def _order_of_leftmost(level: Level, depth: int, budget: int) -> tuple[Column, Column, Column]:
    """Leftmost-S positions, and in suffix order their numbers and the prefix shared with the one before."""
    lms = _leftmost(level)
    names = _Names(level, lms, budget)
    order, values, m = Column("<i8", level.room), Column("u1", level.room), len(lms)
    if not m:
        return lms, order, values
    names.sort()
    names.sizes.append(np.array([names.carry]))
    if names.count == m or 2 ** (depth + 1) >= level.cap:  # suffixes with the same name agree as far as callers look
        for s in range(0, m, STEP):
            pos = lms.gather(names.order[0].read(max(0, s - 1), s + STEP))
            common = np.full(len(pos) - (s > 0), level.cap, np.uint8)
            heads = np.flatnonzero(names.order[1].read(s, s + STEP))
            if not s:
                common[0], heads = 0, heads[1:]
            here = heads + (s > 0)
            common[heads] = level.shared(pos[here - 1], pos[here])
            values.append(common)
        return lms, names.order[0], values
    if m <= SMALL:
        found = _order_in_memory(names, m, -(-level.cap // 2 ** (depth + 1)))
        order.append(found)
        for s in range(0, m, STEP):
            pos = lms.gather(found[max(0, s - 1) : s + STEP])
            values.append(np.append(np.zeros(int(s == 0), np.uint8), level.shared(pos[:-1], pos[1:])))
        return lms, order, values
    smaller = _smaller(level, lms, names)
    del names
    descending = [Column("<i8", level.room), Column("u1", level.room)]
    for pos, common in _suffixes(smaller, depth + 1, budget):
        descending[0].append(pos)
        descending[1].append(common)
    for s in range(0, m, STEP):
        lo, hi = max(0, m - s - STEP), m - s
        order.append(descending[0].read(lo, hi)[::-1])
        # read upwards, a suffix's value is that of the one after it on the way down
        up = descending[1].read(lo + 1, hi + 1)
        values.append((np.append(up, np.uint8(0)) if len(up) < hi - lo else up)[::-1])
    return lms, order, values


def _suffixes(level: Level, depth: int, budget: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All suffixes in descending order, with the prefix that each shares with the one before in this order."""
    n = len(level)
    lms, order, values = _order_of_leftmost(level, depth, budget)
    up = _Sweep(level, False, budget)
    end = np.array([n - 1])
    up.give(end, level.at(end), np.zeros(1, np.uint8), level.windows(end), np.minimum(end, level.pad), own=True)
    for s in range(0, len(order), 8 * STEP):
        pos = lms.gather(order.read(s, s + 8 * STEP))
        up.give(pos, level.at(pos), values.read(s, s + 8 * STEP), level.windows(pos), np.minimum(pos, level.pad))
    del lms, order, values
    larger = Column(_TUPLE, level.room)
    for records, kinds, _ in up.run():
        larger.append(records[kinds == 0])
    down = _Sweep(level, True, budget)
    m = len(larger)
    for s in range(0, m, STEP):
        lo, hi = max(0, m - s - STEP), m - s
        records = larger.read(lo, hi)[::-1]
        common = larger.read(lo + 1, hi + 1)["com"]
        common = (np.append(common, np.uint8(0)) if len(common) < hi - lo else common)[::-1]
        down.give(records["pos"], records["sym"], common, records["win"], records["left"])
    del up, larger
    for records, _, common in down.run():
        yield records["pos"], common


def sorted_suffixes(blocks, cap: int = 100, budget: int = 64_000_000) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Suffix positions in descending order of suffixes, with the prefix shared with the suffix before in this order.

    ``blocks``: the text as one array of bytes or an iterable of such.  The first
    value is 0.  Suffixes that agree in ``cap`` symbols, at most 254, are next to
    each other in no special order.  ``budget``: bytes of queues and of scratch
    arrays held in memory, beside ``STEP`` entries of each.
    """
    if not 0 < cap < 255:
        raise ValueError("cap must be 1 to 254")
    level = Level(1, budget // 16, cap)
    for block in [blocks] if isinstance(blocks, np.ndarray) else blocks:
        level.symbols.append(block)
    if len(level):
        yield from _suffixes(level, 0, budget // 4)
