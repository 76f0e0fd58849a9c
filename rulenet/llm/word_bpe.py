"""Merges of a byte-level BPE vocabulary whose words end in ``</w>``, for many words at once by numpy.

Words of about equal length are columns of a matrix.  A round finds the pair of
least rank in every column, leftmost on a tie, and merges it; neighbours are
linked, so nothing moves.  Only the two pairs beside a merge get a new rank.
"""

from __future__ import annotations

import json

import numpy as np

#: Longest words in bytes; words a matrix.
LONGEST = 60
_COLUMNS = 1 << 14
_NONE = np.uint16(0xFFFF)  # no symbol: before, behind or merged away
_NEVER = np.int32(1 << 30)


def byte_signs() -> list[str]:
    """The sign that stands for each byte in such vocabularies."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    signs = dict.fromkeys(range(256), "")
    spare = 256
    for b in range(256):
        signs[b] = chr(b if b in shown else spare)
        spare += b not in shown
    return list(signs.values())


class WordMerges:
    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        if model["type"] != "BPE" or model["end_of_word_suffix"] != "</w>" or model["continuing_subword_prefix"] or model["dropout"] or model["ignore_merges"]:
            raise ValueError("a vocabulary of another kind")
        vocabulary = model["vocab"]
        if max(vocabulary.values()) >= _NONE:
            raise ValueError("ids of more than 16 bits")
        self.inner = np.array([vocabulary[s] for s in byte_signs()], np.uint16)
        self.final = np.array([vocabulary[s + "</w>"] for s in byte_signs()], np.uint16)
        pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        self.product = np.array([vocabulary[a + b] for a, b in pairs], np.uint16)
        keys = np.array([(vocabulary[a] << 16) | vocabulary[b] for a, b in pairs], np.uint32)
        self._place(keys)

    def _place(self, keys: np.ndarray) -> None:
        """Open addressing; at least four slots a pair."""
        bits = max(4, int(4 * len(keys)).bit_length())
        self.shift, self.mask = np.uint32(32 - bits), (1 << bits) - 1
        self.keys = np.full(1 << bits, 0xFFFFFFFF, np.uint32)
        self.ranks = np.full(1 << bits, _NEVER >> 6, np.int32)
        left, at = np.arange(len(keys)), self._slot(keys)
        while len(left):
            free = np.flatnonzero(self.keys[at] == 0xFFFFFFFF)
            _, first = np.unique(at[free], return_index=True)  # one pair a free slot
            won = free[first]
            self.keys[at[won]], self.ranks[at[won]] = keys[left[won]], left[won]
            rest = np.ones(len(left), bool)
            rest[won] = False
            left, at = left[rest], (at[rest] + 1) & self.mask

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * np.uint32(2654435769)) >> self.shift).astype(np.int64)

    def _rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Ranks of pairs of symbols, with room for a place below; pairs that never merge have the largest number."""
        key = (left.astype(np.uint32) << np.uint32(16)) | right
        at = self._slot(key)
        met = self.keys.take(at)
        out = np.where(met == key, self.ranks.take(at), _NEVER >> 6)
        more = np.flatnonzero((met != key) & (met != 0xFFFFFFFF))
        while len(more):
            here = (at[more] + 1) & self.mask
            at[more] = here
            met = self.keys.take(here)
            hit = met == key[more]
            out[more[hit]] = self.ranks.take(here[hit])
            more = more[~hit & (met != 0xFFFFFFFF)]
        return out << 6

    def _matrix(self, data: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids one word after another, how many of each); ``sizes`` ascend."""
        n, most = len(sizes), int(sizes[-1])
        symbols = np.full((most + 2, n), _NONE)
        for k in range(most):
            c = int(np.searchsorted(sizes, k, "right"))
            symbols[k + 1, c:] = self.inner.take(data.take(starts[c:] + k))
        columns = np.arange(n)
        symbols[sizes, columns] = self.final.take(data.take(starts + sizes - 1))
        places = np.arange(most + 2, dtype=np.int32)[:, None]
        ranks = np.full((most + 2, n), _NEVER, np.int32)
        ranks[1:most] = self._rank(symbols[1:most].reshape(-1), symbols[2 : most + 1].reshape(-1)).reshape(-1, n)
        ranks[1:most] |= places[1:most]
        after, before = (np.repeat(places + d, n, axis=1).reshape(-1) for d in (1, -1))
        flat = symbols.reshape(-1)
        while True:
            best = ranks.min(axis=0)
            some = np.flatnonzero(best < _NEVER)
            if not len(some):
                break
            if 4 * len(some) < 3 * len(best):  # columns that are done go
                ranks, best, columns = np.ascontiguousarray(ranks[:, some]), best[some], columns[some]
                some = np.arange(len(best))
            width, column, best = ranks.shape[1], columns[some], best[some]
            i = (best & 63).astype(np.int64)
            new = self.product.take(best >> 6)
            at = i * n + column
            j = after.take(at)
            gone = j.astype(np.int64) * n + column
            k, p = after.take(gone), before.take(at)
            behind, ahead = k.astype(np.int64) * n + column, p.astype(np.int64) * n + column
            flat[at], flat[gone], after[at], before[behind] = new, _NONE, k, i
            cells = ranks.reshape(-1)
            cells[j.astype(np.int64) * width + some] = _NEVER
            cells[i * width + some] = self._rank(new, flat.take(behind)) | i
            cells[p.astype(np.int64) * width + some] = self._rank(flat.take(ahead), new) | p
        rows = np.ascontiguousarray(symbols[1 : most + 1].T)
        kept = rows != _NONE
        return rows[kept], kept.sum(axis=1)

    def encode(self, data: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(order, ids, counts): the words in order of length, their ids one word after another, how many ids each has.

        Words are ``sizes`` bytes of ``data``, from 1 to ``LONGEST``.
        """
        order = np.argsort(sizes, kind="stable")
        starts, sizes = starts[order], sizes[order]
        done = [self._matrix(data, starts[k : k + _COLUMNS], sizes[k : k + _COLUMNS]) for k in range(0, len(order), _COLUMNS)]
        if not done:
            return order, np.empty(0, np.uint16), np.empty(0, np.int64)
        return order, np.concatenate([x for x, _ in done]), np.concatenate([c for _, c in done])
