"""Memory and I/O model of the loop, in pages; plain numbers, or columns where columns are given.

``pages``: the size of the stored relation that counts (the relevant part after
selection), ``n``: buckets on each attribute, ``f``: uniformity of the hash
(largest bucket against the mean), ``mem``: main memory.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def _sqrt(x):
    return F.sqrt(x) if isinstance(x, Column) else math.sqrt(x)


def largest_bucket(pages, n, f=1.0):
    return f * pages / n


def selectivity(relevant, per_level):
    """Relevant relations of a level against the relations of a level."""
    return relevant / per_level


def seed_bucket_pages(pages, n, s, f=1.0):
    return f * pages * s / n


def mem_one_read(delta_pages, n, f=1.0):
    """The resident frontier bucket, one page of the stored side and n output pages."""
    return f * delta_pages / n + 1 + n


def feasible_n(pages: float, mem: float, f: float = 1.0) -> tuple[float, float] | None:
    """Least and greatest n for which one read an iteration is possible with a frontier as large as the relation."""
    disc = (mem - 1) ** 2 - 4 * f * pages
    if disc < 0:
        return None
    root = math.sqrt(disc)
    return ((mem - 1 - root) / 2, (mem - 1 + root) / 2)


def condition1(pages, f=1.0, form: str = "exact"):
    """Least memory for one read an iteration; ``printed`` is the rounded form that leaves out f and the one page."""
    return _sqrt(4 * pages) if form == "printed" else 1 + 2 * _sqrt(f * pages)


def condition2(pages, n, f=1.0):
    """Least memory for one read of the relation in the whole loop."""
    return (f / n + 1) * pages + 1


def regime(pages: float, mem: float, n: int, f: float = 1.0) -> str:
    """What the memory allows: the loop's ``regime``, or several passes."""
    if mem >= condition2(pages, n, f):
        return "all_in_memory"
    return "one_read_per_iteration" if mem >= mem_one_read(pages, n, f) else "multi_pass"


def suggest_buckets(pages: float, mem: float | None = None, f: float = 1.0) -> int:
    """A power of two near the best n, sqrt(f * pages), inside the feasible span when memory is given."""
    best = max(1.0, math.sqrt(f * pages))
    if mem is not None and (span := feasible_n(pages, mem, f)):
        best = min(max(best, span[0]), span[1])
    return 1 << max(0, round(math.log2(best)))
