"""Brute force in plain Python, and comparison of results as bags."""

from __future__ import annotations

import math
from collections import Counter
from itertools import combinations


def bag(df, digits: int = 6) -> Counter:
    def plain(v):
        if isinstance(v, float):
            return "nan" if math.isnan(v) else round(v, digits) + 0.0
        return v

    return Counter(tuple(plain(v) for v in row) for row in df.collect())


def brute_compact(rows: list[tuple], n: int, k: int) -> Counter:
    """(values, positions, count) of every group of every k-subset."""
    found = Counter()
    for s in combinations(range(n), k):
        for key, count in Counter(tuple(r[p] for p in s) for r in rows).items():
            found[(*key, *(p + 1 for p in s), count)] += 1
    return found


def brute_wide(rows: list[tuple], n: int, k: int) -> Counter:
    """(values or None, flags, count)."""
    found = Counter()
    for s in combinations(range(n), k):
        for key, count in Counter(tuple(r[p] for p in s) for r in rows).items():
            values = dict(zip(s, key, strict=True))
            found[(*(values.get(i) for i in range(n)), *(0 if i in s else 1 for i in range(n)), count)] += 1
    return found
