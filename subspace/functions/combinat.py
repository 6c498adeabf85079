"""Combinations of attribute positions: counting, ranking, enumeration (M-02, M-13, M-14).

Positions are 0-based inside the engine and 1-based in results. The id of a combination is its rank
in lexicographic order, so it can be computed in any worker and no table of ids has to be shipped.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass
from itertools import combinations, islice
from math import comb

from pyspark.sql import DataFrame, SparkSession


def rank(positions: Sequence[int], n: int) -> int:
    """Place of an ascending position list among all of its length."""
    k, before, start = len(positions), 0, 0
    for i, p in enumerate(positions):
        # combinations that agree up to i and have a smaller position there
        before += comb(n - start, k - i) - comb(n - p, k - i)
        start = p + 1
    return before


def unrank(number: int, n: int, k: int) -> tuple[int, ...]:
    """Inverse of ``rank``."""
    if not 0 <= number < comb(n, k):
        raise ValueError(f"no combination {number} of {k} out of {n}")
    found, p = [], 0
    for left in range(k, 0, -1):
        while (skipped := comb(n - p - 1, left - 1)) <= number:
            number -= skipped
            p += 1
        found.append(p)
        p += 1
    return tuple(found)


def combination_range(n: int, k: int, start: int, count: int) -> Iterator[tuple[int, ...]]:
    """``count`` combinations from rank ``start`` on, each from the one before it."""
    if count <= 0 or start >= comb(n, k):
        return
    current = list(unrank(start, n, k))
    for _ in range(count):
        yield tuple(current)
        i = k - 1
        while i >= 0 and current[i] == n - k + i:
            i -= 1
        if i < 0:
            return
        current[i] += 1
        for j in range(i + 1, k):
            current[j] = current[j - 1] + 1


@dataclass(frozen=True)
class ComboRange(Sequence):
    """``count`` combinations from rank ``start`` on, as a list that holds none of them: workers get the numbers and
    unrank. With ``lead``, each has the positions 0 to ``lead - 1`` in front and its own moved behind them."""

    n: int
    k: int
    start: int
    count: int
    lead: int = 0

    def __len__(self) -> int:
        return self.count

    def _moved(self, combo: tuple[int, ...]) -> tuple[int, ...]:
        return (*range(self.lead), *(self.lead + p for p in combo)) if self.lead else combo

    def __getitem__(self, at):
        if isinstance(at, slice):
            a, b, step = at.indices(self.count)
            if step != 1:
                raise ValueError("a range of combinations has no steps")
            return ComboRange(self.n, self.k, self.start + a, max(0, b - a), self.lead)
        if not -self.count <= at < self.count:
            raise IndexError(at)
        return self._moved(unrank(self.start + at % self.count, self.n, self.k))

    def __iter__(self) -> Iterator[tuple[int, ...]]:
        return map(self._moved, combination_range(self.n, self.k, self.start, self.count))


def expand_to_sets(cols: Sequence[str], k: int) -> list[list[str]]:
    """M-02: the list of grouping sets the operator stands for."""
    return [list(s) for s in combinations(cols, k)]


def lattice_sizes(spark: SparkSession, n_max: int) -> DataFrame:
    """M-13: sets of a cube, a rollup and one level, for every n up to ``n_max`` and k up to n.

    Exact integers as text, as a cube of many attributes exceeds any number type."""
    rows = [(n, k, str(1 << n), n + 1, str(comb(n, k))) for n in range(1, n_max + 1) for k in range(n + 1)]
    return spark.createDataFrame(rows, "n int, k int, cube string, rollup int, level string")


def query_length(form: str, names: Sequence[str], k: int) -> int:
    """M-14: characters of the grouping clause of a query. ``form``: sets, cube or operator."""
    n, total = len(names), sum(map(len, names))
    if form == "operator":
        return len(f"GROUP BY GROUPING COMBINATIONS(({', '.join(names)}), {k})")
    if form == "sets":
        m = comb(n, k)
        # every name occurs in C(n-1, k-1) sets
        inner = total * comb(n - 1, k - 1) + 2 * max(0, k - 1) * m if k else 0
        return len("GROUP BY GROUPING SETS ()") + inner + 2 * m + 2 * max(0, m - 1)
    if form == "cube":
        one = total + n * len("GROUPING() = 0") + (n - 1) * len(" AND ") + 2
        unwanted = (1 << n) - comb(n, k)
        return len(f"GROUP BY CUBE({', '.join(names)}) HAVING NOT()") + unwanted * one + max(0, unwanted - 1) * len(" OR ")
    raise ValueError(form)


def first_combinations(n: int, k: int, limit: int) -> list[tuple[int, ...]]:
    return list(islice(combinations(range(n), k), limit))
