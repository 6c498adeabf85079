"""The operator beside other grouping elements (M-12): their set lists are multiplied, as SQL concatenates them."""

from __future__ import annotations

from collections import Counter
from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce
from itertools import combinations, product
from math import comb

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subspace.functions.combinat import rank
from subspace.operators.group import k_subset_groups
from subspace.plans.spec import Agg, SpecError

#: Sets of one request: they are listed on the driver.
MAX_SETS = 200_000


@dataclass(frozen=True)
class Element:
    """A grouping element. ``kind``: ``columns`` (one set of all), ``subsets`` (all of size ``k``), ``cube``, ``rollup`` or
    ``sets`` (those of ``listed``)."""

    kind: str
    cols: tuple[str, ...]
    k: int = 0
    listed: tuple[tuple[str, ...], ...] = ()

    def size(self) -> int:
        n = len(self.cols)
        return {"columns": 1, "subsets": comb(n, self.k) if 0 <= self.k <= n else 0, "cube": 1 << n, "rollup": n + 1, "sets": len(self.listed)}[self.kind]

    def sets(self) -> list[tuple[str, ...]]:
        if self.kind == "subsets":
            return list(combinations(self.cols, self.k))
        if self.kind == "cube":
            return [s for k in range(len(self.cols), -1, -1) for s in combinations(self.cols, k)]
        if self.kind == "rollup":
            return [self.cols[:i] for i in range(len(self.cols), -1, -1)]
        return list(self.listed) if self.kind == "sets" else [self.cols]


def columns(*cols: str) -> Element:
    return Element("columns", cols)


def subsets(cols: Sequence[str], k: int) -> Element:
    if isinstance(k, bool) or not isinstance(k, int) or not 0 <= k <= len(cols):
        raise SpecError(f"k must be a whole number from 0 to {len(cols)}, not {k!r}")
    return Element("subsets", tuple(cols), k)


def cube(*cols: str) -> Element:
    return Element("cube", cols)


def rollup(*cols: str) -> Element:
    return Element("rollup", cols)


def sets(*listed: Sequence[str]) -> Element:
    return Element("sets", tuple(dict.fromkeys(c for s in listed for c in s)), listed=tuple(tuple(s) for s in listed))


def compose(elements: Sequence[Element]) -> tuple[list[str], Counter]:
    """All columns in order, and the sets (positions into them) with how often each occurs."""
    number = reduce(lambda a, e: a * e.size(), elements, 1)
    if number > MAX_SETS:
        raise SpecError(f"the elements make {number} sets; the bound is {MAX_SETS}")
    spelled: dict[str, str] = {}
    for e in elements:
        if len({c.lower() for c in e.cols}) < len(e.cols):
            raise SpecError("a grouping column is repeated")
        for c in e.cols:
            spelled.setdefault(c.lower(), c)
    place = {c: i for i, c in enumerate(spelled)}
    made = Counter(tuple(sorted({place[c.lower()] for s in chosen for c in s})) for chosen in product(*(e.sets() for e in elements)))
    return list(spelled.values()), made


def composed_groups(df: DataFrame, elements: Sequence[Element], aggs: Sequence[Agg] | None = None, *, flags=(), having: str | None = None, strategy: str = "auto", **options) -> DataFrame:
    """Groups of ``df`` under every set of the product of the elements, in the wide layout. A set that arises more than once gives
    its rows as often, as in SQL. Sets of one size are one request to the operator, so the kernels serve any composition."""
    cols, made = compose(elements)
    frames = []
    for size in sorted({len(s) for s in made}):
        chosen = {s: times for s, times in made.items() if len(s) == size}
        one = k_subset_groups(df, cols, size, aggs, flags=flags, having=having, combos=sorted(chosen), strategy="naive" if size == 0 else strategy, keep_id=True, **options)
        if max(chosen.values()) > 1:
            times = df.sparkSession.createDataFrame([(rank(s, len(cols)), n) for s, n in chosen.items()], "_id long, _times int")  # MAX_SETS rows at most
            one = one.join(F.broadcast(times), one["combo_id"] == F.col("_id")).withColumn("_times", F.explode(F.sequence(F.lit(1), "_times"))).drop("_id", "_times")
        frames.append(one.drop("combo_id"))
    return reduce(DataFrame.unionByName, frames)
