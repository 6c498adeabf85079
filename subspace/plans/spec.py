"""What is asked for: the grouping specification and its checks (M-01, M-05 to M-09, M-11, M-12)."""

from __future__ import annotations

import re
from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import reduce
from itertools import combinations
from math import comb

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subspace.functions.combinat import ComboRange, rank


class SpecError(ValueError):
    """The request has no meaning: a wrong k, an unknown or repeated column, a type that can't be grouped."""


#: Aggregates whose states of two parts of the data can be merged by plain sums, minima and maxima.
MERGEABLE = {"count", "sum", "min", "max", "avg", "var"}
HOLISTIC = {"count_distinct", "approx_count_distinct", "percentile"}


@dataclass(frozen=True)
class Agg:
    """An aggregate: ``fn`` over ``column`` (None: count of rows) under a result name."""

    fn: str
    column: str | None = None
    name: str = ""
    fraction: float = 0.5

    def __post_init__(self):
        if self.fn not in MERGEABLE | HOLISTIC:
            raise SpecError(f"unknown aggregate {self.fn}")
        if self.column is None and self.fn != "count":
            raise SpecError(f"{self.fn} needs a column")
        if not self.name:
            object.__setattr__(self, "name", "cnt" if self.column is None else f"{self.fn}_{self.column}")

    @property
    def mergeable(self) -> bool:
        return self.fn in MERGEABLE

    def native(self) -> Column:
        c = None if self.column is None else F.col(self.column)
        made = {
            "count": lambda: F.count(F.lit(1) if c is None else c),
            "sum": lambda: F.sum(c),
            "min": lambda: F.min(c),
            "max": lambda: F.max(c),
            "avg": lambda: F.avg(c),
            "var": lambda: F.var_samp(c),
            "count_distinct": lambda: F.count_distinct(c),
            "approx_count_distinct": lambda: F.approx_count_distinct(c),
            "percentile": lambda: F.percentile(c, self.fraction),
        }[self.fn]()
        return made.alias(self.name)


@dataclass(frozen=True)
class GroupingSpec:
    cols: tuple[str, ...]
    k: int
    layout: str = "wide"
    names: tuple[str, ...] = ()
    fixed: tuple[str, ...] = ()
    aggs: tuple[Agg, ...] = field(default_factory=lambda: (Agg("count"),))
    flags: tuple[str, ...] = ()
    having: str | None = None
    combos: tuple[tuple[int, ...], ...] | None = None
    start: int = 0
    limit: int | None = None

    @property
    def n(self) -> int:
        return len(self.cols)

    @property
    def size(self) -> int:
        """Number of combinations."""
        if self.combos is not None:
            return len(self.combos)
        left = comb(self.n, self.k) - self.start
        return left if self.limit is None else max(0, min(left, self.limit))

    def combinations(self) -> Sequence[tuple[int, ...]]:
        """The combinations; a whole level or a range of one isn't listed."""
        return self.combos if self.combos is not None else ComboRange(self.n, self.k, self.start, self.size)

    def ids(self) -> Sequence[int]:
        return [rank(c, self.n) for c in self.combos] if self.combos is not None else range(self.start, self.start + self.size)

    def sets(self) -> list[list[str]]:
        return [[*self.fixed, *(self.cols[i] for i in c)] for c in self.combinations()]


def make_spec(df: DataFrame, cols: Sequence[str], k: int | None = None, **options) -> GroupingSpec:
    """Check a request against a table and fill in what can be inferred."""
    names = tuple(options.pop("names", ()) or ())
    if k is None:
        if not names:
            raise SpecError("either k or result names are needed")
        k = len(names)
        options.setdefault("layout", "compact")
    if names and len(names) != k:
        raise SpecError(f"{len(names)} result names for combinations of {k}")
    cols, fixed = tuple(cols), tuple(options.pop("fixed", ()) or ())
    if isinstance(k, bool) or not isinstance(k, int) or not 0 <= k <= len(cols):
        raise SpecError(f"k must be a whole number from 0 to {len(cols)}, not {k!r}")
    both = [*cols, *fixed]
    if len({c.lower() for c in both}) < len(both):
        raise SpecError("a grouping column is repeated")
    types = {f.name.lower(): f.dataType for f in df.schema}
    for c in both:
        if c.lower() not in types:
            raise SpecError(f"unknown column {c}")
        if isinstance(types[c.lower()], T.MapType):
            raise SpecError(f"column {c} is a map, which can't be grouped")
    aggs = tuple(options.pop("aggs", None) or (Agg("count"),))
    for a in aggs:
        if a.column is not None and a.column.lower() not in types:
            raise SpecError(f"unknown column {a.column}")
    flags = options.pop("flags", ()) or ()
    flags = cols if flags is True else tuple(flags)
    if set(flags) - set(cols):
        raise SpecError("flags are for grouping columns")
    combos = options.pop("combos", None)
    if containing := options.pop("containing", None):
        at = cols.index(containing)
        combos = [c for c in combinations(range(len(cols)), k) if at in c]
    if combos is not None:
        combos = tuple(tuple(sorted(c)) for c in combos)
        if any(len(c) != k or len(set(c)) != k or c and not 0 <= c[0] <= c[-1] < len(cols) for c in combos):
            raise SpecError("a combination doesn't fit the columns")
    layout = options.pop("layout", "wide")
    if layout not in ("wide", "compact"):
        raise SpecError(f"unknown layout {layout}")
    if layout == "compact" and not names:
        names = tuple(f"c{i + 1}" for i in range(k))
    _check_result_names([*fixed, *(cols if layout == "wide" else names), *([] if layout == "wide" else [f"pos{j + 1}" for j in range(k)]), *[f"grp_{c}" for c in flags], *[a.name for a in aggs]])
    having, start, limit = options.pop("having", None), options.pop("start", 0), options.pop("limit_combos", None)
    if options:
        raise SpecError(f"unknown options {sorted(options)}")
    return GroupingSpec(cols, k, layout, names, fixed, aggs, flags, having, combos, start, limit)


#: Names that stand for something inside the engine while a result is made.
RESERVED = re.compile(r"combo_id|_grp_\d+|_there|_flags|_p|_in_.*", re.I)


def _check_result_names(names: Sequence[str]) -> None:
    """A result has each name once, in any case of letters, whatever the strategy; otherwise strategies would differ."""
    seen: set[str] = set()
    for name in names:
        if RESERVED.fullmatch(name):
            raise SpecError(f"the name {name} is reserved; rename the column or aggregate")
        if name.lower() in seen:
            raise SpecError(f"the result would have two columns {name}; rename the column or aggregate")
        seen.add(name.lower())


NUMERIC = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType)


def kernel_takes(df: DataFrame, spec: GroupingSpec) -> bool:
    """Whether the aggregates have mergeable states over plain numbers and the columns can get codes."""
    inputs = [a.column for a in spec.aggs if a.column is not None]
    nested = (T.ArrayType, T.StructType, T.MapType, T.DayTimeIntervalType, T.YearMonthIntervalType, T.CalendarIntervalType)
    return (
        all(a.mergeable for a in spec.aggs)
        and all(isinstance(df.schema[c].dataType, NUMERIC) for c in inputs)
        and not any(isinstance(df.schema[c].dataType, nested) for c in [*spec.fixed, *spec.cols])
    )


def common_type(types: Sequence[T.DataType]) -> T.DataType:
    """Type of the value columns of the compact layout: the type itself if all are equal, the widest number
    type if all are numbers, else text."""
    if not types or all(t == types[0] for t in types):
        return types[0] if types else T.StringType()
    order = [T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType]
    if all(type(t) in order for t in types):
        return reduce(lambda a, b: a if order.index(type(a)) >= order.index(type(b)) else b, types)
    if all(isinstance(t, T.NumericType) for t in types):
        return T.DoubleType()
    return T.StringType()

