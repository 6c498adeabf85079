"""Attributes to small codes (O-42, O-43). Code 0 stands for NULL, real values are 1 to the domain's size."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subspace.plans.spec import SpecError

#: Values of one dictionary, and of a dictionary that is looked up by scanning an array literal.
MAX_DICTIONARY, SMALL_DICTIONARY = 65_536, 64
#: Width of an integer range that is coded by subtraction.
MAX_RANGE = 65_536


@dataclass(frozen=True)
class Domain:
    """Values behind codes 1 to ``size``: a range of integers from ``low``, or listed ``values``."""

    type: T.DataType
    size: int
    low: int | None = None
    values: tuple[Any, ...] | None = None

    def decode(self, code: Column) -> Column:
        if self.values is None:
            value = (code.cast("long") + (self.low - 1)).cast(self.type)
        else:
            table = F.array(*[F.lit(v).cast(self.type) for v in self.values]) if self.values else F.array().cast(T.ArrayType(self.type))
            value = F.get(table, (code - 1).cast("int"))
        return F.when(code > 0, value)


@dataclass(frozen=True)
class Coded:
    """A frame of codes: ``columns`` hold integer codes with the given domains, other columns are kept."""

    frame: DataFrame
    columns: tuple[str, ...]
    domains: tuple[Domain, ...]
    labels: tuple[str, ...] = ()  # what the columns are called in the source

    @property
    def radices(self) -> list[int]:
        return [d.size + 1 for d in self.domains]


def equi_width(x: Column, bins: int, low: float, high: float) -> Column:
    """Bin numbers 1 to ``bins`` of equal width; values outside go to the first or last bin, NULL to 0."""
    at = F.floor((x.cast("double") - F.lit(float(low))) / F.lit(float(high - low)) * F.lit(float(bins)))
    return F.when(x.isNull(), 0).otherwise(F.greatest(F.lit(1), F.least(F.lit(bins), at + 1))).cast("int")


def explicit_bins(x: Column, edges: Sequence[float]) -> Column:
    """Number of the interval between ascending edges: 1 below the first, len(edges) + 1 from the last on."""
    past = [F.when(x >= e, 1).otherwise(0) for e in edges]
    total = F.lit(1)
    for p in past:
        total = total + p
    return F.when(x.isNull(), 0).otherwise(total).cast("int")


def hash_bucket(x: Column, bins: int) -> Column:
    return F.when(x.isNull(), 0).otherwise(F.pmod(F.xxhash64(x), F.lit(bins)) + 1).cast("int")


def equi_depth_edges(df: DataFrame, column: str, bins: int, accuracy: int = 10_000) -> list[float]:
    """Inner edges of bins of about equal counts; for ``explicit_bins``. One job, ``bins - 1`` values."""
    row = df.agg(F.percentile_approx(F.col(column).cast("double"), [i / bins for i in range(1, bins)], accuracy)).first()
    return sorted(set(row[0] or []))


def range_edges(df: DataFrame, column: str) -> tuple[float, float]:
    """Bounds for ``equi_width`` where none are given. One job."""
    row = df.agg(F.min(F.col(column).cast("double")), F.max(F.col(column).cast("double"))).first()
    return (row[0], row[1]) if row[0] is not None and row[0] < row[1] else ((row[0] or 0.0), (row[0] or 0.0) + 1.0)


def _normal(df: DataFrame, c: str) -> Column:
    """-0.0 becomes 0.0, as in Spark's own grouping."""
    return F.col(c) + F.lit(0.0).cast(df.schema[c].dataType) if isinstance(df.schema[c].dataType, (T.FloatType, T.DoubleType)) else F.col(c)


def measure_domains(df: DataFrame, cols: Sequence[str]) -> list[Domain] | None:
    """Domains of arbitrary columns, in two jobs at most: ranges and distinct counts, then the values of those
    that aren't narrow integer ranges. None if a column has too many values for a dictionary."""
    integral = (T.ByteType, T.ShortType, T.IntegerType, T.LongType)
    types = {c: df.schema[c].dataType for c in cols}
    asked = []
    for i, c in enumerate(cols):
        asked.append(F.approx_count_distinct(c, 0.02).alias(f"d{i}"))
        if isinstance(types[c], integral):
            asked += [F.min(c).alias(f"a{i}"), F.max(c).alias(f"b{i}")]
    facts = df.agg(*asked).first()
    domains: dict[str, Domain] = {}
    listed = []
    for i, c in enumerate(cols):
        low = facts[f"a{i}"] if isinstance(types[c], integral) else None
        if isinstance(types[c], integral) and (low is None or facts[f"b{i}"] - low < MAX_RANGE):
            domains[c] = Domain(types[c], 0 if low is None else facts[f"b{i}"] - low + 1, low=low or 0)
        elif facts[f"d{i}"] > MAX_DICTIONARY * 0.9:  # the estimate is good to a few percent
            return None
        else:
            listed.append((i, c))
    if listed:
        values = df.agg(*[F.array_sort(F.collect_set(_normal(df, c))).alias(f"v{i}") for i, c in listed]).first()
        for i, c in listed:
            if len(values[f"v{i}"]) > MAX_DICTIONARY:
                return None
            domains[c] = Domain(types[c], len(values[f"v{i}"]), values=tuple(values[f"v{i}"]))
    return [domains[c] for c in cols]


def encode(df: DataFrame, cols: Sequence[str], domains: Sequence[Domain], keep: Sequence[str] = ()) -> Coded:
    """Codes ``_g0, _g1, ...`` of the columns (NULL for code 0, which kernels put in), and the columns of ``keep``.

    One projection, so that a hundred attributes stay cheap. Dictionaries of more than a few values are joined by
    broadcast; their size was checked when they were made."""
    spark = df.sparkSession
    names = [f"_g{i}" for i in range(len(cols))]
    codes, words = [], []
    for name, c, domain in zip(names, cols, domains, strict=True):
        x = _normal(df, c)
        if domain.values is None:
            code = F.col(c) if domain.low == 1 else x.cast("long") - (domain.low - 1)
        elif domain.size <= SMALL_DICTIONARY:
            table = F.array(*[F.lit(v).cast(domain.type) for v in domain.values]) if domain.values else F.array().cast(T.ArrayType(domain.type))
            code = F.array_position(table, x)
        else:
            words.append((name, domain))
            codes.append(x.alias(name))
            continue
        if not (domain.values is None and domain.low == 1 and isinstance(df.schema[c].dataType, T.IntegerType)):
            code = code.cast("int")
        codes.append(code.alias(name))
    frame = df.select(*codes, *[F.col(c).alias(f"_v_{c}") for c in keep])
    for name, domain in words:
        schema = T.StructType([T.StructField("_word", domain.type), T.StructField("_code", T.IntegerType())])
        table = spark.createDataFrame([(v, i + 1) for i, v in enumerate(domain.values or ())], schema)
        frame = frame.join(F.broadcast(table), F.col(name) == table["_word"], "left").withColumn(name, F.col("_code")).drop("_word", "_code")
    return Coded(frame, tuple(names), tuple(domains), tuple(cols))


def encode_columns(df: DataFrame, cols: Sequence[str], keep: Sequence[str] = ()) -> Coded | None:
    """Codes of arbitrary columns; None if a dictionary would be too large."""
    for c in cols:
        if isinstance(df.schema[c].dataType, (T.ArrayType, T.StructType)):
            return None
        if isinstance(df.schema[c].dataType, T.MapType):
            raise SpecError(f"column {c} is a map, which can't be grouped")
    domains = measure_domains(df, cols)
    return None if domains is None else encode(df, cols, domains, keep)


def checked_codes(df: DataFrame, cards: dict[str, int]) -> DataFrame:
    """``df`` with NULL for code 0 in the columns of ``cards``; a code outside 0 to the cardinality ends the query. For Spark's
    own grouping; kernels check the codes they read."""

    def code(c: str) -> Column:
        own = F.col(f"`{c}`")
        return F.when(own.between(1, cards[c]), own).when(own != 0, F.raise_error(F.lit(out_of_range(c, "another code", cards[c]))).cast(df.schema[c].dataType)).alias(c)

    at = {c.lower(): c for c in cards}
    return df.select(*[code(at[c.lower()]) if c.lower() in at else F.col(f"`{c}`") for c in df.columns])


def out_of_range(column: str, held: str, size: int) -> str:
    return f"column {column} holds {held}; its codes go from 0 to {size}"


def known_codes(df: DataFrame, cards: dict[str, int], keep: Sequence[str] = ()) -> Coded:
    """Columns that already hold codes 0 (NULL) or 1 to their cardinality; nothing is measured."""
    for c in cards:
        if not isinstance(df.schema[c].dataType, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
            raise SpecError(f"column {c} holds no codes; they are whole numbers")
    domains = [Domain(df.schema[c].dataType, size, low=1) for c, size in cards.items()]
    return encode(df, list(cards), domains, keep)
