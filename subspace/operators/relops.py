"""Relational operators around the grouping (O-05, O-08 to O-35, O-39 to O-41, O-44), as thin as Spark allows."""

from __future__ import annotations

from collections.abc import Sequence
from math import comb

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from subspace.functions.combinat import combination_range, rank, unrank
from subspace.plans.spec import SpecError


#: Intervals of a range join, which every task compares with every row.
MAX_EDGES = 10_000


def sample_rows(df: DataFrame, fraction: float, seed: int) -> DataFrame:
    """O-05: a reproducible sample for planning; results of the operator are never sampled."""
    return df.sample(fraction, seed)


def to_client(result: DataFrame, max_rows: int) -> pa.Table:
    """O-07: a result as an Arrow table, refused if it has more rows than allowed."""
    table = result.limit(max_rows + 1).toArrow()
    if table.num_rows > max_rows:
        raise SpecError(f"the result has more than {max_rows} rows; write it instead")
    return table


def project_attributes(df: DataFrame, cols: Sequence[str], agg_inputs: Sequence[str] = ()) -> DataFrame:
    """O-08: the columns that a grouping needs and no others."""
    return df.select(*dict.fromkeys([*cols, *agg_inputs]))


def expand_vector(df: DataFrame, column: str, n: int, prefix: str = "e", keep: Sequence[str] = ()) -> DataFrame:
    """O-08: the components of an array as columns ``e1..en``; missing ones are NULL."""
    return df.select(*keep, *[F.get(column, F.lit(i)).alias(f"{prefix}{i + 1}") for i in range(n)])


def join_dimension(fact: DataFrame, dimension: DataFrame, on: Column | str | list[str], *, dimension_bytes: int | None = None, limit: int = 64 << 20) -> DataFrame:
    """O-12, O-13: equi-join, by broadcast only if the dimension's size is known to be within the limit; otherwise
    Spark chooses, and may still turn to a broadcast by what it measures while it runs."""
    return fact.join(F.broadcast(dimension) if dimension_bytes is not None and dimension_bytes <= limit else dimension, on)


def range_join(df: DataFrame, column: str, edges: DataFrame) -> DataFrame:
    """O-16: rows with the interval ``low <= value < high`` they lie in. ``edges``: ``bin, low, high``, at most ``MAX_EDGES``
    rows, which are counted and then broadcast. For sorted edges ``explicit_bins`` needs no join."""
    if edges.limit(MAX_EDGES + 1).count() > MAX_EDGES:
        raise SpecError(f"more than {MAX_EDGES} intervals")
    return df.join(F.broadcast(edges), (F.col(column) >= edges["low"]) & (F.col(column) < edges["high"]))


def as_of_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str, name: str) -> DataFrame:
    """O-18: for every row of ``left`` the latest ``value`` of ``right`` with the same key and a time not after it.

    Union and window: no pairs are made. A row of ``right`` counts for a ``left`` row of the same time. Rows of a key are
    sorted in one task, which spills but doesn't split; for keys that hold much of the data add a time bucket to the key."""
    columns = left.columns
    a = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias("_value"), F.lit(1).alias("_side"))
    b = right.select(*[F.col(c) if c in (key, time) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in columns], F.col(value).alias("_value"), F.lit(0).alias("_side"))
    seen = Window.partitionBy(key).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.unionByName(b).withColumn(name, F.last("_value", ignorenulls=True).over(seen)).where("_side = 1").select(*columns, name)


def interval_join(left: DataFrame, right: DataFrame, key: str, time: str, seconds: int) -> DataFrame:
    """O-18: pairs of the same key with ``right``'s time in the ``seconds`` up to ``left``'s. An equi-join on time
    buckets of the interval's width, each left row looking into its own and the one before.

    Times count as the nearest whole second, halves as the even one: what a cast of seconds to an integer gives in SQL."""
    whole = lambda c: F.rint(F.unix_micros(F.col(c).cast("timestamp")) / F.lit(1e6)).cast("long")
    bucket = lambda c: F.floor(whole(c) / seconds)
    a = left.select([F.col(c).alias(f"l_{c}") for c in left.columns]).withColumn("_b", F.explode(F.array(bucket(f"l_{time}"), bucket(f"l_{time}") - 1)))
    b = right.select([F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("_b", bucket(f"r_{time}"))
    gap = whole(f"l_{time}") - whole(f"r_{time}")
    return a.join(b, (a[f"l_{key}"] == b[f"r_{key}"]) & (a["_b"] == b["_b"])).where((gap >= 0) & (gap <= seconds)).drop("_b")


def semi_anti(df: DataFrame, keys: DataFrame, on: Sequence[str], keep: bool) -> DataFrame:
    """O-15."""
    return df.join(keys, list(on), "left_semi" if keep else "left_anti")


def top_cells(result: DataFrame, t: int) -> DataFrame:
    """O-22, O-26: the ``t`` largest groups of each combination, ties by key, with ``rank``. ``result``: compact, with ``combo_id``."""
    keys = [c for c in result.columns if c not in ("combo_id", "cnt")]
    order = Window.partitionBy("combo_id").orderBy(F.desc("cnt"), *[F.asc_nulls_first(c) for c in keys])
    return result.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= t)


def round_double(c: Column, digits: int) -> Column:
    """A double rounded by scaling it, as ``round`` of C and DuckDB does: 0.00015 is a little less than its digits say and
    becomes 0.0001. Spark's ``round`` takes the shortest digits and gives 0.0002."""
    return F.round(c * F.lit(10.0**digits)) / F.lit(10.0**digits)


def top_combinations(scores: DataFrame, score: str, t: int) -> DataFrame:
    """O-26: the ``t`` combinations with the largest score, ties by all their positions, so that the result is always the same."""
    return scores.orderBy(F.desc(score), *[c for c in scores.columns if c.startswith("pos")]).limit(t)


def ranking(result: DataFrame) -> DataFrame:
    """O-22: the family of ranks of groups within their combination."""
    w = Window.partitionBy("combo_id").orderBy(F.desc("cnt"))
    return result.select("*", F.rank().over(w).alias("rnk"), F.dense_rank().over(w).alias("dense"), F.round(F.percent_rank().over(w), 6).alias("share"))


def quantile_groups(result: DataFrame, parts: int) -> DataFrame:
    """O-22: groups of each combination in ``parts`` runs of equal length by falling count, ties by key: ``part``."""
    keys = [c for c in result.columns if c not in ("combo_id", "cnt")]
    order = Window.partitionBy("combo_id").orderBy(F.desc("cnt"), *[F.asc_nulls_first(c) for c in keys])
    return result.withColumn("part", F.ntile(parts).over(order))


def prefix_changes(codes: DataFrame, part: str, position: str, prefix: Sequence[str]) -> DataFrame:
    """O-23: rows after which the closing prefix differs, by comparing with the next row: the meaning of early output."""
    following = F.lead(F.struct(*prefix)).over(Window.partitionBy(part).orderBy(position))
    marked = codes.withColumn("_next", following)
    return marked.where(F.col("_next").isNull() | (F.col("_next") != F.struct(*prefix))).drop("_next")


def cumulative_histogram(result: DataFrame, value: str, by: Sequence[str]) -> DataFrame:
    """O-24: running counts and the mean over neighbouring bins."""
    w = Window.partitionBy(*by).orderBy(value)
    return result.select(*by, value, "cnt", F.sum("cnt").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"), F.round(F.avg("cnt").over(w.rowsBetween(-1, 1)), 6).alias("smoothed"))


def moving_sum(rows: DataFrame, by: Sequence[str], time: str, value: str, seconds: int, name: str) -> DataFrame:
    """O-24: the sum of ``value`` over the ``seconds`` up to and with each row, by a range frame over time."""
    w = Window.partitionBy(*by).orderBy(F.unix_timestamp(time)).rangeBetween(-seconds, 0)
    return rows.withColumn(name, F.sum(value).over(w))


def common_groups(a: DataFrame, b: DataFrame) -> DataFrame:
    """O-27: rows that two results share, as often as both have them."""
    return a.intersectAll(b)


def json_attributes(df: DataFrame, column: str, schema: str, keep: Sequence[str] = ()) -> DataFrame:
    """O-33: the fields of a JSON text as attributes, by a given schema; text that isn't JSON gives NULLs."""
    return df.select(*keep, F.from_json(column, schema).alias("_j")).select(*keep, "_j.*")


def set_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """O-27: rows by which two results differ as bags; empty exactly if they are equal."""
    return a.exceptAll(b).unionByName(b.exceptAll(a))


def position_map(result: DataFrame, k: int) -> DataFrame:
    """O-32: compact rows with a map from position to value."""
    return result.withColumn("values", F.map_from_arrays(F.array(*[f"pos{j + 1}" for j in range(k)]), F.array(*[F.coalesce(F.col(f"c{j + 1}").cast("string"), F.lit("")) for j in range(k)])))


def as_matrix(result: DataFrame, row: str, column: str, values: Sequence) -> DataFrame:
    """O-35: one 2-D histogram as a matrix, with given column values."""
    return result.groupBy(row).pivot(column, list(values)).agg(F.sum("cnt"))


def from_matrix(matrix: DataFrame, row: str, column: str) -> DataFrame:
    """O-35: back to one row a cell; empty cells are left out."""
    others = [c for c in matrix.columns if c != row]
    return matrix.unpivot(row, others, column, "cnt").where("cnt is not null")


def densify(result: DataFrame, domains: Sequence[DataFrame], names: Sequence[str], *, max_cells: int = 10_000_000) -> DataFrame:
    """O-17, O-44: one histogram with its empty cells, for value columns ``names``. ``domains``: a one-column frame of the
    values of each, small and broadcast; the number of cells is checked first."""
    cells = 1
    for d in domains:
        cells *= d.count()
    if cells > max_cells:
        raise SpecError(f"{cells} cells exceed the bound of {max_cells}")
    grid = domains[0].toDF(names[0])
    for d, name in zip(domains[1:], names[1:], strict=True):
        grid = grid.crossJoin(F.broadcast(d.toDF(name)))
    met = grid.alias("g").join(result.alias("r"), [F.col(f"g.{n}").eqNullSafe(F.col(f"r.{n}")) for n in names], "left")
    return met.select(*[F.col(f"g.{n}").alias(n) for n in names], F.coalesce(F.col("r.cnt"), F.lit(0)).alias("cnt"))


def register_functions(spark: SparkSession) -> None:
    """O-39, O-40: the table function ``k_subsets(n, k)`` and the functions ``combo_rank`` and ``combo_unrank`` for SQL."""

    class Subsets:
        def eval(self, n: int, k: int):
            for number, combo in enumerate(combination_range(n, k, 0, comb(n, k))):
                yield number, [p + 1 for p in combo]

    spark.udtf.register("k_subsets", F.udtf(Subsets, returnType="combo_id: bigint, positions: array<int>"))
    spark.udf.register("combo_rank", combo_rank())
    spark.udf.register("combo_unrank", combo_unrank())


def combo_rank():
    """O-40: 1-based position lists and n to the id of the combination, in Arrow batches."""

    @F.pandas_udf("long")
    def ranked(positions: pd.Series, n: pd.Series) -> pd.Series:
        return pd.Series([rank([p - 1 for p in x], int(m)) for x, m in zip(positions, n, strict=True)])

    return ranked


def combo_unrank():
    """O-40: id, n and k to the 1-based position list."""

    @F.pandas_udf("array<int>")
    def unranked(number: pd.Series, n: pd.Series, k: pd.Series) -> pd.Series:
        return pd.Series([[p + 1 for p in unrank(int(i), int(m), int(j))] for i, m, j in zip(number, n, k, strict=True)])

    return unranked


def dense_histogram(cells: int):
    """O-41: an aggregate that gives the counts of cells 0 to ``cells - 1`` as an array; a check on the kernels for small groups."""
    import numpy as np

    @F.pandas_udf("array<long>")
    def histogram(cell: pd.Series) -> list:
        return np.bincount(cell.to_numpy(), minlength=cells).tolist()

    return histogram


def dense_histograms(df: DataFrame, key: str, cell: str, cells: int, *, chunk_bits: int = 16) -> DataFrame:
    """O-41: ``key, counts``: the counts of cells 0 to ``cells - 1`` for each key. The aggregate gets at most ``2 ** chunk_bits``
    rows of a key at once, and the arrays of a key are summed, so that no task holds a key whole."""
    chunked = df.select(key, cell, F.shiftright(F.monotonically_increasing_id(), chunk_bits).alias("_chunk"))
    parts = chunked.groupBy(key, "_chunk").agg(dense_histogram(cells)(cell).alias("_h"))
    return parts.groupBy(key).agg(F.array(*[F.sum(F.get("_h", F.lit(i))) for i in range(cells)]).alias("counts"))
