"""Results in the wide and the compact layout (M-03, M-04)."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from math import comb, prod

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subspace.functions.combinat import ComboRange
from subspace.functions.discretize import Coded
from subspace.operators.containers import State
from subspace.plans.spec import Agg, GroupingSpec, common_type
from subspace.runtime import ship

#: Combinations up to which the table that decodes them is broadcast; beyond, it is joined by a shuffle.
MAX_BROADCAST_COMBOS = 200_000
#: Combinations up to which the driver lists that table's rows.
LISTED_COMBOS = 20_000
#: Values of a dictionary that is decoded by an array literal; larger ones are joined by broadcast.
MAX_LITERAL_VALUES = 2_000


def combination_table(coded: Coded, combos: Sequence[tuple[int, ...]], ids: Sequence[int]) -> DataFrame:
    """``_combo``, and for each place j of a combination its column ``_p{j}`` (0-based), stride ``_t{j}``, radix ``_r{j}`` and
    the low end ``_l{j}`` of its range (NULL for a dictionary). Scalars, so that decoding stays in generated code.
    A long range of combinations is made by the workers, from ranks."""
    spark, radices = coded.frame.sparkSession, tuple(coded.radices)
    lows = tuple(d.low if d.values is None else None for d in coded.domains)
    size = len(combos[0]) if combos else 0

    def row(number: int, combo: tuple[int, ...]) -> tuple:
        sizes = [radices[p] for p in combo]
        return (number, *(x for j, p in enumerate(combo) for x in (p, prod(sizes[j + 1 :]), sizes[j], lows[p])))

    names = ", ".join(["_combo long", *[f"_p{j} int, _t{j} long, _r{j} long, _l{j} long" for j in range(size)]])
    if not isinstance(combos, ComboRange) or len(combos) <= LISTED_COMBOS:
        return spark.createDataFrame([row(*x) for x in zip(ids, combos, strict=True)], names)
    ship(spark)
    ints = pa.schema([("_combo", pa.int64()), *[(f"_{c}{j}", pa.int32() if c == "p" else pa.int64()) for j in range(size) for c in "ptrl"]])

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:  # a batch of a range is a run of numbers
            if batch.num_rows:
                first = batch.column(0)[0].as_py()
                rows = [row(ids[first + i], c) for i, c in enumerate(combos[first : first + batch.num_rows])]
                yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*rows, strict=True), ints, strict=True)], schema=ints)

    return spark.range(0, len(combos), 1, max(1, len(combos) // LISTED_COMBOS)).mapInArrow(made, names)


def attach_codes(canonical: DataFrame, table: DataFrame, count: int, size: int) -> DataFrame:
    """The canonical frame with the columns of its combinations and ``_c{j}``, the codes of its cells."""
    table = F.broadcast(table) if count <= MAX_BROADCAST_COMBOS else table
    joined = canonical.join(table, canonical["combo_id"] == table["_combo"])
    return joined.select("*", *[(_div(F.col("cell"), F.col(f"_t{j}")) % F.col(f"_r{j}")).cast("int").alias(f"_c{j}") for j in range(size)])


def _div(a: Column, b: Column) -> Column:
    """Whole-number division of longs."""
    return F.call_function("div", a, b)


def finish_aggregates(aggs: Sequence[Agg], kinds: Sequence[State]) -> list[Column]:
    """Results from merged states."""
    columns = list(dict.fromkeys(a.column for a in aggs if a.column is not None))
    at = {(k.kind, k.column): F.col(f"s{i}") for i, k in enumerate(kinds)}
    made = []
    for a in aggs:
        if a.column is None:
            made.append(F.col("cnt").alias(a.name))
            continue
        c = columns.index(a.column)
        n = at["count", c]
        if a.fn == "count":
            value = n
        elif a.fn in ("sum", "min", "max"):
            value = F.when(n > 0, at[a.fn, c])
        elif a.fn == "avg":
            value = F.when(n > 0, at["sum", c] / n)
        else:
            mean = at["sum", c] / n
            spread = at["sumsq", c] - mean * at["sum", c]
            value = F.when(n > 1, F.greatest(spread, F.lit(0.0)) / (n - 1))
        made.append(value.alias(a.name))
    return made


def _large(coded: Coded, position: int) -> bool:
    return coded.domains[position].values is not None and coded.domains[position].size > MAX_LITERAL_VALUES


def _words(coded: Coded, position: int, target: T.DataType) -> DataFrame:
    """Dictionary of one code column as a table; its size was checked when it was made."""
    rows = [(i + 1, v) for i, v in enumerate(coded.domains[position].values or ())]
    spark = coded.frame.sparkSession
    words = spark.createDataFrame(rows, T.StructType([T.StructField("_code", T.IntegerType()), T.StructField("_word", coded.domains[position].type)]))
    return F.broadcast(words.select("_code", F.col("_word").cast(target).alias("_word")))


def _column_values(rows: DataFrame, coded: Coded, position: int, name: str, size: int) -> DataFrame:
    """Adds the decoded value of one code column, NULL where a combination lacks it."""
    code = F.coalesce(*[F.when(F.col(f"_p{j}") == position, F.col(f"_c{j}")) for j in range(size)]) if size else F.lit(None).cast("int")
    if not _large(coded, position):
        return rows.withColumn(name, coded.domains[position].decode(code))
    words = _words(coded, position, coded.domains[position].type)
    return rows.withColumn("_at", code).join(words, F.col("_at") == words["_code"], "left").withColumnRenamed("_word", name).drop("_at", "_code")


def _slot_values(rows: DataFrame, coded: Coded, j: int, name: str, lead: int, target: T.DataType) -> DataFrame:
    """Adds the decoded value of the j-th column of each row's combination, whichever that is.

    Ranges are decoded by arithmetic and small dictionaries by one shared array, so the expression doesn't grow with
    the number of attributes; large dictionaries are joined by broadcast."""
    position, code, low = F.col(f"_p{j}"), F.col(f"_c{j}"), F.col(f"_l{j}")
    own = range(lead, len(coded.domains))
    offsets, shared, large = [0] * len(coded.domains), [], []
    for p in own:
        offsets[p] = len(shared)
        if _large(coded, p):
            large.append(p)
        elif coded.domains[p].values is not None:
            shared += [F.lit(v).cast(coded.domains[p].type).cast(target) for v in coded.domains[p].values]
    value = F.when(low.isNotNull() & (code > 0), (low + code - 1).cast(target))
    if shared:
        known = low.isNull() & (code > 0)
        for p in large:
            known = known & (position != p)
        begin = F.get(F.array(*[F.lit(o) for o in offsets]), position)
        value = F.coalesce(value, F.when(known, F.get(F.array(*shared), (begin + code - 1).cast("int"))))
    rows = rows.withColumn(name, value)
    for p in large:
        words = _words(coded, p, target)
        rows = rows.withColumn("_at", F.when(position == p, code)).join(words, F.col("_at") == words["_code"], "left")
        rows = rows.withColumn(name, F.coalesce(name, "_word")).drop("_at", "_code", "_word")
    return rows


def from_canonical(canonical: DataFrame, coded: Coded, spec: GroupingSpec, kinds: Sequence[State], combos: Sequence[tuple[int, ...]], ids: Sequence[int]) -> DataFrame:
    """Canonical frame to the layout of the specification. Code columns are the fixed columns, then the attributes."""
    f, size = len(spec.fixed), len(spec.fixed) + spec.k
    rows = attach_codes(canonical, combination_table(coded, combos, ids), len(ids), size)
    aggs = finish_aggregates(spec.aggs, kinds)
    for i in range(f):
        rows = _column_values(rows, coded, i, f"_o{i}", size)
    fixed = [F.col(f"_o{i}").alias(c) for i, c in enumerate(spec.fixed)]
    if spec.layout == "wide":
        for i in range(spec.n):
            rows = _column_values(rows, coded, f + i, f"_o{f + i}", size)
        values = [F.col(f"_o{f + i}").alias(c) for i, c in enumerate(spec.cols)]
        here = {c: sum(((F.col(f"_p{j}") == f + spec.cols.index(c)).cast("int") for j in range(size)), F.lit(0)) for c in spec.flags}
        flags = [(1 - here[c]).cast("tinyint").alias(f"grp_{c}") for c in spec.flags]
        return rows.select("combo_id", *fixed, *values, *flags, *aggs)
    target = common_type([coded.domains[f + i].type for i in range(spec.n)])
    for j in range(spec.k):
        rows = _slot_values(rows, coded, f + j, f"_s{j}", f, target)
    values = [F.col(f"_s{j}").alias(name) for j, name in enumerate(spec.names)]
    positions = [(F.col(f"_p{f + j}") - (f - 1)).cast("int").alias(f"pos{j + 1}") for j in range(spec.k)]
    return rows.select("combo_id", *fixed, *values, *positions, *aggs)


def from_flags(df: DataFrame, spec: GroupingSpec, types: Sequence) -> DataFrame:
    """Wide native result with a flag ``_grp_i`` for every attribute to the layout of the specification."""
    fixed, aggs = [F.col(c) for c in spec.fixed], [F.col(a.name) for a in spec.aggs]
    number = combination_number([F.col(f"_grp_{i}") == 0 for i in range(spec.n)], spec).alias("combo_id")
    if spec.layout == "wide":
        flags = [F.col(f"_grp_{spec.cols.index(c)}").cast("tinyint").alias(f"grp_{c}") for c in spec.flags]
        return df.select(number, *fixed, *[F.col(c) for c in spec.cols], *flags, *aggs)
    target = common_type(types)
    there = F.filter(F.array(*[F.struct((F.col(f"_grp_{i}") == 0).alias("here"), F.col(c).cast(target).alias("value"), F.lit(i + 1).alias("pos")) for i, c in enumerate(spec.cols)]), lambda x: x["here"]) if spec.n else None
    rows = df.select(number, *fixed, *([there.alias("_there")] if spec.k else []), *aggs)
    values = [F.get("_there", F.lit(j))["value"].alias(name) for j, name in enumerate(spec.names)]
    positions = [F.get("_there", F.lit(j))["pos"].alias(f"pos{j + 1}") for j in range(spec.k)]
    return rows.select("combo_id", *fixed, *values, *positions, *aggs)


def combination_number(here: Sequence[Column], spec: GroupingSpec) -> Column:
    """Rank of the combination from one truth value for each attribute: a sum of binomials that depend on how many
    attributes have come before, so no table is needed."""
    n, k = spec.n, spec.k
    total, seen = F.lit(0).cast("long"), F.lit(0)
    for p in range(n):
        # with i chosen so far, skipping p passes over the combinations that have p as their next one
        skipped = F.get(F.array(*[F.lit(comb(n - p - 1, k - i - 1)).cast("long") for i in range(k)], F.lit(0).cast("long")), seen)
        total = total + F.when(here[p], F.lit(0).cast("long")).otherwise(skipped)
        seen = seen + here[p].cast("int")
    return total


def layout_cost(result_rows: int, n: int, k: int) -> dict[str, int]:
    """C-10: columns and generated NULLs of the two layouts."""
    return {"wide_columns": n, "wide_nulls": result_rows * (n - k), "compact_columns": 2 * k, "compact_nulls": 0}
