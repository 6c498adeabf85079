"""Users of all low-dimensional counts (U-1 to U-5). Inputs and results stay distributed."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from subspace.functions.layout import MAX_BROADCAST_COMBOS
from subspace.operators.group import k_subset_groups
from subspace.plans.sharing import iceberg_levels
from subspace.plans.spec import SpecError
from subspace.runtime import ship, stage

#: Classes that a classifier may tell apart, and cells of its tables.
MAX_CLASSES, MAX_TABLE_CELLS = 1000, 4_000_000


def _pairs(df: DataFrame, cols: Sequence[str], **options) -> DataFrame:
    return k_subset_groups(df, cols, 2, layout="compact", keep_id=True, **options)


def ranked_histograms(df: DataFrame, cols: Sequence[str], **options) -> DataFrame:
    """U-1: all pairwise histograms by how far they are from an even spread: ``pos1, pos2, groups, entropy, rank``."""
    pairs = _pairs(df, cols, **options)
    total = F.sum("cnt").over(Window.partitionBy("combo_id"))
    share = F.col("cnt") / total
    spread = pairs.select("pos1", "pos2", (-share * F.log2(share)).alias("h")).groupBy("pos1", "pos2").agg(F.count("*").alias("groups"), F.round(F.sum("h"), 6).alias("entropy"))
    return _numbered(spread, ["entropy", "pos1", "pos2"], "rank")


def _numbered(rows: DataFrame, order: Sequence[str], name: str) -> DataFrame:
    """Rows numbered from 1 in an order, without one task that sees all: ranges are numbered apart, and the number of rows in the
    ranges before (one row a range) is added."""
    spark = rows.sparkSession
    ranged = stage(rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_part", F.spark_partition_id()), "ranges")
    counts, before, starts = ranged.groupBy("_part").count().collect(), 0, []
    for part, count in sorted(tuple(r) for r in counts):
        starts.append((part, before))
        before += count
    within = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    return ranged.join(F.broadcast(spark.createDataFrame(starts, "_part int, _before int")), "_part").withColumn(name, within + F.col("_before")).drop("_part", "_before")


def attribute_dependence(df: DataFrame, cols: Sequence[str], **options) -> DataFrame:
    """U-2: mutual information (bits), chi-square and Cramer's V of every pair of attributes: ``pos1, pos2, mi, chi2, v``."""
    pairs = _pairs(df, cols, **options)
    singles = {side: pairs.groupBy("combo_id", side).agg(F.sum("cnt").alias(f"n_{side}")) for side in ("c1", "c2")}
    joined = pairs
    for side, table in singles.items():
        t = table.select(F.col("combo_id").alias("_id"), F.col(side).alias("_v"), f"n_{side}")
        joined = joined.join(t, (joined["combo_id"] == t["_id"]) & joined[side].eqNullSafe(t["_v"])).drop("_id", "_v")
    totals = pairs.groupBy("combo_id").agg(F.sum("cnt").alias("n"), F.count_distinct(F.struct("c1")).alias("d1"), F.count_distinct(F.struct("c2")).alias("d2"))
    joined = joined.join(F.broadcast(totals) if comb(len(cols), 2) <= MAX_BROADCAST_COMBOS else totals, "combo_id")  # a row a pair of attributes
    expected = F.col("n_c1").cast("double") * F.col("n_c2") / F.col("n")  # products of counts outgrow a long
    per = joined.select("combo_id", "pos1", "pos2", "n", "d1", "d2", (F.col("cnt") / F.col("n") * F.log2(F.col("cnt") / expected)).alias("mi"), (F.col("cnt").cast("double") * F.col("cnt") / expected).alias("q"))
    summed = per.groupBy("pos1", "pos2").agg(F.sum("mi").alias("mi"), (F.sum("q") - F.max("n")).alias("chi2"), F.max("n").alias("n"), F.least(F.max("d1"), F.max("d2")).alias("d"))
    v = F.when(F.col("d") > 1, F.sqrt(F.greatest(F.lit(0.0), F.col("chi2")) / F.col("n") / (F.col("d") - 1))).otherwise(0.0)
    return summed.select("pos1", "pos2", F.round("mi", 6).alias("mi"), F.round("chi2", 4).alias("chi2"), F.round(v, 6).alias("v"))


def split_gain(df: DataFrame, cols: Sequence[str], label: str, **options) -> DataFrame:
    """U-3: entropy gain and weighted Gini of a split on each attribute: ``pos1, gain, gini``."""
    counts = k_subset_groups(df, cols, 1, layout="compact", fixed=[label], **options)
    branch = Window.partitionBy("pos1", "c1")
    shares = counts.select("pos1", "c1", "cnt", F.sum("cnt").over(branch).alias("m"))
    parts = shares.select("pos1", "c1", "m", (F.col("cnt") / F.col("m")).alias("p")).groupBy("pos1", "c1").agg(F.max("m").alias("m"), F.sum(-F.col("p") * F.log2("p")).alias("h"), (1 - F.sum(F.col("p") * F.col("p"))).alias("g"))
    after = parts.groupBy("pos1").agg((F.sum(F.col("m") * F.col("h")) / F.sum("m")).alias("h"), (F.sum(F.col("m") * F.col("g")) / F.sum("m")).alias("g"))
    whole = counts.groupBy("pos1", label).agg(F.sum("cnt").alias("n")).select("pos1", (F.col("n") / F.sum("n").over(Window.partitionBy("pos1"))).alias("p")).groupBy("pos1").agg(F.sum(-F.col("p") * F.log2("p")).alias("before"))
    return after.join(whole, "pos1").select("pos1", F.round(F.col("before") - F.col("h"), 6).alias("gain"), F.round("g", 6).alias("gini"))


def class_tables(df: DataFrame, cols: Sequence[str], label: str, k: int = 1, **options) -> DataFrame:
    """U-4: counts of every attribute value (k = 1) or pair (k = 2) within each class, the tables of a Bayes classifier."""
    return k_subset_groups(df, cols, k, layout="compact", fixed=[label], **options)


def bayes_scores(rows: DataFrame, key: str, cols: Sequence[str], tables: DataFrame, label: str, classes: DataFrame, smoothing: float = 1.0) -> DataFrame:
    """``key, predicted``: most likely class of each row, from the class tables of k = 1 or k = 2.

    ``classes``: ``label, cnt``. A value's share of a class is ``(count + smoothing) / (count of the class + smoothing * values)``, with the
    number of different values that the attribute has in the tables. k = 1 takes attributes as independent. k = 2 lets all depend
    on one of them and averages over which one it is: the sum over i of P(class, x_i) times the product over j of P(x_j | class, x_i).
    Equally likely classes: the largest label. Tables of more than ``MAX_TABLE_CELLS`` are refused: they go to every task, where
    a row costs one look-up for each attribute (or pair) and no shuffle."""
    spark = rows.sparkSession
    ship(spark)
    pairs = "c2" in tables.columns
    known = classes.select(label, F.col("cnt").cast("double")).limit(MAX_CLASSES + 1).collect()
    if len(known) > MAX_CLASSES:
        raise SpecError(f"more than {MAX_CLASSES} classes")
    known = sorted((tuple(r) for r in known), key=lambda r: (r[0] is not None, r[0] if r[0] is not None else 0), reverse=True)
    names = ["c1", "c2"] if pairs else ["c1"]
    listed = tables.select(label, *[_value_key(F.col(c)).alias(c) for c in names], *[f"pos{j + 1}" for j in range(len(names))], F.col("cnt").cast("double").alias("cnt"))
    found = listed.limit(MAX_TABLE_CELLS // max(1, len(known)) + 1).collect()
    if len(found) * len(known) > MAX_TABLE_CELLS:
        raise SpecError(f"class tables of more than {MAX_TABLE_CELLS} cells")
    model = ClassModel([r[0] for r in known], np.array([r[1] for r in known]), [tuple(r) for r in found], len(cols), smoothing)
    types = [rows.schema[key].dataType, classes.schema[label].dataType]
    schema = T.StructType([T.StructField(key, types[0]), T.StructField("predicted", types[1])])
    if key.lower() == "predicted":
        raise SpecError("the key column can't be called predicted")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        labels = None
        for batch in batches:
            best = model.best([batch.column(i + 1).to_pylist() for i in range(len(cols))], batch.num_rows)
            labels = labels if labels is not None else pa.array(model.labels, type=to_arrow_type(types[1]))
            yield pa.RecordBatch.from_arrays([batch.column(0), labels.take(pa.array(best))], names=[key, "predicted"])

    return rows.select(key, *[_value_key(F.col(c)).alias(f"_x{i}") for i, c in enumerate(cols)]).mapInArrow(run, schema)


def _value_key(value: Column) -> Column:
    """A value as text, with NULL apart from any."""
    return F.coalesce(F.concat(F.lit("="), value.cast("string")), F.lit(""))


class ClassModel:
    """Logarithms of the shares that ``bayes_scores`` describes, for rows of values."""

    def __init__(self, labels: list, sizes: np.ndarray, table: list[tuple], n: int, smoothing: float):
        self.labels, self.n, self.pairs = labels, n, bool(table) and len(table[0]) == 6
        place = {x: i for i, x in enumerate(labels)}
        self.values: list[dict[str, int]] = [{} for _ in range(n)]
        cells: list[tuple] = []
        for label, *rest in table:
            half = (len(rest) - 1) // 2
            at = tuple((p - 1, self.values[p - 1].setdefault(v, len(self.values[p - 1]))) for v, p in zip(rest[:half], rest[half:-1], strict=True))
            if label in place:
                cells.append((place[label], at, rest[-1]))
        counts = [len(v) for v in self.values]  # one more row in each table stands for values never seen
        with np.errstate(divide="ignore"):  # without smoothing a share can be 0
            if not self.pairs:
                single = [np.zeros((m + 1, len(labels))) for m in counts]
                for c, ((p, v),), cnt in cells:
                    single[p][v, c] = cnt
                self.share = [np.log((t + smoothing) / (sizes + smoothing * m)) for t, m in zip(single, counts, strict=True)]
                self.prior = np.log(sizes)
                return
            single = [np.zeros((m + 1, len(labels))) for m in counts]
            joint = {(i, j): np.zeros((counts[i] + 1, counts[j] + 1, len(labels))) for i in range(n) for j in range(n) if i != j}
            partner = {p: min(q for q in range(n) if q != p) for p in range(n)}
            for c, ((p, v), (q, w)), cnt in cells:
                joint[p, q][v, w, c] = joint[q, p][w, v, c] = cnt
            for i in range(n):  # counts of single values are sums over any one partner
                single[i] = joint[i, partner[i]].sum(axis=1)
            total = sizes.sum()
            self.first = [np.log((t + smoothing) / (total + smoothing * len(labels) * m)) for t, m in zip(single, counts, strict=True)]
            self.given = {(i, j): np.log((t + smoothing) / (single[i][:, None, :] + smoothing * counts[j])) for (i, j), t in joint.items()}

    def best(self, columns: list[list[str]], rows: int) -> np.ndarray:
        """Place of the most likely label of each row; labels come in falling order, so the first of equals is the largest."""
        codes = [np.fromiter((known.get(x, len(known)) for x in column), np.int64, rows) for known, column in zip(self.values, columns, strict=True)]
        if not self.pairs:
            score = self.prior[None, :].repeat(rows, axis=0)
            for share, code in zip(self.share, codes, strict=True):
                score += share[code]
            return np.round(score, 9).argmax(axis=1)
        score = np.full((rows, len(self.labels)), -np.inf)
        for i in range(self.n):
            one = self.first[i][codes[i]]
            for j in range(self.n):
                if j != i:
                    one = one + self.given[i, j][codes[i], codes[j]]
            score = np.logaddexp(score, one)
        return np.round(score, 9).argmax(axis=1)


def itemset_support(df: DataFrame, cols: Sequence[str], k_max: int, min_count: int) -> DataFrame:
    """U-5: frequent itemsets (attribute = value) of up to ``k_max`` items: ``k, positions, key, cnt``."""
    return iceberg_levels(df, cols, k_max, min_count).select("k", "positions", "key", "cnt")


def association_rules(itemsets: DataFrame, min_confidence: float) -> DataFrame:
    """Rules with one item on the right: ``positions, key, consequent, support, confidence``, level k against k - 1."""
    sets = itemsets.select("k", "positions", "key", F.col("cnt").alias("support"), F.posexplode("positions").alias("drop", "consequent"))
    without = lambda c: F.filter(c, lambda _, i: i != F.col("drop"))
    rules = sets.where("k > 1").select("k", "positions", "key", "consequent", "support", without(F.col("positions")).alias("_p"), without(F.col("key")).alias("_k"))
    base = itemsets.select(F.col("k").alias("_kk"), F.col("positions").alias("_bp"), F.col("key").alias("_bk"), F.col("cnt").alias("_n"))
    joined = rules.join(base, (rules["k"] - 1 == base["_kk"]) & (F.hash("_p", "_k") == F.hash("_bp", "_bk")) & (F.col("_p") == F.col("_bp")) & F.col("_k").eqNullSafe(F.col("_bk")))
    confidence = F.col("support") / F.col("_n")
    return joined.where(confidence >= min_confidence).select("positions", "key", "consequent", "support", F.round(confidence, 6).alias("confidence"))
