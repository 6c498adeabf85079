"""Sources and sinks (O-01 to O-04, O-06, B-11) and the attribute frames that the workloads use."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subspace.functions.discretize import equi_width

#: The widest column of the code frames: every code is at most this.
CODES = 20


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """O-01."""
    return spark.read.parquet(f"{folder}/{name}.parquet")


def load_any(spark: SparkSession, fmt: str, path: str, **options) -> DataFrame:
    """O-02: csv, json, orc, text, parquet, jdbc, or ``table`` for a name of the catalog."""
    return spark.read.table(path) if fmt == "table" else spark.read.format(fmt).options(**options).load(path)


def scan_from(store: DataFrame, start_row: int) -> DataFrame:
    """O-04: rows from a position on; the condition reaches the Parquet reader, which skips row groups."""
    return store.where(F.col("row_pos") >= start_row)


def write_level(result: DataFrame, path: str, *, buckets: int = 16, mode: str = "errorifexists") -> None:
    """O-06, B-11: a level as Parquet, in folders by bucket of combinations and sorted by combination inside, so that reading
    a few combinations touches few folders and row groups."""
    rows = result.withColumn("combo_bucket", F.pmod("combo_id", F.lit(buckets)).cast("int"))
    rows.repartition(buckets, "combo_bucket").sortWithinPartitions("combo_bucket", "combo_id").write.partitionBy("combo_bucket").mode(mode).parquet(path)


def read_level(spark: SparkSession, path: str, combos: Sequence[int] | None = None, *, buckets: int = 16) -> DataFrame:
    """The stored level, or chosen combinations of it."""
    rows = spark.read.parquet(path)
    if combos is not None:
        rows = rows.where(F.col("combo_bucket").isin(sorted({c % buckets for c in combos})) & F.col("combo_id").isin(list(combos)))
    return rows.drop("combo_bucket")


def li4(spark: SparkSession, folder: str) -> DataFrame:
    """Four attributes of lineitem: flag, status, line number and binned tax."""
    li = load(spark, folder, "lineitem")
    return li.select(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"), F.col("l_linenumber").alias("line"), equi_width(F.col("l_tax"), 9, 0, 0.08).alias("tax"), "l_quantity", "l_extendedprice", "l_discount")


LI10 = {"qty": 20, "price": 20, "disc": 20, "tax": 20, "line": 7, "flag": 3, "part": 20, "supp": 20, "month": 12, "year": 7}


def li10(spark: SparkSession, folder: str) -> DataFrame:
    """Ten code attributes of lineitem."""
    li = load(spark, folder, "lineitem")
    c = F.col
    return li.select(
        equi_width(c("l_quantity"), 20, 1, 50).alias("qty"), equi_width(c("l_extendedprice"), 20, 900, 105000).alias("price"), equi_width(c("l_discount"), 20, 0, 0.1).alias("disc"),
        equi_width(c("l_tax"), 20, 0, 0.08).alias("tax"), c("l_linenumber").cast("int").alias("line"), F.when(c("l_returnflag") == "A", 1).when(c("l_returnflag") == "N", 2).otherwise(3).alias("flag"),
        (F.pmod("l_partkey", F.lit(20)) + 1).cast("int").alias("part"), (F.pmod("l_suppkey", F.lit(20)) + 1).cast("int").alias("supp"), F.month("l_shipdate").alias("month"),
        F.greatest(F.lit(1), F.least(F.lit(7), F.year("l_shipdate") - 1991)).cast("int").alias("year"),
    )


WIDE19 = {"line": 7, "qty": 20, "price": 20, "disc": 20, "tax": 20, "flag": 3, "status": 2, "year": 7, "month": 12, "brand": 20, "ptype": 20, "psize": 20, "retail": 20, "ostatus": 3, "total": 20, "prio": 5, "seg": 5, "cnation": 20, "snation": 20}


def wide_orders(spark: SparkSession, folder: str) -> DataFrame:
    """Nineteen code attributes of lineitem with its order, customer, part and supplier.

    Keys of the dimensions are unique. Spark chooses between broadcast and shuffle by their measured size."""
    li, o = load(spark, folder, "lineitem"), load(spark, folder, "orders")
    cu, pa, su = load(spark, folder, "customer"), load(spark, folder, "part"), load(spark, folder, "supplier")
    joined = li.join(o, li.l_orderkey == o.o_orderkey).join(cu, o.o_custkey == cu.c_custkey).join(pa, li.l_partkey == pa.p_partkey).join(su, li.l_suppkey == su.s_suppkey)
    c = F.col
    number = lambda name, words: F.coalesce(F.array_position(F.array(*map(F.lit, words)), c(name)), F.lit(0)).cast("int")
    return joined.select(
        c("l_linenumber").cast("int").alias("line"), equi_width(c("l_quantity"), 20, 1, 50).alias("qty"), equi_width(c("l_extendedprice"), 20, 900, 105000).alias("price"),
        equi_width(c("l_discount"), 20, 0, 0.1).alias("disc"), equi_width(c("l_tax"), 20, 0, 0.08).alias("tax"), number("l_returnflag", "ANR").alias("flag"), number("l_linestatus", "FO").alias("status"),
        F.greatest(F.lit(1), F.least(F.lit(7), F.year("l_shipdate") - 1991)).cast("int").alias("year"), F.month("l_shipdate").alias("month"),
        (F.pmod(F.length("p_brand") * 7 + F.ascii(F.substring("p_brand", -1, 1)) + 10 * F.ascii(F.substring("p_brand", -2, 1)), F.lit(20)) + 1).cast("int").alias("brand"),
        (F.pmod(F.length("p_type"), F.lit(20)) + 1).cast("int").alias("ptype"), equi_width(c("p_size"), 20, 1, 50).alias("psize"), equi_width(c("p_retailprice"), 20, 900, 2000).alias("retail"),
        number("o_orderstatus", "FOP").alias("ostatus"), equi_width(c("o_totalprice"), 20, 1000, 500000).alias("total"),
        F.least(F.lit(5), F.ascii(F.substring("o_orderpriority", 1, 1)) - 48).cast("int").alias("prio"), (F.pmod(F.length("c_mktsegment"), F.lit(5)) + 1).cast("int").alias("seg"),
        (F.pmod("c_nationkey", F.lit(20)) + 1).cast("int").alias("cnation"), (F.pmod("s_nationkey", F.lit(20)) + 1).cast("int").alias("snation"),
    )


def embed_codes(spark: SparkSession, folder: str, bins: int, dims: int = 64) -> DataFrame:
    """Components of the embeddings, binned between -0.6 and 0.6, as ``e1..``, with ``label``."""
    e = load(spark, folder, "embeddings")
    return e.select(*[equi_width(F.get("embedding", F.lit(i)), bins, -0.6, 0.6).alias(f"e{i + 1}") for i in range(dims)], "label")


TERMS = ("the", "of", "de", "der", "la", "und", "que", "et")


def doc_terms(spark: SparkSession, folder: str) -> DataFrame:
    """Attributes of labelled documents: language, length bin, and whether words occur."""
    d, l = load(spark, folder, "documents"), load(spark, folder, "labels")  # noqa: E741
    words = F.split(F.lower("text"), r"[^\p{L}]+")
    rows = d.join(l, "doc_id").select("lang", F.least(F.lit(8), F.floor(F.log2(F.greatest(F.col("n_chars"), F.lit(1))) / 2) + 1).cast("int").alias("size"), "quality", "toxic", words.alias("w"))
    return rows.select("lang", "size", *[F.array_contains("w", t).cast("int").alias(f"t_{t}") for t in TERMS], "quality", "toxic")


def ev5(events: DataFrame) -> DataFrame:
    """Attributes of events: type, hour, weekday, binned value and a part of the JSON properties."""
    return events.select(
        "ts", "event_type", F.hour("ts").alias("hr"), F.dayofweek("ts").alias("wd"), equi_width(F.col("value"), 20, 0, 500).alias("val"),
        F.floor(F.get_json_object("props", "$.k").cast("int") / 10).cast("int").alias("kk"),
    )
