"""Documents to packed training sequences: language ID, line dedup, n-gram Jaccard join, packing.

Each stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame; ``run`` writes each result as
Parquet to the shared folder and hands it, reread, to the next. All stages but the last return the
columns of ``documents``, which are ``doc_id, text, lang, source, n_chars``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subspace.llm import hyper_lang, jaccard_join, line_windows, online_packing
from subspace.llm.bpe_rounds import default_path
from subspace.runtime import stage

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: A text of this many characters goes if its cosine with every prototype is what letters that are like no language get.
LONG_TEXT = 200


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter go, and long ones that are like none of the learned languages."""
    languages, prototypes = hyper_lang.learn(docs)
    kept = hyper_lang.keep_texts(docs.select(COLUMNS), languages, prototypes, long_text=LONG_TEXT, least_score=hyper_lang.chance_score(len(languages)))
    return kept.select(COLUMNS)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated three-line windows go, and with them documents of which no line with text is left."""
    cleaned = line_windows.dedup_lines(docs.select(COLUMNS))
    left = (F.col("lines_removed") == 0) | F.col("text").rlike(r"\S")
    return cleaned.where(left).withColumn("n_chars", F.when(F.col("lines_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of near duplicates one document stays: of its first text the one of the smallest id (nulls last)."""
    found = stage(jaccard_join.near_duplicates(docs.select("doc_id", "text")).where("text_key = class_key and doc_id <=> class_id"), "near-duplicate-keepers")
    # kept as a table and merged at every size, so that rows that repeat an id and a text very often can be split
    names = stage(found.groupBy("doc_id", "text_key").agg(F.count("*").alias("rows")), "near-duplicate-names")
    keyed = docs.select(*COLUMNS, F.hex(F.unhex(F.md5(F.coalesce(F.col("text"), F.lit("")).cast("binary")))).alias("_key"))
    kept = keyed.join(names.drop("rows").hint("merge"), keyed["doc_id"].eqNullSafe(names["doc_id"]) & (keyed["_key"] == names["text_key"]), "left_semi")
    if names.where("rows > 1").isEmpty():
        return kept.select(COLUMNS)
    # rows that repeat an id and its text are copies too; wordless texts are no copies of anything
    once = kept.where(~jaccard_join.wordless(F.col("text"))).dropDuplicates(["doc_id", "_key"])
    return once.unionByName(kept.where(jaccard_join.wordless(F.col("text")))).select(COLUMNS)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in sequences of 1024 ids."""
    return online_packing.pack_documents(docs.select("doc_id", "text"), default_path())


STAGES = [("language_id", language_id), ("line_dedup", line_dedup), ("near_duplicates", near_duplicates), ("packing", packing)]

#: The first and the last stage can't be expressed in SQL; tests/llm compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for number, (name, function) in enumerate(STAGES):
        docs = function(spark, docs, sf_dir)
        if number < len(STAGES) - 1:
            docs = stage(docs, name)
    return docs
