"""Line dedup by overlapping windows of three lines.

A window is three consecutive lines that aren't blank (blank lines are passed over, ends of lines are
trimmed for comparison; only spaces, U+0020, count as blank, as in the SQL: a line of a tab or a carriage return has text). Windows are compared by two 64-bit hashes. Of equal windows the first stays,
by document id and place; every line covered by a later one is removed, overlapping windows together
covering one longer passage. Removal looks at the input only: a first occurrence stays even if its
lines are also covered by some later window of another passage, in which case they go.

Everything is DataFrame expressions. Windows of all documents are short rows; the first place of a
window is found by a pre-aggregated minimum, so that a passage in a third of all documents costs one
row for each task. Only repeated windows meet their rows again. Both joins have a table of the shared folder on
one side, not an aggregation over the same key, so that adaptive execution can split their hot keys; they merge at every
size, as those tables grow with the input. Texts are shuffled once, by row.

Defined cases: null and empty texts, and those with fewer than three lines that aren't blank, have no
window and stay as they are. A null ``doc_id`` counts as later than any other. Rows with equal
``doc_id`` and text are one document and get the same result. Extra columns of the input are kept, whatever
their names, but for those called ``lines_in`` or ``lines_removed`` (in any case), which the result's own replace.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subspace.runtime import stage

#: Lines of a window.
WIDTH = 3
_LATEST = (1 << 63) - 1
ADDED = ("lines_in", "lines_removed")


def _lines(text: Column) -> Column:
    return F.split(text, "\n")


def _row_key(docs: DataFrame) -> list[Column]:
    """Two hashes that name a row by id and text."""
    return [F.xxhash64(F.lit(1), "doc_id", "text").alias("_row1"), F.xxhash64(F.lit(2), "text", "doc_id").alias("_row2")]


def windows(docs: DataFrame) -> DataFrame:
    """``_row1, _row2, place`` and the window's hashes ``h1, h2`` and its line numbers ``at``."""
    lines = docs.select(*_row_key(docs), F.coalesce("doc_id", F.lit(_LATEST)).alias("_order"), _lines(F.col("text")).alias("lines"))
    solid = F.filter(
        F.transform("lines", lambda x, i: F.struct(i.alias("at"), F.trim(x) != "", F.xxhash64(F.lit(3), F.trim(x)).alias("a"), F.xxhash64(F.lit(4), F.trim(x)).alias("b"))),
        lambda x: x["col2"],
    )
    rows = lines.select("_row1", "_row2", "_order", solid.alias("solid"))
    shifted = [F.slice("solid", k + 1, F.greatest(F.size("solid") - WIDTH + 1, F.lit(0))) for k in range(WIDTH)]
    names = [f"n{k}" for k in range(WIDTH)]
    zipped = F.arrays_zip(*[x.alias(n) for x, n in zip(shifted, names, strict=True)])
    made = F.transform(
        zipped,
        lambda w: F.struct(
            F.xxhash64(F.lit(5), *[w[n]["a"] for n in names]).alias("h1"),
            F.xxhash64(F.lit(6), *[w[n]["b"] for n in names]).alias("h2"),
            F.array(*[w[n]["at"] for n in names]).alias("at"),
        ),
    )
    return rows.select("_row1", "_row2", "_order", F.inline(made))


def covered_lines(docs: DataFrame) -> DataFrame:
    """``_row1, _row2`` and ``_covered``, the sorted line numbers to remove, for documents that lose any."""
    found = windows(docs)
    place = F.struct("_order", "_row1", "_row2", F.col("at")[0].alias("line"))
    first = found.groupBy("h1", "h2").agg(F.min(place).alias("first"), F.max(place).alias("last"))
    repeated = stage(first.where("first <> last").select("h1", "h2", "first"), "repeated-windows")
    later = found.join(repeated.hint("merge"), ["h1", "h2"]).where(place != F.col("first"))
    return later.select("_row1", "_row2", "at").groupBy("_row1", "_row2").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_set("at")))).alias("_covered"))


def dedup_lines(docs: DataFrame) -> DataFrame:
    """``docs`` with ``text`` rid of repeated windows, and the columns ``lines_in`` and ``lines_removed``."""
    kept_columns = [c for c in docs.columns if c.lower() not in ADDED]
    # the row goes through as one struct, so that no name of it can meet one of this operator
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in kept_columns]).alias("_row"), *_row_key(docs))
    covered = stage(covered_lines(docs.select("doc_id", "text")), "covered-lines")
    joined = keyed.join(covered.hint("merge"), ["_row1", "_row2"], "left")
    lines = joined.select("_row", "_covered", _lines(F.col("_row.text")).alias("_lines"))
    total = F.size("_lines")
    # numbers of the kept lines by a hashed set difference, then the lines themselves
    kept = F.transform(F.array_except(F.sequence(F.lit(0), total - 1), F.col("_covered")), lambda i: F.get(F.col("_lines"), i))
    text = F.when(F.col("_covered").isNull(), F.col("_row.text")).otherwise(F.array_join(kept, "\n"))
    return lines.select(
        *[(text if c.lower() == "text" else F.col("_row").getField(c)).alias(c) for c in kept_columns],
        F.when(F.col("_row.text").isNull(), 0).otherwise(total).alias("lines_in"),
        F.coalesce(F.size("_covered"), F.lit(0)).alias("lines_removed"),
    )


def op4_line_windows(spark, sf_dir: str) -> DataFrame:
    """``documents`` after line dedup: the whole kept text and how many lines went."""
    return dedup_lines(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


ORACLE = """
with l as (
    select doc_id, text, unnest(string_split(text, chr(10))) as line, generate_subscripts(string_split(text, chr(10)), 1) as n from documents),
s as (
    select doc_id, n, trim(line, ' ') as line, row_number() over (partition by doc_id order by n) as k from l where trim(line, ' ') <> ''),
w as (
    select doc_id, k, [n, lead(n) over d, lead(n, 2) over d] as nums, line as a, lead(line) over d as b, lead(line, 2) over d as c
    from s window d as (partition by doc_id order by k)),
f as (select *, row_number() over (partition by a, b, c order by doc_id, k) as r from w where c is not null),
gone as (select distinct doc_id, unnest(nums) as n from f where r > 1),
kept as (
    select l.doc_id, count(*) as lines_in, count(g.n) as lines_removed,
        coalesce(string_agg(l.line, chr(10) order by l.n) filter (where g.n is null), '') as text
    from l left join gone g on l.doc_id = g.doc_id and l.n = g.n group by l.doc_id)
select doc_id, text, lines_in::int as lines_in, lines_removed::int as lines_removed from kept
"""
