"""Approximate nearest neighbours by a permutation index with pivot inverted files.

A vector is represented by its nearest pivots in order. The index deals all vectors into blocks of
bounded size; a block has an inverted file for each pivot, with the place that the pivot has in the lists of
the block's vectors. A query walks the files of its own pivots and so gathers
the footrule distance of every posted vector (the sum of differences of places, a missing pivot
counting as placed behind the end); the best share of a block is scored exactly.

Every vector is posted; only the pivots are fitted, on a sample of at most ``SAMPLE`` vectors. The set
of queries is stated (a step over the ids) and meets the vectors block by block: a block of queries
and a block of vectors are one task, from which only each query's best leave. Blocks are drawn by a
hash of the id, so neither a popular pivot nor many equal vectors make a large one.

Nearness is the inner product in double precision. Pivots are compared on the vectors scaled to unit length.

Defined cases: vectors that are null, of another length than most (the most frequent one of the different valid
rows, of equally frequent ones the smaller), zero, or hold a null or a component that isn't finite take no part, neither as
query nor as candidate. Equal scores go to the smaller id. Fewer candidates than asked for are
all returned. Rows that repeat an id and its vector are one. An id with several different vectors is query and
candidate with each of them, and a neighbour once, by its best score. An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from subspace.runtime import ship, stage

#: Pivots, and pivots in a vector's list.
PIVOTS, LISTED = 128, 64
SAMPLE = 4096
#: Rows of a block, queries of a block, and the share of a block's rows that is scored exactly.
BLOCK, QUERIES = 16384, 4096
RERANKED = 0.12
NEAREST = 20


def valid_vectors(vectors: DataFrame) -> DataFrame:
    """``vec_id, v`` (array of double) of the rows that take part, each different one once."""
    v = F.transform("embedding", lambda x: x.cast("double"))
    rows = vectors.where("vec_id is not null and embedding is not null").select("vec_id", v.alias("v"))
    rows = rows.where(F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0))
    rows = stage(rows.distinct(), "valid-vectors")
    lengths = rows.groupBy(F.size("v").alias("length")).count()
    length = lengths.agg(F.max_by("length", F.struct("count", -F.col("length")))).first()[0]
    return rows.where(F.size("v") == (length or 0))


def fit_pivots(rows: DataFrame, pivots: int, sample: int, seed: int = 11) -> np.ndarray:
    """Unit vectors: drawn from the sample (the rows with the smallest hashes of their vector), then moved to the
    middles of their cells by a few rounds of spherical k-means."""
    drawn = rows.select("v").distinct().orderBy(F.xxhash64(F.lit(seed), "v"), "v").limit(sample).collect()
    if not drawn:
        return np.zeros((0, 0))
    points = np.array([r[0] for r in drawn])
    points /= np.linalg.norm(points, axis=1, keepdims=True)
    rng = np.random.default_rng(seed)
    chosen = points[rng.choice(len(points), min(pivots, len(points)), replace=False)]
    for _ in range(8):  # an empty cell keeps its pivot
        cell = (points @ chosen.T).argmax(axis=1)
        for i in range(len(chosen)):
            if (cell == i).any():
                mean = points[cell == i].sum(axis=0)
                if np.linalg.norm(mean) > 0:
                    chosen[i] = mean / np.linalg.norm(mean)
    return chosen


def pivot_lists(unit: np.ndarray, pivots: np.ndarray, listed: int) -> np.ndarray:
    """The nearest pivots of each row, nearest first; equal ones by number."""
    near = np.round(unit @ pivots.T, 12)
    return np.argsort(-near, axis=1, kind="stable")[:, :listed].astype(np.int16)


class InvertedFiles:
    """The files of one block: for each pivot the place it has in the lists of the block's rows, in order of the rows.

    A pivot is in half of all lists, so a file holds an entry for every row (``listed`` where the row doesn't list the
    pivot), one byte each, and walking it is one vector operation without an address."""

    def __init__(self, lists: np.ndarray, pivots: int):
        self.listed = lists.shape[1]
        self.files = np.full((pivots, len(lists)), self.listed, np.uint8 if self.listed < 256 else np.uint16)
        self.files[lists.T, np.arange(len(lists))] = np.arange(self.listed, dtype=self.files.dtype)[:, None]

    def footrule(self, query: np.ndarray) -> np.ndarray:
        """Distance of one pivot list to every row. A shared pivot at places a and b takes
        2 * (listed - max(a, b)) off the distance of two lists that share none."""
        later = self.files[query]
        np.maximum(later, np.arange(len(query), dtype=later.dtype)[:, None], out=later)
        return 2 * later.sum(axis=0, dtype=np.uint32).astype(np.int64) - self.listed * (len(query) - 1)


def _matrix(column: pa.ChunkedArray | pa.Array, width: int) -> np.ndarray:
    whole = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return whole.flatten().to_numpy(zero_copy_only=False).reshape(-1, width)


def build_index(rows: DataFrame, pivots: np.ndarray, *, listed: int) -> DataFrame:
    """``vec_id, list, v``: every vector with its pivot list, as a table in the shared folder."""
    ship(rows.sparkSession)
    width = pivots.shape[1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                v = _matrix(batch.column(1), width)
                lists = pivot_lists(v / np.linalg.norm(v, axis=1, keepdims=True), pivots, listed)
                ends = pa.array(np.arange(len(v) + 1, dtype=np.int32) * listed)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(ends, pa.array(lists.ravel())), batch.column(1)], names=["vec_id", "list", "v"])

    return stage(rows.select("vec_id", "v").mapInArrow(run, "vec_id long, list array<short>, v array<double>"), "pivot-lists")


def search(index: DataFrame, queries: DataFrame, pivots: int, width: int, *, nearest: int, listed: int, reranked: float) -> DataFrame:
    """``query_id, vec_id, score``: the best candidates of each query in each block of the index, each id once.

    ``queries``: ``vec_id, list, v`` as in the index."""
    blocks, parts = -(-index.count() // BLOCK) or 1, -(-queries.count() // QUERIES) or 1
    posted = index.withColumn("block", F.pmod(F.xxhash64("vec_id", "v"), F.lit(blocks)).cast("int")).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    asked = queries.withColumn("part", F.pmod(F.xxhash64("v", "vec_id"), F.lit(parts)).cast("int")).withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))

    def answer(left: pa.Table, right: pa.Table) -> pa.Table:
        names, found, scores = [np.empty(0, np.int64)], [np.empty(0, np.int64)], [np.empty(0)]
        if left.num_rows and right.num_rows:
            ids, vectors = right["vec_id"].to_numpy(), _matrix(right["v"], width)
            files = InvertedFiles(_matrix(right["list"], listed), pivots)
            keep = min(len(ids), max(10 * nearest, int(np.ceil(reranked * len(ids)))))
            repeated = np.unique(ids).size < len(ids)
            by_id = np.argsort(np.lexsort([*vectors.T[::-1], ids]) if repeated else np.argsort(ids, kind="stable"), kind="stable")
            for name, wanted, q in zip(left["vec_id"].to_numpy(), _matrix(left["list"], listed), _matrix(left["v"], width), strict=True):
                key = files.footrule(wanted) * len(ids) + by_id
                chosen = np.argpartition(key, keep - 1)[:keep] if keep < len(ids) else np.arange(len(ids))
                if repeated:  # many vectors of one id must not leave too few ids: the first row of enough ids is scored too
                    order = np.argsort(key)
                    chosen = np.union1d(chosen, order[np.sort(np.unique(ids[order], return_index=True)[1])[: 10 * nearest + 1]])
                chosen = chosen[ids[chosen] != name]
                chosen = contenders(vectors, chosen, q, nearest if not repeated else len(chosen))
                near = exact_scores(vectors[chosen], q)
                best = np.lexsort((ids[chosen], -near))
                if repeated:
                    best = best[np.sort(np.unique(ids[chosen][best], return_index=True)[1])]
                best = best[:nearest]
                names.append(np.full(best.size, name))
                found.append(ids[chosen][best])
                scores.append(near[best])
        return pa.table([np.concatenate(names), np.concatenate(found), np.concatenate(scores)], names=["query_id", "vec_id", "score"])

    return asked.groupBy("block", "part").cogroup(posted.groupBy("block", "part")).applyInArrow(answer, "query_id long, vec_id long, score double")


def contenders(vectors: np.ndarray, chosen: np.ndarray, query: np.ndarray, nearest: int) -> np.ndarray:
    """Those of the chosen rows that can be among the nearest: all whose product, as the matrix library sums it, isn't below
    the last wanted one by more than the rounding of any order of summing."""
    if len(chosen) <= nearest:
        return chosen
    rows = vectors[chosen]
    with np.errstate(over="ignore", invalid="ignore"):
        rough = rows @ query
    if not np.isfinite(rough).all():
        return chosen
    slack = 4 * len(query) * np.finfo(float).eps * np.linalg.norm(query) * np.sqrt(np.einsum("ij,ij->i", rows, rows).max())
    return chosen[rough >= np.partition(rough, len(rough) - nearest)[len(rough) - nearest] - slack]


def exact_scores(vectors: np.ndarray, query: np.ndarray) -> np.ndarray:
    """Inner products, each summed in the same order whatever else is in the matrix."""
    products = vectors * query
    return np.add.reduce(np.ascontiguousarray(products.T), axis=0)


def nearest_neighbours(vectors: DataFrame, *, query_step: int, nearest: int = NEAREST, pivots: int = PIVOTS, listed: int = LISTED, reranked: float = RERANKED) -> DataFrame:
    """``query_id, rank, vec_id, score`` for the rows whose id is divisible by ``query_step``."""
    rows = valid_vectors(vectors)
    chosen = fit_pivots(rows, pivots, SAMPLE)
    if not len(chosen):
        return rows.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    listed = min(listed, len(chosen))
    index = build_index(rows, chosen, listed=listed)
    queries = index.where(F.col("vec_id") % query_step == 0)
    best = search(index, queries, len(chosen), chosen.shape[1], nearest=nearest, listed=listed, reranked=reranked)
    best = best.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= nearest).select("query_id", "rank", "vec_id", "score")


def recall(found: DataFrame, exact: DataFrame) -> float:
    """Share of the exact neighbours (``query_id, vec_id``) that were found."""
    pairs = exact.select("query_id", "vec_id").distinct()
    return pairs.join(found.select("query_id", "vec_id"), ["query_id", "vec_id"], "left_semi").count() / max(1, pairs.count())


def op5_pivot_index(spark, sf_dir: str) -> DataFrame:
    """The 20 nearest of every twentieth vector of ``embeddings``."""
    return nearest_neighbours(spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding"), query_step=20)
