"""Connected components of an edge table, for graphs of any size.

Alternating star contraction: each round links every node to the smallest node of its neighbourhood,
first over larger and then over smaller neighbours, until nothing changes; the number of rounds grows
with the logarithm of the graph's diameter. Minima are pre-aggregated, and the join back to a node's
neighbours can be split by adaptive execution, so a node with very many edges is no bottleneck. Each
round is checkpointed to the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subspace.runtime import shared_dir


def _contract(edges: DataFrame, larger: bool) -> DataFrame:
    """Edges (high, low) after one half round; every edge has high > low."""
    if larger:
        both = edges.select(F.col("high").alias("u"), F.col("low").alias("v")).unionByName(edges.select(F.col("low").alias("u"), F.col("high").alias("v")))
    else:
        both = edges.select(F.col("high").alias("u"), F.col("low").alias("v"))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    least = least.checkpoint()  # so that both sides of the join are shuffled for it, and a hub's edges can be split
    joined = both.join(least, "u")
    if larger:
        linked = joined.where("v > u").select(F.col("v").alias("high"), F.col("m").alias("low"))
    else:
        own = least.select(F.col("u").alias("high"), F.col("m").alias("low"))
        linked = joined.select(F.col("v").alias("high"), F.col("m").alias("low")).unionByName(own)
    return linked.where("high > low").distinct()


def components(edges: DataFrame, *, most_rounds: int = 60) -> DataFrame:
    """``node, root`` for every node of an edge other than its component's smallest node, which is the root.

    ``edges``: columns ``high`` and ``low`` of one orderable type, ``high > low``. Null or equal ends are
    left out."""
    shared_dir(edges.sparkSession)
    edges = edges.where("high > low").select("high", "low").distinct().checkpoint()
    before = None
    for _ in range(most_rounds):
        edges = _contract(_contract(edges, True).checkpoint(), False).checkpoint()
        # a forest of stars is reached when no node is low in one edge and high in another
        state = edges.agg(F.count("*"), F.sum(F.xxhash64("high", "low").cast("decimal(38,0)"))).first()
        if state == before or not state[0]:
            break
        before = state
    else:
        raise RuntimeError(f"no end after {most_rounds} rounds")
    return edges.select(F.col("high").alias("node"), F.col("low").alias("root"))
