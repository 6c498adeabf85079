"""Techniques that share work between groupings of different levels (B-06 to B-09).

Within one level nothing can be shared this way: no subset of size k contains another."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from itertools import combinations
from math import prod

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subspace.functions.combinat import rank
from subspace.functions.discretize import encode_columns
from subspace.functions.layout import MAX_BROADCAST_COMBOS, from_canonical
from subspace.operators import memscan
from subspace.plans.spec import make_spec
from subspace.runtime import shared_dir


def stack_from(parent: DataFrame, sub_cols: Sequence[str], count: str = "cnt") -> DataFrame:
    """B-06: a coarser grouping from the groups of a finer one."""
    return parent.groupBy(*sub_cols).agg(F.sum(count).alias(count))


def level_from(parent: DataFrame, cols: Sequence[str], k_parent: int, k: int, sizes: Mapping[tuple[int, ...], int] | None = None, count: str = "cnt") -> DataFrame:
    """A whole level from a finer level in the wide layout with ``combo_id``, each set from its smallest parent.

    ``combo_id`` of the result is that of the coarser level."""
    n = len(cols)
    plan = smallest_parent(n, k, k_parent, sizes or {})
    rows = [(rank(p, n), rank(s, n), list(s)) for s, p in plan.items()]
    table = parent.sparkSession.createDataFrame(rows, "_parent long, _child long, _kept array<int>")
    used = parent.join(F.broadcast(table) if len(rows) <= MAX_BROADCAST_COMBOS else table, parent["combo_id"] == table["_parent"])
    kept = [F.when(F.array_contains("_kept", F.lit(i)), F.col(c)).alias(c) for i, c in enumerate(cols)]
    return used.select(F.col("_child").alias("combo_id"), *kept, count).groupBy("combo_id", *cols).agg(F.sum(count).alias(count))


def smallest_parent(n: int, k: int, k_parent: int, sizes: Mapping[tuple[int, ...], int]) -> dict[tuple[int, ...], tuple[int, ...]]:
    """For each set of level k the superset of the parent level with the fewest groups (then the first)."""
    parents = list(combinations(range(n), k_parent))
    return {s: min((p for p in parents if set(s) <= set(p)), key=lambda p: (sizes.get(p, 0), p)) for s in combinations(range(n), k)}


def smallest_parent_plan(levels: Sequence[Sequence[tuple[int, ...]]], sizes: Mapping[tuple[int, ...], int], rows: int) -> tuple[dict, int]:
    """B-07: for sets listed by falling level, where each is computed from (None: the table), and the rows read.
    Greedy between adjacent levels that hold a superset."""
    source: dict[tuple[int, ...], tuple[int, ...] | None] = {}
    cost = 0
    above: list[tuple[int, ...]] = []
    for level in levels:
        for s in level:
            options = [p for p in above if set(s) < set(p)]
            best = min(options, key=lambda p: (sizes[p], p), default=None)
            source[s] = best
            cost += rows if best is None else sizes[best]
        above = list(level) or above
    return source, cost


def sort_sharing_plan(sets: Sequence[tuple[int, ...]]) -> list[list[tuple[int, ...]]]:
    """B-08: the fewest sorts that serve all sets. A sort serves a chain of sets, each inside the next; the fewest
    chains come from a largest matching of sets to larger sets. A single level has as many chains as sets."""
    ordered = sorted(set(sets), key=lambda s: (len(s), s))
    larger = {s: [t for t in ordered if set(s) < set(t)] for s in ordered}
    next_of: dict[tuple[int, ...], tuple[int, ...]] = {}
    before: dict[tuple[int, ...], tuple[int, ...]] = {}

    def augment(s: tuple[int, ...], seen: set) -> bool:
        for t in larger[s]:
            if t in seen:
                continue
            seen.add(t)
            if t not in before or augment(before[t], seen):
                before[t], next_of[s] = s, t
                return True
        return False

    for s in ordered:
        augment(s, set())
    chains = []
    for s in ordered:
        if s not in before:
            chain = [s]
            while chain[-1] in next_of:
                chain.append(next_of[chain[-1]])
            chains.append(chain)
    return chains


#: Cells of one level's masks, and frequent groups of a level, up to which they go to the tasks. Beyond, groups are
#: counted without them, with the same result.
MASK_CELLS, MASK_GROUPS = 32_000_000, 2_000_000


def iceberg_levels(df: DataFrame, cols: Sequence[str], k_max: int, min_count: int) -> DataFrame:
    """B-09: groups of at least ``min_count`` rows of levels 1 to ``k_max``, bottom up: ``k, combo_id, positions, key, cnt``.

    Counts fall with every added attribute. So only combinations whose subsets all have a frequent group are counted, and in
    them only rows whose values without the last and without the first attribute are frequent. Values are compared as text."""
    text = df.select(*[F.col(c).cast("string").alias(c) for c in cols])
    coded = encode_columns(text, cols)
    if coded is None:
        return iceberg_by_rows(df, cols, k_max, min_count)
    shared_dir(df.sparkSession)
    radices, masks = coded.radices, None
    alive, result = [(i,) for i in range(len(cols))], None
    for k in range(1, k_max + 1):
        if not alive:
            break
        spec = make_spec(text, cols, k, layout="compact", combos=alive)
        sizes = [prod(radices[p] for p in c) for c in alive]
        kind = "array" if sum(sizes) * 8 <= memscan.BUDGET_BYTES // 4 else "hash"
        counted = memscan.single_scan(coded, alive, spec.ids(), container=kind, masks=masks and [(masks[c[:-1]], masks[c[1:]]) for c in alive])
        frequent = counted.where(F.col("cnt") >= min_count).checkpoint()
        rows = from_canonical(frequent, coded, spec, [], alive, spec.ids())
        level = rows.select(F.lit(k).alias("k"), "combo_id", F.array(*[f"pos{j + 1}" for j in range(k)]).alias("positions"), F.array(*[f"c{j + 1}" for j in range(k)]).alias("key"), "cnt")
        result = level if result is None else result.unionByName(level)
        of = dict(zip(spec.ids(), alive, strict=True))
        live = {of[r[0]] for r in frequent.select("combo_id").distinct().collect()}  # combinations, at most C(n, k)
        alive = [c for c in combinations(range(len(cols)), k + 1) if all(s in live for s in combinations(c, k))]
        masks = None
        if alive and sum(sizes) <= MASK_CELLS and frequent.count() <= MASK_GROUPS:
            masks = {c: np.zeros(size, bool) for c, size in zip(of.values(), sizes, strict=True)}
            for number, cells in _cells_by_combination(frequent).items():
                masks[of[number]][cells] = True
    return result  # type: ignore[return-value]


def _cells_by_combination(frequent: DataFrame) -> dict[int, np.ndarray]:
    table = frequent.select("combo_id", "cell").toArrow()  # at most MASK_GROUPS rows
    ids, cells = table["combo_id"].to_numpy(), table["cell"].to_numpy()
    return {int(i): cells[ids == i] for i in np.unique(ids)}


def iceberg_by_rows(df: DataFrame, cols: Sequence[str], k_max: int, min_count: int) -> DataFrame:
    """``iceberg_levels`` for attributes with too many values for codes: rows are exploded by combination, and semi-joins
    with the frequent groups of the level below leave those that may count."""
    shared_dir(df.sparkSession)
    n = len(cols)
    values = [F.col(c).cast("string") for c in cols]
    alive = [(i,) for i in range(n)]
    frequent: DataFrame | None = None
    result: DataFrame | None = None
    for k in range(1, k_max + 1):
        if not alive:
            break
        entries = F.array(*[F.struct(F.lit(rank(c, n)).cast("long").alias("combo_id"), F.array(*[F.lit(p + 1) for p in c]).alias("positions"), F.array(*[values[p] for p in c]).alias("key"),
                    F.lit(rank(c[:-1], n) if k > 1 else -1).cast("long").alias("left"), F.lit(rank(c[1:], n) if k > 1 else -1).cast("long").alias("right")) for c in alive])
        rows = df.select(F.explode(entries).alias("e")).select("e.*")
        if frequent is not None:
            for side, part in (("left", F.slice("key", 1, k - 1)), ("right", F.slice("key", 2, k - 1))):
                known = frequent.select(F.col("combo_id").alias("_c"), F.col("key").alias("_k"))
                rows = rows.join(known, (F.col(side) == F.col("_c")) & (F.hash(part) == F.hash("_k")) & part.eqNullSafe(F.col("_k")), "left_semi")
        found = rows.groupBy("combo_id", "positions", "key").agg(F.count("*").alias("cnt")).where(F.col("cnt") >= min_count)
        level = found.select(F.lit(k).alias("k"), "combo_id", "positions", "key", "cnt").checkpoint()
        result = level if result is None else result.unionByName(level)
        frequent = level
        live = {tuple(p - 1 for p in r[0]) for r in level.select("positions").distinct().collect()}  # combinations, at most C(n, k)
        alive = [c for c in combinations(range(n), k + 1) if all(s in live for s in combinations(c, k))]
    return result  # type: ignore[return-value]
