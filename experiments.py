"""The experiment workloads on the given tables (W-1 to W-9): ``python experiments.py [name ...]`` prints their tables.

Each returns rows as dicts. Results are written to Spark's noop sink."""

from __future__ import annotations

import os
import random
import sys
import time
from itertools import combinations
from math import comb

from pyspark.sql import DataFrame, SparkSession

from subspace.functions.combinat import query_length, unrank
from subspace.operators.group import k_subset_groups
from subspace.plans import costs, planner, trace
from subspace.runtime import stage
from subspace.sources import tables
from subspace.sources.mixture import mixture

#: Grouping sets are tried up to so many combinations, as in the setting compared with.
SETS_LIMIT = 100
#: Runs shorter than this are repeated and the faster one counts, for any method: the first still compiles code.
AGAIN_BELOW = 12.0


def run_seconds(df: DataFrame) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return round(time.perf_counter() - began, 3)


#: Combinations of one query of separate groupings; more of them are run as several queries, one after another.
NAIVE_AT_ONCE = 100


def method_seconds(df: DataFrame, cards: dict[str, int], k: int, combos: list[tuple[int, ...]] | None, count: int, method: str, **own) -> float:
    """One run of a method over the first ``count`` combinations, or over those that are listed."""
    strategy, _, container = method.partition("_")
    options = {"strategy": strategy, "cards": cards, "layout": "compact", "budget": 4 << 30, **({"container": container} if container else {}), **own}
    step = NAIVE_AT_ONCE if strategy == "naive" else count
    total = 0.0
    for start in range(0, count, step):
        part = {"combos": combos[start : start + step]} if combos else {"start": start, "limit_combos": min(step, count - start)}
        total += run_seconds(k_subset_groups(df, list(cards), k, **part, **options))
    return round(total, 3)


def compare(df: DataFrame, cards: dict[str, int], k: int, counts: list[int], methods: list[str], *, combos: list[tuple[int, ...]] | None = None, naive_upto: int | None = None, **tuning) -> list[dict]:
    """Time of each method for the first so many combinations (of a level, or of ``combos``), and its speedup over the
    built-in forms. A method is named by its strategy, with the container behind a line: ``sliced_hash``. What isn't run has no time."""
    rows = []
    own = {m: {"p": tuning["p"]} if m.startswith("multi") else {"p": tuning["slices"]} if m.startswith("sliced") and "slices" in tuning else {} for m in methods}
    for method in methods:  # start workers and compile
        method_seconds(df, cards, k, combos, 3, method, **({"p": 2} if own[method] else {}))
    for count in counts:
        seconds: dict[str, float | None] = {}
        for method in methods:
            if method == "sets" and count > SETS_LIMIT or method == "naive" and naive_upto is not None and count > naive_upto:
                seconds[method] = None
                continue
            first = method_seconds(df, cards, k, combos, min(count, comb(len(cards), k)), method, **own[method])
            seconds[method] = min(first, method_seconds(df, cards, k, combos, min(count, comb(len(cards), k)), method, **own[method])) if first < AGAIN_BELOW else first
        for method, value in seconds.items():
            gain = costs.speedup(seconds, method) if value else None
            rows.append({"combinations": min(count, comb(len(cards), k)), "method": method, "seconds": value, "speedup": round(gain, 2) if gain else None})
    return rows


def pairs_scaling(spark: SparkSession, folder: str, counts: list[int], methods: list[str]) -> list[dict]:
    """W-1: 19 attributes of at most 20 bins, k = 2, one scan. The codes are kept as a table first, as every method reads them."""
    return compare(stage(tables.wide_orders(spark, folder), "wide19"), tables.WIDE19, 2, counts, methods)


def triples_scaling(spark: SparkSession, folder: str, counts: list[int], methods: list[str], *, rows: int = 300_000, attrs: int = 100, p: int = 600, drawn: int | None = None, naive_upto: int | None = None) -> list[dict]:
    """W-2: 100 attributes of 40 bins, k = 3, ``p`` combinations a scan: the first so many, or with the seed ``drawn``
    so many drawn at random, which share no prefixes."""
    points = stage(mixture(spark, rows, attrs, 1, bins=40), "mixture").repartition(spark.sparkContext.defaultParallelism)
    combos = None
    if drawn is not None:
        combos = [unrank(i, attrs, 3) for i in random.Random(drawn).sample(range(comb(attrs, 3)), max(counts))]
    slices = 2 * spark.sparkContext.defaultParallelism  # every slice is sent all rows, so few slices; the budget may make more
    return compare(stage(points, "mixture-dealt"), {f"a{i + 1}": 40 for i in range(attrs)}, 3, counts, methods, p=p, slices=slices, combos=combos, naive_upto=naive_upto)


def bins_sweep(spark: SparkSession, folder: str, bins: list[int], *, rows: int = 300_000, count: int = 40, methods: tuple[str, ...] = ("array", "hash", "runs")) -> list[dict]:
    """W-3: array against hash containers while the bins of a dimension grow, k = 3."""
    found = []
    for b in bins:
        points = stage(mixture(spark, rows, 20, 2, bins=b), f"bins-{b}")
        for row in compare(points, {f"a{i + 1}": b for i in range(20)}, 3, [count], list(methods)):
            found.append({"bins": b, **row})
    return found


def _quads(spark: SparkSession, rows: int, bins: int) -> tuple[DataFrame, dict[str, int]]:
    return stage(mixture(spark, rows, 12, 3, bins=bins), "quads"), {f"a{i + 1}": bins for i in range(12)}


def quads_budget(spark: SparkSession, folder: str, *, rows: int = 300_000, bins: int = 40, array_p: int = 30, hash_p: int = 220, count: int = 495) -> list[dict]:
    """W-4: k = 4; arrays fit few combinations a scan and so need many scans, hash containers fit more."""
    (points, cards), found = _quads(spark, rows, bins), []
    unit = bins**4 * 8
    for method, p, container in (("array", min(array_p, (512 << 20) // unit), "array"), ("hash", hash_p, "hash")):
        seconds = run_seconds(k_subset_groups(points, list(cards), 4, strategy="multi", cards=cards, limit_combos=count, layout="compact", p=p, container=container, budget=2 << 30, staged=True))
        found.append({"method": method, "combinations": count, "per_scan": p, "scans": costs.n_scans(count, p), "seconds": seconds})
    return found


def quads_scaling(spark: SparkSession, folder: str, counts: list[int], methods: list[str], *, rows: int = 300_000, bins: int = 40, naive_upto: int | None = None) -> list[dict]:
    """W-4 beside the built-in form: time against the number of quadruples."""
    points, cards = _quads(spark, rows, bins)
    return compare(points, cards, 4, counts, methods, slices=2 * spark.sparkContext.defaultParallelism, naive_upto=naive_upto, p=220)


def table1(spark: SparkSession, folder: str) -> list[dict]:
    """W-5: storage and scans of the methods on the small complete grid."""
    rows, order = trace.grid([4, 3, 2]), trace.order_columns([4, 3, 2])
    return [vars(r) for r in costs.compare_methods(rows, [4, 3, 2], 2, order, [5, 9])]


def packing(spark: SparkSession, folder: str) -> list[dict]:
    """W-6: six pairs under a capacity of 20 units."""
    combos = list(combinations(range(4), 2))
    units = costs.array_units([5, 4, 3, 2], combos)
    return [{"scan": i + 1, "combinations": ["ABCD"[a] + "ABCD"[b] for a, b in (combos[c] for c in s)], "load": sum(units[c] for c in s)} for i, s in enumerate(sorted(planner.pack_scans(units, 20)))]


def growth(spark: SparkSession, folder: str) -> list[dict]:
    """W-7: combinations and length of the query text."""
    return [{"n": n, "pairs": comb(n, 2), "operator_chars": query_length("operator", [f"A{i + 1}" for i in range(n)], 2), "sets_chars": query_length("sets", [f"A{i + 1}" for i in range(n)], 2)} for n in (4, 16, 64, 256)]


def many_attributes(spark: SparkSession, folder: str, *, rows: int = 20_000, attrs: int = 256, bins: int = 8) -> list[dict]:
    """W-9: 256 attributes, all 32,640 pairs; no enumerated form can even be planned."""
    points = stage(mixture(spark, rows, attrs, 4, bins=bins), "many")
    cards = {f"a{i + 1}": bins for i in range(attrs)}
    seconds = run_seconds(k_subset_groups(points, list(cards), 2, strategy="array", cards=cards, layout="compact"))
    return [{"attributes": attrs, "combinations": comb(attrs, 2), "seconds": seconds}]


ALL = {
    "pairs_scaling": lambda s, d: pairs_scaling(s, d, [10, 20, 50, 100, 171], ["naive", "sets", "exploded", "array", "hash"]),
    "triples_scaling": lambda s, d: triples_scaling(s, d, [600, 1200, 2400], ["naive", "multi", "multi_hash", "sliced_array", "sliced_hash", "sliced_runs"]),
    "bins_sweep": lambda s, d: bins_sweep(s, d, [5, 10, 20, 40, 60, 80]),
    "triples_drawn": lambda s, d: triples_scaling(s, d, [600], ["naive", "sliced_array", "sliced_hash", "sliced_runs"], drawn=3),
    "quads_budget": quads_budget,
    "quads_scaling": lambda s, d: quads_scaling(s, d, [30, 220, 495], ["naive", "sliced_array", "sliced_hash", "sliced_runs"]),
    "table1": table1,
    "packing": packing,
    "growth": growth,
    "many_attributes": many_attributes,
}

if __name__ == "__main__":
    session = SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "16g").config("spark.ui.enabled", "false").getOrCreate()
    session.sparkContext.setLogLevel("ERROR")
    for name in sys.argv[1:] or ALL:
        print(f"\n{name}")
        for row in ALL[name](session, os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")):
            print("  " + ", ".join(f"{k}={v}" for k, v in row.items()), flush=True)
