"""Headline timings: prints one JSON line.

``BENCH_SF_DIR`` names the tables, ``BENCH_CPUS`` the threads. The workloads are those of ``experiments.py``
(time against the number of combinations for each method), with smaller counts, beside registered queries."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
REGISTERED = ["wide19_pairs", "mem_array", "mem_hash", "mem_array_triples", "auto_ten", "sort_prefix", "rescan_ten", "exploded", "baseline_sets_ten", "embed_pairs_64d", "embed_triples_12d", "mutual_information", "iceberg_pairs", "top_cells", "events_windowed_pairs"]


def timed(make) -> float:
    began = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return round(time.perf_counter() - began, 3)


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "16g")
        .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    import experiments
    from subspace.queries import QUERIES

    times: dict[str, float] = {}
    timed(lambda: QUERIES["mem_array"](spark, SF_DIR))  # starts the Python workers
    for name in REGISTERED:
        times[name] = timed(lambda: QUERIES[name](spark, SF_DIR))  # noqa: B023
    facts: dict[str, float | None] = {}

    def note(prefix: str, rows: list[dict], *, baselines: tuple[str, ...] = ("naive", "sets")) -> None:
        """Seconds of the methods to the timings, those of long baselines to the facts, speedups to the facts."""
        for row in rows:
            name = f"{row['method']}_{row['combinations']}"
            long = row["method"] in baselines and (row["seconds"] or 0) > 20
            (facts if long else times)[f"{prefix}_{name}"] = row["seconds"]
            facts[f"{prefix}_speedup_{name}"] = row["speedup"]

    note("w1", experiments.pairs_scaling(spark, SF_DIR, [20, 100, 171], ["naive", "sets", "array", "hash"]))
    # the published setting: 600 combinations a scan, the first ones and ones drawn at random; the separate groupings of 600
    # take minutes, so here they are run for 120 (all 600 by experiments.py)
    note("w2", experiments.triples_scaling(spark, SF_DIR, [120, 600, 2400], ["naive", "sliced_array", "sliced_hash"], naive_upto=120))
    note("w2_drawn", experiments.triples_scaling(spark, SF_DIR, [600], ["sliced_array", "sliced_hash"], drawn=3))
    for row in experiments.bins_sweep(spark, SF_DIR, [10, 40, 80], count=40, methods=("array", "hash")):
        times[f"w3_{row['method']}_{row['bins']}_bins"] = row["seconds"]
    note("w4", experiments.quads_scaling(spark, SF_DIR, [30, 495], ["naive", "sliced_array", "sliced_hash"], naive_upto=30))
    spark.stop()
    known = {k: v for k, v in times.items() if v is not None}
    print(json.dumps({"metric": "total_seconds", "value": round(sum(known.values()), 3), "unit": "sec", "queries": known, "sf": os.path.basename(SF_DIR.rstrip("/")), "facts": {k: v for k, v in facts.items() if v is not None}}))


if __name__ == "__main__":
    main()
