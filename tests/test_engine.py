"""The operator on Spark: every strategy against brute force, special cases, layouts, partitions, errors."""

from __future__ import annotations

import os
import random
from collections import Counter
from itertools import combinations

import pytest
from helpers import bag, brute_compact, brute_wide
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subspace import queries
from subspace.functions import discretize
from subspace.operators import apps, baselines, memscan, relops, sortscan
from subspace.operators.group import k_subset_groups, levels, prepare
from subspace.plans import planner, sharing, trace
from subspace.plans.spec import Agg, SpecError, make_spec
from subspace.plans.sqlfront import run_sql

STRATEGIES = {
    "auto": {}, "naive": {}, "sets": {}, "cube": {}, "exploded": {}, "array": {}, "hash": {}, "runs": {}, "tree": {}, "multi": {"p": 2}, "sliced": {"p": 3},
    "chunked": {"chunk_rows": 7}, "sorted": {}, "rescan": {"slots": 6}, "preaggregated": {},
}


@pytest.fixture(scope="module")
def sparse(spark):
    r = random.Random(5)
    rows = [(r.choice(["x", "y", None]), r.choice([1, 2, None, 900]), r.randint(0, 2), r.choice([True, False])) for _ in range(120)]
    return spark.createDataFrame(rows, "a string, b int, c int, d boolean").repartition(3), rows


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_every_strategy_equals_brute_force(sparse, strategy):
    df, rows = sparse
    got = bag(k_subset_groups(df, list("abcd"), 2, flags=True, strategy=strategy, **STRATEGIES[strategy]))
    assert got == brute_wide(rows, 4, 2)


@pytest.mark.parametrize("strategy", ["sets", "hash", "sorted", "exploded"])
@pytest.mark.parametrize("k", [1, 3])
def test_compact_layout(sparse, strategy, k):
    df, rows = sparse
    text = [tuple(None if v is None else str(v).lower() if isinstance(v, bool) else str(v) for v in r) for r in rows]
    assert bag(k_subset_groups(df, list("abcd"), k, layout="compact", strategy=strategy)) == brute_compact(text, 4, k)


def test_user_nulls_differ_from_generated_ones(spark):
    df = spark.createDataFrame([(None, 1), (None, 1), ("v", None)], "a string, b int")
    got = bag(k_subset_groups(df, ["a", "b"], 1, flags=True, strategy="hash"))
    assert got == Counter({(None, None, 0, 1, 2): 1, ("v", None, 0, 1, 1): 1, (None, 1, 1, 0, 2): 1, (None, None, 1, 0, 1): 1})
    compact = k_subset_groups(df, ["a", "b"], 1, layout="compact", strategy="array")
    assert compact.where("c1 is null").count() == 2 and set(compact.columns) == {"c1", "pos1", "cnt"}


def test_special_sizes(spark, sparse):
    df, rows = sparse
    assert bag(k_subset_groups(df, list("abcd"), 4)) == Counter({(*k, n): 1 for k, n in Counter(rows).items()})
    assert bag(k_subset_groups(df, list("abcd"), 0)) == Counter({(None, None, None, None, 120): 1})
    empty = df.where("c > 5")
    assert bag(k_subset_groups(empty, list("abcd"), 0)) == Counter({(None, None, None, None, 0): 1})
    for strategy in STRATEGIES:
        assert not k_subset_groups(empty, list("abcd"), 2, strategy=strategy, **STRATEGIES[strategy]).count(), strategy


def test_requests_without_meaning(spark, sparse):
    df, _ = sparse
    mapped = df.withColumn("m", F.create_map(F.lit(1), F.lit(2)))
    for cols, k in ((list("abcd"), -1), (list("abcd"), 5), (["a", "a"], 1), (["a", "zz"], 1), (["a", "A"], 1)):
        with pytest.raises(SpecError):
            k_subset_groups(df, cols, k)
    for options in ({"names": ["x"], "k": 2}, {}, {"k": 2, "aggs": [Agg("sum", "nope")]}, {"k": 1, "combos": [(7,)]}, {"k": 1, "layout": "tall"}, {"k": 1, "flags": ["zz"]}):
        with pytest.raises(SpecError):
            k_subset_groups(df, list("abcd"), options.pop("k", None), **options)
    with pytest.raises(SpecError):
        k_subset_groups(mapped, ["a", "m"], 1)
    with pytest.raises(SpecError):
        Agg("median", "b")
    with pytest.raises(SpecError):
        baselines.cube_filtered(spark.range(1).select(*[F.lit(1).alias(f"x{i}") for i in range(20)]), make_spec(spark.range(1).select(*[F.lit(1).alias(f"x{i}") for i in range(20)]), [f"x{i}" for i in range(20)], 2))


def test_special_floats_decimals_and_dates(spark):
    rows = [(float("nan"), "a", 1), (float("nan"), "a", 1), (-0.0, "b", 2), (0.0, "b", 2), (None, None, 3)]
    df = spark.createDataFrame(rows, "x double, s string, i int").select("x", "s", F.col("i").cast("decimal(10,2)").alias("n"), F.date_add(F.lit("2020-01-01").cast("date"), "i").alias("d"))
    expected = bag(k_subset_groups(df, ["x", "s", "n", "d"], 2, flags=True, strategy="naive"))
    for strategy in ("sets", "hash", "array", "exploded", "sorted"):
        assert bag(k_subset_groups(df, ["x", "s", "n", "d"], 2, flags=True, strategy=strategy)) == expected, strategy


@pytest.mark.parametrize("strategy", ["array", "hash", "tree", "multi", "chunked", "sets"])
def test_aggregates_with_nulls(spark, strategy):
    r = random.Random(2)
    df = spark.createDataFrame([(r.randint(1, 2), r.randint(1, 3), r.choice([None, r.randint(-9, 9)]), r.choice([None, r.random()])) for _ in range(80)], "a int, b int, v int, w double").repartition(4)
    aggs = [Agg("count"), Agg("count", "v"), Agg("sum", "v"), Agg("min", "v"), Agg("max", "w"), Agg("avg", "v"), Agg("var", "w"), Agg("sum", "w")]
    want = bag(k_subset_groups(df, ["a", "b"], 1, aggs, strategy="naive"))
    assert bag(k_subset_groups(df, ["a", "b"], 1, aggs, strategy=strategy, **STRATEGIES[strategy])) == want


def test_holistic_aggregates_take_the_native_way(sparse):
    df, _ = sparse
    got = k_subset_groups(df, list("abcd"), 2, [Agg("count_distinct", "c", "d_c")])
    assert bag(got) == bag(k_subset_groups(df, list("abcd"), 2, [Agg("count_distinct", "c", "d_c")], strategy="naive"))
    with pytest.raises(SpecError):
        k_subset_groups(df, list("abcd"), 2, [Agg("percentile", "c")], strategy="hash")


@pytest.mark.parametrize("parts", [1, 3, 17])
@pytest.mark.parametrize("strategy", ["array", "hash", "sorted", "sliced"])
def test_results_do_not_depend_on_partitions_or_chunks(spark, parts, strategy):
    r = random.Random(parts)
    rows = [tuple(r.randint(1, 4) for _ in range(5)) for _ in range(400)]
    df = spark.createDataFrame(rows, [*"abcde"]).select(*[F.col(c).cast("int") for c in "abcde"]).repartition(parts)
    got = k_subset_groups(df, list("abcde"), 3, layout="compact", strategy=strategy, cards=dict.fromkeys("abcde", 4))
    assert bag(got) == brute_compact(rows, 5, 3)


def test_results_do_not_depend_on_batches(spark, sparse):
    df, rows = sparse
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, 7)
    try:
        for strategy in ("array", "hash", "tree", "sorted", "sliced"):
            assert bag(k_subset_groups(df, list("abcd"), 2, flags=True, strategy=strategy)) == brute_wide(rows, 4, 2), strategy
    finally:
        spark.conf.set(name, before)


def test_skewed_values_and_early_output(spark):
    rows = [(1, 1, 1)] * 500 + [(i % 5 + 1, i % 3 + 1, i % 2 + 1) for i in range(100)]
    df = spark.createDataFrame(rows, "a int, b int, c int").repartition(7)
    for strategy in ("sorted", "array", "rescan"):
        options = {"slots": 4} if strategy == "rescan" else {}
        assert bag(k_subset_groups(df, list("abc"), 2, layout="compact", strategy=strategy, cards={"a": 5, "b": 3, "c": 2}, **options)) == brute_compact(rows, 3, 2)


def test_invariants_of_a_level(sparse):
    df, rows = sparse
    pairs = k_subset_groups(df, list("abcd"), 2, strategy="hash", keep_id=True)
    sums = {r[0]: r[1] for r in pairs.groupBy("combo_id").agg(F.sum("cnt")).collect()}
    assert sums == dict.fromkeys(range(6), len(rows))
    singles = sharing.level_from(pairs, list("abcd"), 2, 1)
    assert bag(singles.select(*"abcd", "cnt")) == bag(k_subset_groups(df, list("abcd"), 1))
    permuted = k_subset_groups(df, list("dcba"), 2, strategy="hash").select(*"abcd", "cnt")
    assert bag(permuted) == bag(pairs.select(*"abcd", "cnt"))


def test_lattice_identities(sparse):
    df, _ = sparse
    every = levels(df, ["a", "b"], [0, 1, 2]).select("a", "b", "grp_a", "grp_b", "cnt")
    cube = df.cube("a", "b").agg(F.grouping("a"), F.grouping("b"), F.count("*"))
    assert bag(every) == bag(cube)
    # a cube of two columns is the concatenation of their rollups
    crossed = df.groupingSets([[F.col(x) for x in s] for s in (["a", "b"], ["a"], ["b"], [])], F.col("a"), F.col("b")).agg(F.grouping("a"), F.grouping("b"), F.count("*"))
    assert bag(crossed) == bag(cube)
    assert baselines.rollup_groups(df, ["a", "b", "c"], [Agg("count")]).groupBy("grp_a", "grp_b", "grp_c").count().count() == 4


def test_restrictions_and_having(sparse):
    df, _ = sparse
    full = k_subset_groups(df, list("abcd"), 2, layout="compact", keep_id=True, strategy="hash")
    assert bag(k_subset_groups(df, list("abcd"), 2, layout="compact", keep_id=True, strategy="hash", start=2, limit_combos=3)) == bag(full.where("combo_id between 2 and 4"))
    assert bag(k_subset_groups(df, list("abcd"), 2, layout="compact", keep_id=True, containing="c", strategy="array")) == bag(full.where("pos1 = 3 or pos2 = 3"))
    assert bag(k_subset_groups(df, list("abcd"), 2, layout="compact", keep_id=True, having="cnt > 20", strategy="sets")) == bag(full.where("cnt > 20"))


def test_memory_bound_is_checked_or_flushed(spark):
    rows = [(i % 50 + 1, i % 47 + 1, i % 43 + 1) for i in range(3000)]
    df = spark.createDataFrame(rows, "a int, b int, c int")
    cards = {"a": 50, "b": 50, "c": 50}
    with pytest.raises(SpecError):
        k_subset_groups(df, list("abc"), 2, strategy="array", cards=cards, budget=1000)
    assert bag(k_subset_groups(df, list("abc"), 2, layout="compact", strategy="hash", cards=cards, budget=1000)) == brute_compact(rows, 3, 2)


def test_passes(spark):
    df = spark.createDataFrame([(1, 2, 1, 2)], "a int, b int, c int, d int")
    spec = make_spec(df, list("abcd"), 2)
    coded, combos, _, _ = prepare(df, spec, dict.fromkeys("abcd", 2))
    for p, scans in ((1, 6), (4, 2), (6, 1)):
        got = memscan.multi_scan(coded, combos, spec.ids(), p=p)
        assert got.select("pass").distinct().count() == scans


def test_sorted_scan_closes_groups_once(spark):
    r = random.Random(8)
    rows = [tuple(r.randint(1, 3) for _ in range(3)) for _ in range(300)]
    df = spark.createDataFrame(rows, "a int, b int, c int")
    spec = make_spec(df, list("abc"), 2)
    coded, combos, _, _ = prepare(df, spec, dict.fromkeys("abc", 3))
    raw = sortscan.sort_scan(coded, combos, spec.ids(), merge="none").groupBy("combo_id", "cell").agg(F.max(F.col("closed").cast("int")).alias("closed"), F.count("*").alias("n")).collect()
    assert all(x["n"] == 1 for x in raw if x["closed"])
    for merge in ("open", "all"):
        got = {(x[0], x[1]): x[2] for x in sortscan.sort_scan(coded, combos, spec.ids(), merge=merge).collect()}
        assert sum(got.values()) == 900 and len(got) == 27


@pytest.mark.parametrize(("slots", "reuse", "starts"), [(5, True, [1, 3, 6, 11]), (9, True, [1, 5]), (5, False, [1, 3, 5, 10, 14])])
def test_rescan_in_spark_has_the_published_passes(spark, slots, reuse, starts):
    df = spark.createDataFrame(trace.grid([4, 3, 2]), "a int, b int, c int").repartition(3)
    spec = make_spec(df, list("abc"), 2)
    coded, combos, _, _ = prepare(df, spec, {"a": 4, "b": 3, "c": 2})
    groups, passes = sortscan.partial_rescan(coded, combos, spec.ids(), slots=slots, reuse_slots=reuse)
    assert [r["start_row"] for r in passes.orderBy("pass").collect()] == starts
    assert sorted(r["cnt"] for r in groups.collect()) == [2] * 12 + [3] * 8 + [4] * 6


def test_planner_choices(spark, sf):
    from subspace.sources import tables

    df = tables.li10(spark, sf)
    spec = make_spec(df, list(tables.LI10), 2)
    assert planner.plan_scan(df, spec, budget=1 << 28, cards=tables.LI10).strategy == "array"
    valued = make_spec(df, list(tables.LI10), 2, aggs=[Agg("count"), Agg("max", "qty")])
    tight = planner.plan_scan(df, valued, budget=50_000, cards=tables.LI10)
    assert tight.strategy == "multi" and len(tight.passes) > 1 and "scans" in planner.explain_plan(tight, valued)
    counted = planner.plan_scan(df, spec, budget=20_000, cards=tables.LI10)
    assert counted.strategy == "sliced" and counted.slices > 4 and "slices" in planner.explain_plan(counted, spec)
    from subspace.sources.mixture import mixture

    points = mixture(spark, 2000, 12, 1, bins=40)
    codes = {f"a{i + 1}": 40 for i in range(12)}
    wide = planner.plan_scan(points, make_spec(points, list(codes), 3), budget=1 << 28, cards=codes)
    assert wide.strategy in ("sliced", "multi")
    assert bag(k_subset_groups(points, list(codes), 3, layout="compact", cards=codes, limit_combos=40)) == bag(k_subset_groups(points, list(codes), 3, layout="compact", cards=codes, limit_combos=40, strategy="hash"))
    few = make_spec(df, list(tables.LI10)[:4], 2)
    assert planner.plan_scan(df, few, budget=1 << 28).strategy == "sets"
    p, _ = planner.choose_p(df, spec, list(tables.LI10.values()), 100_000)
    assert 1 <= p <= 45
    assert bag(k_subset_groups(df, list(tables.LI10), 2, layout="compact", cards=tables.LI10, budget=20_000)) == bag(k_subset_groups(df, list(tables.LI10), 2, layout="compact", strategy="sets"))


def test_more_columns_than_grouping_sets_take(spark):
    df = spark.createDataFrame([tuple(range(70))] * 2, [f"x{i}" for i in range(70)])
    got = k_subset_groups(df, df.columns, 1, layout="compact", strategy="sets")
    assert got.count() == 70 and got.agg(F.sum("cnt")).first()[0] == 140


def test_codes(spark):
    df = spark.createDataFrame([(0.0,), (0.5,), (1.0,), (-3.0,), (9.0,), (None,)], "x double")
    assert [r[0] for r in df.select(discretize.equi_width(F.col("x"), 4, 0, 1)).collect()] == [1, 3, 4, 1, 4, 0]
    assert [r[0] for r in df.select(discretize.explicit_bins(F.col("x"), [0.5, 1.0])).collect()] == [1, 2, 3, 1, 3, 0]
    assert all(0 <= r[0] <= 7 for r in df.select(discretize.hash_bucket(F.col("x"), 7)).collect())
    assert len(discretize.equi_depth_edges(spark.range(100), "id", 4)) == 3
    assert discretize.range_edges(df, "x") == (-3.0, 9.0)
    nested = spark.createDataFrame([([1],), ([2],), ([1],)], "v array<int>").withColumn("w", F.lit(1))
    assert k_subset_groups(nested, ["v", "w"], 1, strategy="sets").count() == 3
    with pytest.raises(SpecError):
        k_subset_groups(nested, ["v", "w"], 1, strategy="hash")


def test_sql_clause(spark, sparse):
    df, _ = sparse
    df.createOrReplaceTempView("sparse_rows")
    got = run_sql(spark, "SELECT a, c, GROUPING(a) AS g, COUNT(*) AS n FROM sparse_rows WHERE b IS NOT NULL GROUP BY GROUPING COMBINATIONS((a, b, c), 2) HAVING GROUPING(a) = 0")
    want = k_subset_groups(df.where("b is not null"), ["a", "b", "c"], 2, flags=["a"], strategy="naive").where("grp_a = 0").select("a", "c", "grp_a", "cnt")
    assert bag(got) == bag(want)
    with pytest.raises(SpecError):
        run_sql(spark, "SELECT d, COUNT(*) FROM sparse_rows GROUP BY GROUPING COMBINATIONS((a, b), 1)")


def test_stores_and_sources(spark, sf, tmp_path):
    from subspace.sources import mixture, tables

    got = k_subset_groups(tables.li10(spark, sf), list(tables.LI10), 2, layout="compact", strategy="array", cards=tables.LI10, keep_id=True)
    tables.write_level(got, f"{tmp_path}/level")
    assert bag(tables.read_level(spark, f"{tmp_path}/level").select(got.columns)) == bag(got)
    some = tables.read_level(spark, f"{tmp_path}/level", [3, 20])
    assert bag(some.select(got.columns)) == bag(got.where("combo_id in (3, 20)"))
    assert "PartitionFilters: [isnotnull" in some._jdf.queryExecution().toString() or "combo_bucket" in some._jdf.queryExecution().toString()
    spark.dataSource.register(mixture.MixtureSource)
    points = spark.read.format("mixture").options(rows=100, attrs=3, seed=1).load()
    assert points.count() == 100 and len(points.columns) == 3
    codes = mixture.mixture(spark, 1000, 4, 3, bins=8)
    assert bag(codes) == bag(mixture.mixture(spark, 1000, 4, 3, bins=8))
    assert codes.agg(F.min("a1"), F.max("a1")).first()[1] <= 8
    tables.load(spark, sf, "region").write.option("header", True).csv(f"{tmp_path}/region")
    assert tables.load_any(spark, "csv", f"{tmp_path}/region", header=True).count() == 5
    with pytest.raises(SpecError):
        relops.to_client(got, 10)
    assert relops.to_client(got.limit(5), 10).num_rows == 5


def test_pushdown_reads_needed_columns_only(spark, sf):
    from subspace.sources import tables

    li = tables.load(spark, sf, "lineitem").where("l_quantity > 10")
    plan = k_subset_groups(li, ["l_returnflag", "l_linestatus", "l_linenumber"], 2, strategy="sets")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,10" in plan
    assert "ReadSchema: struct<l_linenumber:int,l_quantity:double,l_returnflag:string,l_linestatus:string>" in plan


def test_iceberg_and_rules(sparse):
    df, rows = sparse
    got = {(tuple(r["positions"]), tuple(r["key"])): r["cnt"] for r in sharing.iceberg_levels(df, list("abcd"), 3, 15).collect()}
    text = [tuple(None if v is None else str(v).lower() if isinstance(v, bool) else str(v) for v in r) for r in rows]
    want = {}
    for k in (1, 2, 3):
        for s in combinations(range(4), k):
            want |= {(tuple(p + 1 for p in s), key): n for key, n in Counter(tuple(r[p] for p in s) for r in text).items() if n >= 15}
    assert got == want
    by_rows = sharing.iceberg_by_rows(df, list("abcd"), 3, 15).collect()
    assert {(tuple(r["positions"]), tuple(r["key"])): r["cnt"] for r in by_rows} == want
    rules = apps.association_rules(apps.itemset_support(df, list("abcd"), 2, 15), 0.5).collect()
    for r in rules:
        left = tuple(p for p in r["positions"] if p != r["consequent"])
        assert abs(r["confidence"] - r["support"] / want[left, tuple(v for p, v in zip(r["positions"], r["key"], strict=True) if p != r["consequent"])]) < 1e-6


def test_bayes_matches_a_direct_count(spark):
    import math

    rows = [("p", 1, 1), ("p", 1, 2), ("p", 2, 1), ("q", 2, 2), ("q", 2, 2), ("q", 1, 2)]
    df = spark.createDataFrame(rows, "label string, x int, y int")
    made = apps.bayes_scores(df.select(F.monotonically_increasing_id().alias("i"), "x", "y").distinct(), "i", ["x", "y"], apps.class_tables(df, ["x", "y"], "label"), "label", df.groupBy("label").agg(F.count("*").alias("cnt")))
    ids = {r["i"]: (r["x"], r["y"]) for r in df.select(F.monotonically_increasing_id().alias("i"), "x", "y").collect()}

    def score(label, x, y):
        own = [r for r in rows if r[0] == label]
        return math.log(len(own)) + sum(math.log((sum(r[i + 1] == v for r in own) + 1) / (len(own) + 2)) for i, v in enumerate((x, y)))

    for r in made.collect():
        assert r["predicted"] == max("pq", key=lambda c: (round(score(c, *ids[r["i"]]), 9), c))


def test_streams_equal_batches(spark, sf, tmp_path):
    from subspace.sources import tables
    from subspace.streaming import running

    events = tables.ev5(tables.load(spark, sf, "events")).where("ts is not null")
    events.repartition(3).write.parquet(f"{tmp_path}/in")
    cols = ["event_type", "hr", "wd"]
    level = running.RunningLevel(spark, f"{tmp_path}/level", cols, 2)
    stream = running.stream_events(spark, f"{tmp_path}/in", events.schema)
    query = stream.writeStream.foreachBatch(level.batch_writer()).option("checkpointLocation", f"{tmp_path}/ck").trigger(availableNow=True).start()
    query.awaitTermination(120)
    want = bag(running.tagged_rows(events, cols, 2).groupBy("combo_id", "key").count().select("combo_id", F.array_join("key", ","), "count"))
    read = lambda: bag(level.read().select("combo_id", F.array_join("key", ","), "cnt"))
    assert read() == want
    level.compact(1)
    assert read() == want
    windowed = running.windowed_groups(running.stream_events(spark, f"{tmp_path}/in", events.schema), cols, 2, time="ts", length="1 day")
    query = windowed.writeStream.format("memory").queryName("windowed_test").outputMode("complete").trigger(availableNow=True).start()
    query.awaitTermination(120)
    assert bag(spark.table("windowed_test").select("start", "combo_id", F.array_join("key", ","), "cnt")) == bag(running.windowed_groups(events, cols, 2, time="ts", length="1 day").select("start", "combo_id", F.array_join("key", ","), "cnt"))
    assert running.windowed_groups(events, cols, 1, time="ts", length="1 day", slide="12 hours").count() > 0
    assert running.windowed_groups(events, cols, 1, time="ts", length="", session_gap="30 minutes").count() > 0


def test_small_operators(spark):
    codes = spark.createDataFrame([(0, 1, 1), (0, 2, 1), (0, 3, 2)], "part int, pos int, c int")
    assert [r["pos"] for r in relops.prefix_changes(codes, "part", "pos", ["c"]).collect()] == [2, 3]
    frame = spark.createDataFrame([(1.0, [1.0, 2.0]), (2.0, [3.0])], "x double, v array<double>")
    assert relops.expand_vector(frame, "v", 2).collect()[1]["e2"] is None
    assert relops.sample_rows(spark.range(1000), 0.1, 3).count() == relops.sample_rows(spark.range(1000), 0.1, 3).count()
    got = spark.createDataFrame([("a", None, 1, 2, 3)], "c1 string, c2 string, pos1 int, pos2 int, cnt long")
    assert relops.position_map(got, 2).first()["values"] == {1: "a", 2: ""}
    hist = spark.createDataFrame([(0,), (2,), (2,)], "cell int").agg(relops.dense_histogram(4)("cell")).first()[0]
    assert hist == [1, 0, 2, 0]
    with pytest.raises(SpecError):
        relops.densify(got, [spark.range(10_000), spark.range(10_000)], ["c1", "c2"])
    assert T.StructType.fromJson(got.schema.jsonValue()) == got.schema


def test_codes_out_of_range_end_the_query(spark):
    df = spark.createDataFrame([(1, 2), (2, 9)], "a int, b int")
    for strategy in ("array", "hash", "sets", "sliced", "sorted", "naive"):
        options = {"p": 2} if strategy == "sliced" else {}
        with pytest.raises(Exception, match="column b holds .*; its codes go from 0 to 3"):
            k_subset_groups(df, ["a", "b"], 1, strategy=strategy, cards={"a": 2, "b": 3}, **options).collect()
        with pytest.raises(Exception, match="column a holds .*; its codes go from 0 to 2"):
            k_subset_groups(df.withColumn("a", F.lit(-1)), ["a", "b"], 1, strategy=strategy, cards={"a": 2, "b": 9}, **options).collect()
    zero = spark.createDataFrame([(0, 2), (None, 2), (1, 0)], "a int, b int")
    for strategy in ("array", "hash", "sets", "exploded"):
        assert bag(k_subset_groups(zero, ["a", "b"], 1, layout="compact", strategy=strategy, cards={"a": 2, "b": 3})) == Counter({(None, 1, 2): 1, (1, 1, 1): 1, (2, 2, 2): 1, (None, 2, 1): 1})
    with pytest.raises(SpecError):
        k_subset_groups(df, ["a", "b"], 1, strategy="hash", cards={"a": 2})


def test_names_that_would_clash_are_refused(spark):
    df = spark.createDataFrame([(1, 2, 3, 4, 5)], "cnt int, b int, combo_id int, POS1 int, _grp_0 int")
    for cols, options in ((["cnt", "b"], {}), (["combo_id", "b"], {}), (["_grp_0", "b"], {}), (["b", "POS1"], {"fixed": ["cnt"]}), (["b", "POS1"], {"layout": "compact", "names": ["CNT"]}), (["b"], {"layout": "compact", "fixed": ["POS1"]})):
        for strategy in ("array", "sets", "auto"):
            with pytest.raises(SpecError):
                k_subset_groups(df, cols, 1, strategy=strategy, **options)
    odd = df.toDF("cell", "s0", "_g0", "_o0", "_c0")
    want = {(1, None, None, None, None, 1), (None, 2, None, None, None, 1), (None, None, 3, None, None, 1), (None, None, None, 4, None, 1), (None, None, None, None, 5, 1)}
    for strategy in ("array", "sets", "exploded", "sorted", "naive"):
        got = k_subset_groups(df.select(F.col("cnt"), "b").toDF("x", "y"), ["x", "y"], 1, [Agg("count", None, "n")], strategy=strategy)
        assert got.columns == ["x", "y", "n"]
        assert {tuple(r) for r in k_subset_groups(odd, odd.columns, 1, strategy=strategy).collect()} == want, strategy


def test_bayes_smooths_over_the_values_of_each_attribute(spark):
    import math

    r = random.Random(4)
    rows = [(r.choice("pqr"), r.randint(1, 5), r.choice(["u", None]), r.randint(1, 3)) for _ in range(60)]
    df = spark.createDataFrame(rows, "label string, x int, y string, z int")
    cols, classes = ["x", "y", "z"], df.groupBy("label").agg(F.count("*").alias("cnt"))
    asked = spark.createDataFrame([(i, x, y, z) for i, (x, y, z) in enumerate((x, y, z) for x in (1, 3, 99) for y in ("u", None) for z in (1, 2, 3))], "i int, x int, y string, z int")
    values = [len({row[j + 1] for row in rows}) for j in range(3)]

    def count(label, *pairs):
        return sum(row[0] == label and all(row[j + 1] == v for j, v in pairs) for row in rows)

    def independent(label, xs):
        return math.log(count(label)) + sum(math.log((count(label, (j, v)) + 1) / (count(label) + values[j])) for j, v in enumerate(xs))

    def dependent(label, xs):
        total = 0.0
        for i, v in enumerate(xs):
            one = (count(label, (i, v)) + 1) / (len(rows) + 3 * values[i])
            for j, w in enumerate(xs):
                one *= (count(label, (i, v), (j, w)) + 1) / (count(label, (i, v)) + values[j]) if i != j else 1
            total += one
        return math.log(total)

    for k, score in ((1, independent), (2, dependent)):
        made = apps.bayes_scores(asked, "i", cols, apps.class_tables(df, cols, "label", k), "label", classes)
        want = {a["i"]: max("pqr", key=lambda c: (round(score(c, tuple(a)[1:]), 9), c)) for a in asked.collect()}  # noqa: B023
        assert {m["i"]: m["predicted"] for m in made.collect()} == want


def test_running_level_survives_replays_and_crashes(spark, tmp_path):
    from subspace.streaming import running

    batches = [spark.createDataFrame([(i, j % 2) for j in range(4)], "a int, b int") for i in range(4)]
    level = running.RunningLevel(spark, f"{tmp_path}/level", ["a", "b"], 1)
    assert level.read().count() == 0 and level.folded_upto() == -1
    write = level.batch_writer()
    for number, batch in enumerate(batches[:3]):
        write(batch, number)
    total = lambda: level.read().agg(F.sum("cnt")).first()[0]
    assert total() == 24
    level.compact(1)
    assert total() == 24 and level.folded_upto() == 1
    write(batches[0], 0)  # replayed after it was folded
    write(batches[2], 2)
    assert total() == 24
    level.compact(1)
    write(batches[3], 3)
    assert total() == 32
    # cut off before the marker: the table isn't looked at
    spark.createDataFrame([(0, ["7"], 999)], "combo_id long, key array<string>, cnt long").write.parquet(f"{tmp_path}/level/folded/upto-3")
    assert total() == 32
    # cut off after the marker, before anything is deleted
    clean, level.clean = level.clean, lambda: None
    level.compact(3)
    assert total() == 32 and level._numbers("batches", "batch=") == [2, 3]
    level.clean = clean
    level.clean()
    assert total() == 32 and level._numbers("batches", "batch=") == [] and level._numbers("folded", "upto-") == [3]


def test_codes_are_made_once_for_several_scans(spark, tmp_path):
    r = random.Random(6)
    rows = [tuple(r.randint(1, 9) for _ in range(6)) for _ in range(500)]
    spark.createDataFrame(rows, [*"abcdef"]).select(*[F.col(c).cast("int") for c in "abcdef"]).write.parquet(f"{tmp_path}/source")
    df, cards = spark.read.parquet(f"{tmp_path}/source"), dict.fromkeys("abcdef", 9)
    for options in ({"strategy": "multi", "p": 4}, {"strategy": "multi", "p": 4, "cards": cards}, {"strategy": "auto", "budget": 900}, {"strategy": "auto", "budget": 900, "cards": cards}):
        got = k_subset_groups(df, [*"abcdef"], 2, layout="compact", **options)
        plan = got._jdf.queryExecution().toString()
        assert f"{tmp_path}/source" not in plan and "/codes-" in plan, options
        assert bag(got) == brute_compact(rows, 6, 2)
    one = k_subset_groups(df, [*"abcdef"], 2, layout="compact", cards=cards)._jdf.queryExecution().toString()
    assert f"{tmp_path}/source" in one  # all cells fit one scan, which reads the source


def test_long_ranges_of_combinations_are_not_listed(spark, monkeypatch):
    from subspace.functions import layout

    r = random.Random(7)
    rows = [tuple(r.randint(1, 3) for _ in range(8)) for _ in range(60)]
    df = spark.createDataFrame(rows, [*"abcdefgh"]).select(*[F.col(c).cast("int") for c in "abcdefgh"])
    cards = dict.fromkeys("abcdefgh", 3)
    monkeypatch.setattr(layout, "LISTED_COMBOS", 5)
    for strategy in ("array", "runs", "sliced", "multi"):
        options = {"p": 20} if strategy in ("multi", "sliced") else {}
        assert bag(k_subset_groups(df, [*"abcdefgh"], 3, layout="compact", strategy=strategy, cards=cards, **options)) == brute_compact(rows, 8, 3), strategy
    some = k_subset_groups(df, [*"bcdefgh"], 2, layout="compact", strategy="hash", cards=cards, fixed=["a"], start=3, limit_combos=11, keep_id=True)
    assert sorted(x[0] for x in some.select("combo_id").distinct().collect()) == list(range(3, 14))
    full = k_subset_groups(df, [*"bcdefgh"], 2, layout="compact", strategy="sets", fixed=["a"], keep_id=True).where("combo_id between 3 and 13")
    assert bag(some) == bag(full)
    monkeypatch.setattr(planner, "LISTED_COMBOS", 10)
    monkeypatch.setattr(planner, "SAMPLED_COMBOS", 7)
    for budget in (2000, 1 << 28):
        spec = make_spec(df, [*"abcdefgh"], 3)
        plan = planner.plan_scan(df, spec, budget=budget, cards=cards)
        assert plan.strategy == "multi" and sum(map(len, plan.passes)) == 56 and (len(plan.passes) > 1) == (budget == 2000)
        assert f"{len(plan.passes)} scans" in planner.explain_plan(plan, spec)
        assert bag(k_subset_groups(df, [*"abcdefgh"], 3, layout="compact", cards=cards, budget=budget)) == brute_compact(rows, 8, 3)


def test_few_tuples_are_counted_first(spark):
    df = spark.range(40_000).select(*[(F.col("id") % 4 * (i + 1) % 11 + 1).cast("int").alias(f"x{i}") for i in range(8)])
    cols, cards = [f"x{i}" for i in range(8)], {f"x{i}": 60 for i in range(8)}
    assert planner.plan_scan(df, make_spec(df, cols, 3), budget=100_000, cards=cards).strategy == "preaggregated"
    assert bag(k_subset_groups(df, cols, 3, layout="compact", cards=cards, budget=100_000)) == bag(k_subset_groups(df, cols, 3, layout="compact", cards=cards, strategy="exploded"))


def test_tasks_follow_bytes_where_few_cores_show(spark, monkeypatch):
    frame = spark.range(100_000).select(F.col("id").alias("a"))
    assert memscan.scan_tasks(frame) == 4 * spark.sparkContext.defaultParallelism
    monkeypatch.setattr(memscan, "TASK_BYTES", 1000)
    assert memscan.scan_tasks(frame) == 800
    monkeypatch.setattr(memscan, "MOST_TASKS", 70)
    assert memscan.scan_tasks(frame) == 70


def test_a_shared_folder_is_needed_outside_local_mode(spark, monkeypatch):
    from types import SimpleNamespace

    from subspace import runtime

    fake = SimpleNamespace(sparkContext=SimpleNamespace(master="yarn", getCheckpointDir=lambda: None), conf=SimpleNamespace(get=lambda *a: None))
    with pytest.raises(RuntimeError, match="spark.checkpoint.dir"):
        runtime.shared_dir(fake)


@pytest.mark.parametrize("ready", trace.READY)
def test_chunked_passes_equal_the_sequential_meaning(ready):
    import numpy as np

    r = random.Random(ready)
    for _ in range(120):
        n = r.randint(1, 4)
        k, order, top = r.randint(1, n), r.sample(range(n), n), r.randint(1, 4)
        rows = trace.sort_rows([tuple(r.randint(0, top) for _ in range(n)) for _ in range(r.randint(1, 40))], order)
        combos, slots, reuse = list(combinations(range(n), k)), r.randint(1, 14), r.random() < 0.7
        task = memscan.ScanTask(combos, list(range(len(combos))), (top + 1,) * n, "hash")
        cell = lambda key: int(np.polyval(key, top + 1))  # noqa: B023, E731
        last = {(s, cell(key)): row for (s, key), row in trace.last_occurrences(rows, combos).items()}
        served = set()
        for one in trace.simulate(rows, combos, order, ready=ready, slots=slots, reuse_slots=reuse):
            mine = sortscan.BudgetedPass(task, order, slots, reuse, ready, one.start)
            for s, c in served:
                mine.done[s].add(c)
            for (s, c), row in last.items():
                mine.last[s][c] = row
            left = rows[one.start - 1 :]
            while left:
                size = r.randint(1, 12)
                mine.feed([np.array(x) for x in zip(*left[:size], strict=True)])
                left = left[size:]
            mine.finish()
            assert sorted((s, c, n) for s, c, n, _ in mine.out) == sorted((s, cell(key), n) for s, key, n in one.groups)
            assert (mine.restart, mine.number - mine.start + 1, mine.peak_before, mine.peak_after) == (one.restart, one.rows_read, one.peak_before, one.peak_after)
            assert mine.taken == 0 and all(at >= last[s, c] for s, c, _, at in mine.out)
            served |= {(s, cell(key)) for s, key in one.served}


def test_rescans_skip_what_lies_before_their_start(spark):
    df = spark.range(300_000).select(*[(F.xxhash64("id", F.lit(i)) % 7 + 8).cast("int").alias(c) for i, c in enumerate("abcd")])
    spec = make_spec(df, list("abcd"), 2)
    coded, _, _, _ = prepare(df, spec, dict.fromkeys("abcd", 15))
    store = sortscan.sorted_store(coded, [0, 1, 2, 3], per_partition=False, group_bytes=64 << 10)

    def read(start):
        rows = sortscan.rescan_rows(store, {0: start})
        counted = rows.agg(F.count("_g0"), F.sum("_g1"))
        assert counted.collect()[0][0] == 300_000 - start + 1
        plan = counted._jdf.queryExecution().executedPlan()
        assert f"GreaterThanOrEqual(row_pos,{start})" in plan.toString()
        return plan.collectLeaves().apply(0).metrics().apply("numOutputRows").value()

    before = spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set("spark.sql.adaptive.enabled", "false")  # so that the plan shows what its scan read
    try:
        assert read(1) == 300_000
        assert read(290_000) < 100_000
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", before)


def test_rescan_of_ten_attributes(spark, sf):
    from subspace.sources import tables

    df = tables.li10(spark, sf)
    want = bag(k_subset_groups(df, list(tables.LI10), 2, layout="compact", strategy="sets"))
    for options in ({"slots": 3000}, {"slots": 3000, "ready": "last_seen"}, {"slots": 6000, "reuse_slots": False}):
        assert bag(k_subset_groups(df, list(tables.LI10), 2, layout="compact", strategy="rescan", cards=tables.LI10, **options)) == want


@pytest.mark.parametrize("ready", trace.READY)
def test_sorted_scan_of_any_states_within_a_budget(spark, ready, monkeypatch):
    r = random.Random(12)
    df = spark.createDataFrame([(r.randint(1, 9), r.randint(1, 7), r.randint(1, 5), r.choice([None, r.randint(-9, 9)]), r.random()) for _ in range(900)], "a int, b int, c int, v int, w double").repartition(5)
    aggs = [Agg("count"), Agg("sum", "v"), Agg("min", "v"), Agg("max", "w"), Agg("avg", "v"), Agg("var", "w")]
    want = bag(k_subset_groups(df, list("abc"), 2, aggs, strategy="naive"))
    assert bag(k_subset_groups(df, list("abc"), 2, aggs, strategy="sorted", ready=ready)) == want
    monkeypatch.setattr(sortscan, "LOOK_AHEAD", 50)
    monkeypatch.setattr(memscan, "CHUNK_ROWS", 40)
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 30)
    try:
        assert bag(k_subset_groups(df, list("abc"), 2, aggs, strategy="sorted", ready=ready, budget=700)) == want
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)


@pytest.mark.parametrize("strategy", ["auto", "hash", "sets", "naive", "sorted"])
def test_composition_multiplies_set_lists(spark, sparse, strategy):
    from subspace.operators.compose import columns, composed_groups, cube, rollup, sets, subsets

    df, rows = sparse
    want = Counter()
    for a in ((0,), ()):
        for s in combinations((0, 1, 2), 2):
            for c in ((3, 1), (1,), ()):
                chosen = tuple(sorted({*a, *s, *c}))
                for key, n in Counter(tuple(r[p] for p in chosen) for r in rows).items():
                    values = dict(zip(chosen, key, strict=True))
                    want[(*(values.get(i) for i in range(4)), *(0 if i in chosen else 1 for i in range(4)), n)] += 1
    got = composed_groups(df, [cube("a"), subsets(["a", "b", "c"], 2), sets(["d", "b"], ["b"], [])], flags=True, strategy=strategy)
    assert got.columns[:4] == ["a", "b", "c", "d"] and bag(got) == want
    with pytest.raises(SpecError):
        composed_groups(df, [cube(*"abcd"), rollup(*"abcd")] * 9)
    with pytest.raises(SpecError):
        composed_groups(df, [rollup("a", "A")])
    none = composed_groups(df.where("c > 9"), [columns(), sets([], ["a"])], strategy=strategy)
    assert bag(none) == Counter({(None, 0): 1})


def test_a_cube_is_two_rollups(spark, sparse):
    from subspace.operators.compose import composed_groups, cube, rollup

    df, _ = sparse
    assert bag(composed_groups(df, [rollup("a"), rollup("c")], flags=True)) == bag(composed_groups(df, [cube("a", "c")], flags=True))


def test_sql_beside_other_elements_and_having(spark, sparse):
    df, _ = sparse
    df.createOrReplaceTempView("sparse_rows")
    base = "FROM sparse_rows GROUP BY GROUPING COMBINATIONS((a, b, c), 2)"
    full = k_subset_groups(df, ["a", "b", "c"], 2, [Agg("count", None, "n"), Agg("sum", "c", "s"), Agg("max", "b", "m")], flags=True, strategy="naive")
    for having, want in (("SUM( c )>20", "s > 20"), ("n > 9 AND max(b) IS NOT NULL", "n > 9 and m is not null"), ("`n` > 9 or Count ( * ) < 3", "n > 9 or n < 3"), ("GROUPING(b) = 1 AND a <> 'SUM(c)'", "grp_b = 1 and a <> 'SUM(c)'"), ("g = 0", "grp_a = 0")):
        got = run_sql(spark, f"SELECT a, b, c, GROUPING(a) AS g, COUNT(*) AS n {base} HAVING {having}")
        assert got.columns == ["a", "b", "c", "g", "n"]
        assert bag(got) == bag(full.where(want).select("a", "b", "c", "grp_a", "n")), having
    fixed = run_sql(spark, "SELECT d, v, GROUPINGPOS(v), COUNT(*) FROM sparse_rows GROUP BY d, GROUPING COMBINATIONS((a, b, c), (v))")
    assert fixed.columns == ["d", "v", "groupingpos_v", "count"]
    assert bag(fixed) == bag(k_subset_groups(df, ["a", "b", "c"], 1, fixed=["d"], layout="compact", strategy="naive"))
    for bad in ("SELECT a FROM t GROUP BY a", "SELECT v FROM t GROUP BY CUBE(b), GROUPING COMBINATIONS((a), (v))", "SELECT a FROM t GROUP BY a + 1, GROUPING COMBINATIONS((b), 1)", "SELECT a FROM t GROUP BY ROLLUP(a) x, GROUPING COMBINATIONS((b), 1)", "SELECT a FROM t GROUP BY GROUPING COMBINATIONS((a), 1), GROUPING COMBINATIONS((b), 1)", "SELECT a FROM t GROUP BY GROUPING COMBINATIONS((a), 1) HAVING"):
        with pytest.raises(SpecError):
            run_sql(spark, bad)


def test_sql_order_and_limit(spark, sparse):
    df, _ = sparse
    df.createOrReplaceTempView("sparse_rows")
    base = "SELECT a, b, c, COUNT(*) AS n FROM sparse_rows GROUP BY GROUPING COMBINATIONS((a, b, c), 2)"
    full = k_subset_groups(df, ["a", "b", "c"], 2, [Agg("count", None, "n"), Agg("sum", "c", "s")], flags=True, strategy="naive")
    rows = lambda got: [tuple(r) for r in got.collect()]
    wanted = full.orderBy(F.desc("n"), F.asc_nulls_last("a"), "b", F.desc("c")).select("a", "b", "c", "n")
    assert rows(run_sql(spark, f"{base} ORDER BY n DESC, 1 NULLS LAST, b ASC, `c` desc")) == rows(wanted)
    assert rows(run_sql(spark, f"{base} HAVING n > 2 ORDER BY sum( c ) DESC, grouping(a), 1, 2, 3 LIMIT 5;")) == rows(full.where("n > 2").orderBy(F.desc("s"), "grp_a", "a", "b", "c").select("a", "b", "c", "n").limit(5))
    assert run_sql(spark, f"{base} LIMIT 0").count() == 0
    for bad in ("LIMIT 3 HAVING n > 1", "LIMIT x", "LIMIT", "ORDER BY", "ORDER BY 9", "ORDER BY n,", "LIMIT 2 ORDER BY n"):
        with pytest.raises(SpecError):
            run_sql(spark, f"{base} {bad}")


def test_histograms_of_keys_in_chunks(spark):
    df = spark.range(0, 5000, 1, 3).selectExpr("if(id % 3 = 0, 'hot', null) as key", "cast(id % 4 as int) as cell", "id as _h")
    got = {r["key"]: list(r["counts"]) for r in relops.dense_histograms(df, "key", "cell", 5, chunk_bits=6).collect()}
    wanted = {k: [sum(1 for i in range(5000) if (i % 3 == 0) == (k == "hot") and i % 4 == c) for c in range(5)] for k in ("hot", None)}
    assert got == wanted
    assert relops.dense_histograms(df.limit(0), "key", "cell", 5).collect() == []


def test_spark_counters(spark, sf):
    from subspace.plans import costs
    from subspace.sources import tables

    li = tables.load(spark, sf, "lineitem")
    total = li.count()
    got = {s: costs.spark_counters(k_subset_groups(tables.li10(spark, sf), list(tables.LI10), 2, layout="compact", strategy=s, cards=tables.LI10)) for s in ("array", "exploded")}
    for counted in got.values():
        assert counted["rows_scanned"] == total and counted["files_scanned"] == 1 and counted["exchanges"] >= 1
        assert counted["rows_shuffled"] > 0 and counted["bytes_shuffled"] > 0 and counted["bytes_scanned"] > 0
    three = costs.spark_counters(k_subset_groups(tables.li10(spark, sf), list(tables.LI10)[:4], 2, layout="compact", strategy="naive", cards=tables.LI10))
    assert three["rows_scanned"] == 6 * total and three["exchanges"] >= 6


def test_late_rows_and_append_mode(spark, tmp_path):
    from subspace.streaming import running

    at = lambda *rows: spark.createDataFrame([(t, a, b) for t, a, b in rows], "t string, a string, b int").select(F.col("t").cast("timestamp").alias("ts"), "a", "b")
    files = [at(("2024-01-01 00:10:00", "x", 1)), at(("2024-01-01 05:00:00", "x", 1)), at(("2024-01-01 05:01:00", "x", 1)), at(("2024-01-01 00:20:00", "late", 1), ("2024-01-01 04:30:00", "y", 2))]
    schema = files[0].schema
    for mode in ("append", "update"):
        for i, f in enumerate(files):
            f.coalesce(1).write.parquet(f"{tmp_path}/{mode}/f{i}")
            for part in (tmp_path / mode / f"f{i}").glob("*.parquet"):
                os.utime(part, (1_700_000_000 + 60 * i,) * 2)  # files come by their time
        out, seen = f"level_{mode}", []
        stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/{mode}")
        level = running.windowed_groups(stream, ["a", "b"], 1, time="ts", length="1 hour", late="30 minutes")
        query = level.writeStream.outputMode(mode).foreachBatch(lambda df, _, seen=seen: seen.extend(df.collect())).option("checkpointLocation", f"{tmp_path}/ck-{out}").trigger(availableNow=True).start()
        query.awaitTermination(120)
        keys = {(str(r["start"])[11:16], r["key"][0]) for r in seen}
        # the late row's window was closed by then, the other one's not
        assert ("00:00", "late") not in keys and ("00:00", "x") in keys
        assert ((("04:00", "y") in keys) and (("05:00", "x") in keys)) == (mode == "update")


def test_missing_relational_operators(spark):
    rows = spark.createDataFrame([(1, "2024-01-01 00:00:00", 1.0), (1, "2024-01-01 00:30:00", 2.0), (1, "2024-01-01 02:00:00", 4.0), (2, "2024-01-01 00:00:00", 8.0)], "u int, t string, v double").withColumn("t", F.col("t").cast("timestamp"))
    assert [r["s"] for r in relops.moving_sum(rows, ["u"], "t", "v", 3600, "s").orderBy("u", "t").collect()] == [1.0, 3.0, 4.0, 8.0]
    a, b = spark.createDataFrame([(1,), (1,), (2,)], "x int"), spark.createDataFrame([(1,), (1,), (3,)], "x int")
    assert bag(relops.common_groups(a, b)) == Counter({(1,): 2})
    js = spark.createDataFrame([('{"k": 5, "z": 1}',), ("no json",), (None,)], "p string")
    assert [r["k"] for r in relops.json_attributes(js, "p", "k int").collect()] == [5, None, None]
    groups = spark.createDataFrame([(0, i, 100 - i) for i in range(8)], "combo_id long, c1 int, cnt long")
    assert [r["part"] for r in relops.quantile_groups(groups, 4).orderBy("c1").collect()] == [1, 1, 2, 2, 3, 3, 4, 4]
    with pytest.raises(SpecError):
        relops.range_join(rows, "v", spark.range(relops.MAX_EDGES + 1).select(F.col("id").alias("bin"), F.col("id").alias("low"), F.col("id").alias("high")))
    fact, small = spark.createDataFrame([(1, 2), (3, 4)], "k int, x int"), spark.createDataFrame([(1, "a")], "k int, n string")
    assert "broadcast" in relops.join_dimension(fact, small, "k", dimension_bytes=10)._jdf.queryExecution().toString().lower()
    assert relops.join_dimension(fact, small, "k").count() == 1


def test_numbering_without_one_task(spark):
    rows = spark.createDataFrame([(i * 7 % 101, i) for i in range(101)], "a int, b int").repartition(5)
    got = apps._numbered(rows, ["a"], "n").orderBy("a").collect()
    assert [r["n"] for r in got] == list(range(1, 102)) and apps._numbered(rows.limit(0), ["a"], "n").count() == 0


def test_rest_of_the_engine_needs_no_training_part(tmp_path):
    import shutil
    import subprocess
    import sys

    top = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    shutil.copytree(os.path.join(top, "subspace"), tmp_path / "subspace", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(os.path.join(top, "__spark_entry__.py"), tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 80 and not any(x.startswith('op') for x in q) and 'pipeline' not in q; assert set(e.oracle_sql()) <= set(q)"
    assert subprocess.run([sys.executable, "-c", code], cwd=tmp_path, capture_output=True, timeout=120).returncode == 0


def test_client_side_counts_any_number_of_rows(spark, monkeypatch):
    many = spark.range(1_200_000).select((F.col("id") % 3).cast("int").alias("a"), (F.col("id") % 2).cast("int").alias("b"))
    got, moved = baselines.client_side(many, make_spec(many, ["a", "b"], 2, layout="compact"))
    assert bag(got.drop("combo_id")) == Counter({(a, b, 1, 2, 200_000): 1 for a in range(3) for b in range(2)})
    assert moved >= 8 * 1_200_000
    monkeypatch.setattr(baselines, "CLIENT_BYTES", 1 << 10)  # many partitions come one after another
    rows = [("x", 1.5), (None, float("nan")), ("x", -0.0), (None, float("nan")), ("y", 0.0), ("x", None)] * 30
    odd = spark.createDataFrame(rows, "a string, b double").repartition(7)
    spec = make_spec(odd, ["a", "b"], 1, layout="compact")
    assert bag(baselines.client_side(odd, spec)[0].drop("combo_id")) == Counter({("x", 1, 90): 1, (None, 1, 60): 1, ("y", 1, 30): 1, ("1.5", 2, 30): 1, ("nan", 2, 60): 1, ("0.0", 2, 60): 1, (None, 2, 30): 1})
    none = baselines.client_side(odd.limit(0), make_spec(odd, ["a", "b"], 2, layout="compact"))[0]
    assert none.collect() == []


def test_interval_join_takes_the_nearest_second(spark):
    rows = [("a", 3600.6, 0.4), ("b", 3601.4, 0.6), ("c", 10.4, 10.6), ("d", 11.2, 10.6), ("e", 3600.5, 0.0), ("f", 3601.5, 1.5), ("g", 3601.4, 0.5), ("h", -0.6, -3601.4), ("i", -0.4, -3600.6)]
    t = F.timestamp_micros((F.col("s") * 1_000_000).cast("long"))
    left, right = (spark.createDataFrame([(r[0], r[i]) for r in rows], "k string, s double").select("k", t.alias("t")) for i in (1, 2))
    for kind in ("timestamp", "timestamp_ntz"):
        got = relops.interval_join(*(x.withColumn("t", F.col("t").cast(kind)) for x in (left, right)), "k", "t", 3600)
        expected = [k for k, a, b in rows if 0 <= round(a) - round(b) <= 3600]
        assert sorted(r["l_k"] for r in got.collect()) == expected == ["b", "d", "e", "f", "h"], kind


def test_top_combinations_are_the_same_each_time(spark):
    scores = spark.createDataFrame([(a, b, 0.5 if a < 3 else 0.75) for b in range(9, 1, -1) for a in range(1, 4)], "pos1 int, pos2 int, mi double")
    for parts in (1, 5):
        got = relops.top_combinations(scores.where("pos1 < 3 or pos2 < 4").repartition(parts, "pos2"), "mi", 5).collect()
        assert [tuple(r) for r in got] == [(3, 2, 0.75), (3, 3, 0.75), (1, 2, 0.5), (1, 3, 0.5), (1, 4, 0.5)]


def test_most_dependent_pairs_round_as_their_sql(spark, sf, monkeypatch):
    duckdb = pytest.importorskip("duckdb")
    scores = [i / 1_000_000 for i in (150, 1450, 50, 11550, 123450, 2_750_050, 1250, 151, 149, 0)]
    expected = [r[0] for r in duckdb.connect().execute(f"select round(unnest({scores}::double[]), 4) as mi order by mi desc").fetchall()]
    made = spark.createDataFrame([(i, i + 1, mi) for i, mi in enumerate(scores)], "pos1 int, pos2 int, mi double")
    monkeypatch.setattr(queries, "dependence", lambda spark, d: made)
    monkeypatch.setattr(relops, "top_combinations", lambda scores, score, t: scores.orderBy(F.desc(score)))
    assert [r["mi"] for r in queries.most_dependent(spark, sf).collect()] == expected


def test_dependence_of_more_rows_than_a_product_of_longs_holds(spark, monkeypatch):
    n = 4_000_000_000
    cells = spark.createDataFrame([(0, 1, 1, 1, 2, n), (0, 2, 2, 1, 2, n)], "combo_id long, c1 int, c2 int, pos1 int, pos2 int, cnt long")
    monkeypatch.setattr(apps, "_pairs", lambda df, cols, **options: cells)
    assert tuple(apps.attribute_dependence(cells, ["a", "b"]).first()) == (1, 2, 1.0, 2.0 * n, 1.0)
