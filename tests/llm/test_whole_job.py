"""Inputs on which operators once did less than the whole job."""

from __future__ import annotations

import zlib
from collections import Counter, defaultdict

import numpy as np

from subspace.llm import jaccard_join, pivot_index, role_repair


def neighbours(rows, spark, **options):
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    return [tuple(r) for r in pivot_index.nearest_neighbours(df, query_step=20, **options).orderBy("query_id", "rank").collect()]


def test_neighbours_of_a_doubled_table(spark):
    rows = [(i, [float(x) for x in p]) for i, p in enumerate(np.random.default_rng(4).normal(size=(300, 16)))]
    once = neighbours(rows, spark)
    assert len(once) == 15 * 20 and neighbours(rows + rows, spark) == once


def test_neighbours_of_ids_with_several_vectors(spark):
    rng = np.random.default_rng(5)
    points, rows = rng.normal(size=(60, 8)), []
    for i, p in enumerate(points):
        rows += [(i, [float(x) for x in p * f]) for f in ((1.0, 0.5, 2.0) if i % 3 == 0 else (1.0,))]
    rows += [(7, [float(x) for x in points[0] + e]) for e in rng.normal(scale=0.01, size=(900, 8))]  # crowds out the others
    by_id = defaultdict(list)
    for i, v in rows:
        by_id[i].append(v)
    want = []
    for q in (0, 20, 40):
        best = sorted((-max(float(np.dot(a, b)) for a in by_id[q] for b in by_id[i]), i) for i in by_id if i != q)[:20]
        want += [(q, k + 1, i, round(-s, 9)) for k, (s, i) in enumerate(best)]
    got = neighbours(rows, spark, reranked=1.0)
    assert [(*r[:3], round(r[3], 9)) for r in got] == want
    few = neighbours(rows, spark, reranked=0.01)
    assert [r[:2] for r in few] == [r[:2] for r in want] and len({(r[0], r[2]) for r in few}) == 60


def test_roles_of_tied_turns_do_not_depend_on_partitions(spark):
    rng = np.random.default_rng(6)
    names = ["user", "assistant", "system", "bot", None]
    rows = [(c, t, names[rng.integers(5)], f"x{rng.integers(200)}") for c, t in [(None, None), (1, None), (2, 5)] for _ in range(300)]
    want, first = Counter(), lambda x: (x is not None, x or "")
    for conv in (None, 1, 2):
        turns = sorted((r for r in rows if r[0] == conv), key=lambda r: (first(r[2]), first(r[3])))
        made = role_repair.render([role_repair.role_number(r[2]) for r in turns], [r[3] for r in turns], role_repair.START, None)
        want.update((*r[:3], role_repair.ROLES[label - 1], *rest) for r, (label, *rest) in zip(turns, made, strict=True))
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(3)
    keys = {"spark.sql.shuffle.partitions": None, "spark.sql.adaptive.coalescePartitions.enabled": None}
    keys = {k: spark.conf.get(k) for k in keys}
    try:
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
        for parts in (1, 13, 40):
            spark.conf.set("spark.sql.shuffle.partitions", parts)
            assert Counter(tuple(r) for r in role_repair.repair_conversations(df).collect()) == want
    finally:
        for k, v in keys.items():
            spark.conf.set(k, v)


def test_neighbours_with_an_odd_length_at_the_smallest_id(spark):
    rows = [(i, [float(x) for x in p]) for i, p in enumerate(np.random.default_rng(8).normal(size=(60, 8)))]
    odd = [(-1, [1.0]), (-2, [1.0] * 9)]
    assert len(neighbours(rows, spark)) == 3 * 20 and neighbours(odd + rows, spark) == neighbours(rows, spark)
    tie = [(0, [1.0, 2.0]), (20, [2.0, 1.0]), (1, [1.0]), (40, [3.0])]
    assert [r[:3] for r in neighbours(tie, spark)] == [(40, 1, 1)]


def test_pipeline_keeps_one_of_near_copies_with_null_and_equal_ids(spark, sf):
    import corpus_pipeline as p

    def copies(word, ids):
        base = [f"{word}{i}" for i in range(60)]
        return [(doc, " ".join([*base[:k], f"new{word}{k}", *base[k + 1 :]]), "en", "s", 1) for k, doc in enumerate(ids)]

    groups = [copies("a", [None] * 4), copies("b", [None] * 3), copies("c", [7] * 4), copies("d", [9, 8, 8, None]), copies("e", [None, 3])]
    rows = [r for g in groups for r in g] + groups[0][:2] + groups[2][:2]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(3)
    kept = [(r["doc_id"], r["text"]) for r in p.near_duplicates(spark, df, sf).collect()]
    assert len(kept) == len(groups)
    for group, least in zip(groups, [None, None, 7, 8, 3], strict=True):
        assert [i for i, text in kept if (i, text) in {r[:2] for r in group}] == [least]
    found = jaccard_join.near_duplicates(df.select("doc_id", "text")).collect()
    assert len({r["class_key"] for r in found}) == len(groups)


def made_up(rng, first, letters, words=300):
    return " ".join("".join(chr(first + x) for x in rng.integers(letters, size=rng.integers(2, 10))) for _ in range(words))


def test_language_id_rejects_unknown_scripts_and_keeps_clean_texts(spark, sf):
    import corpus_pipeline as p

    rng = np.random.default_rng(1)
    docs = spark.read.parquet(f"{sf}/documents.parquet").select(p.COLUMNS)
    unknown = [(100_000 + i, made_up(rng, first, letters), None, None, None) for first, letters in ((0x430, 32), (0x3B1, 25), (0x4E00, 800)) for i in range(40)]
    both = docs.unionByName(spark.createDataFrame(unknown, docs.schema))
    assert sorted(r["doc_id"] for r in p.language_id(spark, both, sf).collect()) == sorted(r["doc_id"] for r in docs.collect())


def test_language_id_learns_from_every_labelled_row(spark, sf):
    import corpus_pipeline as p

    rng = np.random.default_rng(2)
    docs = spark.read.parquet(f"{sf}/documents.parquet").select(p.COLUMNS)
    held = [i for i in range(200_000, 200_030) if zlib.crc32(str(i).encode()) % 3 == 1][:3]
    rare = [(i, made_up(rng, 0x3B1, 25), "gr", "s", None) for i in held] + [(None, made_up(rng, 0x430, 32), "cy", "s", None) for _ in range(3)]
    both = docs.unionByName(spark.createDataFrame(rare, docs.schema))
    assert p.language_id(spark, both, sf).count() == docs.count() + len(rare)


def test_experiments_run_the_whole_workloads(spark, monkeypatch):
    import experiments as e

    asked, runs, small = [], [], e.mixture(spark, 50, 12, 3, bins=4)
    made = lambda _, rows, attrs, *a, **k: asked.append((rows, attrs)) or small
    monkeypatch.setattr(e, "mixture", made)
    monkeypatch.setattr(e, "compare", lambda df, cards, k, counts, methods, **tuning: runs.append((k, counts, "multi" in methods, tuning["p"])) or [])
    monkeypatch.setattr(e, "run_seconds", lambda df: 0.0)
    e.ALL["triples_scaling"](spark, "")
    scans = {r["method"]: (r["combinations"], r["scans"]) for r in e.ALL["quads_budget"](spark, "")}
    assert asked == [(300_000, 100), (300_000, 12)] and runs == [(3, [600, 1200, 2400], True, 600)]
    assert scans == {"array": (495, 20), "hash": (495, 3)}
