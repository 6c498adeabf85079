"""Combinations, packing, costs, traces and rescans in their sequential meaning: no Spark needed for most."""

from __future__ import annotations

import random
from collections import Counter
from itertools import combinations, permutations
from math import comb

import pytest

from subspace.functions import combinat
from subspace.operators import containers
from subspace.plans import costs, planner, sharing, sqlfront, trace
from subspace.plans.spec import SpecError

GRID, PAIRS, ORDER = trace.grid([4, 3, 2]), list(combinations(range(3), 2)), trace.order_columns([4, 3, 2])


@pytest.mark.parametrize(("n", "k"), [(1, 0), (1, 1), (5, 2), (7, 4), (9, 9)])
def test_rank_and_unrank_are_inverse(n, k):
    every = list(combinations(range(n), k))
    assert [combinat.unrank(i, n, k) for i in range(len(every))] == every
    assert [combinat.rank(c, n) for c in every] == list(range(len(every)))
    assert list(combinat.combination_range(n, k, 1, 3)) == every[1:4]


def test_published_counts():
    assert comb(256, 2) == 32640 and combinat.unrank(32639, 256, 2) == (254, 255)
    assert [comb(64, 2), comb(64, 3), comb(19, 2), comb(100, 3)] == [2016, 41664, 171, 161700]


def test_text_of_enumerated_forms_grows():
    names = [f"A{i}" for i in range(12)]
    ours, sets, cube = (combinat.query_length(f, names, 2) for f in ("operator", "sets", "cube"))
    assert ours < sets < cube
    for n in (2, 5):
        some = names[:n]
        assert combinat.query_length("sets", some, 2) == len("GROUP BY GROUPING SETS (" + ", ".join("(" + ", ".join(s) + ")" for s in combinations(some, 2)) + ")")


def test_packing_example_needs_four_scans():
    units = costs.array_units([5, 4, 3, 2], list(combinations(range(4), 2)))
    assert units == [20, 15, 10, 12, 8, 6]
    assert planner.pack_scans(units, 20) == [[0], [1], [3, 4], [2, 5]]
    assert planner.lower_bound(units, 20) == 4
    with pytest.raises(SpecError):
        planner.pack_scans([21], 20)


def test_packing_is_never_worse_than_exact_search():
    r = random.Random(3)
    for _ in range(60):
        sizes, capacity = [r.randint(1, 10) for _ in range(r.randint(1, 8))], r.randint(10, 20)
        bins = planner.pack_scans(sizes, capacity)
        assert sorted(i for b in bins for i in b) == list(range(len(sizes)))
        assert all(sum(sizes[i] for i in b) <= capacity for b in bins)
        assert len(bins) == fewest(tuple(sorted(sizes)), capacity)


def fewest(sizes, capacity):
    for m in range(planner.lower_bound(sizes, capacity), len(sizes) + 1):
        loads = {(0,) * m}
        for s in reversed(sizes):
            loads = {tuple(sorted(x[:i] + (x[i] + s,) + x[i + 1 :])) for x in loads for i in range(m) if x[i] + s <= capacity}
        if loads:
            return m
    return 0


def test_storage_and_scans_of_the_small_grid():
    reports = {r.method: r for r in costs.compare_methods(GRID, [4, 3, 2], 2, ORDER, [5, 9])}
    assert (reports["one scan"].storage, reports["one scan"].scans) == (26, 1)
    assert (reports["partitioned"].storage, reports["partitioned"].scans) == (12, 3)
    assert reports["sorted"].storage == 16
    assert reports["rescan, 5 slots"].starts == (1, 3, 6, 11) and reports["rescan, 5 slots"].rows_read == 79
    assert reports["rescan, 9 slots"].starts == (1, 5) and reports["rescan, 9 slots"].rows_read == 44
    assert (round(79 / 24, 1), round(44 / 24, 1)) == (3.3, 1.8)


def test_trace_storage_and_peaks():
    one = trace.simulate(GRID, PAIRS, ORDER, ready="trace")[0]
    assert one.storage == [3, 5, 7, 8, 10, 11, 12, 12, 14, 15, 16, 12, 13, 13, 13, 12, 12, 11, 10, 8, 8, 7, 6, 0]
    peaks = {r: (p["peak_after"], p["peak_before"]) for r in trace.READY for p in [costs.storage_sorted(GRID, PAIRS, ORDER, r)]}
    assert peaks == {"prefix": (17, 17), "last_seen": (13, 14), "trace": (16, 17)}


def test_trace_events_of_the_first_rows():
    events = trace.simulate(GRID, PAIRS, ORDER, ready="trace", traced=True)[0].events
    at = lambda row: [(e.action, e.combo, e.key) for e in events if e.row == row]
    assert at(1) == [("store", 0, (1, 1)), ("store", 1, (1, 1)), ("store", 2, (1, 1))]
    assert at(4)[-1] == ("write", 2, (1, 1))
    assert {e for e in at(12) if e[0] == "write"} == {("write", 2, (3, 1)), *(("write", 1, (a, 1)) for a in range(1, 5))}
    assert ("write", 0, (1, 1)) in at(13) and ("write", 2, (2, 2)) in at(20)


def test_rescan_without_reuse_of_slots():
    found = {s: [p.start for p in trace.simulate(GRID, PAIRS, ORDER, slots=s, reuse_slots=False)] for s in (5, 9)}
    assert found == {5: [1, 3, 5, 10, 14], 9: [1, 5, 14]}
    assert sum(p.rows_read for p in trace.simulate(GRID, PAIRS, ORDER, slots=5, reuse_slots=False)) == 92


@pytest.mark.parametrize("ready", trace.READY)
@pytest.mark.parametrize("reuse", [True, False])
def test_rescans_are_exact_on_sparse_data(ready, reuse):
    r = random.Random(11)
    for _ in range(60):
        n = r.randint(1, 5)
        k, order = r.randint(1, n), r.sample(range(n), n)
        rows = trace.sort_rows([tuple(r.randint(0, 3) for _ in range(n)) for _ in range(r.randint(1, 30))], order)
        combos, slots = list(combinations(range(n), k)), r.randint(1, 12)
        passes = trace.simulate(rows, combos, order, ready=ready, slots=slots, reuse_slots=reuse)
        groups = [(s, key, count) for p in passes for s, key, count in p.groups]
        want = Counter((s, tuple(row[c] for c in combo)) for row in rows for s, combo in enumerate(combos))
        assert len(groups) == len(want) and all(want[s, key] == count for s, key, count in groups)
        assert all(p.peak_before <= slots for p in passes)


@pytest.mark.parametrize("ready", trace.READY)
def test_order_of_columns_decides_the_peak(ready):
    """Any order is exact. On complete grids the opposite of the published order needs the fewest slots."""
    for cards in ([4, 3, 2], [5, 4, 3, 2], [6, 2, 2]):
        combos = list(combinations(range(len(cards)), 2))
        peaks = {}
        for order in permutations(range(len(cards))):
            rows = trace.sort_rows(trace.grid(cards), order)
            one = trace.simulate(rows, combos, order, ready=ready)[0]
            peaks[order] = one.peak_after
            assert len(one.groups) == sum(costs.array_units(cards, combos))
        assert peaks[tuple(trace.least_storage_order(cards))] == min(peaks.values())
        assert peaks[tuple(trace.order_columns(cards))] > min(peaks.values())


def test_early_output_starts_early():
    one = trace.simulate(GRID, PAIRS, ORDER)[0]
    assert one.first_output_row == 4
    assert trace.split_columns(ORDER, 2) == ([0, 1], [2])
    assert trace.closing_prefix((0, 2), ORDER) == (2,) and trace.closing_prefix((0, 1), ORDER) == ()


def test_container_choice_flips_as_bins_grow():
    rows = 100_000
    kinds = [planner.choose_container(b**3, min(b**3, rows)) for b in (5, 10, 20, 40, 80, 160)]
    assert kinds[0] == "array" and kinds[-1] == "hash" and kinds == sorted(kinds)


def test_estimator_and_capacity():
    assert planner.gee(10, 0, 100, 10_000) == 10
    assert planner.gee(10, 10, 100, 10_000) == 100
    assert costs.fit_per_scan(30 * 40**4 * 4, [40**4] * 495, 4) == 30
    assert costs.speedup({"naive": 10.0, "sets": 8.0, "array": 2.0}, "array") == 4.0
    assert costs.speedup({"naive": 10.0, "sets": None, "array": 2.0}, "array") == 5.0


def test_sharing_plans():
    pairs = list(combinations(range(5), 2))
    assert len(sharing.sort_sharing_plan(pairs)) == len(pairs)
    lattice = [s for k in range(6) for s in combinations(range(5), k)]
    chains = sharing.sort_sharing_plan(lattice)
    assert len(chains) == comb(5, 2) and sorted(s for c in chains for s in c) == sorted(lattice)
    assert all(set(a) < set(b) for c in chains for a, b in zip(c, c[1:], strict=False))
    source, cost = sharing.smallest_parent_plan([[(0, 1, 2)], [(0, 1), (1, 2)]], {(0, 1, 2): 50, (0, 1): 10, (1, 2): 20}, 1000)
    assert source == {(0, 1, 2): None, (0, 1): (0, 1, 2), (1, 2): (0, 1, 2)} and cost == 1100


def test_containers_agree():
    import numpy as np

    rng = np.random.default_rng(1)
    kinds = [containers.State("sum", 0, True), containers.State("min", 0, True), containers.State("max", 0, True), containers.State("sumsq", 0, True)]
    made = {name: c(50, kinds) for name, c in containers.CONTAINERS.items()}
    for _ in range(20):
        cells, values = rng.integers(0, 50, 300), rng.integers(-1000, 1000, 300)
        for c in made.values():
            c.add(cells, None, [k.inputs([values], [None]) for k in kinds])
    base = made["array"].drain()
    for c in made.values():
        cells, counts, states = c.drain()
        assert (cells == base[0]).all() and (counts == base[1]).all()
        assert all((a == b).all() for a, b in zip(states, base[2], strict=True))


def test_clause_parsing():
    q = sqlfront.parse_clause("""SELECT a, `b c`, GROUPING(a) g, COUNT(*) AS n -- comment, with (brackets
        FROM (SELECT * FROM t WHERE x = ')' ) s WHERE y > (1 + 2) GROUP BY GROUPING COMBINATIONS((a, `b c`), 1) HAVING COUNT(*) > 2""")
    assert q.clause.cols == ("a", "b c") and q.clause.k == 1 and q.having == "COUNT(*) > 2"
    assert q.items == (("a", None), ("`b c`", None), ("GROUPING(a)", "g"), ("COUNT(*)", "n"))
    assert q.source.startswith("FROM (SELECT")
    assert sqlfront.parse_clause("select v from t group by grouping combinations((a, b), (v))").clause.names == ("v",)
    for bad in ("SELECT a FROM t", "SELECT a FROM t GROUP BY GROUPING COMBINATIONS(a, 1)", "SELECT a FROM t GROUP BY GROUPING COMBINATIONS((a), x)", "SELECT a FROM t GROUP BY GROUPING COMBINATIONS((a), 1) ORDER BY a", "SELECT (a FROM t", "SELECT a, FROM t GROUP BY GROUPING COMBINATIONS((a), 1)"):
        with pytest.raises(SpecError):
            sqlfront.parse_clause(bad)


@pytest.mark.parametrize("name", ["hash", "runs", "tree"])
def test_growing_containers_count_what_an_array_counts(name):
    import numpy as np

    rng = np.random.default_rng(5)
    kinds = [containers.State("sum", 0, True), containers.State("max", 0, True)]
    for size in (1, 3, 500, 100_000):
        for weighted in (False, True):
            for own in ([], kinds):
                made, base = containers.CONTAINERS[name](size, own), containers.ArrayContainer(size, own)
                for rows in (0, 1, 700, 5000):
                    cells = rng.integers(0, size, rows) if rows % 2 else np.minimum(size - 1, rng.geometric(0.01, rows))
                    weights, values = rng.integers(1, 4, rows) if weighted else None, rng.integers(-50, 50, rows)
                    for c in (made, base):
                        c.add(cells, weights, [k.inputs([values], [None]) for k in own])
                for a, b in zip(made.drain()[:2], base.drain()[:2], strict=True):
                    assert (a == b).all()
                assert all((a == b).all() for a, b in zip(made.drain()[2], base.drain()[2], strict=True))


def test_hash_container_probes_past_taken_places():
    import numpy as np

    table = containers.HashContainer(1 << 40, [])
    places = table.cells.size
    home = lambda x: ((np.array(x, np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> table.shift).astype(int)
    crowd = np.flatnonzero(home(np.arange(60 * places)) == places - 1)[:40]  # all want the last place, so they wrap around
    table.add(np.r_[crowd, crowd, crowd[:3]], None, [])
    cells, counts, _ = table.drain()
    assert (cells == crowd).all() and counts.tolist() == [3] * 3 + [2] * 37 and table.cells.size == places


def test_ranges_of_combinations_act_as_lists():
    every = [(0, *(p + 1 for p in c)) for c in combinations(range(6), 3)][2:15]
    ranks = combinat.ComboRange(6, 3, 2, 13, 1)
    assert list(ranks) == every and [ranks[i] for i in range(13)] == every and ranks[-1] == every[-1]
    assert list(ranks[3:7]) == every[3:7] and len(ranks[20:]) == 0
    with pytest.raises(IndexError):
        ranks[13]
