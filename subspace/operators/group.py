"""The operator: aggregate a table under every k-column subset of its grouping columns (M-01)."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subspace.functions.combinat import ComboRange
from subspace.functions.discretize import Coded, checked_codes, encode_columns, known_codes
from subspace.functions.layout import from_canonical
from subspace.operators import baselines, memscan, sortscan
from subspace.plans.planner import ScanPlan, plan_codes, plan_early
from subspace.plans.spec import GroupingSpec, SpecError, kernel_takes, make_spec

NATIVE = {"naive": baselines.per_combination, "sets": baselines.grouping_sets, "cube": baselines.cube_filtered, "exploded": baselines.exploded}
KERNELS = ("array", "hash", "runs", "tree", "multi", "sliced", "chunked", "sorted", "rescan", "preaggregated")


def prepare(df: DataFrame, spec: GroupingSpec, cards: dict[str, int] | None = None) -> tuple[Coded, Sequence[tuple[int, ...]], list, list[str]] | None:
    """Codes of fixed columns and attributes, combinations as positions into them, states, value columns.
    None if a kernel can't take the table (holistic aggregates, values too many or of a nested type)."""
    if not kernel_takes(df, spec):
        return None
    inputs = list(dict.fromkeys(a.column for a in spec.aggs if a.column is not None))
    columns = [*spec.fixed, *spec.cols]
    coded = known_codes(df, {c: cards[c] for c in columns}, inputs) if cards else encode_columns(df, columns, inputs)
    if coded is None:
        return None
    integral = {c: not isinstance(df.schema[c].dataType, (T.FloatType, T.DoubleType)) for c in inputs}
    kinds, values = memscan.states_for(spec.aggs, integral)
    lead = len(spec.fixed)
    if spec.combos is None:
        return coded, ComboRange(spec.n, spec.k, spec.start, spec.size, lead), kinds, values
    return coded, [(*range(lead), *(lead + p for p in c)) for c in spec.combos], kinds, values


def canonical_groups(df: DataFrame, spec: GroupingSpec, strategy: str, *, cards: dict[str, int] | None = None, container: str | None = None, p: int | None = None, budget: int = memscan.BUDGET_BYTES, ready: str = "prefix", order: Sequence[int] | None = None, slots: int | None = None, reuse_slots: bool = True, chunk_rows: int = memscan.CHUNK_ROWS, staged: bool = False, plan: ScanPlan | None = None, made: tuple | None = None) -> DataFrame:
    """The result of a kernel strategy in the layout of the specification. ``made``: what ``prepare`` gave, if it's known."""
    made = made or prepare(df, spec, cards)
    if made is None:
        raise SpecError(f"strategy {strategy} can't take these columns or aggregates; use sets or exploded")
    coded, combos, kinds, values = made
    ids = spec.ids()
    common = {"kinds": kinds, "values": values, "budget": budget}
    if strategy == "preaggregated":
        if values:
            raise SpecError("pre-aggregation keeps counts only")
        coded = Coded(baselines.preaggregate(coded.frame, list(coded.columns)), coded.columns, coded.domains, coded.labels)
        canonical = memscan.single_scan(coded, combos, ids, container=container or "hash", weight="_weight", budget=budget)
    elif strategy in ("array", "hash", "runs", "tree"):
        canonical = memscan.single_scan(coded, combos, ids, container=strategy, **common)
    elif strategy == "multi":
        passes = plan.passes if plan else None
        kinds_of = plan.containers if plan else (container or "array")
        canonical = memscan.multi_scan(coded, combos, ids, passes=passes, p=p, container=kinds_of, staged=staged, encode_once=plan is None, **common)
    elif strategy == "sliced":
        if values:
            raise SpecError("the sliced scan keeps counts only")
        slices = p or (plan.slices if plan else coded.frame.sparkSession.sparkContext.defaultParallelism)
        canonical = memscan.sliced_scan(coded, combos, ids, slices=slices, container=plan.containers if plan else (container or "array"), budget=budget)
    elif strategy == "chunked":
        canonical = memscan.chunked_groups(coded, combos, ids, chunk_rows=chunk_rows, container=container or "hash", **common)
    elif strategy == "sorted":
        canonical = sortscan.sort_scan(coded, combos, ids, order=order, ready=ready, **common)
    elif strategy == "rescan":
        if values:
            raise SpecError("the rescan keeps counts only")
        canonical = sortscan.partial_rescan(coded, combos, ids, slots=slots or 1 << 20, order=order, ready=ready, reuse_slots=reuse_slots)[0]
    else:
        raise SpecError(f"unknown strategy {strategy}")
    return from_canonical(canonical, coded, spec, kinds, combos, ids)


def k_subset_groups(df: DataFrame, cols: Sequence[str], k: int | None = None, aggs=None, *, layout: str | None = None, strategy: str = "auto", fixed: Sequence[str] = (), having: str | None = None, budget: int | None = None, flags=(), names=(), combos=None, containing: str | None = None, limit_combos: int | None = None, start: int = 0, cards: dict[str, int] | None = None, keep_id: bool = False, **tuning) -> DataFrame:
    """Groups of ``df`` under all subsets of ``cols`` of size ``k``.

    ``layout='wide'``: a column for each attribute, NULL where the subset lacks it, with ``flags`` to tell such
    NULLs from those of the data (True: for all attributes). ``'compact'``: ``k`` value columns (``names``) and their 1-based positions
    ``pos1..posk``. ``fixed`` columns belong to every group. ``having`` is a condition on the result's columns.
    ``cards`` says that columns hold codes from 1 to the given cardinality (0 for NULL) and spares measuring them; other codes
    end the query. Names of a result are each there once: a grouping column called as an aggregate is refused.
    ``strategy``: auto, naive, sets, cube, exploded, array, hash, runs, tree, multi, sliced, chunked, sorted, rescan or preaggregated.
    Every strategy gives the same rows. ``keep_id`` adds ``combo_id``, the rank of the subset."""
    options = {"fixed": fixed, "aggs": aggs, "flags": flags, "names": names, "having": having, "combos": combos, "containing": containing, "limit_combos": limit_combos, "start": start}
    if layout is not None:
        options["layout"] = layout
    spec = make_spec(df, cols, k, **options)
    if cards:
        if missing := [c for c in [*spec.fixed, *spec.cols] if c not in cards]:
            raise SpecError(f"no cardinality is given for {', '.join(missing)}")
    result = _groups(df, spec, strategy, budget or memscan.BUDGET_BYTES, cards, tuning)
    if spec.having:
        result = result.where(spec.having)
    return result if keep_id else result.drop("combo_id")


def _groups(df: DataFrame, spec: GroupingSpec, strategy: str, budget: int, cards: dict[str, int] | None, tuning: dict) -> DataFrame:
    native = lambda: checked_codes(df, {c: cards[c] for c in [*spec.fixed, *spec.cols]}) if cards else df
    if spec.k in (0, spec.n) and spec.combos is None and not spec.start and spec.limit is None:
        return baselines.plain_aggregate(native(), spec)
    if strategy in NATIVE:
        return NATIVE[strategy](native(), spec, **tuning)
    if strategy == "auto":
        made, plan = None, plan_early(df, spec, budget=budget, cards=cards)
        if plan is None:
            made = prepare(df, spec, cards)
            if made is not None:  # encode once: the plan's statistics and all scans read the codes
                made = (memscan.kept(made[0]), *made[1:])
                plan = plan_codes(made[0], spec, len(made[1][0]) - spec.k, budget=budget)
        if plan is None or plan.strategy in NATIVE:
            return NATIVE[plan.strategy if plan else "sets"](native(), spec)
        return canonical_groups(df, spec, plan.strategy, cards=cards, budget=budget, plan=plan, made=made, **tuning)
    return canonical_groups(df, spec, strategy, cards=cards, budget=budget, **tuning)


def levels(df: DataFrame, cols: Sequence[str], ks: Sequence[int], **options) -> DataFrame:
    """M-15: several levels of the lattice at once, with ``k``."""
    frames = [k_subset_groups(df, cols, k, flags=True, **options).withColumn("k", F.lit(k)) for k in ks]
    whole = frames[0]
    for frame in frames[1:]:
        whole = whole.unionByName(frame)
    return whole
