"""Scans of sorted codes with early output (M-30, M-33, M-37) and rescans under a slot budget (M-35, M-36)."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from math import prod

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subspace.functions.discretize import Coded, Domain
from subspace.operators.containers import HashContainer, State, reduce_runs
from subspace.operators.memscan import BUDGET_BYTES, ScanTask, canonical_schema, cells_of, merge_partials, read_chunks, single_scan
from subspace.plans.spec import SpecError
from subspace.plans.trace import READY, closing_prefix, order_columns
from subspace.runtime import shared_dir, ship, stage
from subspace.sources.tables import scan_from

#: Size of the row groups that a rescan skips.
ROW_GROUP_BYTES = 8 << 20
#: Rows that the look-ahead policies see beforehand, a bound on their memory.
LOOK_AHEAD = 1 << 21


def _out(kinds: Sequence[State]) -> tuple[pa.Schema, str]:
    schema, ddl = canonical_schema(kinds)
    return schema.append(pa.field("closed", pa.bool_())), ddl + ", closed boolean"


def sort_codes(coded: Coded, order: Sequence[int], values: Sequence[str] = ()) -> DataFrame:
    """O-25: codes in range partitions, each sorted with An first and A1 last. Ranges run over all columns, so few
    values of An don't make few partitions; a block may then continue in the next partition."""
    keys = [coded.columns[c] for c in reversed(order)]
    codes = coded.frame.select(*[F.coalesce(c, F.lit(0)).alias(c) for c in coded.columns], *[f"_v_{v}" for v in values])
    return codes.repartitionByRange(*keys).sortWithinPartitions(*keys)


def _batch(task: ScanTask, parts: list[tuple]) -> pa.RecordBatch:
    """``parts``: (combination id, cells, counts, states, closed)."""
    columns = [np.concatenate([np.full(c.size, i, np.int64) for i, c, *_ in parts]), *(np.concatenate([p[k] for p in parts]) for k in (1, 2))]
    columns += [np.concatenate([p[3][k] for p in parts]) for k in range(len(task.kinds))]
    columns.append(np.concatenate([p[4] for p in parts]))
    return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(columns, task.schema, strict=True)], schema=task.schema)


def _early_kernel(task: ScanTask, order: Sequence[int]):
    """Whole blocks of groups leave as soon as the closing prefix has changed, before the partition ends. Past the budget
    open groups leave as partial ones, and what follows of their blocks is partial too."""
    prefixes = [closing_prefix(c, order) for c in task.combos]
    kinds, entry = list(task.kinds), 16 + 8 * len(task.kinds)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        late = {s: HashContainer(0, kinds) for s, p in enumerate(prefixes) if not p}
        carried: dict[int, tuple[np.ndarray, np.ndarray, list[np.ndarray], int]] = {}
        unsure: dict[int, int] = {}  # blocks that another partition or an earlier flush may hold a part of

        def open_groups() -> list[tuple]:
            held = [(s, *c.drain()) for s, c in late.items()] + [(s, *c[:3]) for s, c in carried.items()]
            return [(task.ids[s], cells, counts, states, np.zeros(cells.size, bool)) for s, cells, counts, states in held if cells.size]

        for codes, _, values, valid in read_chunks(batches, task):
            inputs = [k.inputs(values, valid) for k in kinds]
            leaving = []
            # prefixes are runs of the slow columns and so have few different lengths
            numbers = {p: _mixed(codes, p, task.radices) for p in set(prefixes) if p}
            for s, own in enumerate(cells_of(codes, task.combos, task.radices)):
                if s in late:
                    late[s].add(own, None, inputs)
                    continue
                block = numbers[prefixes[s]]
                unsure.setdefault(s, int(block[0]))
                cells, counts, (where, *states) = reduce_runs(own, None, [block, *inputs], [State("max", 0, True), *kinds])  # a cell has one block
                if s in carried:
                    held, held_n, held_states, held_block = carried[s]
                    both = [np.r_[a, b] for a, b in zip([np.full(held.size, held_block), *held_states], [where, *states], strict=True)]
                    cells, counts, (where, *states) = reduce_runs(np.r_[held, cells], np.r_[held_n, counts], both, [State("max", 0, True), *kinds])
                stays = where == block[-1]
                gone = ~stays
                if gone.any():  # the partition's first block may have begun in another one
                    leaving.append((task.ids[s], cells[gone], counts[gone], [x[gone] for x in states], where[gone] != unsure[s]))
                carried[s] = (cells[stays], counts[stays], [x[stays] for x in states], int(block[-1]))
            if leaving:
                yield _batch(task, leaving)
            if entry * (sum(c.entries for c in late.values()) + sum(c[0].size for c in carried.values())) > task.budget:
                if held := open_groups():
                    yield _batch(task, held)
                unsure = {s: c[3] for s, c in carried.items()}
                carried, late = {}, {s: HashContainer(0, kinds) for s in late}
        if held := open_groups():
            yield _batch(task, held)

    return run


def _mixed(codes: list[np.ndarray], columns: Sequence[int], radices: Sequence[int]) -> np.ndarray:
    total = codes[columns[0]]
    for c in columns[1:]:
        total = total * radices[c] + codes[c]
    return total


def _last_seen_kernel(task: ScanTask, order: Sequence[int], ready: str):
    """Groups leave at their last row among those that are seen beforehand: ``LOOK_AHEAD`` rows at a time.
    Nothing is closed for sure, as later rows or another partition may hold more of a group."""
    prefixes = [closing_prefix(c, order) for c in task.combos]

    def leave(held: list[tuple]) -> Iterator[pa.RecordBatch]:
        codes = [np.concatenate([h[0][i] for h in held]) for i in range(len(task.radices))]
        inputs = [np.concatenate([h[1][i] for h in held]) for i in range(len(task.kinds))]
        rows, found = np.arange(codes[0].size), []
        for s, own in enumerate(cells_of(codes, task.combos, task.radices)):
            cells, counts, (last, *states) = reduce_runs(own, None, [rows, *inputs], [State("max", 0, True), *task.kinds])
            if ready == "trace" and prefixes[s]:
                block = _mixed(codes, prefixes[s], task.radices)
                ends = np.r_[np.flatnonzero(block[1:] != block[:-1]), rows[-1]]
                last = ends[np.searchsorted(ends, last)]
            found.append((last, np.full(cells.size, task.ids[s], np.int64), cells, counts, *states))
        emission = np.argsort(np.concatenate([f[0] for f in found]), kind="stable")
        columns = [np.concatenate([f[i] for f in found])[emission] for i in range(1, 4 + len(task.kinds))]
        columns.append(np.zeros(emission.size, bool))
        for start in range(0, emission.size, 1 << 16):
            yield pa.RecordBatch.from_arrays([pa.array(c[start : start + (1 << 16)], type=f.type) for c, f in zip(columns, task.schema, strict=True)], schema=task.schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, seen = [], 0
        for codes, _, values, valid in read_chunks(batches, task):
            held.append((codes, [k.inputs(values, valid) for k in task.kinds]))
            seen += len(codes[0])
            if seen >= LOOK_AHEAD:
                yield from leave(held)
                held, seen = [], 0
        if held:
            yield from leave(held)

    return run


def sort_scan(coded: Coded, combos: Sequence[tuple[int, ...]], ids: Sequence[int], *, order: Sequence[int] | None = None, ready: str = "prefix", merge: str = "open", kinds: Sequence[State] = (), values: Sequence[str] = (), budget: int = BUDGET_BYTES) -> DataFrame:
    """M-30, M-38: canonical frame by one scan of sorted codes, with early output of any mergeable states.

    ``merge='open'``: the scan's output is kept in the shared folder once, closed groups are taken as they are and only open ones
    are summed. ``'all'``: everything is summed, without keeping. ``'none'``: the raw output with ``closed``."""
    if ready not in READY:
        raise SpecError(f"readiness is one of {READY}")
    ship(coded.frame.sparkSession)
    radices = tuple(coded.radices)
    order = list(order) if order is not None else order_columns(radices)
    if any(prod(radices[p] for p in c) >= 1 << 62 for c in combos):
        raise SpecError("cells of a combination exceed 64-bit numbers")
    schema, ddl = _out(kinds)
    task = ScanTask(list(combos), ids, radices, "hash", tuple(kinds), len(values), budget=budget, schema=schema, labels=coded.labels)
    kernel = _early_kernel(task, order) if ready == "prefix" else _last_seen_kernel(task, order, ready)
    out = sort_codes(coded, order, values).mapInArrow(kernel, ddl)
    if merge == "none":
        return out
    if merge == "open":
        out = stage(out, "sorted-scan")
        return out.where("closed").drop("closed").unionByName(merge_partials(out.where("not closed").drop("closed"), kinds))
    return merge_partials(out.drop("closed"), kinds)


def sorted_store(coded: Coded, order: Sequence[int], *, per_partition: bool, group_bytes: int = ROW_GROUP_BYTES) -> DataFrame:
    """Sorted codes as a table with ``part`` and a dense 1-based ``row_pos`` in each part, in small row groups, so that a rescan
    is a filter by which the reader skips what lies before its start. One part (``per_partition=False``) gives one global order."""
    from pyspark import TaskContext

    columns = list(coded.columns)
    shared_dir(coded.frame.sparkSession)
    ordered = sort_codes(coded, order).checkpoint()

    def number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, seen = TaskContext.get().partitionId(), 0
        for batch in batches:
            row = pa.array(np.arange(seen + 1, seen + batch.num_rows + 1))
            seen += batch.num_rows
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.full(batch.num_rows, part)), row], names=[*columns, "part", "row_pos"])

    numbered = ordered.mapInArrow(number, ", ".join([*[f"{c} int" for c in columns], "part long", "row_pos long"]))
    if not per_partition:
        counts = {r["part"]: r["n"] for r in numbered.groupBy("part").agg(F.count("*").alias("n")).collect()}  # a row a partition
        before, offsets = 0, {}
        for part in sorted(counts):
            offsets[part] = before
            before += counts[part]
        if offsets:
            table = coded.frame.sparkSession.createDataFrame(list(offsets.items()), "part long, _before long")
            numbered = numbered.join(F.broadcast(table), "part").withColumn("row_pos", F.col("row_pos") + F.col("_before")).drop("_before")
        numbered = numbered.withColumn("part", F.lit(0).cast("long"))
    return stage(numbered.select(*columns, "part", "row_pos"), "sorted-store", options={"parquet.block.size": group_bytes, "parquet.page.size": group_bytes // 8, "parquet.page.row.count.limit": 4096})


class BudgetedPass:
    """One pass under a slot budget, with the meaning of ``trace.scan_pass``, fed with chunks of rows in order.

    A chunk is counted by group at once. What depends on the order is then played over its groups only: each asks
    for a slot at its first row, in order of rows and combinations, and blocks end at the rows after which their prefix
    differs. Memory is that of the slots, a chunk, and the keys that were refused or served before."""

    def __init__(self, task: ScanTask, order: Sequence[int], slots: int, reuse_slots: bool, ready: str, start: int):
        self.task, self.slots, self.reuse = task, slots, reuse_slots
        self.prefixes = [closing_prefix(c, order) for c in task.combos]
        self.ahead = [ready == "last_seen" or (ready == "trace" and not p) for p in self.prefixes]
        self.start, self.number, self.restart, self.peak_before, self.peak_after = start, start - 1, None, 0, 0
        self.live: list[dict[int, int]] = [{} for _ in task.combos]
        self.taken = 0
        self.done: list[set[int]] = [set() for _ in task.combos]
        self.blocked: list[set[int]] = [set() for _ in task.combos]
        self.last: list[dict[int, int]] = [{} for _ in task.combos]
        self.before: dict[tuple[int, ...], int] = {}  # prefix values of the row before the chunk
        self.out: list[tuple[int, int, int, int]] = []  # combination, cell, count, row it left at

    def _write(self, s: int, cells: Sequence[int], row: int) -> None:
        for cell in cells:
            self.out.append((s, cell, self.live[s].pop(cell), row))
        self.taken -= len(cells)

    def feed(self, codes: list[np.ndarray]) -> None:
        self.task.check(codes)
        count, first_row = codes[0].size, self.number + 1
        rows = np.arange(count)
        numbers = {p: _mixed(codes, p, self.task.radices) for p in set(self.prefixes) if p}
        ends = {p: np.flatnonzero(x[1:] != x[:-1]) for p, x in numbers.items()}
        if self.before:  # blocks that ended with the chunk before
            for s, p in enumerate(self.prefixes):
                if p and not self.ahead[s] and self.before[p] != int(numbers[p][0]):
                    self._write(s, list(self.live[s]), self.number)
            self.peak_after = max(self.peak_after, self.taken)
        asks = []
        for s, own in enumerate(cells_of(codes, self.task.combos, self.task.radices)):
            cells, counts, (first,) = reduce_runs(own, None, [rows], [State("min", 0, True)])
            asks.append((first, np.full(cells.size, s), cells, counts))
        at, of, cells, counts = (np.concatenate([a[i] for a in asks]) for i in range(4))
        ending: dict[int, list[tuple[int, int | None]]] = {}  # by row: combinations whose block ends, or single groups
        for s, p in enumerate(self.prefixes):
            if self.ahead[s]:
                for cell in asks[s][2].tolist():
                    if (e := self.last[s][cell] - first_row) < count:
                        ending.setdefault(e, []).append((s, cell))
            elif p:
                for e in ends[p].tolist():
                    ending.setdefault(e, []).append((s, None))
        asking: dict[int, list[tuple[int, int, int]]] = {}
        turn = np.lexsort((of, at))
        for r, *ask in zip(at[turn].tolist(), of[turn].tolist(), cells[turn].tolist(), counts[turn].tolist(), strict=True):
            asking.setdefault(r, []).append(ask)
        for r in sorted(asking.keys() | ending.keys()):
            for s, cell, n in asking.get(r, ()):
                live = self.live[s]
                if cell in live:
                    live[cell] += n
                elif cell in self.done[s] or cell in self.blocked[s]:
                    continue
                elif self.taken < self.slots and (self.reuse or self.restart is None):
                    live[cell] = n
                    self.taken += 1
                else:
                    self.blocked[s].add(cell)
                    self.restart = self.restart or first_row + r
            self.peak_before = max(self.peak_before, self.taken)
            for s, cell in ending.get(r, ()):
                if cell is None:
                    self._write(s, list(self.live[s]), first_row + r)
                elif cell in self.live[s]:
                    self._write(s, [cell], first_row + r)
            if r < count - 1:  # after the chunk's last row the next one decides which blocks end
                self.peak_after = max(self.peak_after, self.taken)
        self.number += count
        self.before = {p: int(x[-1]) for p, x in numbers.items()}

    def finish(self) -> None:
        for s, live in enumerate(self.live):
            self._write(s, list(live), self.number)


RESCAN = pa.schema([("kind", pa.string()), *[(c, pa.int64()) for c in ("part", "combo_id", "cell", "cnt", "left_at", "start", "restart", "rows_read", "peak_before", "peak_after")]])
RESCAN_DDL = "kind string, part long, combo_id long, cell long, cnt long, left_at long, start long, restart long, rows_read long, peak_before long, peak_after long"


def _budgeted_kernel(task: ScanTask, order: Sequence[int], slots: int, reuse_slots: bool, ready: str):
    """One pass for every part in the input. Rows of kind 0 (groups served before) and 1 (last row of a group)
    come ahead of a part's data rows."""
    place = {number: s for s, number in enumerate(task.ids)}
    n = len(task.radices)

    def report(part: int, one: BudgetedPass) -> pa.RecordBatch:
        one.finish()
        size, none = len(one.out), [None] * len(one.out)
        s, cells, counts, left = (list(x) for x in zip(*one.out, strict=True)) if one.out else ([], [], [], [])
        columns = [["group"] * size + ["pass"], [part] * (size + 1), [task.ids[i] for i in s] + [None], cells + [None], counts + [None], left + [None]]
        columns += [none + [x] for x in (one.start, one.restart, one.number - one.start + 1, one.peak_before, one.peak_after)]
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, RESCAN, strict=True)], schema=RESCAN)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, one, ahead = None, None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            parts, kinds, rows = (batch.column(i).to_numpy() for i in (n, n + 1, n + 2))
            cuts = np.r_[0, np.flatnonzero((parts[1:] != parts[:-1]) | (kinds[1:] != kinds[:-1])) + 1, batch.num_rows]
            for a, b in zip(cuts.tolist(), cuts[1:].tolist(), strict=False):
                if parts[a] != part:
                    if one is not None:
                        yield report(part, one)
                    part, one, ahead = int(parts[a]), None, []
                if kinds[a] < 2:
                    ahead.append((int(kinds[a]), *(batch.column(i)[a:b].to_pylist() for i in (n + 2, n + 3, n + 4))))
                    continue
                if one is None:
                    one = BudgetedPass(task, order, slots, reuse_slots, ready, int(rows[a]))
                    for kind, row, combo, cell in ahead:
                        for r, i, c in zip(row, combo, cell, strict=True):
                            if kind == 0:
                                one.done[place[i]].add(c)
                            else:
                                one.last[place[i]][c] = r
                one.feed([batch.column(i).to_numpy()[a:b].astype(np.int64) for i in range(n)])
        if one is not None:
            yield report(part, one)

    return run


def partial_rescan(coded: Coded, combos: Sequence[tuple[int, ...]], ids: Sequence[int], *, slots: int, order: Sequence[int] | None = None, ready: str = "prefix", reuse_slots: bool = True, mode: str = "global", most_passes: int = 10_000) -> tuple[DataFrame, DataFrame]:
    """M-35, M-36: canonical frame under a hard budget of ``slots`` live groups, and the table of passes
    (``pass, part, start_row, rows_read, restart, peak_before, peak_after``).

    ``global`` is one sequential order, as the method is defined: one task reads it, so it is for small tables and exact
    cost figures. ``per_partition`` gives every range partition a budget and restarts of its own; only parts that overflowed
    are read again, and groups that span parts are summed at the end. A pass reads the store from its start on; row groups before
    it are skipped. Beside its slots a pass holds the keys it has refused, and those that earlier passes have served and that may
    still come, which are those that left at its start or later. At scale ``single_scan`` with its flush is the better way out of an
    overflow."""
    spark = coded.frame.sparkSession
    ship(spark)
    if slots < 1:
        raise SpecError("at least one slot is needed")
    radices = tuple(coded.radices)
    order = list(order) if order is not None else order_columns(radices)
    store = sorted_store(coded, order, per_partition=mode == "per_partition")
    task = ScanTask(list(combos), list(ids), radices, "hash", labels=coded.labels)
    kernel = _budgeted_kernel(task, order, slots, reuse_slots, ready)
    columns = list(coded.columns)
    shown = [*columns, "part", "kind", "row_pos", "combo_id", "cell"]
    none = F.lit(None).cast("long")
    zeros = [F.lit(0).alias(c) for c in columns]
    last = _last_rows(store, coded, combos, ids) if ready != "prefix" else None
    starts: dict[int, int] | None = None
    served: DataFrame | None = None
    outputs: list[DataFrame] = []
    passes: list[tuple] = []
    for number in range(most_passes):
        rows, ahead = rescan_rows(store, starts), last
        if starts is not None:
            table = F.broadcast(_starts(spark, starts))  # a row for each part that overflowed
            before = outputs[-1].where("kind = 'group'").select("part", "combo_id", "cell", "left_at")
            before = before.unionByName(served) if served is not None else before
            served = stage(before.join(table, "part").where("left_at >= _from").drop("_from"), f"rescan-served-{number}")
            ahead = last.join(table, "part").where("last >= _from").drop("_from") if last is not None else None
        wanted = rows.select(*columns, "part", F.lit(2).alias("kind"), "row_pos", none.alias("combo_id"), none.alias("cell"))
        if served is not None:
            wanted = wanted.unionByName(served.select(*zeros, "part", F.lit(0).alias("kind"), F.lit(0).cast("long").alias("row_pos"), "combo_id", "cell"))
        if ahead is not None:
            wanted = wanted.unionByName(ahead.select(*zeros, "part", F.lit(1).alias("kind"), F.col("last").alias("row_pos"), "combo_id", "cell"))
        dealt = wanted.repartition("part") if mode == "per_partition" else wanted.repartition(1)
        done = stage(dealt.sortWithinPartitions("part", "kind", "row_pos").select(shown).mapInArrow(kernel, RESCAN_DDL), f"rescan-{number}")
        outputs.append(done)
        reports = done.where("kind = 'pass'").collect()  # one row a part
        passes += [(number + 1, r["part"], r["start"], r["rows_read"], r["restart"], r["peak_before"], r["peak_after"]) for r in reports]
        starts = {r["part"]: r["restart"] for r in reports if r["restart"] is not None}
        if not starts:
            break
    else:
        raise SpecError(f"no end after {most_passes} passes")
    whole = outputs[0]
    for o in outputs[1:]:
        whole = whole.unionByName(o)
    canonical = whole.where("kind = 'group'").groupBy("combo_id", "cell").agg(F.sum("cnt").alias("cnt"))
    report = spark.createDataFrame(sorted(passes), "pass int, part long, start_row long, rows_read long, restart long, peak_before long, peak_after long")
    return canonical, report


def _starts(spark: SparkSession, starts: dict[int, int]) -> DataFrame:
    return spark.createDataFrame(list(starts.items()), "part long, _from long")


def rescan_rows(store: DataFrame, starts: dict[int, int] | None) -> DataFrame:
    """The rows that a pass reads: all at first, then of each part that overflowed those from its restart on."""
    if starts is None:
        return store
    rows = scan_from(store, min(starts.values()))
    if len(set(starts.values())) == 1 and set(starts) == {0}:
        return rows
    rows = rows.where(F.col("part").isin(sorted(starts)))
    return rows.join(F.broadcast(_starts(store.sparkSession, starts)), "part").where("row_pos >= _from").drop("_from")


def _last_rows(store: DataFrame, coded: Coded, combos: Sequence[tuple[int, ...]], ids: Sequence[int]) -> DataFrame:
    """``part, combo_id, cell, last``: the last row of every group, for the look-ahead policies."""
    parts = (store.agg(F.max("part")).first()[0] or 0) + 1
    kinds = [State("max", 0, True)]
    frame = store.select(F.col("part").cast("int").alias("_part"), *coded.columns, F.col("row_pos").alias("_v_row_pos"))
    widened = Coded(frame, ("_part", *coded.columns), (Domain(None, parts - 1, low=0), *coded.domains))  # type: ignore[arg-type]
    shifted = [(0, *(p + 1 for p in c)) for c in combos]
    found = single_scan(widened, shifted, ids, container="hash", kinds=kinds, values=["row_pos"])
    size = {i: prod(coded.radices[p] for p in c) for i, c in zip(ids, combos, strict=True)}
    table = F.broadcast(store.sparkSession.createDataFrame(list(size.items()), "combo_id long, _size long"))
    split = found.join(table, "combo_id")
    return split.select(F.call_function("div", F.col("cell"), F.col("_size")).alias("part"), "combo_id", F.pmod("cell", "_size").alias("cell"), F.col("s0").alias("last"))
