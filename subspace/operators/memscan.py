"""Scans that keep the containers of many combinations in memory (M-20 to M-23, M-38, B-10).

Every Spark task scans its share of the codes once, adding each row to one container for each
combination, and emits occupied cells; equal cells of different tasks are summed by an ordinary
aggregation. The result is the canonical frame ``combo_id, cell, cnt, s0, s1, ...``.

Cells are mixed-radix numbers. Combinations come in lexicographic order, so the cell numbers of a
common prefix are computed once for all combinations that share it, and one multiplication and
addition a row is left for each combination.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass
from itertools import repeat
from math import prod

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subspace.functions.discretize import Coded, out_of_range
from subspace.operators.containers import CONTAINERS, State
from subspace.plans.spec import Agg, SpecError
from subspace.runtime import ship, stage

#: Rows that are worked on together, and memory of a task's containers.
CHUNK_ROWS = 1 << 17
BUDGET_BYTES = 512 << 20
#: Bytes that one task scans at most, by estimate, and tasks beyond which that bound gives way.
TASK_BYTES, MOST_TASKS = 2 << 30, 100_000


@dataclass(frozen=True)
class ScanTask:
    """Everything a kernel has to know; small and picklable."""

    combos: Sequence[tuple[int, ...]]  # positions into the code columns, fixed columns first; a range of ranks isn't listed
    ids: Sequence[int]
    radices: tuple[int, ...]
    container: str | tuple[str, ...]  # one kind, or one for each combination
    kinds: tuple[State, ...] = ()
    n_values: int = 0
    weighted: bool = False
    budget: int = BUDGET_BYTES
    chunk_rows: int = CHUNK_ROWS
    flush_every: int | None = None
    #: For each combination which cells of its subsets without the last and without the first column may count.
    masks: tuple[tuple[np.ndarray, np.ndarray], ...] | None = None
    schema: pa.Schema | None = None
    labels: tuple[str, ...] = ()

    def check(self, codes: Sequence[np.ndarray]) -> None:
        """A code outside its column's range would count as a cell of others."""
        for i, (c, radix) in enumerate(zip(codes, self.radices, strict=True)):
            if c.size and (int(c.max()) >= radix or int(c.min()) < 0):
                wrong = int(c.max()) if int(c.max()) >= radix else int(c.min())
                raise SpecError(out_of_range(self.labels[i] if self.labels else str(i + 1), f"the code {wrong}", radix - 1))

    @property
    def kinds_of(self) -> Iterator[str]:
        return repeat(self.container, len(self.combos)) if isinstance(self.container, str) else iter(self.container)


def states_for(aggs: Sequence[Agg], types: dict[str, bool]) -> tuple[list[State], list[str]]:
    """States that the aggregates need and the value columns in order. ``types``: column to is-integral."""
    columns = list(dict.fromkeys(a.column for a in aggs if a.column is not None))
    need = {"count": ["count"], "sum": ["count", "sum"], "min": ["count", "min"], "max": ["count", "max"], "avg": ["count", "sum"], "var": ["count", "sum", "sumsq"]}
    found = dict.fromkeys((kind, columns.index(a.column)) for a in aggs if a.column is not None for kind in need[a.fn])
    return [State(kind, c, types[columns[c]]) for kind, c in found], columns


def cells_of(codes: list[np.ndarray], combos: Sequence[tuple[int, ...]], radices: Sequence[int]) -> Iterator[np.ndarray]:
    """Cell numbers of the rows for each combination, reusing those of a common prefix."""
    stack: list[tuple[int, np.ndarray]] = []
    for combo in combos:
        same = 0
        while same < min(len(stack), len(combo)) and stack[same][0] == combo[same]:
            same += 1
        del stack[same:]
        for p in combo[same:]:
            stack.append((p, codes[p] if not stack else stack[-1][1] * radices[p] + codes[p]))
        yield stack[len(combo) - 1][1] if combo else np.zeros(len(codes[0]) if codes else 0, np.int64)


def read_chunks(batches: Iterator[pa.RecordBatch], task: ScanTask) -> Iterator[tuple[list[np.ndarray], np.ndarray | None, list[np.ndarray], list]]:
    """Codes, weights and values of some ten thousand rows at a time."""
    n = len(task.radices)
    held: list[pa.RecordBatch] = []

    def take() -> tuple:
        table = pa.Table.from_batches(held).combine_chunks()
        held.clear()
        columns = [table.column(i) for i in range(table.num_columns)]
        codes = [(c.fill_null(0) if c.null_count else c).to_numpy().astype(np.int64) for c in columns[:n]]
        task.check(codes)
        weights = columns[n].to_numpy().astype(np.int64) if task.weighted else None
        raw = columns[n + task.weighted :]
        valid = [None if not c.null_count else c.is_valid().to_numpy() for c in raw]
        values = [c.fill_null(0).to_numpy() if c.null_count else c.to_numpy() for c in raw]
        return codes, weights, values, valid

    for batch in batches:
        if batch.num_rows:
            held.append(batch)
        if sum(b.num_rows for b in held) >= task.chunk_rows:
            yield take()
    if held:
        yield take()


def _emit(task: ScanTask, drained: list[tuple[int, tuple]]) -> Iterator[pa.RecordBatch]:
    """Occupied cells as record batches of bounded size."""
    held, rows = [], 0
    for combo_id, (cells, counts, states) in drained:
        held.append((np.full(cells.size, combo_id, np.int64), cells.astype(np.int64), counts, *states))
        rows += cells.size
        if rows >= 1 << 18:
            yield _batch(task, held)
            held, rows = [], 0
    if rows:
        yield _batch(task, held)


def _batch(task: ScanTask, parts: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate(c), type=f.type) for c, f in zip(zip(*parts, strict=True), task.schema, strict=True)], schema=task.schema)


def memory_kernel(task: ScanTask):
    """The scan of one partition. Past the budget (or every ``flush_every`` rows) partial states go out and
    counting starts anew, so memory is bounded and the later sum stays exact."""

    def fresh() -> tuple[list, list, int]:
        made = [CONTAINERS[kind](prod(task.radices[p] for p in c), list(task.kinds)) for c, kind in zip(task.combos, task.kinds_of, strict=True)]
        dynamic = [c for c, kind in zip(made, task.kinds_of, strict=True) if kind != "array"]
        dense = 8 * (1 + len(task.kinds)) * sum(c.entries for c, kind in zip(made, task.kinds_of, strict=True) if kind == "array")
        return made, dynamic, max(task.budget - dense, task.budget // 8)  # one budget for arrays and the others

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (containers, dynamic, left), since = fresh(), 0
        entry = 16 + 8 * len(task.kinds)
        for codes, weights, values, valid in read_chunks(batches, task):
            inputs = [k.inputs(values, valid) for k in task.kinds]
            if weights is not None and inputs:
                inputs = [x * weights if k.kind in ("sum", "sumsq", "count") else x for k, x in zip(task.kinds, inputs, strict=True)]
            for number, (container, cells) in enumerate(zip(containers, cells_of(codes, task.combos, task.radices), strict=True)):
                if task.masks is None:
                    container.add(cells, weights, inputs)
                else:
                    may = _may_count(codes, task, number)
                    container.add(cells[may], None if weights is None else weights[may], [x[may] for x in inputs])
            since += len(codes[0]) if codes else 0
            if (dynamic and sum(c.entries for c in dynamic) * entry > left) or (task.flush_every and since >= task.flush_every):
                yield from _emit(task, [(i, c.drain()) for i, c in zip(task.ids, containers, strict=True)])
                (containers, dynamic, left), since = fresh(), 0
        yield from _emit(task, [(i, c.drain()) for i, c in zip(task.ids, containers, strict=True)])

    return run


def _may_count(codes: list[np.ndarray], task: ScanTask, number: int) -> np.ndarray:
    """Rows of which both subsets of a combination are in its masks."""
    combo, (left, right) = task.combos[number], task.masks[number]  # type: ignore[index]
    (first,), (second,) = cells_of(codes, [combo[:-1]], task.radices), cells_of(codes, [combo[1:]], task.radices)
    return left[first] & right[second]


def canonical_schema(kinds: Sequence[State]) -> tuple[pa.Schema, str]:
    arrow = [("combo_id", pa.int64()), ("cell", pa.int64()), ("cnt", pa.int64())]
    ddl = ["combo_id long", "cell long", "cnt long"]
    for i, k in enumerate(kinds):
        arrow.append((f"s{i}", pa.int64() if k.dtype is np.int64 else pa.float64()))
        ddl.append(f"s{i} {'long' if k.dtype is np.int64 else 'double'}")
    return pa.schema(arrow), ", ".join(ddl)


def merge_partials(partials: DataFrame, kinds: Sequence[State]) -> DataFrame:
    """Sum of the tasks' states; Spark combines them before the shuffle."""
    how = {"sum": F.sum, "sumsq": F.sum, "count": F.sum, "min": F.min, "max": F.max}
    return partials.groupBy("combo_id", "cell").agg(F.sum("cnt").alias("cnt"), *[how[k.kind](f"s{i}").alias(f"s{i}") for i, k in enumerate(kinds)])


def scan_frame(coded: Coded, values: Sequence[str], weight: str | None) -> DataFrame:
    """The columns a kernel reads, in its order."""
    return coded.frame.select(*coded.columns, *([weight] if weight else []), *[f"_v_{v}" for v in values])


def scan_tasks(frame: DataFrame) -> int:
    """Tasks of a scan: four for each core known now, and enough that none reads more than ``TASK_BYTES`` by the optimizer's
    estimate, as a cluster that grows on demand shows few cores at first."""
    size = int(str(frame._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(4 * frame.sparkSession.sparkContext.defaultParallelism, min(MOST_TASKS, -(-size // TASK_BYTES)))


def kept(coded: Coded) -> Coded:
    """The codes as a table in the shared folder, an eighth of the numbers they stand for, so that several scans don't
    discretise and join the source again."""
    return Coded(stage(coded.frame, "codes"), coded.columns, coded.domains, coded.labels)


def single_scan(
    coded: Coded, combos: Sequence[tuple[int, ...]], ids: Sequence[int], *, container: str | Sequence[str] = "array", kinds: Sequence[State] = (), values: Sequence[str] = (),
    weight: str | None = None, budget: int = BUDGET_BYTES, flush_every: int | None = None, chunk_rows: int = CHUNK_ROWS, merge: bool = True,
    masks: Sequence[tuple[np.ndarray, np.ndarray]] | None = None, tasks: int | None = None,
) -> DataFrame:
    """M-20, M-21, M-22: all combinations in one scan. ``container`` is one kind, or one for each combination.

    Every task emits its occupied cells once, so input partitions are taken together to at most ``tasks`` (by default
    ``scan_tasks``): what is shuffled then grows much slower than the table."""
    ship(coded.frame.sparkSession)
    kinds_of = container if isinstance(container, str) else tuple(container)
    radices = tuple(coded.radices)
    entry = 8 * (1 + len(kinds))
    dense = 0
    for combo, kind in zip(combos, repeat(container, len(combos)) if isinstance(container, str) else kinds_of, strict=True):
        cells = prod(radices[p] for p in combo)
        if cells >= 1 << 62:
            raise SpecError("cells of a combination exceed 64-bit numbers")
        dense += cells * entry if kind == "array" else 0
    if dense > budget:
        raise SpecError(f"arrays of {dense} bytes exceed the budget of {budget}; use hash containers or several scans")
    schema, ddl = canonical_schema(kinds)
    task = ScanTask(combos, ids, radices, kinds_of, tuple(kinds), len(values), weight is not None, budget, chunk_rows, flush_every, None if masks is None else tuple(masks), schema, coded.labels)
    frame = scan_frame(coded, values, weight)
    partials = frame.coalesce(tasks or scan_tasks(frame)).mapInArrow(memory_kernel(task), ddl)
    return merge_partials(partials, kinds) if merge else partials


def multi_scan(coded: Coded, combos: Sequence[tuple[int, ...]], ids: Sequence[int], *, passes: Sequence[Sequence[int]] | None = None, p: int | None = None, container: str | Sequence[str] = "array", staged: bool = False, encode_once: bool = True, **options) -> DataFrame:
    """M-23: several scans, each for ``p`` combinations or for the index lists of ``passes``.

    The codes are kept as a table first, unless there is one scan only. ``staged=True`` runs the scans one after another and
    keeps each result in the shared folder, which bounds memory strictly and lets a failed pass be redone alone; otherwise
    Spark may run them together."""
    if passes is None:
        if not p or p < 1:
            raise SpecError("either p or passes is needed")
        passes = [range(i, min(i + p, len(combos))) for i in range(0, len(combos), p)]
    frames = []
    if len(passes) > 1 and encode_once:
        coded = kept(coded)
    for number, chosen in enumerate(passes):
        kinds_of = container if isinstance(container, str) else [container[i] for i in chosen]
        run = slice(chosen.start, chosen.stop) if isinstance(chosen, range) and chosen.step == 1 else None
        mine = (combos[run], ids[run]) if run else ([combos[i] for i in chosen], [ids[i] for i in chosen])
        frame = single_scan(coded, *mine, container=kinds_of, **options).withColumn("pass", F.lit(number))
        frames.append(stage(frame, f"pass-{number}") if staged else frame)
    whole = frames[0]
    for frame in frames[1:]:
        whole = whole.unionByName(frame)
    return whole


def chunked_groups(coded: Coded, combos: Sequence[tuple[int, ...]], ids: Sequence[int], *, chunk_rows: int, container: str = "hash", **options) -> DataFrame:
    """B-10: the data in chunks of rows, a full result for each chunk, and their merge."""
    return single_scan(coded, combos, ids, container=container, flush_every=chunk_rows, chunk_rows=chunk_rows, **options)


def sliced_scan(coded: Coded, combos: Sequence[tuple[int, ...]], ids: Sequence[int], *, slices: int, container: str | Sequence[str] = "array", budget: int = BUDGET_BYTES) -> DataFrame:
    """M-20 and M-21 with the work dealt by combinations: each task counts a slice of them over all rows, so its cells are
    final and nothing is merged. Counts only.

    Rows travel as blocks of packed codes, one, two or four bytes each, once for every slice. This pays where results
    outweigh codes (many combinations of many cells over few rows); ``single_scan`` deals by rows and fits large tables."""
    ship(coded.frame.sparkSession)
    radices = tuple(coded.radices)
    if any(prod(radices[p] for p in c) >= 1 << 62 for c in combos):
        raise SpecError("cells of a combination exceed 64-bit numbers")
    kinds_of = (container,) * len(combos) if isinstance(container, str) else tuple(container)
    schema, ddl = canonical_schema(())
    packed = np.uint8 if max(radices, default=1) <= 256 else np.uint16 if max(radices) <= 65536 else np.uint32
    weights = [8 * prod(radices[p] for p in c) if kind == "array" else 0 for c, kind in zip(combos, kinds_of, strict=True)]
    if weights and max(weights) > budget:
        raise SpecError(f"an array of {max(weights)} bytes exceeds the budget of {budget}; use hash containers")
    quota = max(1, -(-len(combos) // max(1, slices)))
    bounds, dense = [0], 0
    for i, weight in enumerate(weights):
        if i - bounds[-1] >= quota or dense + weight > budget:  # as many slices as asked, or more to keep the budget
            bounds.append(i)
            dense = 0
        dense += weight
    bounds.append(len(combos))
    tasks = [ScanTask(combos[a:b], ids[a:b], radices, kinds_of[a:b], budget=budget, schema=schema) for a, b in zip(bounds, bounds[1:], strict=False)]
    slices = len(tasks)
    n = len(radices)
    whole = ScanTask((), (), radices, (), labels=coded.labels)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for codes, _, _, _ in read_chunks(batches, whole):
            block = np.stack([c.astype(packed) for c in codes])
            yield pa.RecordBatch.from_arrays([pa.array([block.tobytes()], pa.binary())], names=["block"])

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, containers, used = None, [], set()
        for batch in batches:
            for number, block in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if number != current:
                    if current is not None:
                        yield from _emit(tasks[current], [(i, c.drain()) for i, c in zip(tasks[current].ids, containers, strict=True)])
                    current = number
                    own = tasks[number]
                    used = {p for c in own.combos for p in c}
                    containers = [CONTAINERS[kind](prod(radices[p] for p in c), []) for c, kind in zip(own.combos, own.container, strict=True)]
                rows = np.frombuffer(block.as_buffer(), packed).reshape(n, -1)
                codes = [rows[i].astype(np.int64) if i in used else rows[i] for i in range(n)]
                for target, cells in zip(containers, cells_of(codes, tasks[number].combos, radices), strict=True):
                    target.add(cells, None, [])
        if current is not None:
            yield from _emit(tasks[current], [(i, c.drain()) for i, c in zip(tasks[current].ids, containers, strict=True)])

    blocks = scan_frame(coded, (), None).mapInArrow(pack, "block binary")
    dealt = blocks.select(F.explode(F.sequence(F.lit(0), F.lit(slices - 1))).alias("slice"), "block")
    dealt = dealt.repartitionById(slices, F.col("slice")) if hasattr(dealt, "repartitionById") else dealt.repartition(slices, "slice")
    return dealt.sortWithinPartitions("slice").mapInArrow(count, ddl)
