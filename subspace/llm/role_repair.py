"""Chat formatting: repair a conversation's roles at least cost, then render it.

A legal conversation opens with a system or a user turn, lets user and assistant alternate, and ends
with an assistant turn. Each turn of the input keeps its role or gets another (``RELABEL``), and then
either follows the last one legally, is merged into it (``MERGE``, same role), or has one empty turn
put before it (``INSERT``). Dynamic programming over the automaton's states finds the cheapest way; of
equally cheap ways the one whose sequence of roles comes first (system, user, assistant) is taken,
and a merge before an insertion.

The step costs form a (minimum, plus) matrix over the four states, and a run of turns the product of its
matrices. So a conversation needs no task of its own: turns are range-partitioned and sorted, the
two runs at the ends of each partition report their matrices, the driver joins those of conversations
that cross partitions (two small matrices a partition, whatever the length of the conversation), and
a second pass walks every run with its known first and last state. A turn is one row of the
result, rendered as a fragment; fragments in order are the conversation.

Defined cases: roles are compared trimmed and in lower case; null and unknown roles fit nothing and
are always relabelled. A null text is empty. Rows with null ``conv_id`` are one conversation. Turns go
by ``turn`` (nulls first), then role and text, so repeated rows are repeated turns. An empty table
gives no rows. Extra columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subspace.llm.arrow_rows import RowBuffer
from subspace.runtime import shared_dir, ship

MERGE, INSERT, RELABEL = 1, 2, 3
ROLES = ("system", "user", "assistant")
# States: 0 before the first turn, then 1 + index of the role of the last turn.
START, SYSTEM, USER, ASSISTANT = range(4)
LEGAL = {(START, SYSTEM), (START, USER), (SYSTEM, USER), (USER, ASSISTANT), (ASSISTANT, USER)}
STATES = 4
FAR = 1 << 50
OPEN, CLOSE = "<|im_start|>", "<|im_end|>\n"


def _step(state: int, label: int) -> tuple[int, str, int]:
    """Cost, way and inserted state (or 0) of a turn with this label after a state."""
    if (state, label) in LEGAL:
        return 0, "step", 0
    ways = []
    if state == label:
        ways.append((MERGE, "merge", 0))
    ways += [(INSERT, "insert", between) for between in (SYSTEM, USER, ASSISTANT) if (state, between) in LEGAL and (between, label) in LEGAL]
    return min(ways, key=lambda w: w[0]) if ways else (FAR, "none", 0)


_WAYS = {(q, x): _step(q, x) for q in range(STATES) for x in (SYSTEM, USER, ASSISTANT)}
#: Costs of a turn by its own role (0: unknown), from state to state.
COSTS = [[[FAR if x == START else min(FAR, _WAYS[q, x][0] + (RELABEL if x != own else 0)) for x in range(STATES)] for q in range(STATES)] for own in range(STATES)]
#: What it costs to end in a state: nothing, or an empty assistant turn.
ENDING = [0 if q in (START, ASSISTANT) else INSERT if (q, ASSISTANT) in LEGAL else 2 * INSERT for q in range(STATES)]


def role_number(role: str | None) -> int:
    name = (role or "").strip().lower()
    return ROLES.index(name) + 1 if name in ROLES else 0


def _to_go(owns: list[int], after: list[int]) -> list[list[int]]:
    """For each place of a run the least cost from each state to its end, ``after`` being what follows."""
    table = [after]
    for own in reversed(owns):
        last, cost = table[-1], COSTS[own]
        table.append([min(cost[q][x] + last[x] for x in range(STATES)) for q in range(STATES)])
    return table[::-1]


def walk(owns: list[int], entry: int, after: list[int]) -> list[int]:
    """The states after each turn of a run on the cheapest way, the first in order of equally cheap ones."""
    table, states, state = _to_go(owns, after), [], entry
    for place, own in enumerate(owns):
        rest = table[place + 1]
        state = min(range(STATES), key=lambda x: (COSTS[own][state][x] + rest[x], x))  # noqa: B023
        states.append(state)
    return states


def summary(owns: list[int]) -> tuple[list[int], list[int]]:
    """Of a run, from state to state (16 values each): the least cost, and the rank of that way among the
    ways from the same state, in order of their states."""
    costs, ranks = [], []
    ends = [[0 if x == q else FAR for x in range(STATES)] for q in range(STATES)]
    totals = [_to_go(owns, end)[0] for end in ends]
    for q in range(STATES):
        costs += [min(FAR, totals[x][q]) for x in range(STATES)]
        ways = [walk(owns, q, ends[x]) if totals[x][q] < FAR else None for x in range(STATES)]
        order = sorted(range(STATES), key=lambda x: (ways[x] is None, ways[x] or []))
        ranks += [order.index(x) for x in range(STATES)]
    return costs, ranks


def join_runs(runs: list[tuple[list[int], list[int]]]) -> list[tuple[int, int | None]]:
    """First and last state of each run of one conversation; the last of the last run is left open."""
    after, tails = ENDING, []
    for costs, _ in reversed(runs):
        tails.append(after)
        after = [min(FAR, *(costs[STATES * q + x] + after[x] for x in range(STATES))) for q in range(STATES)]
    state, found = START, []
    for (costs, ranks), tail in zip(runs, reversed(tails), strict=True):
        end = min(range(STATES), key=lambda x: (costs[STATES * state + x] + tail[x], ranks[STATES * state + x]))  # noqa: B023
        found.append((state, end))
        state = end
    return [*found[:-1], (found[-1][0], None)]


def render(owns: list[int], texts: list[str], entry: int, end: int | None) -> Iterator[tuple[int, bool, str, int, str]]:
    """For each turn of a run: new role, merged or not, inserted roles, cost, fragment."""
    after = ENDING if end is None else [0 if x == end else FAR for x in range(STATES)]
    state = entry
    states = walk(owns, entry, after)
    for place, (own, text, label) in enumerate(zip(owns, texts, states, strict=True)):
        cost, way, between = _WAYS[state, label]
        close = CLOSE if state != START else ""
        inserted = [ROLES[between - 1]] if way == "insert" else []
        if way == "merge":
            fragment = "\n" + text
        else:
            empty = f"{OPEN}{ROLES[between - 1]}\n{CLOSE}" if inserted else ""
            fragment = f"{close}{empty}{OPEN}{ROLES[label - 1]}\n{text}"
        cost += RELABEL * (label != own)
        state = label
        if end is None and place == len(owns) - 1:
            cost += ENDING[state]
            tail = {ASSISTANT: [], USER: ["assistant"], SYSTEM: ["user", "assistant"]}[state]
            fragment += CLOSE + "".join(f"{OPEN}{r}\n{CLOSE}" for r in tail)
            inserted += tail
        yield label, way == "merge", ",".join(inserted), cost, fragment


RESULT = pa.schema([("conv_id", pa.int64()), ("turn", pa.int64()), ("role", pa.string()), ("new_role", pa.string()), ("merged", pa.bool_()), ("inserted", pa.string()), ("cost", pa.int64()), ("fragment", pa.string())])
DDL = "conv_id long, turn long, role string, new_role string, merged boolean, inserted string, cost long, fragment string"


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[list[tuple]]:
    """The runs of rows with one ``conv_id`` of a partition."""
    run: list[tuple] = []
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if run and row[0] != run[-1][0]:
                yield run
                run = []
            run.append(row)
    if run:
        yield run


def _border(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Summaries of the first and the last run of a partition."""
    first = last = None
    for run in _runs(batches):
        ends = (run[0][0], [role_number(r[2]) for r in run])
        first, last = first or ends, ends
    if first is None:
        return
    kept = [(0, *first)] if last is first else [(0, *first), (1, *last)]
    costs, ranks = zip(*(summary(owns) for _, _, owns in kept), strict=True)
    yield pa.RecordBatch.from_arrays(
        [pa.array([TaskContext.get().partitionId()] * len(kept), pa.int64()), pa.array([k[0] for k in kept], pa.int64()), pa.array([k[1] for k in kept], pa.int64()), pa.array(list(costs), pa.list_(pa.int64())), pa.array(list(ranks), pa.list_(pa.int64()))],
        names=["part", "slot", "conv_id", "costs", "ranks"],
    )


def _known_ends(borders: list) -> dict[tuple[int, int], tuple[int, int | None]]:
    """First and last state for the border runs of conversations that lie in several partitions."""
    known: dict[tuple[int, int], tuple[int, int | None]] = {}
    group: list = []
    for row in [*borders, None]:
        if group and (row is None or row["conv_id"] != group[-1]["conv_id"]):
            if len(group) > 1:
                ends = join_runs([(g["costs"], g["ranks"]) for g in group])
                known.update({(g["part"], g["slot"]): e for g, e in zip(group, ends, strict=True)})
            group = []
        if row is not None:
            group.append(row)
    return known


def _repair(known: dict) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, out = TaskContext.get().partitionId(), RowBuffer(RESULT)
        held, place = None, 0

        def emit(turns: list[tuple], ends: tuple[int, int | None]) -> None:
            owns = [role_number(t[2]) for t in turns]
            for turn, (label, merged, inserted, cost, fragment) in zip(turns, render(owns, [t[3] or "" for t in turns], *ends), strict=True):
                out.add((turn[0], turn[1], turn[2], ROLES[label - 1], merged, inserted, cost, fragment), len(fragment) + 64)

        for turns in _runs(batches):
            if held is not None:
                emit(held, known.get((part, 0), (START, None)) if place == 1 else (START, None))
                if out.full:
                    yield out.take()
            held, place = turns, place + 1
        if held is not None:
            emit(held, known.get((part, 0 if place == 1 else 1), (START, None)))
        if out.bytes:
            yield out.take()

    return run


def repair_conversations(turns: DataFrame) -> DataFrame:
    """One row for each row of ``conv_id, turn, role, text``: its new role, whether it was merged into the turn
    before, which empty turns were put in (before it, or behind the last turn), the cost, and the rendered fragment."""
    spark = turns.sparkSession
    ship(spark)
    shared_dir(spark)
    rows = turns.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text")
    order = ["conv_id", "turn", "role", "text"]  # one key for both, so that the order goes on across partitions
    dealt = rows.repartitionByRange(*order).sortWithinPartitions(*order).checkpoint()
    borders = dealt.mapInArrow(_border, "part long, slot long, conv_id long, costs array<long>, ranks array<long>").collect()  # two rows a partition
    return dealt.mapInArrow(_repair(_known_ends(sorted(borders, key=lambda r: (r["part"], r["slot"])))), DDL)


def op9_role_repair(spark, sf_dir: str) -> DataFrame:
    """Every turn of ``conversations`` after the repair of its conversation."""
    return repair_conversations(spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text"))
