"""Containers for the groups of one combination inside a task (M-20 to M-22).

A container takes cells (one number for each row) with the rows' values, and gives back occupied cells with
their states, which are counts and, for each asked state, a sum, minimum, maximum or count.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

#: A state: what is kept (``sum``, ``sumsq``, ``min``, ``max``, ``count``) of which value column.
_UFUNC = {"sum": np.add, "sumsq": np.add, "count": np.add, "min": np.minimum, "max": np.maximum}


@dataclass(frozen=True)
class State:
    kind: str
    column: int
    integral: bool

    @property
    def dtype(self):
        return np.int64 if self.kind == "count" or (self.integral and self.kind != "sumsq") else np.float64

    @property
    def neutral(self):
        if self.kind in ("sum", "sumsq", "count"):
            return 0
        if self.dtype is np.int64:
            edge = np.iinfo(np.int64)
            return edge.max if self.kind == "min" else edge.min
        return np.inf if self.kind == "min" else -np.inf

    def inputs(self, values: list[np.ndarray], valid: list[np.ndarray | None]) -> np.ndarray:
        """What each row adds: its value, or the neutral element for NULL."""
        x, ok = values[self.column], valid[self.column]
        if self.kind == "count":
            return np.ones(len(x), np.int64) if ok is None else ok.astype(np.int64)
        x = x.astype(self.dtype, copy=False)
        if self.kind == "sumsq":
            x = x * x
        return x if ok is None else np.where(ok, x, self.neutral)


def reduce_runs(cells: np.ndarray, counts: np.ndarray | None, states: list[np.ndarray], kinds: list[State]) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Sort and merge equal cells."""
    if counts is None and not states:
        cells = np.sort(cells)
        starts = np.flatnonzero(np.r_[True, cells[1:] != cells[:-1]]) if cells.size else np.empty(0, np.int64)
        return cells[starts], np.diff(np.r_[starts, cells.size]), []
    order = np.argsort(cells, kind="stable")
    cells = cells[order]
    starts = np.flatnonzero(np.r_[True, cells[1:] != cells[:-1]]) if cells.size else np.empty(0, np.int64)
    if not starts.size:
        return cells, np.empty(0, np.int64), [s[:0] for s in states]
    counts = np.diff(np.r_[starts, cells.size]) if counts is None else np.add.reduceat(counts[order], starts)
    return cells[starts], counts, [_UFUNC[k.kind].reduceat(s[order], starts) for s, k in zip(states, kinds, strict=True)]


def _distinct(x: np.ndarray) -> int:
    x = np.sort(x)
    return int(np.count_nonzero(x[1:] != x[:-1])) + min(1, x.size)


class ArrayContainer:
    """One counter for every possible cell: constant access, memory for empty cells."""

    def __init__(self, size: int, kinds: list[State]):
        self.kinds, self.counts = kinds, np.zeros(size, np.int64)
        self.states = [np.full(size, k.neutral, k.dtype) for k in kinds]

    def add(self, cells: np.ndarray, weights: np.ndarray | None, inputs: list[np.ndarray]) -> None:
        _count(self.counts, cells, weights)
        for kind, state, x in zip(self.kinds, self.states, inputs, strict=True):
            _UFUNC[kind.kind].at(state, cells, x)

    def drain(self) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
        cells = np.flatnonzero(self.counts)
        return cells, self.counts[cells], [s[cells] for s in self.states]

    @property
    def entries(self) -> int:
        return self.counts.size


def _count(counts: np.ndarray, at: np.ndarray, weights: np.ndarray | None) -> None:
    """Add the rows to the counters at their places, without a pass over counters that are far more than rows."""
    if weights is not None:
        np.add.at(counts, at, weights)
    elif counts.size > 4 * at.size:
        np.add.at(counts, at, 1)
    else:
        counts += np.bincount(at, minlength=counts.size)


class HashContainer:
    """Occupied cells only, in a hash table with open addressing: a cell is looked for from the place its hash gives on, in
    steps of one, up to a free place. All rows of a chunk probe together; those that miss go on to the next place. The
    table is at most half full; when it has to grow, it gets four places for each cell then known."""

    FREE, LEAST, MOST_START = -1, 64, 4096

    def __init__(self, size: int, kinds: list[State]):
        self.kinds = kinds
        self._allocate(max(self.LEAST, min(self.MOST_START, 1 << (2 * max(1, size) - 1).bit_length())))

    def _allocate(self, places: int) -> None:
        self.cells, self.counts, self.used = np.full(places, self.FREE, np.int64), np.zeros(places, np.int64), 0
        self.states = [np.full(places, k.neutral, k.dtype) for k in self.kinds]
        self.shift = np.uint64(64 - (places.bit_length() - 1))

    def _places(self, wanted: np.ndarray) -> np.ndarray | None:
        """The place of each cell, taking free ones for new cells; None if the table has to grow first."""
        last = self.cells.size - 1
        at = ((wanted.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)
        missed = np.flatnonzero(self.cells[at] != wanted)
        while missed.size:
            here, own = at[missed], wanted[missed]
            free = self.cells[here] == self.FREE
            if free.any():
                taken = _distinct(here[free])
                if 2 * (self.used + taken) > self.cells.size:
                    return None
                self.cells[here[free]] = own[free]  # of several cells at one place the last gets it, the others go on
                self.used += taken
            missed = missed[self.cells[here] != own]
            at[missed] = (at[missed] + 1) & last
            missed = missed[self.cells[at[missed]] != wanted[missed]]
        return at

    def add(self, cells: np.ndarray, weights: np.ndarray | None, inputs: list[np.ndarray]) -> None:
        if weights is None and not inputs and cells.size:  # sorting plain numbers is cheaper than probing for each
            cells, weights, _ = reduce_runs(cells, None, [], [])
        if (at := self._places(cells)) is None:
            self._grow(cells)
            at = self._places(cells)
        _count(self.counts, at, weights)
        for kind, state, x in zip(self.kinds, self.states, inputs, strict=True):
            _UFUNC[kind.kind].at(state, at, x)

    def _grow(self, more: np.ndarray) -> None:
        here = np.flatnonzero(self.counts)
        cells, counts, states = self.cells[here], self.counts[here], [s[here] for s in self.states]
        self._allocate(1 << (4 * _distinct(np.r_[cells, more]) - 1).bit_length())
        at = self._places(cells)
        self.counts[at] = counts
        for state, old in zip(self.states, states, strict=True):
            state[at] = old

    def drain(self) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
        here = np.flatnonzero(self.counts)
        here = here[np.argsort(self.cells[here])]
        return self.cells[here], self.counts[here], [s[here] for s in self.states]

    @property
    def entries(self) -> int:
        return self.cells.size


class RunContainer:
    """Occupied cells only, as sorted runs that are merged when they have doubled."""

    def __init__(self, size: int, kinds: list[State]):
        self.kinds = kinds
        self.runs: list[tuple[np.ndarray, np.ndarray, list[np.ndarray]]] = []
        self.merged = 0

    def add(self, cells: np.ndarray, weights: np.ndarray | None, inputs: list[np.ndarray]) -> None:
        self.runs.append(reduce_runs(cells, weights, inputs, self.kinds))
        if self.entries > 2 * self.merged + 4096:
            self._merge()

    def _merge(self) -> None:
        if len(self.runs) > 1:
            cells, counts = np.concatenate([r[0] for r in self.runs]), np.concatenate([r[1] for r in self.runs])
            states = [np.concatenate([r[2][i] for r in self.runs]) for i in range(len(self.kinds))]
            self.runs = [reduce_runs(cells, counts, states, self.kinds)]
        self.merged = self.entries

    def drain(self) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
        self._merge()
        if self.runs:
            return self.runs[0]
        return np.empty(0, np.int64), np.empty(0, np.int64), [np.empty(0, k.dtype) for k in self.kinds]

    @property
    def entries(self) -> int:
        return sum(r[0].size for r in self.runs)


class TreeContainer(RunContainer):
    """An ordered container: cells are found by binary search, new ones put in their place. Always in order."""

    def add(self, cells: np.ndarray, weights: np.ndarray | None, inputs: list[np.ndarray]) -> None:
        new, counts, states = reduce_runs(cells, weights, inputs, self.kinds)
        if not self.runs or not self.runs[0][0].size:
            self.runs = [(new, counts, states)]
            return
        own, own_counts, own_states = self.runs[0]
        at = np.searchsorted(own, new)
        here = (at < own.size) & (own[np.minimum(at, own.size - 1)] == new)
        own_counts[at[here]] += counts[here]
        for kind, mine, theirs in zip(self.kinds, own_states, states, strict=True):
            mine[at[here]] = _UFUNC[kind.kind](mine[at[here]], theirs[here])
        if not here.all():
            put = ~here
            own_states = [np.insert(m, at[put], t[put]) for m, t in zip(own_states, states, strict=True)]
            self.runs = [(np.insert(own, at[put], new[put]), np.insert(own_counts, at[put], counts[put]), own_states)]


CONTAINERS = {"array": ArrayContainer, "hash": HashContainer, "runs": RunContainer, "tree": TreeContainer}
