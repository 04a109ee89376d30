"""The shared scan of one task: chunks of a sorted array feed the buffers of all views at once.

A view X is its parent without the parent's (p+1)-th dimension. Its open block is told by the chunk digits of the parent's
dimensions behind that one, and spans the full sizes of the p before it: exactly the buffer the memory rule charges. When those
digits change, the block is complete: its chunks, in X's own order, are written and handed on to X's children, and the buffer is used again. A view without
such digits is complete at the end only. Missing chunks need no visit: any jump of the digits completes what lies before it.

Rows of one cell, which partial results of an earlier pass may have, are added up as they come in. A cell whose facts have no measure has a least value above its greatest
one while it is in a buffer, and nulls outside. Rows without facts are cells of an array laid out in full: they are visited and put nothing out.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from ..plans.lattice import Tree, View, chunk_units, gid, prefix_length
from ..spec import Shape

FINAL, PARTIAL, STATISTICS = 0, 1, 2
RESULT = "kind int, gid long, a long, s long, n long, mn long, mx long"
_MOST, _LEAST = np.iinfo(np.int64).max, np.iinfo(np.int64).min
_ROWS = 1 << 16
#: Sums of absolute values from which a 64-bit sum could pass its range.
_TOO_MUCH = 9.2e18

Cells = tuple[dict[int, np.ndarray], list[np.ndarray]]


@dataclass(frozen=True)
class ScanPlan:
    """Views to hold in full, views to hold in full but only for this task's share, and views that leave in partial chunks."""

    tree: Tree
    root: View
    working: frozenset[View]
    shares: frozenset[View]
    spilled: frozenset[View]


class _Out:
    def __init__(self) -> None:
        self.pieces: list[tuple[int, int, np.ndarray, list[np.ndarray]]] = []
        self.rows = 0

    def add(self, kind: int, number: int, address: np.ndarray, state: list[np.ndarray]) -> None:
        if len(address):
            self.pieces.append((kind, number, address, state))
            self.rows += len(address)

    def batch(self) -> pa.RecordBatch:
        lengths = [len(p[2]) for p in self.pieces]
        columns = [np.repeat(np.array([p[0] for p in self.pieces], np.int32), lengths), np.repeat(np.array([p[1] for p in self.pieces], np.int64), lengths), np.concatenate([p[2] for p in self.pieces]), *(np.concatenate([p[3][k] for p in self.pieces]) for k in range(4))]
        self.pieces, self.rows = [], 0
        without = columns[5] > columns[6]
        return pa.RecordBatch.from_arrays([*(pa.array(c) for c in columns[:5]), *(pa.array(c, mask=without) for c in columns[5:])], ["kind", "gid", "a", "s", "n", "mn", "mx"])


def _timed_fold(spent: list[int], into: list[np.ndarray], where: np.ndarray, state: list[np.ndarray]) -> None:
    began = time.perf_counter_ns()
    _fold(into, where, state)
    spent[0] += time.perf_counter_ns() - began


def merged_cells(ordinal: np.ndarray, address: np.ndarray, state: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Rows of one cell, which stand side by side, as one."""
    first = np.flatnonzero(np.concatenate([[True], address[1:] != address[:-1]])) if len(address) else np.zeros(0, np.int64)
    if len(first) == len(address):
        return ordinal, address, state
    return ordinal[first], address[first], [f.reduceat(x, first) for f, x in zip((np.add, np.add, np.minimum, np.maximum), state, strict=True)]


class _View:
    def __init__(self, view: View, parent: View, plan: ScanPlan, out: _Out, live: list[int], spent: list[int]) -> None:
        shape = plan.tree.shape
        self.view, self.shape, self.out, self.live, self.spent = view, shape, out, live, spent
        self.gid = gid(view, shape.n)
        self.p = prefix_length(view, parent)
        self.spills, self.shares = view in plan.spilled, view in plan.shares
        self.collapsed = sum(shape.sizes[d] * shape.strides[d] for d in range(shape.n) if d not in view)
        spans = [shape.sizes[d] if i < self.p else shape.extents[d] for i, d in enumerate(view)]
        self.places = [int(np.prod(spans[:i], dtype=np.int64)) for i in range(len(view))]
        self.spans, self.units = spans, int(np.prod(spans, dtype=np.int64))
        self.key: tuple[int, ...] | None = None
        self.state: list[np.ndarray] = []
        inner = self.spills or self.shares
        self.children = [] if inner else [_View(c, view, plan, out, live, spent) for c in plan.tree.children(view) if c in plan.working or c in plan.spilled or c in plan.shares]

    def address(self, positions: dict[int, np.ndarray], count: int) -> np.ndarray:
        out = np.full(count, self.collapsed, np.int64)
        for d in self.view:
            out += positions[d].astype(np.int64) * self.shape.strides[d]
        return out

    def consume(self, digits: dict[int, int], cells: Cells) -> None:
        """Folds one chunk of the parent in."""
        positions, state = cells
        if self.spills:
            address, where = np.unique(self.address(positions, len(state[0])), return_inverse=True)
            folded = _empty(len(address))
            _timed_fold(self.spent, folded, where, state)
            self.out.add(PARTIAL, self.gid, address, folded)
            return
        key = tuple(digits[d] for d in self.view[self.p :])
        if key != self.key:
            self.retire()
            self.key = key
        if not self.state:
            self.state = _empty(self.units)
            self.live[0] += self.units
            self.live[1] = max(self.live)
        began = time.perf_counter_ns()
        flat = np.zeros(len(state[0]), np.int64)
        for i, d in enumerate(self.view):
            flat += (positions[d] - (0 if i < self.p else digits[d] * self.shape.extents[d])) * self.places[i]
        self.spent[1] += time.perf_counter_ns() - began
        _timed_fold(self.spent, self.state, flat, state)

    def retire(self) -> None:
        """Writes the open block and feeds the children with its chunks."""
        if self.key is None:
            return
        at = np.flatnonzero(self.state[1])
        state = [x[at] for x in self.state]
        positions = {d: at // self.places[i] % self.spans[i] + (0 if i < self.p else self.key[i - self.p] * self.shape.extents[d]) for i, d in enumerate(self.view)}
        self.state[0][at] = 0
        self.state[1][at] = 0
        self.state[2][at] = _MOST
        self.state[3][at] = _LEAST
        self.key = None
        ordinal, place = np.zeros(len(at), np.int64), 1
        for d in self.view:
            ordinal += positions[d] // self.shape.extents[d] * place
            place *= self.shape.chunks[d]
        order = np.argsort(ordinal, kind="stable")
        positions, state, ordinal = {d: x[order] for d, x in positions.items()}, [x[order] for x in state], ordinal[order]
        self.out.add(PARTIAL if self.shares else FINAL, self.gid, self.address(positions, len(at)), state)
        if self.children:
            for chunk in _chunks(self.view, self.shape, positions, state, ordinal):
                for child in self.children:
                    child.consume(*chunk)

    def flush(self) -> None:
        """From the root down: what a view still holds goes to its children before they let go."""
        if not self.spills:
            self.retire()
        for child in self.children:
            child.flush()


def _empty(size: int) -> list[np.ndarray]:
    return [np.zeros(size, np.int64), np.zeros(size, np.int64), np.full(size, _MOST), np.full(size, _LEAST)]


def _fold(into: list[np.ndarray], where: np.ndarray, state: list[np.ndarray]) -> None:
    np.add.at(into[0], where, state[0])
    np.add.at(into[1], where, state[1])
    np.minimum.at(into[2], where, state[2])
    np.maximum.at(into[3], where, state[3])


def _chunks(view: View, shape: Shape, positions: dict[int, np.ndarray], state: list[np.ndarray], ordinal: np.ndarray) -> Iterator[tuple[dict[int, int], Cells]]:
    bounds = np.flatnonzero(np.diff(ordinal, prepend=-1))
    for lo, hi in zip(bounds, np.append(bounds[1:], len(ordinal)), strict=True):
        own = {d: x[lo:hi] for d, x in positions.items()}
        yield {d: int(own[d][0]) // shape.extents[d] for d in view}, (own, [x[lo:hi] for x in state])


def scan_kernel(plan: ScanPlan) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """For mapInArrow over rows (ordinal, a, s, n, mn, mx) in order of ordinal. Null least and greatest values stand for facts without measure."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shape, root = plan.tree.shape, plan.root
        out, live = _Out(), [chunk_units(root, shape), 0]
        spent, mass = [0, 0, 0], 0.0  # nanoseconds of folding, of conversion of offsets and in all
        nodes = [_View(c, root, plan, out, live, spent) for c in plan.tree.children(root) if c in plan.working or c in plan.spilled or c in plan.shares]
        number, visited = gid(root, shape.n), 0
        held: list[np.ndarray] | None = None
        scanned = False

        def feed(rows: list[np.ndarray]) -> None:
            nonlocal visited, mass
            began = time.perf_counter_ns()
            visited += len(rows[0])
            mass += float(np.abs(rows[2].astype(np.float64)).sum())
            if mass >= _TOO_MUCH:
                raise OverflowError("sums may pass the range of 64 bits: use a coarser unit of the measure")
            ordinal, address, state = merged_cells(rows[0], rows[1], rows[2:])
            positions = {d: address // shape.strides[d] % (shape.sizes[d] + 1) for d in root}
            spent[1] += time.perf_counter_ns() - began
            there = slice(None) if state[1].all() else np.flatnonzero(state[1])
            out.add(FINAL, number, address[there], [x[there] for x in state])
            for chunk in _chunks(root, shape, positions, state, ordinal):
                for node in nodes:
                    node.consume(*chunk)
            spent[2] += time.perf_counter_ns() - began

        for batch in batches:
            if not batch.num_rows:
                continue
            scanned = True
            fills = (0, 0, 0, 0, _MOST, _LEAST)
            rows = [(c.fill_null(f) if c.null_count else c).to_numpy(zero_copy_only=False) for c, f in zip(batch.columns, fills, strict=True)]
            if held is not None:  # a chunk may go on in the next batch
                rows = [np.concatenate(x) for x in zip(held, rows, strict=True)]
            last = int(np.searchsorted(rows[0], rows[0][-1]))
            held = [x[last:] for x in rows]
            if last:
                feed([x[:last] for x in rows])
            if out.rows >= _ROWS:
                yield out.batch()
        if held is not None:
            feed(held)
        for node in nodes:
            node.flush()
        if scanned:
            out.add(STATISTICS, -1, np.array([max(live)]), [np.array([visited]), np.array([spent[2]]), np.array([spent[0]]), np.array([max(spent[:2])])])
            out.add(STATISTICS, -2, np.array([0]), [np.array([visited]), np.array([0]), np.array([spent[1]]), np.array([max(spent[:2])])])
        if out.rows:
            yield out.batch()

    return run
