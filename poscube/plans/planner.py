"""Passes of a budgeted shared scan: which views are held in full, and which subtrees wait for a later pass.

The tree is filled from the left: the cheapest buffers stay, subtrees with the largest buffers are made incomplete
first and keep one chunk each, through which their partial results leave for partitions on disk.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations

from ..spec import Shape
from .lattice import Tree, View, chunk_units, first_missing_tree, gid, prefix_length, view_cells, view_name, views


class BudgetTooSmall(ValueError):
    """Raised with the least budget that would do."""


@dataclass(frozen=True)
class PassPlan:
    """One scan of `root`: views held in full, roots of incomplete subtrees, units of both with the root's chunk."""

    root: View
    working: tuple[View, ...]
    incomplete: tuple[View, ...]
    units: int


def _need(tree: Tree, root: View, kept: list[View], left: list[View], all_units: str) -> int:
    chunk = lambda v: chunk_units(v, tree.shape) if v else tree.units(v, all_units)
    return chunk_units(root, tree.shape) + sum(tree.units(v, all_units) for c in kept for v in tree.subtree(c)) + sum(chunk(v) for v in left)


def floor_units(tree: Tree, root: View | None = None, all_units: str = "chunk") -> int:
    """The root's chunk and one chunk for each of its children."""
    root = tree.root if root is None else root
    return _need(tree, root, [], tree.children(root), all_units)


def allocate(tree: Tree, memory_units: int, root: View | None = None, policy: str = "largest_view_first", all_units: str = "chunk") -> PassPlan:
    """Chooses the incomplete subtrees of one pass over `root`.

    `largest_view_first` gives up subtrees by need, the largest first, until the rest fits; `exhaustive` takes the choice with the fewest
    incomplete subtrees and, among those, the least work left over.
    """
    root = tree.root if root is None else root
    children = sorted(tree.children(root), key=lambda c: (sum(tree.units(v, all_units) for v in tree.subtree(c)), c))
    least = floor_units(tree, root, all_units)
    if memory_units < least:
        raise BudgetTooSmall(f"a scan of {view_name(root, tree.shape)} needs {least} units at least; {memory_units} are given")
    if policy == "exhaustive":
        ways = [(k, [c for i, c in enumerate(children) if i not in out], [children[i] for i in out]) for k in range(len(children) + 1) for out in combinations(range(len(children)), k)]
        fitting = [w for w in ways if _need(tree, root, w[1], w[2], all_units) <= memory_units]
        _, kept, left = min(fitting, key=lambda w: (w[0], sum(view_cells(v, tree.shape) for v in w[2]), w[2]))
    elif policy == "largest_view_first":
        kept, left = list(children), []
        while _need(tree, root, kept, left, all_units) > memory_units:
            left.append(kept.pop())
    else:
        raise ValueError(f"unknown policy {policy}")
    working = tuple(v for c in kept for v in tree.subtree(c))
    return PassPlan(root, working, tuple(left), _need(tree, root, kept, left, all_units))


def passes(tree: Tree, memory_units: int, policy: str = "largest_view_first", all_units: str = "chunk") -> list[PassPlan]:
    """All passes: the first scans the base, each further one an incomplete root."""
    todo, done = [tree.root], []
    while todo:
        plan = allocate(tree, memory_units, todo.pop(0), policy, all_units)
        done.append(plan)
        todo += [v for v in plan.incomplete if tree.children(v)]
    return done


def staircase(shape: Shape, budgets: list[int], all_units: str = "scalar") -> list[tuple[int, int | None, int | None]]:
    """(budget, incomplete subtrees of the first pass, passes); None under the least budget."""
    tree = first_missing_tree(shape)
    rows: list[tuple[int, int | None, int | None]] = []
    for budget in budgets:
        try:
            plans = passes(tree, budget, all_units=all_units)
            rows.append((budget, len(plans[0].incomplete), len(plans)))
        except BudgetTooSmall:
            rows.append((budget, None, None))
    return rows


def regimes(shape: Shape, all_units: str = "scalar") -> list[int]:
    """Least budgets for 0, 1, 2, .. incomplete subtrees, the last being the least of all."""
    tree = first_missing_tree(shape)
    children = sorted(tree.children(tree.root), key=lambda c: (sum(tree.units(v, all_units) for v in tree.subtree(c)), c))
    return [_need(tree, tree.root, children[: len(children) - k], children[len(children) - k :], all_units) for k in range(len(children) + 1)]


def partial_partitions(view: View, shape: Shape, memory_units: int) -> int:
    """Partitions, by ranges of the slowest dimension, into which the partial results of an incomplete view go."""
    return max(1, min(-(-view_cells(view, shape) // max(1, memory_units)), shape.chunks[view[-1]] if view else 1))


def plan_load_partitions(shape: Shape, element_bytes: int, memory_bytes: int) -> list[tuple[int, int]]:
    """Ranges of chunks (first, after the last), each of which fits the memory when built in full."""
    total = 1
    for c in shape.chunks:
        total *= c
    parts = max(1, min(total, -(-shape.cells * element_bytes // memory_bytes)))
    return [(total * i // parts, total * (i + 1) // parts) for i in range(parts)]


def load_cost(shape: Shape, element_bytes: int, memory_bytes: int, tuples: int, tuple_bytes: int, hybrid: bool = False) -> int:
    """Bytes read and written by a partitioned load; hybrid keeps the first partition in memory."""
    parts = len(plan_load_partitions(shape, element_bytes, memory_bytes))
    rewritten = 0 if parts == 1 else tuples * tuple_bytes * (parts - 1 if hybrid else parts) // parts
    return tuples * tuple_bytes + 2 * rewritten + tuples * (element_bytes + 4)


def explain_rows(shape: Shape, memory_units: int | None = None, all_units: str = "scalar") -> list[tuple]:
    """(gid, view, parent, depth, prefix_len, units, pass, mode) of every view."""
    tree = first_missing_tree(shape)
    plans = passes(tree, memory_units if memory_units is not None else tree.total(all_units), all_units=all_units)
    rows = []
    for v in views(tree.order):
        up = tree.parent.get(v)
        number = next((i for i, p in enumerate(plans, 1) if v in p.working or v in p.incomplete), 1)
        mode = "scan" if up is None else "spill" if any(v in p.incomplete for p in plans) else "buffer"
        rows.append((gid(v, shape.n), view_name(v, shape), view_name(up, shape) if up is not None else None, shape.n - len(v), prefix_length(v, up) if up is not None else None, tree.units(v, all_units), number, mode))
    return rows
