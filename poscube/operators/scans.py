"""Shared-scan cubes: every view from one pass over the array, or from as many as the memory asks for.

A pass sorts the cells of its root by chunk in scan order. Few cells go through one task. More of them are cut into
slabs of the slowest dimension, which are dealt out by contiguous ranges of about equal weight: all views that hold this dimension are finished inside their task, and only the view
without it leaves as partial sums. A slab that is too heavy for one task is cut along the next dimension as well, which leaves one more view of its cells in parts. Partial
results, and those of incomplete subtrees of a budget, go by ranges of their view's slowest dimension to a further pass, which adds them up as it scans.

No task holds more than its budget: TASK_UNITS where none is given.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import chunk_digit_expr, ordinal_expr
from ..lineage import staged
from ..plans.lattice import Tree, View, chunk_units, first_missing_tree, gid, view_cells
from ..plans.planner import PassPlan, allocate, floor_units, partial_partitions
from ..spec import Shape
from .encode import STATE, merged_state
from .kernel import FINAL, PARTIAL, RESULT, STATISTICS, ScanPlan, scan_kernel

#: Roots of at most so many valid cells are scanned in one task.
SINGLE_TASK_CELLS = 1 << 22
#: Units that a task may hold when no budget is given; a unit takes UNIT_BYTES.
TASK_UNITS, UNIT_BYTES = 1 << 24, 32
#: A slab is cut again if it has so many cells, and this many times those of an even task.
HEAVY_CELLS, HEAVY = 1 << 20, 2.0


@dataclass
class Scanned:
    """cells: (a, state) of all views. passes, peak units of any task and cells visited are those of the run, shares those of the kernels' time."""

    cells: DataFrame
    passes: list[PassPlan]
    peak_units: int
    visited: int
    shares: dict[str, float] = field(default_factory=dict)


def _pass(cells: DataFrame, tree: Tree, plan: PassPlan, cut_dims: int, memory_units: int) -> tuple[DataFrame, list[View]]:
    """One scan, in tasks that share no member of the root's last `cut_dims` dimensions; its rows by kind, and the views that come out in parts."""
    root, shape = plan.root, tree.shape
    spilled, working = set(plan.incomplete), set(plan.working)
    shares: set[View] = set()
    parted = [tuple(d for d in root if d != gone) for gone in root[len(root) - cut_dims :]]
    parted = [v for v in parted if v in working]
    for v in parted:
        working -= set(tree.subtree(v))
    held = chunk_units(root, shape) + sum(tree.units(v) for v in working)
    for v in sorted(parted, key=tree.units):
        if held + tree.units(v) <= memory_units:
            shares.add(v)
            held += tree.units(v)
        else:
            spilled.add(v)
    a = F.col("a")
    rows = cells.select(ordinal_expr(a, root, shape).alias("ordinal"), "a", *STATE)
    if cut_dims:
        tasks = max(int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions")), partial_partitions(root, shape, memory_units))
        rows = rows.repartitionByRange(tasks, *[chunk_digit_expr(a, d, shape) for d in reversed(root[len(root) - cut_dims :])])
    else:
        rows = rows.coalesce(1)
    scan = ScanPlan(tree, root, frozenset(working), frozenset(shares), frozenset(spilled))
    return staged(rows.sortWithinPartitions("ordinal", "a").mapInArrow(scan_kernel(scan), RESULT)), sorted(shares | spilled)


def _heavy_slabs(rows: DataFrame, root: View, shape: Shape, heavy_cells: int, heavy: float) -> list[int]:
    """Chunk digits of the slowest dimension whose cells are too many for one task; with HEAVY at most half as many as there are tasks."""
    weights = rows.groupBy(chunk_digit_expr(F.col("a"), root[-1], shape).alias("digit")).agg(F.count(F.lit(1)).alias("cells"))
    tasks = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    whole = F.broadcast(rows.agg(F.count(F.lit(1)).alias("whole")))
    least = F.greatest(F.lit(float(heavy_cells)), F.lit(heavy) * F.col("whole") / F.lit(tasks))
    return [r["digit"] for r in weights.join(whole).filter(F.col("cells") > least).select("digit").collect()]


def _asked(tree: Tree, asked: Sequence[View]) -> Tree:
    """The part of a tree that leads to the views asked for."""
    needed = {tuple(d for d in tree.order if d in v) for v in asked}
    for v in list(needed):
        while v in tree.parent:
            v = tree.parent[v]
            needed.add(v)
    return Tree(tree.order, tree.shape, {v: p for v, p in tree.parent.items() if v in needed})


def scan_cube(cells: DataFrame, shape: Shape, order: Sequence[int] | None = None, memory_units: int | None = None, slabs: bool | None = None, policy: str = "largest_view_first", views: Sequence[View] | None = None, heavy_cells: int = HEAVY_CELLS, heavy: float = HEAVY) -> Scanned:
    """All views of the array, or those asked for and what they are made from.

    order: scan order, by default the best. memory_units: budget of each pass. slabs: whether to cut the scan into
    tasks; by default by the number of valid cells. heavy_cells, heavy: cells of a slab, and times those of an even task, from which it is cut again.
    """
    tree = first_missing_tree(shape, order)
    if views is not None:
        tree = _asked(tree, views)
    todo: list[tuple[View, DataFrame]] = [(tree.root, cells)]
    finals: list[DataFrame] = []
    passes: list[PassPlan] = []
    peak = visited = 0
    spent = [0, 0, 0]
    while todo:
        root, rows = todo.pop(0)
        budget = memory_units or max(TASK_UNITS, floor_units(tree, root))
        plan = allocate(tree, budget, root, policy)
        passes.append(plan)
        cut_up = bool(root) and (slabs if slabs is not None else view_cells(root, shape) > SINGLE_TASK_CELLS and rows.count() > SINGLE_TASK_CELLS)
        again = _heavy_slabs(rows, root, shape, heavy_cells, heavy) if cut_up and len(root) > 1 else []
        inside = chunk_digit_expr(F.col("a"), root[-1], shape).isin(again) if again else None
        jobs = [(rows, int(cut_up))] if inside is None else [(rows.filter(~inside), 1), (rows.filter(inside), 2)]
        parts: dict[View, list[DataFrame]] = {}
        for some, cut_dims in jobs:
            out, views_in_parts = _pass(some, tree, plan, cut_dims, budget)
            finals.append(out.filter(F.col("kind") == FINAL).select("a", *STATE))
            told = out.filter(F.col("kind") == STATISTICS)
            first = F.col("gid") == -1
            one = told.agg(F.max("a").alias("peak"), F.sum(F.when(first, F.col("s"))).alias("visited"), F.sum(F.when(first, F.col("mn"))).alias("fold"), F.sum(F.when(~first, F.col("mn"))).alias("convert"), F.sum("n").alias("all")).first()
            peak, visited = max(peak, one["peak"] or 0), visited + (one["visited"] or 0)
            spent = [x + (y or 0) for x, y in zip(spent, (one["fold"], one["convert"], one["all"]), strict=True)]
            for view in views_in_parts:
                parts.setdefault(view, []).append(out.filter((F.col("kind") == PARTIAL) & (F.col("gid") == gid(view, shape.n))).select("a", *STATE))
        for view, pieces in sorted(parts.items()):
            partial = pieces[0]
            for more in pieces[1:]:
                partial = partial.unionByName(more)
            if tree.children(view):
                todo.append((view, partial))
            else:
                finals.append(partial.groupBy("a").agg(*merged_state()))
    result = finals[0]
    for more in finals[1:]:
        result = result.unionByName(more)
    shares = {"aggregation": spent[0] / spent[2], "conversion": spent[1] / spent[2]} if spent[2] else {}
    return Scanned(result, passes, peak, visited, shares)


def sweep_view(cells: DataFrame, shape: Shape, view: View) -> DataFrame:
    """One view from the chunked array with one open chunk: collapsed dimensions are scanned innermost."""
    order = (*[d for d in range(shape.n) if d not in view], *view)
    if len(order) - len(view) == 0:
        return cells
    parent = {tuple(order[i + 1 :]): tuple(order[i:]) for i in range(shape.n - len(view))}
    tree = Tree(order, shape, parent)
    plan = PassPlan(order, tuple(parent), (), 0)
    out, _ = _pass(cells, tree, plan, 0, TASK_UNITS)
    return out.filter((F.col("kind") == FINAL) & (F.col("gid") == gid(view, shape.n))).select("a", *STATE)
