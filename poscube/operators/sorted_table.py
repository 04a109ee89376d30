"""The table-side competitor: cubes by sorting tuples and finding runs of equal values.

One sort serves all views that are prefixes of its order: runs of the whole order, of all but the last dimension and so on are
found in the same pass. Each sort reads the view that shares the longest prefix with it among those made already, so that grouping of earlier sorts is used again. Values, not
positions, are compared. Runs that a batch or partition cuts in two come out in parts, which are few and added up at the end.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lineage import cut, staged
from ..plans.lattice import View, gid, view_cells, views
from ..spec import CubeSpec, Shape
from .encode import STATE, merged_state, shown_state
from .kernel import _LEAST, _MOST, _TOO_MUCH


@dataclass(frozen=True)
class Sort:
    """One sort: its order, the view it reads (None: the facts), and the prefixes it yields."""

    order: View
    source: View | None
    yields: tuple[View, ...]


def plan_sorts(n: int) -> list[Sort]:
    """Sorts that cover the lattice, the whole order first."""
    done: set[View] = set()
    plan = []
    for v in views(range(n)):
        if v in done:
            continue
        above = [u for u in views(range(n)) if u in done and set(v) < set(u)]
        source = max(above, key=lambda u: (next((i for i, d in enumerate(v) if i >= len(u) or u[i] != d), len(v)), -len(u), u)) if above else None
        fresh = tuple(v[:k] for k in range(len(v), -1, -1) if v[:k] not in done)
        done.update(fresh)
        plan.append(Sort(v, source, fresh))
    return plan


def passes_needed(shape: Shape, memory_units: int) -> int:
    """Passes charged to the sorts: one each, and one more where the runs of the shared prefix outgrow the memory."""
    total = 0
    for s in plan_sorts(shape.n):
        shared = next((i for i, d in enumerate(s.order) if i >= len(s.source) or s.source[i] != d), len(s.order)) if s.source else 0
        run = view_cells(s.source or s.order, shape) // max(1, view_cells(s.order[:shared], shape))
        total += 1 + (run > memory_units)
    return total


def _runs(order: View, yields: tuple[View, ...], n: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    width = len(order)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mass = 0.0
        for batch in batches:
            rows = batch.num_rows
            if not rows:
                continue
            changed = np.zeros(rows, bool)
            changed[0] = True
            marks = [changed.copy()]  # where a run of the first k dimensions begins
            for k in range(width):
                column = batch.column(k)
                if rows > 1:
                    one, two = column.slice(0, rows - 1), column.slice(1)
                    differs = pc.fill_null(pc.not_equal(one, two), False).to_numpy(zero_copy_only=False) | (pc.is_null(one).to_numpy(zero_copy_only=False) != pc.is_null(two).to_numpy(zero_copy_only=False))
                    changed[1:] |= differs
                marks.append(changed.copy())
            state = [(c.fill_null(f) if c.null_count else c).to_numpy(zero_copy_only=False) for c, f in zip(batch.columns[width:], (0, 0, _MOST, _LEAST), strict=True)]
            mass += float(np.abs(state[0].astype(np.float64)).sum())
            if mass >= _TOO_MUCH:
                raise OverflowError("sums may pass the range of 64 bits: use a coarser unit of the measure")
            for v in yields:
                starts = np.flatnonzero(marks[len(v)])
                edge = np.zeros(len(starts), bool)
                edge[[0, -1]] = True
                folded = [f.reduceat(x, starts) for f, x in zip((np.add, np.add, np.minimum, np.maximum), state, strict=True)]
                taken = pa.array(starts)
                values = [batch.column(k).take(taken) if k < len(v) else pa.nulls(len(starts), batch.schema.field(k).type) for k in range(width)]
                yield pa.RecordBatch.from_arrays([pa.array(edge), pa.array(np.full(len(starts), gid(v, n))), *values, *(pa.array(x.astype(np.int64)) for x in folded[:2]), *(pa.array(x.astype(np.int64), mask=folded[2] > folded[3]) for x in folded[2:])], ["edge", "gid", *batch.schema.names])

    return run


def in_order(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """The facts, written in order of the dimensions: the input that `presorted` expects."""
    return staged(df.repartitionByRange(*spec.names).sortWithinPartitions(*spec.names))


def sorted_cube(df: DataFrame, spec: CubeSpec, presorted: bool = False) -> DataFrame:
    """The cube by sorts and runs. presorted: the facts are in order already within their partitions, so the first sort is left out."""
    n, names, types = len(spec.names), spec.names, dict(df.dtypes)
    made: dict[View, DataFrame] = {}
    m = F.col(spec.measure).cast("long")
    facts = df.select(*names, F.coalesce(m, F.lit(0)).alias("s"), F.lit(1).cast("long").alias("n"), m.alias("mn"), m.alias("mx"))
    for s in plan_sorts(n):
        source = facts if s.source is None else made[s.source]
        own = [names[d] for d in s.order]
        rows = source.select(*own, *STATE)
        if own and not (presorted and s.source is None):
            rows = rows.repartitionByRange(*own).sortWithinPartitions(*own)
        schema = "edge boolean, gid long, " + "".join(f"`{x}` {types[x]}, " for x in own) + "s long, n long, mn long, mx long"
        runs = staged(rows.mapInArrow(_runs(s.order, s.yields, n), schema))
        joined = cut(runs.filter("edge").groupBy("gid", *own).agg(*merged_state()))
        # A run at an edge of a sorted partition may also lie whole inside another batch: parts meet by value.
        whole = runs.filter("not edge").select("gid", *own, *STATE).unionByName(joined)
        if presorted and s.source is None:
            whole = cut(whole.groupBy("gid", *own).agg(*merged_state()))
        for v in s.yields:
            made[v] = whole.filter(F.col("gid") == gid(v, n)).select(*[names[d] for d in v], *STATE)
    out = None
    for v, rows in made.items():
        part = rows.select(F.lit(gid(v, n)).cast("long").alias("gid"), *[(F.col(x) if d in v else F.lit(None).cast(types[x])).alias(x) for d, x in enumerate(names)], *shown_state())
        out = part if out is None else out.unionByName(part)
    return out
