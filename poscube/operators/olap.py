"""Navigation of a finished cube: views, slices, drill paths, rankings, shares and time series."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.geometry import chunk_digit_expr
from ..plans.lattice import gid
from ..spec import CubeSpec
from .encode import Encoding

MEASURES = ("sum_m", "n", "min_m", "max_m")


def _renamed(rows: DataFrame, view: Sequence[str]) -> DataFrame:
    return rows.select(*[F.col(d).alias(f"_{d}") for d in view], "sum_m", "n")


def _match(view: Sequence[str]) -> Column:
    fits = F.lit(True)
    for d in view:
        fits = fits & F.col(d).eqNullSafe(F.col(f"_{d}"))
    return fits


class CubeView:
    """A cube's rows under its dimensions."""

    def __init__(self, rows: DataFrame, spec: CubeSpec) -> None:
        self.rows, self.spec = rows, spec

    def gid(self, dims: Sequence[str]) -> int:
        unknown = set(dims) - set(self.spec.names)
        if unknown:
            raise ValueError(f"no such dimension: {', '.join(sorted(unknown))}")
        return gid(tuple(sorted(self.spec.names.index(d) for d in dims)), len(self.spec.names))

    def view(self, *dims: str) -> DataFrame:
        """One view; on a cube written by view, only its folder is read."""
        return self.rows.filter(F.col("gid") == self.gid(dims)).select(*dims, *MEASURES)

    def slice(self, view: Sequence[str], dim: str, value: Any) -> DataFrame:
        """The cells of a view at one member of a dimension."""
        return self.view(*view).filter(F.col(dim).eqNullSafe(F.lit(value)))

    def dice(self, view: Sequence[str], choice: Mapping[str, Any]) -> DataFrame:
        """The cells of a view within sets (lists) or closed ranges (pairs as tuples) of members."""
        rows = self.view(*view)
        for dim, want in choice.items():
            rows = rows.filter(F.col(dim).between(*want) if isinstance(want, tuple) else F.col(dim).isin(list(want)))
        return rows

    def roll_up(self, view: Sequence[str], dim: str) -> DataFrame:
        """The view without a dimension, made from the view's own cells."""
        kept = [d for d in view if d != dim]
        return self.view(*view).groupBy(*kept).agg(F.sum("sum_m").alias("sum_m"), F.sum("n").alias("n"), F.min("min_m").alias("min_m"), F.max("max_m").alias("max_m"))

    def drill_down(self, view: Sequence[str], dim: str) -> DataFrame:
        """The view with one more dimension."""
        return self.view(*[d for d in self.spec.names if d in view or d == dim])

    def pivot(self, row: str, column: str, values: Sequence[Any], measure: str = "sum_m") -> DataFrame:
        """A cross-tab of a view of two dimensions; listed values need no job of their own."""
        return self.view(*[d for d in self.spec.names if d in (row, column)]).groupBy(row).pivot(column, list(values)).agg(F.sum(measure))

    def unpivot(self, table: DataFrame, row: str, column: str, measure: str = "sum_m") -> DataFrame:
        """A cross-tab back as cells (row, column, measure); empty cells are left out. Members of the column come back as text."""
        values = [c for c in table.columns if c != row]
        return table.unpivot([row], values, column, measure).filter(F.col(measure).isNotNull())

    def top_k(self, view: Sequence[str], k: int, per: Sequence[str] = (), measure: str = "sum_m") -> DataFrame:
        """The k greatest cells, of the whole view or for each member of some dimensions; ties in order of the dimensions."""
        rows = self.view(*view)
        order = [F.col(measure).desc(), *[F.col(d) for d in view]]
        if not per:
            return rows.orderBy(*order).limit(k)
        return rows.withColumn("place", F.row_number().over(W.partitionBy(*per).orderBy(*order))).filter(F.col("place") <= k)

    def ranked(self, view: Sequence[str], per: Sequence[str], measure: str = "sum_m") -> DataFrame:
        w = W.partitionBy(*per).orderBy(F.col(measure).desc(), *view)
        return self.view(*view).withColumn("place", F.rank().over(w)).withColumn("dense_place", F.dense_rank().over(w)).withColumn("quarter", F.ntile(4).over(w))

    def share_of(self, view: Sequence[str], parent: Sequence[str], measure: str = "sum_m") -> DataFrame:
        """Each cell's share of its cell in a coarser view."""
        rows = self.view(*view)
        above = self.view(*parent).select(*[F.col(d).alias(f"_{d}") for d in parent], F.col(measure).alias("whole"))
        if not parent:
            return rows.join(F.broadcast(above)).withColumn("share", F.col(measure) / F.col("whole")).drop("whole")
        match = [rows[d].eqNullSafe(above[f"_{d}"]) for d in parent]
        return rows.join(above, match).withColumn("share", F.col(measure) / F.col("whole")).drop("whole", *[f"_{d}" for d in parent])

    def _along(self, view: Sequence[str], time: str) -> W:
        rest = [d for d in view if d != time]
        return W.partitionBy(*rest).orderBy(time)

    def running(self, view: Sequence[str], time: str, preceding: int | None = None, measure: str = "sum_m") -> DataFrame:
        """Running sums along a dimension, of all before or of a moving window."""
        w = self._along(view, time).rowsBetween(W.unboundedPreceding if preceding is None else -preceding, 0)
        return self.view(*view).withColumn("running", F.sum(measure).over(w))

    def period_change(self, view: Sequence[str], time: str, lag: int = 1, measure: str = "sum_m") -> DataFrame:
        w = self._along(view, time)
        return self.view(*view).withColumn("before", F.lag(measure, lag).over(w)).withColumn("change", F.col(measure) - F.col("before")).withColumn("next", F.lead(measure, lag).over(w))

    def _grid(self, view: Sequence[str]) -> DataFrame:
        """All combinations of the members of a view's dimensions; the grid is what is asked for, so it is a product."""
        grid = None
        for d in view:
            members = self.view(d).select(d)
            grid = members if grid is None else grid.crossJoin(members)
        return grid

    def densify(self, view: Sequence[str]) -> DataFrame:
        """All combinations of members, empty cells with 0 facts. For small views."""
        rows = self.view(*view)
        found = self._grid(view).join(_renamed(rows, view), _match(view), "left")
        return found.select(*view, F.coalesce("sum_m", F.lit(0)).alias("sum_m"), F.coalesce("n", F.lit(0)).alias("n"))

    def missing_cells(self, view: Sequence[str]) -> DataFrame:
        rows = self.view(*view)
        return self._grid(view).join(_renamed(rows, view), _match(view), "left_anti")

    def iceberg(self, least: int) -> DataFrame:
        """Only cells of at least so many facts."""
        return self.rows.filter(F.col("n") >= least)

    def averages(self) -> DataFrame:
        return self.rows.withColumn("avg_m", F.col("sum_m") / F.col("n"))


def dice_cells(cells: DataFrame, encoding: Encoding, dim: str, low: int, high: int) -> DataFrame:
    """Cells (a, state) whose position along a dimension lies in a range: first by chunk, then by cell."""
    d = encoding.spec.names.index(dim)
    shape = encoding.shape
    chunk: Column = chunk_digit_expr(F.col("a"), d, shape)
    from ..functions.geometry import digit_expr

    return cells.filter(chunk.between(low // shape.extents[d], high // shape.extents[d]) & digit_expr(F.col("a"), d, shape).between(low, high))


def cell_at(cells: DataFrame, encoding: Encoding, positions: Mapping[str, int]) -> DataFrame:
    """One cell of any view by its positions; dimensions left out are collapsed."""
    shape = encoding.shape
    address = sum(positions.get(n, s) * k for n, s, k in zip(shape.names, shape.sizes, shape.strides, strict=True))
    return cells.filter(F.col("a") == address)
