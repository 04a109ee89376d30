"""Cube algorithms, positional and by value; all return (gid, dimensions, sum_m, n, min_m, max_m).

Only distributive results pass from a view to a coarser one. Distinct counts, medians and the like are refused.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import collapse_expr, gid_expr
from ..lineage import cut
from ..plans.lattice import Tree, View, first_missing_tree, gid, min_size_tree, view_of, views
from ..spec import CubeSpec
from .encode import STATE, Encoding, check_measure_type, fit_dimensions, merged_state, shown_state, state_of
from .scans import UNIT_BYTES, scan_cube
from .sorted_table import sorted_cube

DISTRIBUTIVE = ("sum", "count", "min", "max", "avg")


def check_measure(function: str) -> None:
    """Refuses results that cannot be made from those of a finer view."""
    if function not in DISTRIBUTIVE:
        raise ValueError(f"{function} of a view does not follow from a finer view; compute it from the facts or merge sketches")


@dataclass
class CubeResult:
    """The rows of a cube, with what they were made of."""

    rows: DataFrame
    spec: CubeSpec
    encoding: Encoding | None = None
    measures: dict = field(default_factory=dict)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


# --- by position -------------------------------------------------------------------------------------------------


def cells_from_base(cells: DataFrame, encoding: Encoding) -> DataFrame:
    """Every view straight from the base: one aggregation of all cells each."""
    shape = encoding.shape
    parts = [cells.select("a", *STATE)]
    for v in views(range(shape.n))[1:]:
        gone = [d for d in range(shape.n) if d not in v]
        parts.append(cells.select(collapse_expr(F.col("a"), gone, shape).alias("a"), *STATE).groupBy("a").agg(*merged_state()))
    return _union(parts)


def cells_separate(cells: DataFrame, encoding: Encoding) -> DataFrame:
    """Every view in a scan of its own over its smallest parent; parents are written and read again."""
    shape = encoding.shape
    tree = min_size_tree(shape)
    made: dict[View, DataFrame] = {tree.root: cells.select("a", *STATE)}
    for v in views(tree.order)[1:]:
        parent = tree.parent[v]
        gone = next(d for d in parent if d not in v)
        rows = made[parent].select(collapse_expr(F.col("a"), [gone], shape).alias("a"), *STATE).groupBy("a").agg(*merged_state())
        made[v] = cut(rows) if tree.children(v) else rows
    return _union(list(made.values()))


def _expand(rows: DataFrame, tree: Tree, parents: Sequence[View]) -> DataFrame:
    """Each row of a parent once for each of its tree children, aggregated by the child's address."""
    shape, a = tree.shape, F.col("a")
    targets = None
    for v in parents:
        children = tree.children(v)
        if children:
            made = F.array(*[collapse_expr(a, [next(d for d in v if d not in c)], shape) for c in children])
            targets = F.when(F.col("g") == gid(v, shape.n), made) if targets is None else targets.when(F.col("g") == gid(v, shape.n), made)
    return rows.withColumn("g", gid_expr(a, shape)).select(F.explode(targets).alias("a"), *STATE).groupBy("a").agg(*merged_state())


def cells_shared_sql(cells: DataFrame, encoding: Encoding, order: Sequence[int] | None = None) -> DataFrame:
    """The shared scan level by level: one expansion to tree children and one aggregation for all views of a level."""
    shape = encoding.shape
    tree = first_missing_tree(shape, order)
    level, parts = cells.select("a", *STATE), [cells.select("a", *STATE)]
    for k in range(shape.n, 0, -1):
        level = cut(_expand(level, tree, [v for v in views(tree.order) if len(v) == k]))
        parts.append(level)
    return _union(parts)


def cells_all_resident(cells: DataFrame, encoding: Encoding) -> DataFrame:
    """All views at once: one expansion to 2^n addresses and one aggregation."""
    shape, a = encoding.shape, F.col("a")
    targets = [collapse_expr(a, gone, shape) for k in range(shape.n + 1) for gone in combinations(range(shape.n), k)]
    return cells.select(F.explode(F.array(*targets)).alias("a"), *STATE).groupBy("a").agg(*merged_state())


_POSITIONAL = {"from_base": cells_from_base, "separate": cells_separate, "shared_sql": cells_shared_sql, "all_resident": cells_all_resident}


# --- by value ----------------------------------------------------------------------------------------------------


def cube_native(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Spark's own CUBE."""
    found = df.cube(*spec.names).agg(F.grouping_id().cast("long").alias("gid"), *state_of(F.col(spec.measure)))
    return found.select("gid", *spec.names, *shown_state())


def cube_hashed(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Hash grouping by values, each view from the parent that is estimated to be the smallest.

    A table does not tell the sizes of views, so they are estimated by one pass of distinct-count sketches.
    """
    n = len(spec.names)
    every = views(range(n))
    sketches = [F.approx_count_distinct(F.struct(*[F.col(spec.names[d]) for d in v]), 0.02).alias(f"g{gid(v, n)}") for v in every if v]
    guess = df.agg(*sketches).first().asDict()
    made: dict[View, DataFrame] = {}
    for v in every:
        names = [spec.names[d] for d in v]
        if len(v) == n:
            rows = df.groupBy(*names).agg(*state_of(F.col(spec.measure)))
        else:
            parent = min((tuple(sorted((*v, d))) for d in range(n) if d not in v), key=lambda u: (guess[f"g{gid(u, n)}"], u))
            rows = made[parent].groupBy(*names).agg(*merged_state())
        made[v] = cut(rows) if len(v) > 1 else rows
    types = dict(df.dtypes)
    parts = [rows.select(F.lit(gid(v, n)).cast("long").alias("gid"), *[(F.col(name) if d in v else F.lit(None).cast(types[name])).alias(name) for d, name in enumerate(spec.names)], *shown_state()) for v, rows in made.items()]
    return _union(parts)


# --- all ---------------------------------------------------------------------------------------------------------


def build_cube(df: DataFrame, spec: CubeSpec, method: str = "shared", views: Sequence[Sequence[str]] | None = None, memory_units: int | None = None, order: Sequence[str] | None = None, slabs: bool | None = None, functions: Sequence[str] = ("sum", "count", "min", "max")) -> CubeResult:
    """The cube of a fact table by one of the methods.

    functions: what will be asked of the cube; those that do not follow from finer views are refused, see `measures` for some of them.

    native, hashed, sorted, sorted_presorted work by value; from_base, separate, shared_sql, all_resident, shared, budgeted and
    bridge by position. views: only these (names of dimensions each), for shared. memory_units: budget of a pass, for
    budgeted. order: scan order, for shared, shared_sql and budgeted.
    """
    for function in functions:
        check_measure(function)
    check_measure_type(df, spec.measure)
    if method == "native":
        return CubeResult(cube_native(df, spec), spec)
    if method == "hashed":
        return CubeResult(cube_hashed(df, spec), spec)
    if method in ("sorted", "sorted_presorted"):
        return CubeResult(sorted_cube(df, spec, presorted=method == "sorted_presorted"), spec)
    encoding = fit_dimensions(df, spec)
    names = list(spec.names)
    sequence = [names.index(n) for n in order] if order else None
    if method == "bridge":
        from .storage import load_array, unpack

        cells = unpack(load_array(df, encoding).chunks, encoding.shape)
        return CubeResult(encoding.decode(scan_cube(cells, encoding.shape, sequence, slabs=slabs).cells), spec, encoding)
    cells = cut(encoding.cells(df))
    if method in _POSITIONAL:
        rows = cells_shared_sql(cells, encoding, sequence) if method == "shared_sql" else _POSITIONAL[method](cells, encoding)
        return CubeResult(encoding.decode(rows), spec, encoding)
    if method not in ("shared", "budgeted"):
        raise ValueError(f"unknown method {method}")
    if method == "budgeted" and memory_units is None:
        raise ValueError("a budgeted cube needs memory_units")
    asked = None if views is None else [tuple(names.index(x) for x in v) for v in views]
    scanned = scan_cube(cells, encoding.shape, sequence, memory_units if method == "budgeted" else None, slabs, views=asked)
    rows = encoding.decode(scanned.cells)
    if asked is not None:
        rows = rows.filter(F.col("gid").isin([gid(tuple(sorted(v)), len(names)) for v in asked]))
    return CubeResult(rows, spec, encoding, {"passes": len(scanned.passes), "peak_units": scanned.peak_units, "peak_bytes": scanned.peak_units * UNIT_BYTES, "visited": scanned.visited, **{k: round(v, 3) for k, v in scanned.shares.items()}})


def grouping_sets(df: DataFrame, spec: CubeSpec, sets: Sequence[Sequence[str]]) -> DataFrame:
    """Only the views asked for, by a shared scan."""
    return build_cube(df, spec, "shared", views=sets).rows


def rollup(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """The views of all prefixes of the dimensions, as named."""
    return grouping_sets(df, spec, [spec.names[:k] for k in range(len(spec.names), -1, -1)])


def aggregate_view(df: DataFrame, spec: CubeSpec, view: Sequence[str]) -> DataFrame:
    """One view alone, from the facts."""
    found = df.groupBy(*view).agg(*state_of(F.col(spec.measure)))
    return found.select(*view, *shown_state())


def cube_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows in which two cubes differ, with the side they stand on; none if they are equal."""
    b = b.select(*a.columns)
    return a.exceptAll(b).withColumn("side", F.lit("a")).unionByName(b.exceptAll(a).withColumn("side", F.lit("b")))


def compare_cubes(a: DataFrame, b: DataFrame, names: Sequence[str]) -> DataFrame:
    """Cells of either cube side by side, null members equal to null members: gid, dimensions, sum_a, sum_b, change (a missing cell counts as 0)."""
    one = a.select(F.col("gid").alias("_g"), *[F.col(x).alias(f"_{x}") for x in names], F.col("sum_m").alias("sum_a"), F.lit(True).alias("_in_a"))
    two = b.select("gid", *names, F.col("sum_m").alias("sum_b"))
    same = one["_g"] == two["gid"]
    for x in names:
        same = same & one[f"_{x}"].eqNullSafe(two[x])
    both = one.join(two, same, "full")
    kept = [F.when(F.col("_in_a"), F.col(f"_{x}")).otherwise(F.col(x)).alias(x) for x in names]
    change = F.coalesce("sum_b", F.lit(0)) - F.coalesce("sum_a", F.lit(0))
    return both.select(F.coalesce("_g", "gid").alias("gid"), *kept, "sum_a", "sum_b", change.alias("change"))


def merge_cubes(a: DataFrame, b: DataFrame, names: Sequence[str]) -> DataFrame:
    """The cube of both fact tables together."""
    return total_cube(a.unionByName(b), names)


def total_cube(both: DataFrame, names: Sequence[str]) -> DataFrame:
    """Rows of several cubes of the same dimensions, added up."""
    return both.groupBy("gid", *names).agg(F.sum("sum_m").alias("sum_m"), F.sum("n").alias("n"), F.min("min_m").alias("min_m"), F.max("max_m").alias("max_m"))


def view_stats(cube: DataFrame, spec: CubeSpec) -> DataFrame:
    """Rows and facts of each view."""
    n = len(spec.names)
    name = F.create_map(*[x for g in range(1 << n) for x in (F.lit(g).cast("long"), F.lit(",".join(spec.names[d] for d in view_of(g, n)) or "ALL"))])
    return cube.groupBy("gid").agg(F.count(F.lit(1)).alias("cells"), F.sum("n").alias("facts")).select("gid", F.element_at(name, F.col("gid")).alias("view"), "cells", "facts")
