"""Cubes of several measures at once, and results that need more than sum, count, least and greatest value.

Several measures are one more dimension that is never collapsed, so one shared scan serves them all. Variances follow from the sums of values
and squares. Distinct counts do not follow from finer views; sketches of them do, within their error.
"""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lineage import cut
from ..spec import CubeSpec, DimSpec
from .cubes import build_cube
from .encode import check_measure_type

#: Logarithm of the number of registers of a distinct-count sketch: an error of about 1.04 / sqrt(2^12) = 1.6%.
SKETCH_BITS = 12


def measures_cube(df: DataFrame, spec: CubeSpec, measures: Sequence[str]) -> DataFrame:
    """gid, dimensions, n, and sum_x, min_x, max_x of every measure x, from one shared scan."""
    for m in measures:
        check_measure_type(df, m)
    rows = df.select(*spec.names, F.posexplode(F.array(*[F.col(m).cast("long") for m in measures])).alias("_which", "_value"))
    wide = CubeSpec((*spec.dims, DimSpec("_which", len(measures))), "_value", spec.extent)
    asked = [(*names, "_which") for k in range(len(spec.names) + 1) for names in combinations(spec.names, k)]
    cube = build_cube(rows, wide, "shared", views=asked).rows
    shown = [F.max(F.when(F.col("_which") == i, F.col(f"{f}_m"))).alias(f"{f}_{m}") for i, m in enumerate(measures) for f in ("sum", "min", "max")]
    return cube.withColumn("gid", F.floor(F.col("gid") / 2).cast("long")).groupBy("gid", *spec.names).agg(F.max("n").alias("n"), *shown)


def variance_cube(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """gid, dimensions, n (values), mean, variance and stddev of the sample; null where there are too few values.

    Numerators are exact; the sum of squares must stay in 64 bits.
    """
    m = F.col(spec.measure).cast("long")
    rows = df.withColumns({"_one": F.when(m.isNotNull(), F.lit(1)), "_value": m, "_square": m * m})
    found = measures_cube(rows, spec, ["_one", "_value", "_square"])
    exact = lambda c: F.col(c).cast("decimal(19,0)")
    n = F.coalesce("sum__one", F.lit(0))
    spread = (exact("sum__one") * exact("sum__square") - exact("sum__value") * exact("sum__value")).cast("double")
    variance = F.when(n > 1, spread / (n * (n - 1)).cast("double"))
    return found.select("gid", *spec.names, n.alias("n"), F.when(n > 0, F.col("sum__value") / n).alias("mean"), variance.alias("variance"), F.sqrt(variance).alias("stddev"))


def distinct_cube(df: DataFrame, spec: CubeSpec, column: str) -> DataFrame:
    """gid, dimensions and the estimated number of distinct values: sketches of the finest view, united in all others."""
    finest = cut(df.groupBy(*spec.names).agg(F.hll_sketch_agg(column, SKETCH_BITS).alias("sketch")))
    united = finest.cube(*spec.names).agg(F.grouping_id().cast("long").alias("gid"), F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("distinct"))
    return united.select("gid", *spec.names, "distinct")
