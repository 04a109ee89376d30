"""Joins that SQL equality does not give: the last earlier row of a key, and the intervals around a number."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, by: Sequence[str], time: str, values: Sequence[str], tie: str, bucket_seconds: int = 86_400) -> DataFrame:
    """left with the `values` of the last row of right of the same key and no later time; null if there is none.

    Of rows of right at one time the one of the greatest `tie` counts. Keys are cut into buckets of time: windows run inside a bucket, and what
    the buckets before it leave is found among one row for each bucket, so that a key of very many rows is spread. Null keys meet null keys; a null time meets nothing.
    """
    bucket = F.floor(F.unix_micros(F.col(time).cast("timestamp")) / F.lit(bucket_seconds * 1_000_000)).cast("long").alias("_bucket")
    found = F.struct(F.col(time).alias("_time"), F.col(tie).alias("_tie"), *[F.col(v).alias(v) for v in values])
    names = left.columns
    own = left.select(*names, bucket, F.lit(1).alias("_side"), F.lit(None).cast(right.select(found.alias("f")).schema[0].dataType).alias("_found"))
    other = right.filter(F.col(time).isNotNull()).select(*[(F.col(n) if n in by or n == time else F.lit(None).cast(dict(left.dtypes)[n])).alias(n) for n in names], bucket, F.lit(0).alias("_side"), found.alias("_found"))
    inside = W.partitionBy(*by, "_bucket").orderBy(time, "_side", F.col("_found._tie")).rowsBetween(W.unboundedPreceding, 0)
    rows = own.unionByName(other)
    near = rows.withColumn("_near", F.last("_found", ignorenulls=True).over(inside)).filter("_side = 1")
    ends = rows.groupBy(*by, "_bucket").agg(F.max("_found").alias("_last"))
    before = W.partitionBy(*by).orderBy("_bucket").rowsBetween(W.unboundedPreceding, -1)
    carried = ends.select(*[F.col(b).alias(f"_{b}") for b in by], F.col("_bucket").alias("_at"), F.last("_last", ignorenulls=True).over(before).alias("_carried"))
    same: Column = near["_bucket"] == carried["_at"]
    for b in by:
        same = same & near[b].eqNullSafe(carried[f"_{b}"])
    held = F.coalesce("_near", "_carried")
    return near.join(carried, same, "left").select(*[near[n] for n in names], *[held[v].alias(f"last_{v}") for v in values])


def interval_join(points: DataFrame, at: str, intervals: DataFrame, low: str, high: str, width: float) -> DataFrame:
    """Points with every interval that holds them (both ends included).

    Intervals are listed under each stretch of `width` that they touch, and points meet them there by equality: no product, and a stretch of very many
    points is split like any hot key of a join. Null points and intervals meet nothing.
    """
    stretch = lambda c: F.floor(F.col(c) / F.lit(width)).cast("long")
    listed = intervals.filter(F.col(low) <= F.col(high)).withColumn("_stretch", F.explode(F.sequence(stretch(low), stretch(high))))
    return points.withColumn("_stretch", stretch(at)).join(listed, "_stretch").filter(F.col(at).between(F.col(low), F.col(high))).drop("_stretch")
