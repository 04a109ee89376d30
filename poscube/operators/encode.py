"""Values to positions and back, and the pre-aggregated cells that all positional algorithms start from.

Members of all dimensions are found in one pass. They are numbered from 0 in value order, null last, by a range sort
and offsets of its partitions. Dictionaries of at most BROADCAST_MEMBERS members are broadcast, larger ones joined by a shuffle.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.geometry import address_expr, digit_expr, gid_expr
from ..lineage import cut
from ..spec import CubeSpec, Shape

BROADCAST_MEMBERS = 500_000
#: A dimension with more members is no array dimension: coarsen it first.
MAX_MEMBERS = 1 << 26
STATE = ("s", "n", "mn", "mx")


def check_measure_type(df: DataFrame, measure: str) -> None:
    """Sums are carried in 64-bit whole numbers; a measure of another type would lose digits without a word."""
    kind = dict(df.dtypes)[measure]
    if kind not in ("tinyint", "smallint", "int", "bigint") and not re.fullmatch(r"decimal\(([1-9]|1[0-8]),0\)", kind):
        raise TypeError(f"{measure} is {kind}: bring it to whole numbers first, such as cents")


def state_of(measure: Column) -> list[Column]:
    """Sum, count, least and greatest value: a state from which every distributive result of a coarser view follows.

    The count is that of the facts. Facts without measure add nothing to the others; where all are such, least and greatest value are null and the sum, held as 0, is shown as null.
    """
    m = measure.cast("long")
    return [F.coalesce(F.sum(m), F.lit(0)).cast("long").alias("s"), F.count(F.lit(1)).alias("n"), F.min(m).alias("mn"), F.max(m).alias("mx")]


def shown_state() -> list[Column]:
    """The state under the names of results."""
    return [F.when(F.col("mn").isNotNull(), F.col("s")).alias("sum_m"), F.col("n"), F.col("mn").alias("min_m"), F.col("mx").alias("max_m")]


def merged_state() -> list[Column]:
    return [F.sum("s").alias("s"), F.sum("n").alias("n"), F.min("mn").alias("mn"), F.max("mx").alias("mx")]


@dataclass
class Encoding:
    """Shape of the array, and dictionaries (dim, value as text, pos) of the fitted dimensions."""

    spec: CubeSpec
    shape: Shape
    types: dict[str, str]
    members: DataFrame | None

    def dictionary(self, name: str) -> DataFrame:
        """value and pos of one fitted dimension."""
        rows = self.members.filter(F.col("dim") == self.spec.names.index(name)).select(F.col("value").cast(self.types[name]).alias("value"), "pos")
        return F.broadcast(rows) if self.shape.sizes[self.spec.names.index(name)] <= BROADCAST_MEMBERS else rows

    def fitted(self) -> list[str]:
        return [d.name for d in self.spec.dims if d.size is None]

    def cells(self, df: DataFrame) -> DataFrame:
        """One row for each valid cell: packed address a and state; facts of the same cell are added up."""
        rows = df.select(*[F.col(n).alias(f"v{i}") for i, n in enumerate(self.spec.names)], F.col(self.spec.measure).alias("measure"))
        positions: dict[str, Column] = {}
        for i, d in enumerate(self.spec.dims):
            if d.size is None:
                words = self.dictionary(d.name).select(F.col("value").alias(f"w{i}"), F.col("pos").alias(f"p{i}"))
                rows = rows.join(words, rows[f"v{i}"].eqNullSafe(words[f"w{i}"])).drop(f"v{i}", f"w{i}")
                positions[d.name] = F.col(f"p{i}")
            else:
                positions[d.name] = F.col(f"v{i}")
        return rows.groupBy(address_expr(positions, self.shape).alias("a")).agg(*state_of(F.col("measure")))

    def decode(self, rows: DataFrame, only: tuple[str, ...] | None = None) -> DataFrame:
        """(a, state) to (gid, dimensions, sum_m, n, min_m, max_m); collapsed dimensions are null."""
        a, shape = F.col("a"), self.shape
        out = rows.select(gid_expr(a, shape).alias("gid"), *[F.when(digit_expr(a, i, shape) < shape.sizes[i], digit_expr(a, i, shape)).alias(f"p{i}") for i in range(shape.n)], *STATE)
        values = []
        for i, d in enumerate(self.spec.dims):
            if d.size is None:
                words = self.dictionary(d.name).select(F.col("value").alias(f"w{i}"), F.col("pos").alias(f"q{i}"))
                out = out.join(words, out[f"p{i}"] == words[f"q{i}"], "left").drop(f"q{i}")
                values.append(F.col(f"w{i}").alias(d.name))
            else:
                values.append(F.col(f"p{i}").alias(d.name))
        return out.select("gid", *values, *shown_state())


def fit_dimensions(df: DataFrame, spec: CubeSpec) -> Encoding:
    """Finds the members of all dimensions that have no size yet."""
    types = dict(df.dtypes)
    fitted = [(i, d.name) for i, d in enumerate(spec.dims) if d.size is None]
    members, sizes = None, {}
    if fitted:
        number = lambda n: F.unix_date(F.col(n)) if types[n] == "date" else F.unix_micros(F.col(n)) if types[n].startswith("timestamp") else F.col(n).cast("double") if types[n] not in ("string", "boolean", "binary") else F.lit(None)
        entries = F.array(*[F.struct(F.lit(i).alias("dim"), F.col(n).cast("string").alias("value"), number(n).cast("double").alias("rank")) for i, n in fitted])
        order = [F.col("dim"), F.col("value").isNull(), F.col("rank"), F.col("value")]
        found = df.select(F.explode(entries).alias("e")).select("e.*").distinct()
        found = cut(found.repartitionByRange(*order).withColumn("part", F.spark_partition_id()))
        sums = found.groupBy("dim", "part").agg(F.count(F.lit(1)).alias("k"))
        offsets = sums.select("dim", "part", (F.sum("k").over(W.partitionBy("dim").orderBy("part")) - F.col("k")).alias("offset"))
        inside = F.row_number().over(W.partitionBy("dim", "part").orderBy(*order[1:]))
        members = cut(found.withColumn("inside", inside).join(F.broadcast(offsets), ["dim", "part"]).select("dim", "value", (F.col("inside") - 1 + F.col("offset")).cast("int").alias("pos")))
        sizes = {r["dim"]: r["k"] for r in members.groupBy("dim").agg(F.count(F.lit(1)).alias("k")).collect()}
        for i, name in fitted:
            if sizes.get(i, 0) > MAX_MEMBERS:
                raise ValueError(f"{name} has {sizes[i]} members: too many for an array dimension")
    shape = Shape(spec.names, tuple(d.size or max(1, sizes.get(i, 1)) for i, d in enumerate(spec.dims)), tuple(d.extent or spec.extent for d in spec.dims))
    return Encoding(spec, shape, types, members)
