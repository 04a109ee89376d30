"""The experiment workloads on the given tables: arrays of controlled density from orders, natural cubes from the star, and their SQL."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .sources.tables import read_table
from .spec import CubeSpec, DimSpec

#: Coprime to all array sizes below, so that order keys are spread one to a cell.
SPREAD = 7919
#: Orders at sf0.01, for which the scaled arrays are written down.
BASE = 15_000


@dataclass(frozen=True)
class ArrayWorkload:
    """An array of the given sizes, filled with the orders below `valid`."""

    sizes: tuple[int, ...]
    valid: int
    extent: int = 5

    @property
    def cells(self) -> int:
        return math.prod(self.sizes)

    def spec(self, extent: int | None = None) -> CubeSpec:
        return CubeSpec.of([DimSpec(f"d{i}", s) for i, s in enumerate(self.sizes)], "m", extent or self.extent)

    def facts(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        orders = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_totalprice"]).filter(F.col("o_orderkey") < self.valid)
        cell = F.col("o_orderkey") * SPREAD % F.lit(self.cells)
        place, digits = 1, []
        for i, s in enumerate(self.sizes):
            digits.append((F.floor(cell / F.lit(place)) % F.lit(s)).cast("int").alias(f"d{i}"))
            place *= s
        return orders.select(*digits, F.round(F.col("o_totalprice") * 100).cast("long").alias("m"))

    def at(self, spark: SparkSession, sf_dir: str) -> ArrayWorkload:
        """The array for the orders of a folder; this one is the same for all."""
        return self

    def cells_sql(self) -> str:
        return str(self.cells)

    def sql(self) -> str:
        place, digits = 1, []
        for i, s in enumerate(self.sizes):
            digits.append(f"((o_orderkey * {SPREAD} % {self.cells}) // {place} % {s})::INT AS d{i}")
            place *= s
        return f"SELECT {', '.join(digits)}, CAST(round(o_totalprice * 100) AS BIGINT) AS m FROM orders WHERE o_orderkey < {self.valid}"


@dataclass(frozen=True)
class ScaledArray(ArrayWorkload):
    """An array that grows with the orders; sizes and valid are those of BASE orders.

    The last dimension, a largest one in all of them, grows in proportion: density stays and so do the units of memory of the trees, which do not
    depend on the largest dimension. It is never smaller than at BASE orders. The share of the orders that the array takes is the same at every scale.
    """

    def at(self, spark: SparkSession, sf_dir: str) -> ArrayWorkload:
        top = read_table(spark, sf_dir, "orders", ["o_orderkey"]).agg(F.max("o_orderkey")).first()[0]
        return self.of((-1 if top is None else top) + 1)

    def of(self, orders: int) -> ArrayWorkload:
        last = max(self.sizes[-1], -(-self.sizes[-1] * orders // BASE))
        return ArrayWorkload((*self.sizes[:-1], last + (last % SPREAD == 0)), orders * self.valid // BASE, self.extent)

    def facts(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        raise TypeError("sizes follow from the orders: use at(spark, sf_dir)")

    def _grown(self) -> str:
        """Size of the last dimension, number of cells and of valid orders, as in `of`."""
        size, rest = self.sizes[-1], math.prod(self.sizes[:-1])
        grown = f"SELECT orders, greatest({size}, ({size} * orders + {BASE - 1}) // {BASE}) AS s FROM (SELECT coalesce(max(o_orderkey), -1) + 1 AS orders FROM orders)"
        return f"SELECT s * {rest} AS cells, orders * {self.valid} // {BASE} AS valid FROM (SELECT orders, s + (s % {SPREAD} = 0)::BIGINT AS s FROM ({grown}))"

    def cells_sql(self) -> str:
        return f"(SELECT cells FROM ({self._grown()}))"

    def sql(self) -> str:
        place, digits = 1, []
        for i, s in enumerate(self.sizes):
            digit = f"(o_orderkey * {SPREAD} % cells) // {place}"
            digits.append(f"({digit}{f' % {s}' if i + 1 < len(self.sizes) else ''})::INT AS d{i}")
            place *= s
        return f"SELECT {', '.join(digits)}, CAST(round(o_totalprice * 100) AS BIGINT) AS m FROM orders, ({self._grown()}) WHERE o_orderkey < valid"


@dataclass(frozen=True)
class NaturalWorkload:
    """Dimensions and measure of a table or join, both as SQL that Spark and DuckDB read alike."""

    dims: tuple[str, ...]
    select: str
    extent: int = 5

    def spec(self, extent: int | None = None) -> CubeSpec:
        return CubeSpec.of(self.dims, "m", extent or self.extent)

    def at(self, spark: SparkSession, sf_dir: str) -> NaturalWorkload:
        return self

    def facts(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        names = [t for t in ("region", "nation", "customer", "part", "orders", "lineitem", "events", "documents", "labels", "conversations") if f" {t}" in self.select]
        query = self.select
        for t in names:
            query = query.replace(f" {t} ", f" {{{t}}} ") if f" {t} " in query else query.replace(f" {t}", f" {{{t}}}")
        return spark.sql(query, **{t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in names})

    def sql(self) -> str:
        return self.select


_STAR = "FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey "
_CENTS = "CAST(round(l_extendedprice * 100) AS BIGINT) AS m"
_YEAR = "CAST(year(l_shipdate) AS INT) AS ship_year"
_MONTH = "CAST(year(l_shipdate) * 12 + month(l_shipdate) AS INT) AS ship_month"
_QUANTITY = "CAST(l_quantity AS INT) AS quantity"

ARRAYS: dict[str, ArrayWorkload] = {
    "W1a": ScaledArray((20, 15, 10, 20), 15_000), "W1b": ScaledArray((20, 15, 10, 50), 15_000), "W1c": ScaledArray((20, 15, 10, 500), 15_000),
    "W2a": ScaledArray((10, 15, 10, 25), 375), "W2b": ScaledArray((10, 15, 10, 25), 3_750), "W2c": ScaledArray((10, 15, 10, 25), 9_375), "W2d": ScaledArray((10, 15, 10, 25), 15_000),
    "W3a": ScaledArray((15, 100, 1000), 15_000), "W3b": ScaledArray((15, 20, 10, 500), 15_000), "W3c": ScaledArray((5, 15, 20, 10, 100), 15_000),
    "W4a": ScaledArray((10, 10, 10, 50), 5_000), "W4b": ScaledArray((10, 10, 10, 100), 10_000), "W4c": ScaledArray((10, 10, 10, 150), 15_000),
    "W7": ArrayWorkload((16, 16, 16), 4_096, 4),
}

NATURAL: dict[str, NaturalWorkload] = {
    "N1": NaturalWorkload(("r_name", "c_mktsegment", "p_type", "ship_year"), f"SELECT r_name, c_mktsegment, p_type, {_YEAR}, {_CENTS} {_STAR}"),
    "N2": NaturalWorkload(("n_name", "p_brand", "ship_year"), f"SELECT n_name, p_brand, {_YEAR}, {_CENTS} {_STAR}"),
    "N3": NaturalWorkload(("ship_year", "l_linenumber", "n_name", "l_suppkey"), f"SELECT {_YEAR}, CAST(l_linenumber AS INT) AS l_linenumber, n_name, l_suppkey, {_CENTS} {_STAR}"),
    "N4": NaturalWorkload(("ship_year", "discount", "quantity", "n_name"), f"SELECT {_YEAR}, CAST(round(l_discount * 100) AS INT) AS discount, {_QUANTITY}, n_name, {_CENTS} {_STAR}"),
    "N5": NaturalWorkload(("n_name", "p_brand", "quantity", "ship_month"), f"SELECT n_name, p_brand, {_QUANTITY}, {_MONTH}, {_CENTS} {_STAR}"),
    "N6": NaturalWorkload(("n_name", "p_brand", "quantity", "ship_month", "ship_year"), f"SELECT n_name, p_brand, {_QUANTITY}, {_MONTH}, {_YEAR}, {_CENTS} {_STAR}"),
    "N7": NaturalWorkload(("p_brand", "l_suppkey", "ship_date"), f"SELECT p_brand, l_suppkey, CAST(l_shipdate AS DATE) AS ship_date, {_CENTS} FROM lineitem JOIN part ON l_partkey = p_partkey "),
    "N8": NaturalWorkload(("l_returnflag", "l_linestatus", "l_linenumber", "quantity"), f"SELECT l_returnflag, l_linestatus, CAST(l_linenumber AS INT) AS l_linenumber, {_QUANTITY}, {_CENTS} FROM lineitem "),
    "N9": NaturalWorkload(("event_type", "user_id", "day"), "SELECT event_type, user_id, CAST(ts AS DATE) AS day, CAST(round(value * 100) AS BIGINT) AS m FROM events "),
    "N10": NaturalWorkload(("lang", "source", "quality", "toxic"), "SELECT lang, source, quality, toxic, n_chars AS m FROM documents LEFT JOIN labels USING (doc_id) "),
    "N12": NaturalWorkload(("event_type", "user_id", "day"), "SELECT event_type, user_id, CAST(ts AS DATE) AS day, CASE WHEN user_id % 5 > 0 AND event_id % 3 > 0 THEN CAST(round(value * 100) AS BIGINT) END AS m FROM events "),
    "N11": NaturalWorkload(("role", "turn"), "SELECT role, turn, CAST(length(text) AS BIGINT) AS m FROM conversations "),
}

ALL: dict[str, ArrayWorkload | NaturalWorkload] = {**ARRAYS, **NATURAL}


def cube_sql(name: str) -> str:
    """The whole cube of a workload, for DuckDB."""
    w = ALL[name]
    names = ", ".join(w.spec().names)
    return f"SELECT GROUPING_ID({names})::BIGINT AS gid, {names}, sum(m)::BIGINT AS sum_m, count(*) AS n, min(m) AS min_m, max(m) AS max_m FROM ({w.sql()}) GROUP BY CUBE ({names})"
