"""Chunked arrays: packing, loading, directory, dump and sizes.

A chunk is a row (chunk_id, codec, n_valid, offs, vals): dense chunks, those with more than `threshold` of their cells valid, hold a value or null for
every cell of the full extents; sparse chunks hold offsets and values of the valid cells. The values are the sums; counts, least and greatest
values of a cell stand beside them in the same way.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import address_of_chunk_cell, chunk_capacity_expr, inside_array_expr, offset_expr, ordinal_expr
from ..lineage import staged
from ..plans.planner import plan_load_partitions
from ..spec import Shape
from .encode import STATE, Encoding

THRESHOLD = 0.40
#: The dense form is for chunks that fit a task easily.
MAX_DENSE_CELLS = 1 << 22


@dataclass
class ChunkedArray:
    chunks: DataFrame
    encoding: Encoding

    @property
    def shape(self) -> Shape:
        return self.encoding.shape


def with_chunk_address(cells: DataFrame, shape: Shape) -> DataFrame:
    """cells (a, state) with chunk_id (natural order) and off."""
    a = F.col("a")
    return cells.select(ordinal_expr(a, tuple(range(shape.n)), shape).alias("chunk_id"), offset_expr(a, shape).alias("off"), *STATE)


def pack_chunks(cells: DataFrame, shape: Shape, threshold: float = THRESHOLD) -> DataFrame:
    """Chunks of cells (a, state). threshold below 0 packs all chunks dense, 1 all sparse. A chunk is at most its extents, so its arrays are bounded."""
    if threshold < 1 and shape.capacity > MAX_DENSE_CELLS:
        raise ValueError(f"chunks of {shape.capacity} cells are too large for the dense form")
    grouped = with_chunk_address(cells, shape).groupBy("chunk_id").agg(F.array_sort(F.collect_list(F.struct("off", *STATE))).alias("e"))
    valid = F.size("e")
    dense = valid > F.lit(float(threshold)) * chunk_capacity_expr(F.col("chunk_id"), shape)
    every = F.sequence(F.lit(0), F.lit(shape.capacity - 1))

    def column(name: str) -> F.Column:
        there = F.transform(F.col("e"), lambda x: x[name])
        spread = F.transform(every, lambda o: F.element_at(F.map_from_arrays(F.transform(F.col("e"), lambda x: x["off"]), there), o))
        return F.when(dense, spread).otherwise(there)

    return grouped.select(
        "chunk_id", F.when(dense, F.lit("dense")).otherwise(F.lit("sparse")).alias("codec"), valid.alias("n_valid"),
        F.when(~dense, F.transform(F.col("e"), lambda x: x["off"])).alias("offs"), column("s").alias("vals"), column("n").alias("counts"), column("mn").alias("least"), column("mx").alias("most"),
    )


def unpack(chunks: DataFrame, shape: Shape, visit_empty: bool = False) -> DataFrame:
    """Back to cells (a, state); sparse chunks are read as they are, and cells without value are skipped.

    visit_empty: empty cells of dense chunks come too, as rows of 0 facts, for a scan that visits every cell of an uncompressed array.
    """
    offs = F.coalesce("offs", F.sequence(F.lit(0), F.lit(shape.capacity - 1)))
    rows = chunks.select("chunk_id", F.explode(F.arrays_zip(offs.alias("off"), F.col("vals").alias("s"), F.col("counts").alias("n"), F.col("least").alias("mn"), F.col("most").alias("mx"))).alias("c"))
    a = address_of_chunk_cell(F.col("chunk_id"), F.col("c.off"), shape).alias("a")
    if visit_empty:
        none = F.lit(0).cast("long")
        return rows.filter(inside_array_expr(F.col("chunk_id"), F.col("c.off"), shape)).select(a, F.coalesce("c.s", none).alias("s"), F.coalesce("c.n", none).alias("n"), F.col("c.mn").alias("mn"), F.col("c.mx").alias("mx"))
    return rows.filter("c.n is not null").select(a, *[F.col(f"c.{x}").alias(x) for x in STATE])


def load_array(df: DataFrame, encoding: Encoding, threshold: float = THRESHOLD, memory_bytes: int | None = None, element_bytes: int = 8) -> ChunkedArray:
    """Facts to chunks in two passes: cells go to partitions that are ranges of chunks, whose chunks are then built and packed.

    memory_bytes bounds what one partition takes when built in full; Spark deals ranges out by itself without it.
    """
    cells = encoding.cells(df)
    shape = encoding.shape
    chunk = ordinal_expr(F.col("a"), tuple(range(shape.n)), shape)
    if memory_bytes is not None:
        parts = plan_load_partitions(shape, element_bytes, memory_bytes)
        cells = cells.repartitionByRange(len(parts), chunk)
    return ChunkedArray(staged(pack_chunks(cells, shape, threshold)), encoding)


def dump_table(array: ChunkedArray) -> DataFrame:
    """The array as a table of dimension values and state."""
    return array.encoding.decode(unpack(array.chunks, array.shape)).drop("gid")


def chunk_directory(chunks: DataFrame, shape: Shape, element_bytes: int = 4) -> DataFrame:
    """chunk_id, codec, n_valid, n_bytes: what a reader must know of chunks of variable length."""
    size = F.when(F.col("codec") == "dense", F.lit(shape.capacity * element_bytes)).otherwise(F.col("n_valid") * F.lit(4 + element_bytes))
    return chunks.select("chunk_id", "codec", "n_valid", size.cast("long").alias("n_bytes"))


def density(cells: DataFrame, shape: Shape) -> DataFrame:
    """valid, cells and density of an array."""
    return cells.agg(F.count(F.lit(1)).alias("valid")).select("valid", F.lit(shape.cells).cast("long").alias("cells"), (F.col("valid") / F.lit(shape.cells)).alias("density"))


def size_report(cells: DataFrame, shape: Shape, element_bytes: int = 4) -> DataFrame:
    """Bytes of the array as pairs of offset and value, of the table with a number for each dimension, and their ratio."""
    counted = cells.agg(F.count(F.lit(1)).alias("valid"))
    array, rows = F.col("valid") * F.lit(4 + element_bytes), F.col("valid") * F.lit((shape.n + 1) * 4)
    return counted.select("valid", array.alias("array_bytes"), rows.alias("table_bytes"), (rows / array).alias("ratio"))
