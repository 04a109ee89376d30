"""Tables in and out: Parquet scans, external files, arrays, cubes by view, SQL names and a sink for timing."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.lattice import gid
from ..spec import CubeSpec


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: Sequence[str] | None = None) -> DataFrame:
    """A table of the given folder; only the columns named are read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_external(spark: SparkSession, path: str, kind: str, schema: str, **options: str) -> DataFrame:
    """A load file in CSV, JSON, ORC or Parquet, with a declared schema (inferring one would read it twice)."""
    if kind not in ("csv", "json", "orc", "parquet"):
        raise ValueError(f"no reader for {kind}")
    return spark.read.schema(schema).options(**options).format(kind).load(path)


def write_array(chunks: DataFrame, path: str, slab_of: int, mode: str = "errorifexists") -> None:
    """Chunks by slabs of slab_of chunk numbers, sorted inside, so that footers tell which files a range of chunks needs."""
    slab = F.floor(F.col("chunk_id") / F.lit(slab_of)).cast("long")
    chunks.withColumn("slab", slab).repartition("slab").sortWithinPartitions("slab", "chunk_id").write.mode(mode).partitionBy("slab").parquet(path)


def read_array(spark: SparkSession, path: str, chunks: tuple[int, int] | None = None, slab_of: int | None = None) -> DataFrame:
    """Chunks, or those from a first to a last number; whole slabs outside are not opened."""
    df = spark.read.parquet(path)
    if chunks:
        df = df.filter(F.col("chunk_id").between(*chunks))
        if slab_of:
            df = df.filter(F.col("slab").between(chunks[0] // slab_of, chunks[1] // slab_of))
    return df.drop("slab")


def write_cube(cube: DataFrame, path: str, mode: str = "errorifexists") -> None:
    """One folder for each view."""
    cube.write.mode(mode).partitionBy("gid").parquet(path)


def read_view(spark: SparkSession, path: str, spec: CubeSpec, dims: Sequence[str]) -> DataFrame:
    """One view by its dimensions; only its folder is read."""
    number = gid(tuple(sorted(spec.names.index(d) for d in dims)), len(spec.names))
    return spark.read.parquet(path).filter(F.col("gid") == number).select(*dims, "sum_m", "n", "min_m", "max_m")


def register(cube: DataFrame, name: str) -> None:
    cube.createOrReplaceTempView(name)


def drain(df: DataFrame) -> None:
    """Computes all rows and keeps none."""
    df.write.format("noop").mode("overwrite").save()
