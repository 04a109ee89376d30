"""Lineage cuts in a folder that all executors share, so that lost executors cost no recomputation of whole plans."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Bytes of a batch that a plan run here hands to Python at most; the buffers on both sides of a worker are several times as large.
BATCH_BYTES, READ_ROWS = 4 << 20, 512
_BATCHES = "spark.sql.execution.arrow.maxBytesPerBatch", "spark.sql.parquet.columnarReaderBatchSize"
_made: list[tuple[SparkSession, str]] = []
_registered: list[bool] = []


def checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder for lineage cuts: spark.checkpoint.dir of the session, else one of our own.

    A folder of our own is only made in local mode, where driver and executors are one process.
    """
    known = spark.conf.get("spark.checkpoint.dir", None)
    if known:
        return known
    context = spark.sparkContext
    if not context.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoints-"))
    return context.getCheckpointDir()


@contextmanager
def small_batches(spark: SparkSession, size: int = BATCH_BYTES) -> Iterator[None]:
    """Plans that run inside hand Python batches of at most `size` bytes and read Parquet READ_ROWS rows at a time; the session's own settings hold again afterwards."""
    known = {name: spark.conf.get(name, None) for name in _BATCHES}
    for name, value in zip(_BATCHES, (size, READ_ROWS), strict=True):
        spark.conf.set(name, str(value))
    try:
        yield
    finally:
        for name, value in known.items():
            if value is None:
                spark.conf.unset(name)
            else:
                spark.conf.set(name, value)


def cut(df: DataFrame) -> DataFrame:
    """Cuts the lineage with a reliable checkpoint; for tables of few or narrow rows."""
    checkpoint_dir(df.sparkSession)
    with small_batches(df.sparkSession):
        return df.checkpoint(eager=True)


def staged(df: DataFrame) -> DataFrame:
    """Writes df as Parquet in the shared folder and reads it back; for wide tables read more than once.

    The files go at the end of the innermost `scratch`, else when the driver's Python ends.
    """
    spark = df.sparkSession
    path = f"{checkpoint_dir(spark)}/staged-{uuid.uuid4().hex}"
    with small_batches(spark):
        df.write.parquet(path)
    if not _registered:
        atexit.register(_drop_staged)
        _registered.append(True)
    _made.append((spark, path))
    again = spark.read.schema(df.schema).parquet(path)
    again._staged_path = path  # type: ignore[attr-defined]
    return again


@contextmanager
def scratch() -> Iterator[Callable[[DataFrame], DataFrame]]:
    """Deletes the tables staged inside when it is left, but for those handed to the function it gives; nothing that is returned may still read the others."""
    first = len(_made)
    kept: set[str] = set()

    def keep(df: DataFrame) -> DataFrame:
        kept.add(df._staged_path)  # type: ignore[attr-defined]
        return df

    yield keep
    for spark, path in [x for x in _made[first:] if x[1] not in kept]:
        _made.remove((spark, path))
        _delete(spark, path)


def _delete(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def _drop_staged() -> None:
    for spark, path in _made:
        try:
            _delete(spark, path)
        except Exception:  # noqa: BLE001  the session has ended: its shared folder is cleaned with it
            return
