"""Functions for SQL: the lattice and the cells of chunks as table functions, names of views, and the addition of dense chunks."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf
from pyspark.sql.types import ArrayType, LongType

from ..plans.lattice import first_missing_tree, gid, view_name, views
from ..spec import Shape


@udtf(returnType="gid bigint, depth int, view string, parent string, units bigint")
class CubeViews:
    """cube_views(sizes, extent): all views of an array, with their parents in the scan tree and the units of their buffers."""

    def eval(self, sizes: list, extent: int) -> Iterator[tuple]:
        shape = Shape.of([int(s) for s in sizes], int(extent))
        tree = first_missing_tree(shape)
        for v in views(tree.order):
            up = tree.parent.get(v)
            yield gid(v, shape.n), shape.n - len(v), view_name(v, shape), view_name(up, shape) if up is not None else None, tree.units(v, "scalar")


@udtf(returnType="off int, val bigint")
class ChunkCells:
    """chunk_cells(offs, vals): the valid cells of a chunk of either codec."""

    def eval(self, offs: list | None, vals: list) -> Iterator[tuple]:
        for o, v in zip(range(len(vals)) if offs is None else offs, vals, strict=True):
            if v is not None:
                yield int(o), int(v)


#: view_name(gid, names): the dimensions that a view keeps, in SQL; the first one has the highest bit of gid.
VIEW_NAME = """CREATE OR REPLACE TEMPORARY FUNCTION view_name(number BIGINT, names STRING) RETURNS STRING RETURN
    coalesce(nullif(array_join(filter(split(names, ','), (x, i) -> shiftright(number, size(split(names, ',')) - 1 - i) & 1 = 0), ','), ''), 'ALL')"""


@F.pandas_udf(ArrayType(LongType()))
def array_merge_sum(chunks: pd.Series) -> list:
    """Adds dense chunks cell by cell; null cells count as 0."""
    total = None
    for c in chunks:
        own = pa.array(c, pa.int64(), from_pandas=True).fill_null(0).to_numpy()
        total = own if total is None else total + own
    return [] if total is None else total.tolist()


def register_functions(spark: SparkSession) -> None:
    spark.udtf.register("cube_views", CubeViews)
    spark.udtf.register("chunk_cells", ChunkCells)
    spark.sql(VIEW_NAME)
    spark.udf.register("array_merge_sum", array_merge_sum)
