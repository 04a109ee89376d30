"""Positions, packed addresses, chunk numbers and offsets as column expressions; all of it stays in generated code.

The packed address of a cell holds one digit for each dimension, the first dimension lowest; the digit equal to the size stands for "collapsed".
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..plans.lattice import View
from ..spec import Shape


def _div(a: Column, b: int) -> Column:
    return F.call_function("div", a, F.lit(b).cast("long"))


def _total(terms: list[Column]) -> Column:
    out = F.lit(0).cast("long")
    for t in terms:
        out = out + t
    return out


def address_expr(positions: Mapping[str, Column], shape: Shape) -> Column:
    """Packed address; dimensions without position are collapsed."""
    return _total([positions.get(n, F.lit(s)).cast("long") * F.lit(k).cast("long") for n, s, k in zip(shape.names, shape.sizes, shape.strides, strict=True)])


def digit_expr(address: Column, dim: int, shape: Shape) -> Column:
    return (_div(address, shape.strides[dim]) % F.lit(shape.sizes[dim] + 1)).cast("int")


def collapse_expr(address: Column, dims: Sequence[int], shape: Shape) -> Column:
    """The address with further dimensions collapsed."""
    out = address
    for d in dims:
        out = out + (F.lit(shape.sizes[d]) - digit_expr(address, d, shape)).cast("long") * F.lit(shape.strides[d]).cast("long")
    return out


def gid_expr(address: Column, shape: Shape) -> Column:
    return _total([(digit_expr(address, d, shape) == shape.sizes[d]).cast("long") * F.lit(1 << (shape.n - 1 - d)).cast("long") for d in range(shape.n)])


def coords_expr(address: Column, shape: Shape) -> list[Column]:
    """Positions by dimension name, null where collapsed."""
    return [F.when(digit_expr(address, d, shape) < shape.sizes[d], digit_expr(address, d, shape)).alias(shape.names[d]) for d in range(shape.n)]


def chunk_digit_expr(address: Column, dim: int, shape: Shape) -> Column:
    return _div(digit_expr(address, dim, shape), shape.extents[dim]).cast("int")


def ordinal_expr(address: Column, order: View, shape: Shape) -> Column:
    """Number of a cell's chunk in scan order; the first dimension of the order varies fastest."""
    terms, place = [], 1
    for d in order:
        terms.append(chunk_digit_expr(address, d, shape).cast("long") * F.lit(place).cast("long"))
        place *= shape.chunks[d]
    return _total(terms)


def offset_expr(address: Column, shape: Shape) -> Column:
    """Offset of a cell in its chunk, laid out with full extents, the first dimension fastest."""
    terms, place = [], 1
    for d in range(shape.n):
        terms.append((digit_expr(address, d, shape) % F.lit(shape.extents[d])).cast("long") * F.lit(place).cast("long"))
        place *= shape.extents[d]
    return _total(terms).cast("int")


def address_of_chunk_cell(chunk: Column, offset: Column, shape: Shape) -> Column:
    """Back from chunk number (natural order) and offset to the packed address."""
    terms, chunk_place, cell_place = [], 1, 1
    for d in range(shape.n):
        k = _div(chunk, chunk_place) % F.lit(shape.chunks[d])
        o = _div(offset.cast("long"), cell_place) % F.lit(shape.extents[d])
        terms.append((k * F.lit(shape.extents[d]) + o) * F.lit(shape.strides[d]).cast("long"))
        chunk_place *= shape.chunks[d]
        cell_place *= shape.extents[d]
    return _total(terms)


def inside_array_expr(chunk: Column, offset: Column, shape: Shape) -> Column:
    """Whether an offset of a chunk is a cell of the array; at ragged ends some are not."""
    inside, chunk_place, cell_place = F.lit(True), 1, 1
    for d in range(shape.n):
        k = _div(chunk, chunk_place) % F.lit(shape.chunks[d])
        o = _div(offset.cast("long"), cell_place) % F.lit(shape.extents[d])
        inside = inside & (k * F.lit(shape.extents[d]) + o < F.lit(shape.sizes[d]))
        chunk_place *= shape.chunks[d]
        cell_place *= shape.extents[d]
    return inside


def chunk_capacity_expr(chunk: Column, shape: Shape) -> Column:
    """Cells of a chunk, fewer at ragged ends."""
    out, place = F.lit(1).cast("long"), 1
    for d in range(shape.n):
        k = _div(chunk, place) % F.lit(shape.chunks[d])
        out = out * F.least(F.lit(shape.extents[d]).cast("long"), F.lit(shape.sizes[d]).cast("long") - k * F.lit(shape.extents[d]))
        place *= shape.chunks[d]
    return out
