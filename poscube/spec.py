"""What a cube is computed over: dimensions, measure, shape of the array."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass, field

DEFAULT_EXTENT = 5
#: A packed cell address must fit a signed 64-bit number.
MAX_ADDRESS = 1 << 63


@dataclass(frozen=True)
class Shape:
    """Sizes and chunk extents of an array, by dimension."""

    names: tuple[str, ...]
    sizes: tuple[int, ...]
    extents: tuple[int, ...]

    def __post_init__(self) -> None:
        if not len(self.names) == len(self.sizes) == len(self.extents):
            raise ValueError("names, sizes and extents must have the same length")
        if len(set(self.names)) != len(self.names):
            raise ValueError("dimension names must differ")
        if any(s < 1 for s in self.sizes) or any(e < 1 for e in self.extents):
            raise ValueError("sizes and extents must be at least 1")
        if math.prod(s + 1 for s in self.sizes) >= MAX_ADDRESS:
            raise ValueError("the packed address of a cell needs more than 63 bits; leave out a dimension or coarsen it")

    @classmethod
    def of(cls, sizes: Sequence[int], extent: int | Sequence[int] = DEFAULT_EXTENT, names: Sequence[str] | None = None) -> Shape:
        names = tuple(names) if names else tuple(f"d{i}" for i in range(len(sizes)))
        extents = tuple(extent for _ in sizes) if isinstance(extent, int) else tuple(extent)
        return cls(names, tuple(sizes), tuple(min(e, s) if not isinstance(extent, int) else e for e, s in zip(extents, sizes, strict=True)))

    @property
    def n(self) -> int:
        return len(self.sizes)

    @property
    def chunks(self) -> tuple[int, ...]:
        """Number of chunks along each dimension; the last one may be ragged."""
        return tuple(-(-s // e) for s, e in zip(self.sizes, self.extents, strict=True))

    @property
    def cells(self) -> int:
        return math.prod(self.sizes)

    @property
    def capacity(self) -> int:
        """Cells of a full chunk."""
        return math.prod(self.extents)

    @property
    def strides(self) -> tuple[int, ...]:
        """Place values of the packed address, in which each dimension has one digit more for "collapsed"."""
        return tuple(math.prod(s + 1 for s in self.sizes[:i]) for i in range(self.n))

    def uniform(self) -> bool:
        return len(set(self.extents)) == 1

    def ascending(self) -> tuple[int, ...]:
        """Dimensions by size, the smallest first; equal sizes stay in order."""
        return tuple(sorted(range(self.n), key=lambda i: self.sizes[i]))

    def subset(self, dims: Sequence[int]) -> Shape:
        return Shape(tuple(self.names[i] for i in dims), tuple(self.sizes[i] for i in dims), tuple(self.extents[i] for i in dims))


@dataclass(frozen=True)
class DimSpec:
    """One dimension. With a size, values are positions 0..size-1 already; else members are fitted on the data."""

    name: str
    size: int | None = None
    extent: int | None = None


@dataclass(frozen=True)
class CubeSpec:
    """Dimensions and the measure column (whole numbers; money as cents)."""

    dims: tuple[DimSpec, ...]
    measure: str = "m"
    extent: int = DEFAULT_EXTENT
    names: tuple[str, ...] = field(init=False)

    def __post_init__(self) -> None:
        object.__setattr__(self, "names", tuple(d.name for d in self.dims))

    @classmethod
    def of(cls, dims: Sequence[str | DimSpec], measure: str = "m", extent: int = DEFAULT_EXTENT) -> CubeSpec:
        return cls(tuple(d if isinstance(d, DimSpec) else DimSpec(d) for d in dims), measure, extent)
