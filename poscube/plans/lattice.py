"""Views, spanning trees over them, and the memory they need.

A view is a tuple of dimension numbers in scan order: in the order (D1, .., Dn) D1 varies fastest. Units are array elements.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass
from itertools import combinations, permutations

from ..spec import Shape

View = tuple[int, ...]


def views(order: Sequence[int]) -> list[View]:
    """All subsets in scan order, most dimensions first."""
    return [c for k in range(len(order), -1, -1) for c in combinations(tuple(order), k)]


def edges(order: Sequence[int]) -> list[tuple[View, View]]:
    """(parent, child): the child drops one dimension."""
    return [(v, v[:i] + v[i + 1 :]) for v in views(order) for i in range(len(v))]


def gid(view: View, n: int) -> int:
    """Grouping number: the first dimension is the most significant bit, 1 means collapsed."""
    return sum(1 << (n - 1 - d) for d in range(n) if d not in view)


def view_of(number: int, n: int) -> View:
    return tuple(d for d in range(n) if not number >> (n - 1 - d) & 1)


def view_name(view: View, shape: Shape) -> str:
    return ",".join(shape.names[d] for d in sorted(view)) or "ALL"


def view_cells(view: View, shape: Shape) -> int:
    """Cells of a view's array, known from the shape alone."""
    return math.prod(shape.sizes[d] for d in view)


def chunk_units(view: View, shape: Shape) -> int:
    return math.prod(shape.extents[d] for d in view)


def prefix_length(view: View, parent: View) -> int:
    """Length of the longest beginning of the parent's order that lies in the view."""
    return next((i for i, d in enumerate(parent) if d not in view), len(parent))


def buffer_units(view: View, parent: View, shape: Shape, all_units: str = "chunk") -> int:
    """What a view must hold while its parent is scanned: full sizes along the common prefix, chunk extents along the rest.

    The grand total is one number (`scalar`) or is charged one extent (`chunk`).
    """
    if not view:
        return max(shape.extents) if all_units == "chunk" else 1
    p = prefix_length(view, parent)
    return math.prod(shape.sizes[d] for d in view[:p]) * math.prod(shape.extents[d] for d in view[p:])


@dataclass(frozen=True)
class Tree:
    """A spanning tree: each view's parent; the root has none."""

    order: View
    shape: Shape
    parent: dict[View, View]

    @property
    def root(self) -> View:
        return self.order

    def children(self, view: View) -> list[View]:
        return [v for v in views(self.order) if self.parent.get(v) == view]

    def subtree(self, view: View) -> list[View]:
        return [view, *(x for c in self.children(view) for x in self.subtree(c))]

    def units(self, view: View, all_units: str = "chunk") -> int:
        """The root needs one chunk, every other view its buffer."""
        return chunk_units(view, self.shape) if view == self.root else buffer_units(view, self.parent[view], self.shape, all_units)

    def total(self, all_units: str = "chunk") -> int:
        return sum(self.units(v, all_units) for v in views(self.order))


def min_size_tree(shape: Shape) -> Tree:
    """Each view below its smallest parent; ties go to the first in order."""
    order = tuple(range(shape.n))
    parent = {}
    for v in views(order)[1:]:
        above = [tuple(sorted((*v, d))) for d in order if d not in v]
        parent[v] = min(above, key=lambda u: (view_cells(u, shape), u))
    return Tree(order, shape, parent)


def min_memory_tree(shape: Shape, order: Sequence[int] | None = None) -> Tree:
    """Each view below the parent of which it shares the shortest prefix; ties go to the smaller parent, then to the first in scan order."""
    order = tuple(order) if order is not None else shape.ascending()
    place = {d: i for i, d in enumerate(order)}
    parent = {}
    for v in views(order)[1:]:
        above = [tuple(sorted((*v, d), key=place.__getitem__)) for d in order if d not in v]
        parent[v] = min(above, key=lambda u, v=v: (prefix_length(v, u), view_cells(u, shape), tuple(place[d] for d in u)))
    return Tree(order, shape, parent)


def first_missing_tree(shape: Shape, order: Sequence[int] | None = None) -> Tree:
    """Each view below the one that adds the first missing dimension of the scan order.

    It needs the same memory as the minimum-memory tree for every order and equals it for the ascending one; views without the slowest dimension always
    hang below the one view that drops it alone. Scans run on this tree.
    """
    order = tuple(order) if order is not None else shape.ascending()
    parent = {v: tuple(d for d in order if d in v or d == next(m for m in order if m not in v)) for v in views(order)[1:]}
    return Tree(order, shape, parent)


def level_units(shape: Shape, below: int) -> int:
    """Units of all views `below` levels under the root, in closed form; sizes ascending, extents equal."""
    c, sizes, n = _uniform(shape)
    if below == 0:
        return c**n
    if below == n:
        return c
    return sum(math.comb(below + i - 1, i) * math.prod(sizes[: n - below - i]) * c**i for i in range(n - below + 1))


def tree_units_closed_form(shape: Shape) -> int:
    return sum(level_units(shape, j) for j in range(shape.n + 1))


def _uniform(shape: Shape) -> tuple[int, list[int], int]:
    if not shape.uniform():
        raise ValueError("the closed forms hold for equal chunk extents only")
    return shape.extents[0], sorted(shape.sizes), shape.n


def order_units(shape: Shape, order: Sequence[int], all_units: str = "chunk") -> int:
    return min_memory_tree(shape, order).total(all_units)


def best_order(shape: Shape) -> View:
    """The ascending order needs the least memory."""
    return shape.ascending()


def all_orders(shape: Shape, all_units: str = "chunk") -> list[tuple[View, int]]:
    """All orders with their units, the least first."""
    return sorted(((o, order_units(shape, o, all_units)) for o in permutations(range(shape.n))), key=lambda x: (x[1], x[0]))


def memory_bound_equal(size: float, extent: int, n: int) -> float:
    """Bound of the need when the n - 1 smallest sizes are equal; below it for n of 3 and more."""
    return extent**n + (size + 1 + extent) ** (n - 1)


def memory_bound(shape: Shape) -> float:
    """Bound for any sizes: their place is taken by the geometric mean of the n - 1 smallest. The largest size has no part in it."""
    c, sizes, n = _uniform(shape)
    mean = math.prod(sizes[:-1]) ** (1 / (n - 1)) if n > 1 else 0.0
    return memory_bound_equal(mean, c, n)


def full_units(shape: Shape) -> int:
    """Units when every view but the base is held whole."""
    return math.prod(s + 1 for s in shape.sizes) - shape.cells


def linear_layout_accesses(sizes: Sequence[int], page_cells: int, sweep: int) -> int:
    """Pages read when an array stored in rows (last dimension adjacent) is swept slice by slice along a dimension, keeping one page."""
    n = len(sizes)
    after, before, size = math.prod(sizes[sweep + 1 :]), math.prod(sizes[:sweep]), sizes[sweep]
    reads, last = 0, -1
    for i in range(size):
        for b in range(before):
            begin = (b * size + i) * after
            first, end = begin // page_cells, (begin + after - 1) // page_cells
            reads += end - first + 1 - (first == last)
            last = end
    return reads if n else 0


def chunked_layout_accesses(shape: Shape, sweep: int) -> int:
    """Chunks read by the same sweep when a chunk is one page and one layer of chunks is kept: each chunk once."""
    return math.prod(shape.chunks)
