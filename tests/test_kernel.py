"""The scan kernel against brute force, on random sparse arrays in numpy; no Spark."""

from itertools import permutations

import numpy as np
import pyarrow as pa
import pytest

from poscube.operators.codecs import lz_compress, lz_expand
from poscube.operators.kernel import FINAL, STATISTICS, ScanPlan, scan_kernel
from poscube.plans import lattice as lat
from poscube.spec import Shape


def _scan(shape, order, coords, values, batch=7, spilled=()):
    tree = lat.first_missing_tree(shape, order)
    address = (coords * np.array(shape.strides)).sum(axis=1)
    ordinal, place = np.zeros(len(coords), np.int64), 1
    for d in tree.order:
        ordinal += coords[:, d] // shape.extents[d] * place
        place *= shape.chunks[d]
    by = np.lexsort((address, ordinal))
    ones = np.ones(len(coords), np.int64)
    rows = pa.RecordBatch.from_arrays([pa.array(x[by]) for x in (ordinal, address, values, ones, values, values)], ["ordinal", "a", "s", "n", "mn", "mx"])
    working = frozenset(v for v in tree.parent if not any(set(v) <= set(s) and v in tree.subtree(s) for s in spilled))
    plan = ScanPlan(tree, tree.root, working, frozenset(), frozenset(spilled))
    return tree, [r for b in scan_kernel(plan)(iter(rows.slice(i, batch) for i in range(0, len(rows), batch))) for r in b.to_pylist()]


def _brute(shape, coords, values):
    want = {}
    for v in lat.views(range(shape.n)):
        for c, x in zip(coords, values, strict=True):
            a = sum((int(c[d]) if d in v else shape.sizes[d]) * shape.strides[d] for d in range(shape.n))
            s, n, lo, hi = want.get(a, (0, 0, x, x))
            want[a] = (s + x, n + 1, min(lo, x), max(hi, x))
    return want


@pytest.mark.parametrize("seed", range(12))
def test_all_views_of_random_arrays(seed):
    rng = np.random.default_rng(seed)
    n = int(rng.integers(1, 5))
    shape = Shape.of([int(x) for x in rng.integers(1, 9, n)], int(rng.integers(1, 4)))
    grid = np.stack(np.meshgrid(*[np.arange(s) for s in shape.sizes], indexing="ij"), -1).reshape(-1, n)
    coords = grid[rng.random(len(grid)) < rng.choice([0.05, 0.3, 0.8, 1.0])]
    values = rng.integers(-50, 50, len(coords))
    for order in list(permutations(range(n)))[:6]:
        tree, rows = _scan(shape, order, coords, values)
        got = {r["a"]: (r["s"], r["n"], r["mn"], r["mx"]) for r in rows if r["kind"] == FINAL}
        assert got == _brute(shape, coords, values)
        assert sum(r["kind"] == FINAL for r in rows) == len(got)  # every cell is written once
        for r in rows:
            if r["kind"] == STATISTICS:
                assert r["a"] <= tree.total("scalar") and r["s"] == len(coords)


def test_views_come_out_in_their_own_order():
    shape = Shape.of([4, 4, 4], 2, "ABC")
    grid = np.stack(np.meshgrid(*[np.arange(4)] * 3, indexing="ij"), -1).reshape(-1, 3)
    _, rows = _scan(shape, (0, 1, 2), grid, np.arange(64), batch=64)
    for v in lat.views((0, 1, 2))[1:]:
        chunks = []
        for r in rows:
            if r["gid"] == lat.gid(v, 3) and r["kind"] == FINAL:
                place, ordinal = 1, 0
                for d in v:
                    ordinal += r["a"] // shape.strides[d] % 5 // 2 * place
                    place *= 2
                chunks.append(ordinal)
        assert chunks == sorted(chunks)


def test_empty_array():
    assert _scan(Shape.of([3, 3], 2), (0, 1), np.empty((0, 2), int), np.empty(0, int))[1] == []


@pytest.mark.parametrize("data", [b"", b"a", b"abababababababab" * 50, bytes(range(256)) * 3, np.random.default_rng(1).integers(0, 4, 200_000, np.uint8).tobytes(), np.random.default_rng(2).bytes(150_000)])
def test_dictionary_coder_round_trip(data):
    assert lz_expand(lz_compress(data)) == data
