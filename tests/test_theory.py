"""Worked examples and properties of the memory theory; no Spark."""

import math
import random
from itertools import permutations

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from poscube.plans import lattice as lat
from poscube.plans import planner
from poscube.spec import Shape

ABC = Shape.of([16, 16, 16], 4, "ABC")


def test_units_of_the_16_cube():
    tree = lat.min_memory_tree(ABC, (0, 1, 2))
    units = {lat.view_name(v, ABC): tree.units(v) for v in lat.views(tree.order)}
    assert units == {"A,B,C": 64, "A,B": 256, "A,C": 64, "B,C": 16, "A": 16, "B": 4, "C": 4, "ALL": 4}
    assert tree.units((), "scalar") == 1
    assert tree.total() == 428 and tree.total("scalar") == 425


def test_tree_of_the_16_cube():
    tree = lat.min_memory_tree(ABC, (0, 1, 2))
    assert tree.parent[(0,)] == (0, 1) and tree.parent[(1,)] == (0, 1) and tree.parent[(2,)] == (0, 2) and tree.parent[()] == (0,)


def test_orders_of_four_dimensions():
    shape = Shape.of([10, 100, 1000, 10000], 10)
    assert lat.order_units(shape, (0, 1, 2, 3), "scalar") == 1_023_541
    assert lat.order_units(shape, (3, 1, 2, 0), "scalar") == 1_012_221_331
    assert lat.best_order(shape) == (0, 1, 2, 3)


def test_regimes_of_the_measured_shape():
    assert [4 * u for u in planner.regimes(Shape.of([40, 40, 40, 100], 10))][:4] == [391_084, 130_440, 68_400, 56_000]
    assert round(4 * lat.memory_bound(Shape.of([40, 40, 40, 100], 10))) == 570_604
    assert {lat.min_memory_tree(Shape.of([40, 40, 40, last], 10)).total("scalar") for last in (40, 100, 1000)} == {97_771}


def test_bound_needs_three_dimensions():
    shape = Shape.of([4, 28], 4)
    assert lat.min_memory_tree(shape).total() == 28 and lat.memory_bound(shape) == pytest.approx(25)


shapes = st.tuples(st.integers(2, 5), st.integers(2, 5)).flatmap(lambda x: st.tuples(st.lists(st.integers(x[1], 60), min_size=x[0], max_size=x[0]), st.just(x[1])))


@settings(max_examples=60, deadline=None)
@given(shapes)
def test_closed_form_equals_the_tree(case):
    sizes, extent = case
    shape = Shape.of(sorted(sizes), extent)
    assert lat.min_memory_tree(shape).total() == lat.tree_units_closed_form(shape)
    if shape.n >= 3:
        assert lat.min_memory_tree(shape).total() <= lat.memory_bound(shape) * (1 + 1e-9)


@settings(max_examples=25, deadline=None)
@given(shapes)
def test_ascending_order_is_best_and_trees_agree(case):
    sizes, extent = case
    shape = Shape.of(sizes[:4], extent)
    best = lat.min_memory_tree(shape).total()
    for order in permutations(range(shape.n)):
        assert best <= lat.min_memory_tree(shape, order).total()
        assert lat.min_memory_tree(shape, order).total() == lat.first_missing_tree(shape, order).total()


@settings(max_examples=40, deadline=None)
@given(shapes, st.integers(0, 10_000))
def test_staircase(case, seed):
    sizes, extent = case
    shape = Shape.of(sizes, extent)
    least = planner.floor_units(lat.first_missing_tree(shape), all_units="scalar")
    need = planner.regimes(shape)[0]
    budgets = sorted({need, need - 1, least, least - 1, random.Random(seed).randint(1, need + 5)}, reverse=True)
    steps = planner.staircase(shape, budgets)
    known = [k for _, k, _ in steps if k is not None]
    assert known == sorted(known)
    for budget, k, passes in steps:
        assert (k is None) == (budget < least)
        assert k is None or (k == 0) == (budget >= need) and (passes == 1 or k > 0)


def test_exhaustive_policy_is_never_worse():
    tree = lat.first_missing_tree(Shape.of([10, 15, 10, 25]))
    for budget in range(1125, 3400, 75):
        greedy, best = planner.allocate(tree, budget, all_units="scalar"), planner.allocate(tree, budget, policy="exhaustive", all_units="scalar")
        assert len(best.incomplete) <= len(greedy.incomplete) and best.units <= budget
    with pytest.raises(planner.BudgetTooSmall):
        planner.allocate(tree, 1124, all_units="scalar")
    with pytest.raises(ValueError):
        planner.allocate(tree, 5000, policy="none")


def test_load_partitions():
    shape = Shape.of([8, 2], 2)
    assert planner.plan_load_partitions(Shape.of([8], 1), 4, 16) == [(0, 4), (4, 8)]
    assert planner.load_cost(shape, 4, 32, 10, 12, hybrid=True) < planner.load_cost(shape, 4, 32, 10, 12)


def test_layouts():
    assert lat.linear_layout_accesses((100, 200), 10, 0) == 2000 and lat.linear_layout_accesses((100, 200), 10, 1) == 20000
    assert lat.full_units(ABC) == 17**3 - 16**3


def test_address_guard():
    with pytest.raises(ValueError):
        Shape.of([1 << 20] * 4)
    assert math.prod(Shape.of([7, 5], 3).chunks) == 6
