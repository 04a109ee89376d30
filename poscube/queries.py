"""Registered queries of the cube engine and the SQL that checks them."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads as w
from .functions.registered import register_functions
from .lineage import checkpoint_dir, cut
from .operators import codecs, storage
from .operators.cubes import aggregate_view, build_cube, compare_cubes, cube_diff, cube_native, grouping_sets, merge_cubes, rollup, view_stats
from .operators.encode import fit_dimensions
from .operators.joins import asof_join, interval_join
from .operators.measures import distinct_cube, measures_cube, variance_cube
from .operators.olap import CubeView, cell_at, dice_cells
from .operators.scans import scan_cube, sweep_view
from .operators.sorted_table import in_order, passes_needed
from .plans import lattice as lat
from .plans import planner
from .sources.tables import read_array, read_table, read_view, write_array, write_cube
from .spec import CubeSpec, Shape
from .streaming import incremental

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def _add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLE_SQL[name] = sql


# --- cubes -------------------------------------------------------------------------------------------------------

#: Workloads of each method; options give what else the method is called with.
_EVERYWHERE = tuple(w.ALL)
_SOME = ("N1", "N4", "N8", "N9", "N10", "N12", "W1a", "W2b", "W3a", "W4a")
_FEW = ("N1", "N9", "N12", "W2b", "W3c")
METHODS: dict[str, tuple[str, tuple[str, ...], dict]] = {
    "native": ("native", _EVERYWHERE, {}),
    "shared": ("shared", _EVERYWHERE, {}),
    "shared_sql": ("shared_sql", _SOME, {}),
    "separate": ("separate", (*_SOME, "W4b", "W4c"), {}),
    "from_base": ("from_base", _FEW, {}),
    "all_resident": ("all_resident", _FEW, {}),
    "shared_slabs": ("shared", ("N3", "N5", "N8", "N12", "W1c", "W2b", "W3c"), {"slabs": True}),
    "budgeted": ("budgeted", ("N12", "W1a", "W2a", "W2b", "W2c", "W2d", "W4c"), {"memory_units": 1800}),
    "sorted": ("sorted", ("N1", "N9", "N12", "W1a", "W1b", "W1c", "W2a", "W2b", "W2c", "W2d", "W3a", "W3b", "W3c"), {}),
    "sorted_presorted": ("sorted_presorted", ("N1", "W1a", "W1b", "W1c", "W2b", "W2d"), {}),
    "hashed": ("hashed", ("N1", "N12", "W2b"), {}),
    "bridge": ("bridge", ("N1", "N8", "N12", "W1a", "W1b", "W1c", "W2b", "W2d"), {}),
}


def _cube(name: str, method: str, options: dict) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        work = w.ALL[name].at(spark, sf_dir)
        facts = work.facts(spark, sf_dir)
        return build_cube(in_order(facts, work.spec()) if method == "sorted_presorted" else facts, work.spec(), method, **options).rows

    return query


for _label, (_method, _names, _options) in METHODS.items():
    for _name in _names:
        _add(f"cube_{_label}_{_name}", _cube(_name, _method, _options), w.cube_sql(_name))
_add("cube_reversed_order_W2b", lambda s, d: build_cube((x := w.ALL["W2b"].at(s, d)).facts(s, d), x.spec(), "shared", order=["d3", "d1", "d2", "d0"]).rows, w.cube_sql("W2b"))
_add("cube_ragged_W3a", lambda s, d: build_cube((x := w.ALL["W3a"].at(s, d)).facts(s, d), x.spec(extent=7), "shared").rows, w.cube_sql("W3a"))
_add("cube_views_subset_N1", lambda s, d: build_cube(w.ALL["N1"].facts(s, d), w.ALL["N1"].spec(), "shared", views=[["r_name", "ship_year"], ["p_type"], []]).rows,
     f"SELECT * FROM ({w.cube_sql('N1')}) WHERE gid IN (6, 13, 15)")



def _heavy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Slabs of more than half an even share are cut along the next dimension too."""
    encoding, cells = _cells("N12")(spark, sf_dir)
    return encoding.decode(scan_cube(cut(cells), encoding.shape, slabs=True, heavy_cells=1, heavy=0.5).cells)


_add("cube_heavy_slabs_N12", _heavy, w.cube_sql("N12"))
_N1_DIMS = ", ".join(w.ALL["N1"].dims)
_N1_AGG = f"SELECT GROUPING_ID({_N1_DIMS})::BIGINT AS gid, {_N1_DIMS}, sum(m)::BIGINT AS sum_m, count(*) AS n, min(m) AS min_m, max(m) AS max_m FROM ({w.ALL['N1'].sql()})"
_add("cube_rollup_N1", lambda s, d: rollup(w.ALL["N1"].facts(s, d), w.ALL["N1"].spec()), f"{_N1_AGG} GROUP BY ROLLUP ({_N1_DIMS})")
_add("cube_grouping_sets_N1", lambda s, d: grouping_sets(w.ALL["N1"].facts(s, d), w.ALL["N1"].spec(), [["r_name", "p_type"], ["c_mktsegment"], ["p_type", "ship_year"], []]),
     f"{_N1_AGG} GROUP BY GROUPING SETS ((r_name, p_type), (c_mktsegment), (p_type, ship_year), ())")

_LINES = "SELECT l_returnflag, l_linestatus, CAST(l_linenumber AS INT) AS l_linenumber, CASE WHEN l_orderkey % 7 > 0 THEN CAST(l_quantity AS INT) END AS quantity, CAST(round(l_discount * 100) AS INT) AS discount, CAST(l_suppkey % 100 AS BIGINT) AS supplier FROM lineitem"
_FLAGS = "l_returnflag", "l_linestatus", "l_linenumber"


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.sql(_LINES.replace("FROM lineitem", "FROM {lineitem}"), lineitem=read_table(spark, sf_dir, "lineitem"))


def _flag_cube(what: str) -> str:
    return f"SELECT GROUPING_ID({', '.join(_FLAGS)})::BIGINT AS gid, {', '.join(_FLAGS)}, {what} FROM ({_LINES}) GROUP BY CUBE ({', '.join(_FLAGS)})"


_add("cube_two_measures", lambda s, d: measures_cube(_lines(s, d), CubeSpec.of(_FLAGS), ["quantity", "discount"]),
     _flag_cube("count(*) AS n, " + ", ".join(f"sum({m})::BIGINT AS sum_{m}, min({m})::BIGINT AS min_{m}, max({m})::BIGINT AS max_{m}" for m in ("quantity", "discount"))))
_SPREAD = "(count(quantity)::HUGEINT * sum(quantity * quantity)::HUGEINT - sum(quantity)::HUGEINT * sum(quantity)::HUGEINT)::DOUBLE / (count(quantity) * (count(quantity) - 1))::DOUBLE"
_VARIANCE = f"CASE WHEN count(quantity) > 1 THEN {_SPREAD} END"
_add("cube_variance", lambda s, d: variance_cube(_lines(s, d), CubeSpec.of(_FLAGS, "quantity")),
     _flag_cube(f"count(quantity) AS n, sum(quantity) / count(quantity)::DOUBLE AS mean, {_VARIANCE} AS variance, sqrt({_VARIANCE}) AS stddev"))


def _sketched(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sketches' estimates against the exact counts, cell by cell."""
    spec, lines = CubeSpec.of(_FLAGS), _lines(spark, sf_dir)
    exact = lines.cube(*_FLAGS).agg(F.grouping_id().cast("long").alias("gid"), F.count_distinct("supplier").alias("exact"))
    exact = exact.select(F.col("gid").alias("g"), *[F.col(x).alias(f"e_{x}") for x in _FLAGS], "exact")
    found = distinct_cube(lines, spec, "supplier")
    same = found["gid"] == exact["g"]
    for x in _FLAGS:
        same = same & found[x].eqNullSafe(exact[f"e_{x}"])
    return found.join(exact, same, "full").select("gid", *_FLAGS, "exact", (F.abs(F.col("distinct") - F.col("exact")) <= 0.1 * F.col("exact")).alias("close"))


_add("cube_distinct_sketches", _sketched, _flag_cube("count(DISTINCT supplier) AS exact, true AS close"))


def _compared(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = CubeSpec.of(["r_name", "p_type"])
    facts = w.ALL["N1"].facts(spark, sf_dir)
    one, two = (cube_native(facts.filter(F.col("ship_year") == y).filter(f"p_type <> '{t}'"), spec) for y, t in ((1996, "ECONOMY"), (1997, "PROMO")))
    return compare_cubes(one, two, spec.names)


def _one_year(year: int, without: str, shown: str) -> str:
    other = "sum_a" if shown == "sum_b" else "sum_b"
    return f"SELECT GROUPING_ID(r_name, p_type)::BIGINT AS gid, r_name, p_type, sum(m)::BIGINT AS {shown}, NULL::BIGINT AS {other} FROM ({w.ALL['N1'].sql()}) WHERE ship_year = {year} AND p_type <> '{without}' GROUP BY CUBE (r_name, p_type)"


_add("cube_compare_years", _compared,
     f"SELECT gid, r_name, p_type, max(sum_a) AS sum_a, max(sum_b) AS sum_b, coalesce(max(sum_b), 0) - coalesce(max(sum_a), 0) AS change FROM (SELECT gid, r_name, p_type, sum_a, sum_b FROM ({_one_year(1996, 'ECONOMY', 'sum_a')}) UNION ALL SELECT gid, r_name, p_type, sum_a, sum_b FROM ({_one_year(1997, 'PROMO', 'sum_b')})) GROUP BY gid, r_name, p_type")

_JSON = "SELECT event_type, CAST(get_json_object(props, '$.k') AS INT) AS k, CAST(round(value * 100) AS BIGINT) AS m FROM {events}"
_add("cube_json_member", lambda s, d: build_cube(s.sql(_JSON, events=read_table(s, d, "events")), CubeSpec.of(["event_type", "k"]), "shared").rows,
     "SELECT GROUPING_ID(event_type, k)::BIGINT AS gid, event_type, k, sum(m)::BIGINT AS sum_m, count(*) AS n, min(m) AS min_m, max(m) AS max_m FROM (SELECT event_type, CAST(json_extract_string(props, '$.k') AS INT) AS k, CAST(round(value * 100) AS BIGINT) AS m FROM events) GROUP BY CUBE (event_type, k)")

# --- one view, differences, merging --------------------------------------------------------------------------------


def _n1(spark: SparkSession, sf_dir: str) -> CubeView:
    work = w.ALL["N1"]
    return CubeView(cube_native(work.facts(spark, sf_dir), work.spec()), work.spec())


def _view_sql(name: str, *dims: str, more: str = "") -> str:
    group = f"GROUP BY {', '.join(dims)}" if dims else ""
    head = "".join(f"{d}, " for d in dims)
    return f"SELECT {head}sum(m)::BIGINT AS sum_m, count(*) AS n, min(m) AS min_m, max(m) AS max_m{more} FROM ({w.ALL[name].sql()}) {group}"


_add("aggregate_view_N1", lambda s, d: aggregate_view(w.ALL["N1"].facts(s, d), w.ALL["N1"].spec(), ["p_type", "ship_year"]), _view_sql("N1", "p_type", "ship_year"))


def _swept(spark: SparkSession, sf_dir: str) -> DataFrame:
    work = w.ALL["W2b"].at(spark, sf_dir)
    facts = work.facts(spark, sf_dir)
    encoding = fit_dimensions(facts, work.spec())
    return encoding.decode(sweep_view(encoding.cells(facts), encoding.shape, (1, 3))).select("d1", "d3", "sum_m", "n", "min_m", "max_m")


_add("sweep_view_W2b", _swept, _view_sql("W2b", "d1", "d3"))
_add("cube_diff_W2b", lambda s, d: cube_diff(build_cube((x := w.ALL["W2b"].at(s, d)).facts(s, d), x.spec(), "shared").rows, build_cube(x.facts(s, d), x.spec(), "sorted").rows),
     f"SELECT *, 'a' AS side FROM ({w.cube_sql('W2b')}) WHERE false")


def _merged(spark: SparkSession, sf_dir: str) -> DataFrame:
    work = w.ALL["W4a"].at(spark, sf_dir)
    facts, spec = work.facts(spark, sf_dir), work.spec()
    halves = [build_cube(facts.filter(c), spec, "shared").rows for c in ("m % 2 = 0", "m % 2 <> 0")]
    return merge_cubes(*halves, spec.names)


_add("merge_cubes_W4a", _merged, w.cube_sql("W4a"))
_add("view_stats_N1", lambda s, d: view_stats(_n1(s, d).rows, w.ALL["N1"].spec()).select("gid", "cells", "facts"), f"SELECT gid, count(*) AS cells, sum(n)::BIGINT AS facts FROM ({w.cube_sql('N1')}) GROUP BY gid")

# --- theory: trees, memory, orders, passes -------------------------------------------------------------------------

_W2 = Shape.of(w.ARRAYS["W2b"].sizes)


def _rows(schema: str, make: Callable[[], list[tuple]]) -> Query:
    return lambda spark, sf_dir: spark.createDataFrame(make(), schema)


def _tree_rows(tree: lat.Tree) -> list[tuple]:
    return [(lat.gid(v, tree.shape.n), lat.gid(p, tree.shape.n)) for v, p in tree.parent.items()]


# The parent adds the smallest missing dimension: d0, d2 (10 each), d1 (15), d3 (25); bits of gid: d0 8, d1 4, d2 2, d3 1.
_TREE_SQL = "SELECT g AS gid, g - CASE WHEN g & 8 > 0 THEN 8 WHEN g & 2 > 0 THEN 2 WHEN g & 4 > 0 THEN 4 ELSE 1 END AS parent FROM (SELECT unnest(range(1, 16)) AS g)"
_add("tree_minsize", _rows("gid long, parent long", lambda: _tree_rows(lat.min_size_tree(_W2))), _TREE_SQL)
_add("tree_minmem", _rows("gid long, parent long", lambda: _tree_rows(lat.min_memory_tree(_W2))), _TREE_SQL)


def _rule1() -> list[tuple]:
    shape = Shape.of([16, 16, 16], 4, "ABC")
    tree = lat.min_memory_tree(shape, (0, 1, 2))
    return [(lat.view_name(v, shape), tree.units(v)) for v in lat.views(tree.order)]


_add("rule1_units", _rows("view string, units long", _rule1), "SELECT * FROM (VALUES ('A,B,C', 4 * 4 * 4), ('A,B', 16 * 16), ('A,C', 16 * 4), ('B,C', 4 * 4), ('A', 16), ('B', 4), ('C', 4), ('ALL', 4)) t(view, units)")


def _rule2() -> list[tuple]:
    shape = Shape.of([40, 40, 40, 100], 10)
    tree = lat.min_memory_tree(shape)
    return [(j, sum(tree.units(v) for v in lat.views(tree.order) if len(v) == 4 - j)) for j in range(5)]


_add("rule2_levels", _rows("below int, units long", _rule2),
     "SELECT * FROM (VALUES (0, 10 * 10 * 10 * 10), (1, 40 * 40 * 40 + 40 * 40 * 10 + 40 * 10 * 10 + 10 * 10 * 10), (2, 40 * 40 + 2 * 40 * 10 + 3 * 10 * 10), (3, 40 + 3 * 10), (4, 10)) t(below, units)")


def _orders() -> list[tuple]:
    shape = Shape.of([10, 100, 1000, 10000], 10, "ABCD")
    found = {"".join(shape.names[d] for d in o): u for o, u in lat.all_orders(shape, "scalar")}
    return [("best", *min(found.items(), key=lambda x: x[1])), ("largest first", "DBCA", found["DBCA"])]


_add("order_ranking", _rows("which string, scan_order string, units long", _orders), "SELECT * FROM (VALUES ('best', 'ABCD', 1023541), ('largest first', 'DBCA', 1012221331)) t(which, scan_order, units)")


def _bounds() -> list[tuple]:
    return [("x".join(map(str, s)), lat.min_memory_tree(Shape.of(s)).total("scalar"), round(lat.memory_bound(Shape.of(s)))) for s in ((10, 10, 15, 25), (10, 15, 20, 20), (10, 15, 20, 500), (15, 100, 1000), (5, 10, 15, 20, 100), (10, 10, 10, 150))]


_add("bounds", _rows("shape string, need long, bound long", _bounds),
     "SELECT * FROM (VALUES ('10x10x15x25', 3301, 5936), ('10x15x20x20', 5101, 9143), ('10x15x20x500', 5101, 9143), ('15x100x1000', 1751, 2126), ('5x10x15x20x100', 26801, 87967), ('10x10x10x150', 2801, 4721)) t(shape, need, bound)")
_add("staircase", _rows("budget long, incomplete int", lambda: [(b, k) for b, k, _ in planner.staircase(_W2, [4000, 3301, 3300, 1730, 1729, 1275, 1274, 1125, 1124])]),
     "SELECT * FROM (VALUES (4000, 0), (3301, 0), (3300, 1), (1730, 1), (1729, 2), (1275, 2), (1274, 3), (1125, 3), (1124, NULL)) t(budget, incomplete)")
_add("regimes_measured_shape", _rows("incomplete int, bytes long", lambda: [(k, 4 * u) for k, u in enumerate(planner.regimes(Shape.of([40, 40, 40, 100], 10)))]),
     "SELECT * FROM (VALUES (0, 391084), (1, 130440), (2, 68400), (3, 56000), (4, 56000)) t(incomplete, bytes)")
_add("full_units", _rows("units long", lambda: [(lat.full_units(_W2),)]), "SELECT (11 * 16 * 11 * 26 - 10 * 15 * 10 * 25)::BIGINT AS units")
_add("layout_accesses", _rows("layout string, sweep int, reads long", lambda: [("rows", 0, lat.linear_layout_accesses((100, 200), 10, 0)), ("rows", 1, lat.linear_layout_accesses((100, 200), 10, 1)), *(("chunks", k, lat.chunked_layout_accesses(Shape.of((100, 200), 10), k)) for k in (0, 1))]),
     "SELECT * FROM (VALUES ('rows', 0, 100 * 200 // 10), ('rows', 1, 100 * 200), ('chunks', 0, 10 * 20), ('chunks', 1, 10 * 20)) t(layout, sweep, reads)")


def _plan_sql() -> str:
    """Scan order d0, d2, d1, d3 of sizes 10, 10, 15, 25; 1,800 units leave out the subtree without d3, of which one chunk goes to a second pass."""
    order, size, rows = (0, 2, 1, 3), {0: 10, 2: 10, 1: 15, 3: 25}, []
    text = lambda dims: "'" + (",".join(f"d{d}" for d in sorted(dims)) or "ALL") + "'"
    for number in range(16):
        kept = [d for d in order if not number >> (3 - d) & 1]
        p = next((i for i, d in enumerate(order) if d not in kept), 4)
        units = 1
        for i, d in enumerate(kept):
            units *= size[d] if i < p < 4 else 5
        parent = text(d for d in order if d in kept or d == order[p]) if p < 4 else "NULL"
        without = 3 not in kept
        mode = "scan" if p == 4 else "spill" if without and len(kept) == 3 else "buffer"
        rows.append(f"({number}, {text(kept)}, {parent}, {4 - len(kept)}, {p if p < 4 else 'NULL'}, {units}, {1 + (without and len(kept) < 3)}, '{mode}')")
    return f"SELECT * FROM (VALUES {', '.join(rows)}) t(gid, view, parent, depth, prefix_len, units, pass, mode)"


_add("explain_plan", _rows("gid long, view string, parent string, depth int, prefix_len int, units long, pass int, mode string", lambda: planner.explain_rows(_W2, 1800)), _plan_sql())
# Eight sorts of runs of 10*15*10*25 (d0 d1 d2 d3 and d1 d2 d3), 10*25 (behind d0 d1), 15*10*25 (behind d0), 10*25 (d0 d3, d1 d3), 15*10*25 (d2 d3) and 25*10 (d3) cells.
_add("sorted_passes", _rows("budget long, passes int", lambda: [(b, passes_needed(_W2, b)) for b in (10, 1000, 100_000)]),
     "SELECT budget, (8 + count(*) FILTER (run > budget))::INT AS passes FROM (SELECT unnest([10, 1000, 100000]) AS budget), (SELECT unnest([37500, 37500, 250, 3750, 250, 250, 3750, 250]) AS run) GROUP BY budget")


def _cells(name: str) -> Callable[[SparkSession, str], tuple]:
    def make(spark: SparkSession, sf_dir: str) -> tuple:
        work = w.ALL[name].at(spark, sf_dir)
        facts = work.facts(spark, sf_dir)
        encoding = fit_dimensions(facts, work.spec())
        return encoding, encoding.cells(facts)

    return make


def _measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = []
    for name, budget in (("W2b", None), ("W2b", 1730), ("W2b", 1275), ("W1a", None), ("W1c", None), ("W3a", None), ("W7", None)):
        encoding, cells = _cells(name)(spark, sf_dir)
        got = scan_cube(cells, encoding.shape, memory_units=budget)
        out.append((name, budget, len(got.passes), len(got.passes[0].incomplete), got.peak_units <= planner.regimes(encoding.shape)[0]))
    return spark.createDataFrame(out, "workload string, budget long, passes int, incomplete int, within boolean")


_add("scan_measures", _measures, "SELECT * FROM (VALUES ('W2b', NULL, 1, 0, true), ('W2b', 1730, 2, 1, true), ('W2b', 1275, 3, 2, true), ('W1a', NULL, 1, 0, true), ('W1c', NULL, 1, 0, true), ('W3a', NULL, 1, 0, true), ('W7', NULL, 1, 0, true)) t(workload, budget, passes, incomplete, within)")

# --- storage -------------------------------------------------------------------------------------------------------


def _loaded(name: str, threshold: float = storage.THRESHOLD) -> Callable[[SparkSession, str], storage.ChunkedArray]:
    def make(spark: SparkSession, sf_dir: str) -> storage.ChunkedArray:
        work = w.ALL[name].at(spark, sf_dir)
        facts = work.facts(spark, sf_dir)
        return storage.load_array(facts, fit_dimensions(facts, work.spec()), threshold, memory_bytes=100_000)

    return make


def _chunk_sql(name: str) -> str:
    """chunk_id and n_valid; first dimension fastest."""
    place, terms = 1, []
    for i, s in enumerate(w.ARRAYS[name].sizes):
        terms.append(f"d{i} // 5 * {place}")
        place *= -(-s // 5)
    return f"SELECT ({' + '.join(terms)})::BIGINT AS chunk_id, count(*)::INT AS n_valid FROM ({w.ARRAYS[name].sql()}) GROUP BY 1"


for _name in ("W1c", "W2b", "W2d"):
    _capacity = 5 ** len(w.ARRAYS[_name].sizes)
    _codec = f"CASE WHEN n_valid > 0.4 * {_capacity} THEN 'dense' ELSE 'sparse' END"
    _add(f"load_chunks_{_name}", lambda s, d, n=_name: _loaded(n)(s, d).chunks.select("chunk_id", "codec", "n_valid", F.aggregate("vals", F.lit(0).cast("long"), lambda x, y: x + F.coalesce(y, F.lit(0))).alias("total")),
         f"SELECT chunk_id, {_codec} AS codec, n_valid, total FROM (SELECT chunk_id, n_valid FROM ({_chunk_sql(_name)})) JOIN ({_chunk_sql(_name).replace('count(*)::INT AS n_valid', 'sum(m)::BIGINT AS total')}) USING (chunk_id)")
    _add(f"chunk_directory_{_name}", lambda s, d, n=_name: storage.chunk_directory((x := _loaded(n)(s, d)).chunks, x.shape),
         f"SELECT chunk_id, {_codec} AS codec, n_valid, CASE WHEN n_valid > 0.4 * {_capacity} THEN {_capacity * 4} ELSE n_valid * 8 END::BIGINT AS n_bytes FROM ({_chunk_sql(_name)})")
    _add(f"dump_roundtrip_{_name}", lambda s, d, n=_name: storage.dump_table(_loaded(n)(s, d)), _view_sql(_name, *w.ARRAYS[_name].spec().names))
for _name in ("W2a", "W2b", "W2c", "W2d"):  # every cell of every chunk is visited, empty or not
    _add(f"uncompressed_cube_{_name}", lambda s, d, n=_name: (x := _loaded(n, -1)(s, d)).encoding.decode(scan_cube(storage.unpack(x.chunks, x.shape, visit_empty=True), x.shape).cells), w.cube_sql(_name))
_add("codec_sizes_W2b", lambda s, d: codecs.compare_codecs((x := _loaded("W2b")(s, d)).chunks, x.shape))
for _name in ("W1a", "W2a", "W2b", "W2c", "W2d", "W3a", "W3b", "W3c"):
    _w = w.ARRAYS[_name]
    _add(f"density_{_name}", lambda s, d, n=_name: storage.density((x := _cells(n)(s, d))[1], x[0].shape), f"SELECT count(*) AS valid, {_w.cells_sql()}::BIGINT AS cells, count(*)::DOUBLE / {_w.cells_sql()} AS density FROM ({_w.sql()})")
    _n = len(_w.sizes)
    _add(f"size_report_{_name}", lambda s, d, n=_name: storage.size_report((x := _cells(n)(s, d))[1], x[0].shape), f"SELECT valid, valid * 8 AS array_bytes, valid * {(_n + 1) * 4} AS table_bytes, (valid * {(_n + 1) * 4})::DOUBLE / (valid * 8) AS ratio FROM (SELECT count(*) AS valid FROM ({_w.sql()}))")


def _stored_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{checkpoint_dir(spark)}/array-{uuid.uuid4().hex}"
    write_array(_loaded("W2b")(spark, sf_dir).chunks, path, 10)
    return read_array(spark, path, (5, 24), 10).select("chunk_id", "n_valid")


_add("stored_array_range", _stored_array, f"SELECT * FROM ({_chunk_sql('W2b')}) WHERE chunk_id BETWEEN 5 AND 24")


def _stored_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, spec = f"{checkpoint_dir(spark)}/cube-{uuid.uuid4().hex}", w.ALL["N1"].spec()
    write_cube(_n1(spark, sf_dir).rows, path)
    return read_view(spark, path, spec, ["r_name", "ship_year"])


_add("stored_view_N1", _stored_view, _view_sql("N1", "r_name", "ship_year"))
_add("cells_range_W2b", lambda s, d: dice_cells((x := _cells("W2b")(s, d))[1], x[0], "d3", 7, 13).agg(F.count(F.lit(1)).alias("cells"), F.sum("s").alias("total")), f"SELECT count(*) AS cells, sum(m)::BIGINT AS total FROM ({w.ALL['W2b'].sql()}) WHERE d3 BETWEEN 7 AND 13")
_add("cell_lookup_W7", lambda s, d: cell_at((x := _cells("W7")(s, d))[1], x[0], {"d0": 3, "d1": 4, "d2": 5}).select(F.col("s").alias("sum_m"), "n"), f"SELECT sum(m)::BIGINT AS sum_m, count(*) AS n FROM ({w.ALL['W7'].sql()}) WHERE d0 = 3 AND d1 = 4 AND d2 = 5")

# --- navigation ----------------------------------------------------------------------------------------------------

_RY = "r_name", "ship_year"
_add("olap_slice", lambda s, d: _n1(s, d).slice(["p_type", "ship_year"], "ship_year", 1997), f"SELECT * FROM ({_view_sql('N1', 'p_type', 'ship_year')}) WHERE ship_year = 1997")
_add("olap_dice", lambda s, d: _n1(s, d).dice(_RY, {"r_name": ["ASIA", "EUROPE"], "ship_year": (1996, 1998)}), f"SELECT * FROM ({_view_sql('N1', *_RY)}) WHERE r_name IN ('ASIA', 'EUROPE') AND ship_year BETWEEN 1996 AND 1998")
_add("olap_rollup", lambda s, d: _n1(s, d).roll_up(_RY, "ship_year"), _view_sql("N1", "r_name"))
_add("olap_drilldown", lambda s, d: _n1(s, d).drill_down(["r_name"], "p_type"), _view_sql("N1", "r_name", "p_type"))
_YEARS = range(1995, 2002)
_add("olap_pivot", lambda s, d: _n1(s, d).pivot("r_name", "ship_year", _YEARS).select("r_name", *[F.col(str(y)).alias(f"y{y}") for y in _YEARS]),
     f"SELECT r_name, {', '.join(f'sum(m) FILTER (ship_year = {y})::BIGINT AS y{y}' for y in _YEARS)} FROM ({w.ALL['N1'].sql()}) GROUP BY r_name")
_add("olap_unpivot", lambda s, d: (v := _n1(s, d)).unpivot(v.pivot("r_name", "ship_year", _YEARS), "r_name", "year"),
     f"SELECT r_name, ship_year::VARCHAR AS year, sum(m)::BIGINT AS sum_m FROM ({w.ALL['N1'].sql()}) GROUP BY r_name, ship_year")
_add("olap_topk", lambda s, d: _n1(s, d).top_k(["p_type", "ship_year"], 10), f"SELECT * FROM ({_view_sql('N1', 'p_type', 'ship_year')}) ORDER BY sum_m DESC, p_type, ship_year LIMIT 10")
_add("olap_topk_per", lambda s, d: _n1(s, d).top_k(["r_name", "p_type"], 2, per=["r_name"]), f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY r_name ORDER BY sum_m DESC, r_name, p_type)::INT AS place FROM ({_view_sql('N1', 'r_name', 'p_type')})) WHERE place <= 2")
_add("olap_rank", lambda s, d: _n1(s, d).ranked(_RY, ["r_name"]),
     f"SELECT *, rank() OVER v::INT AS place, dense_rank() OVER v::INT AS dense_place, ntile(4) OVER v::INT AS quarter FROM ({_view_sql('N1', *_RY)}) WINDOW v AS (PARTITION BY r_name ORDER BY sum_m DESC, r_name, ship_year)".replace("OVER v::INT", "OVER v"))
_add("olap_yoy", lambda s, d: _n1(s, d).period_change(_RY, "ship_year").drop("next"), f"SELECT *, lag(sum_m) OVER v AS before, sum_m - lag(sum_m) OVER v AS change FROM ({_view_sql('N1', *_RY)}) WINDOW v AS (PARTITION BY r_name ORDER BY ship_year)")
_add("olap_share", lambda s, d: _n1(s, d).share_of(_RY, ["r_name"]), f"SELECT *, sum_m / (sum(sum_m) OVER (PARTITION BY r_name))::DOUBLE AS share FROM ({_view_sql('N1', *_RY)})")
_add("olap_running", lambda s, d: _n1(s, d).running(_RY, "ship_year"), f"SELECT *, (sum(sum_m) OVER (PARTITION BY r_name ORDER BY ship_year))::BIGINT AS running FROM ({_view_sql('N1', *_RY)})")
_add("olap_moving", lambda s, d: _n1(s, d).running(_RY, "ship_year", 2), f"SELECT *, (sum(sum_m) OVER (PARTITION BY r_name ORDER BY ship_year ROWS 2 PRECEDING))::BIGINT AS running FROM ({_view_sql('N1', *_RY)})")


def _events_cube(spark: SparkSession, sf_dir: str) -> CubeView:
    work = w.ALL["N9"]
    return CubeView(cube_native(work.facts(spark, sf_dir), work.spec()), work.spec())


_ALL_USERS = w.ALL["N9"].sql()
_GRID = f"(SELECT DISTINCT user_id FROM ({_ALL_USERS})) CROSS JOIN (SELECT DISTINCT day FROM ({_ALL_USERS}))"
_add("olap_densify", lambda s, d: _events_cube(s, d).densify(["user_id", "day"]), f"SELECT user_id, day, coalesce(sum(m), 0)::BIGINT AS sum_m, count(m) AS n FROM {_GRID} LEFT JOIN ({_ALL_USERS}) USING (user_id, day) GROUP BY ALL")
_add("olap_missing_cells", lambda s, d: _events_cube(s, d).missing_cells(["event_type", "user_id", "day"]),
     f"SELECT event_type, user_id, day FROM (SELECT DISTINCT event_type FROM ({_ALL_USERS})) CROSS JOIN {_GRID} ANTI JOIN ({_ALL_USERS}) USING (event_type, user_id, day)")
_add("olap_iceberg", lambda s, d: CubeView(cube_native(w.ALL["N9"].facts(s, d), w.ALL["N9"].spec()), w.ALL["N9"].spec()).iceberg(5), f"SELECT * FROM ({w.cube_sql('N9')}) WHERE n >= 5")
_add("olap_average", lambda s, d: _n1(s, d).averages().select("gid", *w.ALL["N1"].dims, "avg_m"), f"SELECT gid, {', '.join(w.ALL['N1'].dims)}, sum_m / n::DOUBLE AS avg_m FROM ({w.cube_sql('N1')})")

# --- members and joins ---------------------------------------------------------------------------------------------

_add("set_members_common", lambda s, d: read_table(s, d, "customer", ["c_nationkey"]).intersect(read_table(s, d, "supplier", ["s_nationkey"])).withColumnRenamed("c_nationkey", "nationkey"), "SELECT c_nationkey AS nationkey FROM customer INTERSECT SELECT s_nationkey FROM supplier")
_add("set_members_only", lambda s, d: read_table(s, d, "customer", ["c_custkey"]).exceptAll(read_table(s, d, "orders", ["o_custkey"]).distinct()), "SELECT c_custkey FROM customer EXCEPT SELECT o_custkey FROM orders")
_add("join_semi", lambda s, d: read_table(s, d, "part", ["p_partkey", "p_brand"]).join(read_table(s, d, "lineitem", ["l_partkey", "l_quantity"]).filter("l_quantity > 49"), F.col("p_partkey") == F.col("l_partkey"), "left_semi"), "SELECT p_partkey, p_brand FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 49)")
_add("join_anti", lambda s, d: read_table(s, d, "customer", ["c_custkey"]).join(read_table(s, d, "orders", ["o_custkey"]), F.col("c_custkey") == F.col("o_custkey"), "left_anti"), "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")


def _binned(spark: SparkSession, sf_dir: str) -> DataFrame:
    facts = read_table(spark, sf_dir, "orders", ["o_totalprice", "o_orderstatus"]).select("o_orderstatus", F.width_bucket("o_totalprice", F.lit(0.0), F.lit(500000.0), F.lit(10)).cast("int").alias("price_bin"), F.round(F.col("o_totalprice") * 100).cast("long").alias("m"))
    return build_cube(facts, CubeSpec.of(["o_orderstatus", "price_bin"]), "shared").rows


_BINNED = "SELECT o_orderstatus, CASE WHEN o_totalprice < 0 THEN 0 WHEN o_totalprice >= 500000 THEN 11 ELSE floor(o_totalprice / 50000)::INT + 1 END::INT AS price_bin, CAST(round(o_totalprice * 100) AS BIGINT) AS m FROM orders"
_add("cube_binned_dimension", _binned, f"SELECT GROUPING_ID(o_orderstatus, price_bin)::BIGINT AS gid, o_orderstatus, price_bin, sum(m)::BIGINT AS sum_m, count(*) AS n, min(m) AS min_m, max(m) AS max_m FROM ({_BINNED}) GROUP BY CUBE (o_orderstatus, price_bin)")



def _last_click(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each purchase with the last click of its user before it."""
    events = read_table(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type", "value"])
    found = asof_join(events.filter("event_type = 'purchase'").select("event_id", "user_id", "ts"), events.filter("event_type = 'click'"), ["user_id"], "ts", ["event_id", "value"], "event_id")
    return found.select("event_id", "user_id", F.col("last_event_id").alias("click_id"), F.col("last_value").alias("click_value"))


_add("join_asof", _last_click,
     "SELECT p.event_id, p.user_id, arg_max(c.event_id, (c.ts, c.event_id)) AS click_id, arg_max(c.value, (c.ts, c.event_id)) AS click_value FROM (SELECT * FROM events WHERE event_type = 'purchase') p LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON c.user_id = p.user_id AND c.ts <= p.ts GROUP BY p.event_id, p.user_id")


def _price_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders in overlapping price bands, one for each nation."""
    bands = read_table(spark, sf_dir, "nation", ["n_nationkey"]).select(F.col("n_nationkey").cast("int").alias("band"), (F.col("n_nationkey") * 15000.0).alias("low"), (F.col("n_nationkey") * 21000.0 + 9000).alias("high"))
    orders = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_totalprice"])
    return interval_join(orders, "o_totalprice", bands, "low", "high", 10000.0).groupBy("band").agg(F.count(F.lit(1)).alias("orders"), F.sum("o_orderkey").alias("keys"))


_add("join_interval", _price_bands,
     "SELECT n_nationkey::INT AS band, count(*) AS orders, sum(o_orderkey)::BIGINT AS keys FROM orders JOIN nation ON o_totalprice BETWEEN n_nationkey * 15000.0::DOUBLE AND n_nationkey * 21000.0::DOUBLE + 9000 GROUP BY 1")

# --- functions for SQL ---------------------------------------------------------------------------------------------


def _lattice_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    register_functions(spark)
    return spark.sql("SELECT gid, depth, units FROM cube_views(array(10, 15, 10, 25), 5)")


def _lattice_sql() -> str:
    """Units by the memory rule on the ascending order (d0, d2, d1, d3) of sizes 10, 10, 15, 25: sizes along the shared prefix, 5 along the rest."""
    size, rows = {0: 10, 2: 10, 1: 15, 3: 25}, []
    for number in range(16):
        kept = [d for d in (0, 2, 1, 3) if not number >> (3 - d) & 1]
        p = next((i for i, d in enumerate((0, 2, 1, 3)) if d not in kept), 0)
        units = 1
        for i, d in enumerate(kept):
            units *= size[d] if i < p and number else 5
        rows.append(f"({number}, {4 - len(kept)}, {units})")
    return f"SELECT * FROM (VALUES {', '.join(rows)}) t(gid, depth, units)"


_add("function_cube_views", _lattice_function, _lattice_sql())


def _dense_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    register_functions(spark)
    chunks = _loaded("W2d", -1)(spark, sf_dir).chunks.select((F.col("chunk_id") % 2).alias("side"), "vals")
    added = chunks.groupBy("side").agg(F.expr("array_merge_sum(vals)").alias("vals"))
    return added.select("side", F.posexplode("vals").alias("off", "total")).filter("total <> 0")


_OFF = "(d0 % 5 + d1 % 5 * 5 + d2 % 5 * 25 + d3 % 5 * 125)::INT"
_add("function_array_merge_sum", _dense_sum, f"SELECT ((d0 // 5 + d1 // 5 * 2 + d2 // 5 * 6 + d3 // 5 * 12) % 2)::BIGINT AS side, {_OFF} AS off, sum(m)::BIGINT AS total FROM ({w.ALL['W2d'].sql()}) GROUP BY ALL HAVING sum(m) <> 0")

# --- streams -------------------------------------------------------------------------------------------------------


def _slices(spark: SparkSession, sf_dir: str, count: int = 5) -> str:
    """events as files in order of time, one slice a file."""
    path = f"{checkpoint_dir(spark)}/slices-{uuid.uuid4().hex}"
    read_table(spark, sf_dir, "events").repartitionByRange(count, "ts").sortWithinPartitions("ts").write.parquet(f"{path}/in")
    return path


def _stream(spark: SparkSession, path: str) -> DataFrame:
    return spark.readStream.schema("event_id long, ts timestamp, user_id long, event_type string, value double, props string").option("maxFilesPerTrigger", 1).parquet(f"{path}/in").withColumn("m", F.round(F.col("value") * 100).cast("long"))


def _incremental(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = _slices(spark, sf_dir)
    _, last = incremental.run_incremental(_stream(spark, path).withColumn("day", F.col("ts").cast("date")), CubeSpec.of(["event_type", "day"]), f"{path}/cube")
    return incremental.current_cube(spark, f"{path}/cube", last)


_EVENTS = "SELECT event_type, CAST(ts AS DATE) AS day, CAST(round(value * 100) AS BIGINT) AS m FROM events"
_add("stream_incremental_cube", _incremental, f"SELECT GROUPING_ID(event_type, day)::BIGINT AS gid, event_type, day, sum(m)::BIGINT AS sum_m, count(*) AS n, min(m) AS min_m, max(m) AS max_m FROM ({_EVENTS}) GROUP BY CUBE (event_type, day)")


def _to_files(stream: DataFrame, spark: SparkSession, path: str, mode: str) -> DataFrame:
    """Runs a stream over all that is there; its output as a table."""
    out = f"{path}/out-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{out}/part={number}")

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{out}-progress").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).drop("part")


def _windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = _slices(spark, sf_dir)
    found = _to_files(incremental.windowed(_stream(spark, path), ["event_type"], "m", late="60 days"), spark, path, "update")
    last = found.groupBy("start", "event_type").agg(F.max_by(F.struct("sum_m", "n"), "batch").alias("v"))
    return last.select(F.to_date("start").alias("day"), "event_type", "v.sum_m", "v.n")


_add("stream_windows", _windows, f"SELECT day, event_type, sum(m)::BIGINT AS sum_m, count(*) AS n FROM ({_EVENTS}) GROUP BY ALL")


def _maintained(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = _slices(spark, sf_dir)
    found = _to_files(incremental.maintained_view(_stream(spark, path).select("event_type", "m"), ["event_type"], "m"), spark, path, "update")
    return found.groupBy("event_type").agg(F.max_by(F.struct("sum_m", "n"), "batch").alias("v")).select("event_type", "v.sum_m", "v.n")


_add("stream_maintained_view", _maintained, f"SELECT event_type, sum(m)::BIGINT AS sum_m, count(*) AS n FROM ({_EVENTS}) GROUP BY ALL")


def _sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows of two days, a new one each day."""
    path = _slices(spark, sf_dir)
    found = _to_files(incremental.windowed(_stream(spark, path), ["event_type"], "m", size="2 days", slide="1 day", late="60 days"), spark, path, "update")
    last = found.groupBy("start", "event_type").agg(F.max_by(F.struct("sum_m", "n"), "batch").alias("v"))
    return last.select(F.to_date("start").alias("day"), "event_type", "v.sum_m", "v.n")


_add("stream_sliding_windows", _sliding, f"SELECT day, event_type, sum(m)::BIGINT AS sum_m, count(*) AS n FROM (SELECT CAST(unnest([day, day - INTERVAL 1 DAY]) AS DATE) AS day, event_type, m FROM ({_EVENTS})) GROUP BY ALL")


def _appended(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Finished days only, each once. A last slice repeats the first three days, which is too late to count: the watermark is a day behind the last event."""
    path = f"{checkpoint_dir(spark)}/slices-{uuid.uuid4().hex}"
    events, day = read_table(spark, sf_dir, "events"), F.dayofmonth("ts")
    for low, high in ((1, 6), (7, 12), (13, 18), (19, 24), (25, 31), (1, 3)):  # one file after the other, so that a stream takes them in this order
        events.filter(day.between(low, high)).coalesce(1).write.mode("append").parquet(f"{path}/in")
    found = _to_files(incremental.windowed(_stream(spark, path), ["event_type"], "m", late="1 day"), spark, path, "append")
    return found.select(F.to_date("start").alias("day"), "event_type", "sum_m", "n")


_add("stream_append_late_rows", _appended, f"SELECT day, event_type, sum(m)::BIGINT AS sum_m, count(*) AS n FROM ({_EVENTS}) WHERE day + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 DAY GROUP BY ALL")


def _sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of each user from a stream, as they stand after its last batch."""
    path = _slices(spark, sf_dir)
    found = _to_files(incremental.sessions(_stream(spark, path).select("user_id", "ts", "m"), ["user_id"], "m", gap="6 hours", late="60 days"), spark, path, "complete")
    last = found.join(F.broadcast(found.agg(F.max("batch").alias("batch"))), "batch")
    return last.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("sum_m").alias("sum_m"), F.sum("n").alias("n"))


_add("stream_sessions", _sessions,
     "SELECT user_id, sum(starts)::BIGINT AS sessions, sum(m)::BIGINT AS sum_m, count(*) AS n FROM (SELECT user_id, CAST(round(value * 100) AS BIGINT) AS m, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS starts FROM events) GROUP BY user_id")
