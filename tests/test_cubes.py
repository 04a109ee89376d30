"""Cube algorithms against Spark's CUBE and on edge cases."""

import datetime as dt
import random
from itertools import product

import pytest
from pyspark.sql import functions as F

from poscube import queries
from poscube import workloads as w
from poscube.functions.registered import register_functions
from poscube.lineage import checkpoint_dir
from poscube.operators import codecs, joins, sorted_table, storage
from poscube.operators.cubes import build_cube, check_measure, cube_diff, cube_native, merge_cubes
from poscube.operators.encode import fit_dimensions
from poscube.operators.scans import scan_cube
from poscube.plans.planner import BudgetTooSmall
from poscube.sources.tables import read_external, read_view, write_cube
from poscube.spec import CubeSpec, DimSpec
from poscube.streaming import incremental

METHODS = ("from_base", "separate", "shared_sql", "all_resident", "shared", "hashed", "sorted", "bridge")


@pytest.fixture(scope="module")
def odd(spark):
    rows = [("x", 1, dt.date(2024, 1, 1), 5), ("x", 1, dt.date(2024, 1, 1), -5), (None, 2, dt.date(2024, 1, 2), 7), ("y", None, None, 0), ("z", 10, dt.date(2023, 5, 5), 9), (None, None, None, 1)]
    return spark.createDataFrame(rows, "a string, b int, c date, m long").cache()


@pytest.mark.parametrize("method", METHODS)
def test_null_members_and_repeated_cells(odd, method):
    spec = CubeSpec.of(["a", "b", "c"], extent=2)
    assert cube_diff(build_cube(odd, spec, method).rows, cube_native(odd, spec)).isEmpty()


@pytest.mark.parametrize("method", ("shared", "shared_sql", "sorted", "bridge"))
def test_small_tables(odd, method):
    for facts, spec in ((odd.limit(0), CubeSpec.of(["a", "b"])), (odd.limit(1), CubeSpec.of(["a", "b"])), (odd, CubeSpec.of(["a"]))):
        got = build_cube(facts, spec, method).rows
        assert cube_diff(got.filter("n > 0"), cube_native(facts, spec).filter("n > 0")).isEmpty()


def test_orders_budgets_and_slabs(spark, sf_dir):
    work = w.ArrayWorkload((7, 5, 6, 9), 1500, 3)
    facts, spec = work.facts(spark, sf_dir), work.spec()
    want = cube_native(facts, spec).cache()
    for options in ({"slabs": True}, {"order": ["d3", "d0", "d2", "d1"]}, {"method": "budgeted", "memory_units": 500}, {"method": "budgeted", "memory_units": 260}, {"method": "budgeted", "memory_units": 260, "slabs": True}):
        assert cube_diff(build_cube(facts, spec, **{"method": "shared", **options}).rows, want).isEmpty(), options
    with pytest.raises(BudgetTooSmall):
        build_cube(facts, spec, "budgeted", memory_units=50)


def test_refusals(odd):
    with pytest.raises(ValueError):
        check_measure("count_distinct")
    with pytest.raises(ValueError):
        build_cube(odd, CubeSpec.of(["a"]), "unknown")


@pytest.mark.parametrize("method", (*METHODS, "budgeted", "sorted_presorted"))
def test_null_measures(spark, method):
    rows = [("x", 1, None), ("x", 1, None), ("x", 2, 5), ("y", 1, None), ("y", 2, -3), ("y", 2, None), (None, 1, None)]
    facts = spark.createDataFrame(rows, "a string, b int, m long")
    spec = CubeSpec.of(["a", "b"], extent=1)
    facts = sorted_table.in_order(facts, spec) if method == "sorted_presorted" else facts
    made = build_cube(facts, spec, method, memory_units=100 if method == "budgeted" else None).rows
    got = {(r["gid"], r["a"], r["b"]): (r["sum_m"], r["n"], r["min_m"], r["max_m"]) for r in made.collect()}
    assert got[0, "x", 1] == (None, 2, None, None) and got[0, "y", 2] == (-3, 2, -3, -3) and got[1, None, None] == (None, 1, None, None)
    assert got[3, None, None] == (2, 7, -3, 5) and got[2, None, 1] == (None, 4, None, None)
    assert cube_diff(made, cube_native(facts, spec)).isEmpty()


def test_measures_that_are_refused(spark):
    spec = CubeSpec.of(["a"])
    for kind in ("double", "float", "string", "decimal(10,2)"):
        with pytest.raises(TypeError):
            build_cube(spark.createDataFrame([], f"a string, m {kind}"), spec)
    with pytest.raises(ValueError):
        build_cube(spark.createDataFrame([], "a string, m long"), spec, functions=["sum", "median"])
    big = spark.createDataFrame([(i, 2**62) for i in range(4)], "a int, m long")
    for method in ("shared", "sorted", "native"):
        with pytest.raises(Exception, match="(?i)overflow|range of 64 bits"):
            build_cube(big, spec, method).rows.collect()


@pytest.mark.parametrize("heavy", (0.01, 0.9, 50.0))
def test_heavy_slabs_are_cut_again(spark, sf_dir, heavy):
    work = w.ArrayWorkload((7, 5, 6, 9), 1500, 3)
    facts, spec = work.facts(spark, sf_dir).filter("d3 < 4 or d0 = 1"), work.spec()
    encoding = fit_dimensions(facts, spec)
    for units in (None, 500):
        scanned = scan_cube(encoding.cells(facts), encoding.shape, memory_units=units, slabs=True, heavy_cells=1, heavy=heavy)
        assert cube_diff(encoding.decode(scanned.cells), cube_native(facts, spec)).isEmpty()
        assert units is None or scanned.peak_units <= 2 * units


def test_uncompressed_scans_visit_every_cell(spark):
    facts = spark.createDataFrame([(0, 0, 4), (6, 2, -1), (3, 1, None)], "x int, y int, m long")
    encoding = fit_dimensions(facts, CubeSpec.of([DimSpec("x", 7), DimSpec("y", 3)], extent=2))
    array = storage.load_array(facts, encoding, -1.0)
    scanned = scan_cube(storage.unpack(array.chunks, array.shape, visit_empty=True), array.shape)
    assert cube_diff(encoding.decode(scanned.cells), cube_native(facts, encoding.spec)).isEmpty()
    assert scanned.visited == 4 + 1 + 4  # chunks of 2 x 2, one of them ragged in both directions


def test_large_values_in_the_dictionary_coder(spark):
    facts = spark.createDataFrame([(i, 2**40 + i) for i in range(20)], "x int, m long")
    encoding = fit_dimensions(facts, CubeSpec.of([DimSpec("x", 25)], extent=5))
    rows = codecs.compare_codecs(storage.load_array(facts, encoding).chunks, encoding.shape).collect()
    assert {(r["full_bytes"], r["pair_bytes"]) for r in rows} == {(40, 60)} and all(0 < r["lz_bytes"] <= 2 * 45 for r in rows)


def test_asof_and_interval_joins(spark):
    rng = random.Random(3)
    at = lambda: dt.datetime(2024, 1, 1) + dt.timedelta(minutes=rng.randrange(0, 60 * 24 * 5, 30))
    left = [(i, rng.choice(["a", "b", None]), at() if i % 11 else None) for i in range(80)]
    right = [(i, rng.choice(["a", "a", None]), at(), float(i)) for i in range(60)]
    one, two = spark.createDataFrame(left, "id int, k string, t timestamp"), spark.createDataFrame(right, "rid int, k string, t timestamp, v double")
    got = {r["id"]: r["last_v"] for r in joins.asof_join(one, two, ["k"], "t", ["v"], "rid").collect()}
    for i, k, t in left:
        fits = [(u, r, v) for r, q, u, v in right if q == k and t is not None and u <= t]
        assert got[i] == (max(fits)[2] if fits else None), i
    points = spark.createDataFrame([(i, rng.uniform(-50, 50) if i % 9 else None) for i in range(100)], "p int, x double")
    bands = spark.createDataFrame([(0, -10.0, 10.0), (1, 5.0, 5.0), (2, 9.0, -9.0), (3, -100.0, 100.0), (4, None, 3.0)], "band int, low double, high double")
    met = {(r["p"], r["band"]) for r in joins.interval_join(points, "x", bands, "low", "high", 7.0).collect()}
    assert met == {(p["p"], b["band"]) for p in points.collect() for b in bands.collect() if p["x"] is not None and b["low"] is not None and b["low"] <= p["x"] <= b["high"]}


def test_store_of_deltas_is_compacted(spark, tmp_path):
    spec, path = CubeSpec.of(["a"]), str(tmp_path / "cube")
    step = incremental.merge_delta(spec, path, compact=2)
    batches = [spark.createDataFrame([("x", k), ("yz"[k % 2], None)], "a string, m long") for k in range(5)]
    for k, batch in enumerate(batches):
        step(batch, k)
        step(batch, k)  # a replay counts once
        so_far = batches[0]
        for more in batches[1 : k + 1]:
            so_far = so_far.union(more)
        assert cube_diff(incremental.current_cube(spark, path, k, compact=2), cube_native(so_far, spec)).isEmpty()
    assert sorted(p.name for p in (tmp_path / "cube").iterdir() if p.name.startswith("base")) == ["base=1", "base=3"]


def test_merge(odd):
    spec = CubeSpec.of(["a", "b"])
    halves = [cube_native(odd.filter(c), spec) for c in ("m > 0", "m <= 0")]
    assert cube_diff(merge_cubes(*halves, spec.names), cube_native(odd, spec)).isEmpty()


@pytest.mark.parametrize("threshold", (-1.0, 0.4, 1.0))
def test_chunks_round_trip(odd, threshold):
    encoding = fit_dimensions(odd, CubeSpec.of(["a", "b", "c"], extent=2))
    array = storage.load_array(odd, encoding, threshold)
    assert storage.unpack(array.chunks, array.shape).exceptAll(encoding.cells(odd).select("a", "s", "n", "mn", "mx")).isEmpty()
    assert {r[0] for r in array.chunks.select("codec").distinct().collect()} <= ({"dense"} if threshold < 0 else {"dense", "sparse"})


def test_exactly_the_threshold_is_sparse(spark):
    facts = spark.createDataFrame([(0, 1), (1, 1)], "d int, m long")
    encoding = fit_dimensions(facts, CubeSpec.of([DimSpec("d", 5)], extent=5))
    assert storage.load_array(facts, encoding, 0.4).chunks.first()["codec"] == "sparse"


def test_one_scan_of_the_base_and_no_shuffle_for_final_views(odd):
    encoding = fit_dimensions(odd, CubeSpec.of(["a", "b", "c"], extent=2))
    scanned = scan_cube(encoding.cells(odd), encoding.shape, slabs=False)
    assert len(scanned.passes) == 1 and scanned.visited == encoding.cells(odd).count()


def test_view_folder_is_pruned(odd, spark, tmp_path):
    spec = CubeSpec.of(["a", "b", "c"])
    write_cube(cube_native(odd, spec), str(tmp_path / "cube"))
    view = read_view(spark, str(tmp_path / "cube"), spec, ["a", "b"])
    assert "PartitionFilters: [isnotnull(gid" in view._jdf.queryExecution().toString()
    assert view.count() == odd.select("a", "b").distinct().count()


def test_external_file(spark, tmp_path):
    (tmp_path / "in.csv").write_text("a,m\nx,1\ny,2\n")
    df = read_external(spark, str(tmp_path / "in.csv"), "csv", "a string, m long", header="true")
    assert df.agg(F.sum("m")).first()[0] == 3
    with pytest.raises(ValueError):
        read_external(spark, "x", "xml", "a string")


def test_functions(spark):
    register_functions(spark)
    assert spark.sql("SELECT view_name(5L, 'a,b,c')").first()[0] == "b"
    assert [tuple(r) for r in spark.sql("SELECT * FROM chunk_cells(array(1, 3), array(10L, 30L))").collect()] == [(1, 10), (3, 30)]


def test_stream_equals_batch_with_late_rows(spark, sf_dir, tmp_path):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("m", F.round(F.col("value") * 100).cast("long")).select("event_type", "ts", "m")
    events.repartitionByRange(3, F.col("ts").desc()).write.parquet(str(tmp_path / "in"))  # late slices come first or last
    spec = CubeSpec.of(["event_type", "day"])
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in")).withColumn("day", F.to_date("ts"))
    _, last = incremental.run_incremental(stream, spec, str(tmp_path / "cube"))
    assert last >= 2
    assert cube_diff(incremental.current_cube(spark, str(tmp_path / "cube"), last), cube_native(events.withColumn("day", F.to_date("ts")), spec)).isEmpty()
    assert checkpoint_dir(spark)


def test_dense_grids_hold_all_users(spark, tmp_path):
    facts = [("click", 3, 1, 1.5), ("click", 3, 1, 2.0), ("view", 19, 2, 1.0), ("view", 20, 1, 4.25), ("buy", 700, 3, -1.0), ("click", 1499, 3, 0.0)]
    rows = [(i, dt.datetime(2024, 1, day, 12), user, kind, value, "{}") for i, (kind, user, day, value) in enumerate(facts)]
    spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string, value double, props string").write.parquet(str(tmp_path / "events.parquet"))
    users, days, kinds = {f[1] for f in facts}, {f[2] for f in facts}, {f[0] for f in facts}
    want = {(u, dt.date(2024, 1, d), sum(round(f[3] * 100) for f in facts if f[1:3] == (u, d)), sum(f[1:3] == (u, d) for f in facts)) for u, d in product(users, days)}
    got = [tuple(r) for r in queries.QUERIES["olap_densify"](spark, str(tmp_path)).collect()]
    assert len(got) == len(want) and set(got) == want
    want = {(k, u, dt.date(2024, 1, d)) for k, u, d in product(kinds, users, days)} - {(f[0], f[1], dt.date(2024, 1, f[2])) for f in facts}
    got = [tuple(r) for r in queries.QUERIES["olap_missing_cells"](spark, str(tmp_path)).collect()]
    assert len(got) == len(want) and set(got) == want


def test_arrays_grow_with_the_orders(spark, tmp_path):
    spark.range(30_000).selectExpr("id AS o_orderkey", "CAST(id % 97 AS DOUBLE) AS o_totalprice").write.parquet(str(tmp_path / "orders.parquet"))
    for name, valid in (("W1a", 30_000), ("W1b", 30_000), ("W1c", 30_000), ("W2a", 750), ("W2b", 7_500), ("W2c", 18_750), ("W2d", 30_000), ("W3a", 30_000), ("W3b", 30_000), ("W3c", 30_000), ("W4a", 10_000), ("W4b", 20_000), ("W4c", 30_000)):
        work = w.ALL[name].at(spark, str(tmp_path))
        facts = work.facts(spark, str(tmp_path)).groupBy(*work.spec().names).agg(F.sum("m").alias("m"))
        assert work.cells == 2 * w.ARRAYS[name].cells
        assert tuple(facts.agg(F.count("*"), F.sum("m")).first()) == (valid, sum(100 * (i % 97) for i in range(valid))), name
    assert tuple(queries.QUERIES["density_W2d"](spark, str(tmp_path)).first()) == (30_000, 75_000, 0.4)
