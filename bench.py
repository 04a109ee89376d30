"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Cube methods run over arrays of controlled density and over natural cubes. Each query is drained into a sink that keeps nothing.
A short warm-up on the same folder is not counted. `measures` holds passes, peak units and bytes, cells visited and shares of the kernel's time of shared scans.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

from poscube import workloads as w
from poscube.operators import storage
from poscube.operators.cubes import build_cube
from poscube.operators.encode import fit_dimensions
from poscube.operators.scans import scan_cube
from poscube.operators.sorted_table import in_order
from poscube.sources.tables import drain
from poscube.workloads import ArrayWorkload

SF_DIR, CPUS = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")

#: Arrays ten times as large as at sf0.01; orders hold the valid cells.
ARRAYS = {
    "W1a": ArrayWorkload((40, 30, 25, 20), 150_000), "W1b": ArrayWorkload((40, 30, 25, 50), 150_000), "W1c": ArrayWorkload((40, 30, 25, 500), 150_000),
    "W2a": ArrayWorkload((20, 15, 25, 50), 3_750), "W2b": ArrayWorkload((20, 15, 25, 50), 37_500), "W2c": ArrayWorkload((20, 15, 25, 50), 93_750), "W2d": ArrayWorkload((20, 15, 25, 50), 150_000),
    "W3a": ArrayWorkload((75, 200, 1000), 150_000), "W3b": ArrayWorkload((15, 20, 25, 2000), 150_000), "W3c": ArrayWorkload((10, 15, 20, 20, 250), 150_000),
    "W4a": ArrayWorkload((20, 20, 25, 50), 50_000), "W4b": ArrayWorkload((20, 20, 25, 100), 100_000), "W4c": ArrayWorkload((20, 20, 25, 150), 150_000),
}
PLAN = [
    # One pass for the largest dimension growing, with the table side and the bridge, from unsorted and from sorted input.
    *[(n, m, {}) for n in ("W1a", "W1b", "W1c") for m in ("shared", "sorted", "sorted_presorted", "bridge")],
    # Density.
    *[(n, m, {}) for n in ("W2a", "W2b", "W2c", "W2d") for m in ("shared", "sorted")],
    # Memory: all in one pass down to the least budget.
    *[("W2b", f"budgeted_{units}", {"memory_units": units}) for units in (16_000, 4_000, 2_500, 1_200)],
    # Number of dimensions.
    *[(n, m, {}) for n in ("W3a", "W3b", "W3c") for m in ("shared", "sorted")],
    # Separate scans against shared ones.
    *[(n, m, {}) for n in ("W4a", "W4b", "W4c") for m in ("shared", "separate")],
    *[("W4c", m, {}) for m in ("shared_sql", "from_base", "native", "all_resident")],
    *[("N5", m, {}) for m in ("shared", "shared_sql", "native")],
    *[("PAPER", m, {}) for m in ("shared", "native")],
]
#: The array of the original measurements, 40 x 40 x 40 x 100 in chunks of 10, from as many line items as there are.
PAPER = w.NaturalWorkload(("d0", "d1", "d2", "d3"), "SELECT CAST(c % 40 AS INT) AS d0, CAST(c DIV 40 % 40 AS INT) AS d1, CAST(c DIV 1600 % 40 AS INT) AS d2, CAST(c DIV 64000 AS INT) AS d3, m FROM (SELECT (l_orderkey * 7 + l_linenumber) * 7919 % 6400000 AS c, CAST(round(l_extendedprice * 100) AS BIGINT) AS m FROM lineitem )", 10)


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    works = {**w.NATURAL, **ARRAYS, "PAPER": PAPER}
    drain(build_cube(w.NATURAL["N8"].facts(spark, SF_DIR), w.NATURAL["N8"].spec(), "shared").rows)
    times: dict[str, float] = {}
    measures: dict[str, dict] = {}
    for name, label, options in PLAN:
        work = works[name]
        facts, method = work.facts(spark, SF_DIR), "budgeted" if options else label
        if method == "sorted_presorted":  # sorting the input is not counted
            facts = in_order(facts, work.spec())
        began = time.perf_counter()
        made = build_cube(facts, work.spec(), method, **options)
        drain(made.rows)
        times[f"{label}_{name}"] = round(time.perf_counter() - began, 3)
        if made.measures:
            measures[f"{label}_{name}"] = made.measures
    # Compressed arrays against uncompressed ones, of which every cell is visited; loading left out.
    for name in ("W2a", "W2b", "W2c", "W2d"):
        facts = ARRAYS[name].facts(spark, SF_DIR)
        encoding = fit_dimensions(facts, ARRAYS[name].spec())
        for label, threshold in (("pairs", storage.THRESHOLD), ("full", -1.0)):
            array = storage.load_array(facts, encoding, threshold)
            began = time.perf_counter()
            scanned = scan_cube(storage.unpack(array.chunks, array.shape, visit_empty=threshold < 0), array.shape)
            drain(scanned.cells)
            times[f"array_{label}_{name}"] = round(time.perf_counter() - began, 3)
            measures[f"array_{label}_{name}"] = {"visited": scanned.visited}
    total = round(sum(times.values()), 3)
    print(json.dumps({"metric": "seconds over all headline queries", "value": total, "unit": "sec", "queries": times, "sf": os.path.basename(SF_DIR).removeprefix("sf"), "measures": measures}))
    spark.stop()


if __name__ == "__main__":
    sys.exit(main())
