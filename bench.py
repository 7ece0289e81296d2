"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS], output suppressed; prints one JSON line."""

from __future__ import annotations

import json
import os
import shutil
import sys
import tempfile
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))
os.environ["PYTHONPATH"] = f"{Path(__file__).resolve().parent}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402

from cubeforge.operators.cube import cube  # noqa: E402
from cubeforge.plans.spec import CubeSpec  # noqa: E402
from cubeforge.sources.tables import suppress  # noqa: E402
from cubeforge.workloads import FIVE, FOUR, SALES, STAR, observations, uniform  # noqa: E402

SUM = [("sum", "m", "sum_m")]
CASES = {
    "sales_divide": (SALES, "divide", {}),
    "sales_expand": (SALES, "expand", {}),
    "four_divide_phases": (FOUR, "divide", {"budget_rows": 100_000}),
    "four_chain": (FOUR, "chain", {}),
    "four_matched": (FOUR, "matched", {}),
    "four_staged": (FOUR, "staged", {}),
    "five_divide_phases": (FIVE, "divide", {"budget_rows": 100_000}),
    "five_divide_native": (FIVE, "divide", {"budget_rows": 100_000, "kernel": "native"}),
    "five_divide_all_phases": (FIVE, "divide", {"budget_rows": 100_000, "unfold": "all_phases"}),
    "five_expand": (FIVE, "expand", {}),
    "uniform5_divide": (uniform(5, 100), "divide", {"budget_rows": 100_000}),
    "uniform5_expand": (uniform(5, 100), "expand", {}),
    "four_independent": (FOUR, "independent", {}),
    "four_expand": (FOUR, "expand", {}),
    "star_divide": (STAR, "divide", {}),
    "star_dense": (STAR, "dense", {}),
    "star_chunked": (STAR, "chunked", {"chunk": 4}),
    "star_expand": (STAR, "expand", {}),
    "ocean5_divide": (observations("ocean"), "divide", {"budget_rows": 50_000}),
}

#: Cases beside those that the value sums up.
ADDED = ("four_independent", "four_expand", "star_dense", "star_chunked", "star_expand")


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    shared = tempfile.mkdtemp(prefix="cubeforge-bench-")  # one machine: all workers see it
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", cpus).config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.checkpoint.dir", shared).config("spark.cleaner.referenceTracking.cleanCheckpoints", "true").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    for method in ("divide", "expand"):  # compiles, and starts the Python workers
        suppress(cube(SALES(spark, sf_dir), CubeSpec(SALES.dims, SUM), method))
    took = {}
    for name, (relation, method, options) in CASES.items():
        dims = relation.dims
        if name == "ocean5_divide":
            dims, options = ("day", "hour", "lat", "station", "weather"), {"budget_rows": 50_000}
        began = time.time()
        suppress(cube(relation(spark, sf_dir), CubeSpec(dims, SUM), method, **options))
        took[name] = round(time.time() - began, 3)
    total = round(sum(took[name] for name in CASES if name not in ADDED), 3)  # comparable with earlier rounds
    print(json.dumps({"metric": "cube_suite_seconds", "value": total, "unit": "sec", "queries": took, "sf": Path(sf_dir).name.removeprefix("sf")}))
    spark.stop()
    shutil.rmtree(shared, ignore_errors=True)


if __name__ == "__main__":
    main()
