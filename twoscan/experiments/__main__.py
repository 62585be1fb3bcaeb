"""``python -m twoscan.experiments SF_DIR [NAME...]``: run experiments and print one JSON line each.

Names: pools, skew, synth_pools, synth_skew, support, compares, reads, scale, length.
"""

from __future__ import annotations

import json
import os
import sys

from pyspark.sql import SparkSession

from twoscan.experiments import runs
from twoscan.queries import compare_rows, skew_rows
from twoscan.workloads import WORKLOADS


def main(args: list[str]) -> None:
    builder = SparkSession.builder.config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false")
    spark = builder.config("spark.driver.memory", os.environ.get("EXPERIMENT_MEMORY", "8g")).getOrCreate()
    d, names = args[0], args[1:] or ["pools", "skew", "synth_pools", "synth_skew", "support", "compares", "reads", "scale", "length"]
    rows = int(os.environ.get("EXPERIMENT_ROWS", "100000"))  # baskets of a generated table; the published sizes at 100,000
    todo = {
        "pools": lambda: runs.pool_by_chunks(WORKLOADS["order_brands"].baskets(spark, d), "0.75", (2, 4, 7, 10, 20, 30)),
        "skew": lambda: [r.asDict() for r in skew_rows(spark, d, (5, 10, 15, 20, 25, 30)).collect()],
        "synth_pools": lambda: {seed: runs.pool_by_chunks(runs.synth(spark, runs.SHAPES["T10.I4"], rows, seed), "0.75", (1, 2, 4, 7, 10, 20, 30)) for seed in (1, 2)},
        "synth_skew": lambda: runs.skew(spark, 6 * rows, extent_rows=100),
        "support": lambda: {name: runs.support_sweep(runs.synth(spark, shape, rows)) for name, shape in runs.SHAPES.items()},
        "compares": lambda: compare_rows(runs.synth(spark, runs.SHAPES["T10.I4"], rows), "T10.I4", ("0.75", "0.5", "0.33", "0.25")),
        "reads": lambda: [r for name, shape in runs.SHAPES.items() for r in runs.reads(runs.synth(spark, shape, rows), name, runs.SUPPORTS)],
        "scale": lambda: {p: runs.scale_up(spark, runs.SHAPES["T10.I4"], (rows, 2 * rows, 5 * rows, 10 * rows), p, max(33_000, rows // 3)) for p in ("0.75", "0.25")},
        "length": lambda: runs.length_up(spark, 10 * rows),
    }
    for n in names:
        print(json.dumps({"experiment": n, "result": todo[n]()}, default=float), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
