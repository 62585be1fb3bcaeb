"""Headline queries, timed on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession

from twoscan.baselines import levelwise
from twoscan.functions.exact import percent
from twoscan.operators.chunking import ChunkPlan
from twoscan.operators.miner import two_scan_mine
from twoscan.session import stage
from twoscan.sources.synthetic import Shape, generate
from twoscan.workloads import WORKLOADS

D = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    times: dict[str, float] = {}
    facts: dict[str, object] = {}

    def timed(name: str, run) -> object:
        print(name, file=sys.stderr, flush=True)
        began = time.time()
        got = run()
        n = got.itemsets.count()
        times[name] = round(time.time() - began, 3)
        facts[name] = {"sets": n, "scans": got.scans}
        return got

    warm = WORKLOADS["order_types"].baskets(spark, D)
    two_scan_mine(warm, percent("5"), ChunkPlan.sequential(2)).itemsets.count()
    levelwise.mine(warm, percent("5"), "batched").itemsets.count()

    def placed(name: str, baskets, plan: ChunkPlan):
        """Baskets dealt into chunks beforehand, so that mining is timed apart from placement."""
        began = time.time()
        out = plan.assign(baskets)
        out.count()
        times[f"{name}_place_10"] = round(time.time() - began, 3)
        return out

    for key, pct in (("order_brands", "0.25"), ("cust_brands", "50"), ("docs_full", "40"), ("order_parts", "0.25")):
        began = time.time()
        baskets = WORKLOADS[key].baskets(spark, D)
        times[f"{key}_prep"] = round(time.time() - began, 3)
        ten = placed(key, baskets, ChunkPlan.random_extents(10, 50))
        timed(f"{key}_two_scan_by_split", lambda b=baskets, p=pct: two_scan_mine(b, percent(p)))
        timed(f"{key}_two_scan_10", lambda b=ten, p=pct: two_scan_mine(b, percent(p)))
        timed(f"{key}_level_wise", lambda b=baskets, p=pct: levelwise.mine(b, percent(p), "batched"))
    # The published configurations: six generated tables of 100,000 baskets, one chunk and ten, and the level-wise way.
    rows = int(os.environ.get("BENCH_SYNTH_ROWS", "100000"))
    for (t, i), supports in {(5, 2): ("0.25",), (10, 2): ("0.25",), (10, 4): ("0.75", "0.5", "0.33", "0.25"), (20, 2): ("0.25",), (20, 4): ("0.25",), (20, 6): ("0.75", "0.5", "0.33", "0.25")}.items():
        shape = f"synth_T{t}I{i}"
        began = time.time()
        baskets = stage(generate(spark, Shape(t=t, i=i, d=rows), 1, int(CPUS)), "synth")
        times[f"{shape}_prep"] = round(time.time() - began, 3)
        ten = placed(shape, baskets, ChunkPlan.sequential(10))
        for pct in supports:
            name = f"{shape}_{pct}"
            timed(f"{name}_two_scan_one", lambda b=baskets, p=pct: two_scan_mine(b.coalesce(1), percent(p)))
            timed(f"{name}_two_scan_by_split", lambda b=baskets, p=pct: two_scan_mine(b, percent(p)))
            timed(f"{name}_two_scan_10", lambda b=ten, p=pct: two_scan_mine(b, percent(p)))
            timed(f"{name}_level_wise", lambda b=baskets, p=pct: levelwise.mine(b, percent(p), "batched"))
            if (t, i, pct) == (10, 4, "0.25"):
                timed(f"{name}_level_wise_tree", lambda b=baskets, p=pct: levelwise.mine(b, percent(p), "hashtree"))
    headline = sum(v for k, v in times.items() if "two_scan" in k)
    print(json.dumps({"metric": "two_scan_seconds", "value": round(headline, 3), "unit": "sec", "queries": times, "sf": D.rstrip("/").rsplit("sf", 1)[-1], "facts": facts}))
    spark.stop()


if __name__ == "__main__":
    main()
