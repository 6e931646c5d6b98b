"""Times the headline queries: python bench.py. Prints one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1) and BENCH_CPUS (default 4) choose data and cores; BENCH_RUNS the runs.
Each workload is timed as the plain query on the duplicates (original), rewritten (prob) and factored, over relations
annotated by information loss and bucketed by entity (the counterpart of an index on ids), without a sink; ratio_<query> is
the rewritten plan's time to the original's. annotate_if<x> is propagation and probabilities of all tables, for entities of
x rows on average; scale_<query>_<sf> the rewritten plan over plain tables of other sizes, with the slope of its time.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time
from pathlib import Path
from statistics import median

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}{os.pathsep}{os.environ.get('PYTHONPATH', '')}"


def main() -> None:
    from pyspark.sql import SparkSession

    from veridup.functions.metrics import offline_times, sizes_beside, sweep_size
    from veridup.operators.baselines import scan_seconds
    from veridup.plans.rewrite import FACTORED_FROM, multiplicity
    from veridup.sources import workloads
    from veridup.sources.datagen import ATTRIBUTES, dirty_tpch
    from veridup.sources.io import bucketed_db, save_annotated

    sf_dir, cpus, runs = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "4"), int(os.environ.get("BENCH_RUNS", "3"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.warehouse.dir", tempfile.mkdtemp(prefix="bench-warehouse-"))
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    queries: dict[str, float] = {}
    sizes = dict.fromkeys(ATTRIBUTES, 3.0)
    began = time.perf_counter()
    with tempfile.TemporaryDirectory() as folder:
        db = dirty_tpch(spark, sf_dir, 3, how="infoloss")
        took = time.perf_counter()
        save_annotated(db, folder, buckets=8, dealt=True)
        queries["annotate_all"] = time.perf_counter() - took
        stored = bucketed_db(spark, db)
        for name in workloads.QUERIES:
            for form, label in (("original", "original"), ("id_completed", "prob"), ("factored", "factored"), ("chosen", "chosen")):
                if form == "chosen" and multiplicity(workloads.QUERIES[name], sizes) < FACTORED_FROM:
                    queries[f"{name}_chosen"] = queries[f"{name}_prob"]  # the same plan
                    continue
                make = lambda: workloads.query(name, stored, form, sizes=sizes)
                scan_seconds(make())
                queries[f"{name}_{label}"] = median(scan_seconds(make()) for _ in range(runs))
        for x in (1, 5, 25):
            dirty = dirty_tpch(spark, sf_dir, x, set(ATTRIBUTES), "infoloss")
            queries[f"annotate_if{x}"] = sum(scan_seconds(r.df) for r in dirty.relations.values())
        for r in offline_times(spark, sf_dir, (3,)).collect():
            if r["relation"] == "lineitem":
                queries[f"offline_{r['step']}"] = r["seconds"]
        slopes = {}
        for r in sweep_size(spark, sizes_beside(spark, sf_dir), list(workloads.QUERIES)).collect():
            queries[f"scale_{r['query']}_{r['dir'].rpartition('/')[2]}"] = r["seconds"]
            slopes[f"slope_{r['query']}"] = round(r["slope"], 3)
    ratios = {f"ratio_{n}": round(queries[f"{n}_prob"] / queries[f"{n}_original"], 3) for n in workloads.QUERIES}
    ratios |= {f"ratio_{n}_factored": round(queries[f"{n}_factored"] / queries[f"{n}_original"], 3) for n in workloads.QUERIES}
    ratios |= {f"ratio_{n}_chosen": round(queries[f"{n}_chosen"] / queries[f"{n}_original"], 3) for n in workloads.QUERIES} | slopes
    total = sum(v for k, v in queries.items() if k.endswith("_prob"))
    print(json.dumps({"metric": "rewritten_workloads_total", "value": round(total, 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in queries.items()}, "ratios": ratios, "sf": sf_dir, "cpus": int(cpus), "wall": round(time.perf_counter() - began, 1)}))
    spark.stop()


if __name__ == "__main__":
    main()
