"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

from pyspark.sql import SparkSession

from sparsefront.plans import cost, traverse
from sparsefront.queries import ready
from sparsefront.sources import generate
from sparsefront.sources.files import sink_noop

REPEAT = int(os.environ.get("BENCH_REPEAT", "2"))


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false")
        .config("spark.checkpoint.dir", tempfile.mkdtemp()).config("spark.sql.warehouse.dir", tempfile.mkdtemp()).getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    kernels = {
        "sfm_auto": lambda g, s: traverse.bfs(g, s),
        "sfm_scatter": lambda g, s: traverse.bfs(g, s, merge="scatter"),
        "sfm_hash": lambda g, s: traverse.bfs(g, s, merge="hash"),
        "sfm_radix": lambda g, s: traverse.bfs(g, s, merge="radix"),
        "sfm_comparison": lambda g, s: traverse.bfs(g, s, merge="comparison"),
        "spmv": lambda g, s: traverse.bfs(g, s, kernel="spmv"),
        "direction_switch": lambda g, s: traverse.bfs_direction_switch(g, s),
        "fused": lambda g, s: traverse.bfs_fused(g, s),
    }
    graphs = {"catalog": ready("catalog", spark, sf_dir), "trade": ready("trade", spark, sf_dir)} | {f"kron{k}": generate.kron(spark, k) for k in (12, 14, 16)}
    times: dict[str, float] = {}
    rates: dict[str, float] = {}
    began = time.time()
    limit = float(os.environ.get("BENCH_SECONDS", "420"))
    for name, g in graphs.items():
        if time.time() - began > limit:
            print(f"no time left for {name}", file=sys.stderr)
            continue
        g = g.cached()
        start = g.hub()
        edges = cost.edges_traversed(g, traverse.bfs(g, start)).first()[0]
        for k, run in kernels.items():
            if time.time() - began > limit:
                print(f"no time left for {name} {k}", file=sys.stderr)
                continue
            ms = cost.timed(lambda run=run, g=g, start=start: sink_noop(run(g, start)), 1, REPEAT)["mean"]
            times[f"bfs_{name}_{k}"], rates[f"bfs_{name}_{k}"] = round(ms / 1000, 3), round(cost.mteps(edges, ms), 4)
        g.release()
    pairs = [(times[f"bfs_{n}_spmv"], times[f"bfs_{n}_sfm_auto"]) for n in graphs if f"bfs_{n}_spmv" in times and f"bfs_{n}_sfm_auto" in times]
    print(json.dumps({"metric": "total seconds of the headline searches", "value": round(sum(v for k, v in times.items() if "_kron16_" not in k and not k.endswith("_auto")), 3), "unit": "sec", "queries": times, "sf": float(os.path.basename(sf_dir.rstrip("/")).removeprefix("sf") or 0), "mteps": rates, "speedup_sfm_over_spmv_geo_mean": round(cost.geo_mean([a / b for a, b in pairs]), 3) if pairs else None}))


if __name__ == "__main__":
    main()
