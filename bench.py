"""Headline runs at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Hosts and index are built once; each method's tries are made once (``make_``), and its search is timed apart (``contain_``).
"""

import json
import os
import time

from pyspark.sql import SparkSession

from graphsieve.plans import search
from graphsieve.plans import workloads as w

METHODS = ("layered", "two_phase", "two_phase_no_witness", "group_test", "split_forest", "exclusion_filter")


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(2 * int(cpus))).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took, measured = {}, {}

    def timed(name, fn):
        began = time.time()
        out = fn()
        took[name] = round(time.time() - began, 3)
        return out

    timed("build_hosts", lambda: w.packed_hosts(spark, sf_dir).count())
    index = timed("build_index", lambda: w.shape_index(spark, sf_dir))
    local = timed("read_index", index.local)
    hosts = w.packed_hosts(spark, sf_dir).repartition(4 * int(cpus)).cache()
    n = hosts.count()
    for m in METHODS:
        method = timed(f"make_{m}", lambda: search.MAKERS[m](local))  # noqa: B023
        run = search.run_made(method, hosts)
        got = timed(f"contain_{m}", lambda: run.selectExpr("sum(size(answers)) a", "sum(steps) s", "sum(candidates) c", "sum(ns) / 1e9 t").first())  # noqa: B023
        measured[m] = {"answers": got["a"], "steps": got["s"], "candidates": got["c"], "search_core_seconds": round(got["t"], 1)}
    line = {"metric": "supergraph containment, build and six searches", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rsplit("sf", 1)[-1]}
    print(json.dumps(line | {"hosts": n, "guests": index.sequences.count(), "features": len(index.codes), "measures": measured}))
    spark.stop()


if __name__ == "__main__":
    main()
