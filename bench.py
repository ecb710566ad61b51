"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line.

Each graph is derived from its tables before its clock starts (the paper's times begin with an edge file); then
load, sort, map, reduce, annotate, cut and translate are timed, and the written edge partition ends the clock.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time
from functools import reduce
from pathlib import Path

ROOT = str(Path(__file__).resolve().parent)
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

#: all_trade joins the graphs of TRADE, whose vertices share ids: the largest graph that the given tables make.
GRAPHS = ("order_part", "cust_part", "part_copurchase", "user_prop", "doc_line", "all_trade")
TRADE = ("order_part", "cust_part", "part_copurchase", "cust_supp", "part_supp", "supp_coship", "cust_order")
#: Graphs on which the serial baselines run beside the tree.
COMPARED = ("user_prop", "doc_line")
OTHERS = ("edge_volume_hash", "degree_table", "triangle_count", "tree_part_supp", "volume_rollup")


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.driver.memory", "8g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.checkpoint.dir", f"file://{tempfile.mkdtemp()}").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")

    from elimpart import catalog
    from elimpart.operators import baselines, metrics
    from elimpart.plans.partition import partition_prepared, prepare
    from elimpart.plans.workloads import edge_partitioners
    from elimpart.sources.tables import graph
    from elimpart.storage import keep

    def timed(make) -> float:
        t = time.perf_counter()
        make()
        return time.perf_counter() - t

    catalog.flagship(spark, sf_dir).collect()  # start workers, compile code
    seconds: dict[str, float] = {}
    phases, volumes, more_seconds = {}, {}, set()  # the serial baselines and the joint graph stay out of the total
    for name in GRAPHS:
        g = keep(graph(spark, sf_dir, name) if name != "all_trade" else reduce(lambda a, b: a.unionByName(b), [graph(spark, sf_dir, n) for n in TRADE]))
        held = {}

        def run(g=g, held=held) -> None:
            p = prepare(g)
            q = partition_prepared(p, 10)
            held["parts"] = keep(q.parts)
            held["p"], held["seconds"] = p, p.seconds | q.seconds

        seconds[f"partition_{name}"] = timed(run)
        phases[name] = {k: round(v, 3) for k, v in held["seconds"].items()} | {"edges": held["p"].edges, "edges_per_second": round(held["p"].edges / seconds[f"partition_{name}"])}
        more = held["p"]
        seconds[f"again_k2_{name}"] = timed(lambda more=more: keep(partition_prepared(more, 2).parts))
        made = {"tree": lambda held=held: held["parts"], "hash": lambda g=g: baselines.hash_edges(g, 10, 1)}
        if name in COMPARED:
            made |= {a: m for a, m in edge_partitioners(g, 10).items() if a in ("vertex_stream", "multilevel_cut")}
        volumes[name] = {}
        for algo, make in made.items():
            t = time.perf_counter()
            parts = make() if algo == "tree" else keep(make())
            if algo not in ("tree", "hash"):
                seconds[f"{algo}_{name}"] = time.perf_counter() - t
                more_seconds.add(f"{algo}_{name}")
            volumes[name][algo] = {"volume": metrics.edge_volume(parts).head()[0], "imbalance": metrics.balance(parts, 10).head()[0]}
        if name == "all_trade":
            more_seconds |= {f"partition_{name}", f"again_k2_{name}"}
    for name in OTHERS:
        seconds[name] = timed(lambda name=name: catalog.queries()[name](spark, sf_dir).agg(F.count("*")).collect())
    total = sum(v for k, v in seconds.items() if k not in more_seconds)
    print(json.dumps({"metric": "total_seconds", "value": round(total, 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in seconds.items()}, "not_in_total": sorted(more_seconds), "sf": sf_dir.rsplit("sf", 1)[-1], "phases": phases, "volume_k10": volumes}))
    spark.stop()


if __name__ == "__main__":
    main()
