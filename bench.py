"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Interval cubes are computed to the end and their output goes nowhere (noop sink), the baselines' too. Names that end in _ratio are
tuple ratios, not seconds.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402

from intervalcube import catalogue, metrics  # noqa: E402
from intervalcube.baselines import cubes as B  # noqa: E402
from intervalcube.plans import cubing, query  # noqa: E402
from intervalcube.sources import storage  # noqa: E402
from intervalcube.sources import workloads as W  # noqa: E402


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "16g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")

    cube = lambda w, order=None, **o: lambda: cubing.interval_cube(w.base(spark, sf_dir), w.spec(order), **o)
    tree = lambda w, order="asc": lambda: B.prefix_tree_cube(w.base(spark, sf_dir), w.spec(order))
    z6, z8, z10 = W.zipf(6, 100, 1.5), W.zipf(8, 100, 1.5), W.zipf(10, 10, 1.5)
    runs = {
        "interval_geo": cube(W.GEO), "interval_geo_relational": cube(W.GEO, strategy="relational"), "interval_parts": cube(W.PARTS), "interval_orders": cube(W.ORDERS), "interval_events": cube(W.EVENTS), "interval_docs": cube(W.DOCS),
        "interval_zipf_d6": cube(z6), "prefix_tree_zipf_d6": tree(z6), "full_cube_zipf_d6": lambda: B.full_cube(z6.base(spark, sf_dir), z6.spec()), "bottom_up_zipf_d6": lambda: B.bottom_up_cube(z6.base(spark, sf_dir), z6.spec(), True),
        "interval_zipf_d8": cube(z8), "prefix_tree_zipf_d8": tree(z8), "interval_zipf_d10_card10": cube(z10),
        "interval_weather_like": cube(W.WEATHER), "interval_weather_like_asc": cube(W.WEATHER, "asc"),
        "iceberg_orders_k8": lambda: cubing.interval_cube(W.ORDERS.base(spark, sf_dir), W.ORDERS.spec(min_support=8)),
        "cuboid_from_cube": lambda: query.IntervalCube.build(W.GEO.base(spark, sf_dir), W.GEO.spec()).cuboid("s_nationkey", "l_linestatus"),
        "trie_nodes_orders": lambda: catalogue.QUERIES["trie_nodes_orders"](spark, sf_dir),
    }
    try:
        from intervalcube.llm.common import discard
        from intervalcube.llm.queries import QUERIES
    except ImportError:
        QUERIES, discard = {}, storage.discard
    for name, run in QUERIES.items():
        runs[name] = lambda run=run: run(spark, sf_dir)

    cube(W.EVENTS)().count()  # start workers and compile once
    chosen = os.environ.get("BENCH_QUERIES")
    seconds: dict[str, float] = {}
    for name, make in runs.items():
        if chosen and name not in chosen.split(","):
            continue
        try:
            seconds[name] = round(metrics.timed_noop(make), 3)
        except Exception as e:  # a failing query must not hide the others' times
            print(f"{name}: {str(e)[:300]}", file=sys.stderr)
        storage.discard(spark)
        discard(spark)
        print(name, seconds.get(name), file=sys.stderr, flush=True)
    total = round(sum(seconds.values()), 3)
    print(json.dumps({"metric": "total_seconds", "value": total, "unit": "sec", "queries": seconds, "sf": sf_dir.rstrip("/").rpartition("sf")[2]}), flush=True)
    spark.stop()


if __name__ == "__main__":
    begin = time.time()
    main()
    print(f"{time.time() - begin:.0f} s in all", file=sys.stderr)
