"""Headline timings as one JSON line: the sorts on lineitem, and some users of the order.

BENCH_SF_DIR and BENCH_CPUS choose the tables and the threads. Each query is run whole into a noop sink, once to warm
up and once for its time; shuffle_mb is what the timed run wrote for its exchanges.
"""

from __future__ import annotations

import json
import os
import sys

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    from pyspark.sql import SparkSession

    from keyroute import measure
    from keyroute import queries as q
    from keyroute import workloads as w
    from keyroute.sources.sinks import noop
    from keyroute.sources.tables import table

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
    lines = table(spark, SF_DIR, "lineitem")
    noop(lines)  # starts the executors
    runs = {f"lineitem_{name}": (lambda f=f: f(lines, w.line_spec(), w.at_sites("l_orderkey"))) for name, f in w.ALGORITHMS.items()}
    for name in ("krs_orders_price", "krs_long_records", "topk", "sorted_group", "merge_join_orders_lineitem", "global_running_sum", "subphase_order"):
        runs[name] = lambda f=q.QUERIES[name]: f(spark, SF_DIR)
    seconds, moved = {}, {}
    for name, run in runs.items():
        noop(run())  # compiles
        got = measure.measured(spark, {name: lambda run=run: noop(run())})[name]
        seconds[name], moved[name] = round(got["wall_s"], 3), round(got["shuffle_write_mb"], 2)
    rows = lines.count()
    print(json.dumps({"metric": "key-routed sort and companions, wall time", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "shuffle_mb": moved, "sf": os.path.basename(SF_DIR.rstrip("/")), "rows_per_s_krs": round(rows / seconds["lineitem_krs"])}))
    spark.stop()


if __name__ == "__main__":
    main()
