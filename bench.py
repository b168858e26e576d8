"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line of seconds.

Streams are written to a store once (``store_write``, as published times leave it out). Each workload is timed in the published scopes: ``full`` reads
the store, matches and fetches ids; ``ans`` matches and fetches on resident streams, ``alg`` matches only (both the median of three);
``baseline`` navigates the tables by joins, from the tables to the answer. Enumeration, batches and phases are timed on resident streams. ``speedups`` are baseline over scope."""

import json
import os
import statistics
import sys
import tempfile
import time

from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
MAIN = ("p4", "p5a", "p5b", "t6a", "t6b", "t11a", "t11b")


def main() -> None:
    folder = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    shared = tempfile.mkdtemp(prefix="bench-")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").config("spark.checkpoint.dir", shared).getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    from twigspark.baseline.traversal import baseline_joins
    from twigspark.match.matching import match_base, match_batched, match_growth, match_phased
    from twigspark.measure.trace import timed
    from twigspark.plans.workloads import PATTERNS
    from twigspark.sources.tables import from_tables
    from twigspark.store.streams import build_label_streams, read_label_streams, write_label_streams

    patterns = {w: PATTERNS[w] for w in MAIN}
    labels = sorted({x for p in patterns.values() for x in p.labels})
    tables = from_tables(spark, folder)
    times: dict[str, float] = {}
    times["store_write"] = timed(lambda: write_label_streams(build_label_streams(tables.all_edges(labels)), f"{shared}/store"))
    graph = tables.with_store(*read_label_streams(spark, f"{shared}/store", labels))
    match_growth(graph, patterns["p4"], output="ids").toArrow()  # warm-up
    baseline_joins(tables, patterns["p4"]).toArrow()
    for name, p in patterns.items():
        times[f"{name}_baseline"] = timed(lambda p=p: baseline_joins(tables, p).toArrow())
        times[f"{name}_full"] = timed(lambda p=p: match_growth(graph, p, output="ids").toArrow())
    begin = time.perf_counter()
    held = graph.resident(patterns.values())
    times["load_all"] = time.perf_counter() - begin
    ways = {
        "base_p4": lambda: match_base(held, patterns["p4"], output="ids"),
        "batched_p5a": lambda: match_batched(held, patterns["p5a"], 16, output="ids"),
        "phased_p5a": lambda: match_phased(held, patterns["p5a"], 16, output="bindings"),
        "phased_t11a": lambda: match_phased(held, patterns["t11a"], 16, output="bindings"),
    }
    for name, p in patterns.items():
        make = lambda p=p: match_growth(held, p, output="ids")
        times[f"{name}_ans"] = statistics.median(timed(lambda: make().toArrow()) for _ in range(3))
        times[f"{name}_alg"] = statistics.median(timed(lambda: make().write.format("noop").mode("overwrite").save()) for _ in range(3))
    for name, make in ways.items():
        times[name] = timed(lambda make=make: make().toArrow())
    value = sum(times[f"{w}_ans"] for w in MAIN)
    speedups = {f"{w}_{s}": round(times[f"{w}_baseline"] / times[f"{w}_{s}"], 2) for w in MAIN for s in ("full", "ans", "alg")}
    print(json.dumps({"metric": "sum of answer-scope seconds of the seven workloads", "value": round(value, 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in times.items()}, "sf": os.path.basename(folder.rstrip("/")).removeprefix("sf"), "speedups": speedups}))
    spark.stop()


if __name__ == "__main__":
    main()
