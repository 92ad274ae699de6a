"""Headline workloads at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Seconds are a source: the scan answers 32 sampled sources in one pass over a graph, the classical methods fewer, a task a
source. `transform_*`, `expand_*`, `step_*`, `partition_*` and `*blocks*` are seconds of the whole step. Speedups compare
these; `at_once` says how many sources each method was given.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
#: Seconds after which no further step begins.
BUDGET = float(os.environ.get("BENCH_BUDGET", "200"))


def session(cpus: int, shared: str) -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", "16")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "10g")
        .config("spark.checkpoint.dir", f"file://{shared}")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def main() -> None:
    from chronoscan.algebra import SHORTEST
    from chronoscan.sources import graphs
    from chronoscan.workloads import Bench, Times, sources_of

    shared = tempfile.mkdtemp(prefix="bench-")
    times, derived, held = Times(), {}, {}
    spark = session(CPUS, shared)
    spark.range(1000).repartition(4).count()  # starts what any first query starts
    began = time.perf_counter()

    def run(step: str, make) -> None:
        """Runs a step unless the bench has used its time; the steps come in order of weight."""
        if time.perf_counter() - began < BUDGET:
            make()
        else:
            print(f"left out for lack of time: {step}", file=sys.stderr)

    def begin(name: str) -> None:
        held[name] = Bench(name, graphs.GRAPHS[name](spark, SF_DIR), times)
        held[name].sources = sources_of(held[name].edges, 32)

    for name in ("web", "events", "part", "hub", "trade"):
        run(f"{name}: scan and time list", lambda name=name: (begin(name), held[name].scan(held[name].sources), held[name].time_list(held[name].sources[:4])))
    for name in ("events", "web", "part"):
        if name in held:
            b = held[name]
            run(f"{name}: classical", lambda b=b: (b.classical(b.sources[:2]), b.astar(b.sources[:2])))
            run(f"{name}: ablation", lambda b=b: b.ablation(b.sources))
    if "trade" in held:
        b = held["trade"]
        run("trade: blocks of a window", lambda: times.take("blocks_window_trade", lambda: b.engine.answers(SHORTEST, b.sources[:1], graphs.WINDOWS["trade"], "blocks")))
        run("trade: steps", lambda: b.steps())
    if "events" in held:
        run("events: out of core", lambda: derived.update(held["events"].out_of_core(held["events"].sources[0], (1, 4))))
    for b in held.values():
        derived |= b.derived()
        b.close()
    spark.stop()
    total = round(sum(times.seconds.values()), 3)
    print(json.dumps({"metric": "temporal path workloads, total", "value": total, "unit": "sec", "queries": times.seconds, "derived": derived, "at_once": {"scan": 32, "timelist": 4, "classical": 2, "astar": 2}, "sf": SF_DIR.rpartition("sf")[2]}))
    sys.stdout.flush()


if __name__ == "__main__":
    main()
