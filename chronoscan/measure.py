"""Costs of methods: time, throughput, sizes, work counters, and the I/O model of out-of-core engines."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import condense
from .algebra import SHORTEST
from .baselines import engines, static_exec, timelist
from .scan import kernel, legs


def seconds(make: Callable[[], DataFrame], repeats: int = 1) -> float:
    """Mean wall time of running a query to its end, results thrown away."""
    began = time.perf_counter()
    for _ in range(repeats):
        make().write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - began) / repeats


def speedups(times: dict[str, float], ours: str) -> dict[str, float]:
    return {k: v / times[ours] for k, v in times.items() if k != ours}


def throughput(edges: int, seconds_: float) -> float:
    return edges / seconds_


def edge_cost(edges: DataFrame, edge: tuple[int, int, int, int, int], source: int) -> DataFrame:
    """(method, updates): what one edge costs, as the work counted with it less the work counted without it; no edge follows it.

    The scan counts label updates; static execution the pairs of a label and an edge it relaxes; the time lists their
    searches and changes; the expansion the nodes and edges that are made and the updates along them.
    """
    edges = edges.filter(F.col("start") < edge[3])
    rest = edges.filter(~((F.col("src") == edge[0]) & (F.col("dst") == edge[1]) & (F.col("start") == edge[2]) & (F.col("end") == edge[3])))
    total = lambda df, names: sum(r["value"] for r in df.collect() if r["metric"] in names)

    def work(e: DataFrame) -> dict[str, int]:
        big = condense.expand(e)
        return {
            "scan": total(kernel.counted(legs.of_edges(e), SHORTEST, [source]), {"real_updates"}),
            "static": static_exec.relax_instances(e, source)[1]["relaxations"],
            "time_list": total(timelist.counted(legs.of_edges(e), SHORTEST, source), {"search_steps", "list_changes"}),
            "expansion": big.vertices.count() + big.edges.count() + total(kernel.counted(big.edges, SHORTEST, [source], "run_dag"), {"real_updates", "virtual_updates"}),
        }

    whole, less = work(edges), work(rest)
    return edges.sparkSession.createDataFrame([(k, whole[k] - less[k]) for k in whole], "method string, updates long")


def io_compared(dag: DataFrame, source: int) -> DataFrame:
    """(engine, model, predicted, measured): seconds by the I/O model with this machine's own speeds, and seconds taken.

    Disk speed is edges a second of reading the saved table; compute speed that of a scan less the reading.
    """
    n = float(dag.count())
    read = seconds(lambda: dag)
    scan = seconds(lambda: kernel.sequential_dag(dag, SHORTEST, [source]))
    disk, cpu = n / read, n / max(scan - read, 1e-3)
    rows = [("scan", m, io_seconds("scan", n, disk, cpu, model=m), scan) for m in ("printed", "overlap")]
    for name, budget in (("grid", 0.0), ("abstraction", 0.1)):
        began = time.perf_counter()
        c = {r["metric"]: r["value"] for r in engines.counted(dag, source, 4, budget).collect()}
        rows.append((name, "printed", io_seconds(name, n, disk, cpu, c["iterations"], c["active_share"], 1), time.perf_counter() - began))
    return dag.sparkSession.createDataFrame(rows, "engine string, model string, predicted double, measured double")


def graph_stats(edges: DataFrame) -> DataFrame:
    """(metric, value): vertices, edges, the largest and total degree, in and out together, and the mean total degree in thousandths."""
    ends = edges.select(F.col("src").alias("vid"), F.lit(1).alias("o"), F.lit(0).alias("i")).unionByName(edges.select(F.col("dst").alias("vid"), F.lit(0).alias("o"), F.lit(1).alias("i")))
    per = ends.groupBy("vid").agg(F.sum("o").alias("o"), F.sum("i").alias("i"))
    row = per.agg(F.count("*").alias("vertices"), F.sum("o").alias("edges"), F.max(F.greatest("o", "i")).alias("max_degree"), F.sum(F.col("o") + F.col("i")).alias("total_degree"))
    return row.selectExpr("stack(5, 'vertices', vertices, 'edges', edges, 'max_degree', CAST(max_degree AS BIGINT), 'total_degree', total_degree, 'mean_degree_thousandths', 1000 * total_degree div vertices) AS (metric, value)")


def io_seconds(engine: str, edges: float, disk: float, cpu: float, iterations: float = 1, active: float = 1, threads: int = 1, model: str = "overlap") -> float:
    """Predicted seconds: `edges` to read, `disk` and `cpu` in edges a second, rounds and their active share.

    The single scan reads once and overlaps, so the slower of disk and compute counts; model 'printed' takes the faster, as
    published. The iterative engines ('grid', 'abstraction') read and compute in turn in every iteration.
    """
    if engine == "scan":
        return (max if model == "overlap" else min)(edges / disk, edges / cpu)
    return iterations * active * (edges / disk + edges / (cpu * threads))


def stored_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of a Parquet folder, through Spark's own file system."""
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(hadoop).getLength()
