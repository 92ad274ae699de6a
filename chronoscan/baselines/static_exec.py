"""Static execution: labels by (vertex, time), every compatible pair of label and edge relaxed, over adjacency that mixes times."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..scan import stream
from ..storage import saved
from .settled import Search


def relax_all(legs: DataFrame, source: int, limit: int = 1000) -> tuple[DataFrame, dict[str, int]]:
    """((source, vid, dist), counters): shortest paths by joining labels with all later departures until nothing changes."""
    first = legs.filter(F.col("src") == source).groupBy(F.col("dst").alias("vid"), F.col("arr").alias("t")).agg(F.min("weight").alias("d"))
    known = fresh = saved(first)
    count = {"rounds": 0, "relaxations": 0}
    for _ in range(limit):
        pairs = legs.join(fresh, (F.col("src") == F.col("vid")) & (F.col("t") <= F.col("dep")))
        moved = saved(pairs.groupBy(F.col("dst").alias("vid"), F.col("arr").alias("t")).agg(F.min(F.col("d") + F.col("weight")).alias("d"), F.count("*").alias("n")))
        count["relaxations"] += moved.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
        old = known.withColumnRenamed("d", "old")
        fresh = saved(moved.drop("n").join(old, ["vid", "t"], "left").filter(F.col("old").isNull() | (F.col("d") < F.col("old"))).select("vid", "t", "d"))
        if fresh.isEmpty():
            break
        count["rounds"] += 1
        known = saved(known.unionByName(fresh).groupBy("vid", "t").agg(F.min("d").alias("d")))
    else:
        raise ValueError(f"labels still change after {limit} rounds")
    return known.groupBy("vid").agg(F.min("d").alias("dist")).select(F.lit(source).cast("long").alias("source"), "vid", "dist"), count


def relax_instances(edges: DataFrame, source: int, limit: int = 1000) -> tuple[DataFrame, dict[str, int]]:
    """As `relax_all` with a label at every time at which a vertex has an edge: each later time of a vertex takes part in each update.

    An edge (u, v, s, t) is then relaxed from every time of u up to s that has a label to every time of v from t on.
    """
    ends = edges.select(F.col("dst").alias("vid"), F.explode(F.array(F.col("end"), F.col("end") + 1)).alias("t"))  # a label holds on after the arrival
    times = edges.select(F.col("src").alias("vid"), F.col("start").alias("t")).union(ends).distinct()
    first = saved(edges.filter(F.col("src") == source).join(times, (F.col("vid") == F.col("dst")) & (F.col("t") >= F.col("end"))).groupBy("vid", "t").agg(F.min("weight").alias("d"), F.count("*").alias("n")))
    count = {"rounds": 0, "relaxations": first.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]}
    known = fresh = first.drop("n")
    for _ in range(limit):
        pairs = edges.join(fresh, (F.col("src") == F.col("vid")) & (F.col("t") <= F.col("start"))).select("dst", "end", (F.col("d") + F.col("weight")).alias("d"))
        moved = saved(pairs.join(times, (F.col("vid") == F.col("dst")) & (F.col("t") >= F.col("end"))).groupBy("vid", "t").agg(F.min("d").alias("d"), F.count("*").alias("n")))
        count["relaxations"] += moved.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
        old = known.withColumnRenamed("d", "old")
        fresh = saved(moved.drop("n").join(old, ["vid", "t"], "left").filter(F.col("old").isNull() | (F.col("d") < F.col("old"))).select("vid", "t", "d"))
        if fresh.isEmpty():
            break
        count["rounds"] += 1
        known = saved(known.unionByName(fresh).groupBy("vid", "t").agg(F.min("d").alias("d")))
    else:
        raise ValueError(f"labels still change after {limit} rounds")
    return known.groupBy("vid").agg(F.min("d").alias("dist")).select(F.lit(source).cast("long").alias("source"), "vid", "dist"), count


def dijkstra_time(legs: DataFrame, sources: Sequence[int]) -> DataFrame:
    """(source, vid, dist): labels (vertex, time) settled by distance, over a part of the departures after the other; a task for each source."""
    needed = legs.select("src", "dep", "dst", "arr", "weight")

    def one(s: int) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            search = Search(s)
            for t in stream.chunks(batches, "dep"):
                search.take(t)
            yield from search.found()

        return stream.in_order(needed, ["dep"], run, "source long, vid long, dist long")

    return reduce(DataFrame.unionByName, [one(s) for s in sources])


def adjacency_loads(legs: DataFrame, arrivals: DataFrame) -> DataFrame:
    """(loaded, expired): neighbours that a static adjacency loads for (vid, t) arrivals, and those already gone by then.

    No list is built and no arrival meets single neighbours: both are counted by (vertex, time), and a running sum along each vertex's times tells how many departures lie before an arrival.
    """
    gone = legs.groupBy(F.col("src").alias("vid"), F.col("dep").alias("t")).agg(F.count("*").alias("out")).withColumns({"n": F.lit(0).cast("long"), "kind": F.lit(1)})
    come = arrivals.groupBy("vid", "t").agg(F.count("*").alias("n")).withColumns({"out": F.lit(0).cast("long"), "kind": F.lit(0)})
    along = Window.partitionBy("vid").orderBy("t", "kind").rowsBetween(Window.unboundedPreceding, 0)
    each = gone.unionByName(come).withColumn("before", F.sum("out").over(along))  # an arrival stands before departures of its time
    per = each.groupBy("vid").agg((F.sum("n") * F.sum("out")).alias("loaded"), F.sum(F.col("n") * F.col("before")).alias("expired"))
    return per.agg(*[F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(c) for c in ("loaded", "expired")])
