"""Streaming scans: each micro-batch is a time block, its state a table named by the batch, so a retried batch repeats itself."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..algebra import PathProblem
from ..scan import legs, rounds
from ..storage import folder


@dataclass
class LabelStream:
    """`ingest` is a foreachBatch function. Edges that start before what an earlier batch has reached go to the late table.

    All state is in the folder `path`: the labels of a batch, then, as the mark that it is complete, how far its edges
    reach. A new object at the same path goes on where the last complete batch ended, whatever object wrote it.
    """

    spark: SparkSession
    problem: PathProblem
    sources: list[int]
    min_transfer: int = 0
    path: str = ""

    def __post_init__(self) -> None:
        self.path = self.path or folder(self.spark)

    def last(self, below: int | None = None) -> tuple[int, int | None] | None:
        """(batch, how far it reached) of the last complete batch, or of the last before batch `below`."""
        marks = self.table("marks", "high long, batch long")
        if marks is None:
            return None
        if below is not None:
            marks = marks.filter(F.col("batch") < below)
        row = marks.orderBy(F.desc("batch")).first()
        return None if row is None else (row["batch"], row["high"])

    def ingest(self, batch: DataFrame, batch_id: int) -> None:
        before, high = self.last(batch_id) or (None, None)
        batch.persist()
        on_time = batch if high is None else batch.filter(F.col("start") >= high)
        if high is not None:
            batch.filter(F.col("start") < high).write.mode("overwrite").parquet(f"{self.path}/late/{batch_id}")
        p, ways = self.problem, legs.of_edges(on_time, self.min_transfer)
        first = rounds.departures(ways, p, rounds.source_table(self.spark, self.sources))
        known = first if before is None else rounds.merged([self.state(before), first], p)
        known = self.kept(known, f"{self.path}/start/{batch_id}")
        known, _ = rounds.fixpoint(ways, known, known, p)
        self.kept(known, f"{self.path}/state/{batch_id}")
        top = on_time.agg(F.max("start")).first()[0]
        mark = self.spark.createDataFrame([(top if top is not None else high,)], "high long")
        mark.coalesce(1).write.mode("overwrite").parquet(f"{self.path}/marks/batch={batch_id}")
        batch.unpersist()
        if before is not None:  # a retry of this batch needs the state of the one before, and no older one
            for old in range(before - 1, max(-1, before - 8), -1):
                for part in ("state", "start"):
                    self.remove(f"{self.path}/{part}/{old}")

    def kept(self, df: DataFrame, path: str) -> DataFrame:
        df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def at(self, path: str):
        jvm = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return jvm.getFileSystem(self.spark._jsc.hadoopConfiguration()), jvm

    def remove(self, path: str) -> None:
        files, at = self.at(path)
        files.delete(at, True)

    def table(self, name: str, schema: str) -> DataFrame | None:
        files, at = self.at(f"{self.path}/{name}")
        return self.spark.read.schema(schema).parquet(f"{self.path}/{name}") if files.exists(at) else None

    def state(self, batch_id: int) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/state/{batch_id}")

    def answers(self) -> DataFrame:
        return rounds.answers(self.state(self.last()[0]), self.problem)

    def late(self, schema: str = "src long, dst long, start long, end long, weight long") -> DataFrame:
        return self.spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(f"{self.path}/late")


def timed(edges: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Edges with their start as event time `ts` (times are microseconds) and a watermark."""
    return edges.withColumn("ts", F.timestamp_micros("start")).withWatermark("ts", delay)


def deduplicated(edges: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each edge once, though a source may send it again within `delay`; older state is dropped by the watermark.

    A watermark begins at 1970, and what is not later is dropped, so it runs along starts moved 300 years on.
    """
    moved = edges.withColumn("moved", F.timestamp_micros(F.col("start") + 300 * 365 * 86_400_000_000)).withWatermark("moved", delay)
    return moved.dropDuplicatesWithinWatermark(["src", "dst", "start", "end", "weight"]).withColumn("ts", F.timestamp_micros("start")).drop("moved")


def with_static(edges: DataFrame, vertices: DataFrame, on: str = "vid") -> DataFrame:
    """A stream of edges joined to a table about their departure vertices."""
    return edges.join(vertices, F.col("src") == F.col(on), "left")


def transfers(edges: DataFrame, wait: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    """(src, via, dst, arrived, left) of two edges of one stream where the second leaves within `wait` of the first one's end: a stream-stream join."""
    a = timed(edges, delay).select("src", F.col("dst").alias("via"), F.col("end").alias("arrived"), F.timestamp_micros("end").alias("at"), F.col("ts").alias("a_ts")).withWatermark("at", delay)
    b = timed(edges, delay).select(F.col("src").alias("from"), "dst", F.col("start").alias("left"), "ts")
    return a.join(b, (F.col("via") == F.col("from")) & (F.col("ts") >= F.col("at")) & (F.col("ts") <= F.col("at") + F.expr(f"INTERVAL {wait}"))).select("src", "via", "dst", "arrived", "left")


def hyper_stream(edges: DataFrame) -> DataFrame:
    """(vid, h_time): hyper nodes as their departures arrive; constant state a vertex when edges come in order of start."""
    arrive = edges.select(F.col("dst").alias("vid"), F.col("end").alias("time"), F.lit(0).alias("kind"))
    depart = edges.select(F.col("src").alias("vid"), F.col("start").alias("time"), F.lit(1).alias("kind"))

    def update(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last, pending = state.get if state.exists else (None, [])
        pending = list(pending)
        rows = pd.concat(list(parts))
        out = []
        pending += rows.loc[rows.kind == 0, "time"].tolist()
        for t in sorted(set(rows.loc[rows.kind == 1, "time"].tolist())):
            if last is not None and t <= last:
                continue
            if last is None or any(last < a <= t for a in pending):
                out.append(t)
            pending = [a for a in pending if a > t]
            last = t
        state.update((last, pending))
        yield pd.DataFrame({"vid": [key[0]] * len(out), "h_time": out}).astype("int64")

    grouped = arrive.unionByName(depart).groupBy("vid")
    return grouped.applyInPandasWithState(update, "vid long, h_time long", "last long, pending array<long>", "append", GroupStateTimeout.NoTimeout)


def windows(edges: DataFrame, width: str = "1 day", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """(from, edges, vertices about): edges and distinct departure vertices of each window, late ones within `delay` included."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return timed(edges, delay).groupBy(w).agg(F.count("*").alias("edges"), F.approx_count_distinct("src").alias("vertices")).select(F.col("window.start").alias("from"), "edges", "vertices")
