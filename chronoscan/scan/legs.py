"""Legs: edges with order keys. A leg may follow another at a vertex if the other's `arr` is at most its `dep`."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..condense import Dag

COLUMNS = ("src", "dep", "dst", "arr", "start", "end", "weight")


def of_edges(edges: DataFrame, min_transfer: int = 0) -> DataFrame:
    """Times themselves are the keys; min_transfer 0 lets one leave at the time of arrival, 1 makes transfers strict."""
    return edges.select("src", F.col("start").alias("dep"), "dst", (F.col("end") + min_transfer).alias("arr"), "start", "end", "weight")


def of_dag(dag: Dag) -> DataFrame:
    """Nodes are the keys; waiting edges are implied by their order. An arrival at a sink has no key and leads nowhere."""
    return dag.edges.filter(~F.col("is_virtual")).select("src", F.col("src_h").alias("dep"), "dst", F.col("dst_h").alias("arr"), "start", "end", "weight")


def windowed(legs: DataFrame, window: tuple[int, int] | None) -> DataFrame:
    return legs if window is None else legs.filter((F.col("start") >= window[0]) & (F.col("end") <= window[1]))
