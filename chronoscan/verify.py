"""Checks that hold for every right engine; each gives a DataFrame of violations, which must be empty."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import condense


def order_embedding(edges: DataFrame, strict: bool = False) -> DataFrame:
    """Pairs of an arrival and a departure of one vertex whose order differs from that of their nodes."""
    a = condense.assigned(edges, strict)
    into = a.filter("kind = 0").select("vid", F.col("time").alias("t"), F.coalesce("h_time", F.lit(2**62)).alias("ht"))
    out = a.filter("kind = 1").select("vid", F.col("time").alias("s"), F.col("h_time").alias("hs"))
    legal = (F.col("t") < F.col("s")) if strict else (F.col("t") <= F.col("s"))
    return into.join(out, "vid").filter(legal != (F.col("ht") <= F.col("hs")))


def different_answers(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows in one result and not in the other."""
    columns = sorted(a.columns)
    return a.select(columns).exceptAll(b.select(columns)).unionByName(b.select(columns).exceptAll(a.select(columns)))
