"""Slices no wider than the shortest leg: no leg of a slice can feed another, so a slice is one aggregation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algebra import PathProblem
from ..storage import saved
from . import rounds


def delta_slices(legs: DataFrame) -> tuple[DataFrame, int]:
    """(legs with `slice`, width)."""
    low, width = legs.agg(F.min("dep"), F.min(F.col("arr") - F.col("dep"))).first()
    width = max(1, width or 1)
    return legs.withColumn("slice", F.expr(f"(dep - {low or 0}) div {width}")), width


def slice_scan(legs: DataFrame, p: PathProblem, sources: list[int], most: int = 400) -> DataFrame:
    """(source, vid, answer), a step a slice that has legs; refuses more than `most` slices."""
    sliced, _ = delta_slices(legs)
    sliced = saved(sliced)
    present = [r[0] for r in sliced.select("slice").distinct().orderBy("slice").limit(most + 1).collect()]
    if len(present) > most:
        raise ValueError(f"more than {most} slices: use hop rounds")
    table = rounds.source_table(legs.sparkSession, sources, p.best == "or")
    known = None
    for k in present:
        now = sliced.filter(F.col("slice") == k).drop("slice")
        found = rounds.departures(now, p, table)
        if known is not None:
            found = found.unionByName(rounds.onward(now, known, p))
            found = known.unionByName(found)
        known = saved(found.groupBy("source", "vid", "key").agg(rounds.AGGREGATES[p.best]("label").alias("label"), rounds.AGGREGATES[p.answer_best]("value").alias("value")))
    if known is None:
        known = rounds.departures(sliced.drop("slice"), p, table)
    return rounds.answers(known, p)
