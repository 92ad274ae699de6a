"""Hop rounds: the distributed form of a scan inside a time block.

Labels live in tables keyed by (source, vid, key), never on the driver. A round brings the arrivals that improved together
with the departures of their vertices, runs the best label along each vertex's order keys, and turns every departure that
a label reaches into an arrival; only arrivals that improve on the known one go on. A round is as deep as a hop of a path,
not as a node of the DAG, since waiting is jumped over by the running best.

A vertex's timeline is cut into `Cuts.parts` ranges of keys that are sorted apart, so that a vertex with a large share of all
legs is no single task: the best label of each range is carried into the later ones as one row. What is known is kept as
a base and the tables that the rounds added, and is put together once.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..algebra import PathProblem, edge_columns
from ..storage import dropped, saved

AGGREGATES = {"min": F.min, "max": F.max, "or": F.bit_or}


@dataclass(frozen=True)
class Cuts:
    """Ranges of order keys: `parts` of equal width from `low` on; what lies outside belongs to the first or last."""

    low: int = 0
    width: int = 1
    parts: int = 1

    @staticmethod
    def between(low: int | None, high: int | None, parts: int) -> Cuts:
        if low is None or high is None or high <= low:
            return Cuts()
        return Cuts(low, max(1, -(-(high - low + 1) // parts)), parts)

    def range_of(self, key: Column) -> Column:
        if self.parts == 1:
            return F.lit(0).cast("long")
        at = F.call_function("div", key - self.low, F.lit(self.width))
        return F.greatest(F.lit(0).cast("long"), F.least(at, F.lit(self.parts - 1).cast("long")))


def leg_columns(p: PathProblem) -> list[str]:
    """What a scan reads of a leg: two ends with their keys, and the attributes that the problem uses."""
    return ["src", "dep", "dst", "arr", *p.reads]


def improves(new: Column, old: Column, best: str) -> Column:
    better = {"min": new < old, "max": new > old, "or": new.bitwiseOR(old) != old}[best]
    return old.isNull() | better


def departures(legs: DataFrame, p: PathProblem, sources: DataFrame) -> DataFrame:
    """(source, vid, key, label, value): arrivals of the sources' own departures."""
    own = legs.join(F.broadcast(sources), F.col("src") == F.col("source_vid"))
    first = F.col("mask") if p.best == "or" else p.source(edge_columns(p))
    return arrivals(own.withColumn("now", first), p)


def arrivals(moving: DataFrame, p: PathProblem) -> DataFrame:
    """What legs with a departure label `now` bring, the best of each (source, vid, key)."""
    e = edge_columns(p)
    now = F.col("now")
    found = moving.select("source", F.col("dst").alias("vid"), F.col("arr").alias("key"), p.update(now, e).alias("label"), p.answer(now, e).alias("value"))
    return best_of(found, p)


def best_of(found: DataFrame, p: PathProblem) -> DataFrame:
    return found.groupBy("source", "vid", "key").agg(AGGREGATES[p.best]("label").alias("label"), AGGREGATES[p.answer_best]("value").alias("value"))


def onward(legs: DataFrame, fresh: DataFrame, p: PathProblem, cuts: Cuts = Cuts()) -> DataFrame:
    """Arrivals of the legs that the fresh arrivals reach."""
    here = fresh.filter("key IS NOT NULL").select("source", "vid", "key", "label")
    reached = here.groupBy("source", "vid").agg(F.min("key").alias("since"))
    out = legs.select(*leg_columns(p)).join(reached, (F.col("src") == F.col("vid")) & (F.col("dep") >= F.col("since"))).drop("vid", "since")
    leg = F.struct("dst", "arr", *p.reads)
    both = out.select("source", F.col("src").alias("vid"), cuts.range_of(F.col("dep")).alias("part"), F.col("dep").alias("key"), F.lit(1).alias("kind"), F.lit(None).cast("long").alias("label"), leg.alias("leg"))
    no_leg = F.lit(None).cast(both.schema["leg"].dataType)
    come = here.select("source", "vid", cuts.range_of(F.col("key")).alias("part"), "key", F.lit(0).alias("kind"), "label", no_leg.alias("leg"))
    both = both.unionByName(come)
    if cuts.parts > 1:  # the best of a range stands before all rows of each later range
        best = come.groupBy("source", "vid", "part").agg(AGGREGATES[p.best]("label").alias("label"))
        later = best.select("source", "vid", F.explode(F.sequence(F.col("part") + 1, F.lit(cuts.parts).cast("long"))).alias("part"), "label").filter(F.col("part") < cuts.parts)
        later = later.groupBy("source", "vid", "part").agg(AGGREGATES[p.best]("label").alias("label"))
        both = both.unionByName(later.select("source", "vid", "part", F.lit(-(2**63) + 1).cast("long").alias("key"), F.lit(0).alias("kind"), "label", no_leg.alias("leg")))
    order = Window.partitionBy("source", "vid", "part").orderBy("key", "kind").rowsBetween(Window.unboundedPreceding, 0)
    moving = both.withColumn("now", AGGREGATES[p.best]("label").over(order)).filter("kind = 1 AND now IS NOT NULL")
    return arrivals(moving.select("source", "leg.*", "now"), p)


def fixpoint(legs: DataFrame, known: DataFrame, fresh: DataFrame, p: PathProblem, limit: int = 10_000, cuts: Cuts = Cuts(), together: int = 6) -> tuple[DataFrame, int]:
    """(`known` with all that follows from `fresh` within `legs`, rounds). `known` includes `fresh`.

    Each round is saved by itself; the known arrivals are put together in one table only every `together` rounds and at the end.
    """
    rounds, base, added, mine = 0, known, [], []
    while rounds < limit:
        found = onward(legs, fresh, p, cuts)
        old = merged([base, *added], p).select("source", "vid", "key", F.col("label").alias("old"), F.col("value").alias("old_value"))
        same = (found["source"] == old["source"]) & (found["vid"] == old["vid"]) & found["key"].eqNullSafe(old["key"])
        fresh = saved(found.join(old, same, "left").filter(improves(F.col("label"), F.col("old"), p.best) | improves(F.col("value"), F.col("old_value"), p.answer_best)).select(found["source"], found["vid"], found["key"], "label", "value"))
        mine.append(fresh)
        if fresh.isEmpty():
            break
        rounds += 1
        added.append(fresh)
        if len(added) == together:
            base, added = saved(merged([base, *added], p)), []
            mine.append(base)
    else:
        raise ValueError(f"labels still change after {limit} rounds")
    if added:
        base = saved(merged([base, *added], p))
        mine.append(base)
    dropped(*[t for t in mine if t is not base])
    return base, rounds


def merged(parts: list[DataFrame], p: PathProblem) -> DataFrame:
    return parts[0] if len(parts) == 1 else best_of(reduce(DataFrame.unionByName, parts), p)


def source_table(spark, sources: list[int], masks: bool = False) -> DataFrame:
    """(source, source_vid, mask): one row a query; with masks, all queries share source 0 and differ in a bit."""
    rows = [(0 if masks else s, s, 1 << i if i < 63 else -(1 << 63)) for i, s in enumerate(sources)]
    return spark.createDataFrame(rows, "source long, source_vid long, mask long")


def hop_rounds(legs: DataFrame, p: PathProblem, sources: list[int], parts: int = 1) -> tuple[DataFrame, int]:
    """(source, vid, key, label, value) of the whole table of legs as one block, and the number of rounds."""
    first = saved(departures(legs, p, source_table(legs.sparkSession, sources, p.best == "or")))
    cuts = Cuts.between(*legs.agg(F.min("dep"), F.max("dep")).first(), parts) if parts > 1 else Cuts()
    return fixpoint(legs, first, first, p, cuts=cuts)


def answers(known: DataFrame, p: PathProblem) -> DataFrame:
    """(source, vid, answer): the best over all arrivals of a vertex."""
    return known.groupBy("source", "vid").agg(AGGREGATES[p.answer_best]("value").alias(p.column))
