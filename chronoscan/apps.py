"""Paths themselves, and centralities built on path answers."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .algebra import PathProblem, edge_columns
from .scan import kernel, legs, rounds, stream
from .scan.kernel import columns, per_batch
from .storage import saved

PATHS = "source long, vid long, dist long, path array<struct<src:long,dst:long,start:long,end:long,weight:long>>"


def witness_paths(ways: DataFrame, p: PathProblem, sources: Sequence[int], targets: Sequence[int] | None = None, limit: int = 10_000) -> DataFrame:
    """(source, vid, answer, path) by hop rounds that carry, beside each label, the leg that brought it and the arrival it left from.

    An arrival is (source, vid, key); of equal labels the one with the least leg wins. Paths are then followed back from the best
    arrival of each vertex, one join of the open paths with the arrivals a hop.
    """
    sense = -1 if p.best == "max" else 1
    answer_sense = -1 if p.answer_best == "max" else 1
    e = edge_columns(p)
    leg = F.struct("src", "dst", "start", "end", "weight")
    table = rounds.source_table(ways.sparkSession, list(sources))

    def brought(moving: DataFrame) -> DataFrame:
        """Best arrival by (source, vid, key), with the leg and the key of the arrival it left from (null at the source)."""
        now = F.col("now")
        found = moving.select("source", F.col("dst").alias("vid"), F.col("arr").alias("key"), p.update(now, e).alias("label"), p.answer(now, e).alias("value"), leg.alias("leg"), "from_key")
        best = F.min(F.struct((sense * F.col("label")).alias("order"), "leg", "from_key", "label")).alias("b")
        answer = F.min(F.struct((answer_sense * F.col("value")).alias("order"), "leg", "from_key", "value")).alias("a")
        return found.groupBy("source", "vid", "key").agg(best, answer).select("source", "vid", "key", "b.label", F.struct("b.leg", "b.from_key").alias("via"), "a.value", F.struct("a.leg", "a.from_key").alias("value_via"))

    own = ways.join(F.broadcast(table), F.col("src") == F.col("source_vid"))
    known = fresh = saved(brought(own.withColumn("now", p.source(e)).withColumn("from_key", F.lit(None).cast("long"))))
    order = Window.partitionBy("source", "vid").orderBy("key", "kind").rowsBetween(Window.unboundedPreceding, 0)
    for _ in range(limit):
        here = fresh.filter("key IS NOT NULL").select("source", "vid", "key", F.struct((sense * F.col("label")).alias("order"), "key", "label").alias("come"))
        reached = here.groupBy("source", "vid").agg(F.min("key").alias("since"))
        out = ways.join(reached, (F.col("src") == F.col("vid")) & (F.col("dep") >= F.col("since")))
        out = out.select("source", F.col("src").alias("vid"), F.col("dep").alias("key"), F.lit(1).alias("kind"), F.lit(None).cast(here.schema["come"].dataType).alias("come"), F.struct(*legs.COLUMNS).alias("leg"))
        both = out.unionByName(here.withColumn("kind", F.lit(0)).withColumn("leg", F.lit(None).cast(out.schema["leg"].dataType)))
        moving = both.withColumn("come", F.min("come").over(order)).filter("kind = 1 AND come IS NOT NULL")
        found = brought(moving.select("source", "leg.*", F.col("come.label").alias("now"), F.col("come.key").alias("from_key")))
        old = known.select("source", "vid", "key", F.col("label").alias("old"), F.col("via").alias("old_via"), F.col("value").alias("old_value"), F.col("value_via").alias("old_value_via"))
        same = (found["source"] == old["source"]) & (found["vid"] == old["vid"]) & found["key"].eqNullSafe(old["key"])
        joined = found.join(old, same, "left").select(found["source"], found["vid"], found["key"], "label", "via", "value", "value_via", "old", "old_via", "old_value", "old_value_via")
        better, better_value = rounds.improves(F.col("label"), F.col("old"), p.best), rounds.improves(F.col("value"), F.col("old_value"), p.answer_best)
        pick = lambda test, a, b: F.when(test, F.col(a)).otherwise(F.col(b)).alias(a)
        fresh = saved(joined.filter(better | better_value).select("source", "vid", "key", pick(better, "label", "old"), pick(better, "via", "old_via"), pick(better_value, "value", "old_value"), pick(better_value, "value_via", "old_value_via")))
        if fresh.isEmpty():
            break
        rest = known.join(fresh.select("source", "vid", F.col("key").alias("k")).alias("f"), (known["source"] == F.col("f.source")) & (known["vid"] == F.col("f.vid")) & known["key"].eqNullSafe(F.col("k")), "left_anti")
        known = saved(rest.unionByName(fresh))
    else:
        raise ValueError(f"labels still change after {limit} rounds")

    ends = known.filter(F.col("vid").isin(list(targets))) if targets is not None else known
    ends = ends.groupBy("source", "vid").agg(F.min(F.struct((answer_sense * F.col("value")).alias("order"), F.col("value_via").alias("via"), "value")).alias("e"))
    open_ = saved(ends.select("source", "vid", F.col("e.value").alias(p.column), F.array("e.via.leg").alias("path"), F.col("e.via.leg.src").alias("at"), F.col("e.via.from_key").alias("from_key")))
    done = []
    steps = known.select(F.col("source").alias("s"), F.col("vid").alias("v"), F.col("key").alias("k"), "via")
    for _ in range(limit):
        done.append(open_.filter("from_key IS NULL").select("source", "vid", p.column, "path"))
        going = open_.filter("from_key IS NOT NULL")
        if going.isEmpty():
            return reduce(DataFrame.unionByName, done)
        back = going.join(steps, (F.col("source") == F.col("s")) & (F.col("at") == F.col("v")) & (F.col("from_key") == F.col("k")))
        open_ = saved(back.select("source", "vid", p.column, F.concat(F.array("via.leg"), "path").alias("path"), F.col("via.leg.src").alias("at"), F.col("via.from_key").alias("from_key")))
    raise ValueError(f"a path is longer than {limit} legs")


def leg_costs(t: pa.Table, source: int):
    """Legs by departure, with each one's least cost from the source, the ways to reach it at that cost, and its best predecessors."""
    src, dep, dst, arr, start, end, weight = (x.tolist() for x in columns(t, ("src", "dep", "dst", "arr", "start", "end", "weight")))
    order = sorted(range(len(src)), key=lambda i: (dep[i], arr[i], src[i], dst[i], weight[i]))
    into: dict[int, list[int]] = {}
    cost, ways, before = {}, {}, {}
    for i in order:
        options = [(cost[j], j) for j in into.get(src[i], ()) if arr[j] <= dep[i]]
        least = min((c for c, _ in options), default=None)
        own = src[i] == source
        if own and (least is None or least >= 0):
            tie = [j for c, j in options if c == 0]
            cost[i], ways[i], before[i] = weight[i], 1 + sum(ways[j] for j in tie), tie
        elif least is not None:
            before[i] = [j for c, j in options if c == least]
            cost[i], ways[i] = least + weight[i], sum(ways[j] for j in before[i])
        else:
            continue
        into.setdefault(dst[i], []).append(i)
    return (src, dep, dst, arr, start, end, weight), order, into, cost, ways, before


class Tree:
    """Cheapest arrivals of vertices from one source, as legs come in order of departure; only legs that were once a vertex's best are held."""

    NAMES = ("src", "dst", "start", "end", "weight")

    def __init__(self, source: int) -> None:
        self.source, self.vertices, self.seen = source, stream.Vertices(), 0
        self.best = np.zeros(0, np.int64)  # number of the held leg, by vertex
        self.held = {n: np.zeros(0, np.int64) for n in ("cost", "place", "before", *self.NAMES)}
        self.size = 0
        self.coming: list[dict[str, np.ndarray]] = []

    def arrive(self, until: int | None) -> None:
        """Legs that arrive up to `until`, or all, are compared with the best: the cheaper, of equal ones the earlier."""
        if not self.coming:
            return
        all_ = {n: np.concatenate([c[n] for c in self.coming]) for n in self.coming[0]}
        now = np.ones(len(all_["arr"]), bool) if until is None else all_["arr"] <= until
        self.coming = [{n: x[~now] for n, x in all_.items()}] if not now.all() else []
        new = {n: x[now] for n, x in all_.items()}
        order = np.lexsort((new["place"], new["cost"], new["at"]))
        order = order[np.flatnonzero(np.diff(new["at"][order], prepend=-1))]
        old = self.best[new["at"][order]]
        cost, place = (np.where(old < 0, stream.FAR, self.held[n][old] if self.size else 0) for n in ("cost", "place"))
        order = order[(new["cost"][order] < cost) | ((new["cost"][order] == cost) & (new["place"][order] < place))]
        to = self.size + np.arange(len(order))
        for n, x in self.held.items():
            self.held[n] = stream.grown(x, self.size + len(order), 0)
            self.held[n][to] = new[n][order]
        self.best[new["at"][order]] = to
        self.size += len(order)

    def take(self, t: pa.Table) -> None:
        c = dict(zip(("dep", "arr", *self.NAMES), columns(t, ("dep", "arr", *self.NAMES)), strict=True))
        s, d = self.vertices.places(c["src"]), self.vertices.places(c["dst"])
        self.best = stream.grown(self.best, len(self.vertices.ids), -1)
        for a, b in kernel.groups(c["dep"]):
            self.arrive(int(c["dep"][a]))
            before = self.best[s[a:b]]
            least = self.held["cost"][before] if self.size else np.zeros(b - a, np.int64)
            own = (c["src"][a:b] == self.source) & ((before < 0) | (least >= 0))
            i = np.flatnonzero(own | (before >= 0))
            if len(i):
                first = own[i]
                new = {n: c[n][a + i] for n in ("arr", *self.NAMES)}
                self.coming.append({**new, "at": d[a + i], "place": self.seen + a + i, "before": np.where(first, -1, before[i]), "cost": np.where(first, 0, least[i]) + new["weight"]})
        self.seen += len(s)

    def paths(self) -> Iterator[pa.RecordBatch]:
        self.arrive(None)
        every = self.best[self.best >= 0]
        for x in range(0, len(every), stream.OUT_ROWS):
            ends = every[x : x + stream.OUT_ROWS]
            rows, at, found = np.arange(len(ends)), ends, []
            while len(at):
                found.append((rows, at))
                back = self.held["before"][at]
                rows, at = rows[back >= 0], back[back >= 0]
            row, leg = (np.concatenate(z[::-1]) for z in zip(*found, strict=True))  # the first legs first
            leg = leg[np.argsort(row, kind="stable")]
            offsets = np.concatenate([[0], np.cumsum(np.bincount(row, minlength=len(ends)))])
            legs_ = pa.StructArray.from_arrays([pa.array(self.held[n][leg]) for n in self.NAMES], names=list(self.NAMES))
            path = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), legs_)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ends), self.source)), pa.array(self.held["dst"][ends]), pa.array(self.held["cost"][ends]), path], names=["source", "vid", "dist", "path"])


def shortest_paths(legs: DataFrame, sources: Sequence[int]) -> DataFrame:
    """One cheapest path for each reached vertex, followed back from its cheapest arrival; ties go to the earliest leg.

    One task for each source takes the legs in order; it holds vertices, legs on the way, and legs that were once a vertex's best.
    """

    def part(s: int) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            tree = Tree(s)
            for t in stream.chunks(batches, "dep"):
                tree.take(t)
            yield from tree.paths()

        needed = legs.select("dep", "arr", *Tree.NAMES)
        return stream.in_order(needed, ["dep", F.col("arr").asc_nulls_last(), "src", "dst", "weight"], run, PATHS)

    return reduce(DataFrame.unionByName, [part(s) for s in sources])


def betweenness(legs: DataFrame, sources: Sequence[int]) -> DataFrame:
    """(vid, score): shares of cheapest paths from the sources that pass through a vertex, by counting forward and crediting backward."""

    def run(t: pa.Table, q: Sequence[int]) -> pa.Table:
        score: dict[int, float] = {}
        for s in q:
            cols, order, into, cost, ways, before = leg_costs(t, s)
            dst = cols[2]
            credit = dict.fromkeys(cost, 0.0)
            final = dict.fromkeys(cost, 0.0)
            for v, legs_in in into.items():
                if v != s:
                    least = min(cost[i] for i in legs_in)
                    best = [i for i in legs_in if cost[i] == least]
                    for i in best:
                        final[i] = 1 / sum(ways[j] for j in best)
            for i in reversed([i for i in order if i in cost]):
                if dst[i] != s:
                    score[dst[i]] = score.get(dst[i], 0.0) + ways[i] * credit[i]
                for j in before[i]:
                    credit[j] += credit[i] + final[i]
        return pa.table({"vid": pa.array(list(score), pa.int64()), "score": pa.array(list(score.values()), pa.float64())})

    parts = per_batch(legs, sources, run, "vid long, score double", 1)
    return parts.groupBy("vid").agg(F.sum("score").alias("score"))

