"""Condensation: the few departures of a vertex at which new information can leave it become its nodes.

An instance is a (vertex, time) at which an edge arrives (kind 0) or departs (kind 1). In time order, arrivals first among
equals (departures first if transfers take time), a departure is a hyper node if nothing or an arrival comes just before
it. Arrivals go to the next hyper node, or to a sink behind the last; other departures go to the one before. All of it is
one sort of a vertex's instances and windows over it.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window, WindowSpec
from pyspark.sql import functions as F

from .storage import saved

IN, OUT = 0, 1
#: Instances of one vertex that one task sorts.
RANGE_INSTANCES = 5_000_000
REAL = ["src", "dst", "start", "end", "weight", "src_h", "dst_h"]


@dataclass(frozen=True)
class Dag:
    """vertices (vid, time, kind) and edges (src, src_h, dst, dst_h, start, end, weight, is_virtual); dst_h is null at a sink."""

    vertices: DataFrame
    edges: DataFrame


def instances(edges: DataFrame) -> DataFrame:
    """Distinct (vid, time, kind)."""
    ends = [F.struct(F.col(v).alias("vid"), F.col(t).alias("time"), F.lit(k).alias("kind")) for v, t, k in (("dst", "end", IN), ("src", "start", OUT))]
    return edges.select(F.inline(F.array(*ends))).distinct()  # edges are read once


def hot_parts(edges: DataFrame) -> int:
    """Ranges of time into which timelines are cut, so that one holds at most about `RANGE_INSTANCES` of the busiest vertex: its ends are counted, which are as many or more."""
    ends = edges.select(F.explode(F.array("src", "dst")).alias("vid"))
    most = ends.groupBy("vid").count().agg(F.max("count")).first()[0] or 0
    return 1 + most // RANGE_INSTANCES


def backward(strict: bool, *by: str) -> WindowSpec:
    """All instances from the last to this one: a frame that grows, where one up to the last is run through for each row."""
    order = Window.partitionBy(*by).orderBy(F.desc("time"), F.asc("kind") if strict else F.desc("kind"))
    return order.rowsBetween(Window.unboundedPreceding, 0)


def assigned_in_ranges(found: DataFrame, strict: bool, parts: int) -> DataFrame:
    """As `assigned`, with each vertex's timeline sorted in `parts` ranges of time apart.

    What a range must know of the others is in one row a (vertex, range): the kind that stands last before it, the last
    hyper node before it and the first behind it.
    """
    ends = found.agg(F.percentile_approx("time", [i / parts for i in range(1, parts)], 100 * parts)).first()[0] or []
    cuts = F.array(*[F.lit(c) for c in sorted(set(ends))]).cast("array<bigint>")
    place = saved(found.withColumn("part", F.size(F.filter(cuts, lambda c: c <= F.col("time")))))
    order = F.struct("time", (-F.col("kind") if strict else F.col("kind")).alias("k"))
    by_vertex = Window.partitionBy("vid").orderBy("part")
    tails = place.groupBy("vid", "part").agg(F.max_by("kind", order).alias("tail"))
    tails = tails.select(F.col("vid").alias("v"), F.col("part").alias("p"), F.lag("tail").over(by_vertex).alias("before_kind"))
    mine = (F.col("vid") == F.col("v")) & (F.col("part") == F.col("p"))
    at = Window.partitionBy("vid", "part").orderBy("time", F.desc("kind") if strict else F.asc("kind"))
    hyper = F.when((F.col("kind") == OUT) & (F.coalesce(F.lag("kind").over(at), F.col("before_kind"), F.lit(IN)) == IN), F.col("time"))
    marked = saved(place.join(tails, mine).select("vid", "part", "time", "kind", "before_kind").withColumn("hyper", hyper).drop("before_kind"))
    about = marked.groupBy("vid", "part").agg(F.max("hyper").alias("last"), F.min("hyper").alias("first"))
    earlier, later = by_vertex.rowsBetween(Window.unboundedPreceding, -1), by_vertex.rowsBetween(1, Window.unboundedFollowing)
    about = about.select(F.col("vid").alias("v"), F.col("part").alias("p"), F.max("last").over(earlier).alias("last_before"), F.min("first").over(later).alias("first_behind"))
    before = F.coalesce(F.last("hyper", ignorenulls=True).over(at.rowsBetween(Window.unboundedPreceding, 0)), F.col("last_before"))
    after = F.coalesce(F.last("hyper", ignorenulls=True).over(backward(strict, "vid", "part")), F.col("first_behind"))
    return marked.join(about, mine).select("vid", "time", "kind", F.when(F.col("kind") == OUT, before).otherwise(after).alias("h_time"))


def assigned(edges: DataFrame, strict: bool = False, parts: int = 1) -> DataFrame:
    """(vid, time, kind, h_time): the hyper node of each instance; null for arrivals that go to a sink."""
    if parts > 1:
        return assigned_in_ranges(instances(edges), strict, parts)
    at = Window.partitionBy("vid").orderBy("time", F.desc("kind") if strict else F.asc("kind"))
    hyper = F.when((F.col("kind") == OUT) & (F.coalesce(F.lag("kind").over(at), F.lit(IN)) == IN), F.col("time"))
    marked = instances(edges).withColumn("hyper", hyper)
    before = F.last("hyper", ignorenulls=True).over(at.rowsBetween(Window.unboundedPreceding, 0))
    after = F.last("hyper", ignorenulls=True).over(backward(strict, "vid"))
    return marked.select("vid", "time", "kind", F.when(F.col("kind") == OUT, before).otherwise(after).alias("h_time"))


def hyper_vertices(edges: DataFrame, strict: bool = False) -> DataFrame:
    return assigned(edges, strict).filter((F.col("kind") == OUT) & (F.col("h_time") == F.col("time"))).select("vid", "h_time")


def relabeled(edges: DataFrame, strict: bool = False, found: DataFrame | None = None) -> DataFrame:
    """Edges with src_h and dst_h, each end found on its own; `found` is `assigned` if it is at hand."""
    a = assigned(edges, strict) if found is None else found
    out = a.filter(F.col("kind") == OUT).select(F.col("vid").alias("src"), F.col("time").alias("start"), F.col("h_time").alias("src_h"))
    in_ = a.filter(F.col("kind") == IN).select(F.col("vid").alias("dst"), F.col("time").alias("end"), F.col("h_time").alias("dst_h"))
    return edges.select("src", "dst", "start", "end", "weight").join(out, ["src", "start"]).join(in_, ["dst", "end"]).select(*REAL)


def virtual_edges(hyper: DataFrame) -> DataFrame:
    """Waiting: each hyper node to the next of its vertex."""
    following = F.lead("h_time").over(Window.partitionBy("vid").orderBy("h_time"))
    v = hyper.select(F.col("vid").alias("src"), F.col("vid").alias("dst"), F.col("h_time").alias("src_h"), following.alias("dst_h")).filter("dst_h IS NOT NULL")
    return v.select("src", "dst", F.col("src_h").alias("start"), F.col("dst_h").alias("end"), F.lit(0).cast("long").alias("weight"), "src_h", "dst_h")


def condense(edges: DataFrame, strict: bool = False, link_sinks: bool = False, parts: int | None = None) -> Dag:
    """The condensed DAG; busy timelines are cut in as many ranges as they need, or in `parts`. It holds for every window, as an arrival precedes a departure if their nodes are in that order."""
    a = saved(assigned(edges, strict, hot_parts(edges) if parts is None else parts))
    real = relabeled(edges, strict, a).withColumn("is_virtual", F.lit(False))
    hyper = a.filter((F.col("kind") == OUT) & (F.col("h_time") == F.col("time"))).select("vid", "h_time")
    sinks = a.filter("h_time IS NULL").select("vid").distinct()
    nodes = hyper.select("vid", F.col("h_time").alias("time"), F.lit("hyper").alias("kind")).unionByName(sinks.select("vid", F.lit(None).cast("long").alias("time"), F.lit("sink").alias("kind")))
    waits = virtual_edges(hyper)
    if link_sinks:
        last = hyper.groupBy("vid").agg(F.max("h_time").alias("h")).join(sinks, "vid")
        waits = waits.unionByName(last.select(F.col("vid").alias("src"), F.col("vid").alias("dst"), F.col("h").alias("start"), F.lit(None).cast("long").alias("end"), F.lit(0).cast("long").alias("weight"), F.col("h").alias("src_h"), F.lit(None).cast("long").alias("dst_h")))
    return Dag(nodes, real.unionByName(waits.withColumn("is_virtual", F.lit(True))))


def expand(edges: DataFrame, chain: str = "split", strict: bool = False) -> Dag:
    """The classical expansion: a node for every instance, as comparison.

    'split' chains arrivals and departures apart and links an arrival to the next departure unless an arrival lies
    between; 'merged' chains all instances. Nodes at equal times are told apart by kind: time * 2 + place of the kind.
    """
    first = OUT if strict else IN
    inst = instances(edges).withColumn("node", F.col("time") * 2 + (F.col("kind") != first).cast("long"))
    if chain == "merged":
        links = inst.select("vid", "node", F.lead("node").over(Window.partitionBy("vid").orderBy("node")).alias("to"))
    else:
        later = Window.partitionBy("vid").orderBy(F.desc("node")).rowsBetween(Window.unboundedPreceding, -1)
        next_in, next_out = (F.last(F.when(F.col("kind") == k, F.col("node")), ignorenulls=True).over(later).alias(n) for k, n in ((IN, "next_in"), (OUT, "next_out")))
        same = F.when(F.col("kind") == IN, F.col("next_in")).otherwise(F.col("next_out"))
        cross = F.when((F.col("kind") == IN) & (F.col("next_in").isNull() | (F.col("next_out") < F.col("next_in"))), F.col("next_out"))
        links = inst.select("vid", "node", "kind", next_in, next_out).select("vid", "node", F.explode(F.array(same, cross)).alias("to"))  # one order for all
    waits = links.filter("to IS NOT NULL").select(F.col("vid").alias("src"), F.col("vid").alias("dst"), F.expr("node div 2").alias("start"), F.expr("to div 2").alias("end"), F.lit(0).cast("long").alias("weight"), F.col("node").alias("src_h"), F.col("to").alias("dst_h"))
    real = edges.select("src", "dst", "start", "end", "weight", (F.col("start") * 2 + int(first != OUT)).cast("long").alias("src_h"), (F.col("end") * 2 + int(first != IN)).cast("long").alias("dst_h"))
    nodes = inst.select("vid", F.col("node").alias("time"), F.when(F.col("kind") == IN, "in").otherwise("out").alias("kind"))
    return Dag(nodes, real.withColumn("is_virtual", F.lit(False)).unionByName(waits.withColumn("is_virtual", F.lit(True))))


def sizes(edges: DataFrame, strict: bool = False) -> DataFrame:
    """(metric, value): nodes and edges of the graph, of both expansions and of the condensed DAG."""
    a = assigned(edges, strict).withColumn("follows", F.lag("kind").over(Window.partitionBy("vid").orderBy("time", F.desc("kind") if strict else F.asc("kind"))))
    kind = lambda k: F.sum((F.col("kind") == k).cast("long"))
    per = a.groupBy("vid").agg(F.count("*").alias("all"), kind(IN).alias("ins"), kind(OUT).alias("outs"), F.sum(((F.col("kind") == OUT) & (F.col("h_time") == F.col("time"))).cast("long")).alias("hyper"), F.max((F.col("h_time").isNull()).cast("long")).alias("sink"), F.sum(((F.col("kind") == OUT) & (F.col("follows") == IN)).cast("long")).alias("cross"))
    total = per.agg(
        F.count("*").alias("vertices"),
        F.sum("all").alias("expanded_vertices"),
        F.sum(F.greatest(F.col("ins") - 1, F.lit(0)) + F.greatest(F.col("outs") - 1, F.lit(0)) + F.col("cross")).alias("split"),
        F.sum(F.col("all") - 1).alias("merged"),
        F.sum("hyper").alias("condensed_vertices"),
        F.sum("sink").alias("sinks"),
        F.sum(F.greatest(F.col("hyper") - 1, F.lit(0))).alias("waits"),
    )
    row = total.withColumn("edges", F.lit(edges.count()).cast("long"))
    metrics = {"vertices": "vertices", "edges": "edges", "expanded_vertices": "expanded_vertices", "expanded_edges_split": "edges + split", "expanded_edges_merged": "edges + merged", "condensed_vertices": "condensed_vertices", "sinks": "sinks", "condensed_edges": "edges + waits"}
    pairs = ", ".join(f"'{k}', {v}" for k, v in metrics.items())
    return row.selectExpr(f"stack({len(metrics)}, {pairs}) AS (metric, value)").select("metric", F.col("value").cast("long").alias("value"))
