"""Searches over an expanded or condensed DAG: breadth first, best first with or without a bound, and by rounds of all edges."""

from __future__ import annotations

import heapq
from collections import deque
from collections.abc import Callable, Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algebra import FASTEST, REACH, SHORTEST, PathProblem
from ..scan import stream
from ..scan.kernel import columns, per_batch
from ..storage import saved
from . import sweep
from .settled import Search


class Adjacency:
    """Out-edges of each (vertex, key) node; key None is a sink."""

    def __init__(self, t: pa.Table) -> None:
        far = np.iinfo(np.int64).max
        cols = [x.tolist() for x in columns(t, ("src", "src_h", "dst", "dst_h", "start", "end", "weight", "is_virtual"))]
        self.out: dict[tuple[int, int], list[tuple]] = {}
        self.starts: dict[int, list[tuple]] = {}
        self.edges = []
        self.in_degree: dict[tuple[int, int], int] = {}
        for src, src_h, dst, dst_h, start, end, weight, wait in zip(*cols, strict=True):
            edge = ((src, src_h), (dst, dst_h), start, end, weight, bool(wait))
            self.edges.append(edge)
            self.out.setdefault(edge[0], []).append(edge)
            self.in_degree[edge[1]] = self.in_degree.get(edge[1], 0) + 1
            if not wait:
                self.starts.setdefault(src, []).append(edge)
        self.far = far


Found = tuple[dict[int, int], dict[str, int]]


class Part:
    """Out-edges of a chunk of a DAG that comes in the order of its tails' keys, looked up by node; only those that a search meets are made."""

    def __init__(self, t: pa.Table, source: int) -> None:
        src, src_h, *rest = columns(t, ("src", "src_h", "dst", "dst_h", "start", "end", "weight", "is_virtual"))
        order = np.lexsort((src, src_h))
        src, src_h = src[order], src_h[order]
        self.cols = [x[order] for x in rest]
        first = np.flatnonzero(np.concatenate([[True], (src[1:] != src[:-1]) | (src_h[1:] != src_h[:-1])]))
        self.runs = dict(zip(zip(src[first].tolist(), src_h[first].tolist(), strict=True), zip(first.tolist(), [*first[1:].tolist(), len(src)], strict=True), strict=True))
        self.far, self.last, self.negative = np.iinfo(np.int64).max, int(src_h[-1]), bool((self.cols[4] < 0).any())
        self.out = self
        own = [e for at in np.unique(src_h[src == source]).tolist() for e in self.get((source, at)) if not e[5]]
        self.starts = {source: own} if own else {}

    def get(self, node: tuple[int, int], default: tuple = ()) -> list[tuple] | tuple:
        run = self.runs.get(node)
        if run is None:
            return default
        dst, dst_h, start, end, weight, wait = (c[run[0] : run[1]].tolist() for c in self.cols)
        return [(node, (a, b), s, e, w, bool(v)) for a, b, s, e, w, v in zip(dst, dst_h, start, end, weight, wait, strict=True)]


def bfs_reach(g: Adjacency | Part, source: int, seeds: dict | None = None) -> Found:
    """Every node once. `seeds`, here and below, are nodes that earlier parts have reached, with their labels; at the end, those of later parts."""
    seen, found, todo = set(), {}, deque([*(seeds or ()), *(e[1] for e in g.starts.get(source, ()))])
    for e in g.starts.get(source, ()):
        found[e[1][0]] = 0
    count = {"visits": 0, "degree_updates": 0}
    while todo:
        node = todo.popleft()
        if node in seen:
            continue
        seen.add(node)
        count["visits"] += 1
        for e in g.out.get(node, ()):
            count["degree_updates"] += 1
            if not e[5]:
                found[e[1][0]] = 0
            if e[1] not in seen:
                todo.append(e[1])
    carry(seeds, g, ((n, 0) for n in seen))
    return found, count


def carry(seeds: dict | None, g: Adjacency | Part, labels: Iterable[tuple[tuple[int, int], int]]) -> None:
    """`seeds` become the labels of nodes that lie behind this part; a sink leads nowhere."""
    if seeds is not None:
        later = [(n, x) for n, x in labels if g.last < n[1] < g.far]
        seeds.clear()
        seeds.update(later)


def bfs_fastest(g: Adjacency | Part, source: int, seeds: dict | None = None) -> Found:
    """Start times from the latest on; a node that a later start has visited is never improved by an earlier one."""
    seen, found = {}, {}
    count = {"visits": 0, "degree_updates": 0}
    by_start: dict[int, list[tuple]] = {}
    reached: dict[int, list[tuple[int, int]]] = {}
    for e in g.starts.get(source, ()):
        by_start.setdefault(e[2], []).append(e)
    for node, start in (seeds or {}).items():
        reached.setdefault(start, []).append(node)
    for start in sorted({*by_start, *reached}, reverse=True):
        todo = deque(reached.get(start, ()))
        for e in by_start.get(start, ()):
            found[e[1][0]] = min(found.get(e[1][0], g.far), e[3] - start)
            todo.append(e[1])
        while todo:
            node = todo.popleft()
            if node in seen:
                continue
            seen[node] = start
            count["visits"] += 1
            for e in g.out.get(node, ()):
                count["degree_updates"] += 1
                if not e[5]:
                    found[e[1][0]] = min(found.get(e[1][0], g.far), e[3] - start)
                if e[1] not in seen:
                    todo.append(e[1])
    carry(seeds, g, seen.items())
    return found, count


def best_first(g: Adjacency | Part, source: int, bound: Callable[[tuple[int, int]], int] = lambda node: 0, target: int | None = None, seeds: dict | None = None) -> Found:
    """Least distance first; with a bound that never overestimates, the order is by distance plus bound."""
    if any(e[4] < 0 for e in g.edges) if isinstance(g, Adjacency) else g.negative:
        raise ValueError("negative weights")
    count = {"pushes": 0, "pops": 0, "value_updates": 0}
    closed, cost, heap, found = set(), {}, [], {}

    def offer(node: tuple[int, int], d: int, real: bool) -> None:
        count["value_updates"] += 3
        if real:
            found[node[0]] = min(found.get(node[0], g.far), d)
        if d < cost.get(node, g.far):
            cost[node] = d
            heapq.heappush(heap, (d + bound(node), d, node))
            count["pushes"] += 1

    for node, d in (seeds or {}).items():
        offer(node, d, False)
    for e in g.starts.get(source, ()):
        offer(e[1], e[4], True)
    while heap:
        _, d, node = heapq.heappop(heap)
        count["pops"] += 1
        if node in closed:
            continue
        closed.add(node)
        if node[0] == target:
            return {target: d}, count
        for e in g.out.get(node, ()):
            if e[1] not in closed or e[1][1] == g.far:
                offer(e[1], d + e[4], not e[5])
    carry(seeds, g, cost.items())
    return found, count


def bellman_ford(g: Adjacency, source: int) -> Found:
    """All edges again and again until nothing changes."""
    cost: dict[tuple[int, int], int] = {}
    found: dict[int, int] = {}
    count = {"rounds": 0, "relaxations": 0, "changes": 0}
    changed = True
    while changed:
        changed = False
        count["rounds"] += 1
        for a, b, _, _, w, wait in g.edges:
            count["relaxations"] += 1
            d = cost.get(a, g.far)
            if a[0] == source and not wait:
                d = min(d, 0)
            if d == g.far:
                continue
            d += w
            if not wait:
                found[b[0]] = min(found.get(b[0], g.far), d)
            if d < cost.get(b, g.far):
                cost[b] = d
                changed = True
                count["changes"] += 1
    return found, count


METHODS: dict[str, tuple[PathProblem, Callable[[Adjacency, int], Found]]] = {
    "bfs_reach": (REACH, bfs_reach),
    "bfs_fastest": (FASTEST, bfs_fastest),
    "dijkstra": (SHORTEST, best_first),
    "astar": (SHORTEST, best_first),
    "bellman_ford": (SHORTEST, bellman_ford),
}


def run(dag_edges: DataFrame, method: str, sources: Sequence[int], batch: int = 1) -> DataFrame:
    """(source, vid, answer) by one of METHODS; A* to all targets has bound 0.

    Edges lead to later keys, so that a search over one part of the keys after the other visits the same nodes: the DAG is sorted and
    numbered by many tasks, and streams through one that holds a range of it and the nodes that are reached behind it.
    """
    p, fn = METHODS[method]
    if fn is not bellman_ford:
        return sweep.answers(dag_edges, p, fn, sources, batch, fn is best_first)

    def all_(t: pa.Table, q: Sequence[int]) -> pa.Table:  # all edges again and again
        g, parts = Adjacency(t), []
        for s in q:
            found = fn(g, s)[0]
            vids, answer = (np.fromiter(c, np.int64, len(found)) for c in (found, found.values()))
            parts.append(pa.table(dict(zip(("source", "vid", p.column), (np.full(len(found), s), vids, answer), strict=True))))
        return pa.concat_tables(parts)

    return per_batch(dag_edges, sources, all_, f"source long, vid long, {p.column} long", batch)


def hops_to(pairs: DataFrame, target: int, limit: int = 10_000) -> DataFrame:
    """(vid, hops): fewest edges from a vertex to the target along `pairs` (src, dst), by rounds from the target back."""
    known = fresh = saved(pairs.sparkSession.createDataFrame([(target, 0)], "vid long, hops long"))
    for hops in range(1, limit):
        near = pairs.join(fresh.select(F.col("vid").alias("dst")), "dst").select(F.col("src").alias("vid")).distinct()
        fresh = saved(near.join(known, "vid", "left_anti").withColumn("hops", F.lit(hops).cast("long")))
        if fresh.isEmpty():
            return known
        known = known.unionByName(fresh)
    raise ValueError(f"a vertex is {limit} or more hops away")


def astar_pair(dag_edges: DataFrame, sid: int, did: int) -> DataFrame:
    """(source, vid, dist) of one pair; what is left is at least the least weight times the hops to the target.

    Edges stream through a task in the order of their tails' keys, which imply the waiting edges; the bounds of all vertices come first.
    """
    legs = dag_edges.filter(~F.col("is_virtual")).select("src", F.col("src_h").alias("dep"), "dst", F.col("dst_h").alias("arr"), "weight")
    pairs = saved(dag_edges.filter(~F.col("is_virtual")).groupBy("src", "dst").agg(F.min("weight").alias("weight")))
    least = pairs.agg(F.min("weight")).first()[0] or 0
    bounds = hops_to(pairs, did).select(F.col("vid").alias("src"), F.lit(np.iinfo(np.int64).min).alias("dep"), F.lit(None).cast("long").alias("dst"), F.lit(None).cast("long").alias("arr"), (F.col("hops") * least).alias("weight"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        search = Search(sid, did)
        for t in stream.chunks(batches, "dep"):
            bound = pc.is_null(t["dst"])
            ahead, t = t.filter(bound), t.filter(pc.invert(bound))
            if ahead.num_rows:
                search.bounds(*columns(ahead, ("src", "weight")))
            if t.num_rows:
                search.take(t)
        for b in search.found():
            yield b.filter(pc.equal(b["vid"], did))

    return stream.in_order(legs.unionByName(bounds), ["dep"], run, "source long, vid long, dist long")


def counted(dag_edges: DataFrame, method: str, source: int) -> DataFrame:
    fn = METHODS[method][1]

    def one(t: pa.Table, q: Sequence[int]) -> pa.Table:
        c = fn(Adjacency(t), q[0])[1]
        return pa.table({"metric": list(c), "value": list(c.values())})

    return per_batch(dag_edges, [source], one, "metric string, value long")
