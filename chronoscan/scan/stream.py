"""Scans that stream: one task takes the edges in the order of their tails' keys and holds the vertices and a chunk of edges.

Spark sorts the edges and spills; memory in the task grows with vertices times sources and with the arrivals that are still
to come, not with edges. Legs that depart within the shortest leg of each other cannot feed one another and are one vector
step; what arrives between them is brought in by a running best along each vertex's keys.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algebra import EdgeColumns, PathProblem
from .kernel import columns, groups

FAR = np.iinfo(np.int64).max
#: Edges looked at together; ids below this are looked up by place, others by search; rows of a batch that is returned.
CHUNK_EDGES, DENSE_IDS, OUT_ROWS = 500_000, 1 << 26, 100_000


def in_order(df: DataFrame, keys: Sequence[str], fn: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """`fn` over all rows in the order of `keys`, in one task."""
    return df.repartition(1).sortWithinPartitions(*keys).mapInArrow(fn, schema)


def chunks(batches: Iterator[pa.RecordBatch], key: str, rows: int | None = None) -> Iterator[pa.Table]:
    """Tables of about `rows` rows; rows of equal keys stay together."""
    rows = rows or CHUNK_EDGES
    held: list[pa.RecordBatch] = []
    n = 0
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n < rows:
            continue
        t = pa.Table.from_batches(held)
        keys = columns(t, (key,))[0]
        cut = int(np.searchsorted(keys, keys[-1]))
        if cut:
            yield t.slice(0, cut)
            held, n = t.slice(cut).to_batches(), t.num_rows - cut
        else:
            rows = 2 * n  # one key's edges are still coming: look again when twice as many are there
    if n:
        yield pa.Table.from_batches(held)


class Vertices:
    """Places 0, 1, ... of vertex ids in the order in which they are met."""

    def __init__(self) -> None:
        self.ids = np.zeros(0, np.int64)
        self.at = np.zeros(0, np.int32)
        self.far, self.far_at = np.zeros(0, np.int64), np.zeros(0, np.int64)

    def new(self, ids: np.ndarray) -> np.ndarray:
        place = len(self.ids) + np.arange(len(ids))
        self.ids = np.concatenate([self.ids, ids])
        return place

    def small(self, ids: np.ndarray) -> np.ndarray:
        most = int(ids.max(initial=-1)) + 1
        if most > len(self.at):
            self.at = np.concatenate([self.at, np.full(max(most, min(2 * len(self.at), DENSE_IDS)) - len(self.at), -1, np.int32)])
        found = self.at[ids]
        if (found < 0).any():
            fresh = np.unique(ids[found < 0])
            self.at[fresh] = self.new(fresh)
            found = self.at[ids]
        return found.astype(np.int64)

    def large(self, ids: np.ndarray) -> np.ndarray:
        fresh = np.setdiff1d(ids, self.far)
        if len(fresh):
            far, at = np.concatenate([self.far, fresh]), np.concatenate([self.far_at, self.new(fresh)])
            order = np.argsort(far)
            self.far, self.far_at = far[order], at[order]
        return self.far_at[np.searchsorted(self.far, ids)]

    def places(self, ids: np.ndarray) -> np.ndarray:
        small = (ids >= 0) & (ids < DENSE_IDS)
        if small.all():
            return self.small(ids)
        out = np.zeros(len(ids), np.int64)
        out[small], out[~small] = self.small(ids[small]), self.large(ids[~small])
        return out


def grown(a: np.ndarray, n: int, fill: int) -> np.ndarray:
    """At least `n` long; room is doubled."""
    return a if n <= len(a) else np.concatenate([a, np.full(max(n, 2 * len(a)) - len(a), fill, a.dtype)])


class Scan:
    """Labels of vertices for several sources as legs come in order of departure.

    With `nodes`, a label holds at its node alone, (vertex, key), and only waiting edges carry it on.
    """

    def __init__(self, p: PathProblem, sources: Sequence[int], nodes: bool = False) -> None:
        self.p, self.sources, self.nodes, self.width = p, np.asarray(sources, np.int64), nodes, len(sources)
        self.pick, self.pick_answer = (np.minimum if b == "min" else np.maximum for b in (p.best, p.answer_best))
        self.vertices = Vertices()
        self.label, self.answer = np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.coming = [(np.zeros(0, np.int64),) * 3]  # (place * sources + source, key, label)
        self.last = np.iinfo(np.int64).min

    def room(self) -> None:
        n = len(self.vertices.ids) * self.width
        self.label, self.answer = grown(self.label, n, self.p.absent), grown(self.answer, n, self.p.answer_absent)

    def arrived(self, source: np.ndarray, vid: np.ndarray, key: np.ndarray, label: np.ndarray) -> None:
        """Labels that earlier blocks have left."""
        order = np.argsort(self.sources)
        self.coming.append((self.vertices.places(vid) * self.width + order[np.searchsorted(self.sources[order], source)], key, label))
        self.room()

    def due(self, until: int) -> tuple[np.ndarray, ...]:
        """Arrivals at keys up to `until`; they are no longer to come."""
        at, key, label = self.coming[0] if len(self.coming) == 1 else (np.concatenate(x) for x in zip(*self.coming, strict=True))
        now = key <= until
        self.coming = [(at[~now], key[~now], label[~now])]
        return at[now], key[now], label[now]

    def running(self, now: np.ndarray, s: np.ndarray, dep: np.ndarray, arrivals: tuple[np.ndarray, ...]) -> np.ndarray:
        """`now` with the best arrival at the tail up to each leg's own key."""
        for q in range(self.width):
            mine = arrivals[0] % self.width == q
            v, key, label = arrivals[0][mine] // self.width, arrivals[1][mine], arrivals[2][mine]
            rows = np.flatnonzero(np.isin(s, v))
            if not len(rows):
                continue
            vertex, leg = np.concatenate([v, s[rows]]), np.repeat([0, 1], [len(v), len(rows)])
            order = np.lexsort((leg, np.concatenate([key, dep[rows]]), vertex))
            values, rank = np.unique(np.concatenate([label, np.full(len(rows), self.p.absent)])[order], return_inverse=True)
            if self.p.best == "max":
                values, rank = values[::-1], len(values) - 1 - rank
            vertex, leg = vertex[order], leg[order]
            first = np.cumsum(np.concatenate([[0], vertex[1:] != vertex[:-1]])) * (len(values) + 1)
            best = values[np.minimum.accumulate(rank - first) + first]  # a later vertex begins below all before it
            to = rows[order[leg == 1] - len(v)]
            now[to, q] = self.pick(now[to, q], best[leg == 1])
        return now

    def take(self, t: pa.Table, names: tuple[str, str] = ("dep", "arr")) -> None:
        src, dep, dst, arr = columns(t, ("src", names[0], "dst", names[1]))
        wait = columns(t, ("is_virtual",))[0].astype(bool) if self.nodes else np.zeros(len(src), bool)
        every = EdgeColumns(**{n: x[:, None] for n, x in zip(self.p.reads, columns(t, self.p.reads), strict=True)}, shape=np.zeros((len(src), 1), np.int8))
        s, d = self.vertices.places(src), self.vertices.places(dst)
        self.room()
        p, w, lanes = self.p, self.width, np.arange(self.width)
        own_leg = np.isin(src, self.sources) & ~wait
        shortest = 1 if self.nodes else max(1, int(np.where(arr == FAR, FAR, arr - np.where(arr == FAR, 0, dep)).min(initial=FAR)))
        for a, b in groups((dep - dep[0]) // shortest):
            at, key, label = self.due(int(dep[b - 1]))
            if self.nodes:
                here = key == dep[a]
                at, key, label = at[here], key[here], label[here]
            before = key <= dep[a]
            self.pick.at(self.label, at[before], label[before])
            now = self.label[(s[a:b, None] * w + lanes)]
            later = tuple(x[~before] for x in (at, key, label))
            if len(later[0]):
                now = self.running(now, s[a:b], dep[a:b], later)
                self.pick.at(self.label, later[0], later[2])
            if own_leg[a:b].any():
                e = every.at(slice(a, b))
                own = (src[a:b, None] == self.sources[None, :]) & ~wait[a:b, None]
                now = np.where(own, self.pick(now, p.source(e)), now)
            if self.nodes:
                self.label[at] = p.absent
            good = now != p.absent
            rows = np.flatnonzero(good.any(axis=1))
            if not len(rows):
                continue
            e, good, now, i = every.at(rows + a), good[rows], now[rows], rows + a
            safe, wait_i = np.where(good, now, 0), wait[i, None]
            value = np.where(wait_i, now, p.update(safe, e))
            place = d[i, None] * w + lanes
            real = good & ~wait_i
            self.pick_answer.at(self.answer, place[real], np.broadcast_to(p.answer(safe, e), good.shape)[real])
            on = good & (arr[i] != FAR)[:, None]
            self.coming.append((place[on], np.broadcast_to(arr[i, None], good.shape)[on], value[on]))
        self.last = int(dep[-1])

    def answers(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(source, vid, answer)."""
        found = np.flatnonzero(self.answer[: len(self.vertices.ids) * self.width] != self.p.answer_absent)
        for x in range(0, len(found), OUT_ROWS):
            at = found[x : x + OUT_ROWS]
            yield self.sources[at % self.width], self.vertices.ids[at // self.width], self.answer[at]

    def left(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """(source, vid, key, label): what later blocks must know."""
        held = np.flatnonzero(self.label[: len(self.vertices.ids) * self.width] != self.p.absent)
        coming = [np.concatenate(x) for x in zip(*self.coming, strict=True)]
        at = np.concatenate([held, coming[0]])
        key, label = np.concatenate([np.full(len(held), self.last), coming[1]]), np.concatenate([self.label[held], coming[2]])
        for x in range(0, len(at), OUT_ROWS):
            part = slice(x, x + OUT_ROWS)
            yield self.sources[at[part] % self.width], self.vertices.ids[at[part] // self.width], key[part], label[part]


def answers(edges: DataFrame, p: PathProblem, sources: Sequence[int], nodes: bool = False, batch: int = 64) -> DataFrame:
    """(source, vid, answer) by one pass for each batch of sources, over legs or, with `nodes`, over DAG edges."""
    names = ("src_h", "dst_h") if nodes else ("dep", "arr")
    needed = edges.select("src", names[0], "dst", names[1], *(["is_virtual"] if nodes else []), *p.reads)

    def part(q: list[int]) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            scan = Scan(p, q, nodes)
            for t in chunks(batches, names[0]):
                scan.take(t, names)
            for source, vid, answer in scan.answers():
                yield pa.RecordBatch.from_arrays([pa.array(source), pa.array(vid), pa.array(answer)], names=["source", "vid", p.column])

        return in_order(needed, [names[0]], run, f"source long, vid long, {p.column} long")

    return reduce(DataFrame.unionByName, [part(list(sources[i : i + batch])) for i in range(0, len(sources), batch)] or [part([])])


def block(legs: DataFrame, state: DataFrame | None, p: PathProblem, sources: Sequence[int]) -> DataFrame:
    """(source, vid, key, label, value) of one time block: answers have a value, what later blocks must know a key and a label."""
    needed = legs.select("src", "dep", "dst", "arr", *p.reads).withColumns({"source": F.lit(None).cast("long"), "label": F.lit(None).cast("long")})
    if state is not None:
        needed = needed.unionByName(state.select(F.col("vid").alias("src"), F.col("key").alias("dep"), "source", "label"), allowMissingColumns=True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scan, schema = Scan(p, sources), pa.schema([(n, pa.int64()) for n in ("source", "vid", "key", "label", "value")])
        for t in chunks(batches, "dep"):
            old = pa.compute.is_valid(t["source"])
            come, t = t.filter(old), t.filter(pa.compute.invert(old))
            if come.num_rows:
                scan.arrived(*columns(come, ("source", "src", "dep", "label")))
            if t.num_rows:
                scan.take(t)
        for source, vid, answer in scan.answers():
            none = pa.nulls(len(vid), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(source), pa.array(vid), none, none, pa.array(answer)], schema=schema)
        for source, vid, key, label in scan.left():
            yield pa.RecordBatch.from_arrays([pa.array(source), pa.array(vid), pa.array(key), pa.array(label), pa.nulls(len(vid), pa.int64())], schema=schema)

    return in_order(needed, ["dep"], run, "source long, vid long, key long, label long, value long")
