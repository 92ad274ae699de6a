"""A DAG band by band: its edges stream in the order of their tails' keys, and a method solves one band after the other.

Edges lead to later keys, so labels in a band are final when it is solved. The task holds a band, the vertices' answers and the
labels of nodes that lie behind it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..algebra import EdgeColumns, PathProblem
from . import stream
from .kernel import columns

#: Labels of edges by source that are looked at together.
LABELS = 2_000_000


class Band:
    """A band's nodes, numbered by key, and its edges in the order of their tails: `head` is -1 for a node without edges in it."""

    def __init__(self, scan: Bands, t: pa.Table) -> None:
        src, src_h, dst, dst_h, wait = columns(t, ("src", "src_h", "dst", "dst_h", "is_virtual"))
        self.p, self.sources = scan.p, scan.sources
        s, d = scan.vertices.places(src), scan.vertices.places(dst)
        n = len(scan.vertices.ids)
        keys = np.unique(src_h)
        code = np.searchsorted(keys, src_h) * n + s
        order = np.argsort(code, kind="stable")
        self.code, self.first = np.unique(code[order], return_index=True)
        self.first = np.append(self.first, len(code))
        self.tail = np.repeat(np.arange(len(self.code)), np.diff(self.first))
        self.src, self.to, self.key, self.wait = src[order], d[order], dst_h[order], wait[order].astype(bool)
        self.keys, self.n, self.last = keys, n, int(keys[-1])
        self.head = self.node(self.to, self.key)
        self.every = EdgeColumns(**{c: x[order, None] for c, x in zip(self.p.reads, columns(t, self.p.reads), strict=True)}, shape=np.zeros((len(src), 1), np.int8))
        self.pick = np.minimum if self.p.best == "min" else np.maximum
        self.own = np.isin(self.src, self.sources) & ~self.wait

    def node(self, place: np.ndarray, key: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        code = at * self.n + place
        node = np.minimum(np.searchsorted(self.code, code), len(self.code) - 1)
        return np.where((self.keys[at] == key) & (self.code[node] == code), node, -1)

    def out(self, nodes: np.ndarray) -> np.ndarray:
        """Edges that leave the nodes."""
        sizes = self.first[nodes + 1] - self.first[nodes]
        return np.repeat(self.first[nodes] - np.cumsum(sizes) + sizes, sizes) + np.arange(sizes.sum())

    def moved(self, label: np.ndarray, i: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, EdgeColumns]:
        """(labels that edges bring to their heads, labels at their tails, where there is one, attributes)."""
        e, wait, now = self.every.at(i), self.wait[i, None], label[self.tail[i]]
        if self.own[i].any():
            now = np.where((self.src[i, None] == self.sources) & ~wait, self.pick(now, self.p.source(e)), now)
        good = now != self.p.absent
        safe = np.where(good, now, 0)
        return np.where(good, np.where(wait, now, self.p.update(safe, e)), self.p.absent), safe, good, e


Solve = Callable[[Band, np.ndarray], None]


class Bands:
    """Answers of one pass; `solve` brings a band's labels, by node and source, from those that come from before to the final ones."""

    def __init__(self, p: PathProblem, sources: Sequence[int], solve: Solve) -> None:
        self.p, self.sources, self.solve = p, np.asarray(sources, np.int64), solve
        self.pick, self.pick_answer = (np.minimum if b == "min" else np.maximum for b in (p.best, p.answer_best))
        self.vertices = stream.Vertices()
        self.answer = np.zeros((0, len(sources)), np.int64)
        self.place, self.key, self.label = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros((0, len(sources)), np.int64)

    def take(self, t: pa.Table) -> None:
        band, p = Band(self, t), self.p
        if band.n > len(self.answer):
            more = max(band.n, 2 * len(self.answer)) - len(self.answer)
            self.answer = np.concatenate([self.answer, np.full((more, len(self.sources)), p.answer_absent)])
        label = np.full((len(band.code), len(self.sources)), p.absent)
        node = np.where(self.key <= band.last, band.node(self.place, self.key), -1)
        self.pick.at(label, node[node >= 0], self.label[node >= 0])
        self.solve(band, label)
        behind = self.key > band.last
        place, key, labels = [self.place[behind]], [self.key[behind]], [self.label[behind]]
        step = max(1, LABELS // max(1, len(self.sources)))
        for a in range(0, len(band.tail), step):
            i = np.arange(a, min(len(band.tail), a + step))
            value, safe, good, e = band.moved(label, i)
            i, value, safe, good, e = (x[rows] if isinstance(x, np.ndarray) else x.at(rows) for rows in [np.flatnonzero(good.any(axis=1))] for x in (i, value, safe, good, e))
            real = ~band.wait[i]
            found = np.where(good[real], p.answer(safe[real], e.at(real)), p.answer_absent)
            self.pick_answer.at(self.answer, band.to[i[real]], found)
            on = (band.key[i] > band.last) & (band.key[i] != stream.FAR)
            place.append(band.to[i[on]])
            key.append(band.key[i[on]])
            labels.append(value[on])
        self.place, self.key, self.label = (np.concatenate(x) for x in (place, key, labels))
        order = np.lexsort((self.place, self.key))
        self.place, self.key, self.label = self.place[order], self.key[order], self.label[order]
        first = np.flatnonzero(np.concatenate([np.ones(min(1, len(order)), bool), (np.diff(self.place) != 0) | (np.diff(self.key) != 0)]))
        if len(first):
            self.place, self.key, self.label = self.place[first], self.key[first], self.pick.reduceat(self.label, first)

    def found(self) -> Iterator[pa.RecordBatch]:
        """(source, vid, answer)."""
        v, q = np.nonzero(self.answer[: len(self.vertices.ids)] != self.p.answer_absent)
        for x in range(0, len(v), stream.OUT_ROWS):
            a, b = v[x : x + stream.OUT_ROWS], q[x : x + stream.OUT_ROWS]
            yield pa.RecordBatch.from_arrays([pa.array(self.sources[b]), pa.array(self.vertices.ids[a]), pa.array(self.answer[a, b])], names=["source", "vid", self.p.column])


def answers(dag_edges: DataFrame, p: PathProblem, sources: Sequence[int], solve: Solve, batch: int = 64) -> DataFrame:
    """(source, vid, answer) by one pass for each batch of sources."""
    needed = dag_edges.select("src", "src_h", "dst", "dst_h", "is_virtual", *p.reads)

    def part(q: list[int]) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            scan = Bands(p, q, solve)
            for t in stream.chunks(batches, "src_h"):
                scan.take(t)
            yield from scan.found()

        return stream.in_order(needed, ["src_h"], run, f"source long, vid long, {p.column} long")

    return reduce(DataFrame.unionByName, [part(list(sources[i : i + batch])) for i in range(0, len(sources), batch)] or [part([])])
