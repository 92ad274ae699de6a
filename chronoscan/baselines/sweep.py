"""A search over a DAG whose edges come as packed ranges of keys: many tasks sort and number them, one task searches.

A packed range holds the nodes that have out-edges, in the order of their keys, and for each edge its head's place among them. Edges
lead to later keys, so the searching task goes from range to range, and in a range from part to part of whole keys. It searches the
edges inside a part; those that leave it are moved at once. It holds a range, the vertices' answers and the labels of later nodes.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..algebra import EdgeColumns, PathProblem
from ..scan import stream
from ..scan.kernel import columns

#: Edges of a range and of a part, about; steps of equal width into which keys are put to find their range.
RANGE_EDGES, PART_EDGES, STEPS = 500_000, 5_000, 2048
#: Places of heads that are no node of the range: behind it, and those that lead nowhere.
BEHIND, NOWHERE = -1, -2


def slim(a: np.ndarray) -> np.ndarray:
    """Half as wide if the numbers allow it."""
    fits = not len(a) or (a.min() >= np.iinfo(np.int32).min and a.max() <= np.iinfo(np.int32).max)
    return a.astype(np.int32) if fits else a


@dataclass
class Range:
    """Nodes (vid, key) in the order of their keys; edges first[n] to first[n + 1] leave node n."""

    vid: np.ndarray
    key: np.ndarray
    first: np.ndarray
    head: np.ndarray
    to: np.ndarray
    to_key: np.ndarray
    wait: np.ndarray
    attributes: dict[str, np.ndarray]

    @classmethod
    def of(cls, src: np.ndarray, src_h: np.ndarray, dst: np.ndarray, dst_h: np.ndarray, wait: np.ndarray, attributes: dict[str, np.ndarray]) -> Range:
        """Edges in the order of (src_h, src)."""
        first = np.flatnonzero(np.concatenate([[True], (src[1:] != src[:-1]) | (src_h[1:] != src_h[:-1])]))
        made = cls(src[first], src_h[first], np.append(first, len(src)), np.zeros(0, np.int32), dst, dst_h, wait.astype(bool), attributes)
        head = np.full(len(dst), BEHIND, np.int32)
        inside = np.flatnonzero(dst_h <= src_h[-1])
        head[inside] = made.node(dst[inside], dst_h[inside])
        head[dst_h == stream.FAR] = NOWHERE
        made.head, made.to_key = head, np.where(head == BEHIND, dst_h, src_h[0])
        return made

    def node(self, vid: np.ndarray, key: np.ndarray) -> np.ndarray:
        """Places of nodes; NOWHERE for those without out-edges."""
        keys, vids = np.unique(self.key), np.unique(self.vid)
        code = np.searchsorted(keys, self.key) * len(vids) + np.searchsorted(vids, self.vid)
        k, v = (np.minimum(np.searchsorted(x, y), len(x) - 1) for x, y in ((keys, key), (vids, vid)))
        at = np.minimum(np.searchsorted(code, k * len(vids) + v), len(code) - 1)
        return np.where((self.vid[at] == vid) & (self.key[at] == key), at, NOWHERE)

    def packed(self) -> bytes:
        shape = [slim(x) for x in (self.vid, self.key, self.first, self.head, self.to, self.to_key)]
        return pickle.dumps((*shape, self.wait, {n: slim(x) for n, x in self.attributes.items()}), 5)

    def parts(self) -> list[tuple[int, int]]:
        """Nodes of whole keys, with about `PART_EDGES` edges."""
        ends = np.append(np.flatnonzero(np.diff(self.key)) + 1, len(self.key))
        part = (self.first[ends] - 1) // PART_EDGES
        last = ends[np.append(np.flatnonzero(np.diff(part)), len(ends) - 1)].tolist()
        return list(zip([0, *last[:-1]], last, strict=True))

    def out(self, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(edges that leave the nodes, their tails)."""
        begin, sizes = self.first[nodes].astype(np.int64), np.diff(self.first)[nodes].astype(np.int64)
        return np.repeat(begin - np.cumsum(sizes) + sizes, sizes) + np.arange(sizes.sum()), np.repeat(nodes, sizes)


class Inside:
    """The edges of a range whose heads lie in one part, as a search looks them up; a node is (vertex, place)."""

    def __init__(self, r: Range, a: int, b: int, source: int) -> None:
        self.r, self.a, self.b = r, a, b
        self.far, self.last, self.negative = np.iinfo(np.int64).max, np.iinfo(np.int64).min, False
        self.out = self
        own = [e for n in (a + np.flatnonzero(r.vid[a:b] == source)).tolist() for e in self.get((source, n)) if not e[5]]
        self.starts = {source: own} if own else {}

    def get(self, node: tuple[int, int], default: tuple = ()) -> list[tuple] | tuple:
        r = self.r
        x, y = int(r.first[node[1]]), int(r.first[node[1] + 1])
        heads = r.head[x:y].tolist()
        if max(heads) < self.a or min(heads) >= self.b:
            return default
        at = [(i, h) for i, h in enumerate(heads, x) if self.a <= h < self.b]
        values = [r.attributes.get(n) for n in ("start", "end", "weight")]
        return [(node, (int(r.to[i]), h), *(0 if c is None else int(c[i]) for c in values), bool(r.wait[i])) for i, h in at]


class Sweep:
    """Answers of one source as ranges come in the order of their keys; `fn` searches inside a part."""

    def __init__(self, p: PathProblem, fn: Callable, source: int) -> None:
        self.p, self.fn, self.source = p, fn, source
        self.pick, self.pick_answer = (np.minimum if b == "min" else np.maximum for b in (p.best, p.answer_best))
        self.vertices = stream.Vertices()
        self.answer = np.zeros(0, np.int64)
        self.coming = [(np.zeros(0, np.int64),) * 3]  # (vertex, key, label)

    def take(self, r: Range) -> None:
        label = np.full(len(r.vid), self.p.absent)
        vid, key, x = (np.concatenate(c) for c in zip(*self.coming, strict=True))
        due = key <= r.key[-1]
        self.coming = [(vid[~due], key[~due], x[~due])]
        if due.any():
            at = r.node(vid[due], key[due])
            self.pick.at(label, at[at >= 0], x[due][at >= 0])
        home = r.vid == self.source
        tail_key = np.searchsorted(r.key, r.key, "right")  # behind the last node of the same key
        for a, b in r.parts():
            here = a + np.flatnonzero((label[a:b] != self.p.absent) | home[a:b])
            if not len(here):
                continue
            if tail_key[a] < b:  # several keys: edges may lead from one to another
                self.search(r, label, a, b)
                here = a + np.flatnonzero((label[a:b] != self.p.absent) | home[a:b])
            self.move(r, label, here)

    def search(self, r: Range, label: np.ndarray, a: int, b: int) -> None:
        at = a + np.flatnonzero(label[a:b] != self.p.absent)
        seeds = dict(zip(zip(r.vid[at].tolist(), at.tolist(), strict=True), label[at].tolist(), strict=True))
        self.fn(Inside(r, a, b, self.source), self.source, seeds=seeds)
        if seeds:
            label[[n[1] for n in seeds]] = list(seeds.values())

    def move(self, r: Range, label: np.ndarray, nodes: np.ndarray) -> None:
        """Edges that leave the nodes, whose labels are final: answers, and labels of later nodes."""
        p = self.p
        i, tail = r.out(nodes)
        wait, now = r.wait[i], label[tail]
        e = EdgeColumns(**{n: x[i].astype(np.int64) for n, x in r.attributes.items()}, shape=np.zeros(len(i), np.int8))
        own = (r.vid[tail] == self.source) & ~wait
        if own.any():
            now = np.where(own, self.pick(now, p.source(e)), now)
        good = np.flatnonzero(now != p.absent)
        i, wait, now, e = i[good], wait[good], now[good], e.at(good)
        real = ~wait
        place = self.vertices.places(r.to[i[real]].astype(np.int64))
        self.answer = stream.grown(self.answer, len(self.vertices.ids), p.answer_absent)
        self.pick_answer.at(self.answer, place, p.answer(now[real], e.at(real)))
        value = np.where(wait, now, p.update(now, e))
        head = r.head[i]
        self.pick.at(label, head[head >= 0], value[head >= 0])
        on = head == BEHIND
        if on.any():
            self.coming.append((r.to[i[on]].astype(np.int64), r.to_key[i[on]].astype(np.int64), value[on]))

    def found(self) -> Iterator[pa.RecordBatch]:
        """(source, vid, answer)."""
        every = np.flatnonzero(self.answer[: len(self.vertices.ids)] != self.p.answer_absent)
        for x in range(0, len(every), stream.OUT_ROWS):
            at = every[x : x + stream.OUT_ROWS]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), self.source)), pa.array(self.vertices.ids[at]), pa.array(self.answer[at])], names=["source", "vid", self.p.column])


@dataclass
class Cuts:
    """Ranges of keys by number: keys are put to `STEPS` steps of equal width, and a range is some steps in a row."""

    low: int
    width: int
    steps: list[int]

    @classmethod
    def of(cls, edges: DataFrame) -> Cuts:
        """Real edges say where to cut; an expansion has up to two waiting edges for one."""
        n, low, high, ends = edges.filter(~F.col("is_virtual")).agg(F.count("*"), F.min("src_h"), F.max("src_h"), F.percentile_approx("src_h", [i / 512 for i in range(1, 512)], 2000)).first()
        many = min(512, 1 + 3 * n // RANGE_EDGES)
        if many == 1:
            return cls(low or 0, 1, [0])
        width = 1 + (high - low) // STEPS
        cuts = np.unique([ends[int(i * 512 / many) - 1] for i in range(1, many)])
        return cls(low, width, np.searchsorted(cuts, low + width * np.arange(STEPS), "right").tolist())

    def column(self, key: str) -> Column:
        step = F.call_function("div", F.col(key) - self.low, F.lit(self.width))
        return F.get(F.lit(self.steps), F.least(F.greatest(step, F.lit(0)), F.lit(len(self.steps) - 1)).cast("int"))

    def numbers(self, keys: np.ndarray) -> np.ndarray:
        return np.array(self.steps)[np.clip((keys - self.low) // self.width, 0, len(self.steps) - 1)]


def packed(dag_edges: DataFrame, p: PathProblem, positive: bool) -> DataFrame:
    """(key, edges): ranges in any order, each with its first key; `positive` refuses negative weights."""
    cuts = Cuts.of(dag_edges)
    # a waiting edge ends at its own vertex: it comes without one, and a row has fewer columns
    needed = dag_edges.select("src", "src_h", F.when(~F.col("is_virtual"), F.col("dst")).alias("dst"), "dst_h", *p.reads)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        t = pa.Table.from_batches(held)
        src, src_h, dst, dst_h, *rest = columns(t, ("src", "src_h", "dst", "dst_h", *p.reads))
        wait = pc.is_null(t["dst"]).to_numpy()
        del held, t
        if positive and (rest[0] < 0).any():
            raise ValueError("negative weights")
        order = np.lexsort((src, src_h))
        src, src_h, dst, dst_h, wait, *rest = (x[order] for x in (src, src_h, dst, dst_h, wait, *rest))
        dst = np.where(wait, src, dst)
        new_key = np.flatnonzero(np.concatenate([[True], src_h[1:] != src_h[:-1]]))
        piece = cuts.numbers(src_h[new_key]) * (1 + len(src_h)) + new_key // RANGE_EDGES
        cut = [*new_key[np.concatenate([[True], piece[1:] != piece[:-1]])].tolist(), len(src_h)]
        for a, b in zip(cut, cut[1:], strict=False):
            r = Range.of(src[a:b], src_h[a:b], dst[a:b], dst_h[a:b], wait[a:b], dict(zip(p.reads, (x[a:b] for x in rest), strict=True)))
            yield pa.RecordBatch.from_arrays([pa.array([int(src_h[a])]), pa.array([r.packed()], pa.binary())], names=["key", "edges"])

    return needed.repartition(max(cuts.steps) + 1, cuts.column("src_h")).mapInArrow(pack, "key long, edges binary")


def answers(dag_edges: DataFrame, p: PathProblem, fn: Callable, sources: Sequence[int], batch: int, positive: bool) -> DataFrame:
    """(source, vid, answer) by one pass for each batch of sources."""

    def part(q: list[int]) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sweeps = [Sweep(p, fn, s) for s in q]
            for b in batches:
                for x in b["edges"]:
                    r = Range(*pickle.loads(x.as_buffer()))
                    for sweep in sweeps:
                        sweep.take(r)
            for sweep in sweeps:
                yield from sweep.found()

        return stream.in_order(packed(dag_edges, p, positive), ["key"], run, f"source long, vid long, {p.column} long")

    return reduce(DataFrame.unionByName, [part(list(sources[i : i + batch])) for i in range(0, len(sources), batch)] or [part([])])
