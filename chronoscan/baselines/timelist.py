"""One pass over the edge stream with a sorted list of labels at each vertex.

Reach keeps the earliest arrival; fastest keeps (arrival, departure) pairs and shortest (arrival, distance) pairs of which
none is dominated, found by binary search. Counters tell search steps and list changes.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterator, Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..algebra import EARLIEST, FASTEST, REACH, SHORTEST, PathProblem
from ..scan import stream
from ..scan.kernel import columns, per_batch


class TimeLists:
    """The lists of one source as legs come in the order of (dep, arr). `recent` drops labels that no later leg can look up."""

    def __init__(self, p: PathProblem, source: int, recent: bool = False) -> None:
        self.p, self.source, self.recent = p, source, recent
        self.times: dict[int, list[int]] = {}
        self.labels: dict[int, list[int]] = {}
        self.answer: dict[int, int] = {}
        self.count = {"edges": 0, "searches": 0, "search_steps": 0, "list_changes": 0}

    def take(self, t: pa.Table) -> None:
        p, source, times, labels, answer, count = self.p, self.source, self.times, self.labels, self.answer, self.count
        cols = columns(t, ("src", "dep", "dst", "arr", "start", "end", "weight"))
        order = np.lexsort((cols[3], cols[1]))
        count["edges"] += len(order)
        larger_is_better = p.best == "max"
        better = (lambda a, b: a >= b) if larger_is_better else (lambda a, b: a <= b)
        for src, dep, dst, arr, start, end, weight in zip(*(x[order].tolist() for x in cols), strict=True):
            at = times.get(src)
            if at is None and src != source:
                continue
            now = {"fastest": start, "shortest": 0, "reach": 0, "earliest": start}[p.name] if src == source else None
            if at:
                count["searches"] += 1
                count["search_steps"] += max(1, len(at).bit_length())
                k = bisect_right(at, dep) - 1
                if k >= 0:
                    held = labels[src][k]
                    now = held if now is None else (max if larger_is_better else min)(now, held)
                    if self.recent and k:
                        del at[:k], labels[src][:k]
            if now is None:
                continue
            value, found = {"fastest": (now, end - now), "shortest": (now + weight, now + weight), "reach": (0, 0), "earliest": (end, end)}[p.name]
            answer[dst] = min(answer.get(dst, found), found)
            ts, ls = times.setdefault(dst, []), labels.setdefault(dst, [])
            k = bisect_right(ts, arr)
            if k and better(ls[k - 1], value):
                continue
            k = bisect_left(ts, arr)
            last = k
            while last < len(ts) and better(value, ls[last]):
                last += 1
            ts[k:last], ls[k:last] = [arr], [value]
            count["list_changes"] += 1 + last - k


def one_source(p: PathProblem, t: pa.Table, source: int) -> tuple[dict[int, int], dict[str, int]]:
    lists = TimeLists(p, source)
    lists.take(t)
    return lists.answer, lists.count


def run(legs: DataFrame, p: PathProblem, sources: Sequence[int], parallel: bool = True) -> DataFrame:
    """(source, vid, answer); legs stream through a task in order. Parallel gives each source a task of its own."""
    if p not in (REACH, EARLIEST, FASTEST, SHORTEST):
        raise ValueError("time lists are defined for reach, earliest, fastest and shortest")

    def part(q: list[int]) -> DataFrame:
        def all_(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            lists = [TimeLists(p, s, True) for s in q]
            for t in stream.chunks(batches, "dep"):
                for x in lists:
                    x.take(t)
            for x in lists:
                found = (np.fromiter(c, np.int64, len(x.answer)) for c in (x.answer, x.answer.values()))
                t = pa.table(dict(zip(("source", "vid", p.column), (np.full(len(x.answer), x.source), *found), strict=True)))
                yield from t.to_batches(max_chunksize=stream.OUT_ROWS)

        return stream.in_order(legs.select("src", "dep", "dst", "arr", "start", "end", "weight"), ["dep"], all_, f"source long, vid long, {p.column} long")

    size = 1 if parallel else 64
    return reduce(DataFrame.unionByName, [part(list(sources[i : i + size])) for i in range(0, len(sources), size)] or [part([])])


def counted(legs: DataFrame, p: PathProblem, source: int) -> DataFrame:
    def one(t: pa.Table, q: Sequence[int]) -> pa.Table:
        c = one_source(p, t, q[0])[1]
        return pa.table({"metric": list(c), "value": list(c.values())})

    return per_batch(legs, [source], one, "metric string, value long")
