"""Search by labels (vertex, time) that are settled least first, over departures that stream in order through one task.

The task holds a part of the departures, each vertex's least distance of the parts before, and the arrivals to come. A vertex's labels
are settled with growing distance, so that one at an earlier time looks only at departures before those of the last one. With a
target, labels are ordered by distance plus a bound on what is left, and those that cannot beat the target's distance are dropped.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from ..scan.kernel import columns
from ..scan.stream import FAR, OUT_ROWS, Vertices, grown


class Search:
    """Least distances from one source as legs come in order of departure."""

    def __init__(self, source: int, target: int | None = None) -> None:
        self.source, self.target = source, target
        self.vertices = Vertices()
        self.base, self.answer = np.zeros(0, np.int64), np.zeros(0, np.int64)  # least distance of arrivals so far; of any
        self.left = np.zeros(0, np.int64)  # least distance from a vertex to the target; FAR where no edges lead there
        self.coming = (np.zeros(0, np.int64),) * 3  # (place, key, distance)
        self.looked_at = 0
        home, self.goal = self.places(np.array([source, source if target is None else target]))
        self.base[home] = 0

    def places(self, ids: np.ndarray) -> np.ndarray:
        at = self.vertices.places(ids)
        n = len(self.vertices.ids)
        self.base, self.answer = grown(self.base, n, FAR), grown(self.answer, n, FAR)
        self.left = grown(self.left, n, 0 if self.target is None else FAR)
        return at

    def bounds(self, vid: np.ndarray, left: np.ndarray) -> None:
        """What is at least left from vertices to the target."""
        at = self.places(vid)
        self.left[at] = left

    def limit(self) -> int:
        """No label with distance and bound of this or more is of use."""
        return FAR if self.target is None else int(self.answer[self.goal])

    def useful(self, place: np.ndarray, distance: np.ndarray, limit: int) -> np.ndarray:
        left = self.left[place]
        return (distance < self.base[place]) & (left != FAR) & (distance < limit - np.where(left == FAR, 0, left))

    def take(self, t: pa.Table) -> None:
        src, dep, dst, arr, weight = columns(t, ("src", "dep", "dst", "arr", "weight"))
        if (weight < 0).any():
            raise ValueError("negative weights")
        s, d = self.places(src), self.places(dst)
        begin, end = int(dep[0]), int(dep[-1])
        place, key, dist = self.coming
        here = key <= begin
        np.minimum.at(self.base, place[here], dist[here])
        soon, later = ~here & (key <= end), key > end
        order = np.lexsort((dep, s))
        s, d, dep, arr, weight = s[order], d[order], dep[order], arr[order], weight[order]
        known = np.flatnonzero(self.base[s] != FAR)
        self.looked_at += len(known)
        value = self.base[s[known]] + weight[known]
        np.minimum.at(self.answer, d[known], value)
        limit = self.limit()
        known, value = (x[self.useful(d[known], value, limit)] for x in (known, value))
        held = tuple(x[later] for x in self.coming)
        offers = [tuple(x[soon] for x in self.coming), (d[known], arr[known], value)]
        vertex, first = np.unique(s, return_index=True)
        runs = dict(zip(vertex.tolist(), zip(first.tolist(), [*first[1:].tolist(), len(s)], strict=True), strict=True))
        place, key, dist = (np.concatenate(x) for x in zip(*offers, strict=True))
        now = (key <= end) & np.isin(place, vertex)
        left = self.left
        heap = list(zip((dist[now] + left[place[now]]).tolist(), dist[now].tolist(), place[now].tolist(), key[now].tolist(), strict=True))
        heapq.heapify(heap)
        since: dict[int, int] = {}
        while heap:
            rank, far, v, t_ = heapq.heappop(heap)
            if rank >= limit:
                break
            before = since.get(v)
            if before is not None and before <= t_:  # an earlier arrival was no farther
                continue
            since[v] = t_
            a, b = runs[v]
            i = a + int(np.searchsorted(dep[a:b], t_))
            if before is not None:
                b = a + int(np.searchsorted(dep[a:b], before))
            self.looked_at += b - i
            to, value = d[i:b], far + weight[i:b]
            ok = np.flatnonzero(self.useful(to, value, limit) | (value < self.answer[to]))
            if not len(ok):
                continue
            to, value, when = to[ok], value[ok], arr[i:b][ok]
            np.minimum.at(self.answer, to, value)
            limit = self.limit() if self.target is not None else limit
            ok = self.useful(to, value, limit)
            to, value, when = to[ok], value[ok], when[ok]
            offers.append((to, when, value))
            for x, y, z in zip(to.tolist(), value.tolist(), when.tolist(), strict=True):
                if z <= end and x in runs and since.get(x, z + 1) > z:
                    heapq.heappush(heap, (y + int(left[x]), y, x, z))
        place, key, dist = (np.concatenate(x) for x in zip(held, *offers, strict=True))
        done = key <= end
        np.minimum.at(self.base, place[done], dist[done])
        rest = (key > end) & (key != FAR) & (dist < self.base[place])
        self.coming = place[rest], key[rest], dist[rest]

    def found(self) -> Iterator[pa.RecordBatch]:
        """(source, vid, dist)."""
        every = np.flatnonzero(self.answer[: len(self.vertices.ids)] != FAR)
        for x in range(0, len(every), OUT_ROWS):
            at = every[x : x + OUT_ROWS]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), self.source)), pa.array(self.vertices.ids[at]), pa.array(self.answer[at])], names=["source", "vid", "dist"])
