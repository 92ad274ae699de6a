"""Two iterative out-of-core engines over a DAG cut in two dimensions; they stream active blocks until nothing changes.

The grid engine starts from the source alone. The abstraction engine first solves a small graph of each block's lightest
edges within a budget; those distances are upper bounds that seed the iteration and order the blocks.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..algebra import SHORTEST
from ..scan import bands
from ..scan.kernel import columns, per_batch

FAR = np.iinfo(np.int64).max


def prepare(t: pa.Table, source: int, parts: int):
    src, src_h, dst, dst_h, weight, virtual = columns(t, ("src", "src_h", "dst", "dst_h", "weight", "is_virtual"))
    pairs = np.stack([np.concatenate([src, dst]), np.concatenate([src_h, dst_h])], axis=1)
    nodes, inverse = np.unique(pairs, axis=0, return_inverse=True)
    inverse = inverse.ravel()
    s, d = inverse[: len(src)], inverse[len(src) :]
    width = max(1, -(-len(nodes) // parts))
    return nodes[:, 0], s, d, weight, (src == source) & ~virtual.astype(bool), virtual.astype(bool), s // width, d // width


def iterate(t: pa.Table, source: int, parts: int, budget: float = 0.0) -> tuple[np.ndarray, np.ndarray, dict[str, float]]:
    """(vertices, distances, counters); budget is the share of edges in the abstraction (0: grid engine)."""
    vid, s, d, weight, own, wait, row, col = prepare(t, source, parts)
    dist = np.full(len(vid), FAR, np.int64)
    answer: dict[int, int] = {}
    block = row.astype(np.int64) * parts + col
    order = np.argsort(block, kind="stable")
    first = np.searchsorted(block[order], np.arange(parts * parts + 1))
    count = {"iterations": 0.0, "blocks_read": 0.0, "edges_read": 0.0, "edges": float(len(s)), "seed_edges": 0.0}

    def relax(i: np.ndarray) -> np.ndarray:
        """Nodes that improved."""
        now = np.where(own[i], np.minimum(dist[s[i]], 0), dist[s[i]])
        i, now = i[now != FAR], now[now != FAR]
        value = now + weight[i]
        for v, x in zip(vid[d[i[~wait[i]]]].tolist(), value[~wait[i]].tolist(), strict=True):
            answer[v] = min(answer.get(v, x), x)
        before = dist[d[i]].copy()
        np.minimum.at(dist, d[i], value)
        return d[i][dist[d[i]] < before]

    if budget and len(s):
        keep = max(1, int(budget * len(s) / parts**2))
        seeds = np.concatenate([x[np.argsort(weight[x], kind="stable")[:keep]] for x in (order[a:b] for a, b in zip(first, first[1:], strict=False)) if len(x)])
        count["seed_edges"] = float(len(seeds))
        while len(relax(seeds)):
            pass
    width = max(1, -(-len(vid) // parts))
    active = np.zeros(parts, bool)
    active[np.unique(row[own])] = True
    active[np.unique(np.flatnonzero(dist != FAR) // width)] = True
    while active.any():
        count["iterations"] += 1
        upcoming = np.zeros(parts, bool)
        rows = np.flatnonzero(active)
        if budget:  # the most promising rows first
            rows = rows[np.argsort([dist[r * width : (r + 1) * width].min(initial=FAR) for r in rows], kind="stable")]
        for r in rows:
            for c in range(parts):
                i = order[first[r * parts + c] : first[r * parts + c + 1]]
                if len(i):
                    count["blocks_read"] += 1
                    count["edges_read"] += len(i)
                    upcoming[np.unique(relax(i) // width)] = True
        active = upcoming
    found = np.array(sorted(answer.items()), np.int64).reshape(-1, 2)
    count["active_share"] = count["edges_read"] / max(1.0, count["iterations"] * len(s))
    return found[:, 0], found[:, 1], count


def iterated(band: bands.Band, label: np.ndarray, parts: int, budget: float) -> None:
    """A band cut in rows of tails and columns of heads, by key; active rows are relaxed, edges of changed tails alone, until none is active."""
    width = max(1, -(-len(label) // parts))
    inside = band.head >= 0

    def relax(i: np.ndarray) -> np.ndarray:
        """Nodes that improved."""
        i = i[inside[i]]
        heads, value = band.head[i], band.moved(label, i)[0]
        better = (value < label[heads]).any(axis=1)
        heads, value = heads[better], value[better]
        np.minimum.at(label, heads, value)
        return heads

    if budget:
        inner = np.flatnonzero(inside)
        block = band.tail[inner] // width * parts + band.head[inner] // width
        order = np.lexsort((band.every.weight[inner, 0], block))
        first = np.searchsorted(block[order], np.arange(parts * parts + 1))
        keep = max(1, int(budget * len(inner) / parts**2))
        seeds = inner[np.concatenate([order[a : min(b, a + keep)] for a, b in zip(first, first[1:], strict=False)])]
        while len(relax(seeds)):
            pass
    fresh = (label != band.p.absent).any(axis=1)
    fresh[band.tail[band.own]] = True
    while fresh.any():
        rows = np.unique(np.flatnonzero(fresh) // width)
        if budget:  # the most promising rows first
            rows = rows[np.argsort([label[r * width : (r + 1) * width].min() for r in rows], kind="stable")]
        for r in rows:
            row = slice(r * width, (r + 1) * width)
            while fresh[row].any():
                nodes = r * width + np.flatnonzero(fresh[row])
                fresh[row] = False
                fresh[relax(band.out(nodes))] = True


def run(dag_edges: DataFrame, sources: Sequence[int], parts: int = 4, budget: float = 0.0) -> DataFrame:
    """(source, vid, dist): the DAG streams band by band, and a band is iterated; `parts` rows and columns cut a band."""
    return bands.answers(dag_edges, SHORTEST, sources, lambda band, label: iterated(band, label, parts, budget), 1)


def counted(dag_edges: DataFrame, source: int, parts: int = 4, budget: float = 0.0) -> DataFrame:
    """(metric, value)."""

    def one(t: pa.Table, q: Sequence[int]) -> pa.Table:
        c = iterate(t, q[0], parts, budget)[2]
        return pa.table({"metric": list(c), "value": [float(x) for x in c.values()]})

    return per_batch(dag_edges, [source], one, "metric string, value double")
