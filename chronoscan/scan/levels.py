"""Level scans: edges whose tails have no open in-edges form an antichain and are relaxed at once; then they are removed.

`antichains` peels the DAG in Spark and stores a level an edge, which serves any problem and any window. A DAG is as deep
as its longest chain of waits, so `level_scan` peels in a task for each batch of sources, which holds one band of keys; the
distributed scan is `rounds`, whose depth is hops.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algebra import EdgeColumns, PathProblem
from ..storage import saved
from . import bands
from .kernel import columns, per_batch


def antichains(dag_edges: DataFrame, limit: int = 100_000) -> DataFrame:
    """DAG edges with `level` (from 1): no edge of a level can reach another of it."""
    key = F.coalesce("dst_h", F.lit(2**62))
    left = saved(dag_edges.withColumn("to_h", key))
    done = None
    for level in range(1, limit):
        if left.isEmpty():
            break
        blocked = left.select(F.col("dst").alias("src"), F.col("to_h").alias("src_h")).distinct()
        free = left.join(blocked, ["src", "src_h"], "left_anti").withColumn("level", F.lit(level))
        done = free if done is None else done.unionByName(free)
        done = saved(done)
        left = saved(left.join(blocked, ["src", "src_h"], "left_semi"))
    if not left.isEmpty():
        raise ValueError(f"edges are left after {limit - 1} levels")
    out = left.withColumn("level", F.lit(0)).limit(0) if done is None else done
    return out.drop("to_h")


def peel(p: PathProblem, t: pa.Table, sources: Sequence[int]) -> tuple[np.ndarray, np.ndarray, dict[str, int]]:
    """Peeling by in-degree with vector steps; counts degree updates beside edge updates."""
    src, src_h, dst, dst_h, virtual = columns(t, ("src", "src_h", "dst", "dst_h", "is_virtual"))
    every = EdgeColumns(**{n: x[:, None] for n, x in zip(p.reads, columns(t, p.reads), strict=True)}, shape=np.zeros((len(src), 1), np.int8))
    nodes, inverse = np.unique(np.stack([np.concatenate([src, dst]), np.concatenate([src_h, dst_h])], axis=1), axis=0, return_inverse=True)
    inverse = inverse.ravel()
    s, d = inverse[: len(src)], inverse[len(src) :]
    vids = np.unique(np.concatenate([src, dst, np.asarray(sources, np.int64)]))
    v, wanted = np.searchsorted(vids, dst), np.asarray(sources, np.int64)
    order = np.argsort(s, kind="stable")
    first = np.searchsorted(s[order], np.arange(len(nodes) + 1))
    degree = np.bincount(d, minlength=len(nodes))
    pick, pick_answer = (np.minimum if b == "min" else np.maximum for b in (p.best, p.answer_best))
    label = np.full((len(nodes), len(sources)), p.absent, np.int64)
    answer = np.full((len(vids), len(sources)), p.answer_absent, np.int64)
    count = {"levels": 0, "edge_updates": 0, "degree_updates": 0}
    frontier = np.flatnonzero(degree == 0)
    while len(frontier):
        sizes = first[frontier + 1] - first[frontier]
        i = order[np.repeat(first[frontier] - np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes) + np.arange(sizes.sum())]
        if not len(i):
            break
        count["levels"] += 1
        wait = virtual[i].astype(bool)[:, None]
        e = every.at(i)
        now = label[s[i]]
        now = np.where((src[i, None] == wanted) & ~wait, pick(now, p.source(e)), now)
        good = now != p.absent
        safe = np.where(good, now, 0)
        pick.at(label, d[i], np.where(wait, now, np.where(good, p.update(safe, e), p.absent)))
        pick_answer.at(answer, v[i], np.where(good & ~wait, p.answer(safe, e), p.answer_absent))
        count["edge_updates"] += int(good.sum())
        np.subtract.at(degree, d[i], 1)
        count["degree_updates"] += len(i)
        heads = np.unique(d[i])
        frontier = heads[degree[heads] == 0]
    return vids, answer, count


def counted(dag_edges: DataFrame, p: PathProblem, sources: Sequence[int]) -> DataFrame:
    """(metric, value): levels, edge updates, and the degree updates that peeling costs beside them."""

    def one(t: pa.Table, q: Sequence[int]) -> pa.Table:
        c = peel(p, t, q)[2]
        return pa.table({"metric": list(c), "value": [int(x) for x in c.values()]})

    return per_batch(dag_edges, sources, one, "metric string, value long")


def peeled(band: bands.Band, label: np.ndarray) -> None:
    """A band by in-degrees: edges from earlier bands are gone, so those of the band alone are counted."""
    inside = band.head >= 0
    degree = np.bincount(band.head[inside], minlength=len(band.code))
    frontier = np.flatnonzero(degree == 0)
    while len(frontier):
        i = band.out(frontier)
        i = i[inside[i]]
        heads = band.head[i]
        band.pick.at(label, heads, band.moved(label, i)[0])
        np.subtract.at(degree, heads, 1)
        heads = np.unique(heads)
        frontier = heads[degree[heads] == 0]


def level_scan(dag_edges: DataFrame, p: PathProblem, sources: Sequence[int]) -> DataFrame:
    """(source, vid, answer): antichains are peeled band by band of keys, in one task for each batch of sources."""
    return bands.answers(dag_edges, p, sources, peeled)
