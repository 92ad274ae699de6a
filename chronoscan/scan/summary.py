"""Block summaries: each time block is reduced on its own to the costs between entry points, then blocks are joined.

An entry point is a (vertex, key) at which something may be waiting when or after the block begins: every vertex at the
block's first key, and every arrival of an earlier block at a later key. Right for problems whose labels add up (reach,
shortest, fewest hops) on graphs with few vertices, where a table over pairs of vertices is small.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algebra import PathProblem
from ..storage import saved
from .blocks import cuts
from .kernel import columns

SCHEMA = "block int, from_vid long, from_key long, to_vid long, to_key long, cost long, answer long"


def reduce_block(p: PathProblem, block: int, t: pa.Table, begin: int, end: int, horizon: int) -> pa.Table:
    """Costs from every entry (vertex, key in begin..begin + horizon) to where it is waiting at `end` or arrives later."""
    src, dep, dst, arr, start, finish, weight = columns(t, ("src", "dep", "dst", "arr", "start", "end", "weight"))
    step = {"shortest": weight, "minhops": np.ones_like(weight), "reach": np.zeros_like(weight)}[p.name]
    order = np.argsort(dep, kind="stable")
    keys = np.unique(np.concatenate([[begin], arr[(arr > begin) & (arr <= begin + horizon)]]))
    entries = [(int(v), int(k)) for v in np.unique(src) for k in keys]
    vid_of, key_of = (np.array(x, np.int64) for x in zip(*entries, strict=True)) if entries else (np.zeros(0, np.int64), np.zeros(0, np.int64))
    far = p.absent
    waiting: dict[tuple[int, int], np.ndarray] = {}
    ready = {int(v): np.full(len(entries), far, np.int64) for v in np.unique(np.concatenate([src, dst]))}
    best = {v: x.copy() for v, x in ready.items()}
    due: list[tuple[int, int]] = []
    for i in order:
        while due and min(due)[0] <= dep[i]:
            k = min(due)
            due.remove(k)
            ready[k[1]] = np.minimum(ready[k[1]], waiting.pop(k))
        now = np.minimum(ready[int(src[i])], np.where((vid_of == src[i]) & (key_of <= dep[i]), 0, far))
        value = np.where(now == far, far, now + step[i] * (now != far))
        k = (int(arr[i]), int(dst[i]))
        if k not in waiting:
            waiting[k] = np.full(len(entries), far, np.int64)
            due.append(k)
        waiting[k] = np.minimum(waiting[k], value)
        best[k[1]] = np.minimum(best[k[1]], value)
    rows: dict[tuple[int, int], np.ndarray] = {(v, end): x for v, x in ready.items()}
    for (k, v), x in waiting.items():
        at = (v, max(k, end))
        rows[at] = np.minimum(rows[at], x) if at in rows else x
    out = [np.concatenate(c) if c else np.zeros(0, np.int64) for c in zip(*[(vid_of[m], key_of[m], np.full(m.sum(), v), np.full(m.sum(), k), x[m], best[v][m]) for (v, k), x in rows.items() for m in [x != far]], strict=True)] or [np.zeros(0, np.int64)] * 6
    return pa.table({"block": np.full(len(out[0]), block, np.int32), **dict(zip(("from_vid", "from_key", "to_vid", "to_key", "cost", "answer"), out, strict=True))})


def summary_scan(legs: DataFrame, p: PathProblem, sources: list[int], blocks: int = 4) -> DataFrame:
    """(source, vid, answer): all blocks are reduced at once, then states pass through them in order."""
    if p.name not in ("reach", "shortest", "minhops"):
        raise ValueError("block summaries need labels that add up")
    spark = legs.sparkSession
    low, high, wait = legs.agg(F.min("dep"), F.max("dep"), F.max(F.col("arr") - F.col("dep"))).first()
    if low is None:
        return spark.createDataFrame([], f"source long, vid long, {p.column} long")
    edges = [low, *cuts(legs, blocks), high + 1]
    bounds = list(zip(edges, edges[1:], strict=False))
    placed = legs.withColumn("block", F.size(F.filter(F.array(*[F.lit(int(c)) for c in edges[1:-1]]).cast("array<bigint>"), lambda c: c <= F.col("dep"))))
    reduced = saved(placed.groupBy("block").applyInArrow(lambda key, t: reduce_block(p, key[0].as_py(), t, *bounds[key[0].as_py()], wait), SCHEMA))
    state = spark.createDataFrame([(s, s, low, 0) for s in sources], "source long, vid long, key long, label long")
    results = []
    for b, (begin, end) in enumerate(bounds):
        here = state.filter(F.col("key") < end).withColumn("key", F.greatest("key", F.lit(begin)))
        part = reduced.filter(F.col("block") == b)
        step = here.join(part, (F.col("vid") == F.col("from_vid")) & (F.col("key") == F.col("from_key")))
        moved = step.select("source", F.col("to_vid").alias("vid"), F.col("to_key").alias("key"), (F.col("label") + F.col("cost")).alias("label"))
        results.append(moved.select("source", "vid", F.col("label").alias(p.column)))
        stay = state.withColumn("key", F.greatest("key", F.lit(end)))
        state = saved(moved.unionByName(stay).groupBy("source", "vid", "key").agg(F.min("label").alias("label")))
    out = results[0]
    for r in results[1:]:
        out = out.unionByName(r)
    return out.groupBy("source", "vid").agg(F.min(p.column).alias(p.column))
