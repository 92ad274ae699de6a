"""Sequential scans as NumPy kernels, one task for each batch of sources: for windows that fit a task, and as baselines.

Legs of equal departure key cannot feed each other, as each arrives after it departs; they are one vector step.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algebra import EdgeColumns, PathProblem

Counters = dict[str, int]
#: Edges that one task may hold; more are an error, as scans in blocks are for them.
MOST_EDGES = 50_000_000


def columns(t: pa.Table, names: Sequence[str]) -> list[np.ndarray]:
    """Columns as integers; null keys become the largest number."""
    out = []
    for n in names:
        c = t.column(n).combine_chunks()
        out.append((c.fill_null(np.iinfo(np.int64).max) if c.null_count else c).to_numpy(zero_copy_only=False).astype(np.int64))
    return out


def groups(keys: np.ndarray) -> list[tuple[int, int]]:
    """(first, last) of each run of equal sorted keys."""
    if not len(keys):
        return []
    cut = np.flatnonzero(keys[1:] != keys[:-1]) + 1
    return list(zip([0, *cut.tolist()], [*cut.tolist(), len(keys)], strict=True))


def run(p: PathProblem, t: pa.Table, sources: Sequence[int]) -> tuple[np.ndarray, np.ndarray, Counters]:
    """(vertices, answers by vertex and source, counters) of one pass over the legs in order of departure."""
    src, dep, dst, arr = columns(t, ("src", "dep", "dst", "arr"))
    order = np.argsort(dep, kind="stable")
    vids = np.unique(np.concatenate([src, dst, np.asarray(sources, np.int64)]))
    s, d = np.searchsorted(vids, src[order]), np.searchsorted(vids, dst[order])
    dep, arr = dep[order], arr[order]
    every = EdgeColumns(**{n: x[order, None] for n, x in zip(p.reads, columns(t, p.reads), strict=True)}, shape=np.zeros((len(dep), 1), np.int8))
    at_source = np.searchsorted(vids, sources)
    pick, pick_answer = (np.minimum if b == "min" else np.maximum for b in (p.best, p.answer_best))
    label = np.full((len(vids), len(sources)), p.absent, np.int64)
    answer = np.full_like(label, p.answer_absent)
    waiting: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
    due: list[int] = []
    count = {"read": len(dep), "real_updates": 0, "virtual_updates": 0}
    for a, b in groups(dep):
        while due and due[0] <= dep[a]:
            for to, value in waiting.pop(heapq.heappop(due)):
                pick.at(label, to, value)
                count["virtual_updates"] += len(to)
        now = label[s[a:b]]
        e = every.at(slice(a, b))
        own = s[a:b, None] == at_source[None, :]
        if own.any():
            now = np.where(own, pick(now, p.source(e)), now)
        good = now != p.absent
        rows = np.flatnonzero(good.any(axis=1))
        if not len(rows):
            continue
        e = e.at(rows)
        good, now = good[rows], np.where(good[rows], now[rows], 0)
        value = np.where(good, p.update(now, e), p.absent)
        pick_answer.at(answer, d[a:b][rows], np.where(good, p.answer(now, e), p.answer_absent))
        count["real_updates"] += int(good.sum())
        keys = arr[a:b][rows]
        for k in np.unique(keys).tolist():
            mine = keys == k
            if k not in waiting:
                waiting[k] = []
                heapq.heappush(due, k)
            waiting[k].append((d[a:b][rows][mine], value[mine]))
    return vids, answer, count


def run_dag(p: PathProblem, t: pa.Table, sources: Sequence[int]) -> tuple[np.ndarray, np.ndarray, Counters]:
    """The same over a DAG whose waiting edges are explicit, each edge once in the order of its tail."""
    src, src_h, dst, dst_h, virtual = columns(t, ("src", "src_h", "dst", "dst_h", "is_virtual"))
    every = EdgeColumns(**{n: x[:, None] for n, x in zip(p.reads, columns(t, p.reads), strict=True)}, shape=np.zeros((len(src), 1), np.int8))
    node = np.unique(np.stack([np.concatenate([src, dst]), np.concatenate([src_h, dst_h])]), axis=1)
    names = {k: i for i, k in enumerate(zip(node[0].tolist(), node[1].tolist(), strict=True))}
    s = np.fromiter((names[k] for k in zip(src.tolist(), src_h.tolist(), strict=True)), np.int64, len(src))
    d = np.fromiter((names[k] for k in zip(dst.tolist(), dst_h.tolist(), strict=True)), np.int64, len(dst))
    vids = np.unique(np.concatenate([src, dst, np.asarray(sources, np.int64)]))
    v = np.searchsorted(vids, dst)
    order = np.argsort(src_h, kind="stable")
    pick, pick_answer = (np.minimum if b == "min" else np.maximum for b in (p.best, p.answer_best))
    label = np.full((node.shape[1], len(sources)), p.absent, np.int64)
    answer = np.full((len(vids), len(sources)), p.answer_absent, np.int64)
    count = {"read": len(src), "real_updates": 0, "virtual_updates": 0}
    wanted = np.asarray(sources, np.int64)
    for a, b in groups(src_h[order]):
        i = order[a:b]
        now = label[s[i]]
        wait = virtual[i].astype(bool)
        e = every.at(i)
        own = (src[i, None] == wanted[None, :]) & ~wait[:, None]
        if own.any():
            now = np.where(own, pick(now, p.source(e)), now)
        good = now != p.absent
        rows = np.flatnonzero(good.any(axis=1))
        if not len(rows):
            continue
        e = e.at(rows)
        good, wait, i, now = good[rows], wait[rows], i[rows], now[rows]
        safe = np.where(good, now, 0)
        value = np.where(wait[:, None], now, np.where(good, p.update(safe, e), p.absent))
        pick.at(label, d[i], value)
        real = ~wait
        pick_answer.at(answer, v[i[real]], np.where(good[real], p.answer(safe, e)[real], p.answer_absent))
        count["real_updates"] += int(good[real].sum())
        count["virtual_updates"] += int(good[wait].sum())
    return vids, answer, count


def per_batch(df: DataFrame, sources: Sequence[int], fn: Callable[[pa.Table, Sequence[int]], pa.Table], schema: str, batch: int = 64) -> DataFrame:
    """`fn` on all rows for each batch of sources, a task each. `sources` are the queries: a bounded list."""
    parts = [list(sources[i : i + batch]) for i in range(0, len(sources), batch)] or [[]]
    spread = df.withColumn("_batch", F.explode(F.array(*[F.lit(i) for i in range(len(parts))])))

    def run(key: tuple, t: pa.Table) -> pa.Table:
        if t.num_rows > MOST_EDGES:
            raise ValueError(f"{t.num_rows} edges are more than one task scans; use blocks")
        return fn(t, parts[key[0].as_py()])

    return spread.groupBy("_batch").applyInArrow(run, schema)


def answer_table(p: PathProblem, vids: np.ndarray, answer: np.ndarray, sources: Sequence[int]) -> pa.Table:
    v, q = np.nonzero(answer != p.answer_absent)
    return pa.table({"source": np.asarray(sources, np.int64)[q], "vid": vids[v], p.column: answer[v, q]})


def sequential(legs: DataFrame, p: PathProblem, sources: Sequence[int]) -> DataFrame:
    """(source, vid, answer) by one pass for each batch of sources."""
    from . import stream

    return stream.answers(legs, p, sources)


def sequential_dag(edges: DataFrame, p: PathProblem, sources: Sequence[int]) -> DataFrame:
    """(source, vid, answer) by one pass over DAG edges, waiting edges included."""
    from . import stream

    return stream.answers(edges, p, sources, nodes=True)


def counted(df: DataFrame, p: PathProblem, sources: Sequence[int], how: str = "run") -> DataFrame:
    """(metric, value): the counters of a pass."""
    fn = {"run": run, "run_dag": run_dag}[how]

    def one(t: pa.Table, q: Sequence[int]) -> pa.Table:
        c = fn(p, t, q)[2]
        return pa.table({"metric": list(c), "value": [int(x) for x in c.values()]})

    return per_batch(df, sources, one, "metric string, value long")
