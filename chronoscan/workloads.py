"""Timed workloads: methods side by side on one graph, the ablation, the transformation in steps, blocks, and end to end.

Times are wall seconds of whole queries. A method's time for a problem is the mean over the sources it is asked for, run
together as the method runs them: the scan all in one pass, the classical methods a task a source.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import condense
from .algebra import FASTEST, REACH, SHORTEST, PathProblem
from .baselines import dag_search, timelist
from .engine import Engine, nearest
from .measure import speedups, stored_bytes, throughput
from .scan import blocks, kernel, legs
from .sources import graphs
from .storage import dropped, folder, saved


@dataclass
class Times:
    """Seconds by name, in the order in which they were taken."""

    seconds: dict[str, float] = field(default_factory=dict)

    def take(self, name: str, make: Callable[[], object], per: int = 1):
        began = time.perf_counter()
        out = make()
        if isinstance(out, DataFrame):
            out.write.format("noop").mode("overwrite").save()
        self.seconds[name] = round((time.perf_counter() - began) / per, 5)
        return out


def sources_of(edges: DataFrame, n: int) -> list[int]:
    """The sampled sources: a bounded list of queries."""
    return [r[0] for r in graphs.sampled_sources(edges, n).collect()]


class Bench:
    """One graph, saved once as edges, condensed and expanded DAG, so that queries read and do not transform."""

    def __init__(self, name: str, edges: DataFrame, times: Times) -> None:
        self.name, self.times = name, times
        self.edges = saved(edges)
        self.n = self.edges.count()
        self.n_vertices = graphs.vertices(self.edges).count()
        self.engine = times.take(f"transform_{name}", lambda: Engine.transform(self.edges, 1))

    @cached_property
    def dag(self) -> DataFrame:
        return saved(self.engine.dag.edges)

    @cached_property
    def big(self) -> DataFrame:
        return self.times.take(f"expand_{self.name}", lambda: saved(condense.expand(self.edges).edges))

    def close(self) -> None:
        dropped(self.edges)

    def scan(self, sources: list[int]) -> None:
        for p in (REACH, FASTEST, SHORTEST):
            self.times.take(f"scan_{p.name}_{self.name}", lambda p=p: self.engine.answers(p, sources, None, "sequential"), len(sources))
        self.times.take(f"scan_topk_{self.name}", lambda: self.engine.top_k(sources, None, SHORTEST, None, "sequential"), len(sources))

    def time_list(self, sources: list[int]) -> None:
        ways = legs.of_edges(self.edges)
        for p in (REACH, FASTEST, SHORTEST):
            self.times.take(f"timelist_{p.name}_{self.name}", lambda p=p: timelist.run(ways, p, sources), len(sources))
        if self.n < 300_000:  # it is the shortest-path pass again, and a top-k of its answers
            self.times.take(f"timelist_topk_{self.name}", lambda: nearest(timelist.run(ways, SHORTEST, sources), SHORTEST, self.n_vertices // 10), len(sources))

    def classical(self, sources: list[int]) -> None:
        for method, p in (("bfs_reach", REACH), ("bfs_fastest", FASTEST), ("dijkstra", SHORTEST)):
            self.times.take(f"classical_{p.name}_{self.name}", lambda m=method: dag_search.run(self.big, m, sources), len(sources))

    def astar(self, sources: list[int]) -> None:
        for on, dag in (("expanded", self.big), ("condensed", self.dag)):
            self.times.take(f"astar_{on}_{self.name}", lambda d=dag: dag_search.run(d, "astar", sources), len(sources))

    def ablation(self, sources: list[int]) -> None:
        """Priority queue on the expansion is `classical_shortest`; then one scan of the expansion, and of the condensed DAG."""
        self.times.take(f"scan_of_expansion_{self.name}", lambda: kernel.sequential_dag(self.big, SHORTEST, sources), len(sources))
        self.times.take(f"scan_of_condensed_{self.name}", lambda: kernel.sequential_dag(self.dag, SHORTEST, sources), len(sources))

    def steps(self) -> None:
        """The transformation in its vertex step (two ways to number nodes) and its edge step."""
        found = self.times.take(f"step_vertices_{self.name}", lambda: saved(condense.assigned(self.edges)))
        self.times.take(f"step_edges_{self.name}", lambda: condense.relabeled(self.edges, found=found))
        nodes = found.filter((F.col("kind") == condense.OUT) & (F.col("h_time") == F.col("time"))).select("vid", "h_time")
        for method in ("grouping", "sort"):
            self.times.take(f"step_ids_{method}_{self.name}", lambda m=method: blocks.dense_ids(nodes, method=m))

    def out_of_core(self, source: int, counts: tuple[int, ...], p: PathProblem = SHORTEST) -> dict[str, float]:
        """Blocks of the whole graph, its half, ... a time; bytes on disk beside the seconds."""
        out = {}
        for k in counts:
            path = folder(self.edges.sparkSession)
            layout = self.times.take(f"partition_{k}_blocks_{self.name}", lambda k=k, path=path: blocks.write(legs.of_dag(self.engine.dag), k, path))
            self.times.take(f"scan_{k}_blocks_{self.name}", lambda: blocks.scan(layout, p, [source])[0])
            out[f"bytes_{k}_blocks_{self.name}"] = stored_bytes(self.edges.sparkSession, path)
        return out

    def derived(self) -> dict[str, float]:
        t, out = self.times.seconds, {}
        for problem in ("reach", "fastest", "shortest", "topk"):
            if f"scan_{problem}_{self.name}" not in t:
                continue
            same = {m: t[f"{m}_{problem}_{self.name}"] for m in ("scan", "timelist", "classical") if f"{m}_{problem}_{self.name}" in t}
            out |= {f"speedup_over_{m}_{problem}_{self.name}": round(x, 2) for m, x in speedups(same, "scan").items()}
            out[f"edges_per_s_{problem}_{self.name}"] = round(throughput(self.n, same["scan"]))
        if f"scan_shortest_{self.name}" not in t:
            return out
        for on in ("expanded", "condensed"):
            if f"astar_{on}_{self.name}" in t:
                out[f"speedup_over_astar_{on}_{self.name}"] = round(t[f"astar_{on}_{self.name}"] / t[f"scan_shortest_{self.name}"], 2)
        out[f"end_to_end_shortest_{self.name}"] = round(t[f"transform_{self.name}"] + t[f"scan_shortest_{self.name}"], 3)
        return out
