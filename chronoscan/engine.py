"""What a user calls: transform a graph once, then ask path questions of it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import algebra, apps, condense
from .algebra import PathProblem
from .scan import blocks, kernel, legs, levels, rounds, slices, summary
from .sources import graphs

#: Edges of a window up to which one task scans them all.
ONE_TASK_EDGES = 2_000_000
MODES = ("auto", "blocks", "rounds", "sequential", "levels", "slices", "summary")


@dataclass(frozen=True)
class Engine:
    """A condensed graph in time blocks; valid for every problem and window."""

    layout: blocks.Layout
    dag: condense.Dag
    n_vertices: int

    @staticmethod
    def transform(edges: DataFrame, n_blocks: int | None = None, strict: bool = False, path: str | None = None, min_transfer: int = 0) -> Engine:
        """Blocks are sized to memory unless `n_blocks` is given. A transfer takes at least `min_transfer` units of time; `strict` is 1."""
        wait = max(min_transfer, int(strict))
        if wait:  # an arrival counts from when the next departure may be taken
            edges = edges.withColumn("end", F.col("end") + wait)
        dag = condense.condense(edges)
        if wait:
            back = F.when(F.col("is_virtual"), F.col("end")).otherwise(F.col("end") - wait)
            dag = condense.Dag(dag.vertices, dag.edges.withColumn("end", back))
        return Engine(blocks.write(legs.of_dag(dag), n_blocks, path), dag, graphs.vertices(edges).count())

    def choose(self, window: tuple[int, int] | None, p: PathProblem) -> str:
        """The mode for a window, from the manifest alone."""
        edges = sum(b["edges"] for b in self.layout.touched(window))
        return "sequential" if edges <= ONE_TASK_EDGES and p.best != "or" else "blocks"

    def answers(self, p: PathProblem, sources: list[int], window: tuple[int, int] | None = None, mode: str = "auto") -> DataFrame:
        """(source, vid, answer) of every vertex that a legal path reaches; sources themselves only by a way back."""
        mode = self.choose(window, p) if mode == "auto" else mode
        touched = self.layout.touched(window)
        if mode == "blocks" or not touched:
            return blocks.scan(self.layout, p, sources, window)[0]
        part = legs.windowed(self.layout.legs(touched[0]["block_id"], touched[-1]["block_id"]), window).drop("block_id")
        if mode == "levels":
            inside = self.dag.edges if window is None else self.dag.edges.filter(F.col("is_virtual") | ((F.col("start") >= window[0]) & (F.col("end") <= window[1])))
            return levels.level_scan(inside, p, sources)
        if mode == "rounds":
            return rounds.answers(rounds.hop_rounds(part, p, sources)[0], p)
        return {"sequential": kernel.sequential, "slices": slices.slice_scan, "summary": summary.summary_scan}[mode](part, p, sources)

    def query(self, p: PathProblem, sid: int, did: int, window: tuple[int, int] | None = None) -> DataFrame:
        """One pair; stops as soon as no later block can matter, and reads none behind the last leg into the target."""
        return blocks.scan(self.layout, p, [sid], window, {did})[0].filter(F.col("vid") == did)

    def top_k(self, sources: list[int], k: int | None = None, p: PathProblem = algebra.SHORTEST, window: tuple[int, int] | None = None, mode: str = "auto") -> DataFrame:
        """(source, rank, vid, answer): the k nearest by any problem; a tenth of all vertices by default."""
        return nearest(self.answers(p, sources, window, mode), p, self.n_vertices // 10 if k is None else k)

    def paths(self, p: PathProblem, sources: list[int], targets: list[int] | None = None, window: tuple[int, int] | None = None) -> DataFrame:
        """(source, vid, answer, path): one best path for each reached vertex, or for the targets.

        Shortest paths of few sources are those of one pass in order of departure, as blocks are scanned; all others go by hop rounds.
        """
        part = legs.windowed(self.layout.legs(), window).drop("block_id")
        edges = sum(b["edges"] for b in self.layout.touched(window))
        if p is algebra.SHORTEST and 0 < len(sources) <= blocks.STREAM_SOURCES and edges <= blocks.STREAM_LEGS:
            found = apps.shortest_paths(part, sources)
            return found if targets is None else found.filter(F.col("vid").isin(list(targets)))
        return apps.witness_paths(part, p, sources, targets)

    def closeness(self, sources: list[int], p: PathProblem = algebra.SHORTEST, window: tuple[int, int] | None = None, harmonic: bool = False) -> DataFrame:
        a = self.answers(p, sources, window).filter(F.col("vid") != F.col("source"))
        score = F.sum(1 / F.col(p.column)) if harmonic else F.count("*") / F.sum(p.column)
        return a.groupBy("source").agg(score.alias("score"))


def nearest(answers: DataFrame, p: PathProblem, k: int) -> DataFrame:
    """The k best vertices of each source; ranks above k are cut before the shuffle."""
    order = F.asc(p.column) if p.answer_best == "min" else F.desc(p.column)
    rank = F.row_number().over(Window.partitionBy("source").orderBy(order, "vid"))
    return answers.filter(F.col("vid") != F.col("source")).withColumn("rank", rank.cast("long")).filter(F.col("rank") <= k).select("source", "rank", "vid", p.column)


def reach_bits(legs_: DataFrame, sources: list[int]) -> DataFrame:
    """(vid, mask): bit i is set if source i reaches the vertex; up to 64 sources in one pass."""
    if len(sources) > 64:
        raise ValueError("64 sources at most; call again for more")
    p = PathProblem("reach bits", "or", algebra.constant(0), algebra.kept, algebra.kept, "or", "mask")
    known, _ = rounds.hop_rounds(legs_, p, sources)
    return rounds.answers(known, p).select("vid", "mask")
