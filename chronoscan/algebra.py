"""Path problems as label algebras: one definition serves Spark columns and NumPy arrays.

A label travels along edges and must not change by waiting; the answer is taken where an edge arrives. For the fastest
path the label is therefore the latest departure from the source, and the answer the time since then.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from typing import Any

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Labels of vertices that nothing has reached, as arrays hold them; tables hold no row instead.
FAR, NEVER = np.iinfo(np.int64).max, np.iinfo(np.int64).min


@dataclass(frozen=True)
class PathProblem:
    """best and answer_best are 'min' or 'max'. `e` has start, end and weight."""

    name: str
    best: str
    source: Callable[[Any], Any]
    update: Callable[[Any, Any], Any]
    answer: Callable[[Any, Any], Any]
    answer_best: str
    column: str = "value"
    #: Attributes of an edge that the functions use; scans read no others.
    reads: tuple[str, ...] = ("start", "end", "weight")

    @property
    def absent(self) -> int:
        return FAR if self.best == "min" else NEVER

    @property
    def answer_absent(self) -> int:
        return FAR if self.answer_best == "min" else NEVER


def lesser(a: Any, b: Any) -> Any:
    return F.least(a, b) if isinstance(a, Column) or isinstance(b, Column) else np.minimum(a, b)


def constant(value: int) -> Callable[[Any], Any]:
    return lambda e: F.lit(value).cast("long") if isinstance(e.any, Column) else np.full(np.shape(e.any), value, np.int64)


def kept(label: Any, e: Any) -> Any:
    return label


#: Parts in a million that a fully reliable path has; a label is the product of the weights' shares, rounded down at each edge.
CERTAIN = 1_000_000


def survived(d: Any, e: EdgeColumns) -> Any:
    """What is left of a chance d (in millionths) after an edge that holds with chance 1 - 1 / (1 + weight)."""
    if isinstance(e.any, Column):
        return F.call_function("div", d * e.weight, 1 + e.weight)
    return d * e.weight // (1 + e.weight)


REACH = PathProblem("reach", "min", constant(0), kept, kept, "min", "hit", ())
EARLIEST = PathProblem("earliest", "min", lambda e: e.start, lambda d, e: e.end, lambda d, e: e.end, "min", "arrival", ("start", "end"))
FASTEST = PathProblem("fastest", "max", lambda e: e.start, kept, lambda d, e: e.end - d, "min", "duration", ("start", "end"))
SHORTEST = PathProblem("shortest", "min", constant(0), lambda d, e: d + e.weight, lambda d, e: d + e.weight, "min", "dist", ("weight",))
MIN_HOPS = PathProblem("minhops", "min", constant(0), lambda d, e: d + 1, lambda d, e: d + 1, "min", "hops", ())
WIDEST = PathProblem("widest", "max", constant(FAR), lambda d, e: lesser(d, e.weight), lambda d, e: lesser(d, e.weight), "max", "width", ("weight",))
LATEST_DEPARTURE = PathProblem("latest", "max", lambda e: e.start, kept, kept, "max", "departure", ("start",))
RELIABLE = PathProblem("reliable", "max", constant(CERTAIN), survived, survived, "max", "millionths", ("weight",))
PROBLEMS = {p.name: p for p in (REACH, EARLIEST, FASTEST, SHORTEST, MIN_HOPS, WIDEST, LATEST_DEPARTURE, RELIABLE)}


def negated(p: PathProblem) -> PathProblem:
    """The same problem with the other sense: every label with its sign turned."""
    turn = {"min": "max", "max": "min"}
    return PathProblem(f"negated {p.name}", turn[p.best], lambda e: -p.source(e), lambda d, e: -p.update(-d, e), lambda d, e: -p.answer(-d, e), turn[p.answer_best], p.column, p.reads)


@dataclass
class EdgeColumns:
    """Attributes start, end, weight of a row, as columns or arrays; those that a problem does not read may be missing."""

    start: Any = None
    end: Any = None
    weight: Any = None
    shape: Any = None

    @property
    def any(self) -> Any:
        """Something with the shape and kind of all attributes."""
        return next(x for x in (self.start, self.end, self.weight, self.shape) if x is not None)

    def at(self, rows: Any) -> EdgeColumns:
        return EdgeColumns(*(None if x is None else x[rows] for x in (self.start, self.end, self.weight, self.shape)))


def edge_columns(p: PathProblem) -> EdgeColumns:
    return EdgeColumns(**{c: F.col(c) for c in p.reads}, shape=F.lit(0))


def check_laws(p: PathProblem, labels: np.ndarray, edges: EdgeColumns) -> list[str]:
    """What a problem must keep so that one scan is right; the laws that the given samples break."""
    pick = np.minimum if p.best == "min" else np.maximum
    better = (lambda x, y: x <= y) if p.best == "min" else (lambda x, y: x >= y)
    a, b = labels[:-1], labels[1:]
    n = min(len(a), len(edges.start))
    a, b = a[:n], b[:n]
    e = EdgeColumns(edges.start[:n], edges.end[:n], edges.weight[:n])
    broken = []
    if not np.array_equal(pick(a, a), a):
        broken.append("compare is not idempotent")
    if not np.array_equal(pick(a, b), pick(b, a)):
        broken.append("compare is not commutative")
    if not np.array_equal(pick(pick(a[:-1], b[:-1]), b[1:]), pick(a[:-1], pick(b[:-1], b[1:]))):
        broken.append("compare is not associative")
    waited = EdgeColumns(e.start + 1, e.end + 1, e.weight)  # the same edge, one unit later: a label that waited must not be better off
    if p.best == p.answer_best and not np.all(better(p.update(a, e), p.update(a, waited)) | (p.update(a, e) == p.update(a, waited))):
        broken.append("waiting improves a label")
    up, down = p.update(pick(a, b), e), pick(p.update(a, e), p.update(b, e))
    if not np.array_equal(up, down):
        broken.append("update does not keep the order of labels")
    better_answer = (lambda x, y: x <= y) if p.answer_best == "min" else (lambda x, y: x >= y)
    if not np.all(np.where(better(a, b), better_answer(p.answer(a, e), p.answer(b, e)), True)):
        broken.append("a better label gives a worse answer")
    return broken


def fold(df: DataFrame, keys: list[str], label: str, best: str) -> DataFrame:
    """The best label of each key; partial aggregation keeps hot vertices out of the shuffle."""
    return df.groupBy(*keys).agg((F.min if best == "min" else F.max)(label).alias(label))
