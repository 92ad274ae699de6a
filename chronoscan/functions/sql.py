"""Views, a scalar and an aggregate function, and a table function over temporal graphs."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .. import condense
from ..algebra import PROBLEMS
from ..scan.kernel import answer_table, run


def register_views(edges: DataFrame) -> None:
    """edges, hyper_vertices and condensed_edges for `spark.sql`."""
    edges.createOrReplaceTempView("edges")
    condense.hyper_vertices(edges).createOrReplaceTempView("hyper_vertices")
    condense.condense(edges).edges.createOrReplaceTempView("condensed_edges")


@F.pandas_udf(T.LongType())
def toll(weight: pd.Series, rate: pd.Series) -> pd.Series:
    """A weight with a toll in per mille, rounded down: an update that stands for those with no column form."""
    return weight + weight * rate // 1000


@F.pandas_udf(T.DoubleType())
def reliability(share: pd.Series) -> float:
    """The product of a group: a compare that stands for those with no built-in aggregate."""
    return float(share.prod())


class TemporalPaths:
    """SELECT * FROM temporal_paths(TABLE(edges) WITH SINGLE PARTITION, 'shortest', 0)"""

    def __init__(self) -> None:
        self.rows: list[tuple] = []
        self.asked: tuple[str, int] | None = None

    def eval(self, row, problem: str, source: int) -> None:
        self.asked = (problem, source)
        self.rows.append((row["src"], row["start"], row["dst"], row["end"], row["start"], row["end"], row["weight"]))

    def terminate(self) -> Iterator[tuple]:
        if self.asked:
            p = PROBLEMS[self.asked[0]]
            names = ("src", "dep", "dst", "arr", "start", "end", "weight")
            t = pa.table({n: pa.array(c, pa.int64()) for n, c in zip(names, zip(*self.rows, strict=True), strict=True)})
            found = answer_table(p, *run(p, t, [self.asked[1]])[:2], [self.asked[1]])
            yield from zip(*(found.column(i).to_pylist() for i in range(3)), strict=True)


def register(spark: SparkSession) -> None:
    spark.udf.register("toll", toll)
    spark.udf.register("reliability", reliability)
    spark.udtf.register("temporal_paths", F.udtf(TemporalPaths, returnType="source: bigint, vid: bigint, value: bigint"))
