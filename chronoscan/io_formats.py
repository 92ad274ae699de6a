"""Edge lists in files: CSV, JSON lines, ORC, Parquet, and plain text with blanks between the five numbers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .sources.graphs import COLUMNS, EDGE


def read_edges(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    if kind == "text":
        parts = F.split("value", r"\s+")
        return spark.read.text(path).select(*[F.get(parts, F.lit(i)).cast("long").alias(c) for i, c in enumerate(COLUMNS)])
    return spark.read.format(kind).schema(EDGE).load(path)


def write_edges(edges: DataFrame, path: str, kind: str = "parquet") -> None:
    if kind == "text":
        edges.select(F.concat_ws(" ", *COLUMNS).alias("value")).write.text(path)
    else:
        edges.select(*COLUMNS).write.format(kind).save(path)
