"""Edge tables played back as streams, file by file in the order of start."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..algebra import PathProblem
from ..sources.graphs import EDGE
from ..storage import folder
from .ingest import LabelStream


def as_stream(edges: DataFrame, files: int) -> DataFrame:
    """A streaming DataFrame that gives `edges` in `files` batches; equal starts stay together."""
    spark, path = edges.sparkSession, folder(edges.sparkSession)
    low, high = edges.agg(F.min("start"), F.max("start")).first()
    width = (high - low) // files + 1
    for i in range(files):
        part = edges.filter((F.col("start") >= low + i * width) & (F.col("start") < low + (i + 1) * width))
        part.select(*EDGE.names).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(EDGE).option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(path)


def scan_stream(spark: SparkSession, edges: DataFrame, p: PathProblem, sources: list[int], files: int = 4) -> LabelStream:
    """The state after the whole stream."""
    labels = LabelStream(spark, p, sources)
    query = as_stream(edges, files).writeStream.foreachBatch(labels.ingest).option("checkpointLocation", folder(spark)).trigger(availableNow=True).start()
    query.awaitTermination()
    return labels
