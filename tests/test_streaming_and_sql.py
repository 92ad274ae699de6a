"""Streams give what a batch gives; SQL users get the same answers."""

import random

from pyspark.sql import functions as F

from chronoscan import condense, verify
from chronoscan.algebra import FASTEST, SHORTEST
from chronoscan.functions import sql
from chronoscan.scan import kernel, legs
from chronoscan.sources import graphs
from chronoscan.storage import folder
from chronoscan.streaming import ingest, replay


def sample(spark, n=60):
    rng = random.Random(8)
    rows = [(rng.randrange(8), rng.randrange(8), s := rng.randrange(40), s + rng.randrange(1, 5), rng.randrange(1, 9)) for _ in range(n)]
    return spark.createDataFrame(rows, graphs.EDGE)


def test_label_stream(spark):
    e = sample(spark)
    for p in (SHORTEST, FASTEST):
        got = replay.scan_stream(spark, e, p, [0], 3).answers()
        assert verify.different_answers(got, kernel.sequential(legs.of_edges(e), p, [0])).count() == 0


def test_late_edges_are_set_aside_and_batches_repeat(spark):
    e = sample(spark)
    labels = ingest.LabelStream(spark, SHORTEST, [0])
    labels.ingest(e.filter("start < 20"), 0)
    late = e.filter("start < 20").limit(2)
    for _ in range(2):  # a retry writes the same state
        labels.ingest(e.filter("start >= 20").unionByName(late), 1)
    assert labels.late().filter("start < 19").count() <= 2
    want = kernel.sequential(legs.of_edges(e), SHORTEST, [0])
    assert verify.different_answers(labels.answers(), want).count() == 0


def test_a_restarted_stream_goes_on(spark):
    """A new object at the same folder answers as one that was never stopped, and sets aside the same late edges."""
    e = sample(spark)
    first = ingest.LabelStream(spark, SHORTEST, [0])
    first.ingest(e.filter("start < 20"), 0)
    again = ingest.LabelStream(spark, SHORTEST, [0], path=first.path)
    assert again.last()[0] == 0
    again.ingest(e.filter("start >= 20").unionByName(e.filter("start = 0").limit(1)), 1)
    want = kernel.sequential(legs.of_edges(e), SHORTEST, [0])
    assert verify.different_answers(ingest.LabelStream(spark, SHORTEST, [0], path=first.path).answers(), want).count() == 0
    assert again.late().filter("start > 0").count() == 0


def test_a_restarted_query_goes_on(spark):
    """The same with Spark's own checkpoint: the query stops after some batches and starts anew with a new object."""
    e = sample(spark)
    stream, point = replay.as_stream(e, 4), folder(spark)
    path = ""
    for _ in range(3):
        labels = ingest.LabelStream(spark, SHORTEST, [0], path=path)
        path = labels.path
        seen = []

        def step(batch, batch_id, labels=labels, seen=seen):
            if len(seen) == 2:
                raise RuntimeError("stopped")
            seen.append(batch_id)
            labels.ingest(batch, batch_id)

        try:
            stream.writeStream.foreachBatch(step).option("checkpointLocation", point).trigger(availableNow=True).start().awaitTermination()
            break
        except Exception as stop:
            assert "stopped" in str(stop)
    want = kernel.sequential(legs.of_edges(e), SHORTEST, [0])
    assert verify.different_answers(ingest.LabelStream(spark, SHORTEST, [0], path=path).answers(), want).count() == 0


def test_stream_joins_and_repeats(spark):
    hour = 3_600_000_000
    rows = [(1, 2, 0, hour, 5), (2, 3, hour + 10, 2 * hour, 6), (2, 4, 3 * hour, 4 * hour, 7), (1, 2, 0, hour, 5)]
    e = spark.createDataFrame(rows, graphs.EDGE)
    names = spark.createDataFrame([(1, "a"), (2, "b")], "vid long, name string")

    def run(df, name):
        df.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", folder(spark)).trigger(availableNow=True).start().awaitTermination()
        return [tuple(r) for r in spark.table(name).collect()]

    assert len(run(ingest.deduplicated(replay.as_stream(e, 1), "10 hours"), "once_out")) == 3
    assert sorted(r[-1] for r in run(ingest.with_static(replay.as_stream(e, 2), names), "static_out")) == ["a", "a", "b", "b"]
    assert set(run(ingest.transfers(replay.as_stream(e, 1), "1 HOUR", "10 hours"), "transfer_out")) == {(1, 2, 3, hour, hour + 10)}


def test_hyper_nodes_of_a_stream(spark):
    e = sample(spark)
    out = folder(spark)
    q = ingest.hyper_stream(replay.as_stream(e, 3)).writeStream.format("memory").queryName("hyper_out").outputMode("append").option("checkpointLocation", out).trigger(availableNow=True).start()
    q.awaitTermination()
    assert verify.different_answers(spark.table("hyper_out"), condense.hyper_vertices(e)).count() == 0


def test_windows_of_a_stream(spark):
    day = 86_400_000_000
    e = spark.createDataFrame([(1, 2, k * day // 2, k * day // 2 + 1, 1) for k in range(6)], graphs.EDGE)
    q = ingest.windows(replay.as_stream(e, 2)).writeStream.format("memory").queryName("window_out").outputMode("complete").option("checkpointLocation", folder(spark)).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted(r["edges"] for r in spark.table("window_out").collect()) == [2, 2, 2]


def test_sql_surface(spark):
    e = sample(spark)
    sql.register(spark)
    sql.register_views(e)
    assert spark.sql("SELECT count(*) AS n FROM hyper_vertices").first()["n"] == condense.hyper_vertices(e).count()
    got = spark.sql("SELECT source, vid, value AS dist FROM temporal_paths(TABLE(edges) WITH SINGLE PARTITION, 'shortest', 0)")
    assert verify.different_answers(got, kernel.sequential(legs.of_edges(e), SHORTEST, [0])).count() == 0
    assert spark.sql("SELECT toll(1000L, 25L) AS t").first()["t"] == 1025
    assert spark.range(2).select(F.lit(0.5).alias("x")).agg(sql.reliability("x").alias("r")).first()["r"] == 0.25
