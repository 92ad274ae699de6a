"""Worked examples, golden sizes and invariants of the transformation."""

import random

import pytest
from pyspark.sql import functions as F

from chronoscan import condense, verify
from chronoscan.scan import blocks, levels
from chronoscan.sources import graphs

DATA = "/root/testdata/sf0.001"
#: graph: vertices, edges, expanded vertices, split edges, merged edges, hyper nodes, sinks, condensed edges at sf0.001.
GOLDEN = {
    "hub": (25, 6000, 11040, 18783, 17015, 1786, 20, 7776),
    "trade": (160, 12000, 17791, 33425, 29631, 3993, 141, 15833),
    "events": (100, 1000, 2000, 3009, 2900, 136, 86, 1121),
    "part": (200, 6000, 11810, 20346, 17610, 3053, 98, 8853),
    "web": (50, 281, 557, 872, 788, 157, 22, 388),
}
ORDER = ("vertices", "edges", "expanded_vertices", "expanded_edges_split", "expanded_edges_merged", "condensed_vertices", "sinks", "condensed_edges")


@pytest.mark.parametrize("graph", GOLDEN)
def test_golden_sizes(spark, graph):
    got = {r["metric"]: r["value"] for r in condense.sizes(graphs.GRAPHS[graph](spark, DATA)).collect()}
    assert tuple(got[k] for k in ORDER) == GOLDEN[graph]


def test_built_dags_have_the_sizes(spark):
    e = graphs.trade(spark, DATA)
    assert condense.condense(e).edges.count() == 15833
    assert condense.expand(e).edges.count() == 33425
    assert condense.expand(e, "merged").edges.count() == 29631


def test_merge_example(spark):
    """Arrivals 1, 3 and departures 2, 4, 5: nodes 2 and 4; 1 to 2, 3 to 4, 5 to 4."""
    rows = condense.assigned(graphs.figure(spark, "merge")).filter("vid = 2").collect()
    assert {(r["time"], r["kind"]): r["h_time"] for r in rows} == {(1, 0): 2, (3, 0): 4, (2, 1): 2, (4, 1): 4, (5, 1): 4}


def test_sinks(spark):
    e = spark.createDataFrame([(1, 2, 1, 2, 1), (2, 3, 3, 4, 1), (1, 2, 5, 6, 1)], graphs.EDGE)
    nodes = {(r["vid"], r["kind"]) for r in condense.condense(e).vertices.collect()}
    assert nodes == {(1, "hyper"), (2, "hyper"), (2, "sink"), (3, "sink")}


@pytest.mark.parametrize("strict", [False, True])
def test_nodes_keep_the_order_of_instances(spark, strict):
    rng = random.Random(3)
    rows = [(rng.randrange(6), rng.randrange(6), s := rng.randrange(30), s + rng.randrange(1, 5), rng.randrange(9)) for _ in range(200)]
    assert verify.order_embedding(spark.createDataFrame(rows, graphs.EDGE), strict).count() == 0


def test_antichains_of_the_example(spark):
    real = levels.antichains(condense.condense(graphs.figure(spark, "antichains")).edges).filter(~F.col("is_virtual"))
    assert sorted(r["level"] for r in real.collect()) == [1] * 4 + [2] * 4


def test_dense_ids_both_ways(spark):
    nodes = condense.hyper_vertices(graphs.trade(spark, DATA))
    a, b = (blocks.dense_ids(nodes, method=m) for m in ("grouping", "sort"))
    assert verify.different_answers(a, b).count() == 0
    assert a.agg(F.max("id")).first()[0] == 3992


def test_eid_is_dense(spark):
    got = graphs.with_eid(graphs.hub(spark, DATA)).agg(F.min("eid"), F.max("eid"), F.countDistinct("eid")).first()
    assert tuple(got) == (0, 5999, 6000)


def test_validation(spark):
    e = spark.createDataFrame([(1, 2, 1, 2, 1), (1, 2, 3, 3, 1), (None, 2, 1, 2, 1), (4, 4, 1, 2, 1)], graphs.EDGE)
    good, bad = graphs.validate(e)
    assert good.count() == 2
    assert sorted(r["reason"] for r in bad.collect()) == ["not after its start", "null"]
