"""Every way to scan and every baseline against enumeration of all legal paths."""

import random
import time

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from chronoscan import algebra, apps, condense, queries, verify
from chronoscan.algebra import EARLIEST, FASTEST, MIN_HOPS, PROBLEMS, REACH, SHORTEST, EdgeColumns
from chronoscan.baselines import dag_search, engines, static_exec, sweep, timelist
from chronoscan.baselines.settled import Search
from chronoscan.engine import Engine, reach_bits
from chronoscan.io_formats import read_edges, write_edges
from chronoscan.measure import edge_cost, io_seconds
from chronoscan.plans import inspect
from chronoscan.scan import bands, blocks, kernel, legs, levels, rounds, slices, stream, summary
from chronoscan.sources import graphs

DATA = "/root/testdata/sf0.001"


def brute(edges, source, name, transfer=0):
    """Best answer of each vertex over all legal paths, one by one."""
    best = {}

    def go(path):
        last = path[-1]
        start, end = path[0][2], last[3]
        value = {"reach": 0, "earliest": end, "fastest": end - start, "shortest": sum(e[4] for e in path), "minhops": len(path), "widest": -min(e[4] for e in path), "latest": -start, "reliable": -chance(path)}[name]
        best[last[1]] = min(best.get(last[1], value), value)
        for e in edges:
            if e[0] == last[1] and last[3] + transfer <= e[2]:
                go([*path, e])

    for e in edges:
        if e[0] == source:
            go([e])
    return {v: -x if name in ("widest", "latest", "reliable") else x for v, x in best.items()}


def chance(path):
    """Millionths that are left after each edge takes its share."""
    left = 1_000_000
    for e in path:
        left = left * e[4] // (1 + e[4])
    return left


def table(edges, transfer=0):
    cols = list(zip(*edges, strict=True)) or [[]] * 5
    src, dst, start, end, weight = (np.array(c, np.int64) for c in cols)
    return pa.table({"src": src, "dep": start, "dst": dst, "arr": end + transfer, "start": start, "end": end, "weight": weight})


edge = st.tuples(st.integers(0, 4), st.integers(0, 4), st.integers(0, 9), st.integers(1, 4), st.integers(0, 9)).map(lambda x: (x[0], x[1], x[2], x[2] + x[3], x[4]))


@settings(max_examples=150, deadline=None)
@given(st.lists(edge, max_size=12), st.sampled_from(sorted(PROBLEMS)), st.sampled_from([0, 1]))
def test_kernel_is_right(edges, name, transfer):
    p = PROBLEMS[name]
    vids, answer, _ = kernel.run(p, table(edges, transfer), [0])
    got = {int(v): int(x) for v, x in zip(vids, answer[:, 0], strict=True) if x != p.answer_absent}
    assert got == brute(edges, 0, name, transfer)


@settings(max_examples=80, deadline=None)
@given(st.lists(edge, max_size=12), st.sampled_from(["reach", "earliest", "fastest", "shortest"]))
def test_time_lists_are_right(edges, name):
    assert timelist.one_source(PROBLEMS[name], table(edges), 0)[0] == brute(edges, 0, name)


def random_edges(seed, n=40, vertices=6):
    rng = random.Random(seed)
    return [(rng.randrange(vertices), rng.randrange(vertices), s := rng.randrange(20), s + rng.randrange(1, 4), rng.randrange(1, 9)) for _ in range(n)]


def collected(df, p):
    return {r["vid"]: r[p.column] for r in df.collect()}


@pytest.mark.parametrize("name", sorted(PROBLEMS))
def test_all_ways_agree(spark, name):
    p, e = PROBLEMS[name], random_edges(5, 14)
    want = brute(e, 0, name)
    df = spark.createDataFrame(e, graphs.EDGE)
    engine = Engine.transform(df, 3)
    ways = {m: engine.answers(p, [0], None, m) for m in ("sequential", "rounds", "blocks", "levels")}
    ways["slices"] = slices.slice_scan(legs.of_edges(df), p, [0])
    ways["expanded"] = kernel.sequential_dag(condense.expand(df).edges, p, [0])
    ways["vertex"] = kernel.sequential(blocks.from_csr(blocks.csr(legs.of_edges(df))), p, [0])
    if p in (REACH, SHORTEST, MIN_HOPS):
        ways["summary"] = summary.summary_scan(legs.of_edges(df), p, [0], 3)
    for way, got in ways.items():
        assert collected(got, p) == want, way


@pytest.mark.parametrize("transfer", [0, 1])
def test_strict_transfers(spark, transfer):
    e = random_edges(9, 12)
    df = spark.createDataFrame(e, graphs.EDGE)
    for p in (REACH, EARLIEST, FASTEST, SHORTEST):
        assert collected(Engine.transform(df, 2, bool(transfer)).answers(p, [0], None, "blocks"), p) == brute(e, 0, p.name, transfer)


def test_baselines_agree(spark):
    e = random_edges(11, 14)
    df = spark.createDataFrame(e, graphs.EDGE)
    dag, big, want = condense.condense(df).edges, condense.expand(df).edges, brute(e, 0, "shortest")
    for method in ("dijkstra", "astar", "bellman_ford"):
        assert collected(dag_search.run(big, method, [0]), SHORTEST) == want
        assert collected(dag_search.run(dag, method, [0]), SHORTEST) == want
    for budget in (0.0, 0.3):
        assert collected(engines.run(dag, [0], 3, budget), SHORTEST) == want
    assert collected(static_exec.relax_all(legs.of_edges(df), 0)[0], SHORTEST) == want
    assert collected(static_exec.dijkstra_time(legs.of_edges(df), [0]), SHORTEST) == want
    assert collected(dag_search.run(big, "bfs_reach", [0]), REACH) == brute(e, 0, "reach")
    assert collected(dag_search.run(big, "bfs_fastest", [0]), FASTEST) == brute(e, 0, "fastest")
    target = max(want)
    assert collected(dag_search.astar_pair(dag, 0, target), SHORTEST) == {target: want[target]}


def test_negative_weights(spark):
    e = [(0, 1, 1, 2, 5), (1, 0, 3, 4, -9), (0, 2, 5, 6, 1)]
    df = spark.createDataFrame(e, graphs.EDGE)
    assert collected(Engine.transform(df, 2).answers(SHORTEST, [0], None, "blocks"), SHORTEST) == {0: -4, 1: 5, 2: -3}
    with pytest.raises(Exception, match="negative"):
        dag_search.run(condense.condense(df).edges, "dijkstra", [0]).collect()


def test_edge_cases(spark):
    empty = spark.createDataFrame([], graphs.EDGE)
    assert kernel.sequential(legs.of_edges(empty), SHORTEST, [0]).count() == 0
    assert Engine.transform(empty, 2).answers(SHORTEST, [0], None, "blocks").count() == 0
    ties = Engine.transform(graphs.figure(spark, "ties"), 1)
    assert collected(ties.answers(REACH, [1]), REACH) == {2: 0, 3: 0}
    assert collected(Engine.transform(graphs.figure(spark, "ties"), 1, True).answers(REACH, [1]), REACH) == {2: 0}
    assert collected(ties.answers(REACH, [99]), REACH) == {}
    assert collected(Engine.transform(graphs.figure(spark, "durations"), 1).answers(FASTEST, [1]), FASTEST) == {2: 1, 3: 8}
    assert ties.top_k([1], 10).count() == 2
    assert ties.answers(SHORTEST, [1], (100, 200), "blocks").count() == 0


def test_blocks_do_not_change_answers(spark):
    df = spark.createDataFrame(random_edges(21, 120, 12), graphs.EDGE)
    want = kernel.sequential(legs.of_edges(df), FASTEST, [0, 1])
    for k in (1, 2, 4, 8):
        got, count = blocks.scan(blocks.write(legs.of_edges(df), k), FASTEST, [0, 1])
        assert verify.different_answers(got, want).count() == 0
        assert count["edges"] == 120


def test_one_far_off_date_makes_no_large_block(spark):
    e = [(i % 7, (i + 1) % 7, i, i + 1, 1) for i in range(400)] + [(0, 1, 10**12, 10**12 + 1, 1)]
    layout = blocks.write(legs.of_edges(spark.createDataFrame(e, graphs.EDGE)), 4)
    assert max(b["edges"] for b in layout.manifest) <= 120
    assert blocks.planned(10**12) == 932 and blocks.planned(10) == 1


def test_plans_do_not_grow_with_blocks(spark):
    df = spark.createDataFrame(random_edges(22, 90, 9), graphs.EDGE)
    plans = [len(inspect.text(blocks.scan(blocks.write(legs.of_edges(df), k), SHORTEST, [0])[0])) for k in (2, 8)]
    assert plans[1] < 1.2 * plans[0]


def test_ranges_of_busy_timelines(spark):
    """Timelines cut in ranges give the same nodes and labels as whole ones."""
    df = spark.createDataFrame(random_edges(23, 150, 3), graphs.EDGE)
    for strict in (False, True):
        assert verify.different_answers(condense.assigned(df, strict, parts=5), condense.assigned(df, strict)).count() == 0
    for p in (SHORTEST, FASTEST, algebra.WIDEST):
        a, _ = rounds.hop_rounds(legs.of_edges(df), p, [0, 1], parts=4)
        b, _ = rounds.hop_rounds(legs.of_edges(df), p, [0, 1])
        assert verify.different_answers(rounds.answers(a, p), rounds.answers(b, p)).count() == 0


def test_choice_at_scale(spark):
    """However few the vertices, a large graph is scanned in blocks."""
    small = Engine.transform(graphs.figure(spark, "chain"), 1)
    assert small.choose(None, SHORTEST) == "sequential"
    manifest = ({**small.layout.manifest[0], "edges": 10**12},)
    large = Engine(blocks.Layout(spark, small.layout.path, manifest), small.dag, 25)
    assert all(large.choose(None, p) == "blocks" for p in PROBLEMS.values())


def test_pairs_stop_early(spark):
    """No block is read behind the last leg into the target, nor when no later leg can be better."""
    e = [(0, 1, 0, 1, 5), (1, 2, 2, 3, 5), *((0, 3, 10 * i, 10 * i + 4, 20) for i in range(1, 40)), (3, 2, 395, 399, 30)]
    layout = blocks.write(legs.of_edges(spark.createDataFrame(e, graphs.EDGE)), 8)
    for p, v, want in ((SHORTEST, 1, 5), (FASTEST, 2, 3), (SHORTEST, 2, 10)):
        got, count = blocks.scan(layout, p, [0], None, {v})
        assert got.filter(f"vid = {v}").first()[p.column] == want
        assert count["blocks"] < 8


def test_min_transfer(spark):
    e = random_edges(29, 14)
    for wait in (0, 1, 2):
        got = Engine.transform(spark.createDataFrame(e, graphs.EDGE), 2, min_transfer=wait).answers(SHORTEST, [0], None, "blocks")
        assert collected(got, SHORTEST) == brute(e, 0, "shortest", wait)


@pytest.mark.parametrize("name", ["shortest", "fastest", "widest", "minhops"])
def test_witness_paths(spark, name):
    """Each path is legal, starts and ends where it should and is worth what the answer says."""
    p, e = PROBLEMS[name], random_edges(31, 40)
    engine = Engine.transform(spark.createDataFrame(e, graphs.EDGE), 2)
    want = brute(e, 0, name)
    rows = engine.paths(p, [0]).collect()
    assert {r["vid"]: r[p.column] for r in rows} == want
    for r in rows:
        path = [tuple(x) for x in r["path"]]
        assert all(x in e for x in path) and path[0][0] == 0 and path[-1][1] == r["vid"]
        assert all(a[1] == b[0] and a[3] <= b[2] for a, b in zip(path, path[1:], strict=False))
        worth = {"shortest": sum(x[4] for x in path), "fastest": path[-1][3] - path[0][2], "widest": min(x[4] for x in path), "minhops": len(path)}[name]
        assert worth == r[p.column]


def test_bits(spark):
    e = random_edges(2, 20)
    got = {r["vid"]: r["mask"] for r in reach_bits(legs.of_edges(spark.createDataFrame(e, graphs.EDGE)), [0, 1, 2]).collect()}
    want = {}
    for i in range(3):
        for v in brute(e, i, "reach"):
            want[v] = want.get(v, 0) | 1 << i
    assert got == want


def test_witness_and_betweenness(spark):
    e = [(0, 1, 1, 2, 1), (0, 2, 1, 2, 1), (1, 3, 3, 4, 1), (2, 3, 3, 4, 1), (3, 4, 5, 6, 1)]
    ways = legs.of_edges(spark.createDataFrame(e, graphs.EDGE))
    paths = {r["vid"]: [tuple(x) for x in r["path"]] for r in apps.shortest_paths(ways, [0]).collect()}
    assert paths[4] == [(0, 1, 1, 2, 1), (1, 3, 3, 4, 1), (3, 4, 5, 6, 1)]
    assert {r["vid"]: r["score"] for r in apps.betweenness(ways, [0]).collect() if r["score"]} == {1: 1.0, 2: 1.0, 3: 1.0}


def test_laws():
    e = EdgeColumns(np.arange(5, dtype=np.int64), np.arange(1, 6, dtype=np.int64), np.ones(5, np.int64))
    for p in PROBLEMS.values():
        assert algebra.check_laws(p, np.array([3, 1, 4, 1, 5, 9], np.int64), e) == []
    odd = algebra.PathProblem("odd", "min", algebra.constant(0), lambda d, e: -d, lambda d, e: d, "min")
    assert "update does not keep the order of labels" in algebra.check_laws(odd, np.array([3, 1, 4, 1, 5, 9], np.int64), e)


def test_duality(spark):
    ways = legs.of_edges(spark.createDataFrame(random_edges(4), graphs.EDGE))
    a, b = collected(kernel.sequential(ways, SHORTEST, [0]), SHORTEST), collected(kernel.sequential(ways, algebra.negated(SHORTEST), [0]), SHORTEST)
    assert a == {v: -x for v, x in b.items()}


def test_work_counters(spark):
    """The condensed scan reads fewer edges than the expanded one, and the engines that iterate read some edges again."""
    rows = queries._counters(spark, DATA).collect()
    c = {(r["method"], r["metric"]): r["value"] for r in rows}
    assert c["scan", "read"] < c["scan_expanded", "read"]
    assert c["scan", "real_updates"] == c["scan_expanded", "real_updates"]
    assert c["bellman_ford", "rounds"] > 1 and c["grid", "iterations"] > 1
    assert c["bellman_ford", "relaxations"] > c["scan", "read"]


def test_one_update_by_four_methods(spark):
    """The edge (b, c, 3, 4) is one update of the scan and four of static execution."""
    c = {r["method"]: r["updates"] for r in edge_cost(graphs.figure(spark, "chain"), (2, 3, 3, 4, 1), 1).collect()}
    assert (c["scan"], c["static"]) == (1, 4) and c["time_list"] > c["scan"] and c["expansion"] > c["scan"]


def test_one_update_on_pages(spark):
    """The same of an edge of the pages' graph, which a path from the source takes."""
    c = {r["method"]: r["updates"] for r in queries.QUERIES["q_single_update_web"](spark, DATA).collect()}
    assert set(c) == {"scan", "static", "time_list", "expansion"}
    assert c["scan"] == 1 and c["static"] > 1 and c["expansion"] > 1


def test_cheapest_paths_stream(spark):
    """Paths are those that following every leg's best predecessor gives, ties and all, and a busy pair costs no square of its legs."""
    for seed in range(3):
        e = [(a, b, s, t, w % 3) for a, b, s, t, w in random_edges(60, 70 + seed)]
        ways = legs.of_edges(spark.createDataFrame(e, graphs.EDGE))
        t = pa.Table.from_pylist([r.asDict() for r in ways.collect()])
        (src, _, dst, _, start, end, weight), order, into, cost, _, before = apps.leg_costs(t, 0)
        place = {i: k for k, i in enumerate(order)}
        want = {}
        for v, legs_in in into.items():
            i = min(legs_in, key=lambda j: (cost[j], place[j]))
            total, path = cost[i], [i]
            while not (cost[i] == weight[i] and src[i] == 0):
                i = min(before[i], key=place.get)
                path.insert(0, i)
            want[v] = (total, [(src[i], dst[i], start[i], end[i], weight[i]) for i in path])
        read = lambda rows: {r["vid"]: (r["dist"], [tuple(x[n] for n in apps.Tree.NAMES) for x in r["path"]]) for r in rows}
        assert read(apps.shortest_paths(ways, [0]).collect()) == want
        tree = apps.Tree(0)
        for part in stream.chunks(iter(t.take(order).to_batches(max_chunksize=3)), "dep", 7):
            tree.take(part)
        assert read(r for b in tree.paths() for r in b.to_pylist()) == want
    busy = spark.range(60_000).selectExpr("id % 2 AS src", "1 - id % 2 AS dst", "id AS start", "id + 1 AS end", "1L AS weight")
    began = time.perf_counter()
    assert {r["vid"]: r["dist"] for r in apps.shortest_paths(legs.of_edges(busy), [0]).collect()} == {1: 1, 0: 2}
    assert time.perf_counter() - began < 60


def test_static_instances_agree(spark):
    e = random_edges(37, 14)
    df = spark.createDataFrame(e, graphs.EDGE)
    found, count = static_exec.relax_instances(df, 0)
    assert collected(found, SHORTEST) == brute(e, 0, "shortest")
    assert count["relaxations"] >= static_exec.relax_all(legs.of_edges(df), 0)[1]["relaxations"]


def test_io_model_order():
    scan = io_seconds("scan", 1e9, 1e8, 5e8)
    assert scan == 10
    assert io_seconds("scan", 1e9, 1e8, 5e8, model="printed") == 2
    assert io_seconds("grid", 1e9, 1e8, 5e8, 20, 0.8, 16) > io_seconds("abstraction", 1e9, 1e8, 5e8, 5, 0.6, 16) > scan


def test_plans(spark):
    e = graphs.trade(spark, DATA)
    plan = condense.relabeled(e)
    assert inspect.warnings(plan) == []
    layout = blocks.write(legs.of_edges(e), 4)
    first = rounds.departures(layout.legs(), REACH, rounds.source_table(spark, [1]))
    read = [c for c in inspect.scanned_columns(rounds.onward(layout.legs(), first, REACH)) if "dep" in c]
    assert read and all("weight" not in c and "start" not in c and "end" not in c for c in read)
    assert "PartitionFilters: [isnotnull(block_id" in inspect.text(layout.legs(1, 1))


def test_formats_round_trip(spark, tmp_path):
    e = graphs.hub(spark, DATA)
    for kind in ("csv", "json", "orc", "parquet", "text"):
        write_edges(e, f"{tmp_path}/{kind}", kind)
        assert verify.different_answers(read_edges(spark, f"{tmp_path}/{kind}", kind), e).count() == 0


def test_rounds_are_hops(spark):
    line = [(i, i + 1, 10 * i, 10 * i + 1, 1) for i in range(6)]
    _, n = rounds.hop_rounds(legs.of_edges(spark.createDataFrame(line, graphs.EDGE)), SHORTEST, [0])
    assert n == 5


def test_loops_raise_at_their_limit(spark):
    """A chain longer than the limit is an error, not a table of unfinished labels."""

    edges = spark.createDataFrame([(i, i + 1, 2 * i, 2 * i + 1, 1) for i in range(6)], "src long, dst long, start long, end long, weight long")
    ways = legs.of_edges(edges)
    with pytest.raises(ValueError):
        static_exec.relax_all(ways, 0, limit=2)
    first = rounds.saved(rounds.departures(ways, SHORTEST, rounds.source_table(spark, [0])))
    with pytest.raises(ValueError):
        rounds.fixpoint(ways, first, first, SHORTEST, limit=2)
    with pytest.raises(ValueError):
        levels.antichains(condense.condense(edges).edges, limit=2)
    assert static_exec.relax_all(ways, 0)[0].count() == 6


@settings(max_examples=150, deadline=None)
@given(st.lists(edge, max_size=14), st.sampled_from(sorted(PROBLEMS)), st.sampled_from([0, 1]), st.integers(1, 9), st.sampled_from([1, 2**40]))
def test_streamed_scan_is_right(edges, name, longer, rows, apart):
    """Chunks of any size, vertices far apart and legs that are longer than a step, over two sources."""
    p = PROBLEMS[name]
    edges = sorted(((apart * a, apart * b, s, e + 3 * longer, w) for a, b, s, e, w in edges), key=lambda x: x[2])
    scan = stream.Scan(p, [apart, 0])
    for t in stream.chunks(iter(table(edges).to_batches(max_chunksize=2)), "dep", rows):
        scan.take(t)
    got = {}
    for s, v, x in ((s, v, x) for part in scan.answers() for s, v, x in zip(*(c.tolist() for c in part), strict=True)):
        got.setdefault(s, {})[v] = x
    assert all(got.get(s, {}) == brute(edges, s, name) for s in (0, apart))


def test_scans_hold_no_edges(spark, monkeypatch):
    """A scan takes more edges than a task may hold, and its chunks are small."""
    e = random_edges(41, 120, 8)
    df = spark.createDataFrame(e, graphs.EDGE)
    want = collected(blocks.scan(blocks.write(legs.of_edges(df), 2), FASTEST, [0])[0], FASTEST)
    monkeypatch.setattr(kernel, "MOST_EDGES", 10)
    for got in (kernel.sequential(legs.of_edges(df), FASTEST, [0]), kernel.sequential_dag(condense.condense(df).edges, FASTEST, [0]), kernel.sequential_dag(condense.expand(df).edges, FASTEST, [0])):
        assert collected(got, FASTEST) == want


def test_loads_are_counted_not_listed(spark):
    """No list of a vertex's departures is made."""
    e = random_edges(43, 60, 4)
    df = spark.createDataFrame(e, graphs.EDGE)
    arrivals = {(x[1], x[3]) for x in e}
    got = static_exec.adjacency_loads(legs.of_edges(df), df.selectExpr("dst AS vid", "end AS t").distinct())
    assert tuple(got.first()) == (sum(x[0] == v for v, _ in arrivals for x in e), sum(x[0] == v and x[2] < t for v, t in arrivals for x in e))
    assert "collect_list" not in inspect.text(got)


def test_time_lists_and_blocks_stream(spark, monkeypatch):
    """Time lists take more edges than a task may hold; a block meets its legs once, whatever the hops in it."""
    e = random_edges(47, 90, 5)
    ways = legs.of_edges(spark.createDataFrame(e, graphs.EDGE))
    monkeypatch.setattr(kernel, "MOST_EDGES", 10)
    monkeypatch.setattr(stream, "CHUNK_EDGES", 7)
    got, count = blocks.scan(blocks.write(ways, 2), FASTEST, [0])
    assert count["rounds"] == count["blocks"] == 2
    assert collected(timelist.run(ways, FASTEST, [0]), FASTEST) == collected(got, FASTEST)
    monkeypatch.setattr(blocks, "STREAM_LEGS", 0)
    by_rounds, count = blocks.scan(blocks.write(ways, 2), FASTEST, [0])
    assert count["rounds"] > 2 and verify.different_answers(by_rounds, got).count() == 0


def test_trade_joins_once(spark):
    assert inspect.text(graphs.trade(spark, DATA)).split("== Physical Plan ==")[-1].count("Join ") <= 1


def test_searches_go_part_by_part(spark, monkeypatch):
    """A search holds a part of the DAG, not all of it."""
    e = random_edges(53, 16)
    df = spark.createDataFrame(e, graphs.EDGE)
    monkeypatch.setattr(kernel, "MOST_EDGES", 3)
    dag = condense.expand(df).edges
    for method, p in (("bfs_reach", REACH), ("bfs_fastest", FASTEST), ("dijkstra", SHORTEST), ("astar", SHORTEST)):
        assert collected(dag_search.run(dag, method, [0]), p) == brute(e, 0, p.name)


@pytest.mark.parametrize("rows", [1, 4, 9])
def test_parts_carry_what_they_reach(rows):
    e = sorted(random_edges(59, 60, 4), key=lambda x: x[2])
    nodes = {v: sorted({x[2] for x in e if x[0] == v}) for v in range(4)}
    real = [(a, s, b, min((h for h in nodes[b] if h >= t), default=None), s, t, w, False) for a, b, s, t, w in e]
    waits = [(v, h, v, k, h, k, 0, True) for v, keys in nodes.items() for h, k in zip(keys, keys[1:], strict=False)]
    cols = zip(*sorted(real + waits, key=lambda x: x[1]), strict=True)
    t = pa.table(dict(zip(("src", "src_h", "dst", "dst_h", "start", "end", "weight", "is_virtual"), map(list, cols), strict=True)))
    for fn in (dag_search.bfs_reach, dag_search.bfs_fastest, dag_search.best_first):
        seeds, found, parts = {}, {}, list(stream.chunks(iter(t.to_batches(max_chunksize=1)), "src_h", rows))
        for part in parts:
            for v, x in fn(dag_search.Part(part, 0), 0, seeds=seeds)[0].items():
                found[v] = min(found.get(v, x), x)
        assert len(parts) > 1 and found == fn(dag_search.Adjacency(t), 0)[0]


def settled(edges, per_part, target=None):
    """Distances by `Search`, with `per_part` departure times to a part."""
    search = Search(0, target)
    if target is not None:
        hops, todo = {target: 0}, [target]
        for v in todo:
            fresh = {e[0] for e in edges if e[1] == v} - hops.keys()
            hops.update(dict.fromkeys(fresh, hops[v] + 1))
            todo += fresh
        search.bounds(np.array(list(hops)), min(e[4] for e in edges) * np.array(list(hops.values())))
    times = sorted({e[2] for e in edges})
    for i in range(0, len(times), per_part):
        search.take(table(sorted((e for e in edges if e[2] in times[i : i + per_part]), key=lambda e: e[2])))
    return {v: x for b in search.found() for v, x in zip(b["vid"].to_pylist(), b["dist"].to_pylist(), strict=True)}, search


@settings(max_examples=150, deadline=None)
@given(st.lists(edge, min_size=1, max_size=12), st.integers(1, 4))
def test_settled_labels_are_right(edges, per_part):
    assert settled(edges, per_part)[0] == brute(edges, 0, "shortest")


def test_settled_labels_look_at_a_departure_once():
    arrivals = [(0, 1, 2 * i, 2 * i + 1, 500 - i) for i in range(200)]  # each later one is nearer, so all are labels
    edges = [*arrivals, *((1, 2 + i, 2 * i + 1, 2 * i + 2, 1) for i in range(200))]
    for per_part in (400, 7):
        found, search = settled(edges, per_part)
        assert found == {1: 301, **{2 + i: 501 - i for i in range(200)}}
        assert search.looked_at <= 2 * len(edges)


@settings(max_examples=150, deadline=None)
@given(st.lists(edge, min_size=1, max_size=12), st.integers(1, 4), st.integers(0, 4))
def test_bounded_pairs_are_right(edges, per_part, target):
    assert settled(edges, per_part, target)[0].get(target) == brute(edges, 0, "shortest").get(target)


def test_pairs_and_frames(spark):
    df = spark.createDataFrame([(0, 1, 0, 1, 5), (1, 2, 1, 2, 5), (0, 2, 3, 4, 11), (2, 1, 5, 6, 1), (3, 2, 0, 1, 0)], graphs.EDGE)
    assert {tuple(r) for r in dag_search.hops_to(df, 2).collect()} == {(2, 0), (1, 1), (0, 1), (3, 1)}
    for target, want in ((2, {2: 10}), (1, {1: 5}), (0, {}), (9, {})):
        assert collected(dag_search.astar_pair(condense.condense(df).edges, 0, target), SHORTEST) == want
    plan = condense.assigned(df)._jdf.queryExecution().optimizedPlan().toString().lower()
    assert "unboundedfollowing" not in plan  # such a frame is run through again for each of a vertex's instances


def banded(rows, p, sources, solve, per_band):
    """Answers by (source, vertex) of DAG rows, `per_band` keys to a band."""
    scan, keys = bands.Bands(p, sources, solve), sorted({r[1] for r in rows})
    for i in range(0, len(keys), per_band):
        part = sorted((r for r in rows if r[1] in keys[i : i + per_band]), key=lambda r: r[1])
        scan.take(pa.table(dict(zip(("src", "src_h", "dst", "dst_h", "start", "end", "weight", "is_virtual"), map(list, zip(*part, strict=True)), strict=True))))
    return {(q, v): x for b in scan.found() for q, v, x in zip(*(c.to_pylist() for c in b.columns), strict=True)}


def merged_dag(edges):
    """All instances as nodes (2 * time, + 1 for departures), chained by waiting edges."""
    rows = [(a, 2 * s + 1, b, 2 * e, s, e, w, False) for a, b, s, e, w in edges]
    for v in {x for e in edges for x in e[:2]}:
        keys = sorted({r[1] for r in rows if r[0] == v} | {r[3] for r in rows if r[2] == v})
        rows += [(v, a, v, b, a // 2, b // 2, 0, True) for a, b in zip(keys, keys[1:], strict=False)]
    return rows


@settings(max_examples=150, deadline=None)
@given(st.lists(edge, min_size=1, max_size=12), st.integers(1, 6), st.sampled_from([0.0, 0.3]))
def test_iterated_bands_are_right(edges, per_band, budget):
    got = banded(merged_dag(edges), SHORTEST, [0, 1], lambda band, label: engines.iterated(band, label, 3, budget), per_band)
    assert got == {(q, v): x for q in (0, 1) for v, x in brute(edges, q, "shortest").items()}


def test_iterations_do_not_grow_with_waits():
    """A chain of waits is gone through once: edges moved stay in proportion to edges."""
    edges = [(0, 1, 0, 1, 1), *((1, 2, t, t + 1, 1) for t in range(1, 600))]
    rows, moved = merged_dag(edges), []

    def solve(band, label):
        inner = band.moved
        band.moved = lambda label, i: (moved.append(len(i)), inner(label, i))[1]
        engines.iterated(band, label, 4, 0.0)
        band.moved = inner

    assert banded(rows, SHORTEST, [0], solve, 10_000) == {(0, 1): 1, (0, 2): 2}
    assert sum(moved) <= 4 * len(rows)


@settings(max_examples=150, deadline=None)
@given(st.lists(edge, min_size=1, max_size=12), st.sampled_from(sorted(PROBLEMS)), st.integers(1, 6))
def test_peeled_bands_are_right(edges, name, per_band):
    got = banded(merged_dag(edges), PROBLEMS[name], [0, 1], levels.peeled, per_band)
    assert got == {(q, v): x for q in (0, 1) for v, x in brute(edges, q, name).items()}


def test_levels_and_paths_stream(spark):
    """Levels hold a band of edges; few sources' shortest paths take no hop rounds."""
    df = spark.createDataFrame(random_edges(3, 30), graphs.EDGE)
    engine = Engine.transform(df, 2)
    plan = lambda x: x._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan(levels.level_scan(engine.dag.edges, FASTEST, [0]))  # and no task is given the whole DAG as one group
    assert collected(engine.answers(FASTEST, [0], None, "levels"), FASTEST) == collected(engine.answers(FASTEST, [0], None, "blocks"), FASTEST)
    paths = engine.paths(SHORTEST, [0], [1, 2])
    assert "MapInArrow" in plan(paths)
    assert collected(paths, SHORTEST) == {v: x for v, x in collected(engine.answers(SHORTEST, [0], None, "blocks"), SHORTEST).items() if v in (1, 2)}


def swept(rows, method, source, per_range):
    """Answers of a search by ranges of `per_range` keys."""
    p, fn = dag_search.METHODS[method]
    search, keys = sweep.Sweep(p, fn, source), sorted({r[1] for r in rows})
    for i in range(0, len(keys), per_range):
        part = sorted((r for r in rows if r[1] in keys[i : i + per_range]), key=lambda r: (r[1], r[0]))
        cols = dict(zip(("src", "src_h", "dst", "dst_h", "start", "end", "weight", "is_virtual"), (np.array(c, np.int64) for c in zip(*part, strict=True)), strict=True))
        search.take(sweep.Range.of(*(cols[n] for n in ("src", "src_h", "dst", "dst_h", "is_virtual")), {n: cols[n] for n in p.reads}))
    return {v: x for b in search.found() for v, x in zip(b["vid"].to_pylist(), b[p.column].to_pylist(), strict=True)}


SEARCHES = (("bfs_reach", REACH), ("bfs_fastest", FASTEST), ("dijkstra", SHORTEST), ("astar", SHORTEST))


@settings(max_examples=150, deadline=None)
@given(st.lists(edge, min_size=1, max_size=12), st.integers(1, 6), st.sampled_from([1, 4, 1000]), st.sampled_from(SEARCHES), st.integers(0, 1))
def test_swept_ranges_are_right(edges, per_range, per_part, search, source):
    before, sweep.PART_EDGES = sweep.PART_EDGES, per_part
    try:
        assert swept(merged_dag(edges), search[0], source, per_range) == brute(edges, source, search[1].name)
    finally:
        sweep.PART_EDGES = before


@pytest.mark.parametrize(("method", "p"), SEARCHES)
def test_searches_sort_in_many_tasks(spark, monkeypatch, method, p):
    """The one task that searches is given packed ranges; edges are sorted and numbered before, range by range."""
    monkeypatch.setattr(sweep, "RANGE_EDGES", 7)
    e = random_edges(61, 16)
    df = spark.createDataFrame(e, graphs.EDGE)
    for dag in (condense.expand(df).edges, condense.condense(df).edges):
        ranges = sweep.packed(dag, p, False)
        assert ranges.count() > 2
        got = dag_search.run(dag, method, [0])
        assert inspect.text(got).split("== Physical Plan ==")[-1].count("MapInArrow") >= 2
        assert collected(got, p) == brute(e, 0, p.name)


def test_expansion_orders_instances_once(spark):
    plan = condense.expand(spark.createDataFrame(random_edges(67, 16), graphs.EDGE)).edges._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Window [") == 1 and plan.count("Distinct") + plan.count("Aggregate [") == 1
