"""Methods, variants, baselines, measures and workloads as named queries over the given tables, with their SQL.

All take whole graphs but those named `_window`, where the window is the feature, and those named `_fig`, which are worked
examples. Timed workloads are in `workloads`.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import algebra, apps, condense, measure, oracle, storage
from .algebra import EARLIEST, FASTEST, MIN_HOPS, PROBLEMS, REACH, SHORTEST
from .baselines import dag_search, engines, static_exec, timelist
from .engine import Engine, nearest, reach_bits
from .scan import blocks, kernel, legs, levels, rounds, slices, summary
from .sources import graphs
from .sources.graphs import GRAPHS, WINDOWS, windowed
from .streaming.replay import scan_stream

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLE[name] = sql


#: Transformed graphs by application, folder, graph and kind: a graph is transformed once and then asked, as the engine is meant.
_ENGINES: dict[tuple, Engine] = {}


def edges_of(spark: SparkSession, sf_dir: str, graph: str, window: tuple[int, int] | None = None) -> tuple[DataFrame, int]:
    """The graph's edges, all or in a window, and the least departure vertex."""
    e = windowed(GRAPHS[graph](spark, sf_dir), window)
    return e, graphs.smallest_source(e)


def engine_of(spark: SparkSession, sf_dir: str, graph: str, strict: bool = False, n_blocks: int | None = None) -> Engine:
    """The transformed graph; state is carried between blocks where there are several: trade, and the queries that ask for more."""
    n_blocks = n_blocks or (2 if graph == "trade" else 1)
    key = (spark.sparkContext.applicationId, sf_dir, graph, strict, n_blocks)
    if key not in _ENGINES:
        _ENGINES[key] = Engine.transform(GRAPHS[graph](spark, sf_dir), n_blocks, strict)
    return _ENGINES[key]


def others(df: DataFrame, p: algebra.PathProblem) -> DataFrame:
    """Without the source itself; reach has no answer column."""
    df = df.filter(F.col("vid") != F.col("source"))
    return df.select("source", "vid") if p is REACH else df.select("source", "vid", p.column)


# ---- graphs and transformation
def _edges(graph: str) -> Query:
    return lambda spark, d: graphs.with_eid(GRAPHS[graph](spark, d))


def _stats(graph: str) -> Query:
    return lambda spark, d: measure.graph_stats(GRAPHS[graph](spark, d))


def _degrees(graph: str) -> Query:
    def q(spark: SparkSession, d: str) -> DataFrame:
        e = GRAPHS[graph](spark, d)
        ends = e.select(F.col("src").alias("vid"), F.lit(1).alias("o"), F.lit(0).alias("i")).unionByName(e.select(F.col("dst").alias("vid"), F.lit(0).alias("o"), F.lit(1).alias("i")))
        return ends.groupBy("vid").agg(F.sum("o").alias("d_out"), F.sum("i").alias("d_in"))

    return q


def _on_graph(graph: str, fn: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, d: fn(GRAPHS[graph](spark, d))


def _real(dag: condense.Dag) -> DataFrame:
    return dag.edges.select("src", "src_h", "dst", "dst_h", "start", "end", "weight", "is_virtual")


for g in GRAPHS:
    add(f"q_edges_{g}", _edges(g), f'WITH {oracle.edges(g, None)} SELECT row_number() OVER (ORDER BY start, "end", src, dst, weight) - 1 AS eid, * FROM e')
    add(f"q_graph_stats_{g}", _stats(g), f"""WITH {oracle.edges(g, None)},
    p AS (SELECT vid, sum(o) AS o, sum(i) AS i FROM (SELECT src AS vid, 1 AS o, 0 AS i FROM e UNION ALL SELECT dst, 0, 1 FROM e) GROUP BY vid),
    t AS (SELECT count(*) AS vertices, sum(o) AS edges, max(greatest(o, i)) AS max_degree, sum(o + i) AS total_degree FROM p)
    SELECT metric, CAST(value AS BIGINT) AS value FROM (SELECT unnest(['vertices', 'edges', 'max_degree', 'total_degree', 'mean_degree_thousandths']) AS metric, unnest([vertices, edges, max_degree, total_degree, 1000 * total_degree // vertices]) AS value FROM t)""")
    add(f"q_degrees_{g}", _degrees(g), f"WITH {oracle.edges(g, None)} SELECT vid, CAST(sum(o) AS BIGINT) AS d_out, CAST(sum(i) AS BIGINT) AS d_in FROM (SELECT src AS vid, 1 AS o, 0 AS i FROM e UNION ALL SELECT dst, 0, 1 FROM e) GROUP BY vid")
    add(f"q_instances_{g}", _on_graph(g, condense.instances), f'WITH {oracle.edges(g, None)} SELECT DISTINCT dst AS vid, "end" AS time, 0 AS kind FROM e UNION SELECT DISTINCT src, start, 1 FROM e')
    for strict, tail in ((False, ""), (True, "_strict")):
        if strict and g not in ("hub", "part"):
            continue
        add(f"q_hyper_vertices_{g}{tail}", _on_graph(g, lambda e, s=strict: condense.hyper_vertices(e, s)), oracle.instances(g, strict) + "SELECT vid, time AS h_time FROM y")
        add(f"q_merge_map_{g}{tail}", _on_graph(g, lambda e, s=strict: condense.assigned(e, s)), oracle.instances(g, strict) + "SELECT vid, time, kind, h_time FROM h")
        add(
            f"q_condensed_edges_{g}{tail}",
            _on_graph(g, lambda e, s=strict: _real(condense.condense(e, s))),
            oracle.instances(g, strict) + """, n AS (SELECT vid, time, lead(time) OVER (PARTITION BY vid ORDER BY time) AS following FROM y)
            SELECT src, ho.h_time AS src_h, dst, hi.h_time AS dst_h, start, "end", weight, false AS is_virtual FROM e
            JOIN h ho ON ho.vid = src AND ho.time = start AND ho.kind = 1 JOIN h hi ON hi.vid = dst AND hi.time = "end" AND hi.kind = 0
            UNION ALL SELECT vid, time, vid, following, time, following, 0, true FROM n WHERE following IS NOT NULL""",
        )
    for chain in ("split", "merged"):
        links = {
            "split": """SELECT vid, time, kind, lead(time) OVER (PARTITION BY vid, kind ORDER BY time) AS to_time, kind AS to_kind FROM i
              UNION ALL SELECT vid, time, 0, (SELECT min(o.time) FROM o WHERE o.vid = a.vid AND o.time >= a.time AND o.time < coalesce((SELECT min(b.time) FROM a b WHERE b.vid = a.vid AND b.time > a.time), 9223372036854775807)), 1 FROM a""",
            "merged": "SELECT vid, time, kind, lead(time) OVER w AS to_time, lead(kind) OVER w AS to_kind FROM i WINDOW w AS (PARTITION BY vid ORDER BY time, kind)",
        }[chain]
        add(
            f"q_expanded_edges_{g}_{chain}",
            _on_graph(g, lambda e, c=chain: _real(condense.expand(e, c))),
            oracle.instances(g) + f""", x AS ({links})
            SELECT src, start * 2 + 1 AS src_h, dst, "end" * 2 AS dst_h, start, "end", weight, false AS is_virtual FROM e
            UNION ALL SELECT vid, time * 2 + kind, vid, to_time * 2 + to_kind, time, to_time, 0, true FROM x WHERE to_time IS NOT NULL""",
        )
    add(
        f"q_sizes_{g}",
        _on_graph(g, condense.sizes),
        oracle.instances(g) + """, v AS (SELECT vid, count(*) AS n, sum(1 - kind) AS ins, sum(kind) AS outs FROM i GROUP BY vid),
        k AS (SELECT vid, kind, lag(kind) OVER (PARTITION BY vid ORDER BY time, kind) AS was FROM i), c AS (SELECT count(*) AS n FROM k WHERE kind = 1 AND was = 0),
        w AS (SELECT sum(n - 1) AS n FROM (SELECT count(*) AS n FROM y GROUP BY vid)), m AS (SELECT count(*) AS n FROM e),
        t AS (SELECT (SELECT count(*) FROM v) AS a, (SELECT n FROM m) AS b, (SELECT count(*) FROM i) AS c,
          (SELECT n FROM m) + (SELECT sum(greatest(ins - 1, 0) + greatest(outs - 1, 0)) FROM v) + (SELECT n FROM c) AS d, (SELECT n FROM m) + (SELECT sum(n - 1) FROM v) AS f,
          (SELECT count(*) FROM y) AS h, (SELECT count(DISTINCT vid) FROM h WHERE h_time IS NULL) AS j, (SELECT n FROM m) + (SELECT n FROM w) AS l)
        SELECT metric, CAST(value AS BIGINT) AS value FROM (SELECT unnest(['vertices', 'edges', 'expanded_vertices', 'expanded_edges_split', 'expanded_edges_merged', 'condensed_vertices', 'sinks', 'condensed_edges']) AS metric,
          unnest([a, b, c, d, f, h, j, l]) AS value FROM t)""",
    )


def _csr(spark: SparkSession, d: str) -> DataFrame:
    e, _ = edges_of(spark, d, "trade")
    rows = blocks.csr(legs.of_dag(condense.condense(e)))
    return rows.select("src", "dep", "degree", F.size(F.array_distinct("neighbours.dst")).cast("long").alias("targets"))


_TRADE_H = oracle.instances("trade")
add("q_csr_trade", _csr, _TRADE_H + "SELECT src, ho.h_time AS dep, count(*) AS degree, count(DISTINCT dst) AS targets FROM e JOIN h ho ON ho.vid = src AND ho.time = start AND ho.kind = 1 GROUP BY 1, 2")
for method in ("grouping", "sort"):
    add(f"q_dense_ids_trade_{method}", lambda spark, d, m=method: blocks.dense_ids(condense.hyper_vertices(edges_of(spark, d, "trade")[0]), method=m), _TRADE_H + "SELECT vid, time AS h_time, row_number() OVER (ORDER BY vid, time) - 1 AS id FROM y")


def _block_rows(spark: SparkSession, d: str) -> DataFrame:
    layout = blocks.write(legs.of_edges(edges_of(spark, d, "trade")[0]), 4)
    return layout.legs().groupBy("block_id").agg(F.min("dep").alias("first"), F.max("dep").alias("last"), F.count("*").alias("edges"))


add("q_blocks_trade", _block_rows)


# ---- path problems, by the distributed scan over time blocks
def _engine(problem: str, graph: str, strict: bool = False, window: tuple[int, int] | None = None, mode: str = "blocks") -> Query:
    def q(spark: SparkSession, d: str) -> DataFrame:
        p, s = PROBLEMS[problem], graphs.smallest_source(windowed(GRAPHS[graph](spark, d), window))
        return others(engine_of(spark, d, graph, strict).answers(p, [s], window, mode), p)

    return q


def _top_k(graph: str, strict: bool = False, mode: str = "blocks") -> Query:
    def q(spark: SparkSession, d: str) -> DataFrame:
        return engine_of(spark, d, graph, strict).top_k([graphs.smallest_source(GRAPHS[graph](spark, d))], None, SHORTEST, None, mode)

    return q


for g in GRAPHS:
    for problem in ("reach", "earliest", "fastest", "shortest"):
        add(f"q_{problem}_{g}", _engine(problem, g), oracle.answers(g, problem))
    add(f"q_topk_{g}", _top_k(g), oracle.top_k(g))
    add(f"q_shortest_{g}_window", _engine("shortest", g, False, WINDOWS[g]), oracle.answers(g, "shortest", window=WINDOWS[g]))
    add(f"q_fastest_{g}_auto", _engine("fastest", g, mode="auto"), oracle.answers(g, "fastest"))
for problem in ("reach", "earliest", "fastest", "shortest"):
    add(f"q_{problem}_part_strict", _engine(problem, "part", True), oracle.answers("part", problem, strict=True))
add("q_topk_part_strict", _top_k("part", True), oracle.top_k("part", strict=True))
for problem in ("minhops", "widest", "latest", "reliable"):
    add(f"q_{problem}_trade", _engine(problem, "trade"), oracle.answers("trade", problem))
add("q_topk_fastest_trade", lambda spark, d: engine_of(spark, d, "trade").top_k([graphs.smallest_source(GRAPHS["trade"](spark, d))], 20, FASTEST, None, "blocks"), f"SELECT source, row_number() OVER (ORDER BY duration, vid) AS rank, vid, duration FROM ({oracle.answers('trade', 'fastest')}) ORDER BY duration, vid LIMIT 20")

_THREE = "SELECT DISTINCT src AS source FROM e ORDER BY source LIMIT 3"
#: Queries of the paper's size in sources: the smallest vertices by number, the same at every run.
_HUNDRED = "SELECT DISTINCT src AS source FROM e ORDER BY source LIMIT 100"


def first_sources(e: DataFrame, n: int) -> list[int]:
    """The least `n` departure vertices: a bounded list of queries."""
    return [r[0] for r in e.select("src").distinct().orderBy("src").limit(n).collect()]


def _bits(spark: SparkSession, d: str) -> DataFrame:
    e = GRAPHS["trade"](spark, d)
    return reach_bits(legs.of_edges(e), first_sources(e, 3))


add("q_reach_bitset_trade", _bits, oracle.labels("trade", "reach", sources=_THREE) + ", b AS (SELECT source, row_number() OVER (ORDER BY source) - 1 AS i FROM q) SELECT vid, bit_or(CAST(1 AS BIGINT) << CAST(i AS INT)) AS mask FROM (SELECT DISTINCT source, vid FROM s) JOIN b USING (source) GROUP BY vid")


def _pair(p: algebra.PathProblem) -> Query:
    return lambda spark, d: engine_of(spark, d, "trade", n_blocks=4).query(p, graphs.smallest_source(GRAPHS["trade"](spark, d)), 101)


for p in (EARLIEST, SHORTEST, FASTEST):
    add(f"q_pair_{p.name}_trade", _pair(p), f"SELECT * FROM ({oracle.answers('trade', p.name)}) WHERE vid = 101")


def _multi(graph: str, n: int, p: algebra.PathProblem, mode: str = "auto") -> Query:
    return lambda spark, d: others(engine_of(spark, d, graph).answers(p, first_sources(GRAPHS[graph](spark, d), n), None, mode), p)


add("q_multi_source_hub", _multi("hub", 3, SHORTEST, "blocks"), oracle.labels("hub", "shortest", sources=_THREE) + "SELECT source, vid, min(d) AS dist FROM s WHERE vid <> source GROUP BY source, vid")
for p in (REACH, FASTEST, SHORTEST):
    add(f"q_hundred_sources_{p.name}_web", _multi("web", 100, p), oracle.answers("web", p.name, sources=_HUNDRED))
    add(f"q_hundred_sources_{p.name}_events", _multi("events", 100, p, "blocks" if p is SHORTEST else "auto"), oracle.answers("events", p.name, sources=_HUNDRED))


def _closeness(harmonic: bool) -> Query:
    def q(spark: SparkSession, d: str) -> DataFrame:
        sources = first_sources(GRAPHS["hub"](spark, d), 25)  # all nations
        return engine_of(spark, d, "hub").closeness(sources, SHORTEST, None, harmonic).select("source", F.round(F.col("score") * 1e6, 3).alias("score"))

    return q


_CLOSE = oracle.labels("hub", "shortest", sources="SELECT DISTINCT src AS source FROM e") + ", a AS (SELECT source, vid, min(d) AS d FROM s WHERE vid <> source GROUP BY source, vid) SELECT source, round({0} * 1e6, 3) AS score FROM a GROUP BY source"
add("q_closeness_hub", _closeness(False), _CLOSE.format("count(*) / sum(d)"))
add("q_closeness_harmonic_hub", _closeness(True), _CLOSE.format("sum(1 / d)"))
add("q_betweenness_web", lambda spark, d: (lambda e: apps.betweenness(legs.of_edges(e), first_sources(e, 8)))(GRAPHS["web"](spark, d)))


# ---- ways to run the scan
def _variant(p: algebra.PathProblem, run: Callable[[DataFrame, int], DataFrame], graph: str = "trade", window: tuple[int, int] | None = None) -> Query:
    def q(spark: SparkSession, d: str) -> DataFrame:
        e, s = edges_of(spark, d, graph, window)
        return others(run(e, s), p)

    return q


def _searched(p: algebra.PathProblem, run: Callable[[DataFrame, int], DataFrame], graph: str = "trade") -> Query:
    """As `_variant`, with edges that are joined once: a DAG is made of several passes over them."""

    def q(spark: SparkSession, d: str) -> DataFrame:
        e = storage.saved(GRAPHS[graph](spark, d))
        return others(run(e, graphs.smallest_source(e)), p)

    return q


def _vertex_centric(p: algebra.PathProblem) -> Callable[[DataFrame, int], DataFrame]:
    return lambda e, s: kernel.sequential(blocks.from_csr(blocks.csr(legs.of_dag(condense.condense(e)))), p, [s])


def _blocks(p: algebra.PathProblem, k: int) -> Callable[[DataFrame, int], DataFrame]:
    return lambda e, s: blocks.scan(blocks.write(legs.of_dag(condense.condense(e)), k), p, [s])[0]


for p in (SHORTEST, FASTEST):
    ways = {
        "sequential": lambda e, s, p=p: kernel.sequential(legs.of_edges(e), p, [s]),
        "condensed": lambda e, s, p=p: kernel.sequential_dag(condense.condense(e).edges, p, [s]),
        "expanded": lambda e, s, p=p: kernel.sequential_dag(condense.expand(e).edges, p, [s]),
        "levels": lambda e, s, p=p: levels.level_scan(condense.condense(e).edges, p, [s]),
        "rounds": lambda e, s, p=p: rounds.answers(rounds.hop_rounds(legs.of_dag(condense.condense(e)).persist(), p, [s])[0], p),
        "blocks1": _blocks(p, 1),
        "blocks4": _blocks(p, 4),
        "vertex_centric": _vertex_centric(p),
    }
    for way, run in ways.items():
        add(f"q_{p.name}_trade_{way}", _variant(p, run), oracle.answers("trade", p.name))
add("q_shortest_web_blocks16", _variant(SHORTEST, _blocks(SHORTEST, 16), "web"), oracle.answers("web", "shortest"))
for p in (REACH, SHORTEST, MIN_HOPS):
    add(f"q_{p.name}_hub_summary", _variant(p, lambda e, s, p=p: summary.summary_scan(legs.of_edges(e), p, [s], 3), "hub"), oracle.answers("hub", p.name))
_MONTH = WINDOWS["hub"]
for p in (SHORTEST, FASTEST):  # a step a slice: meant for windows of few slices
    add(f"q_{p.name}_hub_slices_window", _variant(p, lambda e, s, p=p: slices.slice_scan(legs.of_edges(e), p, [s]), "hub", _MONTH), oracle.answers("hub", p.name, window=_MONTH))
add("q_antichains_web", lambda spark, d: levels.antichains(condense.condense(GRAPHS["web"](spark, d)).edges).groupBy("level").agg(F.count("*").alias("edges"), F.count_if(~F.col("is_virtual")).alias("real")))
add("q_antichains_fig", lambda spark, d: levels.antichains(condense.condense(graphs.figure(spark, "antichains")).edges).filter(~F.col("is_virtual")).select("src", "dst", "start", "end", "level"))

# ---- baselines
for p in (REACH, FASTEST, SHORTEST):
    add(f"q_{p.name}_trade_timelist", _variant(p, lambda e, s, p=p: timelist.run(legs.of_edges(e), p, [s])), oracle.answers("trade", p.name))
add("q_topk_trade_timelist", lambda spark, d: (lambda e, s: nearest(timelist.run(legs.of_edges(e), SHORTEST, [s]), SHORTEST, graphs.vertices(GRAPHS["trade"](spark, d)).count() // 10))(*edges_of(spark, d, "trade")), oracle.top_k("trade"))
for method, p in (("bfs_reach", REACH), ("bfs_fastest", FASTEST), ("dijkstra", SHORTEST), ("astar", SHORTEST), ("bellman_ford", SHORTEST)):
    on = "web" if method == "bellman_ford" else "trade"  # its work is edges times depth
    add(f"q_{p.name}_{on}_{method.split('_')[0] if p is not SHORTEST else method}", _searched(p, lambda e, s, m=method: dag_search.run(condense.expand(e).edges, m, [s]), on), oracle.answers(on, p.name))
add("q_shortest_trade_astar_condensed", _searched(SHORTEST, lambda e, s: dag_search.run(storage.saved(condense.condense(e).edges), "astar", [s])), oracle.answers("trade", "shortest"))
add("q_pair_trade_astar", _variant(SHORTEST, lambda e, s: dag_search.astar_pair(condense.condense(e).edges, s, 101)), f"SELECT * FROM ({oracle.answers('trade', 'shortest')}) WHERE vid = 101")
for name, budget in (("grid", 0.0), ("abstraction", 0.1)):
    add(f"q_shortest_trade_{name}", _variant(SHORTEST, lambda e, s, b=budget: engines.run(condense.condense(e).edges, [s], 4, b)), oracle.answers("trade", "shortest"))
add("q_shortest_web_static", _variant(SHORTEST, lambda e, s: static_exec.relax_all(legs.of_edges(e), s)[0], "web"), oracle.answers("web", "shortest"))
add("q_shortest_trade_static_dijkstra", _variant(SHORTEST, lambda e, s: static_exec.dijkstra_time(legs.of_edges(e), [s])), oracle.answers("trade", "shortest"))


def _adjacency(spark: SparkSession, d: str) -> DataFrame:
    e, _ = edges_of(spark, d, "hub")
    return static_exec.adjacency_loads(legs.of_edges(e), e.select(F.col("dst").alias("vid"), F.col("end").alias("t")).distinct())


add("q_adjacency_loads_hub", _adjacency, f"""WITH {oracle.edges('hub')}, a AS (SELECT DISTINCT dst AS vid, "end" AS t FROM e)
SELECT count(*) AS loaded, count(*) FILTER (start < t) AS expired FROM a JOIN e ON src = vid""")


# ---- paths, counters, measures
def _path_cost(p: algebra.PathProblem, graph: str) -> Query:
    def q(spark: SparkSession, d: str) -> DataFrame:
        s = graphs.smallest_source(GRAPHS[graph](spark, d))
        paths = engine_of(spark, d, graph).paths(p, [s]).filter(F.col("vid") != F.col("source"))
        legal = F.forall(F.sequence(F.lit(1), F.size("path") - 1), lambda i: (F.get("path", i - 1)["end"] <= F.get("path", i)["start"]) & (F.get("path", i - 1)["dst"] == F.get("path", i)["src"]))
        first, last = F.get("path", F.lit(0)), F.element_at("path", -1)
        total = {"shortest": F.aggregate("path", F.lit(0).cast("long"), lambda a, x: a + x["weight"]), "fastest": last["end"] - first["start"]}[p.name]
        return paths.select("source", "vid", total.alias(p.column), (F.when(F.size("path") > 1, legal).otherwise(True) & (first["src"] == F.col("source")) & (last["dst"] == F.col("vid"))).alias("legal"))

    return q


for p in (SHORTEST, FASTEST):
    add(f"q_path_{p.name}_trade", _path_cost(p, "trade"), f"SELECT *, true AS legal FROM ({oracle.answers('trade', p.name)})")
add("q_path_cost_trade_one_task", lambda spark, d: (lambda e, s: apps.shortest_paths(legs.of_edges(e), [s]).filter(F.col("vid") != F.col("source")).select("source", "vid", "dist"))(*edges_of(spark, d, "trade")), oracle.answers("trade", "shortest"))


def _counters(spark: SparkSession, d: str) -> DataFrame:
    """Work of the methods for shortest paths on web."""
    e, s = edges_of(spark, d, "web")
    ways, dag, big = legs.of_edges(e), condense.condense(e).edges, condense.expand(e).edges
    parts = {
        "scan": kernel.counted(dag, SHORTEST, [s], "run_dag"),
        "scan_expanded": kernel.counted(big, SHORTEST, [s], "run_dag"),
        "scan_edges": kernel.counted(ways, SHORTEST, [s]),
        "scan_parallel": levels.counted(dag, SHORTEST, [s]),
        "time_list": timelist.counted(ways, SHORTEST, s),
        "bfs_reach": dag_search.counted(big, "bfs_reach", s),
        "dijkstra": dag_search.counted(big, "dijkstra", s),
        "astar": dag_search.counted(big, "astar", s),
        "astar_condensed": dag_search.counted(dag, "astar", s),
        "bellman_ford": dag_search.counted(dag, "bellman_ford", s),
        "grid": engines.counted(dag, s).select("metric", F.col("value").cast("long").alias("value")),
        "abstraction": engines.counted(dag, s, 4, 0.1).select("metric", F.col("value").cast("long").alias("value")),
    }
    out = None
    for k, v in parts.items():
        v = v.withColumn("method", F.lit(k)).select("method", "metric", "value")
        out = v if out is None else out.unionByName(v)
    return out


add("q_update_counts_web", _counters)


def _single_update(spark: SparkSession, d: str) -> DataFrame:
    """What an edge of web costs by each method: counters of runs with it less those of runs without it.

    It is the first edge, in order of start, that leaves a vertex after an arrival there; the source is where that arrival is from.
    """
    e = storage.saved(GRAPHS["web"](spark, d))
    come = e.groupBy(F.col("dst").alias("vid")).agg(F.min(F.struct("end", F.col("src").alias("source"))).alias("first"))
    led = e.join(come, (F.col("src") == F.col("vid")) & (F.col("start") >= F.col("first.end")))
    start, end, src, dst, weight, source = led.agg(F.min(F.struct("start", "end", "src", "dst", "weight", "first.source"))).first()[0]
    return measure.edge_cost(e, (src, dst, start, end, weight), source)


add("q_single_update_web", _single_update)


def _io_model(spark: SparkSession, d: str) -> DataFrame:
    """Seconds that the model predicts with measured rounds and active shares and measured speeds of disk and scan, beside the time taken."""
    e, s = edges_of(spark, d, "web")
    dag = storage.saved(condense.condense(e).edges)
    return measure.io_compared(dag, s)


add("q_io_model", _io_model)


def _stream(spark: SparkSession, d: str) -> DataFrame:
    """Events replayed in four micro-batches; the last state answers like a scan of all."""
    e, s = edges_of(spark, d, "events")
    return others(scan_stream(spark, e, SHORTEST, [s]).answers(), SHORTEST)


add("q_stream_shortest_events", _stream, oracle.answers("events", "shortest"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shortest paths on trade: condense, cut into time blocks, scan block by block."""
    e, s = edges_of(spark, sf_dir, "trade")
    return others(Engine.transform(e, 2).answers(SHORTEST, [s], None, "blocks"), SHORTEST)
