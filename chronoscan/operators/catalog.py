"""A query for each operator that a user of temporal graphs needs around the path methods, with its SQL.

All run over whole tables and graphs; times are days and weights cents, so results are exact.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import oracle
from ..condense import instances
from ..sources.graphs import GRAPHS, table, vertices

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}


def op(name: str, sql: str | None):
    def keep(fn: Callable[[SparkSession, str], DataFrame]):
        QUERIES[f"q_op_{name}"] = fn
        if sql:
            ORACLE[f"q_op_{name}"] = sql
        return fn

    return keep


def all_edges(spark: SparkSession, d: str, graph: str) -> DataFrame:
    return GRAPHS[graph](spark, d)


HUB = f"WITH {oracle.edges('hub')} "
TRADE = f"WITH {oracle.edges('trade')} "


@op("projection_filter", "SELECT o_orderkey, o_custkey, datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS day, CAST(round(o_totalprice * 100) AS BIGINT) AS cents FROM orders WHERE o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_totalprice > 1000")
def projection_filter(spark, d):
    o = table(spark, d, "orders").filter(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & (F.col("o_totalprice") > 1000))
    return o.select("o_orderkey", "o_custkey", F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).cast("long").alias("day"), F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))


@op("broadcast_join", HUB + "SELECT n_name AS name, r_name AS region, count(*) AS edges FROM e JOIN nation ON n_nationkey = src JOIN region ON r_regionkey = n_regionkey GROUP BY ALL")
def broadcast_join(spark, d):
    n, r = table(spark, d, "nation"), table(spark, d, "region")  # 25 and 5 rows at every scale
    j = all_edges(spark, d, "hub").join(F.broadcast(n), F.col("src") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy(F.col("n_name").alias("name"), F.col("r_name").alias("region")).agg(F.count("*").alias("edges"))


_DEGREE = "a AS (SELECT src AS vid, count(*) AS d_out FROM e GROUP BY src), b AS (SELECT dst AS vid, count(*) AS d_in FROM e GROUP BY dst) "


def _degrees(e: DataFrame) -> tuple[DataFrame, DataFrame]:
    return e.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("d_out")), e.groupBy(F.col("dst").alias("vid")).agg(F.count("*").alias("d_in"))


@op("merge_join", TRADE.rstrip() + ", " + _DEGREE + "SELECT vid, d_out, d_in FROM a JOIN b USING (vid)")
def merge_join(spark, d):
    a, b = _degrees(all_edges(spark, d, "trade"))
    return a.hint("merge").join(b, "vid")


@op("shuffle_hash_join", TRADE.rstrip() + ", " + _DEGREE + "SELECT vid, d_out, d_in FROM a JOIN b USING (vid) WHERE d_out > d_in")
def shuffle_hash_join(spark, d):
    a, b = _degrees(all_edges(spark, d, "trade"))
    return a.hint("shuffle_hash").join(b, "vid").filter("d_out > d_in")


@op("full_outer_join", TRADE.rstrip() + ", " + _DEGREE + "SELECT vid, coalesce(d_out, 0) AS d_out, coalesce(d_in, 0) AS d_in FROM a FULL JOIN b USING (vid)")
def full_outer_join(spark, d):
    a, b = _degrees(all_edges(spark, d, "trade"))
    return a.join(b, "vid", "full").fillna(0)


@op("left_outer_join", TRADE + "SELECT c_custkey, d_out FROM customer LEFT JOIN (SELECT src, count(*) AS d_out FROM e GROUP BY src) ON src = 2 * c_custkey")
def left_outer_join(spark, d):
    a, _ = _degrees(all_edges(spark, d, "trade"))
    return table(spark, d, "customer").join(a, F.col("vid") == 2 * F.col("c_custkey"), "left").select("c_custkey", "d_out")


@op("semi_join", TRADE + "SELECT e.* FROM e JOIN (SELECT DISTINCT dst AS v FROM e) ON src = v")
def semi_join(spark, d):
    e = all_edges(spark, d, "trade")
    return e.join(e.select(F.col("dst").alias("v")).distinct(), F.col("src") == F.col("v"), "left_semi")


@op("anti_join", TRADE + "SELECT DISTINCT dst AS vid FROM e WHERE dst NOT IN (SELECT src FROM e)")
def anti_join(spark, d):
    e = all_edges(spark, d, "trade")
    return e.select(F.col("dst").alias("vid")).distinct().join(e.select(F.col("src").alias("vid")).distinct(), "vid", "left_anti")


@op("theta_join", f"WITH {oracle.edges('part')} " + 'SELECT a.src, a.dst AS via, b.dst, count(*) AS ways, min(a.weight + b.weight) AS least FROM e a JOIN e b ON a.dst = b.src AND a."end" <= b.start GROUP BY ALL')
def theta_join(spark, d):
    e = all_edges(spark, d, "part")
    a, b = e.alias("a"), e.alias("b")
    j = a.join(b, (F.col("a.dst") == F.col("b.src")) & (F.col("a.end") <= F.col("b.start")))
    return j.groupBy(F.col("a.src").alias("src"), F.col("a.dst").alias("via"), F.col("b.dst").alias("dst")).agg(F.count("*").alias("ways"), F.min(F.col("a.weight") + F.col("b.weight")).alias("least"))


@op("range_join", TRADE + 'SELECT a.src, a.dst AS via, b.dst, a."end" AS arrived, b.start AS left FROM e a JOIN e b ON a.dst = b.src AND b.start BETWEEN a."end" AND a."end" + 2')
def range_join(spark, d):
    """Transfers of at most 2 days: bucketed by time, so that it is an equi-join on (vertex, bucket)."""
    e, wait = all_edges(spark, d, "trade"), 2
    a = e.select("src", F.col("dst").alias("via"), F.col("end").alias("arrived"), F.explode(F.array(*[F.expr(f"end div {wait + 1}") + i for i in (0, 1)])).alias("bucket"))
    b = e.select(F.col("src").alias("via"), "dst", F.col("start").alias("left"), F.expr(f"start div {wait + 1}").alias("bucket"))
    return a.join(b, ["via", "bucket"]).filter(F.col("left").between(F.col("arrived"), F.col("arrived") + wait)).select("src", "via", "dst", "arrived", "left")


@op("asof_join", TRADE.rstrip() + ', i AS (SELECT DISTINCT dst AS vid, "end" AS t FROM e) SELECT vid, t, min(start) AS departs FROM i LEFT JOIN e ON src = vid AND start >= t GROUP BY vid, t')
def asof_join(spark, d):
    """The next departure at or after each arrival, by one sort of both."""
    i = instances(all_edges(spark, d, "trade"))
    after = F.first(F.when(F.col("kind") == 1, F.col("time")), ignorenulls=True).over(Window.partitionBy("vid").orderBy("time", "kind").rowsBetween(0, Window.unboundedFollowing))
    return i.withColumn("departs", after).filter("kind = 0").select("vid", F.col("time").alias("t"), "departs")


@op("lateral_top", HUB + "SELECT src, dst, weight FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY weight, dst, start, \"end\") AS k FROM e) WHERE k <= 2")
def lateral_top(spark, d):
    w = Window.partitionBy("src").orderBy("weight", "dst", "start", "end")
    return all_edges(spark, d, "hub").withColumn("k", F.row_number().over(w)).filter("k <= 2").select("src", "dst", "weight")


@op("aggregates", TRADE + "SELECT src, count(*) AS n, min(weight) AS least, max(weight) AS most, CAST(sum(weight) AS BIGINT) AS total, count(DISTINCT dst) AS targets, bit_or(dst) AS bits, bool_or(weight > 5000000) AS heavy FROM e GROUP BY src")
def aggregates(spark, d):
    return all_edges(spark, d, "trade").groupBy("src").agg(F.count("*").alias("n"), F.min("weight").alias("least"), F.max("weight").alias("most"), F.sum("weight").alias("total"), F.countDistinct("dst").alias("targets"), F.bit_or("dst").alias("bits"), F.bool_or(F.col("weight") > 5000000).alias("heavy"))


@op("min_by", HUB + 'SELECT dst, arg_min(src, ROW(weight, src, start)) AS src, min(weight) AS weight FROM e GROUP BY dst')
def min_by(spark, d):
    return all_edges(spark, d, "hub").groupBy("dst").agg(F.min_by("src", F.struct("weight", "src", "start")).alias("src"), F.min("weight").alias("weight"))


@op("approximate", None)
def approximate(spark, d):
    return all_edges(spark, d, "trade").agg(F.approx_count_distinct("dst").alias("targets"), F.percentile_approx("weight", 0.5).alias("median"))


_GROUPS = " FROM e JOIN nation ON n_nationkey = src "


@op("cube", HUB + "SELECT n_regionkey AS region, start % 3 AS phase, count(*) AS n" + _GROUPS + "GROUP BY CUBE (n_regionkey, start % 3)")
def cube(spark, d):
    j = all_edges(spark, d, "hub").join(F.broadcast(table(spark, d, "nation")), F.col("src") == F.col("n_nationkey"))
    return j.select(F.col("n_regionkey").alias("region"), (F.col("start") % 3).alias("phase")).cube("region", "phase").agg(F.count("*").alias("n"))


@op("rollup", HUB + "SELECT n_regionkey AS region, src, count(*) AS n" + _GROUPS + "GROUP BY ROLLUP (n_regionkey, src)")
def rollup(spark, d):
    j = all_edges(spark, d, "hub").join(F.broadcast(table(spark, d, "nation")), F.col("src") == F.col("n_nationkey"))
    return j.select(F.col("n_regionkey").alias("region"), "src").rollup("region", "src").agg(F.count("*").alias("n"))


@op("pivot", "SELECT l_returnflag AS flag, count(*) FILTER (l_linestatus = 'F') AS F, count(*) FILTER (l_linestatus = 'O') AS O FROM lineitem GROUP BY l_returnflag")
def pivot(spark, d):
    return table(spark, d, "lineitem").groupBy(F.col("l_returnflag").alias("flag")).pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).fillna(0)


@op("unpivot", HUB + "SELECT src, 'least' AS metric, min(weight) AS value FROM e GROUP BY src UNION ALL SELECT src, 'most', max(weight) FROM e GROUP BY src")
def unpivot(spark, d):
    a = all_edges(spark, d, "hub").groupBy("src").agg(F.min("weight").alias("least"), F.max("weight").alias("most"))
    return a.unpivot("src", ["least", "most"], "metric", "value")


@op("collect_list", HUB + "SELECT src, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS targets FROM (SELECT DISTINCT src, dst FROM e) GROUP BY src")
def collect_list(spark, d):
    return all_edges(spark, d, "hub").groupBy("src").agg(F.array_join(F.array_sort(F.collect_set("dst")).cast("array<string>"), ",").alias("targets"))


@op("window_ranks", HUB + 'SELECT src, start, "end", dst, weight, row_number() OVER w AS a, rank() OVER v AS b, dense_rank() OVER v AS c, ntile(4) OVER w AS n FROM e WINDOW w AS (PARTITION BY src ORDER BY start, "end", dst, weight), v AS (PARTITION BY src ORDER BY start)')
def window_ranks(spark, d):
    w, v = Window.partitionBy("src").orderBy("start", "end", "dst", "weight"), Window.partitionBy("src").orderBy("start")
    return all_edges(spark, d, "hub").withColumns({"a": F.row_number().over(w).cast("long"), "b": F.rank().over(v).cast("long"), "c": F.dense_rank().over(v).cast("long"), "n": F.ntile(4).over(w).cast("long")})


@op("window_analytic", HUB + 'SELECT src, start, "end", dst, weight, lag(weight) OVER w AS before, lead(weight) OVER w AS after, first_value(weight) OVER w AS first, nth_value(weight, 2) OVER w AS second FROM e WINDOW w AS (PARTITION BY src ORDER BY start, "end", dst, weight)')
def window_analytic(spark, d):
    w = Window.partitionBy("src").orderBy("start", "end", "dst", "weight")
    return all_edges(spark, d, "hub").withColumns({"before": F.lag("weight").over(w), "after": F.lead("weight").over(w), "first": F.first("weight").over(w), "second": F.nth_value("weight", 2).over(w)})


@op("window_frames", HUB + 'SELECT src, start, "end", dst, weight, min(weight) OVER (PARTITION BY src ORDER BY start, "end", dst, weight ROWS UNBOUNDED PRECEDING) AS least, count(*) OVER (PARTITION BY src ORDER BY start RANGE BETWEEN 3 PRECEDING AND CURRENT ROW) AS recent FROM e')
def window_frames(spark, d):
    w = Window.partitionBy("src").orderBy("start", "end", "dst", "weight").rowsBetween(Window.unboundedPreceding, 0)
    return all_edges(spark, d, "hub").withColumns({"least": F.min("weight").over(w), "recent": F.count("*").over(Window.partitionBy("src").orderBy("start").rangeBetween(-3, 0))})


@op("sort_limit", TRADE + 'SELECT * FROM e ORDER BY weight, start, "end", src, dst LIMIT 50')
def sort_limit(spark, d):
    return all_edges(spark, d, "trade").orderBy("weight", "start", "end", "src", "dst").limit(50)


@op("set_ops", f"WITH {oracle.edges('trade')}, a AS (SELECT DISTINCT src AS vid FROM e), b AS (SELECT DISTINCT dst AS vid FROM e) SELECT 'both' AS what, vid FROM (SELECT vid FROM a INTERSECT SELECT vid FROM b) UNION ALL SELECT 'out only', vid FROM (SELECT vid FROM a EXCEPT SELECT vid FROM b) UNION ALL SELECT 'any', vid FROM (SELECT vid FROM a UNION SELECT vid FROM b)")
def set_ops(spark, d):
    e = all_edges(spark, d, "trade")
    a, b = e.select(F.col("src").alias("vid")), e.select(F.col("dst").alias("vid"))
    parts = {"both": a.intersect(b), "out only": a.exceptAll(a.intersectAll(a)).union(a.subtract(b)).distinct(), "any": vertices(e)}
    named = [v.select(F.lit(k).alias("what"), "vid") for k, v in parts.items()]
    return named[0].unionByName(named[1]).unionByName(named[2])


@op("string_functions", "SELECT page_id, regexp_extract(url, '://([^/]*)', 1) AS host, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS links, md5(url) AS digest, lower(substr(url, 1, 12)) AS head FROM pages")
def string_functions(spark, d):
    return table(spark, d, "pages").select("page_id", F.regexp_extract("url", "://([^/]*)", 1).alias("host"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).cast("long").alias("links"), F.md5("url").alias("digest"), F.lower(F.substring("url", 1, 12)).alias("head"))


@op("date_functions", "SELECT event_id, CAST(date_trunc('hour', ts) AS VARCHAR) AS hour, epoch_us(ts) AS us, CAST(CAST(ts AS DATE) AS VARCHAR) AS day FROM events")
def date_functions(spark, d):
    return table(spark, d, "events").select("event_id", F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH:mm:ss").alias("hour"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), F.col("ts").cast("date").cast("string").alias("day"))


@op("math_functions", "SELECT l_orderkey, l_linenumber, l_partkey, greatest(l_partkey, l_suppkey) AS high, least(l_partkey, l_suppkey) AS low, abs(l_partkey - l_suppkey) AS apart, l_partkey // 7 AS sevenths, l_partkey % 7 AS rest, l_linenumber << 3 AS shifted FROM lineitem")
def math_functions(spark, d):
    li = table(spark, d, "lineitem")
    return li.select("l_orderkey", "l_linenumber", "l_partkey", F.greatest("l_partkey", "l_suppkey").alias("high"), F.least("l_partkey", "l_suppkey").alias("low"), F.abs(F.col("l_partkey") - F.col("l_suppkey")).alias("apart"), F.expr("l_partkey div 7").alias("sevenths"), F.pmod("l_partkey", F.lit(7)).alias("rest"), F.shiftleft("l_linenumber", 3).alias("shifted"))


@op("array_functions", HUB + 'SELECT src, CAST(len(list(dst)) AS BIGINT) AS n, CAST(list_sum(list_filter(list(weight), lambda w: w > 1000000)) AS BIGINT) AS heavy, list_min(list(start)) AS first FROM e GROUP BY src')
def array_functions(spark, d):
    a = all_edges(spark, d, "hub").groupBy("src").agg(F.collect_list(F.struct("dst", "start", "weight")).alias("legs"))
    heavy = F.filter("legs", lambda x: x["weight"] > 1000000)
    total = F.aggregate(heavy, F.lit(0).cast("long"), lambda s, x: s + x["weight"])
    return a.select("src", F.size("legs").cast("long").alias("n"), F.when(F.size(heavy) > 0, total).alias("heavy"), F.array_min("legs.start").alias("first"))


@op("explode", "SELECT page_id, href FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)")
def explode(spark, d):
    return table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("href"))


@op("json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def json(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k BIGINT")["k"].alias("k"))


@op("null_logic", TRADE + "SELECT c_custkey, coalesce(n, 0) AS n, nullif(n, 1) AS not_one, n IS NOT DISTINCT FROM NULL AS unseen FROM customer LEFT JOIN (SELECT src, count(*) AS n FROM e GROUP BY src) ON src = 2 * c_custkey")
def null_logic(spark, d):
    a = all_edges(spark, d, "trade").groupBy("src").agg(F.count("*").alias("n"))
    j = table(spark, d, "customer").join(a, F.col("src") == 2 * F.col("c_custkey"), "left")
    return j.select("c_custkey", F.coalesce("n", F.lit(0)).alias("n"), F.nullif("n", F.lit(1)).alias("not_one"), F.col("n").eqNullSafe(F.lit(None)).alias("unseen"))


@op("recursion", f"WITH RECURSIVE {oracle.edges('web')}" + ', r AS (SELECT dst AS vid, "end" AS t, 1 AS hops FROM e JOIN f ON src = source UNION ALL SELECT e.dst, e."end", hops + 1 FROM r JOIN e ON src = vid AND t <= start WHERE hops < 4) SELECT vid, hops, min(t) AS arrival FROM r GROUP BY vid, hops')
def recursion(spark, d):
    """Paths of at most four hops, by a recursive query."""
    e = all_edges(spark, d, "web")
    e.createOrReplaceTempView("op_recursion_edges")
    return spark.sql("""
        WITH RECURSIVE r(vid, t, hops) AS (
          SELECT dst, end, 1 FROM op_recursion_edges WHERE src = (SELECT min(src) FROM op_recursion_edges)
          UNION ALL SELECT e.dst, e.end, hops + 1 FROM r JOIN op_recursion_edges e ON e.src = vid AND t <= e.start WHERE hops < 4)
        SELECT vid, hops, min(t) AS arrival FROM r GROUP BY vid, hops""")


@op("sampling", None)
def sampling(spark, d):
    return all_edges(spark, d, "trade").sample(0.1, seed=7)


@op("tumbling_windows", "SELECT CAST(epoch_us(ts) // 86400000000 AS BIGINT) AS day, count(*) AS n, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def tumbling_windows(spark, d):
    w = table(spark, d, "events").groupBy(F.window(F.col("ts").cast("timestamp"), "1 day")).agg(F.count("*").alias("n"), F.countDistinct("user_id").alias("users"))
    return w.select(F.expr("unix_micros(window.start) div 86400000000").alias("day"), "n", "users")


@op("session_windows", None)
def session_windows(spark, d):
    e = table(spark, d, "events").groupBy("user_id", F.session_window(F.col("ts").cast("timestamp"), "6 hours")).agg(F.count("*").alias("n"))
    return e.select("user_id", F.unix_micros("session_window.start").alias("start"), "n")
