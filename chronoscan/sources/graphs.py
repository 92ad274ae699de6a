"""Temporal graphs over the given tables. An edge is (src, dst, start, end, weight), all BIGINT, with start < end."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGE = T.StructType([T.StructField(n, T.LongType()) for n in ("src", "dst", "start", "end", "weight")])
COLUMNS = tuple(EDGE.names)

#: Closed windows [lo, hi] of the queries that ask for one: an edge counts if lo <= start and end <= hi. All others take whole graphs.
WINDOWS: dict[str, tuple[int, int]] = {"hub": (1500, 1530), "trade": (1500, 1800), "events": (1704067200000000, 1704067200000000 + 7 * 86400 * 1000000), "part": (0, 200), "web": (300, 500)}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def day(c: str) -> Column:
    return F.datediff(F.col(c).cast("date"), F.lit("1992-01-01").cast("date")).cast("long")


def cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("long")


def hub(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shipments between nations: few vertices, very many edges."""
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_linenumber", "l_extendedprice", "l_shipdate")
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    s = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    j = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return j.select(F.col("s_nationkey").cast("long").alias("src"), F.col("c_nationkey").cast("long").alias("dst"), day("l_shipdate").alias("start"), (day("l_shipdate") + F.col("l_linenumber")).cast("long").alias("end"), cents("l_extendedprice").alias("weight"))


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Goods from suppliers (odd) to customers (even), and orders the other way."""
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_linenumber", "l_extendedprice", "l_shipdate")
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    j = li.join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    supplier, customer, day_, cost = 2 * F.col("l_suppkey") + 1, 2 * F.col("o_custkey"), day("l_shipdate"), cents("l_extendedprice")
    ends = {"goods": (supplier, customer, day_, day_ + F.col("l_linenumber"), cost), "orders": (customer, supplier, day("o_orderdate"), day("o_orderdate") + 1 + (F.col("l_orderkey") + F.col("l_linenumber")) % 3, F.call_function("div", cost, F.lit(10)))}
    both = F.array(*[F.struct(*[x.cast("long").alias(n) for n, x in zip(COLUMNS, e, strict=True)]) for e in ends.values()])
    return j.select(F.inline(both))  # one join for both directions


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contacts of users: props names the other side."""
    return event_edges(table(spark, sf_dir, "events"))


def event_edges(e: DataFrame) -> DataFrame:
    start = F.unix_micros(F.col("ts").cast("timestamp"))
    k = F.from_json("props", "k BIGINT")["k"]
    return e.select(F.col("user_id").alias("src"), k.alias("dst"), start.alias("start"), (start + 60_000_000 * (1 + F.col("event_id") % 30)).alias("end"), cents("value").alias("weight"))


def part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A static graph whose times are arithmetic hashes of its keys."""
    n = table(spark, sf_dir, "part").count()
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity")
    start = (7919 * F.col("l_orderkey") + 104729 * F.col("l_linenumber") + 31 * F.col("l_partkey")) % 1000
    dst = (31 * F.col("l_partkey") + 17 * F.col("l_suppkey") + F.col("l_linenumber")) % n
    return li.select(F.col("l_partkey").alias("src"), dst.cast("long").alias("dst"), start.cast("long").alias("start"), (start + 1 + F.col("l_suppkey") % 5).cast("long").alias("end"), F.round("l_quantity").cast("long").alias("weight"))


def web(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links of pages with hashed targets and times."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    n = pages.count()
    hex8 = lambda h, at: F.conv(F.substring(h, at, 8), 16, 10).cast("long")
    p = pages.select("page_id", "url", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("href"))
    p = p.withColumns({"h": F.md5("href"), "g": F.md5(F.concat("url", "href"))})
    start = hex8("g", 1) % 1000
    return p.select(F.col("page_id").alias("src"), (hex8("h", 1) % n).alias("dst"), start.alias("start"), (start + 1 + hex8("h", 9) % 5).alias("end"), F.length("href").cast("long").alias("weight"))


GRAPHS: dict[str, Callable[[SparkSession, str], DataFrame]] = {"hub": hub, "trade": trade, "events": events, "part": part, "web": web}

#: Small graphs from worked examples; vertices are a=1, b=2, c=3, d=4, ...
FIGURES: dict[str, list[tuple[int, int, int, int, int]]] = {
    "chain": [(1, 2, 1, 2, 1), (2, 3, 3, 4, 1), (3, 1, 5, 6, 1)],
    "return": [(1, 2, 1, 3, 1), (1, 3, 1, 5, 1), (3, 1, 5, 6, 1), (1, 4, 6, 8, 1)],
    "antichains": [(1, 3, 1, 2, 1), (1, 4, 1, 3, 1), (2, 3, 1, 2, 1), (2, 5, 1, 3, 1), (3, 6, 4, 5, 1), (3, 7, 4, 6, 1), (4, 6, 4, 5, 1), (5, 7, 4, 6, 1)],
    "merge": [(9, 2, 0, 1, 1), (9, 2, 2, 3, 1), (2, 8, 2, 4, 1), (2, 8, 4, 5, 1), (2, 8, 5, 6, 1)],
    "ties": [(1, 2, 3, 5, 1), (2, 3, 5, 6, 1)],
    "durations": [(1, 2, 1, 2, 1), (1, 2, 3, 9, 1), (2, 3, 10, 11, 1)],
}


def figure(spark: SparkSession, name: str) -> DataFrame:
    return spark.createDataFrame(FIGURES[name], EDGE)


def normalize(df: DataFrame, src: str = "src", dst: str = "dst", start: str = "start", end: str = "end", weight: str | None = "weight") -> DataFrame:
    """An edge table from columns of any names; timestamps become microseconds, dates days, absent weights 1."""

    def time(c: str) -> Column:
        kind = df.schema[c].dataType
        if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
            return F.unix_micros(F.col(c).cast("timestamp"))
        if isinstance(kind, T.DateType):
            return F.unix_date(c).cast("long")
        return F.col(c).cast("long")

    return df.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"), time(start).alias("start"), time(end).alias("end"), (F.col(weight) if weight else F.lit(1)).cast("long").alias("weight"))


def validate(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(legal edges, rejected edges with `reason`): nulls and edges that do not end after they start are rejected."""
    reason = F.when(F.greatest(*[F.col(c).isNull().cast("int") for c in COLUMNS]) == 1, "null").when(F.col("start") >= F.col("end"), "not after its start")
    judged = edges.withColumn("reason", reason)
    return judged.filter("reason IS NULL").drop("reason"), judged.filter("reason IS NOT NULL")


def windowed(edges: DataFrame, window: tuple[int, int] | None) -> DataFrame:
    return edges if window is None else edges.filter((F.col("start") >= window[0]) & (F.col("end") <= window[1]))


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("vid")).union(edges.select("dst")).distinct()


def smallest_source(edges: DataFrame) -> int:
    """The least vertex that has a departure; one number comes to the driver."""
    return edges.agg(F.min("src")).first()[0]


def sampled_sources(edges: DataFrame, n: int = 100) -> DataFrame:
    """`n` departure vertices in the order of a hash: the same ones at every run."""
    return edges.select(F.col("src").alias("source")).distinct().orderBy(F.xxhash64("source"), "source").limit(n)


def with_eid(edges: DataFrame, ranges: int | None = None) -> DataFrame:
    """`eid`: place in the order (start, end, src, dst, weight), numbered range by range; only range sizes meet in one place."""
    from chronoscan.storage import saved

    n = ranges or int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    order = ["start", "end", "src", "dst", "weight"]
    parts = saved(edges.repartitionByRange(n, *order).withColumn("part", F.spark_partition_id()))
    sizes = parts.groupBy("part").agg(F.count("*").alias("n"))
    before = sizes.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    within = F.row_number().over(Window.partitionBy("part").orderBy(*order)) - 1
    return parts.withColumn("within", within).join(F.broadcast(before), "part").select((F.col("before") + F.col("within")).alias("eid"), *COLUMNS)
