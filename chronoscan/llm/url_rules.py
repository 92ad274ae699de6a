"""URL rules by a sort-merge sweep over reversed-host keys.

A host's key lists its labels from the right, each followed by a dot: a host and all its subdomains are then one interval
of keys, and intervals of rules nest. Hosts and interval ends are dealt out by key range and sorted; a sweep carries the
stack of rules that are open at each key. As nested intervals make the stack after each end a function of that end, the
stack travels with the end and the sweep is one running `last`; the ends before a range are handed to it from the ranges
before. The path picks the longest rule of the stack that fits.

Skew: only distinct hosts are swept, so a hot host is one row; urls then look their host's stack up in a join that Spark
may split. Edge cases: null or a url without `://` has empty host and path; no rule fits it; of equal rules, block wins.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import partitions, written

RULE = "host string, path string, verdict string"


def ascii_lower_all(c: Column) -> Column:
    return F.translate(c, string.ascii_uppercase, string.ascii_lowercase)


def host(url: Column) -> Column:
    return F.coalesce(ascii_lower_all(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)), F.lit(""))


def path(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def key(host_: Column) -> Column:
    """Labels from the right, each with a dot behind it."""
    return F.concat(F.array_join(F.reverse(F.split(host_, r"\.")), "."), F.lit("."))


def stacks(spark: SparkSession, rules: list[tuple[str, str, str]]) -> DataFrame:
    """(key, kind, stack): what is open from each interval end on. kind 0 ends an interval, 1 starts one."""
    r = spark.createDataFrame(rules, RULE).select(ascii_lower_all(F.col("host")).alias("host"), "path", "verdict")
    r = r.withColumn("path", F.when(F.col("path").startswith("/") | (F.col("path") == ""), F.col("path")).otherwise(F.concat(F.lit("/"), "path")))
    r = r.groupBy("host", "path").agg(F.max("verdict").alias("verdict"))  # 'block' > 'allow'
    named = F.concat("host", F.when(F.col("path") == "", "/").otherwise(F.col("path")))
    own = r.groupBy(key(F.col("host")).alias("of")).agg(F.collect_list(F.struct((-F.length("host") - F.length("path")).alias("rank"), (-F.length("host")).alias("host_rank"), "path", named.alias("rule"), "verdict")).alias("own"))
    labels = F.split("of", r"\.")
    above = own.select("of", F.explode(F.transform(F.sequence(F.lit(1), F.size(labels) - 1), lambda n: F.concat(F.array_join(F.slice(labels, 1, n), "."), F.lit(".")))).alias("up"))
    open_ = above.join(own.select(F.col("of").alias("up"), F.col("own").alias("held")), "up")
    starts = open_.groupBy("of").agg(F.array_sort(F.flatten(F.collect_list("held"))).alias("stack"))
    parents = open_.filter("up <> of").groupBy("of").agg(F.array_sort(F.flatten(F.collect_list("held"))).alias("parent"))
    ends = own.join(parents, "of", "left").select(F.concat(F.expr("substring(of, 1, length(of) - 1)"), F.lit("/")).alias("key"), F.lit(0).alias("kind"), F.coalesce("parent", F.expr("slice(own, 1, 0)")).alias("stack"))
    return starts.select(F.col("of").alias("key"), F.lit(1).alias("kind"), "stack").unionByName(ends)


def sweep(hosts: DataFrame, ends: DataFrame) -> DataFrame:
    """(host, stack): hosts met in key order with the interval ends."""
    rows = hosts.select(key(F.col("host")).alias("key"), F.lit(2).alias("kind"), F.lit(None).cast(ends.schema["stack"].dataType).alias("stack"), "host")
    rows = rows.unionByName(ends.withColumn("host", F.lit(None).cast("string")))
    rows = written(rows.repartitionByRange(partitions(hosts.sparkSession), "key", "kind").withColumn("part", F.spark_partition_id()))
    tails = rows.filter("kind < 2").groupBy("part").agg(F.max_by("stack", F.struct("key", "kind")).alias("tail"))
    before = rows.groupBy("part").agg(F.lit(1).alias("x")).join(tails, "part", "left").select("part", F.last("tail", ignorenulls=True).over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)).alias("carried"))
    order = Window.partitionBy("part").orderBy("key", "kind").rowsBetween(Window.unboundedPreceding, 0)
    swept = rows.withColumn("stack", F.last("stack", ignorenulls=True).over(order)).filter("kind = 2")
    return swept.join(before, "part").select("host", F.coalesce("stack", "carried").alias("stack"))


def judged(pages: DataFrame, rules: list[tuple[str, str, str]], default: str = "allow") -> DataFrame:
    """(page_id, url, host, path, rule, verdict) of every page."""
    p = pages.select("page_id", "url", host(F.col("url")).alias("host"), path(F.col("url")).alias("path"))
    found = sweep(p.select("host").distinct(), stacks(pages.sparkSession, rules)).filter(F.size("stack") > 0).withColumnRenamed("host", "swept")
    both = p.join(found, F.col("host") == F.col("swept"), "left")
    best = F.get(F.filter("stack", lambda r: F.col("path").startswith(r["path"])), F.lit(0))
    both = both.withColumn("best", best)
    return both.select("page_id", "url", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict"))
