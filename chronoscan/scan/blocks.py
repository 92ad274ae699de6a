"""Out-of-core scans: time blocks in order, each read once, the vertex state carried on as a table.

State after a block holds one matured label for each (source, vid) and the arrivals that are still to come. The next block
is read ahead by a thread while one is computed. The number of blocks follows from the bytes that one may hold. For few
sources a block of up to `STREAM_LEGS` legs streams through one task, which meets each leg once; larger ones go by hop rounds.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..algebra import PathProblem
from ..storage import dropped, folder, saved
from . import rounds, stream
from .legs import windowed

#: Bytes of a leg in memory; the most that a block may hold; legs of a block that one range of a timeline holds.
LEG_BYTES, BLOCK_BYTES, PART_EDGES = 64, 64 << 30, 4_000_000
#: Legs of a block that one task streams; sources up to which it does.
STREAM_LEGS, STREAM_SOURCES = 100_000_000, 4


@dataclass(frozen=True)
class Layout:
    """Legs as Parquet by block_id, sorted by departure; the manifest has a row a block."""

    spark: SparkSession
    path: str
    manifest: tuple[dict, ...]
    schema: str = "src long, dep long, dst long, arr long, start long, end long, weight long, block_id int"

    def legs(self, first: int = 0, last: int | None = None) -> DataFrame:
        """Blocks first..last; the bounds are literals, so other blocks' folders are not listed in the scan."""
        upper = len(self.manifest) - 1 if last is None else last
        return self.spark.read.schema(self.schema).parquet(self.path).filter((F.col("block_id") >= first) & (F.col("block_id") <= upper))

    def touched(self, window: tuple[int, int] | None) -> list[dict]:
        if window is None:
            return list(self.manifest)
        return [b for b in self.manifest if b["max_start"] >= window[0] and b["min_end"] <= window[1]]


def planned(edges: int, block_bytes: int = BLOCK_BYTES) -> int:
    """How many blocks hold `edges` legs if none is to be larger than `block_bytes` in memory."""
    return max(1, -(-edges * LEG_BYTES // block_bytes))


def cuts(legs: DataFrame, blocks: int) -> list[int]:
    """Departure keys at which blocks 1, 2, ... begin: quantiles of the legs, so one far-off key makes no large block."""
    if blocks <= 1:
        return []
    shares = [i / blocks for i in range(1, blocks)]
    found, low = legs.agg(F.percentile_approx("dep", shares, 100 * blocks), F.min("dep")).first()
    return sorted({c for c in found or [] if c > low})


def write(legs: DataFrame, blocks: int | None = None, path: str | None = None, block_bytes: int = BLOCK_BYTES) -> Layout:
    """Cut by departure key, ordered within each block; equal keys are never split. Blocks are sized to memory unless their number is given."""
    spark = legs.sparkSession
    path = path or folder(spark)
    legs = saved(legs)  # the quantiles, the ranges and the blocks read it in turn
    starts = cuts(legs, planned(legs.count(), block_bytes) if blocks is None else blocks)
    block = F.size(F.filter(F.array(*[F.lit(c).cast("long") for c in starts]), lambda c: c <= F.col("dep"))) if starts else F.lit(0)
    placed = legs.withColumn("block_id", block)
    placed.repartitionByRange("block_id", "dep", "src").sortWithinPartitions("block_id", "dep", "src").write.partitionBy("block_id").parquet(path)
    dropped(legs)
    back = spark.read.schema(Layout.schema).parquet(path)
    stats = back.groupBy("block_id").agg(F.min("dep").alias("min_dep"), F.max("dep").alias("max_dep"), F.min("start").alias("min_start"), F.max("start").alias("max_start"), F.min("end").alias("min_end"), F.max("end").alias("max_end"), F.min(F.col("end") - F.col("start")).alias("min_duration"), F.min("weight").alias("min_weight"), F.count("*").alias("edges"))
    return Layout(spark, path, tuple(r.asDict() for r in stats.orderBy("block_id").collect()))


def scan(layout: Layout, p: PathProblem, sources: list[int], window: tuple[int, int] | None = None, targets: set[int] | None = None) -> tuple[DataFrame, dict[str, int]]:
    """((source, vid, answer), counters). With `targets`, blocks that cannot change their answers are not read.

    State and answers are one saved table each, rewritten block by block, so plans do not grow with the number of blocks.
    """
    spark = layout.spark
    table = rounds.source_table(spark, sources, p.best == "or")
    todo = layout.touched(window)
    if targets and todo:
        todo = [b for b in todo if b["block_id"] <= last_into(layout, targets, window)]
    count = {"blocks": 0, "rounds": 0, "edges": 0}
    state = out = None
    streams = lambda b: p.best != "or" and len(sources) <= STREAM_SOURCES and b["edges"] <= STREAM_LEGS
    with ThreadPoolExecutor(1) as ahead:

        def load(b: dict):
            legs = windowed(layout.legs(b["block_id"], b["block_id"]), window).select(*rounds.leg_columns(p))
            if streams(b):
                return legs, ahead.submit((lambda: b["edges"]) if window is None else legs.count)
            return legs.persist(), ahead.submit(legs.count)

        coming = load(todo[0]) if todo else None
        for i, b in enumerate(todo):
            (legs, ready), coming = coming, load(todo[i + 1]) if i + 1 < len(todo) else None
            edges = ready.result()
            count["edges"] += edges
            end = todo[i + 1]["min_dep"] if i + 1 < len(todo) else None
            if streams(b):
                fresh = known = saved(stream.block(legs, state, p, sources))
                n = 1
            else:
                inside = rounds.Cuts.between(b["min_dep"], b["max_dep"], 1 + edges // PART_EDGES)
                fresh = saved(rounds.merged([x for x in (state, rounds.departures(legs, p, table)) if x is not None], p))
                known, n = rounds.fixpoint(legs, fresh, fresh, p, cuts=inside)
                legs.unpersist()
            count["blocks"] += 1
            count["rounds"] += n
            was, now = (out, state), rounds.answers(known.filter("value IS NOT NULL"), p)
            out = saved(now if out is None else folded(out.unionByName(now), p))
            state = carried(known, end, p)
            dropped(*was, *((fresh, known) if known is not fresh else (known,)))
            if targets and end is not None and settled(out, state, targets, p, end, todo[i + 1 :], sources):
                if coming:
                    coming[1].result()
                    coming[0].unpersist()
                break
    if out is None:
        return spark.createDataFrame([], f"source long, vid long, {p.column} long"), count
    return out, count


def folded(answers: DataFrame, p: PathProblem) -> DataFrame:
    return answers.groupBy("source", "vid").agg(rounds.AGGREGATES[p.answer_best](p.column).alias(p.column))


def carried(known: DataFrame, end: int | None, p: PathProblem) -> DataFrame | None:
    """State for the blocks from departure key `end` on: one matured label a vertex, and what is still to come."""
    if end is None:
        return None
    key = F.when(F.col("key") < end, F.lit(end)).otherwise(F.col("key"))
    return saved(rounds.best_of(known.filter("key IS NOT NULL AND label IS NOT NULL").withColumn("key", key), p))


def last_into(layout: Layout, targets: set[int], window: tuple[int, int] | None) -> int:
    """The last block with a leg into a target; none behind it can change an answer."""
    into = windowed(layout.legs(), window).filter(F.col("dst").isin(list(targets)))
    last = into.agg(F.max("block_id")).first()[0]
    return -1 if last is None else last


def settled(out: DataFrame, state: DataFrame, targets: set[int], p: PathProblem, end: int, later: list[dict], sources: list[int]) -> bool:
    """Whether no later block can improve any target: by its arrival, its duration, or the least that a further leg must cost."""
    hits = out.filter(F.col("vid").isin(list(targets))).agg(F.count("*"), F.max(p.column)).first()
    if hits[0] < len(sources) * len(targets):
        return False
    if p.name in ("reach", "earliest", "fastest"):
        return {"reach": True, "earliest": hits[1] <= end, "fastest": hits[1] <= min(b["min_duration"] for b in later)}[p.name]
    if p.name == "shortest":  # a further leg starts from a label that is known, or anew from the source with 0
        least, step = state.agg(F.min("label")).first()[0], min(b["min_weight"] for b in later)
        return step >= 0 and hits[1] <= min(0 if least is None else least, 0) + step
    return False


def csr(legs: DataFrame) -> DataFrame:
    """(src, dep, degree, neighbours): a row for each departure node, its legs in order; expired legs of a vertex are other rows."""
    leg = F.struct("arr", "dst", "start", "end", "weight")
    return legs.groupBy("src", "dep").agg(F.count("*").alias("degree"), F.array_sort(F.collect_list(leg)).alias("neighbours"))


def from_csr(rows: DataFrame) -> DataFrame:
    """Legs again, for scans that go vertex by vertex."""
    return rows.select("src", "dep", F.explode("neighbours").alias("x")).select("src", "dep", "x.dst", "x.arr", "x.start", "x.end", "x.weight")


def dense_ids(nodes: DataFrame, vid: str = "vid", time: str = "h_time", method: str = "grouping") -> DataFrame:
    """(vid, time, id): nodes as integers 0, 1, ..., by vertex, then time.

    'grouping' counts the nodes of each vertex, adds the counts up range by range, and numbers within a vertex, where
    times come in order; 'sort' orders all nodes by both keys.
    """
    spark = nodes.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    keys = [vid] if method == "grouping" else [vid, time]
    base = nodes.groupBy(vid).agg(F.count("*").alias("n")) if method == "grouping" else nodes.select(vid, time, F.lit(1).alias("n"))
    parts = saved(base.repartitionByRange(n, *keys).withColumn("part", F.spark_partition_id()))
    sums = parts.groupBy("part").agg(F.sum("n").alias("all"))
    before = sums.select("part", (F.sum("all").over(Window.orderBy("part")) - F.col("all")).alias("before"))
    offset = F.sum("n").over(Window.partitionBy("part").orderBy(*keys)) - F.col("n")
    placed = parts.withColumn("offset", offset).join(F.broadcast(before), "part").select(*keys, (F.col("offset") + F.col("before")).alias("first"))
    if method == "sort":
        return placed.select(vid, time, F.col("first").cast("long").alias("id"))
    within = F.row_number().over(Window.partitionBy(vid).orderBy(time)) - 1
    return nodes.select(vid, time).withColumn("within", within).join(placed, vid).select(vid, time, (F.col("first") + F.col("within")).cast("long").alias("id"))
