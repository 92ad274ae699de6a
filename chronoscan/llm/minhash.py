"""Near-duplicate documents by an inverted join over signature coordinates.

A document's shingle set gets a signature of `coordinates` values, each made of `MINIMA` minima. Sets that are equal fall together first. The others are
posted under each (coordinate, value); lists are ranked by length, and each document stays only in its shortest ones: with
`matches` agreements asked for, two documents must meet outside the matches - 1 longest lists of either, which are
skipped. In a list, documents whose signatures agree often enough with its centre, the member that meets most others, are
compared with that centre on the full sets; what they differ in is kept. Only documents around one centre that this leaves
in different components are then compared with each other, exactly, by their differences to the centre; and documents far
from their list's centre by signatures and full sets. Components are spread over the confirmed links.

`matches` is the largest number that a pair at the threshold misses with probability 1e-6 at most.

Skew: a group of copies is one row; a group of near copies costs one comparison a member, not a pair each; a frequent
shingle's list is among the skipped ones. Lists are sorted by Spark, which spills. Edge cases: without words a document
has no shingle and is linked with nothing, as is one with a null doc_id; repeated rows count once; an empty table gives none.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bytes64 import Chunk, U, chunks, mix, shingles
from .common import boxed, unboxed, written
from .components import components
from .positional_index import sized

#: Minima under one coordinate: two sets agree on it with the square of their similarity, so unlike sets seldom do.
MINIMA = 2
#: Identifiers up to which the set of posted documents is broadcast (8 bytes each).
BROADCAST_IDS = 2_000_000


def multipliers(n: int) -> np.ndarray:
    return mix(np.arange(1, n + 1, dtype=U) * U(0xA0761D6478BD642F)) | U(1)


def needed_matches(coordinates: int, threshold: float, miss: float = 1e-6) -> int:
    """Agreements to ask for, so that a pair at the threshold has fewer with probability `miss` at most."""
    below, t = 0.0, 0
    while t < coordinates and (below := below + math.comb(coordinates, t) * threshold**t * (1 - threshold) ** (coordinates - t)) <= miss:
        t += 1
    return max(1, t)


def distinct_sets(chunk: Chunk, k: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text."""
    g, first = shingles(chunk, k)
    out = []
    for a, b in zip(first[:-1], first[1:], strict=True):
        s = np.sort(g[a:b])
        out.append(s[np.concatenate([[True], s[1:] != s[:-1]])] if len(s) else s)
    return out


def signatures(docs: DataFrame, k: int, coordinates: int) -> DataFrame:
    """(doc_id, n_shingles, set_a, set_b, signature): set_a and set_b together name the set."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        times = multipliers(coordinates * MINIMA).reshape(coordinates, MINIMA)
        for batch in batches:
            ids = batch.column(0)
            for c in chunks(batch.column(1)):
                sets = distinct_sets(c, k)
                n = np.array([len(s) for s in sets], np.int64)
                every = np.concatenate([*sets, np.zeros(0, U)])
                at = np.concatenate([[0], np.cumsum(n)])[:-1][n > 0]
                rows = len(at)
                a, b, sig = np.zeros(len(n), np.int64), np.zeros(len(n), np.int64), np.zeros((rows, coordinates), np.int32)
                if rows:
                    a[n > 0] = np.add.reduceat(mix(every), at).view(np.int64)
                    b[n > 0] = np.add.reduceat(mix(every ^ U(0x5851F42D4C957F2D)), at).view(np.int64)
                    for j, own in enumerate(times):
                        value = np.zeros(rows, U)
                        for m in own:
                            value = mix(value + np.minimum.reduceat((every * m) >> U(32), at))
                        sig[:, j] = (value >> U(32)).astype(np.uint32).view(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum((n > 0) * coordinates)]).astype(np.int32)), pa.array(sig.ravel()))
                yield pa.RecordBatch.from_arrays([ids.slice(c.first, c.last - c.first), pa.array(n), pa.array(a), pa.array(b), lists], names=["doc_id", "n_shingles", "set_a", "set_b", "signature"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_shingles long, set_a long, set_b long, signature array<int>")


def lists(reps: DataFrame, matches: int) -> DataFrame:
    """(key, doc_id, weight, signature): each document in all its shared lists but the matches - 1 longest."""
    posts = reps.select("doc_id", F.posexplode("signature").alias("j", "v"))
    posts = posts.select("doc_id", (F.shiftleft(F.col("j").cast("long"), 32) + F.col("v").cast("long") + 2**31).alias("key"))
    shared = posts.withColumn("size", F.count("*").over(Window.partitionBy("key"))).filter("size > 1")
    mine = Window.partitionBy("doc_id")
    rank = F.row_number().over(mine.orderBy(F.desc("size"), "key"))
    short = shared.withColumns({"rank": rank, "weight": F.sum("size").over(mine)}).filter(F.col("rank") >= matches)
    return short.select("key", "doc_id", "weight").join(reps.select("doc_id", "signature"), "doc_id")


def agreements() -> F.Column:
    return F.size(F.filter(F.zip_with("signature", "other_signature", lambda x, y: x == y), lambda x: x))


def compared(pairs: DataFrame, texts: DataFrame, k: int) -> DataFrame:
    """(u, v, n_u, n_v, same, difference) of pairs (u, v): sizes of both full shingle sets and of what they share, and the shingles in one alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            left = [s for c in chunks(batch.column("left")) for s in distinct_sets(c, k)]
            right = [s for c in chunks(batch.column("right")) for s in distinct_sets(c, k)]
            other = [np.setxor1d(x, y, assume_unique=True).view(np.int64) for x, y in zip(left, right, strict=True)]
            n_u, n_v, n = (np.array([len(x) for x in of], np.int64) for of in (left, right, other))
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]).astype(np.int32)), pa.array(np.concatenate([*other, np.zeros(0, np.int64)])))
            yield pa.RecordBatch.from_arrays([batch.column("u"), batch.column("v"), pa.array(n_u), pa.array(n_v), pa.array((n_u + n_v - n) // 2), lists], names=["u", "v", "n_u", "n_v", "same", "difference"])

    kind = pairs.schema["u"].dataType.simpleString()
    first = pairs.join(texts.select(F.col("doc_id").alias("u"), F.col("text").alias("left")), "u")
    both = first.join(texts.select(F.col("doc_id").alias("v"), F.col("text").alias("right")), "v")
    return both.select("u", "v", "left", "right").mapInArrow(run, f"u {kind}, v {kind}, n_u long, n_v long, same long, difference array<long>")


def linked(pairs: DataFrame, percent: int) -> DataFrame:
    """Links (u, v) among compared pairs."""
    return pairs.filter((F.col("n_u") + F.col("n_v") > 0) & (100 * F.col("same") >= percent * (F.col("n_u") + F.col("n_v") - F.col("same")))).select("u", "v")


def links_around(spokes: DataFrame, found: DataFrame, percent: int) -> DataFrame:
    """Links (u, v) between members of one centre that are in different components.

    With differences D to the centre, |x xor y| = |D(x)| + |D(y)| - 2 |D(x) and D(y)|: exact, on short sets.
    """
    mine = spokes.join(found, F.col("u") == F.col("node"), "left").select("v", F.col("u").alias("x"), F.col("n_u").alias("n"), "difference", F.coalesce("component", "u").alias("c"))
    mine = saved_split(mine)
    a, b = mine.alias("a"), mine.alias("b")
    n = F.col("a.n") + F.col("b.n")
    da, db = F.size("a.difference"), F.size("b.difference")
    apart = (100 - percent) * n >= (100 + percent) * (da + db - 2 * F.least(da, db))  # a bound that needs no sets
    exact = (100 - percent) * n >= (100 + percent) * (da + db - 2 * F.size(F.array_intersect("a.difference", "b.difference")))
    met = a.join(b, (F.col("a.v") == F.col("b.v")) & (F.col("a.x") < F.col("b.x")) & (F.col("a.c") != F.col("b.c")) & apart & exact)
    return met.select(F.col("a.x").alias("u"), F.col("b.x").alias("v")).distinct()


def saved_split(members: DataFrame) -> DataFrame:
    """Members of centres that have more than one component."""
    split = members.groupBy("v").agg(F.min("c").alias("least"), F.max("c").alias("most")).filter("least <> most").select("v")
    return written(members.join(split, "v"))


def clusters(docs: DataFrame, k: int = 5, percent: int = 80, coordinates: int = 32) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every document; the component is its least doc_id."""
    matches = needed_matches(coordinates, (percent / 100) ** MINIMA)
    sigs = written(signatures(docs, k, coordinates))
    known = sigs.filter("n_shingles > 0 AND doc_id IS NOT NULL")
    reps = written(known.groupBy("set_a", "set_b").agg(F.min("doc_id").alias("doc_id"), F.min_by("signature", "doc_id").alias("signature"), F.max("n_shingles").alias("n")))
    posted = written(lists(reps.select("doc_id", "signature"), matches))
    ids = posted.select(F.col("doc_id").alias("id")).distinct()
    texts = docs.select("doc_id", "text").join(sized(ids, BROADCAST_IDS), F.col("doc_id") == F.col("id"), "left_semi")
    texts = written(texts.groupBy("doc_id").agg(F.min("text").alias("text")))

    centre = F.max_by(F.struct("doc_id", "signature"), F.struct("weight", -F.col("doc_id"))).over(Window.partitionBy("key"))
    centred = posted.withColumn("centre", centre).select("key", "doc_id", "signature", F.col("centre.doc_id").alias("v"), F.col("centre.signature").alias("other_signature"))
    centred = centred.withColumn("near", agreements() >= matches).drop("other_signature")
    stars = centred.filter("near AND doc_id <> v").select(F.col("doc_id").alias("u"), "v").distinct()
    spokes = written(compared(stars, texts, k))
    links = written(linked(spokes, percent))
    found = written(components(links))
    more = written(links_around(spokes, found, percent))
    if not more.isEmpty():
        links = links.unionByName(more)
        found = written(components(links))

    # pairs of a list whose centre is far from one of them
    named = centred.join(found, F.col("doc_id") == F.col("node"), "left").select("key", "doc_id", "signature", "near", F.coalesce("component", "doc_id").alias("c"))
    split = named.groupBy("key").agg(F.min("c").alias("least"), F.max("c").alias("most"), F.bool_and("near").alias("all_near")).filter("least <> most AND NOT all_near").select("key")
    open_ = written(named.join(split, "key"))
    other = open_.select("key", F.col("doc_id").alias("v"), F.col("signature").alias("other_signature"), F.col("c").alias("other_c"), F.col("near").alias("other_near"))
    rest = open_.withColumnRenamed("doc_id", "u").join(other, "key").filter((F.col("c") != F.col("other_c")) & (F.col("u") < F.col("v")) & ~(F.col("near") & F.col("other_near")) & (agreements() >= matches)).select("u", "v").distinct()
    more = written(linked(compared(rest, texts, k), percent))
    if not more.isEmpty():
        found = written(components(links.unionByName(more)))

    classes = reps.select("set_a", "set_b", F.col("doc_id").alias("rep")).join(found, F.col("rep") == F.col("node"), "left").select("set_a", "set_b", F.coalesce("component", "rep").alias("component"))
    all_ = sigs.select("doc_id", "n_shingles", "set_a", "set_b").dropDuplicates(["doc_id"])
    held = F.col("n_shingles") > 0
    return all_.join(classes, ["set_a", "set_b"], "left").select("doc_id", "n_shingles", F.when(held & F.col("doc_id").isNotNull(), F.col("component")).otherwise(F.col("doc_id")).alias("component_id"))


def deduplicate(docs: DataFrame, k: int = 5, percent: int = 80, coordinates: int = 32) -> DataFrame:
    """The documents, with their columns, that are the least of their component."""
    gone = clusters(docs, k, percent, coordinates).filter("component_id <> doc_id").select(F.col("doc_id").alias("gone_id"))
    return unboxed(boxed(docs).join(gone, F.col("doc.doc_id") == F.col("gone_id"), "left_anti"), docs.columns)
