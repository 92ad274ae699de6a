"""Benchmark decontamination with a positional inverted index.

The index is a stored table of postings (term, doc_id, pos), one per training token that is a term of the test set; no
other token can be asked for. Each test window asks for the lists of its rarest terms first: lists are moved by the
term's place in the item, so that equal (doc_id, item, pos - place) means "in phrase", and are intersected by counting
them in one aggregate. What survives is compared with the document's words, so matches are exact.

Skew: a posting is a small row and every aggregate is keyed by document, so a hot source, term or passage spreads over
all tasks. The term dictionary is broadcast only while it has at most `BROADCAST_TERMS` rows; beyond that the join is
shuffled. Edge cases: null text has no words and is clean; an item without words has no window; repeated items count
once by item_id; an item shorter than the window is one window; empty tables give no rows or clean documents.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import ascii_lower, boxed, unboxed, written

#: Everything but ASCII digits, ASCII letters and non-ASCII code points parts words (fixed by the contract).
NOT_WORD = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
#: Dictionary rows up to which it is broadcast (about 100 MB).
BROADCAST_TERMS = 1_000_000
#: Lists that are intersected before the exact check.
RAREST = 2


def terms_of(text: Column) -> Column:
    """Words in their original case; `ascii_lower` makes them terms."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), NOT_WORD), "")


def item_windows(items: DataFrame, n: int) -> DataFrame:
    """(item, item_id, start, width, terms) for every window of n consecutive words of each item."""
    it = items.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item_id"), F.transform(terms_of(F.col("text")), ascii_lower).alias("all")).distinct()
    it = it.filter(F.size("all") > 0).withColumn("item", F.xxhash64("item_id", "all"))
    width = F.least(F.lit(n), F.size("all"))
    it = it.withColumn("width", width).withColumn("start", F.explode(F.sequence(F.lit(0), F.size("all") - F.col("width"))))
    return it.select("item", "item_id", "start", "width", F.expr("slice(all, start + 1, width)").alias("terms"))


def sized(small: DataFrame, most: int = BROADCAST_TERMS) -> DataFrame:
    """Marked for broadcast if it has few enough rows."""
    return F.broadcast(small) if small.limit(most + 1).count() <= most else small


def build_postings(docs: DataFrame, terms: DataFrame | None = None) -> DataFrame:
    """The stored index: (term, doc_id, pos), limited to `terms` (term string) if given.

    Each document also has one posting of the empty term, at the position after its last word: its length.
    """
    every = docs.select("doc_id", F.posexplode(F.concat(terms_of(F.col("text")), F.array(F.lit("")))).alias("pos", "term")).select(ascii_lower(F.col("term")).alias("term"), "doc_id", "pos")
    if terms is not None:
        wanted = terms.select("term").unionByName(terms.sparkSession.range(1).select(F.lit("").alias("term"))).distinct()
        every = every.join(sized(wanted), "term")
    return written(every.select("term", "doc_id", "pos"))


def lengths(postings: DataFrame) -> DataFrame:
    """(doc_id, n_words) of all indexed documents."""
    return postings.filter("term = ''").groupBy("doc_id").agg(F.max("pos").cast("long").alias("n_words"))


def phrase_candidates(postings: DataFrame, windows: DataFrame, rarest: int = RAREST) -> DataFrame:
    """(doc_id, item, start, at): windows whose `rarest` rarest terms all stand at their places from word `at` on."""
    counts = written(postings.filter("term <> ''").groupBy("term").agg(F.count("*").alias("seen")))
    spots = windows.select("item", "start", F.posexplode("terms").alias("k", "term")).join(sized(counts), "term", "left")
    order = Window.partitionBy("item", "start").orderBy(F.coalesce("seen", F.lit(0)), "k")
    probes = spots.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= rarest)
    probes = written(probes.select("item", "start", "term", (F.col("start") + F.col("k")).alias("place")))
    lists = postings.join(sized(probes.select("term", "item", "place").distinct()), "term")
    aligned = lists.groupBy("doc_id", "item", (F.col("pos") - F.col("place")).alias("shift")).agg(F.collect_set("place").alias("places"))
    asked = probes.groupBy("item", "start").agg(F.collect_set("place").alias("asked")).groupBy("item").agg(F.collect_list(F.struct("start", "asked")).alias("windows"))
    met = aligned.join(sized(asked), "item").select("doc_id", "item", "shift", F.expr("filter(windows, w -> size(array_except(w.asked, places)) = 0)").alias("met"))
    return met.select("doc_id", "item", "shift", F.explode("met.start").alias("start")).select("doc_id", "item", "start", (F.col("shift") + F.col("start")).alias("at")).filter("at >= 0")


def phrase_matches(docs: DataFrame, postings: DataFrame, windows: DataFrame, rarest: int = RAREST) -> DataFrame:
    """(doc_id, matches): exact matches as an array of (item_id, start, at, width), for documents that have any."""
    found = phrase_candidates(postings, windows, rarest).join(sized(windows.withColumn("phrase", F.array_join("terms", " ")).drop("terms")), ["item", "start"])
    found = written(found.groupBy("doc_id").agg(F.collect_set(F.struct("item_id", "start", "at", "width", "phrase")).alias("maybe")))
    texts = docs.select(F.col("doc_id").alias("id"), "text")
    both = texts.join(found, F.col("id").eqNullSafe(F.col("doc_id"))).withColumn("w", terms_of(F.col("text")))
    said = lambda m: ascii_lower(F.array_join(F.slice(F.col("w"), m["at"] + 1, m["width"]), " ")) == m["phrase"]
    exact = both.select("doc_id", F.transform(F.filter("maybe", said), lambda m: m.dropFields("phrase")).alias("matches"))
    return exact.filter(F.size("matches") > 0)


def proximity_matches(postings: DataFrame, terms: list[str], within: int) -> DataFrame:
    """(doc_id, first, last): shortest spans of at most `within` words that hold all `terms`, one for each last word."""
    terms = list(dict.fromkeys(terms))
    by_doc = Window.partitionBy("doc_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    p = postings.filter(F.col("term").isin(terms))
    last = [F.last(F.when(F.col("term") == t, F.col("pos")), ignorenulls=True).over(by_doc) for t in terms]
    p = p.select("doc_id", "pos", *[c.alias(f"p{i}") for i, c in enumerate(last)])
    full = reduce(lambda a, b: a & b, [F.col(f"p{i}").isNotNull() for i in range(len(terms))])
    first = F.least(*[F.col(f"p{i}") for i in range(len(terms))]) if len(terms) > 1 else F.col("p0")
    return p.filter(full).select("doc_id", first.alias("first"), F.col("pos").alias("last")).filter(F.col("last") - F.col("first") < within)


def contamination(docs: DataFrame, items: DataFrame, n: int = 10) -> DataFrame:
    """(doc_id, n_words, n_hit, items, spans) of every document; spans are (item_id, start, at, width)."""
    windows = written(item_windows(items, n))
    postings = build_postings(docs, windows.select(F.explode("terms").alias("term")).distinct())
    hits = phrase_matches(docs, postings, windows).groupBy("doc_id").agg(F.array_distinct(F.flatten(F.collect_list("matches"))).alias("spans"))
    hits = hits.withColumnRenamed("doc_id", "id")
    covered = F.array_distinct(F.flatten(F.transform("spans", lambda m: F.sequence(m["at"], m["at"] + m["width"] - 1))))
    both = lengths(postings).join(hits, F.col("doc_id").eqNullSafe(F.col("id")), "left")
    return both.select(
        "doc_id",
        "n_words",
        F.when(F.col("id").isNull() & F.col("spans").isNull(), 0).otherwise(F.size(covered)).cast("long").alias("n_hit"),
        F.coalesce(F.array_sort(F.array_distinct("spans.item_id")), F.array().cast("array<string>")).alias("items"),
        "spans",
    )


def decontaminate(docs: DataFrame, items: DataFrame, n: int = 10) -> DataFrame:
    """The documents, with their columns, that hold no window of any item."""
    bad = contamination(docs, items, n).filter("n_hit > 0").select(F.col("doc_id").alias("bad_id"))
    return unboxed(boxed(docs).join(bad, F.col("doc.doc_id").eqNullSafe(F.col("bad_id")), "left_anti"), docs.columns)
