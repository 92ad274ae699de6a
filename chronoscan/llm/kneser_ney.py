"""Quality classifier: perplexity under an interpolated modified Kneser-Ney trigram model of trusted text.

Trusted documents are parted by a hash of their ids: one half is counted, all of it, and the other gives each language's exact
quantile of perplexity; a document above its language's is rejected. Languages with under `least_held` such documents use the
quantile of all. Counts and scores are dealt to tasks (`dealt_trigrams`), so that the model grows with the trusted text; `Model`
is the same model in one place, for texts that a task holds.

Skew: contexts of frequent words are dealt to several places; a hot language's quantile is found by a histogram, then among the
values of two classes. Edge cases: null or empty text is the end mark alone and is kept; a null language uses the quantile of
all; repeated rows give repeated results; without trusted text all is kept.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import dealt_trigrams
from .bytes64 import Chunk, U, chunks
from .common import written

def grams(c: Chunk) -> tuple[np.ndarray, ...]:
    """(text of each token, last word, word before, hash of last two, of the two before, of all three); ends are tokens."""
    text, words, at = dealt_trigrams.stream(c)
    w1, w2, w3 = words[at - 2], words[at - 1], words[at]
    context = dealt_trigrams.two(w1, w2)
    return text, w3, w2, dealt_trigrams.two(w2, w3), context, dealt_trigrams.three(context, w3)


def discounts(counts: DataFrame) -> tuple[float, float, float]:
    """Discounts of counts 1, 2 and 3 or more, from the counts of counts."""
    n = {r["n"]: r["c"] for r in counts.filter("n <= 4").groupBy("n").agg(F.count("*").alias("c")).collect()}
    return dealt_trigrams.discounts_of([n.get(i, 0) for i in (1, 2, 3, 4)])


def discounted(n: Column, d: tuple[float, float, float]) -> Column:
    return F.when(n == 1, d[0]).when(n == 2, d[1]).otherwise(d[2])


def with_weights(counts: DataFrame, context: str) -> tuple[DataFrame, DataFrame]:
    """(key ..., own): discounted share in the context; and (context, rest): what is left for the lower order."""
    take = discounted(F.col("n"), discounts(counts))
    sums = counts.groupBy(context).agg(F.sum("n").alias("total"), F.sum(take).alias("taken"))
    own = counts.join(F.broadcast(sums), context).withColumn("own", (F.col("n") - take) / F.col("total")).withColumn("rest", F.col("taken") / F.col("total"))
    return own, sums.select(F.col(context).alias("context"), (F.col("taken") / F.col("total")).alias("rest"))


class Model:
    """Sorted hashes with log10 probabilities, and contexts with the log10 weight of the lower order."""

    def __init__(self, trusted: DataFrame) -> None:
        names = ["word", "before", "pair", "context", "key", "n"]

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = [np.zeros((5, 0), U)]
            for batch in batches:
                held += [np.stack(grams(c)[1:]) for c in chunks(batch.column(0))]
            columns = np.concatenate(held, axis=1)  # of the bounded training sample
            _, at, n = np.unique(columns[4], return_index=True, return_counts=True)
            for first in range(0, len(at), 100_000):
                part = slice(first, first + 100_000)
                yield pa.RecordBatch.from_arrays([*(pa.array(x[at[part]].view(np.int64)) for x in columns), pa.array(n[part])], names=names)

        each = trusted.select("text").coalesce(4).mapInArrow(run, ", ".join(f"{x} long" for x in names))
        three = written(each.groupBy("key", "context", "pair", "before", "word").agg(F.sum("n").alias("n")))
        two = written(three.groupBy("pair", "before", "word").agg(F.count("*").alias("n")))
        one = written(two.groupBy("word").agg(F.count("*").alias("n")))
        d1 = discounts(one)
        total, taken, kinds = one.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum(discounted(F.col("n"), d1)), F.lit(0.0)), F.count("*")).first()
        self.unknown = float(np.log10(taken / total / (kinds + 1))) if total else 0.0
        p1 = one.select("word", ((F.col("n") - discounted(F.col("n"), d1)) / F.lit(float(total or 1)) + float(taken / (total or 1) / (kinds + 1))).alias("p"))
        own2, rest2 = with_weights(two, "before")
        p2 = written(own2.join(F.broadcast(p1), "word").select("pair", (F.col("own") + F.col("rest") * F.col("p")).alias("p")))
        own3, rest3 = with_weights(three, "context")
        p3 = own3.join(F.broadcast(p2), "pair").select("key", (F.col("own") + F.col("rest") * F.col("p")).alias("p"))
        self.p3, self.p2, self.p1 = self.held(p3, "key", "p"), self.held(p2, "pair", "p"), self.held(p1, "word", "p")
        self.rest3, self.rest2 = self.held(rest3, "context", "rest"), self.held(rest2, "context", "rest")

    @staticmethod
    def held(df: DataFrame, key: str, value: str) -> tuple[np.ndarray, np.ndarray]:
        t = df.select(key, F.log10(value).cast("float").alias("v")).toArrow()
        k, v = t.column(0).to_numpy().astype(np.int64).view(U), t.column(1).to_numpy()
        order = np.argsort(k)
        return k[order], v[order]

    @staticmethod
    def look(of: tuple[np.ndarray, np.ndarray], keys: np.ndarray, absent: float) -> tuple[np.ndarray, np.ndarray]:
        if not len(of[0]):
            return np.zeros(len(keys), bool), np.full(len(keys), absent, np.float32)
        at = np.minimum(np.searchsorted(of[0], keys), len(of[0]) - 1)
        hit = of[0][at] == keys
        return hit, np.where(hit, of[1][at], np.float32(absent))

    def log_probability(self, c: Chunk) -> tuple[np.ndarray, np.ndarray]:
        """(log10 probability, tokens with the end) of each text."""
        text, word, before, pair, context, key = grams(c)
        hit, value = self.look(self.p3, key, 0.0)
        todo = np.flatnonzero(~hit)
        value[todo] += self.look(self.rest3, context[todo], 0.0)[1]
        hit, v = self.look(self.p2, pair[todo], 0.0)
        value[todo] += v
        todo = todo[~hit]
        value[todo] += self.look(self.rest2, before[todo], 0.0)[1] + self.look(self.p1, word[todo], self.unknown)[1]
        rows = c.last - c.first
        return np.bincount(text, value, minlength=rows), np.bincount(text, minlength=rows)


def perplexities(docs: DataFrame, model, columns: tuple[str, ...] = ("doc_id", "lang")) -> DataFrame:
    """`columns` with n_words, log_prob (log10) and perplexity; `model` is a broadcast Model."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model.value
        for batch in batches:
            for c in chunks(batch.column("text")):
                logs, tokens = m.log_probability(c)
                part = batch.slice(c.first, c.last - c.first)
                yield pa.RecordBatch.from_arrays([*(part.column(x) for x in columns), pa.array(tokens - 1), pa.array(logs), pa.array(10 ** np.minimum(-logs / tokens, 300))], names=[*columns, "n_words", "log_prob", "perplexity"])

    kinds = [f"`{x}` {docs.schema[x].dataType.simpleString()}" for x in columns]
    return docs.select(*columns, "text").mapInArrow(run, ", ".join([*kinds, "n_words long, log_prob double, perplexity double"]))


def quantiles(values: DataFrame, group: Column, quantile: float) -> DataFrame:
    """(of, threshold, n): the exact quantile of `perplexity` in each group, linear between neighbours, and how many values."""
    each = values.select(group.alias("of"), F.col("perplexity").alias("v")).groupBy("of", "v").agg(F.count("*").alias("n")).withColumn("class", F.floor(F.log10("v") * 1000))
    classes = each.groupBy("of", "class").agg(F.sum("n").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy("of").orderBy("class").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rank = F.lit(quantile) * (F.col("all") - 1)
    asked = (F.col("before") <= F.ceil(rank)) & (F.col("before") + F.col("n") > F.floor(rank))
    classes = classes.withColumn("before", before).withColumn("all", F.sum("n").over(Window.partitionBy("of"))).filter(asked)
    near = each.alias("e").join(F.broadcast(classes.alias("c")), F.col("e.of").eqNullSafe(F.col("c.of")) & (F.col("e.class") == F.col("c.class"))).select("e.of", "v", "e.n", "c.class", "before", "all")
    inside = F.coalesce(F.sum("n").over(Window.partitionBy("of", "class").orderBy("v").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    near = near.withColumn("before", F.col("before") + inside)
    at = lambda r: F.max(F.when((F.col("before") <= r) & (F.col("before") + F.col("n") > r), F.col("v")))
    ends = near.groupBy("of", "all").agg(at(F.floor(rank)).alias("low"), at(F.ceil(rank)).alias("high"))
    return ends.select("of", (F.col("low") + (rank - F.floor(rank)) * (F.col("high") - F.col("low"))).alias("threshold"), F.col("all").alias("n"))


def judged(docs: DataFrame, labels: DataFrame, train_docs: int | None = None, held_docs: int | None = None, quantile: float = 0.995, least_held: int = 50) -> DataFrame:
    """(doc_id, lang, n_words, log_prob, perplexity, threshold, kept) of every document.

    The model counts half of all trusted documents, or up to `train_docs` of them if it is given. Thresholds come from all
    trusted documents not trained on, or from `held_docs` of them if it is given.
    """
    docs = docs.select("doc_id", "lang", "text")
    good = labels.filter("quality = 1 AND coalesce(toxic, 0) = 0 AND doc_id IS NOT NULL").select(F.col("doc_id").alias("label_id")).distinct()
    good = written(good.join(docs.select("doc_id"), F.col("label_id") == F.col("doc_id"), "left_semi"))
    order = F.xxhash64("label_id"), F.col("label_id")
    if train_docs is None:
        chosen = good.filter(F.pmod(order[0], F.lit(2)) == 0)
    else:
        chosen = good.orderBy(*order).limit(min(train_docs, good.count() // 2))
    trusted = docs.join(F.broadcast(chosen), F.col("doc_id") == F.col("label_id")).select("text")
    model = dealt_trigrams.counted(trusted, chosen.count())
    tokens = F.col("n_words") + 1
    out = dealt_trigrams.log_probabilities(docs, model, ("doc_id", "lang"))
    out = written(out.withColumn("perplexity", F.pow(F.lit(10.0), F.least(-F.col("log_prob") / tokens, F.lit(300.0)))))
    asked = good.join(F.broadcast(chosen), "label_id", "left_anti")
    if held_docs is not None:
        asked = asked.orderBy(*order).limit(held_docs)
    held = written(out.join(asked, F.col("doc_id") == F.col("label_id")).select("lang", "perplexity"))
    every = quantiles(held, F.lit(0), quantile).first()
    limits = quantiles(held, F.col("lang"), quantile).filter(F.col("n") >= least_held).select("of", "threshold")
    out = out.join(F.broadcast(limits), F.col("lang") == F.col("of"), "left").drop("of")
    threshold = F.coalesce("threshold", F.lit(every["threshold"] if every else None).cast("double"), F.lit(float("inf")))
    return out.withColumn("threshold", threshold).withColumn("kept", (F.col("n_words") == 0) | (F.col("perplexity") <= F.col("threshold")))
