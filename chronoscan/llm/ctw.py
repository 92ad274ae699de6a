"""Language-model scoring by context-tree weighting over bytes.

Every context of up to `depth` bytes that the training texts hold is a node of the tree, with the counts of the bytes after
it, so the tree grows with the corpus and nothing is pooled or left out. A byte is eight binary decisions; each node has a
Krichevsky-Trofimov estimate for each decision, and the estimates of all depths on a context's path are mixed with the
weights that context-tree weighting gives them after the training data.

The tree is never in one place. Grams (`depth` bytes and the next one) of all texts are counted in Spark and dealt by their
last `SHARD` context bytes, so a task holds whole subtrees. One pass sums the subtrees' weighted probabilities for the nodes
above them, whose number is bounded by the alphabet and not by the corpus; the driver mixes these, and a second pass goes
down the subtrees and gives each gram its log probability. Grams of texts that are only scored take part with a count of 0.

Grams with at least `share` of all symbols (at most 1 / share of them) are looked up in a broadcast table, the others in a
join on the gram, after they are added up in each text. The word model beside it (the base score) is split in the same
way: words with at least `heavy` of all tokens are broadcast, the others joined on the word's hash. Both bounds only say
where a number is looked up: they leave nothing out.

Skew: counts are added up in each task before they are shuffled; a word or gram frequent enough to be hot is in the
broadcast part. Edge cases: null or empty text is the end mark alone; repeated rows are scored each; a null doc_id is
trained on; with no training document, all counts are 0 and every byte has probability 1/256.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bytes64 import Chunk, U, chunks, mix
from .common import written

#: A byte that UTF-8 never has: the end of a text.
END_BYTE = 0xFF
#: Hash that stands for the end token among the words.
END_WORD = -1
WORD, GRAM = 0, 1
#: Last bytes of a context by which subtrees are dealt to tasks; nodes above them are mixed on the driver.
SHARD = 3


def held_out(doc_id: Column) -> Column:
    """Which documents are not trained on (fixed by the contract)."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 7 == 2


def symbols(c: Chunk, depth: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes with `depth` zeros before and an end mark behind each text, places of symbols, first symbol of each text)."""
    o = c.offsets
    n = np.diff(o)
    text = np.repeat(np.arange(len(n)), n)
    padded = np.zeros(len(c.data) + len(n) * (depth + 1), np.uint8)
    padded[np.arange(len(c.data)) + text * (depth + 1) + depth] = c.data
    padded[o[1:] + (np.arange(len(n)) + 1) * (depth + 1) - 1] = END_BYTE
    first = o[:-1] + np.arange(len(n))
    place = np.arange(len(c.data) + len(n)) + (np.repeat(np.arange(len(n)), n + 1) + 1) * depth
    return padded, place, first


class Tally:
    """Counts by key, merged now and then."""

    def __init__(self) -> None:
        self.parts: list[tuple[np.ndarray, np.ndarray]] = []
        self.size = 0

    def add(self, keys: np.ndarray) -> None:
        self.parts.append(np.unique(keys, return_counts=True))
        self.size += len(self.parts[-1][0])
        if self.size > 3_000_000:
            self.parts = [self.total()]
            self.size = len(self.parts[0][0])

    def total(self) -> tuple[np.ndarray, np.ndarray]:
        keys = np.concatenate([np.zeros(0, U), *(k for k, _ in self.parts)])
        n = np.concatenate([np.zeros(0, np.int64), *(c for _, c in self.parts)])
        if not len(keys):
            return keys, n
        order = np.argsort(keys, kind="stable")
        keys, n = keys[order], n[order]
        begin = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
        return keys[begin], np.add.reduceat(n, begin)


def added(keys: np.ndarray, *values: np.ndarray) -> tuple[np.ndarray, ...]:
    """Distinct keys, ascending, with their sums of each of the values."""
    if not len(keys):
        return keys, *values
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    begin = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    return keys[begin], *(np.add.reduceat(v[order], begin) for v in values)


def gram_keys(padded: np.ndarray, place: np.ndarray, depth: int) -> np.ndarray:
    """Each symbol with the `depth` bytes before it: symbol lowest, then the last byte."""
    key = padded[place].astype(U)
    for d in range(1, depth + 1):
        key |= padded[place - d].astype(U) << U(8 * d)
    return key


def corpus_counts(docs: DataFrame, training: Column, depth: int) -> DataFrame:
    """(kind, key, n, n_all): words of the training texts by hash, and grams of all texts; n counts in training texts alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, grams, others, ends = Tally(), Tally(), Tally(), 0
        for batch in batches:
            for c in chunks(batch.column(0)):
                learn = batch.column(1).slice(c.first, c.last - c.first).to_numpy(zero_copy_only=False)
                h, first = c.words(lower=True)
                words.add(h[np.repeat(learn, np.diff(first))])
                ends += int(learn.sum())
                padded, place, _ = symbols(c, depth)
                key, known = gram_keys(padded, place, depth), np.repeat(learn, np.diff(c.offsets) + 1)
                grams.add(key[known])
                others.add(key[~known])
        (w, n), (g, own), (o, other) = words.total(), grams.total(), others.total()
        g, own, all_ = added(np.concatenate([g, o]), np.concatenate([own, np.zeros_like(other)]), np.concatenate([own, other]))
        end = np.array([ends], np.int64)
        for kind, keys, n, m in ((WORD, np.array([END_WORD], np.int64), end, end), (WORD, w, n, n), (GRAM, g, own, all_)):
            for at in range(0, len(keys), 100_000):
                part = slice(at, at + 100_000)
                k = keys[part].view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(k), kind, np.int32)), pa.array(k), pa.array(n[part]), pa.array(m[part])], names=["kind", "key", "n", "n_all"])

    each = docs.select("text", F.coalesce(training, F.lit(False)).alias("training")).mapInArrow(run, "kind int, key long, n long, n_all long")
    return each.groupBy("kind", "key").agg(F.sum("n").alias("n"), F.sum("n_all").alias("n_all"))


def lgamma(x: np.ndarray) -> np.ndarray:
    """Log of the gamma function for x > 0, by Stirling's series above 8."""
    shift = np.zeros_like(x)
    x = x.copy()
    while (low := x < 8).any():
        shift[low] += np.log(x[low])
        x[low] += 1
    r = 1 / (x * x)
    return (x - 0.5) * np.log(x) - x + 0.5 * np.log(2 * np.pi) + (1 / 12 - r * (1 / 360 - r * (1 / 1260 - r / 1680))) / x - shift


def kt(heap: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Log probability of the counts, and probability of a 1, at each decision 1..255 (0 is unused)."""
    one = np.zeros((len(heap), 256))
    zero = np.zeros_like(one)
    zero[:, 1:], one[:, 1:] = heap[:, 2:512:2], heap[:, 3:512:2]
    return lgamma(zero + 0.5) + lgamma(one + 0.5) - lgamma(zero + one + 1) - np.log(np.pi), (one + 0.5) / (zero + one + 1)


def heaped(counts: np.ndarray) -> np.ndarray:
    """Counts of bytes as the leaves of a binary heap, summed upwards."""
    heap = np.zeros((len(counts), 512))
    heap[:, 256:] = counts
    for u in range(255, 0, -1):
        heap[:, u] = heap[:, 2 * u] + heap[:, 2 * u + 1]
    return heap


def blocks(first: int, last: int, size: int = 1024) -> Iterator[slice]:
    for at in range(first, last, size):
        yield slice(at, min(last, at + size))


def estimates(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """`kt` of all nodes, a block at a time."""
    pe, p1 = np.zeros((len(counts), 256)), np.zeros((len(counts), 256), np.float32)
    for at in blocks(0, len(counts)):
        pe[at], p1[at] = kt(heaped(counts[at]))
    return pe, p1


class Tree:
    """A tree in one place, for small texts and as the measure of `gram_scores`.

    child[node * 256 + byte] is the node one byte deeper (0: none); row `node` of `score` has log10 P(byte) where a context's path ends there."""

    def __init__(self, rows: list[tuple[np.ndarray, np.ndarray]]) -> None:
        """rows: for each depth, keys (symbol lowest) and counts."""
        contexts = [np.unique(k >> np.int64(8)) if d else np.zeros(1, np.int64) for d, (k, _) in enumerate(rows)]
        base = np.concatenate([[0], np.cumsum([len(c) for c in contexts])])
        size = int(base[-1])
        counts = np.zeros((size, 256))
        self.child = np.zeros(size * 256, np.int32)
        parent = np.zeros(size, np.int64)
        for d, (k, n) in enumerate(rows):
            node = base[d] + np.searchsorted(contexts[d], k >> np.int64(8))
            counts[node, k & np.int64(255)] = n
            if d:
                here = contexts[d]
                up = base[d - 1] + np.searchsorted(contexts[d - 1], here & np.int64((1 << 8 * (d - 1)) - 1))
                parent[base[d] : base[d + 1]] = up
                self.child[up * 256 + (here >> np.int64(8 * (d - 1)))] = np.arange(base[d], base[d + 1])
        inner = np.zeros(size, bool)
        inner[parent[1:]] = True
        pe, p1 = estimates(counts)
        np.subtract.at(counts, parent[1:], counts[1:].copy())  # deepest last, so each parent loses its children's own counts
        below, p1_other = estimates(counts)
        del counts
        pw = pe.copy()
        for d in range(len(rows) - 1, -1, -1):
            for at in blocks(base[d], base[d + 1]):
                pw[at] = np.where(inner[at, None], np.log(0.5) + np.logaddexp(pe[at], below[at]), pe[at])
                if d:
                    np.add.at(below, parent[at], pw[at])
        del below
        mixed, rest = p1, np.zeros((size, 256), np.float32)
        self.score = np.zeros((size, 256), np.float32)
        for d in range(len(rows)):
            for at in blocks(base[d], base[d + 1]):
                weight = np.where(inner[at, None], np.exp(np.log(0.5) + pe[at] - pw[at]), 1.0)
                before, left = (mixed[parent[at]], rest[parent[at]]) if d else (0.0, 1.0)
                mixed[at] = before + left * weight * p1[at]
                rest[at] = left * (1 - weight)
        for at in blocks(0, size):
            p = np.clip(np.where(inner[at, None], mixed[at] + rest[at] * p1_other[at], mixed[at]).astype(np.float64), 1e-12, 1 - 1e-12)
            logs = np.zeros((len(p), 512))
            for u in range(1, 256):
                logs[:, 2 * u] = logs[:, u] + np.log10(1 - p[:, u])
                logs[:, 2 * u + 1] = logs[:, u] + np.log10(p[:, u])
            self.score[at] = logs[:, 256:]
        self.score = self.score.ravel()

    def scores(self, padded: np.ndarray, place: np.ndarray, depth: int) -> np.ndarray:
        node = np.zeros(len(place), np.int32)
        going = np.ones(len(place), bool)
        for d in range(1, depth + 1):
            deeper = self.child[node * 256 + padded[place - d]]
            going &= deeper > 0
            node = np.where(going, deeper, node)
        return self.score[node * 256 + padded[place]]


_HALF, _WHOLE = lgamma(np.arange(1 << 14) + 0.5), lgamma(np.arange(1 << 14) + 1.0)


def log_kt(zero: np.ndarray, one: np.ndarray) -> np.ndarray:
    """Log probability of counts of decisions."""

    def of(table: np.ndarray, more: float, n: np.ndarray) -> np.ndarray:
        out = table[np.minimum(n, len(table) - 1)]
        large = n >= len(table)
        out[large] = lgamma(n[large] + more)
        return out

    return of(_HALF, 0.5, zero) + of(_HALF, 0.5, one) - of(_WHOLE, 1.0, zero + one) - np.log(np.pi)


def climb(nodes: np.ndarray, zero: np.ndarray, one: np.ndarray, below: np.ndarray | None, high: int, low: int, j: int) -> tuple[list, tuple]:
    """One decision (the `j`th of a byte) at depths `high` to `low`, deepest first, and sums for the nodes above `low`.

    A node is its context above the first j bits of the symbol. `below` is what its children sum up to, None at the leaves.
    """
    levels = []
    for d in range(high, low - 1, -1):
        pe = log_kt(zero, one)
        pw = pe if below is None else np.log(0.5) + np.logaddexp(pe, below)
        weight = np.exp(np.log(0.5) + pe - pw) if below is not None else np.ones(len(pe))
        p1 = (one + 0.5) / (zero + one + 1)
        if d:
            up, inverse = np.unique(nodes & U((1 << 8 * (d - 1) + j) - 1), return_inverse=True)
        else:
            up, inverse = nodes, np.arange(len(nodes))
        levels.append((weight, p1, inverse))
        total = lambda x: np.bincount(inverse, x, minlength=len(up))  # noqa: B023, E731
        nodes, zero, one, below = up, np.rint(total(zero)).astype(np.int64), np.rint(total(one)).astype(np.int64), total(pw)
    return levels, (nodes, zero, one, below)


def descend(levels: list, mixed: np.ndarray, rest: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Mixed probability of a 1 at the deepest nodes and the weight left over, from those of the nodes above."""
    for weight, p1, inverse in reversed(levels):
        mixed, rest = mixed[inverse], rest[inverse]
        mixed, rest = mixed + rest * weight * p1, rest * (1 - weight)
    return mixed, rest


def decisions(keys: np.ndarray, n: np.ndarray, j: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(nodes, zeros, ones, node of each gram, its bit) of the `j`th decision; keys ascend."""
    node, bit = keys >> U(8 - j), (keys >> U(7 - j)) & U(1) == 1
    new = np.concatenate([np.ones(min(1, len(node)), bool), node[1:] != node[:-1]])
    begin = np.flatnonzero(new)
    sums = (lambda x: np.add.reduceat(x, begin)) if len(begin) else (lambda x: x)
    return node[begin], sums(np.where(bit, 0, n)), sums(np.where(bit, n, 0)), np.cumsum(new) - 1, bit


def subtrees(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, ...]:
    """(keys, n, n_all) of a task's grams, by key."""
    held = [tuple(x.to_numpy() for x in batch.columns) for batch in batches]
    key, n, n_all = (np.concatenate([np.zeros(0, np.int64), *(h[i] for h in held)]) for i in range(3))
    order = np.argsort(key.view(U))
    return key.view(U)[order], n[order], n_all[order]


def gram_scores(counts: DataFrame, depth: int) -> DataFrame:
    """(key, n_all, score): log10 probability of each gram's last byte after its others, under the tree of all contexts."""
    spark, shard = counts.sparkSession, min(SHARD, depth)
    grams = counts.filter(F.col("kind") == GRAM).select("key", "n", "n_all").repartition(F.col("key").bitwiseAND((1 << 8 * (shard + 1)) - 256))

    def up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, n, _ = subtrees(batches)
        for j in range(8):
            nodes, zero, one, below = climb(*decisions(keys, n, j)[:3], None, depth, shard, j)[1]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(nodes), j, np.int32)), pa.array(nodes.view(np.int64)), pa.array(zero), pa.array(one), pa.array(below)], names=["j", "node", "zero", "one", "below"])

    sums = grams.mapInArrow(up, "j int, node long, zero long, one long, below double").groupBy("j", "node").agg(*(F.sum(x).alias(x) for x in ("zero", "one", "below")))
    top = sums.orderBy("j", "node").toArrow()  # nodes of at most SHARD - 1 bytes
    of, node, zero, one, below = (top.column(x).to_numpy() for x in ("j", "node", "zero", "one", "below"))
    above = []
    for j in range(8):
        mine = of == j
        levels, root = climb(node[mine].view(U), zero[mine], one[mine], below[mine], shard - 1, 0, j)
        above.append((node[mine].view(U), *descend(levels, np.zeros(len(root[0])), np.ones(len(root[0])))))
    shared = spark.sparkContext.broadcast(above)

    def down(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, n, n_all = subtrees(batches)
        score = np.zeros(len(keys))
        for j in range(8):
            nodes, zero, one, at, bit = decisions(keys, n, j)
            levels, (roots, *_) = climb(nodes, zero, one, None, depth, shard, j)
            known, mixed, rest = shared.value[j]
            place = np.searchsorted(known, roots)
            p = np.clip(descend(levels, mixed[place], rest[place])[0], 1e-12, 1 - 1e-12)[at]
            score += np.log10(np.where(bit, p, 1 - p))
        for at in range(0, len(keys), 100_000):
            part = slice(at, at + 100_000)
            yield pa.RecordBatch.from_arrays([pa.array(keys[part].view(np.int64)), pa.array(n_all[part]), pa.array(score[part])], names=["key", "n_all", "score"])

    return grams.mapInArrow(down, "key long, n_all long, score double")


class Lookup:
    """Values of keys, by one hashed slot for most and by binary search for keys that share a slot."""

    def __init__(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Keys that are asked for most come last: they keep their slots."""
        self.shift = U(64 - max(1, len(keys).bit_length()))
        self.keys = np.zeros(1 << 64 - int(self.shift), U)
        self.values = np.full(len(self.keys), np.nan)
        slot = mix(keys) >> self.shift
        self.keys[slot], self.values[slot] = keys, values
        lost = self.keys[slot] != keys
        order = np.argsort(keys[lost])
        self.more, self.more_values = keys[lost][order], values[lost][order]

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The value of each key, NaN where there is none."""
        slot = mix(keys) >> self.shift
        out = np.where(self.keys[slot] == keys, self.values[slot], np.nan)
        todo = np.flatnonzero(np.isnan(out))
        if len(self.more):
            at = np.minimum(np.searchsorted(self.more, keys[todo]), len(self.more) - 1)
            out[todo] = np.where(self.more[at] == keys[todo], self.more_values[at], np.nan)
        return out


def scored(docs: DataFrame, training: Column, depth: int = 5, share: float = 1e-7, heavy: float = 5e-7) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, n_bytes, bits_per_byte) of every document."""
    spark = docs.sparkSession
    counts = written(corpus_counts(docs, training, depth))
    is_word, is_gram = F.col("kind") == WORD, F.col("kind") == GRAM
    tokens, kinds, symbols_ = counts.agg(F.coalesce(F.sum(F.when(is_word, F.col("n"))), F.lit(0)), F.count(F.when(is_word & (F.col("n") > 0), 1)), F.coalesce(F.sum(F.when(is_gram, F.col("n_all"))), F.lit(0))).first()
    least, common = max(1, heavy * tokens), max(1, share * symbols_)
    tree = written(gram_scores(counts, depth))
    often = counts.filter(is_word & (F.col("n") >= least)).select("key", "n").orderBy("key").toArrow()  # 1 / heavy rows at most
    usual = tree.filter(F.col("n_all") >= common).select("key", "score").orderBy("n_all", "key").toArrow()  # 1 / share rows at most
    found_by_key = Lookup(usual.column("key").to_numpy().view(U), usual.column("score").to_numpy())
    model = spark.sparkContext.broadcast((found_by_key, often.column("key").to_numpy(), often.column("n").to_numpy()))
    norm = float(np.log10(tokens + kinds + 1))
    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, held_out boolean, n_tokens long, known long, base double, part_score double, n_bytes long, rare array<long>, kinds array<int>, times array<int>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        usual, frequent, seen = model.value
        for batch in batches:
            for c in chunks(batch.column("text")):
                rows = c.last - c.first
                padded, place, _ = symbols(c, depth)
                gram = gram_keys(padded, place, depth)
                value = usual.find(gram)
                at_text = np.repeat(np.arange(rows), np.diff(c.offsets) + 1)
                missed = np.isnan(value)
                score = np.bincount(at_text, np.where(missed, 0.0, value), minlength=rows)
                h, begin = c.words(lower=True)
                n = np.diff(begin)
                text = np.concatenate([np.repeat(np.arange(rows), n), np.arange(rows)])
                word = np.concatenate([h.view(np.int64), np.full(rows, END_WORD)])
                at = np.searchsorted(frequent, word)
                hit = at < len(frequent)
                hit[hit] = frequent[at[hit]] == word[hit]
                known = np.bincount(text[hit], minlength=rows)
                base = np.bincount(text[hit], np.log10(seen[at[hit]] + 1.0), minlength=rows) - norm * (n + 1)
                of = np.repeat(np.array([WORD, GRAM], np.int32), [(~hit).sum(), missed.sum()])
                text, word = np.concatenate([text[~hit], at_text[missed]]), np.concatenate([word[~hit], gram[missed].view(np.int64)])
                order = np.lexsort((word, of, text))
                text, of, word = text[order], of[order], word[order]
                begin = np.flatnonzero(np.concatenate([np.ones(min(1, len(word)), bool), (word[1:] != word[:-1]) | (of[1:] != of[:-1]) | (text[1:] != text[:-1])]))
                times = np.diff(np.append(begin, len(word))).astype(np.int32)
                offsets = pa.array(np.concatenate([[0], np.cumsum(np.bincount(text[begin], minlength=rows))]).astype(np.int32))
                part = batch.slice(c.first, rows)
                lists = [pa.ListArray.from_arrays(offsets, pa.array(x)) for x in (word[begin], of[begin], times)]
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), part.column("held_out"), pa.array(n + 1), pa.array(known), pa.array(base), pa.array(score), pa.array(np.diff(c.offsets)), *lists],
                    names=["doc_id", "held_out", "n_tokens", "known", "base", "part_score", "n_bytes", "rare", "kinds", "times"],
                )

    each = written(docs.select("doc_id", "text", (~training).alias("held_out")).mapInArrow(run, schema).withColumn("row", F.monotonically_increasing_id()))
    asked = each.select("row", F.explode(F.arrays_zip("rare", "kinds", "times")).alias("w")).select("row", F.col("w.rare").alias("key"), F.col("w.kinds").alias("kind"), F.col("w.times").alias("times"))
    words = counts.filter(is_word & (F.col("n") > 0) & (F.col("n") < least)).select("key", "kind", F.log10(F.col("n") + 1).alias("value"))
    deep = tree.filter(F.col("n_all") < common).select("key", F.lit(GRAM).alias("kind"), F.col("score").alias("value"))
    total = lambda of, x: F.sum(F.when(F.col("kind") == of, x))
    weighed = F.col("times") * F.col("value")
    sums = asked.join(words.unionByName(deep), ["key", "kind"]).groupBy("row").agg(total(WORD, F.col("times")).alias("more"), total(WORD, weighed).alias("gain"), total(GRAM, weighed).alias("depths"))
    out = each.drop("rare", "kinds", "times").join(sums, "row", "left").withColumn("score", F.col("part_score") + F.coalesce("depths", F.lit(0.0)))
    return out.select(
        "doc_id",
        "held_out",
        "n_tokens",
        (F.col("known") + F.coalesce("more", F.lit(0))).alias("n_known"),
        F.lit(tokens).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("gain", F.lit(0.0))).alias("base_score"),
        "score",
        "n_bytes",
        (-F.col("score") * float(np.log2(10)) / F.greatest("n_bytes", F.lit(1))).alias("bits_per_byte"),
    )
