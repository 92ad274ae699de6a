"""Interpolated modified Kneser-Ney trigrams of any number of texts: the model is dealt to tasks and tokens travel to it.

A token goes with the two words before it to the place of the word before it, where the counts of its trigram, of its pair and
of both contexts lie. Tokens travel in packed blobs, a chunk of documents to a place, with the chunk's words as a dictionary; sums by
document come back. Words of which a place knows no count go on to the place of their own counts. A task holds one place's counts.

Skew: the contexts of frequent words are dealt to several places, with the words' pairs; which words these are is guessed from
some texts and decides where counts lie, never what they are.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce
from itertools import groupby
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark import Broadcast, TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytes64 import Chunk, U, chunks, mix
from .common import dropped_shuffles, written

#: Words are 48 bits of their hashes; 0 stands for any word that the model does not know.
NAME, UNKNOWN = U((1 << 48) - 1), U(0)
BOS, EOS = U(0x243F6A8885A308D3) & NAME, U(0x13198A2E03707344) & NAME
#: Bits a word in the filter of known words, and at most; where it is full, more unknown words travel.
FILTER_BITS, MOST_BITS = 8, 1 << 28
ROW = "place int, kind int, chunk long, blob binary"
#: Kinds of rows, in the order in which a place needs them; places of a frequent word; tokens kept back for a blob.
PAIRS, TRAINED, ABOUT, TOKENS, SUMS, ONES, ASKED, SIZES = range(8)
WIDE, HELD = 8, 500_000
#: Texts counted at a place, and packed by a task: few and large blobs share more names; places, at least.
PLACE_TEXTS, TASK_TEXTS, LEAST_PLACES = 3072, 4096, 12
#: Parts of the documents whose tokens travel one after the other: disk holds one part's tokens beside the counts.
WAVES = 4
Row = tuple[int, int, int, bytes]
_ZSTD = pa.Codec("zstd", compression_level=1)


def packed(*arrays: np.ndarray) -> bytes:
    """Arrays by byte planes, since high bytes repeat, and compressed."""
    head = np.array([len(arrays), *(x for a in arrays for x in (a.itemsize, len(a)))], np.int64)
    planes = [np.ascontiguousarray(np.ascontiguousarray(a).view(np.uint8).reshape(len(a), a.itemsize).T).tobytes() for a in arrays]
    body = b"".join([head.tobytes(), *planes])
    return len(body).to_bytes(8, "little") + _ZSTD.compress(body, asbytes=True)


def unpacked(blob: bytes) -> list[np.ndarray]:
    """The arrays, as unsigned whole numbers of their widths."""
    body = np.frombuffer(_ZSTD.decompress(blob[8:], int.from_bytes(blob[:8], "little")), np.uint8)
    n = int(body[:8].view(np.int64)[0])
    at, out = 8 + 16 * n, []
    for size, length in body[8:at].view(np.int64).reshape(n, 2).tolist():
        out.append(np.ascontiguousarray(body[at : at + size * length].reshape(size, length).T).reshape(-1).view(f"u{size}"))
        at += size * length
    return out


def narrow(x: np.ndarray) -> np.ndarray:
    return x.astype(np.min_scalar_type(int(x.max(initial=0))))


def two(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return mix(mix(a * U(0x9E3779B97F4A7C15)) + b)


def three(context: np.ndarray, word: np.ndarray) -> np.ndarray:
    return mix(context + mix(word))


def stream(c: Chunk) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text of each token, words with two starts and an end for each text, place of each token among them); ends are tokens."""
    h, first = c.words(lower=True)
    n = np.diff(first)
    rows = len(n)
    text = np.repeat(np.arange(rows), n + 1)
    words = np.full(len(h) + 3 * rows, BOS, U)  # two starts, words, end
    words[np.arange(len(h)) + np.repeat(np.arange(rows), n) * 3 + 2] = h & NAME
    words[first[1:] + np.arange(1, rows + 1) * 3 - 1] = EOS
    return text, words, np.arange(len(h) + rows) + (text + 1) * 2


def streams(texts: pa.Array, most: int = 5 << 20) -> Iterator[tuple[slice, tuple[np.ndarray, np.ndarray, np.ndarray]]]:
    """(rows, their stream) of about `most` bytes: hashing takes many times a chunk's bytes, what follows does not."""
    held, size, n, at = [], 0, 0, 0
    for c in chunks(texts, 1 << 20):
        text, words, place = stream(c)
        held.append((text + (c.first - n), words, place + at))
        size, at = size + len(c.data), at + len(words)
        if size >= most or c.last == len(texts):
            yield slice(n, c.last), tuple(np.concatenate(x) for x in zip(*held, strict=True))
            held, size, n, at = [], 0, c.last, 0


def own_place(word: np.ndarray, places: int) -> np.ndarray:
    return ((word >> U(20)) % U(places)).astype(np.int64)


def spread(before: np.ndarray, first: np.ndarray, places: int, frequent: np.ndarray) -> np.ndarray:
    """Place of the trigrams that begin with `first`, `before`."""
    lane = np.where(np.isin(before, frequent), (first >> U(40)) % U(WIDE), U(0)).astype(np.int64)
    place = (own_place(before, places) + lane * (places // WIDE + 1)) % places
    lost = np.flatnonzero(before == UNKNOWN)  # nothing is known of these contexts: any place will do
    place[lost] = np.where(first[lost] == UNKNOWN, lost // 4096 % places, own_place(first[lost], places))
    return place


def lanes(before: np.ndarray, places: int, frequent: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows, their places) of pairs, once for each place where their contexts lie."""
    every, often = np.arange(len(before)), np.flatnonzero(np.isin(before, frequent))
    home, seen = own_place(before, places), [own_place(before, places)]
    yield every, home
    for lane in range(1, WIDE):
        to = (home + lane * (places // WIDE + 1)) % places
        fresh = often[np.all([s[often] != to[often] for s in seen], axis=0)]  # few places: lanes meet
        seen.append(to)
        yield fresh, to[fresh]


def parts(place: np.ndarray, places: int) -> Iterator[tuple[int, np.ndarray]]:
    """(place, its rows in order)."""
    order = np.argsort(place, kind="stable")
    cut = np.searchsorted(place[order], np.arange(places + 1))
    for p in np.flatnonzero(np.diff(cut)).tolist():
        yield p, order[cut[p] : cut[p + 1]]


def dealt(text: np.ndarray, words: np.ndarray, at: np.ndarray, places: int, frequent: np.ndarray) -> Iterator[tuple[int, bytes]]:
    """(place, blob): names of words, the three words of each token by place among them, and steps from text to text."""
    names, ids = np.unique(words, return_inverse=True)
    for p, i in parts(spread(words[at - 1], words[at - 2], places, frequent), places):
        used, local, n = np.unique(np.concatenate([ids[at[i] - 2], ids[at[i] - 1], ids[at[i]]]), return_inverse=True, return_counts=True)
        order = np.arange(len(used))
        if len(used) > 256:  # numbers of one byte for the words met most
            often = np.zeros(len(used), bool)
            often[np.argpartition(n, -256)[-256:]] = True
            order = np.argsort(~often, kind="stable")
        rank = np.empty(len(used), np.int64)
        rank[order] = np.arange(len(used))
        yield p, packed(np.diff(names[used[order]], prepend=U(0)), *(narrow(x) for x in rank[local].reshape(3, -1)), narrow(np.diff(text[i], prepend=0)))


def words_of(blob: bytes) -> tuple[np.ndarray, ...]:
    """(two words before, word before, word, text) of each token."""
    names, a, b, c, steps = unpacked(blob)
    names = np.cumsum(names)
    return names[a], names[b], names[c], np.cumsum(steps.astype(np.int64))


def packed_pairs(b: np.ndarray, c: np.ndarray, *counts: np.ndarray) -> bytes:
    """Pairs with counts in the order of their names, which both words share."""
    names, ids = np.unique(np.concatenate([b, c]), return_inverse=True)
    b, c = ids.reshape(2, -1)
    order = np.lexsort((c, b))
    return packed(np.diff(names, prepend=U(0)), narrow(np.diff(b[order], prepend=0)), narrow(c[order]), *(narrow(x[order]) for x in counts))


def pairs_of(blob: bytes) -> list[np.ndarray]:
    names, b, c, *counts = unpacked(blob)
    names = np.cumsum(names)
    return [names[np.cumsum(b.astype(np.int64))], names[c], *counts]


def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[Row]:
    for batch in batches:
        for i in range(batch.num_rows):
            yield tuple(batch.column(k)[i].as_py() for k in range(4))


def told(made: Iterator[Row]) -> Iterator[pa.RecordBatch]:
    """Batches of about 4 MB."""
    schema = pa.schema([("place", pa.int32()), ("kind", pa.int32()), ("chunk", pa.int64()), ("blob", pa.binary())])
    held, size = [], 0

    def batch() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*held, strict=True), schema, strict=True)], schema=schema)

    for row in made:
        held.append(row)
        size += len(row[3])
        if size > 4 << 20:
            yield batch()
            held, size = [], 0
    if held:
        yield batch()


def stage(df: DataFrame, places: int, fn: Callable[[Iterator[Row]], Iterator[Row]]) -> DataFrame:
    """Rows by place, kind and chunk through `fn`."""
    sorted_ = df.repartitionById(places, F.col("place")).sortWithinPartitions("place", "kind", "chunk")
    return sorted_.mapInArrow(lambda batches: told(fn(rows(batches))), ROW)


def by_place(made: Iterator[Row]) -> Iterator[tuple[int, Iterator[Row]]]:
    return groupby(made, key=lambda r: r[0])


def summed(names: tuple[np.ndarray, ...], n: np.ndarray) -> tuple[tuple[np.ndarray, ...], np.ndarray]:
    """Distinct rows of `names`, known by the first, with the sums of `n`."""
    order = np.argsort(names[0], kind="stable")
    key = names[0][order]
    new = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
    del key
    return tuple(x[order[new]] for x in names), (np.add.reduceat(n[order], new, dtype=np.int64) if len(new) else np.zeros(0, np.int64))


def sizes(n: np.ndarray, order: int) -> bytes:
    """Counts 1 to 4, those of three or more, the sum, and the order they are of."""
    return packed(np.array([*(np.count_nonzero(n == i) for i in (1, 2, 3, 4)), np.count_nonzero(n >= 3), n.sum(), order], np.uint64))


class Counts:
    """What all places share: where counts lie, and how many counts of each order there are."""

    def __init__(self, places: int, frequent: np.ndarray) -> None:
        self.places, self.homes, self.frequent = places, max(min(places, LEAST_PLACES), places // 8), frequent

    def sized(self, table: DataFrame) -> None:
        found = np.zeros((4, 6))
        for r in table.filter(F.col("kind") == SIZES).select("blob").toLocalIterator():
            (x,) = unpacked(r[0])
            found[int(x[6])] += x[:6].astype(float)
        self.discounts = [discounts_of(x[:4]) for x in found]
        ones, twos, _, _, more, self.total = found[1]
        self.kinds = ones + twos + more
        self.left = float(np.dot(self.discounts[1], (ones, twos, more)))
        self.unknown = float(np.log10(self.left / self.total / (self.kinds + 1))) if self.total else 0.0

    def packed(self, docs: DataFrame, columns: tuple[str, ...] = (), known: Broadcast | None = None) -> DataFrame:
        """Blobs of the tokens; with `columns`, one row a chunk says what its documents are, and words not `known` are one."""
        places, frequent, kind = self.places, self.frequent, TOKENS if columns else TRAINED

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[Row]:
            chunk = TaskContext.get().partitionId() << 32
            for batch in batches:
                for at, tokens in streams(batch.column("text")):
                    if columns:
                        about = batch.slice(at.start, at.stop - at.start).select(list(columns))
                        about = pa.RecordBatch.from_arrays([*about.columns, pa.array(np.bincount(tokens[0]) - 1)], names=[*columns, "n_words"])
                        sink = pa.BufferOutputStream()
                        with pa.ipc.new_stream(sink, about.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as w:
                            w.write_batch(about)
                        yield chunk % places, ABOUT, chunk, sink.getvalue().to_pybytes()
                    if known is not None:
                        words, bits = tokens[1], known.value
                        bit = words & U(8 * len(bits) - 1)
                        words[(bits[bit >> U(3)] >> (bit & U(7)).astype(np.uint8)) & 1 == 0] = UNKNOWN
                    for p, blob in dealt(*tokens, places, frequent):
                        yield p, kind, chunk, blob
                    chunk += 1

        return docs.select(*columns, "text").mapInArrow(lambda b: told(run(b)), ROW)

    def first_counts(self, made: Iterator[Row]) -> Iterator[Row]:
        """Distinct words before each pair, by place of the pair's first word, and how often trigrams occur."""
        for _, part in by_place(made):
            a, b, c = (np.concatenate(x) for x in zip(*(words_of(r[3])[:3] for r in part), strict=True))
            (_, b, c), n = summed((three(two(a, b), c), b, c), np.ones(len(a), np.uint8))
            yield 0, SIZES, 0, sizes(n, 3)
            (_, b, c), n = summed((two(b, c), b, c), np.ones(len(b), np.uint8))
            for p, i in parts(own_place(b, self.places), self.places):
                yield p, PAIRS, 0, packed_pairs(b[i], c[i], n[i])

    def pair_counts(self, made: Iterator[Row]) -> Iterator[Row]:
        """Pairs whose contexts lay in several places put together; they go on to the places of their second words."""
        for _, part in by_place(made):
            held = []
            for r in part:
                if r[1] == SIZES:
                    yield r
                else:
                    held.append(pairs_of(r[3]))
            if held:
                b, c, n = (np.concatenate(x) for x in zip(*held, strict=True))
                (_, b, c), n = summed((two(b, c), b, c), n)
                yield 0, SIZES, 0, sizes(n, 2)
                for p, i in parts(own_place(c, self.homes), self.homes):
                    yield p, PAIRS, 0, packed_pairs(b[i], c[i], n[i])

    def word_counts(self, made: Iterator[Row]) -> Iterator[Row]:
        """How many pairs end with each word, and the pairs with that, for all places where their contexts lie."""
        for home, part in by_place(made):
            held = []
            for r in part:
                if r[1] == SIZES:
                    yield r
                else:
                    held.append(pairs_of(r[3]))
            if held:
                b, c, n = (np.concatenate(x) for x in zip(*held, strict=True))
                word, inverse, many = np.unique(c, return_inverse=True, return_counts=True)
                yield 0, SIZES, 0, sizes(many, 1)
                yield home, ONES, 0, packed(word, narrow(many))
                for at, places in lanes(b, self.places, self.frequent):
                    for p, i in parts(places, self.places):
                        i = at[i]
                        yield p, PAIRS, 0, packed_pairs(b[i], c[i], n[i], many[inverse[i]])

    def taken(self, n: np.ndarray, order: int) -> np.ndarray:
        return np.array([0.0, *self.discounts[order]])[np.minimum(n, 3).astype(np.int64)]

    def p1(self, n: np.ndarray) -> np.ndarray:
        return (n - self.taken(n, 1)) / self.total + self.left / self.total / (self.kinds + 1)


class Model(NamedTuple):
    """What tasks share, blobs of the texts counted, and blobs of pairs and words with their counts."""

    counts: Counts
    trained: DataFrame
    table: DataFrame


def discounts_of(counts: np.ndarray) -> tuple[float, float, float]:
    """Discounts of counts 1, 2 and 3 or more, from how many counts are 1, 2, 3 and 4."""
    n1, n2, n3, n4 = (float(x) for x in counts)
    y = n1 / (n1 + 2 * n2) if n1 + n2 else 0.5
    out = [k - (k + 1) * y * b / a if a else y * k for k, a, b in ((1, n1, n2), (2, n2, n3), (3, n3, n4))]
    return tuple(min(max(d, 0.05), k - 0.05) for k, d in zip((1, 2, 3), out, strict=True))


def look(names: np.ndarray, values: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(found, value or 0); names are sorted."""
    if not len(names):
        return np.zeros(len(keys), bool), np.zeros(len(keys))
    at = np.minimum(np.searchsorted(names, keys), len(names) - 1)
    hit = names[at] == keys
    return hit, np.where(hit, values[at], 0.0)


class Place:
    """log10 probabilities of one place's trigrams, pairs and words, and the log10 weights that its contexts leave."""

    def __init__(self, m: Counts, pairs: list[list[np.ndarray]], trained: list[tuple[np.ndarray, ...]]) -> None:
        none = [np.zeros(0, U)] * 4
        b, c, n, many = (np.concatenate(x) for x in zip(*(pairs or [none]), strict=True))
        pairs.clear()
        pair = two(b, c)
        order = np.argsort(pair)
        b, c, n, many, self.pair = b[order], c[order], n[order].astype(np.int64), many[order].astype(np.int64), pair[order]
        self.word, first = np.unique(c, return_index=True)
        self.word_log = np.log10(m.p1(many[first])) if len(first) else np.zeros(0)
        self.before, p2, rest = self.interpolated(m, 2, b, n, m.p1(many) if len(many) else np.zeros(0))
        self.pair_log, self.before_log = np.log10(p2), np.log10(rest)
        x, y, z = (np.concatenate(t) for t in zip(*(trained or [tuple(none[:3])]), strict=True))
        trained.clear()
        context = two(x, y)
        (self.key, context, pair), n = summed((three(context, z), context, two(y, z)), np.ones(len(x), np.uint8))
        self.context, p3, rest = self.interpolated(m, 3, context, n, look(self.pair, p2, pair)[1])
        self.key_log, self.context_log = np.log10(p3), np.log10(rest)

    @staticmethod
    def interpolated(m: Counts, order: int, context: np.ndarray, n: np.ndarray, lower: np.ndarray) -> tuple[np.ndarray, ...]:
        names, inverse = np.unique(context, return_inverse=True)
        take = m.taken(n, order)
        total, taken = np.bincount(inverse, n, minlength=len(names)), np.bincount(inverse, take, minlength=len(names))
        rest = taken / total
        return names, (n - take) / total[inverse] + rest[inverse] * lower, rest

    def logs(self, a: np.ndarray, b: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(log10 probability, without that of the word where it is asked for elsewhere; tokens where it is)."""
        context = two(a, b)
        hit, value = look(self.key, self.key_log, three(context, c))
        todo = np.flatnonzero(~hit)
        value[todo] += look(self.context, self.context_log, context[todo])[1]
        hit, v = look(self.pair, self.pair_log, two(b[todo], c[todo]))
        value[todo] += v
        todo = todo[~hit]
        value[todo] += look(self.before, self.before_log, b[todo])[1]
        hit, v = look(self.word, self.word_log, c[todo])
        value[todo] += v
        return value, todo[~hit]


def sums(text: np.ndarray, value: np.ndarray) -> bytes:
    """Texts of a chunk, and their sums."""
    each, inverse = np.unique(text, return_inverse=True)
    return packed(narrow(each), np.bincount(inverse, value, minlength=len(each)).view(U))


def log_probabilities(docs: DataFrame, model: Model, columns: tuple[str, ...]) -> DataFrame:
    """`columns` with n_words and log_prob (log10) of each row of `docs`, a part of them by a hash of `columns` after the other."""
    m, trained, table = model
    homes = m.homes

    def asked(held: list[tuple[np.ndarray, ...]]) -> Iterator[Row]:
        if held:
            chunk, text, word = (np.concatenate(x) for x in zip(*held, strict=True))
            each, inverse = np.unique(chunk, return_inverse=True)
            for p, i in parts(own_place(word, homes), homes):
                yield p, ASKED, 0, packed(each.view(U), narrow(inverse[i]), narrow(text[i]), word[i])

    def score(made: Iterator[Row]) -> Iterator[Row]:
        for _, part in by_place(made):
            pairs, trained, place, held = [], [], None, []
            for _, kind, chunk, blob in part:
                if kind == PAIRS:
                    pairs.append(pairs_of(blob))
                elif kind == TRAINED:
                    trained.append(words_of(blob)[:3])
                elif kind == ABOUT:
                    yield chunk % homes, kind, chunk, blob
                else:
                    if place is None:
                        place = Place(m, pairs, trained)  # empties both
                    *words, text = words_of(blob)
                    value, open_ = place.logs(*words)
                    yield chunk % homes, SUMS, chunk, sums(text, value)
                    held.append((np.full(len(open_), chunk), text[open_], words[2][open_]))
                    if sum(len(x[0]) for x in held) > HELD:
                        yield from asked(held)
                        held = []
            yield from asked(held)

    def found(held: list[tuple[np.ndarray, ...]]) -> Iterator[Row]:
        if held:
            chunk, text, value = (np.concatenate(x) for x in zip(*held, strict=True))
            each, inverse = np.unique(chunk, return_inverse=True)
            for p, i in parts(inverse, len(each)):
                yield int(each[p]) % homes, SUMS, int(each[p]), sums(text[i], value[i])

    def ones(made: Iterator[Row]) -> Iterator[Row]:
        for _, part in by_place(made):
            word = log = np.zeros(0)
            held = []
            for _, kind, chunk, blob in part:
                if kind == ONES:
                    word, n = unpacked(blob)
                    log = np.log10(m.p1(n.astype(np.int64)))
                elif kind != ASKED:
                    yield chunk % homes, kind, chunk, blob
                else:
                    each, at, text, asked_ = unpacked(blob)
                    hit, value = look(word, log, asked_)
                    held.append((each.view(np.int64)[at], text, np.where(hit, value, m.unknown)))
                    if sum(len(x[0]) for x in held) > HELD:
                        yield from found(held)
                        held = []
            yield from found(held)

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        about, total, last = None, None, None

        def whole() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([*about.columns, pa.array(total)], names=[*columns, "n_words", "log_prob"])

        for _, kind, chunk, blob in rows(batches):
            if chunk != last:
                if about is not None:
                    yield whole()
                last, about = chunk, None
            if kind == ABOUT:
                about = pa.ipc.open_stream(blob).read_next_batch()
                total = np.zeros(about.num_rows)
            else:
                text, value = unpacked(blob)
                total[text] += value.view(float)
        if about is not None:
            yield whole()

    kind = F.col("kind")
    known = docs.sparkSession.sparkContext.broadcast(known_words(table, m))
    kinds = [f"`{x}` {docs.schema[x].dataType.simpleString()}" for x in columns]
    schema = ", ".join([*kinds, "n_words long, log_prob double"])

    def scored(wave: int) -> DataFrame:
        some = docs.filter(F.pmod(F.xxhash64(*columns), F.lit(WAVES)) == wave)
        made = stage(table.filter(kind == PAIRS).unionByName(trained).unionByName(m.packed(some, columns, known)), m.places, score)
        made = stage(table.filter(kind == ONES).unionByName(made), homes, ones)
        return written(made.repartitionById(homes, F.col("place")).sortWithinPartitions("chunk", "kind", "blob").mapInArrow(finish, schema))

    out = []
    for wave in range(WAVES):
        out.append(scored(wave))
        dropped_shuffles(docs.sparkSession)
    return reduce(DataFrame.unionByName, out)


def known_words(table: DataFrame, m: Counts) -> np.ndarray:
    """Bits, one set for each word of the model, and some that words share: words whose bit is not set are unknown."""
    size = 1 << 10
    while size < min(MOST_BITS, FILTER_BITS * m.kinds):
        size *= 2
    bits = np.zeros(size // 8, np.uint8)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def made() -> Iterator[Row]:
            for place, kind, _, blob in rows(batches):
                yield place, kind, 0, packed(np.diff(np.unique(unpacked(blob)[0] & U(size - 1)), prepend=U(0)))

        return told(made())

    def put(at: np.ndarray) -> None:
        np.bitwise_or.at(bits, at >> U(3), np.uint8(1) << (at & U(7)).astype(np.uint8))

    put(np.array([BOS & U(size - 1)]))
    for r in table.filter(F.col("kind") == ONES).mapInArrow(run, ROW).select("blob").toLocalIterator():
        put(np.cumsum(unpacked(r[0])[0]))
    return bits


def frequent_words(trusted: DataFrame) -> np.ndarray:
    """Words that are often more than one in 500 of some texts' tokens."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for c in chunks(batch.column(0)):
                word, n = np.unique(stream(c)[1], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(word[n > n.sum() / 500].view(np.int64))], names=["word"])

    found = trusted.select("text").limit(500).mapInArrow(run, "word long").distinct().limit(1000).collect()
    return np.array([r[0] for r in found], np.int64).view(U)


def counted(trusted: DataFrame, texts: int, places: int | None = None) -> Model:
    """Counts of `trusted`, about `texts` texts, dealt to `places` places: as many as it takes for a task to hold one."""
    m = Counts(places or max(LEAST_PLACES, texts // PLACE_TEXTS + 1), frequent_words(trusted))
    trained = m.packed(trusted.coalesce(max(LEAST_PLACES, texts // TASK_TEXTS)))  # made twice: written, it would take more disk
    table = stage(stage(trained, m.places, m.first_counts), m.places, m.pair_counts)
    table = written(stage(table, m.homes, m.word_counts))
    dropped_shuffles(trusted.sparkSession)
    m.sized(table)
    return Model(m, trained, table)
