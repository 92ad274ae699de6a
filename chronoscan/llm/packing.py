"""Best-two-fit packing of tokenised documents into sequences of a fixed size.

A piece's fate depends on its length alone, so bins are planned from the histogram of lengths: at most `size` numbers, at
any input size. The plan fills a bin greedily with the longest piece that fits, then replaces the bin's smallest piece by
two unpacked pieces that fit the widened gap more tightly, and repeats the bin as often as the counts allow. Pieces are
then numbered within their length, and a number names a place in the plan.

Skew: a length that holds a third of all pieces is numbered in hashed buckets whose counts are added up beforehand, so no
task orders a whole length. Tokenised pieces are written once; the later steps read only their small columns. Edge cases:
null or empty text is the end mark alone; repeated rows are packed as often as they occur; an empty table gives none.
"""

from __future__ import annotations

import functools
import json
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import partitions, written

#: Pattern that parts text before the merges of byte-level vocabularies (fixed by the tokenizer).
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


@functools.cache
def encoder(path: str):
    """text -> ids as `tokenizers` gives them; the merges run in the faster library, on the same vocabulary."""
    import tiktoken
    from tokenizers import Tokenizer

    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]  # bytes that byte-level vocabularies write as themselves
    other = [b for b in range(256) if b not in set(plain)]
    byte_of = {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(other)}
    special = [x["content"] for x in spec.get("added_tokens", [])]
    ranks = {bytes(byte_of[c] for c in tok): i for tok, i in spec["model"]["vocab"].items() if tok not in special}
    fast = tiktoken.Encoding("chronoscan", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
    exact = Tokenizer.from_file(path)

    def encode(text: str) -> list[int]:
        if any(x in text for x in special):
            return exact.encode(text, add_special_tokens=False).ids
        return fast.encode_ordinary(text)

    return encode


def pieces(docs: DataFrame, tokenizer: str, size: int = 1024, end_id: int = 2, keep_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]): texts as ids with an end mark, cut from the back into full pieces."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(tokenizer)
        for batch in batches:
            rows: list[tuple] = []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = np.array([*encode(text.as_py() or ""), end_id], "<u4")
                first = (len(ids) - 1) % size + 1
                for k, lo in enumerate([0, *range(first, len(ids), size)]):
                    part = ids[lo : first if k == 0 else lo + size].tobytes()
                    rows.append((doc, k, lo, len(part) // 4, zlib.crc32(part), *([part] if keep_ids else [])))
            cols = list(zip(*rows, strict=True)) or [[] for _ in names]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, [batch.schema.field(0).type, *types], strict=True)], names=names)

    names = ["doc_id", "piece", "start", "length", "ids_crc32", *["ids"] * keep_ids]
    types = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), *[pa.binary()] * keep_ids]
    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, piece int, start long, length long, ids_crc32 long" + ", ids binary" * keep_ids
    return docs.select("doc_id", "text").mapInArrow(cut, schema)


def plan_bins(counts: dict[int, int], size: int) -> list[tuple[int, list[int]]]:
    """(how often, lengths in order) of every kind of bin, from the number of pieces of each length."""
    left = np.zeros(size + 1, np.int64)
    for length, n in counts.items():
        left[length] = n
    bins = []
    while left.any():
        inside: list[int] = []
        spare = left.copy()
        gap = size
        while gap and (fit := np.flatnonzero(spare[1 : gap + 1])).size:
            inside.append(int(fit[-1]) + 1)
            spare[inside[-1]] -= 1
            gap -= inside[-1]
        least = inside[-1]
        if gap:
            for total in range(gap + least, least, -1):
                x = np.arange(1, total // 2 + 1)
                met = (spare[x] > 0) & (spare[total - x] > (x == total - x))
                if met.any() and (pair := int(x[np.flatnonzero(met)[-1]])):
                    inside[-1:] = [total - pair, pair]
                    break
        used = np.bincount(inside, minlength=size + 1)
        times = int((left[used > 0] // used[used > 0]).min())
        left -= times * used
        bins.append((times, inside))
    return bins


def places(bins: list[tuple[int, list[int]]]) -> dict[int, tuple[list[int], list[int], list[int]]]:
    """For each length: first numbers of its runs, and what to add to a number to get its sequence, and its offset."""
    out: dict[int, tuple[list[int], list[int], list[int]]] = {}
    given: dict[int, int] = {}
    base = 0
    for times, inside in bins:
        offset = 0
        for length in inside:
            at = given.get(length, 0)
            runs = out.setdefault(length, ([], [], []))
            for of, value in zip(runs, (at, base - at, offset), strict=True):
                of.append(value)
            given[length] = at + times
            offset += length
        base += times
    return out


def numbered(cut: DataFrame) -> DataFrame:
    """`cut` with `number`: 0, 1, ... within each length."""
    spread = cut.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(partitions(cut.sparkSession))))
    counts = spread.groupBy("length", "bucket").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select("length", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    within = F.row_number().over(Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "ids_crc32"))
    return spread.withColumn("within", within).join(counts, ["length", "bucket"]).withColumn("number", F.col("within") - 1 + F.col("before")).drop("bucket", "within", "before")


def packed(docs: DataFrame, tokenizer: str, size: int = 1024, end_id: int = 2, keep_ids: bool = False) -> DataFrame:
    """`pieces` with sequence_id and offset: the pieces of a sequence stand side by side from 0."""
    cut = written(pieces(docs, tokenizer, size, end_id, keep_ids))
    counts = {r["length"]: r["count"] for r in cut.groupBy("length").count().collect()}  # `size` rows at most
    where = {k: tuple(np.array(x, np.int64) for x in v) for k, v in places(plan_bins(counts, size)).items()}

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, number = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("length", "number"))
            sequence, offset = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
            for v in np.unique(length):
                firsts, add, offsets = where[int(v)]
                rows = np.flatnonzero(length == v)
                run = np.searchsorted(firsts, number[rows], "right") - 1
                sequence[rows], offset[rows] = number[rows] + add[run], offsets[run]
            kept = batch.select([c for c in batch.schema.names if c != "number"])
            yield pa.RecordBatch.from_arrays([*kept.columns, pa.array(sequence), pa.array(offset)], names=[*kept.schema.names, "sequence_id", "offset"])

    numbers = numbered(cut)
    fields = [f"{f.name} {f.dataType.simpleString()}" for f in numbers.schema if f.name != "number"]
    return numbers.mapInArrow(place, ", ".join([*fields, "sequence_id long", "offset long"]))


def sequences(pieces_: DataFrame) -> DataFrame:
    """(sequence_id, n_tokens, ids, doc_ids) from `packed(..., keep_ids=True)`; ids is little-endian unsigned 32-bit."""
    parts = F.array_sort(F.collect_list(F.struct("offset", "ids", "doc_id")))
    grouped = pieces_.groupBy("sequence_id").agg(parts.alias("parts"), F.sum("length").alias("n_tokens"))
    joined = F.aggregate("parts", F.lit("").cast("binary"), lambda a, p: F.concat(a, p["ids"]))
    return grouped.select("sequence_id", "n_tokens", joined.alias("ids"), F.col("parts.doc_id").alias("doc_ids"))
