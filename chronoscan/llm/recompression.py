"""Substring dedup by recompression.

Each document's words become symbols, named by content. A round replaces runs of a symbol, then pairs whose first symbol
falls left and second right by a coin of their names, by new symbols; names are hashes of what they replace, so all tasks
name alike without a dictionary. Every symbol knows which words its making depended on; equal text of that extent makes an
equal symbol in any document. Each window of `width` words is filed under one symbol made inside it (of the last round if
there is one, else of the round before, else a word; the least name among equals), so equal windows are filed alike and
neighbours share a filing. Filings that two documents share reveal repeats; the windows' own hashes, carried along, verify
them, and a window is repeated if a document with a smaller doc_id holds it.

The names are the same function of content in every task, so the rounds need no exchange between them; two rounds are made
within a task, as a symbol of a third would reach beyond the window. Equality of windows rests on 108 bits of hashes: 60 of
the symbol's name and 48 of the window's words.

Skew: filings are sorted by symbol on Spark's side, which spills, and streamed; memory holds the distinct windows of one
symbol. A passage in a third of all documents is a long stream, not a group in memory. Edge cases: null or empty text has
no words; shorter texts have no window; repeats within one document are left; repeated rows and null ids give their own
result rows, and a null id neither removes nor loses words; an empty table gives none.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytes64 import _BASE, _INVERSE, U, chunks, mix, powers
from .common import partitions, written

#: Bytes of a window's hash that travel with its filing.
PROOF = 6
#: Rows looked at together: their groups are numbered in the two bytes that a proof leaves of a long.
GROUPS = 1 << 15


def compress(sym: np.ndarray, lo: np.ndarray, hi: np.ndarray, doc: np.ndarray, salt: int):
    """One round over the symbols of many documents; [lo, hi) are the words each depends on.

    Returns the next symbols in the same form, and (names, lo, hi) of those made in this round.
    """
    fresh = np.flatnonzero(np.concatenate([[True], (sym[1:] != sym[:-1]) | (doc[1:] != doc[:-1])]))
    last = np.append(fresh[1:], len(sym)) - 1
    count = last - fresh + 1
    # a run is maximal because of its neighbours; behind a document's edge stands a word of no window
    left = np.where((fresh > 0) & (doc[fresh - 1] == doc[fresh]), lo[fresh - 1], lo[fresh] - 1)
    after = np.minimum(last + 1, len(sym) - 1)
    right = np.where((last + 1 < len(sym)) & (doc[after] == doc[last]), hi[after], hi[last] + 1)
    name = np.where(count > 1, mix(sym[fresh] * U(0x9FB21C651E98DF25) + count.astype(U) + U(salt)), sym[fresh])
    sym, lo, hi, doc = name, np.minimum(left, lo[fresh]), np.maximum(right, hi[last]), doc[fresh]
    runs = (sym[count > 1], lo[count > 1], hi[count > 1])

    coin = (mix(sym ^ U(salt)) & U(1)).astype(bool)
    joined = np.zeros(len(sym), bool)
    joined[:-1] = coin[:-1] & ~coin[1:] & (doc[:-1] == doc[1:])
    second = np.zeros(len(sym), bool)
    second[1:] = joined[:-1]
    i = np.flatnonzero(joined)
    name = sym.copy()
    name[i] = mix(sym[i] * U(0xC2B2AE3D27D4EB4F) + mix(sym[i + 1]) + U(salt))
    # a symbol stays single because of the neighbour it might have joined
    none_right = np.append(doc[1:] != doc[:-1], True)
    none_left = np.concatenate([[True], doc[1:] != doc[:-1]])
    to_right = np.where(none_right, hi + 1, np.append(hi[1:], 0))
    to_left = np.where(none_left, lo - 1, np.concatenate([[0], lo[:-1]]))
    new_lo, new_hi = np.where(coin, lo, to_left), np.where(coin, to_right, hi)
    new_lo[i], new_hi[i] = lo[i], hi[i + 1]
    keep = ~second
    pairs = (name[i], new_lo[i], new_hi[i])
    return (name[keep], new_lo[keep], new_hi[keep], doc[keep]), [np.concatenate(x) for x in zip(runs, pairs, strict=True)]


def filings(h: np.ndarray, first: np.ndarray, width: int, rounds: int = 2) -> tuple[np.ndarray, np.ndarray]:
    """(window, name): every window's first word, and the symbol it is filed under. Windows lie within one text."""
    n = len(h)
    doc = np.repeat(np.arange(len(first) - 1), np.diff(first))
    state = (h, np.arange(n), np.arange(1, n + 1), doc)
    made = [(h, state[1], state[2])]
    for r in range(rounds):
        if len(state[0]):
            state, new = compress(*state, salt=0x1B873593 * (r + 1))
            made.append(new)
    best = np.full(n, np.iinfo(np.uint64).max, U)
    for level, (name, lo, hi) in enumerate(made):
        rank = (mix(name) >> U(4)) | (U(rounds - level) << U(60))
        extent = hi - lo
        for size in range(1, width + 1):
            mine = np.flatnonzero((extent == size) & (lo >= 0) & (hi <= n))
            if not len(mine):
                continue
            at = np.full(n, np.iinfo(np.uint64).max, U)
            order = mine[np.lexsort((rank[mine], lo[mine]))]
            order = order[np.concatenate([[True], lo[order[1:]] != lo[order[:-1]]])]
            at[lo[order]] = rank[order]
            reach, have = width - size + 1, 1  # the least over at[w : w + reach]
            while have < reach:
                step = min(have, reach - have)
                at[: n - step] = np.minimum(at[: n - step], at[step:])
                have += step
            best = np.minimum(best, at)
    window = np.flatnonzero(np.arange(n) + width <= np.repeat(first[1:], np.diff(first)))
    return window, best[window]


def file_windows(docs: DataFrame, width: int) -> DataFrame:
    """(name, doc_id, at, proofs): runs of windows from word `at` on that are filed under one symbol, with their hashes."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0)
            for c in chunks(batch.column(1)):
                h, first = c.words(lower=False)
                if not len(h):
                    continue
                window, name = filings(h, first, width)
                if not len(window):
                    continue
                sums = np.concatenate([np.zeros(1, U), np.cumsum(h * powers(_BASE, len(h)))])
                proof = mix((sums[window + width] - sums[window]) * powers(_INVERSE, len(h) + 1)[window])
                doc = np.searchsorted(first, window, "right") - 1
                begin = np.flatnonzero(np.concatenate([[True], (name[1:] != name[:-1]) | (window[1:] != window[:-1] + 1) | (doc[1:] != doc[:-1])]))
                short = proof.view(np.uint8).reshape(-1, 8)[:, :PROOF]
                offsets = np.append(begin, len(window)).astype(np.int64) * PROOF
                blobs = pa.Array.from_buffers(pa.binary(), len(begin), [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(short))])
                at = (window - first[doc])[begin].astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(name[begin].view(np.int64)), ids.slice(c.first, c.last - c.first).take(pa.array(doc[begin])), pa.array(at), blobs], names=["name", "doc_id", "at", "proofs"])

    return docs.filter("doc_id IS NOT NULL").select("doc_id", "text").mapInArrow(run, f"name long, doc_id {kind}, at int, proofs binary")


def repeated_spans(filed: DataFrame, width: int) -> DataFrame:
    """(doc_id, first, last): words first..last-1 lie in windows that a document with a smaller doc_id holds."""
    kind = filed.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_name, seen, owners = None, np.zeros(0, U), None
        for batch in (b.slice(at, GROUPS) for b in batches for at in range(0, b.num_rows, GROUPS)):
            name, at = batch.column("name").to_numpy(), batch.column("at").to_numpy()
            ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            col = batch.column("proofs")
            _, o, data = col.buffers()
            o = np.frombuffer(o, np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64)
            raw = np.zeros((int(o[-1] - o[0]) // PROOF, 8), np.uint8)
            raw[:, :PROOF] = np.frombuffer(data, np.uint8)[o[0] : o[-1]].reshape(-1, PROOF)
            proof, each = raw.view(U).ravel(), np.diff(o) // PROOF
            group = np.cumsum(np.concatenate([[0], name[1:] != name[:-1]]))
            row = np.repeat(np.arange(len(name)), each)
            carried = open_name is not None and name[0] == open_name
            lone = np.bincount(group) == 1
            lone[-1] = False
            lone[0] &= not carried
            use = np.flatnonzero(~lone[group[row]])
            key = (group[row[use]].astype(U) << U(48)) | proof[use]
            _, where, inverse = np.unique(key, return_index=True, return_inverse=True)
            owner = ids[row[use[where]]][inverse]
            tail = group[row[use]] == group[-1]
            if carried:
                head = np.flatnonzero(group[row[use]] == 0)
                spot = np.searchsorted(seen, proof[use[head]])
                hit = spot < len(seen)
                hit[hit] = seen[spot[hit]] == proof[use[head]][hit]
                owner[head[hit]] = owners[spot[hit]]
            new, at_new = np.unique(proof[use[tail]], return_index=True)
            of_new = owner[tail][at_new]
            if carried and group[-1] == 0:
                fresh = ~np.isin(new, seen)
                new, of_new = np.concatenate([seen, new[fresh]]), np.concatenate([owners, of_new[fresh]])
                order = np.argsort(new)
                new, of_new = new[order], of_new[order]
            open_name, seen, owners = name[-1], new, of_new
            gone = np.zeros(len(row), bool)
            gone[use] = owner != ids[row[use]]
            if gone.any():
                place = np.arange(len(row)) - np.repeat(o[:-1] - o[0], each) // PROOF
                begin = np.flatnonzero(gone & ~np.concatenate([[False], gone[:-1] & (row[1:] == row[:-1])]))
                end = np.flatnonzero(gone & ~np.append(gone[1:] & (row[1:] == row[:-1]), False))
                first = at[row[begin]] + place[begin]
                last = at[row[end]] + place[end] + width
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(pa.array(row[begin])), pa.array(first.astype(np.int32)), pa.array(last.astype(np.int32))], names=["doc_id", "first", "last"])

    spread = filed.repartition(partitions(filed.sparkSession), "name").sortWithinPartitions("name", "doc_id", "at")
    return spread.mapInArrow(run, f"doc_id {kind}, first int, last int")


def cleaned(docs: DataFrame, width: int = 13) -> DataFrame:
    """(doc_id, n_words, n_removed, kept): what is left of each document, words joined by one space, as binary."""
    spans = repeated_spans(file_windows(docs, width), width)
    spans = written(spans.groupBy(F.col("doc_id").alias("id")).agg(F.array_sort(F.collect_list(F.struct("first", "last"))).alias("spans")))
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, removed, kept = [], [], []
            for text, parts in zip(batch.column("text"), batch.column("spans"), strict=True):
                words = (text.as_py() or b"").split()
                n.append(len(words))
                if parts.is_valid:
                    keep = np.ones(len(words), bool)
                    for p in parts.as_py():
                        keep[p["first"] : p["last"]] = False
                    words = [w for w, k in zip(words, keep.tolist(), strict=True) if k]
                removed.append(n[-1] - len(words))
                kept.append(b" ".join(words))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(kept, pa.binary())], names=["doc_id", "n_words", "n_removed", "kept"])

    texts = docs.select("doc_id", F.col("text").cast("binary").alias("text"))
    both = texts.join(spans, F.col("doc_id") == F.col("id"), "left").select("doc_id", "text", "spans")
    return both.mapInArrow(run, f"doc_id {kind}, n_words long, n_removed long, kept binary")
