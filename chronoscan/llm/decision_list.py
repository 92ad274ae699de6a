"""Quality rules learned as a decision list and run as one Spark conditional expression.

`features` measures whole texts with built-in functions only. `learn` fits on at most `sample_rows` labelled documents
(those with the smallest hash of their id): sequential covering grows a conjunction of thresholds by information gain on
two thirds of the sample, prunes it on the last third, keeps it if it is precise enough there, removes what it covers and
goes on. The list that results is a tuple of plain rules; `verdict` turns it into `CASE WHEN`.

Skew: everything is computed within a row, with no exchange, so no key can be hot. Edge cases: null or empty text has no
words and zero in every measure; repeated rows give repeated results; without labels the list is empty and keeps all.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, words

#: Measured ratios and sizes that rules may test.
FEATURES = ("n_words", "mean_word", "symbol_rate", "dup_line_rate", "repeat_rate", "upper_rate", "digit_rate", "mark_rate", "distinct_rate", "line_words")


@dataclass(frozen=True)
class Rule:
    """Reject where every (feature, sign, bound) holds; sign is '<=' or '>='."""

    tests: tuple[tuple[str, str, float], ...]

    def column(self) -> Column:
        out = F.lit(True)
        for name, sign, bound in self.tests:
            out = out & ((F.col(name) <= bound) if sign == "<=" else (F.col(name) >= bound))
        return out


def repeat_words(ws: str) -> list[tuple[str, Column]]:
    """Columns, each built on those before, that count the words inside repeated 3-word windows of array `ws`.

    A window's hash and its place share a long, so sorting longs brings equal windows together. That only picks candidates:
    those are sorted again by their words, and a window counts as repeated if another has the same three.
    """
    key = lambda x: F.call_function("shiftrightunsigned", x, F.col("_b"))
    at = lambda name, i: F.get(F.col(name), i)
    window_at = lambda i: F.struct(F.struct(F.get(ws, i).alias("a"), F.get(ws, i + 1).alias("b"), F.get(ws, i + 2).alias("c")).alias("w"), i.alias("i"))
    gap = lambda p, i: F.when(i == F.size("_p") - 1, F.lit(3)).otherwise(F.least(F.lit(3), at("_p", i + 1) - p))
    return [
        ("_h", F.transform(ws, lambda w: F.xxhash64(w))),
        ("_b", F.ceil(F.log2(F.size("_h") + F.lit(2))).cast("int")),
        ("_i", F.when(F.size("_h") >= 3, F.sequence(F.lit(0), F.size("_h") - 3)).otherwise(F.array().cast("array<int>"))),
        ("_w", F.sort_array(F.transform("_i", lambda i: F.call_function("shiftleft", F.xxhash64(at("_h", i), at("_h", i + 1), at("_h", i + 2)), F.col("_b")).bitwiseOR(i.cast("long"))))),
        ("_p", F.filter("_w", lambda x, i: ((i > 0) & (key(at("_w", i - 1)) == key(x))) | (key(at("_w", i + 1)) == key(x)))),
        ("_x", F.sort_array(F.transform("_p", lambda x: window_at(x.bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("_b")) - 1).cast("int"))))),
        ("_p", F.sort_array(F.transform(F.filter("_x", lambda x, i: ((i > 0) & (at("_x", i - 1)["w"] == x["w"])) | F.coalesce(at("_x", i + 1)["w"] == x["w"], F.lit(False))), lambda x: x["i"].cast("long")))),
        ("n_repeat_words", F.aggregate(F.transform("_p", gap), F.lit(0).cast("long"), lambda a, x: a + x)),
    ]


def features(docs: DataFrame) -> DataFrame:
    """The documents' columns as struct `doc`, and all measures, one row per input row."""
    text = F.coalesce(F.col("text"), F.lit(""))
    df = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), text.alias("text"), words(F.col("text")).alias("ws"))
    df = df.withColumn("lines", F.filter(F.split("text", "\n"), lambda x: x.rlike("[^ \\t-\\r]")))
    for name, c in repeat_words("ws"):
        df = df.withColumn(name, c)
    only = lambda pattern: F.length(F.regexp_replace("text", pattern, "")).cast("long")
    df = df.select(
        "doc",
        F.size("ws").cast("long").alias("n_words"),
        only(SPACE + "+").alias("word_chars"),
        only(r"[^#*$%&|<>]+").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        "n_repeat_words",
        F.size("lines").alias("n_lines"),
        F.size(F.array_distinct("_h")).alias("n_distinct"),
        only("[^A-Z]+").alias("n_upper"),
        only("[^0-9]+").alias("n_digits"),
        only("[^!?]+").alias("n_marks"),
    )
    rate = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b)).otherwise(0.0)
    made = {"mean_word": ("word_chars", "n_words"), "symbol_rate": ("n_symbols", "word_chars"), "dup_line_rate": ("n_dup_lines", "n_lines"), "repeat_rate": ("n_repeat_words", "n_words"), "upper_rate": ("n_upper", "word_chars"), "digit_rate": ("n_digits", "word_chars"), "mark_rate": ("n_marks", "n_words"), "distinct_rate": ("n_distinct", "n_words"), "line_words": ("n_words", "n_lines")}
    df = df.withColumns({k: rate(*v) for k, v in made.items()})
    # a filter on a measure would be pushed down and repeat the nested expressions below; it stops at an explode
    return df.select("doc", F.explode(F.array(F.struct(*[c for c in df.columns if c != "doc"]))).alias("m")).select("doc", "m.*")


def base_failed() -> Column:
    """Too short, or mostly repeated windows (fixed by the contract)."""
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def verdict(rules: tuple[Rule, ...]) -> Column:
    """True (keep) unless one of the rules, tried in order, rejects."""
    out = None
    for r in rules:
        out = F.when(r.column(), False) if out is None else out.when(r.column(), False)
    return F.lit(True) if out is None else out.otherwise(True)


def learn(docs: DataFrame, labels: DataFrame, sample_rows: int = 6000, min_precision: float = 0.97, max_rules: int = 24, cuts: int = 48) -> tuple[Rule, ...]:
    """A decision list for label `quality` = 0, from at most `sample_rows` labelled documents."""
    chosen = labels.filter("doc_id IS NOT NULL AND quality IS NOT NULL").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    chosen = chosen.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows).select(F.col("doc_id").alias("label_id"), "quality")
    sample = features(docs.select("doc_id", "text").join(F.broadcast(chosen), F.col("doc_id") == F.col("label_id")).select("doc_id", "quality", "text"))
    sample = sample.filter(~base_failed())
    rows = sorted(tuple(r) for r in sample.select("doc.doc_id", "doc.quality", *FEATURES).collect())
    return covering([r[2:] for r in rows], [r[1] == 0 for r in rows], min_precision, max_rules, cuts)


def covering(rows: list[tuple], bad: list[bool], min_precision: float, max_rules: int, cuts: int) -> tuple[Rule, ...]:
    """Sequential covering. Sets of rows are bits of an integer, so tests meet by `&`."""
    if not rows or not any(bad):
        return ()
    tests: dict[tuple[str, str, float], int] = {}
    for j, name in enumerate(FEATURES):
        values = sorted({float(r[j]) for r in rows})
        picked = values if len(values) <= cuts else [values[k * (len(values) - 1) // cuts] for k in range(cuts + 1)]
        for low, high in zip(picked, picked[1:], strict=False):
            bound = (low + high) / 2
            tests[name, "<=", bound] = sum(1 << i for i, r in enumerate(rows) if r[j] <= bound)
            tests[name, ">=", bound] = sum(1 << i for i, r in enumerate(rows) if r[j] >= bound)
    pos = sum(1 << i for i, b in enumerate(bad) if b)
    left = (1 << len(rows)) - 1
    pruning = sum(1 << i for i in range(0, len(rows), 3))
    count = lambda mask: ((mask & pos).bit_count(), (mask & ~pos).bit_count())

    def covered(rule: list, of: int) -> int:
        for t in rule:
            of &= tests[t]
        return of

    rules: list[Rule] = []
    while len(rules) < max_rules:
        grow, prune = left & ~pruning, left & pruning
        rule: list[tuple[str, str, float]] = []
        inside = grow
        while (pn := count(inside))[1] and pn[0] and len(rule) < 5:
            was = math.log2(pn[0] / sum(pn))
            best, gain = None, 1e-9
            for t, mask in tests.items():
                p, n = count(inside & mask)
                if p and (g := p * (math.log2(p / (p + n)) - was)) > gain:
                    best, gain = t, g
            if best is None:
                break
            rule.append(best)
            inside &= tests[best]
        if not rule:
            break
        worth = lambda k: (lambda p, n: ((p - n) / (p + n + 1e-9), -k))(*count(covered(rule[:k], prune)))  # noqa: E731, B023
        rule = rule[: max(range(1, len(rule) + 1), key=worth)]
        p, n = count(covered(rule, prune))
        gp, gn = count(covered(rule, grow))
        if p < 3 or p < min_precision * (p + n) or gp < min_precision * (gp + gn):
            break
        rules.append(Rule(tuple(rule)))
        left &= ~covered(rule, left)
    return tuple(rules)


def judged(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """`features` of all documents with `base_failed` and `kept`."""
    rules = learn(docs, labels, **options)
    return features(docs).withColumn("base_failed", base_failed()).withColumn("kept", ~F.col("base_failed") & verdict(rules))


def filter_documents(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """The documents, with their columns, that pass."""
    return judged(docs, labels, **options).filter("kept").select("doc.*")
