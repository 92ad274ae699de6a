"""Near-duplicate lines by an exact set-similarity join, with built-in functions only.

A line is the set of its distinct words. Equal lines are one entry, at their first place (doc_id, line number); lines that
say the same words otherwise ordered meet as pairs like any others. Words are ordered by rarity: the count of a word's class
among hashed classes, taken over all lines, then a 31-bit hash, the word's token. The counts are an array of bounded size
that each task holds. Tokens only find candidates: equal tokens of unlike words lengthen a list, and no filter
rules out a pair because of them, as the set's size is counted on words, a shared word is a shared token, and a sketch bit
(a parity of tokens) that differs tells of a word that differs. Jaccard is verified on the words of both lines.

An entry is posted under its prefix, the rarest fifth of its tokens, and two entries that meet there must pass the length
filter, the positional filter and the bound that the sketches give. The shorter of two like sets shares more of itself than
the longer one, so it is asked for under its rarest ninth alone, and lists are parted by bands of sizes; an entry also asks
the bands above its own that sizes it can match reach into. A line is removed if an earlier one (by doc_id, then line number)
has a similarity of `percent` or more.

Skew: a line repeated by a third of all documents is one entry. A group of many near copies would be all pairs under each
of its words, so a first round looks, in the list of each entry's last prefix word, at the earliest entry and the
`LOOK_BACK` before; what matches is settled, and the join of all prefixes takes only open entries as the later ones. Long
lists are dealt to parts in the first round, and split by the adaptive skew join in the second.

Edge cases: lines without a word are kept; null text has no line to remove; repeated rows (equal doc_id) are the same
lines; rows of one doc_id with unlike texts share their places, and a place is removed if any of its lines is; an empty
table gives none.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import boxed, dropped, dropped_shuffles, words, written
from .positional_index import sized

#: Classes of words that are counted: at least and at most; between them one for each `WORDS_A_CLASS` words of all lines.
CLASSES, MOST_CLASSES, WORDS_A_CLASS = 1 << 16, 1 << 20, 1 << 14
#: Places up to which they are broadcast to fetch their lines.
BROADCAST_PLACES = 1_000_000
#: Posts of settled entries up to which they are broadcast to the open ones.
BROADCAST_POSTS = 1_000_000
#: Sizes of a band differ by this factor at most. Lines of more words than `LONG` have a sketch of 128 bits, others of 64.
BAND, LONG = 1.5, 64
#: Parts of the words, one after the other, in which open entries meet.
WORD_PARTS = 2
#: Earlier entries of a list that the first round looks at, beside the earliest; how many of them it verifies. Entries that
#: one part of a list may hold.
LOOK_BACK, CLOSEST, PART_ENTRIES = 64, 3, 1_000_000


def line_words(line: Column) -> Column:
    """As `words`, without its passes over the array for lines whose words are parted by single blanks."""
    odd = [line.contains(c) for c in ("  ", "\t", "\r", "\x0b", "\x0c")]
    plain = ~reduce(Column.__or__, [line == "", line.startswith(" "), line.endswith(" "), *odd])
    return F.when(plain, F.split(line, " ")).otherwise(words(line))


def lines(docs: DataFrame) -> DataFrame:
    """(doc_id, line_no, name, n, tokens) of each line with a word: name is a digest of the line, n counts distinct words."""
    each = docs.select("doc_id", F.posexplode(F.split("text", "\n")).alias("line_no", "line"))
    each = each.filter(F.col("line").rlike("[^ \\t-\\r]")).select("doc_id", "line_no", "line", F.array_distinct(line_words(F.col("line"))).alias("words"))
    return each.select("doc_id", "line_no", F.unhex(F.md5("line")).alias("name"), F.size("words").alias("n"), F.transform("words", lambda w: F.hash(w).bitwiseAND(0x7FFFFFFF)).alias("tokens"))


def rarity(all_lines: DataFrame) -> tuple[Column, int]:
    """Counts of all classes, shifted to the upper half of a long, as one constant array; and the number of classes."""
    total = all_lines.agg(F.sum("n")).first()[0] or 0
    classes = CLASSES
    while classes < MOST_CLASSES and classes * WORDS_A_CLASS < total:
        classes *= 2
    counts = all_lines.select(F.explode("tokens").alias("t")).groupBy(F.col("t").bitwiseAND(classes - 1).alias("class")).count()
    seen = ["0"] * classes
    for r in counts.collect():  # at most `classes` rows
        seen[r[0]] = str(min(r[1], 2**31 - 1) << 32)
    return F.split(F.lit(",".join(seen)), ",").cast("array<bigint>"), classes


def entries_of(all_lines: DataFrame, counts: Column, classes: int, percent: int) -> DataFrame:
    """(doc, line, n, sa, sb, rare): an entry for each distinct line, at its first place, with its sketch and the tokens of its prefix.

    Bit i of sa is the parity of the tokens that are i modulo 64; for long lines, sb is that of those whose bit 6 is set.
    Only this prefix is shuffled.
    """
    rank = lambda t: F.coalesce(F.get(counts, t.bitwiseAND(classes - 1)).bitwiseOR(t), F.lit(0).cast("long"))  # noqa: E731 - never null, which sorts without boxes
    ranked = F.sort_array(F.transform("tokens", rank))
    sa = F.expr("aggregate(tokens, 0L, (a, t) -> a ^ shiftleft(1L, t))")
    sb = F.when(F.col("n") > LONG, F.expr("aggregate(tokens, 0L, (a, t) -> a ^ shiftleft(cast(shiftright(t, 6) & 1 as bigint), t))")).otherwise(F.lit(0).cast("long"))
    rare = F.transform(F.slice(ranked, F.lit(1), prefix(F.col("n"), percent)), lambda x: x.bitwiseAND(0x7FFFFFFF).cast("int"))
    each = all_lines.select("name", F.struct("doc_id", "line_no").alias("place"), "n", sa.alias("sa"), sb.alias("sb"), rare.alias("rare"))
    one = each.groupBy("name").agg(F.min("place").alias("place"), F.first("n").alias("n"), F.first("sa").alias("sa"), F.first("sb").alias("sb"), F.first("rare").alias("rare"))
    return one.select(F.col("place.doc_id").alias("doc"), F.col("place.line_no").alias("line"), "n", "sa", "sb", "rare")


def prefix(n: Column, percent: int) -> Column:
    """How many of n words must be posted."""
    return F.floor(n * (100 - percent) / 100 + 1e-9).cast("int") + 1


def short_prefix(n: Column, percent: int) -> Column:
    """How many of n words must be asked for in sets of as many words or more: the two share 2 * percent / (100 + percent) of n at least."""
    return F.floor(n * (100 - percent) / (100 + percent) + 1e-9).cast("int") + 1


def band(n: Column) -> Column:
    """Of a set's size: below 64, and never smaller for a larger size."""
    return F.floor(F.log(n) / math.log(BAND)).cast("int")


def may_match(n: Column, m: Column, left: Column, differ: Column, percent: int) -> Column:
    """Filters on sets of n and m words, of which `left` are the most that can be shared from the meeting word on.

    Sets that match share at least percent / (100 + percent) of their n + m words. `differ` counts the sketch bits that
    differ: a bit is a parity of words, so at least as many words differ. Whole numbers only; the test that most pairs fail
    comes first.
    """
    return ((100 + percent) * differ <= (100 - percent) * (n + m)) & (100 * F.least(n, m) >= percent * F.greatest(n, m)) & ((100 + percent) * left >= percent * (n + m))


def differing(a: str, b: str) -> Column:
    """Bits in which the sketches of two rows differ: of 128 if both are long, else of 64."""
    all_bits, upper = F.col(f"{a}sa").bitwiseXOR(F.col(f"{b}sa")), F.col(f"{a}sb").bitwiseXOR(F.col(f"{b}sb"))
    both_long = (F.col(f"{a}n") > LONG) & (F.col(f"{b}n") > LONG)
    return F.when(both_long, F.bit_count(all_bits.bitwiseXOR(upper)) + F.bit_count(upper)).otherwise(F.bit_count(all_bits))


def before(a: str, b: str) -> Column:
    """Whether the place of alias `a` precedes that of `b`; a null doc_id comes first."""
    ad, bd, al, bl = F.col(f"{a}.doc"), F.col(f"{b}.doc"), F.col(f"{a}.line"), F.col(f"{b}.line")
    return F.coalesce(ad < bd, ad.isNull() & bd.isNotNull()) | (ad.eqNullSafe(bd) & (al < bl))


def same_place(a: str, b: str) -> Column:
    return F.col(f"{a}.doc").eqNullSafe(F.col(f"{b}.doc")) & (F.col(f"{a}.line") == F.col(f"{b}.line"))


def verified(pairs: DataFrame, docs: DataFrame, percent: int) -> DataFrame:
    """(doc, line) of the later ones of `pairs` (a_doc, a_line, b_doc, b_line) whose words have a similarity of `percent` or more."""
    pairs = written(pairs)
    sides = pairs.select(F.col("a_doc").alias("doc"), F.col("a_line").alias("line")).unionByName(pairs.select(F.col("b_doc").alias("doc"), F.col("b_line").alias("line")))
    places = written(sides.distinct())
    asked = sized(places.select(F.col("doc").alias("id")).distinct(), BROADCAST_PLACES)
    some = docs.select("doc_id", "text").join(asked, F.col("doc_id").eqNullSafe(F.col("id")), "left_semi")
    each = some.select(F.col("doc_id").alias("doc"), F.posexplode(F.split("text", "\n")).alias("line", "said")).alias("e")
    texts = each.join(sized(places, BROADCAST_PLACES).alias("p"), same_place("e", "p"), "left_semi").distinct()
    texts = texts.withColumn("n", F.size(F.array_distinct(line_words(F.col("said")))))  # once a line, however many pairs it is in
    a, b = texts.alias("a"), texts.alias("b")
    at = lambda side: (F.col(f"{side}_doc").eqNullSafe(F.col(f"{side}.doc"))) & (F.col(f"{side}_line") == F.col(f"{side}.line"))
    both = pairs.join(b, at("b")).select("a_doc", "a_line", "b_doc", "b_line", F.col("said").alias("b_said"), F.col("n").alias("b_n")).join(a, at("a"))
    shared = F.size(F.array_intersect(line_words(F.col("said")), line_words(F.col("b_said"))))  # each word once
    alike = (100 + percent) * shared >= percent * (F.col("n") + F.col("b_n"))
    out = written(both.filter(alike).select(F.col("b_doc").alias("doc"), F.col("b_line").alias("line")).distinct())
    dropped(pairs, places)
    return out


def looked_back(entries: DataFrame, percent: int) -> DataFrame:
    """Pairs of entries with the closest few, by sketch, of the earliest and the last before them in the list of their last prefix word."""
    parts = 1 + entries.count() // PART_ENTRIES
    last = entries.select("doc", "line", "n", "sa", "sb", F.element_at("rare", -1).alias("word"), F.pmod(F.xxhash64("doc"), F.lit(parts)).alias("part"))
    order = Window.partitionBy("word", "part").orderBy("doc", "line")
    one = F.struct("doc", "line", "n", "sa", "sb")
    back = F.collect_list(one).over(order.rowsBetween(-LOOK_BACK, -1))
    head = F.first(one).over(order.rowsBetween(Window.unboundedPreceding, 0))
    near = last.select("doc", "line", "n", "sa", "sb", head.alias("head"), back.alias("back")).filter(F.size("back") > 0)
    near = near.select("doc", "line", "n", "sa", "sb", F.explode(F.concat(F.array("head"), "back")).alias("x"))
    ahead = (F.col("x.line") != F.col("line")) | ~F.col("x.doc").eqNullSafe(F.col("doc"))
    fits = may_match(F.col("n"), F.col("x.n"), F.least("n", "x.n"), differing("", "x."), percent)
    found = near.filter(fits & ahead).select(F.col("x.doc").alias("a_doc"), F.col("x.line").alias("a_line"), F.col("doc").alias("b_doc"), F.col("line").alias("b_line"), differing("", "x.").alias("differ")).distinct()
    closest = F.row_number().over(Window.partitionBy("b_doc", "b_line").orderBy("differ", "a_doc", "a_line"))
    return found.withColumn("k", closest).filter(F.col("k") <= CLOSEST).drop("k", "differ")


def marked_open(entries: DataFrame, settled: DataFrame) -> DataFrame:
    """Entries with `open`: not settled yet."""
    both = entries.alias("e").join(settled.withColumn("done", F.lit(True)).alias("s"), same_place("e", "s"), "left")
    return both.select("e.*", F.col("done").isNull().alias("open"))


def posts(entries: DataFrame, *more: Column) -> DataFrame:
    """Entries under each word of their prefix; pos counts the rarer ones before it."""
    return entries.select("doc", "line", "n", "sa", "sb", *more, F.posexplode("rare").alias("pos", "word"))


def banded(posted: DataFrame, bands: Column) -> DataFrame:
    """Posts with `key`, their word and band of sizes in one number, as that sorts faster than two."""
    return posted.select("doc", "line", "n", "sa", "sb", "pos", (F.col("word").cast("long") * 64 + bands).alias("key"))


def asking(posted: DataFrame, percent: int) -> DataFrame:
    """Posts by which a set finds those of as many words or more, in the band of each size that can match from this word on."""
    n = F.col("n")
    most = F.floor((n - F.col("pos")) * (100 + percent) / percent - n + 1e-9)
    reach = F.sequence(band(n), band(F.greatest(n, most)))
    return banded(posted.filter(F.col("pos") < short_prefix(n, percent)).withColumn("band", F.explode(reach)), F.col("band"))


def met(marked: DataFrame, percent: int) -> tuple[DataFrame, list[DataFrame]]:
    """Pairs of an entry and an earlier one that meet in their prefixes and pass all filters; the later one is open.

    And the written tables that they are read from. Open entries meet word by word in parts, whose shuffles are dropped in between.
    """
    left = F.least(F.col("a.n") - F.col("a.pos"), F.col("b.n") - F.col("b.pos"))
    fits = may_match(F.col("a.n"), F.col("b.n"), left, differing("a.", "b."), percent)
    ends = [F.col(f"{x}.{c}").alias(f"{x}_{c}") for x in "ab" for c in ("doc", "line")]
    later, settled = posts(marked.filter("open")), posts(marked.filter("NOT open"))
    same = F.col("a.word") == F.col("b.word")
    if settled.limit(BROADCAST_POSTS + 1).count() <= BROADCAST_POSTS:  # nothing is shuffled, so posts can carry what tells the first word that two share
        ahead = lambda which: posts(marked.filter(which), F.col("rare")).withColumn("ahead", F.slice("rare", F.lit(1), F.col("pos"))).drop("rare")
        a, b = F.broadcast(ahead("NOT open")), ahead("open")
        done = a.alias("a").join(b.alias("b"), same & fits & before("a", "b") & ~F.arrays_overlap("a.ahead", "b.ahead"))
    else:
        done = settled.alias("a").join(later.alias("b"), same & fits & before("a", "b"))
    done = done.select(*ends)
    # open entries among themselves: a is the one of fewer words, or the earlier one of as many
    first = (F.col("a.n") < F.col("b.n")) | ((F.col("a.n") == F.col("b.n")) & before("a", "b"))
    same = (F.col("a.key") == F.col("b.key")) & (F.col("a.n") <= F.col("b.n"))
    turned = [F.when(F.col("ahead"), F.col(f"{x}_{c}")).otherwise(F.col(f"{y}_{c}")).alias(f"{x}_{c}") for x, y in ("ab", "ba") for c in ("doc", "line")]
    parts = [done]
    for k in range(WORD_PARTS):
        some = later.filter(F.pmod("word", F.lit(WORD_PARTS)) == k)
        both = asking(some, percent).alias("a").join(banded(some, band(F.col("n"))).alias("b"), same & fits & first)
        parts.append(written(both.select(before("a", "b").alias("ahead"), *ends).select(*turned)))
        dropped_shuffles(marked.sparkSession)
    return reduce(DataFrame.unionByName, parts).distinct(), parts[1:]


def removed_lines(docs: DataFrame, percent: int = 80) -> DataFrame:
    """(doc_id, line_no) of the lines to remove."""
    all_lines = written(lines(docs), dictionary=False)  # tokens do not repeat enough for one
    entries = written(entries_of(all_lines, *rarity(all_lines), percent))
    places = written(all_lines.select(F.col("doc_id").alias("doc"), F.col("line_no").alias("line")))
    dropped(all_lines)
    settled = verified(looked_back(entries, percent), docs, percent)
    marked = marked_open(entries, sized(settled, BROADCAST_PLACES))
    pairs, read = met(marked, percent)
    more = verified(pairs, docs, percent)
    firsts = marked.filter("open").select("doc", "line").alias("f").join(more.alias("s"), same_place("f", "s"), "left_anti")
    gone = written(places.alias("p").join(firsts.alias("k"), same_place("p", "k"), "left_anti").distinct().select(F.col("doc").alias("doc_id"), F.col("line").alias("line_no")))
    dropped(entries, places, settled, more, *read)
    return gone


def summary(docs: DataFrame, percent: int = 80) -> DataFrame:
    """(doc_id, n_lines, removed): line numbers from 0, ascending."""
    gone = removed_lines(docs, percent).groupBy(F.col("doc_id").alias("id")).agg(F.array_sort(F.collect_list("line_no")).alias("removed"))
    every = docs.groupBy("doc_id").agg(F.max(F.size(F.split("text", "\n"))).alias("n"))
    both = every.join(gone, F.col("doc_id").eqNullSafe(F.col("id")), "left")
    return both.select("doc_id", F.greatest("n", F.lit(0)).cast("long").alias("n_lines"), F.coalesce("removed", F.array().cast("array<int>")).alias("removed"))


def deduplicate(docs: DataFrame, percent: int = 80) -> DataFrame:
    """The documents with their columns, whatever their names; `text` without the removed lines, `n_chars` (if there) its new length.

    Documents that had words and have none left are dropped: all they said stands earlier.
    """
    gone = removed_lines(docs, percent).groupBy(F.col("doc_id").alias("id")).agg(F.collect_set("line_no").alias("gone"))
    both = boxed(docs).join(gone, F.col("doc.doc_id").eqNullSafe(F.col("id")), "left")
    kept = F.array_join(F.filter(F.split("doc.text", "\n"), lambda x, i: ~F.array_contains("gone", i)), "\n")
    both = both.withColumn("kept", F.when(F.col("gone").isNull(), F.col("doc.text")).otherwise(kept))
    both = both.filter(F.col("gone").isNull() | F.col("kept").rlike("[^ \\t-\\r]"))
    fresh = {"text": F.col("kept")}
    if "n_chars" in docs.columns:
        fresh["n_chars"] = F.when(F.col("gone").isNull(), F.col("doc.n_chars")).otherwise(F.length("kept")).cast(docs.schema["n_chars"].dataType)
    return both.select(*[fresh.get(c, F.col(f"doc.`{c}`")).alias(c) for c in docs.columns])
