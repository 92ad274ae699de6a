"""Whole queries against brute force: the pipeline's five stages, base measures, perplexity, near-duplicate links; and clashing columns."""

import math
import re
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from chronoscan.llm import chat, decision_list, kneser_ney, line_dedup, minhash, packing, positional_index, queries, recompression, url_rules

SPACE = r"[^\x20\x09-\x0D]+"
TERM = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
DATA = "/root/testdata/sf0.001"


def split(text):
    return re.findall(SPACE, text or "")


def lower(text):
    return (text or "").translate({i: i + 32 for i in range(65, 91)})


def measures(text):
    """What op10 measures, word by word."""
    text = text or ""
    w = split(text)
    windows = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
    repeated = {j for i in range(len(w) - 2) if windows[tuple(w[i : i + 3])] > 1 for j in range(i, i + 3)}
    lines = [x for x in text.split("\n") if split(x)]
    m = {"n_words": len(w), "word_chars": sum(map(len, w)), "n_symbols": len(re.findall(r"[#*$%&|<>]", text)), "n_dup_lines": len(lines) - len(set(lines)), "n_repeat_words": len(repeated), "n_lines": len(lines), "n_distinct": len(set(w)), "n_upper": len(re.findall("[A-Z]", text)), "n_digits": len(re.findall("[0-9]", text)), "n_marks": len(re.findall("[!?]", text))}
    rate = lambda a, b: m[a] / m[b] if m[b] else 0.0
    m |= {"mean_word": rate("word_chars", "n_words"), "symbol_rate": rate("n_symbols", "word_chars"), "dup_line_rate": rate("n_dup_lines", "n_lines"), "repeat_rate": rate("n_repeat_words", "n_words"), "upper_rate": rate("n_upper", "word_chars"), "digit_rate": rate("n_digits", "word_chars"), "mark_rate": rate("n_marks", "n_words"), "distinct_rate": rate("n_distinct", "n_words"), "line_words": rate("n_words", "n_lines")}
    m["base_failed"] = len(w) < 50 or 100 * len(repeated) > 50 * len(w)
    return m


def kept_by(rules, m):
    return not m["base_failed"] and not any(all(m[n] <= b if s == "<=" else m[n] >= b for n, s, b in r.tests) for r in rules)


def test_quality_measures_of_all_documents(spark):
    rows = queries.op10_quality_rules(spark, DATA).collect()
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{DATA}/documents.parquet").collect()}
    rules = decision_list.learn(spark.read.parquet(f"{DATA}/documents.parquet"), spark.read.parquet(f"{DATA}/labels.parquet"))
    assert len(rows) == len(texts)
    for r in rows:
        m = measures(texts[r["doc_id"]])
        assert all(r[c] == m[c] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")), r
        assert r["kept"] == kept_by(rules, m)


def test_quality_measures_of_odd_texts(spark):
    rng = np.random.default_rng(3)
    texts = [None, "", " ", "a", "a b c", "a b c a b c", "x " * 5000, " ".join(rng.choice(list("abcde"), 3000)), " ".join(f"w{i}" for i in range(30_000)) + " w1 w2 w3", "é ü #\n#\n\n#", "a b c\r\na b c\x0b\x0ca b c"]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    for r in decision_list.features(docs).collect():
        m = measures(texts[r["doc"]["doc_id"]])
        assert all(r[c] == m[c] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"))


def test_perplexity_is_kneser_ney(spark):
    """Every trigram's probability from counts, continuation counts and three discounts, by dictionaries."""
    rng = np.random.default_rng(5)
    vocabulary = [f"v{i}" for i in range(400)]
    weights = 1 / np.arange(1, 401)
    make = lambda: " ".join(rng.choice(vocabulary, int(rng.integers(3, 30)), p=weights / weights.sum()))
    train, ask = [make() for _ in range(120)], [*[make() for _ in range(40)], "V1 unseen v2", "", None]
    three = Counter()
    for t in train:
        s = ["<", "<", *split(lower(t)), ">"]
        three.update(zip(s, s[1:], s[2:], strict=False))
    two = Counter((b, c) for a, b, c in three)
    one = Counter(c for b, c in two)

    def discount(counts):
        n = [0, *(sum(v == k for v in counts.values()) for k in (1, 2, 3, 4))]
        y = n[1] / (n[1] + 2 * n[2])
        return [0.0, *(min(max(k - (k + 1) * y * n[k + 1] / n[k], 0.05), k - 0.05) for k in (1, 2, 3))]

    d1, d2, d3 = discount(one), discount(two), discount(three)

    def by_context(counts):
        total, taken, d = Counter(), defaultdict(float), d3 if counts is three else d2
        for k, n in counts.items():
            total[k[:-1]] += n
            taken[k[:-1]] += d[min(n, 3)]
        return total, taken

    t2, k2 = by_context(two)
    t3, k3 = by_context(three)
    all1, taken1 = sum(one.values()), sum(d1[min(n, 3)] for n in one.values())

    def p1(c):
        n = one.get(c, 0)
        return (n - d1[min(n, 3)]) / all1 + taken1 / all1 / (len(one) + 1)

    def p2(b, c):
        if not t2[b,]:
            return p1(c)
        n = two.get((b, c), 0)
        return (n - d2[min(n, 3)]) / t2[b,] + k2[b,] / t2[b,] * p1(c)

    def p3(a, b, c):
        if not t3[a, b]:
            return p2(b, c)
        n = three.get((a, b, c), 0)
        return (n - d3[min(n, 3)]) / t3[a, b] + k3[a, b] / t3[a, b] * p2(b, c)

    docs = spark.createDataFrame([(i, t, "en") for i, t in enumerate(ask)], "doc_id long, text string, lang string")
    model = spark.sparkContext.broadcast(kneser_ney.Model(spark.createDataFrame([(t,) for t in train], "text string")))
    for r in kneser_ney.perplexities(docs, model).collect():
        s = ["<", "<", *split(lower(ask[r["doc_id"]])), ">"]
        logs = [math.log10(p3(*g)) for g in zip(s, s[1:], s[2:], strict=False)]
        assert abs(r["log_prob"] - sum(logs)) < 1e-3 * len(logs)
        assert abs(math.log(r["perplexity"]) + sum(logs) / len(logs) * math.log(10)) < 1e-2


def shingled(text, k):
    w = split(lower(text))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


def classes(texts, k, percent):
    """Least id that each one reaches over all links, by comparing all pairs."""
    sets = {i: shingled(t, k) for i, t in texts.items()}
    least = {i: i for i in texts}

    def root(i):
        while least[i] != i:
            i = least[i]
        return i

    holders = defaultdict(list)
    for i, s in sets.items():
        for x in s:
            holders[x].append(i)
    for a, b in {(a, b) for ids in holders.values() for a in ids for b in ids if a < b}:
        if 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
            x, y = sorted((root(a), root(b)))
            least[y] = x
    return {i: root(i) for i in texts}


def test_near_duplicates_of_all_documents(spark):
    """Recall and precision against all pairs: every link is found, none is made up."""
    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    words = " ".join(next(t for t in texts.values() if t and len(split(t)) > 150).split()[:150]).split()
    for j in range(40):  # edited copies of one text, around the threshold
        edited = list(words)
        for at in np.random.default_rng(j).choice(150, 2 + j // 2, replace=False):
            edited[at] = f"e{j}x{at}"
        texts[10**6 + j] = " ".join(edited)
    got = {r["doc_id"]: r["component_id"] for r in minhash.clusters(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), k=2).collect()}
    assert got == classes(texts, 2, 80)


def test_packing_of_all_documents(spark):
    """Ids of whole texts by the tokenizer itself, and no more than one sequence in a hundred over the least possible number."""
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(queries.tokenizer_path())
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{DATA}/documents.parquet").collect()}
    rows = packing.packed(spark.read.parquet(f"{DATA}/documents.parquet"), queries.tokenizer_path(), keep_ids=True).collect()
    by_doc = defaultdict(list)
    for r in rows:
        by_doc[r["doc_id"]].append(r)
    for i, text in texts.items():
        ids = np.frombuffer(b"".join(r["ids"] for r in sorted(by_doc[i], key=lambda r: r["piece"])), "<u4").tolist()
        assert ids == [*t.encode(text or "", add_special_tokens=False).ids, 2]
    bins = Counter()
    for r in rows:
        bins[r["sequence_id"]] += r["length"]
    assert max(bins.values()) <= 1024 and len(bins) <= 1.02 * math.ceil(sum(bins.values()) / 1024) + 1


CLASH = "bad_id gone_id label_id quality at id key n name doc line words tokens place part word open done sa sb rare counts text_ of threshold size item start".split()


def test_columns_of_any_name(spark):
    """Extra columns with the names that operators use themselves are carried and change nothing."""
    w = [f"w{i}" for i in range(80)]
    rows = [(1, " ".join(w), "en"), (2, " ".join(w), "en"), (3, "other " + " ".join(w[10:30]), "en"), (4, None, None)]
    plain = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    wide = plain.select("*", *[F.lit(7).alias(c) for c in CLASH])
    labels = spark.createDataFrame([(1, 1, 0), (3, 0, 0)], "doc_id long, quality int, toxic int")
    items = spark.createDataFrame([(1, " ".join(w[12:25]))], "item_id long, text string")
    ways = [lambda d: positional_index.decontaminate(d, items), line_dedup.deduplicate, lambda d: minhash.deduplicate(d, k=5), lambda d: decision_list.filter_documents(d, labels)]
    for way in ways:
        a, b = way(plain), way(wide)
        assert b.columns == wide.columns
        assert sorted(r["doc_id"] for r in a.collect()) == sorted(r["doc_id"] for r in b.collect())
        assert all(r["gone_id"] == 7 for r in b.collect())
    assert kneser_ney.judged(wide, labels, 2, quantile=1.0, least_held=1).count() == 4
    assert recompression.cleaned(wide).count() == 4 and packing.packed(wide, queries.tokenizer_path()).count() == 4


def test_long_and_repeated_rows(spark):
    long = "word " * 60_000
    turns = spark.createDataFrame([(1, 0, "user", long), (1, 1, "assistant", long), (2, 0, "user", "a"), (2, 0, "user", "a")], "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.read_back(chat.segments(turns)).collect()}
    assert got[1]["loss_chars"] == len(long) and got[2]["n_turns"] == 2
    pages = spark.createDataFrame([(1, "http://a.com/en/" + "x" * 100_000, 1), (1, "http://a.com/en/" + "x" * 100_000, 1), (2, "http://" + "s." * 300 + "com/en/", 1), (3, "", 1)], "page_id long, url string, rule long")
    assert sorted(r["verdict"] for r in url_rules.judged(pages, queries.URL_RULES).collect()) == ["allow", "block", "block", "block"]
    assert url_rules.judged(pages.limit(0), queries.URL_RULES).count() == 0
    docs = spark.createDataFrame([(1, long, "en"), (1, long, "en"), (2, "x y", "en")], "doc_id long, text string, lang string")
    labels = spark.createDataFrame([(2, 1, 0)], "doc_id long, quality int, toxic int")
    assert kneser_ney.judged(docs, labels).count() == 3
    assert recompression.cleaned(docs).count() == 3


@pytest.fixture()
def planted(spark, tmp_path):
    """Tables with near copies, repeated lines, benchmark passages, rejects and clean documents."""
    rng = np.random.default_rng(9)
    vocabulary = [f"{a}{b}" for a in ("ba", "ke", "lo", "mi", "nu", "ta") for b in ("dor", "ran", "sel", "tin", "vus", "mar", "pel", "gos")]
    vocabulary += [f"{x}{i}" for x in ("term", "node") for i in range(200)]
    line = lambda n: " ".join(rng.choice(vocabulary, n))
    texts = {i: "\n".join(line(25) for _ in range(4)) for i in range(1, 41)}
    footer, item = line(12), line(30)
    for i in (3, 8, 15, 22):
        texts[i] += "\n" + footer
    for i, j in ((5, 41), (6, 42)):  # near copies that share no line: each line has three words changed
        out = []
        for x in texts[i].split("\n"):
            w = x.split()
            for at in rng.choice(len(w), 4, replace=False):
                w[at] = f"z{at}{i}"
            out.append(" ".join(w))
        texts[j] = "\n".join(out)
    texts[43] = texts[7]
    texts[44] = line(60) + "\n" + item + "\n" + line(30)
    texts[45] = line(25) + "\n" + line(8) + " " + " ".join(item.split()[5:15]).title() + " " + line(7) + "\n" + line(25) + "\n" + line(25)
    for i in range(46, 66):
        texts[i] = " ".join(f"#{x}$" for x in line(70).split())
    texts[66], texts[67], texts[68] = "too short", None, "a b c " * 40
    docs = spark.createDataFrame([(i, t, "web", "en", len(t or "")) for i, t in texts.items()], "doc_id long, text string, source string, lang string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, 0 if 46 <= i <= 60 else 1, 0) for i in [*range(1, 31), *range(46, 61)]], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, item), (2, line(40))], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    return str(tmp_path), texts, item


def test_pipeline_is_its_stages_by_brute_force(spark, planted):
    import corpus_pipeline
    from tokenizers import Tokenizer

    folder, texts, _ = planted
    docs, labels = (spark.read.parquet(f"{folder}/{x}.parquet") for x in ("documents", "labels"))
    rules = decision_list.learn(docs, labels)
    now = {i: t for i, t in texts.items() if kept_by(rules, measures(t))}
    assert set(range(1, 46)) <= set(now) and not set(range(46, 69)) & set(now)

    lines = [(i, k, set(split(x))) for i in sorted(now) for k, x in enumerate(now[i].split("\n"))]
    gone = {(i, k) for at, (i, k, s) in enumerate(lines) if s and any(len(s & o) >= 0.8 * len(s | o) - 1e-12 for *_, o in lines[:at] if o)}
    assert {(8, 4), (15, 4), (22, 4)} <= gone
    left = {i: "\n".join(x for k, x in enumerate(t.split("\n")) if (i, k) not in gone) for i, t in now.items()}
    now = {i: t for i, t in left.items() if split(t) or not any(g[0] == i for g in gone)}
    assert 43 not in now

    now = {i: now[i] for i, c in classes(now, 5, 80).items() if i == c}
    windows = set()
    for r in spark.read.parquet(f"{folder}/benchmark.parquet").collect():
        w = re.findall(TERM, lower(r["text"]))
        windows |= {tuple(w[k : k + 10]) for k in range(max(1, len(w) - 9))}
    hit = lambda t: any(tuple(w[k : k + 10]) in windows for w in [re.findall(TERM, lower(t))] for k in range(len(w) - 9))
    now = {i: t for i, t in now.items() if not hit(t)}
    assert not {44, 45} & set(now) and set(range(1, 41)) <= set(now)

    t = Tokenizer.from_file(queries.tokenizer_path())
    want = {i: len(t.encode(x, add_special_tokens=False).ids) + 1 for i, x in now.items()}
    rows = corpus_pipeline.run(spark, folder).collect()
    got, bins = Counter(), defaultdict(list)
    for r in rows:
        got[r["doc_id"]] += r["length"]
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    assert got == want
    for parts in bins.values():
        ends = np.cumsum([0, *(n for _, n in sorted(parts))])
        assert [o for o, _ in sorted(parts)] == ends[:-1].tolist() and ends[-1] <= 1024
