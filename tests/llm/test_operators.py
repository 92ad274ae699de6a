"""Each operator against brute force on small tables, with nulls, empty and long texts, ties, repeats, clashing columns, and no rows."""

import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from chronoscan.llm import chat, ctw, dealt_trigrams, decision_list, kneser_ney, line_dedup, minhash, packing, positional_index, queries, recompression, url_rules
from chronoscan.llm.bytes64 import Chunk
from chronoscan.llm.components import components

DOCS = "doc_id long, text string, lang string, key long, n long"
SPACE = r"[^\x20\x09-\x0D]+"


def docs(spark, texts):
    """Ids from 1; columns key and n clash with names that operators use."""
    return spark.createDataFrame([(i, t, "en", 7, 8) for i, t in enumerate(texts, 1)], DOCS)


def words(n, seed=0):
    rng = np.random.default_rng(seed)
    return [f"w{x}" for x in rng.integers(0, 10**9, n)]


ODD = [None, "", " \n\t ", "one", "x " * 30_000, "é Ü ß 日本", "a\n\na\n"]


def test_decontamination(spark):
    w, v = words(30), words(6, 1)
    items = spark.createDataFrame([(5, " ".join(w)), (40, " ".join(v)), (6, None), (7, ""), (5, " ".join(w))], "item_id long, text string")
    texts = [*ODD, "Start " + " ".join(w[3:15]).upper() + " end", " ".join(w[3:12]), "say " + "-".join(v) + "!", " ".join(v) * 2]
    got = {r["doc_id"]: r for r in positional_index.contamination(docs(spark, texts), items).collect()}
    assert len(got) == len(texts)
    assert [got[i]["n_hit"] for i in range(1, 8)] == [0] * 7
    assert (got[8]["n_hit"], got[8]["items"]) == (12, ["5"])
    assert got[9]["n_hit"] == 0
    assert (got[10]["n_hit"], got[10]["items"]) == (6, ["40"])
    assert got[1]["n_words"] == 0 and got[5]["n_words"] == 30_000
    assert positional_index.contamination(docs(spark, texts).limit(0), items).count() == 0
    assert positional_index.contamination(docs(spark, texts), items.limit(0)).filter("n_hit > 0").count() == 0
    kept = positional_index.decontaminate(docs(spark, texts), items)
    assert kept.columns == ["doc_id", "text", "lang", "key", "n"] and kept.count() == len(texts) - 2


def test_proximity(spark):
    p = positional_index.build_postings(docs(spark, ["a x b y c", "c b a", "a a a b z z z z c"]))
    got = {tuple(r) for r in positional_index.proximity_matches(p, ["a", "b", "c"], 5).collect()}
    assert got == {(1, 0, 4), (2, 0, 2)}


def jaccard(a, b):
    return len(a & b) / len(a | b)


def test_line_dedup(spark):
    base = words(30, 2)
    near, far = [*base[:29], "other"], [*base[:22], *words(8, 3)]
    texts = [" ".join(base) + "\n\nshort line", " ".join(near) + "\nshort line", " ".join(far), None, "", "same same\nsame", " ".join(reversed(base)), "x " * 5000]
    rows = {r["doc_id"]: r for r in line_dedup.summary(docs(spark, texts)).collect()}
    lines = [(i, k, frozenset(re.findall(SPACE, x))) for i, t in enumerate(texts, 1) if t is not None for k, x in enumerate(t.split("\n"))]
    for i in range(1, len(texts) + 1):
        want = [k for j, (d, k, s) in enumerate(lines) if d == i and s and any(o and jaccard(s, o) >= 0.8 for *_, o in lines[:j])]
        assert rows[i]["removed"] == want
    out = {r["doc_id"]: r["text"] for r in line_dedup.deduplicate(docs(spark, texts)).collect()}
    assert set(out) == {1, 3, 4, 5, 6, 8} and out[1] == texts[0]
    assert line_dedup.summary(docs(spark, texts).limit(0)).count() == 0


def test_line_dedup_tells_words_of_equal_short_hash_apart(spark):
    """These words are pairs with the same 32-bit hash: as lines of their own, and as one line's only difference."""
    base = words(3, 6)
    texts = ["id133983\nid341772", "id158199", "id214239\nid133983", " ".join([*base, "id244036"]), " ".join([*base, "id30149"])]
    rows = {r["doc_id"]: r["removed"] for r in line_dedup.summary(docs(spark, texts)).collect()}
    assert rows == {1: [], 2: [], 3: [1], 4: [], 5: []}


def test_line_dedup_compares_few_pairs(spark):
    """Sets of 1 to 200 words and copies at and around the limit, longer and shorter ones, on both sides of bands and of `LONG`."""
    rng = np.random.default_rng(9)
    made = [[f"c{x}" for x in rng.choice(400, n, replace=False)] for n in (1, 2, 4, 5, 8, 9, 10, 11, 17, 25, 26, 40, 57, 64, 65, 80, 86, 100, 129, 200) for _ in range(4)]
    for w in list(made):
        for gone, new in ((len(w) // 9, len(w) // 9), (len(w) // 5, 0), (len(w) // 5 + 1, 0), (0, len(w) // 4), (0, len(w) // 4 + 1)):
            made.append([*w[gone:], *(f"d{x}" for x in rng.integers(0, 10**6, new))])
    texts = [" ".join(made[i]) for i in rng.permutation(len(made)) if made[i]]
    rows = {r["doc_id"]: r["removed"] for r in line_dedup.summary(docs(spark, texts)).collect()}
    sets = [frozenset(t.split()) for t in texts]
    assert [rows[i + 1] for i in range(len(texts))] == [[0] if any(5 * len(s & o) >= 4 * len(s | o) for o in sets[:i]) else [] for i, s in enumerate(sets)]
    found = line_dedup.lines(docs(spark, texts))
    posted = line_dedup.posts(line_dedup.entries_of(found, *line_dedup.rarity(found), 80))
    pairs = lambda a, b, by: a.alias("a").join(b.alias("b"), by).count()
    before = pairs(posted, posted, "word")
    assert pairs(line_dedup.asking(posted, 80), line_dedup.banded(posted, line_dedup.band(posted["n"])), "key") < before / 3


def test_line_dedup_splits_words_as_before(spark):
    texts = ["a b", " a b", "a b ", "a  b", "a\tb", "a\rb", "a\x0bb\x0c", "\u00a0 \u3000b", "  ", "", None]
    rows = docs(spark, texts).select(line_dedup.line_words(F.col("text")).alias("w")).collect()
    assert [r["w"] for r in rows] == [re.findall(SPACE, t or "") for t in texts]


def test_packing(spark):
    path = queries.tokenizer_path()
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    texts = [*ODD, "a <|endoftext|> b", *(" ".join(words(n, n)) for n in (3, 40, 200, 350))]
    rows = packing.packed(docs(spark, texts), path, keep_ids=True).collect()
    by_doc, by_sequence = {}, {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append(r)
        by_sequence.setdefault(r["sequence_id"], []).append(r)
        assert zlib.crc32(r["ids"]) == r["ids_crc32"] and len(r["ids"]) == 4 * r["length"]
    for i, text in enumerate(texts, 1):
        parts = sorted(by_doc[i], key=lambda r: r["piece"])
        ids = [*t.encode(text or "", add_special_tokens=False).ids, 2]
        assert np.frombuffer(b"".join(r["ids"] for r in parts), "<u4").tolist() == ids
        assert all(r["length"] == 1024 for r in parts[1:])
    for parts in by_sequence.values():
        at = 0
        for r in sorted(parts, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 1024
    total = sum(r["length"] for r in rows)
    assert len(by_sequence) <= -(-total // 1024) + 1
    assert packing.packed(docs(spark, texts).limit(0), path).count() == 0


def test_best_two_fit_replaces_the_smallest():
    # 6 + 3 leaves 1; taking 2 + 2 for the 3 fills the bin
    assert packing.plan_bins({6: 1, 3: 1, 2: 2}, 10) == [(1, [6, 2, 2]), (1, [3])]


def test_ctw_is_a_distribution_and_matches_direct_mixing():
    text = b"abracadabra" * 6
    c = Chunk(0, 1, np.frombuffer(text, np.uint8), np.array([0, len(text)]))
    padded, place, _ = ctw.symbols(c, 2)
    counts = Counter((int(padded[p - 2]), int(padded[p - 1]), int(padded[p])) for p in place)
    rows = []
    for d in range(3):
        own = Counter()
        for (b2, b1, s), n in counts.items():
            own[(s, b1 << 8 | s, b2 << 16 | b1 << 8 | s)[d]] += n
        rows.append((np.array(list(own), np.int64), np.array(list(own.values()), np.int64)))
    tree = ctw.Tree(rows)
    assert np.allclose((10.0 ** tree.score.reshape(-1, 256)).sum(axis=1), 1, atol=1e-3)
    # code length of adding one symbol, by weighting the whole tree before and after
    from math import lgamma, log, log10

    def kt(a, b):
        return lgamma(a + 0.5) + lgamma(b + 0.5) - lgamma(a + b + 1) - log(np.pi)

    def weighted(cs, context, node, bits):
        """Log weighted probability of decision `node` at `context` (latest byte first)."""
        here = [(k, n) for k, n in cs.items() if k[1::-1][: len(context)] == context and (k[2] | 256) >> (8 - bits) == node]
        one = sum(n for k, n in here if k[2] >> (7 - bits) & 1)
        pe = kt(sum(n for _, n in here) - one, one)
        if len(context) == 2:
            return pe
        inside = sum(weighted(cs, (*context, b), node, bits) for b in {k[1 - len(context)] for k, _ in here})
        return log(0.5) + np.logaddexp(pe, inside)

    probe = (ord("b"), ord("r"), ord("a"))
    more = counts + Counter({probe: 1})
    want = sum(weighted(more, (), (probe[2] | 256) >> (8 - k), k) - weighted(counts, (), (probe[2] | 256) >> (8 - k), k) for k in range(8)) / np.log(10)
    ask = np.array([probe[0], probe[1], probe[2]], np.uint8)
    assert abs(tree.scores(ask, np.array([2]), 2)[0] - want) < 1e-4
    assert log10(1) == 0


def test_ctw_scores(spark):
    texts = [*ODD, *("the cat sat on the mat " * 20 for _ in range(20)), "the cat sat", "xqz vkj wpf"]
    d = docs(spark, texts)
    got = {r["doc_id"]: r for r in ctw.scored(d, ~ctw.held_out(F.col("doc_id")), depth=3, share=1e-3, heavy=0.05).collect()}
    tokens = {i: [*re.findall(SPACE, (t or "").lower() if (t or "").isascii() else t), None] for i, t in enumerate(texts, 1)}
    train = Counter(w for i, ws in tokens.items() if zlib.crc32(str(i).encode()) % 7 != 2 for w in ws)
    for i in tokens:
        if texts[i - 1] is None or texts[i - 1].isascii():
            want = sum(np.log10((train[w] + 1) / (train.total() + len(train) + 1)) for w in tokens[i])
            assert abs(got[i]["base_score"] - want) < 1e-6 * max(1, abs(want))
            assert got[i]["n_known"] == sum(train[w] > 0 for w in tokens[i])
    n = len(texts)
    assert got[n - 1]["score"] / len(texts[n - 2]) > got[n]["score"] / len(texts[n - 1])
    assert ctw.scored(d.limit(0), F.lit(True)).count() == 0


def test_ctw_tree_holds_every_context(spark):
    """Scores of all texts are those of one tree of every context, however rare, wherever a gram is looked up."""
    rng = np.random.default_rng(4)
    texts = ["ab" * 4000, *("".join(rng.choice(list("abcdé "), 30)) for _ in range(60)), "once only: xyzzy plugh", "once only: xyzzy plugh", None, ""]
    d, depth = docs(spark, texts), 4
    raw = [(t or "").encode() for t in texts]
    c = Chunk(0, len(raw), np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in raw])]))
    padded, place, first = ctw.symbols(c, depth)
    gram = ctw.gram_keys(padded, place, depth).view(np.int64)
    learn = np.repeat([zlib.crc32(str(i).encode()) % 7 != 2 for i in range(1, len(texts) + 1)], np.diff(c.offsets) + 1)
    rows = [np.unique(gram[learn] & ((1 << 8 * (k + 1)) - 1), return_counts=True) for k in range(depth + 1)]
    want = np.add.reduceat(ctw.Tree(rows).scores(padded, place, depth).astype(float), first)
    for share in (1e-7, 1e-3, 2.0):  # all grams broadcast, some, none
        got = {r["doc_id"]: r["score"] for r in ctw.scored(d, ~ctw.held_out(F.col("doc_id")), depth=depth, share=share).collect()}
        assert np.allclose([got[i + 1] for i in range(len(texts))], want, rtol=1e-4, atol=1e-4)


def test_chat(spark):
    rows = [(1, 0, "user", "hi <|im_end|> <\\| <|"), (1, 1, "assistant", None), (2, 1, "assistant", "second"), (2, 0, "user", "first"), (3, 0, "assistant", "alone"), (4, 0, None, ""), (5, 0, "us\ner", "x\ny"), (None, 0, "user", "z"), (6, 0, "user", "a"), (6, 0, "user", "a")]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.read_back(chat.segments(turns)).collect()}
    for c in {r[0] for r in rows}:
        mine = sorted(((t, r or "", x or "") for k, t, r, x in rows if k == c))
        assert got[c]["n_turns"] == len(mine)
        assert got[c]["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in mine).encode()).hexdigest()
        assert got[c]["loss_sha256"] == hashlib.sha256("".join(x for _, r, x in mine if r == "assistant").encode()).hexdigest()
    assert got[2]["in_order"] and not got[3]["in_order"] and not got[6]["in_order"]
    assert all(chat.unescape(chat.escape(x)) == x for x in ("<|", "<\\|", "<\\\\|<|", "<<||", "\\<|"))
    assert chat.read_back(chat.segments(turns.limit(0))).count() == 0


def test_minhash(spark):
    base = words(60, 5)
    texts = [*ODD, " ".join(base), " ".join(base).upper(), " ".join([*base[:30], "new", *base[31:]]), " ".join(base[:40] + words(20, 6)), " ".join(words(60, 7)), "two words", "two words"]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in minhash.clusters(docs(spark, texts), k=2).collect()}
    assert [got[i][1] for i in range(8, 15)] == [8, 8, 8, 11, 12, 13, 13]
    assert [got[i] for i in (1, 2, 3, 4)] == [(0, 1), (0, 2), (0, 3), (1, 4)]
    assert minhash.deduplicate(docs(spark, texts), k=2).count() == len(texts) - 3
    assert minhash.clusters(docs(spark, texts).limit(0)).count() == 0


def test_near_copies_around_a_centre(spark):
    """Many copies with different edits: all links between them are found, though only comparisons with a centre are made for most."""
    base = words(80, 8)
    rng = np.random.default_rng(1)
    texts = [" ".join(base)]
    for k in range(60):
        edited = list(base)
        for j in rng.choice(80, int(rng.integers(1, 7)), replace=False):
            edited[j] = f"e{k % 7}x{j}"
        texts.append(" ".join(edited))
    sets = [set(zip(w, w[1:], strict=False)) for w in (t.split() for t in texts)]
    least = list(range(len(sets)))
    for _ in range(len(sets)):
        for i, a in enumerate(sets):
            for j, b in enumerate(sets):
                if 100 * len(a & b) >= 80 * len(a | b):
                    least[i] = min(least[i], least[j])
    got = {r["doc_id"]: r["component_id"] for r in minhash.clusters(docs(spark, texts), k=2).collect()}
    assert [got[i + 1] for i in range(len(texts))] == [x + 1 for x in least]


def test_components(spark):
    edges = [(i, i + 1) for i in range(20)] + [(100, 102), (102, 101), (101, 100)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {**dict.fromkeys(range(21), 0), 100: 100, 101: 100, 102: 100}


@pytest.mark.parametrize(("url", "rule", "verdict"), [("http://a.example.com/en/71", "example.com/en/7", "allow"), ("https://EXAMPLE.com/en/8?x", "com/en/", "block"), ("http://notexample.com/en/7", "com/en/", "block"), ("http://x.net/de/8", "net/de/", "allow"), ("http://b.example.net/de/8#t", "example.net/de/8", "block"), ("http://org/es/", "org/es/", "block"), ("http://com.org/en/", None, "allow"), ("no url", None, "allow"), (None, None, "allow"), ("http://com", None, "allow")])
def test_url_rules(spark, url, rule, verdict):
    pages = spark.createDataFrame([(1, url, 5)], "page_id long, url string, host long")
    r = url_rules.judged(pages, queries.URL_RULES).first()
    assert (r["rule"], r["verdict"]) == (rule, verdict)


def test_quality_classifier(spark):
    good = [" ".join(np.random.default_rng(i).permutation([f"word{k}" for k in range(60)]).tolist()) for i in range(40)]
    bad = [" ".join(words(60, 90 + i)) for i in range(10)]
    d = docs(spark, [*good, *bad, None, ""])
    labels = spark.createDataFrame([(i, 1, 0) for i in range(1, 41)], "doc_id long, quality int, toxic int")
    kept = {r["doc_id"]: r["kept"] for r in kneser_ney.judged(d, labels, 20, 20, 1.0, 5).collect()}
    assert all(kept[i] for i in [*range(1, 41), 51, 52]) and not any(kept[i] for i in range(41, 51))
    assert kneser_ney.judged(d, labels.limit(0)).filter("kept").count() == 52
    assert kneser_ney.judged(d.limit(0), labels).count() == 0


def test_quality_thresholds_cover_all_trusted_documents(spark):
    """A rare language gets its own exact quantile, however many documents of another there are."""
    rng = np.random.default_rng(7)
    vocabulary = {"en": [f"word{k}" for k in range(40)], "xx": [f"mot{k}" for k in range(400)]}
    rows = [(i, " ".join(rng.choice(vocabulary[lang], 12)), lang, 7, 8) for i in range(1, 5001) for lang in ["xx" if i % 60 == 0 else "en"]]
    labels = spark.createDataFrame([(r[0], 1, 0) for r in rows], "doc_id long, quality int, toxic int")
    out = kneser_ney.judged(spark.createDataFrame(rows, DOCS), labels, 200, quantile=0.9, least_held=50).collect()
    assert len(out) == 5000
    trained = spark.createDataFrame([(r[0],) for r in rows], "label_id long").orderBy(F.xxhash64("label_id"), "label_id").limit(200)
    trained = {r[0] for r in trained.collect()}
    for lang in vocabulary:
        mine = [r for r in out if r["lang"] == lang]
        want = np.quantile([r["perplexity"] for r in mine if r["doc_id"] not in trained], 0.9)
        assert all(abs(r["threshold"] / want - 1) < 1e-9 for r in mine)


def test_quality_model_counts_every_trusted_document_of_its_half(spark):
    """More than 3000 documents are trained on; the dealt counts give what the model in one place gives, whatever the places."""
    rng = np.random.default_rng(3)
    texts = [" ".join(rng.choice(["the", *(f"w{k}" for k in range(300))], int(rng.integers(0, 9)), p=[0.4, *[0.002] * 300])) for _ in range(6600)]
    d = docs(spark, [*texts, *ODD])
    labels = spark.createDataFrame([(i, 1, 0) for i in range(1, 6601)], "doc_id long, quality int, toxic int")
    out = {r["doc_id"]: r for r in kneser_ney.judged(d, labels).collect()}
    trained = {r[0] for r in labels.filter("pmod(xxhash64(doc_id), 2) = 0").collect()}
    assert len(out) == len(texts) + len(ODD) and len(trained) > 3000
    trusted = d.filter(F.col("doc_id").isin(list(trained)))
    model = spark.sparkContext.broadcast(kneser_ney.Model(trusted))
    want = {r["doc_id"]: r for r in kneser_ney.perplexities(d, model).collect()}
    for i, r in out.items():
        assert r["n_words"] == want[i]["n_words"] == len(re.findall(SPACE, ([*texts, *ODD])[i - 1] or ""))
        assert abs(r["log_prob"] - want[i]["log_prob"]) < 1e-5 * (r["n_words"] + 1)
    for places in (1, 3, 20):
        found = dealt_trigrams.log_probabilities(d, dealt_trigrams.counted(trusted, 3000, places), ("doc_id",)).collect()
        assert len(found) == len(out) and all(abs(r["log_prob"] - out[r["doc_id"]]["log_prob"]) < 1e-9 * (r["n_words"] + 1) for r in found)


def test_kneser_ney_sums_to_one(spark):
    m = kneser_ney.Model(docs(spark, ["a b a c", "a b b", "c a b"]))
    total = sum(10 ** m.p1[1].astype(float)) + 10**m.unknown
    assert abs(total - 1) < 1e-4


def test_substring_dedup(spark):
    w = words(60, 11)
    texts = [*ODD, " ".join(w), "x " + " ".join(w[10:40]) + " y", " ".join(w[:12]), " ".join(["q"] * 40), "start " + " ".join(["q"] * 20), " ".join(w), "a b " * 20, "a b " * 9]
    got = {r["doc_id"]: r for r in recompression.cleaned(docs(spark, texts)).collect()}
    seen = {}
    for i, t in enumerate(texts, 1):
        ws = re.findall(SPACE, t or "")
        for k in range(len(ws) - 12):
            seen.setdefault(tuple(ws[k : k + 13]), i)
    for i, t in enumerate(texts, 1):
        ws = re.findall(SPACE, t or "")
        gone = {j for k in range(len(ws) - 12) if seen[tuple(ws[k : k + 13])] < i for j in range(k, k + 13)}
        assert got[i]["kept"] == " ".join(x for j, x in enumerate(ws) if j not in gone).encode()
        assert got[i]["n_removed"] == len(gone)
    assert recompression.cleaned(docs(spark, texts).limit(0)).count() == 0


def test_quality_rules(spark):
    good = [" ".join(words(80, i)) for i in range(60)]
    bad = [" ".join(x + "###" for x in words(80, 100 + i)) for i in range(30)]
    texts = [*good, *bad, *ODD, "a b c " * 40]
    labels = spark.createDataFrame([(i, int(i <= 60)) for i in range(1, 91)], "doc_id long, quality int")
    got = {r["doc"]["doc_id"]: r for r in decision_list.judged(docs(spark, texts), labels).collect()}
    assert all(got[i]["kept"] for i in range(1, 61)) and not any(got[i]["kept"] for i in range(61, 91))
    assert got[98]["base_failed"] and got[98]["n_repeat_words"] == 120
    assert got[97]["n_dup_lines"] == 1
    kept = decision_list.filter_documents(docs(spark, texts), labels)
    assert kept.columns == ["doc_id", "text", "lang", "key", "n"] and kept.count() == 60
    assert decision_list.learn(docs(spark, texts), labels.limit(0)) == ()


def test_pipeline(spark):
    """The stages over the smallest tables keep clean documents, one of each group, and pack all that is left."""
    import corpus_pipeline

    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001").collect()
    assert out and len(corpus_pipeline.STAGES) == 5
    bins = Counter()
    for r in out:
        bins[r["sequence_id"]] += r["length"]
    assert max(bins.values()) <= 1024


def test_dealt_trigrams_travel_in_parts(spark, monkeypatch):
    """Tokens of one part of the documents are written and dropped before the next part's travel, and none is lost."""
    d = spark.createDataFrame([(i, f"a b c {i % 7} d e") for i in range(60)], "doc_id long, text string")
    parts, written = [], dealt_trigrams.written
    monkeypatch.setattr(dealt_trigrams, "written", lambda df: parts.append(written(df)) or parts[-1])
    model = dealt_trigrams.counted(d.select("text"), 60, 3)
    parts.clear()
    out = dealt_trigrams.log_probabilities(d, model, ("doc_id",))
    assert len(parts) == dealt_trigrams.WAVES and sum(p.count() for p in parts) == 60
    found = {r["doc_id"]: r["log_prob"] for r in out.collect()}
    assert found.keys() == set(range(60)) and all(abs(found[i] - found[i % 7]) < 1e-9 for i in range(60))
