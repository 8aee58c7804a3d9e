"""Brute force and odd inputs: nulls, repeated ids, long texts, ties, clashing columns."""

import math
import random
import re
import time
import unicodedata
from collections import Counter
from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest
from conftest import SF
from fedgraph.llm import bagminhash, decontam, langid, linededup, mixing, permindex, queries, substring, toxicity, urlfilter
from pyspark.sql import functions as F

RNG = random.Random(11)
VOCAB = [f"w{i}" for i in range(300)]


def prose(n):
    return " ".join(RNG.choices(VOCAB, k=n))


# -- benchmark decontamination

UNITS = set(decontam.UNITS)


def template(words):
    out = []
    for k, x in enumerate(words):
        if x[0].isdigit():
            out.append("<num>")
        elif k and words[k - 1][0].isdigit() and x.lower() in UNITS:
            out.append("<unit>")
        elif x[0].isupper():
            out.append("<name>")
        else:
            out.append(x)
    return out


def brute_leak(doc, item, window=8, coverage=0.5, literals=4):
    d, m = doc.split(), item.split()
    td, tm = template(d), template(m)
    n = len(m)
    if not n:
        return False
    plain = lambda ts: sum(not t.startswith("<") for t in ts)
    size, covered = min(n, window), set()
    for shift in range(-n, len(d)):
        hit = any(0 <= at + shift <= len(d) - size and td[at + shift : at + shift + size] == tm[at : at + size] and plain(tm[at : at + size]) >= min(literals, size) for at in range(n - size + 1))
        if not hit:
            continue
        same = [i for i in range(n) if 0 <= i + shift < len(d) and td[i + shift] == tm[i]]
        runs, run = [], []
        for i in same:
            run = [*run, i] if run and i == run[-1] + 1 else [i]
            runs = [*runs[:-1], run] if len(run) > 1 else [*runs, run]
        for r in runs:
            slots = {(m[i].lower(), d[i + shift].lower()) for i in r if tm[i].startswith("<")}
            steady = len({a for a, _ in slots}) == len(slots) == len({b for _, b in slots})
            if len(r) >= size and plain([tm[i] for i in r]) >= min(literals, n) and steady:
                covered |= set(r)
    return len(covered) >= coverage * n and len(covered) >= size


def test_leaks_match_brute_force(spark):
    rng = random.Random(4)
    word = lambda: rng.choice([*VOCAB[:40]] * 4 + [str(rng.randrange(9)) + str(rng.randrange(9)), "Anna", "Bert", "Carl", "km", "kg"])
    fix = lambda ws: [("x" + w if k == 0 else w) if not (k == 0 and w[0].isupper()) else "start" for k, w in enumerate(ws)]
    items = [" ".join(fix([word() for _ in range(n)])) for n in (3, 5, 8, 12, 20, 30, 30)]
    rows = []
    for k in range(60):
        ws = items[k % len(items)].split()
        a = rng.randrange(len(ws))
        part = ws[a:] if k % 3 == 0 else ws[: a + 1] if k % 3 == 1 else ws
        part = [(str(rng.randrange(10, 13)) if w[0].isdigit() else rng.choice(["Anna", "Bert", "Dora"]) if w[0].isupper() else w) if rng.random() < 0.4 else w for w in part]
        rows.append((k, " ".join(["xx", *(word() for _ in range(6)), *part, *(word() for _ in range(6))])))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    table = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    want = {(i, j) for i, t in rows for j, x in enumerate(items) if brute_leak(t, x)}
    assert {(r.doc_id, r.item_id) for r in decontam.leaks(docs, table).collect()} == want and 10 < len(want) < 400


def test_half_an_item_leaks_whatever_follows(spark):
    item = " ".join(["start", *prose(43).split(), *(f"{10 + k} {prose(3)}" for k in range(7))])
    half = " ".join(item.split()[:44])
    clash = " ".join(f"{10 + k % 2} {prose(3)}" for k in range(7))  # numbers at the item's places, not as the item has them
    docs = spark.createDataFrame([(1, f"{half} {clash}"), (2, f"{half} {prose(28)}"), (3, clash)], "doc_id long, text string")
    assert sorted(r.doc_id for r in decontam.leaks(docs, spark.createDataFrame([(0, item)], "item_id long, text string")).collect()) == [1, 2]


# -- lines

def test_lines_of_rows_that_share_an_id_and_of_a_long_text(spark):
    long = "\n".join(["same"] * 20_000)
    rows = [(1, "a\nb\nc\nd", "x"), (1, "q", "x"), (2, "a\nb\nc\ne", "y"), (None, "e\nf\ng", "z"), (5, "e\nf\ng", "z"), (6, long, "z")]
    began = time.perf_counter()
    out = linededup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string, lines string")).collect()
    got = {(r.doc_id, r.kept if r.doc_id != 6 else len(r.kept)): (r.n_lines, r.n_removed) for r in out}
    assert got == {(1, "a\nb\nc\nd"): (4, 0), (1, "q"): (1, 0), (2, "e"): (4, 3), (None, "e\nf\ng"): (3, 0), (5, ""): (3, 3), (6, 4): (20_000, 19_999)}
    assert time.perf_counter() - began < 60


# -- urls

def all_rules(rows, min_rows, min_confidence):
    """Every set of tokens that is a rule, by counting the subsets of all labelled urls."""
    n, b = Counter(), Counter()
    for tokens, bad in rows:
        for k in range(1, len(tokens) + 1):
            for s in combinations(sorted(tokens), k):
                n[s] += 1
                b[s] += bad
    base = sum(bad for _, bad in rows) / len(rows)
    found = {s: b[s] / n[s] for s in n if b[s] >= min_rows and b[s] / n[s] >= min_confidence and b[s] / n[s] > base}
    return [set(s) for s in found if not any(set(p) < set(s) and found[p] >= found[s] for p in found)]


def test_mined_rules_match_brute_force(spark):
    rng = random.Random(2)
    rows = []
    for i in range(400):
        words = sorted({rng.choice("abcdef") for _ in range(3)})
        bad = ("a" in words and "b" in words and rng.random() < 0.9) or rng.random() < 0.05
        rows.append((i, f"http://s{i % 3}.org/{'/'.join(words)}", int(bad)))
    pages = spark.createDataFrame([r[:2] for r in rows], "page_id long, url string")
    labels = spark.createDataFrame([(i, 1, bad) for i, _, bad in rows[:300]], "doc_id long, quality int, toxic int")
    of = lambda url: {f"host:{x}" for x in url.split("/")[2].split(".")} | {f"path:{x}" for x in url.split("/")[3:]}
    rules = all_rules([(of(u), bad) for _, u, bad in rows[:300]], 20, 0.5)
    assert any(len(r) > 1 for r in rules)
    got = {r.page_id: r.verdict for r in urlfilter.url_verdicts(pages, labels, rules=[]).collect()}
    assert got == {i: "block" if any(r <= of(u) for r in rules) else "allow" for i, u, _ in rows}


@pytest.mark.parametrize("width", [1, 3, 10])
def test_urls_of_many_classes_match_brute_force(spark, width):
    # the pair y, z is a rule; they are the two least confident of twelve classes of the same urls
    rng = random.Random(3)
    rows = []
    for i in range(500):
        words = sorted({x for x in "abcdefghij" if i % 4 == 0 or rng.random() < 0.93} | ({"y", "z"} if i % 4 == 0 else {rng.choice("yz")}))
        rows.append((i, f"http://s.org/{'/'.join(words)}", int("y" in words and "z" in words and rng.random() < 0.7) or int(rng.random() < 0.1)))
    rows += [(500 + i, "http://s.org/" + x, 0) for i in range(500) for x in ["yz"[i % 2]]]
    pages = spark.createDataFrame([r[:2] for r in rows], "page_id long, url string")
    labels = spark.createDataFrame([(i, 1, bad) for i, _, bad in rows if i % 5], "doc_id long, quality int, toxic int")
    of = lambda url: frozenset(url.split("/")[3:])
    rules = all_rules([(of(u), bad) for i, u, bad in rows if i % 5], 20, 0.5)
    assert {"y", "z"} in rules
    got = {r.page_id: r.verdict for r in urlfilter.url_verdicts(pages, labels, rules=[], width=width).collect()}
    assert got == {i: "block" if any(r <= of(u) for r in rules) else "allow" for i, u, _ in rows}


def test_a_hot_deep_url_without_a_rule_of_one_token(spark):
    deep = "http://a.b.org/" + "/".join(f"p{k}" for k in range(24))
    rows = [(i, deep) for i in range(100)] + [(1000 + i, f"http://a.b.org/p{i % 24}") for i in range(2400)]
    pages = spark.createDataFrame(rows, "page_id long, url string")
    labels = spark.createDataFrame([(i, 1, int(i < 60)) for i, _ in rows], "doc_id long, quality int, toxic int")
    got = urlfilter.url_verdicts(pages, labels, rules=[]).where("verdict = 'block'").collect()
    assert sorted(r.page_id for r in got) == list(range(100))


def test_a_hot_deep_url_is_mined_in_time(spark):
    deep = "http://a.b.org/" + "/".join(f"p{k}" for k in range(30))
    rows = [(i, deep) for i in range(1000)] + [(1000 + k, f"http://a.b.org/p{k}") for k in range(30)] + [(2000 + i, f"http://c.org/{i}") for i in range(500)]
    pages = spark.createDataFrame(rows, "page_id long, url string")
    labels = spark.createDataFrame([(i, 1, int(i < 1000)) for i, _ in rows], "doc_id long, quality int, toxic int")
    began = time.perf_counter()
    got = Counter((r.page_id < 1000, r.verdict) for r in urlfilter.url_verdicts(pages, labels, rules=[]).collect())
    assert got[True, "block"] == 1000 and got[False, "allow"] >= 500 and time.perf_counter() - began < 90


def test_explicit_rules_beat_mined_ones_and_null_labels_count_for_nothing(spark):
    rows = [(i, f"http://x.example.net/{'en' if i % 2 else 'bad'}/{i}") for i in range(80)] + [(None, "http://y.org/bad/1"), (0, None)]
    pages = spark.createDataFrame(rows, "page_id long, url string")
    labels = spark.createDataFrame([(i, None, 1 - i % 2) for i in range(80)] + [(None, 0, 1), (3, None, None)], "doc_id long, quality int, toxic int")
    got = urlfilter.url_verdicts(pages, labels).collect()
    assert {r.verdict for r in got if "/bad/" in r.path} == {"block"} and {r.verdict for r in got if "/en/" in r.path} == {"allow"} and len(got) == 82


# -- toxicity

def plain_score(text, m):
    """Noisy-or by the definitions, one word at a time."""
    clean, words, sentence = 1 - m.floor, [], 0.0
    bits = len(m.weights).bit_length() - 1
    for line in re.split("\n", text):
        for s in re.split(r"(?<=[.!?])[\x20\x09-\x0d]+", line):
            words = re.findall("[^\x20\x09-\x0d]+", s)
            if words:
                f, _, _, _ = toxicity.features(pa.array([" ".join(words)]), bits)
                sentence = float((m.weights[f[0]] + m.weights[f[1]]).astype(float).sum()) + m.bias
                clean *= 1 - 1 / (1 + math.exp(-min(max(sentence, -15), 15)))
    return 1 - clean


def test_scores_are_the_noisy_or_of_sentences():
    texts = ["You are a vile fool! The end."] * 30 + ["All is well here. You are a kind friend! The end."] * 60
    m = toxicity.fit(texts, np.array([1] * 30 + [0] * 60), 14)
    some = [*texts[:1], texts[-1], "A vile day.\nAnother vile fool\n\nwell. fool?", "", "word", "  \n ", ("kind friend. " * 500 + "vile fool! ") * 3]
    got = toxicity.score(pa.array(some), m)[0]
    assert np.allclose(got, [plain_score(t, m) for t in some], atol=1e-6)


def test_toxicity_of_odd_rows(spark):
    texts = [(i, "You vile fool." if i % 3 == 0 else "My kind friend.") for i in range(60)]
    rows = [*texts, (None, "You vile fool."), (0, "You vile fool."), (0, "My kind friend."), (7, None), (8, "kind. " * 30_000)]
    docs = spark.createDataFrame([(*r, "x", "y") for r in rows], "doc_id long, text string, toxic string, predicted string")
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(60)] + [(None, 1), (1, None)], "doc_id long, toxic int")
    model = toxicity.train(docs, labels)
    got = toxicity.toxicity(docs, model).collect()
    assert len(got) == len(rows) and all((r.predicted == 1) == (r.score >= 0.5) for r in got)
    assert [r.predicted for r in got if r.doc_id is None] == [1] and sorted(r.predicted for r in got if r.doc_id == 0) == [0, 1, 1]
    kept = toxicity.without_toxic(docs, model)
    assert kept.columns == docs.columns and kept.where("text = 'You vile fool.'").count() == 0 and kept.where("doc_id = 8").count() == 1


def test_unlabelled_and_one_sided_models_score_a_constant(spark):
    docs = spark.createDataFrame([(1, "clean words. " * 3000), (2, None), (3, "a")], "doc_id long, text string")
    none = toxicity.train(docs, spark.createDataFrame([(1, None)], "doc_id long, toxic int"))
    assert [r.score for r in toxicity.toxicity(docs, none).collect()] == pytest.approx([0.02] * 3)
    clean = toxicity.train(docs, spark.createDataFrame([(1, 0), (3, 0)], "doc_id long, toxic int"))
    assert [r.score for r in toxicity.toxicity(docs, clean).collect()] == pytest.approx([0.02] * 3)


def test_the_sample_is_bounded_in_bytes(spark):
    docs = spark.createDataFrame([(i, ("vile " if i % 2 else "kind ") * 2000) for i in range(400)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(400)], "doc_id long, toxic int")
    model = toxicity.train(docs, labels, sample_bytes=200_000)
    assert model.learned and {r.predicted for r in toxicity.toxicity(docs.where("doc_id = 1"), model).collect()} == {1}


# -- mixing

def brute_targets(sizes, weights=(1, 2, 3), most=3):
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: weights[k % 3] for k, s in enumerate(order)}
    target, free, left = {}, set(order), sum(sizes.values())
    while free:
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s for s in free if share[s] > most * sizes[s]}
        if not over:
            return target | share
        for s in over:
            target[s] = most * sizes[s]
            left -= target[s]
        free -= over
    return target


@pytest.mark.parametrize("seed", range(5))
def test_targets_match_brute_force(seed):
    rng = random.Random(seed)
    sizes = {s: rng.choice([0, 1, 10, 1000, 50_000]) for s in ["b", "a", "é", "Z", None, "", "aa"]}
    got, want = mixing.targets(list(sizes.items())), brute_targets(sizes)
    assert got.keys() == want.keys() and all(got[s] == pytest.approx(want[s]) for s in want)


def test_shards_find_their_counts_alone():
    quota = np.array([50_000, 3, 0, 700_000, 123_457])
    n = -(-int(quota.sum()) // 4096)
    got = [mixing.shard_counts(quota, 4096, h, 5) for h in range(n)]
    assert all((a + b == c).all() for (a, b), (_, c) in zip(got, got[1:], strict=False)) and (sum(a for a, _ in got) == quota).all()
    assert all(a.sum() == 4096 for a, _ in got[:-1]) and abs(np.mean([a[3] for a, _ in got[:-1]]) - 4096 * 0.8) < 30
    big = np.array([4 * 10**12, 10**11])
    first = mixing._split(big, 10**12, np.random.default_rng(1))
    assert first.sum() == 10**12 and abs(first[0] / 10**12 - 40 / 41) < 1e-4


def test_mix_of_many_alike_rows(spark):
    rows = [(None, "one two three four", "a")] * 300 + [(i, prose(20), "b") for i in range(50)] + [(7, None, None), (7, "", None), (8, "x", None)]
    docs = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, source string, size int")
    got = mixing.taken_words(docs, block=16, shard=64).collect()
    want = brute_targets({"a": 1200, "b": 1000, None: 1})
    assert len(got) == len(rows) and {round(r.target, 6) for r in got} == {round(x, 6) for x in want.values()}
    for name, size in (("a", 1200), ("b", 1000), (None, 1)):
        mine = [r for r in got if r.source_size == size]
        assert abs(sum(r.taken for r in mine) - want[name]) <= 16 and all(0 <= r.taken <= 3 * r["size"] for r in mine)


# -- substrings and near-duplicates

def test_rows_that_share_an_id_keep_their_own_words(spark):
    passage, other = prose(60), prose(80)
    rows = [(1, passage), (2, passage), (2, f"{other} {passage}"), (3, other), (None, other), (None, passage + " x")]
    got = sorted((r.doc_id is not None, r.doc_id or 0, r.n_words, r.n_removed) for r in substring.dedup_substrings(spark.createDataFrame(rows, "doc_id long, text string"), 50).collect())
    null = [r for r in got if not r[0]]
    assert [r[2:] for r in null] == [(61, 0), (80, 0)]
    assert [r[1:] for r in got if r[0]] == [(1, 60, 60), (2, 60, 60), (2, 140, 140), (3, 80, 80)]


def test_near_duplicates_of_rows_that_share_an_id(spark):
    a, b, c = prose(80), prose(80), prose(80)
    near_b = b.replace(b.split()[40], "other", 1)
    rows = [(1, a), (2, a), (2, b), (3, near_b), (None, c), (None, prose(80)), (4, c), (None, None), (5, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = Counter((r.doc_id, r.class_id) for r in bagminhash.near_duplicates(docs).collect())
    assert got == Counter([(1, 1), (2, 1), (2, 1), (3, 1), (None, None), (None, None), (4, None), (None, None), (5, 5)])
    kept = [r.text for r in bagminhash.deduplicated(docs).collect()]
    assert Counter(kept) in (Counter([a, x, c, rows[5][1], None, None]) for x in (b, near_b))
    twice = docs.unionByName(docs.where("doc_id IS NULL"))
    assert Counter(r.text for r in bagminhash.deduplicated(twice).collect()) == Counter(kept)


def test_hot_buckets_give_all_links_and_few_rows(spark):
    rng = random.Random(6)
    base = [f"b{i}" for i in range(60)]
    rows = []
    for i in range(260):  # neighbours of one text that mostly aren't neighbours of each other
        words = list(base)
        for k in rng.sample(range(60), rng.choice([1, 2, 3])):
            words[k] = f"n{i}x{k}"
        rows.append((i, " ".join(words)))
    grams = [Counter(tuple(t.split()[k : k + 5]) for k in range(56)) for _, t in rows]
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, j in combinations(range(len(rows)), 2):
        if sum((grams[i] & grams[j]).values()) >= 0.8 * sum((grams[i] | grams[j]).values()):
            a, b = sorted((find(i), find(j)))
            root[b] = a
    got = {r.doc_id: r.class_id for r in bagminhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: find(i) for i in range(len(rows))} and 1 < len(set(got.values()))


def test_shared_elements_and_spanning_links():
    rng = np.random.default_rng(3)
    sets = [np.unique(rng.integers(0, 300, rng.integers(0, 120))).astype(np.uint64) for _ in range(50)]
    one, two = sets[:20], sets[10:]
    assert (bagminhash.shared_elements(one, two) == [[len(np.intersect1d(a, b)) for b in two] for a in one]).all()
    near = rng.random((20, 40)) < 0.05
    links = bagminhash.spanning_links(near, np.arange(20), np.arange(10, 50))
    assert all(near[i, j] for i, j in links) and len(links) < 50


# -- nearest neighbours

def test_recall_over_many_vectors(spark):
    rng = np.random.default_rng(8)
    n = 20_000
    v = rng.normal(size=(n, 64))
    table = spark.createDataFrame(pa.table({"vec_id": np.arange(n), "embedding": pa.array(list(v.astype(np.float32)), pa.list_(pa.float32()))}))
    got = permindex.nearest(table, F.col("vec_id") % 200 == 0, 5).toPandas()
    v = v.astype(np.float32).astype(float)
    u, hit = v / np.linalg.norm(v, axis=1, keepdims=True), 0
    for i in range(0, n, 200):
        s = u @ u[i]
        s[i] = -9
        hit += len(set(np.argsort(-s)[:5]) & set(got.vec_id[got.query_id == i]))
    assert hit / (5 * n / 200) >= 0.9 and permindex.SHARE < 0.1


# -- language

def brute_words(text):
    out, word = [], ""
    for c in text + " ":
        kind = unicodedata.category(c)[0]
        if kind == "L" or (kind == "M" and word):
            word += c
        elif word:
            out.append(word)
            word = ""
    return out


PROBES = ["١٢٣ ٤٥", "१२३", "！？", "؟", "﻿", "́", "𝟙", "ℂ", "々", "日本語テキスト 한국어 mixed é éx नमस्ते", "", None, "x́́y ً abc", "ß" * 5000]


def test_words_are_runs_of_letters():
    rng = random.Random(1)
    texts = PROBES + ["".join(rng.choices("aZé 1.ßЖя́नमि日々𝟙ℂ😀א؟﻿", k=rng.randrange(60))) for _ in range(200)]
    low, start, end, first, _ = langid._letters(pa.array(texts))
    raw, _ = langid.text_bytes(pa.array(texts))
    for i, t in enumerate(texts):
        assert [raw[a:b].tobytes().decode() for a, b in zip(start[first[i] : first[i + 1]], end[first[i] : first[i + 1]], strict=True)] == brute_words(t or "")


def test_texts_without_letters_are_und(spark):
    rows = [(i, t, "en", "x") for i, t in enumerate(PROBES)] + [(None, "hello there", "en", "x"), (3, "bonjour à tous", "fr", "x"), (3, "guten tag", None, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, lang_pred string")
    model = langid.train(docs.where("text rlike '^[a-z]'"))
    got = langid.languages(docs, model).collect()
    assert len(got) == len(rows) and all((r.lang_pred == "und") == (not brute_words(t or "")) for r, (_, t, _, _) in zip(got, rows, strict=True))
    assert langid.languages(docs, langid.train(docs.where("lang is null"))).select("lang_pred").distinct().collect()[0][0] == "und"


def test_scripts_apart():
    texts = {"he": "שלום עולם", "ar": "مرحبا بالعالم", "th": "สวัสดีชาวโลก", "ko": "안녕하세요 세계", "ja": "こんにちは せかい", "zh": "你好世界", "el": "γειά σου κόσμε", "hi": "नमस्ते दुनिया"}
    m = langid.fit(list(texts.values()), list(texts))
    label, start, _, first, _ = langid._label(pa.array([t[::-1] for t in texts.values()]), m)
    assert [m.languages[label[first[i]]] for i in range(len(texts))] == list(texts)


def test_many_languages_and_long_texts():
    rng = random.Random(9)
    names = [f"l{i:03d}" for i in range(150)]
    words = {n: [f"{chr(97 + i % 26)}{chr(97 + i // 26)}" + "".join(rng.choices("abcdefgh", k=4)) for _ in range(12)] for i, n in enumerate(names)}
    m = langid.fit([" ".join(words[n] * 4) for n in names], names)
    long = " ".join(rng.choices(words["l140"], k=600)) + " " + " ".join(rng.choices(words["l149"], k=700))
    label, _, _, _, scores = langid._label(pa.array([long, " ".join(words["l130"])]), m)
    assert label.min() >= 0 and Counter(m.languages[i] for i in label[:600]).most_common(1)[0][0] == "l140"
    assert Counter(m.languages[i] for i in label[600:1300]).most_common(1)[0][0] == "l149" and m.languages[label[-1]] == "l130"


def test_sql_of_operators(spark, same):
    sql = queries.oracle_sql()
    for name in ("op3_url_filter", "op6_substring_dedup", "op8_bagminhash"):
        same(queries.queries()[name](spark, SF), sql[name])
