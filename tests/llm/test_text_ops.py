"""The operators on texts against plain Python, with nulls, empty and long texts, ties, repeats, empty tables and odd columns."""

import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from conftest import SF
from fedgraph.llm import bagminhash, binrecords, components, decontam, linededup, mixing, queries, substring
from fedgraph.llm import words as w
from pyspark.sql import functions as F

WORD = re.compile("[^\x20\x09-\x0d]+")
RNG = random.Random(3)
VOCAB = [f"w{i}" for i in range(400)]
LONG = " ".join(RNG.choices(VOCAB, k=4000))


def prose(n):
    return " ".join(RNG.choices(VOCAB, k=n))


PASSAGE = prose(70)
BASE = prose(200)
NEAR = BASE.replace(BASE.split()[50], "changed", 1)
TEXTS = [(1, BASE), (2, BASE), (3, NEAR), (4, None), (5, ""), (6, ""), (7, "  \n\t"), (8, f"a {PASSAGE} b"), (9, f"{prose(30)}\n{PASSAGE}\n{prose(9)}"), (10, LONG), (11, "one two"), (12, "one two"), (13, "é\u00a0ü \u2003x"), (None, BASE), (14, f"{PASSAGE} {PASSAGE}")]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en", ["s1", "s2", None][k % 3], len(t or ""), 0.5, "x") for k, (i, t) in enumerate(TEXTS)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score double, id string")


@pytest.fixture(scope="module")
def none(docs):
    return docs.where("false")


def test_words_match_the_pattern():
    texts = [t for _, t in TEXTS] + ["x" * 200, "a\x0bb\x0cc\rd"]
    got = w.split_words(pa.array(texts))
    assert np.diff(got.first).tolist() == [len(WORD.findall(t or "")) for t in texts]
    seen = {}
    for h, a, b in zip(got.hashes, got.start, got.end, strict=True):
        assert seen.setdefault(bytes(got.data[a:b]), h) == h
    assert len(set(seen.values())) == len(seen)


def brute_substrings(rows, length):
    rows = sorted(rows, key=lambda r: (r[0] is not None, r[0]))
    first = {}
    for i, t in rows:
        words = WORD.findall(t or "")
        for p in range(len(words) - length + 1):
            first.setdefault(tuple(words[p : p + length]), i)
    out = []
    for i, t in rows:
        words = WORD.findall(t or "")
        keep = [True] * len(words)
        for p in range(len(words) - length + 1):
            if first[tuple(words[p : p + length])] != i:
                keep[p : p + length] = [False] * length
        kept = " ".join(x for x, k in zip(words, keep, strict=True) if k)
        out.append((i, len(words), keep.count(False), hashlib.sha256(kept.encode()).hexdigest()))
    return out


@pytest.mark.parametrize("length", [10, 50])
def test_substrings(docs, length):
    got = substring.dedup_substrings(docs, length).select("doc_id", "n_words", "n_removed", "kept_sha256").collect()
    assert sorted(map(tuple, got), key=str) == sorted(brute_substrings(TEXTS, length), key=str)


def test_substrings_of_nothing(none):
    assert substring.dedup_substrings(none).count() == 0


def test_longest_repeats(spark):
    rows = [(1, f"x {PASSAGE} y"), (2, PASSAGE), (3, prose(80))]
    got = substring.longest_repeats(spark.createDataFrame(rows, "doc_id long, text string"), 10)
    assert {r.doc_id: r.longest for r in got.collect()} == {1: 40, 2: 40}


def test_longest_repeats_of_many_levels(spark):
    text = " ".join(f"u{i}" for i in range(520))  # nine levels from 2 words to 512
    got = substring.longest_repeats(spark.createDataFrame([(1, text), (2, text)], "doc_id long, text string"), 2)
    assert {r.doc_id: r.longest for r in got.collect()} == {1: 512, 2: 512}


def brute_classes(rows):
    def grams(t):
        x = WORD.findall(t)
        return Counter(tuple(x[i : i + 5]) for i in range(len(x) - 4)) if len(x) >= 5 else Counter([tuple(x)] if x else [])

    ids = [(-1 if i is None else i, t) for i, t in rows]
    root = {i: i for i, _ in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, (i, a) in enumerate(ids):
        for j, b in ids[:k]:
            if a is not None and b is not None:
                x, y = grams(a), grams(b)
                if a == b or (x and y and sum((x & y).values()) >= 0.8 * sum((x | y).values())):
                    lo, hi = sorted((find(i), find(j)))
                    root[hi] = lo
    return {i: find(i) for i, _ in ids}


def test_near_duplicates(docs):
    got = {(-1 if r.doc_id is None else r.doc_id): (-1 if r.class_id is None else r.class_id) for r in bagminhash.near_duplicates(docs).collect()}
    assert got == brute_classes(TEXTS)
    kept = sorted(str(r.doc_id) for r in bagminhash.deduplicated(docs).select("doc_id").collect())
    assert kept == sorted("None" if i == -1 else str(i) for i, c in got.items() if i == c)


def test_near_duplicates_in_a_chain(spark):
    words, rows = prose(120).split(), []
    for i in range(40):  # each differs from the next in a little, from far ones in much
        rows.append((i, " ".join(words)))
        words[3 * i % 120] = f"new{i}"
    got = {r.doc_id: r.class_id for r in bagminhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_classes(rows)


def test_near_duplicates_of_nothing(none):
    assert bagminhash.near_duplicates(none).count() == 0


def test_signatures_estimate_weighted_jaccard():
    a, b = Counter({1: 3, 2: 1, 3: 5, 4: 2}), Counter({1: 1, 2: 1, 3: 7, 5: 4})
    want = sum((a & b).values()) / sum((a | b).values())
    shares = []
    for seed in range(20):
        h = np.array([*a, *b], np.uint64) * np.uint64(7919) + np.uint64(seed << 40)
        sig = bagminhash.signatures(np.array([0] * 4 + [1] * 4), w.mix(h), np.array([*a.values(), *b.values()]), 2, 128)
        shares.append((sig[0] == sig[1]).mean())
    assert abs(np.mean(shares) - want) < 0.03


def test_components(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(50)] + [(100, 101), (7, 7)], "a long, b long")
    got = {r.id: r.root for r in components.components(links).collect()}
    assert got == {**{i: 0 for i in range(51)}, 100: 100, 101: 100}


def test_records(docs, none, tmp_path):
    from fedgraph import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    odd = docs.unionByName(docs.where("doc_id = 11").withColumn("text", F.lit("It's <|endoftext|> A\x00b caf\u00e9 we'll 12.5 \U0001f600")).withColumn("doc_id", F.lit(20).cast("long")))
    manifest = binrecords.write_records(odd, path, f"file://{tmp_path}/r")
    encode = Tokenizer.from_file(path).encode
    want, start = [], 0
    for i, t in sorted(((r.doc_id, r.text) for r in odd.select("doc_id", "text").collect()), key=lambda r: (r[0] is not None, r[0])):
        ids = np.array([*encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        want.append((i, start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    assert sorted(map(tuple, binrecords.read_records(manifest).collect()), key=str) == sorted(want, key=str)
    shard = manifest.orderBy(F.desc("n_records")).first()
    back = list(binrecords.read_at(shard.shard, range(shard.n_records - 1, -1, -1)))
    assert [i for i, _ in back[::-1]] == [i for i, _ in binrecords.scan_shard(shard.shard)]
    file = shard.shard.removeprefix("file://") + ".rec"
    data = bytearray(open(file, "rb").read())
    data[20] ^= 1
    open(file, "wb").write(data)
    with pytest.raises(ValueError, match="damaged"):
        list(binrecords.scan_shard(shard.shard))
    assert binrecords.read_records(binrecords.write_records(none, path)).count() == 0


def test_lines(spark, none, same):
    rows = [(1, "a\nb\nc\nd"), (2, "x\nb\nc\nd"), (3, "a\nb\nc"), (4, None), (5, ""), (6, "q\nq\nq\nq\nq"), (7, "b\nc\nd\na\nb\nc")]
    got = {r.doc_id: (r.n_lines, r.n_removed, r.kept) for r in linededup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: (4, 0, "a\nb\nc\nd"), 2: (4, 3, "x"), 3: (3, 3, ""), 4: (0, 0, None), 5: (1, 0, ""), 6: (5, 4, "q"), 7: (6, 6, "")}
    assert linededup.dedup_lines(none).count() == 0


def test_lines_match_sql(spark, same):
    same(queries.queries()["op2_line_dedup"](spark, SF), linededup.ORACLE)


ITEMS = [(0, "A train leaves Oldtown at 12 km from the coast and meets another near Newport after 35 minutes of slow travel."), (1, prose(30)), (2, None), (3, ""), (4, "tiny item here now"), (None, prose(25))]
MARKED = [
    (1, "Some text first. A train leaves Midfield at 17 km from the coast and meets another near Highgate after 48 minutes of slow travel. And more."),  # new parameters
    (2, ITEMS[1][1].upper() + "!!"),
    (3, "Quite another question about a train that leaves at 12 km."),
    (4, None),
    (5, ""),
    (6, "We saw that A train leaves Aville at 17 km from the coast and meets another near Aville after 17 minutes of slow travel."),  # slots clash: two names are one
    (7, "this tiny item here now stands"),
    (8, prose(40) + " " + ITEMS[5][1] + " " + prose(20)),
    (9, LONG),
    (None, ITEMS[1][1]),
]


def test_leaks(spark, none):
    docs = spark.createDataFrame([(i, t, 1, "z") for i, t in MARKED], "doc_id long, text string, item_id int, size string")
    items = spark.createDataFrame(ITEMS, "item_id long, text string")
    want = {(1, 0), (2, 1), (7, 4), (8, None), (None, 1)}
    for broadcast in (500_000, 0):
        assert {(r.doc_id, r.item_id) for r in decontam.leaks(docs, items, broadcast_windows=broadcast).collect()} == want
    assert {r.doc_id for r in decontam.decontaminated(docs, items).collect()} == {3, 4, 5, 6, 9}
    assert decontam.decontaminated(docs, items).columns == docs.columns
    assert decontam.leaks(none, items).count() == 0 and decontam.leaks(docs, items.where("false")).count() == 0


def test_leaks_of_rows_that_share_an_id(spark):
    texts, clean = [prose(25) for _ in range(6)], [prose(40) for _ in range(3)]
    items = spark.createDataFrame([(k, t) for k, t in zip([None, None, None, 5, 5, 6], texts, strict=True)], "item_id long, text string")
    rows = [(i, texts[i]) for i in range(6)] + [(None, texts[0]), (None, f"{texts[3]} {clean[0]}"), (None, clean[1]), (1, clean[2])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = [(0, None), (1, None), (2, None), (3, 5), (4, 5), (5, 6), (None, None), (None, 5)]
    for broadcast in (500_000, 0):
        assert sorted([(r.doc_id, r.item_id) for r in decontam.leaks(docs, items, broadcast_windows=broadcast).collect()], key=str) == sorted(want, key=str)
    assert sorted(r.text for r in decontam.decontaminated(docs, items).collect()) == sorted(clean[1:])


def test_leaks_run_without_python(spark):
    plan = queries.queries()["op1_decontamination"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)


def test_targets():
    got = mixing.targets([("b", 100), ("a", 1000), (None, 10), ("c", 890)])
    assert sum(got.values()) == pytest.approx(2000)
    assert got["b"] == 300 and got["a"] == pytest.approx(1700 / 5) and got["c"] == pytest.approx(1700 * 3 / 5 * 1) or got[None] <= 30
    assert all(got[s] <= 3 * n + 1e-9 for s, n in (("b", 100), ("a", 1000), (None, 10), ("c", 890)))
    assert mixing.targets([("a", 0)]) == {"a": 0} and mixing.targets([]) == {}


def test_permutation_and_draws():
    for n in (1, 2, 7, 1000):
        got = mixing.permuted(np.arange(n), np.full(n, n), np.full(n, 99))
        assert sorted(got.tolist()) == list(range(n))
    quota = np.array([5, 0, 700, 33])
    assert (sum(mixing.draw_shards(quota, 64, 1)) == quota).all()


def test_mix(docs, none):
    first, again = (sorted(map(tuple, mixing.taken_words(docs, block=16).collect()), key=str) for _ in range(2))
    assert first == again and len(first) == len(TEXTS)
    sizes = {i: len(WORD.findall(t or "")) for i, t in TEXTS}
    per = Counter()
    for i, size, source_size, target, taken in first:
        assert size == sizes[i] and 0 <= taken <= 3 * size
        per[target] += taken
    assert all(abs(v - t) <= 32 for t, v in per.items())
    assert mixing.taken_words(none).count() == 0


def test_mixed_documents_hold_what_was_taken(docs):
    out = mixing.mixed_documents(docs, block=16)
    assert out.columns == docs.columns
    got = Counter()
    for r in out.collect():
        got[r.doc_id] += len(WORD.findall(r.text))
        assert r.n_chars == len(r.text) and r.id == "x"
    assert got == Counter({r.doc_id: r.taken for r in mixing.taken_words(docs, block=16).collect() if r.taken})


def test_mixed_documents_of_rows_that_share_an_id(spark):
    # the texts tell which row they come from: text k has words of its own
    texts = [" ".join(f"t{k}x{j}" for j in range(n)) for k, n in enumerate((90, 40, 25, 70, 33, 33))]
    rows = [(None, texts[0], "a", 1), (None, texts[1], "a", 2), (7, texts[2], "a", 3), (7, texts[3], "a", 4), (7, texts[3], "a", 5), (7, texts[4], "b", 6), (None, texts[4], "b", 7), (7, texts[5], "b", 8)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, n int")
    parts = mixing.mixed_blocks(docs, block=16).collect()
    want, got = Counter(), Counter()
    for r in mixing.taken_words(docs, block=16).collect():
        want[r.doc_id, r.size] += r.taken
    text_of = {n: t for _, t, _, n in rows}
    for r in mixing.mixed_documents(docs, block=16).collect():
        words = r.text.split()
        assert len(set(words)) == len(words) and set(words) <= set(text_of[r.n].split())
        got[r.doc_id, len(text_of[r.n].split())] += len(words)
    assert got == Counter({k: v for k, v in want.items() if v}) and sum(got.values()) == sum(r["to"] - r["from"] for r in parts)
