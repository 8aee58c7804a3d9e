"""The operators that learn or search: held-out accuracy, recall, brute force."""

import re

import numpy as np
import pyarrow as pa
import pytest
from conftest import SF
from fedgraph.llm import langid, permindex, queries, toxicity, urlfilter
from pyspark.sql import functions as F

MORE = "/root/testdata/sf0.01"


def test_toxicity_held_out(spark):
    out = queries.queries()["op4_toxicity"](spark, MORE).join(spark.read.parquet(f"{MORE}/labels.parquet"), "doc_id").toPandas()
    assert out.score.between(0, 1).all() and (out.predicted == (out.score >= 0.5)).all()
    held = out[out.held_out]
    pairs = [(a > b) + 0.5 * (a == b) for a in held.score[held.toxic == 1] for b in held.score[held.toxic == 0]]
    assert np.mean(pairs) > 0.85


def test_toxicity_finds_the_sentence(spark):
    texts = ["All is well here. You are a vile fool! The end."] * 30 + ["All is well here. You are a kind friend! The end."] * 60
    model = toxicity.fit(texts, np.array([1] * 30 + [0] * 60), 16)
    docs = spark.createDataFrame([(1, texts[0], "x"), (2, texts[-1], "x"), (3, None, "x"), (4, "", "x")], "doc_id long, text string, score string")
    got = {r.doc_id: r.predicted for r in toxicity.toxicity(docs, model).collect()}
    assert got == {1: 1, 2: 0, 3: 0, 4: 0}
    (hit,) = toxicity.offending_sentences(docs, model).collect()
    assert hit.doc_id == 1 and hit.sentence == 1 and hit.text == "You are a vile fool!" and texts[0][hit.start : hit.end] == hit.text
    assert sorted(r.doc_id for r in toxicity.without_toxic(docs, model).collect()) == [2, 3, 4]
    assert toxicity.toxicity(docs.where("false"), model).count() == 0


def test_toxicity_without_labels(spark):
    docs = spark.createDataFrame([(1, "a b")], "doc_id long, text string")
    labels = spark.createDataFrame([(1, None)], "doc_id long, toxic int")
    model = toxicity.train(docs, labels)
    assert toxicity.toxicity(docs, model).first().predicted == 0


def test_languages_held_out(spark):
    out = queries.queries()["op10_language_id"](spark, MORE).join(spark.read.parquet(f"{MORE}/documents.parquet").select("doc_id", "lang"), "doc_id").toPandas()
    held = out[out.held_out]
    assert (held.lang_pred == held.lang).mean() > 0.97 and out.score.between(0, 1).all()


def test_language_cases_and_spans(spark):
    en, ru = "the quick brown fox jumps over the lazy dog and runs away " * 6, "съешь ещё этих мягких французских булок да выпей чаю " * 6
    de = "der schnelle braune fuchs springt über den faulen hund und läuft weg " * 6
    rows = [(1, en, "en"), (2, ru, "ru"), (3, de, "de"), (4, None, "en"), (5, "", None), (6, "12 34 ?!", None), (7, en + de + en, None), (8, "日本語", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = langid.train(docs)
    got = {r.doc_id: r.lang_pred for r in langid.languages(docs, model).collect()}
    assert {k: got[k] for k in (1, 2, 3, 4, 5, 6, 7)} == {1: "en", 2: "ru", 3: "de", 4: "und", 5: "und", 6: "und", 7: "en"} and got[8] in model.languages
    spans = sorted((r.span, r.lang) for r in langid.language_spans(docs.where("doc_id = 7"), model).collect())
    assert [x for _, x in spans] == ["en", "de", "en"]
    assert langid.languages(docs.where("false"), model).count() == 0
    assert langid.languages(docs, langid.train(docs.where("false"))).select("lang_pred").distinct().collect()[0][0] == "und"


def test_viterbi_is_one_pass():
    rng = np.random.default_rng(1)
    for _ in range(5):
        sizes = rng.choice([0, 1, 3, 255, 256, 257, 700], 5)
        first = np.concatenate([[0], np.cumsum(sizes)])
        s = rng.normal(size=(first[-1], 3)).astype(np.float32) * 3
        got = langid.viterbi(s, first, 2.5)
        for a, b in zip(first[:-1], first[1:], strict=True):
            if b > a:
                v = s[a].astype(float)
                for t in range(a + 1, b):
                    v = np.maximum(v, v.max() - 2.5) + s[t]
                path = got[a:b]
                assert s[np.arange(a, b), path].sum() - 2.5 * (path[1:] != path[:-1]).sum() == pytest.approx(v.max(), abs=0.05)


def brute_host_path(url):
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    host = re.split(r"[/?#]", rest)[0]
    path = re.split(r"[?#]", rest[len(host) :])[0]
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host), path


def brute_rule(host, path):
    fits = [(len(h + p), v, h + p) for v, h, p in urlfilter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return max(fits)[1:] if fits else (None, None)


URLS = [None, "", "no scheme", "http://WWW.Example.NET/en/x?q=1", "https://example.net/de/", "http://a.example.com/de/y#z", "x://example.org/fr/", "http://notexample.com/de/", "http://net/", "http://example.net", "http://É.org/fr/a?b#c", "a://b://c/d", "http://net?x"]


def test_urls(spark):
    pages = spark.createDataFrame([(i, u, "r", "v") for i, u in enumerate(URLS)] + [(0, None, "r", "v")], "page_id long, url string, rule string, verdict string")
    labels = spark.createDataFrame([(1, None, None)], "doc_id long, quality int, toxic int")
    out = urlfilter.url_verdicts(pages, labels).collect()
    assert len(out) == len(URLS) + 1
    for r in out:
        assert (r.host, r.path) == brute_host_path(URLS[r.page_id])
        verdict, rule = brute_rule(r.host, r.path)
        assert (r.rule, r.verdict) == (rule, verdict or "allow")
    assert urlfilter.url_verdicts(pages.where("false"), labels).count() == 0


def test_mined_rules(spark):
    rows = [(i, f"http://site{i % 7}.org/{'casino/win' if i % 4 == 0 else 'news'}/{i}") for i in range(200)]
    pages = spark.createDataFrame(rows, "page_id long, url string")
    labels = spark.createDataFrame([(i, 1, int(i % 4 == 0)) for i in range(150)], "doc_id long, quality int, toxic int")
    got = urlfilter.url_verdicts(pages, labels, rules=[("allow", "site0.org", "/")])
    for r in got.collect():
        assert r.verdict == ("allow" if r.host == "site0.org" or r.page_id % 4 else "block")
    with_tokens = pages.withColumn("tokens", urlfilter.tokens_of(F.col("url"), urlfilter.host_of(F.col("url")), urlfilter.path_of(F.col("url"))))
    mined = urlfilter.mine_rules(with_tokens, labels).collect()
    assert all(r.n == 1 for r in mined) and {r.tokens[0] for r in mined} == {"path:casino", "path:win"}


def test_mined_rules_need_as_many_rows_in_a_large_table(spark):
    # 21 bad pages of one host are enough whether 200 or 12,000 pages are labelled; 19 never are
    for n in (200, 12_000):
        rows = [(i, f"http://{'odd' if i < 21 else 'few' if i < 40 else f'h{i % 50}'}.org/{i}") for i in range(n)]
        pages = spark.createDataFrame(rows, "page_id long, url string")
        labels = spark.createDataFrame([(i, 1, int(i < 40)) for i in range(n)], "doc_id long, quality int, toxic int")
        got = urlfilter.url_verdicts(pages, labels, rules=[]).where("verdict = 'block'").select("page_id").collect()
        assert sorted(r.page_id for r in got) == list(range(21))


def test_url_query_runs_without_python(spark):
    plan = queries.queries()["op3_url_filter"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)


def test_nearest_recall(spark):
    e = spark.read.parquet(f"{MORE}/embeddings.parquet")
    got = queries.queries()["op9_permutation_index"](spark, MORE).toPandas().sort_values(["query_id", "rank"])
    p = e.toPandas()
    v, ids = np.stack(p.embedding.to_numpy()).astype(float), p.vec_id.to_numpy()
    norm, hit, total = np.sqrt((v * v).sum(1)), 0, 0
    for i in np.flatnonzero(ids % 50 == 0):
        s = (v * v[i]).sum(1) / (norm * norm[i])
        best = [j for j in np.lexsort((ids, -s)) if j != i][:5]
        mine = got[got.query_id == ids[i]]
        hit += len(set(ids[best]) & set(mine.vec_id))
        total += 5
        assert np.allclose(mine.score, s[[np.flatnonzero(ids == x)[0] for x in mine.vec_id]], atol=1e-12) and (np.diff(mine.score) <= 0).all()
    assert hit / total >= 0.9


def test_nearest_edges(spark):
    same = [1.0, 2.0]
    rows = [(0, same), (50, same), (3, same), (4, [2.0, 1.0]), (100, None), (6, [0.0, 0.0]), (150, [float("nan"), 1.0]), (8, [1.0, None]), (9, [1.0, 2.0, 3.0]), (10, [-1.0, 0.5]), (3, same)]
    e = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("rank", F.lit("x"))
    got = [tuple(r) for r in permindex.nearest(e, F.col("vec_id") % 50 == 0, 3).orderBy("query_id", "rank").select("query_id", "rank", "vec_id").collect()]
    assert got == [(0, 1, 3), (0, 2, 50), (0, 3, 4), (50, 1, 0), (50, 2, 3), (50, 3, 4)]
    assert permindex.nearest(e.where("false"), F.col("vec_id") % 50 == 0).count() == 0


def test_shard_search_prefers_low_footrule():
    perm = np.array([[0, 1, 2], [2, 1, 0], [0, 2, 1]], np.int16)
    v = np.eye(3)
    (found,) = permindex.search_shard(perm, v, perm[:1], v[:1], 0.3, 1)
    assert found[0].tolist() == [0]
    assert permindex.permutations(np.eye(2), np.array([[1.0, 0], [0, 1]]), 2).tolist() == [[0, 1], [1, 0]]
    assert pa.array([1]).type == pa.int64()
