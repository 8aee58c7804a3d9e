"""The pipeline on the smallest tables and on odd rows, stage by stage."""

import subprocess
import sys
from pathlib import Path

import corpus_pipeline
from conftest import SF
from fedgraph.llm.shared import stored


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    sizes, seen = [docs.count()], {r.doc_id for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stored(stage(spark, docs, SF), name)
        assert out.columns == docs.columns and {r.doc_id for r in out.collect()} <= seen
        docs = out
        sizes.append(docs.count())
    assert sizes[0] > sizes[1] > sizes[2] >= sizes[3] > 0.5 * sizes[0]
    last = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    assert last.count() == sizes[-1] and last.columns == ["doc_id", "start", "n_tokens", "ids_crc32"]


def test_stages_on_odd_rows(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(40)
    clean = "a quiet walk along the river in the early morning light of may"
    odd = [(None, clean, None, None, 3), (None, clean, None, None, 3), (None, "another text without an id at all here", "en", None, 3), (7, None, "en", "s", None), (900001, "", None, "s", 0), (900001, "the first of two other rows of it", "en", "s", 0), (900001, "one more row of this id", "en", "s", 0)]
    docs = docs.unionByName(spark.createDataFrame(odd, docs.schema))
    texts = lambda df: [r.text for r in df.where("doc_id IS NULL").collect()]
    steps = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = steps[name] = stored(stage(spark, docs, SF), name)
    assert sorted(texts(steps["toxicity"])) == sorted(t for i, t, *_ in odd if i is None)
    assert sorted(texts(steps["near-duplicates"])) == sorted({t for i, t, *_ in odd if i is None})
    assert steps["near-duplicates"].where("doc_id = 900001").count() == 3
    assert set(texts(steps["decontamination"])) == {t for i, t, *_ in odd if i is None}
    written = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    assert written.count() == docs.count() and written.where("n_tokens < 1").count() == 0


def test_stages_on_nothing(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").where("false")
    for name, stage in corpus_pipeline.STAGES:
        docs = stored(stage(spark, docs, SF), name)
        assert docs.count() == 0


def test_a_broken_dependency_is_not_hidden():
    code = "import sys; sys.modules['pyarrow'] = None; import __spark_entry__"
    root = Path(corpus_pipeline.__file__).parent
    assert subprocess.run([sys.executable, "-c", code], cwd=root, timeout=120, capture_output=True).returncode != 0
