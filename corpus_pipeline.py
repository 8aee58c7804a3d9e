"""From raw documents to token shards: five stages, each over all that the one before kept.

``run`` writes each stage's rows as Parquet to the shared folder and reads them
again, so a lost executor costs the tasks it held; what a stage stored on its way goes with its end, but the token
shards and their manifest.

Defined cases, for every stage: a row with a null text, an empty text or a null doc_id is a document as any other; rows
that share a doc_id are documents each if their texts differ; no rows give no rows; further columns go along.
"""

from __future__ import annotations

from fedgraph import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from fedgraph.llm import bagminhash, binrecords, decontam, mixing, toxicity
from fedgraph.llm.shared import drop_since, stored, stored_so_far


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that the model trained on ``labels`` calls toxic. A null or empty text isn't toxic; without labels none is."""
    return toxicity.without_toxic(docs, toxicity.train(docs, _table(spark, sf_dir, "labels")))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each class of near-duplicates; null texts are classes of their own, one for each doc_id (one for all without)."""
    return bagminhash.deduplicated(docs)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that hold a passage of ``benchmark``. A null or empty text holds none, and a null or empty item is in none."""
    return decontam.decontaminated(docs, _table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often, and with those words, as the mix takes them. A document without words isn't taken."""
    return mixing.mixed_documents(docs)


def write_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token shards; what is read back of each record, repeated documents one by one. A null doc_id comes first."""
    return binrecords.read_records(binrecords.write_records(docs, _tokenizer_assets.path("word_bpe_49k.json")))


STAGES = [("toxicity", drop_toxic), ("near-duplicates", drop_near_copies), ("decontamination", drop_leaks), ("mixing", mix_sources), ("token output", write_tokens)]

#: SQL can express neither trained scores nor signatures.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, mark = _table(spark, sf_dir, "documents"), stored_so_far()
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), name.replace(" ", "-"))
        drop_since(mark, docs, "manifest")
    return docs
