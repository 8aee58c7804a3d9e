"""Readers and writers of triples and results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_ntriples(spark: SparkSession, path: str) -> DataFrame:
    """(s, p, o) of N-Triples text; lines that are none are passed over. Literals keep their quotes."""
    line = r"^\s*(<[^>]*>|_:\S+)\s+(<[^>]*>)\s+(<[^>]*>|_:\S+|\"(?:[^\"\\]|\\.)*\"\S*)\s*\.\s*$"
    rows = spark.read.text(path).where(F.col("value").rlike(line))
    return rows.select(*(F.regexp_extract("value", line, i).alias(c) for i, c in ((1, "s"), (2, "p"), (3, "o"))))


def write_ntriples(triples: DataFrame, path: str) -> None:
    """Entities (``domain/key``) and predicates as IRIs, all else as literals."""
    iri = lambda c: F.concat(F.lit("<"), c, F.lit(">"))
    o = F.when(F.col("o").rlike(r"^[a-z]+/\S+$"), iri(F.col("o"))).otherwise(F.concat(F.lit('"'), F.regexp_replace(F.regexp_replace("o", r"([\\\"])", r"\\$1"), "\n", r"\\n"), F.lit('"')))
    triples.select(F.concat_ws(" ", iri(F.col("s")), iri(F.col("p")), o, F.lit(".")).alias("value")).write.mode("overwrite").text(path)


def write_triples(triples: DataFrame, path: str, by: str = "p") -> None:
    """Parquet, partitioned by predicate (or endpoint) and sorted by subject within."""
    triples.repartition(F.col(by), F.pmod(F.hash("s"), F.lit(16))).sortWithinPartitions(by, "s").write.mode("overwrite").partitionBy(by).parquet(path)


def read_edges(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """(s, p, o) of a CSV (with header) or JSON edge list."""
    schema = "s string, p string, o string"
    return spark.read.schema(schema).csv(path, header=True) if kind == "csv" else spark.read.schema(schema).json(path)


def write_bindings(df: DataFrame, path: str) -> None:
    """Results as one JSON object a line, unbound variables left out."""
    df.select(F.to_json(F.struct(*df.columns)).alias("value")).write.mode("overwrite").text(path)


def read_jdbc(spark: SparkSession, url: str, table: str, predicates: list[str], **properties: str) -> DataFrame:
    """A table of a remote database as an endpoint's triples; one partition a predicate."""
    return spark.read.jdbc(url, table, predicates=predicates, properties=properties)
