"""Functions that need Python, and SQL names for those that don't."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.cardinality import chauvenet
from ..shipping import ship


def register(spark: SparkSession) -> None:
    """``term_text(domain, key)`` and ``term_kind(text)`` for SQL."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION term_text(d STRING, k STRING) RETURNS STRING RETURN concat(d, '/', k)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION term_kind(t STRING) RETURNS STRING RETURN if(t rlike '^[a-z]+/\\\\S+$', 'iri', 'literal')")


def chauvenet_outliers(df: DataFrame, group: str, value: str) -> DataFrame:
    """The number of values that Chauvenet's criterion rejects in each group of a report."""

    def reject(values: pd.Series) -> int:
        return len(chauvenet(values.tolist())[1])

    ship(df.sparkSession)
    return df.groupBy(group).agg(F.pandas_udf(reject, "int")(F.col(value)).alias("rejected"))


@F.udtf(returnType="s string, p string, o string")
class RowToTriples:
    """A row as triples: ``row_to_triples(subject, names, values)``."""

    def eval(self, subject: str, names: list[str], values: list[str]):
        for name, value in zip(names, values, strict=True):
            if value is not None:
                yield subject, name, value
