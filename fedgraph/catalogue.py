"""All queries of the library, with SQL for their results."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import storage
from .functions.udfs import RowToTriples, chauvenet_outliers, register
from .operators import analytic, relational
from .operators.planning import PLANNING
from .shipping import ship
from .sources import io
from .streaming.queries import STREAMS
from .workloads import WORKLOADS

Query = Callable[[SparkSession, str], DataFrame]


def _udf_scalar(spark: SparkSession, sf_dir: str) -> DataFrame:
    register(spark)
    return spark.read.parquet(f"{sf_dir}/nation.parquet").select(F.expr("term_text('nat', string(n_nationkey))").alias("t"), F.expr("term_kind(term_text('nat', string(n_nationkey)))").alias("k"))


def _udaf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chauvenet_outliers(spark.read.parquet(f"{sf_dir}/lineitem.parquet"), "l_returnflag", "l_quantity")


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark).udtf.register("row_to_triples", RowToTriples)
    spark.read.parquet(f"{sf_dir}/nation.parquet").createOrReplaceTempView("nation_rows")
    return spark.sql("SELECT x.* FROM nation_rows, LATERAL row_to_triples(concat('nat/', n_nationkey), array('rdfs:label', 'n:region'), array(n_name, concat('reg/', n_regionkey))) x")


def _sink_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    triples, path = analytic.OPS["op_unpivot_triples"][0](spark, sf_dir), storage.new_path(spark, "sink")
    io.write_triples(triples, f"{path}/parquet")
    io.write_bindings(spark.read.parquet(f"{path}/parquet").select("s", "p", "o"), f"{path}/json")
    io.write_ntriples(io.read_edges(spark, f"{path}/json", "json"), f"{path}/nt")
    back = io.read_ntriples(spark, f"{path}/nt")
    return back.select(*(F.regexp_replace(c, r'^[<"]|[>"]$', "").alias(c) for c in ("s", "p", "o")))


OTHERS = {
    "op_udf_scalar": (_udf_scalar, "SELECT 'nat/' || n_nationkey AS t, 'iri' AS k FROM nation"),
    "op_pandas_udaf": (_udaf, None),
    "op_udtf": (_udtf, analytic._TRIPLES),
    "op_sink_roundtrip": (_sink_roundtrip, analytic._TRIPLES),
}


def _all() -> dict[str, tuple[Query, str | None]]:
    return {w.name: (w.frame, w.sql) for w in WORKLOADS} | relational.OPS | analytic.OPS | PLANNING | STREAMS | OTHERS


def queries() -> dict[str, Query]:
    return {name: query for name, (query, _) in _all().items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _all().items() if sql}
