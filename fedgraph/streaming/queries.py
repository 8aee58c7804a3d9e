"""Structured Streaming over the events table as a feed, run to its end, and the same in batch for comparison."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import storage
from ..sources.federation import Federation

STREAMS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def feed(spark: SparkSession, sf_dir: str, delay: str = "10 minutes") -> DataFrame:
    """The events as a stream with event time ``t`` and a watermark."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    rows = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*")
    return rows.withColumn("t", F.col("ts").cast("timestamp")).withWatermark("t", delay)


def drained(df: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over what is there and gives its result table.

    Each batch is a folder, so a batch that runs again after a failure writes its own one anew. In complete mode the last batch is the result.
    """
    spark, path = df.sparkSession, storage.new_path(df.sparkSession, "stream")
    written: list[int] = []

    def write(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{path}/out/batch={batch}")
        written.append(batch)

    df.writeStream.foreachBatch(write).option("checkpointLocation", f"{path}/state").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    keep = written[-1:] if mode == "complete" else sorted(set(written))
    return spark.read.schema(df.schema).parquet(*(f"{path}/out/batch={b}" for b in keep)) if keep else spark.createDataFrame([], df.schema)


def _windows(window) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        counts = feed(spark, sf_dir).groupBy(window().alias("w"), "event_type").agg(F.count("*").alias("n"))
        return drained(counts, "complete").select(F.col("w.start").cast("timestamp_ntz").alias("a"), "event_type", "n")

    return run


STREAMS["op_stream_tumbling"] = (_windows(lambda: F.window("t", "1 day")), "SELECT date_trunc('day', ts)::TIMESTAMP AS a, event_type, count(*) AS n FROM events GROUP BY 1, 2")
STREAMS["op_stream_sliding"] = (_windows(lambda: F.window("t", "1 day", "6 hours")), "SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - k * INTERVAL 6 HOUR AS a, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1, 2, 3]) AS k) GROUP BY 1, 2")
STREAMS["op_stream_session"] = (
    _windows(lambda: F.session_window("t", "30 minutes")),
    "WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY event_type ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT min(ts)::TIMESTAMP AS a, event_type, count(*) AS n FROM s GROUP BY event_type, k",
)


def _dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = feed(spark, sf_dir, "100 days")
    twice = rows.unionByName(feed(spark, sf_dir, "100 days"))
    return drained(twice.dropDuplicatesWithinWatermark(["event_id"]).select(F.col("event_id").alias("e")), "append")


STREAMS["op_stream_dedup"] = (_dedup, "SELECT event_id AS e FROM events")


def _closed(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = feed(spark, sf_dir).groupBy(F.window("t", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return drained(counts, "append").select(F.col("w.start").cast("timestamp_ntz").alias("a"), "event_type", "n")


STREAMS["op_stream_watermark_late"] = (_closed, "SELECT date_trunc('day', ts)::TIMESTAMP AS a, event_type, count(*) AS n FROM events GROUP BY 1, 2 HAVING date_trunc('day', any_value(ts)) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 10 MINUTE FROM events)")


def _static(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = spark.read.parquet(f"{sf_dir}/customer.parquet")
    return drained(feed(spark, sf_dir).join(c, F.col("user_id") == F.col("c_custkey")).select(F.col("event_id").alias("e"), F.col("c_name").alias("n")), "append")


STREAMS["op_stream_static_join"] = (_static, "SELECT event_id AS e, c_name AS n FROM events JOIN customer ON c_custkey = user_id")


def _pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = feed(spark, sf_dir).where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("event_id").alias("a"), F.col("t").alias("ta"))
    b = feed(spark, sf_dir).where("event_type = 'purchase'").select(F.col("user_id").alias("v"), F.col("event_id").alias("b"), F.col("t").alias("tb"))
    return drained(a.join(b, F.expr("u = v AND tb >= ta AND tb <= ta + interval 1 hour")).select("a", "b"), "append")


STREAMS["op_stream_stream_join"] = (_pairs, "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")


def _per_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def count(key: tuple, parts, state: GroupState):
        n = (state.get[0] if state.exists else 0) + sum(len(p) for p in parts)
        state.update((n,))
        yield pd.DataFrame({"u": [key[0]], "n": [n]})

    rows = feed(spark, sf_dir).groupBy("user_id").applyInPandasWithState(count, "u long, n long", "n long", "update", GroupStateTimeout.NoTimeout)
    return drained(rows, "update").groupBy("u").agg(F.max("n").alias("n"))


STREAMS["op_stream_stateful"] = (_per_user, "SELECT user_id AS u, count(*) AS n FROM events GROUP BY 1")


def invalidate_on_change(feed_: DataFrame, federation: Federation, endpoint: str = "ep"):
    """A started stream that marks the endpoints of each batch as changed, so that cached outcomes of them lapse."""

    def batch(df: DataFrame, _: int) -> None:
        for r in df.select(endpoint).distinct().collect():  # at most one row an endpoint
            federation.changed(r[0])

    return feed_.writeStream.foreachBatch(batch).trigger(availableNow=True).start()
