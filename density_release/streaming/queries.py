"""Registered streaming queries; each drives its stream over the whole table and returns what came out."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from density_release.functions.privacy import Ledger
from density_release.operators.histogram import count_cells
from density_release.operators.selection import BandRule
from density_release.plans import oracles as o
from density_release.sources.catalog import table
from density_release.sources.views import domain_of
from density_release.streaming import release as r

DOM = domain_of("w2", 16)


def _name() -> str:
    return f"stream_{uuid.uuid4().hex}"


def _source(spark: SparkSession, sf_dir: str) -> DataFrame:
    return r.source(spark, r.stage_files(spark, table(spark, sf_dir, "events")))


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts of all closed slices; the heartbeat closes the last one."""
    return r.run_to_table(r.tumbling_counts(_source(spark, sf_dir), DOM)).where(F.col("t").between(0, DOM.T - 1))


def stream_bounded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """At most nine reports of each user, counted after the stream."""
    kept = r.run_to_table(r.bound_stream(r.with_place(_source(spark, sf_dir), DOM), 9))
    return count_cells(kept.where(F.col("t").between(0, DOM.T - 1)))


def stream_release(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The release of all slices as each closes, under test draws that the oracle repeats."""
    made = r.StreamRelease(spark, DOM, o.PRIVACY, BandRule("hull", o.Q_BH), ledger=Ledger.for_evaluation())
    return o.rounded(r.run_release(r.tumbling_counts(_source(spark, sf_dir), DOM), made, through=DOM.T).current(), "y")


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reports of every sliding window of 30 hours, each 15; heartbeats count too and close the last windows."""
    out = r.run_to_table(r.sliding_counts(_source(spark, sf_dir), "30 hours", "15 hours"))
    return out.select(F.unix_micros("start").alias("start_us"), "n").where(F.col("start_us") < 1_704_067_200_000_000 + 30 * 86_400_000_000 - 108_000_000_000)


def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    users = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("uid"), "c_mktsegment")
    joined = r.stream_static_join(_source(spark, sf_dir), users).where(F.col("event_id") >= 0)
    return r.run_to_memory(joined.groupBy("c_mktsegment").agg(F.count("*").alias("n")), _name(), "complete")


QUERIES = {f.__name__: f for f in (stream_tumbling, stream_bounded, stream_release, stream_sliding, stream_static_join)}

#: Twins over the whole table: every event of the 24 slices arrives, in slice order, and none is late.
ORACLES = {
    "stream_tumbling": o.with_ctes("SELECT t, i, j, n FROM c2"),
    "stream_bounded": o.with_ctes("SELECT t, CAST(x_u * 16 // 1000000 AS INT) AS i, CAST(y_u * 16 // 1000000 AS INT) AS j, count(*) AS n FROM (SELECT * FROM w2 WHERE t BETWEEN 0 AND 23 QUALIFY row_number() OVER (PARTITION BY uid ORDER BY t, rid) <= 9) GROUP BY ALL"),
    "stream_release": o.with_ctes(f"SELECT t, i, j, {o.r6('y')} AS y FROM rec"),
    "stream_sliding": "SELECT CAST(us - 54000000000 * k AS BIGINT) AS start_us, count(*) AS n FROM (SELECT epoch_us(ts) - epoch_us(ts) % 54000000000 AS us FROM events WHERE floor((epoch_us(ts) - 1704067200000000) / 108000000000) BETWEEN 0 AND 23), range(2) r(k) WHERE us - 54000000000 * k < 1704067200000000 + 30 * 86400000000 - 108000000000 GROUP BY ALL",
    "stream_static_join": "SELECT c_mktsegment, count(*) AS n FROM events LEFT JOIN customer ON user_id = c_custkey WHERE floor((epoch_us(ts) - 1704067200000000) / 108000000000) BETWEEN 0 AND 23 GROUP BY ALL",
}
