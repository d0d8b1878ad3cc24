"""Record views over the given tables: ``uid, rid, t, x_u, y_u`` in integer micro-units of public bounds."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from density_release.domain import DensityDomain, EqualSlices, Months, epoch_micros
from density_release.sources.catalog import table

#: Public bounds of the views.
EVENT_SLICES = EqualSlices(1_704_067_200_000_000, 108_000_000_000)
SHIP_MONTHS = Months(1996, 1)
ORDER_START_US, ORDER_SPAN_US = 788_918_400_000_000, 210_384_000_000_000
T_SLICES = 24


def _cents(name: str) -> str:
    return f"cast(round({name} * 100) AS BIGINT)"


def _clamp(sql: str) -> str:
    return f"greatest(0, least(999999, {sql}))"


def event_fields(events: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """Columns of ``events`` that the views need: ``uid, rid, ts, t, k, cents``, and those in ``keep``."""
    k = F.from_json("props", "k INT")["k"].cast("long")
    return events.select(F.col("user_id").alias("uid"), F.col("event_id").alias("rid"), "ts", F.expr(EVENT_SLICES.sql("ts")).alias("t"), k.alias("k"), F.expr(_cents("value")).alias("cents"), *keep)


def plane_of(fields: DataFrame) -> DataFrame:
    return fields.select("uid", "rid", "t", F.expr("k * 10000").alias("x_u"), F.expr("least(cents, 25599) * 1000000 div 25600").alias("y_u"))


def mobility_of(fields: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """Home town and offset hashed from the user, a small wander for each report, a slow drift over slices."""
    town = fields.withColumn("c", F.expr("cast(floor(sqrt(cast(uid % 100 AS DOUBLE))) AS BIGINT)"))
    x = "((37 * c + 13) % 100) * 10000 + ((7919 * uid) % 601 - 300) * 150 + (k - 50) * 800 + abs(t - 12) * 3000"
    y = "((61 * c + 29) % 100) * 10000 + ((104729 * uid) % 601 - 300) * 150 + (least(cents, 20000) - 5000) * 4"
    return town.select("uid", "rid", "t", F.expr(_clamp(x)).alias("x_u"), F.expr(_clamp(y)).alias("y_u"), *keep)


def events_plane(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W1: the payload's key by the event's value."""
    return plane_of(event_fields(table(spark, sf_dir, "events")))


def events_mobility(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W2: clustered, trajectory-like."""
    return mobility_of(event_fields(table(spark, sf_dir, "events")))


#: Line order within a user for reproducible sampling where rows have no unique key; fixed multipliers.
LINE_HASH = "(l_orderkey * 1000003 + l_linenumber * 7919 + l_partkey * 104729 + l_suppkey * 31 + cast(l_quantity AS BIGINT) * 613) % 2147483647"


def ship_months(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W3: quantity by price over 24 calendar months; the user is the customer."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_shipdate")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    joined = lines.where((F.col("l_shipdate") >= "1996-01-01") & (F.col("l_shipdate") < "1998-01-01")).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.select(
        F.col("o_custkey").alias("uid"), F.expr(LINE_HASH).alias("rid"), F.expr(SHIP_MONTHS.sql("l_shipdate")).alias("t"), F.expr("(cast(l_quantity AS BIGINT) - 1) * 20000").alias("x_u"), F.expr(f"{_cents('l_extendedprice')} * 1000000 div 10500000").alias("y_u")
    )


def order_plane(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W4: order total by account balance; 1 to 25 reports for each user."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice", "o_orderdate")
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_acctbal")
    joined = orders.join(customer, F.col("o_custkey") == F.col("c_custkey"))
    t = f"cast(floor(({epoch_micros('o_orderdate')} - {ORDER_START_US}) / ({ORDER_SPAN_US} / {T_SLICES})) AS INT)"
    return joined.select(F.col("o_custkey").alias("uid"), F.col("o_orderkey").alias("rid"), F.expr(t).alias("t"), F.expr(f"{_cents('o_totalprice')} * 1000000 div 50000100").alias("x_u"), F.expr(f"({_cents('c_acctbal')} + 100000) * 1000000 div 1100100").alias("y_u"))


def embed_plane(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W5: the first two components of each vector; the slice is the label."""
    vectors = table(spark, sf_dir, "embeddings").where(F.size("embedding") >= 2)
    place = lambda n: F.expr(f"cast(floor((cast(embedding[{n}] AS DOUBLE) + 0.5D) * 1000000) AS BIGINT)")
    return vectors.select(F.col("vec_id").alias("uid"), F.col("vec_id").alias("rid"), F.col("label").alias("t"), place(0).alias("x_u"), place(1).alias("y_u"))


def doc_hist(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W6: a categorical cube of language, source and length bucket."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars").where("n_chars > 0")
    return docs.select("doc_id", "lang", "source", F.expr("cast(floor(log2(cast(n_chars AS DOUBLE)) + 1e-9) AS INT)").alias("bucket"))


def synthetic_field(domain: DensityDomain, amplitude: float, outlier: bool = False):
    """W0: coefficients of chosen support, known truth: an array (T, H, Q) and the support's mask."""
    import numpy as np

    u, v = np.meshgrid(np.arange(domain.H), np.arange(domain.Q), indexing="ij")
    support = u + v <= 4
    if outlier:
        support = support | ((u == 20) & (v == 3))
    season = 1 + 0.3 * np.cos(2 * np.pi * np.arange(domain.T) / 24)
    return np.where(support, amplitude / (1 + u + v), 0.0)[None] * season[:, None, None], support


VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {"w1": events_plane, "w2": events_mobility, "w3": ship_months, "w4": order_plane, "w5": embed_plane}
SLICES = {"w1": 24, "w2": 24, "w3": 24, "w4": 24, "w5": 10}


def domain_of(view: str, H: int, Q: int | None = None) -> DensityDomain:
    return DensityDomain(view, H, Q or H, SLICES[view])
