"""Contribution bounds: at most k reports of a user."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def bound_contributions(records: DataFrame, k: int, seed: int = 0, how: str = "hash_sample", order: list[Column] | None = None) -> DataFrame:
    """At most ``k`` rows of each ``uid``.

    ``hash_sample`` keeps the rows of the smallest keyed digests of ``rid``, a uniform sample that does not depend on the plan;
    ``earliest`` the first by time; ``distinct_cell`` a sample of at most one report for each user and cell of snapped records, as
    ``uid, t, i, j, rid``. Catalyst puts a group
    limit before the shuffle, so a heavy user sends at most k rows from each task.
    """
    if how == "distinct_cell":
        records = records.groupBy("uid", "t", "i", "j").agg(F.min("rid").alias("rid"))  # the least id: the same report on every retry
    if order is None:
        order = [F.col("t"), F.col("rid")] if how == "earliest" else [F.xxhash64("rid", F.lit(seed)), F.col("rid")]
    ranked = records.withColumn("_rank", F.row_number().over(Window.partitionBy("uid").orderBy(*order)))
    return ranked.where(F.col("_rank") <= k).drop("_rank")


def modular_order(seed: int) -> list[Column]:
    """Test-only sampling order that an oracle can repeat."""
    return [F.expr(f"(rid * 48271 + {seed * 7919 + 13}) % 2147483647"), F.col("rid")]


def max_contribution(records: DataFrame) -> DataFrame:
    """Audit of the bound: the most rows that a user has."""
    return records.groupBy("uid").agg(F.count("*").alias("n")).agg(F.max("n").alias("max_n"), F.count("*").alias("users"))
