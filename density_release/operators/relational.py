"""Relational operators around a release that are worth a name: interval and as-of joins, audits, windows over slices."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def interval_join(events: DataFrame, slices: DataFrame, ts_us: str = "us") -> DataFrame:
    """Events in the half-open interval of their slice: a broadcast range join with the bounded slice table ``s, start_us, end_us``."""
    return events.join(F.broadcast(slices), (F.col(ts_us) >= F.col("start_us")) & (F.col(ts_us) < F.col("end_us")))


def asof_join(left: DataFrame, right: DataFrame, key: list[str], at: str, value: str) -> DataFrame:
    """Latest ``value`` of ``right`` strictly before ``at`` in each row of ``left``, by one sorted pass over their union."""
    order = Window.partitionBy(*key).orderBy(F.col(at), F.col("_side")).rowsBetween(Window.unboundedPreceding, -1)
    rest = [c for c in left.columns if c not in (*key, at)]
    a = left.select(*key, at, F.lit(0).alias("_side"), F.struct(*rest).alias("_row"), F.lit(None).cast(dict(right.dtypes)[value]).alias("_v"))
    b = right.select(*key, at, F.lit(1).alias("_side"), F.lit(None).cast(a.schema["_row"].dataType).alias("_row"), F.col(value).alias("_v"))
    both = a.unionByName(b).withColumn(value, F.last("_v", ignorenulls=True).over(order))
    return both.where("_side = 0").select(*key, at, *(F.col(f"_row.{c}").alias(c) for c in rest), value)


def full_outer_audit(truth: DataFrame, released: DataFrame) -> DataFrame:
    """Cells only in the truth, only in the release, and in both."""
    rows = truth.select("t", "i", "j", F.lit(1).alias("a")).join(released.select("t", "i", "j", F.lit(1).alias("b")), ["t", "i", "j"], "full")
    side = F.when(F.col("b").isNull(), "truth").when(F.col("a").isNull(), "release").otherwise("both")
    return rows.groupBy(side.alias("side")).agg(F.count("*").alias("cells"))


def slice_table(spark: SparkSession, start_us: int, width_us: int, T: int) -> DataFrame:
    return spark.range(T).select(F.col("id").cast("int").alias("s"), (F.lit(start_us) + F.col("id") * width_us).alias("start_us"), (F.lit(start_us) + (F.col("id") + 1) * width_us).alias("end_us"))
