"""Sources with explicit schemas, and sinks of a release."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "events": "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING",
    "embeddings": "vec_id BIGINT, embedding ARRAY<FLOAT>, label INT",
}
POINT_SCHEMA = "lon DOUBLE, lat DOUBLE, ts TIMESTAMP_NTZ, id STRING"
#: Folders hold Parquet files that the engine may read as a stream.
EVENT_SCHEMA = SCHEMAS["events"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A Parquet table; its schema is declared where the engine depends on it."""
    reader = spark.read
    if name in SCHEMAS:
        reader = reader.schema(SCHEMAS[name])
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def read_points(spark: SparkSession, path: str, kind: str, bounds: tuple[float, float, float, float]) -> DataFrame:
    """CSV (with a header) or JSON-lines points as records in micro-units of the public ``bounds`` (lon0, lon1, lat0, lat1).

    Rows with a null or malformed field are dropped; ``rid`` is a digest of the whole row.
    """
    reader = spark.read.schema(POINT_SCHEMA)
    raw = reader.option("header", True).csv(path) if kind == "csv" else reader.json(path)
    lon0, lon1, lat0, lat1 = bounds
    place = lambda c, a, b: F.floor((F.col(c) - F.lit(a)) / F.lit(b - a) * 1_000_000).cast("long")
    return raw.dropna().select(F.xxhash64("id").alias("uid"), F.xxhash64("lon", "lat", "ts", "id").alias("rid"), "ts", place("lon", lon0, lon1).alias("x_u"), place("lat", lat0, lat1).alias("y_u"))


def write_release(cells: DataFrame, path: str, kind: str = "parquet") -> None:
    """A released tensor by slice as Parquet, or as one heat-map row for each cell in CSV."""
    if kind == "csv":
        cells.write.mode("overwrite").option("header", True).csv(path)
    else:
        cells.write.mode("overwrite").partitionBy("t").parquet(path)
