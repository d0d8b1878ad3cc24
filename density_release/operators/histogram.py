"""Records to cells, cells to frames."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from density_release.domain import DensityDomain


def snap(records: DataFrame, domain: DensityDomain, outside: str = "drop") -> DataFrame:
    """Records with their cell ``i, j``; those outside the public domain are dropped, or clamped to its edge cells.

    Integer arithmetic on raw columns: the filter can be pushed to the scan and the cell is the same in any engine.
    """
    x, y, t = F.col("x_u"), F.col("y_u"), F.col("t")
    if outside == "clamp":
        records = records.withColumn("x_u", F.greatest(F.lit(0), F.least(x, F.lit(domain.x_span - 1)))).withColumn("y_u", F.greatest(F.lit(0), F.least(y, F.lit(domain.y_span - 1))))
        records = records.where(t.between(0, domain.T - 1))
    else:
        records = records.where(t.between(0, domain.T - 1) & (x >= 0) & (x < domain.x_span) & (y >= 0) & (y < domain.y_span))
    return records.withColumn("i", F.expr(f"cast(x_u * {domain.H} div {domain.x_span} AS INT)")).withColumn("j", F.expr(f"cast(y_u * {domain.Q} div {domain.y_span} AS INT)"))


def snap_observed(records: DataFrame, domain: DensityDomain, name: str = "snap") -> tuple[DataFrame, Observation]:
    """``snap`` with counts of all rows and of those outside the domain, collected while the plan runs. For the curator only: the
    counts are not private."""
    x, y, t = F.col("x_u"), F.col("y_u"), F.col("t")
    inside = t.between(0, domain.T - 1) & (x >= 0) & (x < domain.x_span) & (y >= 0) & (y < domain.y_span)
    seen = Observation(name)
    watched = records.observe(seen, F.count("*").alias("rows"), F.sum(F.when(F.coalesce(inside, F.lit(False)), 0).otherwise(1)).alias("outside"))
    return snap(watched, domain), seen


def count_cells(snapped: DataFrame) -> DataFrame:
    """Sparse tensor ``t, i, j, n``: partial counts before the shuffle, at most a row for each occupied cell and task."""
    return snapped.groupBy("t", "i", "j").agg(F.count("*").alias("n"))


def cells_of(records: DataFrame, domain: DensityDomain, outside: str = "drop") -> DataFrame:
    return count_cells(snap(records, domain, outside))


def grid(spark: SparkSession, domain: DensityDomain) -> DataFrame:
    """All cells of the tensor as ``t, i, j``; bounded by the public grid."""
    hq, q = domain.cells, domain.Q
    return spark.range(domain.T * hq).select(F.expr(f"cast(id div {hq} AS INT)").alias("t"), F.expr(f"cast((id % {hq}) div {q} AS INT)").alias("i"), F.expr(f"cast(id % {q} AS INT)").alias("j"))


def densify(cells: DataFrame, domain: DensityDomain, value: str = "n") -> DataFrame:
    """Every cell of the tensor, empty ones as zero."""
    return grid(cells.sparkSession, domain).join(cells, ["t", "i", "j"], "left").select("t", "i", "j", F.coalesce(value, F.lit(0)).alias(value))


def coarsen(cells: DataFrame, factor: int) -> DataFrame:
    return cells.groupBy("t", F.expr(f"cast(i div {factor} AS INT)").alias("i"), F.expr(f"cast(j div {factor} AS INT)").alias("j")).agg(F.sum("n").alias("n"))


FRAME = "t int, body array<double>"


def dense_frame(table: pa.Table, domain: DensityDomain, value: str) -> np.ndarray:
    """One slice's cells as a matrix; the placeholder row of an empty slice is skipped."""
    out = np.zeros((domain.H, domain.Q))
    i, j, n = (table[c].to_numpy(zero_copy_only=False) for c in ("i", "j", value))
    ok = ~np.isnan(n.astype(float))
    out[i[ok].astype(int), j[ok].astype(int)] = n[ok]
    return out


def by_slice(cells: DataFrame, domain: DensityDomain, step, value: str = "n") -> DataFrame:
    """``step(t, matrix) -> matrix`` for every slice of the domain, occupied or not; frames ``t, body`` in row-major order.

    One shuffle by slice of at most the grid's cells. A task holds one frame.
    """
    spark = cells.sparkSession
    empty = spark.range(domain.T).select(F.col("id").cast("int").alias("t"), F.lit(0).alias("i"), F.lit(0).alias("j"), F.lit(None).cast("double").alias(value))
    rows = cells.select("t", "i", "j", F.col(value).cast("double").alias(value)).unionByName(empty)
    schema = pa.schema([("t", pa.int32()), ("body", pa.list_(pa.float64()))])

    def run(table: pa.Table) -> pa.Table:
        t = table["t"][0].as_py()
        frame = step(t, dense_frame(table, domain, value))
        return pa.Table.from_pydict({"t": [t], "body": [np.asarray(frame, np.float64).ravel()]}, schema=schema)

    return rows.groupBy("t").applyInArrow(run, FRAME)


def to_frames(cells: DataFrame, domain: DensityDomain, value: str = "n") -> DataFrame:
    return by_slice(cells, domain, lambda t, x: x, value)


def map_frames(frames: DataFrame, step) -> DataFrame:
    """``step(t, flat body) -> array`` over frames, without a shuffle, one frame at a time."""
    schema = pa.schema([("t", pa.int32()), ("body", pa.list_(pa.float64()))])

    def run(batches):
        for batch in batches:
            for row in range(batch.num_rows):
                t = batch.column("t")[row].as_py()
                body = batch.column("body")[row].values.to_numpy(zero_copy_only=False)
                yield pa.RecordBatch.from_pydict({"t": [t], "body": [np.asarray(step(t, body), np.float64).ravel()]}, schema=schema)

    return frames.select("t", "body").mapInArrow(run, FRAME)


def from_frames(frames: DataFrame, domain: DensityDomain, value: str = "y") -> DataFrame:
    """Frames back to rows ``t, i, j, value`` for all cells."""
    flat = frames.select("t", F.posexplode("body").alias("at", value))
    return flat.select("t", F.expr(f"cast(at div {domain.Q} AS INT)").alias("i"), F.expr(f"cast(at % {domain.Q} AS INT)").alias("j"), value)
