"""Cosine transforms of slices: separable joins with a basis table, and blocks of whole frames."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from density_release.domain import DensityDomain
from density_release.functions.privacy import cosine_matrix
from density_release.operators.histogram import by_slice, map_frames


def cosine_basis(n: int) -> np.ndarray:
    return cosine_matrix(n)


def basis_df(spark: SparkSession, n: int) -> DataFrame:
    """Basis rows ``p, f, c``: position, frequency, value."""
    scale = F.when(F.col("f") == 0, math.sqrt(1 / n)).otherwise(math.sqrt(2 / n))
    rows = spark.range(n * n).select(F.expr(f"cast(id div {n} AS INT)").alias("p"), F.expr(f"cast(id % {n} AS INT)").alias("f"))
    return rows.withColumn("c", scale * F.cos(F.lit(math.pi) * (2 * F.col("p") + 1) * F.col("f") / F.lit(2.0 * n)))


def dct1(df: DataFrame, group: list[str], pos: str, val: str, n: int, out: str) -> DataFrame:
    """1-D transform of ``val`` along ``pos`` within ``group``: a broadcast join with the n x n basis, then sums."""
    b = F.broadcast(basis_df(df.sparkSession, n))
    joined = df.join(b, df[pos] == b["p"])
    return joined.groupBy(*group, F.col("f").alias(out)).agg(F.sum(F.col(val) * F.col("c")).alias("x"))


def dct2_rel(cells: DataFrame, domain: DensityDomain, value: str = "n") -> DataFrame:
    """2-D transform of sparse cells in two separable passes: ``t, u, v, theta``. Slices without a cell have no rows."""
    first = dct1(cells.select("t", "i", "j", F.col(value).cast("double").alias("x")), ["t", "j"], "i", "x", domain.H, "u")
    return dct1(first, ["t", "u"], "j", "x", domain.Q, "v").select("t", "u", "v", F.col("x").alias("theta"))


def idct2_rel(coef: DataFrame, domain: DensityDomain, value: str = "theta") -> DataFrame:
    """Inverse of ``dct2_rel`` over the coefficients that are there: ``t, i, j, y``."""
    spark = coef.sparkSession
    b = F.broadcast(basis_df(spark, domain.H))
    rows = coef.join(b, coef["u"] == b["f"]).groupBy("t", "v", F.col("p").alias("i")).agg(F.sum(F.col(value) * F.col("c")).alias("x"))
    b = F.broadcast(basis_df(spark, domain.Q))
    return rows.join(b, rows["v"] == b["f"]).groupBy("t", "i", F.col("p").alias("j")).agg(F.sum(F.col("x") * F.col("c")).alias("y")).select("t", "i", "j", "y")


def dct2_blocks(cells: DataFrame, domain: DensityDomain, value: str = "n") -> DataFrame:
    """Frames of coefficients by two matrix products each."""
    H, Q = domain.H, domain.Q
    return by_slice(cells, domain, lambda t, x: cosine_matrix(H).T @ x @ cosine_matrix(Q), value)


def idct2_blocks(frames: DataFrame, domain: DensityDomain, U: int | None = None, V: int | None = None) -> DataFrame:
    """Frames of cells from frames of coefficients, cut to the band [0, U) x [0, V) where it is given."""
    H, Q = domain.H, domain.Q
    U, V = H if U is None else U, Q if V is None else V

    def step(t, body):
        return cosine_matrix(H)[:, :U] @ body.reshape(H, Q)[:U, :V] @ cosine_matrix(Q)[:, :V].T

    return map_frames(frames, step)


def energy(df: DataFrame, value: str) -> DataFrame:
    return df.agg(F.sum(F.col(value).cast("double") * F.col(value)).alias("energy"))


def energy_share(coef: DataFrame) -> DataFrame:
    """Share of all energy inside each band [0, u] x [0, v]: running sums over v, then over u."""
    e = coef.groupBy("u", "v").agg(F.sum(F.col("theta") ** 2).alias("e"))
    row = e.withColumn("r", F.sum("e").over(Window.partitionBy("u").orderBy("v")))
    both = row.withColumn("s", F.sum("r").over(Window.partitionBy("v").orderBy("u")))
    total = e.agg(F.sum("e").alias("total"))
    return both.join(F.broadcast(total)).select("u", "v", (F.col("s") / F.col("total")).alias("share"))


def spatial_autocorr(dense: DataFrame, domain: DensityDomain, value: str = "n") -> DataFrame:
    """Moran-type autocorrelation of each slice over rook neighbours; needs all cells. Null for constant slices."""
    mean = F.avg(value).over(Window.partitionBy("t"))
    z = dense.select("t", "i", "j", (F.col(value) - mean).alias("z"))
    down = z.select("t", (F.col("i") - 1).alias("i"), "j", F.col("z").alias("z2"))
    right = z.select("t", "i", (F.col("j") - 1).alias("j"), F.col("z").alias("z2"))
    cross = z.join(down.unionByName(right), ["t", "i", "j"]).groupBy("t").agg(F.sum(F.col("z") * F.col("z2")).alias("c"), F.count("*").alias("pairs"))
    own = z.groupBy("t").agg(F.sum(F.col("z") ** 2).alias("v"), F.count("*").alias("cells"))
    ratio = F.when(F.col("v") > 0, F.col("c") / F.col("pairs") / (F.col("v") / F.col("cells")))
    return own.join(cross, "t").select("t", ratio.alias("autocorr"))


def safe_corr(x: Column, y: Column) -> Column:
    """Correlation aggregate that is null for constants; the built-in one raises under ANSI mode there."""
    return F.covar_pop(x, y) / F.nullif(F.stddev_pop(x) * F.stddev_pop(y), F.lit(0.0))


def slice_corr(dense: DataFrame, a: int, b: int, value: str = "n") -> DataFrame:
    """Correlation of two slices over all cells."""
    x = dense.where(F.col("t") == a).select("i", "j", F.col(value).cast("double").alias("x"))
    y = dense.where(F.col("t") == b).select("i", "j", F.col(value).cast("double").alias("y"))
    return x.join(y, ["i", "j"]).agg(safe_corr(F.col("x"), F.col("y")).alias("corr"))
