"""Vectorised functions and table functions, and their registration for SQL."""

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from density_release.functions.tails import chi2_sf_array


@F.pandas_udf(T.DoubleType())
def chi2_sf_udf(stat: pd.Series, degrees: pd.Series) -> pd.Series:
    """Chi-square upper tail for any degrees of freedom."""
    out = np.zeros(len(stat))
    for d in degrees.unique():
        at = (degrees == d).to_numpy()
        out[at] = chi2_sf_array(stat[at].to_numpy(), int(d))
    return pd.Series(out)


@F.pandas_udf(T.DoubleType())
def smape_udf(actual: pd.Series, forecast: pd.Series) -> float:
    """Symmetric mean absolute percentage error of a group; 0/0 counts as no error."""
    a, f = actual.to_numpy(float), forecast.to_numpy(float)
    scale = (np.abs(a) + np.abs(f)) / 2
    return float(np.where(scale > 0, np.abs(a - f) / np.where(scale > 0, scale, 1), 0.0).mean()) if len(a) else 0.0


@F.pandas_udf(T.DoubleType())
def autocorr_udf(values: pd.Series) -> float:
    """Autocorrelation at lag one of a group in the order given; zero for constant series."""
    x = values.to_numpy(float) - values.mean()
    return float((x[1:] * x[:-1]).sum() / (x * x).sum()) if len(x) > 1 and (x * x).sum() > 0 else 0.0


@F.udtf(returnType=T.StructType([T.StructField("u", T.IntegerType()), T.StructField("p", T.IntegerType()), T.StructField("c", T.DoubleType())]))
class CosineTerms:
    """Basis values of one grid size."""

    def eval(self, n: int) -> Iterator[tuple]:
        from density_release.functions.privacy import cosine_matrix

        basis = cosine_matrix(n)
        for p in range(n):
            for u in range(n):
                yield u, p, float(basis[p, u])


@F.udtf(returnType=T.StructType([T.StructField("i", T.IntegerType()), T.StructField("j", T.IntegerType()), T.StructField("distance", T.DoubleType())]))
class RegionCells:
    """Cells within a square of half-width r around a query cell, with their distance."""

    def eval(self, qi: int, qj: int, r: int) -> Iterator[tuple]:
        for i in range(qi - r, qi + r + 1):
            for j in range(qj - r, qj + r + 1):
                yield i, j, float(np.hypot(i - qi, j - qj))


def register(spark: SparkSession) -> None:
    """Names for SQL: ``chi2_sf_udf, smape_udf, autocorr_udf, cosine_terms, region_cells``."""
    spark.udf.register("chi2_sf_udf", chi2_sf_udf)
    spark.udf.register("smape_udf", smape_udf)
    spark.udf.register("autocorr_udf", autocorr_udf)
    spark.udtf.register("cosine_terms", CosineTerms)
    spark.udtf.register("region_cells", RegionCells)
