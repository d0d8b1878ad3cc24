"""Which frequencies carry signal: cross-slice energy, tail probabilities, multiple testing, bands."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from density_release.functions.tails import chi2_sf


@dataclass(frozen=True)
class BandRule:
    """How the band is found: by tests at level q, or fixed before the data."""

    band: str = "hull"
    q: float = 1e-3
    correction: str = "bh"
    dependence: str = "independent"
    U: int | None = None
    V: int | None = None


def band_energy(coef: DataFrame, sigma: float) -> DataFrame:
    """Energy of each frequency over all slices in units of the noise."""
    return coef.groupBy("u", "v").agg((F.sum(F.col("theta") * F.col("theta")) / F.lit(sigma**2)).alias("energy"))


def frame_energy(frames: DataFrame, Q: int, sigma: float, noise: str = "gaussian") -> DataFrame:
    """``band_energy`` from frames. Under Laplace noise of scale sigma, twice the sum of lengths, chi-square with 2 T degrees."""
    one = F.lit(2.0) * F.abs("x") / F.lit(sigma) if noise == "laplace" else F.col("x") * F.col("x") / F.lit(sigma**2)
    flat = frames.select(F.posexplode("body").alias("at", "x")).groupBy("at").agg(F.sum(one).alias("energy"))
    return flat.select(F.expr(f"cast(at div {Q} AS INT)").alias("u"), F.expr(f"cast(at % {Q} AS INT)").alias("v"), "energy")


def with_p(spectrum: DataFrame, T: int, noise: str = "gaussian") -> DataFrame:
    """Tail probability of each energy under noise alone, chi-square with T degrees (2 T for ``frame_energy`` of Laplace noise)."""
    T = 2 * T if noise == "laplace" else T
    if T % 2 == 0:
        return spectrum.withColumn("p", chi2_sf(F.col("energy"), T))
    from density_release.functions.udfs import chi2_sf_udf

    return spectrum.withColumn("p", chi2_sf_udf("energy", F.lit(T)))


def harmonic(m: int) -> float:
    import numpy as np

    return float((1.0 / np.arange(1, m + 1)).sum())


def _ranked(p: DataFrame) -> DataFrame:
    """``p`` with its ranks ``r``. Cuts are found over these same rows: p computed twice may differ in its last bits, as sums do
    by their order, and the row at the cut would then be lost."""
    return p.withColumn("r", F.row_number().over(Window.orderBy("p", "u", "v")))


def _all_ranks():
    return Window.orderBy("p", "u", "v").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


def bh_select(p: DataFrame, q: float, m: int, dependence: str = "independent", how: str = "sort") -> DataFrame:
    """Step-up selection at false discovery rate q among m hypotheses.

    ``sort`` ranks all p in one ordered pass (m is bounded by the grid); ``fixpoint`` shrinks the number of rejections R until
    exactly R values are at most R q / m, by counts alone. Both keep the same rows. ``arbitrary`` dependence divides q by the
    harmonic number of m.
    """
    level = q / harmonic(m) if dependence == "arbitrary" else q
    if how == "fixpoint":
        R = m
        while R:
            n = p.where(F.col("p") <= F.lit(R * level / m)).count()
            if n == R:
                break
            R = n
        return p.where(F.col("p") <= F.lit(R * level / m)) if R else p.where(F.lit(False))
    last = F.max(F.when(F.col("p") <= F.col("r") * F.lit(level / m), F.col("r"))).over(_all_ranks())
    return _ranked(p).withColumn("last", last).where(F.col("r") <= F.col("last")).select(*p.columns)


def bonferroni_select(p: DataFrame, q: float, m: int) -> DataFrame:
    return p.where(F.col("p") <= F.lit(q / m))


def holm_select(p: DataFrame, q: float, m: int) -> DataFrame:
    """Step-down: all before the first rank r whose p is over q / (m - r + 1)."""
    stop = F.min(F.when(F.col("p") > F.lit(q) / (F.lit(m + 1) - F.col("r")), F.col("r"))).over(_all_ranks())
    return _ranked(p).withColumn("stop", F.coalesce(stop, F.lit(m + 1))).where(F.col("r") < F.col("stop")).select(*p.columns)


def select_frequencies(spectrum: DataFrame, rule: BandRule, m: int, how: str = "sort") -> DataFrame:
    if rule.correction == "bonferroni":
        return bonferroni_select(spectrum, rule.q, m)
    if rule.correction == "holm":
        return holm_select(spectrum, rule.q, m)
    return bh_select(spectrum, rule.q, m, rule.dependence, how)


def hull(selected: DataFrame) -> DataFrame:
    """Smallest half-open rectangle [0, U) x [0, V) around the selection; an empty one keeps the mean alone."""
    return selected.agg((F.coalesce(F.max("u"), F.lit(0)) + 1).cast("int").alias("U"), (F.coalesce(F.max("v"), F.lit(0)) + 1).cast("int").alias("V"), F.count("*").alias("R"))


def robust_hull(selected: DataFrame, q: float) -> DataFrame:
    """Rectangle that holds a share 1 - q of the selection along each axis, so that few false discoveries cannot widen it."""
    at = lambda c: F.ceil(F.coalesce(F.percentile(c, 1 - q), F.lit(0.0)) + 1 - 1e-9).cast("int")
    return selected.agg(at("u").alias("U"), at("v").alias("V"), F.count("*").alias("R"))


def truncate(coef: DataFrame, U: int, V: int) -> DataFrame:
    return coef.where((F.col("u") < U) & (F.col("v") < V))


def mask_coef(coef: DataFrame, selected: DataFrame) -> DataFrame:
    """Only selected frequencies, point by point."""
    return coef.join(F.broadcast(selected.select("u", "v")), ["u", "v"], "left_semi")


def selection_quality(selected: DataFrame, truth: DataFrame) -> DataFrame:
    """False discovery rate and power against a known support ``truth(u, v)``."""
    hit = selected.join(truth, ["u", "v"], "left_semi").agg(F.count("*").alias("hits"))
    return hit.join(selected.agg(F.count("*").alias("R"))).join(truth.agg(F.count("*").alias("support"))).select(
        ((F.col("R") - F.col("hits")) / F.greatest("R", F.lit(1))).alias("fdr"), (F.col("hits") / F.greatest("support", F.lit(1))).alias("power"), "R"
    )
