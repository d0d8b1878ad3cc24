"""Upper tails of the chi-square law, as a column for even degrees and in numpy for all."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def chi2_sf(stat: Column, degrees: int) -> Column:
    """P(chi-square >= stat): a finite sum for even degrees, inside generated code. Odd degrees: see ``chi2_sf_array``."""
    if degrees % 2:
        raise ValueError("an even number of degrees has a closed form; use the registered chi2_sf_udf")
    half = stat / 2
    total = F.lit(1.0 / math.factorial(degrees // 2 - 1))
    for r in range(degrees // 2 - 2, -1, -1):
        total = total * half + F.lit(1.0 / math.factorial(r))
    return F.when(stat <= 0, F.lit(1.0)).otherwise(F.exp(-half) * total)


def chi2_sf_sql(stat: str, degrees: int) -> str:
    total = f"{1.0 / math.factorial(degrees // 2 - 1)!r}"
    for r in range(degrees // 2 - 2, -1, -1):
        total = f"({total} * (({stat}) / 2) + {1.0 / math.factorial(r)!r})"
    return f"(CASE WHEN ({stat}) <= 0 THEN 1.0 ELSE exp(-({stat}) / 2) * {total} END)"


def chi2_log_sf_array(stat, degrees: int) -> np.ndarray:
    """Log of the tail, without underflow: the sum of a Poisson head, from the error function for odd degrees."""
    s = np.maximum(np.asarray(stat, np.float64), 0.0)
    x = s / 2
    with np.errstate(divide="ignore"):
        logx = np.log(x)
    terms = []
    if degrees % 2:
        root = np.sqrt(x)
        big = root > 25
        erfc = np.array([math.erfc(v) for v in np.atleast_1d(root)]).reshape(root.shape)
        with np.errstate(divide="ignore"):
            tail = np.where(big, -x - np.log(np.where(root > 0, root, 1.0) * math.sqrt(math.pi)) + np.log1p(-1 / (2 * np.where(big, x, 1.0))), np.log(np.where(big, 1.0, np.maximum(erfc, 1e-320))))
        terms.append(tail)
    else:
        terms.append(-x)
    for a in np.arange(0.5 if degrees % 2 else 1.0, degrees / 2 - 1e-9):
        terms.append(-x + a * logx - math.lgamma(a + 1))
    stack = np.stack([np.broadcast_to(t, s.shape) for t in terms])
    top = stack.max(axis=0)
    out = top + np.log(np.exp(stack - np.where(np.isfinite(top), top, 0.0)).sum(axis=0))
    return np.where(s <= 0, 0.0, np.minimum(out, 0.0))


def chi2_sf_array(stat, degrees: int) -> np.ndarray:
    return np.exp(chi2_log_sf_array(stat, degrees))
