"""Choices made before a DataFrame is built, and plan inspection."""

from __future__ import annotations

import contextlib
import io

from pyspark.sql import DataFrame

from density_release.domain import DensityDomain

#: Share of occupied cells under which joins with the basis move fewer rows than dense frames.
SPARSE_SHARE = 0.02


def transform_path(occupied_share: float, domain: DensityDomain) -> str:
    """``relational`` for tiny or very sparse tensors, else ``blocks``."""
    return "relational" if domain.H <= 16 or occupied_share * domain.H < SPARSE_SHARE * 2 else "blocks"


def formatted_plan(df: DataFrame) -> str:
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def explain_release(release) -> str:
    """The band, the scale and the physical plans of a release."""
    head = f"band [0,{release.U}) x [0,{release.V}), {release.R} frequencies selected, sigma {release.sigma:.6g}, rule {release.rule}"
    return head + "\n" + formatted_plan(release.spectrum)
