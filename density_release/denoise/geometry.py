"""Band-limited noise geometry: factor, variances, weights and the moments of the control variates, in closed form.

The factor G maps a U x V block z to sigma times its inverse transform. It is never built: every quantity below follows from the
two truncated bases.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

import numpy as np

from density_release.functions.privacy import cosine_matrix


@dataclass(frozen=True)
class Band:
    """Grid, retained band and noise scale of a release."""

    H: int
    Q: int
    U: int
    V: int
    sigma: float

    @cached_property
    def cx(self) -> np.ndarray:
        return cosine_matrix(self.H)[:, : self.U]

    @cached_property
    def cy(self) -> np.ndarray:
        return cosine_matrix(self.Q)[:, : self.V]

    @property
    def K(self) -> int:
        return self.U * self.V

    @cached_property
    def leverage(self) -> np.ndarray:
        """Share of unit noise that reaches each cell."""
        return np.outer((self.cx**2).sum(axis=1), (self.cy**2).sum(axis=1))

    def to_cells(self, block: np.ndarray) -> np.ndarray:
        return self.cx @ block @ self.cy.T

    def to_band(self, frame: np.ndarray) -> np.ndarray:
        return self.cx.T @ frame @ self.cy

    def apply_factor(self, z: np.ndarray) -> np.ndarray:
        return self.sigma * self.to_cells(z)

    def factor_diag(self) -> np.ndarray:
        """Noise variance of each cell."""
        return self.sigma**2 * self.leverage

    def factor_gram(self) -> float:
        """The multiple of the identity that G'G is."""
        return self.sigma**2

    def precision_weights(self, eps_rel: float = 1e-6) -> np.ndarray:
        """Inverse cell variance, with a floor relative to sigma squared."""
        return 1.0 / (self.factor_diag() + eps_rel * self.sigma**2)

    def control(self, z: np.ndarray, alpha: float, weights: np.ndarray | None = None) -> float:
        """Quadratic control variate of a pair: (weighted) squared length of its difference's noise part."""
        g = alpha + 1 / alpha
        if weights is None:
            return float(g**2 * self.sigma**2 * (z**2).sum())
        return float(g**2 * (weights * self.apply_factor(z) ** 2).sum())

    def control_mean(self, alpha: float, weights: np.ndarray | None = None) -> float:
        g = alpha + 1 / alpha
        return float(g**2 * self.sigma**2 * (self.K if weights is None else (weights * self.leverage).sum()))

    def control_variance(self, alpha: float, weights: np.ndarray | None = None) -> float:
        g = alpha + 1 / alpha
        if weights is None:
            return float(2 * g**4 * self.sigma**4 * self.K)
        px, py = self.cx @ self.cx.T, self.cy @ self.cy.T
        return float(2 * g**4 * self.sigma**4 * (weights * (px**2 @ weights @ py**2)).sum())

    def noise_floor(self, alpha: float, weights: np.ndarray | None = None) -> float:
        """Expected loss of the truth itself in a fixed band: noise of the target side."""
        w = np.ones((self.H, self.Q)) if weights is None else weights
        return float((1 + alpha**-2) * (w * self.factor_diag()).sum())


def recorrupt(block: np.ndarray, z: np.ndarray, alpha: float, sigma: float) -> tuple[np.ndarray, np.ndarray]:
    """The pair of recorrupted blocks in coefficient space, from one draw z."""
    return block + alpha * sigma * z, block - sigma * z / alpha


def cross_covariance(band: Band, pairs: list[tuple[np.ndarray, np.ndarray]], truth: np.ndarray) -> np.ndarray:
    """Empirical covariance of the two sides' noise for each coefficient; near zero for a band fixed before the noise."""
    a = np.stack([p - truth for p, _ in pairs])
    b = np.stack([m - truth for _, m in pairs])
    return ((a - a.mean(axis=0)) * (b - b.mean(axis=0))).mean(axis=0)


def cv_estimate(loss: float, control: float, mean: float, lam: float) -> float:
    return loss - lam * (control - mean)


def alignment_report(band: Band, truth: np.ndarray, prediction: np.ndarray, weights: np.ndarray, alpha: float) -> dict:
    """Supervised weighted risk, noise floor and truncation bias for a known truth (tests only)."""
    kept = band.to_cells(band.to_band(truth))
    return {"risk": float((weights * (prediction - truth) ** 2).sum()), "noise_floor": band.noise_floor(alpha, weights), "bias2": float((weights * (truth - kept) ** 2).sum())}
