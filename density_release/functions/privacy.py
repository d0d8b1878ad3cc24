"""Privacy calibration: sensitivities, noise scales, exact checks and the budget ledger."""

from __future__ import annotations

import json
import math
import os
import secrets
from dataclasses import dataclass, field

import numpy as np


def cosine_matrix(n: int) -> np.ndarray:
    """Orthonormal DCT-II basis: rows are positions, columns frequencies."""
    i, u = np.arange(n)[:, None], np.arange(n)[None, :]
    return np.where(u == 0, math.sqrt(1 / n), math.sqrt(2 / n)) * np.cos(math.pi * (2 * i + 1) * u / (2 * n))


def leverage(n: int, k: int) -> np.ndarray:
    """Squared length of each position's basis row cut to the first k frequencies."""
    return (cosine_matrix(n)[:, :k] ** 2).sum(axis=1)


def cell_leverage(H: int, Q: int, U: int, V: int) -> np.ndarray:
    return np.outer(leverage(H, U), leverage(Q, V))


def sensitivity_event(H: int, Q: int, U: int | None = None, V: int | None = None) -> float:
    """Largest change of the band's coefficients when one report comes or goes; one at full band."""
    return math.sqrt(leverage(H, H if U is None else U).max() * leverage(Q, Q if V is None else V).max())


def sensitivity_user(k: int, H: int, Q: int, U: int | None = None, V: int | None = None, distinct_cells: bool = False) -> float:
    """Largest change when all of a user's at most k reports come or go; the square root of k at full band if no two share a cell."""
    full = (U is None or U == H) and (V is None or V == Q)
    return (math.sqrt(k) if distinct_cells and full else k) * sensitivity_event(H, Q, U, V)


def gaussian_delta(sigma: float, eps: float, sens: float = 1.0) -> float:
    """Exact delta that Gaussian noise of this scale reaches at eps."""
    if sigma <= 0:
        return 1.0
    phi = lambda x: 0.5 * math.erfc(-x / math.sqrt(2))
    a, b = sens / (2 * sigma), eps * sigma / sens
    return max(0.0, phi(a - b) - math.exp(min(700.0, eps)) * phi(-a - b))


def gaussian_sigma(eps: float, delta: float, sens: float = 1.0, calibration: str = "classic") -> float:
    """Noise scale: the classic closed form, or the least that meets the exact privacy curve (bisection)."""
    if calibration == "classic":
        return math.sqrt(2 * math.log(1.25 / delta)) * sens / eps
    lo, hi = 1e-6 * sens, max(1.0, 10 * sens / eps * math.sqrt(2 * math.log(1.25 / delta)))
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (lo, mid) if gaussian_delta(mid, eps, sens) <= delta else (mid, hi)
    return hi


def laplace_scale(eps: float, sens_l1: float = 1.0) -> float:
    return sens_l1 / eps


def zcdp_of(eps: float, delta: float) -> float:
    """The concentrated budget rho whose conversion rho + 2 sqrt(rho ln(1/delta)) is eps."""
    log = math.log(1 / delta)
    return (math.sqrt(log + eps) - math.sqrt(log)) ** 2


def sigma_for_rho(rho: float, sens: float = 1.0) -> float:
    return sens / math.sqrt(2 * rho)


def expected_noise_energy(U: int, V: int, sigma: float) -> float:
    """Noise energy of a frame inside a band fixed before the data."""
    return U * V * sigma**2


@dataclass
class Ledger:
    """Charges against a budget. Steps add up by basic composition or as zero-concentrated privacy.

    A release id is bound to a fingerprint of its inputs; using it again with another fingerprint is refused, since equal noise on
    different data would cancel. Every release, of any method and stream, takes one. With a ``path`` (the curator's own file, not
    the executors') each charge is on disk before any noise is drawn, and ``Ledger.load`` goes on from there.
    """

    eps: float
    delta: float
    mode: str = "basic"
    rows: list[tuple[str, float, float]] = field(default_factory=list)
    used: dict[str, str] = field(default_factory=dict)
    path: str | None = None

    @classmethod
    def load(cls, path: str) -> Ledger:
        with open(path) as f:
            found = json.load(f)
        return cls(found["eps"], found["delta"], found["mode"], [tuple(r) for r in found["rows"]], found["used"], path)

    @classmethod
    def for_evaluation(cls) -> Ledger:
        """Records charges and refuses none: only for comparisons on data that is public anyway, such as test tables."""
        return cls(math.inf, math.inf)

    def _save(self) -> None:
        if self.path:
            with open(self.path + ".new", "w") as f:
                json.dump({"eps": self.eps, "delta": self.delta, "mode": self.mode, "rows": self.rows, "used": self.used}, f)
                f.flush()
                os.fsync(f.fileno())
            os.replace(self.path + ".new", self.path)

    def charge(self, release_id: str, fingerprint: str, label: str, eps: float, delta: float) -> None:
        """Bind and spend in one step. A release repeated as it was costs nothing: its noise is the same."""
        if self.used.get(release_id) == fingerprint:
            return
        if release_id in self.used:
            raise ValueError(f"release id {release_id} was used for other data or parameters")
        self.spend(label, eps, delta)
        self.bind(release_id, fingerprint)

    def spend(self, label: str, eps: float, delta: float, parallel: bool = False) -> None:
        """Charge before the noise is drawn; ``parallel`` steps on disjoint reports count once for their label."""
        if parallel and any(r[0] == label for r in self.rows):
            return
        e, d = self.total(extra=(eps, delta))
        if e > self.eps * (1 + 1e-9) or d > self.delta * (1 + 1e-9):
            raise ValueError(f"budget exceeded by {label}")
        self.rows.append((label, eps, delta))
        self._save()

    def total(self, extra: tuple[float, float] | None = None) -> tuple[float, float]:
        steps = [r[1:] for r in self.rows] + ([extra] if extra else [])
        if self.mode == "basic" or not steps:
            return sum(s[0] for s in steps), sum(s[1] for s in steps)
        rho = sum(zcdp_of(*s) for s in steps)
        return rho + 2 * math.sqrt(rho * math.log(1 / self.delta)), self.delta

    def bind(self, release_id: str, fingerprint: str) -> None:
        if self.used.setdefault(release_id, fingerprint) != fingerprint:
            raise ValueError(f"release id {release_id} was used for other data or parameters")
        self._save()

    def table(self) -> list[tuple[str, float, float]]:
        return list(self.rows)


@dataclass(frozen=True)
class Privacy:
    """Privacy parameters of a release; ``secret`` keys the noise and is never printed. Unless given it is fresh for each object."""

    eps: float
    delta: float = 1e-5
    adjacency: str = "event"
    k: int | None = None
    calibration: str = "classic"
    noise: str = "gaussian"
    secret: bytes = field(default_factory=lambda: secrets.token_bytes(32), repr=False)
    distinct_cells: bool = False

    def sensitivity(self, H: int, Q: int, U: int | None = None, V: int | None = None) -> float:
        if self.adjacency == "event":
            return sensitivity_event(H, Q, U, V)
        if not self.k:
            raise ValueError("user-level privacy needs a bound k on reports")
        return sensitivity_user(self.k, H, Q, U, V, self.distinct_cells)

    def sigma(self, sens: float) -> float:
        """Gaussian scale; refused if its exact delta is over the promised one."""
        sigma = gaussian_sigma(self.eps, self.delta, sens, self.calibration)
        if gaussian_delta(sigma, self.eps, sens) > self.delta * (1 + 1e-9):
            raise ValueError(f"the {self.calibration} scale does not reach delta={self.delta} at eps={self.eps}; use the analytic one")
        return sigma


def privacy_report(privacy: Privacy, sens: float, sigma: float, ledger: Ledger | None = None) -> dict:
    """What an auditor reads: exact delta, promised budget, charges."""
    return {"eps": privacy.eps, "delta": privacy.delta, "adjacency": privacy.adjacency, "sensitivity": sens, "sigma": sigma, "exact_delta": gaussian_delta(sigma, privacy.eps, sens), "charged": ledger.total() if ledger else None}
