"""Denoisers: maps from a recorrupted band block (with its neighbour slices) to cells, with hand-written gradients."""

from __future__ import annotations

import numpy as np

from density_release.denoise.geometry import Band


class Identity:
    """Returns its input; what weak learners collapse to."""

    size = 0
    spectral = True

    def __init__(self, band: Band):
        self.band = band

    def start(self) -> np.ndarray:
        return np.zeros(0)

    def gains(self, theta: np.ndarray) -> np.ndarray:
        return np.ones((self.band.U, self.band.V))

    def pull(self, grad_gains: np.ndarray) -> np.ndarray:
        return np.zeros(0)

    def forward(self, theta, block, before=None, after=None):
        return self.band.to_cells(self.gains(theta) * block)

    def backward(self, theta, block, grad, before=None, after=None):
        return self.pull(block * self.band.to_band(grad))


class SpectralGain(Identity):
    """One multiplier for each retained frequency."""

    def __init__(self, band: Band):
        super().__init__(band)
        self.size = band.K

    def start(self) -> np.ndarray:
        return np.full(self.size, 0.5)

    def gains(self, theta):
        return theta.reshape(self.band.U, self.band.V)

    def pull(self, grad_gains):
        return grad_gains.ravel()


class RadialGain(Identity):
    """One multiplier for each ring of frequencies u + v."""

    def __init__(self, band: Band, rings: int = 16):
        super().__init__(band)
        u, v = np.meshgrid(np.arange(band.U), np.arange(band.V), indexing="ij")
        self.rings = np.minimum((u + v) * rings // max(1, band.U + band.V - 1), rings - 1)
        self.size = rings

    def start(self) -> np.ndarray:
        return np.full(self.size, 0.5)

    def gains(self, theta):
        return theta[self.rings]

    def pull(self, grad_gains):
        return np.bincount(self.rings.ravel(), weights=grad_gains.ravel(), minlength=self.size)


def _patches(x: np.ndarray) -> np.ndarray:
    """3 x 3 neighbourhoods of every cell of (channels, H, Q), zero outside: (channels * 9, H * Q)."""
    c, h, q = x.shape
    p = np.pad(x, ((0, 0), (1, 1), (1, 1)))
    return np.stack([p[:, a : a + h, b : b + q] for a in range(3) for b in range(3)], axis=1).reshape(c * 9, h * q)


def _unpatch(g: np.ndarray, c: int, h: int, q: int) -> np.ndarray:
    out = np.zeros((c, h + 2, q + 2))
    for k, (a, b) in enumerate((a, b) for a in range(3) for b in range(3)):
        out[:, a : a + h, b : b + q] += g.reshape(c, 9, h, q)[:, k]
    return out[:, 1:-1, 1:-1]


class ResidualConv:
    """Input plus a two-layer 3 x 3 convolution over the slice and its two neighbours in time."""

    spectral = False

    def __init__(self, band: Band, channels: int = 4, seed: int = 5):
        self.band, self.channels, self.seed = band, channels, seed
        self.size = channels * 28 + channels * 9 + 1

    def start(self) -> np.ndarray:
        theta = np.random.default_rng(self.seed).standard_normal(self.size) * 0.1
        theta[self.channels * 28 :] = 0.0
        return theta

    def _split(self, theta):
        c = self.channels
        return theta[: c * 27].reshape(c, 27), theta[c * 27 : c * 28], theta[c * 28 : c * 37].reshape(1, c * 9), theta[c * 37]

    def _run(self, theta, block, before, after):
        x = self.band.to_cells(block)
        near = [x if o is None else self.band.to_cells(o) for o in (before, after)]
        scale = self.band.sigma
        p1 = _patches(np.stack([near[0], x, near[1]]) / scale)
        w1, b1, w2, b2 = self._split(theta)
        pre = w1 @ p1 + b1[:, None]
        p2 = _patches(np.maximum(pre, 0).reshape(self.channels, *x.shape))
        return x, scale, p1, pre, p2, w2, x + scale * ((w2 @ p2).reshape(x.shape) + b2)

    def forward(self, theta, block, before=None, after=None):
        return self._run(theta, block, before, after)[-1]

    def backward(self, theta, block, grad, before=None, after=None):
        x, scale, p1, pre, p2, w2, _ = self._run(theta, block, before, after)
        g = grad.reshape(1, -1) * scale
        d_hidden = _unpatch(w2.T @ g, self.channels, *x.shape).reshape(self.channels, -1) * (pre > 0)
        return np.concatenate(((d_hidden @ p1.T).ravel(), d_hidden.sum(axis=1), (g @ p2.T).ravel(), [g.sum()]))


MODELS = {"identity": Identity, "gain": SpectralGain, "radial": RadialGain, "conv": ResidualConv}


def optimal_gain(blocks: np.ndarray, sigma: float, alpha: float = 1.0) -> np.ndarray:
    """The gain that minimises the plain expected loss over the slices, in closed form, clipped to [0, 1]."""
    y2 = (blocks**2).mean(axis=0)
    return np.clip((y2 - sigma**2) / (y2 + alpha**2 * sigma**2), 0.0, 1.0)


def score_gain(blocks: np.ndarray, sigma: float) -> np.ndarray:
    """Posterior-mean shrinkage from a Gaussian model of each frequency's score."""
    y2 = (blocks**2).mean(axis=0)
    return np.clip(1 - sigma**2 / np.maximum(y2, 1e-300), 0.0, 1.0)
