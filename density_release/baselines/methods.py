"""Comparison methods on one slice's counts, as numpy functions of a frame and a keyed generator.

All use the Gaussian mechanism under one zero-concentrated budget ``rho`` (or Laplace noise on request); ``sens`` is the change
of a slice that privacy must hide: 1 for a report, k for a user with k reports, who may put all of them in one cell.
"""

from __future__ import annotations

import math

import numpy as np

from density_release.functions.privacy import sigma_for_rho


def draw(g: np.random.Generator, shape, rho: float, sens: float, noise: str = "gaussian", eps: float = 1.0) -> np.ndarray:
    """Noise for one measurement; Laplace noise spends ``eps`` instead of ``rho``."""
    return g.laplace(size=shape) * (sens / eps) if noise == "laplace" else g.standard_normal(shape) * sigma_for_rho(rho, sens)


def spread(n: int, blocks: int) -> np.ndarray:
    """Overlap of each of n cells with each of ``blocks`` equal parts of the axis, in cells: rows are cells."""
    edge = np.arange(blocks + 1) * (n / blocks)
    cell = np.arange(n)[:, None]
    return np.maximum(0.0, np.minimum(cell + 1, edge[None, 1:]) - np.maximum(cell, edge[None, :-1]))


def owner(n: int, blocks: int) -> np.ndarray:
    """The part that holds each cell's centre."""
    return np.minimum((np.arange(n) + 0.5) * blocks / n, blocks - 1e-9).astype(int)


def block_sums(x: np.ndarray, a: int, b: int) -> np.ndarray:
    out = np.zeros((a, b))
    np.add.at(out, (owner(x.shape[0], a)[:, None], owner(x.shape[1], b)[None, :]), x)
    return out


def share_out(blocks: np.ndarray, H: int, Q: int) -> np.ndarray:
    """Block totals spread evenly over their member cells."""
    a, b = blocks.shape
    oh, oq = owner(H, a), owner(Q, b)
    size = np.bincount(oh, minlength=a)[:, None] * np.bincount(oq, minlength=b)[None, :]
    return (blocks / np.maximum(size, 1))[oh[:, None], oq[None, :]]


def cellwise(x, g, rho, sens=1.0, eps=1.0, noise="gaussian", **_):
    return x + draw(g, x.shape, rho, sens, noise, eps)


def grid_side(total: float, eps: float, most: int, c: float = 10.0) -> int:
    return int(min(most, max(1, round(math.sqrt(max(0.0, total) * eps / c)))))


def uniform_grid(x, g, rho, sens=1.0, eps=1.0, noise="gaussian", total=None, c0=10.0, **_):
    """Noisy counts of equal blocks, sized by the total and the budget; 5% of the budget buys the total if it is not public."""
    if total is None:
        total = float(x.sum() + draw(g, (), 0.05 * rho, sens, noise, 0.05 * eps))
        rho, eps = 0.95 * rho, 0.95 * eps
    m = grid_side(total, eps, min(x.shape), c0)
    sums = block_sums(x, m, m)
    return share_out(sums + draw(g, sums.shape, rho, sens, noise, eps), *x.shape)


def adaptive_grid(x, g, rho, sens=1.0, eps=1.0, noise="gaussian", total=None, a=0.5, c2=5.0, **_):
    """Coarse blocks, each split again by its noisy count; both levels reconciled by inverse variance."""
    H, Q = x.shape
    if total is None:
        total = float(x.sum() + draw(g, (), 0.05 * rho, sens, noise, 0.05 * eps))
        rho, eps = 0.95 * rho, 0.95 * eps
    m1 = min(min(H, Q), max(10, grid_side(total, eps, min(H, Q)) // 4))
    top = block_sums(x, m1, m1)
    noisy = top + draw(g, top.shape, a * rho, sens, noise, a * eps)
    var1 = 2 * (sens / (a * eps)) ** 2 if noise == "laplace" else sigma_for_rho(a * rho, sens) ** 2
    var2 = 2 * (sens / ((1 - a) * eps)) ** 2 if noise == "laplace" else sigma_for_rho((1 - a) * rho, sens) ** 2
    rows, cols = owner(H, m1), owner(Q, m1)
    out = np.zeros_like(x, dtype=float)
    for p in range(m1):
        r = np.flatnonzero(rows == p)
        for q in range(m1):
            c = np.flatnonzero(cols == q)
            own = x[np.ix_(r, c)]
            m2 = int(min(len(r), len(c), max(1, round(math.sqrt(max(0.0, noisy[p, q]) * (1 - a) * eps / c2)))))
            kids = block_sums(own, m2, m2)
            kids = kids + draw(g, kids.shape, (1 - a) * rho, sens, noise, (1 - a) * eps)
            out[np.ix_(r, c)] = share_out(reconcile(noisy[p, q], kids, var1, var2), len(r), len(c))
    return out


def reconcile(parent: float, kids: np.ndarray, var1: float, var2: float) -> np.ndarray:
    """Children that add up to the inverse-variance mean of the parent and their sum."""
    n = kids.size
    best = (n * var2 * parent + var1 * kids.sum()) / (var1 + n * var2)
    return kids + (best - kids.sum()) / n


def branching(n: int, most: int = 16) -> int:
    """Branching factor of the least mean range variance on a tree over n leaves: levels cubed times (b - 1)."""
    return min(range(2, most + 1), key=lambda b: (b - 1) * math.ceil(math.log(max(n, 2), b)) ** 3)


def consistent_tree(leaves: np.ndarray, b: int, noise_of) -> np.ndarray:
    """Noisy sums at every level of a b-ary tree over each row of ``leaves``, made consistent; returns the leaves."""
    rows, n = leaves.shape
    depth = max(1, math.ceil(math.log(n, b) - 1e-9)) if n > 1 else 1
    level = np.zeros((rows, b**depth))
    level[:, :n] = leaves
    levels = [level]
    for _ in range(depth):
        levels.append(levels[-1].reshape(rows, -1, b).sum(axis=2))
    noisy = [x + noise_of(x.shape) for x in levels[:-1]]  # the root is not measured: leaves up to the root's children
    z = [noisy[0]]
    for h in range(1, depth):
        kids = z[-1].reshape(rows, -1, b).sum(axis=2)
        up, down = b ** (h + 1) - b**h, b**h - 1
        z.append((up * noisy[h] + down * kids) / (b ** (h + 1) - 1))
    fixed = z[-1]
    for h in range(depth - 2, -1, -1):
        gap = fixed - z[h].reshape(rows, -1, b).sum(axis=2)
        fixed = z[h] + np.repeat(gap / b, b, axis=1)
    return fixed[:, :n]


def striped_hierarchy(x, g, rho, sens=1.0, eps=1.0, noise="gaussian", stripe_axis="row", b=None, **_):
    """A consistent tree of noisy sums over each stripe of the frame; stripes are disjoint."""
    leaves = x if stripe_axis == "row" else x.T
    n = leaves.shape[1]
    b = b or branching(n)
    levels = max(1, math.ceil(math.log(n, b) - 1e-9)) if n > 1 else 1
    noise_of = lambda shape: draw(g, shape, rho, sens * math.sqrt(levels), noise, eps / levels)
    out = consistent_tree(leaves.astype(float), b, noise_of)
    return out if stripe_axis == "row" else out.T


def sorted_clusters(x, g, rho, sens=1.0, eps=1.0, noise="gaussian", ratio=0.4, eta=None, **_):
    """Sort noisy counts, drop small ones, cluster neighbours greedily, release fresh cluster means."""
    m = x.size
    sigma1 = math.sqrt(2) * sens / (ratio * eps) if noise == "laplace" else sigma_for_rho(ratio * rho, sens)
    noisy = (x + draw(g, x.shape, ratio * rho, sens, noise, ratio * eps)).ravel()
    noisy = np.where(noisy < (math.sqrt(2 * math.log(max(m, 2))) * sigma1 if eta is None else eta), 0.0, noisy)
    var2 = 2 * (sens / ((1 - ratio) * eps)) ** 2 if noise == "laplace" else sigma_for_rho((1 - ratio) * rho, sens) ** 2
    order = np.argsort(-noisy, kind="stable")
    v = noisy[order]
    zero = int((v > 0).sum())
    cuts, start, s, s2 = [0], 0, 0.0, 0.0
    for k in range(zero):
        n = k - start
        new_s, new_s2 = s + v[k], s2 + v[k] ** 2
        spread_cost = new_s2 - new_s**2 / (n + 1) - (s2 - s**2 / n if n else 0.0)
        saved = (var2 / n if n else 0.0) + var2 - var2 / (n + 1)
        if n and spread_cost > saved:
            cuts.append(k)
            start, s, s2 = k, v[k], v[k] ** 2
        else:
            s, s2 = new_s, new_s2
    if zero and zero < m and cuts[-1] != zero:
        cuts.append(zero)
    label = np.zeros(m, int)
    label[cuts[1:]] = 1
    label = np.cumsum(label)
    flat = x.ravel()[order]
    size = np.bincount(label)
    mean = (np.bincount(label, weights=flat) + draw(g, (len(size),), (1 - ratio) * rho, sens, noise, (1 - ratio) * eps)) / size
    out = np.empty(m)
    out[order] = mean[label]
    return out.reshape(x.shape)


def aligned_boxes(H: int, Q: int) -> list[tuple[int, int, int, int]]:
    """Half-open boxes with sides of powers of two, aligned to their size, whole frame included."""
    out, size = [], max(1, 2 ** int(math.log2(max(1, min(H, Q)))))
    out.append((0, H, 0, Q))
    while size >= 2:
        out += [(i, min(i + size, H), j, min(j + size, Q)) for i in range(0, H, size) for j in range(0, Q, size)]
        size //= 2
    return out


def query_boxes(H: int, Q: int, family: str = "aligned", count: int = 500) -> list[tuple[int, int, int, int]]:
    """Half-open boxes ``i0, i1, j0, j1`` of a query family, fixed before the data; the whole frame is in each."""
    whole = [(0, H, 0, Q)]
    if family == "marginals":
        return whole + [(i, i + 1, 0, Q) for i in range(H)] + [(0, H, j, j + 1) for j in range(Q)]
    if family == "cells":
        return whole + [(i, i + 1, j, j + 1) for i in range(H) for j in range(Q)]
    if family == "random":
        r = np.random.default_rng((H, Q, count))
        a, b = np.sort(r.integers(0, H + 1, (count, 2)), axis=1), np.sort(r.integers(0, Q + 1, (count, 2)), axis=1)
        return whole + [(int(p), int(q), int(s), int(t)) for (p, q), (s, t) in zip(a, b) if p < q and s < t]
    return aligned_boxes(H, Q)


def multiplicative_weights(x, g, rho, sens=1.0, eps=1.0, noise="gaussian", total=None, rounds=10, replays=20, family="aligned", **_):
    """Pick the worst box of the family by the exponential mechanism, measure it, reweight, average the rounds."""
    H, Q = x.shape
    if total is None:
        total = max(1.0, float(x.sum() + draw(g, (), 0.05 * rho, sens, noise, 0.05 * eps)))
        rho, eps = 0.95 * rho, 0.95 * eps
    total = max(1.0, float(total))
    boxes = np.array(query_boxes(H, Q, family))

    def sums(y):
        c = np.zeros((H + 1, Q + 1))
        c[1:, 1:] = y.cumsum(axis=0).cumsum(axis=1)
        a, b, p, q = boxes.T
        return c[b, q] - c[a, q] - c[b, p] + c[a, p]

    truth, est, mean, past = sums(x), np.full((H, Q), total / x.size), np.zeros((H, Q)), []
    step_eps = math.sqrt(8 * rho / (2 * rounds)) if noise != "laplace" else eps / (2 * rounds)
    for _ in range(rounds):
        score = np.abs(truth - sums(est))
        k = int(np.argmax(step_eps * score / (2 * sens) + g.gumbel(size=len(score))))
        past.append((k, truth[k] + float(draw(g, (), rho / (2 * rounds), sens, noise, eps / (2 * rounds)))))
        for _ in range(replays):
            for q, value in past:
                a, b, c, d = boxes[q]
                gap = value - est[a:b, c:d].sum()
                est[a:b, c:d] *= math.exp(max(-30.0, min(30.0, gap / (2 * total))))
                est *= total / est.sum()
        mean += est
    return mean / rounds


def patches(x: np.ndarray, side: int) -> np.ndarray:
    """Square patches of a frame as rows; the frame is continued beyond its edge."""
    h, q = -(-x.shape[0] // side), -(-x.shape[1] // side)
    pad = np.pad(x, ((0, h * side - x.shape[0]), (0, q * side - x.shape[1])), mode="edge")
    return pad.reshape(h, side, q, side).transpose(0, 2, 1, 3).reshape(-1, side * side)


def unpatch(rows: np.ndarray, H: int, Q: int, side: int) -> np.ndarray:
    h, q = -(-H // side), -(-Q // side)
    return rows.reshape(h, q, side, side).transpose(0, 2, 1, 3).reshape(h * side, q * side)[:H, :Q]


def kmeans_frames(frames, H: int, Q: int, sides: tuple[int, ...], k: int, rounds: int = 8) -> list[tuple[np.ndarray, float]]:
    """For each patch size the codes of the patches of all frames, and the mean squared residual of a cell. One job a round.

    Starts from spread quantiles of the patch means; each frame sends one row of sums, so rounds cost frames x codes numbers.
    """
    from density_release.operators.histogram import map_frames

    def start(points):
        order = np.argsort(points.mean(axis=1), kind="stable")
        return points[order[np.linspace(0, len(points) - 1, min(k, len(points))).astype(int)]]

    def sums(body, side, centres):
        points = patches(body.reshape(H, Q), side)
        label = ((centres**2).sum(axis=1)[None] - 2 * points @ centres.T).argmin(axis=1)
        n = np.bincount(label, minlength=len(centres))
        total = np.stack([np.bincount(label, weights=points[:, d], minlength=len(centres)) for d in range(side * side)], axis=1)
        return np.concatenate((n, total.ravel(), [((points - centres[label]) ** 2).sum(), points.size]))

    def job(step):
        rows = sorted(map_frames(frames, lambda t, body: np.concatenate([step(body, *x).ravel() for x in parts])).collect(), key=lambda r: r["t"])
        return np.array([r["body"] for r in rows])

    parts = [(side,) for side in sides]
    found, books = job(lambda body, side: start(patches(body.reshape(H, Q), side))), []
    at = 0
    for side in sides:
        own = min(k, -(-H // side) * -(-Q // side)) * side * side
        books.append(start(found[:, at : at + own].reshape(-1, side * side)).copy())
        at += own
    residuals = [0.0] * len(sides)
    for last in [False] * rounds + [True]:
        parts = list(zip(sides, books))
        found, at = job(sums).sum(axis=0), 0
        for n, (side, centres) in enumerate(parts):
            own = len(centres) * (side * side + 1) + 2
            count, total, tail = found[at : at + len(centres)], found[at + len(centres) : at + own - 2].reshape(len(centres), -1), found[at + own - 2 : at + own]
            if last:
                residuals[n] = float(tail[0] / max(1.0, tail[1]))
            else:
                books[n] = np.where(count[:, None] > 0, total / np.maximum(count, 1)[:, None], centres)
            at += own
    return list(zip(books, residuals))


PER_SLICE = {"cellwise": cellwise, "uniform_grid": uniform_grid, "adaptive_grid": adaptive_grid, "striped_hierarchy": striped_hierarchy, "sorted_clusters": sorted_clusters, "multiplicative_weights": multiplicative_weights}
