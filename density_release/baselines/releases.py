"""Comparison methods as releases ``t, i, j, y`` from sparse cells."""

from __future__ import annotations

import math
import uuid
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from density_release.baselines.methods import PER_SLICE, draw, kmeans_frames, patches, striped_hierarchy, unpatch
from density_release.domain import DensityDomain
from density_release.functions.noise import frame_generator
from density_release.functions.privacy import Ledger, Privacy, laplace_scale, sigma_for_rho, zcdp_of
from density_release.operators.bounding import bound_contributions
from density_release.operators.histogram import by_slice, cells_of, from_frames, grid, map_frames
from density_release.plans.pipeline import charge, written

NAMES = {"cellwise": "Cell-wise", "uniform_grid": "UG", "adaptive_grid": "AG", "striped_hierarchy": "HB-Striped", "sorted_clusters": "AHP", "multiplicative_weights": "MWEM", "bayes_network": "PrivBayes", "codebook": "Learned codebook stand-in"}


def slice_sensitivity(privacy: Privacy) -> float:
    return 1.0 if privacy.adjacency == "event" else float(privacy.k)


def release_per_slice(name: str, cells: DataFrame, domain: DensityDomain, privacy: Privacy, release_id: str, **options) -> DataFrame:
    """One of ``PER_SLICE`` on every slice; slices are disjoint under event-level privacy, and a user's k reports are hidden wherever they lie."""
    method, rho, sens = PER_SLICE[name], zcdp_of(privacy.eps, privacy.delta), slice_sensitivity(privacy)
    if privacy.adjacency == "user":  # the whole tensor changes by k in length, so each slice keeps the full budget at sensitivity k
        sens = float(privacy.k)
    secret, eps, noise = privacy.secret, privacy.eps, privacy.noise
    return from_frames(by_slice(cells, domain, lambda t, x: method(x, frame_generator(secret, release_id, name, int(t)), rho, sens=sens, eps=eps, noise=noise, **options)), domain)


def release_codebook(cells: DataFrame, domain: DensityDomain, privacy: Privacy, release_id: str, codes: int = 64, sides=(2, 4, 8), rounds: int = 8) -> DataFrame:
    """Noisy cells of all slices cleaned by one codebook for each patch size, averaged by inverse residual variance.

    A stand-in for a vector-quantising autoencoder: no deep-learning library is at hand, so codes come from k-means. Centres are
    broadcast and each frame sends its sums for each code, so no task holds more than a frame and the driver a codebook.
    """
    noisy = written(by_slice(cells, domain, _cell_noise(privacy, release_id)), "noisy-cells")
    H, Q = domain.H, domain.Q
    books = kmeans_frames(noisy, H, Q, tuple(sides), codes, rounds)

    def clean(t, body):
        x, total = body.reshape(H, Q), 0.0
        out = np.zeros((H, Q))
        for side, (centres, residual) in zip(sides, books):
            points = patches(x, side)
            w = 1.0 / max(1e-12, residual)
            out += w * unpatch(centres[((centres**2).sum(axis=1)[None] - 2 * points @ centres.T).argmin(axis=1)], H, Q, side)
            total += w
        return out / total

    return from_frames(map_frames(noisy, clean), domain)


def _cell_noise(privacy: Privacy, release_id: str):
    rho, sens = zcdp_of(privacy.eps, privacy.delta), slice_sensitivity(privacy)
    scale = laplace_scale(privacy.eps, sens) if privacy.noise == "laplace" else sigma_for_rho(rho, sens)
    secret, kind = privacy.secret, privacy.noise

    def step(t, x):
        g = frame_generator(secret, release_id, "cells", int(t))
        return x + scale * (g.laplace(size=x.shape) if kind == "laplace" else g.standard_normal(x.shape))

    return step


def release_codebook_user(records: DataFrame, domain: DensityDomain, privacy: Privacy, sample: int, *, ledger: Ledger, release_id: str | None = None, seed: int = 0) -> DataFrame:
    """The codebook's own user-level form: keep ``sample`` reports of each user, Laplace noise in space, scale back up.

    The scale is the noisy total of all reports, each user counted k times at most, over the noisy total of those kept.
    """
    release_id = release_id or uuid.uuid4().hex
    kept = cells_of(bound_contributions(records, sample, seed), domain)
    charge(kept, domain, privacy, ledger, release_id, f"codebook of {sample}")
    capped = cells_of(bound_contributions(records, privacy.k or sample, seed), domain)
    g = frame_generator(privacy.secret, release_id, "totals")
    both = kept.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("a")).join(capped.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("b"))).first()
    share = 0.05 * privacy.eps
    n_kept = max(1.0, both["a"] + g.laplace() * sample / share)
    n_all = max(1.0, both["b"] + g.laplace() * (privacy.k or sample) / share)
    inner = Privacy(privacy.eps - 2 * share, privacy.delta, "user", sample, noise="laplace", secret=privacy.secret)
    return release_codebook(kept, domain, inner, release_id).withColumn("y", F.col("y") * F.lit(n_all / n_kept))


def marginals(cells: DataFrame, *keys: str) -> DataFrame:
    return cells.groupBy(*keys).agg(F.sum("n").alias("n"))


def mutual_information(joint: DataFrame, a: str, b: str) -> DataFrame:
    """Mutual information in nats of two attributes of a count table, by SQL aggregates."""
    t = joint.groupBy(a, b).agg(F.sum("n").cast("double").alias("n"))
    pa_, pb = t.groupBy(a).agg(F.sum("n").alias("na")), t.groupBy(b).agg(F.sum("n").alias("nb"))
    total = t.agg(F.sum("n").alias("total"))
    rows = t.join(pa_, a).join(pb, b).join(F.broadcast(total))
    return rows.agg(F.sum(F.col("n") / F.col("total") * F.log(F.col("n") * F.col("total") / (F.col("na") * F.col("nb")))).alias("mi"))


def information_sensitivity(n: float, k: int = 1) -> float:
    """Change of mutual information when k reports of n come or go, one after the other."""
    n = max(2.0, n - k + 1)
    return k * (2 / n * math.log((n + 1) / 2) + (n - 1) / n * math.log((n + 1) / (n - 1)))


def parent_sets(done: list[str], degree: int) -> list[tuple[str, ...]]:
    """Candidate parents: as many of the attributes so far as the degree allows."""
    return list(combinations(done, min(degree, len(done))))


def choose_network(counts: DataFrame, attributes: list[str], eps: float, total: float, g: np.random.Generator, degree: int = 1, k: int = 1) -> list[tuple[str, list[str]]]:
    """A network of at most ``degree`` parents each: the exponential mechanism over mutual information, attribute by attribute.

    ``k`` is the number of reports that adjacency may change.
    """
    done, left, out = [attributes[0]], list(attributes[1:]), [(attributes[0], [])]
    per_step = eps / max(1, len(left))
    while left:
        pairs = [(a, p) for a in left for p in parent_sets(done, degree)]
        score = np.array([mutual_information(counts.select(F.col(a).alias("_own"), F.struct(*p).alias("_parents"), "n"), "_own", "_parents").first()["mi"] or 0.0 for a, p in pairs])
        best = int(np.argmax(per_step * score / (2 * information_sensitivity(total, k)) + g.gumbel(size=len(score))))
        out.append((pairs[best][0], list(pairs[best][1])))
        done.append(pairs[best][0])
        left.remove(pairs[best][0])
    return out


#: Cells of a conditional table, and of a cross product of public dictionaries, that the driver takes at most.
MAX_TABLE = 4_000_000


def conditionals(counts: DataFrame, net: list[tuple[str, list[str]]], values: dict[str, list], privacy: Privacy, release_id: str, share: float) -> list[tuple[list[str], np.ndarray]]:
    """Noisy conditional tables of a network over public dictionaries; ``share`` of the budget goes to each.

    Gaussian noise spends a share of rho, Laplace noise a share of eps. Values outside the dictionaries are not counted.
    """
    sens, out = slice_sensitivity(privacy), []
    at = {c: {v: n for n, v in enumerate(vs)} for c, vs in values.items()}
    for k, (name, parents) in enumerate(net):
        keys = [*parents, name]
        shape = tuple(len(values[c]) for c in keys)
        if math.prod(shape) > MAX_TABLE:
            raise ValueError(f"the table over {keys} has more than {MAX_TABLE} cells; lower the degree")
        found = np.zeros(shape)
        for r in marginals(counts, *keys).collect():  # at most the checked table
            if all(r[c] in at[c] for c in keys):
                found[tuple(at[c][r[c]] for c in keys)] = r["n"]
        rho = zcdp_of(privacy.eps, privacy.delta)
        noisy = np.maximum(0.0, found + draw(frame_generator(privacy.secret, release_id, "marginal", k), shape, share * rho, sens, privacy.noise, share * privacy.eps))
        mass = noisy.sum(axis=-1, keepdims=True)
        out.append((keys, np.where(mass > 0, noisy / np.where(mass > 0, mass, 1.0), 1.0 / shape[-1])))
    return out


def _network(counts: DataFrame, attributes: list[str], net, privacy: Privacy, release_id: str, learn: bool, beta: float, degree: int):
    """Noisy total, the network and the share of the budget that each table gets."""
    sens, g, rho = slice_sensitivity(privacy), frame_generator(privacy.secret, release_id, "network"), zcdp_of(privacy.eps, privacy.delta)
    true = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"]
    total = max(1.0, float(true + draw(g, (), 0.05 * rho, sens, privacy.noise, 0.05 * privacy.eps)))
    if learn:
        eps = beta * privacy.eps if privacy.noise == "laplace" else math.sqrt(8 * beta * rho)
        net = choose_network(counts, attributes, eps, total, g, degree, max(1, int(sens)))
    return total, net, (0.95 - (beta if learn else 0.0)) / len(net)


def release_bayes(cells: DataFrame, domain: DensityDomain, privacy: Privacy, release_id: str, learn: bool = False, beta: float = 0.3, output: str = "expected", degree: int = 1) -> DataFrame:
    """Bayesian network over slice, row and column: noisy joint marginals, clipped and normalised, expected (or sampled) counts.

    The default order is slice, then row given slice, then column given row; ``learn`` picks up to ``degree`` parents privately with
    a share ``beta`` of the budget. Marginals are bounded by the grid.
    """
    spark = cells.sparkSession
    fixed = [("t", []), ("i", ["t"]), ("j", ["i"])]
    total, net, share = _network(cells, ["t", "i", "j"], fixed, privacy, release_id, learn, beta, degree)
    values = {c: list(range(n)) for c, n in (("t", domain.T), ("i", domain.H), ("j", domain.Q))}
    out = grid(spark, domain).withColumn("y", F.lit(float(total)))
    for keys, p in conditionals(cells, net, values, privacy, release_id, share):
        rows = pa.table({**{c: a.ravel().astype(np.int32) for c, a in zip(keys, np.indices(p.shape))}, "p": p.ravel()})
        out = out.join(spark.createDataFrame(rows.to_pandas()).select(*(F.col(c).cast("int").alias(c) for c in keys), "p"), keys).withColumn("y", F.col("y") * F.col("p")).drop("p")
    if output == "sample":  # counts of a random table, cell by cell
        secret = privacy.secret
        frames = by_slice(out, domain, lambda t, x: frame_generator(secret, release_id, "sample", int(t)).poisson(np.maximum(x, 0.0)), "y")
        return from_frames(frames, domain)
    return out.select("t", "i", "j", "y")


def release_categorical(counts: DataFrame, dictionaries: dict[str, list], privacy: Privacy, *, ledger: Ledger, release_id: str | None = None, learn: bool = True, beta: float = 0.3, degree: int = 1) -> DataFrame:
    """The network over categorical attributes: expected counts of all combinations of the public ``dictionaries``.

    Dictionaries are public knowledge and fixed before the data: values outside them are not counted, values without a report still
    appear. At user level the counts must come from bounded reports, at most ``privacy.k`` of a user.
    """
    release_id, attributes = release_id or uuid.uuid4().hex, list(dictionaries)
    charge(counts, DensityDomain("cube " + repr(dictionaries), 1, 1, 1), privacy, ledger, release_id, "categorical")
    if math.prod(map(len, dictionaries.values())) > MAX_TABLE:
        raise ValueError(f"more than {MAX_TABLE} combinations")
    known = counts
    for c, vs in dictionaries.items():
        known = known.where(F.col(c).isin(vs))
    fixed = [(a, attributes[k - 1 : k] if k else []) for k, a in enumerate(attributes)]
    total, net, share = _network(known, attributes, fixed, privacy, release_id, learn, beta, degree)
    spark, out = counts.sparkSession, None
    for k, (keys, p) in enumerate(conditionals(known, net, dictionaries, privacy, release_id, share)):
        rows = [(*(dictionaries[c][x] for c, x in zip(keys, ix)), float(p[ix])) for ix in np.ndindex(*p.shape)]
        table = spark.createDataFrame(rows, [*keys, "p"]).select(*(F.col(c).cast(dict(counts.dtypes)[c]) for c in keys), F.col("p").alias(f"p{k}"))
        out = table if out is None else out.join(table, keys[:-1]) if len(keys) > 1 else out.join(table)
    y = F.lit(float(total))
    for k in range(len(net)):
        y = y * F.col(f"p{k}")
    return out.select(*attributes, y.alias("y"))


def release_striped_time(cells: DataFrame, domain: DensityDomain, privacy: Privacy, release_id: str, b: int | None = None) -> DataFrame:
    """Stripes along time: a consistent tree over the slices of each cell, one task for each row of cells."""
    rho, sens, eps, noise, secret, T = zcdp_of(privacy.eps, privacy.delta), slice_sensitivity(privacy), privacy.eps, privacy.noise, privacy.secret, domain.T
    turned = cells.select(F.col("i").alias("t"), F.col("j").alias("i"), F.col("t").alias("j"), "n")
    rows = by_slice(turned, DensityDomain("rows", domain.Q, T, domain.H), lambda i, x: striped_hierarchy(x, frame_generator(secret, release_id, "time stripes", int(i)), rho, sens=sens, eps=eps, noise=noise, b=b))
    return from_frames(rows, DensityDomain("rows", domain.Q, T, domain.H)).select(F.col("j").alias("t"), F.col("t").alias("i"), F.col("i").alias("j"), "y")


def release_baseline(name: str, cells: DataFrame, domain: DensityDomain, privacy: Privacy, *, ledger: Ledger, release_id: str | None = None, **options) -> DataFrame:
    """Any baseline by name on prepared cells, charged to the ledger before noise is drawn. Without a ``release_id`` it gets a fresh one."""
    release_id = release_id or uuid.uuid4().hex
    charge(cells, domain, privacy, ledger, release_id, f"{name} {sorted(options.items())}")
    if name == "bayes_network":
        return release_bayes(cells, domain, privacy, release_id, **options)
    if name == "codebook":
        return release_codebook(cells, domain, privacy, release_id, **options)
    if name == "striped_hierarchy" and options.get("stripe_axis") == "time":
        return release_striped_time(cells, domain, privacy, release_id, options.get("b"))
    return release_per_slice(name, cells, domain, privacy, release_id, **options)
