"""Invariants of the engine: transforms, privacy, selection, denoiser, baselines, tasks, plans."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from density_release.baselines import methods
from density_release.baselines.releases import NAMES, choose_network, information_sensitivity, release_baseline, release_categorical
from density_release.denoise.geometry import Band, alignment_report, cross_covariance, cv_estimate, recorrupt
from density_release.denoise.models import MODELS, ResidualConv, optimal_gain
from density_release.denoise.training import TrainSpec, Trainer, ideal_polyak_step, polyak_step, run_epochs, train
from density_release.domain import DensityDomain
from density_release.functions.noise import frame_gaussian
from density_release.functions.privacy import Ledger, Privacy, cell_leverage, cosine_matrix, expected_noise_energy, gaussian_delta, gaussian_sigma, leverage, sensitivity_event, sensitivity_user, zcdp_of
from density_release.functions.tails import chi2_log_sf_array, chi2_sf_array
from density_release.operators import bounding, histogram, selection, spectrum
from density_release.plans import pipeline
from density_release.plans.planner import formatted_plan, transform_path
from density_release.sources import catalog, views
from density_release.tasks import measures

SMALL = DensityDomain("small", 8, 6, 5)
FREE = Ledger.for_evaluation()


def random_cells(spark, domain=SMALL, n=80, seed=0):
    g = random.Random(seed)
    rows = {(g.randrange(domain.T - 1), g.randrange(domain.H), g.randrange(domain.Q)): g.randint(1, 9) for _ in range(n)}
    return spark.createDataFrame([(*k, v) for k, v in rows.items()], "t int, i int, j int, n long")


def dense_of(df, domain, value):
    out = np.zeros((domain.T, domain.H, domain.Q))
    for r in df.collect():
        out[r["t"], r[1], r[2]] = r[value]
    return out


# Transforms


@pytest.mark.parametrize("n", [1, 3, 8, 16, 50])
def test_basis_is_orthonormal(n):
    c = cosine_matrix(n)
    assert np.allclose(c.T @ c, np.eye(n))
    s = leverage(n, max(1, n // 2))
    assert s.min() >= 0 and s.max() <= 1 + 1e-12 and abs(s.sum() - max(1, n // 2)) < 1e-9 and np.allclose(leverage(n, n), 1)


def test_transforms_agree(spark):
    cells = random_cells(spark)
    x = dense_of(cells, SMALL, "n")
    rel = dense_of(spectrum.dct2_rel(cells, SMALL), SMALL, "theta")
    blocks = dense_of(histogram.from_frames(spectrum.dct2_blocks(cells, SMALL), SMALL), SMALL, "y")
    want = cosine_matrix(8).T @ x @ cosine_matrix(6)
    assert np.allclose(rel, want) and np.allclose(blocks, want) and abs((want**2).sum() - (x**2).sum()) < 1e-9 * (x**2).sum()
    assert np.allclose(dense_of(spectrum.idct2_rel(spectrum.dct2_rel(cells, SMALL), SMALL), SMALL, "y"), x)
    band = dense_of(histogram.from_frames(spectrum.idct2_blocks(spectrum.dct2_blocks(cells, SMALL), SMALL, 3, 2), SMALL), SMALL, "y")
    assert np.allclose(band, cosine_matrix(8)[:, :3] @ want[:, :3, :2] @ cosine_matrix(6)[:, :2].T)


def test_snap_drops_or_clamps(spark):
    rows = [(1, 1, 0, 0, 0), (1, 2, 0, 999_999, 999_999), (1, 3, 0, 1_000_000, 5), (1, 4, 9, 5, 5), (1, 5, 0, -1, 5), (1, 6, None, 5, 5), (1, 7, 0, None, 5)]
    df = spark.createDataFrame(rows, "uid long, rid long, t int, x_u long, y_u long")
    assert {(r["rid"], r["i"], r["j"]) for r in histogram.snap(df, SMALL).collect()} == {(1, 0, 0), (2, 7, 5)}
    watched, seen = histogram.snap_observed(df, SMALL)
    assert watched.count() == 2 and seen.get == {"rows": 7, "outside": 5}
    assert histogram.snap(df, SMALL, "clamp").where("rid IN (3, 5)").count() == 2
    assert histogram.densify(histogram.cells_of(df, SMALL), SMALL).count() == 5 * 48
    assert sum(r["n"] for r in histogram.coarsen(random_cells(spark), 2).collect()) == sum(r["n"] for r in random_cells(spark).collect())


# Privacy


def test_sensitivity_by_brute_force():
    H, Q, U, V = 9, 7, 4, 3
    cx, cy = cosine_matrix(H)[:, :U], cosine_matrix(Q)[:, :V]
    moves = [np.linalg.norm(np.outer(cx[i], cy[j])) for i in range(H) for j in range(Q)]
    assert abs(max(moves) - sensitivity_event(H, Q, U, V)) < 1e-12 and sensitivity_event(H, Q) == pytest.approx(1)
    assert np.linalg.norm(5 * np.outer(cx[0], cy[0])) == pytest.approx(sensitivity_user(5, H, Q, U, V)) and sensitivity_user(9, H, Q, distinct_cells=True) == pytest.approx(3)
    assert np.allclose(cell_leverage(H, Q, H, Q), 1)


def test_calibration():
    assert gaussian_sigma(1.0, 1e-5) == pytest.approx(4.844805)
    assert gaussian_sigma(1.0, 1e-5, 1.0, "analytic") == pytest.approx(3.7306, abs=1e-3)
    for eps in (0.1, 0.5, 1, 2, 3, 4, 5):
        assert gaussian_delta(gaussian_sigma(eps, 1e-5), eps) <= 1e-5 and Privacy(eps).sigma(1.0) > 0
        assert gaussian_delta(gaussian_sigma(eps, 1e-5, 2.0, "analytic"), eps, 2.0) == pytest.approx(1e-5, rel=1e-3)
    with pytest.raises(ValueError):
        Privacy(10.0).sigma(1.0)
    assert Privacy(10.0, calibration="analytic").sigma(1.0) > 0 and "secret" not in repr(Privacy(1.0))
    rho = zcdp_of(1.0, 1e-5)
    assert rho + 2 * math.sqrt(rho * math.log(1e5)) == pytest.approx(1.0)


def test_ledger():
    ledger = Ledger(1.0, 1e-5)
    ledger.spend("a", 0.6, 5e-6)
    with pytest.raises(ValueError):
        ledger.spend("b", 0.6, 1e-6)
    ledger.bind("r", "x")
    ledger.bind("r", "x")
    with pytest.raises(ValueError):
        ledger.bind("r", "y")
    many = Ledger(1.0, 1e-5, "zcdp")
    many.spend("a", 0.5, 1e-5)
    many.spend("b", 0.5, 1e-5)
    assert many.total()[0] < 1.0 and len(many.table()) == 2


def test_noise_is_keyed(spark):
    a, b = frame_gaussian(b"s", "r", 1, (50, 50)), frame_gaussian(b"s", "r", 1, (50, 50))
    assert (a == b).all() and not np.allclose(a, frame_gaussian(b"s", "r", 2, (50, 50))) and not np.allclose(a, frame_gaussian(b"x", "r", 1, (50, 50))) and not np.allclose(a, frame_gaussian(b"s", "q", 1, (50, 50)))
    z = np.stack([frame_gaussian(b"s", "r", t, (20, 20)) for t in range(100)])
    assert abs(z.mean()) < 0.02 and abs(z.std() - 1) < 0.02
    cells = random_cells(spark)
    f = lambda c: {r["t"]: r["body"] for r in pipeline.noisy_spectrum(c, SMALL, Privacy(1.0, secret=b"s"), 2.0, "r").collect()}
    assert f(cells) == f(cells.repartition(7))
    energy = np.mean([(3.0 * frame_gaussian(b"s", "e", t, (4, 5)) ** 2 * 3.0).sum() for t in range(400)])
    assert energy == pytest.approx(expected_noise_energy(4, 5, 3.0), rel=0.1)


def test_release_id_is_bound(spark):
    ledger = Ledger(5.0, 1e-4)
    pipeline.release_spectrum(None, SMALL, Privacy(1.0), release_id="one", ledger=ledger, cells=random_cells(spark))
    with pytest.raises(ValueError):
        other = random_cells(spark).where("n > 2")
        pipeline.release_spectrum(None, SMALL, Privacy(2.0), release_id="one", ledger=ledger, cells=other)


def test_noise_does_not_repeat(spark):
    """Two releases with nothing set but the budget share neither secret nor id: their difference is noise, not a user's records."""
    cells = random_cells(spark)
    frames = [np.array([r["body"] for r in sorted(pipeline.release_spectrum(None, SMALL, Privacy(1.0), ledger=FREE, cells=c).frames.collect(), key=lambda r: r["t"])]) for c in (cells, cells.where("n > 2"))]
    assert np.abs(frames[0] - frames[1]).std() > 2.0


def test_every_method_is_charged(spark, tmp_path):
    cells, path = random_cells(spark), str(tmp_path / "ledger.json")
    ledger = Ledger(2.0, 2e-5, path=path)
    release_baseline("uniform_grid", cells, SMALL, Privacy(1.0), ledger=ledger)
    pipeline.release_spectrum(None, SMALL, Privacy(1.0), ledger=ledger, cells=cells)
    again = Ledger.load(path)
    assert again.total() == pytest.approx((2.0, 2e-5)) and len(again.used) == 2
    for refused in (lambda: release_baseline("bayes_network", cells, SMALL, Privacy(1.0), ledger=again), lambda: pipeline.release_spectrum(None, SMALL, Privacy(1.0), ledger=again, cells=cells)):
        with pytest.raises(ValueError):
            refused()
    with pytest.raises(TypeError):
        pipeline.release_spectrum(None, SMALL, Privacy(1.0), cells=cells)


def test_fingerprint_follows_the_data(spark, tmp_path):
    """The same plan over a file that has changed is other data."""
    path, privacy, ledger = str(tmp_path / "cells"), Privacy(1.0), Ledger(9.0, 1e-3)
    for n in (1, 2):
        random_cells(spark, n=40 * n).write.mode("overwrite").parquet(path)
        run = lambda: pipeline.release_spectrum(None, SMALL, privacy, ledger=ledger, release_id="fixed", cells=spark.read.parquet(path))  # noqa: B023, E731
        if n == 1:
            run()
            run()
            assert ledger.total()[0] == pytest.approx(1.0)  # the same release again: the same noise, no charge
        else:
            with pytest.raises(ValueError):
                run()


def test_laplace_selects_nothing_without_data(spark):
    domain, none = DensityDomain("none", 32, 32, 24), spark.createDataFrame([], "t int, i int, j int, n long")
    for noise in ("gaussian", "laplace"):
        out = pipeline.release_spectrum(None, domain, Privacy(1.0, noise=noise), ledger=FREE, cells=none)
        assert out.empty and out.R == 0
    assert out.band.sigma == pytest.approx(out.sigma * math.sqrt(2))


def test_one_report_a_user_and_cell(spark, sf):
    privacy = Privacy(3.0, adjacency="user", k=4, distinct_cells=True)
    domain = views.domain_of("w2", 16)
    cells = pipeline.prepare_cells(views.events_mobility(spark, sf), domain, privacy)
    assert 0 < cells.agg(F.sum("n")).first()[0] and pipeline.release_spectrum(views.events_mobility(spark, sf), domain, privacy, ledger=FREE).sigma == pytest.approx(2 * gaussian_sigma(3.0, 1e-5))
    rows = histogram.snap(views.events_mobility(spark, sf), domain)
    kept = lambda df: sorted(map(tuple, bounding.bound_contributions(df, 4, how="distinct_cell").collect()))
    assert kept(rows) == kept(rows.repartition(13)) and len({r[:4] for r in kept(rows)}) == len(kept(rows))


def test_information_sensitivity_covers_a_user():
    assert information_sensitivity(1000.0, 9) >= 9 * information_sensitivity(1000.0) > 0


# Selection


def test_chi_square_tail(spark):
    assert chi2_sf_array([36.415], 24)[0] == pytest.approx(0.05, abs=1e-6) and chi2_sf_array([3.0], 2)[0] == pytest.approx(math.exp(-1.5)) and chi2_sf_array([0.0, -1.0], 7).tolist() == [1.0, 1.0]
    x = np.linspace(5.0, 400.0, 2_000_001)
    for d in (1, 5, 23):
        density = np.exp((d / 2 - 1) * np.log(x) - x / 2 - d / 2 * math.log(2) - math.lgamma(d / 2))
        assert chi2_sf_array([5.0], d)[0] == pytest.approx(np.trapezoid(density, x), rel=1e-5)
    assert -2435 < chi2_log_sf_array([5000.0], 23)[0] < -2430
    p = chi2_sf_array((np.random.default_rng(0).standard_normal((24, 20000)) ** 2).sum(axis=0), 24)
    assert abs(np.mean(p < 0.1) - 0.1) < 0.01


def hypotheses(spark, values):
    return spark.createDataFrame([(k, 0, float(v)) for k, v in enumerate(values)], "u int, v int, p double")


def test_multiple_testing(spark):
    p = [0.001, 0.008, 0.039, 0.041, 0.042, 0.06, 0.074, 0.205]
    df = hypotheses(spark, p)
    assert {r["u"] for r in selection.bh_select(df, 0.05, 8).collect()} == {0, 1}
    g = random.Random(0)
    for values in ([0.9] * 5, [1e-9] * 6, [g.random() ** 3 for _ in range(30)], [0.01, 0.01, 0.01, 0.5, 0.02]):
        df, m = hypotheses(spark, values), len(values)
        names = lambda x: {r["u"] for r in x.collect()}
        bh = names(selection.bh_select(df, 0.2, m))
        assert bh == names(selection.bh_select(df, 0.2, m, how="fixpoint"))
        holm, bonferroni = names(selection.holm_select(df, 0.2, m)), names(selection.bonferroni_select(df, 0.2, m))
        assert names(selection.bh_select(df, 0.2, m, "arbitrary")) <= bh and bonferroni <= holm <= bh


def test_hull(spark):
    df = spark.createDataFrame([(0, 0), (2, 1), (1, 4)], "u int, v int")
    assert tuple(selection.hull(df).first()) == (3, 5, 3) and tuple(selection.hull(df.limit(0)).first()) == (1, 1, 0)
    many = spark.createDataFrame([(k % 4, k % 3) for k in range(100)] + [(60, 50)], "u int, v int")
    assert tuple(selection.robust_hull(many, 0.05).first())[:2] == (4, 3) and tuple(selection.hull(many).first())[:2] == (61, 51)
    quality = selection.selection_quality(df, spark.createDataFrame([(0, 0), (2, 1), (3, 3)], "u int, v int")).first()
    assert quality["fdr"] == pytest.approx(1 / 3) and quality["power"] == pytest.approx(2 / 3)


def test_false_discoveries_are_held(spark):
    domain = DensityDomain("w0", 32, 32, 24)
    truth, support = views.synthetic_field(domain, 80.0)
    rates = []
    for seed in range(12):
        z = np.random.default_rng(seed).standard_normal(truth.shape)
        p = chi2_sf_array((((truth / 4.845) + z) ** 2).sum(axis=0), 24)
        order = np.sort(p.ravel())
        k = np.flatnonzero(order <= (np.arange(order.size) + 1) * 0.05 / order.size)
        cut = order[k.max()] if len(k) else -1
        picked = p <= cut
        rates.append((picked & ~support).sum() / max(1, picked.sum()))
    assert np.mean(rates) <= 0.1


# Denoiser


def test_factor_against_dense_matrices():
    b = Band(12, 10, 5, 4, 1.7)
    g = 1.7 * np.kron(b.cy, b.cx)
    w = b.precision_weights()
    wg = g.T @ (w.T.ravel()[:, None] * g)
    assert np.allclose(np.diag(g @ g.T).reshape(10, 12).T, b.factor_diag()) and np.allclose(g.T @ g, b.factor_gram() * np.eye(20))
    assert b.control_mean(1.3, w) == pytest.approx((1.3 + 1 / 1.3) ** 2 * np.trace(wg)) and b.control_variance(1.3, w) == pytest.approx(2 * (1.3 + 1 / 1.3) ** 4 * np.trace(wg @ wg))
    r = np.random.default_rng(0)
    draws = np.array([b.control(r.standard_normal((5, 4)), 1.0, w) for _ in range(4000)])
    assert draws.mean() == pytest.approx(b.control_mean(1.0, w), rel=0.03) and draws.var() == pytest.approx(b.control_variance(1.0, w), rel=0.12)
    assert min((a + 1 / a) ** 4 for a in np.linspace(0.2, 5, 400)) >= 16 - 1e-9


def test_recorrupted_noise_is_uncorrelated():
    b, r = Band(8, 8, 3, 3, 2.0), np.random.default_rng(1)
    truth = r.standard_normal((3, 3)) * 5
    same, crossed = [], []
    for _ in range(6000):
        y, z, other = truth + 2.0 * r.standard_normal((3, 3)), r.standard_normal((3, 3)), r.standard_normal((3, 3))
        plus, minus = recorrupt(y, z, 1.0, 2.0)
        same.append((plus, minus))
        crossed.append((plus, recorrupt(y, other, 1.0, 2.0)[1]))
    assert np.abs(cross_covariance(b, same, truth)).max() < 0.5 and cross_covariance(b, crossed, truth).mean() > 3.0


def test_control_variate_variance():
    r = np.random.default_rng(2)
    c = r.chisquare(20, 40000)
    loss = 0.7 * c + r.standard_normal(40000) * 3
    lam = np.cov(loss, c)[0, 1] / c.var()
    made = np.array([cv_estimate(x, y, 20.0, lam) for x, y in zip(loss, c)])
    rho = np.corrcoef(loss, c)[0, 1]
    assert made.mean() == pytest.approx(loss.mean(), rel=0.01) and made.var() / loss.var() == pytest.approx(1 - rho**2, rel=0.02)


def test_supervised_risk_is_aligned():
    b = Band(10, 10, 4, 4, 1.0)
    r = np.random.default_rng(3)
    truth = b.to_cells(r.standard_normal((4, 4)) * 6) + 0.3 * r.standard_normal((10, 10))
    w = b.precision_weights()
    theta = np.full((4, 4), 0.8)
    inner, risk = [], []
    for _ in range(4000):
        block = b.to_band(truth) + r.standard_normal((4, 4))
        plus, minus = recorrupt(block, r.standard_normal((4, 4)), 1.0, 1.0)
        out = b.to_cells(theta * plus)
        inner.append((w * (out - b.to_cells(minus)) ** 2).sum())
        risk.append((w * (out - truth) ** 2).sum())
    report = alignment_report(b, truth, truth, w, 1.0)
    gap = abs(np.mean(inner) - (np.mean(risk) + report["noise_floor"]))
    assert gap <= 2 * math.sqrt(report["bias2"] * np.mean(risk)) + report["bias2"] + 0.05 * np.mean(inner)
    full = alignment_report(Band(10, 10, 10, 10, 1.0), truth, truth, np.ones((10, 10)), 1.0)
    assert full["bias2"] < 1e-18


@pytest.mark.parametrize("name", ["gain", "radial", "conv"])
@pytest.mark.parametrize("objective", ["cv", "cv_weighted"])
def test_gradients_by_finite_differences(name, objective):
    b, r = Band(9, 8, 4, 3, 1.5), np.random.default_rng(4)
    trainer = Trainer(b, TrainSpec(model=name, objective=objective), 3)
    theta = trainer.model.start() + 0.1 * r.standard_normal(trainer.model.size)
    block, before, z = (r.standard_normal((4, 3)) * 4 for _ in range(3))
    _, grad = trainer.loss_and_gradient(theta, block, z, before, None)
    for k in r.choice(len(theta), min(8, len(theta)), replace=False):
        e = np.zeros(len(theta))
        e[k] = 1e-5
        d = (trainer.loss_and_gradient(theta + e, block, z, before, None)[0] - trainer.loss_and_gradient(theta - e, block, z, before, None)[0]) / 2e-5
        assert grad[k] == pytest.approx(d, rel=1e-4, abs=1e-5)


def test_variance_proxy_and_steps():
    b, r = Band(8, 8, 3, 3, 1.0), np.random.default_rng(5)
    trainer = Trainer(b, TrainSpec(objective="cv"), 1)
    block, theta = r.standard_normal((3, 3)) * 3, trainer.model.start()
    pairs = np.array([[trainer.loss_and_gradient(theta, block, r.standard_normal((3, 3)))[1] for _ in "ab"] for _ in range(3000)])
    v = ((pairs[:, 0] - pairs[:, 1]) ** 2).sum(axis=1).mean() / 4
    mean = pairs.mean(axis=1)
    assert v == pytest.approx(((mean - mean.mean(axis=0)) ** 2).sum(axis=1).mean(), rel=0.06)
    spec = TrainSpec()
    assert polyak_step(0.0, 5.0, np.ones(2), 1.0, spec) == 0.0 and polyak_step(1e9, 0.0, np.ones(2), 1.0, spec) == spec.eta_max
    assert polyak_step(10.0, 5.0, np.array([2.0, 0.0]), 1.0, spec) == pytest.approx(1.0) and polyak_step(1.0, 0.5, np.ones(1), 3.0, spec) == pytest.approx(0.125)
    x, mu = np.array([4.0, -3.0]), 1.0
    for _ in range(60):
        eta = ideal_polyak_step(0.5 * (x**2).sum(), x, 0.0)
        new = x - eta * x
        assert 0.5 * (new**2).sum() <= (1 - mu * eta / 2) * 0.5 * (x**2).sum() + 1e-12
        x = new
    assert np.linalg.norm(x) < 1e-3


def test_training_reaches_the_closed_form(spark):
    b, r = Band(8, 6, 4, 3, 1.0), np.random.default_rng(6)
    truth = r.standard_normal((4, 3)) * np.array([[6.0], [3.0], [1.0], [0.3]])
    blocks = {t: truth * (1 + 0.1 * r.standard_normal()) + r.standard_normal((4, 3)) for t in range(5)}
    want = optimal_gain(np.stack([blocks[t] for t in sorted(blocks)]), 1.0)
    theta, history = run_epochs(Trainer(b, TrainSpec(objective="plain", epochs=600, lower_bound="zero", step="fixed", rate=0.004), 5), blocks)
    got = np.clip(theta.reshape(4, 3), 0, 1)
    assert np.abs(got - want).max() < 0.08 and len(history) == 600
    body = lambda t: np.pad(blocks[t], ((0, 4), (0, 3))).ravel().tolist()
    frames = spark.createDataFrame([(t, body(t)) for t in blocks], "t int, body array<double>").cache()
    for model in ("gain", "conv"):
        a, c = (train(frames, b, TrainSpec(model=model, epochs=3, lane=lane), 5) for lane in ("fast", "distributed"))
        assert np.allclose(a.theta, c.theta, atol=1e-9) and a.history[-1]["loss"] == pytest.approx(c.history[-1]["loss"])


# Baselines


def quiet(x, method, **k):
    """A method with next to no noise."""
    return method(x, np.random.default_rng(0), 1e18, eps=1e9, total=float(x.sum()), **k)


def test_baselines_without_noise():
    x = np.random.default_rng(1).poisson(3.0, (16, 16)).astype(float)
    assert np.allclose(quiet(x, methods.cellwise), x, atol=1e-6)
    for axis in ("row", "column"):
        assert np.allclose(quiet(x, methods.striped_hierarchy, stripe_axis=axis), x, atol=1e-6)
    assert np.allclose(quiet(x, methods.uniform_grid), x, atol=1e-6)
    assert quiet(x, methods.adaptive_grid).sum() == pytest.approx(x.sum())
    assert np.allclose(quiet(x, methods.sorted_clusters), x, atol=1e-5)
    for family in ("aligned", "marginals", "cells", "random"):
        made = quiet(x, methods.multiplicative_weights, rounds=5, family=family)
        assert made.sum() == pytest.approx(x.sum()) and made.min() >= 0


def test_reconciled_children_add_up():
    kids = np.array([[1.0, 2.0], [3.0, 4.0]])
    out = methods.reconcile(14.0, kids, 1.0, 1.0)
    assert out.sum() == pytest.approx((4 * 14 + 10) / 5)
    g = np.random.default_rng(0)
    leaves = g.poisson(4.0, (3, 16)).astype(float)
    noisy = np.array([methods.consistent_tree(leaves, 2, lambda s: g.standard_normal(s)) for _ in range(300)])
    flat = leaves + g.standard_normal((300, 3, 16))
    assert noisy.mean(axis=0) == pytest.approx(leaves, abs=0.4) and (noisy.sum(axis=2) - leaves.sum(axis=1)).var() < (flat.sum(axis=2) - leaves.sum(axis=1)).var()


def test_every_baseline_releases_all_cells(spark):
    cells = random_cells(spark)
    for name in NAMES:
        out = release_baseline(name, cells, SMALL, Privacy(1.0), ledger=FREE)
        assert out.count() == 5 * 48 and out.where("y IS NULL OR isnan(y)").count() == 0, name
    out = release_baseline("bayes_network", cells, SMALL, Privacy(1.0, 1e-5), ledger=FREE, learn=True, output="sample")
    assert out.where("y < 0 OR y <> floor(y)").count() == 0
    cube = spark.createDataFrame([("a", "x", 1, 5), ("b", "y", 2, 7), ("a", "y", 1, 2)], "lang string, source string, bucket int, n long")
    public = {"lang": ["a", "b", "c"], "source": ["x", "y"], "bucket": [1, 2, 3]}
    for privacy in (Privacy(3.0), Privacy(3.0, noise="laplace"), Privacy(3.0, adjacency="user", k=2)):
        out = release_categorical(cube, public, privacy, ledger=FREE, degree=2)
        assert out.count() == 18 and out.agg(F.sum("y")).first()[0] > 0  # the values are the dictionaries', whatever the data hold
    with pytest.raises(ValueError):
        release_categorical(cube, {"lang": list(range(3000)), "bucket": list(range(3000))}, Privacy(3.0), ledger=FREE)
    net = choose_network(cube, ["lang", "source", "bucket"], 1e9, 14.0, np.random.default_rng(0))
    assert ("bucket", ["lang"]) in net


# Tasks


def test_measures_by_hand(spark):
    truth = spark.createDataFrame([(0, 0, 0, 0), (0, 0, 1, 4)], "t int, i int, j int, n long")
    made = spark.createDataFrame([(0, 0, 0, 3.0), (0, 0, 1, 5.0)], "t int, i int, j int, y double")
    q = spark.createDataFrame([(0, 0, 0, 0), (1, 0, 0, 1)], "qid long, t int, i int, j int")
    assert measures.relative_error(truth, made, q).first()["re"] == pytest.approx((3 + 0.25) / 2)
    cells = spark.createDataFrame([(0, i, j, 9 if (i, j) in ((0, 0), (4, 4)) else 1) for i in range(5) for j in range(5)], "t int, i int, j int, n long")
    ask = lambda nu, r: measures.hotspot(cells, spark.createDataFrame([(0, 0, 1, 2, nu, r)], "qid long, t int, qi int, qj int, nu double, radius int"))
    near = ask(5.0, 3).first()
    assert (near["i"], near["j"], near["found"]) == (0, 0, True) and near["d"] == pytest.approx(math.sqrt(5))
    none = ask(50.0, 1).first()
    assert not none["found"] and (none["i"], none["j"]) == (1, 2)
    pairs = spark.createDataFrame([([0.0, 2.0], [0.0, 0.0])], "a array<double>, f array<double>")
    assert pairs.select(measures.smape(F.col("a"), F.col("f")).alias("e")).first()["e"] == pytest.approx(1.0)
    series = spark.createDataFrame([(0, 0, [5.0, 1.0, 1.0] * 8), (0, 1, [2.0] * 24)], "i int, j int, s array<double>")
    assert [(r["i"], r["j"]) for r in measures.seasonal_series(series).collect()] == [(0, 0)]
    for model in ("seasonal_naive", "holt_winters"):
        assert measures.forecast(series, model).where("j = 0").first()["f"] == pytest.approx([5.0, 1.0, 1.0], abs=0.3)
    assert measures.forecast(series, "mean").where("j = 1").first()["f"] == [2.0] * 3 and measures.forecast(series, "drift").where("j = 1").first()["f"] == [2.0] * 3
    noise = spark.createDataFrame([(0, k, [float(x) for x in np.random.default_rng(k).standard_normal(24)]) for k in range(400)], "i int, j int, s array<double>")
    assert measures.seasonal_series(noise).count() < 0.2 * 400


# Releases and plans


def test_full_method_beats_cellwise_noise(spark):
    sf, domain = "/root/testdata/sf0.01", views.domain_of("w2", 32)
    cells = pipeline.written(histogram.cells_of(views.events_mobility(spark, sf), domain), "truth")
    rmse = lambda y: measures.field_error(cells, y, domain).first()["rmse"]
    errors = {}
    for eps in (1.0, 3.0):
        raw = rmse(release_baseline("cellwise", cells, domain, Privacy(eps), ledger=FREE))
        stage = rmse(pipeline.reconstruct(pipeline.release_spectrum(cells, domain, Privacy(eps), selection.BandRule(), ledger=FREE, cells=cells)))
        full = rmse(pipeline.release_full(cells, domain, Privacy(eps), selection.BandRule(), TrainSpec(objective="closed_form"), ledger=FREE, cells=cells).cells)
        assert full < stage < raw
        errors[eps] = full
    assert errors[3.0] < errors[1.0]
    empty = pipeline.release_spectrum(None, domain, Privacy(0.5), ledger=FREE, cells=cells.limit(0))
    assert (empty.U, empty.V, empty.empty) == (1, 1, True) and pipeline.audit(empty)["exact_delta"] <= 1e-5 and "band" in empty.explain()


def test_user_level_release(spark, sf):
    domain, privacy = views.domain_of("w2", 16), Privacy(3.0, adjacency="user", k=5)
    records = views.events_mobility(spark, sf)
    assert bounding.bound_contributions(records, 5).groupBy("uid").count().agg(F.max("count")).first()[0] == 5
    out = pipeline.release_spectrum(records, domain, privacy, ledger=FREE)
    assert out.sigma == pytest.approx(5 * gaussian_sigma(3.0, 1e-5)) and pipeline.reconstruct(out).count() == 24 * 256
    clipped = pipeline.post_process(pipeline.reconstruct(out), clip=True, whole=True, total=100.0)
    assert clipped.where("y < 0 OR y <> floor(y)").count() == 0


def test_plans(spark, sf):
    records = views.events_mobility(spark, sf)
    plan = formatted_plan(bounding.bound_contributions(records, 9))
    assert "WindowGroupLimit" in plan
    plan = formatted_plan(histogram.cells_of(records, views.domain_of("w2", 16)))
    assert "event_type" not in plan and "partial_count" in plan and "rand" not in plan and "Python" not in plan
    plan = formatted_plan(spectrum.dct2_rel(histogram.cells_of(records, views.domain_of("w2", 16)), views.domain_of("w2", 16)))
    assert "BroadcastHashJoin" in plan and transform_path(0.5, views.domain_of("w2", 128)) == "blocks"


def test_sources_and_sinks(spark, tmp_path):
    (tmp_path / "p.csv").write_text("lon,lat,ts,id\n1.0,2.0,2024-01-01 00:00:00,a\n,2.0,2024-01-01 00:00:00,b\n")
    (tmp_path / "p.json").write_text('{"lon":1.0,"lat":2.0,"ts":"2024-01-01T00:00:00","id":"a"}\n')
    for kind in ("csv", "json"):
        rows = catalog.read_points(spark, str(tmp_path / f"p.{kind}"), kind, (0.0, 2.0, 0.0, 4.0)).collect()
        assert [(r["x_u"], r["y_u"]) for r in rows] == [(500_000, 500_000)]
    cells = random_cells(spark)
    catalog.write_release(cells, str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).count() == cells.count()
    catalog.write_release(cells, str(tmp_path / "csv"), "csv")
    assert spark.read.option("header", True).csv(str(tmp_path / "csv")).count() == cells.count()
    assert len(MODELS) == 4 and ResidualConv(Band(4, 4, 2, 2, 1.0)).size == 149


def test_the_row_at_the_cut_is_kept_when_p_is_computed_anew(spark):
    """Two computations of p differ in their last bits, as sums in another order do."""
    shaken = F.udf(lambda x: x * (1 + 1e-9 * random.SystemRandom().random()), "double").asNondeterministic()
    rows = spark.createDataFrame([(u, 0, 1e-3 * (u + 1) if u < 6 else 0.9) for u in range(20)], "u int, v int, p double")
    for _ in range(8):
        for select in (selection.bh_select, selection.holm_select):
            picked = select(rows.withColumn("p", shaken("p")), 0.1, 20)
            assert sorted(r["u"] for r in picked.collect()) == list(range(6)) and picked.columns == rows.columns
    assert selection.bh_select(rows.where("u >= 6"), 0.1, 20).count() == 0
