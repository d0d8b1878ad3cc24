"""Experiment workloads on the given tables: comparison tables, sweeps, curves, run times and scale.

Each returns rows ``method, dataset, eps, k, H, task, measure, value`` or what its name says. Registered queries use small grids; the
command line ``python -m density_release.plans.experiments SF_DIR OUT.json`` runs the larger settings.
"""

from __future__ import annotations

import json
import sys
import time
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from density_release.baselines.releases import NAMES, release_baseline, release_codebook_user
from density_release.denoise.training import TrainSpec, denoise, train
from density_release.functions.privacy import Ledger, Privacy
from density_release.operators.histogram import cells_of, coarsen, densify, from_frames
from density_release.operators.selection import BandRule
from density_release.operators.spectrum import slice_corr, spatial_autocorr
from density_release.plans import oracles
from density_release.plans.oracles import PRIVACY, Q_BH, r6, rounded, with_ctes
from density_release.plans.pipeline import band_frames, erase, prepare_cells, reconstruct, release_full, release_spectrum, written
from density_release.sources.views import VIEWS, domain_of
from density_release.tasks.measures import evaluate_many, field_error, relative_error, sample_queries

EPSILONS, BOUNDS = (0.5, 1.0, 2.0, 3.0), (3, 9, 15, 21)
FULL, FULL_GAIN = "full method", "full method, gain"
#: The full method with its rectangle and the convolution; the light variant with the point mask and the closed-form gain.
SPEC, LIGHT = TrainSpec(model="conv", epochs=60), TrainSpec(objective="closed_form")


#: Workloads compare methods on public test tables: charges are written down and none is refused.
LEDGER = Ledger.for_evaluation()


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), parts)


def release_by(method: str, records: DataFrame, cells: DataFrame, domain, privacy: Privacy, rule: BandRule, spec: TrainSpec) -> DataFrame:
    """Released cells of any method by name from the same prepared cells."""
    if method == FULL:
        return release_full(records, domain, privacy, rule, spec, ledger=LEDGER, cells=cells).cells
    if method == FULL_GAIN:
        return release_full(records, domain, privacy, BandRule("mask", rule.q), LIGHT, ledger=LEDGER, cells=cells).cells
    if method.startswith("stage A"):
        return reconstruct(release_spectrum(records, domain, privacy, rule, ledger=LEDGER, cells=cells))
    if method == "codebook" and privacy.adjacency == "user":
        return release_codebook_user(records, domain, privacy, privacy.k, ledger=LEDGER)
    if method == "bayes_network":
        return release_baseline(method, cells, domain, privacy, ledger=LEDGER, learn=True)
    return release_baseline(method, cells, domain, privacy, ledger=LEDGER)


def compare(spark: SparkSession, sf_dir: str, view: str, H: int, privacies: list[Privacy], methods: list[str], rule: BandRule | None = None, spec: TrainSpec = SPEC, n_queries: int = 1000) -> DataFrame:
    """All methods on one view at each privacy setting; truth is all records."""
    rule, domain = rule or BandRule(), domain_of(view, H)
    records = VIEWS[view](spark, sf_dir)
    truth = written(cells_of(records, domain), "truth")
    out = []
    for p in privacies:
        cells = truth if p.adjacency == "event" else written(prepare_cells(records, domain, p), "bounded")
        for m in methods:
            y = release_by(m, records, cells, domain, p, rule, spec)
            out.append(y.select(F.lit(f"{NAMES.get(m, m)}|{float(p.eps)}|{p.k or 0}").alias("release"), "t", "i", "j", "y"))
    released = written(union(out), "releases")
    at = lambda k: F.split("release", "[|]")[k]
    rows = written(evaluate_many(truth, released, domain, "release", n_queries), "evaluated")
    erase(released)
    return rows.select(at(0).alias("method"), F.lit(view).alias("dataset"), at(1).cast("double").alias("eps"), at(2).cast("int").alias("k"), F.lit(H).alias("H"), "task", "measure", "value")


METHODS = [*NAMES, "stage A", FULL_GAIN, FULL]


def event_table(spark, sf_dir, view="w2", H=16, epsilons=EPSILONS, methods=None, spec=SPEC):
    """All methods at every budget."""
    return compare(spark, sf_dir, view, H, [Privacy(e) for e in epsilons], methods or METHODS, spec=spec)


def user_table(spark, sf_dir, view="w2", H=16, bounds=BOUNDS, eps=3.0, methods=None, spec=SPEC):
    """All methods at every bound on a user's reports."""
    return compare(spark, sf_dir, view, H, [Privacy(eps, adjacency="user", k=k) for k in bounds], methods or METHODS, spec=spec)


def training_curve(spark, sf_dir, H=16, epochs=8) -> DataFrame:
    """Relative error and loss after every epoch of one training, at event and user level, for the covariance-aware objective and
    the plain one, and the codebook's as its codes are refined (evaluation only)."""
    domain, out = domain_of("w2", H), []
    records = VIEWS["w2"](spark, sf_dir)
    truth = written(cells_of(records, domain), "truth")
    queries = sample_queries(spark, domain, 500, 1)
    for level, privacy in (("event", Privacy(1.0)), ("user", Privacy(3.0, adjacency="user", k=9))):
        row = lambda name, n, y, loss, rho: relative_error(truth, y, queries).select(F.lit(level).alias("level"), F.lit(name).alias("method"), F.lit(n).alias("epoch"), F.col("re").alias("value"), F.lit(loss).alias("loss"), F.lit(rho).alias("rho"))  # noqa: B023, E731
        cells = truth if level == "event" else written(prepare_cells(records, domain, privacy), "bounded")
        stage = release_spectrum(records, domain, privacy, BandRule(), ledger=LEDGER, cells=cells)
        for name in ("cv_weighted", "plain_r2r"):
            fit = train(stage.frames, stage.band, TrainSpec(objective=name, epochs=epochs, average=False, keep_path=True), domain.T)
            for n, theta in enumerate(fit.path[1:], 1):
                y = from_frames(denoise(stage.frames, replace(fit, theta=theta)), domain)
                out.append(row(name, n, y, float(fit.history[n - 1]["loss"]), float(fit.history[n - 1]["rho"])))
        for n in (1, 2, 4, epochs):
            y = release_baseline("codebook", cells, domain, privacy, ledger=LEDGER, rounds=n)
            out.append(row("codebook", n, y, float("nan"), float("nan")))
    return union(out)


def run_times(spark, sf_dir, view="w2", H=16, methods=None) -> DataFrame:
    """Wall-clock seconds to train and to publish, into a sink that only counts."""
    domain, privacy = domain_of(view, H), Privacy(1.0)
    cells, rows = written(cells_of(VIEWS[view](spark, sf_dir), domain), "truth"), []
    for m in methods or METHODS:
        began, trained = time.time(), 0.0
        if m == FULL:
            stage = release_spectrum(cells, domain, privacy, BandRule(), ledger=LEDGER, cells=cells)
            fit = train(stage.frames, stage.band, SPEC, domain.T)
            trained, began = time.time() - began, time.time()
            y = from_frames(denoise(stage.frames, fit), domain)
        elif m == "codebook":  # its training is the refinement of the codes, which the call does before it returns
            y = release_by(m, cells, cells, domain, privacy, BandRule(), LIGHT)
            trained, began = time.time() - began, time.time()
        else:
            y = release_by(m, cells, cells, domain, privacy, BandRule(), LIGHT)
        y.write.format("noop").mode("overwrite").save()
        rows.append((NAMES.get(m, m), float(trained), time.time() - began))
    return spark.createDataFrame(rows, "method string, train_s double, publish_s double")


def sweep(spark, sf_dir, name: str, values, view="w2", H=16, eps=1.0) -> DataFrame:
    """Field and cell-count errors of stage A, the full method and cell-wise noise as one parameter moves."""
    out = []
    for v in values:
        h, p = (int(v), Privacy(eps)) if name == "H" else (H, Privacy(float(v))) if name == "eps" else (H, Privacy(3.0, adjacency="user", k=int(v)))
        if name == "eps" and v > 5:
            p = Privacy(float(v), calibration="analytic")
        rows = compare(spark, sf_dir, view, h, [p], ["cellwise", "stage A", FULL_GAIN], n_queries=500)
        out.append(rows.where(F.col("task").isin("cell_count", "field")))
    return union(out)


def resolution(spark, sf_dir) -> DataFrame:
    """Why fine grids are hard and slices are alike: occupied share, mean count and autocorrelation at 3 and 32 cells a side; slice correlation."""
    fine = domain_of("w2", 96)
    cells = written(cells_of(VIEWS["w2"](spark, sf_dir), fine), "fine")
    out = []
    for side in (3, 32):
        domain = domain_of("w2", side)
        dense = written(densify(coarsen(cells, 96 // side), domain), "dense")
        auto = spatial_autocorr(dense, domain).agg(F.avg("autocorr").alias("autocorr"))
        corr = slice_corr(dense, 0, 12)
        out.append(dense.agg(F.avg((F.col("n") > 0).cast("int")).alias("occupied"), F.avg("n").alias("mean_count")).join(auto).join(corr).withColumn("side", F.lit(side)))
    return union(out)


def heat_maps(spark, sf_dir, H=16, eps=0.5, methods=None, path: str | None = None) -> DataFrame:
    """Released cells of every method, and the true ones, for maps: ``method, t, i, j, y``; with a ``path``, CSV files by method."""
    domain = domain_of("w2", H)
    cells = written(cells_of(VIEWS["w2"](spark, sf_dir), domain), "truth")
    true = densify(cells, domain).select(F.lit("truth").alias("method"), "t", "i", "j", F.col("n").cast("double").alias("y"))
    out = union([true, *(release_by(m, cells, cells, domain, Privacy(eps), BandRule("mask"), SPEC).select(F.lit(NAMES.get(m, m)).alias("method"), "t", "i", "j", "y") for m in methods or METHODS)])
    if path:
        out.write.mode("overwrite").partitionBy("method").option("header", True).csv(path)
        out = spark.read.option("header", True).schema("t int, i int, j int, y double, method string").csv(path).select("method", "t", "i", "j", "y")
    return out


def truncation(spark, sf_dir, H=16, privacy=None, q=1e-3) -> DataFrame:
    """Noisy spectrum, which frequencies were selected, and whether they lie in the hull."""
    domain = domain_of("w2", H)
    cells = written(cells_of(VIEWS["w2"](spark, sf_dir), domain), "truth")
    stage = release_spectrum(cells, domain, privacy or Privacy(1.0), BandRule("hull", q), ledger=LEDGER, cells=cells)
    chosen = stage.selected.select("u", "v", F.lit(True).alias("selected"))
    return stage.spectrum.join(F.broadcast(chosen), ["u", "v"], "left").select("u", "v", "energy", "p", F.coalesce("selected", F.lit(False)).alias("selected"), ((F.col("u") < stage.U) & (F.col("v") < stage.V)).alias("in_hull"))


def hull_fragility(spark, sf_dir, H=32, privacy=None, levels=(1e-3, 5e-2)) -> DataFrame:
    """Band and error of hull, robust hull and point mask as the test level moves."""
    domain = domain_of("w2", H)
    cells, rows = written(cells_of(VIEWS["w2"](spark, sf_dir), domain), "truth"), []
    for q in levels:
        for band in ("hull", "robust_hull", "mask"):
            stage = release_spectrum(cells, domain, privacy or Privacy(1.0), BandRule(band, q), ledger=LEDGER, cells=cells)
            rows.append((band, q, stage.U, stage.V, stage.R, round(float(field_error(cells, reconstruct(stage), domain).first()["rmse"]), 6)))
    return spark.createDataFrame(rows, "band string, q double, band_u int, band_v int, selected int, rmse double")


def scale(spark, sf_dir, factors=(1, 10), H=32) -> DataFrame:
    """Stage A over records repeated for shifted users: only the count step should grow with the records."""
    domain, rows = domain_of("w2", H), []
    for f in factors:
        records = VIEWS["w2"](spark, sf_dir)
        many = records.crossJoin(F.broadcast(spark.range(f))).withColumn("uid", F.col("uid") + F.col("id") * 1_000_003).drop("id")
        began = time.time()
        cells = written(cells_of(many, domain), "truth")
        counted, began = time.time() - began, time.time()
        stage = release_spectrum(cells, domain, Privacy(1.0), BandRule(), ledger=LEDGER, cells=cells)
        reconstruct(stage).write.format("noop").mode("overwrite").save()
        rows.append((int(f), int(cells.agg(F.sum("n")).first()[0]), counted, time.time() - began, stage.U, stage.V))
    return spark.createDataFrame(rows, "factor int, records long, count_s double, release_s double, band_u int, band_v int")


def ablations(spark, sf_dir, H=16, eps=1.0, epochs=20) -> DataFrame:
    """Denoisers, objectives and step rules on one spectral release: field error of each."""
    domain = domain_of("w2", H)
    cells = written(cells_of(VIEWS["w2"](spark, sf_dir), domain), "truth")
    stage = release_spectrum(cells, domain, Privacy(eps), BandRule(), ledger=LEDGER, cells=cells)
    specs = {
        "stage A only": TrainSpec(model="identity"), "gain": TrainSpec(epochs=epochs), "ring gain": TrainSpec(model="radial", epochs=epochs), "convolution": TrainSpec(model="conv", epochs=epochs),
        "plain pairs, fixed step": TrainSpec(objective="plain_r2r", epochs=epochs), "no control variate": TrainSpec(objective="weighted", epochs=epochs), "no weights": TrainSpec(objective="cv", epochs=epochs),
        "fixed step": TrainSpec(step="fixed", epochs=epochs), "plain Polyak step": TrainSpec(step="polyak", epochs=epochs), "score": TrainSpec(objective="score"), "gradient through lambda": TrainSpec(epochs=epochs, cv_gradient="through_lambda"), "running lambda": TrainSpec(epochs=epochs, lam="running"),
    }
    out = []
    for name, spec in specs.items():
        fit = train(band_frames(stage), stage.band, spec, domain.T)
        out.append(field_error(cells, from_frames(denoise(stage.frames, fit), domain), domain).select(F.lit(name).alias("method"), "rmse", "l1"))
    return union(out)


EPS_SWEEP, GRID_SWEEP = (0.1, 0.5, 1.0, 2.0, 3.0, 4.0, 5.0), (128, 256, 384, 512, 768)
#: Registered queries keep every method, budget, bound and view; grids are small so that a correctness run stays short.
QUICK = TrainSpec(model="conv", epochs=12)
QUERIES = {
    **{f"x1_event_table_{v}": lambda s, d, v=v: event_table(s, d, v, spec=QUICK) for v in ("w1", "w2", "w3")},
    **{f"x2_user_table_{v}": lambda s, d, v=v: user_table(s, d, v, spec=QUICK) for v in ("w2", "w3", "w4")},
    "x3_training_curve": training_curve, "x4_run_times": run_times,
    "x5_eps_sweep": lambda s, d: sweep(s, d, "eps", EPS_SWEEP), "x6_grid_sweep": lambda s, d: sweep(s, d, "H", (16, 32, 64, 128)), "x7_bound_sweep": lambda s, d: sweep(s, d, "k", BOUNDS),
    "x8_resolution": lambda s, d: rounded(resolution(s, d), "occupied", "mean_count", "autocorr", "corr"), "x9_heat_maps": heat_maps,
    "x10_truncation": lambda s, d: rounded(truncation(s, d, 16, PRIVACY, Q_BH), "energy", "p"), "x11_hull_fragility": lambda s, d: hull_fragility(s, d, 16, PRIVACY), "x12_scale": scale, "x13_ablations": ablations,
}


def _resolution_sql(side: int) -> str:
    dense = f"(SELECT g.t, g.i, g.j, coalesce(n, 0) AS n FROM ({oracles.grid(side)}) g LEFT JOIN ({oracles.cells('w2', side)}) c USING (t, i, j))"
    z = f"(SELECT t, i, j, n - avg(n) OVER (PARTITION BY t) AS z FROM {dense})"
    auto = f"(SELECT avg(c / pairs / (v / cells)) AS autocorr FROM (SELECT a.t, sum(a.z * b.z) AS c, count(*) AS pairs FROM {z} a JOIN (SELECT t, i - 1 AS i, j, z FROM {z} UNION ALL SELECT t, i, j - 1, z FROM {z}) b USING (t, i, j) GROUP BY a.t) JOIN (SELECT t, sum(z * z) AS v, count(*) AS cells FROM {z} GROUP BY t) USING (t) WHERE v > 0)"
    corr = f"(SELECT corr(a.n, b.n) AS corr FROM {dense} a JOIN {dense} b USING (i, j) WHERE a.t = 0 AND b.t = 12)"
    return f"SELECT {r6('occupied')} AS occupied, {r6('mean_count')} AS mean_count, {r6('autocorr')} AS autocorr, {r6('corr')} AS corr, {side} AS side FROM (SELECT avg(CASE WHEN n > 0 THEN 1.0 ELSE 0.0 END) AS occupied, avg(n) AS mean_count FROM {dense}), {auto}, {corr}"


def _fragility_sql(band: str, q: float) -> str:
    kept = {"mask": {"keep": "mask"}, "robust_hull": {"band": oracles.ROBUST}}.get(band, {})
    return oracles.release(f"SELECT '{band}' AS band, CAST({q} AS DOUBLE) AS q, bu AS band_u, bv AS band_v, CAST(n AS INT) AS selected, (SELECT {r6('sqrt(avg((coalesce(y, 0) - d.n) * (coalesce(y, 0) - d.n)))')} FROM dense2 d LEFT JOIN ot USING (t, i, j)) AS rmse FROM hl", select=oracles.bh(q), **kept)


ORACLES = {
    "x8_resolution": with_ctes(" UNION ALL ".join(map(_resolution_sql, (3, 32)))),
    "x10_truncation": with_ctes(f"SELECT u, v, {r6('pv.energy')} AS energy, {r6('pv.p')} AS p, sel.u IS NOT NULL AS selected, u < bu AND v < bv AS in_hull FROM pv LEFT JOIN sel USING (u, v), hull".replace("sel.u IS NOT NULL", "sel.p IS NOT NULL")),
    "x11_hull_fragility": with_ctes(" UNION ALL ".join(_fragility_sql(b, q) for q in (1e-3, 5e-2) for b in ("hull", "robust_hull", "mask"))),
}


def main(sf_dir: str, out: str, *only: str) -> None:
    """Comparison tables at the larger settings (all, or the parts named), written after each so that a stop loses nothing."""
    from density_release.session import local_session

    spark, found = local_session(), {}
    parts = {
        **{f"event_{v}_{h}": lambda v=v, h=h: event_table(spark, sf_dir, v, h) for v, h in (("w2", 128), ("w1", 50), ("w3", 50))},
        **{f"user_{v}_{h}": lambda v=v, h=h: user_table(spark, sf_dir, v, h) for v, h in (("w2", 128), ("w3", 50), ("w4", 50))},
        "curve": lambda: training_curve(spark, sf_dir, 64, 20),
        "grid": lambda: sweep(spark, sf_dir, "H", GRID_SWEEP),
        "eps": lambda: sweep(spark, sf_dir, "eps", EPS_SWEEP, H=128),
        "bounds": lambda: sweep(spark, sf_dir, "k", BOUNDS, H=128),
        "hull": lambda: hull_fragility(spark, sf_dir, 128, Privacy(0.5)),
        "ablations": lambda: ablations(spark, sf_dir, 64, 1.0, 60),
        "times": lambda: run_times(spark, sf_dir, "w2", 128),
        "user_384": lambda: user_table(spark, sf_dir, "w2", 384, (9,), methods=["cellwise", "uniform_grid", "stage A", FULL_GAIN]),
        "scale": lambda: scale(spark, sf_dir, (1, 10, 100), 128),
        "maps": lambda: heat_maps(spark, sf_dir, 64, path=f"{out}.maps").groupBy("method").agg(F.count("*").alias("cells"), F.sum("y").alias("total")),
    }
    parts = {k: v for k, v in parts.items() if not only or k in only}
    for name, part in parts.items():
        began = time.time()
        found[name] = [r.asDict() for r in part().collect()]
        print(name, round(time.time() - began, 1), flush=True)
        with open(out, "w") as f:
            json.dump(found, f, indent=1)


if __name__ == "__main__":
    main(*sys.argv[1:])

