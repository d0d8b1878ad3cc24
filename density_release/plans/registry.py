"""All registered queries of the engine, each with its DuckDB twin where SQL can express it.

Oracle settings (small grid, test-only keyed noise) stand in ``oracles``; production releases use secret-keyed block noise.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from density_release.baselines import releases
from density_release.denoise.geometry import Band, recorrupt
from density_release.denoise.training import Trainer, TrainSpec, train
from density_release.functions import udfs
from density_release.functions.noise import keyed_gaussian, test_secret
from density_release.functions.privacy import Ledger, Privacy, gaussian_sigma, sensitivity_event, sensitivity_user
from density_release.functions.tails import chi2_sf_sql
from density_release.operators import bounding, histogram, relational, selection, spectrum
from density_release.plans import oracles as o
from density_release.plans import pipeline
from density_release.plans.oracles import DELTA, EPS, H, M, PRIVACY, Q_BH, Q_WIDE, SEED, SIGMA, T, r6, rounded, with_ctes
from density_release.sources import views
from density_release.sources.catalog import table
from density_release.tasks import measures

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    """Register a query under its function's name, with its oracle if there is one."""

    def keep(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = with_ctes(sql)
        return f

    return keep


DOM = views.domain_of("w2", H)


def w2(s: SparkSession, d: str) -> DataFrame:
    return histogram.cells_of(views.events_mobility(s, d), DOM)


def dense2(s, d):
    return histogram.densify(w2(s, d), DOM)


# Cells ------------------------------------------------------------------------------------------------------------------


def _cells(view: str, h: int):
    return lambda s, d: histogram.cells_of(views.VIEWS[view](s, d), views.domain_of(view, h))


for _name, _view, _h, _c in (("cells_w1", "w1", 25, "c1"), ("cells_w2", "w2", H, "c2"), ("cells_w3", "w3", 25, "c3"), ("cells_w4", "w4", 25, "c4"), ("cells_w5", "w5", 16, "c5")):
    QUERIES[_name] = _cells(_view, _h)
    ORACLES[_name] = with_ctes(f"SELECT t, i, j, n FROM {_c}")


@query("SELECT t, i, j, coalesce(n, 0) AS n FROM g25 LEFT JOIN c1 USING (t, i, j)")
def dense_w1(s, d):
    return histogram.densify(_cells("w1", 25)(s, d), views.domain_of("w1", 25))


@query("SELECT t, CAST(i // 5 AS INT) AS i, CAST(j // 5 AS INT) AS j, CAST(sum(n) AS BIGINT) AS n FROM c1 GROUP BY ALL")
def coarsen_w1(s, d):
    return histogram.coarsen(_cells("w1", 25)(s, d), 5)


@query("SELECT t, CAST(sum(n) AS BIGINT) AS n FROM c2 GROUP BY t")
def slice_totals(s, d):
    return w2(s, d).groupBy("t").agg(F.sum("n").alias("n"))


@query("SELECT CAST(hour(ts) AS INT) AS t, count(*) AS n FROM events GROUP BY ALL")
def hour_slices(s, d):
    from density_release.domain import HourOfDay, time_slice

    return table(s, d, "events").select(time_slice("ts", HourOfDay()).alias("t")).groupBy("t").agg(F.count("*").alias("n"))


@query("SELECT CAST(x_u * 16 // 1000000 AS INT) AS i, CAST(y_u * 16 // 1000000 AS INT) AS j, count(DISTINCT uid) AS users FROM w2 WHERE t BETWEEN 0 AND 23 GROUP BY ALL")
def distinct_users_per_cell(s, d):
    return histogram.snap(views.events_mobility(s, d), DOM).groupBy("i", "j").agg(F.count_distinct("uid").alias("users"))


@query()
def sketched_users_per_cell(s, d):
    """The same by a HyperLogLog sketch, which merges without the distinct expansion."""
    return histogram.snap(views.events_mobility(s, d), DOM).groupBy("i", "j").agg(F.hll_sketch_estimate(F.hll_sketch_agg("uid")).alias("users"), F.approx_count_distinct("uid").alias("approx_users"))


@query(f"SELECT t, {r6('count(*) / 256.0')} AS share FROM c2 GROUP BY t")
def occupied_share(s, d):
    return rounded(w2(s, d).groupBy("t").agg((F.count("*") / F.lit(256.0)).alias("share")), "share")


# Bounding ---------------------------------------------------------------------------------------------------------------


@query("SELECT uid, rid, t FROM w2 QUALIFY row_number() OVER (PARTITION BY uid ORDER BY t, rid) <= 9")
def bound_earliest_k9(s, d):
    return bounding.bound_contributions(views.events_mobility(s, d), 9, how="earliest").select("uid", "rid", "t")


@query("SELECT uid, rid, t FROM w2 QUALIFY row_number() OVER (PARTITION BY uid ORDER BY (rid * 48271 + 7932) % 2147483647, rid) <= 9")
def bound_hash_k9(s, d):
    return bounding.bound_contributions(views.events_mobility(s, d), 9, order=bounding.modular_order(1)).select("uid", "rid", "t")


@query("SELECT uid, least(9, count(*)) AS n FROM w2 GROUP BY uid")
def bound_sampled_k9(s, d):
    """Production order, a keyed 64-bit digest: which rows are kept is a sample, how many is not."""
    return bounding.bound_contributions(views.events_mobility(s, d), 9, seed=1).groupBy("uid").agg(F.count("*").alias("n"))


@query("SELECT uid, least(9, count(*)) AS n FROM (SELECT DISTINCT uid, t, x_u * 16 // 1000000 AS i, y_u * 16 // 1000000 AS j FROM w2 WHERE t BETWEEN 0 AND 23) GROUP BY uid")
def distinct_cell_bound(s, d):
    return bounding.bound_contributions(histogram.snap(views.events_mobility(s, d), DOM), 9, how="distinct_cell").groupBy("uid").agg(F.count("*").alias("n"))


@query("SELECT max(n) AS max_n, count(*) AS users FROM (SELECT uid, count(*) AS n FROM w3 GROUP BY uid)")
def max_contribution(s, d):
    return bounding.max_contribution(views.ship_months(s, d))


@query("SELECT t, CAST(x_u * 25 // 1000000 AS INT) AS i, CAST(y_u * 25 // 1000000 AS INT) AS j, count(*) AS n FROM (SELECT * FROM w3 QUALIFY row_number() OVER (PARTITION BY uid ORDER BY (rid * 48271 + 13) % 2147483647, rid, t, x_u, y_u) <= 9) GROUP BY ALL")
def bounded_cells_w3(s, d):
    order = [*bounding.modular_order(0), F.col("t"), F.col("x_u"), F.col("y_u")]
    return histogram.cells_of(bounding.bound_contributions(views.ship_months(s, d), 9, order=order), views.domain_of("w3", 25))


# Transform --------------------------------------------------------------------------------------------------------------


_ROWS10 = f"(SELECT i AS p, CAST(sum(n) AS BIGINT) AS n FROM ({o.cells('w1', 10)}) GROUP BY i)"


def rows10(s, d):
    """Reports of W1 at each position of its first axis."""
    return histogram.cells_of(views.events_plane(s, d), views.domain_of("w1", 10)).groupBy(F.col("i").alias("p")).agg(F.sum("n").alias("n"))


@query(f"SELECT p, f, {r6('c')} AS c, n FROM b10 JOIN {_ROWS10} USING (p)")
def basis_h10(s, d):
    """Basis rows at the positions that hold reports, with how many."""
    return rounded(spectrum.basis_df(s, 10).join(rows10(s, d), "p").select("p", "f", "c", "n"), "c")


@query(f"SELECT t, j, b1.f AS u, {r6('sum(n * c)')} AS x FROM c2 JOIN b16 b1 ON i = p GROUP BY ALL")
def dct_rows(s, d):
    cells = w2(s, d).select("t", "i", "j", F.col("n").cast("double").alias("n"))
    return rounded(spectrum.dct1(cells, ["t", "j"], "i", "n", H, "u"), "x")


ORACLES["dct2_w1"] = with_ctes(f"SELECT t, u, b2.f AS v, {r6('sum(x * b2.c)')} AS theta FROM (SELECT t, j, b1.f AS u, sum(n * b1.c) AS x FROM (SELECT t, CAST(x_u * 10 // 1000000 AS INT) AS i, CAST(y_u * 10 // 1000000 AS INT) AS j, count(*) AS n FROM w1 WHERE t BETWEEN 0 AND 23 GROUP BY ALL) JOIN b10 b1 ON i = b1.p GROUP BY ALL) JOIN b10 b2 ON j = b2.p GROUP BY ALL")


@query()
def dct2_w1(s, d):
    dom = views.domain_of("w1", 10)
    return rounded(spectrum.dct2_rel(histogram.cells_of(views.events_plane(s, d), dom), dom), "theta")


ORACLES["dct2_blocks"] = with_ctes(f"SELECT t, u, v, {r6('coalesce(theta, 0)')} AS theta FROM f16 LEFT JOIN theta USING (t, u, v)")


@query()
def dct2_blocks(s, d):
    """The fast path, equal to the relational one."""
    out = histogram.from_frames(spectrum.dct2_blocks(w2(s, d), DOM), DOM, "theta").withColumnRenamed("i", "u").withColumnRenamed("j", "v")
    return rounded(out, "theta")


@query("SELECT t, i, j, CAST(n AS DOUBLE) AS y FROM dense2")
def idct2_roundtrip(s, d):
    out = histogram.from_frames(spectrum.idct2_blocks(spectrum.dct2_blocks(w2(s, d), DOM), DOM), DOM)
    return rounded(out, "y").withColumn("y", F.col("y") + F.lit(0.0))


@query(f"SELECT {r6('CAST((SELECT sum(n * n) FROM c2) AS DOUBLE)')} AS cells_energy, {r6('(SELECT sum(theta * theta) FROM theta)')} AS band_energy")
def parseval(s, d):
    a = spectrum.energy(w2(s, d), "n").withColumnRenamed("energy", "cells_energy")
    b = spectrum.energy(spectrum.dct2_rel(w2(s, d), DOM), "theta").withColumnRenamed("energy", "band_energy")
    return rounded(a.join(b), "cells_energy", "band_energy")


@query(f"SELECT p, n, {r6('sum(c * c)')} AS s FROM b16 JOIN (SELECT i AS p, CAST(sum(n) AS BIGINT) AS n FROM c2 GROUP BY i) USING (p) WHERE f < 5 GROUP BY p, n")
def leverage_u5(s, d):
    """Leverage of the positions that hold reports, with how many."""
    rows = w2(s, d).groupBy(F.col("i").alias("p")).agg(F.sum("n").alias("n"))
    return rounded(spectrum.basis_df(s, H).where("f < 5").join(rows, "p").groupBy("p", "n").agg(F.sum(F.col("c") * F.col("c")).alias("s")), "s")


@query(f"SELECT t, i, j, n, {r6('a.s * c.s')} AS w FROM c2 JOIN (SELECT p, sum(c * c) AS s FROM b16 WHERE f < 5 GROUP BY p) a ON i = a.p JOIN (SELECT p, sum(c * c) AS s FROM b16 WHERE f < 7 GROUP BY p) c ON j = c.p")
def cell_leverage(s, d):
    """Leverage of the cells that hold reports."""
    lev = lambda k: spectrum.basis_df(s, H).where(F.col("f") < k).groupBy("p").agg(F.sum(F.col("c") * F.col("c")).alias("s"))
    a, b = lev(5).select(F.col("p").alias("i"), F.col("s").alias("a")), lev(7).select(F.col("p").alias("j"), F.col("s").alias("b"))
    cells = w2(s, d).join(F.broadcast(a), "i").join(F.broadcast(b), "j")
    return rounded(cells.select("t", "i", "j", "n", (F.col("a") * F.col("b")).alias("w")), "w")


@query(f"SELECT k, {r6('sqrt(max(s) * max(s))')} AS sens, {r6('max(seen)')} AS seen FROM (SELECT k, p, sum(c * c) AS s FROM b16, range(1, 17) r(k) WHERE f < k GROUP BY ALL) JOIN (SELECT k, sqrt(max(x.s * y.s)) AS seen FROM (SELECT DISTINCT i, j FROM c2) q JOIN (SELECT k, p, sum(c * c) AS s FROM b16, range(1, 17) r(k) WHERE f < k GROUP BY ALL) x ON q.i = x.p JOIN (SELECT k, p, sum(c * c) AS s FROM b16, range(1, 17) r(k) WHERE f < k GROUP BY ALL) y USING (k) WHERE q.j = y.p GROUP BY k) USING (k) GROUP BY k")
def band_sensitivity(s, d):
    """Public sensitivity of each square band, and the largest change by a report at a place where there is one."""
    bands = s.createDataFrame([(k, round(sensitivity_event(H, H, k, k), 6)) for k in range(1, H + 1)], "k long, sens double")
    lengths = spectrum.basis_df(s, H).join(bands.select("k"), F.col("f") < F.col("k")).groupBy("k", "p").agg(F.sum(F.col("c") * F.col("c")).alias("s"))
    x, y = lengths.select("k", F.col("p").alias("i"), F.col("s").alias("x")), lengths.select("k", F.col("p").alias("j"), F.col("s").alias("y"))
    seen = w2(s, d).select("i", "j").distinct().join(F.broadcast(x), "i").join(F.broadcast(y), ["k", "j"]).groupBy("k").agg(F.sqrt(F.max(F.col("x") * F.col("y"))).alias("seen"))
    return rounded(bands.join(seen, "k"), "seen")


@query(f"SELECT u, v, {r6('sum(sum(e)) OVER (PARTITION BY v ORDER BY u) / (SELECT sum(theta * theta) FROM theta)')} AS share FROM (SELECT u, v, sum(e) OVER (PARTITION BY u ORDER BY v) AS e FROM (SELECT u, v, sum(theta * theta) AS e FROM theta GROUP BY ALL)) GROUP BY u, v")
def energy_share(s, d):
    return rounded(spectrum.energy_share(spectrum.dct2_rel(w2(s, d), DOM)), "share")


@query(f"SELECT t, {r6('c / pairs / (v / cells)')} AS autocorr FROM (SELECT z.t, sum(z.z * y.z) AS c, count(*) AS pairs FROM (SELECT t, i, j, n - avg(n) OVER (PARTITION BY t) AS z FROM dense2) z JOIN (SELECT t, i - 1 AS i, j, z FROM (SELECT t, i, j, n - avg(n) OVER (PARTITION BY t) AS z FROM dense2) UNION ALL SELECT t, i, j - 1, z FROM (SELECT t, i, j, n - avg(n) OVER (PARTITION BY t) AS z FROM dense2)) y ON z.t = y.t AND z.i = y.i AND z.j = y.j GROUP BY z.t) JOIN (SELECT t, sum(z * z) AS v, count(*) AS cells FROM (SELECT t, n - avg(n) OVER (PARTITION BY t) AS z FROM dense2) GROUP BY t) USING (t)")
def spatial_autocorr(s, d):
    return rounded(spectrum.spatial_autocorr(dense2(s, d), DOM), "autocorr")


@query(f"SELECT {r6('corr(a.n, b.n)')} AS corr FROM dense2 a JOIN dense2 b USING (i, j) WHERE a.t = 0 AND b.t = 12")
def slice_corr(s, d):
    return rounded(spectrum.slice_corr(dense2(s, d), 0, 12), "corr")


# Privacy ----------------------------------------------------------------------------------------------------------------


@query(f"SELECT CAST(e AS DOUBLE) AS eps, CAST(k AS INT) AS k, {r6('sqrt(2 * ln(125000.0)) * k / e')} AS sigma, CAST(sum(least(k, n)) AS BIGINT) AS kept FROM (VALUES (0.5), (1.0), (2.0), (3.0)) a(e), (VALUES (1), (3), (9), (15), (21)) b(k), (SELECT uid, count(*) AS n FROM w2 GROUP BY uid) GROUP BY e, k")
def sigma_grid(s, d):
    """Noise scales by budget and user bound, with the reports that the bound keeps."""
    rows = [(e, k, round(gaussian_sigma(e, DELTA, sensitivity_user(k, H, H)), 6)) for e in (0.5, 1.0, 2.0, 3.0) for k in (1, 3, 9, 15, 21)]
    settings = s.createDataFrame(rows, "eps double, k int, sigma double")
    users = views.events_mobility(s, d).groupBy("uid").agg(F.count("*").alias("n")).groupBy("n").agg(F.count("*").alias("users"))
    return users.join(F.broadcast(settings)).groupBy("eps", "k", "sigma").agg(F.sum(F.least(F.col("k").cast("long"), F.col("n")) * F.col("users")).alias("kept"))


@query(f"SELECT t, i, j, n, {r6(o.sql_gaussian(SEED, 't', 'i', 'j'))} AS z FROM c2")
def keyed_noise(s, d):
    """The keyed draw of each cell that holds reports."""
    return rounded(w2(s, d).withColumn("z", keyed_gaussian(SEED, "t", "i", "j")), "z")


def _grid_uv(s) -> DataFrame:
    return histogram.grid(s, DOM).select("t", F.col("i").alias("u"), F.col("j").alias("v"))


def sql_noisy(s: SparkSession, d: str) -> DataFrame:
    """Noisy coefficients of the relational twin."""
    coef = _grid_uv(s).join(spectrum.dct2_rel(w2(s, d), DOM), ["t", "u", "v"], "left")
    return coef.select("t", "u", "v", (F.coalesce("theta", F.lit(0.0)) + F.lit(SIGMA) * keyed_gaussian(SEED)).alias("theta"))


def sql_cellnoise(s: SparkSession, d: str) -> DataFrame:
    return dense2(s, d).select("t", "i", "j", (F.col("n") + F.lit(SIGMA) * keyed_gaussian(SEED + 3, "t", "i", "j")).alias("y"))


@query(f"SELECT t, i, j, {r6('y')} AS y FROM cellnoise")
def cellwise_noisy(s, d):
    return rounded(sql_cellnoise(s, d), "y")


@query(f"SELECT t, u, v, {r6('theta')} AS theta FROM noisy")
def noisy_spectrum(s, d):
    """The release's own frames under test draws."""
    frames = pipeline.noisy_spectrum(w2(s, d), DOM, PRIVACY, SIGMA, "oracle")
    return rounded(histogram.from_frames(frames, DOM, "theta").select("t", F.col("i").alias("u"), F.col("j").alias("v"), "theta"), "theta")


@query(f"SELECT CAST(k AS INT) AS k, {r6(f'k * k * CAST({SIGMA**2!r} AS DOUBLE)')} AS energy, {r6('sum(theta * theta) / (SELECT sum(theta * theta) FROM theta)')} AS share FROM range(1, 17) a(k) JOIN theta ON u < k AND v < k GROUP BY k")
def expected_energy(s, d):
    """Expected noise energy of each square band, with the share of the reports' energy inside it."""
    at = spectrum.energy_share(spectrum.dct2_rel(w2(s, d), DOM)).where("u = v").select((F.col("u") + 1).cast("int").alias("k"), "share")
    return rounded(at.select("k", (F.col("k").cast("long") * F.col("k") * F.lit(SIGMA**2)).alias("energy"), "share"), "energy", "share")


# Selection --------------------------------------------------------------------------------------------------------------


def spec2(s, d):
    return selection.with_p(selection.band_energy(sql_noisy(s, d), SIGMA), T)


def sel2(s, d, q=Q_BH, **k):
    return selection.bh_select(spec2(s, d), q, M, **k)


@query(f"SELECT u, v, {r6('energy')} AS energy FROM spec")
def band_energy(s, d):
    return rounded(selection.band_energy(sql_noisy(s, d), SIGMA), "energy")


@query(f"SELECT u, v, {r6('p')} AS p FROM pv")
def chi2_pvalues(s, d):
    return rounded(spec2(s, d).select("u", "v", "p"), "p")


@query(f"SELECT count(*) AS r, {r6('max(p) * 1000')} AS cut_x1000 FROM selw")
def bh_threshold(s, d):
    return rounded(sel2(s, d, Q_WIDE).agg(F.count("*").alias("r"), (F.max("p") * 1000).alias("cut_x1000")), "cut_x1000")


@query("SELECT u, v FROM sel")
def bh_selected(s, d):
    return sel2(s, d).select("u", "v")


@query("SELECT u, v FROM selw")
def bh_fixpoint_selected(s, d):
    return sel2(s, d, Q_WIDE, how="fixpoint").select("u", "v")


@query(f"SELECT u, v FROM ranked WHERE p <= (SELECT max(p) FROM ranked WHERE p <= r * {Q_WIDE / selection.harmonic(M) / M!r})")
def by_selected(s, d):
    return sel2(s, d, Q_WIDE, dependence="arbitrary").select("u", "v")


@query(f"SELECT u, v FROM pv WHERE p <= {Q_WIDE / M!r}")
def bonferroni_selected(s, d):
    return selection.bonferroni_select(spec2(s, d), Q_WIDE, M).select("u", "v")


@query(f"SELECT u, v FROM ranked WHERE r < (SELECT coalesce(min(r), {M + 1}) FROM ranked WHERE p > CAST({Q_WIDE} AS DOUBLE) / ({M + 1} - r))")
def holm_selected(s, d):
    return selection.holm_select(spec2(s, d), Q_WIDE, M).select("u", "v")


@query('SELECT bu AS band_u, bv AS band_v, R AS r FROM hull')
def hull_band(s, d):
    return selection.hull(sel2(s, d)).select(F.col("U").alias("band_u"), F.col("V").alias("band_v"), F.col("R").alias("r"))


@query("SELECT CAST(ceil(quantile_cont(u, 0.95) + 1 - 1e-9) AS INT) AS band_u, CAST(ceil(quantile_cont(v, 0.95) + 1 - 1e-9) AS INT) AS band_v, count(*) AS r FROM selw")
def robust_hull_band(s, d):
    return selection.robust_hull(sel2(s, d, Q_WIDE), 0.05).select(F.col("U").alias("band_u"), F.col("V").alias("band_v"), F.col("R").alias("r"))


def trunc2(s, d):
    """Coefficients inside the selected band, the band found in the same plan."""
    h = selection.hull(sel2(s, d)).select(F.col("U").alias("band_u"), F.col("V").alias("band_v"))
    return sql_noisy(s, d).join(F.broadcast(h)).where((F.col("u") < F.col("band_u")) & (F.col("v") < F.col("band_v"))).select("t", "u", "v", "theta")


@query(f"SELECT t, u, v, {r6('theta')} AS theta FROM trunc")
def truncated_coef(s, d):
    return rounded(trunc2(s, d), "theta")


@query(f"SELECT t, u, v, {r6('theta')} AS theta FROM noisy SEMI JOIN sel USING (u, v)")
def mask_coef(s, d):
    return rounded(selection.mask_coef(sql_noisy(s, d), sel2(s, d)).select("t", "u", "v", "theta"), "theta")


def rec2(s, d):
    return spectrum.idct2_rel(trunc2(s, d), DOM)


@query(f"SELECT t, i, j, {r6('y')} AS y FROM rec")
def reconstructed(s, d):
    return rounded(rec2(s, d), "y")


# Denoiser ---------------------------------------------------------------------------------------------------------------


def _band(s, d) -> Band:
    row = selection.hull(sel2(s, d)).first()
    return Band(H, H, int(row["U"]), int(row["V"]), SIGMA)


def _matrix(s: SparkSession, x, names: str = "i, j, w") -> DataFrame:
    return s.createDataFrame([(int(a), int(b), float(x[a, b])) for a in range(x.shape[0]) for b in range(x.shape[1])], f"{names.split(',')[0]} int, {names.split(',')[1]} int, {names.split(',')[2]} double")


@query(f"SELECT i, j, {r6('weight')} AS w FROM wmap")
def weight_map(s, d):
    return rounded(_matrix(s, _band(s, d).precision_weights()), "w")


@query(f"SELECT {r6('(SELECT 4 * sum(weight * w) FROM wmap) * ' + repr(SIGMA**2))} AS weighted, {r6(f'(SELECT 4 * CAST({SIGMA**2!r} AS DOUBLE) * bu * bv FROM hull)')} AS plain")
def control_mean(s, d):
    b = _band(s, d)
    return rounded(s.createDataFrame([(b.control_mean(1.0, b.precision_weights()), b.control_mean(1.0))], "weighted double, plain double"), "weighted", "plain")


@query(
    f"SELECT {r6('sum(m.weight * px.x * px.x * n.weight * py.x * py.x)')} AS trace2 FROM wmap m JOIN (SELECT a.p, b.p AS p2, sum(a.c * b.c) AS x FROM b16 a JOIN b16 b ON a.f = b.f, hull h WHERE a.f < h.bu GROUP BY ALL) px ON m.i = px.p JOIN (SELECT a.p, b.p AS p2, sum(a.c * b.c) AS x FROM b16 a JOIN b16 b ON a.f = b.f, hull h WHERE a.f < h.bv GROUP BY ALL) py ON m.j = py.p JOIN wmap n ON n.i = px.p2 AND n.j = py.p2"
)
def factor_trace2(s, d):
    b = _band(s, d)
    return rounded(s.createDataFrame([(b.control_variance(1.0, b.precision_weights()) / (32 * SIGMA**4),)], "trace2 double"), "trace2")


def pairs2(s, d, shift: int = 1):
    z = trunc2(s, d).withColumn("z", keyed_gaussian(SEED + shift))
    return z.withColumn("plus", F.col("theta") + F.lit(SIGMA) * F.col("z")).withColumn("minus", F.col("theta") - F.lit(SIGMA) * F.col("z"))


def stage2(s, d, **k) -> pipeline.SpectralRelease:
    """The spectral release of the mobility view at 16 x 16 cells under test draws."""
    rule = k.pop("rule", selection.BandRule("hull", Q_BH))
    return pipeline.release_spectrum(views.events_mobility(s, d), DOM, k.pop("privacy", PRIVACY), rule, ledger=Ledger.for_evaluation(), **k)


def _trainer(stage: pipeline.SpectralRelease, objective: str) -> Trainer:
    return Trainer(stage.band, TrainSpec(objective=objective, seed=test_secret(SEED)), T)


@query(f"SELECT t, u, v, {r6('plus')} AS plus, {r6('minus')} AS minus FROM pairs")
def recorrupted_pair(s, d):
    """Pairs as the trainer draws them for its first epoch."""
    stage = stage2(s, d)
    trainer, band = _trainer(stage, "cv"), stage.band

    def both(t, body):
        block = body.reshape(H, H)[: band.U, : band.V]
        return [x for x in recorrupt(block, trainer.draw(0, t, "a"), 1.0, band.sigma)]

    flat = histogram.map_frames(stage.frames, both).select("t", F.posexplode("body").alias("at", "x"))
    k = F.lit(band.K)
    rows = flat.groupBy("t", (F.col("at") % k).alias("place")).agg(F.max(F.when(F.col("at") < k, F.col("x"))).alias("plus"), F.max(F.when(F.col("at") >= k, F.col("x"))).alias("minus"))
    return rounded(rows.select("t", F.expr(f"cast(place div {band.V} AS INT)").alias("u"), F.expr(f"cast(place % {band.V} AS INT)").alias("v"), "plus", "minus"), "plus", "minus")


def _losses(s, d, objective: str) -> DataFrame:
    """Loss and control of each slice, from the trainer, with a gain of one half."""
    stage = stage2(s, d)
    trainer, band = _trainer(stage, objective), stage.band

    def losses(t, body):
        z = trainer.draw(0, t, "a")
        return [trainer.loss_and_gradient(trainer.model.start(), body.reshape(H, H)[: band.U, : band.V], z, gradient=False)[0], band.control(z, 1.0, trainer.weights)]

    return histogram.map_frames(stage.frames, losses).select("t", F.col("body")[0].alias("loss"), F.col("body")[1].alias("control"))


@query(f"SELECT t, {r6('loss')} AS loss, {r6('control')} AS control FROM frame_loss")
def plain_loss(s, d):
    return rounded(_losses(s, d, "cv"), "loss", "control")


ORACLES["weighted_loss"] = with_ctes(
    f"SELECT t, {r6('sum(weight * y * y)')} AS loss FROM (SELECT t, i, b2.p AS j, sum(x * b2.c) AS y FROM (SELECT t, v, b1.p AS i, sum((0.5 * plus - minus) * b1.c) AS x FROM pairs JOIN b16 b1 ON u = b1.f GROUP BY ALL) JOIN b16 b2 ON v = b2.f GROUP BY ALL) JOIN wmap USING (i, j) GROUP BY t"
)


@query()
def weighted_loss(s, d):
    return rounded(_losses(s, d, "cv_weighted").select("t", "loss"), "loss")


@query(f"SELECT {r6('covar_samp(loss, control) / var_samp(control)')} AS lam, {r6('corr(loss, control)')} AS rho FROM frame_loss")
def cv_lambda(s, d):
    return rounded(_losses(s, d, "cv").agg((F.covar_samp("loss", "control") / F.var_samp("control")).alias("lam"), F.corr("loss", "control").alias("rho")), "lam", "rho")


def gain2(s, d):
    y2, v = F.avg(F.col("theta") * F.col("theta")), F.lit(SIGMA**2)
    return trunc2(s, d).groupBy("u", "v").agg(F.least(F.lit(1.0), F.greatest(F.lit(0.0), (y2 - v) / (y2 + v))).alias("gain"))


@query(f"SELECT u, v, {r6('gain')} AS gain FROM gain")
def spectral_gain_optimum(s, d):
    return rounded(gain2(s, d), "gain")


@query(f"SELECT t, i, j, {r6('y')} AS y FROM cleaned")
def gain_denoised(s, d):
    """The whole method with the plain loss's best gain, from records to released cells."""
    made = pipeline.release_full(views.events_mobility(s, d), DOM, PRIVACY, selection.BandRule("hull", Q_BH), TrainSpec(objective="closed_form"), ledger=Ledger.for_evaluation())
    return rounded(made.cells, "y")


_ONE_STEP = TrainSpec(objective="cv", lam="fixed", lam_fixed=0.5, epochs=1, seed=test_secret(SEED))


@query(o.first_step(f"SELECT {r6('loss')} AS loss, {r6('cv_loss')} AS cv_loss, {r6('g2')} AS grad2, {r6('vv')} AS v, {r6('1000 * eta')} AS eta_x1000 FROM st"))
def training_step(s, d):
    """What the trainer writes down for its first step: loss, controlled loss, squared gradient, variance proxy, step size."""
    stage = stage2(s, d)
    row = train(stage.frames, stage.band, _ONE_STEP, T).history[0]
    out = s.createDataFrame([(row["loss"], row["cv_loss"], row["grad2"], row["v"], 1000 * row["eta"])], "loss double, cv_loss double, grad2 double, v double, eta_x1000 double")
    return rounded(out, *out.columns)


def _under_test_draws(spec: TrainSpec):
    return lambda s, d: rounded(pipeline.release_full(views.events_mobility(s, d), DOM, PRIVACY, selection.BandRule("hull", Q_BH), spec, ledger=Ledger.for_evaluation()).cells, "y")


_SHRUNK = f"tr2 AS (SELECT t, u, v, theta * greatest(0.0, 1 - CAST({SIGMA**2!r} AS DOUBLE) / avg(theta * theta) OVER (PARTITION BY u, v)) AS theta FROM tr), ot2 AS ({o.idct2('tr2', 'b16')}) SELECT t, i, j, {r6('y')} AS y FROM ot2"
for _n, _s, _sql in (("trained_identity", TrainSpec(model="identity", objective="plain"), o.release(o.CELLS)), ("trained_score", TrainSpec(objective="score"), o.release(f", {_SHRUNK}"))):
    QUERIES[_n], ORACLES[_n] = _under_test_draws(_s), with_ctes(_sql)


@query(o.first_step(o.CELLS))
def trained_one_step(s, d):
    """Cells denoised by the gains after one step."""
    made = pipeline.release_full(views.events_mobility(s, d), DOM, PRIVACY, selection.BandRule("hull", Q_BH), _ONE_STEP, ledger=Ledger.for_evaluation())
    return rounded(made.cells, "y")


def _trained(model: str, objective: str = "cv_weighted", **k):
    return lambda s, d: pipeline.release_full(views.events_mobility(s, d), views.domain_of("w2", 32), Privacy(EPS), selection.BandRule("hull", Q_BH), TrainSpec(model=model, objective=objective, epochs=20, **k), ledger=Ledger.for_evaluation()).cells


for _n, _m, _o in (("trained_gain", "gain", "cv_weighted"), ("trained_radial", "radial", "cv_weighted"), ("trained_conv", "conv", "cv_weighted"), ("trained_plain_r2r", "gain", "plain_r2r"), ("trained_unweighted", "gain", "cv"), ("trained_no_control", "gain", "weighted")):
    QUERIES[_n] = _trained(_m, _o)
QUERIES["trained_fixed_step"] = _trained("gain", step="fixed", rate=1e-4)
QUERIES["trained_plain_polyak"] = _trained("gain", step="polyak")
for _n, _k in {"trained_lambda_fixed": {"lam": "fixed", "lam_fixed": 0.5}, "trained_lambda_running": {"lam": "running"}, "trained_lambda_exact": {"lam": "exact_var"}, "trained_through_lambda": {"cv_gradient": "through_lambda"}, "trained_alpha_half": {"alpha": 0.5}}.items():
    QUERIES[_n] = _trained("gain", **_k)
QUERIES["trained_distributed"] = lambda s, d: pipeline.release_full(views.events_mobility(s, d), DOM, Privacy(EPS), None, TrainSpec(epochs=3, lane="distributed"), ledger=Ledger.for_evaluation()).cells


def _released(stage: pipeline.SpectralRelease) -> DataFrame:
    return rounded(pipeline.reconstruct(stage), "y")


def _band_release(band: str, privacy: Privacy = PRIVACY, **k):
    return lambda s, d: _released(stage2(s, d, privacy=privacy, rule=selection.BandRule(band, Q_WIDE, **k)))


_ANALYTIC = Privacy(EPS, DELTA, calibration="analytic", secret=PRIVACY.secret)
_FIXED_SIGMA = gaussian_sigma(EPS, DELTA, sensitivity_event(H, H, 8, 8))
_WIDE = o.bh(Q_WIDE)
for _n, _q, _sql in (
    ("release_hull", _band_release("hull"), o.release(o.CELLS, select=_WIDE)),
    ("release_by", _band_release("hull", dependence="arbitrary"), o.release(o.CELLS, select=o.bh(Q_WIDE / selection.harmonic(M)))),
    ("release_bonferroni", _band_release("hull", correction="bonferroni"), o.release(o.CELLS, select=f"p <= {Q_WIDE / M!r}")),
    ("release_holm", _band_release("hull", correction="holm"), o.release(o.CELLS, select=f"r < (SELECT coalesce(min(r), {M + 1}) FROM rk WHERE p > CAST({Q_WIDE} AS DOUBLE) / ({M + 1} - r))")),
    ("release_analytic", _band_release("hull", _ANALYTIC), o.release(o.CELLS, gaussian_sigma(EPS, DELTA, 1.0, "analytic"), _WIDE)),
    ("release_mask", _band_release("mask"), o.release(o.CELLS, select=_WIDE, keep="mask")),
    ("release_robust_hull", _band_release("robust_hull"), o.release(o.CELLS, select=_WIDE, band=o.ROBUST)),
    ("release_full", _band_release("full"), o.release(o.CELLS, keep="true")),
    ("release_fixed", lambda s, d: _released(stage2(s, d, rule=selection.BandRule("fixed", U=8, V=8))), o.release(o.CELLS, _FIXED_SIGMA, keep="u < 8 AND v < 8")),
    ("release_laplace", _band_release("hull", Privacy(EPS, noise="laplace", secret=PRIVACY.secret)), o.release(o.CELLS, 16.0, _WIDE, noise="laplace")),
):
    QUERIES[_n], ORACLES[_n] = _q, with_ctes(_sql)

_USER = Privacy(3.0, adjacency="user", k=9, secret=PRIVACY.secret)
_BOUNDED = "(SELECT t, CAST(x_u * 16 // 1000000 AS INT) AS i, CAST(y_u * 16 // 1000000 AS INT) AS j, count(*) AS n FROM (SELECT * FROM w2 WHERE t BETWEEN 0 AND 23 QUALIFY row_number() OVER (PARTITION BY uid ORDER BY t, rid) <= 9) GROUP BY ALL)"


@query(o.release(o.CELLS, gaussian_sigma(3.0, DELTA, 9.0), o.bh(Q_BH), coef=f"({o.dct2(_BOUNDED, 'b16')})"))
def release_user_k9(s, d):
    """User level from records to cells: the first nine reports of each user, nine times the scale."""
    return _released(stage2(s, d, privacy=_USER, how="earliest"))


@query()
def release_user_distinct(s, d):
    """User level with one report for each user and cell: the root of k times the scale."""
    return _released(stage2(s, d, privacy=Privacy(3.0, adjacency="user", k=9, distinct_cells=True, secret=PRIVACY.secret)))


def flagship(s: SparkSession, d: str) -> DataFrame:
    """The full method on the mobility view at 32 x 32 cells."""
    return pipeline.release_full(views.events_mobility(s, d), views.domain_of("w2", 32), Privacy(EPS), ledger=Ledger.for_evaluation()).cells


QUERIES["full_method_w2"] = flagship

# Baselines --------------------------------------------------------------------------------------------------------------

_SMALL = views.domain_of("w2", H)


def _baseline(name: str, privacy: Privacy = PRIVACY, **k):
    return lambda s, d: rounded(releases.release_baseline(name, w2(s, d), _SMALL, privacy, ledger=Ledger.for_evaluation(), **k), "y")


_FRESH, _LAPLACE = Privacy(EPS), Privacy(EPS, noise="laplace", secret=PRIVACY.secret)
for _n, _m, _k in (
    ("ahp_clusters", "sorted_clusters", {}), ("mwem_release", "multiplicative_weights", {}), ("mwem_marginals", "multiplicative_weights", {"family": "marginals"}), ("mwem_cells", "multiplicative_weights", {"family": "cells"}), ("mwem_random_boxes", "multiplicative_weights", {"family": "random"}),
    ("codebook_release", "codebook", {}), ("bayes_learned", "bayes_network", {"learn": True}), ("bayes_degree2", "bayes_network", {"learn": True, "degree": 2}), ("bayes_sampled", "bayes_network", {"output": "sample"}),
):
    QUERIES[_n] = _baseline(_m, _FRESH, **_k)
QUERIES["bayes_laplace"] = _baseline("bayes_network", Privacy(EPS, noise="laplace"))
for _n, _q, _sql in (
    ("cellwise_frames", _baseline("cellwise"), f"SELECT t, i, j, {r6(f'n + CAST({o.sigma_for_rho(o.RHO)!r} AS DOUBLE) * {o.sql_gaussian(SEED, 't', 'i', 'j')}')} AS y FROM dense2"),
    ("cellwise_laplace", _baseline("cellwise", _LAPLACE), f"SELECT t, i, j, {r6(f'n + {o.sql_laplace(SEED, 't', 'i', 'j')}')} AS y FROM dense2"),
    ("ug_frames", _baseline("uniform_grid"), o.uniform_grid()), ("ug_laplace", _baseline("uniform_grid", _LAPLACE), o.uniform_grid("laplace")), ("ag_frames", _baseline("adaptive_grid"), o.adaptive_grid()),
    ("stripe_consistent", _baseline("striped_hierarchy", b=4), o.stripes("i", "j", "t", "i", 4)), ("stripe_columns", _baseline("striped_hierarchy", b=4, stripe_axis="column"), o.stripes("j", "i", "t", "j", 4)),
    ("stripe_time", _baseline("striped_hierarchy", b=5, stripe_axis="time"), o.stripes("j", "t", "i", "j", 5)), ("bayes_frames", _baseline("bayes_network"), o.bayes_chain()),
):
    QUERIES[_n], ORACLES[_n] = _q, with_ctes(_sql)
QUERIES["codebook_user"] = lambda s, d: releases.release_codebook_user(views.events_mobility(s, d), _SMALL, Privacy(3.0, adjacency="user", k=9), 9, ledger=Ledger.for_evaluation())
#: Public dictionaries of the cube, fixed before the data.
CUBE = {"lang": ["de", "en", "es", "fr"], "source": [f"src{k}" for k in range(20)], "bucket": list(range(20))}
QUERIES["bayes_categorical"] = lambda s, d: releases.release_categorical(views.doc_hist(s, d).groupBy("lang", "source", "bucket").agg(F.count("*").alias("n")), CUBE, Privacy(EPS), ledger=Ledger.for_evaluation())


@query("SELECT lang, bucket, count(*) AS n FROM w6 GROUP BY ALL")
def bayes_marginals(s, d):
    return releases.marginals(views.doc_hist(s, d).groupBy("lang", "source", "bucket").agg(F.count("*").alias("n")), "lang", "bucket")


@query(f"SELECT {r6('sum(n / total * ln(n * total / (na * nb)))')} AS mi FROM (SELECT lang, bucket, CAST(count(*) AS DOUBLE) AS n FROM w6 GROUP BY ALL) JOIN (SELECT lang, CAST(count(*) AS DOUBLE) AS na FROM w6 GROUP BY ALL) USING (lang) JOIN (SELECT bucket, CAST(count(*) AS DOUBLE) AS nb FROM w6 GROUP BY ALL) USING (bucket), (SELECT CAST(count(*) AS DOUBLE) AS total FROM w6)")
def bayes_mutual_info(s, d):
    return rounded(releases.mutual_information(views.doc_hist(s, d).groupBy("lang", "source", "bucket").agg(F.count("*").alias("n")), "lang", "bucket"), "mi")


# Tasks ------------------------------------------------------------------------------------------------------------------


@query(f"SELECT {r6('avg(abs(c.y - d.n) / greatest(d.n, 1.0))')} AS re, count(*) AS n_queries FROM queries_ JOIN cellnoise c USING (t, i, j) JOIN dense2 d USING (t, i, j)")
def cell_count_re(s, d):
    return rounded(measures.relative_error(w2(s, d), sql_cellnoise(s, d), measures.sample_queries(s, DOM, 500, 1)), "re")


def _hotq(s):
    return measures.hotspot_queries(s, DOM, 200, 8.0, 2, 3)


@query(f"SELECT qid, {r6('d')} AS d, i, j, found FROM hot_true")
def hotspot_truth(s, d):
    return rounded(measures.hotspot(dense2(s, d), _hotq(s)), "d")


@query(f"SELECT {r6('avg(abs(a.d - b.d))')} AS mae, count(*) AS n_queries FROM hot_true a JOIN hot_made b USING (qid)")
def hotspot_mae(s, d):
    return rounded(measures.hotspot_mae(dense2(s, d), sql_cellnoise(s, d), _hotq(s)), "mae")


DOM3 = views.domain_of("w3", 25)


def dense3(s, d):
    return histogram.densify(histogram.cells_of(views.ship_months(s, d), DOM3), DOM3)


@query("SELECT i, j FROM season")
def seasonal_series(s, d):
    return measures.seasonal_series(measures.array_series(dense3(s, d))).select("i", "j")


@query("SELECT i, j, CAST(n AS DOUBLE) AS f, t - 21 AS step FROM (SELECT i, j, n, t + 3 AS t FROM dense3) WHERE t BETWEEN 21 AND 23")
def forecast_naive(s, d):
    f = measures.forecast(measures.array_series(dense3(s, d)))
    return f.select("i", "j", F.posexplode("f").alias("step", "f")).withColumn("step", F.col("step").cast("int"))


@query(f"SELECT {r6('avg(e)')} AS smape, count(*) AS n_queries FROM (SELECT i, j, avg(CASE WHEN a.n + b.n > 0 THEN abs(a.n - b.n) / ((a.n + b.n) / 2.0) ELSE 0.0 END) AS e FROM season JOIN dense3 a USING (i, j) JOIN (SELECT i, j, t + 3 AS t, n FROM dense3) b USING (i, j, t) WHERE t >= 21 GROUP BY i, j)")
def forecast_smape(s, d):
    x = dense3(s, d)
    return rounded(measures.forecast_smape(x, x.withColumnRenamed("n", "y")), "smape")


@query()
def forecast_hw(s, d):
    x = dense3(s, d)
    return measures.forecast_smape(x, x.withColumnRenamed("n", "y"), "holt_winters")


@query(f"SELECT {r6('sqrt(avg((y - n) * (y - n)))')} AS rmse, {r6('avg(abs(y - n))')} AS l1, {r6('max(abs(y - n))')} AS max_error, {r6('sum((y - n) * (y - n))')} AS noise_energy, {r6('sum(y * n) / sum(n * n)')} AS kept FROM dense2 JOIN rec USING (t, i, j)")
def field_rmse(s, d):
    return rounded(measures.field_error(w2(s, d), rec2(s, d), DOM), "rmse", "l1", "max_error", "noise_energy", "kept")


@query(f"SELECT {r6('(SELECT sqrt(avg((y - n) * (y - n))) FROM dense2 JOIN cellnoise USING (t, i, j)) / (SELECT sqrt(avg((y - n) * (y - n))) FROM dense2 JOIN cleaned USING (t, i, j))')} AS mean")
def improvement_ratio(s, d):
    err = lambda y, name: measures.field_error(w2(s, d), y, DOM).select(F.lit(name).alias("method"), F.lit("w2").alias("dataset"), F.lit("field").alias("task"), F.lit("rmse").alias("measure"), F.col("rmse").alias("value"))
    both = err(sql_cellnoise(s, d), "cellwise").unionByName(err(gain_cells(s, d), "full"))
    return rounded(measures.improvement_ratio(both, "full").select("mean"), "mean")


def gain_cells(s, d):
    coef = trunc2(s, d).join(F.broadcast(gain2(s, d)), ["u", "v"]).withColumn("theta", F.col("theta") * F.col("gain"))
    return spectrum.idct2_rel(coef.select("t", "u", "v", "theta"), DOM)


# Operators --------------------------------------------------------------------------------------------------------------


@query("SELECT t, i, j, n FROM c2 ORDER BY n DESC, t, i, j LIMIT 20")
def topk_cells(s, d):
    return w2(s, d).orderBy(F.desc("n"), "t", "i", "j").limit(20)


@query("SELECT t, i, j, n FROM c2 QUALIFY row_number() OVER (PARTITION BY t ORDER BY n DESC, i, j) <= 3")
def topk_per_slice(s, d):
    w = Window.partitionBy("t").orderBy(F.desc("n"), "i", "j")
    return w2(s, d).withColumn("r", F.row_number().over(w)).where("r <= 3").drop("r")


@query(f"SELECT t, i, j, CAST(rank() OVER w AS INT) AS rank, CAST(dense_rank() OVER w AS INT) AS dense, CAST(ntile(4) OVER w2_ AS INT) AS quarter, {r6('percent_rank() OVER w')} AS pr, {r6('cume_dist() OVER w')} AS cd FROM c2 WINDOW w AS (PARTITION BY t ORDER BY n DESC), w2_ AS (PARTITION BY t ORDER BY n DESC, i, j)")
def rank_cells(s, d):
    w, u = Window.partitionBy("t").orderBy(F.desc("n")), Window.partitionBy("t").orderBy(F.desc("n"), "i", "j")
    out = w2(s, d).select("t", "i", "j", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(u).alias("quarter"), F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd"))
    return rounded(out, "pr", "cd")


@query("SELECT t, i, j, CAST(sum(n) OVER (PARTITION BY t ORDER BY i, j ROWS UNBOUNDED PRECEDING) AS BIGINT) AS total FROM c2")
def running_total(s, d):
    return w2(s, d).select("t", "i", "j", F.sum("n").over(Window.partitionBy("t").orderBy("i", "j").rowsBetween(Window.unboundedPreceding, 0)).alias("total"))


@query(f"SELECT t, i, j, {r6('avg(n) OVER (PARTITION BY i, j ORDER BY t ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING)')} AS m FROM dense2")
def moving_mean_slices(s, d):
    return rounded(dense2(s, d).select("t", "i", "j", F.avg("n").over(Window.partitionBy("i", "j").orderBy("t").rowsBetween(-1, 1)).alias("m")), "m")


@query("SELECT t, i, j, CAST(sum(n) OVER (PARTITION BY i, j ORDER BY t RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS n3 FROM c2")
def range_frame_sum(s, d):
    return w2(s, d).select("t", "i", "j", F.sum("n").over(Window.partitionBy("i", "j").orderBy("t").rangeBetween(-2, 0)).alias("n3"))


@query(f"SELECT i, j, {r6('corr(n, n1)')} AS a1 FROM (SELECT i, j, n, lag(n, 1) OVER (PARTITION BY i, j ORDER BY t) AS n1 FROM dense2) WHERE n1 IS NOT NULL GROUP BY i, j HAVING corr(n, n1) IS NOT NULL AND NOT isnan(corr(n, n1))")
def lag_autocorr(s, d):
    lagged = dense2(s, d).withColumn("n1", F.lag("n", 1).over(Window.partitionBy("i", "j").orderBy("t"))).where("n1 IS NOT NULL")
    out = lagged.groupBy("i", "j").agg(spectrum.safe_corr(F.col("n").cast("double"), F.col("n1").cast("double")).alias("a1"))
    return rounded(out.where("a1 IS NOT NULL"), "a1")


@query("SELECT lang, source, bucket, count(*) AS n FROM w6 GROUP BY CUBE (lang, source, bucket)")
def cube_marginals_w6(s, d):
    return views.doc_hist(s, d).cube("lang", "source", "bucket").agg(F.count("*").alias("n"))


@query("SELECT t, i, CAST(sum(n) AS BIGINT) AS n FROM c2 GROUP BY ROLLUP (t, i)")
def rollup_slices(s, d):
    return w2(s, d).rollup("t", "i").agg(F.sum("n").alias("n"))


@query("SELECT t, i, j, CAST(sum(n) AS BIGINT) AS n FROM c3 GROUP BY GROUPING SETS ((t), (i), (j), ())")
def grouping_sets_w3(s, d):
    histogram.cells_of(views.ship_months(s, d), DOM3).createOrReplaceTempView("cells_w3_view")
    return s.sql("SELECT t, i, j, sum(n) AS n FROM cells_w3_view GROUP BY GROUPING SETS ((t), (i), (j), ())")


@query("SELECT u, v, round(energy, 6) + 0.0 AS energy FROM spec SEMI JOIN sel USING (u, v)")
def semi_selected(s, d):
    return rounded(selection.band_energy(sql_noisy(s, d), SIGMA).join(sel2(s, d).select("u", "v"), ["u", "v"], "left_semi"), "energy")


@query("SELECT c_custkey FROM customer ANTI JOIN orders ON c_custkey = o_custkey")
def anti_orphans(s, d):
    return table(s, d, "customer").select("c_custkey").join(table(s, d, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti")


@query("SELECT CASE WHEN b IS NULL THEN 'truth' WHEN a IS NULL THEN 'release' ELSE 'both' END AS side, count(*) AS cells FROM (SELECT t, i, j, 1 AS a FROM c2) FULL JOIN (SELECT t, i, j, 1 AS b FROM rec WHERE y > 0.5) USING (t, i, j) GROUP BY ALL")
def full_outer_audit(s, d):
    return relational.full_outer_audit(w2(s, d), rec2(s, d).where("y > 0.5"))


@query("SELECT e.event_id, CAST(b.n AS BIGINT) AS last_total FROM (SELECT event_id, epoch_us(ts) AS us FROM events) e ASOF LEFT JOIN (SELECT 1704067200000000 + (t + 1) * 108000000000 AS us, count(*) AS n FROM ev WHERE t BETWEEN 0 AND 23 GROUP BY t) b ON e.us > b.us")
def asof_slice_total(s, d):
    """The total of the last slice that had ended before each event."""
    from density_release.domain import epoch_micros

    events = table(s, d, "events")
    left = events.select(F.lit(0).alias("one"), F.expr(epoch_micros("ts")).alias("us"), "event_id", F.expr("cast(pmod(event_id, 64) AS INT)").alias("salt"))
    totals = views.event_fields(events).where("t BETWEEN 0 AND 23").groupBy("t").agg(F.count("*").alias("last_total"))
    right = totals.select(F.lit(0).alias("one"), (F.lit(1_704_067_200_000_000) + (F.col("t") + 1) * F.lit(108_000_000_000)).alias("us"), "last_total").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(63))))
    return relational.asof_join(left, right, ["one", "salt"], "us", "last_total").select("event_id", "last_total")


@query("SELECT event_id, CAST(floor((epoch_us(ts) - 1704067200000000) / 108000000000) AS INT) AS s FROM events")
def interval_join_slices(s, d):
    from density_release.domain import epoch_micros

    events = table(s, d, "events").select("event_id", F.expr(epoch_micros("ts")).alias("us"))
    return relational.interval_join(events, relational.slice_table(s, 1_704_067_200_000_000, 108_000_000_000, 24)).select("event_id", "s")


@query(f"SELECT 'cellwise' AS method, t, {r6('sum(y)')} AS y FROM cellnoise GROUP BY t UNION ALL SELECT 'hull', t, {r6('sum(y)')} FROM rec GROUP BY t")
def union_releases(s, d):
    total = lambda x, n: x.groupBy("t").agg(F.sum("y").alias("y")).select(F.lit(n).alias("method"), "t", "y")
    return rounded(total(sql_cellnoise(s, d), "cellwise").unionByName(total(rec2(s, d), "hull")), "y")


@query(f"(SELECT u, v FROM sel) INTERSECT (SELECT u, v FROM pv WHERE p <= {Q_WIDE / M!r})")
def intersect_masks(s, d):
    return sel2(s, d).select("u", "v").intersect(selection.bonferroni_select(spec2(s, d), Q_WIDE, M).select("u", "v"))


@query("(SELECT i, j FROM c2 WHERE t = 0) EXCEPT ALL (SELECT i, j FROM c2 WHERE t = 1)")
def except_cells(s, d):
    c = w2(s, d)
    return c.where("t = 0").select("i", "j").exceptAll(c.where("t = 1").select("i", "j"))


@query("SELECT regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, count(*) AS n FROM pages WHERE regexp_matches(url, '^https?://') GROUP BY ALL")
def page_host_counts(s, d):
    return table(s, d, "pages").select("url").where(F.col("url").rlike("^https?://")).groupBy(F.expr("parse_url(url, 'HOST')").alias("host")).agg(F.count("*").alias("n"))


@query("SELECT CAST(json_extract_string(props, '$.k') AS INT) AS k, event_type, count(*) AS n FROM events GROUP BY ALL")
def event_json_k(s, d):
    return table(s, d, "events").select("event_type", "props").groupBy(F.get_json_object("props", "$.k").cast("int").alias("k"), "event_type").agg(F.count("*").alias("n"))


@query("SELECT role, turn, count(*) AS n, CAST(sum(length(text)) AS BIGINT) AS chars FROM conversations GROUP BY ALL")
def conversation_turn_hist(s, d):
    return table(s, d, "conversations").groupBy("role", "turn").agg(F.count("*").alias("n"), F.sum(F.length("text")).cast("long").alias("chars"))


@query("SELECT uid, CAST(sum(new) AS BIGINT) AS trips FROM (SELECT uid, CASE WHEN ts - lag(ts) OVER (PARTITION BY uid ORDER BY ts, rid) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS new FROM ev) GROUP BY uid")
def session_trips(s, d):
    """Trips of each user: reports less than six hours apart."""
    e = table(s, d, "events").select(F.col("user_id").alias("uid"), F.col("ts").cast("timestamp").alias("ts"))
    return e.groupBy("uid", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n")).groupBy("uid").agg(F.count("*").alias("trips"))


@query("SELECT i, j, list_sum(list(n ORDER BY t)[22:24])::DOUBLE AS last3, list_max(list(n ORDER BY t))::DOUBLE AS top FROM dense3 GROUP BY i, j")
def array_series(s, d):
    a = measures.array_series(dense3(s, d))
    return a.select("i", "j", F.aggregate(F.slice("s", -3, 3), F.lit(0.0), lambda x, y: x + y).alias("last3"), F.array_max("s").alias("top"))


@query("SELECT t, name, value FROM (SELECT t, CAST(sum(n) AS DOUBLE) AS n FROM c2 GROUP BY t), LATERAL (SELECT 'H' AS name, CAST(16 AS DOUBLE) AS value UNION ALL SELECT 'T', 24 UNION ALL SELECT 'eps', 1 UNION ALL SELECT 'q', 0.001 UNION ALL SELECT 'n', n)")
def map_params(s, d):
    """Parameters of each slice that holds reports, its number of reports among them."""
    base = F.map_from_entries(F.array(F.struct(F.lit("H"), F.lit(16.0)), F.struct(F.lit("T"), F.lit(24.0))))
    more = F.create_map(F.lit("eps"), F.lit(EPS), F.lit("q"), F.lit(Q_BH), F.lit("n"), F.col("n").cast("double"))
    return w2(s, d).groupBy("t").agg(F.sum("n").alias("n")).select("t", F.explode(F.map_concat(base, more)).alias("name", "value"))


@query(f"SELECT u, v, {r6('p')} AS p FROM pv")
def sql_chi2(s, d):
    """The registered function in SQL, on the energies of the noisy spectrum."""
    udfs.register(s)
    selection.band_energy(sql_noisy(s, d), SIGMA).createOrReplaceTempView("band_energy_view")
    return rounded(s.sql("SELECT u, v, chi2_sf_udf(energy, 24) AS p FROM band_energy_view"), "p")


@query(f"SELECT p, f AS u, {r6('c')} AS c, n FROM b10 JOIN {_ROWS10} USING (p)")
def sql_cosine_terms(s, d):
    """The table function's basis at the positions that hold reports, with how many."""
    udfs.register(s)
    rows10(s, d).createOrReplaceTempView("rows10_view")
    return rounded(s.sql("SELECT p, u, c, n FROM cosine_terms(10) JOIN rows10_view USING (p)"), "c")


@query("SELECT t, q.i AS qi, q.j AS qj, q.i + a AS i, q.j + b AS j FROM c2 q, range(-1, 2) x(a), range(-1, 2) y(b)")
def sql_region_cells(s, d):
    """Neighbourhoods of all cells that hold reports."""
    udfs.register(s)
    w2(s, d).createOrReplaceTempView("query_cells_view")
    return s.sql("SELECT q.t, q.i AS qi, q.j AS qj, cast(r.i AS BIGINT) AS i, cast(r.j AS BIGINT) AS j FROM query_cells_view q, LATERAL region_cells(q.i, q.j, 1) r")


@query("SELECT quantile_cont(n, 0.5) AS median, quantile_cont(n, 0.9) AS p90 FROM c2")
def cell_percentiles(s, d):
    return w2(s, d).agg(F.percentile("n", 0.5).alias("median"), F.percentile("n", 0.9).alias("p90"))


@query("SELECT i, CAST(coalesce(sum(n) FILTER (WHERE t = 0), 0) AS BIGINT) AS s0, CAST(coalesce(sum(n) FILTER (WHERE t = 1), 0) AS BIGINT) AS s1 FROM c2 GROUP BY i")
def pivot_slices(s, d):
    return w2(s, d).groupBy("i").pivot("t", [0, 1]).agg(F.sum("n")).select("i", F.coalesce("0", F.lit(0)).alias("s0"), F.coalesce("1", F.lit(0)).alias("s1"))


@query("SELECT t, arg_min(i * 16 + j, (-n, i, j)) AS densest FROM c2 GROUP BY t")
def densest_cell(s, d):
    return w2(s, d).groupBy("t").agg(F.min_by(F.col("i") * 16 + F.col("j"), F.struct(-F.col("n"), "i", "j")).alias("densest"))


@query(f"SELECT t, {r6('sum(CASE WHEN abs(y) + n > 0 THEN abs(y - n) / ((abs(y) + n) / 2.0) ELSE 0 END) / count(*)')} AS smape FROM dense2 JOIN cellnoise USING (t, i, j) GROUP BY t")
def smape_by_slice(s, d):
    """The grouped-aggregate function over true and noisy cells."""
    rows = dense2(s, d).join(sql_cellnoise(s, d), ["t", "i", "j"])
    return rounded(rows.groupBy("t").agg(udfs.smape_udf(F.col("n").cast("double"), F.col("y")).alias("smape")), "smape")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    from density_release.plans import experiments
    from density_release.streaming import queries as streaming

    return {**QUERIES, **streaming.QUERIES, **experiments.QUERIES}


def oracle_sql() -> dict[str, str]:
    from density_release.plans import experiments
    from density_release.streaming import queries as streaming

    return {**ORACLES, **streaming.ORACLES, **experiments.ORACLES}
