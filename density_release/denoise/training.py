"""Training: dual-draw gradients over slices, control variate, variance-aware step.

A step of one slice is a pure function of the parameters and keyed draws. The distributed lane runs it over a frame table
with the parameters broadcast, one job for each epoch; the fast lane runs all epochs in one task when the tensor fits it.
Both add the slices' sums in slice order and give the same parameters.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from density_release.denoise.geometry import Band, cv_estimate, recorrupt
from density_release.denoise.models import MODELS, optimal_gain, score_gain
from density_release.functions.noise import frame_generator

#: Up to this many cells of all slices an epoch costs less than a job: all epochs run in one task (12 MB of numbers).
FAST_CELLS = 1_500_000


@dataclass(frozen=True)
class TrainSpec:
    """Objective: ``plain``, ``weighted``, ``cv``, ``cv_weighted``, ``plain_r2r`` (no control, fixed step) or ``score``."""

    model: str = "gain"
    objective: str = "cv_weighted"
    alpha: float = 1.0
    lam: str = "pilot"
    lam_fixed: float = 0.0
    step: str = "cv_sps"
    rate: float = 1e-3
    beta: float = 1.0
    eta_max: float = 1.0
    eps: float = 1e-12
    eps_w: float = 1e-6
    lower_bound: str = "noise_floor"
    epochs: int = 60
    cv_gradient: str = "detached"
    lane: str = "auto"
    average: bool = True
    keep_path: bool = False
    seed: bytes = field(default=b"training draws", repr=False)

    @property
    def weighted(self) -> bool:
        return self.objective in ("weighted", "cv_weighted")

    @property
    def controlled(self) -> bool:
        return self.objective in ("cv", "cv_weighted")


def tail_mean(spec: TrainSpec, path: list[np.ndarray]) -> np.ndarray:
    """Mean of the last third of the iterates, which steadies steps that do not shrink; or the last one."""
    return np.mean(path[-max(1, len(path) // 3) :], axis=0) if spec.average and path else path[-1]


class Trainer:
    """Per-slice step and the epoch's update; no Spark inside."""

    def __init__(self, band: Band, spec: TrainSpec, slices: int):
        self.band, self.spec, self.slices = band, spec, slices
        self.model = MODELS[spec.model](band)
        self.weights = band.precision_weights(spec.eps_w) if spec.weighted else None
        self.c_mean = band.control_mean(spec.alpha, self.weights)
        self.c_var = band.control_variance(spec.alpha, self.weights)
        floor = band.noise_floor(spec.alpha, self.weights) if spec.lower_bound == "noise_floor" else 0.0
        self.floor = floor if spec.weighted or spec.lower_bound == "zero" else (1 + spec.alpha**-2) * band.sigma**2 * band.K

    def draw(self, epoch: int, t: int, side: str) -> np.ndarray:
        return frame_generator(self.spec.seed, "recorrupt", epoch, int(t), side).standard_normal((self.band.U, self.band.V))

    def loss_and_gradient(self, theta, block, z, before=None, after=None, gradient=True):
        """Loss of one recorrupted pair and its gradient. Gains without weights stay in coefficient space."""
        plus, minus = recorrupt(block, z, self.spec.alpha, self.band.sigma)
        if self.model.spectral and self.weights is None:
            r = self.model.gains(theta) * plus - minus
            return float((r**2).sum()), self.model.pull(2 * r * plus) if gradient else None
        r = self.model.forward(theta, plus, before, after) - self.band.to_cells(minus)
        w = 1.0 if self.weights is None else self.weights
        return float((w * r**2).sum()), self.model.backward(theta, plus, 2 * w * r, before, after) if gradient else None

    def frame_step(self, theta, t, block, before, after, epoch):
        """``loss_a, loss_b, c_a, c_b`` and both gradients of one slice."""
        out, grads = [], []
        controls = []
        for side in "ab":
            z = self.draw(epoch, t, side)
            loss, g = self.loss_and_gradient(theta, block, z, before, after)
            out.append(loss)
            grads.append(g)
            controls.append(self.band.control(z, self.spec.alpha, self.weights))
        return np.concatenate((out, controls, *grads))

    def pilot(self, theta, blocks: dict[int, np.ndarray], draws: int = 32) -> float:
        """Covariance over known variance of the control, from draws made before the first epoch."""
        pairs = []
        for t in sorted(blocks):
            for k in range(max(2, draws // max(1, len(blocks)))):
                z = self.draw(-1 - k, t, "pilot")
                pairs.append((self.loss_and_gradient(theta, blocks[t], z, gradient=False)[0], self.band.control(z, self.spec.alpha, self.weights)))
        x = np.array(pairs)
        return float(((x[:, 0] - x[:, 0].mean()) * (x[:, 1] - x[:, 1].mean())).mean() / self.c_var)

    def update(self, theta, sums: np.ndarray, lam: float) -> tuple[np.ndarray, dict]:
        """One step from ``sums[slice] = frame_step``."""
        n, p, s = len(sums), self.model.size, self.spec
        losses, controls = sums[:, :2], sums[:, 2:4]
        ga, gb = sums[:, 4 : 4 + p].mean(axis=0), sums[:, 4 + p : 4 + 2 * p].mean(axis=0)
        loss = float(losses.mean())
        estimate = cv_estimate(loss, float(controls.mean()), self.c_mean, lam) if s.controlled else loss
        if s.controlled and s.cv_gradient == "through_lambda":  # lambda is itself a function of the parameters
            own = (sums[:, 4 : 4 + p] + sums[:, 4 + p : 4 + 2 * p]) / 2
            c = controls.mean(axis=1)
            slope = ((c - c.mean())[:, None] * (own - own.mean(axis=0))).mean(axis=0) / (self.c_var / 2)
            shift = slope * (float(controls.mean()) - self.c_mean)
            ga, gb = ga - shift, gb - shift
        g, v = (ga + gb) / 2, float(((ga - gb) ** 2).sum()) / 4
        eta = polyak_step(estimate, self.floor, g, v, s)
        flat = np.corrcoef(losses.ravel(), controls.ravel())[0, 1] if n > 1 and losses.std() > 0 and controls.std() > 0 else 0.0
        row = {"loss": loss, "cv_loss": estimate, "rho": float(flat), "lam": lam, "grad2": float((g**2).sum()), "v": v, "eta": eta}
        return theta - eta * g, row

    def next_lambda(self, lam: float, sums: np.ndarray, epoch: int) -> float:
        """The coefficient for the next epoch, from past epochs only."""
        s = self.spec
        if s.lam == "fixed":
            return s.lam_fixed
        if s.lam == "pilot":
            return lam
        x, c = sums[:, :2].ravel(), sums[:, 2:4].ravel()
        cov = float(((x - x.mean()) * (c - c.mean())).mean())
        new = cov / (self.c_var if s.lam == "exact_var" else max(float(c.var()), 1e-300))
        return 0.9 * lam + 0.1 * new


def polyak_step(estimate: float, floor: float, g: np.ndarray, v: float, spec: TrainSpec) -> float:
    """Step size: gap to the lower bound over squared gradient plus variance, clamped to [0, eta_max]; or a fixed or plain rule."""
    if spec.step == "fixed":  # the losses have no common scale: a step never moves the parameters by more than one
        return float(min(spec.rate, 1.0 / math.sqrt((g**2).sum() + spec.eps)))
    extra = spec.beta * v if spec.step == "cv_sps" else 0.0
    return float(min(max(0.0, estimate - floor) / ((g**2).sum() + extra + spec.eps), spec.eta_max))


def ideal_polyak_step(gap: float, grad: np.ndarray, variance: float, beta: float = 1.0, eta_max: float = 1.0) -> float:
    """The rule with the true gap and gradient, for analysis on a known objective."""
    return float(min(gap / ((grad**2).sum() + beta * variance + 1e-300), eta_max))


@dataclass
class TrainResult:
    theta: np.ndarray
    history: list[dict]
    band: Band
    spec: TrainSpec
    path: list[np.ndarray] = field(default_factory=list)  # the parameters after each epoch, if asked for


def _blocks(table: pa.Table, band: Band) -> dict[int, np.ndarray]:
    return {t: np.asarray(b).reshape(band.H, band.Q)[: band.U, : band.V] for t, b in zip(table["t"].to_pylist(), (table["body"][k].values.to_numpy(zero_copy_only=False) for k in range(table.num_rows)))}


def run_epochs(trainer: Trainer, blocks: dict[int, np.ndarray], path: list | None = None) -> tuple[np.ndarray, list[dict]]:
    """All epochs over blocks in memory; ``path`` collects the parameters."""
    spec, theta = trainer.spec, trainer.model.start()
    if spec.objective == "score":
        return score_gain(np.stack([blocks[t] for t in sorted(blocks)]), trainer.band.sigma).ravel(), []
    lam = spec.lam_fixed if spec.lam == "fixed" else trainer.pilot(theta, blocks) if spec.controlled else 0.0
    path = [] if path is None else path
    path.append(theta)
    history = []
    for epoch in range(spec.epochs):
        sums = np.stack([trainer.frame_step(theta, t, blocks[t], blocks.get(t - 1), blocks.get(t + 1), epoch) for t in sorted(blocks)])
        theta, row = trainer.update(theta, sums, lam)
        path.append(theta)
        history.append({"epoch": epoch, **row})
        lam = trainer.next_lambda(lam, sums, epoch)
    return tail_mean(spec, path), history


def train(frames: DataFrame, band: Band, spec: TrainSpec, slices: int) -> TrainResult:
    """Fit a denoiser on noisy coefficient frames ``t, body`` (written or cached: they are read once for each epoch).

    The model's size, not the data's, bounds what the driver and the broadcasts hold.
    """
    if spec.objective == "plain_r2r":
        spec = TrainSpec(**{**spec.__dict__, "step": "fixed", "lam": "fixed"})
    trainer = Trainer(band, spec, slices)
    if spec.model == "identity":
        return TrainResult(np.zeros(0), [], band, spec)
    fast = spec.lane == "fast" or (spec.lane == "auto" and slices * band.H * band.Q <= FAST_CELLS) or spec.objective == "score"
    if fast:
        schema = pa.schema([("theta", pa.list_(pa.float64())), ("history", pa.list_(pa.list_(pa.float64()))), ("path", pa.list_(pa.list_(pa.float64())))])
        names = ("epoch", "loss", "cv_loss", "rho", "lam", "grad2", "v", "eta")

        def whole(table: pa.Table) -> pa.Table:
            path: list = []
            theta, history = run_epochs(trainer, _blocks(table, band), path)
            return pa.Table.from_pydict({"theta": [theta], "history": [[[float(h[n]) for n in names] for h in history]], "path": [path if spec.keep_path else []]}, schema=schema)

        from pyspark.sql import functions as F

        row = frames.select("t", "body", F.lit(0).alias("one")).groupBy("one").applyInArrow(whole, "theta array<double>, history array<array<double>>, path array<array<double>>").first()
        return TrainResult(np.array(row["theta"], float), [dict(zip(names, h)) for h in row["history"]], band, spec, [np.array(x) for x in row["path"]])
    return _distributed(frames, trainer)


def with_neighbours(frames: DataFrame) -> DataFrame:
    """Each frame with those of the slices before and after it, by equi-joins on the slice: no task holds more than three frames."""
    from pyspark.sql import functions as F

    base = frames.select("t", "body")
    before = base.select((F.col("t") + 1).cast("int").alias("t"), F.col("body").alias("before"))
    after = base.select((F.col("t") - 1).cast("int").alias("t"), F.col("body").alias("after"))
    return base.join(before, "t", "left").join(after, "t", "left")


def _distributed(frames: DataFrame, trainer: Trainer) -> TrainResult:
    """One job for each epoch: parameters broadcast, one row of sums for each slice comes back."""
    spec, band, sc = trainer.spec, trainer.band, frames.sparkSession.sparkContext
    near = frames
    if not trainer.model.spectral:
        from density_release.plans.pipeline import written

        near = written(with_neighbours(frames), "neighbours")  # read once for each epoch
    schema = pa.schema([("t", pa.int32()), ("sums", pa.list_(pa.float64()))])

    def cut(column, k):
        return None if column is None or not column[k].is_valid else column[k].values.to_numpy(zero_copy_only=False).reshape(band.H, band.Q)[: band.U, : band.V]

    def job(make):
        def run(batches):
            for batch in batches:
                before = batch.column("before") if "before" in batch.schema.names else None
                after = batch.column("after") if "after" in batch.schema.names else None
                for k in range(batch.num_rows):
                    t = batch.column("t")[k].as_py()
                    yield pa.RecordBatch.from_pydict({"t": [t], "sums": [make(t, cut(batch.column("body"), k), cut(before, k), cut(after, k))]}, schema=schema)

        rows = near.mapInArrow(run, "t int, sums array<double>").collect()
        return np.stack([np.array(r["sums"]) for r in sorted(rows, key=lambda r: r["t"])])

    theta, lam, history = trainer.model.start(), spec.lam_fixed, []
    if spec.controlled and spec.lam != "fixed":
        start, n = theta, max(2, 32 // max(1, trainer.slices))

        def pilot(t, block, before, after):
            out = []
            for k in range(n):
                z = trainer.draw(-1 - k, t, "pilot")
                out += [trainer.loss_and_gradient(start, block, z, gradient=False)[0], band.control(z, spec.alpha, trainer.weights)]
            return out

        x = job(pilot).reshape(-1, 2)
        lam = float(((x[:, 0] - x[:, 0].mean()) * (x[:, 1] - x[:, 1].mean())).mean() / trainer.c_var)
    path = [theta]
    for epoch in range(spec.epochs):
        shared = sc.broadcast(theta)
        sums = job(lambda t, block, before, after, e=epoch, s=shared: trainer.frame_step(s.value, t, block, before, after, e))
        shared.unpersist()
        theta, row = trainer.update(theta, sums, lam)
        path.append(theta)
        history.append({"epoch": epoch, **row})
        lam = trainer.next_lambda(lam, sums, epoch)
    return TrainResult(tail_mean(spec, path), history, band, spec, path if spec.keep_path else [])


def closed_form_gain(frames: DataFrame, band: Band, alpha: float = 1.0) -> np.ndarray:
    """The plain loss's best gain from one aggregation over the slices; only the band's sums come to the driver."""
    from pyspark.sql import functions as F

    flat = frames.select(F.posexplode("body").alias("at", "x")).where((F.expr(f"at div {band.Q}") < band.U) & (F.col("at") % band.Q < band.V))
    rows = flat.groupBy("at").agg(F.avg(F.col("x") * F.col("x")).alias("y2")).collect()
    y2 = np.zeros((band.U, band.V))
    for r in rows:
        y2[r["at"] // band.Q, r["at"] % band.Q] = r["y2"]
    return optimal_gain(np.sqrt(y2)[None], band.sigma, alpha)


def denoise(frames: DataFrame, result: TrainResult, mode: str = "single", draws: int = 8) -> DataFrame:
    """Frames of cells from noisy coefficient frames by one forward pass, or the mean over recorrupted inputs."""
    band, theta, spec = result.band, result.theta, result.spec
    trainer = Trainer(band, spec, 1)
    model = trainer.model
    near = frames.select("t", "body")
    if not model.spectral:
        near = with_neighbours(frames)
    schema = pa.schema([("t", pa.int32()), ("body", pa.list_(pa.float64()))])

    def run(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                row = {n: batch.column(n)[k] for n in batch.schema.names}
                block, before, after = (
                    row[n].values.to_numpy(zero_copy_only=False).reshape(band.H, band.Q)[: band.U, : band.V] if n in row and row[n].is_valid else None for n in ("body", "before", "after")
                )
                t = row["t"].as_py()
                if mode == "single":
                    out = model.forward(theta, block, before, after)
                else:
                    out = np.mean([model.forward(theta, recorrupt(block, trainer.draw(-1000 - m, t, "publish"), spec.alpha, band.sigma)[0], before, after) for m in range(draws)], axis=0)
                yield pa.RecordBatch.from_pydict({"t": [t], "body": [out.ravel()]}, schema=schema)

    return near.mapInArrow(run, "t int, body array<double>")
