"""Releases end to end: spectral release, reconstruction, full method, and their audit."""

from __future__ import annotations

import hashlib
import tempfile
import time
import uuid
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from density_release.denoise.geometry import Band
from density_release.denoise.training import TrainResult, TrainSpec, closed_form_gain, denoise, train
from density_release.domain import DensityDomain
from density_release.functions.noise import frame_gaussian, frame_laplace
from density_release.functions.privacy import Ledger, Privacy, cosine_matrix, laplace_scale, privacy_report
from density_release.operators.bounding import bound_contributions
from density_release.operators.histogram import by_slice, cells_of, count_cells, from_frames, map_frames, snap
from density_release.operators.selection import BandRule, frame_energy, hull, robust_hull, select_frequencies, with_p


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share, or our own where the session names none."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="density-release-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def written(df: DataFrame, label: str) -> DataFrame:
    """A table written once to the shared folder: noisy frames are drawn once and read by all later steps."""
    path = f"{shared_folder(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._written_path = path
    return out


def erase(df: DataFrame) -> None:
    """Delete the files of a table of ``written`` that nothing reads any more."""
    if path := getattr(df, "_written_path", None):
        jvm, session = df.sparkSession._jvm, df.sparkSession._jsparkSession
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(session.sessionState().newHadoopConf()).delete(p, True)


@dataclass
class SpectralRelease:
    """Noisy coefficients, the band found in them, and everything public about how they came about."""

    frames: DataFrame
    domain: DensityDomain
    privacy: Privacy
    rule: BandRule
    sigma: float
    U: int
    V: int
    R: int
    spectrum: DataFrame
    selected: DataFrame | None
    ledger: Ledger
    timings: dict = field(default_factory=dict)
    empty: bool = False

    @property
    def band(self) -> Band:
        spread = 2**0.5 if self.privacy.noise == "laplace" else 1.0  # the denoiser's scale is the noise's standard deviation
        return Band(self.domain.H, self.domain.Q, self.U, self.V, self.sigma * spread)

    def explain(self) -> str:
        from density_release.plans.planner import explain_release

        return explain_release(self)


def prepare_cells(records: DataFrame, domain: DensityDomain, privacy: Privacy, seed: int = 0, how: str = "hash_sample") -> DataFrame:
    """Counts of the domain's cells, after the contribution bound where privacy is at the user's level."""
    if privacy.adjacency == "user":
        inside = records.where(F.col("t").between(0, domain.T - 1))
        if privacy.distinct_cells:
            return count_cells(bound_contributions(snap(inside, domain), privacy.k, seed, "distinct_cell"))
        records = bound_contributions(inside, privacy.k, seed, how)
    return cells_of(records, domain)


def noisy_spectrum(cells: DataFrame, domain: DensityDomain, privacy: Privacy, sigma: float, release_id: str, U: int | None = None, V: int | None = None) -> DataFrame:
    """Frames of noisy coefficients, transform and noise fused in one task so that exact coefficients never leave it."""
    H, Q, secret, kind = domain.H, domain.Q, privacy.secret, privacy.noise
    U, V = H if U is None else U, Q if V is None else V
    draw = frame_laplace if kind == "laplace" else frame_gaussian

    def step(t, x):
        out = np.zeros((H, Q))
        out[:U, :V] = cosine_matrix(H)[:, :U].T @ x @ cosine_matrix(Q)[:, :V] + sigma * draw(secret, release_id, t, (H, Q))[:U, :V]
        return out

    return by_slice(cells, domain, step)


def charge(cells: DataFrame, domain: DensityDomain, privacy: Privacy, ledger: Ledger, release_id: str, label: str) -> None:
    """Charge and bind the release before any noise is drawn. The fingerprint is of the counts themselves: a file that changes
    under the same plan is other data."""
    row = cells.agg(F.count("*"), F.sum("n"), F.bit_xor(F.xxhash64(*[c for c in cells.columns]))).first()
    ledger.charge(release_id, hashlib.sha256(f"{tuple(row)}|{domain.fingerprint()}|{privacy!r}|{label}|".encode() + privacy.secret).hexdigest(), label, privacy.eps, privacy.delta)


def scale_of(privacy: Privacy, domain: DensityDomain, U: int | None = None, V: int | None = None) -> float:
    sens = privacy.sensitivity(domain.H, domain.Q, U, V)
    if privacy.noise == "laplace":  # a report moves every coefficient: bound its sum by the grid's root
        return laplace_scale(privacy.eps, sens * float(np.sqrt((U or domain.H) * (V or domain.Q))))
    return privacy.sigma(sens)


def release_spectrum(records: DataFrame, domain: DensityDomain, privacy: Privacy, rule: BandRule | None = None, *, ledger: Ledger, release_id: str | None = None, seed: int = 0, cells: DataFrame | None = None, how: str = "hash_sample") -> SpectralRelease:
    """Noise on the whole spectrum, then the band from the noisy energies.

    The scale uses the full band's sensitivity, since the band is chosen afterwards. A fixed rule adds noise inside its band only.
    Without a ``release_id`` the release gets a fresh one.
    """
    rule, release_id = rule or BandRule(), release_id or uuid.uuid4().hex
    own = written(prepare_cells(records, domain, privacy, seed, how), "cells") if cells is None else None
    cells = own if cells is None else cells
    fixed = rule.band == "fixed"
    U, V = (rule.U, rule.V) if fixed else (None, None)
    began = time.time()
    sigma = scale_of(privacy, domain, U, V)
    charge(cells, domain, privacy, ledger, release_id, "spectrum")
    frames = written(noisy_spectrum(cells, domain, privacy, sigma, release_id, U, V), "noisy-frames")
    if own is not None:
        erase(own)
    spectrum = with_p(frame_energy(frames, domain.Q, sigma, privacy.noise), domain.T, privacy.noise)
    timings = {"spectrum_s": time.time() - began}
    began, selected, empty = time.time(), None, False
    if fixed:
        R = U * V
    elif rule.band == "full":
        U, V, R = domain.H, domain.Q, domain.cells
    else:
        selected = select_frequencies(spectrum, rule, domain.cells)
        row = (robust_hull(selected, 0.05) if rule.band == "robust_hull" else hull(selected)).first()
        U, V, R = int(row["U"]), int(row["V"]), int(row["R"])
        empty = R == 0
        if rule.band == "mask":
            selected = written(selected.select("u", "v"), "mask")
    timings["selection_s"] = time.time() - began
    return SpectralRelease(frames, domain, privacy, rule, sigma, U, V, R, spectrum, selected, ledger, timings, empty)


def band_frames(release: SpectralRelease) -> DataFrame:
    """Noisy frames with everything outside the band (or mask) set to zero."""
    H, Q, U, V = release.domain.H, release.domain.Q, release.U, release.V
    keep = np.zeros((H, Q), bool)
    keep[:U, :V] = True
    if release.rule.band == "mask" and release.selected is not None:
        keep[:] = False
        keep[0, 0] = release.empty
        for r in release.selected.collect():  # at most the grid
            keep[r["u"], r["v"]] = True
    return map_frames(release.frames, lambda t, body: np.where(keep, body.reshape(H, Q), 0.0))


def reconstruct(release: SpectralRelease) -> DataFrame:
    """Released cells ``t, i, j, y`` by the band-limited inverse transform; post-processing, free of charge."""
    H, Q, U, V = release.domain.H, release.domain.Q, release.U, release.V
    cx, cy = cosine_matrix(H)[:, :U], cosine_matrix(Q)[:, :V]
    frames = band_frames(release) if release.rule.band == "mask" else release.frames
    return from_frames(map_frames(frames, lambda t, body: cx @ body.reshape(H, Q)[:U, :V] @ cy.T), release.domain)


def release_fixed_band(cells: DataFrame, domain: DensityDomain, privacy: Privacy, U: int, V: int, *, ledger: Ledger, release_id: str | None = None) -> DataFrame:
    """A band fixed before the data: noise on its coefficients alone, at the band's own sensitivity."""
    return reconstruct(release_spectrum(cells, domain, privacy, BandRule("fixed", U=U, V=V), ledger=ledger, release_id=release_id, cells=cells))


@dataclass
class FullRelease:
    cells: DataFrame
    stage_a: SpectralRelease
    training: TrainResult
    timings: dict


def release_full(records: DataFrame, domain: DensityDomain, privacy: Privacy, rule: BandRule | None = None, spec: TrainSpec | None = None, *, ledger: Ledger, release_id: str | None = None, seed: int = 0, cells: DataFrame | None = None, how: str = "hash_sample") -> FullRelease:
    """The full method: spectral release, then the covariance-aware denoiser trained on its own noisy frames."""
    stage = release_spectrum(records, domain, privacy, rule, ledger=ledger, release_id=release_id, seed=seed, cells=cells, how=how)
    spec = spec or TrainSpec()
    began = time.time()
    frames = band_frames(stage) if stage.rule.band == "mask" else stage.frames
    if spec.objective == "closed_form":
        fit = TrainResult(closed_form_gain(frames, stage.band, spec.alpha).ravel(), [], stage.band, TrainSpec(model="gain"))
    else:
        fit = train(frames, stage.band, spec, domain.T)
    trained = time.time() - began
    return FullRelease(from_frames(denoise(frames, fit), domain), stage, fit, {**stage.timings, "train_s": trained})


def post_process(cells: DataFrame, clip: bool = False, whole: bool = False, total: float | None = None) -> DataFrame:
    """Clip at zero, round, or rescale to a noisy total; all free of charge, none by default."""
    if clip:
        cells = cells.withColumn("y", F.greatest("y", F.lit(0.0)))
    if total is not None:
        s = cells.agg(F.sum("y").alias("s"))
        cells = cells.join(F.broadcast(s)).withColumn("y", F.when(F.col("s") > 0, F.col("y") * F.lit(float(total)) / F.col("s")).otherwise(0.0)).drop("s")
    if whole:
        cells = cells.withColumn("y", F.round("y"))
    return cells


def audit(release: SpectralRelease) -> dict:
    fixed = release.rule.band == "fixed"
    sens = release.privacy.sensitivity(release.domain.H, release.domain.Q, release.U if fixed else None, release.V if fixed else None)
    return privacy_report(release.privacy, sens, release.sigma, release.ledger)
