"""Quality classifier: ordinal cumulative-link regression over hashed text features.

Grades are ordered: 0 toxic, 1 poor, 2 good. One weight for each hashed feature is shared by all grades; ordered thresholds
cut the score, so P(grade <= k) is the logistic of threshold k minus the score. Weights are fitted by accelerated proximal
gradient steps under an L1 penalty on a bounded sample of labelled rows; every document is scored.
"""

import math
import re
from collections.abc import Iterator
from itertools import repeat
from operator import eq

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from density_release.llm.common import ROWS_AT_ONCE, columns_of, map_batches, table, tidy

HASH_BITS, MAX_TRAINING_ROWS, MIN_DOCUMENTS, STEPS = 22, 10_000, 3, 300
#: L1 penalty in units of a feature's noise.
PENALTY = 0.2
KEEP_PROBABILITY = 0.5
_EDGE = re.compile(r"^([^\w]*)(.*?)([^\w]*)$", re.S)


def shape_of(signs: str) -> str:
    """A run of punctuation as its distinct signs and its length to a power of two."""
    return "".join(dict.fromkeys(signs)) + str(len(signs).bit_length())


def word_features(word: str) -> list[int]:
    """Hashed features of a word: the bare word, and the shape of the punctuation around it."""
    head, core, tail = _EDGE.match(word).groups()
    names = [core.lower()] if core else []
    if len(head) > 1:
        names.append("\x00head" + shape_of(head))
    if len(tail) > 1 or (tail and not core):
        names.append("\x00tail" + shape_of(tail))
    if head and not core:
        names.append("\x00bare" + shape_of(head))
    if len(core) > 2 and core.isupper():
        names.append("\x00upper")
    return [xxhash.xxh32_intdigest(n.encode("utf-8", "surrogatepass"), 17) >> (32 - HASH_BITS) for n in names]


class Features(dict):
    """Hashed features of words, remembered: a number where there is but one, else a tuple."""

    def __missing__(self, word: str) -> int | tuple[int, ...]:
        found = word_features(word)
        found = found[0] if len(found) == 1 else tuple(found)
        if len(word) <= 48:
            if len(self) > 250_000:
                self.clear()
            self[word] = found
        return found

    def of(self, text: str | None) -> set[int]:
        """Distinct features of a text: those of its words, and how much of it only repeats the word before."""
        words = (text or "").split()
        out: set[int] = set()
        for f in map(self.__getitem__, set(words)):
            if f.__class__ is int:
                out.add(f)
            else:
                out.update(f)
        repeated = sum(map(eq, words, words[1:]))
        for tenths in (1, 3, 6):
            if 10 * repeated > tenths * len(words):
                out.add(xxhash.xxh32_intdigest(f"\x00repeats{tenths}".encode(), 17) >> (32 - HASH_BITS))
        return out


def logistic(x):
    return 1.0 / (1.0 + np.exp(-np.clip(x, -500, 500)))


class OrdinalModel:
    """Sparse weights by feature and ordered thresholds."""

    def __init__(self, weights: dict[int, float], thresholds: list[float]):
        self.weights, self.thresholds = weights, thresholds

    def score(self, found) -> float:
        get = self.weights.get
        return math.fsum(sorted(map(get, found, repeat(0.0))))

    def tails(self, score: float) -> list[float]:
        """P(grade >= k) for k = 1, 2, ..."""
        return [float(1.0 - logistic(t - score)) for t in self.thresholds]


def fit_ordinal(rows: list[np.ndarray], grades: np.ndarray, levels: int, penalty: float = PENALTY, steps: int = STEPS, least: int = MIN_DOCUMENTS) -> OrdinalModel:
    """Cumulative-link logistic regression with shared weights; features in fewer than ``least`` rows are left out.

    The L1 penalty of a feature is ``penalty`` times the root of its documents over all. Thresholds are the first one plus
    positive gaps, so they stay ordered. Deterministic: the start is zero and steps use all rows. Without rows the model keeps
    everything at its top grade.
    """
    if not len(rows):
        return OrdinalModel({}, [-1.0] * (levels - 1))
    every, counts = np.unique(np.concatenate(rows), return_counts=True) if sum(map(len, rows)) else (np.zeros(0, np.int64), np.zeros(0, np.int64))
    kept = every[counts >= least]
    row = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    flat = np.concatenate(rows).astype(np.int64)
    at = np.searchsorted(kept, flat)
    ok = (at < len(kept)) & (kept[np.minimum(at, max(0, len(kept) - 1))] == flat) if len(kept) else np.zeros(len(flat), bool)
    row, col = row[ok], at[ok]
    n, k = len(rows), len(kept)
    share = np.array([max(1e-3, min(1 - 1e-3, (grades <= j).mean())) for j in range(levels - 1)])
    cut = np.log(share / (1 - share))
    theta = np.concatenate((cut[:1], np.log(np.maximum(np.diff(cut), 1e-2))))
    w = np.zeros(k)
    per_row = np.bincount(row, minlength=n).astype(float)
    metric = np.bincount(col, weights=per_row[row], minlength=k) / (4.0 * n) if len(col) else np.zeros(k)  # bounds the curvature by feature
    penalties = penalty * np.sqrt(np.bincount(col, minlength=k)) / n if len(col) else np.zeros(k)  # in units of a feature's noise
    scale, rate_t = 1.0 / 64, 1.0

    def loss_parts(w, theta):
        cuts = np.concatenate(([-np.inf], np.cumsum(np.concatenate((theta[:1], np.exp(theta[1:])))), [np.inf]))
        score = np.bincount(row, weights=w[col], minlength=n) if len(col) else np.zeros(n)
        hi, lo = cuts[grades + 1] - score, cuts[grades] - score
        p_hi, p_lo = np.where(np.isinf(hi), 1.0, logistic(hi)), np.where(np.isinf(lo), 0.0, logistic(lo))
        p = np.maximum(p_hi - p_lo, 1e-12)
        d_hi, d_lo = np.where(np.isinf(hi), 0.0, p_hi * (1 - p_hi)), np.where(np.isinf(lo), 0.0, p_lo * (1 - p_lo))
        grad_score = (d_hi - d_lo) / p  # of the negative log likelihood
        g_w = np.bincount(col, weights=grad_score[row], minlength=k) / n if len(col) else np.zeros(k)
        g_cut = np.array([-(d_hi[grades == j] / p[grades == j]).sum() + (d_lo[grades == j + 1] / p[grades == j + 1]).sum() for j in range(levels - 1)]) / n
        tail = np.cumsum(g_cut[::-1])[::-1]
        g_theta = np.concatenate((tail[:1], tail[1:] * np.exp(theta[1:])))
        return -np.log(p).mean(), g_w, g_theta

    momentum, v, u = 1.0, w, theta  # accelerated steps
    value, g_w, g_t = loss_parts(v, u)
    for _ in range(steps):
        while True:
            step = v - g_w / (scale * metric)
            new_w = np.sign(step) * np.maximum(np.abs(step) - penalties / (scale * metric), 0.0)
            new_t = u - rate_t * g_t
            after = loss_parts(new_w, new_t)[0]
            bound = value + g_w @ (new_w - v) + scale / 2 * (metric * (new_w - v) ** 2).sum() + g_t @ (new_t - u) + ((new_t - u) ** 2).sum() / (2 * rate_t)
            if after <= bound + 1e-12 or scale > 1e6:
                break
            scale, rate_t = scale * 2, rate_t / 2
        if (metric * (v - new_w) * (new_w - w)).sum() > 0:
            momentum = 1.0  # the momentum points uphill: restart it
        following = (1 + math.sqrt(1 + 4 * momentum**2)) / 2
        v, u = new_w + (momentum - 1) / following * (new_w - w), new_t + (momentum - 1) / following * (new_t - theta)
        done = np.abs(new_w - w).max(initial=0.0) < 1e-6 and np.abs(new_t - theta).max(initial=0.0) < 1e-6
        w, theta, momentum = new_w, new_t, following
        if done:
            break
        value, g_w, g_t = loss_parts(v, u)
    cuts = np.cumsum(np.concatenate((theta[:1], np.exp(theta[1:]))))
    some = np.flatnonzero(w)
    return OrdinalModel(dict(zip(kept[some].tolist(), w[some].tolist())), cuts.tolist())


def grade_of(quality: Column, toxic: Column) -> Column:
    """Rating of a labelled row: toxic 0, of low quality 1, else 2; a null label counts as not toxic or of high quality."""
    return F.when(toxic == 1, 0).when(quality == 0, 1).otherwise(2)


def train(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS) -> OrdinalModel:
    """Fit on at most ``max_rows`` labelled documents, chosen by the digest of ``doc_id``; features are made on the executors."""
    rated = labels.where("quality IS NOT NULL OR toxic IS NOT NULL").groupBy("doc_id").agg(F.min("quality").alias("quality"), F.max("toxic").alias("toxic"))
    rated = rated.select("doc_id", F.coalesce(grade_of(F.col("quality"), F.col("toxic")), F.lit(2)).alias("grade"))
    rated = rated.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    chosen = docs.select("doc_id", "text").join(F.broadcast(rated), "doc_id")

    def make():
        features = Features()

        def step(batch):
            rows = [(i, g, np.array(sorted(features.of(t)), "<i4").tobytes()) for i, g, t in zip(batch["doc_id"], batch["grade"], batch["text"])]
            return columns_of(rows, ("doc_id", "grade", "features"))

        return step

    rows = map_batches(chosen.select("doc_id", "grade", "text"), make, f"doc_id {dict(docs.dtypes)['doc_id']}, grade int, features binary").collect()
    rows = sorted(rows, key=lambda r: (r["doc_id"], bytes(r["features"])))[:max_rows]
    return fit_ordinal([np.frombuffer(r["features"], "<i4") for r in rows], np.array([r["grade"] for r in rows], np.int64), 3)


def scored(docs: DataFrame, model: OrdinalModel, columns: list[str] | None = None) -> DataFrame:
    """``docs`` with ``expected_grade``, ``good_probability`` and ``kept``, scored over whole texts.

    Null and empty texts have no features and get the model's base rate. Repeated rows get equal scores. A column of ``docs`` that
    is named like a result gives way to it.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)  # at most a weight for each feature of the bounded sample

    shape = T.StructType.fromDDL("expected_grade double, good_probability double")

    @F.arrow_udf(shape)
    def score(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        features, model = Features(), shared.value
        for texts in batches:
            out = []
            for at in range(0, len(texts), ROWS_AT_ONCE):
                for t in texts.slice(at, ROWS_AT_ONCE).to_pylist():
                    tails = model.tails(model.score(features.of(t)))
                    out.append((round(sum(tails), 9), round(tails[-1], 9)))
            e, g = (pa.array(x, pa.float64()) for x in (zip(*out) if out else ((), ())))
            yield pa.StructArray.from_arrays([e, g], ["expected_grade", "good_probability"])
        del features
        tidy()

    carried = [c for c in (docs.columns if columns is None else columns) if c not in ("expected_grade", "good_probability", "kept")]
    base = docs.select(*(docs[c] for c in carried), score(docs["text"]).alias("_score"))
    keep = [base[c] for c in base.columns if c != "_score"]
    return base.select(*keep, base["_score.expected_grade"].alias("expected_grade"), base["_score.good_probability"].alias("good_probability"), (base["_score.good_probability"] >= KEEP_PROBABILITY).alias("kept"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return scored(docs, train(docs, table(spark, sf_dir, "labels")), ["doc_id"])


QUERIES = {"op8_quality": op8_quality}
