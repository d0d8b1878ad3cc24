"""Cell-count, hotspot and forecast tasks with their error measures, and errors of whole fields."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from density_release.domain import DensityDomain
from density_release.operators.histogram import densify


def _pick(seed: int, k: int) -> str:
    """Seeded place of the k-th of a query's coordinates; integer arithmetic shared by all engines."""
    return f"((id * 48271 + {seed * 7919 + k * 104729 + 17}) % 2147483647 * 16807 % 2147483647)"


def sample_queries(spark: SparkSession, domain: DensityDomain, n: int, seed: int = 1) -> DataFrame:
    """``qid, t, i, j`` uniform over the tensor, by a seeded digest of the query number."""
    at = [f"cast({_pick(seed, k)} % {m} AS INT)" for k, m in enumerate((domain.T, domain.H, domain.Q))]
    return spark.range(n).select(F.col("id").alias("qid"), F.expr(at[0]).alias("t"), F.expr(at[1]).alias("i"), F.expr(at[2]).alias("j"))


def sample_occupied(cells: DataFrame, n: int, seed: int = 1) -> DataFrame:
    """``n`` occupied cells of the truth, those of the smallest seeded digests."""
    order = F.expr(f"(cast(t AS BIGINT) * 1000003 + i * 7919 + j * 104729 + {seed}) % 2147483647 * 48271 % 2147483647")
    top = cells.select("t", "i", "j").orderBy(order, "t", "i", "j").limit(n)
    return top.withColumn("qid", F.row_number().over(Window.orderBy("t", "i", "j")).cast("long"))


def relative_error(truth: DataFrame, released: DataFrame, queries: DataFrame, psi: float = 1.0) -> DataFrame:
    """Mean of |y - n| / max(n, psi) over the queried cells; cells that either side lacks count as zero."""
    q = F.broadcast(queries)
    rows = q.join(truth.select("t", "i", "j", "n"), ["t", "i", "j"], "left").join(released.select("t", "i", "j", "y"), ["t", "i", "j"], "left")
    n, y = F.coalesce("n", F.lit(0)).cast("double"), F.coalesce("y", F.lit(0.0))
    return rows.agg(F.avg(F.abs(y - n) / F.greatest(n, F.lit(float(psi)))).alias("re"), F.count("*").alias("n_queries"))


def hotspot(cells: DataFrame, queries: DataFrame, value: str = "n", by: tuple[str, ...] = ()) -> DataFrame:
    """Answer of each query ``qid, t, qi, qj, nu, radius``: the nearest cell in its square with density over nu, else the densest.

    Cells and queries meet on tiles of the side of the radius, an equi-join with a remaining range filter; a query reaches nine
    tiles at most. Ties go to the smaller distance, row and column. ``cells`` must hold all cells of the domain;
    columns ``by`` tell several releases apart, each answered for itself.
    """
    side = F.greatest(F.col("radius"), F.lit(1))
    near = queries.withColumn("side", side).withColumn("ti", F.explode(F.sequence(F.floor((F.col("qi") - F.col("radius")) / F.col("side")).cast("int"), F.floor((F.col("qi") + F.col("radius")) / F.col("side")).cast("int"))))
    near = near.withColumn("tj", F.explode(F.sequence(F.floor((F.col("qj") - F.col("radius")) / F.col("side")).cast("int"), F.floor((F.col("qj") + F.col("radius")) / F.col("side")).cast("int"))))
    sides = F.broadcast(near.select("side").distinct())
    tiled = cells.join(sides).withColumn("ti", F.floor(F.col("i") / F.col("side")).cast("int")).withColumn("tj", F.floor(F.col("j") / F.col("side")).cast("int"))
    rows = near.join(tiled, ["t", "side", "ti", "tj"]).where((F.abs(F.col("i") - F.col("qi")) <= F.col("radius")) & (F.abs(F.col("j") - F.col("qj")) <= F.col("radius")))
    d = F.sqrt(((F.col("i") - F.col("qi")) * (F.col("i") - F.col("qi")) + (F.col("j") - F.col("qj")) * (F.col("j") - F.col("qj"))).cast("double"))
    rows = rows.withColumn("d", d).withColumn("x", F.col(value).cast("double"))
    best = rows.groupBy(*by, "qid").agg(
        F.min(F.when(F.col("x") > F.col("nu"), F.struct("d", "i", "j"))).alias("over"),
        F.min(F.struct((-F.col("x")).alias("x"), "d", "i", "j")).alias("top"),
    )
    pick = lambda c: F.coalesce(F.col(f"over.{c}"), F.col(f"top.{c}")).alias(c)
    return best.select(*by, "qid", pick("d"), pick("i"), pick("j"), F.col("over").isNotNull().alias("found"))


def hotspot_queries(spark: SparkSession, domain: DensityDomain, n: int, nu: float, radius: int, seed: int = 3) -> DataFrame:
    q = sample_queries(spark, domain, n, seed)
    return q.select("qid", "t", F.col("i").alias("qi"), F.col("j").alias("qj"), F.lit(float(nu)).alias("nu"), F.lit(int(radius)).alias("radius"))


def density_threshold(cells: DataFrame, level: float = 0.9) -> float:
    """Percentile of the occupied true cells, for evaluation only."""
    return float(cells.agg(F.percentile("n", level).alias("nu")).first()["nu"] or 0.0)


def hotspot_mae(truth: DataFrame, released: DataFrame, queries: DataFrame) -> DataFrame:
    a = hotspot(truth, queries, "n").select("qid", F.col("d").alias("da"))
    b = hotspot(released, queries, "y").select("qid", F.col("d").alias("db"))
    return a.join(b, "qid").agg(F.avg(F.abs(F.col("da") - F.col("db"))).alias("mae"), F.count("*").alias("n_queries"))


def array_series(cells: DataFrame, value: str = "n", by: tuple[str, ...] = ()) -> DataFrame:
    """``i, j, s``: each cell's values in slice order, for each of ``by``. Needs all cells of the domain."""
    rows = F.array_sort(F.collect_list(F.struct("t", F.col(value).cast("double").alias("x"))))
    return cells.groupBy(*by, "i", "j").agg(rows.alias("r")).select(*by, "i", "j", F.col("r.x").alias("s"))


def autocorrelation(s: str, lag: int) -> Column:
    """Autocorrelation of an array column at a lag; null for constant series."""
    mean = F.aggregate(s, F.lit(0.0), lambda a, x: a + x) / F.size(s)
    z = F.transform(s, lambda x: x - mean)
    own = F.aggregate(z, F.lit(0.0), lambda a, x: a + x * x)
    late = F.slice(z, F.lit(lag + 1), F.size(s) - F.lit(lag))
    cross = F.aggregate(F.zip_with(late, F.slice(z, F.lit(1), F.size(s) - F.lit(lag)), lambda x, y: x * y), F.lit(0.0), lambda a, x: a + x)
    return F.when(own > 0, cross / own)


def seasonal_series(series: DataFrame, sp: int = 3, z: float = 1.645) -> DataFrame:
    """Series of at least three seasons whose autocorrelation at the season is over its 90% bound under shorter lags alone."""
    out = series.where(F.size("s") >= 3 * sp)
    for lag in range(1, sp + 1):
        out = out.withColumn(f"a{lag}", autocorrelation("s", lag))
    short = sum((F.col(f"a{lag}") * F.col(f"a{lag}") for lag in range(1, sp)), F.lit(0.0))
    bound = F.lit(z) * F.sqrt((F.lit(1.0) + F.lit(2.0) * short) / F.size("s"))
    return out.where(F.abs(F.col(f"a{sp}")) > bound).select("i", "j", "s")


def forecast(series: DataFrame, model: str = "seasonal_naive", h: int = 3, sp: int = 3, by: tuple[str, ...] = ()) -> DataFrame:
    """``i, j, f``: the last h values predicted from those before. Models: seasonal_naive, mean, drift, holt_winters."""
    past = F.slice("s", F.lit(1), F.size("s") - F.lit(h))
    n = F.size("s") - F.lit(h)
    if model == "holt_winters":
        return _holt_winters(series.select("i", "j", past.alias("s")), h, sp)
    if model == "mean":
        f = F.array_repeat(F.aggregate(past, F.lit(0.0), lambda a, x: a + x) / n, h)
    elif model == "drift":
        first, last = F.element_at("s", 1), F.element_at("s", (n).cast("int"))
        f = F.transform(F.sequence(F.lit(1), F.lit(h)), lambda k: last + k * (last - first) / (n - 1))
    else:
        f = F.transform(F.sequence(F.lit(0), F.lit(h - 1)), lambda k: F.element_at("s", (n - F.lit(sp) + 1 + F.pmod(k, F.lit(sp))).cast("int")))
    return series.select(*by, "i", "j", f.alias("f"))


def holt_winters_fit(s: np.ndarray, h: int, sp: int) -> np.ndarray:
    """Additive smoothing with the grid's best one-step error, for a matrix of series; deterministic."""
    n, best, out = s.shape[1], np.full(len(s), np.inf), np.zeros((len(s), h))
    steps = (0.1, 0.3, 0.5, 0.7, 0.9)
    for a in steps:
        for b in steps:
            for c in steps:
                level, trend = s[:, :sp].mean(axis=1), (s[:, sp : 2 * sp].mean(axis=1) - s[:, :sp].mean(axis=1)) / sp
                season = [s[:, k] - level for k in range(sp)]
                error = np.zeros(len(s))
                for t in range(sp, n):
                    now = season[t % sp]
                    error += (s[:, t] - (level + trend + now)) ** 2
                    new = a * (s[:, t] - now) + (1 - a) * (level + trend)
                    trend = b * (new - level) + (1 - b) * trend
                    season[t % sp] = c * (s[:, t] - new) + (1 - c) * now
                    level = new
                better = error < best
                best = np.where(better, error, best)
                out[better] = np.stack([level + (k + 1) * trend + season[(n + k) % sp] for k in range(h)], axis=1)[better]
    return out


def _holt_winters(past: DataFrame, h: int, sp: int) -> DataFrame:
    schema = pa.schema([("i", pa.int32()), ("j", pa.int32()), ("f", pa.list_(pa.float64()))])

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                s = np.array(batch.column("s").to_pylist(), float)
                f = holt_winters_fit(s, h, sp)
                yield pa.RecordBatch.from_pydict({"i": batch.column("i"), "j": batch.column("j"), "f": list(f)}, schema=schema)

    return past.mapInArrow(run, "i int, j int, f array<double>")


def smape(actual: Column, predicted: Column) -> Column:
    """Mean of |a - f| / ((|a| + |f|) / 2) over two arrays; 0/0 counts as zero, so it is at most two."""
    term = F.zip_with(actual, predicted, lambda a, f: F.when(F.abs(a) + F.abs(f) > 0, F.abs(a - f) / ((F.abs(a) + F.abs(f)) / 2)).otherwise(F.lit(0.0)))
    return F.aggregate(term, F.lit(0.0), lambda x, y: x + y) / F.size(actual)


def forecast_smape(truth: DataFrame, released: DataFrame, model: str = "seasonal_naive", h: int = 3, sp: int = 3) -> DataFrame:
    """sMAPE of forecasts made on the release against the true last h values, over series whose truth is seasonal."""
    true = seasonal_series(array_series(truth, "n"), sp)
    made = forecast(array_series(released, "y").join(true.select("i", "j"), ["i", "j"], "left_semi"), model, h, sp)
    last = F.slice("s", F.size("s") - F.lit(h - 1), F.lit(h))
    rows = true.select("i", "j", last.alias("a")).join(made, ["i", "j"]).select(smape(F.col("a"), F.col("f")).alias("e"))
    return rows.agg(F.avg("e").alias("smape"), F.count("*").alias("n_queries"))


def field_error(truth: DataFrame, released: DataFrame, domain: DensityDomain) -> DataFrame:
    """RMSE, mean and largest absolute error over all cells, and the share of the truth's energy that the release keeps."""
    rows = densify(truth, domain).join(released.select("t", "i", "j", "y"), ["t", "i", "j"], "left").withColumn("y", F.coalesce("y", F.lit(0.0)))
    e = F.col("y") - F.col("n")
    return rows.agg(F.sqrt(F.avg(e * e)).alias("rmse"), F.avg(F.abs(e)).alias("l1"), F.max(F.abs(e)).alias("max_error"), F.sum(e * e).alias("noise_energy"), (F.sum(F.col("y") * F.col("n")) / F.sum(F.col("n") * F.col("n"))).alias("kept"))


def evaluate(truth: DataFrame, released: DataFrame, domain: DensityDomain, n_queries: int = 1000, psi: float = 1.0, seed: int = 1, nu: float | None = None, model: str = "seasonal_naive") -> DataFrame:
    """One row for each task and measure: ``task, measure, value, n_queries``. ``truth`` are sparse true cells."""
    spark = truth.sparkSession
    dense = densify(truth, domain)
    nu = density_threshold(truth) if nu is None else nu
    queries = hotspot_queries(spark, domain, n_queries, nu, max(1, domain.H // 8), seed + 2)
    parts = [
        relative_error(truth, released, sample_queries(spark, domain, n_queries, seed), psi).select(F.lit("cell_count").alias("task"), F.lit("re").alias("measure"), F.col("re").alias("value"), "n_queries"),
        relative_error(truth, released, sample_occupied(truth, n_queries, seed), psi).select(F.lit("cell_count_occupied").alias("task"), F.lit("re").alias("measure"), F.col("re").alias("value"), "n_queries"),
        hotspot_mae(dense, released, queries).select(F.lit("hotspot").alias("task"), F.lit("mae").alias("measure"), F.col("mae").alias("value"), "n_queries"),
        forecast_smape(dense, released, model).select(F.lit("forecast").alias("task"), F.lit("smape").alias("measure"), F.col("smape").alias("value"), "n_queries"),
        field_error(truth, released, domain).select(F.lit("field").alias("task"), F.lit("rmse").alias("measure"), F.col("rmse").alias("value"), F.lit(domain.T * domain.cells).cast("long").alias("n_queries")),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def evaluate_many(truth: DataFrame, released: DataFrame, domain: DensityDomain, by: str, n_queries: int = 1000, psi: float = 1.0, seed: int = 1, model: str = "seasonal_naive") -> DataFrame:
    """``evaluate`` for many releases at once, told apart by the column ``by``: ``by, task, measure, value``.

    Each release must hold all cells. Truth is densified and its own answers found once, and each task is one pass over all releases.
    """
    from density_release.plans.pipeline import written

    spark, dense = truth.sparkSession, written(densify(truth, domain), "dense-truth")
    row = lambda task, measure, value: (F.lit(task).alias("task"), F.lit(measure).alias("measure"), value.cast("double").alias("value"))
    asked = sample_queries(spark, domain, n_queries, seed).withColumn("task", F.lit("cell_count")).unionByName(sample_occupied(truth, n_queries, seed).select("qid", "t", "i", "j").withColumn("task", F.lit("cell_count_occupied")))
    cells = released.join(F.broadcast(asked.join(dense, ["t", "i", "j"])), ["t", "i", "j"])
    counts = cells.groupBy(by, "task").agg(F.avg(F.abs(F.col("y") - F.col("n")) / F.greatest(F.col("n").cast("double"), F.lit(float(psi)))).alias("e"))
    queries = hotspot_queries(spark, domain, n_queries, density_threshold(truth), max(1, domain.H // 8), seed + 2)
    spots = hotspot(released, queries, "y", (by,)).withColumnRenamed("d", "db").join(hotspot(dense, queries).select("qid", "d"), "qid")
    true = seasonal_series(array_series(dense))
    last = true.select("i", "j", F.slice("s", F.size("s") - F.lit(2), F.lit(3)).alias("a"))
    made = forecast(array_series(released.join(F.broadcast(true.select("i", "j")), ["i", "j"], "left_semi"), "y", (by,)), model, by=(by,)).join(F.broadcast(last), ["i", "j"])
    e = F.col("y") - F.col("n")
    parts = [
        counts.select(by, "task", F.lit("re").alias("measure"), F.col("e").alias("value")),
        spots.groupBy(by).agg(F.avg(F.abs(F.col("d") - F.col("db"))).alias("e")).select(by, *row("hotspot", "mae", F.col("e"))),
        made.groupBy(by).agg(F.avg(smape(F.col("a"), F.col("f"))).alias("e")).select(by, *row("forecast", "smape", F.col("e"))),
        released.join(dense, ["t", "i", "j"]).groupBy(by).agg(F.sqrt(F.avg(e * e)).alias("e")).select(by, *row("field", "rmse", F.col("e"))),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def improvement_ratio(results: DataFrame, reference: str) -> DataFrame:
    """Each method's error over the reference method's, by setting: least, mean and largest."""
    keys = [c for c in ("dataset", "eps", "k", "task", "measure") if c in results.columns]
    own = results.where(F.col("method") == reference).select(*keys, F.col("value").alias("ref"))
    rows = results.where(F.col("method") != reference).join(own, keys).where("ref > 0").withColumn("ratio", F.col("value") / F.col("ref"))
    return rows.groupBy("task").agg(F.min("ratio").alias("least"), F.avg("ratio").alias("mean"), F.max("ratio").alias("most"), F.count("*").alias("pairs"))
