"""Streaming twin: reports arrive as files, slices close behind the watermark, each closed slice is noised once."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from density_release.domain import DensityDomain, epoch_micros
from density_release.functions.privacy import Ledger, Privacy, cosine_matrix
from density_release.operators.histogram import from_frames, map_frames
from density_release.operators.selection import BandRule, frame_energy, hull, select_frequencies, with_p
from density_release.plans.pipeline import noisy_spectrum, scale_of, shared_folder
from density_release.sources.catalog import EVENT_SCHEMA
from density_release.sources.views import EVENT_SLICES, event_fields, mobility_of

WIDTH, OFFSET, DELAY = "30 hours", "12 hours", "1 hour"
HEARTBEAT_ID = -1


def stage_files(spark: SparkSession, events: DataFrame, parts: int = 3, heartbeat: bool = True) -> str:
    """A folder of event files in arrival order, and a heartbeat event behind the public end that closes the last slice."""
    path = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    chunk = F.expr(f"cast({EVENT_SLICES.sql('ts')} * {parts} div 24 AS INT)")
    for k in range(parts):
        events.where(chunk == k).coalesce(1).write.mode("append").parquet(path)
    if heartbeat:
        end = spark.range(2).select(
            F.lit(HEARTBEAT_ID).cast("long").alias("event_id"), F.expr("TIMESTAMP_NTZ'2024-01-31 12:00:00' + make_dt_interval(cast(id AS INT))").alias("ts"), F.lit(-1).cast("long").alias("user_id"), F.lit("heartbeat").alias("event_type"), F.lit(0.0).alias("value"), F.lit('{"k": 0}').alias("props")
        )
        for k in (0, 1):  # the second one moves past the watermark that the first has set
            end.where(F.second("ts") == 0).withColumn("ts", F.expr(f"ts + make_dt_interval({k})")).coalesce(1).write.mode("append").parquet(path)
    return path


def source(spark: SparkSession, path: str, glob: str | None = None, files_per_batch: int = 1) -> DataFrame:
    """File stream of events with an event-time column in UTC, whatever the session's zone."""
    reader = spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_batch)
    if glob:
        reader = reader.option("pathGlobFilter", glob)
    raw = reader.parquet(path)
    return raw.withColumn("at", F.timestamp_micros(F.expr(epoch_micros("ts"))))


def rate_source(spark: SparkSession, rows_per_second: int = 100) -> DataFrame:
    """Synthetic events for tests of long-running queries, in the shape of ``source``."""
    raw = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    ts = F.expr("TIMESTAMP_NTZ'2024-01-01 00:00:00' + make_dt_interval(0, 0, cast(value % 43200 AS INT))")
    fields = raw.select(F.col("value").alias("event_id"), ts.alias("ts"), (F.col("value") % 100).alias("user_id"), F.lit("rate").alias("event_type"), (F.col("value") % 5000 / 100.0).cast("double").alias("value"), F.concat(F.lit('{"k": '), (F.col("value") % 100).cast("string"), F.lit("}")).alias("props"))
    return fields.withColumn("at", F.timestamp_micros(F.expr(epoch_micros("ts"))))


def tumbling_counts(stream: DataFrame, domain: DensityDomain, delay: str = DELAY) -> DataFrame:
    """Counts of each closed slice and cell; windows of 30 hours that begin at the public start of the slices."""
    marked = stream.withWatermark("at", delay).dropDuplicatesWithinWatermark(["event_id", "at"])
    rows = with_place(marked, domain)
    w = F.window("at", WIDTH, startTime=OFFSET)
    return rows.groupBy(w, "i", "j").agg(F.count("*").alias("n")).select(slice_of("window.start").alias("t"), "i", "j", "n")


def with_place(marked: DataFrame, domain: DensityDomain) -> DataFrame:
    """Mobility cells of a marked event stream; the event time stays, heartbeats stay outside the domain's slices."""
    rows = mobility_of(event_fields(marked, keep=("at",)), keep=("at",))
    return rows.select("at", "uid", "rid", "t", F.expr(f"cast(x_u * {domain.H} div 1000000 AS INT)").alias("i"), F.expr(f"cast(y_u * {domain.Q} div 1000000 AS INT)").alias("j"))


def slice_of(start: str):
    return F.expr(f"cast((unix_micros({start}) - {EVENT_SLICES.start_us}) div {EVENT_SLICES.width_us} AS INT)")


def sliding_counts(stream: DataFrame, size: str, slide: str, privacy: Privacy | None = None) -> DataFrame:
    """Sliding counts for reports only: a report falls in several windows, so releasing them needs a larger sensitivity; refused with ``privacy``."""
    if privacy is not None:
        raise ValueError("sliding windows share reports: release tumbling slices and add them up instead")
    return stream.withWatermark("at", DELAY).groupBy(F.window("at", size, slide)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def bound_stream(records: DataFrame, k: int) -> DataFrame:
    """At most k reports of each user over the whole stream, the first that arrive; one counter of state for each user.

    ``records`` are ``uid, rid, t, i, j``. Of one batch the earliest by slice and ``rid`` are taken, however the batch is cut into
    chunks; no more than k rows are held. State has no expiry: a user who came back after one could exceed the bound.
    """

    def keep(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        used = state.get[0] if state.exists else 0
        kept = None
        for rows in batches:
            rows = rows if kept is None else pd.concat([kept, rows])
            kept = rows.sort_values(["t", "rid"], kind="stable").head(max(0, k - used))
        state.update((used + (0 if kept is None else len(kept)),))
        if kept is not None:
            yield kept

    shape = "uid long, rid long, t int, i int, j int"
    return records.select("uid", "rid", "t", "i", "j").groupBy("uid").applyInPandasWithState(keep, shape, "used int", "append", GroupStateTimeout.NoTimeout)


def stream_static_join(stream: DataFrame, users: DataFrame) -> DataFrame:
    """Events with attributes of a static table ``uid, ...``."""
    return stream.withColumnRenamed("user_id", "uid").join(users, "uid", "left")


class StreamRelease:
    """Noises each closed slice once and keeps it by slice number; all closed slices are rebuilt from the band of all so far.

    Slices close in order, so a closed slice closes all before it: those without a report are released too, as noise around zero,
    and whether a slice had reports stays hidden. The whole stream is one charge: slices are disjoint at event level, and a user's
    bound holds over the stream.
    """

    def __init__(self, spark: SparkSession, domain: DensityDomain, privacy: Privacy, rule: BandRule | None = None, *, ledger: Ledger, release_id: str | None = None, path: str | None = None):
        self.spark, self.domain, self.privacy, self.rule, self.release_id = spark, domain, privacy, rule or BandRule(), release_id or uuid.uuid4().hex
        self.path = path or f"{shared_folder(spark)}/stream-release-{uuid.uuid4().hex}"
        self.sigma, self.done = scale_of(privacy, domain), set()
        ledger.charge(self.release_id, f"{self.path}|{domain.fingerprint()}|{privacy!r}", "stream", privacy.eps, privacy.delta)

    def process(self, batch: DataFrame, epoch: int) -> None:
        """``foreachBatch`` target. A repeated batch overwrites its own slices with the same noise."""
        last = batch.agg(F.max("t")).first()[0]
        if last is not None and last >= 0:
            self._release(batch, min(last + 1, self.domain.T))

    def close(self, upto: int) -> None:
        """Release the slices before ``upto`` that closed without a report, known from the public clock alone."""
        empty = self.spark.range(0).select(*(F.lit(0).alias(c) for c in ("t", "i", "j")), F.lit(0).cast("long").alias("n"))
        self._release(empty, min(upto, self.domain.T))

    def _release(self, batch: DataFrame, upto: int) -> None:
        own = {r["t"] for r in batch.select("t").distinct().collect() if 0 <= r["t"] < upto}  # at most the public slices
        slices = sorted(own | (set(range(upto)) - self.done))
        self.done |= set(slices)
        if not slices:
            return
        frames = noisy_spectrum(batch.where(F.col("t").isin(slices)), self.domain, self.privacy, self.sigma, self.release_id).where(F.col("t").isin(slices))
        out = frames.withColumn("slice", F.col("t")).write.mode("overwrite").option("partitionOverwriteMode", "dynamic")
        out.partitionBy("slice").parquet(self.path)

    def frames(self) -> DataFrame:
        return self.spark.read.schema("t int, body array<double>").option("recursiveFileLookup", True).parquet(self.path)

    def current(self) -> DataFrame:
        """Cells of all closed slices; the tail probabilities have as many degrees as there are slices, odd numbers included."""
        frames = self.frames()
        closed = frames.count()
        H, Q = self.domain.H, self.domain.Q
        noise = self.privacy.noise
        row = hull(select_frequencies(with_p(frame_energy(frames, Q, self.sigma, noise), closed, noise), self.rule, self.domain.cells)).first()
        cx, cy = cosine_matrix(H)[:, : row["U"]], cosine_matrix(Q)[:, : row["V"]]
        return from_frames(map_frames(frames, lambda t, body: cx @ body.reshape(H, Q)[: cx.shape[1], : cy.shape[1]] @ cy.T), self.domain)


def run_to_table(stream: DataFrame) -> DataFrame:
    """Drive an appending stream over all that has arrived into Parquet files of the shared folder."""
    spark = stream.sparkSession
    checkpoint, path = (f"{shared_folder(spark)}/stream-{k}-{uuid.uuid4().hex}" for k in ("state", "out"))
    stream.writeStream.outputMode("append").format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def run_to_memory(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Drive a stream over all that has arrived into a temporary table on the driver: for small aggregates and tests."""
    spark = stream.sparkSession
    checkpoint = f"{shared_folder(spark)}/stream-state-{uuid.uuid4().hex}"
    query = stream.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def run_release(counts: DataFrame, release: StreamRelease, checkpoint: str | None = None, through: int = 0) -> StreamRelease:
    """Drive the release over all that has arrived; ``through`` says before which slice the public clock stands."""
    spark = counts.sparkSession
    checkpoint = checkpoint or f"{shared_folder(spark)}/stream-state-{uuid.uuid4().hex}"
    counts.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(release.process).trigger(availableNow=True).start().awaitTermination()
    release.close(through)
    return release

