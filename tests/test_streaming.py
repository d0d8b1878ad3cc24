"""The streaming twin against the batch release."""

import pytest
from pyspark.sql import functions as F

from density_release.functions.privacy import Ledger, Privacy
from density_release.operators.histogram import cells_of
from density_release.plans.pipeline import noisy_spectrum, scale_of
from density_release.sources.catalog import table
from density_release.sources.views import domain_of, events_mobility
from density_release.streaming import queries, release

DOM = domain_of("w2", 16)
FREE = Ledger.for_evaluation()


def test_counts_equal_batch_and_last_slice_closes(spark, sf):
    got = {tuple(r) for r in queries.stream_tumbling(spark, sf).collect()}
    assert got == {tuple(r) for r in cells_of(events_mobility(spark, sf), DOM).collect()} and len({r[0] for r in got}) == 24


def test_release_equals_batch_noise(spark, sf):
    privacy = Privacy(1.0)
    made = release.run_release(release.tumbling_counts(release.source(spark, release.stage_files(spark, table(spark, sf, "events"))), DOM), release.StreamRelease(spark, DOM, privacy, ledger=FREE, release_id="release"))
    batch = noisy_spectrum(cells_of(events_mobility(spark, sf), DOM), DOM, privacy, scale_of(privacy, DOM), "release")
    a, b = ({r["t"]: r["body"] for r in f.collect()} for f in (made.frames(), batch))
    assert a == b and made.current().count() == 24 * 256


def test_stateful_bound(spark, sf):
    kept = release.run_to_memory(release.bound_stream(release.with_place(release.source(spark, release.stage_files(spark, table(spark, sf, "events"), heartbeat=False)), DOM), 9), "kept_rows")
    assert kept.groupBy("uid").count().agg(F.max("count")).first()[0] == 9


def test_late_rows_are_dropped_and_sliding_release_refused(spark, sf):
    events = table(spark, sf, "events")
    path = release.stage_files(spark, events.where("event_id < 900"))
    events.where("event_id = 0").withColumn("event_id", F.lit(10_000).cast("long")).coalesce(1).write.mode("append").parquet(path)
    n = release.run_to_memory(release.tumbling_counts(release.source(spark, path), DOM), "late_rows").where("t BETWEEN 0 AND 23").agg(F.sum("n")).first()[0]
    assert n == events.where("event_id < 900").count()
    with pytest.raises(ValueError):
        release.sliding_counts(events, "30 hours", "15 hours", Privacy(1.0))


def test_rate_source_has_the_source_shape(spark, sf):
    files = release.source(spark, release.stage_files(spark, table(spark, sf, "events").limit(5), heartbeat=False))
    assert [(n, t) for n, t in release.rate_source(spark).dtypes] == [(n, t) for n, t in files.dtypes]


def test_empty_slices_are_released_too(spark, sf):
    """Slices without a report come out as noise: their absence would tell that nobody was there."""
    events = table(spark, sf, "events").where("event_id % 2 = 0")
    some = events.where(F.expr(f"{release.EVENT_SLICES.sql('ts')} NOT IN (5, 23)"))
    ledger = Ledger(1.0, 1e-5)
    made = release.StreamRelease(spark, DOM, Privacy(1.0), ledger=ledger, release_id="s")
    release.run_release(release.tumbling_counts(release.source(spark, release.stage_files(spark, some)), DOM), made, through=DOM.T)
    assert sorted(r["t"] for r in made.frames().select("t").collect()) == list(range(24))
    with pytest.raises(ValueError):
        release.StreamRelease(spark, DOM, Privacy(1.0), ledger=ledger)


def test_stateful_bound_holds_over_chunks(spark, sf):
    """The earliest of a batch are kept, however Arrow cuts it."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "3")
    try:
        kept = release.run_to_table(release.bound_stream(release.with_place(release.source(spark, release.stage_files(spark, table(spark, sf, "events"), parts=1, heartbeat=False)), DOM), 2))
        got = {tuple(r) for r in kept.select("uid", "rid").collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    rows = [(r["uid"], r["t"], r["rid"]) for r in events_mobility(spark, sf).where("t BETWEEN 0 AND 23").collect()]
    want = {(u, rid) for u in {r[0] for r in rows} for _, _, rid in sorted(r for r in rows if r[0] == u)[:2]}
    assert got == want
