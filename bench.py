"""Headline queries at ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]``: one warm-up, then the median of two timed runs; one JSON line."""

from __future__ import annotations

import json
import os
import statistics
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))


def main() -> None:
    from density_release.baselines.releases import NAMES, release_baseline
    from density_release.denoise.training import TrainSpec, denoise, train
    from density_release.functions.privacy import Ledger, Privacy
    from density_release.operators.bounding import bound_contributions
    from density_release.operators.histogram import cells_of, from_frames
    from density_release.operators.selection import BandRule
    from density_release.plans.pipeline import reconstruct, release_spectrum, written
    from pyspark.sql import functions as F

    from density_release.session import local_session
    from density_release.sources.views import domain_of, events_mobility, ship_months
    from density_release.tasks.measures import evaluate_many

    spark = local_session(CPUS)
    spark.sparkContext.setLogLevel("ERROR")
    domain, privacy, ledger = domain_of("w2", 128), Privacy(1.0), Ledger.for_evaluation()

    def drain(df) -> None:
        df.write.format("noop").mode("overwrite").save()

    records = events_mobility(spark, SF_DIR)
    truth = written(cells_of(records, domain), "truth")
    stage = release_spectrum(records, domain, privacy, BandRule(), ledger=ledger, cells=truth)
    fit = train(stage.frames, stage.band, TrainSpec(epochs=60), domain.T)
    released = written(reconstruct(stage).withColumn("release", F.lit("stage A")), "released")
    wide = release_spectrum(events_mobility(spark, SF_DIR), domain_of("w2", 384), privacy, BandRule(), ledger=ledger)
    runs = {
        "count_w2_h128": lambda: drain(cells_of(events_mobility(spark, SF_DIR), domain)),
        "count_w3_h50": lambda: drain(cells_of(ship_months(spark, SF_DIR), domain_of("w3", 50))),
        "bound_k9_w2": lambda: drain(bound_contributions(events_mobility(spark, SF_DIR), 9)),
        "spectrum_and_band": lambda: release_spectrum(truth, domain, privacy, BandRule(), ledger=ledger, cells=truth),
        "reconstruct": lambda: drain(reconstruct(stage)),
        "train_full_60_epochs": lambda: train(stage.frames, stage.band, TrainSpec(epochs=60), domain.T),
        "publish_full": lambda: drain(from_frames(denoise(stage.frames, fit), domain)),
        "evaluate_three_tasks": lambda: evaluate_many(truth, released, domain, "release").collect(),
        "train_convolution_one_epoch_h384": lambda: train(wide.frames, wide.band, TrainSpec(model="conv", epochs=1), 24),
        **{f"publish_{n}": lambda n=n: drain(release_baseline(n, truth, domain, privacy, ledger=ledger)) for n in NAMES},
    }
    found = {}
    for name, run in runs.items():
        run()
        times = []
        for _ in range(2):
            began = time.perf_counter()
            run()
            times.append(time.perf_counter() - began)
        found[name] = round(statistics.median(times), 3)
    print(json.dumps({"metric": "sum of headline queries", "value": round(sum(found.values()), 3), "unit": "sec", "queries": found, "sf": SF_DIR.rstrip("/").rpartition("sf")[2], "cpus": CPUS}))


if __name__ == "__main__":
    main()
