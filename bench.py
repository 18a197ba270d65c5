"""Headline timings: the detector against direct computation on the same series, one JSON line.

Series and thresholds are made and stored before the clock starts, as in the experiments, and timed apart; every run
writes all alarms to a sink that keeps none.  Beside every time stands the number of alarms.  The detector's figures are the
better of two runs after a first one, the baselines' one run.  Direct computation is by running sums (by two
overlapping tables for spreads a slice each) and by window frames that sum anew.
"""

from __future__ import annotations

import json
import os
import shutil
import tempfile
import time

from pyspark.sql import SparkSession

from spanwatch.functions.windows import levels_for, window_set
from spanwatch.operators import direct as D
from spanwatch.operators import search as S
from spanwatch.operators import thresholds as T
from spanwatch.operators.pyramid import overlap_pyramid
from spanwatch.operators.series import chunk_size, chunk_with_halo
from spanwatch.plans.metrics import timed
from spanwatch.plans.spec import MonitorSpec
from spanwatch.workloads import inputs as I

#: Name, series, and the factor of thresholds at which it has alarms to find.
SERIES = (("photons", I.PHOTONS, 4), ("volume", I.VOLUME_MINUTE, 4), ("spread", I.PRICE_MINUTE, 5))


def main() -> None:
    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    top = tempfile.mkdtemp(prefix="spanwatch-bench-")
    took: dict[str, float] = {}

    alarms: dict[str, int] = {}

    def prepared(name: str, i: I.Input, windows: list[int], xi: float):
        """The series and its thresholds, computed and stored."""
        spec = MonitorSpec(i.agg, tuple(windows), i.n)
        if not os.path.exists(f"{top}/{name}"):
            i.make(spark, d).write.parquet(f"{top}/{name}")
        series, key = spark.read.parquet(f"{top}/{name}"), f"{name}-{len(windows)}-{xi}"
        began = time.perf_counter()
        T.train_thresholds(series, spec, xi, i.train).write.parquet(f"{top}/thresholds-{key}")
        took[f"{name}_nw{len(windows)}_xi{xi}_thresholds"] = round(time.perf_counter() - began, 3)
        return series, spark.read.parquet(f"{top}/thresholds-{key}"), spec

    def case(name: str, i: I.Input, windows: list[int], xi: float, forms: tuple[str, ...]) -> None:
        series, thresholds, spec = prepared(name, i, windows, xi)
        key = f"{name}_nw{len(windows)}_xi{xi}"
        alarms[key] = S.detect(series, thresholds, spec).count()
        took[f"{key}_detect"] = round(min(timed(lambda: S.detect(series, thresholds, spec)) for _ in range(2)), 3)
        for form in forms:
            run = {"array": lambda: S.detect(series, thresholds, spec, detail="array"), "prefix": lambda: D.direct_prefix(series, thresholds, spec), "frames": lambda: D.direct_frames(series, thresholds, spec)}[form]
            took[f"{key}_{'detect_array' if form == 'array' else 'direct_' + form}"] = round(timed(run), 3)

    try:
        for name, i, headline_xi in SERIES:  # processing time by number of lengths, then by threshold
            if name == "photons":
                series, _, spec = prepared(name, i, window_set(5, 50), headline_xi)
                chunk, reach = chunk_size(spec.windows)
                build = lambda: overlap_pyramid(chunk_with_halo(series, chunk, reach), levels_for(list(spec.windows)), spec.kind, ("chunk",))
                took["photons_pyramid_build"] = round(min(timed(build), timed(build)), 3)
                shutil.rmtree(f"{top}/thresholds-{name}-50-{headline_xi}")
            for n_w in (5, 25, 50):
                forms = {5: ("prefix", "frames"), 25: ("array", "prefix", "frames"), 50: ("frames",) if name == "spread" else ("prefix",)}[n_w]
                case(name, i, window_set(5, n_w), headline_xi, forms)
            for xi in (3, 6, 8):
                case(name, i, window_set(5, 25), xi, ("prefix",) if xi == 8 else ())
    finally:
        spark.stop()
        shutil.rmtree(top, ignore_errors=True)
    headline = [f"{n}_nw50_xi{xi}_detect" for n, _, xi in SERIES]
    direct = [k for k in took if "_direct_" in k]
    speedups = {k.replace("_direct_", " over direct "): round(took[k] / took[k.split("_direct_")[0] + "_detect"], 2) for k in direct}
    print(json.dumps({"metric": "detection of bursts and spreads at 50 lengths, three series", "value": round(sum(took[h] for h in headline), 3), "unit": "sec", "queries": took, "alarms": alarms, "speedups": speedups, "sf": os.path.basename(d.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
