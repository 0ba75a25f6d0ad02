"""Times of the headline queries. Prints one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1) and BENCH_CPUS (default 8) set the tables and the cores; every query runs as a whole action into a
sink that drops its rows. `index_build` is the time to cluster, score and write the index that later questions read. Levels and clicks are
medians of BENCH_RUNS (default 3) runs.

BENCH_FACTOR (default 1) above 1 runs no queries, but both detectors at all levels over the raster replicated so many times, under the profile
`PAPER` (boxes of 16, 64 and 256 pixels a side, 50, 100 and 100 samples).
"""

from __future__ import annotations

import json
import os
import sys
import time
from statistics import median

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

HEADLINE = (
    "ma_events_part", "rw_events_part", "critical_threshold_ma", "threshold_sweep", "index_samples_farthest", "sampling_loss_farthest",
    "work_per_level", "frequency_exact_l3", "start_view", "drill_view", "event_clusters", "detection_quality",
    "sampling_loss_table", "sampling_loss_grid", "retune", "index_stored_drill", "start_view_rw", "drill_view_rw", "sampling_loss_grid_rw",
)


def session() -> SparkSession:
    cpus = os.environ.get("BENCH_CPUS", "8")
    made = (
        SparkSession.builder.master(f"local[{cpus}]")
        .appName("bench")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.host", "127.0.0.1")
        .getOrCreate()
    )
    made.sparkContext.setLogLevel("ERROR")
    return made


def timed(run) -> float:
    began = time.time()
    run().write.format("noop").mode("overwrite").save()
    return round(time.time() - began, 3)


def levels(spark: SparkSession, sf_dir: str, factor: int) -> dict[str, float]:
    """Both detectors over all series, the samples of each level, and what one click reads (the tables of the paper's timings)."""
    from terrain.operators import cluster, grid, ma_detect, panel, rw_detect, sampling
    from terrain.plans import detection, exploration

    profile, series, out = grid.SMALL, detection.series(spark, sf_dir), {}
    if factor > 1:
        size = series.agg(F.max("loc") + 1).first()[0]
        series = series.join(spark.range(factor).withColumnRenamed("id", "copy")).select((F.col("loc") + F.col("copy") * size).alias("loc"), "xs")
        profile = grid.PAPER
    series = series.repartition("loc").cache()
    n = series.count()
    if factor > 1:
        began = time.time()
        samples = sampling.sample(cluster.box_lloyd(series, profile), "farthest", profile).cache()
        samples.count()
        out["index_samples"] = round(time.time() - began, 3)
    else:
        samples = exploration.samples(spark, sf_dir).cache()
        samples.count()
    box = grid.box_of(F.col("loc"), 1, profile)
    leaf = F.col("loc").isin(grid.pixels_of(0, 1, profile)) if factor == 1 else box == 0
    clicks = {
        "2-1": samples.where((F.col("level") == 1) & (grid.parent(F.col("box_id")) == 0)),
        "3-2": samples.where((F.col("level") == 2) & (grid.parent(F.col("box_id")) == 0)),
        "top": samples.where(F.col("level") == 3),
    }
    of = lambda picked: series.join(picked.select("loc").distinct(), "loc")
    parts = {"level0": series} | {f"level{i}": of(samples.where(F.col("level") == i)) for i in (1, 2, 3)}
    parts |= {"drill_1-0": series.where(leaf)} | {f"drill_{k}": of(v) for k, v in clicks.items()}
    runs = int(os.environ.get("BENCH_RUNS", "3"))
    for name, own in parts.items():
        out[f"ma_{name}"] = round(median(timed(lambda own=own: ma_detect.detect_moving_average(panel.unpack(own), 1.0)) for _ in range(runs)), 3)
        out[f"rw_{name}"] = round(median(timed(lambda own=own: rw_detect.detect_random_walk(own, 2.5)) for _ in range(runs)), 3)
    return out | {"series": n}


def main() -> None:
    sf_dir, factor = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), int(os.environ.get("BENCH_FACTOR", "1"))
    spark = session()
    from terrain import register
    from terrain.plans import exploration

    queries = register.queries()
    timed(lambda: queries["ma_events_supplier"](spark, sf_dir))  # start of the JVM and of Python workers
    timed(lambda: queries["rw_lowest"](spark, sf_dir))
    took = {}
    if factor == 1:
        began = time.time()
        exploration.index(spark, sf_dir)
        exploration.index(spark, sf_dir, detector="rw")
        took["index_build"] = round(time.time() - began, 3)
        took |= {name: timed(lambda name=name: queries[name](spark, sf_dir)) for name in HEADLINE}
    more = levels(spark, sf_dir, factor)
    n = more.pop("series")
    took |= more
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/")), "series": n}))


if __name__ == "__main__":
    main()
