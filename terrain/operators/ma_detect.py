"""Sustained declines: detrended series, 12-month moving average, months far below for a year or more."""

from __future__ import annotations

from statistics import NormalDist

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .smooth import _all, detrend, moving_average, standardize


def theta_for(alpha: float) -> float:
    """Threshold of a one-sided significance level."""
    return -NormalDist().inv_cdf(alpha)


def scored(panel: DataFrame, scale: str = "z", width: int = 12, align: str = "trailing", trend: str = "linear") -> DataFrame:
    """(loc, t, x, ma, z). scale z: over the smoothed series' own deviation; relative: share of the series' mean level;
    yoy: change on the year before, over the changes' deviation."""
    smooth = moving_average(detrend(panel, trend), width, align)
    if scale == "z":
        return standardize(smooth, "ma").select("loc", "t", "x", "ma", "z")
    if scale == "relative":
        level = F.avg("x").over(_all("loc"))
        return smooth.withColumn("z", F.col("ma") / F.when(F.abs(level) > 1e-9, level)).select("loc", "t", "x", "ma", "z")
    if scale == "yoy":
        change = smooth.withColumn("change", F.col("ma") - F.lag("ma", 12).over(Window.partitionBy("loc").orderBy("t")))
        sd = F.stddev_samp("change").over(_all("loc"))
        return change.withColumn("z", F.col("change") / F.when(sd > 1e-9, sd)).select("loc", "t", "x", "ma", "z")
    raise ValueError(scale)


def runs(scores: DataFrame, theta: float, min_months: int = 12) -> DataFrame:
    """(loc, event_no, t_start, t_end, months, depth): maximal runs of months with z < -theta of min_months or more."""
    return _runs(scores.where(F.col("z") < -theta), min_months, ["loc"])


def runs_at(scores: DataFrame, thetas: list[float], min_months: int = 12) -> DataFrame:
    """The same at several thresholds of one scoring, with a column theta."""
    return _runs(below_each(scores, thetas), min_months, ["theta", "loc"])


def below_each(scores: DataFrame, thetas: list[float]) -> DataFrame:
    """(theta, loc, t, z) of months with z < -theta, for each of the thresholds."""
    each = scores.where(F.col("z") < -min(thetas)).select("loc", "t", "z", F.explode(F.array(*map(F.lit, thetas))).alias("theta"))
    return each.where(F.col("z") < -F.col("theta"))


def _runs(below: DataFrame, min_months: int, by: list[str]) -> DataFrame:
    w = Window.partitionBy(*by).orderBy("t")
    below = below.withColumn("island", F.col("t") - F.row_number().over(w))
    found = below.groupBy(*by, "island").agg(F.min("t").alias("t_start"), F.max("t").alias("t_end"), F.count(F.lit(1)).cast("int").alias("months"), F.min("z").alias("depth"))
    found = found.where(F.col("months") >= min_months)
    return found.withColumn("event_no", F.row_number().over(Window.partitionBy(*by).orderBy("t_start"))).select(*by, "event_no", "t_start", "t_end", "months", "depth")


def detect_moving_average(panel: DataFrame, theta: float, min_months: int = 12, width: int = 12, align: str = "trailing", scale: str = "z", trend: str = "linear") -> DataFrame:
    return runs(scored(panel, scale, width, align, trend), theta, min_months)


def critical_threshold(scores: DataFrame, min_months: int = 12, z: str = "z") -> DataFrame:
    """(loc, theta_star): a location has an event at theta just where theta < theta_star. One number a series answers every theta."""
    w = Window.partitionBy("loc").orderBy("t").rowsBetween(1 - min_months, 0)
    worst = F.when(F.count(z).over(w) == min_months, F.max(z).over(w))
    return scores.withColumn("worst", worst).groupBy("loc").agg((-F.min("worst")).alias("theta_star"))


def threshold_sweep(crit: DataFrame, boxes: DataFrame, thetas: list[float]) -> DataFrame:
    """(theta, level, box_id, hits) over all thetas in one pass; boxes without a hit stay."""
    by = crit.join(boxes, "loc", "right").groupBy("level", "box_id").agg(*[F.sum(F.when(F.col("theta_star") > th, 1).otherwise(0)).alias(f"h{i}") for i, th in enumerate(thetas)])
    each = F.array(*[F.struct(F.lit(th).alias("theta"), F.col(f"h{i}").cast("bigint").alias("hits")) for i, th in enumerate(thetas)])
    return by.select("level", "box_id", F.explode(each).alias("e")).select("e.theta", "level", "box_id", "e.hits")


def score_trace(panel: DataFrame, loc: int, **how) -> DataFrame:
    """(t, x, ma, z) of one location; the filter reaches the scan."""
    return scored(panel.where(F.col("loc") == loc), **how).select("t", "x", "ma", "z")
