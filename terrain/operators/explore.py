"""Exploration from the top map down to single pixels. With critical thresholds in the index a new theta is a filter."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import ma_detect
from .grid import SMALL, Profile, assign_boxes, pixels_of, row_col


def frequency(crit: DataFrame, theta: float, profile: Profile = SMALL, levels: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """(level, box_id, n_loc, n_hit, share) over all locations (loc, theta_star)."""
    return _shares(assign_boxes(crit.select("loc"), profile, levels).join(crit, "loc"), theta)


def frequency_estimate(index: DataFrame, theta: float) -> DataFrame:
    """The same from an index's samples; farthest samples overstate shares by design, n_loc says how many were looked at."""
    return _shares(index, theta)


def _shares(rows: DataFrame, theta: float) -> DataFrame:
    hit = F.sum(F.when(F.col("theta_star") > theta, 1).otherwise(0)).cast("bigint")
    return rows.groupBy("level", "box_id").agg(F.count(F.lit(1)).alias("n_loc"), hit.alias("n_hit")).withColumn("share", F.col("n_hit") / F.col("n_loc"))


def start_view(index: DataFrame, theta: float) -> DataFrame:
    return frequency_estimate(index.where("level = 3"), theta)


def drill_down(index: DataFrame, level: int, box_id: int, theta: float) -> DataFrame:
    """Samples' frequencies in the 16 boxes below a box: one range of box numbers."""
    return frequency_estimate(index.where((F.col("level") == level - 1) & F.col("box_id").between(16 * box_id, 16 * box_id + 15)), theta)


def leaf_view(panel: DataFrame, box_id: int, theta: float, profile: Profile = SMALL, **how) -> DataFrame:
    """(loc, row, col, t_start): the events of the pixels of a level-1 box, whose list reaches the scan as a filter."""
    inside = panel.where(F.col("loc").isin(pixels_of(box_id, 1, profile)))
    r, c = row_col(F.col("loc"), profile.width)
    return ma_detect.detect_moving_average(inside, theta, **how).select("loc", r.alias("row"), c.alias("col"), "t_start")


def top_boxes(freq: DataFrame, k: int) -> DataFrame:
    return freq.orderBy(F.desc("share"), "level", "box_id").limit(k)


def explore_path(index: DataFrame, theta: float) -> DataFrame:
    """(step, level, box_id, n_hit, share): the hottest box of the top map, then of the 16 below it, down to level 1. Three questions of
    a few rows each."""
    view, steps = start_view(index, theta), []
    for step, level in enumerate((3, 2, 1)):
        best = top_boxes(view, 1).first()
        if best is None:
            break
        steps.append((step, level, best["box_id"], best["n_hit"], float(best["share"])))
        view = drill_down(index, level, best["box_id"], theta)
    return index.sparkSession.createDataFrame(steps, "step int, level int, box_id long, n_hit long, share double")
