"""The multilevel index: a few series of every box of every level, with each one's critical threshold."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import ma_detect, panel, rw_detect
from .cluster import box_lloyd
from .grid import SMALL, Profile, box_of
from .sampling import sample


def critical(series: DataFrame, detector: str = "ma", **how) -> DataFrame:
    """(loc, theta_star) by either detector."""
    if detector == "ma":
        return ma_detect.critical_threshold(ma_detect.scored(panel.unpack(series), **how))
    return rw_detect.critical_threshold(rw_detect.scores(rw_detect.connectivity(series, **how)))


def build_index(series: DataFrame, strategy: str = "farthest", profile: Profile = SMALL, mode: str = "independent", detector: str = "ma", clustered: DataFrame | None = None, thresholds: DataFrame | None = None, **how) -> DataFrame:
    """(strategy, level, box_id, loc, cluster, dist, pick, theta_star). independent: every level clusters all its pixels;
    nested: a level clusters the samples of the one below. A clustering or thresholds that are there already serve any strategy."""
    if mode == "independent":
        picked = sample(box_lloyd(series, profile) if clustered is None else clustered, strategy, profile)
    else:
        picked, left = None, series
        for level in (1, 2, 3):
            one = sample(box_lloyd(left, profile, levels=(level,)), strategy, profile)
            picked = one if picked is None else picked.unionByName(one)
            left = left.join(one.select("loc"), "loc", "left_semi")
    known = critical(series, detector, **how) if thresholds is None else thresholds
    return picked.join(known, "loc", "left").select(F.lit(strategy).alias("strategy"), "level", "box_id", "loc", "cluster", "dist", "pick", "theta_star")


def level0(series: DataFrame) -> DataFrame:
    """(level, box_id, loc): every pixel by itself, for what the index is compared with."""
    return series.select(F.lit(0).alias("level"), F.col("loc").alias("box_id"), "loc")


def refresh_boxes(index: DataFrame, series: DataFrame, top_boxes: list[int], strategy: str = "farthest", profile: Profile = SMALL) -> DataFrame:
    """The index with all levels of some top boxes built anew: only their series are read."""
    top = box_of(F.col("loc"), 3, profile)
    new = build_index(series.where(top.isin(top_boxes)), strategy, profile)
    return index.where(~top.isin(top_boxes)).unionByName(new)


def box_stats(boxes: DataFrame) -> DataFrame:
    return boxes.groupBy("level", "box_id").agg(F.count(F.lit(1)).alias("n_loc"))
