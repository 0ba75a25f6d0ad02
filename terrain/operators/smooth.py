"""Trend, season and scale of panels. All windows are a location's, so after a panel's own shuffle none is added."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _all(*by: str):
    return Window.partitionBy(*by).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


def detrend(panel: DataFrame, mode: str = "linear", x: str = "x", out: str = "e", keep_level: bool = False) -> DataFrame:
    """Residual of the straight line through a series; mode none copies it."""
    if mode == "none":
        return panel.withColumn(out, F.col(x))
    w = _all("loc")
    line = F.regr_intercept(x, "t").over(w) + F.regr_slope(x, "t").over(w) * F.col("t")
    level = F.avg(x).over(w) if keep_level else F.lit(0.0)
    return panel.withColumn(out, F.col(x) - line + level)


def moving_average(panel: DataFrame, width: int = 12, align: str = "trailing", x: str = "e", out: str = "ma") -> DataFrame:
    """Mean of `width` steps, null where the window isn't whole. align: trailing, leading, centered (one more before than
    after for an even width), centered2x (a centred mean of two neighbouring windows, half weights at both ends)."""
    lead = {"trailing": 0, "leading": width - 1, "centered": (width - 1) // 2, "centered2x": width // 2}[align]
    order = Window.partitionBy("loc").orderBy("t")

    def mean(first: int, last: int) -> Column:
        w = order.rowsBetween(first, last)
        return F.when(F.count(x).over(w) == last - first + 1, F.avg(x).over(w))

    if align == "centered2x":
        return panel.withColumn(out, (mean(lead - width, lead - 1) + mean(lead - width + 1, lead)) / 2)
    return panel.withColumn(out, mean(lead - width + 1, lead))


def deseasonalize_climatology(panel: DataFrame, period: int = 12, x: str = "x", out: str = "e") -> DataFrame:
    """Difference from the series' own mean of the same month."""
    w = Window.partitionBy("loc", (F.col("t") % period))
    return panel.withColumn(out, F.col(x) - F.avg(x).over(w))


def standardize(df: DataFrame, x: str, out: str = "z", by: tuple[str, ...] = ("loc",), ddof: int = 1) -> DataFrame:
    """Minus the mean, over the standard deviation; null where that is 0."""
    w = _all(*by)
    sd = (F.stddev_samp(x) if ddof else F.stddev_pop(x)).over(w)
    return df.withColumn(out, (F.col(x) - F.avg(x).over(w)) / F.when(sd > 1e-9, sd))
