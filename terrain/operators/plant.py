"""Known disturbances put into given series by rule, to hold detectors against."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .panel import N_MONTHS

#: Kinds by loc % 3: name, months (None: to the end), factor.
KINDS = (("long", 18, 0.4), ("short", 3, 0.2), ("step", None, 0.5))
#: A 4 x 4 block of pixels that burn in one month: rows, columns, start.
BLOCK = ((0, 3), (20, 23), 40)
CATALOG = (("block fire", 1, 21, 40), ("edge of the block", 3, 23, 40), ("never happened", 2, 50, 60))


def base(loc: Column, t: Column, x: Column) -> Column:
    """A level, a season whose phase moves with the row, and a tenth of what is given."""
    phase = F.floor(F.floor(loc / 64) / 8)
    return 100 + 20 * F.sin(2 * math.pi * t / 12 + phase) + 0.1 * x


def truth(locs: DataFrame, r: int = 10, n: int = N_MONTHS) -> DataFrame:
    """(loc, kind, start, stop): which location is disturbed, how, and its first and last disturbed month."""
    loc = F.col("loc")
    kind = F.element_at(F.array(*[F.lit(k) for k, _, _ in KINDS]), (F.pmod(loc, F.lit(3)) + 1).cast("int"))
    planted = F.pmod(loc * 7919, F.lit(97)) < r
    rows = locs.select("loc", F.when(planted, kind).otherwise("clean").alias("kind"), (30 + F.pmod(loc, F.lit(24))).cast("int").alias("start"))
    stop = F.lit(n - 1)
    for name, months, _ in KINDS:
        stop = F.when(F.col("kind") == name, F.col("start") + months - 1).otherwise(stop) if months else stop
    return rows.withColumn("stop", stop)


def _factor(kind: Column, start: Column, t: Column) -> Column:
    out = F.lit(1.0)
    for name, months, f in KINDS:
        inside = (kind == name) & (t >= start) & ((t < start + months) if months else F.lit(True))
        out = F.when(inside, f).otherwise(out)
    return out


def plant(panel: DataFrame, r: int = 10) -> DataFrame:
    """(loc, t, x) with the disturbances of `truth`."""
    loc, t = F.col("loc"), F.col("t")
    kind = F.when(F.pmod(loc * 7919, F.lit(97)) < r, F.element_at(F.array(*[F.lit(k) for k, _, _ in KINDS]), (F.pmod(loc, F.lit(3)) + 1).cast("int"))).otherwise("clean")
    return panel.select("loc", "t", (base(loc, t, F.col("x")) * _factor(kind, (30 + F.pmod(loc, F.lit(24))), t)).alias("x"))


def plant_block(panel: DataFrame) -> DataFrame:
    """(loc, t, x) with one block fire of three months."""
    (r0, r1), (c0, c1), start = BLOCK
    row, col, t = F.floor(F.col("loc") / 64), F.pmod(F.col("loc"), F.lit(64)), F.col("t")
    burns = row.between(r0, r1) & col.between(c0, c1) & t.between(start, start + 2)
    return panel.select("loc", "t", (base(F.col("loc"), t, F.col("x")) * F.when(burns, 0.2).otherwise(1.0)).alias("x"))


def catalog(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(CATALOG), "name string, row int, col int, t int")
