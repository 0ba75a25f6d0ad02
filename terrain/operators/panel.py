"""Monthly series of locations: long panels (loc, t, x) and packed series (loc, xs)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Months since this one; the last month of the tables, t = 82, ends after four days and is left out.
FIRST_YEAR, N_MONTHS = 1995, 82
#: Up to so many steps a series is packed by one aggregate a step (one shuffle); more are beyond what Spark compiles, and take a
#: second shuffle, of a row per location and step.
WIDE = 24


def month_index(ts: Column, first_year: int = FIRST_YEAR) -> Column:
    return ((F.year(ts) - first_year) * 12 + F.month(ts) - 1).cast("int")


def week_index(ts: Column, first_day: str = "1995-01-02") -> Column:
    return F.floor(F.datediff(ts, F.lit(first_day).cast("date")) / 7).cast("int")


def packed_panel(fact: DataFrame, key: str, value: Column, step: Column, n: int = N_MONTHS) -> DataFrame:
    """(loc, xs): sums a step, 0 where there are no rows. Facts are summed on the map side before anything is shuffled."""
    rows = fact.select(F.col(key).cast("bigint").alias("loc"), step.alias("t"), value.cast("double").alias("x")).where(F.col("loc").isNotNull() & F.col("t").between(0, n - 1))
    if n <= WIDE:
        sums = rows.groupBy("loc").agg(*[F.sum(F.when(F.col("t") == i, F.col("x"))).alias(f"s{i}") for i in range(n)])
        return sums.select("loc", F.array(*[F.coalesce(f"s{i}", F.lit(0.0)) for i in range(n)]).alias("xs"))
    return densify(rows.groupBy("loc", "t").agg(F.sum("x").alias("x")), n)


def densify(panel: DataFrame, n: int = N_MONTHS, fill: str = "zero") -> DataFrame:
    """(loc, t, x) with gaps to (loc, xs) of n steps. fill: zero; ffill (the last value before; null ahead of the first);
    linear (between neighbours; null outside of them); drop (only the steps there are)."""
    packed = panel.groupBy("loc").agg(F.map_from_entries(F.collect_list(F.struct("t", "x"))).alias("m"))
    if fill == "drop":
        return packed.select("loc", F.transform(F.array_sort(F.map_entries("m")), lambda e: e["value"]).alias("xs"))
    raw = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda t: F.try_element_at("m", t))
    if fill == "zero":
        return packed.select("loc", F.transform(raw, lambda x: F.coalesce(x, F.lit(0.0))).alias("xs"))
    if fill == "ffill":
        start = F.struct(F.lit(None).cast("double").alias("last"), F.array().cast("array<double>").alias("out"))
        step = lambda a, x: F.struct(F.coalesce(x, a["last"]).alias("last"), F.concat(a["out"], F.array(F.coalesce(x, a["last"]))).alias("out"))
        return packed.select("loc", F.aggregate(raw, start, step, lambda a: a["out"]).alias("xs"))
    if fill == "linear":
        ts = F.array_sort(F.map_keys("m"))

        def between(t: Column) -> Column:
            below, above = F.array_max(F.filter("ts", lambda k: k <= t)), F.array_min(F.filter("ts", lambda k: k >= t))
            a, b = F.try_element_at("m", below), F.try_element_at("m", above)
            return F.when(below == above, a).otherwise(a + (b - a) * (t - below) / (above - below))

        return packed.withColumn("ts", ts).select("loc", F.transform(F.sequence(F.lit(0), F.lit(n - 1)), between).alias("xs"))
    raise ValueError(fill)


def unpack(series: DataFrame, x: str = "xs", out: str = "x") -> DataFrame:
    """(loc, xs) to (loc, t, x): no shuffle."""
    return series.select("loc", F.posexplode(x).alias("t", out))


def pack(panel: DataFrame) -> DataFrame:
    """(loc, t, x) without gaps to (loc, xs), in order of t."""
    listed = panel.groupBy("loc").agg(F.array_sort(F.collect_list(F.struct("t", "x"))).alias("p"))
    return listed.select("loc", F.transform("p", lambda e: e["x"]).alias("xs"))


def monthly_panel(fact: DataFrame, key: str, ts: str, value: str, n: int = N_MONTHS) -> DataFrame:
    return unpack(packed_panel(fact, key, F.col(value), month_index(F.col(ts)), n))
