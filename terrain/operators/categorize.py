"""Types of events: features of the months during and after each, grouped by k-means."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import settled
from .cluster import global_lloyd
from .grid import row_col
from .panel import N_MONTHS, month_index


def channels(fact: DataFrame, key: str = "l_partkey", n: int = N_MONTHS) -> DataFrame:
    """(loc, t, q, disc, tax): the monthly sum, and the means of two more channels."""
    t = month_index(F.col("l_shipdate"))
    rows = fact.select(F.col(key).alias("loc"), t.alias("t"), "l_quantity", "l_discount", "l_tax").where(F.col("t").between(0, n - 1))
    return rows.groupBy("loc", "t").agg(F.sum("l_quantity").alias("q"), F.avg("l_discount").alias("disc"), F.avg("l_tax").alias("tax"))


def event_features(events: DataFrame, months: DataFrame, horizon: int = 12, n: int = N_MONTHS, phase: str = "during+after") -> DataFrame:
    """(loc, event_no, f0 .. f5): means of the three channels during the event and in the `horizon` months after it, months
    without rows counting as 0. One join on the location; the months of an event are a range within it."""
    met = events.join(months, "loc", "left")
    during = F.col("t").between(F.col("t_start"), F.col("t_end"))
    last = F.least(F.col("t_end") + horizon, F.lit(n - 1))
    after = (F.col("t") > F.col("t_end")) & (F.col("t") <= last)
    d_n, a_n = F.col("t_end") - F.col("t_start") + 1, last - F.col("t_end")
    mean = lambda c, where, size: F.sum(F.when(where, F.col(c)).otherwise(0.0)) / F.greatest(F.first(size), F.lit(1))
    columns = {"during": [(c, during, d_n) for c in ("q", "disc", "tax")], "after": [(c, after, a_n) for c in ("q", "disc", "tax")]}
    chosen = [x for p in phase.split("+") for x in columns[p]]
    return met.groupBy("loc", "event_no").agg(*[mean(*x).alias(f"f{i}") for i, x in enumerate(chosen)])


def _points(features: DataFrame, scale: str) -> DataFrame:
    names = [c for c in features.columns if c.startswith("f")]
    if scale == "none":
        return features.select("loc", "event_no", F.array(*names).alias("p"))
    stats = features.agg(*[F.avg(c).alias(f"m_{c}") for c in names], *[F.stddev_samp(c).alias(f"s_{c}") for c in names]).first()
    z = [F.round((F.col(c) - F.lit(stats[f"m_{c}"])) / F.lit(stats[f"s_{c}"] if stats[f"s_{c}"] else 1.0), 9) for c in names]
    return features.select("loc", "event_no", F.array(*z).alias("p"))


def categorize_events(features: DataFrame, k: int = 20, scale: str = "zscore", max_iter: int = 5, engine: str = "lloyd") -> DataFrame:
    """(loc, event_no, cluster, dist); the library's engine gives no dist. It reads its points several times and asks exhausted rows for
    more, which a sorted join doesn't stand, so they are settled in a table, too."""
    points = _points(features, scale)
    if engine == "lloyd":
        return global_lloyd(points, ["loc", "event_no"], k, max_iter).select("loc", "event_no", "cluster", "dist")
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = settled(points).withColumn("features", array_to_vector("p"))
    if rows.isEmpty():
        return rows.select("loc", "event_no", F.lit(0).alias("cluster"))
    model = KMeans(k=k, seed=1, maxIter=20).fit(rows)
    return model.transform(rows).select("loc", "event_no", F.col("prediction").alias("cluster"))


def cluster_map(assigned: DataFrame) -> DataFrame:
    r, c = row_col(F.col("loc"))
    return assigned.select("loc", r.alias("row"), c.alias("col"), "cluster")


def cluster_profile(assigned: DataFrame, panel: DataFrame) -> DataFrame:
    """(cluster, t, avg_x, size): each cluster's mean series."""
    return assigned.select("loc", "cluster").join(panel, "loc").groupBy("cluster", "t").agg(F.avg("x").alias("avg_x"), F.count(F.lit(1)).alias("size"))


def associate(assigned: DataFrame, events: DataFrame, catalog: DataFrame, radius: int = 8, months: int = 12) -> DataFrame:
    """(cluster, name, n): events of a cluster near a known event in place and time. Both meet in coarse cells as wide as the radius
    reaches, by an equality join, so no pair farther than two cells is formed."""
    r, c = row_col(F.col("loc"))
    size = 2 * radius + 1
    cell = lambda x: F.floor(x / size).cast("int")
    own = assigned.join(events, ["loc", "event_no"]).select("cluster", r.alias("er"), c.alias("ec"), "t_start", "t_end", cell(r).alias("cr"), cell(c).alias("cc"))
    around = F.explode(F.array(*[F.struct((cell(F.col("row")) + i).alias("cr"), (cell(F.col("col")) + j).alias("cc")) for i in (-1, 0, 1) for j in (-1, 0, 1)])).alias("k")
    known = catalog.select("name", "row", "col", "t", around).select("name", "row", "col", "t", "k.*")
    near = (F.abs(F.col("er") - F.col("row")) <= radius) & (F.abs(F.col("ec") - F.col("col")) <= radius) & (F.col("t") >= F.col("t_start") - months) & (F.col("t") <= F.col("t_end") + months)
    return own.join(known, ["cr", "cc"]).where(near).groupBy("cluster", "name").agg(F.count(F.lit(1)).alias("n"))
