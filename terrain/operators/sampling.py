"""Which series of a box stand for it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .grid import SMALL, Profile, row_col

STRATEGIES = ("closest", "farthest", "random", "uniform", "lattice", "all")


def _by_level(values: tuple[int, ...]) -> Column:
    return F.element_at(F.array(*map(F.lit, values)), F.col("level"))


def sample(clustered: DataFrame, strategy: str, profile: Profile = SMALL, seed: int = 42, trim: bool = False) -> DataFrame:
    """(level, box_id, loc, cluster, dist, pick) of clustered boxes (level, box_id, loc, cluster, dist).

    From each cluster ceil(N / k) series: closest to or farthest from its centroid, or random ones; uniform picks N of the
    box whatever the cluster, lattice every so many pixels. A box of at most N series keeps all. Several clusters
    may give a few more than N, unless trimmed.
    """
    n, k = _by_level(profile.samples), _by_level(profile.clusters)
    box = Window.partitionBy("level", "box_id")
    hashed = F.md5(F.concat(F.lit(f"{seed}:"), F.col("loc").cast("string")))
    order = {"closest": [F.round("dist", 3), "loc"], "farthest": [F.round("dist", 3).desc(), "loc"], "random": [hashed, "loc"], "uniform": [hashed, "loc"], "lattice": ["loc"], "all": ["loc"]}[strategy]
    members = clustered.withColumn("m", F.count(F.lit(1)).over(box))
    by = ["level", "box_id"] + (["cluster"] if strategy in STRATEGIES[:3] else [])
    ranked = members.withColumn("pick", F.row_number().over(Window.partitionBy(*by).orderBy(*order)))
    if strategy == "all":
        kept = ranked
    elif strategy == "lattice":
        r, c = row_col(F.col("loc"), profile.width)
        s = _by_level(profile.strides)
        kept = ranked.where((F.pmod(r, s) == 0) & (F.pmod(c, s) == 0))
    elif strategy == "uniform":
        kept = ranked.where(F.col("pick") <= n)
    else:
        kept = ranked.where((F.col("m") <= n) | (F.col("pick") <= F.ceil(n / k)))
        if trim:
            kept = kept.withColumn("nth", F.row_number().over(box.orderBy("pick", "cluster"))).where(F.col("nth") <= n).drop("nth")
    return kept.select("level", "box_id", "loc", "cluster", "dist", "pick")
