"""k-means, within boxes (a whole top box at a time, in numpy) and over a whole table (a small table of centroids a round)."""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.tables import settled
from .grid import SMALL, Profile, box_of


def squared(points: np.ndarray, mu: np.ndarray) -> np.ndarray:
    """(m, k) squared distances, rounded so that sums in another order name the same cluster; in stretches of rows."""
    out = np.empty((len(points), len(mu)))
    for a in range(0, len(points), 4096):
        p = points[a : a + 4096]
        for j, m in enumerate(mu):
            out[a : a + 4096, j] = ((p - m) ** 2).sum(1)
    return out.round(6)


def lloyd(points: np.ndarray, k: int, max_iter: int = 5, init: str = "first_k", ids: np.ndarray | None = None, seed: int = 42) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Clusters, distances and centroids. Points come in order of their ids; k is at most their number; an empty cluster
    keeps its centroid; of equal distances the lowest cluster wins. Stops when nothing moves. init: first_k (lowest ids),
    hash_k (lowest md5 of seed and id), farthest_first (each as far as can be from those before)."""
    k = min(k, len(points))
    if init == "farthest_first":
        chosen = [0]
        while len(chosen) < k:
            chosen.append(int(squared(points, points[chosen]).min(1).argmax()))
        mu = points[chosen].copy()
    elif init == "hash_k":
        names = ids if ids is not None else np.arange(len(points))
        mu = points[np.argsort([hashlib.md5(f"{seed}:{i}".encode()).hexdigest() for i in names], kind="stable")[:k]].copy()
    else:
        mu = points[:k].copy()
    own = None
    for _ in range(max_iter):
        new = squared(points, mu).argmin(1)
        if own is not None and (new == own).all():
            break
        own = new
        for j in np.unique(own):
            mu[j] = points[own == j].mean(0)
    d = squared(points, mu)
    own = d.argmin(1)
    return own, np.sqrt(d[np.arange(len(points)), own]), mu


def box_lloyd(series: DataFrame, profile: Profile = SMALL, max_iter: int = 5, init: str = "first_k", levels: tuple[int, ...] = (1, 2, 3), points: str = "raw") -> DataFrame:
    """(level, box_id, loc, cluster, dist) of packed series in all boxes of all levels.

    points: raw series, zscore, or smoothed (12-month means). Levels 1 and 2 are worked on by boxes of level 2, level 3 by its own
    boxes: two shuffles, so that a small part of the work alone is bound to the few top boxes. A box has side ** 2 series at most.
    """
    parts = [(deal, own) for deal, own in ((2, tuple(lv for lv in levels if lv < 3)), (3, tuple(lv for lv in levels if lv == 3))) if own]
    boxed = series.select("loc", "xs", *[box_of(F.col("loc"), lv, profile).alias(f"b{lv}") for lv in (1, 2, 3)])
    out = [boxed.groupBy(f"b{deal}").applyInPandas(_clusterer(own, profile, max_iter, init, points), "level int, box_id long, loc long, cluster int, dist double") for deal, own in parts]
    return out[0] if len(out) == 1 else out[0].unionByName(out[1])


def _clusterer(levels: tuple[int, ...], profile: Profile, max_iter: int, init: str, points: str):
    """The clusters of every box of some levels among a group of series."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("loc")
        x = np.stack(pdf["xs"].to_list()).astype(float)
        if points == "zscore":
            sd = x.std(1, ddof=1, keepdims=True)
            x = (x - x.mean(1, keepdims=True)) / np.where(sd > 1e-9, sd, 1)
        elif points == "smoothed":
            total = np.cumsum(np.pad(x, ((0, 0), (1, 0))), 1)
            x = (total[:, 12:] - total[:, :-12]) / 12
        out = []
        for level in levels:
            for box, rows in pdf.groupby(f"b{level}").indices.items():
                own, dist, _ = lloyd(x[rows], profile.clusters[level - 1], max_iter, init, pdf["loc"].to_numpy()[rows])
                out.append(pd.DataFrame({"level": level, "box_id": box, "loc": pdf["loc"].to_numpy()[rows], "cluster": own, "dist": dist}))
        return pd.concat(out)

    return run


def _nearest(point: Column, mu: list[list[float]]) -> Column:
    """(d, cluster) of the nearest centroid, as an expression over an array column."""
    each = [
        F.struct(F.round(F.aggregate(F.zip_with(point, F.array(*map(F.lit, m)), lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v), 6).alias("d"), F.lit(j).alias("cluster"))
        for j, m in enumerate(mu)
    ]
    return F.array_min(F.array(*each))


def global_lloyd(points: DataFrame, id_cols: list[str], k: int, max_iter: int = 5, x: str = "p") -> DataFrame:
    """points with cluster and dist. Each round is one aggregation with partial sums; what moves is k centroids. The points, one
    for each event, are settled in a table before the rounds, so what they were made of is read once."""
    points = settled(points)
    mu = [list(map(float, r[x])) for r in points.orderBy(*id_cols).limit(k).select(x).collect()]
    if not mu:
        return points.withColumn("cluster", F.lit(0)).withColumn("dist", F.lit(0.0))
    dim = len(mu[0])
    for _ in range(max_iter):
        near = points.withColumn("near", _nearest(F.col(x), mu))
        sums = near.groupBy(F.col("near.cluster").alias("cluster")).agg(*[F.avg(F.get(x, F.lit(i))).alias(f"m{i}") for i in range(dim)]).collect()
        new = list(mu)
        for r in sums:
            new[r["cluster"]] = [float(r[f"m{i}"]) for i in range(dim)]
        if new == mu:
            break
        mu = new
    near = points.withColumn("near", _nearest(F.col(x), mu))
    return near.select(*points.columns, F.col("near.cluster").alias("cluster"), F.sqrt("near.d").alias("dist"))


def sse(assigned: DataFrame) -> DataFrame:
    return assigned.agg(F.sum(F.col("dist") * F.col("dist")).alias("sse"))


def silhouette(assigned: DataFrame, x: str = "p") -> float:
    """Mean silhouette (squared distances) by the library's evaluator, which is linear in the rows."""
    from pyspark.ml.evaluation import ClusteringEvaluator
    from pyspark.ml.functions import array_to_vector

    rows = assigned.select(array_to_vector(x).alias("features"), F.col("cluster").alias("prediction"))
    return ClusteringEvaluator().evaluate(rows)


def purity_and_rand(assigned: DataFrame, label: str = "label") -> DataFrame:
    """One row: the share of rows in their cluster's commonest label, and the adjusted Rand index."""
    cell = assigned.groupBy("cluster", label).agg(F.count(F.lit(1)).cast("double").alias("n"))
    pairs = lambda c: F.col(c) * (F.col(c) - 1) / 2
    best = cell.groupBy("cluster").agg(F.max("n").alias("best"), F.sum("n").alias("size"), F.sum(pairs("n")).alias("same"))
    a = best.agg(F.sum("best").alias("hit"), F.sum("size").alias("total"), F.sum("same").alias("same"), F.sum(pairs("size")).alias("pa")).first()
    b = cell.groupBy(label).agg(F.sum("n").alias("size")).agg(F.sum(pairs("size")).alias("pb")).first()
    both = a["total"] * (a["total"] - 1) / 2
    expected = a["pa"] * b["pb"] / both
    rand = (a["same"] - expected) / ((a["pa"] + b["pb"]) / 2 - expected)
    return assigned.sparkSession.range(1).select(F.lit(a["hit"] / a["total"]).alias("purity"), F.lit(rand).alias("rand_index"))
