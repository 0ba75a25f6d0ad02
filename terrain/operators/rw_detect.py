"""Low connectivity: a damped random walk over the similarities of a series' time points.

Packed series go to numpy in Arrow batches; all of a series' work happens there, without a shuffle or a trip to the driver. `edges`
is the same as tables, for checking.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .panel import pack, unpack
from .smooth import deseasonalize_climatology, detrend

#: Numbers that a block of kernels may hold, which sets how many series are worked on at once.
BLOCK = 4_000_000


def kernel(xs: np.ndarray, kind: str = "rbf", bandwidth: str | float = "std", embed: int = 1, self_loops: bool = False) -> np.ndarray:
    """(B, n, n) similarities of all time points of series (B, n); with embed, of windows of so many months."""
    sd = xs.std(1, ddof=1) if xs.shape[1] > 1 else np.zeros(len(xs))
    d2 = np.zeros((len(xs), xs.shape[1] - embed + 1, xs.shape[1] - embed + 1))
    n = d2.shape[1]
    for k in range(embed):
        part = xs[:, k : k + n]
        d2 += (part[:, :, None] - part[:, None, :]) ** 2
    d = np.sqrt(d2)
    if bandwidth == "std":
        h = sd * np.sqrt(embed)
    elif bandwidth == "median":
        h = np.median(d.reshape(len(xs), -1), axis=1)
    else:
        h = np.full(len(xs), float(bandwidth))
    flat = h < 1e-9
    h = np.where(flat, 1.0, h)[:, None, None]
    k = {"rbf": lambda: np.exp(-(d / h) ** 2 / 2), "laplacian": lambda: np.exp(-d / h), "inverse": lambda: 1 / (1 + d / h)}[kind]()
    k[flat] = 0.0
    if not self_loops:
        k[:, np.arange(n), np.arange(n)] = 0.0
    return k


def transition(k: np.ndarray) -> np.ndarray:
    """Columns that sum to 1; a point without similar ones goes anywhere."""
    total = k.sum(1, keepdims=True)
    return np.where(total > 0, k / np.where(total > 0, total, 1), 1 / k.shape[1])


def walk(s: np.ndarray, damping: float = 0.15, tol: float = 1e-8, max_iter: int = 100, iterations: int | None = None, solve: str = "iterate") -> np.ndarray:
    """(B, n) connectivities: the fixed point of damping / n + (1 - damping) S c. Series that have settled are left out of further steps."""
    b, n, _ = s.shape
    if solve == "direct":
        return np.linalg.solve(np.eye(n) - (1 - damping) * s, np.full((b, n, 1), damping / n))[:, :, 0]
    c = np.full((b, n), 1 / n)
    live = np.arange(b)
    for _ in range(iterations or max_iter):
        new = damping / n + (1 - damping) * np.einsum("bij,bj->bi", s[live], c[live])
        change = np.abs(new - c[live]).sum(1)
        c[live] = new
        if iterations is None:
            live = live[change >= tol]
            if not len(live):
                break
    return c


def standardized(c: np.ndarray) -> np.ndarray:
    sd = c.std(1, ddof=1, keepdims=True) if c.shape[1] > 1 else np.zeros((len(c), 1))
    return np.where(sd > 1e-12, (c - c.mean(1, keepdims=True)) / np.where(sd > 1e-12, sd, 1), np.nan)


def connectivity(series: DataFrame, kind: str = "rbf", bandwidth: str | float = "std", embed: int = 1, channels: tuple[str, ...] = ("xs",), damping: float = 0.15, iterations: int | None = None, solve: str = "iterate", tol: float = 1e-8, self_loops: bool = False) -> DataFrame:
    """(loc, cs, zs) of packed series: connectivities and their standardised values (null where all are alike). Several
    channels multiply their kernels."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            columns = [batch.column(i + 1) for i in range(len(channels))]
            lengths = np.diff(columns[0].offsets.to_numpy())
            for n in np.unique(lengths):
                rows = np.flatnonzero(lengths == n)
                size = max(1, int(BLOCK // max(1, n * n)))
                for at in range(0, len(rows), size):
                    own = rows[at : at + size]
                    k = None
                    for column in columns:
                        flat = column.take(pa.array(own)).flatten().to_numpy(zero_copy_only=False).astype(float)
                        one = kernel(flat.reshape(len(own), n), kind, bandwidth, embed, self_loops)
                        k = one if k is None else k * one
                    c = walk(transition(k), damping, tol, 100, iterations, solve)
                    z = standardized(c)
                    listed = lambda a, mask=None: pa.ListArray.from_arrays(pa.array(np.arange(0, a.size + 1, a.shape[1]).astype(np.int32)), pa.array(a.ravel(), mask=mask))
                    yield pa.record_batch([batch.column(0).take(pa.array(own)), listed(c), listed(z, np.isnan(z).ravel())], names=["loc", "cs", "zs"])

    return series.select("loc", *channels).mapInArrow(run, "loc long, cs array<double>, zs array<double>")


def scores(conn: DataFrame) -> DataFrame:
    """(loc, t, c, z)."""
    return conn.select("loc", F.posexplode(F.arrays_zip("cs", "zs")).alias("t", "p")).select("loc", "t", F.col("p.cs").alias("c"), F.col("p.zs").alias("z"))


def prepared(series: DataFrame, prep: str = "raw") -> DataFrame:
    """What the walk runs over: raw series, without their straight line, or without their monthly means."""
    if prep == "raw":
        return series
    panel = unpack(series)
    residual = detrend(panel) if prep == "detrended" else deseasonalize_climatology(panel)
    return pack(residual.select("loc", "t", F.col("e").alias("x")))


def detect_random_walk(series: DataFrame, theta: float, prep: str = "raw", **how) -> DataFrame:
    """(loc, t, z) of time points whose connectivity lies more than theta deviations below the mean."""
    return scores(connectivity(prepared(series, prep), **how)).where(F.col("z") < -theta).select("loc", "t", "z")


def lowest_points(scored: DataFrame, k: int = 1) -> DataFrame:
    """(loc, t, z) of the k lowest points of each series, the earlier of equals."""
    w = Window.partitionBy("loc").orderBy(F.col("z").asc_nulls_last(), "t")
    return scored.where("z is not null").withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("loc", "t", "z")


def merge_points(points: DataFrame, max_gap: int = 0, by: tuple[str, ...] = ("loc",)) -> DataFrame:
    """(loc, event_no, t_start, t_end, months, depth): neighbouring anomalous months, up to max_gap apart, as one event; `by` may
    name more than the location, such as a threshold."""
    w = Window.partitionBy(*by).orderBy("t")
    new = F.coalesce(F.col("t") - F.lag("t").over(w) > max_gap + 1, F.lit(True)).cast("int")
    numbered = points.withColumn("new", new).withColumn("event_no", F.sum("new").over(w).cast("int"))
    return numbered.groupBy(*by, "event_no").agg(F.min("t").alias("t_start"), F.max("t").alias("t_end"), F.count(F.lit(1)).cast("int").alias("months"), F.min("z").alias("depth"))


def critical_threshold(scored: DataFrame) -> DataFrame:
    return scored.groupBy("loc").agg((-F.min("z")).alias("theta_star"))


#: Edges that a batch of gathered series may hold.
EDGES = 500_000


def _lists(rows: list[np.ndarray], kind: pa.DataType) -> pa.ListArray:
    at = np.concatenate([[0], np.cumsum([len(r) for r in rows])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(rows), kind))


def _listed(batch: pa.RecordBatch, column: int, row: int) -> np.ndarray:
    return batch.column(column)[row].values.to_numpy(zero_copy_only=False)


def gathered_edges(panel: DataFrame) -> DataFrame:
    """(loc, i, j, k, s) of a panel, a row a series: its edges as arrays, so they never move or sort by themselves. k are similarities
    (rbf, bandwidth std), s column shares. The points of a series without deviation go anywhere: k 0, s 1 / n, themselves included."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, size = [], 0
            for row in range(batch.num_rows):
                t, x = _listed(batch, 1, row), _listed(batch, 2, row).astype(float)
                h = x.std(ddof=1) if len(x) > 1 else 0.0
                i, j = (a.ravel() for a in np.indices((len(x), len(x))))
                if h > 1e-9:
                    apart = i != j
                    i, j = i[apart], j[apart]
                    k = np.exp(-(((x[i] - x[j]) / h) ** 2) / 2)
                    total = np.bincount(j, k, len(x))[j]
                    s = np.where(total > 0, k / np.where(total > 0, total, 1), 1 / len(x))
                else:
                    k, s = np.zeros(len(i)), np.full(len(i), 1 / len(x))
                out.append((row, t[i], t[j], k, s))
                size += len(i)
                if size > EDGES or row == batch.num_rows - 1:
                    own, *lists = zip(*out, strict=True)
                    kinds = (pa.int32(), pa.int32(), pa.float64(), pa.float64())
                    yield pa.record_batch([batch.column(0).take(pa.array(own)), *map(_lists, lists, kinds)], names=["loc", "i", "j", "k", "s"])
                    out, size = [], 0

    points = panel.groupBy("loc").agg(F.collect_list(F.struct("t", "x")).alias("p")).select("loc", "p.t", "p.x")
    return points.mapInArrow(run, "loc long, i array<int>, j array<int>, k array<double>, s array<double>")


def edges(panel: DataFrame) -> DataFrame:
    """(loc, i, j, k, s): the same, a row an edge. n * n rows a series."""
    return gathered_edges(panel).select("loc", F.explode(F.arrays_zip("i", "j", "k", "s")).alias("e")).select("loc", "e.*")


def walk_edges(edge: DataFrame, n: int, damping: float = 0.15, iterations: int = 20) -> DataFrame:
    """(loc, t, c) along edges (loc, i, j, s), a row a series or a row an edge: the reference that the packed form is checked with.
    A series' edges are together, so its walk takes no shuffle a step; edges by row are gathered by one."""
    if not isinstance(edge.schema["s"].dataType, T.ArrayType):
        edge = edge.groupBy("loc").agg(F.collect_list(F.struct("i", "j", "s")).alias("e")).select("loc", "e.i", "e.j", "e.s")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for row in range(batch.num_rows):
                i, j, s = (_listed(batch, column, row) for column in (1, 2, 3))
                ts, ends = np.unique(np.concatenate([i, j]), return_inverse=True)
                to, start = ends[: len(i)], ends[len(i) :]
                c = np.full(len(ts), 1 / n)
                for _ in range(iterations):
                    c = damping / n + (1 - damping) * np.bincount(to, s * c[start], len(ts))
                out.append((ts, c))
            if out:
                ts, cs = zip(*out, strict=True)
                yield pa.record_batch([batch.column(0), _lists(ts, pa.int32()), _lists(cs, pa.float64())], names=["loc", "ts", "cs"])

    walked = edge.select("loc", "i", "j", "s").mapInArrow(run, "loc long, ts array<int>, cs array<double>")
    return walked.select("loc", F.explode(F.arrays_zip("ts", "cs")).alias("p")).select("loc", F.col("p.ts").alias("t"), F.col("p.cs").alias("c"))
