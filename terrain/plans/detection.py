"""Queries of the detectors: series, smoothing, both detectors, planted cases."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import grid, ma_detect, measure, panel, plant, rw_detect, smooth
from ..sources.tables import read_table
from .registry import add, rounded
from .sql import CRIT, EVENT, N, averaged, detrended, numbered, over_own, runs, sql, walk_steps

KEYS = {"p": "l_partkey", "s": "l_suppkey"}


def series(spark: SparkSession, sf_dir: str, who: str = "p", value: str = "l_quantity") -> DataFrame:
    return panel.packed_panel(read_table(spark, sf_dir, "lineitem"), KEYS[who], F.col(value), panel.month_index(F.col("l_shipdate")))


def months(spark: SparkSession, sf_dir: str, who: str = "p") -> DataFrame:
    return panel.unpack(series(spark, sf_dir, who))


def crit(spark: SparkSession, sf_dir: str, who: str = "p") -> DataFrame:
    return ma_detect.critical_threshold(ma_detect.scored(months(spark, sf_dir, who)))


def planted(spark: SparkSession, sf_dir: str, r: int = 10) -> DataFrame:
    return plant.plant(months(spark, sf_dir), r)


def shown(events: DataFrame) -> DataFrame:
    return events.select("loc", "event_no", "t_start", "t_end", "months", rounded("depth").alias("depth"))


# series
add("monthly_panel", lambda s, d: months(s, d), sql("p_m p", "SELECT loc, t, x FROM p"))
add("series_packed", lambda s, d: panel.unpack(panel.pack(months(s, d))), sql("p_m p", "SELECT loc, t, x FROM p"))

_DAILY = "SELECT user_id::BIGINT AS loc, (day(ts) - 1)::INT AS t, sum(value) AS x FROM events GROUP BY 1, 2"


def daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "events").groupBy(F.col("user_id").cast("bigint").alias("loc"), (F.dayofmonth("ts") - 1).alias("t")).agg(F.sum("value").alias("x"))


_GRID = "SELECT loc, t FROM (SELECT DISTINCT loc FROM m) CROSS JOIN (SELECT unnest(range(0, 30))::INT AS t)"
for _fill, _value in (
    ("ffill", "last_value(m.x IGNORE NULLS) OVER (PARTITION BY g.loc ORDER BY g.t ROWS UNBOUNDED PRECEDING)"),
    ("linear", None),
):
    _body = (
        f"SELECT g.loc, g.t, round({_value}, 4) + 0.0 AS x FROM g LEFT JOIN m USING (loc, t)"
        if _value
        else """SELECT loc, t, round(CASE WHEN t0 = t1 THEN x0 ELSE x0 + (x1 - x0) * (t - t0) / (t1 - t0) END, 4) + 0.0 AS x FROM (
  SELECT g.loc, g.t, last_value(CASE WHEN m.x IS NOT NULL THEN g.t END IGNORE NULLS) OVER b AS t0, last_value(m.x IGNORE NULLS) OVER b AS x0,
         first_value(CASE WHEN m.x IS NOT NULL THEN g.t END IGNORE NULLS) OVER a AS t1, first_value(m.x IGNORE NULLS) OVER a AS x1
  FROM g LEFT JOIN m USING (loc, t) WINDOW b AS (PARTITION BY g.loc ORDER BY g.t ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), a AS (PARTITION BY g.loc ORDER BY g.t ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))"""
    )
    add(f"panel_{_fill}", lambda s, d, f=_fill: panel.unpack(panel.densify(daily(s, d), 30, f)).select("loc", "t", rounded("x").alias("x")), sql("", _body, m=_DAILY, g=_GRID))

# smoothing
add("detrend", lambda s, d: smooth.detrend(months(s, d)).select("loc", "t", rounded("e").alias("e")), sql("p_m p p_e", "SELECT loc, t, round(e, 4) + 0.0 AS e FROM p_e"))
for _align in ("trailing", "centered", "leading", "centered2x"):
    add(
        f"ma_{_align}",
        lambda s, d, a=_align: smooth.moving_average(smooth.detrend(months(s, d)), align=a).select("loc", "t", rounded("ma").alias("ma")),
        sql("p_m p p_e", "SELECT loc, t, round(ma, 4) + 0.0 AS ma FROM q", q=averaged("p_e", align=_align)),
    )
add("deseason_climatology", lambda s, d: smooth.deseasonalize_climatology(months(s, d)).select("loc", "t", rounded("e").alias("e")), sql("p_m p", "SELECT loc, t, round(x - avg(x) OVER (PARTITION BY loc, t % 12), 4) + 0.0 AS e FROM p"))

# detector A
_SCALES = {
    "z": sql("p_m p p_e p_ma p_z", "SELECT loc, t, round(z, 4) + 0.0 AS z FROM p_z"),
    "relative": sql("p_m p p_e p_ma", "SELECT loc, t, round(ma / CASE WHEN abs(avg(x) OVER w) > 1e-9 THEN avg(x) OVER w END, 4) + 0.0 AS z FROM p_ma WINDOW w AS (PARTITION BY loc)"),
    "yoy": sql("p_m p p_e p_ma", "SELECT loc, t, round(c / CASE WHEN stddev_samp(c) OVER w > 1e-9 THEN stddev_samp(c) OVER w END, 4) + 0.0 AS z FROM q WINDOW w AS (PARTITION BY loc)", q="SELECT *, ma - lag(ma, 12) OVER (PARTITION BY loc ORDER BY t) AS c FROM p_ma"),
}
for _scale, _text in _SCALES.items():
    add(f"ma_score_{_scale}", lambda s, d, k=_scale: ma_detect.scored(months(s, d), k).select("loc", "t", rounded("z").alias("z")), _text)
add("ma_events_part", lambda s, d: shown(ma_detect.detect_moving_average(months(s, d), 1.0)), sql("p_m p p_e p_ma p_z p_events", f"SELECT {EVENT} FROM p_events"))
add("ma_events_supplier", lambda s, d: shown(ma_detect.detect_moving_average(months(s, d, "s"), 0.75)), sql("s_m s s_e s_ma s_z", f"SELECT {EVENT} FROM q", q=runs("s_z", 0.75)))
add("ma_events_short", lambda s, d: shown(ma_detect.detect_moving_average(months(s, d), 1.0, 6)), sql("p_m p p_e p_ma p_z", f"SELECT {EVENT} FROM q", q=runs("p_z", 1.0, 6)))
add("ma_events_significance", lambda s, d: shown(ma_detect.detect_moving_average(months(s, d), round(ma_detect.theta_for(0.1), 6))), sql("p_m p p_e p_ma p_z", f"SELECT {EVENT} FROM q", q=runs("p_z", 1.281552)))

WEEKS = 357
_W = "date_diff('day', DATE '1995-01-02', l_shipdate::DATE) // 7"


def weekly(spark: SparkSession, sf_dir: str) -> DataFrame:
    return panel.unpack(panel.packed_panel(read_table(spark, sf_dir, "lineitem"), "l_suppkey", F.col("l_quantity"), panel.week_index(F.col("l_shipdate")), WEEKS))


add(
    "ma_weekly",
    lambda s, d: shown(ma_detect.detect_moving_average(weekly(s, d), 0.75, 52, 52)),
    sql(
        "",
        f"SELECT {EVENT} FROM q",
        m=f"SELECT l_suppkey::BIGINT AS loc, {_W} AS t, sum(l_quantity) AS x FROM lineitem WHERE l_shipdate >= DATE '1995-01-02' AND {_W} < {WEEKS} GROUP BY 1, 2",
        w=f"SELECT loc, t, coalesce(x, 0.0) AS x FROM (SELECT DISTINCT loc FROM m) CROSS JOIN (SELECT unnest(range(0, {WEEKS}))::INT AS t) LEFT JOIN m USING (loc, t)",
        we=detrended("w"), wm=averaged("we", 52), wz=over_own("wm", "ma"), q=runs("wz", 0.75, 52),
    ),
)
add("score_trace_ma", lambda s, d: ma_detect.score_trace(months(s, d, "s"), 3).select("t", "x", rounded("ma").alias("ma"), rounded("z").alias("z")), sql("s_m s s_e s_ma s_z", "SELECT t, x, round(ma, 4) + 0.0 AS ma, round(z, 4) + 0.0 AS z FROM s_z WHERE loc = 3"))
add("critical_threshold_ma", lambda s, d: crit(s, d).select("loc", rounded("theta_star").alias("theta_star")), sql(f"p_m p {CRIT}", "SELECT loc, round(theta_star, 4) + 0.0 AS theta_star FROM p_crit"))
THETAS = [0.5, 0.75, 1.0, 1.25, 1.645]
add(
    "threshold_sweep",
    lambda s, d: ma_detect.threshold_sweep(c := crit(s, d), grid.assign_boxes(c.select("loc")), THETAS),
    sql(f"p_m p {CRIT} locs boxes", "SELECT theta::DOUBLE AS theta, level, box_id, count(*) FILTER (WHERE theta_star > theta) AS hits FROM boxes JOIN p_crit USING (loc) CROSS JOIN (SELECT unnest([0.5, 0.75, 1.0, 1.25, 1.645]::DOUBLE[]) AS theta) GROUP BY 1, 2, 3"),
)

# detector B
CZ = "SELECT loc, t, round(z, 4) + 0.0 AS z FROM rw"


def walked(spark: SparkSession, sf_dir: str, who: str = "s", **how) -> DataFrame:
    return rw_detect.scores(rw_detect.connectivity(series(spark, sf_dir, who), iterations=20, **how))


def zs(df: DataFrame) -> DataFrame:
    return df.select("loc", "t", rounded("z").alias("z"))


add(
    "rw_edges",
    lambda s, d: rw_detect.edges(months(s, d, "s")).where("i <> j").select("loc", "i", "j", rounded("k", 6).alias("k"), rounded("s", 6).alias("s")),
    sql("s_m s", "SELECT loc, i, j, round(k, 6) + 0.0 AS k, round(s, 6) + 0.0 AS s FROM rw_s WHERE i <> j", **{k: v for k, v in walk_steps("s", 0).items() if k in ("rw_k", "rw_s")}),
)
add("rw_connectivity", lambda s, d: walked(s, d).select("loc", "t", rounded("c", 8).alias("c"), rounded("z").alias("z")), sql("s_m s", "SELECT loc, t, round(c, 8) + 0.0 AS c, round(z, 4) + 0.0 AS z FROM rw", **walk_steps("s")))
add(
    "rw_connectivity_edges",
    lambda s, d: rw_detect.walk_edges(rw_detect.gathered_edges(months(s, d, "s")), N, iterations=20).select("loc", "t", rounded("c", 8).alias("c")),
    sql("s_m s", "SELECT loc, t, round(c, 8) + 0.0 AS c FROM rw_c20", **{k: v for k, v in walk_steps("s").items() if k != "rw"}),
)
for _kind in ("laplacian", "inverse"):
    add(f"rw_kernel_{_kind}", lambda s, d, k=_kind: zs(walked(s, d, kind=k)), sql("s_m s", CZ, **walk_steps("s", kind=_kind)))
for _name, _how in (("bandwidth_median", {"bandwidth": "median"}), ("bandwidth_40", {"bandwidth": 40.0}), ("self_loops", {"self_loops": True})):
    add(f"rw_{_name}", lambda s, d, k=_how: zs(walked(s, d, **k)), sql("s_m s", CZ, **walk_steps("s", **_how)))
add("rw_embed3", lambda s, d: zs(walked(s, d, embed=3)), sql("s_m s", CZ, **walk_steps("s", embed=3)))
for _name, _damping in (("05", 0.05), ("50", 0.5)):
    add(f"rw_damping_{_name}", lambda s, d, x=_damping: zs(walked(s, d, damping=x)), sql("s_m s", CZ, **walk_steps("s", damping=_damping)))


for _prep, _source in (("detrended", "SELECT loc, t, e AS x FROM s_e"), ("climatology", "SELECT loc, t, x - avg(x) OVER (PARTITION BY loc, t % 12) AS x FROM s")):
    add(
        f"rw_prep_{_prep}",
        lambda s, d, k=_prep: zs(rw_detect.scores(rw_detect.connectivity(rw_detect.prepared(series(s, d, "s"), k), iterations=20))),
        sql("s_m s s_e", CZ, own=_source, **walk_steps("own")),
    )


def _two_channels(spark: SparkSession, sf_dir: str) -> DataFrame:
    other = series(spark, sf_dir, "s", "l_discount").withColumnRenamed("xs", "ys")
    joined = series(spark, sf_dir, "s").join(other, "loc").select("loc", "xs", "ys")
    return zs(rw_detect.scores(rw_detect.connectivity(joined, channels=("xs", "ys"), iterations=20)))


_S2 = "SELECT loc, t, coalesce(m.x, 0.0) AS x FROM (SELECT DISTINCT loc FROM s) CROSS JOIN (SELECT unnest(range(0, 82))::INT AS t) LEFT JOIN (SELECT l_suppkey::BIGINT AS loc, (year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS t, sum(l_discount) AS x FROM lineitem GROUP BY 1, 2) m USING (loc, t)"
add("rw_multichannel", _two_channels, sql("s_m s", CZ, s2=_S2, **walk_steps("s", other="s2")))


def _solved(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = series(spark, sf_dir, "s")
    a, b = rw_detect.connectivity(packed, tol=1e-12, iterations=200), rw_detect.connectivity(packed, solve="direct")
    met = a.join(b.select("loc", F.col("cs").alias("ds")), "loc")
    gap = F.array_max(F.zip_with("cs", "ds", lambda x, y: F.abs(x - y)))
    return met.select("loc", (gap < 1e-9).alias("max_abs_diff_ok"))


add("rw_direct_vs_iterated", _solved, "SELECT DISTINCT l_suppkey::BIGINT AS loc, true AS max_abs_diff_ok FROM lineitem")
add("rw_anomalies", lambda s, d: zs(walked(s, d).where("z < -2.5")), sql("s_m s", f"{CZ} WHERE z < -2.5", **walk_steps("s")))
add("rw_lowest", lambda s, d: rw_detect.lowest_points(zs(walked(s, d))).select("loc", "t"), sql("s_m s", "SELECT loc, t FROM rw QUALIFY row_number() OVER (PARTITION BY loc ORDER BY round(z, 4), t) = 1", **walk_steps("s")))
add("rw_events_merged", lambda s, d: shown(rw_detect.merge_points(walked(s, d).where("z < -2"), 1)), sql("s_m s", f"SELECT {EVENT} FROM q", **walk_steps("s"), pts="SELECT loc, t, z FROM rw WHERE z < -2", q=numbered("pts", 1)))
add("critical_threshold_rw", lambda s, d: rw_detect.critical_threshold(walked(s, d)).select("loc", rounded("theta_star").alias("theta_star")), sql("s_m s", "SELECT loc, round(-min(z), 4) + 0.0 AS theta_star FROM rw GROUP BY loc", **walk_steps("s")))
add("score_trace_rw", lambda s, d: rw_detect.scores(rw_detect.connectivity(series(s, d, "s").where("loc = 3"), iterations=20)).select("t", rounded("c", 8).alias("c"), rounded("z").alias("z")), sql("s_m s", "SELECT t, round(c, 8) + 0.0 AS c, round(z, 4) + 0.0 AS z FROM rw", one="SELECT * FROM s WHERE loc = 3", **walk_steps("one")))
add("rw_events_part", lambda s, d: zs(walked(s, d, "p").where("z < -3")), sql("p_m p", f"{CZ} WHERE z < -3", **walk_steps("p")))

# planted disturbances: which detector finds what
LOW = "SELECT loc, t, z FROM rw QUALIFY row_number() OVER (PARTITION BY loc ORDER BY round(z, 6), t) = 1"


def planted_lowest(spark: SparkSession, sf_dir: str, r: int = 10) -> DataFrame:
    """(loc, t) of each planted series' least connected month."""
    own = rw_detect.scores(rw_detect.connectivity(panel.pack(planted(spark, sf_dir, r)), iterations=20))
    return rw_detect.lowest_points(own.withColumn("z", F.round("z", 6))).select("loc", "t")


def planted_truth(spark: SparkSession, sf_dir: str, r: int = 10) -> DataFrame:
    return plant.truth(series(spark, sf_dir).select("loc"), r)


#: Detectors and thresholds that the comparisons report: relative declines of the smoothed series, and deviations of the walk over single
#: months and over windows of three.
REPORTED = {"ma": [0.05, 0.1, 0.15], "rw": [2.5, 3.0, 3.5], "rw_embed3": [3.0, 3.5]}
EMBED = {"rw": 1, "rw_embed3": 3}
A1, W1 = {"ma": [0.15]}, {"rw_embed3": [3.5]}


def planted_events(spark: SparkSession, sf_dir: str, which: dict[str, list[float]]) -> DataFrame:
    """(detector, theta, loc, t_start, t_end) over all planted series, scored once a detector for all of its thresholds. A point of a
    walk over windows stands for all months of its window."""
    rows, out = planted(spark, sf_dir), None
    for name, thetas in which.items():
        if name == "ma":
            one = ma_detect.runs_at(ma_detect.scored(rows, "relative"), thetas)
        else:
            low = rw_detect.scores(rw_detect.connectivity(panel.pack(rows), embed=EMBED[name], iterations=20)).withColumn("z", F.round("z", 6))
            one = rw_detect.merge_points(ma_detect.below_each(low, thetas), by=("theta", "loc")).withColumn("t_end", F.col("t_end") + EMBED[name] - 1)
        one = one.select(F.lit(name).alias("detector"), "theta", "loc", "t_start", "t_end")
        out = one if out is None else out.unionByName(one)
    return out


def found_by(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(loc, kind, found) of the disturbed locations."""
    hit = measure.hits(found, truth).select("loc").distinct().withColumn("hit", F.lit(True))
    return truth.where("kind <> 'clean'").join(hit, "loc", "left").select("loc", "kind", F.coalesce("hit", F.lit(False)).alias("found"))


PL = "p_m p pl10 pl10_truth"
MAQ = f"{PL} pl10_ma pl10_z"


def _event_steps(which: dict[str, list[float]]) -> dict[str, str]:
    """Steps to ma0, rw0, rw1, ...: each detector's events over the planted series at each of its thresholds."""
    out = {}
    for name, thetas in which.items():
        out |= walk_steps("pl10", embed=EMBED[name], name=f"{name}_w") if name in EMBED else {}
        for i, th in enumerate(thetas):
            if name == "ma":
                out[f"ma{i}"] = runs("pl10_z", th)
            else:
                out[f"{name}{i}_pts"] = f"SELECT loc, t, round(z, 6) AS z FROM {name}_w WHERE round(z, 6) < -{th}"
                out[f"{name}{i}"] = f"SELECT loc, event_no, t_start, t_end + {EMBED[name] - 1} AS t_end FROM ({numbered(f'{name}{i}_pts')})"
    return out


def _hit(events: str) -> str:
    return f"(SELECT loc FROM {events} JOIN pl10_truth USING (loc) WHERE kind = 'clean' OR (t_start <= stop AND t_end >= start))"


_MA, _RW = _event_steps(A1), _event_steps(W1)
_FOUND = "SELECT loc, kind, loc IN {hit} AS found FROM pl10_truth WHERE kind <> 'clean'"
add("fire_case_ma", lambda s, d: found_by(planted_events(s, d, A1), planted_truth(s, d)), sql(MAQ, _FOUND.format(hit=_hit("ma0")), **_MA))
add("fire_case_rw", lambda s, d: found_by(planted_events(s, d, W1), planted_truth(s, d)), sql(PL, _FOUND.format(hit=_hit("rw_embed30")), **_RW))


def _agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of all locations, clean ones too: which detector counts an event there."""
    truth = planted_truth(spark, sf_dir)
    by = measure.hits(planted_events(spark, sf_dir, A1 | W1), truth).groupBy("loc").agg(F.bool_or(F.col("detector") == "ma").alias("by_ma"), F.bool_or(F.col("detector") != "ma").alias("by_rw"))
    rows = truth.join(by, "loc", "left").select("kind", F.coalesce("by_ma", F.lit(False)).alias("by_ma"), F.coalesce("by_rw", F.lit(False)).alias("by_rw"))
    return rows.groupBy("kind", "by_ma", "by_rw").agg(F.count(F.lit(1)).alias("n"))


add("detector_agreement", _agreement, sql(MAQ, f"SELECT kind, loc IN {_hit('ma0')} AS by_ma, loc IN {_hit('rw_embed30')} AS by_rw, count(*) AS n FROM pl10_truth GROUP BY 1, 2, 3", **_MA, **_RW))
for _name, _least in (("union", 1), ("intersection", 2)):
    add(
        f"detect_{_name}",
        lambda s, d, k=_least: planted_events(s, d, A1 | W1).groupBy("loc").agg(F.count_distinct("detector").alias("n")).where(F.col("n") >= k).select("loc"),
        sql(MAQ, f"SELECT loc FROM ma0 {'UNION' if _name == 'union' else 'INTERSECT'} SELECT loc FROM rw_embed30", **_MA, **_RW),
    )


def _quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = measure.detection_quality(planted_events(spark, sf_dir, REPORTED), planted_truth(spark, sf_dir), [(n, t) for n, thetas in REPORTED.items() for t in thetas])
    return rows.select("detector", "theta", "kind", "tp", "fn", "fp", *[rounded(c).alias(c) for c in ("precision", "recall", "f1")])


_EACH = [(n, i, th) for n, thetas in REPORTED.items() for i, th in enumerate(thetas)]
_ALL = " UNION ALL ".join(f"SELECT '{n}' AS detector, {th}::DOUBLE AS theta, loc, t_start, t_end FROM {n}{i}" for n, i, th in _EACH)
_RUNS = ", ".join(f"('{n}', {th}::DOUBLE)" for n, _, th in _EACH)
add(
    "detection_quality",
    _quality,
    sql(
        MAQ,
        """SELECT detector, theta, kind, tp, n - tp AS fn, fp, CASE WHEN tp + fp > 0 THEN round(tp / (tp + fp), 4) ELSE 0.0 END AS precision, round(tp / n, 4) AS recall, CASE WHEN tp + fp + n > 0 THEN round(2 * tp / (n + tp + fp), 4) ELSE 0.0 END AS f1 FROM (
  SELECT detector, theta, kind, n, (SELECT count(DISTINCT loc) FROM counted c WHERE c.detector = r.detector AND c.theta = r.theta AND c.kind = k.kind) AS tp, (SELECT count(DISTINCT loc) FROM counted c WHERE c.detector = r.detector AND c.theta = r.theta AND c.kind = 'clean') AS fp
  FROM ran r CROSS JOIN (SELECT kind, count(*) AS n FROM pl10_truth WHERE kind <> 'clean' GROUP BY kind) k)""",
        **_event_steps(REPORTED), ran=f"SELECT * FROM (VALUES {_RUNS}) v(detector, theta)", counted=f"SELECT detector, theta, kind, loc FROM ({_ALL}) JOIN pl10_truth USING (loc) WHERE kind = 'clean' OR (t_start <= stop AND t_end >= start)",
    ),
)
add(
    "rw_lowest_recall",
    lambda s, d: measure.lowest_recall(planted_lowest(s, d), planted_truth(s, d)).withColumn("recall", rounded("recall")),
    sql(PL, f"SELECT kind, count(*) AS n, count(*) FILTER (WHERE t BETWEEN start AND stop) AS inside, round(count(*) FILTER (WHERE t BETWEEN start AND stop) / count(*), 4) AS recall FROM pl10_truth LEFT JOIN ({LOW}) USING (loc) WHERE kind <> 'clean' GROUP BY kind", **walk_steps("pl10")),
)
_OFF = "SELECT kind, count(*) AS n, round(avg(t_start - start), 4) + 0.0 AS mean_offset, min(t_start - start) AS min_offset, max(t_start - start) AS max_offset FROM {q} JOIN pl10_truth USING (loc) WHERE kind <> 'clean' GROUP BY kind"


def _timing(spark: SparkSession, sf_dir: str, which: dict[str, list[float]]) -> DataFrame:
    found = planted_events(spark, sf_dir, which).select("loc", F.col("t_start").alias("t"))
    return measure.timing_error(found, planted_truth(spark, sf_dir)).withColumn("mean_offset", rounded("mean_offset"))


add("timing_error", lambda s, d: _timing(s, d, {"ma": [0.05]}), sql(MAQ, _OFF.format(q="q"), q=runs("pl10_z", 0.05)))
add("timing_error_rw", lambda s, d: _timing(s, d, W1), sql(PL, _OFF.format(q="rw_embed30"), **_RW))


def _verified_ma(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Known events against the average's: every month of a decline counts as seen."""
    events = ma_detect.detect_moving_average(plant.plant_block(months(spark, sf_dir)), 0.03, scale="relative")
    r, c = grid.row_col(F.col("loc"))
    seen = events.select(r.alias("row"), c.alias("col"), F.explode(F.sequence("t_start", "t_end")).alias("t"))
    return measure.verify_catalog(seen, plant.catalog(spark))


def _verified(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = rw_detect.scores(rw_detect.connectivity(panel.pack(plant.plant_block(months(spark, sf_dir))), iterations=20))
    r, c = grid.row_col(F.col("loc"))
    low = rw_detect.lowest_points(own.withColumn("z", F.round("z", 6))).select(r.alias("row"), c.alias("col"), "t")
    return measure.verify_catalog(low, plant.catalog(spark))


_CATALOG = 'SELECT name, coalesce(cells, 0) >= 4 AS found, "offset", coalesce(cells, 0) AS cells FROM cat LEFT JOIN (SELECT name, min(abs(t - t0)) AS "offset", count(DISTINCT loc) AS cells FROM low JOIN cat ON abs(loc // 64 - r0) <= 2 AND abs(loc % 64 - c0) <= 2 AND abs(t - t0) <= 3 GROUP BY name) USING (name)'
add("catalog_verification", _verified, sql("p_m p blk cat", _CATALOG, **walk_steps("blk"), low=LOW))
add(
    "catalog_verification_ma",
    _verified_ma,
    sql("p_m p blk cat", _CATALOG, bm=averaged(f"({detrended('blk')})"), bz="SELECT *, ma / avg(x) OVER (PARTITION BY loc) AS z FROM bm", q=runs("bz", 0.03), low="SELECT loc, unnest(range(t_start, t_end + 1)) AS t FROM q"),
)
