"""Queries of the grid, the index, the measures and event types."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import categorize, cluster, explore, grid, ma_detect, measure, plant, sampling
from ..operators.index import build_index, critical
from ..operators.panel import pack
from ..sources.tables import load_index, read_table, stored, write_index
from .detection import crit, months, planted, series
from .registry import add, rounded
from .sql import CRIT, EVENT_CLUSTERS, FEATURES, KM, LOSS, STEPS, by_level, interleaved, lloyd_steps, loss, runs, sampled, sql, walk_steps

P, B = "p_m p", "p_m p locs boxes"
PICKS = ("closest", "farthest", "random", "uniform")


def locs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return series(spark, sf_dir).select("loc")


def boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grid.assign_boxes(locs(spark, sf_dir))


def clustered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The clustering of all boxes of all levels, made once for every strategy and question."""
    path = stored(spark, sf_dir, "clustered", lambda p: cluster.box_lloyd(series(spark, sf_dir)).write.parquet(p))
    return spark.read.parquet(path)


def thresholds(spark: SparkSession, sf_dir: str, detector: str = "ma") -> DataFrame:
    """(loc, theta_star) of every series by a detector, made once."""
    how = {"iterations": 20} if detector == "rw" else {}
    path = stored(spark, sf_dir, f"thresholds-{detector}", lambda p: critical(series(spark, sf_dir), detector, **how).write.parquet(p))
    return spark.read.parquet(path)


def samples(spark: SparkSession, sf_dir: str, strategy: str = "farthest", seed: int = 42) -> DataFrame:
    return sampling.sample(clustered(spark, sf_dir), strategy, seed=seed)


def index(spark: SparkSession, sf_dir: str, strategy: str = "farthest", detector: str = "ma") -> DataFrame:
    """The index of the tables, built and written at the first question and read by partition since."""

    def write(path: str) -> None:
        write_index(build_index(series(spark, sf_dir), strategy, clustered=clustered(spark, sf_dir), thresholds=thresholds(spark, sf_dir, detector)), path)

    return load_index(spark, stored(spark, sf_dir, f"index-{strategy}-{detector}", write))


add("index_boxes", lambda s, d: boxes(s, d).groupBy("level", "box_id").agg(F.count(F.lit(1)).alias("n_loc")), sql(B, "SELECT level, box_id, count(*) AS n_loc FROM boxes GROUP BY 1, 2"))
add("box_children", lambda s, d: boxes(s, d).where("level > 1").select("level", "box_id").distinct().select("level", "box_id", F.explode(grid.children(F.col("box_id"))).alias("child_id")), sql(B, "SELECT level, box_id, unnest(range(16 * box_id, 16 * box_id + 16)) AS child_id FROM (SELECT DISTINCT level, box_id FROM boxes WHERE level > 1)"))
for _lv in (1, 2, 3):
    add(f"box_kmeans_l{_lv}", lambda s, d, lv=_lv: clustered(s, d).where(F.col("level") == lv).select("level", "box_id", "loc", "cluster", rounded("dist", 3).alias("dist")), sql(f"{KM} kmd", f"SELECT level, box_id, loc, cluster, dist FROM kmd WHERE level = {_lv}"))
for _s in (*PICKS, "lattice"):
    add(f"index_samples_{_s}", lambda s, d, x=_s: samples(s, d, x).select("level", "box_id", "loc", "pick"), sql(f"{KM} kmd pick_{_s}", f"SELECT level, box_id, loc, pick FROM pick_{_s}"))


def _nested(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build_index(series(spark, sf_dir), mode="nested").select("level", "box_id", "loc", "pick", rounded("theta_star").alias("theta_star"))


def _nested_steps() -> dict[str, str]:
    steps, source = {}, "p"
    for lv in (1, 2, 3):
        steps[f"n{lv}_pts"] = f"SELECT level, box_id, loc, t, x FROM boxes JOIN {source} USING (loc) WHERE level = {lv}"
        steps |= lloyd_steps(f"n{lv}", f"n{lv}_pts", by_level((5, 5, 10)))
        steps[f"n{lv}_d"] = f"SELECT level, box_id, loc, cluster, round(sqrt(d), 3) AS dist, count(*) OVER (PARTITION BY level, box_id) AS m FROM n{lv}"
        steps[f"n{lv}_s"] = sampled("farthest", f"n{lv}_d")
        steps[f"n{lv}_p"] = f"SELECT * FROM p WHERE loc IN (SELECT loc FROM n{lv}_s)"
        source = f"n{lv}_p"
    return steps


add("index_nested_farthest", _nested, sql(f"{B} {CRIT}", f"SELECT level, box_id, loc, pick, round(theta_star, 4) + 0.0 AS theta_star FROM ({' UNION ALL '.join(f'SELECT level, box_id, loc, pick FROM n{i}_s' for i in (1, 2, 3))}) LEFT JOIN p_crit USING (loc)", **_nested_steps()))


def losses(spark: SparkSession, sf_dir: str, strategy: str) -> DataFrame:
    return measure.sampling_loss(measure.box_counts(thresholds(spark, sf_dir), boxes(spark, sf_dir), samples(spark, sf_dir, strategy), 1.0))


def shown_loss(df: DataFrame) -> DataFrame:
    return df.select("level", "boxes", *[rounded(c, 6).alias(c) for c in ("loss_mean", "loss_sum", "loss_micro")])


for _s in PICKS:
    add(f"sampling_loss_{_s}", lambda s, d, x=_s: shown_loss(losses(s, d, x)), sql(f"{KM} kmd pick_{_s} {CRIT}", LOSS, counts=loss(f"pick_{_s}")))


def _event_losses(spark: SparkSession, sf_dir: str, zero: str) -> DataFrame:
    found = ma_detect.detect_moving_average(months(spark, sf_dir), 0.75, 6).groupBy("loc").agg(F.count(F.lit(1)).alias("n"))
    return shown_loss(measure.sampling_loss(measure.event_counts(found, boxes(spark, sf_dir), samples(spark, sf_dir)), zero))


_EV = "SELECT level, box_id, coalesce(sum(n), 0)::BIGINT AS {name} FROM {rows} LEFT JOIN (SELECT loc, count(*) AS n FROM ev GROUP BY loc) USING (loc) GROUP BY 1, 2"
for _zero, _where in (("skip", "WHERE n_all > 0"), ("zero", "")):
    add(
        f"sampling_loss_events_{_zero}",
        lambda s, d, z=_zero: _event_losses(s, d, z),
        sql(
            f"{KM} kmd pick_farthest p_e p_ma p_z",
            LOSS.replace("avg((n_all - n_sampled) / n_all::DOUBLE)", "avg(CASE WHEN n_all > 0 THEN (n_all - n_sampled) / n_all::DOUBLE ELSE 0.0 END)").replace("sum((n_all - n_sampled) / n_all::DOUBLE)", "sum(CASE WHEN n_all > 0 THEN (n_all - n_sampled) / n_all::DOUBLE ELSE 0.0 END)"),
            ev=runs("p_z", 0.75, 6), c_all=_EV.format(name="n_all", rows="boxes"), c_own=_EV.format(name="n_sampled", rows="pick_farthest"),
            counts=f"SELECT level, box_id, n_all, coalesce(n_sampled, 0) AS n_sampled FROM c_all LEFT JOIN c_own USING (level, box_id) {_where}",
        ),
    )
add("overall_loss", lambda s, d: measure.overall_loss(losses(s, d, "farthest")).select(rounded("loss", 6).alias("loss")), sql(f"{KM} kmd pick_farthest {CRIT}", "SELECT round(avg(l), 6) AS loss FROM (SELECT avg((n_all - n_sampled) / n_all::DOUBLE) AS l FROM counts GROUP BY level)", counts=loss("pick_farthest")))


def _picks(grouped: DataFrame, names: list[tuple[str, int]], profile: grid.Profile = grid.SMALL) -> DataFrame:
    """The samples of several strategies and seeds of one clustering, side by side."""
    out = None
    for strategy, seed in names:
        one = sampling.sample(grouped, strategy, profile, seed).withColumns({"strategy": F.lit(strategy), "seed": F.lit(seed)})
        out = one if out is None else out.unionByName(one)
    return out


PLAIN = [(x, 42) for x in PICKS]


def _table(known: DataFrame, own: DataFrame, grouped: DataFrame, theta: float, profile: grid.Profile = grid.SMALL) -> DataFrame:
    """(strategy, l1, l2, l3, avg): all strategies from one clustering and one table of thresholds."""
    wide = measure.loss_grid(known, own, _picks(grouped, PLAIN, profile), [theta], PLAIN).groupBy("strategy").pivot("level", [1, 2, 3]).agg(F.first("loss"))
    avg = sum(F.col(str(i)) for i in (1, 2, 3)) / 3
    return wide.select("strategy", *[rounded(F.col(str(i)), 6).alias(f"l{i}") for i in (1, 2, 3)], rounded(avg, 6).alias("avg"))


_WIDE = "SELECT strategy, round(max(l) FILTER (WHERE level = 1), 6) AS l1, round(max(l) FILTER (WHERE level = 2), 6) AS l2, round(max(l) FILTER (WHERE level = 3), 6) AS l3, round((max(l) FILTER (WHERE level = 1) + max(l) FILTER (WHERE level = 2) + max(l) FILTER (WHERE level = 3)) / 3, 6) AS avg FROM (" + " UNION ALL ".join(f"SELECT '{s}' AS strategy, level, avg((n_all - n_sampled) / n_all::DOUBLE) AS l FROM counts_{s} GROUP BY level" for s in PICKS) + ") GROUP BY strategy"
add("sampling_loss_table", lambda s, d: _table(thresholds(s, d), boxes(s, d), clustered(s, d), 1.0), sql(f"{KM} kmd {' '.join(f'pick_{s}' for s in PICKS)} {CRIT}", _WIDE, **{f"counts_{s}": loss(f"pick_{s}") for s in PICKS}))


def planted_clustered(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = stored(spark, sf_dir, "clustered-planted", lambda p: cluster.box_lloyd(pack(planted(spark, sf_dir, 2))).write.parquet(p))
    return spark.read.parquet(path)


def planted_thresholds(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = stored(spark, sf_dir, "thresholds-planted", lambda p: ma_detect.critical_threshold(ma_detect.scored(planted(spark, sf_dir, 2), "relative")).write.parquet(p))
    return spark.read.parquet(path)


def _planted_losses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _table(planted_thresholds(spark, sf_dir), boxes(spark, sf_dir), planted_clustered(spark, sf_dir), 0.1)


_PLP = {"plp": "SELECT level, box_id, loc, t, x FROM boxes JOIN pl2 USING (loc)"} | lloyd_steps("plk", "plp", by_level((5, 5, 10))) | {"plkd": "SELECT level, box_id, loc, cluster, round(sqrt(d), 3) AS dist, count(*) OVER (PARTITION BY level, box_id) AS m FROM plk"}
add("sampling_loss_planted", _planted_losses, sql(f"{B} pl2 pl2_ma pl2_z pl2_crit", _WIDE, **_PLP, **{f"pl_{s}": sampled(s, "plkd") for s in PICKS}, **{f"counts_{s}": loss(f"pl_{s}", "pl2_crit", 0.1) for s in PICKS}))
#: Every strategy at three thresholds, those that draw with five seeds.
SEEDED = [("closest", 0), ("farthest", 0)] + [(x, i) for x in ("random", "uniform") for i in range(1, 6)]


def _grid(known: DataFrame, own: DataFrame, grouped: DataFrame, thetas: list[float]) -> DataFrame:
    """(strategy, theta, seeds, l1, l2, l3, avg, least, most): the mean over seeds, and the extremes of the mean of levels."""
    wide = measure.loss_grid(known, own, _picks(grouped, SEEDED), thetas, SEEDED).groupBy("strategy", "seed", "theta").pivot("level", [1, 2, 3]).agg(F.first("loss"))
    wide = wide.withColumn("avg", (F.col("1") + F.col("2") + F.col("3")) / 3)
    means = [F.avg(c).alias(n) for c, n in (("1", "l1"), ("2", "l2"), ("3", "l3"), ("avg", "mean"))]
    rows = wide.groupBy("strategy", "theta").agg(F.count(F.lit(1)).alias("seeds"), *means, F.min("avg").alias("least"), F.max("avg").alias("most"))
    return rows.select("strategy", "theta", "seeds", *[rounded(c, 6).alias(c) for c in ("l1", "l2", "l3", "mean", "least", "most")])


def _grid_sql(clusters: str, known: str, thetas: list[float]) -> dict[str, str]:
    """Steps to `cells`: strategy, seed, theta and the losses of three levels."""
    out = {f"g_{s}{i}": sampled(s, clusters, i) for s, i in SEEDED}
    out["g_picks"] = " UNION ALL ".join(f"SELECT '{s}' AS strategy, {i} AS seed, level, box_id, loc FROM g_{s}{i}" for s, i in SEEDED)
    out["g_hit"] = f"SELECT loc, theta FROM {known} CROSS JOIN (SELECT unnest({thetas}::DOUBLE[]) AS theta) WHERE theta_star > theta"
    out["g_all"] = "SELECT theta, level, box_id, count(*) AS n_all FROM boxes JOIN g_hit USING (loc) GROUP BY 1, 2, 3"
    out["g_own"] = "SELECT strategy, seed, theta, level, box_id, count(*) AS n FROM g_picks JOIN g_hit USING (loc) GROUP BY 1, 2, 3, 4, 5"
    out["g_loss"] = "SELECT strategy, seed, theta, level, avg((n_all - coalesce(n, 0)) / n_all::DOUBLE) AS l FROM g_all CROSS JOIN (SELECT DISTINCT strategy, seed FROM g_picks) LEFT JOIN g_own USING (strategy, seed, theta, level, box_id) GROUP BY 1, 2, 3, 4"
    out["cells"] = "SELECT strategy, seed, theta, max(l) FILTER (WHERE level = 1) AS a, max(l) FILTER (WHERE level = 2) AS b, max(l) FILTER (WHERE level = 3) AS c FROM g_loss GROUP BY 1, 2, 3"
    return out


_GRID = "SELECT strategy, theta, count(*) AS seeds, round(avg(a), 6) AS l1, round(avg(b), 6) AS l2, round(avg(c), 6) AS l3, round(avg((a + b + c) / 3), 6) AS mean, round(min((a + b + c) / 3), 6) AS least, round(max((a + b + c) / 3), 6) AS most FROM cells GROUP BY 1, 2"
TH, TH_PL, TH_RW = [0.75, 1.0, 1.25], [0.05, 0.1, 0.15], [2.5, 3.0, 3.5]
add("sampling_loss_grid", lambda s, d: _grid(thresholds(s, d), boxes(s, d), clustered(s, d), TH), sql(f"{KM} kmd {CRIT}", _GRID, **_grid_sql("kmd", "p_crit", TH)))
add("sampling_loss_grid_planted", lambda s, d: _grid(planted_thresholds(s, d), boxes(s, d), planted_clustered(s, d), TH_PL), sql(f"{B} pl2 pl2_ma pl2_z pl2_crit", _GRID, **_PLP, **_grid_sql("plkd", "pl2_crit", TH_PL)))
RWCRIT = walk_steps("p") | {"rw_crit": "SELECT loc, -min(z) AS theta_star FROM rw GROUP BY loc"}
add("sampling_loss_grid_rw", lambda s, d: _grid(thresholds(s, d, "rw"), boxes(s, d), clustered(s, d), TH_RW), sql(f"{KM} kmd", _GRID, **RWCRIT, **_grid_sql("kmd", "rw_crit", TH_RW)))

# the paper's own boxes and numbers of samples
_PB = " UNION ALL ".join(f"SELECT {lv} AS level, {interleaved(f'((loc // 2560) // {side})', f'((loc % 2560) // {side})', 12)} AS box_id, loc FROM locs" for lv, side in enumerate(grid.PAPER.sides, 1))
_PAPER = {"pboxes": _PB, "ppts": "SELECT level, box_id, loc, t, x FROM pboxes JOIN p USING (loc)"} | lloyd_steps("pkm", "ppts", by_level(grid.PAPER.clusters)) | {"pkmd": "SELECT level, box_id, loc, cluster, round(sqrt(d), 3) AS dist, count(*) OVER (PARTITION BY level, box_id) AS m FROM pkm"}
_PAPER |= {f"pp_{s}": sampled(s, "pkmd", 42, grid.PAPER.samples, grid.PAPER.clusters) for s in PICKS}


def paper_clustered(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = stored(spark, sf_dir, "clustered-paper", lambda p: cluster.box_lloyd(series(spark, sf_dir), grid.PAPER).write.parquet(p))
    return spark.read.parquet(path)


def paper_boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grid.assign_boxes(locs(spark, sf_dir), grid.PAPER)


add("sampling_loss_table_paper", lambda s, d: _table(thresholds(s, d), paper_boxes(s, d), paper_clustered(s, d), 1.0, grid.PAPER), sql(f"p_m p locs {CRIT}", _WIDE, **_PAPER, **{f"counts_{x}": loss(f"pp_{x}", boxes="pboxes") for x in PICKS}))
add("work_per_level_paper", lambda s, d: measure.work_per_level(paper_boxes(s, d), sampling.sample(paper_clustered(s, d), "farthest", grid.PAPER)), sql("p_m p locs", "SELECT 0 AS level, count(*) AS boxes, count(*) AS points FROM locs UNION ALL SELECT level, count(DISTINCT box_id), count(*) FROM pp_farthest GROUP BY level", **_PAPER))

# other starts and points of the boxes' clusters
_KINDS = {
    "hash": ({"init": "hash_k"}, "SELECT * FROM pts", "md5('42:' || loc::VARCHAR)"),
    "zscore": ({"points": "zscore"}, "SELECT level, box_id, loc, t, (x - avg(x) OVER w) / CASE WHEN stddev_samp(x) OVER w > 1e-9 THEN stddev_samp(x) OVER w ELSE 1.0 END AS x FROM pts WINDOW w AS (PARTITION BY level, loc)", None),
    "smoothed": ({"points": "smoothed"}, "SELECT * FROM (SELECT level, box_id, loc, t - 11 AS t, CASE WHEN count(x) OVER w = 12 THEN avg(x) OVER w END AS x FROM pts WINDOW w AS (PARTITION BY level, loc ORDER BY t ROWS BETWEEN 11 PRECEDING AND CURRENT ROW)) WHERE x IS NOT NULL", None),
}
for _n, (_how, _points, _first) in _KINDS.items():
    add(
        f"box_kmeans_{_n}",
        lambda s, d, k=_how: cluster.box_lloyd(series(s, d), **k).select("level", "box_id", "loc", "cluster", rounded("dist", 3).alias("dist")),
        sql(f"{B} pts", "SELECT level, box_id, loc, cluster, round(sqrt(d), 3) AS dist FROM vkm", vpts=_points, **lloyd_steps("vkm", "vpts", by_level((5, 5, 10)), first=_first)),
    )
add("box_sse", lambda s, d: clustered(s, d).groupBy("level").agg(F.round(F.sum(F.col("dist") * F.col("dist")) / 1000, 2).alias("sse")), sql(KM, "SELECT level, round(sum(d) / 1000, 2) AS sse FROM km GROUP BY level"))

add(
    "loss_bounds",
    lambda s, d: measure.loss_bounds(crit(s, d), boxes(s, d), 1.0).select("level", rounded("floor", 6).alias("floor"), rounded("ceiling", 6).alias("ceiling")),
    sql(f"{B} {CRIT}", f"SELECT level, round(avg(greatest(0.0, 1 - {by_level((5, 25, 100))} / hit::DOUBLE)), 6) + 0.0 AS floor, round(avg(greatest(0.0, 1 - {by_level((5, 25, 100))} / m::DOUBLE)), 6) + 0.0 AS ceiling FROM (SELECT level, box_id, count(*) AS m, count(*) FILTER (WHERE theta_star > 1.0) AS hit FROM boxes JOIN p_crit USING (loc) GROUP BY 1, 2) WHERE hit > 0 GROUP BY level"),
)
add("work_per_level", lambda s, d: measure.work_per_level(boxes(s, d), samples(s, d)), sql(f"{KM} kmd pick_farthest", "SELECT 0 AS level, count(*) AS boxes, count(*) AS points FROM locs UNION ALL SELECT level, count(DISTINCT box_id), count(*) FROM pick_farthest GROUP BY level"))
add(
    "work_per_drill",
    lambda s, d: measure.work_per_drill(boxes(s, d), samples(s, d)).withColumn("avg_points", rounded("avg_points")),
    sql(f"{KM} kmd pick_farthest", "SELECT '1-0' AS step, round(avg(n), 4) AS avg_points FROM (SELECT count(*) AS n FROM boxes WHERE level = 1 GROUP BY box_id) UNION ALL SELECT CASE level WHEN 1 THEN '2-1' ELSE '3-2' END, round(avg(n), 4) FROM (SELECT level, count(*) AS n FROM pick_farthest WHERE level < 3 GROUP BY level, box_id >> 4) GROUP BY level UNION ALL SELECT 'top', count(*)::DOUBLE FROM pick_farthest WHERE level = 3"),
)

_FREQ = "SELECT level, box_id, count(*) AS n_loc, count(*) FILTER (WHERE theta_star > 1.0) AS n_hit, round(count(*) FILTER (WHERE theta_star > 1.0) / count(*), 6) AS share FROM {rows} GROUP BY 1, 2"
_ALL, _OWN = "(SELECT * FROM boxes JOIN p_crit USING (loc))", "(SELECT * FROM pick_farthest LEFT JOIN p_crit USING (loc))"
INDEX = f"{KM} kmd pick_farthest {CRIT}"


def shown_freq(df: DataFrame) -> DataFrame:
    return df.select("level", "box_id", "n_loc", "n_hit", rounded("share", 6).alias("share"))


for _lv in (1, 2, 3):
    add(f"frequency_exact_l{_lv}", lambda s, d, lv=_lv: shown_freq(explore.frequency(crit(s, d), 1.0, levels=(lv,))), sql(f"{B} {CRIT}", f"SELECT * FROM ({_FREQ.format(rows=_ALL)}) WHERE level = {_lv}"))
add("frequency_estimate", lambda s, d: shown_freq(explore.frequency_estimate(index(s, d), 1.0)), sql(INDEX, _FREQ.format(rows=_OWN)))
add("start_view", lambda s, d: shown_freq(explore.start_view(index(s, d), 1.0)), sql(INDEX, f"SELECT * FROM ({_FREQ.format(rows=_OWN)}) WHERE level = 3"))
add("drill_view", lambda s, d: shown_freq(explore.drill_down(index(s, d), 3, 0, 1.0)), sql(INDEX, f"SELECT * FROM ({_FREQ.format(rows=_OWN)}) WHERE level = 2 AND box_id BETWEEN 0 AND 15"))
add("retune", lambda s, d: shown_freq(explore.start_view(index(s, d), 0.75)), sql(INDEX, f"SELECT * FROM ({_FREQ.format(rows=_OWN).replace('1.0', '0.75')}) WHERE level = 3"))
RW = f"{KM} kmd pick_farthest"
_OWN_RW = "(SELECT * FROM pick_farthest LEFT JOIN rw_crit USING (loc))"


def _at(theta: float, rows: str) -> str:
    return _FREQ.format(rows=rows).replace("1.0", str(theta))


add("frequency_exact_rw", lambda s, d: shown_freq(explore.frequency(thresholds(s, d, "rw"), 3.0)), sql(B, _at(3.0, "(SELECT * FROM boxes JOIN rw_crit USING (loc))"), **RWCRIT))
add("start_view_rw", lambda s, d: shown_freq(explore.start_view(index(s, d, detector="rw"), 3.0)), sql(RW, f"SELECT * FROM ({_at(3.0, _OWN_RW)}) WHERE level = 3", **RWCRIT))
add("drill_view_rw", lambda s, d: shown_freq(explore.drill_down(index(s, d, detector="rw"), 3, 0, 3.0)), sql(RW, f"SELECT * FROM ({_at(3.0, _OWN_RW)}) WHERE level = 2 AND box_id BETWEEN 0 AND 15", **RWCRIT))
add("retune_rw", lambda s, d: shown_freq(explore.start_view(index(s, d, detector="rw"), 2.5)), sql(RW, f"SELECT * FROM ({_at(2.5, _OWN_RW)}) WHERE level = 3", **RWCRIT))
add(
    "index_stored_drill",
    lambda s, d: shown_freq(explore.drill_down(index(s, d), 2, 0, 1.0)),
    sql(INDEX, f"SELECT * FROM ({_FREQ.format(rows=_OWN)}) WHERE level = 1 AND box_id BETWEEN 0 AND 15"),
)
add("top_boxes", lambda s, d: shown_freq(explore.top_boxes(explore.frequency(crit(s, d), 1.0).withColumn("share", F.round("share", 6)), 10)), sql(f"{B} {CRIT}", f"SELECT * FROM ({_FREQ.format(rows=_ALL)}) ORDER BY share DESC, level, box_id LIMIT 10"))
add(
    "leaf_view",
    lambda s, d: explore.leaf_view(plant.plant_block(months(s, d)), 48, 0.03, scale="relative").select("loc", "row", "col", "t_start"),
    sql(f"{B} blk", "SELECT loc, (loc // 64)::INT AS row, (loc % 64)::INT AS col, t_start FROM ev WHERE loc IN (SELECT loc FROM boxes WHERE level = 1 AND box_id = 48)", bm=STEPS["pl10_ma"].replace("pl10", "blk"), bz="SELECT *, ma / avg(x) OVER (PARTITION BY loc) AS z FROM bm", ev=runs("bz", 0.03)),
)


def _path(spark: SparkSession, sf_dir: str) -> DataFrame:
    return explore.explore_path(index(spark, sf_dir), 1.0).withColumn("share", rounded("share", 6))


_STEP = "SELECT * FROM v WHERE level = {lv} {inside} ORDER BY share DESC, box_id LIMIT 1"
add(
    "explore_path",
    _path,
    sql(
        INDEX,
        "SELECT 0 AS step, level, box_id, n_hit, round(share, 6) AS share FROM b3 UNION ALL SELECT 1, level, box_id, n_hit, round(share, 6) FROM b2 UNION ALL SELECT 2, level, box_id, n_hit, round(share, 6) FROM b1",
        v=f"SELECT level, box_id, count(*) FILTER (WHERE theta_star > 1.0) AS n_hit, count(*) FILTER (WHERE theta_star > 1.0) / count(*) AS share FROM {_OWN} GROUP BY 1, 2",
        b3=_STEP.format(lv=3, inside=""), b2=_STEP.format(lv=2, inside="AND box_id >> 4 = (SELECT box_id FROM b3)"), b1=_STEP.format(lv=1, inside="AND box_id >> 4 = (SELECT box_id FROM b2)"),
    ),
)


# event types
def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ma_detect.detect_moving_average(months(spark, sf_dir), 1.0)


def features(spark: SparkSession, sf_dir: str) -> DataFrame:
    return categorize.event_features(events(spark, sf_dir), categorize.channels(read_table(spark, sf_dir, "lineitem")))


def types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return categorize.categorize_events(features(spark, sf_dir))


def _sse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cluster.sse(types(spark, sf_dir)).select(rounded("sse", 3).alias("sse"))


F6 = [f"f{i}" for i in range(6)]
add("event_features", lambda s, d: features(s, d).select("loc", "event_no", *[rounded(c).alias(c) for c in F6]), sql(FEATURES, f"SELECT loc, event_no, {', '.join(f'round({c}, 4) + 0.0 AS {c}' for c in F6)} FROM feat"))
for _phase, _f in (("during", (0, 1, 2)), ("after", (3, 4, 5))):
    add(
        f"event_features_{_phase}",
        lambda s, d, p=_phase: categorize.event_features(events(s, d), categorize.channels(read_table(s, d, "lineitem")), phase=p).select("loc", "event_no", *[rounded(f"f{i}").alias(f"f{i}") for i in range(3)]),
        sql(FEATURES, f"SELECT loc, event_no, {', '.join(f'round(f{j}, 4) + 0.0 AS f{i}' for i, j in enumerate(_f))} FROM feat"),
    )
add("event_clusters", lambda s, d: types(s, d).select("loc", "event_no", "cluster"), sql(f"{EVENT_CLUSTERS} fcl", "SELECT loc, event_no, cluster FROM fcl"))
add("event_sse", _sse, sql(f"{EVENT_CLUSTERS}", "SELECT round(sum(d), 3) AS sse FROM fkm"))
add("event_clusters_ml", lambda s, d: categorize.categorize_events(features(s, d), engine="ml").groupBy("cluster").agg(F.count(F.lit(1)).alias("size")))
add("cluster_map", lambda s, d: categorize.cluster_map(types(s, d)).select("row", "col", "cluster"), sql(f"{EVENT_CLUSTERS} fcl", "SELECT (loc // 64)::INT AS row, (loc % 64)::INT AS col, cluster FROM fcl"))
add("cluster_profile", lambda s, d: categorize.cluster_profile(types(s, d), months(s, d)).select("cluster", "t", rounded("avg_x").alias("avg_x"), "size"), sql(f"{EVENT_CLUSTERS} fcl", "SELECT cluster, t, round(avg(x), 4) + 0.0 AS avg_x, count(*) AS size FROM fcl JOIN p USING (loc) GROUP BY 1, 2"))
add(
    "cluster_association",
    lambda s, d: categorize.associate(types(s, d), events(s, d), plant.catalog(s)),
    sql(f"{EVENT_CLUSTERS} fcl cat", "SELECT cluster, name, count(*) AS n FROM fcl JOIN p_events USING (loc, event_no) JOIN cat ON abs(loc // 64 - r0) <= 8 AND abs(loc % 64 - c0) <= 8 AND t0 BETWEEN t_start - 12 AND t_end + 12 GROUP BY 1, 2"),
)


def _embedded(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read_table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("bigint").alias("vec_id"), "label", F.transform("embedding", lambda x: x.cast("double")).alias("p"))
    return cluster.global_lloyd(rows, ["vec_id"], 10)


_EKM = {"epts": "SELECT 0 AS g, vec_id AS id, dim, e[dim]::DOUBLE AS x FROM (SELECT vec_id, embedding AS e, unnest(range(1, 65)) AS dim FROM embeddings)"} | lloyd_steps("ekm", "epts", "10", group="g", ident="id", dim="dim")
add("embedding_kmeans", lambda s, d: _embedded(s, d).select("vec_id", "cluster"), sql("", "SELECT id::BIGINT AS vec_id, cluster::INT AS cluster FROM ekm", **_EKM))
add(
    "embedding_purity",
    lambda s, d: cluster.purity_and_rand(_embedded(s, d)).select(rounded("purity", 6).alias("purity"), rounded("rand_index", 6).alias("rand_index")),
    sql(
        "",
        """SELECT round((SELECT sum(b) FROM (SELECT max(n) AS b FROM cell GROUP BY cluster)) / n, 6) AS purity, round((same - pa * pb / np) / ((pa + pb) / 2 - pa * pb / np), 6) AS rand_index FROM (
  SELECT (SELECT sum(n) FROM cell)::DOUBLE AS n, (SELECT sum(n * (n - 1) / 2) FROM cell)::DOUBLE AS same, (SELECT sum(s * (s - 1) / 2) FROM (SELECT sum(n) AS s FROM cell GROUP BY cluster))::DOUBLE AS pa,
         (SELECT sum(s * (s - 1) / 2) FROM (SELECT sum(n) AS s FROM cell GROUP BY label))::DOUBLE AS pb, ((SELECT sum(n) FROM cell) * ((SELECT sum(n) FROM cell) - 1) / 2)::DOUBLE AS np)""",
        **_EKM, cell="SELECT cluster, label, count(*) AS n FROM ekm JOIN embeddings ON vec_id = id GROUP BY 1, 2",
    ),
)
