"""The detectors, the index and the measures: worked examples, closed forms and invariants."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from terrain import register
from terrain.operators import categorize, cluster, explore, grid, index, ma_detect, measure, panel, plant, rw_detect, sampling, smooth
from terrain.plans import detection, exploration
from terrain.sources import tables

SF = "/root/testdata/sf0.001"


def frame(spark, *series):
    rows = [(i, t, float(x)) for i, xs in enumerate(series) for t, x in enumerate(xs)]
    return spark.createDataFrame(rows, "loc long, t int, x double")


def locs_of(df):
    return {r["loc"] for r in df.select("loc").collect()}


@pytest.fixture(scope="module")
def months(spark):
    return detection.months(spark, SF, "s").cache()


@pytest.fixture(scope="module")
def packed(spark):
    return detection.series(spark, SF).cache()


# series
def test_fills(spark):
    gaps = spark.createDataFrame([(1, 1, 10.0), (1, 3, 30.0), (2, 0, 5.0)], "loc long, t int, x double")
    got = lambda fill: {r["loc"]: r["xs"] for r in panel.densify(gaps, 5, fill).collect()}
    assert got("zero") == {1: [0, 10, 0, 30, 0], 2: [5, 0, 0, 0, 0]}
    assert got("ffill") == {1: [None, 10, 10, 30, 30], 2: [5] * 5}
    assert got("linear") == {1: [None, 10, 20, 30, None], 2: [5, None, None, None, None]}
    assert got("drop") == {1: [10, 30], 2: [5]}


def test_pack_and_unpack(spark, months):
    assert panel.unpack(panel.pack(months)).exceptAll(months.select("loc", "t", "x")).count() == 0


def test_wide_and_long_packing_agree(spark):
    rows = spark.createDataFrame([(1, 0, 2.0), (1, 0, 3.0), (1, 5, 1.0), (2, 23, 4.0), (None, 1, 1.0), (3, 99, 1.0)], "k long, t int, v double")
    few = {r["loc"]: r["xs"] for r in panel.packed_panel(rows, "k", F.col("v"), F.col("t"), 24).collect()}
    many = {r["loc"]: r["xs"][:24] for r in panel.packed_panel(rows, "k", F.col("v"), F.col("t"), 25).collect()}
    assert few == many and few[1][:6] == [5, 0, 0, 0, 0, 1]


def test_line_has_no_residual(spark):
    df = smooth.detrend(frame(spark, [3 + 2 * t for t in range(40)]))
    assert df.agg(F.max(F.abs("e"))).first()[0] < 1e-9
    assert ma_detect.scored(frame(spark, [3 + 2 * t for t in range(40)])).where("z is not null").count() == 0


def test_season_averages_out(spark):
    df = smooth.moving_average(smooth.detrend(frame(spark, [math.sin(2 * math.pi * t / 12) for t in range(48)]), "none"))
    assert df.agg(F.max(F.abs("ma"))).first()[0] < 1e-9


@pytest.mark.parametrize(("align", "first", "last"), [("trailing", 11, 39), ("leading", 0, 28), ("centered", 6, 34), ("centered2x", 6, 33)])
def test_alignment(spark, align, first, last):
    df = smooth.moving_average(smooth.detrend(frame(spark, range(40)), "none"), align=align).where("ma is not null")
    r = df.agg(F.min("t"), F.max("t")).first()
    assert (r[0], r[1]) == (first, last)
    if align == "centered2x":
        assert all(abs(x["ma"] - x["t"]) < 1e-9 for x in df.collect())


# detector A
def test_long_drop_is_an_event_and_a_short_one_is_diluted(spark):
    long_, short = [100.0] * 60, [100.0] * 60
    long_[24:42], short[24:27] = [40.0] * 18, [40.0] * 3
    found = lambda theta: locs_of(ma_detect.detect_moving_average(frame(spark, long_, short), theta, scale="relative", trend="none"))
    assert ma_detect.scored(frame(spark, short), "relative", trend="none").where("ma < 100").count() == 14
    scores = ma_detect.scored(frame(spark, long_, short), "relative")
    assert scores.where("loc = 0").agg(F.min("z")).first()[0] < 2 * scores.where("loc = 1").agg(F.min("z")).first()[0]
    assert found(0.1) == set()  # without a trend taken out, the level itself isn't a decline


def test_ma_ignores_lines_and_scale(spark, months):
    z = lambda df: {(r["loc"], r["t"]): r["z"] for r in ma_detect.scored(df).where("z is not null").collect()}
    a, b = z(months), z(months.withColumn("x", 3 * F.col("x") + 7 + 0.5 * F.col("t")))
    assert a.keys() == b.keys() and max(abs(a[k] - b[k]) for k in a) < 1e-6


def test_critical_threshold_is_run_detection(spark, months):
    crit = ma_detect.critical_threshold(ma_detect.scored(months)).cache()
    before = None
    for theta in (0.25, 0.5, 0.75, 1.0, 1.5):
        found = locs_of(ma_detect.detect_moving_average(months, theta))
        assert found == locs_of(crit.where(F.col("theta_star") > theta))
        assert before is None or found <= before
        before = found
    assert crit.agg(F.max("theta_star")).first()[0] <= math.sqrt((71 - 1) * (71 - 12) / (12 * 71)) + 1e-9


def test_more_months_never_add(spark, months):
    assert locs_of(ma_detect.detect_moving_average(months, 0.5, 12)) <= locs_of(ma_detect.detect_moving_average(months, 0.5, 6))


def test_theta_for():
    assert abs(ma_detect.theta_for(0.05) - 1.6448536) < 1e-6


# detector B
@pytest.mark.parametrize("kind", ["rbf", "laplacian", "inverse"])
def test_walk_invariants(kind):
    rng = np.random.default_rng(0)
    x = rng.normal(size=(4, 30))
    s = rw_detect.transition(rw_detect.kernel(x, kind))
    assert np.allclose(s.sum(1), 1)
    c = rw_detect.walk(s, 0.15, tol=1e-13, max_iter=500)
    assert np.allclose(c.sum(1), 1) and np.allclose(c, rw_detect.walk(s, 0.15, solve="direct"))
    assert np.allclose(rw_detect.walk(s, 1.0), 1 / 30)
    k = rw_detect.kernel(x, kind)
    assert np.allclose(rw_detect.walk(rw_detect.transition(k), 0.0, tol=1e-14, max_iter=3000), k.sum(1) / k.sum((1, 2))[:, None], atol=1e-6)
    z = rw_detect.standardized(c)
    assert np.allclose(z.mean(1), 0) and np.allclose(z.std(1, ddof=1), 1) and z.min() >= -29 / math.sqrt(30)
    order = rng.permutation(30)
    assert np.allclose(rw_detect.walk(rw_detect.transition(rw_detect.kernel(x[:, order], kind)), iterations=40), rw_detect.walk(s, iterations=40)[:, order])


def test_walk_edge_cases(spark):
    assert np.allclose(rw_detect.walk(rw_detect.transition(rw_detect.kernel(np.array([[1.0, 2.0]])))), 0.5)
    spike = [1.0, 1.1] * 20
    spike[17] = 9.0
    df = panel.pack(frame(spark, [5.0] * 40, spike))
    assert [(r["loc"], r["t"]) for r in rw_detect.lowest_points(rw_detect.scores(rw_detect.connectivity(df))).collect()] == [(1, 17)]
    assert {r["loc"] for r in rw_detect.detect_random_walk(df, 1.0).collect()} == {1}


def test_packed_and_edge_tables_agree(spark, months):
    few = months.where("loc < 3")
    a = {(r["loc"], r["t"]): r["c"] for r in rw_detect.scores(rw_detect.connectivity(panel.pack(few), iterations=4)).collect()}
    b = {(r["loc"], r["t"]): r["c"] for r in rw_detect.walk_edges(rw_detect.edges(few), panel.N_MONTHS, iterations=4).collect()}
    assert a.keys() == b.keys() and max(abs(a[k] - b[k]) for k in a) < 1e-12


def test_edge_queries_hold_every_location(spark):
    """On a table of more than ten locations: all of them, and the walk of as many rounds as the packed form's."""
    folder = "/root/testdata/sf0.01"
    every = {r[0] for r in spark.read.parquet(f"{folder}/lineitem.parquet").select("l_suppkey").distinct().collect()}
    assert {r["loc"] for r in register.queries()["rw_edges"](spark, folder).select("loc").distinct().collect()} == every
    a = {(r["loc"], r["t"]): r["c"] for r in register.queries()["rw_connectivity"](spark, folder).collect()}
    b = {(r["loc"], r["t"]): r["c"] for r in register.queries()["rw_connectivity_edges"](spark, folder).collect()}
    assert {k for k, _ in b} == every and a.keys() == b.keys() and max(abs(a[k] - b[k]) for k in a) < 2e-8


def test_short_fire_only_the_walk_finds(spark):
    """The contrast of the two detectors on planted series: a three-month drop, a long one, a step."""
    folder = "/root/testdata/sf0.01"
    got = {(r["detector"], r["theta"], r["kind"]): r for r in detection._quality(spark, folder).collect()}
    assert len(got) == 3 * sum(map(len, detection.REPORTED.values()))
    assert got["ma", 0.15, "short"]["recall"] == 0 and got["ma", 0.15, "long"]["recall"] == 1.0
    # at one threshold for all series, with what it calls falsely on clean ones
    assert got["rw_embed3", 3.5, "short"]["recall"] > 0.9 and got["rw_embed3", 3.5, "short"]["fp"] < 40 and got["rw_embed3", 3.5, "long"]["recall"] == 0


def test_quality_counts_false_alarms_of_any_detector(spark):
    truth = spark.createDataFrame([(1, "long", 5, 9), (2, "long", 5, 9), (3, "clean", 0, 0), (4, "clean", 0, 0)], "loc long, kind string, start int, stop int")
    found = [("a", 1.0, 1, 9, 12), ("a", 1.0, 2, 10, 12), ("a", 1.0, 3, 1, 2), ("a", 1.0, 3, 4, 5), ("b", 1.0, 4, 0, 0)]
    rows = measure.detection_quality(spark.createDataFrame(found, "detector string, theta double, loc long, t_start int, t_end int"), truth, [("a", 1.0), ("b", 1.0), ("c", 2.0)]).collect()
    assert {r["detector"]: (r["tp"], r["fn"], r["fp"], r["precision"]) for r in rows} == {"a": (1, 1, 1, 0.5), "b": (0, 2, 1, 0.0), "c": (0, 2, 0, 0.0)}


def test_known_block_is_found_and_the_decoy_is_not(spark):
    got = {r["name"]: r for r in detection._verified(spark, "/root/testdata/sf0.01").collect()}
    assert got["block fire"]["found"] and got["block fire"]["offset"] <= 3 and not got["never happened"]["found"]


def test_merge_points(spark):
    pts = spark.createDataFrame([(1, t, -float(t)) for t in (3, 4, 6, 9)] + [(2, 5, -1.0)], "loc long, t int, z double")
    got = lambda gap: sorted((r["loc"], r["t_start"], r["t_end"], r["months"]) for r in rw_detect.merge_points(pts, gap).collect())
    assert got(0) == [(1, 3, 4, 2), (1, 6, 6, 1), (1, 9, 9, 1), (2, 5, 5, 1)]
    assert got(1) == [(1, 3, 6, 3), (1, 9, 9, 1), (2, 5, 5, 1)]


# grid, clusters, samples
def test_children_are_inside(spark, packed):
    boxes = grid.assign_boxes(packed.select("loc")).cache()
    up = boxes.where("level < 3").select("loc", (F.col("level") + 1).alias("level"), grid.parent(F.col("box_id")).alias("box_id"))
    assert up.exceptAll(boxes.select("loc", "level", "box_id")).count() == 0
    assert boxes.where("level = 1").groupBy("box_id").count().agg(F.max("count")).first()[0] <= 16


def test_pixels_of_boxes(packed):
    for level in (1, 2, 3):
        for r in grid.assign_boxes(packed.select("loc"), levels=(level,)).groupBy("box_id").agg(F.collect_set("loc").alias("l")).collect():
            assert set(r["l"]) <= set(grid.pixels_of(r["box_id"], level))


def test_lloyd_by_hand():
    x = np.array([[0.0], [10.0], [1.0], [11.0], [5.4]])
    own, dist, mu = cluster.lloyd(x, 2)
    assert own.tolist() == [0, 1, 0, 1, 1] and np.allclose(mu.ravel(), [0.5, 8.8])
    assert np.allclose(dist, np.abs(x - mu[own]).ravel())


@pytest.mark.parametrize("init", ["first_k", "hash_k", "farthest_first"])
def test_starts(init):
    x = np.concatenate([np.random.default_rng(3).normal(m, 0.1, (20, 2)) for m in (0, 5, 10)])
    own, _, _ = cluster.lloyd(x, 3, 10, init)
    assert len(np.unique(own)) == 3 or init != "farthest_first"
    assert len(cluster.lloyd(x[:2], 9, 5, init)[2]) == 2


def test_sse_never_rises():
    x = np.random.default_rng(2).normal(size=(200, 5))
    sse = [(cluster.lloyd(x, 6, n)[1] ** 2).sum() for n in range(1, 8)]
    assert all(a >= b - 1e-9 for a, b in zip(sse, sse[1:], strict=False))


@pytest.mark.parametrize("strategy", sampling.STRATEGIES)
def test_samples(spark, packed, strategy):
    grouped = cluster.box_lloyd(packed).cache()
    got = sampling.sample(grouped, strategy)
    assert got.select("level", "box_id", "loc").exceptAll(grouped.select("level", "box_id", "loc")).count() == 0
    if strategy in ("closest", "farthest", "random"):
        assert got.where("level = 2").groupBy("box_id", "cluster").count().where("count > 5").count() == 0
        small = grouped.groupBy("level", "box_id").count().where("level = 3 and count <= 100")
        assert small.join(got, ["level", "box_id"]).count() == (small.agg(F.sum("count")).first()[0] or 0)
    if strategy == "all":
        assert got.count() == grouped.count()
    if strategy == "farthest":
        trimmed = sampling.sample(grouped, strategy, trim=True).groupBy("level", "box_id").count().where("level = 2").agg(F.max("count")).first()[0]
        assert trimmed <= 25


def test_loss(spark, packed):
    crit = index.critical(packed).cache()
    boxes = grid.assign_boxes(packed.select("loc")).cache()
    grouped = cluster.box_lloyd(packed).cache()
    loss = lambda strategy, p=grid.SMALL: {r["level"]: r["loss_mean"] for r in measure.sampling_loss(measure.box_counts(crit, boxes, sampling.sample(grouped, strategy, p), 0.75)).collect()}
    assert set(loss("all").values()) == {0.0}
    less, more = loss("uniform"), loss("uniform", grid.Profile((4, 16, 64), (10, 50, 150), (5, 5, 10)))
    assert all(0 <= more[k] <= less[k] <= 1 for k in less)


def test_clusters_beat_blind_sampling_on_planted_series(spark):
    table = {r["strategy"]: r for r in exploration._planted_losses(spark, "/root/testdata/sf0.01").collect()}
    assert table["farthest"]["avg"] <= table["closest"]["avg"] < table["uniform"]["avg"]


def test_click_reads_the_stored_index_alone(spark):
    """Built at the first question; a click then reads one strategy and level of it, and neither facts nor series."""
    exploration.index(spark, SF)
    before = dict(tables._STORED)
    own = exploration.index(spark, SF)
    text = plan(explore.drill_down(own, 3, 0, 1.0))
    assert tables._STORED == before and all("index-farthest-ma" in f for f in own.inputFiles())
    assert text.count("FileScan parquet") == 1
    assert "l_quantity" not in text and "Python" not in text and "Pandas" not in text
    assert "level" in text.split("PartitionFilters: [")[1].split("]")[0]


@pytest.mark.parametrize("mode", ["independent", "nested"])
def test_index_by_the_walk_with_the_papers_boxes(spark, packed, mode):
    own = index.build_index(packed, profile=grid.PAPER, mode=mode, detector="rw", iterations=20).collect()
    known = {r["loc"]: r["theta_star"] for r in index.critical(packed, "rw", iterations=20).collect()}
    assert {r["level"] for r in own} == {1, 2, 3} and all(r["theta_star"] == known[r["loc"]] for r in own)
    for level, n in zip((1, 2, 3), grid.PAPER.samples):
        boxes = {}
        for r in own:
            if r["level"] == level:
                boxes.setdefault(r["box_id"], set()).add(r["loc"])
        assert all(len(v) <= max(n, grid.PAPER.clusters[level - 1]) for v in boxes.values())


def test_index_round_trip_and_drill_down(spark, packed, tmp_path):
    own = index.build_index(packed).cache()
    tables.write_index(own, str(tmp_path / "index"))
    back = tables.load_index(spark, str(tmp_path / "index"))
    assert back.select(*sorted(own.columns)).exceptAll(own.select(*sorted(own.columns))).count() == 0 and back.count() == own.count()
    top = explore.start_view(back, 0.75).orderBy("box_id").first()
    inside = explore.drill_down(back, 3, top["box_id"], 0.75)
    all_ = explore.frequency_estimate(back, 0.75).where((F.col("level") == 2) & (grid.parent(F.col("box_id")) == top["box_id"]))
    assert inside.exceptAll(all_).count() == 0 and inside.count() == all_.count()
    refreshed = index.refresh_boxes(own, packed, [top["box_id"]])
    assert refreshed.drop("dist").exceptAll(own.drop("dist")).count() == 0


def test_counts_add_up(spark, packed):
    f = explore.frequency(index.critical(packed), 0.5).groupBy("level").agg(F.sum("n_hit").alias("h"), F.sum("n_loc").alias("n")).collect()
    assert len({(r["h"], r["n"]) for r in f}) == 1


def test_explore_path_follows_children(spark, packed):
    steps = explore.explore_path(index.build_index(packed), 0.5).orderBy("step").collect()
    assert [r["level"] for r in steps] == [3, 2, 1] and all(b["box_id"] >> 4 == a["box_id"] for a, b in zip(steps, steps[1:], strict=False))


def test_categories(spark):
    events = spark.createDataFrame([(i, 1, 10, 21) for i in range(30)], "loc long, event_no int, t_start int, t_end int")
    rows = [(i, t, 100.0 * (i % 3), 0.1, 0.2) for i in range(30) for t in range(5, 40)]
    features = categorize.event_features(events, spark.createDataFrame(rows, "loc long, t int, q double, disc double, tax double"))
    got = categorize.categorize_events(features, k=3).collect()
    assert len({(r["loc"] % 3, r["cluster"]) for r in got}) == 3
    assert features.where("loc = 1").first()["f0"] == 100.0


def test_silhouette_of_a_clear_grouping(spark):
    df = spark.createDataFrame([([10.0 * (i % 2), 0.01 * i], i % 2) for i in range(20)], "p array<double>, cluster int")
    assert cluster.silhouette(df) > 0.99


@pytest.mark.parametrize("points", ["raw", "zscore", "smoothed"])
def test_points_of_clusters(packed, points):
    got = cluster.box_lloyd(packed, points=points)
    assert got.where("level = 1").count() == packed.count() == index.level0(packed).count()


def test_purity_of_a_perfect_grouping(spark):
    df = spark.createDataFrame([(i % 4, i % 4) for i in range(40)], "cluster int, label int")
    r = cluster.purity_and_rand(df).first()
    assert (r["purity"], r["rand_index"]) == (1.0, 1.0)


def test_empty(spark):
    none = frame(spark, [1.0]).limit(0)
    assert ma_detect.detect_moving_average(none, 1.0).count() == 0
    assert rw_detect.detect_random_walk(panel.pack(none), 1.0).count() == 0
    assert cluster.box_lloyd(panel.pack(none)).count() == 0
    assert plant.plant(none).count() == 0


# plans
def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_detector_reads_its_table_once(spark):
    spark.catalog.clearCache()
    text = plan(ma_detect.detect_moving_average(detection.months(spark, SF), 1.0))
    assert text.count("FileScan parquet") == 1
    assert "l_extendedprice" not in text and "NestedLoop" not in text and "Cartesian" not in text
    assert text.count("Exchange") <= 2


def test_walk_adds_no_shuffle(spark):
    packed = detection.series(spark, SF)
    assert plan(rw_detect.detect_random_walk(packed, 2.0)).count("Exchange") == plan(packed).count("Exchange")


def test_samples_limit_groups_early(spark, packed):
    assert "WindowGroupLimit" in plan(detection.ma_detect.runs(ma_detect.scored(panel.unpack(packed)), 1.0).where("event_no <= 1"))
