"""What larger tables and small executors brought to light."""

from datetime import datetime

from pyspark.sql import functions as F

from terrain.operators import categorize, grid, rw_detect
from terrain.sources.tables import SCHEMAS
from terrain.streaming import months


# types of events by the library
def test_library_clusters_events_of_a_sorted_join(spark):
    """The library caches its rows while it reads them; a sorted join read so fails with a null pointer."""
    joins = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        events = spark.range(40).selectExpr("id AS loc", "1 AS event_no", "cast(id % 30 AS int) AS t_start", "cast(id % 30 + 12 AS int) AS t_end")
        months = spark.range(40 * 82).selectExpr("id div 82 AS loc", "cast(id % 82 AS int) AS t", "cast(id * 7919 % 101 AS double) AS q", "0.05 AS disc", "0.02 AS tax")
        got = categorize.categorize_events(categorize.event_features(events, months), k=4, engine="ml").collect()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", joins)
    assert sorted(r["loc"] for r in got) == list(range(40)) and {r["cluster"] for r in got} == set(range(4))


def test_library_clusters_no_events(spark):
    none = spark.createDataFrame([], "loc long, event_no int, f0 double, f1 double")
    got = categorize.categorize_events(none, k=4, engine="ml")
    assert got.columns == ["loc", "event_no", "cluster"] and got.count() == 0


# streams
def test_streamed_rows_stay_out_of_the_driver(spark, tmp_path):
    """What a stream gives is a table of files in the shared folder; batches add up, and a complete one replaces those before."""
    for part, ids in (("events-1", range(6)), ("events-2", range(3, 9))):
        rows = [(i, datetime(2024, 1, 1, i), i % 2, "view", 1.0, "{}") for i in ids]
        spark.createDataFrame(rows, SCHEMAS["events"]).coalesce(1).write.parquet(f"{tmp_path}/{part}")
    stream = lambda: months.event_stream(spark, f"{tmp_path}/events-*", glob=False)
    kept = months.run(months.deduplicated(stream(), "1 day"), "append")
    assert all(f.startswith("file:") and "/stream-" in f for f in kept.inputFiles()) and kept.inputFiles()
    assert sorted(r["event_id"] for r in kept.collect()) == list(range(9))
    total = months.run(stream().groupBy("user_id").agg(F.count(F.lit(1)).alias("n")))
    assert {r["user_id"]: r["n"] for r in total.collect()} == {0: 6, 1: 6} and total.inputFiles()
    nothing = months.run(stream().where("event_id < 0"), "append")
    assert nothing.columns == ["event_id", "ts", "user_id", "event_type", "value", "props"] and nothing.count() == 0


# the walk along edges
def test_walk_along_edges_moves_no_edges(spark):
    """However many rounds, only the panel is shuffled; rows of edges give the same, and a series without deviation stays even."""
    flat = [(0, t, 5.0) for t in range(12)]
    rows = spark.createDataFrame(flat + [(1, t, float(t * 7 % 5)) for t in range(12)], "loc long, t int, x double")
    own = rw_detect.walk_edges(rw_detect.gathered_edges(rows), 12, iterations=20)
    assert own._jdf.queryExecution().executedPlan().toString().count("Exchange") <= 1
    a = {(r["loc"], r["t"]): r["c"] for r in own.collect()}
    b = {(r["loc"], r["t"]): r["c"] for r in rw_detect.walk_edges(rw_detect.edges(rows), 12, iterations=20).collect()}
    assert a.keys() == b.keys() and len(a) == 24 and max(abs(a[x] - b[x]) for x in a) < 1e-12
    assert max(abs(a[0, t] - 1 / 12) for t in range(12)) < 1e-12


# boxes of large rasters
def test_boxes_beyond_4096_rows_stay_apart(spark):
    """Box numbers hold 20 bits a side: a box 4096 boxes further down is another one."""
    far = 4096 * 4 * grid.WIDTH
    got = grid.assign_boxes(spark.createDataFrame([(5,), (5 + far,)], "loc long"), levels=(1,)).collect()
    assert len({r["box_id"] for r in got}) == 2
