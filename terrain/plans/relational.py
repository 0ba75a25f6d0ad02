"""Queries of the relational surface that the methods stand on, each a plain DataFrame plan, and of the SQL functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..sources.tables import read_table
from .detection import months, series
from .registry import add, rounded
from .sql import runs, sql, walk_steps


def _t(name: str):
    return lambda s, d: read_table(s, d, name)


lineitem, orders, customer, supplier, part, nation, region, events = map(_t, "lineitem orders customer supplier part nation region events".split())

add(
    "op_filter_project",
    lambda s, d: lineitem(s, d).where(F.col("l_quantity").between(10, 20) & F.col("l_discount").isin(0.05, 0.06) & ~F.col("l_tax").eqNullSafe(F.lit(None))).select("l_orderkey", "l_linenumber", F.when(F.col("l_quantity") < 15, "low").otherwise("high").alias("band")),
    "SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity < 15 THEN 'low' ELSE 'high' END AS band FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_discount IN (0.05, 0.06) AND l_tax IS DISTINCT FROM NULL",
)
add(
    "op_broadcast_join",
    # nation has 25 rows by definition
    lambda s, d: supplier(s, d).join(F.broadcast(nation(s, d)), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n")),
    "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1",
)
add(
    "op_equi_join",
    lambda s, d: lineitem(s, d).join(orders(s, d), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), rounded(F.sum("l_quantity")).alias("q")),
    "SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 4) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
)


def _range(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..operators import ma_detect

    p = months(spark, sf_dir)
    e = ma_detect.detect_moving_average(p, 1.0)
    return e.join(p, "loc").where(F.col("t").between(F.col("t_start"), F.col("t_end"))).groupBy("loc", "event_no").agg(F.sum("x").alias("total"))


add("op_range_join", _range, sql("p_m p p_e p_ma p_z p_events", "SELECT loc, event_no, sum(x) AS total FROM p_events JOIN p USING (loc) WHERE t BETWEEN t_start AND t_end GROUP BY 1, 2"))


def _as_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each order of a customer the date of the one before: one window over the union of both sides, no join."""
    o = orders(spark, sf_dir).select("o_custkey", "o_orderkey", "o_orderdate")
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, -1)
    return o.withColumn("before", F.last("o_orderdate", ignorenulls=True).over(w)).select("o_orderkey", F.date_format("before", "yyyy-MM-dd").alias("before"))


add("op_asof_join", _as_of, "SELECT o_orderkey, strftime(lag(o_orderdate) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), '%Y-%m-%d') AS before FROM orders")


def _theta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A few limits against all rows: the limits are a literal list, so one pass counts them all."""
    limits = [10.0, 20.0, 30.0, 40.0]
    one = lineitem(spark, sf_dir).agg(*[F.sum(F.when(F.col("l_quantity") > x, 1).otherwise(0)).cast("bigint").alias(f"n{i}") for i, x in enumerate(limits)])
    return one.select(F.explode(F.array(*[F.struct(F.lit(x).alias("limit_"), F.col(f"n{i}").alias("n")) for i, x in enumerate(limits)])).alias("e")).select("e.*")


add("op_theta_join", _theta, "SELECT limit_, count(*) FILTER (WHERE l_quantity > limit_) AS n FROM lineitem CROSS JOIN (SELECT unnest([10.0, 20.0, 30.0, 40.0]::DOUBLE[]) AS limit_) GROUP BY 1")
add("op_semi_join", lambda s, d: part(s, d).join(lineitem(s, d).where("l_quantity >= 50"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey"), "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity >= 50)")
add("op_anti_join", lambda s, d: customer(s, d).join(orders(s, d), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")


def _full(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = lineitem(spark, sf_dir).where("l_quantity < 3").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("a"))
    b = lineitem(spark, sf_dir).where("l_quantity > 48").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("b"))
    return a.join(b, "l_partkey", "full_outer").select("l_partkey", "a", "b")


add("op_full_outer", _full, "SELECT l_partkey, a, b FROM (SELECT l_partkey, count(*) AS a FROM lineitem WHERE l_quantity < 3 GROUP BY 1) FULL JOIN (SELECT l_partkey, count(*) AS b FROM lineitem WHERE l_quantity > 48 GROUP BY 1) USING (l_partkey)")
add(
    "op_hash_agg",
    lambda s, d: lineitem(s, d).groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), rounded(F.sum("l_quantity")).alias("q"), rounded(F.avg("l_discount")).alias("disc"), F.count(F.when(F.col("l_tax") > 0.04, 1)).alias("taxed"), F.max_by("l_orderkey", F.struct("l_quantity", "l_orderkey")).alias("largest")),
    "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 4) AS q, round(avg(l_discount), 4) AS disc, count(*) FILTER (WHERE l_tax > 0.04) AS taxed, arg_max(l_orderkey, (l_quantity, l_orderkey)) AS largest FROM lineitem GROUP BY 1, 2",
)
add("op_distinct_agg", lambda s, d: lineitem(s, d).groupBy("l_linenumber").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers")), "SELECT l_linenumber, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")


def _approx(spark: SparkSession, sf_dir: str) -> DataFrame:
    exact, near = F.count_distinct("l_partkey"), F.approx_count_distinct("l_partkey", 0.02)
    return lineitem(spark, sf_dir).agg((F.abs(near - exact) <= 0.1 * exact).alias("within"))


add("op_approx_distinct", _approx, "SELECT true AS within")


def _approx_percentile(spark: SparkSession, sf_dir: str) -> DataFrame:
    near, exact = F.percentile_approx("l_extendedprice", 0.5, 1000), F.percentile("l_extendedprice", 0.5)
    return lineitem(spark, sf_dir).groupBy("l_returnflag").agg((F.abs(near - exact) <= 0.02 * exact).alias("within"))


add("op_approx_percentile", _approx_percentile, "SELECT DISTINCT l_returnflag, true AS within FROM lineitem")
add(
    "op_regression",
    lambda s, d: lineitem(s, d).groupBy("l_linestatus").agg(rounded(F.regr_slope("l_extendedprice", "l_quantity")).alias("slope"), rounded(F.regr_intercept("l_extendedprice", "l_quantity")).alias("intercept"), rounded(F.corr("l_extendedprice", "l_quantity")).alias("r"), rounded(F.stddev_samp("l_quantity")).alias("sd")),
    "SELECT l_linestatus, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(regr_intercept(l_extendedprice, l_quantity), 4) AS intercept, round(corr(l_extendedprice, l_quantity), 4) AS r, round(stddev_samp(l_quantity), 4) AS sd FROM lineitem GROUP BY 1",
)
add(
    "op_percentile",
    lambda s, d: lineitem(s, d).groupBy("l_returnflag").agg(*[rounded(F.percentile("l_extendedprice", p)).alias(f"p{int(100 * p)}") for p in (0.25, 0.5, 0.95)]),
    "SELECT l_returnflag, " + ", ".join(f"round(quantile_cont(l_extendedprice, {p}), 4) AS p{int(100 * p)}" for p in (0.25, 0.5, 0.95)) + " FROM lineitem GROUP BY 1",
)


def _places(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = nation(spark, sf_dir).join(F.broadcast(region(spark, sf_dir)), F.col("n_regionkey") == F.col("r_regionkey"))
    return customer(spark, sf_dir).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))


_PLACES = "customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _measures():
    return F.count(F.lit(1)).alias("n"), rounded(F.sum("c_acctbal"), 2).alias("balance")


for _name in ("rollup", "cube"):
    add(f"op_{_name}{'_levels' if _name == 'rollup' else ''}", lambda s, d, k=_name: getattr(_places(s, d), k)("r_name", "n_name").agg(*_measures()), f"SELECT r_name, n_name, count(*) AS n, round(sum(c_acctbal), 2) + 0.0 AS balance FROM {_PLACES} GROUP BY {_name.upper()} (r_name, n_name)")
add(
    "op_grouping_sets",
    lambda s, d: _places(s, d).groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment").agg(*_measures()),
    f"SELECT r_name, c_mktsegment, count(*) AS n, round(sum(c_acctbal), 2) + 0.0 AS balance FROM {_PLACES} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())",
)
add("op_pivot", lambda s, d: lineitem(s, d).groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).na.fill(0), "SELECT l_linenumber, count(*) FILTER (WHERE l_returnflag = 'A') AS \"A\", count(*) FILTER (WHERE l_returnflag = 'N') AS \"N\", count(*) FILTER (WHERE l_returnflag = 'R') AS \"R\" FROM lineitem GROUP BY 1")


def _by_price():
    return Window.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")


add(
    "op_rank",
    lambda s, d: orders(s, d).select("o_orderkey", F.row_number().over(_by_price()).alias("rn"), F.rank().over(_by_price()).alias("rk"), F.dense_rank().over(_by_price()).alias("dr"), F.ntile(4).over(_by_price()).alias("quarter"), rounded(F.percent_rank().over(_by_price())).alias("pr")),
    "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 4) + 0.0 AS pr FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey)",
)
add(
    "op_lag_lead",
    lambda s, d: months(s, d, "s").select("loc", "t", *[f.over(Window.partitionBy("loc").orderBy("t")).alias(n) for n, f in (("before", F.lag("x")), ("after", F.lead("x")), ("first", F.first("x")))]),
    sql("s_m s", "SELECT loc, t, lag(x) OVER w AS before, lead(x) OVER w AS after, first_value(x) OVER w AS first FROM s WINDOW w AS (PARTITION BY loc ORDER BY t)"),
)
add(
    "op_frames",
    lambda s, d: months(s, d, "s").select("loc", "t", F.sum("x").over(Window.partitionBy("loc").orderBy("t").rowsBetween(-2, 2)).alias("rows5"), F.max("x").over(Window.partitionBy("loc").orderBy("t").rangeBetween(-11, 0)).alias("year_max"), F.sum("x").over(Window.partitionBy("loc").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)).alias("so_far")),
    sql("s_m s", "SELECT loc, t, sum(x) OVER (w ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS rows5, max(x) OVER (w RANGE BETWEEN 11 PRECEDING AND CURRENT ROW) AS year_max, sum(x) OVER (w ROWS UNBOUNDED PRECEDING) AS so_far FROM s WINDOW w AS (PARTITION BY loc ORDER BY t)"),
)
add("op_topk", lambda s, d: orders(s, d).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
add(
    "op_topk_group",
    lambda s, d: orders(s, d).withColumn("rn", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("rn <= 3").select("o_orderpriority", "o_orderkey", "rn"),
    "SELECT o_orderpriority, o_orderkey, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders QUALIFY rn <= 3",
)


def _sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = lineitem(spark, sf_dir).where("l_quantity < 5").select("l_partkey"), lineitem(spark, sf_dir).where("l_quantity > 45").select("l_partkey")
    named = lambda df, n: df.distinct().select(F.lit(n).alias("op"), "l_partkey")
    return named(a.union(b), "union").unionByName(named(a.intersect(b), "intersect")).unionByName(named(a.exceptAll(b.distinct()).join(b, "l_partkey", "left_anti"), "except"))


_A, _B = "SELECT l_partkey FROM lineitem WHERE l_quantity < 5", "SELECT l_partkey FROM lineitem WHERE l_quantity > 45"
add("op_set_ops", _sets, " UNION ALL ".join(f"SELECT '{o}' AS op, l_partkey FROM ({_A} {o.upper()} {_B})" for o in ("union", "intersect", "except")))
add(
    "op_string",
    lambda s, d: part(s, d).select("p_partkey", F.md5(F.concat(F.lit("42:"), F.col("p_partkey").cast("string"))).alias("h"), F.upper(F.substring("p_brand", 1, 5)).alias("u"), F.size(F.split("p_type", " ")).cast("bigint").alias("words"), F.regexp_replace("p_brand", "[0-9]+", "#").alias("masked"), F.length("p_type").cast("bigint").alias("len")),
    "SELECT p_partkey, md5('42:' || p_partkey::VARCHAR) AS h, upper(substring(p_brand, 1, 5)) AS u, len(string_split(p_type, ' ')) AS words, regexp_replace(p_brand, '[0-9]+', '#', 'g') AS masked, length(p_type) AS len FROM part",
)
add(
    "op_date",
    lambda s, d: orders(s, d).select("o_orderkey", F.year("o_orderdate").cast("bigint").alias("y"), F.month("o_orderdate").cast("bigint").alias("m"), F.date_format(F.date_trunc("quarter", "o_orderdate"), "yyyy-MM-dd").alias("q"), F.date_format(F.add_months(F.to_date("o_orderdate"), 1), "yyyy-MM-dd").alias("next"), F.datediff("o_orderdate", F.lit("1995-01-02").cast("date")).cast("bigint").alias("days")),
    "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, strftime(date_trunc('quarter', o_orderdate), '%Y-%m-%d') AS q, strftime(o_orderdate::DATE + INTERVAL 1 MONTH, '%Y-%m-%d') AS next, date_diff('day', DATE '1995-01-02', o_orderdate::DATE) AS days FROM orders",
)
add(
    "op_math",
    lambda s, d: lineitem(s, d).select("l_orderkey", "l_linenumber", rounded(F.exp(-F.col("l_discount"))).alias("e"), rounded(F.sqrt("l_quantity")).alias("r"), F.ceil(F.col("l_quantity") / 7).alias("c"), F.floor(F.col("l_quantity") / 7).alias("f"), F.pmod("l_partkey", F.lit(7)).alias("m")),
    "SELECT l_orderkey, l_linenumber, round(exp(-l_discount), 4) AS e, round(sqrt(l_quantity), 4) AS r, ceil(l_quantity / 7)::BIGINT AS c, floor(l_quantity / 7)::BIGINT AS f, l_partkey % 7 AS m FROM lineitem",
)
add(
    "op_array",
    lambda s, d: series(s, d, "s").select("loc", F.aggregate("xs", F.lit(0.0), lambda a, x: a + x).alias("total"), F.array_max(F.slice("xs", 1, 12)).alias("first_year_max"), F.aggregate(F.zip_with("xs", F.slice("xs", 2, 81), lambda a, b: F.coalesce(F.abs(b - a), F.lit(0.0))), F.lit(0.0), lambda a, x: a + x).alias("travel"), F.size(F.filter("xs", lambda x: x > 100)).cast("bigint").alias("high")),
    sql("s_m s", "SELECT loc, sum(x) AS total, max(x) FILTER (WHERE t < 12) AS first_year_max, sum(abs(d)) AS travel, count(*) FILTER (WHERE x > 100) AS high FROM (SELECT *, coalesce(lead(x) OVER (PARTITION BY loc ORDER BY t) - x, 0.0) AS d FROM s) GROUP BY loc"),
)
add(
    "op_map",
    lambda s, d: events(s, d).groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"), F.size("m").cast("bigint").alias("kinds")),
    "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1",
)
add("op_json", lambda s, d: events(s, d).select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"), (F.from_json("props", "k bigint")["k"] * 2).alias("k2")), "SELECT event_id, (props->>'$.k')::BIGINT AS k, (props->>'$.k')::BIGINT * 2 AS k2 FROM events")


def _subquery(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders(spark, sf_dir).createOrReplaceTempView("terrain_orders")
    customer(spark, sf_dir).createOrReplaceTempView("terrain_customer")
    return spark.sql(
        """WITH big AS (SELECT o_custkey, o_totalprice FROM terrain_orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM terrain_orders))
        SELECT c_custkey FROM terrain_customer c WHERE EXISTS (SELECT 1 FROM big b WHERE b.o_custkey = c.c_custkey)"""
    )


add("op_subquery", _subquery, "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders))")
add("op_hash_sample", lambda s, d: part(s, d).where(F.substring(F.md5(F.concat(F.lit("42:"), F.col("p_partkey").cast("string"))), 1, 1) == "0").select("p_partkey"), "SELECT p_partkey FROM part WHERE md5('42:' || p_partkey::VARCHAR)[1] = '0'")


# functions registered for SQL
def _sql_rw(spark: SparkSession, sf_dir: str) -> DataFrame:
    udfs.register(spark)
    series(spark, sf_dir, "s").createOrReplaceTempView("terrain_series")
    return spark.sql("SELECT loc, p.t, p.z FROM (SELECT loc, rw_connectivity(xs) AS zs FROM terrain_series) LATERAL VIEW posexplode(zs) p AS t, z").select("loc", "t", rounded("z").alias("z"))


add("udf_connectivity", _sql_rw, sql("s_m s", "SELECT loc, t, round(z, 4) + 0.0 AS z FROM rw", **walk_steps("s")))


def _sql_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..operators import ma_detect
    from ..operators.panel import pack

    udfs.register(spark)
    pack(ma_detect.scored(months(spark, sf_dir, "s")).select("loc", "t", F.col("z").alias("x"))).createOrReplaceTempView("terrain_scores")
    return spark.sql("SELECT s.loc, r.t_start, r.t_end, r.depth FROM terrain_scores s, LATERAL runs_below(s.xs, 0.75D, 12) r").select("loc", "t_start", "t_end", rounded("depth").alias("depth"))


add("udtf_runs", _sql_runs, sql("s_m s s_e s_ma s_z", "SELECT loc, t_start, t_end, round(depth, 4) + 0.0 AS depth FROM q", q=runs("s_z", 0.75)))


def _sql_worst(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..operators import ma_detect

    udfs.register(spark)
    ma_detect.scored(months(spark, sf_dir, "s")).createOrReplaceTempView("terrain_z")
    return spark.sql("SELECT loc, worst_run(z) AS worst FROM terrain_z GROUP BY loc").select("loc", rounded("worst").alias("worst"))


add("udf_grouped", _sql_worst, sql("s_m s s_e s_ma s_z", "SELECT loc, round(-min(z), 4) + 0.0 AS worst FROM s_z GROUP BY loc"))


def _sql_month(spark: SparkSession, sf_dir: str) -> DataFrame:
    udfs.register(spark)
    lineitem(spark, sf_dir).createOrReplaceTempView("terrain_lineitem")
    return spark.sql("SELECT month_no(l_shipdate) AS t, count(*) AS n FROM terrain_lineitem GROUP BY 1")


add("sql_function", _sql_month, "SELECT ((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1)::INT AS t, count(*) AS n FROM lineitem GROUP BY 1")
