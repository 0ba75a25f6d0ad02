"""What sampling loses, what it saves, and how well detection finds what is known."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .grid import SMALL, Profile


def box_counts(crit: DataFrame, boxes: DataFrame, samples: DataFrame, theta: float) -> DataFrame:
    """(level, box_id, n_all, n_sampled): locations with an event, of all and of the sampled ones."""
    return event_counts(crit.where(F.col("theta_star") > theta).select("loc", F.lit(1).alias("n")), boxes, samples)


def event_counts(found: DataFrame, boxes: DataFrame, samples: DataFrame) -> DataFrame:
    """The same for found (loc, n): n events at a location, or 1 to count locations. Boxes without any have n_all 0."""
    total = lambda rows, name: rows.select("level", "box_id", "loc").join(found, "loc", "left").groupBy("level", "box_id").agg(F.coalesce(F.sum("n"), F.lit(0)).alias(name))
    return total(boxes, "n_all").join(total(samples, "n_sampled"), ["level", "box_id"], "left").withColumn("n_sampled", F.coalesce("n_sampled", F.lit(0)))


def sampling_loss(counts: DataFrame, zero: str = "skip") -> DataFrame:
    """(level, boxes, loss_mean, loss_sum, loss_micro): the share of events missed, as mean and sum over boxes, and over all
    events together. Boxes without an event are skipped, or count as a loss of 0."""
    counts = counts.where("n_all > 0") if zero == "skip" else counts
    lost = F.when(F.col("n_all") > 0, (F.col("n_all") - F.col("n_sampled")) / F.col("n_all")).otherwise(0.0)
    return counts.groupBy("level").agg(F.count(F.lit(1)).alias("boxes"), F.avg(lost).alias("loss_mean"), F.sum(lost).alias("loss_sum"), (F.sum(F.col("n_all") - F.col("n_sampled")) / F.nullif(F.sum("n_all"), F.lit(0))).alias("loss_micro"))


def overall_loss(losses: DataFrame, levels: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """One number: the mean of the sampled levels (level 0 loses nothing and isn't counted)."""
    return losses.where(F.col("level").isin(*levels)).agg(F.avg("loss_mean").alias("loss"))


def loss_table(losses: dict[str, DataFrame]) -> DataFrame:
    """(strategy, l1, l2, l3, avg), a row a strategy."""
    rows = None
    for name, one in losses.items():
        one = one.select(F.lit(name).alias("strategy"), "level", "loss_mean")
        rows = one if rows is None else rows.unionByName(one)
    wide = rows.groupBy("strategy").pivot("level", [1, 2, 3]).agg(F.first("loss_mean"))
    wide = wide.select("strategy", *[F.col(str(i)).alias(f"l{i}") for i in (1, 2, 3)])
    return wide.withColumn("avg", (F.col("l1") + F.col("l2") + F.col("l3")) / 3)


def loss_bounds(crit: DataFrame, boxes: DataFrame, theta: float, profile: Profile = SMALL) -> DataFrame:
    """(level, floor, ceiling): the least loss that N samples a box allow, and what picking blindly would lose."""
    n = F.element_at(F.array(*map(F.lit, profile.samples)), F.col("level"))
    per = boxes.join(crit, "loc").groupBy("level", "box_id").agg(F.count(F.lit(1)).alias("m"), F.sum(F.when(F.col("theta_star") > theta, 1).otherwise(0)).alias("hit")).where("hit > 0")
    return per.groupBy("level").agg(F.avg(F.greatest(F.lit(0.0), 1 - n / F.col("hit"))).alias("floor"), F.avg(F.greatest(F.lit(0.0), 1 - n / F.col("m"))).alias("ceiling"))


def work_per_level(boxes: DataFrame, samples: DataFrame) -> DataFrame:
    """(level, boxes, points); level 0 is every pixel by itself."""
    base = boxes.where("level = 1").agg(F.lit(0).alias("level"), F.count(F.lit(1)).alias("boxes"), F.count(F.lit(1)).alias("points"))
    return base.unionByName(samples.groupBy("level").agg(F.count_distinct("box_id").alias("boxes"), F.count(F.lit(1)).alias("points")))


def work_per_drill(boxes: DataFrame, samples: DataFrame) -> DataFrame:
    """(step, avg_points): series read when one box is opened, mean over boxes; the top map reads all its samples."""
    leaf = boxes.where("level = 1").groupBy("box_id").agg(F.count(F.lit(1)).alias("n")).agg(F.lit("1-0").alias("step"), F.avg("n").alias("avg_points"))
    below = samples.where("level < 3").groupBy("level", F.shiftright("box_id", 4).alias("up")).agg(F.count(F.lit(1)).alias("n"))
    mid = below.groupBy("level").agg(F.avg("n").alias("avg_points")).select(F.when(F.col("level") == 1, "2-1").otherwise("3-2").alias("step"), "avg_points")
    top = samples.where("level = 3").agg(F.lit("top").alias("step"), F.count(F.lit(1)).cast("double").alias("avg_points"))
    return leaf.unionByName(mid).unionByName(top)


def hits(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Found events (loc, t_start, t_end and what names the detector's run) that count, with what is true of their location: any
    of a clean location, which is a false alarm, and those of a disturbed one that overlap its months start .. stop."""
    overlaps = (F.col("t_start") <= F.col("stop")) & (F.col("t_end") >= F.col("start"))
    return found.join(truth, "loc").where((F.col("kind") == "clean") | overlaps)


def detection_quality(found: DataFrame, truth: DataFrame, runs: list[tuple[str, float]]) -> DataFrame:
    """(detector, theta, kind, tp, fn, fp, precision, recall, f1), a row for each of the runs and each kind of disturbance.

    truth: (loc, kind, start, stop), kind clean for none; found: (detector, theta, loc, t_start, t_end). One rule holds for every
    detector: a disturbed location is found if an event overlaps its disturbed months, and a clean one with an event is a false alarm.
    """
    by = ["detector", "theta"]
    each = F.explode(F.array(*[F.struct(F.lit(d).alias("detector"), F.lit(t).alias("theta")) for d, t in runs])).alias("run")
    sizes = truth.groupBy("kind").agg(F.count(F.lit(1)).alias("n")).select("kind", "n", each).select("run.*", "kind", "n")
    counted = hits(found, truth).groupBy(*by, "kind").agg(F.count_distinct("loc").alias("hits"))
    rows = sizes.join(counted, [*by, "kind"], "left").withColumn("hits", F.coalesce("hits", F.lit(0)))
    false = counted.where("kind = 'clean'").select(*by, F.col("hits").alias("fp"))
    rows = rows.where("kind <> 'clean'").join(false, by, "left")
    rows = rows.select(*by, "kind", F.col("hits").alias("tp"), (F.col("n") - F.col("hits")).alias("fn"), F.coalesce("fp", F.lit(0)).alias("fp"))
    ratio = lambda a, b: F.when(b > 0, a / b).otherwise(0.0)
    rows = rows.withColumn("precision", ratio(F.col("tp"), F.col("tp") + F.col("fp"))).withColumn("recall", ratio(F.col("tp"), F.col("tp") + F.col("fn")))
    return rows.withColumn("f1", ratio(2 * F.col("tp"), 2 * F.col("tp") + F.col("fp") + F.col("fn")))


def lowest_recall(lowest: DataFrame, truth: DataFrame) -> DataFrame:
    """(kind, n, inside, recall): of the disturbed locations of a kind, how many have their lowest month (loc, t) inside the disturbed
    ones. Every series has a lowest month, so this says nothing of false alarms."""
    inside = F.col("t").between(F.col("start"), F.col("stop"))
    rows = truth.where("kind <> 'clean'").join(lowest.select("loc", "t"), "loc", "left")
    return rows.groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.count_if(inside).alias("inside")).withColumn("recall", F.col("inside") / F.col("n"))


def loss_grid(crit: DataFrame, boxes: DataFrame, picks: DataFrame, thetas: list[float], names: list[tuple[str, int]]) -> DataFrame:
    """(strategy, seed, theta, level, boxes, loss): the mean loss over boxes of each of many samplings (picks with strategy and seed, all
    of them in names) at several thresholds, from one table of critical thresholds and one clustering."""
    hit = crit.select("loc", "theta_star", F.explode(F.array(*map(F.lit, thetas))).alias("theta")).where("theta_star > theta").select("loc", "theta")
    by = ["strategy", "seed", "theta", "level", "box_id"]
    own = picks.join(hit, "loc").groupBy(*by).agg(F.count(F.lit(1)).alias("n_sampled"))
    each = F.explode(F.array(*[F.struct(F.lit(n).alias("strategy"), F.lit(s).alias("seed")) for n, s in names])).alias("of")
    total = boxes.join(hit, "loc").groupBy("theta", "level", "box_id").agg(F.count(F.lit(1)).alias("n_all")).select("*", each).select("of.*", "theta", "level", "box_id", "n_all")
    lost = (F.col("n_all") - F.coalesce("n_sampled", F.lit(0))) / F.col("n_all")
    return total.join(own, by, "left").groupBy("strategy", "seed", "theta", "level").agg(F.count(F.lit(1)).alias("boxes"), F.avg(lost).alias("loss"))


def timing_error(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(kind, n, mean_offset, min_offset, max_offset) of detected months against the true start; found: loc, t."""
    gap = F.col("t") - F.col("start")
    return found.select("loc", "t").join(truth.where("kind <> 'clean'"), "loc").groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.avg(gap).alias("mean_offset"), F.min(gap).alias("min_offset"), F.max(gap).alias("max_offset"))


def verify_catalog(points: DataFrame, catalog: DataFrame, radius: int = 2, months: int = 3, least: int = 4) -> DataFrame:
    """(name, found, offset, cells) of known events (name, row, col, t); points: (row, col, t). An event counts as found from
    `least` pixels on, as a lowest month always exists and falls near a given one by chance in a few. Points meet events in coarse
    cells as wide as the radius, so no pair farther than two cells is formed."""
    size = 2 * radius + 1
    cell = lambda r, c: (F.floor(r / size).cast("int"), F.floor(c / size).cast("int"))
    r, c = cell(F.col("row"), F.col("col"))
    near = F.array(*[F.struct((r + i).alias("cr"), (c + j).alias("cc")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    known = catalog.select("name", F.col("row").alias("r0"), F.col("col").alias("c0"), F.col("t").alias("t0"), F.explode(near).alias("k")).select("name", "r0", "c0", "t0", "k.*")
    seen = points.select("row", "col", "t", r.alias("cr"), c.alias("cc"))
    met = seen.join(known, ["cr", "cc"]).where((F.abs(F.col("row") - F.col("r0")) <= radius) & (F.abs(F.col("col") - F.col("c0")) <= radius) & (F.abs(F.col("t") - F.col("t0")) <= months))
    hits = met.groupBy("name").agg(F.min(F.abs(F.col("t") - F.col("t0"))).alias("offset"), F.count_distinct("row", "col").alias("cells"))
    return catalog.join(hits, "name", "left").select("name", F.coalesce(F.col("cells") >= least, F.lit(False)).alias("found"), "offset", F.coalesce("cells", F.lit(0)).alias("cells"))
