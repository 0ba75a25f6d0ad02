"""Connected components of a table of edges, by alternating large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, written


def components(edges: DataFrame) -> DataFrame:
    """edges (a, b) of comparable ids to (node, component): every node of an edge with the smallest id that it reaches.

    Each round every node ties its larger neighbours, then its smaller ones, to the smallest it knows; rounds grow with the
    logarithm of the longest path. No node's neighbours are gathered in a list. The result is read from a table of `written`,
    which `discard` removes; so are the rounds' edges, as a scan packs small files where a checkpoint keeps a task a partition.
    """
    now = written(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct())
    while True:
        both = now.select(F.explode(F.array(F.struct("u", "v"), F.struct(F.col("v").alias("u"), F.col("u").alias("v")))).alias("e")).select(F.col("e.u").alias("n"), F.col("e.v").alias("v"))
        low = both.groupBy("n").agg(F.least(F.min("v"), F.col("n")).alias("m"))
        # u is v's larger neighbour; as many rows as edges, so repeats can wait for the distinct at the end
        large = now.join(low, F.col("v") == F.col("n")).select("u", F.col("m").alias("v"))
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        # the row of the least v ties u itself
        small = large.join(low, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
        new = written(small.distinct())
        sides = now.withColumn("side", F.lit(1)).union(new.withColumn("side", F.lit(-1)))
        changed = not sides.groupBy("u", "v").agg(F.sum("side").alias("side")).where("side <> 0").isEmpty()
        discard(now)
        now = new
        if not changed:
            break
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
