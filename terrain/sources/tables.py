"""Tables in and results out."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

#: Declared schemas of the tables that detection reads; nothing is inferred.
SCHEMAS = {
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
}


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table by name. Columns and filters reach the Parquet scan."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that the driver and all executors share: the session's own; a temporary one serves a local master alone."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not re.fullmatch(r"local(\[.*\])?", spark.conf.get("spark.master", "")):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        folder = tempfile.gettempdir()
    return f"{folder}/terrain-{spark.conf.get('spark.app.id', 'app')}"


def settled(df: DataFrame) -> DataFrame:
    """The rows as a table in the shared folder: what made them is run once, and a lost executor loses none of them."""
    path = f"{shared_folder(df.sparkSession)}/rows-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Paths of what `stored` has written, by application, folder of the tables and name.
_STORED: dict[tuple[str, str, str], str] = {}


def stored(spark: SparkSession, sf_dir: str, name: str, write: Callable[[str], None]) -> str:
    """The path of a table that is made from a folder of tables once and read by every later question, such as an index: the first
    call of an application writes it. Tables that change meanwhile need a new application (or `refresh_boxes`)."""
    key = (spark.conf.get("spark.app.id", ""), sf_dir, name)
    if key not in _STORED:
        path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
        write(path)
        _STORED[key] = path
    return _STORED[key]


def write_index(samples: DataFrame, path: str) -> None:
    """Samples by strategy and level; within a file in order of the box, so a range of boxes reads few row groups."""
    samples.repartition("strategy", "level").sortWithinPartitions("box_id", "loc").write.partitionBy("strategy", "level").mode("overwrite").parquet(path)


def load_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(INDEX).parquet(path)


INDEX = T.StructType([T.StructField("box_id", T.LongType()), T.StructField("loc", T.LongType()), T.StructField("cluster", T.IntegerType()), T.StructField("dist", T.DoubleType()), T.StructField("pick", T.IntegerType()), T.StructField("theta_star", T.DoubleType()), T.StructField("strategy", T.StringType()), T.StructField("level", T.IntegerType())])


def write_map(freq: DataFrame, path: str, kind: str = "csv") -> None:
    """A frequency or cluster map for a viewer, as CSV with a header or JSON lines."""
    writer = freq.write.mode("overwrite")
    writer.option("header", True).csv(path) if kind == "csv" else writer.json(path)


def run_through(df: DataFrame) -> None:
    """The whole action without a result, for timing."""
    df.write.format("noop").mode("overwrite").save()
