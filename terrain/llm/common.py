"""Shared pieces of the text operators.

Every operator takes the names of its id and text columns, selects them first under
names of its own (so extra columns, whatever they are called, can't clash), reads a
null text as the empty text, and keeps rows whose id is null or repeated: a row stands
for itself.
"""

from __future__ import annotations

import os
import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: ASCII white space: space and \t \n \v \f \r.
SPACE = r"[\x20\x09-\x0D]+"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: the session's own. Where none is set, a temporary one serves a local master (tests) alone."""
    context = spark.sparkContext
    if not context.getCheckpointDir():
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder and not re.fullmatch(r"local(\[.*\])?", context.master):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="terrain-checkpoint-"))
    return context.getCheckpointDir()


def settle(df: DataFrame) -> DataFrame:
    """Cut the lineage: the rows are written to the shared folder and read from there, so a lost executor costs no recomputation."""
    shared_dir(df.sparkSession)
    return df.checkpoint()


def written(df: DataFrame) -> DataFrame:
    """The same by a compressed table in the shared folder: less than a checkpoint for many rows of numbers."""
    folder = f"{shared_dir(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.parquet(folder)
    return df.sparkSession.read.schema(df.schema).parquet(folder)


def discard(*tables: DataFrame) -> None:
    """Remove tables of `written` that nothing will read any more."""
    for df in tables:
        context = df.sparkSession.sparkContext
        for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            if "/table-" in folder:
                path = context._jvm.org.apache.hadoop.fs.Path(folder)
                path.getFileSystem(context._jsc.hadoopConfiguration()).delete(path, True)


#: A table with at most this many rows of a few numbers each may be broadcast (about 40 MB).
BROADCAST_ROWS = 1_000_000


def sized(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """Hint a broadcast only after counting a settled table; larger tables are left to a shuffled join."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def text_of(docs: DataFrame, text: str = "text") -> Column:
    return F.coalesce(docs[text].cast("string"), F.lit(""))


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z only; every other character stays."""
    return F.translate(c, UPPER, LOWER)


def words_of(c: Column) -> Column:
    """Runs of anything but ASCII white space."""
    return F.array_remove(F.split(c, SPACE), "")


def plain_scan(df: DataFrame) -> bool:
    """Whether a frame is files read with columns and filters alone, which every run of a task reads alike."""
    plan, stack = df._jdf.queryExecution().optimizedPlan(), []
    stack.append(plan)
    while stack:
        node = stack.pop()
        if node.nodeName().split(" ")[0] not in ("Project", "Filter", "LogicalRelation", "Relation"):
            return False
        children = node.children()
        stack += [children.apply(i) for i in range(children.size())]
    return True


def tokenizer_path(name: str = "byte_bpe_multi_50k.tiktoken") -> str:
    from terrain import _tokenizer_assets

    return os.path.join(_tokenizer_assets.path(name))


#: What parts words of letters and digits: every other ASCII character (after A-Z became a-z).
ASCII_GAPS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def plain_words(c: Column) -> Column:
    """Words of ASCII letters (lower-cased), digits and anything beyond ASCII."""
    return F.array_remove(F.split(ascii_lower(c), ASCII_GAPS), "")


def shingle_hashes(words: str, width: int = 5) -> Column:
    """Hashes of all windows of `width` words of an array column, with repeats; fewer words make one hash of all; none, none."""
    n = F.size(words)
    many = F.when(n >= width, n - (width - 1)).otherwise(F.least(n, F.lit(1)))
    return F.transform(F.slice(F.col(words), F.lit(1), many), lambda x, i: F.xxhash64(*[F.get(F.col(words), i + k) for k in range(width)]))


def row_key(id_col: Column, text: Column) -> Column:
    """Names a row by its id and text: rows alike in both have one key."""
    return F.md5(F.concat_ws("\x1f", F.coalesce(id_col.cast("string"), F.lit("\x00")), text))
