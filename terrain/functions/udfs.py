"""Functions for SQL users: the numerics that built-in functions can't express, and shorthands for those they can."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.rw_detect import kernel, standardized, transition, walk


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def rw_connectivity(xs: pd.Series) -> pd.Series:
    """Standardised connectivity of each point of a series (20 steps, damping 0.15); null for a null or constant series."""
    out = []
    for x in xs:
        if x is None or len(x) == 0:
            out.append(None)
            continue
        z = standardized(walk(transition(kernel(np.array([x], float))), iterations=20))[0]
        out.append(None if np.isnan(z).any() else z.tolist())
    return pd.Series(out)


@F.pandas_udf(T.DoubleType())
def worst_run(z: pd.Series) -> float:
    """Grouped aggregate: minus the lowest value."""
    z = z.dropna()
    return float(-z.min()) if len(z) else float("nan")


@F.udtf(returnType=T.StructType([T.StructField("t_start", T.IntegerType()), T.StructField("t_end", T.IntegerType()), T.StructField("depth", T.DoubleType())]))
class RunsBelow:
    """Rows of the maximal runs of at least `least` values below -theta."""

    def eval(self, zs: list[float], theta: float, least: int):
        begin = None
        for t, z in enumerate([*(zs or []), None]):
            low = z is not None and z < -theta
            if low and begin is None:
                begin = t
            if not low and begin is not None:
                if t - begin >= least:
                    yield begin, t - 1, float(min(zs[begin:t]))
                begin = None


def register(spark: SparkSession) -> None:
    """Make them callable in SQL: rw_connectivity, worst_run, runs_below, and the SQL function month_no."""
    spark.udf.register("rw_connectivity", rw_connectivity)
    spark.udf.register("worst_run", worst_run)
    spark.udtf.register("runs_below", RunsBelow)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION month_no(d TIMESTAMP_NTZ) RETURNS INT RETURN (year(d) - 1995) * 12 + month(d) - 1")


__all__ = ["RunsBelow", "register", "rw_connectivity", "worst_run"]
