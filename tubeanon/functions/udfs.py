"""The few functions that built-ins can't express, Arrow-batched, and the SQL-callable forms."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import Row

from ..operators.kernel import edit_distance


def edr(eps: float):
    """Pandas UDF (xs1, ys1, xs2, ys2) -> edit distance on real sequences."""

    @F.pandas_udf("long")
    def run(xa: pd.Series, ya: pd.Series, xb: pd.Series, yb: pd.Series) -> pd.Series:
        pair = lambda x, y: np.stack([np.asarray(x, float), np.asarray(y, float)], 1)
        return pd.Series([edit_distance(pair(a, b), pair(c, d), eps) for a, b, c, d in zip(xa, ya, xb, yb)])

    return run


@F.udtf(returnType="seq int, x1 double, y1 double, x2 double, y2 double")
class WalkSegments:
    """One row for each pair of following positions of a trace given as two arrays."""

    def eval(self, xs: Row, ys: Row):
        for i in range(len(xs) - 1):
            yield i, xs[i], ys[i], xs[i + 1], ys[i + 1]


def register_sql(spark: SparkSession) -> None:
    """SQL functions whose bodies are expressions: the planner sees through them and no Python runs."""
    for text in (
        "dist2d(x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE) RETURNS DOUBLE RETURN sqrt((x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2))",
        "psi(dmin DOUBLE, r DOUBLE, delta DOUBLE) RETURNS BOOLEAN RETURN dmin <= r + delta",
        "dai(dmax DOUBLE, covers BOOLEAN, r DOUBLE, delta DOUBLE) RETURNS BOOLEAN RETURN covers AND dmax <= r - delta",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
    spark.udtf.register("walk_segments", WalkSegments)
