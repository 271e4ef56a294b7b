"""Table functions and grouped aggregates in Python, for use from SQL."""

from __future__ import annotations

from collections import deque

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.udtf(returnType="series_id bigint, pos bigint, v array<double>")
class SlidingWindows:
    """``sm_windows(n, TABLE(points) PARTITION BY series_id ORDER BY pos)``: windows of n values in a row; a null or NaN starts anew."""

    def __init__(self):
        self.held = deque()

    def eval(self, n: int, row):
        value = row["value"]
        if value is None or value != value:
            self.held.clear()
            return
        self.held.append(float(value))
        if len(self.held) > n:
            self.held.popleft()
        if len(self.held) == n:
            yield row["series_id"], row["pos"] - n + 1, list(self.held)


@F.udtf(returnType="query_id int, a double, b double, dist double")
class MatchWindow:
    """``sm_match(v, queries, eps)``: the fit of a window to each of an array of queries, of those within eps."""

    def eval(self, v, queries, eps: float):
        import numpy as np

        x = np.array(v, float)
        tv = x - x.mean()
        for i, q in enumerate(queries):
            u = np.array(q, float)
            if len(u) != len(x):
                continue
            tu = u - u.mean()
            uu = float(tu @ tu)
            a = float(tu @ tv) / uu if uu > 1e-20 * float(u @ u) else 0.0
            dist = float(np.sqrt(((tv - a * tu) ** 2).sum()))
            if dist <= eps + 1e-9 * max(1.0, float(np.sqrt(tv @ tv))):
                yield i, a, float(x.mean() - a * u.mean()), dist


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def box_agg(value: pd.Series) -> list[float]:
    """Least and largest value of a group, as [low, high]."""
    return [float(value.min()), float(value.max())]


def register(spark: SparkSession) -> list[str]:
    spark.udtf.register("sm_windows", SlidingWindows)
    spark.udtf.register("sm_match", MatchWindow)
    spark.udf.register("sm_box", box_agg)
    return ["sm_windows", "sm_match", "sm_box"]
