"""What SQL users get: draw_key as a temporary SQL function, the two-phase sample as a table function, and the pair total as an aggregate."""

from __future__ import annotations

import sys
from math import comb

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

cloudpickle.register_pickle_by_value(sys.modules[__name__])


class TwoPhase:
    """two_phase(TABLE(t) PARTITION BY subspace ORDER BY u, n1, n2, eta): the records read in each partition.

    t has subspace, key, y and a draw key u to order by. Rows pass one by one; at most n1 + n2 are looked at.
    """

    def __init__(self):
        self.seen, self.any_hit, self.held = 0, False, []

    def eval(self, row, n1: int, n2: int, eta: float):
        self.seen += 1
        if self.seen > n1 + n2 or (self.seen > n1 and not self.any_hit):
            return
        hit = float(row["y"]) > eta
        self.any_hit = self.any_hit or (hit and self.seen <= n1)
        yield str(row["subspace"]), self.seen, int(row["key"]), float(row["y"]), hit, 1 if self.seen <= n1 else 2


TWO_PHASE_TYPE = "subspace: string, rn: int, key: bigint, y: double, hit: boolean, phase: int"


def pair_total(y: pd.Series, hit: pd.Series, n_i: pd.Series, n2: pd.Series) -> float:
    """The total of one sub-space by the sum over ordered pairs; quadratic, an oracle for small samples."""
    big, n, m, q = int(n_i.iloc[0]), len(y), int(n2.iloc[0]), int(hit.sum())
    if n >= big:
        return float(y.sum())
    if n == 1:
        return float(big * y.iloc[0])
    h = comb(m, q) / comb(n, q) if m else 0.0
    g = min(1.0, comb(m, q) / comb(n - 2, q)) if m and q <= n - 2 else 0.0
    ys, hits = y.tolist(), hit.tolist()
    total = 0.0
    for i in range(n):
        for j in range(n):
            if i != j:
                weight = 1.0 if hits[i] or hits[j] else 1 - g
                total += weight * (ys[i] + ys[j] * (big - 1))
    return total / ((1 - h) * n * (n - 1))


def register(spark: SparkSession) -> None:
    """Make draw_key, two_phase and pair_total known to spark.sql."""
    spark.sql(
        "create or replace temporary function draw_key(seed string, tag string, k string) returns double "
        "return cast(conv(substr(md5(concat_ws(':', seed, tag, k)), 1, 13), 16, 10) as bigint) / 4503599627370496D"
    )
    spark.udtf.register("two_phase", F.udtf(TwoPhase, returnType=TWO_PHASE_TYPE))
    spark.udf.register("pair_total", F.pandas_udf(pair_total, T.DoubleType(), F.PandasUDFType.GROUPED_AGG))
