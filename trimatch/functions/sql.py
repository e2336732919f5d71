"""SQL surface: bound functions and a table function that answers queries."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, IntegerType, LongType, StructField, StructType

from trimatch.operators import kernel


ANSWER = StructType([StructField("target_id", LongType()), StructField("obj_id", LongType()), StructField("dist", DoubleType()), StructField("rank", IntegerType())])


@udtf(returnType=ANSWER)
class MatchObjects:
    """match_objects(TABLE(rows) PARTITION BY (group), kind, amount): rows have id long, value double, is_target boolean; |a - b| is the
    distance; amount is k or eps. Filters on the objects must stand before the call, as the optimiser can't see inside."""

    def __init__(self):
        self.rows = []
        self.asked = ("closest", 1.0)

    def eval(self, row, kind: str, amount: float):
        self.asked = (kind, amount)
        self.rows.append((row["id"], row["value"], row["is_target"]))

    def terminate(self):
        kind, amount = self.asked
        spec = kernel.Spec(kind, k=int(amount)) if kind in ("k_closest", "k_farthest", "closest", "farthest") else kernel.Spec(kind, eps=float(amount))
        line = sorted((v, i) for i, v, is_target in self.rows if not is_target)
        ids, values = np.array([i for _, i in line], np.int64), np.array([v for v, _ in line], float)
        for t, v, _ in sorted(r for r in self.rows if r[2]):
            for n, (o, x) in enumerate(on_line(values, ids, v, spec)):
                yield t, o, x, n + 1 if spec.ranked else None


def on_line(values: np.ndarray, ids: np.ndarray, v: float, spec: kernel.Spec) -> list[tuple[int, float]]:
    """The answers (id, |value - v|) among values in ascending order: the k-th distance is found at the ends or next to v, and only the stretches
    of values that it (or eps) leaves are looked at."""
    n, k = len(values), spec.k
    at = int(np.searchsorted(values, v))
    if spec.ranked:
        tried = values[max(0, at - k) : at + k] if spec.near else np.concatenate([values[:k], values[max(k, n - k) :]])
        known = np.sort(np.abs(tried - v))
        xi = np.inf if spec.near else 0.0
        if len(known) >= k:
            xi = known[k - 1] if spec.near else known[-k]
    else:
        xi = spec.eps
    slack = kernel.SLACK * max(1.0, abs(xi), abs(v)) if np.isfinite(xi) else 0.0
    if spec.near:
        held = np.arange(np.searchsorted(values, v - xi - slack), np.searchsorted(values, v + xi + slack, "right"))
    else:
        low, high = int(np.searchsorted(values, v - xi + slack, "right")), int(np.searchsorted(values, v + xi - slack))
        held = np.concatenate([np.arange(low), np.arange(max(low, high), n)])
    d = np.abs(values[held] - v)
    held, d = (held, d) if spec.ranked else (held[spec.is_answer(d)], d[spec.is_answer(d)])
    order = np.lexsort((ids[held], d if spec.near else -d))
    order = order[:k] if spec.ranked else order
    return [(int(ids[held[i]]), float(d[i])) for i in order]


def register(spark: SparkSession) -> None:
    """bound_lower(pd, pd), bound_upper(pd, pd), path_lower(weights), path_upper(weights) as SQL functions, and match_objects."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION bound_lower(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN array_max(zip_with(a, b, (x, y) -> abs(x - y)))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION bound_upper(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN array_min(zip_with(a, b, (x, y) -> x + y))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION path_upper(w ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(w, 0D, (s, x) -> s + x)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION path_lower(w ARRAY<DOUBLE>) RETURNS DOUBLE RETURN greatest(0D, 2 * array_max(w) - aggregate(w, 0D, (s, x) -> s + x))")
    spark.udtf.register("match_objects", MatchObjects)


@pandas_udf(DoubleType())
def mean_gap(lb: pd.Series, ub: pd.Series) -> float:
    """Aggregate: the mean of ub - lb over finite bounds."""
    gap = (ub - lb).replace([np.inf], np.nan)
    return float(gap.mean()) if gap.notna().any() else float("nan")


def within_band(events, value: str, radius: int, other):
    """Band join on one whole number: buckets of the radius's width, an equi-join over three of them, and the exact test.
    Frames have (id, value); returns (a_id, b_id, dist)."""
    unit = max(1, radius)
    a = events.select(F.col("id").alias("a_id"), F.col(value).alias("a"), F.floor(F.col(value) / unit).alias("bucket"))
    b = other.select(F.col("id").alias("b_id"), F.col(value).alias("b"), F.explode(F.array(*[F.floor(F.col(value) / unit) + k for k in (-1, 0, 1)])).alias("bucket"))
    return a.join(b, "bucket").filter(F.abs(F.col("a") - F.col("b")) < radius).select("a_id", "b_id", F.abs(F.col("a") - F.col("b")).alias("dist"))
