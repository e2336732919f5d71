"""Generated distance maps: random distances over an interval that break no triangle."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession


def synth_map(size: int = 150, low: float = 0.0, high: float = 10_000.0, seed: int = 0) -> tuple[np.ndarray, int]:
    """A (size + 1) x (size + 1) map and the row that stands for the target, chosen at random.

    Objects are added one by one; a distance to an earlier object is drawn uniformly from what the triangles with the objects
    before it allow, which is the law of drawing again until nothing is broken. That interval is never empty."""
    rng = np.random.default_rng(seed)
    n = size + 1
    d = np.zeros((n, n))
    for i in range(1, n):
        row = np.zeros(i)
        for j in range(i):
            least, most = max(low, 0.0), high
            if j:
                least = max(least, np.abs(row[:j] - d[j, :j]).max())
                most = min(most, (row[:j] + d[j, :j]).min())
            row[j] = rng.uniform(least, most) if most > least else least
        d[i, :i] = d[:i, i] = row
    return d, int(rng.integers(n))


def violations(d: np.ndarray) -> int:
    """Triples that break the triangle inequality, beyond rounding."""
    return int(sum((d > d[:, z, None] + d[None, z] + 1e-6).sum() for z in range(len(d))))


def synth_pairs(spark: SparkSession, maps: int = 1, size: int = 150, low: float = 0.0, high: float = 10_000.0, seed: int = 0) -> DataFrame:
    """(map_id, i, j, d, is_target_row): the lower triangles, made in parallel, a task for each group of maps."""

    def make(frames):
        for f in frames:
            for k in f["id"]:
                d, t = synth_map(size, low, high, seed + int(k))
                i, j = np.tril_indices(len(d), -1)
                yield pd.DataFrame({"map_id": int(k), "i": i, "j": j, "d": d[i, j], "is_target_row": (i == t) | (j == t)})

    return spark.range(maps).repartition(maps).mapInPandas(make, "map_id long, i long, j long, d double, is_target_row boolean")
