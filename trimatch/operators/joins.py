"""Joins between two object sets R and S under one metric.

Both sides are dealt into cells over the same pivots (see sweep); for each pair of cells the boxes of pivot distances bound all its
distances, and a pair that the threshold rules out is never joined. What is left is an equi-join on the cell pair, the objects' own
bounds, and the metric. Joins per object of R are queries whose targets are R."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trimatch.operators import query
from trimatch.operators.kernel import Spec
from trimatch.operators.known import choose_pivots
from trimatch.operators.space import MetricSpace, small
from trimatch.operators.sweep import Grid, box_pairs, build_grid, cell_join
from trimatch.plans.storage import Workspace

PIVOTS = 8
#: Objects of a cell, and how many promising pairs of bands and of cells give the k closest (farthest) pairs their threshold.
CELL_ROWS, HEAD_PAIRS = 256, 4


def orient(left: MetricSpace, right: MetricSpace) -> tuple[MetricSpace, MetricSpace, bool]:
    """The smaller set first, and whether the sides were swapped."""
    swap = left.slim().count() > right.slim().count()
    return (right, left, True) if swap else (left, right, False)


def _grids(R: MetricSpace, S: MetricSpace, ws: Workspace, pivots: int, same: bool) -> tuple[Grid, Grid] | None:
    """Both sides over pivots of S; None where a side is empty."""
    chosen = choose_pivots(S, pivots)
    if not chosen or R.slim().isEmpty():
        return None
    s = build_grid(S, chosen, ws, "s", CELL_ROWS)
    return (s, s) if same else (build_grid(R, chosen, ws, "r", CELL_ROWS), s)


def _no_pairs(R: MetricSpace) -> DataFrame:
    return R.objects.sparkSession.createDataFrame([], "r_id long, s_id long, dist double")


def _extreme_pairs(R: MetricSpace, S: MetricSpace, k: int, near: bool, pivots: int, same: bool = False) -> DataFrame:
    ws = Workspace(R.objects.sparkSession, "pairs")
    grids = _grids(R, S, ws, pivots, same)
    if grids is None:
        return _no_pairs(R)
    by = [F.col("dist") if near else F.col("dist").desc(), "r_id", "s_id"]
    # First the most promising pairs of cells; their k-th distance is the threshold of the rest.
    first = ws.save(box_pairs(*grids, near, same=same, heads=HEAD_PAIRS), "heads")
    found = cell_join(*grids, first, near, None, same=same).orderBy(*by).limit(k).agg(F.count("*"), (F.max if near else F.min)("dist")).first()
    limit = found[1] if found[0] == k else None
    return cell_join(*grids, box_pairs(*grids, near, limit, same=same), near, limit, same=same).orderBy(*by).limit(k)


def closest_pairs(R: MetricSpace, S: MetricSpace, k: int = 1, *, pivots: int = PIVOTS) -> DataFrame:
    """The k closest pairs (r_id, s_id, dist), ties by ids."""
    return _extreme_pairs(R, S, k, True, pivots)


def closest_pair(R: MetricSpace, S: MetricSpace, *, pivots: int = PIVOTS) -> DataFrame:
    return closest_pairs(R, S, 1, pivots=pivots)


def farthest_pairs(R: MetricSpace, S: MetricSpace, k: int = 1, *, pivots: int = PIVOTS) -> DataFrame:
    return _extreme_pairs(R, S, k, False, pivots)


def farthest_pair(R: MetricSpace, S: MetricSpace, *, pivots: int = PIVOTS) -> DataFrame:
    return farthest_pairs(R, S, 1, pivots=pivots)


def _eps_join(R: MetricSpace, S: MetricSpace, eps: float, near: bool, inclusive: bool, nested: bool, pivots: int, same: bool = False) -> DataFrame:
    ws = Workspace(R.objects.sparkSession, "eps")
    spec = Spec("within" if near else "beyond", eps=eps, inclusive=inclusive)
    grids = _grids(R, S, ws, pivots, same)
    found = _no_pairs(R)
    if grids is not None:
        found = query.ranked(cell_join(*grids, box_pairs(*grids, near, eps, same=same), near, eps, same=same), spec, "r_id", "s_id").drop("rank")
    return nest(found) if nested else found


def nest(pairs: DataFrame) -> DataFrame:
    """(r_id, matches): each r's matches array<struct<dist, s_id>> in order."""
    return pairs.groupBy("r_id").agg(F.array_sort(F.collect_list(F.struct("dist", "s_id"))).alias("matches"))


def within_join(R: MetricSpace, S: MetricSpace, eps: float, *, inclusive: bool = False, nested: bool = False, pivots: int = PIVOTS) -> DataFrame:
    """All pairs nearer than eps; nested: grouped by r."""
    return _eps_join(R, S, eps, True, inclusive, nested, pivots)


def beyond_join(R: MetricSpace, S: MetricSpace, eps: float, *, inclusive: bool = False, nested: bool = False, pivots: int = PIVOTS) -> DataFrame:
    """All pairs farther than eps; nested: grouped by r."""
    return _eps_join(R, S, eps, False, inclusive, nested, pivots)


def _per_object(R: MetricSpace, S: MetricSpace, spec: Spec, mode: str, **options) -> DataFrame:
    own = [F.col(a).alias(b) for a, b in zip(R.payload, S.payload, strict=True)]
    targets = R.slim().select(F.col("obj_id").alias("target_id"), *own)
    found = query.match(S, targets, spec, mode=mode, **options).answers
    return found.select(F.col("target_id").alias("r_id"), F.col("obj_id").alias("s_id"), "dist", "rank")


def knn_join(R: MetricSpace, S: MetricSpace, k: int, *, mode: str = "head_sweep", **options) -> DataFrame:
    """For each r, its k closest s: the targets of one batch share the map of S."""
    return _per_object(R, S, Spec("k_closest", k=k, exclude_self=False), mode, **options)


def kfn_join(R: MetricSpace, S: MetricSpace, k: int, *, mode: str = "head_sweep", **options) -> DataFrame:
    return _per_object(R, S, Spec("k_farthest", k=k, exclude_self=False), mode, **options)


def best_match_join(R: MetricSpace, S: MetricSpace, *, mode: str = "head_sweep", **options) -> DataFrame:
    return _per_object(R, S, Spec("closest", exclude_self=False), mode, **options)


def worst_match_join(R: MetricSpace, S: MetricSpace, *, mode: str = "head_sweep", **options) -> DataFrame:
    return _per_object(R, S, Spec("farthest", exclude_self=False), mode, **options)


def within_each(R: MetricSpace, S: MetricSpace, eps: float, *, inclusive: bool = False, mode: str = "head_sweep", **options) -> DataFrame:
    """within_join as queries whose targets are R."""
    return _per_object(R, S, Spec("within", eps=eps, inclusive=inclusive, exclude_self=False), mode, **options).drop("rank")


def self_closest_pairs(R: MetricSpace, k: int = 1, *, pivots: int = PIVOTS) -> DataFrame:
    return _extreme_pairs(R, R, k, True, pivots, True)


def self_within(R: MetricSpace, eps: float, *, inclusive: bool = False, pivots: int = PIVOTS) -> DataFrame:
    """Pairs r_id < s_id of one set nearer than eps."""
    return _eps_join(R, R, eps, True, inclusive, False, pivots, True)


def brute_force_join(R: MetricSpace, S: MetricSpace, spec: Spec | None = None) -> DataFrame:
    """Every pair (r_id, s_id, dist), or the per-r answers to spec: the baseline."""
    r, s = R.renamed("r_", "r_id"), S.renamed("s_", "s_id")
    d = R.metric.column([F.col(f"r_{c}") for c in R.payload], [F.col(f"s_{c}") for c in R.payload])
    pairs = s.join(small(r)).select("r_id", "s_id", d.cast("double").alias("dist"))
    return pairs if spec is None else query.ranked(pairs, spec, "r_id", "s_id")


def staged_join(R: MetricSpace, S: MetricSpace, *, eps: float | None = None, near: bool = True, k: int = 1, rule: str = "auto", scope: str = "all", seed: int = 0) -> DataFrame:
    """The staged scheme over a coupled map, in one task: (r_id, s_id, dist, n_paid). For sets that one task holds; R drives if it
    is the smaller. scope: "all" refreshes the whole coupled map after each payment, "target" the driving object's row."""
    import numpy as np
    import pandas as pd

    from trimatch.operators import kernel
    from trimatch.operators.bounds import MAX_LOCAL

    first, second, swap = orient(R, S)
    rows = first.slim().withColumn("left", F.lit(True)).unionByName(second.slim().withColumn("left", F.lit(False))).withColumn("_g", F.lit(0))
    payload, numeric = R.payload, R.metric.numpy

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        if len(pdf) > MAX_LOCAL:
            raise ValueError("too many objects for one coupled map")
        pdf = pdf.sort_values(["left", "obj_id"], ascending=[False, True]).reset_index(drop=True)
        n, n_left = len(pdf), int(pdf["left"].sum())
        values = [list(pdf[c]) for c in payload]
        one = lambda i: [v[i] for v in values]
        lb, ub = np.zeros((n, n)), np.full((n, n), np.inf)
        for block in (range(n_left), range(n_left, n)):
            for i in block:
                d = np.asarray(numeric(one(i), [[v[j] for j in block] for v in values]), float)
                lb[i, block.start : block.stop] = ub[i, block.start : block.stop] = d
        pay = lambda t, at: np.asarray(numeric(one(t), [[v[n_left + j] for j in at] for v in values]), float)
        found, paid = kernel.run_join(pay, lb, ub, n_left, eps=eps, near=near, k=k, rule=rule, scope=scope, seed=seed)
        ids = pdf["obj_id"].to_numpy()
        out = pd.DataFrame([(ids[t], ids[n_left + j], d, paid) for t, j, d in found], columns=["r_id", "s_id", "dist", "n_paid"])
        return out.rename(columns={"r_id": "s_id", "s_id": "r_id"})[["r_id", "s_id", "dist", "n_paid"]] if swap else out

    return rows.groupBy("_g").applyInPandas(lambda pdf: run(pdf), "r_id long, s_id long, dist double, n_paid long")
