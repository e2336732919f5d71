"""Sub-databases: split the objects, answer in each, compare the partial answers; clusters and their centres."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trimatch.operators.bounds import MAX_LOCAL
from trimatch.operators.kernel import Spec
from trimatch.operators.known import choose_pivots, pivot_map
from trimatch.operators.query import MatchResult, match, ranked
from trimatch.operators.space import MetricSpace, small
from trimatch.operators.sweep import thresholds
from trimatch.plans.storage import Workspace


#: Objects of a sub-database on average where their number decides how many there are (a task holds bounds.MAX_LOCAL at most).
PART_OBJECTS = 2000


def parts_for(n: int) -> int:
    """How many sub-databases n objects need."""
    return 1 if n <= MAX_LOCAL else -(-n // PART_OBJECTS)


def assign(space: MetricSpace, parts: int, by: str = "hash", max_group: int = 2000) -> DataFrame:
    """(obj_id, subdb_id): by hash, or by nearest pivot (tight groups), a cell beyond max_group being cut by hash."""
    if by == "hash":
        return space.slim().select("obj_id", F.pmod(F.xxhash64("obj_id"), F.lit(parts)).cast("int").alias("subdb_id"))
    pivots = choose_pivots(space, min(parts, 64))
    cells = pivot_map(space, pivots).select("obj_id", (F.array_position("pd", F.array_min("pd")) - 1).cast("int").alias("cell"))
    sizes = cells.groupBy("cell").agg(F.ceil(F.count("*") / max_group).cast("int").alias("cuts"))
    cut = F.pmod(F.xxhash64("obj_id"), F.col("cuts")).cast("int")
    return cells.join(F.broadcast(sizes), "cell").select("obj_id", (F.col("cell") * 100_000 + cut).alias("subdb_id"))


def partitioned_match(space: MetricSpace, targets: DataFrame, spec: Spec, *, parts: int = 8, by: str = "hash", known: DataFrame | None = None, carry: bool = False, **options) -> MatchResult:
    """Each sub-database runs the staged scheme on its own map; ranked answers are compared, others united.

    More parts than asked for are made where one task couldn't hold the map of a part.

    carry (ranked kinds): sub-databases are asked in waves, one, then two, four and so on, and each target's k-th distance so far is
    the threshold that the next wave starts from."""
    ws = Workspace(targets.sparkSession, "parts")
    assigned = ws.save(assign(space, max(parts, parts_for(space.slim().count())), by), "assigned")
    if not carry or not spec.ranked:
        return match(space, targets, spec, mode="kernel", known=known, parts=assigned, **options)
    numbers = sorted(r["subdb_id"] for r in assigned.select("subdb_id").distinct().collect())  # at most max(parts, cells' cuts)
    best, bound, sums, paid, at, size = None, None, [], [], 0, 1
    while at < len(numbers):
        now = assigned.filter(F.col("subdb_id").isin(numbers[at : at + size]))
        done = match(space, targets, spec, mode="kernel", known=known, parts=now, bound=bound, **options)
        found = done.answers.drop("rank")
        best = ws.save(ranked(found if best is None else best.unionByName(found), spec).drop("rank"), f"best-{at}")
        bound = thresholds(best, spec).withColumnRenamed("xi", "bound")
        sums.append(done.measures)
        paid.append(done.paid)
        at, size = at + size, 2 * size
    if best is None:
        return match(space, targets, spec, mode="kernel", known=known, parts=assigned, **options)
    every = reduce(DataFrame.unionByName, sums).groupBy("target_id").agg(*[F.sum(c).alias(c) for c in ("n", "n_paid", "time_units", "work_slots", "pair_updates")])
    return MatchResult(ranked(best, spec), None, every.withColumn("perfo", 100.0 * F.col("n_paid") / F.greatest("n", F.lit(1))), reduce(DataFrame.unionByName, paid))


def cluster_centres(space: MetricSpace, clusters: DataFrame) -> DataFrame:
    """(cluster_id, obj_id, ecc): the member of each cluster whose farthest member is nearest, ties by id. clusters: (obj_id, cluster_id)."""
    rows = space.slim().join(clusters.select("obj_id", "cluster_id"), "obj_id")
    side = lambda p: rows.select("cluster_id", F.col("obj_id").alias(f"{p}_id"), *[F.col(c).alias(f"{p}_{c}") for c in space.payload])
    d = space.metric.column([F.col(f"a_{c}") for c in space.payload], [F.col(f"b_{c}") for c in space.payload])
    ecc = side("a").join(side("b"), "cluster_id").groupBy("cluster_id", "a_id").agg(F.max(d).cast("double").alias("ecc"))
    best = ecc.groupBy("cluster_id").agg(F.min(F.struct("ecc", "a_id")).alias("x"))
    return best.select("cluster_id", F.col("x.a_id").alias("obj_id"), F.col("x.ecc").alias("ecc"))


def centre_first(space: MetricSpace, centres: DataFrame, targets: DataFrame, k: int) -> DataFrame:
    """(target_id, obj_id): the k cluster centres nearest to each target, to be paid first."""
    c = MetricSpace(space.slim().join(centres.select("obj_id"), "obj_id"), space.payload, space.metric)
    return match(c, targets, Spec("k_closest", k=k), mode="brute").answers.select("target_id", "obj_id")
