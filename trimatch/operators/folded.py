"""Queries and joins over sets that hold the same payload many times.

Objects of equal payload are one class (class_id: their least id). Any mode answers on the classes, so that a distance is paid for once
for a pair of classes, and the answers are then dealt out to the members:

 - ranked kinds: the k + 1 best classes of a target's class hold its k best objects (each class that comes before an object's own
   brings at least one object that comes before it, but for the target itself); of each class only its k + 1 least ids can be among them;
 - within and beyond: every pair of members of a pair of classes, by equi-joins on the classes. Nothing is exchanged once the members
   are paired, so that the pairs stream to whoever reads them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trimatch.operators.kernel import Spec
from trimatch.operators.space import MetricSpace, small
from trimatch.plans.storage import Workspace

#: Ids that one row of a target class holds at most.
LOT = 1024
#: Class pairs, lots of targets and classes that are broadcast; more are exchanged.
BROADCAST_PAIRS, LOTS, CLASSES = 100_000, 20_000, 200_000


def classes_of(space: MetricSpace, ws: Workspace, keep: int | None = None) -> tuple[MetricSpace, DataFrame]:
    """The space of classes, and its table (class_id, payload..., n, least: the `keep` least ids of each class, in order)."""
    found = space.slim().groupBy(*space.payload).agg(F.min("obj_id").alias("class_id"), F.count("*").alias("n"))
    if keep is not None:
        # Each task drops all but the least ids of its classes before it exchanges any.
        first = space.slim().withColumn("_k", F.row_number().over(Window.partitionBy(*space.payload).orderBy("obj_id"))).filter(F.col("_k") <= keep)
        least = first.groupBy(*space.payload).agg(F.sort_array(F.collect_list("obj_id")).alias("least"))
        found = found.join(least, list(space.payload)).select("class_id", *space.payload, "n", "least")
    found = ws.save(found, "classes")
    return MetricSpace(found, space.payload, space.metric, "class_id"), found


def _lots(targets: DataFrame) -> DataFrame:
    """(target_class, ids): the targets (target_id, target_class, n) of each class in lots."""
    lot = F.pmod(F.xxhash64("target_id"), F.ceil(F.col("n") / LOT))
    return targets.groupBy("target_class", lot.alias("lot")).agg(F.collect_list("target_id").alias("ids")).select("target_class", "ids")


def spread(members: DataFrame) -> DataFrame:
    """Members (class_id, ...) dealt by class over as many tasks as the session says: their joins make far more rows than they read, which
    adaptive execution would leave to a few tasks."""
    return members.repartition(int(members.sparkSession.conf.get("spark.sql.shuffle.partitions")), "class_id")


def paired(pairs: DataFrame, members: DataFrame, lots: DataFrame) -> DataFrame:
    """(target_id, obj_id, ...): pairs (target_class, class_id, ...) dealt out to members (class_id, obj_id) and lots (target_class, ids)."""
    rest = [c for c in pairs.columns if c not in ("target_class", "class_id")]
    few = pairs.limit(BROADCAST_PAIRS + 1).count() <= BROADCAST_PAIRS
    met = members.join(F.broadcast(pairs), "class_id") if few else spread(members).join(pairs, "class_id")
    return met.join(small(lots, LOTS), "target_class").select(F.explode("ids").alias("target_id"), "obj_id", *rest)


def target_classes(space: MetricSpace, targets: DataFrame, ws: Workspace) -> tuple[DataFrame, DataFrame]:
    """The classes of the targets (target_id: the least, payload...), and the targets (target_id, target_class, n)."""
    asked = space.asked(targets)
    classes = ws.save(asked.groupBy(*space.payload).agg(F.min("target_id").alias("target_class"), F.count("*").alias("n")), "target-classes")
    named = ws.save(asked.join(classes, list(space.payload)).select("target_id", "target_class", "n"), "targets")
    return classes.select(F.col("target_class").alias("target_id"), *space.payload), named


def answers(space: MetricSpace, targets: DataFrame, spec: Spec, match: Callable[..., object], **options) -> DataFrame:
    """(target_id, obj_id, dist, rank): what match(space, targets, spec, **options) answers, by classes. Payloads are not null."""
    if spec.ties != "id":
        raise ValueError("classes are dealt out in the order of ids")
    ws = Workspace(targets.sparkSession, "folded")
    asked, named = target_classes(space, targets, ws)
    if not spec.ranked:
        reps, classes = classes_of(space, ws)
        found = match(reps, asked, replace(spec, exclude_self=False), **options).answers
        found = ws.save(found.select(F.col("target_id").alias("target_class"), F.col("obj_id").alias("class_id"), "dist"), "pairs")
        members = space.slim().join(small(classes, CLASSES), list(space.payload)).select("class_id", "obj_id")
        out = paired(found, members, _lots(named))
        out = out.filter("target_id <> obj_id") if spec.exclude_self else out
        return out.select("target_id", "obj_id", "dist", F.lit(None).cast("int").alias("rank"))

    reps, classes = classes_of(space, ws, spec.k + 1)
    wide = replace(spec, kind="k_closest" if spec.near else "k_farthest", k=spec.k + 1, exclude_self=False)
    found = match(reps, asked, wide, **options).answers.select(F.col("target_id").alias("target_class"), F.col("obj_id").alias("class_id"), "dist")
    held = found.join(classes.select("class_id", "least"), "class_id").select("target_class", "dist", F.explode("least").alias("obj_id"))
    entry = F.struct((F.col("dist") if spec.near else -F.col("dist")).alias("by"), "obj_id", "dist")
    best = held.groupBy("target_class").agg(F.slice(F.array_sort(F.collect_list(entry)), 1, spec.k + 1).alias("best"))
    best = ws.save(best, "best")
    own = F.filter("best", lambda x: x["obj_id"] != F.col("target_id")) if spec.exclude_self else F.col("best")
    dealt = named.join(best, "target_class").select("target_id", F.posexplode(F.slice(own, 1, spec.k)).alias("at", "x"))
    return dealt.select("target_id", F.col("x.obj_id").alias("obj_id"), F.col("x.dist").alias("dist"), (F.col("at") + 1).alias("rank"))


def self_pairs(space: MetricSpace, join: Callable[[MetricSpace], DataFrame]) -> DataFrame:
    """(r_id, s_id, dist), r_id < s_id: the pairs that join(classes) finds (r_id, s_id, dist), each dealt out to its members, and the pairs
    within a class at distance 0. For joins that 0 is near enough for."""
    ws = Workspace(space.objects.sparkSession, "folded")
    reps, classes = classes_of(space, ws)
    met = join(reps).select(F.col("r_id").alias("target_class"), F.col("s_id").alias("class_id"), "dist", F.lit(False).alias("same"))
    own = classes.filter("n > 1").select(F.col("class_id").alias("target_class"), "class_id", F.lit(0.0).alias("dist"), F.lit(True).alias("same"))
    pairs = ws.save(met.unionByName(own), "pairs")
    members = space.slim().join(small(classes, CLASSES), list(space.payload))
    lots = _lots(members.select(F.col("obj_id").alias("target_id"), F.col("class_id").alias("target_class"), "n"))
    out = paired(pairs, members.select("class_id", "obj_id"), lots).filter("not same or target_id < obj_id")
    return out.select(F.least("target_id", "obj_id").alias("r_id"), F.greatest("target_id", "obj_id").alias("s_id"), "dist")


def every_pair(space: MetricSpace, targets: DataFrame, about: Callable[[DataFrame, DataFrame], DataFrame]) -> DataFrame:
    """(target_id, obj_id, ...) for every target and every other object. about(classes, asked) says once what holds of a pair of classes: rows
    (target_id, obj_id, ...) over the classes (obj_id, payload...) and the targets' classes (target_id, payload...)."""
    ws = Workspace(targets.sparkSession, "folded")
    reps, classes = classes_of(space, ws)
    asked, named = target_classes(space, targets, ws)
    pairs = ws.save(about(reps.slim(), asked).withColumnsRenamed({"target_id": "target_class", "obj_id": "class_id"}), "pairs")
    members = space.slim().join(small(classes, CLASSES), list(space.payload)).select("class_id", "obj_id")
    return paired(pairs, members, _lots(named)).filter("target_id <> obj_id")
