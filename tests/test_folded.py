"""Answers by classes of equal payloads, against brute force on sets of many copies."""

import pytest
from pyspark.sql import functions as F

from trimatch.functions import metrics as m
from trimatch.operators import folded, joins, query
from trimatch.operators.kernel import Spec
from trimatch.operators.space import MetricSpace


@pytest.fixture(scope="module")
def copies(spark):
    """600 objects of 13 values, the rarest of them held once."""
    rows = spark.range(600).select(F.col("id").alias("obj_id"), F.when(F.col("id") == 300, 900).otherwise(F.pmod(F.xxhash64("id"), F.lit(12)) * 7).alias("v"))
    return MetricSpace(rows.localCheckpoint(), ("v",), m.absolute())


def targets(space):
    return space.slim().filter("obj_id % 50 = 0").withColumnRenamed("obj_id", "target_id")


@pytest.mark.parametrize("spec", [Spec("farthest"), Spec("k_farthest", k=3), Spec("k_farthest", k=700), Spec("k_closest", k=3), Spec("within", eps=10), Spec("beyond", eps=60)], ids=str)
def test_answers_by_classes_pay_once_for_each_pair_of_classes(copies, spec):
    seen = []

    def match(space, asked, wanted, **options):
        seen.append((space.slim().count(), asked.count()))
        return query.match(space, asked, wanted, **options)

    found = folded.answers(copies, targets(copies), spec, match, mode="head_sweep")
    assert query.verify(found, copies, targets(copies), spec)
    assert len(seen) == 1 and seen[0][0] == 13 and seen[0][1] <= 12


def test_self_pairs_hold_those_within_a_class(copies):
    got = {(r.r_id, r.s_id, r.dist) for r in folded.self_pairs(copies, lambda reps: joins.self_within(reps, 8)).collect()}
    v = {r.obj_id: r.v for r in copies.slim().collect()}
    assert got == {(a, b, float(abs(v[a] - v[b]))) for a in v for b in v if a < b and abs(v[a] - v[b]) < 8}


def test_every_pair_gets_what_holds_of_its_classes(copies):
    gap = lambda c, t: c.join(t.withColumnRenamed("v", "w")).select("target_id", "obj_id", F.abs(F.col("v") - F.col("w")).alias("gap"))
    got = folded.every_pair(copies, targets(copies), gap)
    v = {r.obj_id: r.v for r in copies.slim().collect()}
    assert sorted((r.target_id, r.obj_id, r.gap) for r in got.collect()) == sorted((t, o, abs(v[t] - v[o])) for t in v if t % 50 == 0 for o in v if o != t)
