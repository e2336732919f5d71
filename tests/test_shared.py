"""Jaccard distances by counting, against brute force, on objects that fill several batches."""

import pytest
from pyspark.sql import functions as F

from trimatch.functions import metrics as m
from trimatch.operators import query, shared
from trimatch.operators.kernel import Spec
from trimatch.operators.space import MetricSpace


@pytest.fixture(scope="module")
def sets(spark):
    """500 sets of up to 9 of 24 words, empty ones and equal ones among them."""
    word = lambda i: F.concat(F.lit("w"), F.pmod(F.xxhash64("id", i), F.lit(24)).cast("string"))
    rows = spark.range(500).select(F.col("id").alias("obj_id"), F.array_distinct(F.transform(F.slice(F.array(*[F.lit(i) for i in range(9)]), 1, (F.col("id") % 10).cast("int")), word)).alias("tokens"))
    return MetricSpace(rows.localCheckpoint(), ("tokens",), m.jaccard(distinct=True))


@pytest.mark.parametrize("spec", [Spec("closest"), Spec("k_closest", k=3), Spec("farthest"), Spec("k_farthest", k=4), Spec("k_closest", k=600), Spec("within", eps=0.5), Spec("beyond", eps=0.9), Spec("within", eps=0.5, inclusive=True, exclude_self=False)], ids=str)
def test_counted_answers(sets, spec, monkeypatch):
    monkeypatch.setattr(shared, "LOT", 4)  # three lots
    t = sets.slim().filter("obj_id % 50 = 0").withColumnRenamed("obj_id", "target_id")
    found = query.match(sets, t, spec, mode="shared")
    assert query.verify(found, sets, t, spec)
    assert found.measures.agg(F.min("n_paid")).first()[0] == (499 if spec.exclude_self else 500)


def test_only_sets_are_counted(sets):
    t = sets.slim().limit(1).withColumnRenamed("obj_id", "target_id")
    with pytest.raises(ValueError):
        query.match(MetricSpace(sets.objects, sets.payload, m.jaccard()), t, Spec("closest"), mode="shared")
