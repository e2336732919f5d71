"""Within and beyond on a line, against brute force."""

import random

import pytest
from pyspark.sql import functions as F

from trimatch import catalog
from trimatch.functions import metrics as m
from trimatch.operators import line, query
from trimatch.operators.kernel import Spec
from trimatch.operators.space import MetricSpace
from trimatch.plans.storage import Workspace

SPECS = [Spec("within", eps=9), Spec("within", eps=9, inclusive=True, exclude_self=False), Spec("within", eps=2.5), Spec("within", eps=0), Spec("beyond", eps=150), Spec("beyond", eps=0), Spec("beyond", eps=0, inclusive=True), Spec("beyond", eps=180.5, inclusive=True), Spec("beyond", eps=10_000)]


@pytest.fixture(scope="module")
def space(spark):
    """500 objects: one value held by 120 of them, negative ones, nulls."""
    rng = random.Random(3)
    rows = [(i, None if i % 83 == 0 and i else 7 if i % 4 == 0 else rng.randrange(-100, 100)) for i in range(500)]
    return MetricSpace(spark.createDataFrame(rows, "obj_id long, v long"), ("v",), m.absolute())


@pytest.mark.parametrize("spec", SPECS, ids=str)
def test_answers_equal_brute_force(space, spec, monkeypatch):
    for name, value in {"LOT": 7, "TASK": 60, "ROWS": 50}.items():
        monkeypatch.setattr(line, name, value)
    t = space.slim().filter("obj_id % 20 = 0").withColumnRenamed("obj_id", "target_id")
    found = query.match(space, t, spec, mode="line")
    assert query.verify(found, space, t, spec)
    assert found.measures.count() == t.count()


def test_no_targets_and_no_objects(space):
    t = space.slim().withColumnRenamed("obj_id", "target_id")
    assert query.match(space, t.limit(0), Spec("within", eps=5), mode="line").answers.count() == 0
    empty = MetricSpace(space.objects.limit(0), ("v",), m.absolute())
    assert query.match(empty, t, Spec("beyond", eps=5), mode="line").answers.count() == 0


def test_what_is_no_line_is_refused(space):
    t = space.slim().withColumnRenamed("obj_id", "target_id")
    for own, spec in ((space, Spec("closest")), (MetricSpace(space.objects, ("v",), m.manhattan()), Spec("within", eps=1)), (MetricSpace(space.objects.withColumn("v", F.col("v") / 2), ("v",), m.absolute()), Spec("within", eps=1))):
        with pytest.raises(ValueError):
            query.match(own, t, spec, mode="line")


@pytest.mark.parametrize("name", ["beyond_order_line", "within_event_line"])
def test_scratch_holds_targets_and_no_pairs(spark, sf, name, monkeypatch):
    """Distinct values make as many pairs of classes as there are answers: none may be written."""
    saved, real = [], Workspace.save
    monkeypatch.setattr(Workspace, "save", lambda self, df, label: saved.append(real(self, df, label)) or saved[-1])
    answers = catalog.QUERIES[name](spark, sf).count()
    table = "orders" if name == "beyond_order_line" else "events"
    targets = spark.read.parquet(f"{sf}/{table}.parquet").count() // 100 + 1
    assert answers > 10 * targets and all(df.count() <= targets for df in saved)
