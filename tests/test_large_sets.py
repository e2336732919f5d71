"""Sets beyond what one task's map holds."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from trimatch.functions import metrics as m
from trimatch.functions.sql import on_line
from trimatch.operators import kernel, partitioned, query
from trimatch.operators.bounds import MAX_LOCAL
from trimatch.operators.kernel import Spec
from trimatch.operators.space import MetricSpace


@pytest.fixture(scope="module")
def line(spark):
    rows = spark.range(MAX_LOCAL + 500).select(F.col("id").alias("obj_id"), F.pmod(F.xxhash64("id"), F.lit(1_000_000)).alias("v"))
    return MetricSpace(rows.localCheckpoint(), ("v",), m.absolute())


def test_kernel_splits_what_one_task_cannot_hold(line):
    t = line.slim().filter("obj_id % 900 = 0").withColumnRenamed("obj_id", "target_id")
    centres = line.slim().filter("obj_id % 1000 = 0").select("obj_id")
    assert query.verify(query.match(line, t, Spec("k_closest", k=3), mode="kernel"), line, t, Spec("k_closest", k=3))
    found = query.match(line, t, Spec("k_closest", k=3, start="centres"), mode="kernel", centres=centres)
    assert query.verify(found, line, t, Spec("k_closest", k=3)) and found.measures.filter(f"n < {MAX_LOCAL}").isEmpty()


@pytest.mark.parametrize("kind", ["k_closest", "k_farthest"])
def test_partitions_grow_in_number_with_the_set(line, kind):
    t = line.slim().filter("obj_id % 900 = 0").withColumnRenamed("obj_id", "target_id")
    found = partitioned.partitioned_match(line, t, Spec(kind, k=3), parts=1, carry=True)
    assert query.verify(found, line, t, Spec(kind, k=3))


@pytest.mark.parametrize("spec", [Spec("k_closest", k=3), Spec("closest"), Spec("k_farthest", k=5), Spec("k_farthest", k=500), Spec("within", eps=4), Spec("within", eps=4, inclusive=True), Spec("beyond", eps=30)], ids=str)
def test_answers_on_a_line(spec):
    rng = np.random.default_rng(3)
    values, ids = np.sort(rng.integers(0, 60, 300)).astype(float), rng.permutation(300)
    order = np.lexsort((ids, values))
    values, ids = values[order], ids[order]
    for v in (-5.0, 0.0, 17.0, 30.5, 99.0):
        rows = sorted(((x if spec.near else -x), int(i)) for x, i in zip(np.abs(values - v), ids))
        want = rows[: spec.k] if spec.ranked else [r for r in rows if spec.is_answer(np.abs(r[0]))]
        assert on_line(values, ids, v, spec) == [(i, abs(x)) for x, i in want]
    assert on_line(values[:0], ids[:0], 1.0, spec) == []


def test_match_objects_keeps_no_map_of_a_group():
    values, ids = np.arange(400_000.0), np.arange(400_000)  # a map of these would take over a terabyte
    assert on_line(values, ids, 7.2, kernel.Spec("closest")) == [(7, pytest.approx(0.2))]
