"""Near strings by their deletions, against brute force."""

import random

import numpy as np
import pytest

from trimatch import catalog
from trimatch.functions import metrics as m
from trimatch.functions.deletions import deletions, few_edits, padded
from trimatch.operators import deletions as D
from trimatch.operators import query
from trimatch.operators.kernel import Spec
from trimatch.operators.space import MetricSpace


def strings(n, most, seed=2):
    rng = random.Random(seed)
    return ["".join(rng.choice("abé😀") for _ in range(rng.randrange(most))) for _ in range(n)]


@pytest.mark.parametrize("radius", [0, 1, 2])
def test_near_strings_share_a_deletion(radius):
    found = strings(120, 8)
    h, at = deletions(found, radius)
    sets = [set(h[at == i].tolist()) for i in range(len(found))]
    cols, n = padded(found, 8)
    for i, x in enumerate(found):
        d = [m.edit_distance(x, y) for y in found]
        assert all(sets[i] & s for s, e in zip(sets, d, strict=True) if e <= radius)
        one = np.full(len(found), i)
        assert few_edits(cols[:, one], n[one], cols, n, radius).tolist() == [min(e, radius + 1) for e in d]


@pytest.mark.parametrize("spec", [Spec("k_closest", k=4), Spec("within", eps=3), Spec("within", eps=2, inclusive=True, exclude_self=False)], ids=str)
def test_answers_equal_brute_force(spark, spec, monkeypatch):
    for name, value in {"LOT": 5, "ROWS": 40, "PAIRS": 50}.items():
        monkeypatch.setattr(D, name, value)
    found = [*strings(150, 9), "far off and long", "z" * 30, "z" * 26]
    df = spark.createDataFrame([*enumerate(found), (999, None)], "obj_id long, s string")
    space = MetricSpace(df.filter("s is not null"), ("s",), m.levenshtein())
    t = space.slim().filter("obj_id % 30 = 0 or obj_id > 149").withColumnRenamed("obj_id", "target_id")
    got = query.match(MetricSpace(df, ("s",), m.levenshtein()), t, spec, mode="deletions")
    assert query.verify(got, space, t, spec)
    assert got.measures.count() == 8


def test_what_deletions_do_not_reach_is_refused(spark):
    df = spark.createDataFrame([(1, "a")], "obj_id long, s string")
    t = df.withColumnRenamed("obj_id", "target_id")
    for spec in (Spec("within", eps=4), Spec("farthest"), Spec("k_closest", k=1, ties="all")):
        with pytest.raises(ValueError):
            query.match(MetricSpace(df, ("s",), m.levenshtein()), t, spec, mode="deletions")


def test_near_word_forms_go_by_deletions(spark, sf, monkeypatch):
    seen = []
    real = query.match
    monkeypatch.setattr(query, "match", lambda *a, **b: seen.append(b["mode"]) or real(*a, **b))
    for name in ("closest_word_forms", "within_word_forms"):
        catalog.QUERIES[name](spark, sf)
    assert seen == ["deletions"] * 2
