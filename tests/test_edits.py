"""Edit distances by blocks, against one by one and brute force."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from trimatch import catalog
from trimatch.functions import metrics as m
from trimatch.functions.edits import Texts, codes_of, distances
from trimatch.operators import edits, query
from trimatch.operators.kernel import Spec
from trimatch.operators.space import MetricSpace


def strings(n, lengths, seed=1):
    rng = random.Random(seed)
    return ["".join(rng.choice("abcdé😀") for _ in range(rng.choice(lengths))) for _ in range(n)]


def test_patterns_of_any_number_of_words():
    found = strings(60, [0, 1, 3, 10, 63, 64, 65, 127, 128, 129, 200])
    asked = [*found[:30], "zzz", "zé" * 80]
    texts = Texts(found, np.unique(codes_of(asked)[0]))
    for p in asked:
        assert distances(p, texts).tolist() == [m.edit_distance(p, x) for x in found]
    some = np.array([3, 40, 7])
    assert distances(asked[0], texts, some).tolist() == [m.edit_distance(asked[0], found[i]) for i in some]


def test_bounds_from_below_hold():
    found = strings(80, [0, 1, 2, 5, 9, 30, 60])
    for short in (True, False):
        s = edits._signature(found, short)
        for i, x in enumerate(found[:25]):
            assert all(edits._below(s[:, i], s, short) <= [m.edit_distance(x, y) for y in found])


@pytest.mark.parametrize("lengths", [[0, 1, 4, 8, 14], [3, 40, 90, 150]], ids=["short", "long"])
@pytest.mark.parametrize("spec", [Spec("closest"), Spec("k_closest", k=3), Spec("farthest"), Spec("k_farthest", k=4), Spec("k_closest", k=300), Spec("k_farthest", k=300), Spec("within", eps=4), Spec("within", eps=4, inclusive=True, exclude_self=False), Spec("beyond", eps=10)], ids=str)
def test_answers_equal_brute_force(spark, spec, lengths, monkeypatch):
    for name, value in {"LOT": 3, "ROWS": 70, "TASK": 900, "HEADS": 9, "FIRST": 8}.items():
        monkeypatch.setattr(edits, name, value)
    df = spark.createDataFrame([*enumerate(strings(250, lengths))], "obj_id long, s string")
    space = MetricSpace(df, ("s",), m.levenshtein())
    t = df.filter("obj_id % 50 = 0").withColumnRenamed("obj_id", "target_id")
    found = query.match(space, t, spec, mode="edits")
    assert query.verify(found, space, t, spec)
    assert found.measures.count() == 5 and found.measures.agg(F.max("n_paid")).first()[0] <= 250


def test_turns_and_farthest_forms_go_by_blocks(spark, sf, monkeypatch):
    seen = []
    real = query.match
    monkeypatch.setattr(query, "match", lambda *a, **b: seen.append(b["mode"]) or real(*a, **b))
    for name in ("closest_turns", "beyond_turns", "farthest_word_forms", "k_farthest_word_forms"):
        catalog.QUERIES[name](spark, sf)
    assert seen == ["edits"] * 4


def test_other_metrics_are_refused(spark):
    df = spark.createDataFrame([(1, "a")], "obj_id long, s string")
    for metric, ties in ((m.levenshtein(3), "id"), (m.levenshtein(), "all")):
        with pytest.raises(ValueError):
            query.match(MetricSpace(df, ("s",), metric), df.withColumnRenamed("obj_id", "target_id"), Spec("k_closest", k=1, ties=ties), mode="edits")


@pytest.mark.parametrize("kind", ["k_closest", "k_farthest"])
def test_bounds_tighten_within_a_block(kind):
    found, spec = strings(1500, [4, 9, 14, 20]), Spec(kind, k=3)
    none = np.inf if spec.near else -np.inf
    lot = edits.Lot(list(range(0, 1500, 300)), found[::300], [none] * 5, spec)
    for at in range(0, 1500, 500):
        assert not list(lot.compare(np.arange(at, at + 500), found[at : at + 500]))
    for t, b in zip(lot.ids, lot.best, strict=True):
        d = [(m.edit_distance(found[t], x) * (1 if spec.near else -1), i) for i, x in enumerate(found) if i != t]
        assert list(zip(b.dist * (1 if spec.near else -1), b.ids, strict=True)) == sorted(d)[:3]
    assert lot.paid.max() < 1400 or not spec.near


def test_urls_within_a_radius_go_by_blocks(spark, monkeypatch):
    seen = []
    real = query.match
    monkeypatch.setattr(query, "match", lambda *a, **b: seen.append(b["mode"]) or real(*a, **b))
    found = catalog.QUERIES["within_urls"](spark, "/root/testdata/sf0.01")
    assert seen == ["edits"]
    rows = spark.read.parquet("/root/testdata/sf0.01/pages.parquet").select("page_id", "url").collect()
    want = {(t.page_id, o.page_id, d) for t in rows if t.page_id % 25 == 0 for o in rows if o is not t and (d := m.edit_distance(t.url, o.url)) < 10}
    assert {tuple(r) for r in found.collect()} == want and len(want) == 105


def test_slices_of_texts_equal_single_tables(monkeypatch):
    """Blocks of long strings by antidiagonals: whole, in part, in any order, with bits that are dropped and made again."""
    import trimatch.functions.edits as f

    for name, value in {"SLICE": 70, "LEAST": 8, "LONG": 5, "PLANES": 9_000}.items():
        monkeypatch.setattr(f, name, value)
    used, real = [], f._diagonals
    monkeypatch.setattr(f, "_diagonals", lambda *a: used.append(1) or real(*a))
    found = strings(300, [0, 1, 30, 63, 64, 65, 90, 130], seed=4)
    asked = [*strings(12, [5, 64, 100, 131], seed=5), "zzzzzzzz", "é" * 70]
    texts = Texts(found, np.unique(codes_of(asked)[0]))
    every = np.random.default_rng(1).permutation(300)
    for p in asked:
        true = np.array([m.edit_distance(p, x) for x in found])
        assert distances(p, texts).tolist() == true.tolist()
        for some in (every, every[:200], every[every < 150], np.delete(np.arange(300), 17), np.array([3])):
            assert distances(p, texts, some).tolist() == true[some].tolist()
    assert used
