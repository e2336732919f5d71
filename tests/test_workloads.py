import numpy as np
import pytest
from pyspark.sql import functions as F

from trimatch.operators import kernel as K
from trimatch.operators.kernel import Spec
from trimatch.plans import measures as M
from trimatch.plans import workloads as W
from trimatch.sources.synth import synth_map


@pytest.fixture(scope="module")
def by_rule(spark):
    rows = M.mean_by(W.rules_on_generated(spark, maps=30), "kind", "rule").collect()
    return {(r.kind, r.rule): r.perfo for r in rows}


def test_rankings_on_generated_maps(by_rule):
    p = lambda kind: {r: by_rule[kind, r] for r in W.RULES}
    for kind in ("k_closest", "closest"):
        order = sorted(p(kind), key=p(kind).get)
        assert order[:2] == ["LLB", "random"] and by_rule[kind, "GUB"] > by_rule[kind, "random"]
    assert min(p("k_farthest"), key=p("k_farthest").get) == "GUB"
    assert by_rule["farthest", "GUB"] <= min(p("farthest").values()) + 4 and by_rule["farthest", "LLB"] > by_rule["farthest", "GUB"]
    for kind in ("within", "beyond"):
        assert max(p(kind).values()) - min(p(kind).values()) < 2
    assert min(p("beyond").values()) > 98


def test_survivors_fall_fast_then_slowly(spark):
    live = {}
    for r in W.w7(spark, maps=20).collect():
        live.setdefault(r.kind, {})[r.stage] = r.mean_live
    for kind in ("k_closest", "closest", "k_farthest", "farthest"):
        s = live[kind]
        assert s[0] - s[10] > s[10] - s[20] > 0
    assert abs((live["beyond"][0] - live["beyond"][40]) - 40) < 8  # nearly a straight line


def test_width_and_delay(spark):
    rows = {(r.width, r.delay): r for r in M.mean_by(W.w13_w14(spark, maps=30), "width", "delay").collect()}
    assert rows[1, 0].time_units > rows[10, 0].time_units > rows[150, 0].time_units >= 1
    assert rows[10, 0].time_units > M.ideal_time(rows[1, 0].work_calls, 10) * 0.9
    for p in (20, 50, 150):
        assert rows[p, 10].work_calls < rows[p, 0].work_calls  # the objects paid: the published reading of work
    # Slots, which count idle processors too, fall at 50 only: at 20 and 150 the narrow stages cost what the wide ones save.
    assert rows[50, 10].work_slots < rows[50, 0].work_slots
    assert rows[150, 0].work_slots == 150 and rows[1, 0].work_slots == pytest.approx(rows[1, 0].time_units)
    assert rows[50, 0].work_calls > rows[10, 0].work_calls > rows[1, 0].work_calls


def test_larger_sets_and_denser_maps_pay_a_smaller_share(spark):
    size = {r.size: r.perfo for r in M.mean_by(W.w15(spark, sizes=(50, 150), maps=20), "size").collect()}
    assert size[150] < size[50]
    d = {(r.kind, r.density, r.prepare): r.perfo for r in M.mean_by(W.w17(spark, densities=(0.05, 0.5, 1.0), maps=10), "kind", "density", "prepare").collect()}
    assert d["k_closest", 0.05, "closure"] > d["k_closest", 0.5, "closure"] > d["k_closest", 1.0, "closure"]
    assert d["k_closest", 0.05, "raw"] > d["k_closest", 0.05, "closure"]
    ranges = {r.high: r.perfo for r in M.mean_by(W.w16(spark, maps=10), "high", "kind").filter("kind = 'k_closest'").collect()}
    assert max(ranges.values()) - min(ranges.values()) < 1


def test_scopes_agree_and_cost_differently(spark):
    rows = {(r.kind, r.scope): r for r in M.mean_by(W.scopes(spark, maps=3, size=40), "kind", "scope").collect()}
    for kind in ("k_closest", "k_farthest"):
        assert rows[kind, "all"].n_paid == rows[kind, "target"].n_paid == rows[kind, "live"].n_paid
        assert rows[kind, "live"].pair_updates < rows[kind, "target"].pair_updates


def test_clustered_sets_defeat_farthest_queries(spark):
    sf = "/root/testdata/sf0.01"
    for r in M.mean_by(W.w11(spark, sf), "kind", "rule").collect():
        assert r.perfo > 90
    joins = {r.scope: r for r in W.w18(spark, sf).collect()}
    assert joins["all"].dist == joins["target"].dist and joins["all"].n_paid < joins["target"].n_paid < 800


def test_measures_of_one_run():
    d, t = synth_map(60, seed=1)
    rest = np.array([x for x in range(61) if x != t])
    sub, row = d[np.ix_(rest, rest)], d[t, rest]
    serial, wide = (K.run_query(lambda at: row[at], sub, sub, rest, Spec("k_closest", k=3), width=w) for w in (1, 60))
    assert M.work(wide, "slots") == 60 and M.work(wide, "calls") == wide.paid and M.extra_calls(wide, serial) == wide.paid - serial.paid
    assert M.time_units(wide) == 1 and M.speed_up(serial, wide) == M.time_units(serial) and M.start_time(3, 2) == 2
    assert M.perfo(44, 150) == pytest.approx(29.33, abs=0.01) and M.forced_calls(row, Spec("k_closest", k=3)) == 3 and M.ideal_time(44, 10) == 4.4
    assert M.forced_calls(row, Spec("within", eps=1000.0)) == (row < 1000).sum()


def test_cube_and_sheet(spark):
    rows = W.rules_on_generated(spark, ["k_closest"], maps=2, size=30)
    cube = M.rule_cube(rows)
    assert cube.filter("rule is null and kind is null and density is null").first().runs == 10
    assert M.rule_sheet(rows).filter(F.col("k_closest").isNull()).count() == 0
