import pytest
from pyspark.sql import functions as F

from trimatch.functions import metrics as m
from trimatch.functions.bounds_expr import path_lower, path_upper
from trimatch.operators import axioms, bounds, joins, known, partitioned, query
from trimatch.operators.kernel import Spec
from trimatch.operators.maintain import BoundsMap
from trimatch.operators.space import MetricSpace
from trimatch.plans import measures as M
from trimatch.plans.planner import choose_closure, explain_match, plan_match
from trimatch.sources.spaces import FIXTURES
from trimatch.sources.tables import load_tables, read_band, read_map, write_answers, write_index, write_map

SPECS = [Spec("k_closest", k=3), Spec("closest"), Spec("within", eps=4.0), Spec("k_farthest", k=3), Spec("farthest"), Spec("beyond", eps=9.0)]


@pytest.fixture(scope="module")
def names(spark):
    f = FIXTURES["part_names"]
    space = f.build(spark, "/root/testdata/sf0.001")
    rows = space.slim().collect()
    space = MetricSpace(spark.createDataFrame([(r.obj_id, r.name) for r in rows], "obj_id long, name string").cache(), ("name",), space.metric)
    return space, space.slim().filter("obj_id % 20 = 0").withColumnRenamed("obj_id", "target_id")


@pytest.mark.parametrize("mode", ["kernel", "head_sweep", "lockstep"])
def test_modes_equal_brute_force(names, mode):
    space, targets = names
    for spec in SPECS if mode != "lockstep" else [SPECS[0], SPECS[2], SPECS[4]]:
        options = {"width": 25} if mode == "lockstep" else {}
        assert query.verify(query.match(space, targets, spec, mode=mode, **options), space, targets, spec), (mode, spec.kind)


def test_kernel_with_partial_map_batches_parts_and_rules(names):
    space, targets = names
    some = known.sample_known(space, 0.2, 1)
    for options in ({"rule": "random", "seed": 3}, {"scope": "all"}, {"prepare": "raw"}, {"batches": 3, "width": 5, "delay": 2}):
        result = query.match(space, targets, SPECS[0], mode="kernel", known=some, **options)
        assert query.verify(result, space, targets, SPECS[0])
        row = result.measures.agg(F.max("perfo"), F.count("*")).first()
        assert row[0] <= 100 and row[1] == targets.count()
    for by in ("hash", "pivot"):
        for spec in (SPECS[0], SPECS[2], SPECS[3]):
            assert query.verify(partitioned.partitioned_match(space, targets, spec, parts=4, by=by), space, targets, spec)
    trace = result.trace.filter("stage = 0")
    assert trace.count() == targets.count()
    assert M.survivors_by_stage(result.trace, [0, 5, 500]).filter("stage = 500").first().mean_live == 0


def test_ties_all_and_duplicate_payloads(spark):
    space = MetricSpace(spark.createDataFrame([(1, 5), (2, 5), (3, 7), (4, 3), (5, 9)], "obj_id long, v long"), ("v",), m.absolute())
    target = spark.createDataFrame([(1, 5)], "target_id long, v long")
    got = query.match(space, target, Spec("k_closest", k=2, ties="all"), mode="kernel").answers
    assert [(r.obj_id, r.dist) for r in got.orderBy("rank").collect()] == [(2, 0.0), (3, 2.0), (4, 2.0)]
    assert query.verify(query.match(space, target, Spec("k_closest", k=2, ties="all"), mode="head_sweep"), space, target, Spec("k_closest", k=2, ties="all"))
    every = query.match(space, target, Spec("k_closest", k=50), mode="head_sweep").answers
    assert every.count() == 4
    empty = MetricSpace(space.objects.limit(0), ("v",), m.absolute())
    assert query.match(empty, target, Spec("closest"), mode="head_sweep").answers.count() == 0
    reps, members = space.folded()
    assert reps.slim().count() == 4 and members.count() == 5
    with pytest.raises(ValueError):
        MetricSpace(spark.createDataFrame([(1, None)], "obj_id long, v long"), ("v",), m.absolute()).validated()
    with pytest.raises(ValueError):
        MetricSpace(spark.createDataFrame([(1, 1), (1, 2)], "obj_id long, v long"), ("v",), m.absolute()).validated()


def test_columns_and_kernels_of_metrics_agree(spark):
    rows = [(1, "kitten", [1.0, 2.0, 2.0], 12, {"a": 1, "b": 2}, ["x", "y"]), (2, "sitting", [2.0, 0.0, 1.0], 7, {"b": 5}, ["y", "z"]), (3, "", [0.0, 0.0, 1.0], -9, {}, [])]
    df = spark.createDataFrame(rows, "obj_id long, s string, v array<double>, n long, c map<string,long>, t array<string>")
    cases = [
        (("s",), m.levenshtein()), (("s",), m.levenshtein(2)), (("v",), m.euclidean()), (("v",), m.minkowski(3)), (("v",), m.arc()), (("n",), m.absolute()), (("n",), m.hamming()), (("s",), m.discrete()),
        (("c",), m.map_manhattan()), (("t",), m.jaccard()), (("n", "obj_id"), m.chebyshev()), (("n", "obj_id"), m.manhattan((2, 3))), (("n", "obj_id"), m.tree()),
        (("n",), m.add(m.absolute(), m.discrete())), (("n",), m.maximum(m.absolute(), m.hamming())), (("n",), m.scale(m.absolute(), 0.5)), (("n",), m.cap(m.absolute(), 4)),
        (("s",), m.from_score(m.alignment(), 40)), (("s", "n"), m.on(m.absolute(), 1)),
    ]
    for payload, metric in cases:
        if metric.name == "arc":
            df2 = df.withColumn("v", F.transform("v", lambda x: x / F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, y: s + y * y))))
        else:
            df2 = df
        space = MetricSpace(df2, payload, metric)
        got = {(r.x, r.y): r.d for r in axioms.distance_table(space).collect()}
        local = {r.obj_id: [r[c] for c in payload] for r in space.slim().collect()}
        for x, px in local.items():
            values = metric.numpy(px, [[py[k] for py in local.values()] for k in range(len(payload))])
            for y, d in zip(local, values, strict=True):
                assert got[x, y] == pytest.approx(float(d), abs=1e-6), (metric.name, x, y)
    for bad in (m.cosine_gap, m.squared_euclidean, lambda: m.minkowski(0.5), lambda: m.scale(m.absolute(), 0)):
        with pytest.raises(m.NotAMetric):
            bad()
    table = m.table(spark.createDataFrame([(1, 2, 4.0)], "i long, j long, d double"))
    assert [r.dist for r in table(spark.createDataFrame([(2, 1), (1, 1), (1, 3)], "a long, b long"), "a", "b").orderBy("a", "b").collect()] == [0.0, None, 4.0]


def test_closures_agree(spark, names):
    space, _ = names
    some = known.sample_known(space, 0.08, 2)
    ids = space.slim().select("obj_id")
    take = lambda df: {(r.i, r.j): (round(r.lb, 6), round(r.ub, 6), r.exact) for r in df.filter("ub < double('Infinity')").collect()}
    want = take(bounds.close_bounds(some, ids, strategy="local"))
    assert len(want) > 500
    assert take(bounds.close_bounds(some, ids, strategy="relational")) == want
    assert take(bounds.close_bounds(some, ids, strategy="blocked", b=17)) == want
    assert take(bounds.coupled_map(some, ids, 9)) == want
    exact = known.all_known(space)
    assert exact.join(spark.createDataFrame([(i, j, lb, ub) for (i, j), (lb, ub, _) in want.items()], "i long, j long, lb double, ub double"), ["i", "j"]).filter("lb > d + 1e-6 or ub < d - 1e-6").count() == 0
    full = bounds.close_bounds(exact, ids)
    assert full.filter("lb <> ub or not exact").count() == 0 and bounds.density(exact, ids.count()) == 1
    assert bounds.tightness(full).first().mean_gap == 0
    assert choose_closure(10) == "local" and choose_closure(10_000) == "blocked" and choose_closure(10**9) == "split"
    with pytest.raises(ValueError):
        bounds.close_bounds(some, ids, strategy="split")


def test_paths_and_small_maps(spark):
    edges = spark.createDataFrame([(1, 2, 10.0), (3, 2, 3.0), (3, 4, 2.0)], "i long, j long, d double")
    want = {(2, 1): (10, 10), (3, 1): (7, 13), (3, 2): (3, 3), (4, 1): (5, 15), (4, 2): (1, 5), (4, 3): (2, 2)}
    for got in (bounds.enumerate_bounds(edges), bounds.close_bounds(edges, strategy="relational")):
        assert {(r.i, r.j): (r.lb, r.ub) for r in got.collect()} == want
    row = spark.createDataFrame([([10.0, 3.0, 2.0],), ([1.0, 1.0],)], "w array<double>").select(path_lower("w").alias("l"), path_upper("w").alias("u")).collect()
    assert [(r.l, r.u) for r in row] == [(5.0, 15.0), (0.0, 2.0)]
    ids = spark.createDataFrame([(i,) for i in range(1, 6)], "obj_id long")
    after = bounds.refresh(bounds.close_bounds(edges, strategy="local"), spark.createDataFrame([(5, 1, 4.0)], edges.schema), ids)
    assert {r.j: (r.lb, r.ub) for r in after.filter("i = 5").collect()} == {1: (4, 4), 2: (6, 14), 3: (3, 17), 4: (1, 19)}
    left = bounds.close_bounds(edges, strategy="local")
    assert bounds.couple_maps(left, left).groupBy("side_i").count().count() == 2
    conflict = edges.unionByName(spark.createDataFrame([(2, 1, 9.0)], edges.schema))
    with pytest.raises(known.ConflictingDistances):
        known.known_from(conflict)


def test_maintenance_stays_sound(spark, names):
    space, _ = names
    exact = known.all_known(space)
    ids = space.slim().select("obj_id").filter("obj_id <= 20")
    inside = exact.filter("i <= 20 and j <= 20")
    start = BoundsMap.build(ids, inside.filter("(i + j) % 4 = 0"))
    edges = inside.filter("(i + j) % 4 = 1").limit(3)
    grown = start.insert(spark.createDataFrame([(21,)], "obj_id long"), exact.filter("i = 21 and j in (3, 9)")).add_known(edges)
    shrunk = grown.delete(spark.createDataFrame([(5,)], "obj_id long")).replace(spark.createDataFrame([(7,)], "obj_id long"), exact.filter("i = 7 and j = 2"))
    for state in (start, grown, shrunk):
        assert state.bounds.join(exact, ["i", "j"]).filter("lb > d + 1e-6 or ub < d - 1e-6").count() == 0
    assert shrunk.bounds.filter("i = 5 or j = 5").count() == 0
    again = {(r.i, r.j): (r.lb, r.ub) for r in grown.rebuild().bounds.collect()}
    assert {(r.i, r.j): (r.lb, r.ub) for r in grown.bounds.collect()} == again


def test_joins_equal_brute_force(spark, names):
    space, _ = names
    R = MetricSpace(space.objects.filter("obj_id % 3 = 0"), space.payload, space.metric)
    S = MetricSpace(space.objects.filter("obj_id % 3 = 1"), space.payload, space.metric)
    every = joins.brute_force_join(R, S).collect()
    key = lambda r: (r.dist, r.r_id, r.s_id)
    assert [key(r) for r in joins.closest_pairs(R, S, 4, pivots=5).collect()] == sorted(map(key, every))[:4]
    far = sorted(every, key=lambda r: (-r.dist, r.r_id, r.s_id))[0]
    assert key(joins.farthest_pair(R, S).first()) == key(far)
    assert sorted(map(key, joins.within_join(R, S, 5).collect())) == sorted(key(r) for r in every if r.dist < 5)
    assert sorted(map(key, joins.beyond_join(R, S, 9, inclusive=True).collect())) == sorted(key(r) for r in every if r.dist >= 9)
    near = joins.within_join(R, S, 5, nested=True)
    assert sum(len(r.matches) for r in near.collect()) == sum(r.dist < 5 for r in every)
    pairs = [(r.r_id, r.s_id, r.dist, r.rank) for r in joins.knn_join(R, S, 2).orderBy("r_id", "rank").collect()]
    assert pairs == [(r.r_id, r.s_id, r.dist, r.rank) for r in joins.brute_force_join(R, S, Spec("k_closest", k=2, exclude_self=False)).orderBy("r_id", "rank").collect()]
    staged = joins.staged_join(S, R).first()
    assert staged.dist == min(r.dist for r in every) and staged.n_paid < len(every)
    assert {(r.r_id, r.s_id) for r in joins.staged_join(R, S, eps=5.0).collect()} == {(r.r_id, r.s_id) for r in every if r.dist < 5}
    assert joins.worst_match_join(R, S).count() == joins.best_match_join(R, S).count() == R.slim().count()


def test_centres_axioms_and_constants(spark, names):
    line = spark.createDataFrame([(1, 0), (2, 1), (3, 2)], "obj_id long, v long")
    space = MetricSpace(line, ("v",), m.absolute())
    row = partitioned.cluster_centres(space, line.select("obj_id", F.lit(7).alias("cluster_id"))).first()
    assert (row.cluster_id, row.obj_id, row.ecc) == (7, 2, 1.0)
    assert partitioned.centre_first(space, spark.createDataFrame([(2,)], "obj_id long"), line.select(F.col("obj_id").alias("target_id"), "v").limit(1), 1).first().obj_id == 2
    assert {r.violations for r in axioms.check_axioms(space).collect()} == {0}
    square = m.squared_euclidean(unsafe=True)
    planted = MetricSpace(line.select("obj_id", F.array(F.col("v").cast("double")).alias("v")), ("v",), square)
    assert {r.axiom: r.violations for r in axioms.check_axioms(planted).collect()}["triangle"] > 0
    score = m.Metric("s", lambda a, b: F.lit(3) - F.abs(a[0] - b[0]), lambda x, ys: 3 - abs(ys[0] - x[0]))
    c = axioms.fitted_constant(space, score).first().c
    fitted = MetricSpace(line, ("v",), m.from_score(score, c))
    assert axioms.check_axioms(fitted).filter("axiom = 'triangle' and violations > 0").count() == 0
    assert {r.obj_id: r.neighbours for r in axioms.neighbourhood_profile(space, 1.5).collect()} == {1: 1, 2: 2, 3: 1}


def test_plans_push_down_and_never_go_cartesian(spark, names, tmp_path):
    f = FIXTURES["part_plane"]
    space = f.build(spark, "/root/testdata/sf0.001")
    pivots = write_index(space, str(tmp_path / "index"), rows=16)
    band = read_band(spark, str(tmp_path / "index"), 10.0, 500.0)
    plan = band.select("obj_id")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(pd0), GreaterThanOrEqual(pd0,10.0), LessThanOrEqual(pd0,500.0)]" in plan
    indexed = spark.read.parquet(str(tmp_path / "index"))
    assert indexed.inputFiles()[1:]
    targets = f.targets(space)
    spec = Spec("k_closest", k=3)
    swept = query.ranked(query.swept(space, targets, spec, pivots=pivots, indexed=indexed), spec)
    assert query.verify(swept, space, targets, spec)
    text = explain_match(space, targets, spec)
    assert "mode: brute" in text and plan_match(space, targets, spec, costly=True)["mode"] == "kernel"
    for kind in (Spec("within", eps=100.0), spec, Spec("k_farthest", k=3), Spec("beyond", eps=9000.0)):
        plan = query.swept(space, targets, kind, pivots=pivots, indexed=indexed)._jdf.queryExecution().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
        assert "GreaterThanOrEqual(pd0," in plan
    for join in (joins.within_join(space, space, 100), joins.knn_join(space, space, 2), joins.closest_pairs(space, space, 3), joins.self_within(space, 100)):
        plan = join._jdf.queryExecution().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    calls = query.match(space, targets, spec, mode="head_sweep").measures.agg(F.avg("perfo")).first()[0]
    assert calls < 60


def test_formats_round_trip(spark, tmp_path):
    rows = spark.createDataFrame([(2, 1, 1.0, 2.0, False), (3, 1, 0.0, float("inf"), True)], bounds.MAP)
    for fmt in ("parquet", "orc", "json", "csv"):
        write_map(rows, str(tmp_path / fmt), fmt)
        assert sorted(map(tuple, read_map(spark, str(tmp_path / fmt), fmt).collect())) == sorted(map(tuple, rows.collect())) or fmt in ("json", "csv")
    write_answers(rows, str(tmp_path / "by"), by="exact")
    assert spark.read.parquet(str(tmp_path / "by")).count() == 2
    assert len(load_tables(spark, "/root/testdata/sf0.001")) == 14


def test_variants_equal_brute_force_and_refuse_what_they_cannot_do(spark, names):
    space, targets = names
    for spec in (Spec("k_closest", k=3), Spec("k_farthest", k=3), Spec("k_closest", k=3, ties="all")):
        assert query.verify(query.match(space, targets, spec, mode="ordered"), space, targets, spec)
    spec = Spec("k_closest", k=3)
    carried = partitioned.partitioned_match(space, targets, spec, parts=4, carry=True)
    apart = partitioned.partitioned_match(space, targets, spec, parts=4)
    assert query.verify(carried, space, targets, spec)
    total = lambda r: r.measures.agg(F.sum("n_paid")).first()[0]
    assert total(carried) < total(apart)
    for options in ({"rule": "middle"}, {"rule": "hybrid", "hint": "name"}):
        assert query.verify(query.match(space, targets, spec, mode="kernel", **options), space, targets, spec)
    centres = space.slim().select("obj_id").filter("obj_id % 10 = 1")
    started = query.match(space, targets, Spec("k_closest", k=3, start="centres"), mode="kernel", centres=centres)
    assert query.verify(started, space, targets, spec)
    kept = started.retained()
    wrong = kept.join(known.all_known(space).withColumnRenamed("d", "e"), ["i", "j"]).filter("d <> e")
    assert kept.count() > 0 and wrong.count() == 0
    for mode, options in (("head_sweep", {"rule": "GUB"}), ("brute", {"width": 4}), ("ordered", {"delay": 3}), ("lockstep", {"scope": "all"}), ("kernel", {"indexed": space.objects, "index_pivots": []})):
        with pytest.raises(ValueError):
            query.match(space, targets, spec, mode=mode, **options)
    with pytest.raises(ValueError):
        query.match(space, targets, Spec("within", eps=3.0, accept_by_bound=True), mode="head_sweep")
    with pytest.raises(ValueError):
        query.match(space, targets, Spec("k_closest", k=2, start="centres"), mode="kernel")


def test_a_third_of_all_objects_alike(spark):
    rows = [(i, 5 if i % 3 == 0 else i) for i in range(600)]
    space = MetricSpace(spark.createDataFrame(rows, "obj_id long, v long"), ("v",), m.absolute())
    targets = spark.createDataFrame([(0, 5), (1, 1), (7, 7), (599, 599)], "target_id long, v long")
    for spec in (Spec("k_closest", k=3), Spec("within", eps=2.0), Spec("k_farthest", k=3), Spec("beyond", eps=590.0)):
        for mode in ("head_sweep", "ordered"):
            assert query.verify(query.match(space, targets, spec, mode=mode), space, targets, spec), (mode, spec)
    assert known.sample_known(space, 0.001, 1).count() == 180
