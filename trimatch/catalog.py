"""Registered queries of the engine and their DuckDB oracles.

Columns are cast the same way on both sides: ids and whole-number distances BIGINT, real distances rounded to 6 digits. Queries
that run the staged scheme or seeded experiments have no oracle; tests hold them against brute force and the published shapes."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trimatch.functions import metrics as m
from trimatch.functions.bounds_expr import pivot_lower, pivot_upper
from trimatch.functions.sql import within_band
from trimatch.operators import axioms, bounds, folded, joins, known, partitioned, query
from trimatch.operators.kernel import Spec
from trimatch.operators.space import MetricSpace, small
from trimatch.plans import measures as M
from trimatch.plans import workloads as W
from trimatch.plans.storage import Workspace
from trimatch.sources import spaces
from trimatch.sources.spaces import FIXTURES, Fixture

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def register(name: str, fn: Callable[[SparkSession, str], DataFrame], oracle: str | None = None) -> None:
    QUERIES[name] = fn
    if oracle is not None:
        ORACLES[name] = oracle


def _dist(digits: int | None):
    return F.col("dist").cast("bigint").alias("dist") if digits is None else F.round("dist", digits).alias("dist")


def _sql_dist(expr: str, digits: int | None) -> str:
    return f"CAST({expr} AS BIGINT)" if digits is None else f"round(CAST({expr} AS DOUBLE), {digits})"


# ------------------------------------------------------------------------------------------- six queries on each space

#: Physical mode for each space: staged kernels where the set is of a fixed size that one task holds, pivot cells and a sweep elsewhere,
#: counting of what is shared where the space prunes nothing (word sets lie nearly equally far apart: see planner.pruned_share), and blocks by
#: length for long strings, whose edit distances cost too much one by one.
MODES = {"part_names": "kernel", "geo_tree": "kernel", "doc_sets": "shared", "turns": "edits"}
#: Queries of another mode than their space's: the farthest forms are among the longest, which a block of one length tells at once;
#: the closest ones and those within two edits are found by their deletions; urls within ten edits, too many for deletions, are compared in blocks;
#: what a radius reaches on a line lies side by side, and streams out of the tasks that read the objects.
KIND_MODES = {("farthest", "word_forms"): "edits", ("k_farthest", "word_forms"): "edits", ("closest", "word_forms"): "deletions", ("within", "word_forms"): "deletions", ("within", "urls"): "edits", ("within", "event_line"): "line", ("beyond", "order_line"): "line"}
#: Queries over few distinct payloads whose answers are found by class and dealt out to the members.
FOLDED = {("farthest", "line_vec"), ("k_farthest", "line_vec"), ("within", "line_vec")}
#: Spaces whose oracle would not say the same: DuckDB's edit distance counts bytes, and turns hold any character.
NO_ORACLE = {"turns"}


def _spec(kind: str, f: Fixture) -> Spec:
    if kind in ("k_closest", "k_farthest"):
        return Spec(kind, k=f.k)
    return Spec(kind) if kind in ("closest", "farthest") else Spec(kind, eps=f.eps if kind == "within" else f.beyond)


def six(spark: SparkSession, sf_dir: str, space_name: str, kind: str, mode: str | None = None) -> DataFrame:
    f = FIXTURES[space_name]
    space = f.build(spark, sf_dir)
    spec = _spec(kind, f)
    mode = mode or KIND_MODES.get((kind, space_name)) or MODES.get(space_name, "head_sweep")
    # A round of the lockstep mode is a job: few stages one by one, then wide ones.
    options = {"delay": 2, "width": 20} if mode == "lockstep" else {}
    if (kind, space_name) in FOLDED:
        found = folded.answers(space, f.targets(space), spec, query.match, mode=mode, **options)
    else:
        found = query.match(space, f.targets(space), spec, mode=mode, **options).answers
    columns = [F.col("target_id").cast("bigint"), F.col("obj_id").cast("bigint"), _dist(f.digits)]
    return found.select(*columns, *([F.col("rank").cast("bigint").alias("rank")] if spec.ranked else []))


def six_sql(space_name: str, kind: str) -> str:
    f = FIXTURES[space_name]
    spec = _spec(kind, f)
    pairs = f"WITH s AS ({f.sql}), p AS (SELECT CAST(t.obj_id AS BIGINT) AS target_id, CAST(o.obj_id AS BIGINT) AS obj_id, {f.distance} AS dist FROM s t, s o WHERE t.obj_id % {f.every} = 0 AND t.obj_id <> o.obj_id)"
    d = _sql_dist("dist", f.digits)
    if not spec.ranked:
        return f"{pairs} SELECT target_id, obj_id, {d} AS dist FROM p WHERE dist {'<' if spec.near else '>'} {spec.eps}"
    order = "dist" if spec.near else "dist DESC"
    return f"{pairs}, r AS (SELECT *, row_number() OVER (PARTITION BY target_id ORDER BY {order}, obj_id) AS rank FROM p) SELECT target_id, obj_id, {d} AS dist, rank FROM r WHERE rank <= {spec.k}"


for _space in FIXTURES:
    for _kind in ("k_closest", "closest", "within", "k_farthest", "farthest", "beyond"):
        register(f"{_kind}_{_space}", partial(six, space_name=_space, kind=_kind), None if _space in NO_ORACLE else six_sql(_space, _kind))
for _mode in ("brute", "kernel", "lockstep"):
    register(f"k_closest_geo_tree_{_mode}", partial(six, space_name="geo_tree", kind="k_closest", mode=_mode), six_sql("geo_tree", "k_closest"))
register("head_sweep_k_closest", partial(six, space_name="line_vec", kind="k_closest", mode="head_sweep"), six_sql("line_vec", "k_closest"))


def folded_closest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The closest other part by name for every hundredth part, paying once for each distinct name."""
    parts = spark.read.parquet(f"{sf_dir}/part.parquet").select(F.col("p_partkey").alias("obj_id"), F.col("p_name").alias("name"))
    reps, members = MetricSpace(parts, ("name",), m.levenshtein()).folded()
    targets = reps.slim().withColumnRenamed("obj_id", "target_id")
    near = query.match(reps, targets, Spec("closest"), mode="kernel").answers
    asked = members.filter("obj_id % 100 = 0").select(F.col("obj_id").alias("target_id"), F.col("rep").alias("target_rep"))
    return asked.join(near.withColumnRenamed("target_id", "target_rep"), "target_rep").select("target_id", F.col("obj_id").alias("rep"), _dist(None))


register("folded_closest_part_names", folded_closest, """
WITH r AS (SELECT p_name AS name, min(p_partkey) AS rep FROM part GROUP BY p_name),
p AS (SELECT a.rep AS t, b.rep AS o, levenshtein(a.name, b.name) AS dist FROM r a, r b WHERE a.rep <> b.rep),
k AS (SELECT *, row_number() OVER (PARTITION BY t ORDER BY dist, o) AS n FROM p)
SELECT p_partkey AS target_id, o AS rep, CAST(dist AS BIGINT) AS dist FROM part JOIN r ON p_name = name JOIN k ON k.t = r.rep AND n = 1 WHERE p_partkey % 100 = 0""")

# ---------------------------------------------------------------------------------------------------------- bounds maps

#: Pairs of nations whose distance counts as known: about half, chosen by MD5.
_NATION = FIXTURES["geo_tree"]
_HALF = "substr(md5(concat_ws(':', CAST(i AS VARCHAR), CAST(j AS VARCHAR), 'half')), 1, 1) < '8'"
_PAIRS_SQL = f"s AS ({_NATION.sql}), p AS (SELECT t.obj_id AS i, o.obj_id AS j, {_NATION.distance} AS d FROM s t, s o WHERE t.obj_id > o.obj_id)"


def _half(pairs: DataFrame) -> DataFrame:
    return pairs.filter(F.substring(known.pick_key("i", "j", seed="half"), 1, 1) < "8")


def known_sample_nation(spark, sf_dir):
    space = _NATION.build(spark, sf_dir)
    return known.sample_known(space, 0.3, 5).select("i", "j", F.col("d").cast("bigint").alias("d"))


register("known_sample_nation", known_sample_nation, f"WITH {_PAIRS_SQL} SELECT CAST(i AS BIGINT) AS i, CAST(j AS BIGINT) AS j, CAST(d AS BIGINT) AS d FROM p ORDER BY md5(concat_ws(':', CAST(i AS VARCHAR), CAST(j AS VARCHAR), '5')), i, j LIMIT 90")


def seed_bounds_nation(spark, sf_dir):
    space = _NATION.build(spark, sf_dir)
    seeded = bounds.seed_bounds(_half(known.all_known(space)), space.slim())
    return seeded.select("i", "j", F.col("lb").cast("bigint").alias("lb"), F.when(F.col("ub") < 1e300, F.col("ub").cast("bigint")).otherwise(F.lit(-1)).cast("bigint").alias("ub"), "exact")


register("seed_bounds_nation", seed_bounds_nation, f"WITH {_PAIRS_SQL} SELECT CAST(i AS BIGINT) AS i, CAST(j AS BIGINT) AS j, CAST(CASE WHEN {_HALF} THEN d ELSE 0 END AS BIGINT) AS lb, CAST(CASE WHEN {_HALF} THEN d ELSE -1 END AS BIGINT) AS ub, {_HALF} AS exact FROM p")

#: Part names with a sixteenth of their pairs known.
_NAMES = FIXTURES["part_names"]
_FEW = "substr(md5(concat_ws(':', CAST(i AS VARCHAR), CAST(j AS VARCHAR), 'few')), 1, 1) < '2'"


def _few(spark, sf_dir) -> tuple[MetricSpace, DataFrame]:
    space = _NAMES.build(spark, sf_dir)
    return space, known.all_known(space).filter(F.substring(known.pick_key("i", "j", seed="few"), 1, 1) < "2")


def closure(spark, sf_dir, strategy: str, bound: str):
    space, few = _few(spark, sf_dir)
    closed = bounds.close_bounds(few, space.slim().select("obj_id"), strategy=strategy, b=24)
    return closed.filter("ub < double('Infinity')").select("i", "j", F.col(bound).cast("bigint").alias(bound))


_CLOSURE_SQL = f"""
WITH s AS ({_NAMES.sql}), p AS (SELECT t.obj_id AS i, o.obj_id AS j, {_NAMES.distance} AS d FROM s t, s o WHERE t.obj_id > o.obj_id),
k AS (SELECT i, j, d FROM p WHERE {_FEW}), e AS (SELECT i, j, d FROM k UNION ALL SELECT j, i, d FROM k),
u0 AS (SELECT i, j, d AS u FROM e UNION ALL SELECT DISTINCT i, i, 0 FROM e),
""" + ",\n".join(f"u{n + 1} AS (SELECT a.i, b.j, min(a.u + b.u) AS u FROM u{n} a JOIN u{n} b ON a.j = b.i GROUP BY ALL)" for n in range(6))
_UPPER_SQL = f"{_CLOSURE_SQL} SELECT CAST(i AS BIGINT) AS i, CAST(j AS BIGINT) AS j, CAST(u AS BIGINT) AS ub FROM u6 WHERE i > j"
_LOWER_SQL = f"""{_CLOSURE_SQL},
g AS (SELECT u.i, e.j AS b, max(e.d - u.u) AS g FROM e JOIN u6 u ON u.j = e.i GROUP BY ALL),
l AS (SELECT g.i, u.j, max(g.g - u.u) AS l FROM g JOIN u6 u ON u.i = g.b GROUP BY ALL)
SELECT CAST(greatest(i, j) AS BIGINT) AS i, CAST(least(i, j) AS BIGINT) AS j, CAST(greatest(0, max(l)) AS BIGINT) AS lb FROM l WHERE i <> j GROUP BY ALL"""
for _strategy in ("local", "relational", "blocked"):
    register(f"closure_upper_{_strategy}", partial(closure, strategy=_strategy, bound="ub"), _UPPER_SQL)
    register(f"closure_lower_{_strategy}", partial(closure, strategy=_strategy, bound="lb"), _LOWER_SQL)


def coupled(spark, sf_dir):
    space, few = _few(spark, sf_dir)
    return bounds.coupled_map(few, space.slim().select("obj_id"), 16).filter("ub < double('Infinity')").select("i", "j", F.col("ub").cast("bigint").alias("ub"))


register("coupled_map_upper", coupled, _UPPER_SQL)


def through_one(spark, sf_dir):
    space = _NATION.build(spark, sf_dir)
    seeded = bounds.seed_bounds(_half(known.all_known(space)), space.slim())
    return bounds.through(seeded, 0).filter("ub < double('Infinity')").select("i", "j", F.col("lb").cast("bigint").alias("lb"), F.col("ub").cast("bigint").alias("ub"))


register("through_one_object", through_one, f"""
WITH {_PAIRS_SQL}, k AS (SELECT CASE WHEN i = 0 THEN j ELSE i END AS x, d FROM p WHERE (i = 0 OR j = 0) AND {_HALF})
SELECT CAST(a.x AS BIGINT) AS i, CAST(b.x AS BIGINT) AS j, CAST(abs(a.d - b.d) AS BIGINT) AS lb, CAST(a.d + b.d AS BIGINT) AS ub FROM k a JOIN k b ON a.x > b.x""")


def path_enum(spark, sf_dir):
    space = _NATION.build(spark, sf_dir)
    return bounds.enumerate_bounds(_half(known.all_known(space)), 3).select("i", "j", F.col("lb").cast("bigint").alias("lb"), F.col("ub").cast("bigint").alias("ub"))


register("path_bounds_enum", path_enum, f"""
WITH RECURSIVE {_PAIRS_SQL}, k AS (SELECT i, j, d FROM p WHERE {_HALF}), e AS (SELECT i, j, d FROM k UNION ALL SELECT j, i, d FROM k),
w AS (SELECT i, j, [i, j] AS seen, d AS total, d AS top, 1 AS hops FROM e
      UNION ALL SELECT w.i, e.j, list_append(w.seen, e.j), w.total + e.d, greatest(w.top, e.d), w.hops + 1 FROM w JOIN e ON w.j = e.i WHERE NOT list_contains(w.seen, e.j) AND w.hops < 3)
SELECT CAST(i AS BIGINT) AS i, CAST(j AS BIGINT) AS j, CAST(greatest(0, max(2 * top - total)) AS BIGINT) AS lb, CAST(min(total) AS BIGINT) AS ub FROM w WHERE i > j GROUP BY ALL""")

#: Fixed pivots of the part plane.
_PIVOT_IDS = (0, 7, 50, 111)


def _pivoted(spark, sf_dir):
    f = FIXTURES["part_plane"]
    space = f.build(spark, sf_dir)
    pivots = space.slim().filter(F.col("obj_id").isin(list(_PIVOT_IDS))).orderBy("obj_id").collect()

    def bounded(classes: DataFrame, asked: DataFrame) -> DataFrame:
        o = known.pivot_map(space, pivots, classes).select("obj_id", "pd")
        t = known.pivot_map(space, pivots, asked).select("target_id", F.col("pd").alias("t_pd"))
        return o.join(small(t)).select("target_id", "obj_id", pivot_lower("t_pd", "pd").cast("bigint").alias("lb"), pivot_upper("t_pd", "pd").cast("bigint").alias("ub"))

    return folded.every_pair(space, f.targets(space), bounded)


_PIVOT_SQL = f"""
WITH s AS ({FIXTURES['part_plane'].sql}), v AS (SELECT * FROM s WHERE obj_id IN {_PIVOT_IDS}),
pd AS (SELECT o.obj_id AS id, t.obj_id AS v, {FIXTURES['part_plane'].distance} AS d FROM s o, v t),
b AS (SELECT x.id AS target_id, y.id AS obj_id, CAST(max(abs(x.d - y.d)) AS BIGINT) AS lb, CAST(min(x.d + y.d) AS BIGINT) AS ub
      FROM pd x JOIN pd y ON x.v = y.v AND x.id <> y.id AND x.id % 100 = 0 GROUP BY ALL)
"""
register("pivot_bounds_part", _pivoted, f"{_PIVOT_SQL} SELECT * FROM b")
register("pivot_survivors_part", lambda s, d: _pivoted(s, d).filter("lb < 500").groupBy("target_id").agg(F.count("*").alias("survivors")), f"{_PIVOT_SQL} SELECT target_id, count(*) AS survivors FROM b WHERE lb < 500 GROUP BY target_id")


def refresh_fixed(spark, sf_dir):
    """Bounds of one target after paying for three fixed objects over the closed map of part names, target scope."""
    space, few = _few(spark, sf_dir)
    ws = Workspace(spark, "fixed")
    closed = ws.save(bounds.close_bounds(few, space.slim().select("obj_id")), "closed")
    ids = space.slim().select("obj_id").unionByName(spark.createDataFrame([(1000,)], "obj_id long"))
    edges = spark.createDataFrame([(1000, 3, 6.0), (1000, 20, 9.0), (1000, 41, 4.0)], "i long, j long, d double")
    done = bounds.refresh(closed, edges, ids, scope="target", target=1000).filter("i = 1000 and ub < double('Infinity')")
    return done.select(F.col("j").alias("obj_id"), F.col("lb").cast("bigint").alias("lb"), F.col("ub").cast("bigint").alias("ub"))


register("refresh_target_fixed", refresh_fixed, f"""{_CLOSURE_SQL},
g AS (SELECT u.i, e.j AS b, max(e.d - u.u) AS g FROM e JOIN u6 u ON u.j = e.i GROUP BY ALL),
l AS (SELECT g.i, u.j, greatest(0, max(g.g - u.u)) AS l FROM g JOIN u6 u ON u.i = g.b GROUP BY ALL),
f AS (SELECT * FROM (VALUES (3, 6), (20, 9), (41, 4)) AS v(y, w)),
h AS (SELECT u.j AS obj_id, max(greatest(w - u.u, coalesce(l.l, 0) - w, 0)) AS lb, min(w + u.u) AS ub FROM f JOIN u6 u ON u.i = f.y LEFT JOIN l ON l.i = u.i AND l.j = u.j GROUP BY u.j)
SELECT CAST(obj_id AS BIGINT) AS obj_id, CAST(CASE WHEN w IS NOT NULL THEN w ELSE lb END AS BIGINT) AS lb, CAST(CASE WHEN w IS NOT NULL THEN w ELSE ub END AS BIGINT) AS ub FROM h LEFT JOIN f ON y = obj_id""")

# ----------------------------------------------------------------------------------------------------------------- joins

_R = FIXTURES["order_line"]
_BALANCE_SQL = "r AS (SELECT s_suppkey AS r_id, CAST(round(s_acctbal * 100) AS BIGINT) AS a FROM supplier), c AS (SELECT c_custkey AS s_id, CAST(round(c_acctbal * 100) AS BIGINT) AS b FROM customer), p AS (SELECT r_id, s_id, CAST(abs(a - b) AS BIGINT) AS dist FROM r, c)"
_TEXT_SQL = f"r AS (SELECT * FROM (SELECT item_id AS r_id, {spaces._TOKENS} AS tokens FROM benchmark) WHERE len(tokens) > 0), c AS (SELECT * FROM (SELECT doc_id AS s_id, {spaces._TOKENS} AS tokens FROM documents) WHERE len(tokens) > 0), p AS (SELECT r_id, s_id, {spaces._JACCARD} AS dist FROM r t, c o)"


def _balance(spark, sf_dir):
    return spaces.suppliers(spark, sf_dir), spaces.balances(spark, sf_dir)


def _text(spark, sf_dir):
    return spaces.doc_sets(spark, sf_dir, "benchmark", "item_id"), spaces.doc_sets(spark, sf_dir)


SIDES = {"balance": (_balance, _BALANCE_SQL, None), "text": (_text, _TEXT_SQL, 6)}
JOIN_MODES = {"balance": "head_sweep", "text": "shared"}


def joined(spark, sf_dir, sides: str, call: Callable[..., DataFrame], **options) -> DataFrame:
    build, _, digits = SIDES[sides]
    found = call(*build(spark, sf_dir), **options)
    return found.select("r_id", "s_id", _dist(digits), *([F.col("rank").cast("bigint").alias("rank")] if "rank" in found.columns else []))


def _join_sql(sides: str, tail: str) -> str:
    _, sql, digits = SIDES[sides]
    return f"WITH {sql} " + tail.format(d=_sql_dist("dist", digits))


def _top_sql(sides: str, order: str, k: int) -> str:
    return _join_sql(sides, f"SELECT r_id, s_id, {{d}} AS dist FROM p ORDER BY {order}, r_id, s_id LIMIT {k}")


def _per_r_sql(sides: str, order: str, k: int) -> str:
    return _join_sql(sides, f"SELECT r_id, s_id, {{d}} AS dist, rank FROM (SELECT *, row_number() OVER (PARTITION BY r_id ORDER BY {order}, s_id) AS rank FROM p) WHERE rank <= {k}")


register("closest_pair_balance", partial(joined, sides="balance", call=joins.closest_pair), _top_sql("balance", "dist", 1))
register("farthest_pair_balance", partial(joined, sides="balance", call=joins.farthest_pair), _top_sql("balance", "dist DESC", 1))
register("closest_pairs_balance", partial(joined, sides="balance", call=joins.closest_pairs, k=10), _top_sql("balance", "dist", 10))
for _sides in SIDES:
    register(f"knn_join_{_sides}", partial(joined, sides=_sides, call=joins.knn_join, k=3, mode=JOIN_MODES[_sides]), _per_r_sql(_sides, "dist", 3))
    register(f"kfn_join_{_sides}", partial(joined, sides=_sides, call=joins.kfn_join, k=3, mode=JOIN_MODES[_sides]), _per_r_sql(_sides, "dist DESC", 3))
    register(f"best_match_join_{_sides}", partial(joined, sides=_sides, call=joins.best_match_join, mode=JOIN_MODES[_sides]), _per_r_sql(_sides, "dist", 1))
    register(f"worst_match_join_{_sides}", partial(joined, sides=_sides, call=joins.worst_match_join, mode=JOIN_MODES[_sides]), _per_r_sql(_sides, "dist DESC", 1))
register("within_join_balance", partial(joined, sides="balance", call=joins.within_join, eps=500), _join_sql("balance", "SELECT r_id, s_id, {d} AS dist FROM p WHERE dist < 500"))
register("within_join_text", partial(joined, sides="text", call=joins.within_each, eps=0.9, mode="shared"), _join_sql("text", "SELECT r_id, s_id, {d} AS dist FROM p WHERE dist < 0.9"))
register("beyond_join_balance", partial(joined, sides="balance", call=joins.beyond_join, eps=900_000), _join_sql("balance", "SELECT r_id, s_id, {d} AS dist FROM p WHERE dist > 900000"))


def nested(spark, sf_dir, near: bool) -> DataFrame:
    R, S = _balance(spark, sf_dir)
    found = joins.within_join(R, S, 500, nested=True) if near else joins.beyond_join(R, S, 900_000, nested=True)
    return found.select("r_id", F.size("matches").cast("bigint").alias("n"), F.array_join(F.transform("matches", lambda x: x["s_id"].cast("string")), ",").alias("matches"))


_NESTED_SQL = "SELECT r_id, count(*) AS n, string_agg(CAST(s_id AS VARCHAR), ',' ORDER BY dist, s_id) AS matches FROM p WHERE dist {} GROUP BY r_id"
register("good_match_nested", partial(nested, near=True), f"WITH {_BALANCE_SQL} " + _NESTED_SQL.format("< 500"))
register("bad_match_nested", partial(nested, near=False), f"WITH {_BALANCE_SQL} " + _NESTED_SQL.format("> 900000"))
register("self_within_parts", lambda s, d: folded.self_pairs(FIXTURES["part_plane"].build(s, d), partial(joins.self_within, eps=200)).select("r_id", "s_id", _dist(None)), f"WITH s AS ({FIXTURES['part_plane'].sql}), p AS (SELECT t.obj_id AS r_id, o.obj_id AS s_id, {FIXTURES['part_plane'].distance} AS dist FROM s t, s o WHERE t.obj_id < o.obj_id) SELECT r_id, s_id, CAST(dist AS BIGINT) AS dist FROM p WHERE dist < 200")
register("self_closest_pairs_balance", lambda s, d: joins.self_closest_pairs(spaces.balances(s, d), 5).select("r_id", "s_id", _dist(None)), "WITH c AS (SELECT c_custkey AS id, CAST(round(c_acctbal * 100) AS BIGINT) AS b FROM customer) SELECT x.id AS r_id, y.id AS s_id, CAST(abs(x.b - y.b) AS BIGINT) AS dist FROM c x JOIN c y ON x.id < y.id ORDER BY dist, r_id, s_id LIMIT 5")
register("band_join_balance", lambda s, d: within_band(spaces.suppliers(s, d).slim().withColumnRenamed("obj_id", "id"), "cents", 500, spaces.balances(s, d).slim().withColumnRenamed("obj_id", "id")), f"WITH {_BALANCE_SQL} SELECT r_id AS a_id, s_id AS b_id, dist FROM p WHERE dist < 500")
register("brute_force_join_balance", lambda s, d: joins.brute_force_join(*_balance(s, d)).groupBy("r_id").agg(F.sum("dist").cast("bigint").alias("total")), f"WITH {_BALANCE_SQL} SELECT r_id, CAST(sum(dist) AS BIGINT) AS total FROM p GROUP BY r_id")
register("staged_join_scopes", W.w18)
register("staged_join_answers", lambda s, d: W.w18(s, d).select("scope", "r_id", "s_id", _dist(None)), f"""
WITH o AS (SELECT *, row_number() OVER (ORDER BY md5(concat_ws(':', CAST(obj_id AS VARCHAR), 'join'))) AS n FROM ({FIXTURES['part_plane'].sql})),
p AS (SELECT t.obj_id AS r_id, o.obj_id AS s_id, {FIXTURES['part_plane'].distance} AS dist FROM o t, o o WHERE t.n <= 20 AND o.n BETWEEN 21 AND 60), b AS (SELECT * FROM p ORDER BY dist, r_id, s_id LIMIT 1)
SELECT scope, CAST(r_id AS BIGINT) AS r_id, CAST(s_id AS BIGINT) AS s_id, CAST(dist AS BIGINT) AS dist FROM b, (VALUES ('all'), ('target')) AS v(scope)""")

# ------------------------------------------------------------------------------------- partitions, centres, diagnostics


def parts(spark, sf_dir, space_name: str, kind: str, by: str = "hash") -> DataFrame:
    f = FIXTURES[space_name]
    space = f.build(spark, sf_dir)
    spec = _spec(kind, f)
    n = max(2, space.slim().count() // 1000)
    found = partitioned.partitioned_match(space, f.targets(space), spec, parts=n, by=by).answers
    return found.select("target_id", "obj_id", _dist(f.digits), *([F.col("rank").cast("bigint").alias("rank")] if spec.ranked else []))


register("partitioned_k_closest", partial(parts, space_name="part_plane", kind="k_closest"), six_sql("part_plane", "k_closest"))
register("partitioned_within", partial(parts, space_name="part_plane", kind="within", by="pivot"), six_sql("part_plane", "within"))
register("partitioned_k_farthest_orders", partial(parts, space_name="order_line", kind="k_farthest"), six_sql("order_line", "k_farthest"))


def variant(spark, sf_dir, space_name: str, kind: str, spec: dict | None = None, **options) -> DataFrame:
    """A query by a variant of the method, with the answers of the plain one."""
    f = FIXTURES[space_name]
    space = f.build(spark, sf_dir)
    asked = replace(_spec(kind, f), **(spec or {}))
    if asked.start == "centres":
        found = partitioned.cluster_centres(space, space.objects.select("obj_id", F.col("label").alias("cluster_id")))
        options["centres"] = Workspace(spark, "centres").save(found.select("obj_id"), "centres")
    if options.pop("partitioned", False):
        found = folded.answers(space, f.targets(space), asked, partitioned.partitioned_match, **options)
    else:
        found = query.match(space, f.targets(space), asked, **options).answers
    return found.select("target_id", "obj_id", _dist(f.digits), *([F.col("rank").cast("bigint").alias("rank")] if asked.ranked else []))


for _name, _space, _kind, _options in (
    ("ordered_k_closest", "part_plane", "k_closest", {"mode": "ordered"}),
    ("ordered_k_farthest", "part_plane", "k_farthest", {"mode": "ordered"}),
    ("carried_k_closest", "part_plane", "k_closest", {"partitioned": True, "parts": 8, "carry": True}),
    ("carried_k_farthest", "part_plane", "k_farthest", {"partitioned": True, "parts": 8, "carry": True}),
    ("centres_k_closest", "embed_low", "k_closest", {"mode": "kernel", "spec": {"start": "centres"}}),
    ("pick_start_k_closest", "part_names", "k_closest", {"mode": "kernel", "spec": {"start": "pick"}}),
    ("hybrid_k_closest", "part_names", "k_closest", {"mode": "kernel", "rule": "hybrid", "hint": "name"}),
    ("hybrid_k_closest_lockstep", "geo_tree", "k_closest", {"mode": "lockstep", "rule": "hybrid", "hint": "region", "delay": 1, "width": 20}),
    ("midpoint_k_closest_lockstep", "geo_tree", "k_closest", {"mode": "lockstep", "rule": "middle", "delay": 1, "width": 20}),
):
    register(_name, partial(variant, space_name=_space, kind=_kind, **_options), six_sql(_space, _kind))


def lateral_closest(spark, sf_dir):
    """The closest two nations of each nation's region by key, in SQL with a lateral subquery."""
    spark.read.parquet(f"{sf_dir}/nation.parquet").createOrReplaceTempView("_trimatch_nation")
    return spark.sql("""
        SELECT t.n_nationkey AS target_id, x.obj_id, x.dist FROM _trimatch_nation t JOIN LATERAL (
          SELECT o.n_nationkey AS obj_id, CAST(abs(o.n_nationkey - t.n_nationkey) AS BIGINT) AS dist, o.n_regionkey AS region FROM _trimatch_nation o
          WHERE o.n_regionkey = t.n_regionkey AND o.n_nationkey <> t.n_nationkey) x ON x.dist <= 5""")


register("lateral_closest_nations", lateral_closest, "SELECT t.n_nationkey AS target_id, o.n_nationkey AS obj_id, CAST(abs(o.n_nationkey - t.n_nationkey) AS BIGINT) AS dist FROM nation t JOIN nation o ON o.n_regionkey = t.n_regionkey AND o.n_nationkey <> t.n_nationkey WHERE abs(o.n_nationkey - t.n_nationkey) <= 5")


def window_functions(spark, sf_dir):
    """Analytic and ranking windows over each user's events by time."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("cents", spaces.cents("value"))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return e.select(
        "event_id", F.coalesce(F.lag("cents").over(w), F.lit(-1)).cast("bigint").alias("before"), F.coalesce(F.lead("cents").over(w), F.lit(-1)).cast("bigint").alias("after"),
        F.first("cents").over(whole).alias("opening"), F.last("cents").over(whole).alias("closing"), F.coalesce(F.nth_value("cents", 2).over(whole), F.lit(-1)).cast("bigint").alias("second"),
        F.ntile(4).over(w).cast("bigint").alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("share"),
    )


_WHOLE = "(PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"
register("event_windows", window_functions, f"""
WITH e AS (SELECT event_id, user_id, ts, CAST(round(value * 100) AS BIGINT) AS cents FROM events)
SELECT event_id, coalesce(lag(cents) OVER w, -1) AS before, coalesce(lead(cents) OVER w, -1) AS after, first_value(cents) OVER {_WHOLE} AS opening, last_value(cents) OVER {_WHOLE} AS closing,
       coalesce(nth_value(cents, 2) OVER {_WHOLE}, -1) AS second, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS share FROM e WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""")


def json_amounts(spark, sf_dir):
    """The number in each event's JSON properties, summed by kind of event."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("k", F.get_json_object("props", "$.k").cast("bigint"))
    parsed = F.from_json("props", "k bigint")["k"]
    return e.groupBy("event_type").agg(F.sum("k").alias("total"), F.count_if(parsed == F.col("k")).alias("agree"), F.count_distinct("k").alias("kinds"))


register("json_amounts", json_amounts, "SELECT event_type, CAST(sum(CAST(props->>'$.k' AS BIGINT)) AS BIGINT) AS total, count(CAST(props->>'$.k' AS BIGINT)) AS agree, count(DISTINCT CAST(props->>'$.k' AS BIGINT)) AS kinds FROM events GROUP BY event_type")


def stripped_pages(spark, sf_dir):
    """Pages without tags, and the size of their set of four-character shingles (both by expressions)."""
    p = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", F.regexp_replace(F.coalesce("html", F.lit("")), "<[^>]*>", " ").alias("t"))
    n = F.greatest(F.length("t") - 3, F.lit(0))
    shingles = F.when(n > 0, F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), lambda i: F.substring("t", i, 4)))).otherwise(F.array().cast("array<string>"))
    return p.select("page_id", F.length("t").cast("bigint").alias("chars"), F.size(shingles).cast("bigint").alias("shingles"))


register("stripped_pages", stripped_pages, """
WITH p AS (SELECT page_id, regexp_replace(coalesce(html, ''), '<[^>]*>', ' ', 'g') AS t FROM pages)
SELECT page_id, CAST(length(t) AS BIGINT) AS chars, CAST(CASE WHEN length(t) > 3 THEN len(list_distinct(list_transform(range(1, length(t) - 2), lambda i: substr(t, i, 4)))) ELSE 0 END AS BIGINT) AS shingles FROM p""")


def centres(spark, sf_dir):
    space = spaces.embed_low(spark, sf_dir)
    found = partitioned.cluster_centres(space, space.objects.select("obj_id", F.col("label").alias("cluster_id")))
    return found.select(F.col("cluster_id").cast("bigint").alias("cluster_id"), "obj_id", F.round("ecc", 6).alias("ecc"))


register("cluster_centres_labels", centres, """
WITH s AS (SELECT vec_id AS id, label, CAST(embedding AS DOUBLE[])[1:3] AS v FROM embeddings),
e AS (SELECT a.label, a.id, max(list_distance(a.v, b.v)) AS ecc FROM s a JOIN s b ON a.label = b.label GROUP BY ALL)
SELECT CAST(label AS BIGINT) AS cluster_id, id AS obj_id, round(ecc, 6) AS ecc FROM (SELECT *, row_number() OVER (PARTITION BY label ORDER BY ecc, id) AS n FROM e) WHERE n = 1""")


def axiom_violations(spark, sf_dir):
    return axioms.check_axioms(_NAMES.build(spark, sf_dir), 64).select("axiom", F.col("violations").cast("bigint").alias("violations"))


register("axiom_violations", axiom_violations, f"""
WITH s AS ({_NAMES.sql}), d AS (SELECT t.obj_id AS x, o.obj_id AS y, {_NAMES.distance} AS d, t.name = o.name AS same FROM s t, s o)
SELECT 'non-negative' AS axiom, count(*) AS violations FROM d WHERE d < 0
UNION ALL SELECT 'identity', count(*) FROM d WHERE (d = 0) <> same
UNION ALL SELECT 'symmetry', count(*) FROM d a JOIN d b ON a.x = b.y AND a.y = b.x WHERE a.d <> b.d
UNION ALL SELECT 'triangle', count(*) FROM d a JOIN d b ON a.x = b.x JOIN d c ON b.y = c.x AND a.y = c.y WHERE a.d > b.d + c.d""")

#: A score on names for the fit: 12 less the edit distance.
_SCORE = m.Metric("twelve less edits", lambda a, b: F.lit(12) - F.levenshtein(a[0], b[0]), lambda x, ys: 12 - m.levenshtein().numpy(x, ys), True)
register("score_to_distance_fit", lambda s, d: axioms.fitted_constant(_NAMES.build(s, d), _SCORE, 64).select(F.col("c").cast("bigint").alias("c")), f"""
WITH s AS ({_NAMES.sql}), d AS (SELECT t.obj_id AS x, o.obj_id AS y, 12 - {_NAMES.distance} AS s FROM s t, s o WHERE t.obj_id <> o.obj_id)
SELECT CAST(greatest((SELECT max(b.s + c.s - a.s) FROM d a JOIN d b ON a.x = b.x JOIN d c ON b.y = c.x AND a.y = c.y), (SELECT max(s) FROM d)) AS BIGINT) AS c""")
register("neighbourhood_profile", lambda s, d: axioms.neighbourhood_profile(spaces.sequence_forms(s, d), 5).select("obj_id", F.col("neighbours").cast("bigint").alias("neighbours")), f"""
WITH s AS (SELECT * FROM ({FIXTURES['word_forms'].sql}) WHERE obj_id <= {spaces.FORMS + 1}) SELECT CAST(t.obj_id AS BIGINT) AS obj_id, count(o.obj_id) AS neighbours FROM s t LEFT JOIN s o ON t.obj_id <> o.obj_id AND {FIXTURES['word_forms'].distance} < 5 GROUP BY ALL""")


def quantiles(spark, sf_dir):
    f = FIXTURES["part_plane"]
    space = f.build(spark, sf_dir)
    return axioms.distance_quantiles(space, f.targets(space), [0.1, 0.5, 0.9]).select("share", F.round("dist", 3).alias("dist"))


register("distance_quantiles", quantiles, f"""
WITH s AS ({FIXTURES['part_plane'].sql}), p AS (SELECT {FIXTURES['part_plane'].distance} AS dist FROM s t, s o WHERE t.obj_id % 100 = 0 AND t.obj_id <> o.obj_id)
SELECT q AS share, round((SELECT quantile_cont(dist, q) FROM p), 3) AS dist FROM (VALUES (CAST(0.1 AS DOUBLE)), (0.5), (0.9)) AS v(q)""".replace("(SELECT quantile_cont(dist, q) FROM p)", "CASE WHEN q = 0.1 THEN (SELECT quantile_cont(dist, 0.1) FROM p) WHEN q = 0.5 THEN (SELECT quantile_cont(dist, 0.5) FROM p) ELSE (SELECT quantile_cont(dist, 0.9) FROM p) END"))

# ---------------------------------------------------------------------------------------------------------- experiments

register("synth_perfo_by_rule", lambda s, d: M.mean_by(W.rules_on_generated(s), "kind", "rule"))
register("synth_rule_sheet", lambda s, d: M.rule_sheet(W.rules_on_generated(s)))
register("synth_survivors", lambda s, d: W.w7(s))
register("synth_parallel", lambda s, d: M.mean_by(W.w13_w14(s), "width", "delay"))
register("synth_sizes", lambda s, d: M.mean_by(W.w15(s), "size"))
register("synth_ranges", lambda s, d: M.mean_by(W.w16(s), "high", "kind"))
register("synth_densities", lambda s, d: M.mean_by(W.densities_on_parts(s, d), "kind", "density", "prepare"))
register("synth_scopes", lambda s, d: M.mean_by(W.scopes(s), "kind", "scope"))
register("sequence_rules", lambda s, d: M.mean_by(W.w8_w9(s, d), "kind", "rule"))
register("sequence_rules_scored", lambda s, d: M.mean_by(W.w8_w9(s, d, scored=True), "kind", "rule"))
register("sequence_k_sensitivity", lambda s, d: M.mean_by(W.w10(s, d), "space", "k"))
register("clustered_farthest", lambda s, d: M.mean_by(W.w11(s, d), "kind", "rule"))
register("sequence_eps", lambda s, d: M.mean_by(W.w12(s, d), "eps", "kind", "rule"))
register("sequence_parallel", lambda s, d: M.mean_by(W.w13_w14_sequences(s, d), "width", "delay"))
register("centre_first_calls", lambda s, d: W.w19(s, d).groupBy("start").agg(F.round(F.avg("perfo"), 4).alias("perfo"), F.count("*").alias("targets")))
register("strategy_calls", W.w20_blocks)
register("join_kind_calls", W.w18_kinds)
register("maintained_upper", lambda s, d: W.w21(s, d).bounds.filter("ub < double('Infinity')").select("i", "j", F.col("ub").cast("bigint").alias("ub")), _UPPER_SQL)
register("maintained_lower", lambda s, d: W.w21(s, d).bounds.filter("ub < double('Infinity')").select("i", "j", F.col("lb").cast("bigint").alias("lb")), _LOWER_SQL)
register("subdatabase_calls", lambda s, d: W.w20(s, d).groupBy("parts").agg(F.round(F.avg("perfo"), 4).alias("perfo")))


def perfo_cube(spark, sf_dir):
    """PERFO on the part plane over every grouping of rule, kind and density."""
    f = FIXTURES["part_plane"]
    full = f.build(spark, sf_dir)
    space = MetricSpace(full.slim().orderBy(known.pick_key("obj_id", seed="cube")).limit(150), full.payload, full.metric)
    asked = space.slim().orderBy("obj_id").limit(8).select(F.col("obj_id").alias("target_id"))
    return M.rule_cube(M.over_space(space, asked, M.settings([Spec("k_closest", k=3), Spec("within", eps=f.eps), Spec("k_farthest", k=3)], rules=W.RULES, densities=(0.3, 1.0))))


register("perfo_rule_cube", perfo_cube)


#: Parts of a map whose triangles are tried, in the order of their keys.
_MAP_PARTS = 40


def synth_axioms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Triangles that the maps of all parts, 40 keys a map, break: none. The maps' members meet by equi-joins on the map."""
    space = FIXTURES["part_plane"].build(spark, sf_dir)
    rows = space.slim().withColumn("map_id", F.floor(F.col("obj_id") / _MAP_PARTS))
    side = lambda p: rows.select("map_id", *[F.col(c).alias(f"{p}_{c}") for c in ("obj_id", *space.payload)])
    met = side("a").join(side("b"), "map_id").filter("a_obj_id <> b_obj_id").join(side("z"), "map_id").filter("z_obj_id <> a_obj_id and z_obj_id <> b_obj_id")
    bad = met.filter(space.distance("a_", "b_") > space.distance("a_", "z_") + space.distance("z_", "b_"))
    return bad.agg(F.count("*").alias("violations")).crossJoin(rows.agg(F.count_distinct("map_id").alias("maps")))


register("synth_axioms", synth_axioms, f"""
WITH s AS (SELECT *, obj_id // {_MAP_PARTS} AS map_id FROM ({FIXTURES['part_plane'].sql})), gap AS (
 SELECT abs(a.size - b.size) + abs(a.cents - b.cents) AS ab, abs(a.size - z.size) + abs(a.cents - z.cents) AS az, abs(z.size - b.size) + abs(z.cents - b.cents) AS zb
 FROM s a JOIN s b ON a.map_id = b.map_id AND a.obj_id <> b.obj_id JOIN s z ON z.map_id = a.map_id AND z.obj_id <> a.obj_id AND z.obj_id <> b.obj_id)
SELECT (SELECT count(*) FROM gap WHERE ab > az + zb) AS violations, (SELECT count(DISTINCT map_id) FROM s) AS maps""")


# ------------------------------------------------------------------------------------------------------ events over time


def asof_closest(spark, sf_dir):
    """For each purchase, the latest earlier view by the same user (-1: none)."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    order = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = e.withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(order))
    return seen.filter("event_type = 'purchase'").select("event_id", F.coalesce("view_id", F.lit(-1).cast("bigint")).alias("view_id"))


register("asof_closest_event", asof_closest, """
SELECT event_id, coalesce(view_id, -1) AS view_id FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS view_id FROM events)
WHERE event_type = 'purchase'""")


def interval_events(spark, sf_dir):
    """Pairs of one user's events within 300 seconds: an equi-join on user and time bucket, then the exact test."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    span = 300_000_000
    a = e.select("user_id", F.col("event_id").alias("a_id"), F.col("us").alias("a"), F.floor(F.col("us") / span).alias("b"))
    c = e.select("user_id", F.col("event_id").alias("b_id"), F.col("us").alias("c"), F.explode(F.array(F.floor(F.col("us") / span), F.floor(F.col("us") / span) - 1)).alias("b"))
    return a.join(c, ["user_id", "b"]).filter((F.col("c") - F.col("a")).between(0, span) & (F.col("a_id") != F.col("b_id")) & ((F.col("c") > F.col("a")) | (F.col("a_id") < F.col("b_id")))).select("a_id", "b_id")


register("interval_events", interval_events, """
SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id
 AND epoch_us(b.ts) - epoch_us(a.ts) BETWEEN 0 AND 300000000 AND (b.ts > a.ts OR a.event_id < b.event_id)""")


def tumbling_closest(spark, sf_dir):
    """The event closest in value to 50 in each hour."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("hour", F.date_trunc("hour", "ts"))
    best = e.groupBy("hour").agg(F.min(F.struct(F.abs(spaces.cents("value") - 5000).alias("dist"), "event_id")).alias("x"), F.count("*").alias("n"))
    return best.select(F.date_format("hour", "yyyy-MM-dd HH").alias("hour"), F.col("x.event_id").alias("event_id"), F.col("x.dist").alias("dist"), "n")


register("tumbling_closest", tumbling_closest, """
SELECT strftime(h, '%Y-%m-%d %H') AS hour, event_id, dist, n FROM (
 SELECT date_trunc('hour', ts) AS h, event_id, CAST(abs(CAST(round(value * 100) AS BIGINT) - 5000) AS BIGINT) AS dist, count(*) OVER (PARTITION BY date_trunc('hour', ts)) AS n,
        row_number() OVER (PARTITION BY date_trunc('hour', ts) ORDER BY abs(CAST(round(value * 100) AS BIGINT) - 5000), event_id) AS k FROM events) WHERE k = 1""")


def session_counts(spark, sf_dir):
    e = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    rows = e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return rows.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


register("session_counts", session_counts, """
WITH g AS (SELECT user_id, ts, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER w) < 1800000000 THEN 0 ELSE 1 END AS opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, sum(opens) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM g), c AS (SELECT user_id, s, count(*) AS n FROM s GROUP BY ALL)
SELECT user_id, count(*) AS sessions, max(n) AS longest FROM c GROUP BY user_id""")


def stream_equals_batch(spark, sf_dir):
    """Targets arriving as a stream, answered batch by batch against the static set: the same rows as the batch query."""
    from trimatch.streaming.streams import event_stream, stream_match

    f = FIXTURES["event_line"]
    ws = Workspace(spark, "stream")
    targets = event_stream(spark, f"{sf_dir}/events.parquet").filter(F.col("event_id") % f.every == 0).select(F.col("event_id").alias("target_id"), spaces.cents("value").alias("cents"))
    stream_match(targets, f.build(spark, sf_dir), Spec("k_closest", k=f.k), f"{ws.path}/answers", f"{ws.path}/progress")
    return spark.read.parquet(f"{ws.path}/answers").select("target_id", "obj_id", _dist(None), F.col("rank").cast("bigint").alias("rank"))


register("stream_targets_equals_batch", stream_equals_batch, six_sql("event_line", "k_closest"))


def match_objects_sql(spark, sf_dir):
    """The table function in SQL: the closest customer balance to each supplier's, nation by nation."""
    from trimatch.functions.sql import register as register_sql

    register_sql(spark)
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_nationkey").alias("g"), F.col("c_custkey").alias("id"), spaces.cents("c_acctbal").cast("double").alias("value"), F.lit(False).alias("is_target"))
    s = spark.read.parquet(f"{sf_dir}/supplier.parquet").select(F.col("s_nationkey").alias("g"), F.col("s_suppkey").alias("id"), spaces.cents("s_acctbal").cast("double").alias("value"), F.lit(True).alias("is_target"))
    c.unionByName(s).createOrReplaceTempView("_trimatch_rows")
    found = spark.sql("SELECT * FROM match_objects(TABLE(_trimatch_rows) PARTITION BY (g), 'closest', 1D)")
    return found.select("target_id", "obj_id", _dist(None))


register("match_objects_sql", match_objects_sql, """
SELECT target_id, obj_id, dist FROM (
 SELECT s_suppkey AS target_id, c_custkey AS obj_id, CAST(abs(CAST(round(s_acctbal * 100) AS BIGINT) - CAST(round(c_acctbal * 100) AS BIGINT)) AS BIGINT) AS dist,
        row_number() OVER (PARTITION BY s_suppkey ORDER BY abs(CAST(round(s_acctbal * 100) AS BIGINT) - CAST(round(c_acctbal * 100) AS BIGINT)), c_custkey) AS n
 FROM supplier JOIN customer ON s_nationkey = c_nationkey) WHERE n = 1""")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three parts closest to every hundredth part, by the staged scheme over the full map of all parts, with what it paid."""
    f = FIXTURES["part_plane"]
    space = f.build(spark, sf_dir)
    result = query.k_closest(space, f.targets(space), 3, mode="kernel", rule="LLB")
    return result.answers.join(result.measures.select("target_id", "n_paid", "perfo"), "target_id")
