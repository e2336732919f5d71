"""The six queries over a batch of targets, in nine physical modes with the same answers.

brute      pay for every object.
kernel     staged elimination per target in Python tasks, one for each (sub-database, batch of targets); the map is closed there.
lockstep   staged elimination as DataFrame rounds, all targets together.
head_sweep pivot distances and the most promising cells are the paid head, which gives each target a threshold; one wide sweep
           pays for the objects that it leaves (see sweep). The default at scale.
shared     for sets: pay for every object, by counting what it shares with a lot of targets at a time (see shared).
edits      for the edit distance of one string: blocks of objects by length, a column of many tables at a time (see edits).
deletions  near kinds of it at few edits: what meets in the hash of a deletion is paid for (see deletions).
line       within and beyond over one whole number under |a - b|: the order says what a radius reaches, and only that is paid for (see line).
ordered    head_sweep whose sweep goes in waves of cells by their bounds, with the threshold carried from wave to wave.

An option that a mode can't honour is refused.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trimatch.operators import kernel
from trimatch.operators.kernel import RULES, SLACK, Spec
from trimatch.operators.known import canonical, choose_pivots, known_from, mirrored
from trimatch.operators.space import MetricSpace, small
from trimatch.operators.sweep import sweep
from trimatch.plans.storage import Workspace


@dataclass
class MatchResult:
    """answers (target_id, obj_id, dist, rank), trace (target_id, stage, picked, n_live, xi, n_paid) and measures (one row a target).
    trace is None where a mode has no stages."""

    answers: DataFrame
    trace: DataFrame | None
    measures: DataFrame
    #: (target_id, obj_id, dist): what was paid for and can be retained.
    paid: DataFrame | None = None

    def retained(self) -> DataFrame:
        """The paid distances as known pairs (i, j, d), for maps that hold the targets as well."""
        return known_from(self.paid.select(F.col("target_id").alias("i"), F.col("obj_id").alias("j"), F.col("dist").alias("d")))


def ranked(pairs: DataFrame, spec: Spec, owner: str = "target_id", item: str = "obj_id") -> DataFrame:
    """The answers among paid pairs (owner, item, dist): top k with ranks, or those that eps admits with a null rank."""
    if not spec.ranked:
        near = F.col("dist") <= spec.eps if spec.inclusive else F.col("dist") < spec.eps
        far = F.col("dist") >= spec.eps if spec.inclusive else F.col("dist") > spec.eps
        return pairs.filter(near if spec.near else far).select(owner, item, "dist", F.lit(None).cast("int").alias("rank"))
    by = F.col("dist") if spec.near else F.col("dist").desc()
    order = Window.partitionBy(owner).orderBy(by, item)
    if spec.ties == "all":
        tied = pairs.withColumn("_r", F.rank().over(Window.partitionBy(owner).orderBy(by))).filter(F.col("_r") <= spec.k)
        return tied.withColumn("rank", F.row_number().over(order)).select(owner, item, "dist", "rank")
    return pairs.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= spec.k).select(owner, item, "dist", "rank")


def _pairs(space: MetricSpace, targets: DataFrame, spec: Spec) -> DataFrame:
    """Every (target, object) pair with both payloads; the targets are broadcast after their rows are counted."""
    t, o = space.asked(targets, "t_"), space.renamed("o_", "obj_id")
    apart = F.col("target_id") != F.col("obj_id") if spec.exclude_self else F.lit(True)
    return o.join(small(t), apart)


def brute_force(space: MetricSpace, targets: DataFrame, spec: Spec) -> DataFrame:
    """Answers after paying for every pair: the baseline, and the reference for tests."""
    pairs = _pairs(space, targets, spec)
    return ranked(pairs.select("target_id", "obj_id", space.distance("t_", "o_").cast("double").alias("dist")), spec)


def _measures(targets: DataFrame, paid: DataFrame, n: int, spec: Spec) -> DataFrame:
    counted = paid.groupBy("target_id").agg(F.count("*").alias("n_paid"))
    size = F.lit(n)
    out = targets.select(F.col("target_id").cast("long")).join(counted, "target_id", "left").withColumn("n_paid", F.coalesce("n_paid", F.lit(0)))
    return out.select("target_id", size.cast("long").alias("n"), "n_paid", (F.lit(100.0) * F.col("n_paid") / F.greatest(size, F.lit(1))).alias("perfo"))


# ---------------------------------------------------------------------------------------------------------------- kernel

OUT = (
    "tag string, target_id long, obj_id long, dist double, rank int, stage int, picked int, n_live long, xi double, n_paid long, n long, time_units int, "
    "work_slots long, pair_updates long"
)


def _rows(tag: str, target: int, **columns) -> pd.DataFrame:
    return pd.DataFrame(columns).assign(tag=tag, target_id=target)


def _kernel_group(space_payload, numeric, spec: Spec, options: dict, mine: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
    """One sub-database: objects and targets (tagged rows) and its known pairs."""
    from trimatch.operators.bounds import MAX_LOCAL

    objects = mine[mine["is_object"]].sort_values("obj_id").reset_index(drop=True)
    targets = mine[~mine["is_object"]].sort_values("obj_id")
    ids = objects["obj_id"].to_numpy(np.int64)
    n = len(ids)
    if n > MAX_LOCAL:
        raise ValueError(f"a sub-database of {n} objects: use more parts")
    payload = [list(objects[c]) for c in space_payload]
    own = lambda row: [row[c] for c in space_payload]
    if options["full"]:
        d = np.array([numeric([p[i] for p in payload], payload) for i in range(n)]).reshape(n, n)
        lb, ub = d, d.copy()
    else:
        lb, ub = kernel.seed_dense(n, np.searchsorted(ids, known["i"]), np.searchsorted(ids, known["j"]), known["d"].to_numpy(float))
        if options["prepare"] == "closure":
            kernel.close_dense(lb, ub)
    columns = [c.split()[0] for c in OUT.split(", ")]
    out = []
    estimate = None if options["hint"] is None else lambda v: len(v) if isinstance(v, str) else float(v)
    for row in targets.to_dict("records"):
        t, one = int(row["obj_id"]), own(row)
        keep = np.flatnonzero(ids != t) if spec.exclude_self else np.arange(n)
        chosen = row["first"] if row["first"] is not None and len(row["first"]) else ()
        first = np.flatnonzero(np.isin(ids[keep], np.asarray(list(chosen), np.int64))).tolist()
        hint = None if estimate is None else np.array([estimate(objects[options["hint"]][i]) - estimate(row[options["hint"]]) for i in keep], float)
        bound = None if pd.isna(row["bound"]) else float(row["bound"])
        whole = len(keep) == n  # no copy of the map is needed
        sub = (slice(None), slice(None)) if whole else np.ix_(keep, keep)
        held = payload if whole else [[p[i] for i in keep] for p in payload]
        run = kernel.run_query(
            lambda at, one=one, held=held: np.asarray(numeric(one, [[p[i] for i in at] for p in held]), float),
            lb[sub], ub[sub], ids[keep], spec, rule=options["rule"], scope=options["scope"], width=options["width"], delay=options["delay"], seed=options["seed"],
            first=first, hint=hint, bound=bound,
        )
        out.append(_rows("a", t, obj_id=[a for a, _ in run.answers], dist=[d for _, d in run.answers], rank=range(1, len(run.answers) + 1) if spec.ranked else [None] * len(run.answers)))
        trace = np.array([(s, p, live, xi, paid) for s, p, live, xi, paid in run.trace], float)
        out.append(_rows("t", t, stage=trace[:, 0].astype(int), picked=trace[:, 1].astype(int), n_live=trace[:, 2].astype(int), xi=trace[:, 3], n_paid=trace[:, 4].astype(int)))
        out.append(_rows("m", t, n=[len(keep)], n_paid=[run.paid], time_units=[len(run.trace) - 1], work_slots=[run.work_slots], pair_updates=[run.pair_updates]))
        out.append(_rows("p", t, obj_id=ids[keep][run.order], dist=run.dists))
    if not out:
        return pd.DataFrame({c: [] for c in columns}, dtype=object)
    return pd.concat(out, ignore_index=True).reindex(columns=columns)


def _kernel(space: MetricSpace, targets: DataFrame, spec: Spec, known, options: dict, parts: DataFrame | None) -> MatchResult:
    """parts: (obj_id, subdb_id) splits the objects; each sub-database answers every target, and answers are merged."""
    ws = Workspace(targets.sparkSession, "match")
    slim = space.slim()
    split = slim.withColumn("subdb_id", F.lit(0)) if parts is None else slim.join(parts, "obj_id")
    subdbs = split.select("subdb_id").distinct()
    asked = space.asked(targets)
    if options["first"] is not None:
        chosen = options["first"].groupBy("target_id").agg(F.collect_list("obj_id").alias("first"))
        asked = asked.join(chosen, "target_id", "left")
    else:
        asked = asked.withColumn("first", F.lit(None).cast("array<long>"))
    if options["bound"] is not None:
        asked = asked.join(options["bound"].select("target_id", "bound"), "target_id", "left")
    else:
        asked = asked.withColumn("bound", F.lit(None).cast("double"))
    asked = asked.withColumnRenamed("target_id", "obj_id").join(small(subdbs))
    asked = asked.withColumn("batch", F.pmod(F.xxhash64("obj_id"), F.lit(options["batches"])))
    batches = targets.sparkSession.range(options["batches"]).select(F.col("id").alias("batch"))
    objects = split.crossJoin(F.broadcast(batches))
    mine = objects.withColumn("is_object", F.lit(True)).unionByName(asked.withColumn("is_object", F.lit(False)), allowMissingColumns=True)
    options = options | {"full": known is None}
    if known is None:
        pairs = targets.sparkSession.createDataFrame([], "subdb_id int, batch long, i long, j long, d double")
    else:
        inside = canonical(known).join(split.select(F.col("obj_id").alias("i"), "subdb_id"), "i").join(split.select(F.col("obj_id").alias("j"), F.col("subdb_id").alias("_s")), "j")
        pairs = inside.filter("subdb_id = _s").drop("_s").crossJoin(F.broadcast(batches))
    payload, numeric = space.payload, space.metric.numpy
    plain = {k: v for k, v in options.items() if not isinstance(v, DataFrame)}  # frames stay on the driver

    def run(mine: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        return _kernel_group(payload, numeric, spec, plain, mine, known)

    # Both sides come from the same split: the keys of one get names of their own.
    pairs = pairs.select(F.col("subdb_id").alias("_subdb"), F.col("batch").alias("_batch"), "i", "j", "d")
    rows = ws.save(mine.groupBy("subdb_id", "batch").cogroup(pairs.groupBy("_subdb", "_batch")).applyInPandas(run, OUT), "runs")
    answers = rows.filter("tag = 'a'").select("target_id", "obj_id", "dist", "rank")
    if parts is not None and spec.ranked:
        answers = ranked(answers.drop("rank"), spec)
    sums = [F.sum(c).alias(c) for c in ("n", "n_paid")] + [F.max("time_units").alias("time_units"), F.sum("work_slots").alias("work_slots"), F.sum("pair_updates").alias("pair_updates")]
    measures = rows.filter("tag = 'm'").groupBy("target_id").agg(*sums)
    measures = measures.withColumn("perfo", 100.0 * F.col("n_paid") / F.greatest("n", F.lit(1)))
    trace = rows.filter("tag = 't'").select("target_id", "stage", "picked", "n_live", "xi", "n_paid")
    return MatchResult(answers, trace, measures, rows.filter("tag = 'p'").select("target_id", "obj_id", "dist"))


# -------------------------------------------------------------------------------------------------------------- lockstep

def _order(rule: str, spec: Spec, stage: int, seed: int):
    if rule == "auto":
        rule = "LLB" if spec.near else "GUB"
    lb, ub = F.col("lb"), F.col("ub")
    dice = F.md5(F.concat_ws(":", F.lit(str(seed)), "target_id", F.lit(str(stage)), "obj_id"))
    return {"LLB": [lb, ub], "GLB": [lb.desc(), ub], "LUB": [ub, lb.desc()], "GUB": [ub.desc(), lb.desc()], "random": [dice], "middle": [lb + F.least(ub, F.lit(1e300))], "hybrid": [lb, F.col("hint")]}[rule] + [F.col("obj_id")]


def _lockstep(space: MetricSpace, targets: DataFrame, spec: Spec, bounds: DataFrame, options: dict) -> MatchResult:
    """bounds: a closed map (i, j, lb, ub). Every round is a written table; the driver sees counts."""
    ws = Workspace(targets.sparkSession, "lockstep")
    both = mirrored(bounds.select("i", "j", "lb", "ub"))
    both = ws.save(both.select(F.col("i").alias("y"), F.col("j").alias("obj_id"), F.col("lb").alias("mlb"), F.col("ub").alias("mub")), "map")
    objects, t = space.renamed("o_", "obj_id"), space.asked(targets, "t_")
    inf = float("inf")
    hint = F.lit(0.0)
    if options["hint"] is not None:
        value = F.length if dict(space.slim().dtypes)[options["hint"]] == "string" else F.col
        hint = F.abs(value(f"t_{options['hint']}") - value(f"o_{options['hint']}")).cast("double")
    state = _pairs(space, targets, spec).select("target_id", "obj_id", F.lit(0.0).alias("lb"), F.lit(inf).alias("ub"), F.lit(None).cast("double").alias("dist"), F.lit(True).alias("live"), hint.alias("hint"))
    if options["first"] is not None:
        state = state.join(options["first"].select("target_id", "obj_id", F.lit(True).alias("first")), ["target_id", "obj_id"], "left")
    else:
        state = state.withColumn("first", F.lit(None).cast("boolean"))
    state = ws.save(state, "state-0")
    n = space.slim().count()
    traces, stage = [], 0 if spec.ranked else 1
    while True:
        if stage == 0:
            p, order = spec.k, _order("random", spec, 0, options["seed"]) if spec.start == "random" else [F.col("first").isNull(), F.col("obj_id")]
        else:
            p, order = (1 if stage <= options["delay"] else options["width"]), _order(options["rule"], spec, stage, options["seed"])
        picks = state.filter("live").withColumn("_k", F.row_number().over(Window.partitionBy("target_id").orderBy(*order))).filter(F.col("_k") <= p).select("target_id", "obj_id")
        paid = picks.join(objects, "obj_id").join(small(t), "target_id").select("target_id", "obj_id", space.distance("t_", "o_").cast("double").alias("w"))
        paid = ws.save(paid, f"paid-{stage}")
        hits = paid.select("target_id", F.col("obj_id").alias("y"), "w").join(both, "y")
        tight = hits.groupBy("target_id", "obj_id").agg(F.max(F.greatest(F.col("w") - F.col("mub"), F.col("mlb") - F.col("w"))).alias("low"), F.min(F.col("w") + F.col("mub")).alias("high"))
        new = state.join(tight, ["target_id", "obj_id"], "left").join(paid, ["target_id", "obj_id"], "left")
        dist = F.coalesce("dist", "w")
        new = new.select(
            "target_id", "obj_id", F.coalesce(F.col("dist"), F.col("w"), F.greatest("lb", "low")).alias("lb"), F.coalesce(F.col("dist"), F.col("w"), F.least("ub", "high")).alias("ub"),
            dist.alias("dist"), (F.col("live") & F.col("w").isNull()).alias("live"), "hint", "first",
        )
        if spec.ranked:
            top = new.filter("dist is not null").withColumn("_k", F.row_number().over(Window.partitionBy("target_id").orderBy(F.col("dist") if spec.near else F.col("dist").desc(), "obj_id")))
            xi = top.filter(F.col("_k") == spec.k).select("target_id", F.col("dist").alias("xi"))
            new = new.join(xi, "target_id", "left")
        else:
            new = new.withColumn("xi", F.lit(float(spec.eps)))
        slack = F.greatest(F.lit(1.0), F.abs("xi")) * SLACK
        loose = spec.ties != "any" if spec.ranked else spec.inclusive
        if spec.near:
            alive = F.col("lb") <= F.col("xi") + slack if loose else F.col("lb") < F.col("xi")
        else:
            alive = F.col("ub") >= F.col("xi") - slack if loose else F.col("ub") > F.col("xi")
        new = new.withColumn("live", F.col("live") & F.coalesce(alive, F.lit(True)))
        done = ws.save(new, f"state-{stage + 1}")
        traces.append(done.groupBy("target_id").agg(F.lit(stage).alias("stage"), F.count_if("live").alias("n_live"), F.max("xi").alias("xi"), F.count("dist").alias("n_paid")))
        state = done.drop("xi")
        stage += 1
        if not state.filter("live").limit(1).count():
            break
    trace = traces[0]
    for other in traces[1:]:
        trace = trace.unionByName(other)
    paid = state.filter("dist is not null")
    measures = _measures(targets, paid, n, spec)
    paid = paid.select("target_id", "obj_id", "dist")
    return MatchResult(ranked(paid, spec), trace, measures, paid)


# ------------------------------------------------------------------------------------------------------------ head_sweep


def swept(space: MetricSpace, targets: DataFrame, spec: Spec, *, pivots: list | None = None, count: int = 8, indexed: DataFrame | None = None) -> DataFrame:
    """Paid pairs (target_id, obj_id, dist) that hold every answer: see sweep."""
    return sweep(space, targets, spec, pivots=pivots, count=count, indexed=indexed).pairs


def _head_sweep(space: MetricSpace, targets: DataFrame, spec: Spec, options: dict, waves: bool) -> MatchResult:
    pivots = options["index_pivots"] if options["indexed"] is not None else choose_pivots(space, options["pivots"])
    done = sweep(space, targets, spec, pivots=pivots, indexed=options["indexed"], waves=waves)
    out = targets.select(F.col("target_id").cast("long").alias("target_id")).join(done.paid, "target_id", "left")
    n = F.lit(space.slim().count()).cast("long")
    # Distances to the pivots are paid for as well.
    out = out.select("target_id", n.alias("n"), (F.coalesce("n_paid", F.lit(0)) + len(pivots)).cast("long").alias("n_paid"))
    return MatchResult(ranked(done.pairs, spec), None, out.withColumn("perfo", 100.0 * F.col("n_paid") / F.greatest("n", F.lit(1))), done.pairs)


def match(
    space: MetricSpace,
    targets: DataFrame,
    spec: Spec,
    *,
    mode: str = "auto",
    known: DataFrame | None = None,
    rule: str = "auto",
    scope: str = "target",
    width: int = 1,
    delay: int = 0,
    prepare: str = "closure",
    seed: int = 0,
    batches: int = 1,
    pivots: int = 8,
    parts: DataFrame | None = None,
    indexed: DataFrame | None = None,
    index_pivots: list | None = None,
    first: DataFrame | None = None,
    centres: DataFrame | None = None,
    hint: str | None = None,
    bound: DataFrame | None = None,
) -> MatchResult:
    """Answer `spec` for every target (target_id, payload...). A target that is an object of the space is not its own answer
    unless spec.exclude_self is False. known: distances (i, j, d); all of them if None (kernel and lockstep).

    first: (target_id, obj_id) to pay for in the start step; spec.start "centres" takes the nearest of `centres` (obj_id). hint: the
    payload column that the rule "hybrid" estimates by (its value, or a string's length). bound: (target_id, bound), thresholds known
    beforehand (kernel). indexed, index_pivots: what sources.write_index wrote and returned (head_sweep, ordered).

    An empty space gives no answers; k beyond the number of objects gives them all. kernel: without known and parts, objects that
    one task can't hold are split into sub-databases by hash."""
    if rule not in RULES:
        raise ValueError(f"rule must be one of {RULES}")
    if mode not in MODES:
        raise ValueError(f"mode must be one of {MODES}")
    if (rule == "hybrid") != (hint is not None):
        raise ValueError("the rule hybrid and a hint go together")
    if (indexed is None) != (index_pivots is None):
        raise ValueError("an index comes with its pivots")
    if (spec.start == "centres") != (centres is not None or first is not None):
        raise ValueError("the start from centres needs centres or first, and only it takes them")
    given = {
        "known": known is not None, "rule": rule != "auto", "scope": scope != "target", "width": width != 1, "delay": delay != 0, "prepare": prepare != "closure", "batches": batches != 1,
        "parts": parts is not None, "indexed": indexed is not None, "start": spec.start != "first", "bound": bound is not None, "accept_by_bound": spec.accept_by_bound,
    }
    if mode == "auto":
        from trimatch.plans.planner import plan_match

        staged = [k for k, v in given.items() if v and k != "indexed"]
        mode = "kernel" if staged else plan_match(space, targets, spec)["mode"] if indexed is None else "head_sweep"
    refused = [k for k, v in given.items() if v and k not in HONOURED[mode]]
    if mode == "lockstep" and spec.start == "pick":
        refused.append("start='pick'")
    if refused:
        raise ValueError(f"mode {mode} can't honour {', '.join(refused)}")
    if centres is not None and first is None:
        from trimatch.operators.partitioned import centre_first

        first = centre_first(space, centres, targets, spec.k)
    options = {
        "rule": rule, "scope": scope, "width": width, "delay": delay, "prepare": prepare, "seed": seed, "batches": batches, "pivots": pivots, "indexed": indexed, "index_pivots": index_pivots,
        "first": first, "hint": hint, "bound": bound,
    }
    if mode == "brute":
        paid = _pairs(space, targets, spec).select("target_id", "obj_id", space.distance("t_", "o_").cast("double").alias("dist"))
        return MatchResult(ranked(paid, spec), None, _measures(targets, paid, space.slim().count(), spec), paid)
    if mode == "shared":
        from trimatch.operators.shared import shared_pairs

        found = shared_pairs(space, targets, spec)
        n = space.slim().count()
        own = space.slim().select(F.col("obj_id").alias("target_id"), F.lit(1).alias("own"))
        paid = targets.select(F.col("target_id").cast("long")).join(own, "target_id", "left").select("target_id", F.lit(n).cast("long").alias("n"), (n - (F.coalesce("own", F.lit(0)) if spec.exclude_self else F.lit(0))).cast("long").alias("n_paid"))
        return MatchResult(ranked(found, spec), None, paid.withColumn("perfo", 100.0 * F.col("n_paid") / F.greatest("n", F.lit(1))), found)
    if mode in ("edits", "deletions"):
        from trimatch.operators.deletions import deletion_pairs
        from trimatch.operators.edits import edit_pairs

        found, counted = (edit_pairs if mode == "edits" else deletion_pairs)(space, targets, spec)
        paid = targets.select(F.col("target_id").cast("long")).join(counted, "target_id", "left").select("target_id", F.lit(space.slim().count()).cast("long").alias("n"), F.coalesce("n_paid", F.lit(0)).cast("long").alias("n_paid"))
        return MatchResult(ranked(found, spec), None, paid.withColumn("perfo", 100.0 * F.col("n_paid") / F.greatest("n", F.lit(1))), found)
    if mode == "line":
        from trimatch.operators.line import line_pairs

        found = line_pairs(space, targets, spec)
        return MatchResult(ranked(found, spec), None, _measures(targets, found, space.slim().count(), spec), found)
    if mode == "kernel":
        if parts is None and known is None:
            from trimatch.operators.partitioned import assign, parts_for

            needed = parts_for(space.slim().count())  # one task holds no larger map
            parts = None if needed == 1 else Workspace(targets.sparkSession, "split").save(assign(space, needed), "parts")
        return _kernel(space, targets, spec, known, options, parts)
    if mode == "lockstep":
        from trimatch.operators.bounds import close_bounds
        from trimatch.operators.known import all_known

        pairs = all_known(space) if known is None else known
        closed = close_bounds(pairs, space.slim().select("obj_id")) if prepare == "closure" else canonical(pairs).select("i", "j", F.col("d").alias("lb"), F.col("d").alias("ub"))
        return _lockstep(space, targets, spec, closed, options)
    return _head_sweep(space, targets, spec, options, mode == "ordered")


MODES = ("auto", "brute", "shared", "edits", "deletions", "line", "kernel", "lockstep", "head_sweep", "ordered")
#: The options beside spec that each mode honours.
HONOURED = {
    "brute": (), "shared": (), "edits": (), "deletions": (), "line": (), "head_sweep": ("indexed",), "ordered": ("indexed",), "lockstep": ("known", "rule", "width", "delay", "prepare", "start"),
    "kernel": ("known", "rule", "scope", "width", "delay", "prepare", "batches", "parts", "start", "bound", "accept_by_bound"),
}


def k_closest(space, targets, k, **options) -> MatchResult:
    return match(space, targets, Spec("k_closest", k=k), **options)


def closest(space, targets, **options) -> MatchResult:
    return match(space, targets, Spec("closest"), **options)


def within(space, targets, eps, inclusive=False, **options) -> MatchResult:
    return match(space, targets, Spec("within", eps=eps, inclusive=inclusive), **options)


def k_farthest(space, targets, k, **options) -> MatchResult:
    return match(space, targets, Spec("k_farthest", k=k), **options)


def farthest(space, targets, **options) -> MatchResult:
    return match(space, targets, Spec("farthest"), **options)


def beyond(space, targets, eps, inclusive=False, **options) -> MatchResult:
    return match(space, targets, Spec("beyond", eps=eps, inclusive=inclusive), **options)


def verify(result: MatchResult | DataFrame, space: MetricSpace, targets: DataFrame, spec: Spec) -> bool:
    """Whether answers equal brute force, by id (distances to 9 digits)."""
    answers = result.answers if isinstance(result, MatchResult) else result
    cut = lambda df: df.select("target_id", "obj_id", F.round("dist", 9).alias("dist"), "rank")
    brute = cut(brute_force(space, targets, spec))
    return not cut(answers).exceptAll(brute).limit(1).count() and not brute.exceptAll(cut(answers)).limit(1).count()
