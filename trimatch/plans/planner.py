"""Which physical mode and which closure, and what they will cost."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from trimatch.operators.space import BROADCAST_ROWS

#: Objects that one task closes densely, and that a tiled map takes at most.
LOCAL_OBJECTS, TILED_OBJECTS = 3000, 60_000
#: Pairs below which paying for all of them with a native metric beats any elimination.
CHEAP_PAIRS = 200_000
#: A sweep that rules out a smaller share costs more than it saves.
LEAST_PRUNED = 0.05


def choose_closure(n: int) -> str:
    """local, blocked, or split (sub-databases instead of one map)."""
    return "local" if n <= LOCAL_OBJECTS else "blocked" if n <= TILED_OBJECTS else "split"


def pruned_share(space, targets: DataFrame, spec, pivots: int = 8, sample_targets: int = 16, sample_objects: int = 256) -> float:
    """The share of the objects that pivot bounds rule out for the query, told from a sample of targets and objects (on the driver:
    their number is fixed). The threshold of a ranked kind is the sample's quantile at k / n."""
    from trimatch.operators.known import choose_pivots, pick_key

    objects = choose_pivots(space, min(64, pivots)) and space.slim().orderBy(pick_key("obj_id", seed="plan"), "obj_id").limit(sample_objects).collect()
    asked = space.asked(targets).orderBy(pick_key("target_id", seed="plan")).limit(sample_targets).collect()
    if not objects or not asked:
        return 0.0
    numeric, columns = space.metric.numpy, lambda rows: [[r[i + 1] for r in rows] for i in range(len(space.payload))]
    own = columns(choose_pivots(space, min(64, pivots)))
    pd = np.array([numeric(list(o[1:]), own) for o in objects], float)
    gone = []
    for t in asked:
        d, tp = np.asarray(numeric(list(t[1:]), columns(objects)), float), np.asarray(numeric(list(t[1:]), own), float)
        low, high = np.abs(pd - tp).max(1), (pd + tp).min(1)
        if spec.ranked:
            at = min(len(d), max(1, round(spec.k * len(d) / max(1, space.slim().count()))))
            xi = np.sort(d)[at - 1] if spec.near else np.sort(d)[-at]
        else:
            xi = spec.eps
        gone.append(np.mean(low > xi) if spec.near else np.mean(high < xi))
    return float(np.mean(gone))


def plan_match(space, targets: DataFrame, spec, costly: bool = False) -> dict:
    """The mode for a query: brute for few pairs of a cheap metric or where bounds rule out next to nothing, kernel for a costly metric
    on a set that one task holds, head_sweep otherwise."""
    n, t = space.slim().count(), targets.count()
    pruned = None
    if costly and n <= LOCAL_OBJECTS:
        mode, why = "kernel", "each call is costly and one task holds the map"
    elif not costly and n * t <= CHEAP_PAIRS:
        mode, why = "brute", "a native metric over few pairs"
    else:
        pruned = pruned_share(space, targets, spec)
        if not costly and pruned < LEAST_PRUNED and t <= BROADCAST_ROWS:
            mode, why = "brute", "bounds rule out next to nothing"
        else:
            mode, why = "head_sweep", "pivot bounds, then one wide sweep"
    return {"mode": mode, "why": why, "n": n, "targets": t, "brute_calls": n * t, "closure": choose_closure(n), "pruned_share": pruned}


def explain_match(space, targets: DataFrame, spec, costly: bool = False) -> str:
    """The plan in words, and Spark's own plan of the chosen mode where it is one."""
    from trimatch.operators.query import brute_force, ranked, swept

    plan = plan_match(space, targets, spec, costly)
    lines = [f"{k}: {v}" for k, v in plan.items()]
    if plan["mode"] != "kernel":
        df = brute_force(space, targets, spec) if plan["mode"] == "brute" else ranked(swept(space, targets, spec), spec)
        lines.append(df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted")))
    return "\n".join(lines)
