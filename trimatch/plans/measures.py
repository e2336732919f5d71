"""Cost and accuracy measures, and the comparisons of the experiments."""

from __future__ import annotations

from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trimatch.operators import kernel
from trimatch.operators.kernel import Spec
from trimatch.sources.synth import synth_map


def perfo(n_computed: float, size: int) -> float:
    """Calls as a percentage of brute force."""
    return 100.0 * n_computed / size


def ideal_time(calls: float, p: int) -> float:
    return calls / p


def time_units(run: kernel.Run) -> int:
    """Stages after the start step: one unit each, however many are paid together."""
    return len(run.trace) - 1


def start_time(k: int, p: int) -> int:
    """Units of the start step, reported apart: ceil(k / p)."""
    return -(-k // p)


def work(run: kernel.Run, kind: str = "slots") -> int:
    """slots: processors times stages, idle ones counted; calls: objects paid."""
    return {"slots": run.work_slots, "calls": run.paid}[kind]


def extra_calls(run: kernel.Run, serial: kernel.Run) -> int:
    """Useless work: what a wider run pays beyond the serial one."""
    return run.paid - serial.paid


def speed_up(serial: kernel.Run, run: kernel.Run) -> float:
    return time_units(serial) / max(1, time_units(run))


def forced_calls(d: np.ndarray, spec: Spec) -> int:
    """The least any method pays: the answers themselves."""
    return min(spec.k, len(d)) if spec.ranked else int(spec.is_answer(d).sum())


def survivors_by_stage(trace: DataFrame, stages: list[int]) -> DataFrame:
    """Mean live candidates after each stage; a query that ended counts as none left."""
    targets = trace.select("target_id").distinct()
    grid = targets.crossJoin(trace.sparkSession.createDataFrame([(s,) for s in stages], "stage int"))
    return grid.join(trace.select("target_id", "stage", "n_live"), ["target_id", "stage"], "left").groupBy("stage").agg(F.avg(F.coalesce("n_live", F.lit(0))).alias("mean_live"))


MEASURES = (
    "map_id long, kind string, rule string, density double, scope string, prepare string, width int, delay int, size int, n_paid long, perfo double, time_units int, "
    "work_slots long, work_calls long, pair_updates long, survivors array<int>"
)
#: Stages at which survivors are reported.
STAGES = (0, 1, 2, 5, 7, 10, 20, 40, 80)


def _one(d: np.ndarray, t: int, setting: dict, known: np.ndarray | None) -> kernel.Run:
    rest = np.array([x for x in range(len(d)) if x != t])
    sub, row = d[np.ix_(rest, rest)], d[t, rest]
    lb, ub = sub, sub
    if known is not None:
        i, j = np.nonzero(np.tril(known, -1))
        lb, ub = kernel.seed_dense(len(rest), i, j, sub[i, j])
        if setting["prepare"] == "closure":
            kernel.close_dense(lb, ub)
    spec = setting["spec"]
    return kernel.run_query(lambda at: row[at], lb, ub, rest, spec, rule=setting["rule"], scope=setting["scope"], width=setting["width"], delay=setting["delay"], seed=setting["seed"])


def sampled(n: int, density: float, seed: int) -> np.ndarray | None:
    """A random share of the pairs as a mask; None for all of them."""
    if density >= 1:
        return None
    i, j = np.tril_indices(n, -1)
    at = np.random.default_rng([seed, 77]).permutation(len(i))[: int(np.ceil(density * len(i)))]
    mask = np.zeros((n, n), bool)
    mask[i[at], j[at]] = True
    return mask


def simulate(d: np.ndarray, t: int, settings: list[dict], map_id: int) -> pd.DataFrame:
    """Rows of MEASURES for one map and target under each setting."""
    out = []
    for s in settings:
        run = _one(d, t, s, sampled(len(d) - 1, s["density"], map_id))
        live = {stage: n for stage, _, n, _, _ in run.trace}
        out.append({
            "map_id": map_id, "kind": s["spec"].kind, "rule": s["rule"], "density": s["density"], "scope": s["scope"], "prepare": s["prepare"], "width": s["width"], "delay": s["delay"],
            "size": len(d) - 1, "n_paid": run.paid, "perfo": perfo(run.paid, len(d) - 1), "time_units": time_units(run), "work_slots": run.work_slots, "work_calls": run.paid,
            "pair_updates": run.pair_updates, "survivors": [live.get(k, 0) for k in STAGES],
        })
    return pd.DataFrame(out)


def settings(specs: list[Spec], *, rules=("auto",), densities=(1.0,), scopes=("target",), prepares=("closure",), widths=(1,), delays=(0,), seed: int = 0) -> list[dict]:
    return [
        {"spec": a, "rule": b, "density": c, "scope": e, "prepare": f, "width": g, "delay": h, "seed": seed}
        for a, b, c, e, f, g, h in product(specs, rules, densities, scopes, prepares, widths, delays)
    ]


def over_synth_maps(spark: SparkSession, chosen: list[dict], *, maps: int = 30, size: int = 150, low: float = 0.0, high: float = 10_000.0, seed: int = 0) -> DataFrame:
    """MEASURES for generated maps: each map is made and queried in one task, maps in parallel."""

    def run(frames):
        for f in frames:
            for k in f["id"]:
                d, t = synth_map(size, low, high, seed + int(k))
                yield simulate(d, t, chosen, int(k))

    return spark.range(maps).repartition(maps).mapInPandas(run, MEASURES)


def over_space(space, targets: DataFrame, chosen: list[dict]) -> DataFrame:
    """MEASURES for the targets of a space that one task holds: each target is held out of the objects in turn."""
    payload, numeric = space.payload, space.metric.numpy

    def run(objects: pd.DataFrame, asked: pd.DataFrame) -> pd.DataFrame:
        objects = objects.sort_values("obj_id").reset_index(drop=True)
        values = [list(objects[c]) for c in payload]
        d = np.array([numeric([v[i] for v in values], values) for i in range(len(objects))], float)
        at = {v: n for n, v in enumerate(objects["obj_id"])}
        made = [simulate(d, at[t], chosen, int(t)) for t in asked["target_id"]]
        return pd.concat(made) if made else pd.DataFrame({c.split()[0]: [] for c in MEASURES.split(", ")}, dtype=object)

    lots = targets.sparkSession.sparkContext.defaultParallelism
    asked = targets.select("target_id").withColumn("lot", F.pmod(F.xxhash64("target_id"), F.lit(lots)))
    objects = space.slim().crossJoin(F.broadcast(targets.sparkSession.range(lots).select(F.col("id").alias("lot"))))
    return objects.groupBy("lot").cogroup(asked.groupBy("lot")).applyInPandas(run, MEASURES)


def mean_by(measures: DataFrame, *keys: str) -> DataFrame:
    """Means of the measures by the keys."""
    return measures.groupBy(*keys).agg(*[F.round(F.avg(c), 4).alias(c) for c in ("perfo", "n_paid", "time_units", "work_slots", "work_calls", "pair_updates")], F.count("*").alias("runs"))


def rule_cube(measures: DataFrame) -> DataFrame:
    """Mean PERFO over every grouping of rule, kind and density."""
    return measures.cube("rule", "kind", "density").agg(F.round(F.avg("perfo"), 4).alias("perfo"), F.count("*").alias("runs"))


def rule_sheet(measures: DataFrame) -> DataFrame:
    """Rules against kinds."""
    return measures.groupBy("rule").pivot("kind", list(kernel.KINDS)).agg(F.round(F.avg("perfo"), 2))


def survivors(measures: DataFrame) -> DataFrame:
    """(kind, stage, mean_live): mean survivors at STAGES."""
    labelled = F.map_from_arrays(F.array(*[F.lit(s) for s in STAGES]), F.col("survivors"))
    return measures.select("kind", F.explode(labelled).alias("stage", "live")).groupBy("kind", "stage").agg(F.round(F.avg("live"), 4).alias("mean_live"))
