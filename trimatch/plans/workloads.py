"""The experiments, each as a function that returns a DataFrame of measures (names as in the survey's list)."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trimatch.functions import metrics as m
from trimatch.operators.axioms import fitted_constant
from trimatch.operators.kernel import Spec
from trimatch.operators.known import pick_key
from trimatch.operators.space import MetricSpace
from trimatch.plans import measures as M
from trimatch.sources.spaces import FIXTURES, sequence_forms

RULES = ("LLB", "GLB", "LUB", "GUB", "random")
K, EPS, MAPS, SIZE = 3, 1000.0, 30, 150
SPECS = {
    "k_closest": Spec("k_closest", k=K), "closest": Spec("closest"), "within": Spec("within", eps=EPS),
    "k_farthest": Spec("k_farthest", k=K), "farthest": Spec("farthest"), "beyond": Spec("beyond", eps=EPS),
}


def w0(spark: SparkSession, maps: int = MAPS, size: int = SIZE, seed: int = 0) -> DataFrame:
    """Generated maps as rows."""
    from trimatch.sources.synth import synth_pairs

    return synth_pairs(spark, maps, size, seed=seed)


def rules_on_generated(spark: SparkSession, kinds: list[str] | None = None, maps: int = MAPS, seed: int = 0, **options) -> DataFrame:
    """W1-W6: the five rules for each kind."""
    chosen = M.settings([SPECS[k] for k in kinds or SPECS], rules=RULES)
    return M.over_synth_maps(spark, chosen, maps=maps, seed=seed, **options)


def w7(spark: SparkSession, maps: int = MAPS, seed: int = 0) -> DataFrame:
    """Survivors by stage, under the rule that suits each kind."""
    return M.survivors(M.over_synth_maps(spark, M.settings(list(SPECS.values())), maps=maps, seed=seed))


def sequences(spark: SparkSession, sf_dir: str, targets: int = 30) -> tuple[MetricSpace, DataFrame]:
    """151 short sequences, and the targets: the first in the order of MD5."""
    space = sequence_forms(spark, sf_dir)
    return space, space.slim().orderBy(pick_key("obj_id", seed="targets")).limit(targets).select(F.col("obj_id").alias("target_id"))


def scored_sequences(spark: SparkSession, sf_dir: str, targets: int = 30) -> tuple[MetricSpace, DataFrame]:
    """The same under an alignment score turned into a distance by the least constant that makes it a metric on all of them."""
    space, asked = sequences(spark, sf_dir, targets)
    c = fitted_constant(space, m.alignment(), sample=151).first()["c"]
    return MetricSpace(space.objects, space.payload, m.from_score(m.alignment(), c)), asked


def w8_w9(spark: SparkSession, sf_dir: str, scored: bool = False) -> DataFrame:
    """Sequences: k closest and closest, five rules."""
    space, asked = (scored_sequences if scored else sequences)(spark, sf_dir)
    return M.over_space(space, asked, M.settings([SPECS["k_closest"], SPECS["closest"]], rules=RULES))


def w10(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How PERFO moves with k on clustered sets (documents' word sets: small clusters, the rest equally far) and on sequences."""
    out = None
    for name, (space, asked) in {"sequences": sequences(spark, sf_dir), "documents": clustered(spark, sf_dir)}.items():
        for k in (1, 2, 3, 4, 6, 8):
            rows = M.over_space(space, asked, M.settings([Spec("k_closest", k=k)], rules=("LLB",))).withColumns({"space": F.lit(name), "k": F.lit(k)})
            out = rows if out is None else out.unionByName(rows)
    return out


def clustered(spark: SparkSession, sf_dir: str, n: int = 150, targets: int = 20) -> tuple[MetricSpace, DataFrame]:
    full = FIXTURES["doc_sets"].build(spark, sf_dir)
    space = MetricSpace(full.slim().orderBy(pick_key("obj_id", seed="docs")).limit(n), full.payload, full.metric)
    return space, space.slim().orderBy(pick_key("obj_id", seed="targets")).limit(targets).select(F.col("obj_id").alias("target_id"))


def w11(spark: SparkSession, sf_dir: str) -> DataFrame:
    """k farthest and farthest where most objects are equally far."""
    space, asked = clustered(spark, sf_dir)
    return M.over_space(space, asked, M.settings([SPECS["k_farthest"], SPECS["farthest"]], rules=RULES))


def w12(spark: SparkSession, sf_dir: str) -> DataFrame:
    """within and beyond on sequences over a range of eps."""
    space, asked = sequences(spark, sf_dir)
    out = None
    for eps in (2.0, 4.0, 6.0, 8.0):
        rows = M.over_space(space, asked, M.settings([Spec("within", eps=eps), Spec("beyond", eps=eps)], rules=RULES)).withColumn("eps", F.lit(eps))
        out = rows if out is None else out.unionByName(rows)
    return out


WIDTHS, DELAYS = (1, 2, 5, 10, 20, 50, 150), (0, 10)


def w13_w14(spark: SparkSession, maps: int = MAPS, seed: int = 0) -> DataFrame:
    """Time units and work against width, at once or after 10 stages, generated maps."""
    return M.over_synth_maps(spark, M.settings([SPECS["k_closest"]], widths=WIDTHS, delays=DELAYS), maps=maps, seed=seed)


def w13_w14_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    space, asked = sequences(spark, sf_dir)
    return M.over_space(space, asked, M.settings([SPECS["k_closest"]], widths=WIDTHS, delays=DELAYS))


def w15(spark: SparkSession, sizes=(50, 150, 400, 1000), maps: int = MAPS, seed: int = 0) -> DataFrame:
    """Larger sets."""
    out = None
    for n in sizes:
        rows = M.over_synth_maps(spark, M.settings([SPECS["k_closest"]]), maps=maps, size=n, seed=seed)
        out = rows if out is None else out.unionByName(rows)
    return out


def w16(spark: SparkSession, ranges=(100.0, 10_000.0, 1_000_000.0), maps: int = MAPS, seed: int = 0) -> DataFrame:
    """Other ranges of distances (eps plays no part here)."""
    out = None
    for high in ranges:
        rows = M.over_synth_maps(spark, M.settings([SPECS["k_closest"], SPECS["k_farthest"]]), maps=maps, high=high, seed=seed).withColumn("high", F.lit(high))
        out = rows if out is None else out.unionByName(rows)
    return out


def w17(spark: SparkSession, densities=(0.05, 0.2, 0.5, 0.8, 1.0), maps: int = MAPS, seed: int = 0) -> DataFrame:
    """Partial maps, closed and as they are."""
    return M.over_synth_maps(spark, M.settings([SPECS["k_closest"], SPECS["k_farthest"]], densities=densities, prepares=("closure", "raw")), maps=maps, seed=seed)


def densities_on_parts(spark: SparkSession, sf_dir: str, densities=(0.05, 0.2, 0.5, 0.8, 1.0), maps: int = 10, size: int = SIZE) -> DataFrame:
    """W17 on the part plane: of all parts in the order of MD5, the first are dealt to the maps in turns, and each map's first part is its target."""
    space = FIXTURES["part_plane"].build(spark, sf_dir)
    payload, numeric = space.payload, space.metric.numpy
    settings = M.settings([SPECS["k_closest"], SPECS["k_farthest"]], densities=densities, prepares=("closure", "raw"))
    keyed = space.slim().withColumn("key", pick_key("obj_id", seed="densities")).orderBy("key", "obj_id").limit(maps * (size + 1))
    dealt = keyed.withColumn("n", F.row_number().over(Window.orderBy("key", "obj_id"))).withColumn("map_id", F.col("n") % maps)

    def run(rows):
        values = [list(rows.sort_values("n")[c]) for c in payload]
        d = np.array([numeric([v[i] for v in values], values) for i in range(len(rows))], float)
        return M.simulate(d, 0, settings, int(rows["map_id"].iloc[0]))

    return dealt.groupBy("map_id").applyInPandas(run, M.MEASURES)


def scopes(spark: SparkSession, maps: int = 6, size: int = 60, seed: int = 0) -> DataFrame:
    """The three refresh scopes: calls and pair updates."""
    return M.over_synth_maps(spark, M.settings([SPECS["k_closest"], SPECS["k_farthest"]], scopes=("all", "target", "live"), densities=(0.3,)), maps=maps, size=size, seed=seed)


def w18(spark: SparkSession, sf_dir: str, r: int = 20, s: int = 40) -> DataFrame:
    """Closest-pair joins of two small sets in the plane by scope: (scope, r_id, s_id, dist, n_paid)."""
    from trimatch.operators.joins import staged_join

    full = FIXTURES["part_plane"].build(spark, sf_dir)
    rows = full.slim().orderBy(pick_key("obj_id", seed="join"))
    R = MetricSpace(rows.limit(r), full.payload, full.metric)
    S = MetricSpace(rows.limit(r + s).join(R.slim().select("obj_id"), "obj_id", "left_anti"), full.payload, full.metric)
    return staged_join(R, S, scope="all").withColumn("scope", F.lit("all")).unionByName(staged_join(R, S, scope="target").withColumn("scope", F.lit("target")))


def w19(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Centre-first start on clustered vectors: (start, target_id, n_paid, perfo) from the least ids and from the centres of the labels'
    clusters."""
    from trimatch.operators.partitioned import cluster_centres
    from trimatch.operators.query import match
    from trimatch.plans.storage import Workspace

    f = FIXTURES["embed_low"]
    space = f.build(spark, sf_dir)
    asked = f.targets(space)
    centres = cluster_centres(space, space.objects.select("obj_id", F.col("label").alias("cluster_id"))).select("obj_id")
    centres = Workspace(spark, "centres").save(centres, "centres")
    plain = match(space, asked, Spec("k_closest", k=K), mode="kernel").measures.withColumn("start", F.lit("first"))
    first = match(space, asked, Spec("k_closest", k=K, start="centres"), mode="kernel", centres=centres).measures.withColumn("start", F.lit("centres"))
    return plain.unionByName(first).select("start", "target_id", "n_paid", "perfo")


def w21(spark: SparkSession, sf_dir: str):
    """Maintenance: a map over the first 54 part names takes in the last ten, each with its known distances; the map afterwards."""
    from trimatch.operators.known import all_known, pick_key
    from trimatch.operators.maintain import BoundsMap

    space = FIXTURES["part_names"].build(spark, sf_dir)
    few = all_known(space).filter(F.substring(pick_key("i", "j", seed="few"), 1, 1) < "2")
    ids = space.slim().select("obj_id")
    start = BoundsMap.build(ids.filter("obj_id <= 54"), few.filter("i <= 54"), "local")
    return start.insert(ids.filter("obj_id > 54"), few.filter("i > 54"))


def w20(spark: SparkSession, sf_dir: str, parts=(1, 4, 16)) -> DataFrame:
    """Sub-databases: calls by the number of parts."""
    from trimatch.operators.partitioned import partitioned_match

    f = FIXTURES["part_plane"]
    space = f.build(spark, sf_dir)
    out = None
    for p in parts:
        rows = partitioned_match(space, f.targets(space), SPECS["k_closest"], parts=p).measures.withColumn("parts", F.lit(p))
        out = rows if out is None else out.unionByName(rows)
    return out


def w20_blocks(spark: SparkSession, sf_dir: str, n: int = 150, density: float = 0.3) -> DataFrame:
    """Strategies for large maps on one partial map: (strategy, perfo) of the whole closure, of a block-coupled map of 16 tiles (the
    same bounds), and of four sub-databases that know their own pairs only."""
    from trimatch.operators.bounds import coupled_map
    from trimatch.operators.known import all_known, sample_known
    from trimatch.operators.partitioned import partitioned_match
    from trimatch.operators.query import match
    from trimatch.plans.storage import Workspace

    full = FIXTURES["part_plane"].build(spark, sf_dir)
    ws = Workspace(spark, "blocks")
    space = MetricSpace(ws.save(full.slim().orderBy(pick_key("obj_id", seed="blocks")).limit(n), "objects"), full.payload, full.metric)
    some = ws.save(sample_known(all_known(space), density, 7), "known")
    asked = space.slim().orderBy(pick_key("obj_id", seed="targets")).limit(20).withColumnRenamed("obj_id", "target_id")
    spec = SPECS["k_closest"]
    whole = match(space, asked, spec, mode="kernel", known=some).measures.withColumn("strategy", F.lit("whole map"))
    parts = partitioned_match(space, asked, spec, parts=4, known=some).measures.withColumn("strategy", F.lit("sub-databases"))
    # The coupled map is closed: its finite bounds go in as a lockstep map would.
    coupled = coupled_map(some, space.slim().select("obj_id"), 16)
    gap = coupled.agg(F.avg(F.when(F.col("ub") < F.lit(float("inf")), F.col("ub") - F.col("lb"))).alias("gap"))
    rows = whole.unionByName(parts).groupBy("strategy").agg(F.round(F.avg("perfo"), 4).alias("perfo"))
    return rows.unionByName(gap.select(F.lit("block-coupled mean gap").alias("strategy"), F.round("gap", 4).alias("perfo")))


def w18_kinds(spark: SparkSession, sf_dir: str, r: int = 20, s: int = 40) -> DataFrame:
    """PERFO of every join kind on two small sets in the plane: (join, perfo). Joins of pairs by the staged scheme over a coupled map,
    joins per object as queries over the map of the other set."""
    from trimatch.operators.joins import staged_join
    from trimatch.operators.query import match
    from trimatch.plans.storage import Workspace

    full = FIXTURES["part_plane"].build(spark, sf_dir)
    ws = Workspace(spark, "joins")
    rows = full.slim().orderBy(pick_key("obj_id", seed="join"))
    left = ws.save(rows.limit(r), "r")
    R = MetricSpace(left, full.payload, full.metric)
    S = MetricSpace(ws.save(rows.limit(r + s).join(left.select("obj_id"), "obj_id", "left_anti"), "s"), full.payload, full.metric)
    out = []
    for name, options in {"closest pair": {}, "farthest pair": {"near": False}, "within": {"eps": 500.0}, "beyond": {"eps": 9000.0, "near": False}}.items():
        paid = staged_join(R, S, **options).agg(F.coalesce(F.max("n_paid"), F.lit(0)).alias("n"))
        out.append(paid.select(F.lit(name).alias("join"), F.round(100.0 * F.col("n") / (r * s), 4).alias("perfo")))
    asked = left.withColumnRenamed("obj_id", "target_id")
    for name, spec in {"k closest of each": Spec("k_closest", k=K, exclude_self=False), "k farthest of each": Spec("k_farthest", k=K, exclude_self=False), "closest of each": Spec("closest", exclude_self=False), "farthest of each": Spec("farthest", exclude_self=False)}.items():
        found = match(S, asked, spec, mode="kernel").measures.agg(F.round(F.avg("perfo"), 4).alias("perfo"))
        out.append(found.select(F.lit(name).alias("join"), "perfo"))
    result = out[0]
    for rows in out[1:]:
        result = result.unionByName(rows)
    return result
