"""Whether a function is a metric, what constant makes a score one, and how crowded a space is."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trimatch.functions.metrics import Metric
from trimatch.operators.known import pick_key
from trimatch.operators.space import MetricSpace, small

#: Objects that a check over triples takes at most.
MAX_SAMPLE = 200


def distance_table(space: MetricSpace, sample: int = MAX_SAMPLE, seed: int = 0) -> DataFrame:
    """(x, y, d, same) for all ordered pairs of a sample in the order of pick_key."""
    if sample > MAX_SAMPLE:
        raise ValueError(f"a sample has at most {MAX_SAMPLE} objects")
    chosen = MetricSpace(space.slim().orderBy(pick_key("obj_id", seed=seed), "obj_id").limit(sample), space.payload, space.metric)
    a, b = chosen.renamed("a_", "x"), chosen.renamed("b_", "y")
    same = F.lit(True)
    for c in space.payload:
        same = same & (F.col(f"a_{c}").cast("string") == F.col(f"b_{c}").cast("string"))
    return a.join(small(b)).select("x", "y", chosen.distance("a_", "b_").cast("double").alias("d"), same.alias("same"))


def check_axioms(space: MetricSpace, sample: int = 60, seed: int = 0) -> DataFrame:
    """(axiom, violations): non-negative, identity (0 for equal payloads and only for them), symmetry, triangle."""
    d = distance_table(space, sample, seed)
    tol = 1e-9
    back = d.select(F.col("x").alias("y"), F.col("y").alias("x"), F.col("d").alias("e"))
    via = d.select("x", F.col("y").alias("z"), F.col("d").alias("xz")).join(d.select(F.col("x").alias("z"), "y", F.col("d").alias("zy")), "z")
    counts = [
        ("non-negative", d.filter(F.col("d") < -tol)),
        ("identity", d.filter((F.col("d") <= tol) != F.col("same"))),
        ("symmetry", d.join(back, ["x", "y"]).filter(F.abs(F.col("d") - F.col("e")) > tol)),
        ("triangle", d.join(via, ["x", "y"]).filter(F.col("d") > F.col("xz") + F.col("zy") + tol)),
    ]
    out = None
    for name, bad in counts:
        row = bad.agg(F.count("*").alias("violations")).select(F.lit(name).alias("axiom"), "violations")
        out = row if out is None else out.unionByName(row)
    return out


def fitted_constant(space: MetricSpace, score: Metric, sample: int = 60, seed: int = 0) -> DataFrame:
    """One row, c: the least constant for which c - score keeps the triangle inequality and is not negative over a sample of
    different objects. d(x, x) is 0 by definition, so triples of three different objects decide."""
    chosen = MetricSpace(space.slim().orderBy(pick_key("obj_id", seed=seed), "obj_id").limit(min(sample, MAX_SAMPLE)), space.payload, score)
    a, b = chosen.renamed("a_", "x"), chosen.renamed("b_", "y")
    s = a.join(small(b), F.col("x") != F.col("y")).select("x", "y", chosen.distance("a_", "b_").cast("double").alias("s"))
    via = s.select("x", F.col("y").alias("z"), F.col("s").alias("xz")).join(s.select(F.col("x").alias("z"), "y", F.col("s").alias("zy")), "z").filter("x <> y")
    triples = s.join(via, ["x", "y"]).agg(F.max(F.col("xz") + F.col("zy") - F.col("s")).alias("c"))
    return triples.join(s.agg(F.max("s").alias("top"))).select(F.greatest("c", "top").alias("c"))


def neighbourhood_profile(space: MetricSpace, eps: float) -> DataFrame:
    """(obj_id, neighbours): how many others lie nearer than eps. Few everywhere means that k beyond them prunes nothing."""
    from trimatch.operators.joins import self_within

    pairs = self_within(space, eps)
    ends = pairs.select(F.col("r_id").alias("obj_id")).unionByName(pairs.select(F.col("s_id").alias("obj_id")))
    counted = ends.groupBy("obj_id").agg(F.count("*").alias("neighbours"))
    return space.slim().select("obj_id").join(counted, "obj_id", "left").select("obj_id", F.coalesce("neighbours", F.lit(0)).alias("neighbours"))


def distance_quantiles(space: MetricSpace, targets: DataFrame, shares: list[float], exact: bool = True) -> DataFrame:
    """Quantiles of the distances between targets and objects (exact or approximate), to choose eps by."""
    from trimatch.operators.kernel import Spec
    from trimatch.operators.query import brute_force

    d = brute_force(space, targets, Spec("beyond", eps=0.0, inclusive=True)).select("dist")
    fn = (lambda q: F.percentile("dist", q)) if exact else (lambda q: F.percentile_approx("dist", q))
    return d.agg(F.array(*[fn(q).cast("double") for q in shares]).alias("q")).select(F.explode(F.arrays_zip(F.array(*[F.lit(q) for q in shares]).alias("share"), F.col("q").alias("dist"))).alias("x")).select("x.share", "x.dist")
