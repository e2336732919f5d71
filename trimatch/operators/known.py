"""Known distances: rows (i, j, d) with i > j."""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DataType, MapType, StructField, StructType

from trimatch.operators.space import MetricSpace, small


class ConflictingDistances(ValueError):
    """The same pair was given different distances."""


def canonical(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.greatest("i", "j").alias("i"), F.least("i", "j").alias("j"), F.col("d").cast("double").alias("d"))


def mirrored(df: DataFrame) -> DataFrame:
    """Both orientations of rows (i, j, ...)."""
    rest = [c for c in df.columns if c not in ("i", "j")]
    return df.unionByName(df.select(F.col("j").alias("i"), F.col("i").alias("j"), *rest))


def known_from(pairs: DataFrame) -> DataFrame:
    """Distances that others computed, in any orientation and with repeats. Raises on conflicts, negative numbers and nulls."""
    checked = canonical(pairs).filter("i <> j")
    merged = checked.groupBy("i", "j").agg(F.min("d").alias("d"), F.max("d").alias("_top"), F.count_if(F.col("d").isNull() | (F.col("d") < 0)).alias("_bad"))
    if merged.filter("_bad > 0 or d <> _top").limit(1).count():
        raise ConflictingDistances("a pair has several distances, or one that is negative or null")
    return merged.select("i", "j", "d")


def all_known(space: MetricSpace) -> DataFrame:
    """Every pair's distance (quadratic: for sub-databases)."""
    a, b = space.renamed("a_", "i"), space.renamed("b_", "j")
    return a.join(small(b), F.col("i") > F.col("j")).select("i", "j", space.distance("a_", "b_").cast("double").alias("d"))


def pick_key(*cols, seed: int | str = 0):
    """MD5 of values joined by colons and a seed: a random order that does not depend on the engine."""
    return F.md5(F.concat_ws(":", *[F.col(c).cast("string") for c in cols], F.lit(str(seed))))


#: Hexadecimal digits that name a lot of pairs: 4096 lots, counted on the driver.
LOT_DIGITS = 3


def sample_known(source: MetricSpace | DataFrame, density: float, seed: int = 0) -> DataFrame:
    """A share of the pairs: the first ceil(density * pairs) in the order of pick_key. From a space or from known rows."""
    if not 0 <= density <= 1:
        raise ValueError("density lies between 0 and 1")
    if isinstance(source, MetricSpace):
        ids = source.slim().select("obj_id")
        pairs = ids.select(F.col("obj_id").alias("i")).join(small(ids.select(F.col("obj_id").alias("j"))), F.col("i") > F.col("j"))
    else:
        pairs = canonical(source)
    key = pick_key("i", "j", seed=seed)
    lots = pairs.groupBy(F.substring(key, 1, LOT_DIGITS).alias("lot")).agg(F.count("*").alias("rows")).orderBy("lot").collect()
    due = -int(-density * sum(r["rows"] for r in lots) // 1)
    # Whole lots by their first digits, and of the lot that holds the last due pair its first ones: only that lot is sorted.
    for r in lots:
        if r["rows"] >= due:
            lot = F.substring(key, 1, LOT_DIGITS)
            chosen = pairs.filter(lot < r["lot"]).unionByName(pairs.filter(lot == r["lot"]).orderBy(key, "i", "j").limit(due))
            break
        due -= r["rows"]
    else:
        chosen = pairs.limit(0)
    if isinstance(source, MetricSpace):
        a, b = source.renamed("a_", "i"), source.renamed("b_", "j")
        chosen = chosen.join(a, "i").join(b, "j").select("i", "j", source.distance("a_", "b_").cast("double").alias("d"))
    return chosen


MAX_PIVOTS = 64


def choose_pivots(space: MetricSpace, count: int = 8, seed: int = 0) -> list:
    """The first `count` objects in the order of pick_key (at most MAX_PIVOTS): rows (obj_id, payload...)."""
    if count > MAX_PIVOTS:
        raise ValueError(f"more than {MAX_PIVOTS} pivots")
    return space.slim().orderBy(pick_key("obj_id", seed=seed), "obj_id").limit(count).collect()


def literal(value, kind: DataType) -> Column:
    """A payload value as a constant of its type."""
    if isinstance(kind, StructType):
        return F.struct(*[literal(value[f.name], f.dataType).alias(f.name) for f in kind])
    if isinstance(kind, MapType):
        parts = [x for k, v in value.items() for x in (literal(k, kind.keyType), literal(v, kind.valueType))]
        return (F.create_map(*parts) if parts else F.create_map()).cast(kind.simpleString())
    if isinstance(kind, ArrayType):
        # One constant, folded by the optimiser, however long the array is.
        return F.from_json(F.lit(json.dumps({"v": list(value)})), StructType([StructField("v", kind)]))["v"]
    return F.lit(value).cast(kind.simpleString())


def pivot_columns(space: MetricSpace, pivots: list, columns: list[Column]) -> list[Column]:
    """The distance to each pivot of the object whose payload the columns hold: expressions only, no join."""
    types = [f.dataType for f in space.slim().schema][1:]
    # By place: two spaces under one metric may name their payload differently.
    return [space.metric.column(columns, [literal(v, t) for v, t in zip(p[1:], types, strict=True)]).cast("double") for p in pivots]


def pivot_map(space: MetricSpace, pivots: list, frame: DataFrame | None = None) -> DataFrame:
    """Adds `pd`, array<double> of distances to the pivots in order, to the space's objects or to another frame of the payload."""
    frame = space.slim() if frame is None else frame
    if not pivots:
        return frame.withColumn("pd", F.array().cast("array<double>"))
    return frame.withColumn("pd", F.array(*pivot_columns(space, pivots, [F.col(c) for c in space.payload])))
