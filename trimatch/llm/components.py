"""Connected components of a link graph, by alternating large-star and small-star rounds over DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trimatch.plans.storage import Workspace


def _state(e: DataFrame) -> tuple:
    return tuple(e.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b"))).first())


def star_forest(links: DataFrame, ws: Workspace) -> DataFrame:
    """links: (a, b) longs, any order, repeats and loops allowed -> (a, b): every linked node but the roots, with its root b, the
    smallest node of its component.

    Rounds grow with the logarithm of the component size. Minima are aggregated before they are exchanged, and the joins that
    bring them back are plain equi-joins, so a node with a third of all links is split by the adaptive skew join. Each round is
    a written table; the driver sees a count and a checksum."""
    e = ws.save(
        links.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links-0"
    )
    before, k = _state(e), 0
    while before[0]:
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.filter("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").filter("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        k += 1
        e = ws.save(small.unionByName(low.select("a", F.col("m").alias("b"))).distinct(), f"links-{k}")
        ws.drop(f"links-{k - 1}")
        now = _state(e)
        if now == before:
            break
        before = now
    return e
