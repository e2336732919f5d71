"""Maintenance of a bounds map: insert, delete and change objects, add distances, rebuild."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trimatch.operators.bounds import close_bounds, refresh
from trimatch.operators.known import canonical, known_from


@dataclass(frozen=True)
class BoundsMap:
    """ids (obj_id), known (i, j, d) and bounds (i, j, lb, ub, exact). Every method returns a new map; bounds stay sound."""

    ids: DataFrame
    known: DataFrame
    bounds: DataFrame

    @staticmethod
    def build(ids: DataFrame, known: DataFrame, strategy: str = "auto") -> "BoundsMap":
        known = known_from(known)
        return BoundsMap(ids.select("obj_id").distinct(), known, close_bounds(known, ids, strategy=strategy))

    def add_known(self, edges: DataFrame) -> "BoundsMap":
        """New distances, each tightening all pairs (a batch is applied edge by edge)."""
        new = canonical(edges)
        return BoundsMap(self.ids, self.known.unionByName(new), refresh(self.bounds, new, self.ids))

    def insert(self, ids: DataFrame, edges: DataFrame | None = None) -> "BoundsMap":
        """New objects, with what distances to them are known."""
        grown = BoundsMap(self.ids.unionByName(ids.select("obj_id")).distinct(), self.known, self.bounds)
        return grown if edges is None else grown.add_known(edges)

    def _without(self, ids: DataFrame) -> tuple[DataFrame, DataFrame]:
        gone = F.broadcast(ids.select(F.col("obj_id").alias("_gone"))) if ids.limit(10_001).count() <= 10_000 else ids.select(F.col("obj_id").alias("_gone"))
        cut = lambda df: df.join(gone, F.col("i") == F.col("_gone"), "left_anti").join(gone, F.col("j") == F.col("_gone"), "left_anti")
        return cut(self.known), cut(self.bounds)

    def delete(self, ids: DataFrame) -> "BoundsMap":
        """Bounds that were derived through the objects stay: they are facts about the others."""
        known, bounds = self._without(ids)
        return BoundsMap(self.ids.join(ids.select("obj_id"), "obj_id", "left_anti"), known, bounds)

    def replace(self, ids: DataFrame, edges: DataFrame | None = None) -> "BoundsMap":
        """Objects whose payload changed: their own bounds start anew, the others' stay."""
        known, bounds = self._without(ids)
        fresh = BoundsMap(self.ids, known, bounds)
        return fresh if edges is None else fresh.add_known(edges)

    def rebuild(self, strategy: str = "auto") -> "BoundsMap":
        """The periodic alternative: close all known distances again."""
        return BoundsMap(self.ids, self.known, close_bounds(self.known, self.ids, strategy=strategy))
