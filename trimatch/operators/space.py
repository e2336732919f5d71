"""Object sets under a metric."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from trimatch.functions.metrics import Metric
from trimatch.plans.storage import Workspace


#: Names that frames of the engine give to columns beside the payload.
RESERVED = ("obj_id", "target_id", "rep", "subdb_id", "batch", "is_object", "left", "bound", "first", "hint", "cell", "cluster_id", "dist")


@dataclass(frozen=True)
class MetricSpace:
    """objects: DataFrame with an id column and payload columns; metric: a distance over the payload."""

    objects: DataFrame
    payload: tuple[str, ...]
    metric: Metric
    id_col: str = "obj_id"

    def __post_init__(self):
        """A payload column that has a name of the engine's own is carried as payload_<name>."""
        clash = [c for c in self.payload if c in RESERVED]
        if clash:
            object.__setattr__(self, "objects", self.objects.withColumns({f"payload_{c}": F.col(c) for c in clash}))
            object.__setattr__(self, "payload", tuple(f"payload_{c}" if c in clash else c for c in self.payload))

    def asked(self, targets: DataFrame, prefix: str = "") -> DataFrame:
        """(target_id, payload...) of a frame of targets, the payload under a prefix."""
        own = lambda c: c if c in targets.columns else c.removeprefix("payload_")
        return targets.select(F.col("target_id").cast("long").alias("target_id"), *[F.col(own(c)).alias(f"{prefix}{c}") for c in self.payload])

    def slim(self) -> DataFrame:
        """(obj_id, payload...): only what a distance needs."""
        return self.objects.select(F.col(self.id_col).cast("long").alias("obj_id"), *self.payload)

    def renamed(self, prefix: str, id_name: str) -> DataFrame:
        return self.slim().select(F.col("obj_id").alias(id_name), *[F.col(c).alias(f"{prefix}{c}") for c in self.payload])

    def distance(self, left: str, right: str) -> Column:
        """The metric between payloads named with two prefixes."""
        return self.metric.column([F.col(f"{left}{c}") for c in self.payload], [F.col(f"{right}{c}") for c in self.payload])

    def validated(self) -> "MetricSpace":
        """Raises where an id is null or repeated, or a payload is null."""
        slim = self.slim()
        bad = slim.filter(" or ".join(["obj_id is null", *[f"`{c}` is null" for c in self.payload]])).limit(1).count()
        if bad:
            raise ValueError("an id or payload is null")
        if slim.groupBy("obj_id").count().filter("count > 1").limit(1).count():
            raise ValueError("an id is repeated")
        return self

    def folded(self) -> tuple["MetricSpace", DataFrame]:
        """The space of distinct payloads (id: the least id that has it) and members (obj_id, rep): each distinct payload is paid
        for once, and answers are expanded by joining on rep."""
        reps = self.slim().groupBy(*self.payload).agg(F.min("obj_id").alias("rep"))
        members = self.slim().join(reps, list(self.payload)).select("obj_id", "rep")
        return MetricSpace(reps, self.payload, self.metric, "rep"), members


#: Frames of at most so many rows are broadcast; larger ones are joined by exchange.
BROADCAST_ROWS = 20_000


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df with a broadcast hint if it has no more than `rows` rows (counted), else as it is."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


#: The bits of monotonically_increasing_id that count rows within a partition.
_ROW_BITS = (1 << 33) - 1


def row_in_partition() -> Column:
    """The number of a row within its partition, from 0."""
    return F.monotonically_increasing_id().bitwiseAND(F.lit(_ROW_BITS))


def numbered(df: DataFrame, *keys: Column, name: str = "obj_id", kept: list[str] | None = None) -> DataFrame:
    """df (of its columns those kept, all by default) with consecutive numbers from 1 in the order of the keys, as row_number gives over
    the whole table, but sorted by range over the cluster: only the ranges' sizes (a row for each partition) meet in one task."""
    ws = Workspace(df.sparkSession, "numbered")
    rows = df.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumns({"_range": F.spark_partition_id(), "_at": row_in_partition()})
    rows = ws.save(rows if kept is None else rows.select(*kept, "_range", "_at"), "sorted")
    ws.free()  # the exchange of whole rows
    sizes = rows.groupBy("_range").agg(F.count("*").alias("_rows"))
    before = F.coalesce(F.sum("_rows").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = sizes.select("_range", before.alias("_before"))
    return rows.join(F.broadcast(offsets), "_range").withColumn(name, F.col("_before") + F.col("_at") + 1).drop("_range", "_at", "_before")
