"""Shared scratch storage: cut lineage by written tables that every executor and the driver can read."""

from __future__ import annotations

import atexit
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Used only where the session names no shared folder (tests, a laptop).
FALLBACK = "file:///tmp/checkpoints"

_ROOTS: list[tuple[SparkSession, str]] = []


def shared_root(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir; where none is set, the fallback on a local master only."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not named and not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir names no folder that all machines of the cluster share")
    return (named or FALLBACK).rstrip("/")


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


@atexit.register
def _sweep() -> None:
    """Remove what this application wrote, as far as its JVM still answers."""
    for spark, path in _ROOTS:
        try:
            _delete(spark, path)
        except Exception:  # noqa: BLE001  the JVM is gone: nothing can be deleted any more
            return


class Workspace:
    """A folder of written tables below the shared root, for one operator call.

    save() writes a DataFrame as Parquet and returns the table read back: the lineage ends there, so a lost executor only
    repeats the work since the last save. drop() and free() remove tables nobody reads any more. What is left is removed when
    the application ends."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.path = f"{shared_root(spark)}/{label}-{uuid.uuid4().hex[:12]}"
        self.names: set[str] = set()
        _ROOTS.append((spark, self.path))

    def save(self, df: DataFrame, name: str) -> DataFrame:
        self.names.add(name)
        df.write.mode("overwrite").parquet(f"{self.path}/{name}")
        return self.spark.read.schema(df.schema).parquet(f"{self.path}/{name}")

    def drop(self, name: str) -> None:
        self.names.discard(name)
        _delete(self.spark, f"{self.path}/{name}")

    def free(self, *names: str) -> None:
        """Remove these tables, and let go of the shuffle files of finished jobs: Spark deletes them once the driver's garbage
        collector finds that no plan holds them, which may otherwise come long after the job."""
        for name in names:
            self.drop(name)
        self.spark.sparkContext._jvm.System.gc()

    def free_all_but(self, *names: str) -> None:
        """Remove every table saved here but these."""
        self.free(*sorted(self.names - set(names)))
