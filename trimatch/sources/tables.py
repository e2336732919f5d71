"""Sources and sinks: the given tables, maps, answers, pivot-indexed object sets."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trimatch.operators.known import choose_pivots
from trimatch.operators.space import MetricSpace
from trimatch.operators.sweep import ROWS, dealt
from trimatch.plans.storage import Workspace

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
FORMATS = ("parquet", "orc", "json", "csv")


def load_tables(spark: SparkSession, sf_dir: str, names: list[str] | None = None) -> dict[str, DataFrame]:
    return {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in names or TABLES}


def write_map(bounds: DataFrame, path: str, fmt: str = "parquet") -> None:
    """A bounds map (or known distances), in any of FORMATS."""
    if fmt not in FORMATS:
        raise ValueError(f"format must be one of {FORMATS}")
    writer = bounds.write.mode("overwrite").format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(path)


def read_map(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = "i long, j long, lb double, ub double, exact boolean") -> DataFrame:
    reader = spark.read.format(fmt).schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).load(path)


def write_answers(answers: DataFrame, path: str, by: str | None = None) -> None:
    writer = answers.write.mode("overwrite")
    (writer.partitionBy(by) if by else writer).parquet(path)


def write_bucketed(df: DataFrame, table: str, keys: list[str], buckets: int = 32) -> None:
    """A table bucketed and sorted by its keys, so that later joins on them need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)


def write_index(space: MetricSpace, path: str, *, count: int = 8, rows: int = ROWS) -> list:
    """Write the objects with their pivot distances (pd0, pd1, ...) and cells, a file for each range of pd0, so that files and row
    groups outside a query's band are skipped. Returns the pivots, which queries need again (match: indexed, index_pivots)."""
    pivots = choose_pivots(space, count)
    dealt(space, pivots, space.slim().count(), rows, Workspace(space.objects.sparkSession, "index")).write.mode("overwrite").parquet(path)
    return pivots


def read_band(spark: SparkSession, path: str, low: float, high: float) -> DataFrame:
    """Indexed objects whose first pivot distance lies in [low, high]; the range reaches the Parquet scan."""
    return spark.read.parquet(path).filter(F.col("pd0").between(low, high))
