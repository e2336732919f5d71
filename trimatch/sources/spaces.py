"""Metric spaces on the given tables, each with the SQL of its objects and its distance for the DuckDB oracle."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trimatch.functions import metrics as m
from trimatch.operators.space import MetricSpace, numbered


@dataclass(frozen=True)
class Fixture:
    """build: (spark, sf_dir) -> space; every: ids divisible by it are targets; sql: objects with obj_id and payload; distance: SQL
    between rows t and o; digits: rounding of real distances (None: whole numbers); k, eps: what the queries ask."""

    build: Callable[[SparkSession, str], MetricSpace]
    every: int
    sql: str
    distance: str
    k: int
    eps: float
    beyond: float
    digits: int | None = None

    def targets(self, space: MetricSpace) -> DataFrame:
        return space.slim().filter(F.col("obj_id") % self.every == 0).withColumnRenamed("obj_id", "target_id")


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def cents(c: str):
    return F.round(F.col(c) * 100).cast("bigint")


def part_plane(spark, sf):
    return MetricSpace(_read(spark, sf, "part").select(F.col("p_partkey").alias("obj_id"), (F.col("p_size") * 100).cast("bigint").alias("size"), cents("p_retailprice").alias("cents")), ("size", "cents"), m.manhattan())


def part_names(spark, sf):
    names = _read(spark, sf, "part").select(F.col("p_name").alias("name")).distinct()
    return MetricSpace(numbered(names, F.col("name")), ("name",), m.levenshtein())


#: How many word forms (in the order of their MD5) stand in for short sequences.
FORMS = 150


def words(spark: SparkSession, sf: str) -> DataFrame:
    docs = _read(spark, sf, "documents").filter("lang = 'en'")
    found = docs.select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("form"))
    return found.filter(F.length("form").between(4, 20)).distinct()


def word_forms(spark, sf):
    """Every word form, numbered in the order of its MD5."""
    return MetricSpace(numbered(words(spark, sf).withColumn("_md5", F.md5("form")), F.col("_md5"), F.col("form")).select("obj_id", "form"), ("form",), m.levenshtein())


def sequence_forms(spark, sf, n: int = FORMS + 1):
    """The first forms only: the experiments fix how many sequences there are."""
    space = word_forms(spark, sf)
    return MetricSpace(space.objects.filter(F.col("obj_id") <= n), space.payload, space.metric)


def doc_sets(spark, sf, table: str = "documents", key: str = "doc_id"):
    tokens = F.array_sort(F.array_distinct(F.filter(F.split(F.lower("text"), "[^a-z0-9]+"), lambda x: x != "")))
    rows = _read(spark, sf, table).select(F.col(key).alias("obj_id"), tokens.alias("tokens")).filter(F.size("tokens") > 0)
    return MetricSpace(rows, ("tokens",), m.jaccard(distinct=True))


def embed_sphere(spark, sf):
    return MetricSpace(_read(spark, sf, "embeddings").select(F.col("vec_id").alias("obj_id"), F.col("embedding").cast("array<double>").alias("v")), ("v",), m.euclidean())


def embed_low(spark, sf):
    return MetricSpace(_read(spark, sf, "embeddings").select(F.col("vec_id").alias("obj_id"), F.slice(F.col("embedding").cast("array<double>"), 1, 3).alias("v"), "label"), ("v",), m.euclidean())


def balances(spark, sf, table: str = "customer", key: str = "c_custkey", value: str = "c_acctbal"):
    return MetricSpace(_read(spark, sf, table).select(F.col(key).alias("obj_id"), cents(value).alias("cents")), ("cents",), m.absolute())


def suppliers(spark, sf):
    return balances(spark, sf, "supplier", "s_suppkey", "s_acctbal")


def event_line(spark, sf):
    return MetricSpace(_read(spark, sf, "events").select(F.col("event_id").alias("obj_id"), cents("value").alias("cents")), ("cents",), m.absolute())


def geo_tree(spark, sf):
    return MetricSpace(_read(spark, sf, "nation").select(F.col("n_nationkey").cast("bigint").alias("obj_id"), F.col("n_nationkey").cast("bigint").alias("nation"), F.col("n_regionkey").cast("bigint").alias("region")), ("nation", "region"), m.tree())


def user_counts(spark, sf):
    per = _read(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    return MetricSpace(per.groupBy(F.col("user_id").alias("obj_id")).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("event_type", "n")))).alias("counts")), ("counts",), m.map_manhattan())


def urls(spark, sf):
    return MetricSpace(_read(spark, sf, "pages").select(F.col("page_id").alias("obj_id"), "url"), ("url",), m.levenshtein())


def turns(spark, sf):
    """Every turn of every role; its id ends in the conversation's, so that each hundredth conversation's turns are targets."""
    rows = _read(spark, sf, "conversations").select((F.col("turn") * TURN_STEP + F.col("conv_id")).alias("obj_id"), F.coalesce("text", F.lit("")).alias("text"))
    return MetricSpace(rows, ("text",), m.levenshtein())


#: Conversations have ids below it.
TURN_STEP = 10_000_000_000


def line_vec(spark, sf):
    keys = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    own = [F.col("l_quantity").cast("bigint").alias("q"), F.round(F.col("l_discount") * 100).cast("bigint").alias("d"), F.round(F.col("l_tax") * 100).cast("bigint").alias("x")]
    rows = numbered(_read(spark, sf, "lineitem").select(*keys, *own), *[F.col(c) for c in keys], kept=["q", "d", "x"])
    return MetricSpace(rows.select("obj_id", "q", "d", "x"), ("q", "d", "x"), m.manhattan())


def order_line(spark, sf):
    return MetricSpace(_read(spark, sf, "orders").select(F.col("o_orderkey").alias("obj_id"), cents("o_totalprice").alias("cents")), ("cents",), m.absolute())


_CENTS = "CAST(round({} * 100) AS BIGINT)"
_TOKENS = "list_sort(list_distinct(list_filter(regexp_split_to_array(lower(text), '[^a-z0-9]+'), lambda x: x <> '')))"
_JACCARD = "CASE WHEN len(list_distinct(list_concat(t.tokens, o.tokens))) = 0 THEN 0 ELSE 1 - len(list_intersect(t.tokens, o.tokens)) / len(list_distinct(list_concat(t.tokens, o.tokens))) END"
_EUCLID = "list_distance(t.v, o.v)"

FIXTURES: dict[str, Fixture] = {
    "part_plane": Fixture(part_plane, 100, f"SELECT p_partkey AS obj_id, CAST(p_size * 100 AS BIGINT) AS size, {_CENTS.format('p_retailprice')} AS cents FROM part", "abs(t.size - o.size) + abs(t.cents - o.cents)", 3, 500, 9_000),
    "part_names": Fixture(part_names, 10, "SELECT row_number() OVER (ORDER BY name) AS obj_id, name FROM (SELECT DISTINCT p_name AS name FROM part)", "levenshtein(t.name, o.name)", 3, 3, 9),
    "word_forms": Fixture(
        word_forms, 100,
        "SELECT row_number() OVER (ORDER BY md5(form), form) AS obj_id, form FROM (SELECT DISTINCT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS form FROM documents WHERE lang = 'en') WHERE length(form) BETWEEN 4 AND 20",
        "levenshtein(t.form, o.form)", 3, 3, 18,
    ),
    "doc_sets": Fixture(doc_sets, 100, f"SELECT * FROM (SELECT doc_id AS obj_id, {_TOKENS} AS tokens FROM documents) WHERE len(tokens) > 0", _JACCARD, 3, 0.5, 0.99, 6),
    "embed_sphere": Fixture(embed_sphere, 50, "SELECT vec_id AS obj_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings", _EUCLID, 3, 1.2, 1.6, 6),
    "embed_low": Fixture(embed_low, 50, "SELECT vec_id AS obj_id, CAST(embedding AS DOUBLE[])[1:3] AS v FROM embeddings", _EUCLID, 3, 0.05, 0.4, 6),
    "event_line": Fixture(event_line, 100, f"SELECT event_id AS obj_id, {_CENTS.format('value')} AS cents FROM events", "abs(t.cents - o.cents)", 3, 500, 40_000),
    "geo_tree": Fixture(geo_tree, 1, "SELECT CAST(n_nationkey AS BIGINT) AS obj_id, n_nationkey AS nation, n_regionkey AS region FROM nation", "CASE WHEN t.nation = o.nation THEN 0 WHEN t.region = o.region THEN 1 ELSE 2 END", 3, 2, 1),
    "user_counts": Fixture(
        user_counts, 10,
        "SELECT user_id AS obj_id, map_from_entries(list(struct_pack(k := event_type, v := n) ORDER BY event_type)) AS counts FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) GROUP BY user_id",
        "list_sum(list_transform(list_distinct(list_concat(map_keys(t.counts), map_keys(o.counts))), lambda k: abs(coalesce(t.counts[k], 0) - coalesce(o.counts[k], 0))))", 3, 12, 40,
    ),
    "urls": Fixture(urls, 25, "SELECT page_id AS obj_id, url FROM pages", "levenshtein(t.url, o.url)", 3, 10, 40),
    "turns": Fixture(turns, 100, "SELECT turn * 10000000000 + conv_id AS obj_id, coalesce(text, '') AS text FROM conversations", "levenshtein(t.text, o.text)", 3, 60, 250),
    "line_vec": Fixture(
        line_vec, 100,
        "SELECT row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS obj_id, CAST(l_quantity AS BIGINT) AS q, CAST(round(l_discount * 100) AS BIGINT) AS d, CAST(round(l_tax * 100) AS BIGINT) AS x FROM lineitem",
        "abs(t.q - o.q) + abs(t.d - o.d) + abs(t.x - o.x)", 3, 2, 55,
    ),
    "order_line": Fixture(order_line, 100, f"SELECT o_orderkey AS obj_id, {_CENTS.format('o_totalprice')} AS cents FROM orders", "abs(t.cents - o.cents)", 3, 10_000, 40_000_000),
}
