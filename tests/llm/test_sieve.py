"""What the near-dedup stage exchanges: no document but those asked for, and what met once."""

import re

from pyspark.sql import functions as F

from trimatch.llm import near_copies, rows
from trimatch.plans.storage import Workspace


def test_few_rows_but_those_asked_for_are_exchanged(spark):
    docs = spark.range(20000).select(F.when(F.col("id") > 4, F.col("id")).alias("doc_id"), F.concat(F.lit("text "), F.col("id") % 9000).alias("text"))
    keyed = rows._plain(rows.with_key(docs), "_id", "_th")
    asked = keyed.filter("_k0 % 100 = 7 or _k1")
    may, others = rows._parted(keyed, asked)
    assert may.join(asked.select(*rows.KEY), rows.KEY, "left_semi").count() == asked.count() == 205
    assert may.count() + others.count() == 20000 and may.count() < 1000
    plan = may._jdf.queryExecution().executedPlan().toString()
    assert not re.search(r"Exchange hashpartitioning\(_k", plan)


def test_a_full_sieve_changes_no_result(spark, monkeypatch):
    monkeypatch.setattr(rows, "SIEVE", 6)
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.concat(F.lit("text "), "id").alias("text"))
    keys = rows.with_key(docs).select(F.col("_id").alias("id"), F.col("_th").alias("th"), (F.col("_id") % 3 != 0).alias("keep"), F.lit(1).alias("rows"))
    ws = Workspace(spark, "test-sieve")
    assert sorted(r.doc_id for r in rows.apply_keys(docs, keys, ws).collect()) == [i for i in range(3000) if i % 3]
    asked = keys.filter("not keep").select(F.col("id").alias("node"), "id", "th")
    assert rows.matching(docs, asked).count() == 1000


def test_no_join_counts_the_rows_of_a_key(spark, monkeypatch):
    """The rows that met are read once for their key's counts."""
    plans = []
    real = Workspace.save
    monkeypatch.setattr(Workspace, "save", lambda self, df, name: plans.append((name, df._jdf.queryExecution().optimizedPlan().toString())) or real(self, df, name))
    text = " ".join(f"word{i}" for i in range(60))
    docs = spark.createDataFrame([(i, text.replace("word7 ", f"w{i} ")) for i in range(20)], "doc_id long, text string")
    assert near_copies.drop_near_copies(docs).count() == 1
    plan = dict(plans)["several"]
    assert "Window" in plan and plan.count("Join") == 1
