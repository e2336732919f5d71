"""Mixing sources to target weights by iterative proportional fitting, in DataFrame functions only.

Token counts are summed by (source, lang, topic) cell. The cells' weights are raked to the target marginals of each dimension in
turn, for a fixed number of sweeps. A cell's calibrated weight over its tokens is how often its tokens should be seen; documents
are then sampled with a probability in proportion to it, decided by the MD5 of the id.

topic is the document's register, told from its characters and length (see TOPIC).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from trimatch.plans.storage import Workspace

DIMENSIONS = ("source", "lang", "topic")
#: Cells up to this number are raked in one task; more keep their exchanges.
ONE_TASK = 100_000
SYMBOLS = "#$%&*|!"
SWEEPS = 10
SEED = "mix"
#: The share of all tokens that a sample has at least.
BUDGET = 0.5
#: Targets are the observed shares to these powers, normalised: 1 keeps a dimension as it is, 0 makes it even.
POWERS = {"source": 0.7, "lang": 0.5, "topic": 1.0}


def token_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def topic_of(text: str, tokens: str) -> Column:
    """symbols (over 5 % of the characters), else by tokens: empty, short (under 80), medium (under 400), long."""
    n = F.length(text)
    symbols = n - F.length(F.translate(text, SYMBOLS, ""))
    return (
        F.when(symbols * 20 > n, F.lit("symbols")).when(F.col(tokens) == 0, F.lit("empty")).when(F.col(tokens) < 80, F.lit("short"))
        .when(F.col(tokens) < 400, F.lit("medium")).otherwise(F.lit("long"))
    )


def rake(cells: DataFrame, targets: dict[str, dict[str, float] | float], *, amount: str = "tokens", sweeps: int = SWEEPS) -> DataFrame:
    """cells (one row for each combination, an `amount`) with `weight`: amounts scaled so that each dimension's sums follow its
    target. targets: for each dimension the shares by value (values not named get none), or a power of the observed shares.

    Cells of a dimension value without amount keep weight 0. The last dimension's marginal is met exactly, the others as far as
    the sweeps bring them. With no more than ONE_TASK cells (checked) all sweeps run in one task without an exchange."""
    if cells.count() <= ONE_TASK:
        cells = cells.coalesce(1)
    everything = Window.partitionBy(F.lit(1))
    df = cells.withColumns({"weight": F.col(amount).cast("double"), "_all": F.sum(F.col(amount).cast("double")).over(everything)})
    for d, wanted in targets.items():
        own = Window.partitionBy(d)
        if isinstance(wanted, dict):
            share = F.lit(0.0)
            for value, s in wanted.items():
                share = F.when(F.col(d) == value, F.lit(float(s))).otherwise(share)
        else:
            share = F.when(F.col("_all") > 0, F.pow(F.sum(F.col(amount).cast("double")).over(own) / F.col("_all"), F.lit(float(wanted)))).otherwise(0.0)
        df = df.withColumn(f"_share_{d}", share).withColumn(f"_first_{d}", F.row_number().over(own.orderBy(*targets)))
        total = F.sum(F.when(F.col(f"_first_{d}") == 1, F.col(f"_share_{d}"))).over(everything)
        df = df.withColumn(f"_goal_{d}", F.when(total > 0, F.col(f"_share_{d}") / total * F.col("_all")).otherwise(0.0)).drop(f"_share_{d}", f"_first_{d}")
    for _ in range(sweeps):
        for d in targets:
            now = F.sum("weight").over(Window.partitionBy(d))
            df = df.withColumn("weight", F.when(now > 0, F.col("weight") * F.col(f"_goal_{d}") / now).otherwise(0.0))
    return df.drop("_all", *[f"_goal_{d}" for d in targets])


def uniform(id_col: str, seed: str = SEED) -> Column:
    """A number in [0, 1) from the MD5 of the seed and the id."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(id_col).cast("string"), F.lit(""))))
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("double") / F.lit(float(1 << 32))


def _parts(docs: DataFrame, text: str, source: str, lang: str) -> DataFrame:
    """docs with _source, _lang, _topic, _tokens."""
    empty = F.lit("")
    df = docs.withColumns({f"_{k}": F.coalesce(F.col(c).cast("string"), empty) for k, c in (("source", source), ("lang", lang), ("t", text))})
    return df.withColumn("_tokens", token_count(F.col("_t"))).withColumn("_topic", topic_of("_t", "_tokens")).drop("_t")


def probabilities(raked: DataFrame, budget: float | None) -> DataFrame:
    """raked (cells with tokens, and weight for each token) with `probability`.

    budget None: weight over the largest weight, so that no cell's probability is cut and the rarest cell sets the size of the
    sample. Otherwise the same where that samples at least the share `budget` of all tokens; where it doesn't, weights are scaled
    until the expected tokens are that share, and cells that would be seen more than once are taken whole."""
    everything = Window.partitionBy(F.lit(1))
    raked = raked.withColumn("_most", F.max("weight").over(everything))
    rate = F.when(F.col("_most") > 0, 1 / F.col("_most"))
    names = ["_most"]
    if budget is not None:
        # The expected tokens at a scale s are the least over k of (tokens of the k heaviest cells + s times the mass of the others).
        above = everything.orderBy(F.col("weight").desc(), *DIMENSIONS).rowsBetween(Window.unboundedPreceding, -1)
        below = everything.orderBy(F.col("weight").desc(), *DIMENSIONS).rowsBetween(0, Window.unboundedFollowing)
        whole = F.coalesce(F.sum("tokens").over(above), F.lit(0))
        raked = raked.withColumns({"_whole": whole, "_mass": F.sum(F.col("weight") * F.col("tokens")).over(below), "_due": F.lit(budget) * F.sum(F.when(F.col("weight") > 0, F.col("tokens"))).over(everything)})
        raked = raked.withColumn("_scale", F.max(F.when(F.col("_mass") > 0, (F.col("_due") - F.col("_whole")) / F.col("_mass"))).over(everything))
        rate = F.greatest(rate, F.col("_scale"))
        names += ["_whole", "_mass", "_due", "_scale"]
    return raked.withColumn("probability", F.when(F.col("weight") > 0, F.least(F.lit(1.0), F.col("weight") * rate)).otherwise(0.0)).drop(*names)


def _cells(slim: DataFrame, ws: Workspace, targets: dict | None, sweeps: int, budget: float | None) -> DataFrame:
    """(source, lang, topic, weight, probability) of the cells of slim (source, lang, topic, tokens); broadcast if few."""
    cells = ws.save(slim.groupBy(*DIMENSIONS).agg(F.sum("tokens").alias("tokens")), "cells")
    raked = rake(cells, targets or POWERS, sweeps=sweeps)
    raked = raked.withColumn("weight", F.when(F.col("tokens") > 0, F.col("weight") / F.col("tokens")).otherwise(0.0))
    raked = ws.save(probabilities(raked, budget).drop("tokens"), "raked")
    return F.broadcast(raked) if cells.count() <= ONE_TASK else raked


def mixture(
    docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", source: str = "source", lang: str = "lang", targets: dict | None = None, sweeps: int = SWEEPS, seed: str = SEED, budget: float | None = BUDGET
) -> DataFrame:
    """One row per input row: id_col, source, lang, topic, tokens, weight (how often a token of its cell should be seen, relative to
    now), probability (see probabilities), sampled.

    A null source, language or text counts as ''. Texts without tokens have tokens 0; a cell of none has weight and probability
    0. Rows with the same id get the same draw. A hot source is summed before it is exchanged. Empty table: empty result."""
    ws = Workspace(docs.sparkSession, "mixing")
    slim = _parts(docs, text, source, lang).select(F.col(id_col).alias("id"), *[F.col(f"_{d}").alias(d) for d in (*DIMENSIONS, "tokens")])
    slim = ws.save(slim, "tokens")
    out = slim.join(_cells(slim, ws, targets, sweeps, budget), list(DIMENSIONS))
    return out.select(F.col("id").alias(id_col), *DIMENSIONS, "tokens", "weight", "probability", (uniform("id", seed) < F.col("probability")).alias("sampled"))


def sample_mixture(
    docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", source: str = "source", lang: str = "lang", targets: dict | None = None, sweeps: int = SWEEPS, seed: str = SEED, budget: float | None = BUDGET
) -> DataFrame:
    """The rows of docs that the mixture samples, all columns. Each row goes by its own cell, whatever other rows have its id."""
    ws = Workspace(docs.sparkSession, "mixing")
    ws.free()
    parts = _parts(docs, text, source, lang)
    slim = ws.save(parts.select(*[F.col(f"_{d}").alias(d) for d in (*DIMENSIONS, "tokens")]), "tokens")
    cells = _cells(slim, ws, targets, sweeps, budget).select(*[F.col(d).alias(f"_{d}") for d in DIMENSIONS], F.col("probability").alias("_probability"))
    ws.free_all_but("raked")
    return parts.join(cells, [f"_{d}" for d in DIMENSIONS]).filter(uniform(id_col, seed) < F.col("_probability")).select(*docs.columns)


def op3_mixing(spark, sf_dir: str) -> DataFrame:
    # Its SQL has each probability over the largest weight.
    found = mixture(spark.read.parquet(f"{sf_dir}/documents.parquet"), budget=None)
    return found.withColumns({"weight": F.round("weight", 6), "probability": F.round("probability", 6)})


def _oracle(table: str = "documents") -> str:
    goal = lambda d: f"power(sum(tokens) OVER (PARTITION BY {d}) / alltokens, {POWERS[d]})"
    steps = ["c0 AS (SELECT *, sum(tokens) OVER () AS alltokens FROM cells)"]
    steps.append(f"c1 AS (SELECT *, {', '.join(f'{goal(d)} AS s_{d}, row_number() OVER (PARTITION BY {d} ORDER BY source, lang, topic) AS f_{d}' for d in DIMENSIONS)} FROM c0)")
    steps.append(f"r0 AS (SELECT source, lang, topic, tokens, tokens AS weight, {', '.join(f's_{d} / sum(CASE WHEN f_{d} = 1 THEN s_{d} END) OVER () * alltokens AS g_{d}' for d in DIMENSIONS)} FROM c1)")
    n = 0
    for _ in range(SWEEPS):
        for d in DIMENSIONS:
            now = f"sum(weight) OVER (PARTITION BY {d})"
            steps.append(f"r{n + 1} AS (SELECT * REPLACE (CASE WHEN {now} > 0 THEN weight * g_{d} / {now} ELSE 0 END AS weight) FROM r{n})")
            n += 1
    return f"""
WITH d AS (
  SELECT doc_id, coalesce(source, '') AS source, coalesce(lang, '') AS lang, coalesce(text, '') AS t,
         len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS tokens FROM {table}
), s AS (
  SELECT doc_id, source, lang, tokens,
         CASE WHEN (length(t) - length(translate(t, '{SYMBOLS}', ''))) * 20 > length(t) THEN 'symbols' WHEN tokens = 0 THEN 'empty'
              WHEN tokens < 80 THEN 'short' WHEN tokens < 400 THEN 'medium' ELSE 'long' END AS topic FROM d
), cells AS (SELECT source, lang, topic, CAST(sum(tokens) AS DOUBLE) AS tokens FROM s GROUP BY ALL),
{', '.join(steps)},
w AS (SELECT source, lang, topic, CASE WHEN tokens > 0 THEN weight / tokens ELSE 0 END AS weight FROM r{n}),
p AS (SELECT *, CASE WHEN max(weight) OVER () > 0 THEN weight / max(weight) OVER () ELSE 0 END AS probability FROM w)
SELECT doc_id, source, lang, topic, CAST(s.tokens AS BIGINT) AS tokens, round(weight, 6) AS weight, round(probability, 6) AS probability,
       CAST('0x' || substr(md5('{SEED}:' || doc_id), 1, 8) AS BIGINT) / 4294967296.0 < probability AS sampled
FROM s JOIN p USING (source, lang, topic)
"""


ORACLE = _oracle()
