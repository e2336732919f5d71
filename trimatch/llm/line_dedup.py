"""Line dedup: a suffix array over line ids by distributed prefix doubling, in DataFrame functions only.

Every non-blank line is a symbol (the XXH64 of its text). Suffixes of the documents' line sequences are ranked by their first 1,
2, 4, ... lines: a round sorts the distinct pairs (rank, rank 2**k lines on) over the cluster and numbers them by running counts.
Suffixes of equal rank after round k form an interval of the suffix array whose longest common prefix is at least 2**k lines; an
interval of any depth m is named by two overlapping ranks, of the first and of the last 2**k of the m lines.

A run of lines that occurs again is deleted, except its first copy (smallest id, then position), where it has at least
`min_words` words. Each such maximal run is the union of its least windows that reach min_words, from a line on or up to a line;
a line has a word at least, so windows have at most min_words lines and ranks are needed to depth 2**floor(log2(min_words))
only. Lines that occur once can be part of no copy and leave before the first round.

A line that fills the table (a third of all rows) is counted before it is exchanged; ranks come back by equi-joins that the
adaptive skew join splits.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trimatch.plans.storage import Workspace

WORD = r"[^\x20\x09-\x0D]+"
MIN_WORDS = 50
#: What op10 asks for: single lines of a few words that stand again go too.
OP10_WORDS = 4
KEY = ["nid", "th"]


def _keyed(docs: DataFrame, id_col: str, text: str) -> DataFrame:
    """The id (null: the least number) and the hash of the text name a document."""
    t = F.coalesce(F.col(text).cast("string"), F.lit(""))
    return docs.withColumns({"_nid": F.coalesce(F.col(id_col).cast("long"), F.lit(-(1 << 63))), "_th": F.xxhash64(t), "_lines": F.split(t, "\n", -1)})


def _sums(df: DataFrame, words: str, longest: int) -> tuple[DataFrame, list[str]]:
    """Columns of the words in 1, 2, 4, ... lines from each line on, by doubling."""
    names, k = [words], 1
    while 2 * k <= longest:
        a, size = names[-1], F.greatest(F.lit(0), F.size(names[-1]) - k)
        names.append(f"_sum{2 * k}")
        df = df.withColumn(names[-1], F.zip_with(F.slice(a, F.lit(1), size), F.slice(a, F.lit(k + 1), size), lambda x, y: x + y))
        k *= 2
    return df, names


def _further(sums: str, span: int, least: int):
    """Step over `span` more lines where that leaves the words under `least`."""

    def step(x, i):
        more = F.get(F.col(sums), i + x["c"])  # null beyond the end
        fits = more.isNotNull() & (x["s"] + more < least)
        return F.when(fits, F.struct((x["c"] + span).alias("c"), (x["s"] + more).alias("s"))).otherwise(x)

    return step


def _least_windows(df: DataFrame, words: str, out: str, least: int) -> DataFrame:
    """Add `out`: for each line, how many lines from it on it takes to reach `least` words; null where the document ends before."""
    df, sums = _sums(df, words, least)
    n = F.size(words)
    step = F.transform(words, lambda x, i: F.struct(F.lit(0).alias("c"), F.lit(0).cast("long").alias("s")))
    df = df.withColumn("_walk", step)
    for k in reversed(range(len(sums))):
        df = df.withColumn("_walk", F.transform("_walk", _further(sums[k], 1 << k, least)))
    enough = F.transform("_walk", lambda x, i: F.when(i + x["c"] < n, x["c"] + 1))
    return df.withColumn(out, enough).drop("_walk", *sums[1:])


def _lines(docs: DataFrame, id_col: str, text: str, min_words: int) -> DataFrame:
    """(nid, th, pos, sym, ahead, back): the non-blank lines, and how many lines from it on or up to it reach min_words."""
    df = _keyed(docs.select(F.col(id_col), F.col(text)), id_col, text)
    counted = F.transform("_lines", lambda x: F.struct(F.xxhash64(x).alias("h"), F.regexp_count(x, F.lit(WORD)).cast("long").alias("w")))
    df = df.select(F.col("_nid").alias("nid"), F.col("_th").alias("th"), F.filter(counted, lambda x: x["w"] > 0).alias("_l"))
    df = df.select("nid", "th", F.transform("_l", lambda x: x["h"]).alias("_h"), F.transform("_l", lambda x: x["w"]).alias("_w"))
    df = _least_windows(df, "_w", "_ahead", min_words)
    df = _least_windows(df.withColumn("_r", F.reverse("_w")), "_r", "_back", min_words).drop("_r")
    cols = F.arrays_zip(F.col("_h").alias("h"), F.col("_ahead").alias("a"), F.reverse("_back").alias("b"))
    rows = df.select("nid", "th", F.posexplode(cols).alias("pos", "x"))
    return rows.select("nid", "th", "pos", F.col("x.h").alias("sym"), F.col("x.a").alias("ahead"), F.col("x.b").alias("back"))


def global_ranks(pairs: DataFrame, keys: list[str], count: str, ws: Workspace, name: str) -> DataFrame:
    """Add `rank`: the rows (by `count`) before a row in the order of `keys`. pairs has each key once.

    Sorted by range over the cluster; ranks within a range come from a window over it, and the offsets of the ranges (one row
    for each partition) from a running sum."""
    sorted_ = pairs.repartitionByRange(*[F.col(k) for k in keys]).withColumn("_range", F.spark_partition_id())
    sorted_ = ws.save(sorted_, name)
    totals = sorted_.groupBy("_range").agg(F.sum(count).alias("t"))
    earlier = F.sum("t").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1))
    offsets = totals.select("_range", F.coalesce(earlier, F.lit(0)).alias("_offset"))
    before = F.coalesce(F.sum(count).over(Window.partitionBy("_range").orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return sorted_.withColumn("_before", before).join(F.broadcast(offsets), "_range").withColumn("rank", F.col("_offset") + F.col("_before")).drop("_range", "_offset", "_before")


def suffix_ranks(lines: DataFrame, ws: Workspace, depth: int) -> DataFrame:
    """lines (nid, th, pos, sym, ...) of symbols that repeat -> with r0 ... r{depth}: ranks by the first 2**k lines among the
    suffixes that have so many repeated lines; null for the others."""
    first = ws.save(global_ranks(lines.groupBy("sym").agg(F.count("*").alias("n")), ["sym"], "n", ws, "sorted-0"), "ranks-0")
    rows = ws.save(lines.join(first.select("sym", F.col("rank").alias("r0")), "sym").drop("sym"), "level-0")
    for k in range(depth):
        at = Window.partitionBy(*KEY).orderBy("pos").rangeBetween(1 << k, 1 << k)
        rows = rows.withColumn("_next", F.first(f"r{k}").over(at))
        rows = ws.save(rows, f"paired-{k}")
        pairs = rows.filter(F.col("_next").isNotNull()).groupBy(f"r{k}", "_next").agg(F.count("*").alias("n"))
        # A pair that occurs once is part of no interval and needs no rank.
        ranked = ws.save(global_ranks(pairs.filter("n > 1"), [f"r{k}", "_next"], "n", ws, f"sorted-{k + 1}"), f"ranks-{k + 1}")
        rows = rows.join(ranked.select(f"r{k}", "_next", F.col("rank").alias(f"r{k + 1}")), [f"r{k}", "_next"], "left").drop("_next")
        rows = ws.save(rows, f"level-{k + 1}")
    return rows


def repeated_spans(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", min_words: int = MIN_WORDS) -> DataFrame:
    """(nid, th, spans): of each document with later copies, array<struct<low, high>> of non-blank lines to delete (high excluded),
    merged and in order."""
    ws = Workspace(docs.sparkSession, "lines")
    lines = ws.save(_lines(docs, id_col, text, min_words), "lines")
    repeated = lines.groupBy("sym").agg(F.count("*").alias("n")).filter("n > 1").select("sym")
    depth = max(0, min_words.bit_length() - 1)
    ranks = suffix_ranks(lines.join(repeated, "sym", "left_semi"), ws, depth)
    ahead = ranks.filter("ahead is not null").select(*KEY, F.col("pos").alias("low"), F.col("ahead").alias("m"))
    back = ranks.filter("back is not null").select(*KEY, (F.col("pos") - F.col("back") + 1).alias("low"), F.col("back").alias("m"))
    windows = ahead.unionByName(back).distinct().withColumn("k", F.floor(F.log2("m")).cast("int"))
    levels = F.array(*[F.col(f"r{k}") for k in range(depth + 1)])
    table = ranks.select(*KEY, "pos", levels.alias("levels"))
    for at, name in ((F.col("low"), "one"), (F.expr("low + m - shiftleft(1, k)"), "two")):
        windows = windows.withColumn("pos", at.cast("int")).join(table, [*KEY, "pos"]).withColumn(name, F.get("levels", F.col("k"))).drop("levels", "pos")
        windows = windows.filter(F.col(name).isNotNull())
    windows = ws.save(windows, "windows")
    own = F.struct("nid", "th", "low")
    intervals = windows.groupBy("m", "one", "two").agg(F.min(own).alias("first"), F.count("*").alias("n")).filter("n > 1")
    later = windows.join(intervals, ["m", "one", "two"]).filter(own > F.col("first")).select(*KEY, "low", (F.col("low") + F.col("m")).alias("high"))
    by_low = Window.partitionBy(*KEY).orderBy("low", "high")
    reach = F.max("high").over(by_low.rowsBetween(Window.unboundedPreceding, -1))
    later = later.withColumn("opens", F.coalesce(F.col("low") > reach, F.lit(True)).cast("int"))
    later = later.withColumn("island", F.sum("opens").over(by_low.rowsBetween(Window.unboundedPreceding, 0)))
    islands = later.groupBy(*KEY, "island").agg(F.min("low").alias("low"), F.max("high").alias("high"))
    return islands.groupBy(*KEY).agg(F.array_sort(F.collect_list(F.struct("low", "high"))).alias("spans"))


def dedup_lines(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", min_words: int = MIN_WORDS) -> DataFrame:
    """docs with text replaced by the text without later copies, plus removed_lines and removed_words (columns of these names
    are replaced). Blank lines between deleted lines go with them. A null text stays null.

    Copies are exact, line by line, of at least min_words words; the first copy in the order of (id, hash of text, line) stays,
    also among copies within one document, where overlapping copies are allowed. Null ids come first. Rows equal in id and text
    are one document that is listed several times: each gets the same text. Empty table: empty result."""
    spans = repeated_spans(docs, id_col=id_col, text=text, min_words=min_words)
    df = _keyed(docs.drop("removed_lines", "removed_words"), id_col, text)
    df = df.join(spans.select(F.col("nid").alias("_nid"), F.col("th").alias("_th"), F.col("spans").alias("_spans")), ["_nid", "_th"], "left")
    hit = F.col("_spans").isNotNull()
    counted = F.transform("_lines", lambda x, i: F.struct(i.alias("i"), F.regexp_count(x, F.lit(WORD)).cast("long").alias("w"), x.alias("line")))
    df = df.withColumn("_all", F.when(hit, counted))
    df = df.withColumn("_full", F.transform(F.filter("_all", lambda x: x["w"] > 0), lambda x: x["i"]))
    # Spans count non-blank lines; here they become places in the text, and blank lines within them go too.
    places = F.transform("_spans", lambda s: F.struct(F.get("_full", s["low"]).alias("low"), (F.get("_full", s["high"] - 1) + 1).alias("high")))
    df = df.withColumn("_spans", places)
    inside = lambda x: F.exists("_spans", lambda s: (s["low"] <= x["i"]) & (x["i"] < s["high"]))
    df = df.withColumn("_gone", F.filter("_all", lambda x: inside(x) & (x["w"] > 0)))
    df = df.withColumn("_kept", F.transform(F.filter("_all", lambda x: ~inside(x)), lambda x: x["line"]))
    out = df.withColumns(
        {
            text: F.when(hit, F.array_join("_kept", "\n")).otherwise(F.col(text)),
            "removed_lines": F.when(hit, F.size("_gone")).otherwise(F.lit(0)),
            "removed_words": F.coalesce(F.aggregate("_gone", F.lit(0).cast("long"), lambda acc, x: acc + x["w"]), F.lit(0).cast("long")),
        }
    )
    return out.drop("_nid", "_th", "_lines", "_spans", "_all", "_full", "_gone", "_kept")


def op10_line_dedup(spark, sf_dir: str) -> DataFrame:
    done = dedup_lines(spark.read.parquet(f"{sf_dir}/documents.parquet"), min_words=OP10_WORDS)
    return done.select("doc_id", "removed_lines", "removed_words", F.length("text").cast("long").alias("kept_chars"), F.sha2("text", 256).alias("kept_sha256"), "text")
