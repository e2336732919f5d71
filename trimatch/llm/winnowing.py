"""Document fingerprints by winnowing, in DataFrame functions only.

Tokens are words, and single characters of scripts written without spaces. Each k-gram of tokens has a polynomial hash modulo
2**31 - 1; hashes of longer grams are rolled together from shorter ones (1, 2, 4, ... tokens), so their cost does not depend on
k. Each hash is packed above the complement of its position, so the minimum of a window is the least hash at its rightmost
place. Window minima are rolled the same way. What remains are (position, hash) pairs: any run of k + w - 1 tokens that two
texts share leaves them a hash in common.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

PRIME = (1 << 31) - 1
BASE = 1_000_003
LOW = 1 << 32

#: Characters that are tokens by themselves: Thai to Burmese, kana, Han, and compatibility forms.
ALONE = "\\u0e00-\\u109f\\u3040-\\u30ff\\u3400-\\u9fff\\uf900-\\ufaff"
TOKEN = f"[{ALONE}]|[^\\x20\\x09-\\x0D{ALONE}]+"

#: Blocks of consecutive ids; their first ids travel to the driver.
MAX_BLOCKS = 4096


def _rolled(df: DataFrame, at: str, of: str, length: int, joined, name: str) -> DataFrame:
    """Add `at`: for each start, `joined` over `length` neighbours of `of`, by doubling. joined(n) joins a run with the n after it."""
    have, spans = 1, {1: of}
    while 2 * have <= length:
        a, to = spans[have], f"{name}{2 * have}"
        size = F.greatest(F.lit(0), F.size(a) - have)
        df = df.withColumn(to, F.zip_with(F.slice(a, F.lit(1), size), F.slice(a, F.lit(have + 1), size), joined(have)))
        have *= 2
        spans[have] = to
    present, total = spans[have], have
    for n in sorted(spans, reverse=True):
        while total + n <= length:
            to = f"{name}{total + n}"
            size = F.greatest(F.lit(0), F.size(of) - (total + n - 1))
            df = df.withColumn(to, F.zip_with(F.slice(present, F.lit(1), size), F.slice(spans[n], F.lit(total + 1), size), joined(n)))
            present, total = to, total + n
    made = [c for c in {*spans.values(), present} if c != of]
    return df.withColumn(at, F.col(present)).drop(*[c for c in made if c != at])


def _appended(n: int):
    """The polynomial hash of a run of tokens followed by n more."""
    shift = pow(BASE, n, PRIME)
    return lambda x, y: (x * F.lit(shift) + y) % F.lit(PRIME)


def winnow(df: DataFrame, text: str, out: str, *, k: int = 5, window: int = 4) -> DataFrame:
    """df with `out`: array<long> of hash * 2**32 + (2**32 - 1 - position), in order of position. Positions count tokens from 0.

    Under k tokens: one hash of them all at position 0. No token (null, empty or blank text): an empty array."""
    t = f"_{out}_"
    tokens = F.regexp_extract_all(F.coalesce(F.col(text), F.lit("")), F.lit(TOKEN), F.lit(0))
    df = df.withColumn(f"{t}h", F.transform(tokens, lambda x: F.pmod(F.xxhash64(x), F.lit(PRIME))))
    df = _rolled(df, f"{t}g", f"{t}h", k, _appended, f"{t}g_")
    few = F.when(F.size(f"{t}h") > 0, F.array(F.pmod(F.xxhash64(f"{t}h"), F.lit(PRIME)))).otherwise(F.array().cast("array<bigint>"))
    grams = F.when(F.size(f"{t}h") >= k, F.col(f"{t}g")).otherwise(few)
    df = df.withColumn(f"{t}p", F.transform(grams, lambda x, i: x * F.lit(LOW) + (F.lit(LOW - 1) - i))).drop(f"{t}h", f"{t}g")
    df = _rolled(df, f"{t}m", f"{t}p", window, lambda n: lambda x, y: F.least(x, y), f"{t}m_")
    least = F.when(F.size(f"{t}p") >= window, F.array_distinct(f"{t}m")).when(F.size(f"{t}p") > 0, F.array(F.array_min(f"{t}p")))
    return df.withColumn(out, F.coalesce(least, F.array().cast("array<bigint>"))).drop(f"{t}p", f"{t}m")


def hashes(packed: str) -> Column:
    """The distinct hashes of a packed fingerprint."""
    return F.array_distinct(F.transform(packed, lambda x: F.shiftright(x, 32)))


def positions(packed: str) -> Column:
    return F.transform(packed, lambda x: F.lit(LOW - 1) - F.pmod(x, F.lit(LOW)))


def written(packed: str) -> Column:
    """The hashes in order of position, eight hex digits each."""
    return F.lower(F.concat_ws("", F.transform(packed, lambda x: F.lpad(F.hex(F.shiftright(x, 32)), 8, "0"))))


def likeness(a: str, b: str) -> Column:
    """Shared hashes over the mean number of distinct hashes (Dice), 1 for two empty fingerprints. a, b: arrays of hashes."""
    both = F.size(a) + F.size(b)
    return F.when(both == 0, F.lit(1.0)).otherwise(2.0 * F.size(F.array_intersect(a, b)) / both)


def fingerprints(docs: DataFrame, *, text: str = "text", k: int = 5, window: int = 4) -> DataFrame:
    """docs (without its text) with fingerprint_hashes and fingerprint_positions: what winnowing selects, in order of position.

    Null, empty and blank texts: empty arrays. Every other column stays; a column of one of these two names is replaced."""
    made = winnow(docs.drop("_selected"), text, "_selected", k=k, window=window)
    values = F.transform("_selected", lambda x: F.shiftright(x, 32))
    return made.withColumns({"fingerprint_hashes": values, "fingerprint_positions": positions("_selected")}).drop("_selected", text)


def _literals(values: list[int]) -> Column:
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>")


def _block(of: str, cuts: list[int]) -> Column:
    """How many cuts are at or below a value: found among every 64th cut, then among the 64 after it."""
    if not cuts:
        return F.lit(0)
    coarse = F.size(F.filter(_literals(cuts[63::64]), lambda c: c <= F.col(of))) if len(cuts) >= 64 else F.lit(0)
    fine = F.size(F.filter(F.slice(_literals(cuts), coarse * 64 + 1, F.lit(64)), lambda c: c <= F.col(of)))
    return F.coalesce(coarse * 64 + fine, F.lit(0))


def with_successor(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", blocks: int | None = None) -> tuple[DataFrame, list[str], list[str]]:
    """Rows (id, text, next_text, ghost, and order columns), the partition columns and the order columns of the window they lie in.

    The documents are cut into blocks of consecutive ids, and a copy (ghost) of the first document after a block closes it, so
    that no task sees more than a block. Ghosts are to be dropped at the end. The first document follows the last. Equal ids are
    ordered by the hash of their texts; null ids come first."""
    spark = docs.sparkSession
    slim = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"))
    slim = slim.withColumn("oid", F.coalesce("id", F.lit(-(1 << 63))))
    n = slim.count()
    wanted = blocks or min(MAX_BLOCKS, max(4 * int(spark.conf.get("spark.sql.shuffle.partitions")), n // 20_000))
    wanted = max(1, min(wanted, n))
    cuts: list[int] = []
    if wanted > 1:
        cuts = sorted(set(slim.agg(F.percentile_approx("oid", [i / wanted for i in range(1, wanted)], 10_000)).first()[0]))
    placed = slim.withColumn("block", _block("oid", cuts))
    firsts = sorted((r["block"], r["first"]) for r in placed.groupBy("block").agg(F.min("oid").alias("first")).collect())
    placed = placed.withColumns({"tie": F.xxhash64("text"), "ghost": F.lit(False)})
    before = {first: firsts[i - 1][0] for i, (_, first) in enumerate(firsts)} or {0: 0}
    ghosts = placed.filter(F.col("oid").isin(list(before)))
    at = F.array_position(_literals(list(before)), F.col("oid")).cast("int")
    ghosts = ghosts.withColumn("block", F.element_at(_literals(list(before.values())), at).cast("int"))
    rows = placed.unionByName(ghosts.withColumn("ghost", F.lit(True)).select(placed.columns))
    order = ["ghost", "oid", "tie"]
    window = Window.partitionBy("block").orderBy(*order)
    return rows.withColumn("next_text", F.coalesce(F.lead("text").over(window), F.lit(""))), ["block"], order


def edited(text: str, other: str, n: str) -> Column:
    """The text with its last n/4 code points replaced by as many from the start of the other."""
    cut = F.floor(F.col(n) / 4).cast("int")
    return F.concat(F.substring(F.col(text), F.lit(1), F.col(n).cast("int") - cut), F.substring(F.col(other), F.lit(1), cut))


def op1_document_fingerprints(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows, block, order = with_successor(docs)
    rows = rows.withColumn("n_chars", F.length("text").cast("long"))
    rows = rows.withColumn("edited", edited("text", "next_text", "n_chars")).drop("next_text")
    rows = winnow(rows, "text", "own").drop("text")
    rows = rows.withColumns({"edited_sha256": F.sha2("edited", 256), "a": hashes("own")})
    rows = winnow(rows, "edited", "other").drop("edited").withColumn("b", hashes("other"))
    following = F.lead("a").over(Window.partitionBy(*block).orderBy(*order))
    rows = rows.withColumn("c", F.coalesce(following, F.array().cast("array<bigint>"))).filter(~F.col("ghost"))
    return rows.select(
        F.col("id").alias("doc_id"),
        "n_chars",
        "edited_sha256",
        written("own").alias("fingerprint"),
        written("other").alias("edited_fingerprint"),
        likeness("a", "b").alias("near_edited"),
        likeness("a", "c").alias("near_next"),
    )
