"""Decisions of a stage brought back to its rows, by a key that tells rows apart where ids are null or repeated."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trimatch.plans.storage import Workspace


def with_key(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """docs with _id (long, null stays null) and _th (XXH64 of the text, null as empty)."""
    return docs.withColumns({"_id": F.col(id_col).cast("long"), "_th": F.xxhash64(F.coalesce(F.col(text).cast("string"), F.lit("")))})


def _plain(df: DataFrame, id_: str, th: str) -> DataFrame:
    """The key without nulls, so that it can be joined and partitioned by."""
    return df.withColumns({"_k0": F.coalesce(F.col(id_), F.lit(0)), "_k1": F.col(id_).isNull(), "_k2": F.col(th)})


KEY = ["_k0", "_k1", "_k2"]

#: A sieve has at most 2**SIEVE words of 64 bits, about four keys a word until then.
SIEVE = 17


def _sieve(keys: DataFrame) -> tuple[DataFrame, int]:
    """A Bloom filter of the rows' KEY as (_word, _held), one word for each key, and the number of words. Whatever the number of keys, it is a few MB
    at most; more keys than it has bits for let more rows through."""
    words = 1 << min(SIEVE, max(6, (keys.count() // 4).bit_length()))
    return _hashed(keys, words).groupBy("_word").agg(F.bit_or("_bits").alias("_held")), words


def _hashed(rows: DataFrame, words: int) -> DataFrame:
    """rows with the word and the three bits of their KEY."""
    bit = "shiftleft(1L, cast(shiftright(_hash, {}) & 63 as int))"
    hashed = rows.withColumn("_hash", F.xxhash64(*KEY))
    return hashed.withColumns({"_word": F.pmod("_hash", F.lit(words)), "_bits": F.expr(" | ".join(bit.format(k) for k in (40, 46, 52)))}).drop("_hash")


def _parted(rows: DataFrame, keys: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The rows whose KEY may be among those of keys (all of these, and few others), and the rest; no row is exchanged."""
    sieve, words = _sieve(keys)
    tried = _hashed(rows, words).join(F.broadcast(sieve), "_word", "left")
    may = F.col("_held").bitwiseAND(F.col("_bits")).eqNullSafe(F.col("_bits"))
    return tried.filter(may).select(*rows.columns), tried.filter(~may).select(*rows.columns)


def apply_keys(docs: DataFrame, keys: DataFrame, ws: Workspace, *, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of docs that a stage keeps, one for each key, all columns. keys: (id, th, keep, rows), each key of docs once with the
    number of its rows.

    Only what goes, and keys of several rows, are joined, from a written table. Of docs, only the rows that a Bloom filter of these keys lets
    through take part in the join, so that what is exchanged grows with what goes and not with docs."""
    rows = _plain(with_key(docs, id_col=id_col, text=text), "_id", "_th")
    odd = ws.save(_plain(keys, "id", "th").filter("not keep or rows > 1").select(*KEY, "keep"), "odd-keys")
    rows, others = _parted(rows, odd)
    kept = others.unionByName(rows.join(odd.select(*KEY), KEY, "left_anti").select(*rows.columns)).select(*docs.columns)
    again = odd.filter("keep").select(*KEY)
    if again.isEmpty():
        return kept
    rest = [c for c, kind in docs.dtypes if "map<" not in kind and kind != "variant"]
    number = F.row_number().over(Window.partitionBy(*KEY).orderBy(F.xxhash64(*rest)))
    once = rows.join(again, KEY, "left_semi").withColumn("_number", number).filter("_number = 1")
    return kept.unionByName(once.select(*docs.columns))


def matching(docs: DataFrame, asked: DataFrame, *, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(node, text) of the rows whose key is in asked (node, id, th); equal rows come several times."""
    slim = docs.select(F.col(id_col), F.col(text))
    rows = _plain(with_key(slim, id_col=id_col, text=text), "_id", "_th").select(*KEY, F.col(text).cast("string").alias("text"))
    asked = _plain(asked, "id", "th").select("node", *KEY)
    return _parted(rows, asked)[0].join(asked, KEY).select("node", "text")
