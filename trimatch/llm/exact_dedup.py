"""Exact dedup over an extendible-hash index kept in shared files.

Texts are equal when they are identical after deleting every character of [\\x20\\x09-\\x0D]; a null text counts as empty.

1. Histogram. Spark hashes every normalised text (XXH64) and counts bytes of distinct keys by key prefix.
2. Directory. The driver starts with one bucket and splits any overfull one on its next key bit; a split below the global
   depth only redirects entries, one at the global depth doubles the directory. Its size is bounded by MAX_DEPTH.
3. Fold. Each task folds the equal texts of a batch into one record (bytes compared), so that a text held by a third of all
   rows reaches its owner as one record a batch.
4. Index. Records go to the owner of their bucket's key range, sorted by key. The owner walks each key's chain, compares bytes
   with every chain head, and writes bucket files to the shared folder: the bytes once for each chain head, the ids of the
   copies beside them.
5. Resolution. Classes (key, chain) are summed from the files without their texts and joined back to the folded ids.

Nothing but the directory and its histogram reaches the driver; no task holds more of a class than one batch's ids.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trimatch.llm.batches import slices
from trimatch.llm.rows import apply_keys, with_key
from trimatch.plans.storage import Workspace

#: The directory has at most 2**MAX_DEPTH entries of 4 bytes: 4 MB.
MAX_DEPTH = 20
#: Normalised bytes of distinct texts that one bucket file may hold before it splits.
BUCKET_BYTES = 32 << 20
WHITE = b"\x20\x09\x0a\x0b\x0c\x0d"
SEED = 42


def normalised(col):
    """The text without the characters that equality ignores."""
    return F.translate(F.coalesce(col, F.lit("")), WHITE.decode(), "")


class Directory:
    """Extendible-hash directory over the top bits of an unsigned 64-bit key.

    entries[p] is the bucket of the keys whose top `depth` bits are p; buckets are numbered in key order, so that a bucket is
    a range of keys."""

    def __init__(self, weights: dict[int, int], bits: int, capacity: int):
        self.depth, self.bits = 0, bits
        local = [(0, 0)]  # (prefix, local depth) of each bucket, in key order
        sums = np.zeros(1 << bits, dtype=np.int64)
        for prefix, weight in weights.items():
            sums[prefix] += weight
        total = np.concatenate([[0], np.cumsum(sums)])

        def load(prefix: int, depth: int) -> int:
            low = prefix << (bits - depth)
            return int(total[low + (1 << (bits - depth))] - total[low])

        done: list[tuple[int, int]] = []
        while local:
            prefix, depth = local.pop()
            if depth < bits and load(prefix, depth) > capacity:
                self.depth = max(self.depth, depth + 1)  # doubling, when the bucket was at the global depth
                local += [(2 * prefix + 1, depth + 1), (2 * prefix, depth + 1)]
            else:
                done.append((prefix, depth))
        self.entries = np.empty(1 << self.depth, dtype=np.int32)
        for number, (prefix, depth) in enumerate(done):
            low = prefix << (self.depth - depth)
            self.entries[low : low + (1 << (self.depth - depth))] = number
        self.local_depths = [depth for _, depth in done]

    @property
    def buckets(self) -> int:
        return len(self.local_depths)

    def bucket(self, keys: np.ndarray) -> np.ndarray:
        """Buckets of unsigned 64-bit keys."""
        if not self.depth:
            return np.zeros(len(keys), dtype=np.int32)
        return self.entries[(keys >> np.uint64(64 - self.depth)).astype(np.int64)]


def _weights(docs: DataFrame, text: str, bits: int, key_bits: int) -> tuple[dict[int, int], int]:
    """Bytes of distinct keys by key prefix (2**bits rows at most) and their sum."""
    norm = docs.select(normalised(F.col(text)).alias("t"))
    key = F.xxhash64("t")
    if key_bits < 64:
        key = F.shiftright(key, 64 - key_bits).bitwiseAND((1 << key_bits) - 1)
        key = F.shiftleft(key, 64 - key_bits)
    by_key = norm.select(key.alias("k"), F.octet_length("t").cast("long").alias("b")).groupBy("k").agg(F.max("b").alias("b"))
    rows = (
        by_key.groupBy(F.shiftrightunsigned("k", 64 - bits).alias("p")).agg(F.sum(F.col("b") + F.lit(64)).alias("w")).collect()
    )
    found = {int(r["p"]): int(r["w"]) for r in rows}
    return found, sum(found.values())


RECORD = "bucket int, key long, sha string, norm binary, ids array<long>, best_chars long, best_id long, n long"
INDEXED = "bucket int, key long, chain int, sha string, head binary, ids array<long>, best_chars long, best_id long, n long"


def _better(chars: int, doc: int | None, best: tuple[int, int | None]) -> bool:
    """More code points first, then the smaller id; a null id comes last."""
    return (-chars, doc is None, doc or 0) < (-best[0], best[1] is None, best[1] or 0)


def _fold(directory: Directory, key_bits: int):
    cut = (1 << 64) - (1 << (64 - key_bits))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 2048):
            held: dict[bytes, list] = {}
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                text = text or ""
                norm = text.encode().translate(None, WHITE)
                own = held.get(norm)
                if own is None:
                    held[norm] = [[doc], len(text), doc]
                else:
                    own[0].append(doc)
                    if _better(len(text), doc, (own[1], own[2])):
                        own[1:] = [len(text), doc]
            norms = list(held)
            keys = np.array([xxhash.xxh64_intdigest(x, SEED) & cut for x in norms], dtype=np.uint64)
            rows = list(held.values())
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(directory.bucket(keys), pa.int32()),
                    pa.array(keys.view(np.int64), pa.int64()),
                    pa.array([hashlib.sha256(x).hexdigest() for x in norms], pa.string()),
                    pa.array(norms, pa.binary()),
                    pa.array([r[0] for r in rows], pa.list_(pa.int64())),
                    pa.array([r[1] for r in rows], pa.int64()),
                    pa.array([r[2] for r in rows], pa.int64()),
                    pa.array([len(r[0]) for r in rows], pa.int64()),
                ],
                ["bucket", "key", "sha", "norm", "ids", "best_chars", "best_id", "n"],
            )

    return run


def _own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Walk records sorted by key; a chain holds the different texts of the present key only."""
    present: int | None = None
    chain: list[bytes] = []
    for batch in batches:
        numbers, heads = [], []
        for key, norm in zip(batch.column(1).to_pylist(), batch.column(3), strict=True):
            if key != present:
                present, chain = key, []
            norm = norm.as_py()
            try:
                numbers.append(chain.index(norm))
                heads.append(None)
            except ValueError:
                numbers.append(len(chain))
                heads.append(norm)
                chain.append(norm)
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(1), pa.array(numbers, pa.int32()), batch.column(2), pa.array(heads, pa.binary()), *batch.columns[4:]],
            ["bucket", "key", "chain", "sha", "head", "ids", "best_chars", "best_id", "n"],
        )


def build_index(
    docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", bucket_bytes: int = BUCKET_BYTES, key_bits: int = 64, workspace: Workspace | None = None
) -> tuple[DataFrame, Directory]:
    """Bucket files of the extendible-hash index (columns INDEXED) and the directory that leads to them.

    bucket is the range of keys; chain numbers the different texts of a key; head holds the normalised bytes where a record
    opens a chain entry, else null. key_bits under 64 shortens keys, which makes collisions, for tests. Empty input: no rows."""
    ws = workspace or Workspace(docs.sparkSession, "exact-index")
    bits = min(MAX_DEPTH, 14)
    weights, total = _weights(docs, text, bits, key_bits)
    if total // bucket_bytes > 1 << (bits - 2):
        bits = MAX_DEPTH
        weights, total = _weights(docs, text, bits, key_bits)
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    capacity = max(1, min(bucket_bytes, max(total // (2 * parts), 1 << 16)), total >> (MAX_DEPTH - 2))
    directory = Directory(weights, bits, capacity)
    records = docs.select(F.col(id_col).cast("long"), F.col(text).cast("string")).mapInArrow(_fold(directory, key_bits), RECORD)
    owned = records.repartitionById(directory.buckets, F.col("bucket")).sortWithinPartitions("key", "sha", "best_id")
    return ws.save(owned.mapInArrow(_own, INDEXED), "buckets"), directory


def exact_dedup(
    docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", bucket_bytes: int = BUCKET_BYTES, key_bits: int = 64, workspace: Workspace | None = None
) -> DataFrame:
    """One row per input row: id_col, keep_id, group_size, kept, text_sha256 (of the normalised UTF-8 text).

    Of equal texts the row with most code points in the original text stays, then the one with the smallest id. Repeated ids
    are rows of their own; a repeat of the id that stays in the same group is kept once per row, as ids are all it goes by. A
    null id is the last choice. Extra columns don't matter; an empty table gives an empty result."""
    index, _ = build_index(docs, id_col=id_col, text=text, bucket_bytes=bucket_bytes, key_bits=key_bits, workspace=workspace)
    slim = index.drop("head")
    best = F.struct((-F.col("best_chars")).alias("c"), F.col("best_id").isNull().alias("u"), F.col("best_id").alias("id"))
    classes = slim.groupBy("key", "chain").agg(F.min(best).alias("best"), F.sum("n").alias("group_size"))
    several = classes.filter("group_size > 1").select("key", "chain", F.col("best.id").alias("keep"), "group_size")
    member = F.explode("ids").alias("id")
    joined = slim.join(several, ["key", "chain"], "left").select(member, F.col("n"), "keep", "group_size", "sha")
    alone = F.col("group_size").isNull()
    keep = F.when(alone, F.col("id")).otherwise(F.col("keep"))
    return joined.select(
        F.col("id").alias(id_col),
        keep.alias("keep_id"),
        F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"),
        F.col("id").eqNullSafe(keep).alias("kept"),
        F.col("sha").alias("text_sha256"),
    )


def drop_copies(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """docs, all columns, with one row of each class of equal texts: the one that exact_dedup keeps. Rows with the same id are told
    apart by their text, equal rows by number."""
    ws = Workspace(docs.sparkSession, "exact-copies")
    ws.free()
    keyed = with_key(docs, id_col=id_col, text=text).select("_id", "_th", F.col(text).cast("string").alias("t"))
    keyed = keyed.withColumn("k", F.xxhash64(F.col("_id").isNull(), "_id", "_th"))
    member = exact_dedup(keyed, id_col="k", text="t", workspace=ws).filter("group_size > 1").select("k", F.col("keep_id").alias("class")).distinct()
    chars = F.length(F.coalesce("t", F.lit("")))
    keys = keyed.groupBy("k", F.col("_id").alias("id"), F.col("_th").alias("th")).agg(F.max(chars).alias("chars"), F.count("*").alias("rows"))
    own = F.struct((-F.col("chars")).alias("c"), F.col("id").isNull().alias("u"), "id", "th").alias("own")
    # Only keys of classes of several rows are written; those alone stay as they are.
    members = ws.save(keys.join(member, "k").select("id", "th", "rows", "class", own), "members")
    ws.free("buckets")
    best = members.groupBy("class").agg(F.min("own").alias("best"))
    kept = apply_keys(docs, members.join(best, "class").select("id", "th", (F.col("own") == F.col("best")).alias("keep"), "rows"), ws, id_col=id_col, text=text)
    ws.free("members")
    return kept


def op8_exact_dedup(spark, sf_dir: str) -> DataFrame:
    return exact_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))


ORACLE = r"""
WITH d AS (
  SELECT doc_id, length(coalesce(text, '')) AS chars, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS norm FROM documents
), w AS (
  SELECT doc_id, norm,
         first_value(doc_id) OVER (PARTITION BY norm ORDER BY chars DESC, doc_id) AS keep_id,
         count(*) OVER (PARTITION BY norm) AS group_size
  FROM d
)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(norm) AS text_sha256 FROM w
"""
