"""SimHash near-dedup by covering locality-sensitive hashing.

A fingerprint holds, for each of 64 bits, whether it is set in over half of the text's feature hashes. Fingerprints within
`radius` differing bits are linked, and documents of one connected component form a group.

Covering masks: bit i carries the vector phi(i) = 2 (i mod 2**radius) + 1 of radius + 1 binary digits, and table v compares the
bits whose vector has an odd product with v. Up to `radius` differing bits span at most `radius` dimensions, so some v is
orthogonal to all of them: in table v the pair's masked values are equal. Every phi is odd, so v = 1 would compare all 64 bits;
it is orthogonal to no bit and is left out. That leaves 2**(radius + 1) - 2 tables, each comparing 32 bits (for even radii up to 6).

Equal fingerprints are folded before the tables are made. Buckets of at most `bucket_limit` fingerprints are compared in memory
and yield a spanning forest of their links. Larger buckets are never compared as a whole:
 - plain links: a pair within `radius` bits has a midpoint within radius / 2 of both. Each fingerprint names the points within
   radius / 2 flips of the bucket's free bits, and fingerprints that share a point are linked to the least of them. This is exact
   and linear in the size of the bucket;
 - links confirmed by a second signature: the bucket is cut into blocks, and pairs of blocks are compared by separate tasks.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial
from itertools import combinations, repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trimatch.llm.batches import slices
from trimatch.llm.components import star_forest
from trimatch.plans.storage import Workspace

SEED = 42
#: Hashes unpacked to bits at once: 4 MB.
CHUNK = 1 << 16


def shingle_hashes(text: str, words: int) -> list[int]:
    """XXH64 of the word shingles, repeats included; A-Z lower-cased, words split at [\\x20\\x09-\\x0D]."""
    w = text.encode().lower().split()
    if not w:
        return []
    found = map(b" ".join, zip(*(w[i:] for i in range(words)), strict=False)) if len(w) > words else [b" ".join(w)]
    return list(map(xxhash.xxh64_intdigest, found, repeat(SEED)))


def long_word_hashes(text: str, least: int = 5) -> list[int]:
    """XXH64 of the distinct words of at least so many bytes, or of all words where there are none."""
    w = set(text.encode().lower().split())
    return list(map(xxhash.xxh64_intdigest, [x for x in w if len(x) >= least] or w, repeat(SEED)))


def majority(hashes: list[int]) -> int:
    """The bits set in over half of the hashes; 0 for none."""
    total = np.zeros(64, dtype=np.int64)
    for i in range(0, len(hashes), CHUNK):
        h = np.array(hashes[i : i + CHUNK], dtype="<u8")
        total += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * total > len(hashes), bitorder="little").view("<u8")[0])


def _signed(values: list[int]) -> pa.Array:
    return pa.array(np.array(values, dtype=np.uint64).view(np.int64), pa.int64())


def _plain(words: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches):
        prints = [majority(shingle_hashes(t or "", words)) for t in b.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([b.column(0), _signed(prints)], ["id", "fp"])


def _remixed(h: np.ndarray) -> np.ndarray:
    """A second 64-bit hash from the first (a bijective mixer)."""
    with np.errstate(over="ignore"):
        h = (h ^ (h >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
        h = (h ^ (h >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
        return h ^ (h >> np.uint64(33))


def _confirmed(words: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches):
        prints, first, second = [], [], []
        for t in b.column(1).to_pylist():
            prints.append(majority(long_word_hashes(t or "")))
            h = np.array(sorted(set(shingle_hashes(t or "", words))), dtype=np.uint64)
            first.append(majority(h))
            second.append(majority(_remixed(h)))
        yield pa.RecordBatch.from_arrays([b.column(0), _signed(prints), _signed(first), _signed(second)], ["id", "fp", "s0", "s1"])


def fingerprints(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", words: int = 4, confirm: bool = False) -> DataFrame:
    """(id, fp): SimHash of the word shingles. With confirm, (id, fp, s0, s1): SimHash of the distinct longer words, and 128 bits
    of SimHash over the distinct shingles to confirm a link by. Null and empty texts: zeros."""
    run, out = (_confirmed, "id long, fp long, s0 long, s1 long") if confirm else (_plain, "id long, fp long")
    return docs.select(F.col(id_col).cast("long"), F.col(text).cast("string")).mapInArrow(partial(run, words), out)


def masks(radius: int) -> list[int]:
    """The bits that each table compares, as unsigned 64-bit numbers."""
    phi = [2 * (i % (1 << radius)) + 1 for i in range(64)]
    return [sum(1 << i for i in range(64) if (phi[i] & v).bit_count() % 2) for v in range(2, 1 << (radius + 1))]


def _as_long(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _buckets(nodes: DataFrame, radius: int, columns: list[str]) -> DataFrame:
    """Each node once for every table: t, bucket (a hash of table and masked bits), and the columns. Should two buckets share a
    hash, more pairs are compared; which are linked doesn't change."""
    keys = F.array(*[F.col("fp").bitwiseAND(F.lit(_as_long(m))) for m in masks(radius)])
    rows = nodes.select(F.posexplode(keys).alias("t", "key"), *columns)
    return rows.select("t", F.xxhash64("t", "key").alias("bucket"), *columns)


def _forest(linked: np.ndarray) -> list[tuple[int, int]]:
    """A spanning forest of a symmetric boolean matrix."""
    left, out = set(range(len(linked))), []
    while left:
        queue = [left.pop()]
        while queue:
            i = queue.pop()
            for j in [j for j in left if linked[i, j]]:
                left.discard(j)
                out.append((i, j))
                queue.append(j)
    return out


def _linked(sig: np.ndarray, other: np.ndarray, limit: int) -> np.ndarray:
    """Which rows of two signature arrays (n x words) are within the limit of differing bits."""
    far = np.zeros((len(sig), len(other)), dtype=np.int16)
    for k in range(sig.shape[1]):
        far += np.bitwise_count(sig[:, k, None] ^ other[None, :, k])
    return far <= limit


LINKS = "a long, b long"


def _links(node: np.ndarray, pairs: list[tuple[int, int]]) -> pa.RecordBatch:
    i = np.array(pairs, dtype=np.int64).reshape(-1, 2)
    return pa.RecordBatch.from_arrays([pa.array(node[i[:, 0]]), pa.array(node[i[:, 1]])], ["a", "b"])


def _in_runs(limit: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (bucket, node, signature...) sorted by bucket -> links within each bucket. A bucket is kept whole across batches; the
    caller has bounded its size."""
    held: list[np.ndarray] | None = None

    def within(cols: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        bucket, node = cols[:2]
        sig = np.stack(cols[2:], axis=1).view(np.uint64)
        start = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
        size = np.diff(np.r_[start, len(bucket)])
        two = start[size == 2]
        if len(two):
            near = np.bitwise_count(sig[two] ^ sig[two + 1]).sum(1, dtype=np.int64) <= limit
            yield _links(node, np.stack([two[near], two[near] + 1], axis=1))
        pairs: list[tuple[int, int]] = []
        for s, n in zip(start[size > 2], size[size > 2], strict=True):
            pairs += [(s + i, s + j) for i, j in _forest(_linked(sig[s : s + n], sig[s : s + n], limit))]
        yield _links(node, pairs)

    for b in batches:
        cols = [c.to_numpy(zero_copy_only=False) for c in b.columns]
        if held is not None:
            cols = [np.concatenate(x) for x in zip(held, cols, strict=True)]
        if not len(cols[0]):
            continue
        earlier = np.flatnonzero(cols[0] != cols[0][-1])
        last = int(earlier[-1]) + 1 if len(earlier) else 0
        held = [c[last:] for c in cols]
        if last:
            yield from within([c[:last] for c in cols])
    if held is not None and len(held[0]):
        yield from within(held)


def _points(radius: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(t, fp) -> (z, fp): the points within radius / 2 flips of the bits that table t does not compare."""
    flips = []
    for m in masks(radius):
        free = [1 << i for i in range(64) if not m >> i & 1]
        flips.append(np.array([sum(c) for n in range(radius // 2 + 1) for c in combinations(free, n)], dtype=np.uint64))
    for b in batches:
        for t, fp in zip(b.column(0).to_pylist(), b.column(1).to_numpy().view(np.uint64), strict=True):
            z = (flips[t] ^ fp).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(z), pa.array(np.full(len(z), fp).view(np.int64))], ["z", "fp"])


def _by_blocks(limit: int, key, pdf):
    """One pair of blocks of a hot bucket -> a spanning forest of the links between and within them."""
    sig = pdf[[c for c in pdf.columns if c in ("fp", "s0", "s1") and (c != "fp" or "s0" not in pdf.columns)]].to_numpy(np.int64).view(np.uint64)
    node = pdf["node"].to_numpy(np.int64)
    found = _links(node, _forest(_linked(sig, sig, limit)))
    return found.to_pandas()


def links(nodes: DataFrame, ws: Workspace, *, radius: int, confirm_bits: int | None = None, bucket_limit: int = 512, block: int = 1024) -> DataFrame:
    """Links (a, b) between nodes (node, fp[, s0, s1]) whose fp differ in at most radius bits (every such pair is in one component
    of the result), or, with confirm_bits, whose s0 and s1 differ in at most so many bits and which meet in a table."""
    if radius % 2 or not 2 <= radius <= 6:
        raise ValueError("radius must be 2, 4 or 6")
    signature = ["s0", "s1"] if confirm_bits is not None else ["fp"]
    limit = confirm_bits if confirm_bits is not None else radius
    rows = _buckets(nodes, radius, ["node", *signature])
    hot = ws.save(rows.groupBy("bucket").agg(F.count("*").alias("n")).filter(F.col("n") > bucket_limit), "hot")
    any_hot = not hot.isEmpty()
    cold = rows.join(hot, "bucket", "left_anti") if any_hot else rows
    cold = cold.select("bucket", "node", *signature).repartition(F.col("bucket")).sortWithinPartitions("bucket")
    found = cold.mapInArrow(partial(_in_runs, limit), LINKS)
    if not any_hot:
        return found
    if confirm_bits is None:
        points = rows.join(hot, "bucket", "left_semi").select("t", "fp").mapInArrow(partial(_points, radius), "z long, fp long")
        points = ws.save(points, "points")
        least = points.groupBy("z").agg(F.min("fp").alias("m"), F.count("*").alias("n")).filter("n > 1").select("z", "m")
        return found.unionByName(points.join(least, "z").filter("fp <> m").select(F.col("fp").alias("a"), F.col("m").alias("b")))
    parts = F.ceil(F.col("n") / block).cast("int")
    own = F.pmod(F.xxhash64("node"), F.col("parts")).cast("int")
    dealt = rows.join(hot.select("bucket", parts.alias("parts")), "bucket").withColumn("own", own)
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    dealt = dealt.select("bucket", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "node", *signature)
    return found.unionByName(dealt.groupBy("bucket", "i", "j").applyInPandas(partial(_by_blocks, limit), LINKS))


def near_groups(
    docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", words: int = 4, radius: int = 4, confirm_bits: int | None = None, bucket_limit: int = 512
) -> DataFrame:
    """One row per input row: id_col, fingerprint (16 hex digits), component_id (smallest id reachable over links).

    words and radius as in the module's head. With confirm_bits, candidates come from SimHash of the longer words and a link also
    needs the 128 shingle bits to differ in at most so many places. A null or empty text has fingerprint zero and is linked like
    any other. Repeated ids: each row has its own fingerprint, links count for the id's rows separately. Null ids are rows too,
    and never name a component unless all its ids are null. Empty table: empty result."""
    ws = Workspace(docs.sparkSession, "simhash")
    confirm = confirm_bits is not None
    prints = ws.save(fingerprints(docs, id_col=id_col, text=text, words=words, confirm=confirm), "prints")
    key = ["fp", "s0", "s1"] if confirm else ["fp"]
    own = F.xxhash64(*key) if confirm else F.col("fp")
    nodes = ws.save(prints.groupBy(*key).agg(F.min("id").alias("rep")).withColumn("node", own), "nodes")
    roots = star_forest(links(nodes, ws, radius=radius, confirm_bits=confirm_bits, bucket_limit=bucket_limit), ws)
    named = nodes.join(roots, nodes["node"] == roots["a"], "left").select(*key, "rep", F.coalesce("b", "node").alias("root"))
    least = named.groupBy("root").agg(F.min("rep").alias("component_id"), F.count("*").alias("size"))
    # Only components of several fingerprints need the second join; the rest name themselves.
    named = named.join(least.filter("size > 1").select("root", "component_id"), "root", "left")
    named = named.select(*key, F.coalesce("component_id", "rep").alias("component_id"))
    out = prints.join(named, key)
    return out.select(F.col("id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def drop_near_copies(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The rows of docs whose id is the smallest of its group, all columns."""
    gone = near_groups(docs, id_col=id_col, text=text, **options).filter(F.col(id_col) != F.col("component_id"))
    return docs.join(gone.select(F.col(id_col).alias("_gone")), F.col(id_col) == F.col("_gone"), "left_anti")


def op9_simhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    return near_groups(spark.read.parquet(f"{sf_dir}/documents.parquet"), words=4, radius=4)
