"""Near copies by covering SimHash, each link checked by the exact Jaccard similarity of word shingle sets.

1. Fingerprints. A text has PRINTS SimHashes of 64 bits over its distinct longer words: the first of the words' hashes, the others of
   the same hashes mixed again. An edit changes few distinct words, whereas it changes several shingles for each word.
2. Candidates. Texts meet that differ in at most `radius` bits of one of the fingerprints, by the covering tables of `simhash`, a
   fingerprint at a time. No such pair is missed, however full a bucket is.
3. Check. A link's sets of shingles of `words` words have a Jaccard similarity of at least num / den. Each bucket's texts are first
   compared with one of them, which links most of a large group; of the rest only pairs are compared that share enough of what sets
   them apart from the texts around them (`near_copies`), so that a large group of near copies isn't compared pair by pair.

A pair of similar texts whose fingerprints all differ in more bits isn't a link: README has the share of them."""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial, reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trimatch.llm.batches import slices
from trimatch.llm.near_copies import Meeting, _lists, _name, _set, fold, keep_first, links, met, sets_reader
from trimatch.llm.rows import with_key
from trimatch.llm.simhash import _buckets, _remixed, long_word_hashes, majority
from trimatch.plans.storage import Workspace

#: Fingerprints of a text.
PRINTS = 4


def word_prints(text: str | None, count: int = PRINTS) -> np.ndarray:
    """SimHashes over the distinct longer words, each from hashes of its own; zeros for a text without words."""
    h, found = np.array(long_word_hashes(text or ""), dtype=np.uint64), []
    for k in range(count):
        found.append(majority(h))
        with np.errstate(over="ignore"):
            h = _remixed(h + np.uint64(k + 1))
    return np.array(found, dtype=np.uint64).view(np.int64)


def _printed(words: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, th, text) -> (id, th, node, more, prints)."""
    for b in slices(batches):
        texts = b.column(2).to_pylist()
        names = np.array([_name(_set(t, words)) for t in texts], dtype=np.int64).reshape(-1, 2)
        yield pa.RecordBatch.from_arrays(
            [b.column(0), b.column(1), pa.array(names[:, 0]), pa.array(names[:, 1]), _lists([word_prints(t) for t in texts])], ["id", "th", "node", "more", "prints"]
        )


def within_bits(radius: int) -> Meeting:
    """Fingerprints that differ in at most radius bits."""
    apart = lambda a, b: np.bitwise_count((a[0][:, None] ^ b[0][None]).view(np.uint64))
    return Meeting({"fp": "long"}, lambda a, b: apart(a, b) <= radius, lambda a, b: F.bit_count(a[0].bitwiseXOR(b[0])) <= radius)


def within_bits_of_any(radius: int) -> Meeting:
    """Texts of whose fingerprints one pair differs in at most radius bits: just those that meet in a table."""
    one = within_bits(radius)
    return Meeting({f"fp{k}": "long" for k in range(PRINTS)}, lambda a, b: reduce(np.logical_or, [one.matrix([x], [y]) for x, y in zip(a, b, strict=True)]))


def drop_near_copies(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", words: int = 5, num: int = 4, den: int = 5, radius: int = 4, limit: int = 512, block: int = 1024) -> DataFrame:
    """docs, all columns, with one row of each group of near copies: the one with the smallest id.

    Groups are the components of the links of the module's head. Texts with equal sets of shingles are one node; null texts and texts without
    words are one group. Equal rows and rows with the same id are told apart by their text, then by number; a null id is the last choice.
    Empty table: empty result."""
    ws = Workspace(docs.sparkSession, "simhash-copies")
    ws.free()
    keyed = with_key(docs, id_col=id_col, text=text).select("_id", "_th", F.col(text).cast("string").alias("text"))
    prints = keyed.mapInArrow(partial(_printed, words), "id long, th long, node long, more long, prints array<long>")
    prints = ws.save(prints.withColumn("row", F.monotonically_increasing_id()), "prints")
    # Equal sets of shingles hold the same words, and so have the same fingerprints.
    folded = fold(prints, ws, F.first("prints").alias("prints"))
    prints = ws.save(prints.select("id", "th"), "rows")
    ws.free("prints")
    meeting, tables = within_bits(radius), []
    for k in range(PRINTS):
        rows = _buckets(folded.select("node", F.col("prints")[k].alias("fp")), radius, ["node", "fp"])
        rows = rows.select(F.xxhash64("bucket", F.lit(k)).alias("key"), "node", "fp").repartition(F.col("key")).sortWithinPartitions("key", "node")
        tables.append(ws.save(rows.mapInArrow(met, meeting.schema), f"met-{k}"))
        ws.free()  # the exchange of all rows
    found = ws.save(reduce(DataFrame.unionByName, tables), "met")
    ws.free(*[f"met-{k}" for k in range(PRINTS)])
    sets_of = sets_reader(docs, folded, ws, id_col=id_col, text=text, words=words)
    own = folded.select("node", *[F.col("prints")[k].alias(f"fp{k}") for k in range(PRINTS)])
    found = links(sets_of, found, ws, meeting=meeting, always=within_bits_of_any(radius), own=own, num=num, den=den, limit=limit, block=block)
    return keep_first(docs, prints, folded, found, ws, id_col=id_col, text=text)
