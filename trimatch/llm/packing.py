"""Packing by power-of-two decomposition.

A document of L tokens (its closing id included) is cut into floor(L / limit) pieces of `limit` tokens and one piece for each
binary digit of the rest, longest first. Every piece is a sequence by itself, so no sequence crosses documents and none is
padded. Equal lengths share a bucket (the logarithm of the length); batches are drawn from one bucket at a time.

Ids are those of the `tokenizers` library. Where the tokenizer's file is plain byte-level BPE (checked: see plain_byte_bpe), they
are computed with tiktoken from the same vocabulary, six times as fast; tests hold the two against each other over all code points.
`tokenizers` itself reads the texts that tiktoken's pattern can't be trusted with (a run of white space of LONG_WHITE characters
overflows its stack; an added token's string in the text), and every text of any other tokenizer file.
"""

from __future__ import annotations

import json
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache, partial

import numpy as np
import pyarrow as pa
import tiktoken
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trimatch.llm.batches import slices

LIMIT = 1024
CLOSING_ID = 0
#: How byte-level BPE cuts a text before merging (fixed values of that tokenizer).
PIECES = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""

#: Runs of white space from this length on are left to `tokenizers`.
LONG_WHITE = 10_000
_LONG_WHITE = re.compile(rf"\s{{{LONG_WHITE}}}")


def default_path() -> str:
    from trimatch import _tokenizer_assets

    return str(_tokenizer_assets.path("byte_bpe_50k.json"))


def _byte_of() -> dict[str, int]:
    """Byte-level BPE writes a printable byte as itself and the others, in order, as characters from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + n): b for n, b in enumerate(rest)}


def plain_byte_bpe(spec: dict) -> bool:
    """Whether the file says byte-level BPE cut by PIECES, whose merges come in the order of their ids, and nothing else."""
    model, pre = spec["model"], spec.get("pre_tokenizer") or {}
    if model.get("type") != "BPE" or pre.get("type") != "ByteLevel" or pre.get("add_prefix_space") or not pre.get("use_regex", True):
        return False
    if spec.get("normalizer") or spec.get("truncation") or any(model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "end_of_word_suffix", "ignore_merges")):
        return False
    pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
    made = [model["vocab"].get(a + b, -1) for a, b in pairs]
    letters, byte_of = [w for w in model["vocab"] if len(w) == 1], _byte_of()
    return len(letters) == 256 and set(letters) == set(byte_of) and made == sorted(set(made)) and len(made) + 256 == len(model["vocab"]) and (not made or max(model["vocab"][w] for w in letters) < made[0])


class Encoder:
    """Ids of texts by the tokenizer of a file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.path, self.exact, self.fast = path, None, None
        self.added = [t["content"] for t in spec.get("added_tokens") or ()]
        if plain_byte_bpe(spec):
            byte_of = _byte_of()
            ranks = {bytes(byte_of[c] for c in word): i for word, i in spec["model"]["vocab"].items() if word not in self.added}
            self.fast = tiktoken.Encoding("packing", pat_str=PIECES, mergeable_ranks=ranks, special_tokens={})

    def slow(self, text: str) -> list[int]:
        if self.exact is None:
            from tokenizers import Tokenizer

            self.exact = Tokenizer.from_file(self.path)
        return self.exact.encode(text, add_special_tokens=False).ids

    def ids(self, text: str) -> list[int]:
        if self.fast is None or any(s in text for s in self.added) or (len(text) >= LONG_WHITE and _LONG_WHITE.search(text)):
            return self.slow(text)
        return self.fast.encode_ordinary(text)


@lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    return Encoder(path)


def piece_lengths(n: int, limit: int = LIMIT) -> list[int]:
    """n as pieces of `limit` (a power of two) and the binary digits of the rest, longest first."""
    whole, rest = divmod(n, limit)
    return [limit] * whole + [1 << b for b in reversed(range(limit.bit_length() - 1)) if rest >> b & 1]


FIELDS = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, bucket int"


def _pack(path: str, limit: int, keep_ids: bool, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    enc = encoder(path)
    following = TaskContext.get().partitionId() << 40
    for batch in slices(batches):
        docs, starts, lengths, crcs, totals, held = [], [], [], [], [], []
        for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            ids = np.array(enc.ids(text or "") + [CLOSING_ID], dtype="<u4")
            cut, at = piece_lengths(len(ids), limit), 0
            docs += [doc] * len(cut)
            totals += [len(ids)] * len(cut)
            lengths += cut
            for n in cut:
                starts.append(at)
                crcs.append(zlib.crc32(ids[at : at + n]))
                if keep_ids:
                    held.append(ids[at : at + n])
                at += n
        lengths = np.array(lengths, dtype=np.int64)
        order = np.argsort(-lengths, kind="stable")  # equal lengths side by side
        take = lambda x: pa.array(x, pa.int64()).take(order)
        columns = [take(docs), take(starts), take(lengths), take(crcs), take(totals)]
        columns += [pa.array(following + np.arange(len(order))), pa.array(np.zeros(len(order), dtype=np.int64))]
        columns += [pa.array(np.log2(lengths[order]).astype(np.int32), pa.int32())]
        names = [x.split()[0] for x in FIELDS.split(", ")]
        if keep_ids:
            columns.append(pa.array([held[i] for i in order], pa.list_(pa.int32())))
            names.append("ids")
        following += len(order)
        yield pa.RecordBatch.from_arrays(columns, names)


def pack(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", path: str | None = None, limit: int = LIMIT, keep_ids: bool = True) -> DataFrame:
    """One row per piece: id_col, start (ids of the document before it), length, ids_crc32, doc_tokens, sequence_id, offset (0: a
    piece is a sequence), bucket (log2 of the length) and, with keep_ids, the ids.

    A null or empty text is the closing id alone. Repeated rows are packed each for itself. Sequence ids count up within a task
    of the scan, whose number is in the bits above 40. No exchange; memory is a slice of an Arrow batch. Empty table: no rows."""
    if limit < 1 or limit & (limit - 1):
        raise ValueError("limit must be a power of two")
    out = FIELDS + (", ids array<int>" if keep_ids else "")
    slim = docs.select(F.col(id_col).cast("long"), F.col(text).cast("string"))
    return slim.mapInArrow(partial(_pack, path or default_path(), limit, keep_ids), out).withColumnRenamed("doc_id", id_col)


def write_buckets(pieces: DataFrame, path: str) -> None:
    """Write the pieces as Parquet, a folder for each bucket, so that a batch reads sequences of one length."""
    pieces.write.partitionBy("bucket").parquet(path)


def op5_packing(spark, sf_dir: str) -> DataFrame:
    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"), keep_ids=False)
