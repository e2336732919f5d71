import json
import random
import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from trimatch.llm.packing import default_path, encoder, pack, piece_lengths, plain_byte_bpe, write_buckets


@pytest.fixture(scope="module")
def reference():
    return Tokenizer.from_file(default_path())


def test_ids_equal_the_tokenizers_library_over_all_code_points(reference):
    enc = encoder(default_path())
    points = [chr(i) for i in range(0x110000) if not 0xD800 <= i < 0xE000]
    texts = []
    for n in range(0, len(points), 97):
        group = points[n : n + 97]
        texts += ["".join(group), " ".join(group), "a".join(group), "1 ".join(group), "  ".join(group)]
    want = [e.ids for e in reference.encode_batch(texts, add_special_tokens=False)]
    wrong = [t for t, w in zip(texts, want, strict=True) if enc.ids(t) != w]
    assert not wrong


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet=st.characters(exclude_categories=["Cs"])) | st.text(alphabet="aA1 \n\t'.<|>endoftxsré中") | st.just("x<|endoftext|>y"))
def test_ids_of_any_text(text):
    assert encoder(default_path()).ids(text) == Tokenizer.from_file(default_path()).encode(text, add_special_tokens=False).ids


@pytest.mark.parametrize("text", [" " * 1_200_000 + "a", "\n" * 1_200_000 + "b", "a" + "\t" * 10_000, " \n\t" * 4_000, "a" * 300_000, "x" + "\u3000" * 20_000 + "y"])
def test_long_runs(reference, text):
    assert encoder(default_path()).ids(text) == reference.encode(text, add_special_tokens=False).ids


def test_long_white_space_is_packed(spark):
    docs = spark.createDataFrame([(1, " " * 2_000_000 + "a"), (2, "\n" * 2_000_000), (3, None)], "doc_id long, text string")
    got = {r["doc_id"]: (r["n"], r["t"]) for r in pack(docs).groupBy("doc_id").agg({"length": "sum", "doc_tokens": "max"}).toDF("doc_id", "n", "t").collect()}
    ids = encoder(default_path()).slow
    want = {1: len(ids(" " * 2_000_000 + "a")) + 1, 2: len(ids("\n" * 2_000_000)) + 1, 3: 1}
    assert got == {k: (n, n) for k, n in want.items()}


def test_only_plain_byte_level_files_take_the_fast_way(tmp_path):
    with open(default_path(), encoding="utf-8") as f:
        spec = json.load(f)
    assert plain_byte_bpe(spec)
    assert not plain_byte_bpe(spec | {"pre_tokenizer": spec["pre_tokenizer"] | {"add_prefix_space": True}})
    assert not plain_byte_bpe(spec | {"normalizer": {"type": "Lowercase"}})
    merges = spec["model"]["merges"]
    assert not plain_byte_bpe(spec | {"model": spec["model"] | {"merges": [merges[1], merges[0], *merges[2:]]}})
    other = tmp_path / "lower.json"
    other.write_text(json.dumps(spec | {"normalizer": {"type": "Lowercase"}}))
    assert encoder(str(other)).ids("HELLO World") == Tokenizer.from_file(str(other)).encode("HELLO World", add_special_tokens=False).ids


def test_piece_lengths():
    assert piece_lengths(1) == [1] and piece_lengths(1024) == [1024] and piece_lengths(2048 + 13) == [1024, 1024, 8, 4, 1]
    assert all(sum(piece_lengths(n, 16)) == n for n in range(200))


def test_every_id_lies_in_one_piece(spark, reference, tmp_path):
    rng = random.Random(2)
    rows = [(1, None, 0), (2, "", 1), (3, "hello <|endoftext|> there", 2), (4, "word " * 9000, 3), (5, "x" * 300_000, 4), (5, "x", 5)]
    rows += [(10 + i, "".join(rng.choice("ab é\n漢") for _ in range(rng.randint(1, 400))), 6) for i in range(40)]
    out = pack(spark.createDataFrame(rows, "doc_id long, text string, length long").repartition(3))
    got = out.collect()
    assert len({r.sequence_id for r in got}) == len(got) and all(r.offset == 0 for r in got)
    assert all(r.length & (r.length - 1) == 0 and r.length <= 1024 and r.bucket == r.length.bit_length() - 1 for r in got)
    want = sorted((d, len(w), w) for d, w in ((r[0], reference.encode(r[1] or "", add_special_tokens=False).ids + [0]) for r in rows))
    pieces = {}
    for r in sorted(got, key=lambda r: r.start):
        assert r.ids_crc32 == zlib.crc32(np.array(r.ids, dtype="<u4"))
        pieces.setdefault((r.doc_id, r.doc_tokens), []).extend(r.ids)
    assert sorted((d, n, w) for (d, n), w in pieces.items()) == want
    write_buckets(out, str(tmp_path / "packed"))
    assert spark.read.parquet(str(tmp_path / "packed")).filter("bucket = 0").agg({"length": "max"}).first()[0] == 1


def test_empty_table_and_bad_limit(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert pack(empty).count() == 0
    with pytest.raises(ValueError):
        pack(empty, limit=1000)
