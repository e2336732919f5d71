import hashlib
import re

import pytest

from trimatch.llm.exact_dedup import Directory, build_index, drop_copies, exact_dedup

SCHEMA = "doc_id long, text string, keep_id string, key int"


def brute(rows):
    groups = {}
    for doc, text, *_ in rows:
        groups.setdefault(re.sub(r"[\x20\x09-\x0D]", "", text or ""), []).append((-len(text or ""), doc is None, doc or 0, doc))
    out = []
    for norm, members in groups.items():
        keep = min(members)[3]
        out += [(d, keep, len(members), d == keep, hashlib.sha256(norm.encode()).hexdigest()) for *_, d in members]
    return sorted(out, key=str)


def got(df):
    return sorted((tuple(r) for r in df.select("doc_id", "keep_id", "group_size", "kept", "text_sha256").collect()), key=str)


ROWS = [
    (1, "a b", "x", 1), (2, "ab", "x", 2), (3, "a\tb ", None, 3), (4, None, "x", 4), (5, "", "y", 5), (6, " \n\r\x0b\x0c", "y", 6),
    (7, "c" * 200_000, "z", 7), (8, "c" * 200_000, "z", 8), (9, "a b", "z", 9), (10, "é ñ", "z", 1), (11, "éñ", "z", 2),
    (None, "null id", "z", 3), (12, "null id", "z", 3), (13, "nul", "q", 1), (13, "nul", "q", 1),
]


@pytest.mark.parametrize("key_bits", [64, 3, 1])
def test_equals_brute_force_even_when_keys_collide(spark, key_bits):
    df = spark.createDataFrame(ROWS, SCHEMA).repartition(5)
    assert got(exact_dedup(df, key_bits=key_bits)) == brute(ROWS)


def test_empty_table(spark):
    assert exact_dedup(spark.createDataFrame([], SCHEMA)).count() == 0


def test_chains_hold_different_texts_of_one_key(spark):
    index, directory = build_index(spark.createDataFrame(ROWS, SCHEMA), key_bits=1)
    heads = index.filter("head is not null").groupBy("key", "chain").count().collect()
    assert all(r["count"] == 1 for r in heads) and max(r["chain"] for r in heads) > 1
    assert directory.buckets >= 1


def test_directory_splits_overfull_buckets_and_keeps_key_order():
    import numpy as np

    d = Directory({0: 100, 1: 100, 12: 5, 15: 5}, 4, 110)
    assert d.local_depths == [4, 4, 3, 2, 1] and d.depth == 4
    keys = np.array([0, 1 << 60, 12 << 60, 15 << 60], dtype=np.uint64)
    assert list(d.bucket(keys)) == [0, 1, 4, 4]


def test_drop_copies_keeps_one_row_of_each_group(spark):
    df = spark.createDataFrame(ROWS[:12], SCHEMA)
    assert sorted(r.doc_id or 0 for r in drop_copies(df).collect()) == [0, 3, 6, 7, 9, 10]
