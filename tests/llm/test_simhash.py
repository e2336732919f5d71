import random
import re

import xxhash

from trimatch.llm.components import star_forest
from trimatch.llm.simhash import drop_near_copies, links, masks, near_groups
from trimatch.plans.storage import Workspace


def brute_print(text, k=4):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    s = [" ".join(w[i : i + k]) for i in range(len(w) - k + 1)] or ([" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(x.encode(), seed=42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(points, radius):
    ids = list(points)
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for n, i in enumerate(ids):
        for j in ids[:n]:
            if (points[i] ^ points[j]).bit_count() <= radius:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_masks_cover_every_pair_within_the_radius():
    rng = random.Random(1)
    for radius in (2, 4, 6):
        for _ in range(2000):
            bits = rng.sample(range(64), rng.randint(1, radius))
            assert any(all(not m >> b & 1 for b in bits) for m in masks(radius))
        assert all(m.bit_count() == 32 for m in masks(radius))


def test_fingerprints_and_components_equal_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = {r.doc_id: r.text for r in docs.collect()}
    base = [t for t in rows.values() if len(t) > 2000][:3]
    extra = [(1000 + 10 * i + j, b.replace(b.split()[5 + j], "changed", 1)) for i, b in enumerate(base) for j in range(6)]
    extra += [(2000, None), (2001, ""), (2002, " \t"), (2003, "ONE two"), (2004, "one TWO"), (2005, "x" * 300_000)]
    docs = docs.select("doc_id", "text").union(spark.createDataFrame(extra, "doc_id long, text string"))
    rows |= dict(extra)
    want = {i: brute_print(t) for i, t in rows.items()}
    groups = brute_components(want, 4)
    got = near_groups(docs).collect()
    assert {r.doc_id: r.fingerprint for r in got} == {i: f"{x:016x}" for i, x in want.items()}
    assert {r.doc_id: r.component_id for r in got} == groups
    assert {r.doc_id: r.component_id for r in near_groups(docs, bucket_limit=2).collect()} == groups


def test_dense_ball_by_midpoints_equals_brute_force(spark):
    rng = random.Random(7)
    centre = rng.getrandbits(64)
    points = {i: centre ^ sum(1 << b for b in rng.sample(range(64), rng.randint(0, 7))) for i in range(300)}
    points |= {300 + i: rng.getrandbits(64) for i in range(200)}
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    distinct = sorted({signed(x) for x in points.values()})
    nodes = spark.createDataFrame([(x, x, 0) for x in distinct], "node long, fp long, rep long")
    ws = Workspace(spark, "test")
    want = brute_components({x: x & (1 << 64) - 1 for x in distinct}, 4)
    for limit in (4, 1000):
        roots = {r.a: r.b for r in star_forest(links(nodes, ws, radius=4, bucket_limit=limit), Workspace(spark, "test")).collect()}
        assert {x: roots.get(x, x) for x in distinct} == want


def test_confirmed_links_by_blocks_equal_those_in_memory(spark, sf):
    base = spark.read.parquet(f"{sf}/documents.parquet").filter("n_chars > 1500").limit(2).collect()
    rows = [(i * 100 + j, r.text.replace(r.text.split()[7 * j], f"w{j}", 1)) for i, r in enumerate(base) for j in range(20)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    a = {r.doc_id: r.component_id for r in near_groups(docs, words=5, radius=6, confirm_bits=32).collect()}
    b = {r.doc_id: r.component_id for r in near_groups(docs, words=5, radius=6, confirm_bits=32, bucket_limit=3).collect()}
    assert a == b == {i: i // 100 * 100 for i, _ in rows}


def test_empty_table_and_clashing_columns(spark):
    docs = spark.createDataFrame([(1, "a b c d e", 5, 6), (2, "a b c d e", 7, 8)], "doc_id long, text string, fp long, key long")
    assert [r.doc_id for r in drop_near_copies(docs).collect()] == [1]
    assert near_groups(docs.limit(0)).count() == 0
    far = star_forest(spark.createDataFrame([(i, i + 1) for i in range(60)], "a long, b long"), Workspace(spark, "test"))
    assert {(r.a, r.b) for r in far.collect()} == {(i, 0) for i in range(1, 61)}
