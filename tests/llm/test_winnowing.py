import hashlib
import random

import xxhash
from pyspark.sql import functions as F

from trimatch.llm.winnowing import BASE, LOW, PRIME, edited, fingerprints, likeness, with_successor, winnow


def brute(text, k, w):
    """Hashes and positions by rescanning every window."""
    tokens = [xxhash.xxh64_intdigest(x, 42) % (1 << 64) for x in (text or "").encode().split()]
    tokens = [(x - (1 << 64) if x >> 63 else x) % PRIME for x in tokens]
    if not tokens:
        return []
    if len(tokens) < k:
        return None
    grams = []
    for i in range(len(tokens) - k + 1):
        h = 0
        for x in tokens[i : i + k]:
            h = (h * BASE + x) % PRIME
        grams.append(h)
    found = []
    for i in range(max(1, len(grams) - w + 1)):
        span = grams[i : i + w]
        at = max(j for j, h in enumerate(span) if h == min(span)) + i
        if (grams[at], at) not in found:
            found.append((grams[at], at))
    return found


def test_equals_brute_force_for_several_k_and_windows(spark):
    rng = random.Random(3)
    texts = [" ".join(rng.choice("abcdefg") for _ in range(n)) for n in (0, 1, 4, 5, 6, 7, 9, 20, 200)] + [None, "  ", "x " * 5000, "é ñ ß a b c d e f g h"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for k, w in ((5, 4), (3, 6), (1, 1), (7, 3)):
        got = {r.doc_id: [(x // LOW, LOW - 1 - x % LOW) for x in r.f] for r in winnow(df, "text", "f", k=k, window=w).collect()}
        for i, t in enumerate(texts):
            want = brute(t, k, w)
            assert got[i] == want if want is not None else len(got[i]) == 1 and got[i][0][1] == 0


def test_a_shared_run_of_k_plus_w_minus_1_tokens_leaves_a_shared_hash(spark):
    rng = random.Random(5)
    rows = []
    for i in range(40):
        run = [f"r{rng.random()}" for _ in range(8)]
        pad = lambda: [f"p{rng.random()}" for _ in range(rng.randint(0, 30))]
        rows.append((i, " ".join(pad() + run + pad()), " ".join(pad() + run + pad())))
    df = spark.createDataFrame(rows, "doc_id long, one string, two string")
    df = winnow(winnow(df, "one", "a"), "two", "b")
    shared = F.arrays_overlap(F.transform("a", lambda x: F.shiftright(x, 32)), F.transform("b", lambda x: F.shiftright(x, 32)))
    assert df.filter(~shared).count() == 0


def test_characters_of_unspaced_scripts_are_tokens(spark):
    df = spark.createDataFrame([(1, "漢字仮名交文漢字仮名", 9)], "doc_id long, text string, own long")
    r = fingerprints(df).first()
    assert len(r.fingerprint_hashes) > 1 and r.own == 9 and r.fingerprint_positions == sorted(r.fingerprint_positions)


def test_successor_over_blocks_equals_sorted_order(spark):
    rng = random.Random(9)
    ids = rng.sample(range(-500, 5000), 300)
    rows = [(i, f"text {i}") for i in ids] + [(None, "no id")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(7)
    want = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0))
    following = {t: want[(n + 1) % len(want)][1] for n, (_, t) in enumerate(want)}
    for blocks in (1, 5, 150, None):
        got, *_ = with_successor(df, blocks=blocks)
        assert {r.text: r.next_text for r in got.filter("not ghost").collect()} == following


def test_small_tables(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert with_successor(empty)[0].count() == 0
    one, *_ = with_successor(spark.createDataFrame([(4, "abc")], empty.schema))
    assert [(r.text, r.next_text) for r in one.filter("not ghost").collect()] == [("abc", "abc")]
    nulls, *_ = with_successor(spark.createDataFrame([(None, "a"), (None, "b")], empty.schema))
    assert {(r.text, r.next_text) for r in nulls.filter("not ghost").collect()} == {("a", "b"), ("b", "a")}


def test_edited_text_and_likeness(spark):
    df = spark.createDataFrame([("abcdefghé", "XY", 9, [1, 2], [2, 3]), ("", "X", 0, [], [])], "t string, o string, n long, a array<long>, b array<long>")
    rows = df.select(edited("t", "o", "n").alias("e"), likeness("a", "b").alias("l")).collect()
    assert [(r.e, r.l) for r in rows] == [("abcdefgXY", 0.5), ("", 1.0)]


def test_query_over_the_whole_table(spark, sf):
    from trimatch.llm.winnowing import op1_document_fingerprints

    docs = sorted((r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect())
    got = {r.doc_id: r for r in op1_document_fingerprints(spark, sf).collect()}
    assert len(got) == len(docs)
    by_text = {}
    for n, (i, t) in enumerate(docs):
        cut, other = len(t) // 4, docs[(n + 1) % len(docs)][1]
        e = t[: len(t) - cut] + other[:cut]
        r = got[i]
        assert r.n_chars == len(t) and r.edited_sha256 == hashlib.sha256(e.encode()).hexdigest()
        want = brute(t, 5, 4)
        assert want is None or r.fingerprint == "".join(f"{h:08x}" for h, _ in want)
        assert by_text.setdefault(t, r.fingerprint) == r.fingerprint
        assert 0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1
    long = [r for r in got.values() if r.n_chars > 1000]
    assert sum(r.near_edited for r in long) / len(long) > 0.6 > 0.1 > sum(r.near_next for r in long) / len(long)
