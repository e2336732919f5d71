import zlib
from collections import Counter

import corpus_pipeline
import numpy as np
from tokenizers import Tokenizer

from trimatch.llm import mixing, packing, quality


def jaccard(a, b):
    def shingles(t):
        w = t.encode().lower().split()
        return {b" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))}

    x, y = shingles(a), shingles(b)
    return len(x & y) / len(x | y)


def test_stages_against_plain_versions(spark, tmp_path):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    steps = {}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        docs = stage(spark, docs, sf)
        docs.write.parquet(str(tmp_path / str(k)))
        docs = spark.read.parquet(str(tmp_path / str(k)))
        steps[name] = docs.collect()
        assert k == 4 or docs.columns == columns
    rows = {r.doc_id: r for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    poor = {r.doc_id for r in quality.op6_quality_classifier(spark, sf).filter("predicted = 0").collect()}
    good = {r.doc_id for r in steps["quality classifier"]}
    assert good == set(rows) - poor

    groups = {}
    for i in good:
        groups.setdefault("".join(rows[i].text.encode().translate(None, b" \t\n\r\x0b\x0c").decode()), []).append(i)
    keep = {min(g, key=lambda i: (-len(rows[i].text), i)) for g in groups.values()}
    assert {r.doc_id for r in steps["exact dedup"]} == keep

    left = {r.doc_id for r in steps["simhash near-dedup"]}
    gone = keep - left
    for i in gone:  # whatever goes has a near copy
        assert max(jaccard(rows[i].text, rows[j].text) for j in keep if j != i) > 0.5
    ids = sorted(left)
    missed = sum(jaccard(rows[a].text, rows[b].text) >= 0.8 for n, a in enumerate(ids) for b in ids[:n] if abs(rows[a].n_chars - rows[b].n_chars) < 0.2 * rows[a].n_chars and rows[a].lang == rows[b].lang)
    assert missed <= 0.1 * max(10, len(gone))

    sampled = {r.doc_id for r in mixing.mixture(spark.read.parquet(str(tmp_path / "2"))).filter("sampled").collect()}
    assert {r.doc_id for r in steps["mixing to target weights"]} == sampled and sampled

    enc = Tokenizer.from_file(packing.default_path())
    pieces = steps["packing"]
    want = {i: enc.encode(rows[i].text, add_special_tokens=False).ids + [0] for i in sampled}
    assert Counter(p.doc_id for p in pieces) == Counter({i: len(packing.piece_lengths(len(w))) for i, w in want.items()})
    for p in pieces:
        assert list(p.ids) == want[p.doc_id][p.start : p.start + p.length]
        assert p.ids_crc32 == zlib.crc32(np.array(p.ids, dtype="<u4"))


def test_run_equals_the_stages(spark):
    got = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert got.count() > 0 and len(corpus_pipeline.STAGES) == 5 and corpus_pipeline.ORACLE_SQL is None


def test_stages_on_nulls_ties_and_an_empty_table(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    odd = spark.createDataFrame([(900_001, None, None, None, None), (900_002, "", "en", "s", 0), (900_002, "", "en", "s", 0), (None, "a b", "en", None, 3)], docs.schema)
    for df in (docs.unionByName(odd), docs.limit(0)):
        for _, stage in corpus_pipeline.STAGES:
            df = stage(spark, df, sf)
        df.collect()
