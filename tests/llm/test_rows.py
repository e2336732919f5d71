from trimatch.llm.exact_dedup import drop_copies
from trimatch.llm.near_copies import drop_near_copies
from trimatch.llm.quality import drop_poor, score

SCHEMA = "doc_id long, text string"
ROWS = [(None, "same text"), (1, "sametext"), (None, "unique one"), (None, "unique two"), (5, "first of five"), (5, "same  text"), (5, "second of five"), (8, "twice"), (8, "twice"), (None, "null twice"), (None, "null twice")]


def test_copies_go_by_row(spark):
    want = [("first of five",), ("null twice",), ("same  text",), ("second of five",), ("twice",), ("unique one",), ("unique two",)]
    docs = spark.createDataFrame(ROWS, SCHEMA)
    assert sorted(tuple(r) for r in drop_copies(docs).select("text").collect()) == want
    near = sorted(r.text for r in drop_near_copies(docs).collect())
    assert near.count("twice") == near.count("null twice") == 1 and {"unique one", "unique two", "first of five", "second of five"} <= set(near)


def test_a_rejected_row_takes_no_other_row_of_its_id_along(spark):
    sf = "/root/testdata/sf0.01"
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kind = {r.doc_id: r.predicted for r in score(docs, labels).collect()}
    some = {p: next(i for i in sorted(kind) if kind[i] == p) for p in (0, 1)}
    texts = {p: docs.filter(f"doc_id = {i}").first().text for p, i in some.items()}
    odd = spark.createDataFrame([(None, texts[0]), (None, texts[1]), (10**9, texts[0]), (10**9, texts[1])], SCHEMA)
    kept = drop_poor(docs.select("doc_id", "text").unionByName(odd), labels).filter(f"doc_id is null or doc_id = {10**9}").collect()
    assert sorted((r.doc_id or 0, r.text) for r in kept) == [(0, texts[1]), (10**9, texts[1])]
