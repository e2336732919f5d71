import zlib

import numpy as np

from trimatch.llm.quality import RIDGE, STATISTICS, drop_poor, fit, op6_quality_classifier, pooled, score, statistics
from trimatch.plans.storage import Workspace


def auc(pairs):
    order = sorted(pairs)
    ranks, n = {}, 0
    for v in sorted({s for s, _ in order}):
        same = [i for i, (s, _) in enumerate(order) if s == v]
        ranks[v] = (same[0] + same[-1]) / 2
    pos = [ranks[s] for s, y in order if y]
    n = len(order) - len(pos)
    return (sum(pos) - len(pos) * (len(pos) - 1) / 2) / (len(pos) * n)


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = op6_quality_classifier(spark, sf).collect()
    assert len(rows) == spark.read.parquet(f"{sf}/documents.parquet").count()
    held = [(r.score, labels[r.doc_id]) for r in rows if r.held_out and r.doc_id in labels]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in rows)
    assert auc(held) > 0.95
    assert np.mean([(s >= 0.3) == y for s, y in held]) > 0.95


def test_statistics_are_finite_for_any_text():
    for t in ("", " ", "\n\n", "a", "x" * 500_000, "漢字", "|", "A! B!!", "\x00"):
        v = statistics(t)
        assert len(v) == len(STATISTICS) and np.isfinite(v).all()


def test_pooled_equals_the_best_monotone_fit():
    rng = np.random.default_rng(1)
    for _ in range(30):
        w, m = rng.integers(1, 9, 12).astype(float), rng.random(12)
        got = pooled(w, m)
        # max-min formula for isotonic regression
        mean = lambda i, j: (w[i : j + 1] * m[i : j + 1]).sum() / w[i : j + 1].sum()  # noqa: B023,E731
        want = [max(min(mean(i, j) for j in range(k, 12)) for i in range(k + 1)) for k in range(12)]
        assert np.allclose(got, want)


def test_defined_cases(spark):
    schema = "doc_id long, text string, score string, x int"
    docs = spark.createDataFrame([(1, None, "q", 1), (2, "", "q", 1), (2, "good text here", "q", 1), (None, "b", "q", 1), (4, "z" * 300_000, "q", 1)], schema)
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert [r.score for r in score(docs, none).collect()] == [0.5] * 5
    one = spark.createDataFrame([(2, 1), (4, 1), (1, None), (None, 0)], "doc_id long, quality int")
    assert {r.predicted for r in score(docs, one).collect()} == {1}
    some = spark.createDataFrame([(i, i % 2) for i in range(60)], "doc_id long, quality int")
    many = spark.createDataFrame([(i, "good words here" if i % 2 else "@@@@ ####", "q", i) for i in range(60)], schema)
    got = {r.doc_id: r.predicted for r in score(many, some).collect()}
    assert sum(got[i] == i % 2 for i in got) >= 55
    assert drop_poor(many, some).columns == many.columns
    assert score(docs.limit(0), some).count() == 0


def test_summed_equations_equal_a_direct_fit(spark):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(400, len(STATISTICS)))
    y = (x[:, 0] + x[:, 1] > 0).astype(int)
    ids = np.arange(400)
    vectors = spark.createDataFrame([(int(i), 0, v.tolist()) for i, v in zip(ids, x, strict=True)], "id long, th long, x array<double>").repartition(7)
    labels = spark.createDataFrame([(int(i), int(k)) for i, k in zip(ids, y, strict=True)], "doc_id long, quality int")
    model = fit(vectors, labels, Workspace(spark, "direct-fit"))
    folds = np.array([zlib.crc32(str(i).encode()) % 5 for i in ids])
    assert np.allclose(model.mean, x[folds != 0].mean(0)) and np.allclose(model.spread, x[folds != 0].std(0))
    z, t = model.lift(x[folds > 1]), y[folds > 1]
    assert np.allclose(model.weights, np.linalg.solve(z.T @ z + RIDGE * len(z) / 100 * np.eye(z.shape[1]), z.T @ t), atol=1e-6)


def test_dropping_poor_documents_exchanges_none(spark):
    sf = "/root/testdata/sf0.001"
    df = drop_poor(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    assert "Exchange" not in df._jdf.queryExecution().executedPlan().toString()
