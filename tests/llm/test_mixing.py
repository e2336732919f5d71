from trimatch.llm.mixing import mixture, rake, sample_mixture


def brute_rake(cells, targets, sweeps):
    w = {k: float(v) for k, v in cells.items()}
    total = sum(w.values())
    for _ in range(sweeps):
        for axis, t in enumerate(targets):
            for value, share in t.items():
                now = sum(x for k, x in w.items() if k[axis] == value)
                for k in w:
                    if k[axis] == value:
                        w[k] = w[k] * share / sum(t.values()) * total / now if now else 0.0
    return w


def test_raking_equals_brute_force_and_meets_the_marginals(spark):
    cells = {("a", "x"): 50, ("a", "y"): 10, ("b", "x"): 5, ("b", "y"): 35, ("c", "x"): 7}
    targets = [{"a": 0.2, "b": 0.5, "c": 0.3}, {"x": 0.6, "y": 0.4}]
    df = spark.createDataFrame([(*k, v) for k, v in cells.items()], "s string, l string, tokens long")
    got = {(r.s, r.l): r.weight for r in rake(df, {"s": targets[0], "l": targets[1]}, sweeps=40).collect()}
    want = brute_rake(cells, targets, 40)
    assert all(abs(got[k] - want[k]) < 1e-6 for k in want)
    for axis, t in enumerate(targets):
        for value, share in t.items():
            assert abs(sum(w for k, w in got.items() if k[axis] == value) / 107 - share) < 1e-4


def test_sampled_tokens_follow_the_targets(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    even = {"source": 1.0, "lang": {"en": 0.4, "de": 0.2, "fr": 0.2, "es": 0.2}, "topic": 1.0}
    rows = mixture(docs, targets=even).filter("sampled").groupBy("lang").sum("tokens").collect()
    total = sum(r[1] for r in rows)
    assert all(abs(r[1] / total - even["lang"][r[0]]) < 0.03 for r in rows)


def test_defined_cases(spark):
    schema = "doc_id long, text string, lang string, source string, n_chars long, weight string, topic int"
    rows = [(1, None, None, None, None, "w", 1), (2, "", "en", "s", 0, "w", 1), (3, "a b", "en", "s", 3, "w", 1), (3, "a b", "en", "s", 3, "w", 1), (None, "x " * 100_000, "de", None, 9, "w", 1)]
    docs = spark.createDataFrame(rows, schema)
    got = mixture(docs).collect()
    assert len(got) == 5 and all(0 <= r.probability <= 1 for r in got)
    assert [r.sampled for r in got if r.tokens == 0] == [False, False]
    assert sample_mixture(docs).columns == docs.columns
    assert mixture(docs.limit(0)).count() == 0


def test_a_rare_cell_does_not_set_the_size_of_the_sample(spark):
    rows = [(i, "a b c d e f g h i j", "en" if i % 3 else "de", "s") for i in range(3000)]
    schema = "doc_id long, text string, lang string, source string"
    many = spark.createDataFrame(rows, schema)
    with_rare = many.unionByName(spark.createDataFrame([(9999, "one", None, "s")], schema))
    for docs in (many, with_rare):
        got = mixture(docs).collect()
        assert sum(r.probability * r.tokens for r in got) >= 0.5 * sum(r.tokens for r in got) - 1e-6
        assert 0.45 * len(got) < sample_mixture(docs).count()
    one = [r for r in got if r.lang == ""]
    assert [(r.probability, r.sampled) for r in one] == [(1.0, True)]
    rate = {r.lang: r.probability / r.weight for r in got if r.lang}
    assert abs(rate["en"] - rate["de"]) < 1e-9


def test_rows_of_one_id_are_sampled_by_their_own_cells(spark):
    rows = [(7, "a b c", "en", "s")] * 3 + [(7, "", "en", "s")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    assert all(r.text for r in sample_mixture(docs).collect())
