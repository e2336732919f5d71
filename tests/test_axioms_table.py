from trimatch import catalog


def test_axioms_are_tried_on_every_part(spark, sf):
    df = catalog.QUERIES["synth_axioms"](spark, sf)
    assert any(f.endswith("part.parquet") for f in df.inputFiles())
    keys = [r.p_partkey for r in spark.read.parquet(f"{sf}/part.parquet").select("p_partkey").collect()]
    assert tuple(df.first()) == (0, len({k // 40 for k in keys}))
