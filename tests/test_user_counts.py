import pytest
from pyspark.sql import functions as F

from trimatch import catalog


@pytest.mark.parametrize("kind", ["k_closest", "beyond"])
def test_user_counts_beyond_the_size_of_one_task(spark, tmp_path, kind):
    n = 3100
    events = spark.range(n * 3).select((F.col("id") % n).alias("user_id"), F.concat(F.lit("e"), (F.xxhash64("id") % 5).cast("string")).alias("event_type"))
    events.write.parquet(str(tmp_path / "events.parquet"))
    found = catalog.QUERIES[f"{kind}_user_counts"](spark, str(tmp_path))
    if kind == "k_closest":
        assert found.count() == 3 * n // 10
        brute = catalog.six(spark, str(tmp_path), "user_counts", kind, mode="brute")
        assert sorted(map(tuple, found.collect())) == sorted(map(tuple, brute.collect()))
    else:
        assert found.count() == 0
