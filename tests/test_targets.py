import duckdb
import pytest
from pyspark.sql import functions as F

from trimatch import catalog
from trimatch.sources.spaces import FIXTURES


@pytest.mark.parametrize("name", ["event_line", "line_vec", "order_line"])
def test_every_hundredth_id_is_a_target(spark, sf, name):
    f = FIXTURES[name]
    space = f.build(spark, sf)
    due = space.slim().filter(F.col("obj_id") % 100 == 0).count()
    assert due and f.targets(space).count() == due
    got = sorted(tuple(r) for r in catalog.QUERIES[f"k_closest_{name}"](spark, sf).collect())
    con = duckdb.connect()
    for t in ("events", "lineitem", "orders"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    assert got == sorted(con.execute(catalog.ORACLES[f"k_closest_{name}"]).fetchall())
