import numpy as np
import pytest

from trimatch import catalog
from trimatch.functions import metrics as m
from trimatch.operators.known import pick_key
from trimatch.plans import measures as M
from trimatch.plans import workloads as W
from trimatch.sources.spaces import FIXTURES


def test_densities_are_tried_on_maps_of_parts(spark, sf):
    df = catalog.QUERIES["synth_densities"](spark, sf)
    assert any(f.endswith("part.parquet") for f in df.inputFiles())


def test_each_map_is_simulated_over_its_parts(spark, sf):
    rows = W.densities_on_parts(spark, sf, densities=(0.3, 1.0), maps=3, size=20).toPandas()
    key = pick_key("obj_id", seed="densities")
    parts = FIXTURES["part_plane"].build(spark, sf).slim().orderBy(key, "obj_id").limit(63).collect()
    settings = M.settings([W.SPECS["k_closest"], W.SPECS["k_farthest"]], densities=(0.3, 1.0), prepares=("closure", "raw"))
    for k in range(3):
        own = [(p.size, p.cents) for n, p in enumerate(parts, 1) if n % 3 == k]
        d = np.array([m.manhattan().numpy(list(x), [list(v) for v in zip(*own, strict=True)]) for x in own], float)
        want = M.simulate(d, 0, settings, k)
        mine = rows[rows["map_id"] == k]
        assert len(mine) == 8 and set(mine["size"]) == {20}
        by = ["kind", "density", "prepare"]
        assert mine.sort_values(by)["n_paid"].tolist() == want.sort_values(by)["n_paid"].tolist()


def test_densities_need_no_more_parts_than_there_are(spark, sf):
    rows = W.densities_on_parts(spark, sf, densities=(1.0,), maps=3).toPandas()
    assert rows["size"].sum() == pytest.approx(4 * (200 - 3)) and rows["map_id"].nunique() == 3
