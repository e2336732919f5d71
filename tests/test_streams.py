import pytest
from pyspark.sql import functions as F

from trimatch.operators import known
from trimatch.operators.kernel import Spec
from trimatch.operators.maintain import BoundsMap
from trimatch.operators.query import brute_force
from trimatch.sources.spaces import FIXTURES, cents
from trimatch.streaming.streams import event_stream, maintain_stream, near_in_time, run_available, running_topk, sessions, stream_match, windowed_closest, without_repeats

SF = "/root/testdata/sf0.001"


def test_stream_of_targets_equals_batch(spark, tmp_path):
    f = FIXTURES["event_line"]
    space = f.build(spark, SF)
    targets = event_stream(spark, f"{SF}/events.parquet").filter("event_id % 100 = 0").select(F.col("event_id").alias("target_id"), cents("value").alias("cents"))
    stream_match(targets, space, Spec("k_closest", k=3), str(tmp_path / "out"), str(tmp_path / "progress"))
    got = spark.read.parquet(str(tmp_path / "out")).select("target_id", "obj_id", "dist", "rank")
    want = brute_force(space, space.slim().filter("obj_id % 100 = 0").withColumnRenamed("obj_id", "target_id"), Spec("k_closest", k=3))
    assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0


def test_windows_sessions_and_joins_drop_what_is_late(spark, tmp_path):
    events = event_stream(spark, f"{SF}/events.parquet")
    batch = spark.read.parquet(f"{SF}/events.parquet")
    run_available(windowed_closest(events, 50.0), None, str(tmp_path / "a"), "closest_windows")
    hours = batch.select(F.date_trunc("hour", "ts").alias("h")).distinct().count()
    assert 0 < spark.table("closest_windows").count() <= hours
    run_available(sessions(events), None, str(tmp_path / "b"), "user_sessions")
    assert spark.table("user_sessions").agg(F.sum("n")).first()[0] <= batch.count()
    run_available(without_repeats(events), None, str(tmp_path / "c"), "distinct_events")
    assert spark.table("distinct_events").count() == batch.select("event_id").distinct().count()
    run_available(near_in_time(events, events, 600, 200), None, str(tmp_path / "d"), "near_pairs")
    a, b = batch.alias("a"), batch.alias("b")
    micros = lambda s: F.unix_micros(F.col(f"{s}.ts").cast("timestamp"))
    close = (F.abs(micros("a") - micros("b")) <= 600_000_000) & (F.abs(F.round(F.col("a.value") * 100) - F.round(F.col("b.value") * 100)) <= 200)
    assert spark.table("near_pairs").count() == a.join(b, (F.col("a.event_id") < F.col("b.event_id")) & close).count()


def test_running_top_k_keeps_its_threshold_in_state(spark, tmp_path):
    pytest.importorskip("google.protobuf", reason="the state server's messages need protobuf")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    rows = spark.createDataFrame([(t, o, float((o * 7 + t) % 50)) for t in (1, 2) for o in range(40)], "target_id long, obj_id long, dist double")
    rows.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in"))
    run_available(running_topk(stream, 3), None, str(tmp_path / "e"), "running", "update")
    best = spark.table("running").groupBy("target_id").agg(F.min("dist").alias("d"), F.count("*").alias("n")).collect()
    assert {r.target_id: r.n for r in best} == {1: 3, 2: 3}


def test_maintenance_by_stream_stays_sound(spark, tmp_path):
    space = FIXTURES["geo_tree"].build(spark, SF)
    exact = known.all_known(space).filter("i < 9")
    ids = space.slim().select("obj_id").filter("obj_id < 9")
    exact.filter("(i + j) % 3 = 1").coalesce(1).write.parquet(str(tmp_path / "edges"))
    edges = spark.readStream.schema("i long, j long, d double").parquet(str(tmp_path / "edges"))
    maps = maintain_stream(edges, BoundsMap.build(ids, exact.filter("(i + j) % 3 = 0")), str(tmp_path / "f"))
    assert maps[-1].bounds.join(exact, ["i", "j"]).filter("lb > d or ub < d").count() == 0
    want = {(r.i, r.j): (r.lb, r.ub) for r in maps[-1].rebuild().bounds.collect()}
    assert {(r.i, r.j): (r.lb, r.ub) for r in maps[-1].bounds.collect()} == want
