"""Edge cases of sources, value clustering, baselines, and streams against batches."""

import shutil
import time

import pytest
from pyspark.sql import functions as F

from infoclust import sources, streaming
from infoclust.baselines import links, propagation
from infoclust.baselines import entropy_sample as es
from infoclust.functions import register
from infoclust.operators import encode, info, values
from infoclust.operators.agglomerate import agglomerate, ancestry
from infoclust.operators.assign import assign, nearest_rep
from infoclust.operators.summary import singletons

SF = "/root/testdata/sf0.001"


def test_nulls_are_values_or_dropped(spark):
    df = spark.createDataFrame([(1, "x", None), (2, None, None), (3, "x", "y")], "id long, a string, b string")
    assert sources.as_relation(df, ["a", "b"], "id").where("b = '∅'").count() == 2
    assert sources.as_relation(df, ["a", "b"], "id", nulls="drop").count() == 1
    with pytest.raises(ValueError):
        sources.as_relation(df, [], "id")


def test_degenerate_relations(spark):
    empty = spark.createDataFrame([], "tid long, a string, b string")
    enc = encode.qualify(empty, ["a", "b"])
    assert agglomerate(singletons(enc)).count() == 0
    one = encode.qualify(spark.createDataFrame([(1, "x", "y")], "tid long, a string, b string"), ["a", "b"])
    assert agglomerate(singletons(one)).count() == 0 and info.total_information(one).first()["i"] == pytest.approx(0)
    same = encode.qualify(spark.createDataFrame([(i, "x", "é") for i in range(5)], "tid long, a string, b string"), ["a", "b"])
    assert encode.collapse_identical(same).count() == 1
    assert all(r["loss"] == 0 for r in agglomerate(singletons(same)).collect())


def test_planted_source_equals_expressions(spark):
    sources.register_planted(spark)
    a = spark.read.format("planted").option("n", 500).option("m", 6).option("k", 4).load()
    b = sources.planted_range(spark, 500, m=6, k=4)
    assert a.exceptAll(b).count() == 0 and b.count() == 500


def test_baselines_separate_clear_classes(spark):
    rows = [(i, *((f"p{c}", f"q{c}", f"r{c}") if True else ())) for i in range(40) for c in [i % 2]]
    enc = encode.qualify(spark.createDataFrame(rows, "tid long, a string, b string, c string"), ["a", "b", "c"])
    for asg in (links.link_cluster(enc, 2, 0.5), es.entropy_sample(enc, 2, 10, refit=0.1)):
        got = {}
        for r in asg.collect():
            got.setdefault(r["cid"], set()).add(r["tid"] % 2)
        assert sorted(map(sorted, got.values())) == [[0], [1]]
    rel = spark.createDataFrame(rows, "tid long, a string, b string, c string")
    w = propagation.propagate(encode.long_values(rel, ["a", "b", "c"]), 5)
    signs = {r["v"]: r["cid"] for r in propagation.sign_clusters(w, "a").collect()}
    assert signs["p0"] == 0 and signs["p1"] == 1


def test_values_need_context(spark):
    with pytest.raises(ValueError):
        values.value_context(spark.range(1).withColumn("a", F.lit("x")), "a", [])


def test_registered_functions(spark):
    register(spark)
    assert spark.sql("SELECT entropy_agg(x) AS e FROM VALUES (1D), (1D), (2D) t(x)").first()["e"] == pytest.approx(1.5)
    rows = spark.sql("SELECT * FROM cut_levels('[1,2,3]', '[[1,2],[1,3]]', '[2]')").collect()
    assert {(r["leaf"], r["cid"]) for r in rows} == {(1, 1), (2, 1), (3, 3)}
    path = spark.sql("SELECT * FROM merge_path(3, '[[1,2],[3,4],[1,3]]')").collect()
    assert [tuple(r) for r in path] == [(2, 3, 4), (3, 1, 1)]
    total = spark.sql("SELECT merge_summaries(v, m) AS s FROM VALUES (array(1L, 2L), array(0.5D, 0.5D)), (array(2L), array(1D)), (NULL, NULL) t(v, m)").first()["s"]
    assert total == {1: 0.5, 2: 1.5}
    assert spark.sql("SELECT * FROM explode_summary(array(1L, 2L), array(0.5D, 0.25D))").count() == 2


def test_ancestry_is_the_path_of_absorptions(spark):
    leaves = spark.createDataFrame([(i,) for i in (1, 2, 3, 4)], "cid long")
    merges = spark.createDataFrame([(1, 1, 2), (2, 3, 4), (3, 1, 3)], "step int, left long, right long")
    got = {(r["leaf"], r["hop"], r["cid"]) for r in ancestry(leaves, merges).collect()}
    assert got == {(1, 0, 1), (2, 0, 2), (2, 1, 1), (3, 0, 3), (3, 1, 1), (4, 0, 4), (4, 1, 3), (4, 2, 1)}


def test_nearest_rep_equals_assign(spark):
    rows = [(i, f"a{i % 3}", f"b{i % 5}") for i in range(60)]
    enc = encode.qualify(spark.createDataFrame(rows, "tid long, a string, b string"), ["a", "b"])
    reps = encode.long_mass(enc, "tid").select((F.col("tid") % 3).alias("cid"), "vid", "mass").groupBy("cid", "vid").agg(F.sum("mass").alias("mass"))
    odd = enc.select("tid", "vids", "w").unionByName(spark.createDataFrame([(100, []), (101, [7])], "tid long, vids array<long>").withColumn("w", F.lit(1.0)))
    want = {r["tid"]: r["cid"] for r in assign(odd, reps).collect()}
    found = nearest_rep(reps)
    assert {r["tid"]: r["c"] for r in odd.select("tid", found("vids").cid.alias("c")).collect()} == want
    assert spark.createDataFrame([(None,)], "vids array<long>").select(found("vids").alias("b")).first()["b"]["cid"] is None
    assert odd.select(nearest_rep(reps.limit(0))("vids").cid.alias("c")).where("c is not null").count() == 0


def test_item_context_of_odd_baskets(spark):
    b = spark.createDataFrame([(1, ["x", "y", "y"]), (2, ["x"]), (3, []), (4, None)], "tid long, items array<string>")
    assert sorted(tuple(r) for r in values.item_context(b).select("v", "val", "mass").collect()) == [("x", "y", 1.0), ("y", "x", 1.0)]


@pytest.fixture(scope="module")
def folder(tmp_path_factory):
    path = tmp_path_factory.mktemp("events")
    shutil.copy(f"{SF}/events.parquet", path / "a.parquet")
    return str(path)


def test_stream_equals_batch(spark, folder):
    batch = streaming.window_summaries(streaming.event_tuples(spark.read.parquet(folder)))
    stream = streaming.window_summaries(streaming.event_tuples(streaming.read_events(spark, folder)))
    stream.writeStream.outputMode("complete").format("memory").queryName("windows_test").trigger(availableNow=True).start().awaitTermination()
    assert spark.table("windows_test").exceptAll(batch).count() == 0 and batch.count() == spark.table("windows_test").count()


def test_global_model_replays(spark, folder, tmp_path):
    stream = streaming.event_tuples(streaming.read_events(spark, folder))
    q = streaming.summarize_stream(stream, str(tmp_path / "m")).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    n = spark.read.parquet(folder).count()
    assert spark.read.parquet(str(tmp_path / "m/0")).agg(F.sum("w")).first()[0] == pytest.approx(n)


def test_keyed_models(spark, folder, tmp_path):
    stream = streaming.summarize_keyed(streaming.event_tuples(streaming.read_events(spark, folder)))
    stream.writeStream.outputMode("update").format("memory").queryName("keyed_test").option("checkpointLocation", str(tmp_path / "k")).trigger(availableNow=True).start().awaitTermination()
    n = spark.read.parquet(folder).count()
    assert spark.table("keyed_test").agg(F.sum("n")).first()[0] == pytest.approx(n)


def test_idle_keys_are_forgotten_in_time(spark, folder, tmp_path):
    stream = streaming.summarize_keyed(streaming.event_tuples(streaming.read_events(spark, folder)), idle_ms=3_600_000)
    q = stream.writeStream.outputMode("update").format("memory").queryName("idle_test").option("checkpointLocation", str(tmp_path / "i")).trigger(processingTime="1 second").start()
    n, until = spark.read.parquet(folder).count(), time.time() + 60
    while time.time() < until and sum(p["numInputRows"] for p in q.recentProgress) < n:
        time.sleep(0.5)
    q.stop()
    assert spark.table("idle_test").agg(F.sum("n")).first()[0] == pytest.approx(n)


def streamed(spark, df, name, mode):
    df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def same(a, b):
    return a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


def test_sliding_and_sessions_as_streams(spark, folder):
    batch = streaming.event_tuples(spark.read.parquet(folder))
    stream = streaming.event_tuples(streaming.read_events(spark, folder))
    assert same(streamed(spark, streaming.window_summaries(stream, "1 day", slide="12 hours"), "sliding_test", "complete"), streaming.window_summaries(batch, "1 day", slide="12 hours"))
    assert same(streamed(spark, streaming.session_summaries(stream), "sessions_test", "complete"), streaming.session_summaries(batch))


def test_distinct_and_context_as_streams(spark, folder, tmp_path):
    twice = tmp_path / "twice"
    twice.mkdir()
    for name in ("a", "b"):
        shutil.copy(f"{folder}/a.parquet", twice / f"{name}.parquet")
    batch = streaming.event_tuples(spark.read.parquet(folder))
    both = streaming.event_tuples(streaming.read_events(spark, str(twice), per_trigger=2))
    assert same(streamed(spark, streaming.distinct_events(both).select("event_id"), "distinct_test", "append"), batch.select("event_id").distinct())
    stream = streaming.event_tuples(streaming.read_events(spark, folder))
    assert same(streamed(spark, streaming.context_stream(stream), "context_test", "append"), streaming.context_stream(batch))


def test_dedup_and_context(spark, folder):
    t = streaming.event_tuples(spark.read.parquet(folder))
    assert streaming.distinct_events(t.unionByName(t)).count() == t.count()
    assert streaming.context_stream(t).where("event_type is null").count() == 0


def test_stream_model_takes_identical_tuples_once(spark, tmp_path, monkeypatch):
    from infoclust import streaming

    events = spark.range(120).selectExpr("id AS event_id", "timestamp_ntz'2024-01-01 05:00:00' AS ts", "id AS user_id", "concat('t', id % 3) AS event_type", "1.5D AS value", "'{\"k\": 7}' AS props")
    events.write.parquet(f"{tmp_path}/events")
    sizes, made = [], streaming.local_trees
    monkeypatch.setattr(streaming, "local_trees", lambda rows, *a, **o: sizes.append(rows.count()) or made(rows, *a, **o))
    q = streaming.summarize_stream(streaming.event_tuples(streaming.read_events(spark, f"{tmp_path}/events", 1000)), f"{tmp_path}/model").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    assert sizes[0] == 3
    assert sorted(r["w"] for r in spark.read.parquet(f"{tmp_path}/model/0").collect()) == [40.0, 40.0, 40.0]
