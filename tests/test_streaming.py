import os

import numpy as np
from pyspark.sql import functions as F

from profilespark.apps.detect import detect
from profilespark.models import DeviceNet, NetRegistry, Registry, export_net, retrain_net
from profilespark.net.layers import Net, init
from profilespark.net.scheme import channels
from profilespark.net.train import predict_net
from profilespark.operators import motifs, profile
from profilespark.sizing import NetSpec
from profilespark.sources import series as src
from profilespark.streaming import stream as st


def make(spark, n=200, seed=1):
    v = np.random.default_rng(seed).integers(0, 100, n)
    return spark.createDataFrame([(s, i, int(x)) for s in ("a", "b") for i, x in enumerate(v)], "series_id string, pos long, value long")


def test_stream_equals_batch_out_of_order(spark):
    s = make(spark)
    model = motifs.train_motifs(s.filter("series_id = 'a'"), profile.self_profile(s.filter("series_id = 'a'"), 8), 8, 10)
    want = sorted(motifs.predict_motifs(s, model, 8).collect())
    got = st.drain(st.stream_profile(st.replay(s.unionByName(s.limit(30)), 5), model, 8))
    assert sorted(got.collect()) == want


def test_state_is_fixed_for_models_and_grows_for_exact(spark):
    sizes = {}
    for n in (100, 400):
        s = make(spark, n)
        for name, out in (("model", st.stream_windows(st.replay(s, 2), 8)), ("exact", st.stream_exact(st.replay(s, 2), 8, 4))):
            st.drain(out)
            sizes[name, n] = max(o["memoryUsedBytes"] if isinstance(o, dict) else o.memoryUsedBytes for p in st.drain.progress for o in (p["stateOperators"] if isinstance(p, dict) else p.stateOperators))
    assert sizes["exact", 400] - sizes["exact", 100] >= 2 * 8 * 250
    assert abs(sizes["model", 400] - sizes["model", 100]) < sizes["exact", 400] - sizes["exact", 100]


def test_late_rows_are_dropped_past_the_watermark(spark, tmp_path):
    # Lateness is judged by the watermark of the batch before, so the late row comes in the third batch.
    for k, rows in enumerate([[(1, "2024-01-01 00:10:00"), (2, "2024-01-01 05:00:00")], [(5, "2024-01-01 09:00:00")], [(3, "2024-01-01 00:20:00"), (4, "2024-01-01 08:50:00")], [(6, "2024-01-01 14:00:00")]]):
        d = spark.createDataFrame(rows, "event_id long, ts string").select("event_id", F.to_timestamp("ts").alias("ts"), F.lit("x").alias("event_type"))
        before = set((tmp_path / "in").glob("*.parquet"))
        d.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        for f in set((tmp_path / "in").glob("*.parquet")) - before:
            os.utime(f, (1_700_000_000 + 10 * k,) * 2)  # files arrive in this order
    out = st.drain(st.windowed_counts(st.source(spark, str(tmp_path / "in"), spark.read.parquet(str(tmp_path / "in")).schema), "1 hour", late="1 hour"))
    got = {str(r["start"])[11:13]: r["n"] for r in out.collect()}
    assert got["00"] == 1 and got["05"] == 1 and got["08"] == 1


def test_model_swap_between_batches(spark, tmp_path):
    s = make(spark, 120)
    own = profile.self_profile(s, 8)
    model = motifs.train_motifs(s, own, 8, 12)
    reg = Registry(spark, str(tmp_path / "models"))
    reg.publish(motifs.truncate(model, 2), 1)
    seen = []
    sink = st.swap_sink(reg)

    def each(batch, number, path):
        sink(batch, number, path)
        seen.append(number)
        if number == 0:
            reg.publish(model, 2)

    stream = st.stream_windows(st.replay(s, 3), 8)
    spec = "key string, corr double, best_rank int, version int"
    base = str(tmp_path / "out")
    q = stream.writeStream.option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).foreachBatch(lambda b, i: each(b, i, base)).start()
    q.awaitTermination()
    rows = spark.read.schema(spec).parquet(*[f"{base}/batch={n:09d}" for n in seen])
    versions = {r["version"] for r in rows.collect()}
    assert versions <= {1, 2} and 2 in versions


def test_rerun_of_a_batch_changes_nothing(spark, tmp_path):
    d = spark.range(5)
    for _ in range(2):
        st.write_batches(d, 3, str(tmp_path / "o"))
    assert spark.read.parquet(str(tmp_path / "o" / "batch=000000003")).count() == 5


def test_gaps_end_by_patience_and_by_event_time(spark):
    rows = [("a", i, float(i % 7), f"2024-01-01 {i // 60:02d}:{i % 60:02d}:00") for i in range(5, 200) if i not in (50, 120)]
    d = spark.createDataFrame(rows, "series_id string, pos long, value double, at string").select("series_id", "pos", "value", F.to_timestamp("at").alias("ts"))
    turns = [d.filter(F.floor(F.col("pos") / 60) == k) for k in range(4)]
    want = sorted(a + k for a, n in ((5, 45), (51, 69), (121, 79)) for k in range(n - 7))
    got = st.drain(st.stream_windows(st.in_turn(turns), 8, patience=20))
    assert sorted(r["start"] for r in got.collect()) == want
    # Without patience in places, event time ends the wait: the last stretch waits for a batch that moves the watermark.
    later = spark.createDataFrame([("b", 0, 1.0, "2024-01-02 00:00:00"), ("b", 1, 1.0, "2024-01-02 00:01:00")], "series_id string, pos long, value double, at string")
    turns.append(later.select("series_id", "pos", "value", F.to_timestamp("at").alias("ts")))
    got = st.drain(st.stream_windows(st.in_turn([*turns, turns[-1]]), 8, late="10 minutes"))
    assert sorted(r["start"] for r in got.collect() if r["series_id"] == "a") == want


def test_state_does_not_grow_behind_a_gap(spark):
    d = spark.createDataFrame([("a", i, 1.0) for i in range(3000) if i != 10], "series_id string, pos long, value double")
    turns = [d.filter(F.floor(F.col("pos") / 500) == k) for k in range(6)]
    sizes = st.drain(st.state_bytes(st.in_turn(turns), 7, patience=200)).collect()
    assert max(r["bytes"] for r in sizes) <= 8 * 7 + 16 * 200


def test_network_stream_equals_batch_and_swaps(spark, tmp_path):
    spec = NetSpec(M=8, J=4, S=2, width=0.0625)
    s, weights = make(spark, 150), init(spec, 3)
    want = {(r.series_id, r.start): r["corr"] for r in predict_net(s, spec, weights).collect()}
    got = st.drain(st.stream_net(st.replay(s.unionByName(s.limit(20)), 5), spec, weights)).collect()
    assert {(r.series_id, r.start) for r in got} == set(want) and len(got) == len(want)
    assert max(abs(r["corr"] - want[r.series_id, r.start]) for r in got) < 1e-5
    reg = NetRegistry(spark, str(tmp_path / "nets"))
    reg.publish(spec, init(spec, 1), 1)
    reg.publish(spec, weights, 2)
    back = reg.load()
    assert back[0] == spec and all((back[1][n] == w).all() for n, w in weights.items())
    try:
        reg.publish(NetSpec(M=9), weights, 3)
        raise AssertionError("another shape was taken")
    except ValueError:
        pass
    wave = spark.createDataFrame([("w", i, int(100 * np.sin(i / 3))) for i in range(200)], "series_id string, pos long, value long")
    assert retrain_net(reg, wave.filter("pos < 120"), wave.filter("pos >= 120"), 40, "new", epochs=1, shards=1) == 3 and reg.active_version() == 3


def test_detections_equal_batch(spark):
    s = make(spark)
    model = motifs.train_motifs(s.filter("series_id = 'a'"), profile.self_profile(s.filter("series_id = 'a'"), 8), 8, 10)
    batch = motifs.predict_motifs(s, model, 8)
    last = batch.groupBy("series_id").agg(F.max("start").alias("last"))
    want = detect(batch, 0.7, 2).join(last, "series_id").filter(F.col("last") - F.col("end") > 2).drop("last")
    got = st.drain(st.stream_detections(st.replay(s, 3), model, 8, 0.7, 2))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.select(got.columns).collect()))


def test_exported_network_runs_on_numpy(tmp_path):
    spec = NetSpec(M=8, J=4, S=2, width=0.0625)
    weights, x = init(spec, 3), np.random.default_rng(1).normal(size=spec.win_len)
    want = Net(spec, weights).forward(channels(x[None, :], spec))[0]
    full = export_net(spec, weights, str(tmp_path / "net.json"))
    assert np.allclose(DeviceNet(str(tmp_path / "net.json"))(x), want, atol=1e-5)
    small = export_net(spec, weights, str(tmp_path / "net8.json"), bits=8)
    assert small < full / 2 and np.abs(DeviceNet(str(tmp_path / "net8.json"))(x) - want).max() < 0.1


def test_rate_replays_all_events(spark):
    from profilespark.streaming import queries

    sf = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")
    n = src.read(spark, sf, "events").count()
    assert queries.src_rate(spark, sf).agg(F.sum("seen")).first()[0] == n
