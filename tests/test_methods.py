"""Units, worked cases and invariants of the methods."""

import numpy as np
import pandas as pd
import pytest
from hypothesis import given, settings
from hypothesis import strategies as hs
from pyspark.sql import functions as F

from profilespark import measures, sizing
from profilespark.apps import detect as apps
from profilespark.baselines import classic
from profilespark.baselines.incremental import IncrementalExact
from profilespark.functions.correlation import corr, corr_to_dist, correlations, dist_to_corr, sliding
from profilespark.models import DevicePredictor, Registry, export_motifs
from profilespark.operators import motifs, profile, tiles
from profilespark.schemas import validate_series
from profilespark.sizing import NetSpec
from profilespark.sources import series as src


def make(spark, values, name="s"):
    return spark.createDataFrame([(name, i, int(v)) for i, v in enumerate(values)], "series_id string, pos long, value long")


def noise(n, seed=0):
    return np.random.default_rng(seed).integers(0, 1000, n)


def exact(values, m, excl):
    w = sliding(np.array(values, float), m)
    c = np.round(correlations(w, w), 6)
    for i in range(len(c)):
        c[i, max(0, i - excl) : i + excl + 1] = -9
    return c.max(axis=1), c.argmax(axis=1)


def test_correlation_cases(spark):
    rows = [([5, 5, 5, 5], [1, 2, 3, 4], 0.0), ([1, 2, 3, 5], [10, 13, 16, 22], 1.0), ([1, 2, 3, 5], [-1, -2, -3, -5], -1.0)]
    for a, b, want in rows:
        d = spark.createDataFrame([([float(x) for x in a], [float(x) for x in b])], "a array<double>, b array<double>")
        got = d.select(F.round(corr(F.col("a"), F.col("b")), 9).alias("c"), corr(F.col("a"), F.col("b"), "null").alias("n")).first()
        assert got["c"] == want
        assert (got["n"] is None) == (len(set(a)) == 1)
        assert correlations(np.array([a], float), np.array([b], float))[0, 0] == pytest.approx(want)
    d = spark.range(1).select(dist_to_corr(corr_to_dist(F.lit(0.25), 8), 8).alias("c")).first()
    assert d["c"] == pytest.approx(0.25)


@settings(max_examples=30, deadline=None)
@given(hs.lists(hs.integers(-1000, 1000), min_size=6, max_size=6), hs.integers(1, 9), hs.integers(-50, 50))
def test_affine_invariance(x, a, b):
    w = np.array([x], float)
    c = correlations(w, a * w + b)[0, 0]
    assert c == pytest.approx(1.0 if len(set(x)) > 1 else 0.0)


@pytest.mark.parametrize("tile_len", [64, 256, 4096])
def test_tiled_profile_is_exact(spark, tile_len):
    values = noise(300)
    values[200:210] = values[20:30]
    s, m = make(spark, values), 10
    best, where = exact(values, m, 5)
    for p in (profile.self_profile(s, m, tile_len=tile_len), profile.self_profile(s, m, tile_len=tile_len, groups=3)):
        got = {r["start"]: (r["corr"], r["nn_start"]) for r in p.collect()}
        assert len(got) == 291
        assert all(got[i] == (pytest.approx(best[i]), where[i]) for i in got)
    assert got[20] == (1.0, 200) and got[200] == (1.0, 20)


def test_cross_equals_brute_force(spark):
    a, b = make(spark, noise(150, 1), "r"), make(spark, noise(80, 2), "q")
    want = sorted(classic.brute_profile(b, a, 8).collect())
    assert sorted(profile.cross_profile(b, a, 8).collect()) == want
    assert sorted(profile.cross_profile(b, a, 8, tile_len=32, broadcast=False, groups=(2, 3)).collect()) == want


def test_order_of_bounds(spark):
    """Model prefix <= larger prefix <= cross profile; causal oracle >= cross, away from the seam."""
    values = noise(400, 3)
    s, m = make(spark, values), 12
    train, test = s.filter("pos < 250"), s.filter("pos >= 250")
    own = profile.self_profile(train, m)
    model = motifs.train_motifs(train, own, m, 60, 0.9, 16)
    get = lambda d: {r["start"]: r["corr"] for r in d.collect()}
    small, large = get(motifs.predict_motifs(test, motifs.truncate(model, 10), m)), get(motifs.predict_motifs(test, model, m))
    cross, causal, full = get(profile.cross_profile(test, train, m)), get(profile.oracle_profile(train, test, m)), get(profile.oracle_profile(train, test, m, "full"))
    for i in cross:
        assert small[i] <= large[i] <= cross[i]
        if i >= 250 + 2 * m:
            assert cross[i] <= causal[i] <= full[i]


def test_incremental_is_the_causal_oracle(spark):
    values = noise(200, 4)
    s = make(spark, values)
    want = {r["start"]: (r["corr"], r["nn_start"]) for r in profile.self_profile(s, 8, causal=True).collect()}
    state = IncrementalExact(8, 4)
    got = {r[0]: (r[1], r[2]) for v in values if (r := state.add(float(v)))}
    assert got == want
    assert state.state_bytes == 8 * 200


@pytest.mark.parametrize("block", [1, 7, 4096])
def test_rounds_equal_sequential_greedy(spark, block):
    rng = np.random.default_rng(5)
    values = np.concatenate([np.tile(rng.integers(0, 100, 12), 8), rng.integers(0, 100, 80)])
    s, m, d = make(spark, values), 12, 0.6
    own = profile.self_profile(s, m)
    w = sliding(values.astype(float), m)
    order = sorted(own.collect(), key=lambda r: (-r["corr"], r["start"]))
    kept = []
    for r in order:
        if len(kept) < 20 and all(correlations(w[r["start"]][None], w[k][None])[0, 0] <= d for k in kept):
            kept.append(r["start"])
    if block == 1:
        kept = kept[:6]
    got = sorted(motifs.train_motifs(s, own, m, len(kept) if block == 1 else 20, d, block if block > 1 else 3).collect())
    assert [r["start"] for r in got] == kept
    matrix = np.array([r["w"] for r in got])
    c = correlations(matrix, matrix)
    np.fill_diagonal(c, -1)
    assert c.max() <= d


def test_greedy_trap_and_equality():
    """a conflicts with b, b with c, but not a with c: a and c stay. A window exactly at the threshold stays."""
    base = np.array([0, 1, 2, 3, 4, 5, 6, 7], float)
    a, c = base + np.array([0, 0, 0, 3, 0, 0, 0, 0]), base + np.array([0, 0, 0, 0, -4, 0, 0, 0])
    w = np.array([a, base, c])
    r = correlations(w, w)
    d = (max(r[0, 2], 0) + min(r[0, 1], r[1, 2])) / 2
    assert motifs.settle(w, d, 9) == [0, 2]
    assert motifs.settle(w, r[0, 1], 9)[:2] == [0, 1]


def test_early_stop_gives_the_same_decision():
    rng = np.random.default_rng(6)
    w, model = rng.normal(size=(50, 10)), rng.normal(size=(3000, 10))
    full, rank = motifs.predict_block(w, model)
    early, _ = motifs.predict_block(w, model, stop_at=0.7)
    assert ((full >= 0.7) == (early >= 0.7)).all()
    assert rank.min() >= 0
    assert motifs.predict_block(w, np.zeros((0, 10)))[0].tolist() == [-1.0] * 50


def test_budget():
    assert sizing.flop_budget(1e9, 100) == 1e7 > sizing.flop_budget(1e9, 200)
    assert sizing.max_motifs(1e9, 100, 50) == 100_000
    spec = NetSpec()
    assert (spec.n_out, spec.win_len) == (256, 355)
    assert sizing.net_flops(spec) // 2 == (51_200 + 204_800 + 262_144) * 100 + 128 * 256
    small = NetSpec(M=4, J=3, S=2)
    assert (small.win_len, small.n_out) == (9, 6)
    assert sizing.real_time_horizon(5.0, 2e-7) == 1_000_000


def test_densify(spark):
    s = spark.createDataFrame([("a", 0, 10), ("a", 3, 40), ("a", 4, 50)], "series_id string, pos long, value long")
    got = lambda p: [r["value"] for r in src.densify(s, p).orderBy("pos").collect()]
    assert got("zero") == [10, 0, 0, 40, 50]
    assert got("ffill") == [10, 10, 10, 40, 50]
    assert got("linear") == [10, 20, 30, 40, 50]
    assert sorted((r["series_id"], r["pos"], r["value"]) for r in src.densify(s, "split").collect()) == [("a#0", 0, 10), ("a#1", 0, 40), ("a#1", 1, 50)]


def test_validation(spark):
    good = make(spark, [1, 2])
    assert validate_series(good) is good
    for bad in (good.unionByName(good), good.withColumn("value", F.lit(None).cast("long")), good.drop("pos")):
        with pytest.raises(ValueError):
            validate_series(bad)


def test_detection_is_monotone_and_events_match(spark):
    p = spark.createDataFrame([("s", i, c) for i, c in enumerate([0.1, 0.9, 0.95, 0.2, 0.85, 0.9])], "series_id string, start long, corr double")
    n = [apps.detect(p, t).agg(F.sum("n")).first()[0] for t in (0.95, 0.9, 0.85)]
    assert n == sorted(n) == [1, 3, 4]
    cat = spark.createDataFrame([(1, "s", 0, 1, 0), (2, "s", 3, 3, 1), (3, "t", 0, 9, 1)], "event_id int, series_id string, first long, last long, weight int")
    found = {r["event_id"]: r["found"] for r in apps.match_events(apps.detect(p, 0.9), cat, width=2).collect()}
    assert found == {1: 1, 2: 0, 3: 0}
    assert {r["event_id"]: r["found"] for r in apps.match_events(apps.detect(p, 0.9), cat, tol=1).collect()}[2] == 1
    rates = {r["weight"]: r["rate"] for r in measures.detection_rates(apps.match_events(apps.detect(p, 0.9), cat)).collect()}
    assert rates == {0: 1.0, 1: 0.0, None: round(1 / 3, 6)}


def test_segments_part_regimes(spark):
    t = np.arange(300)
    values = np.where(t < 150, 100 * ((t % 10) > 4), 100 * np.sin(t / 3)).astype(int) + noise(300, 9) // 100
    s, m = make(spark, values), 15
    seg = apps.segment(profile.self_profile(s, m), 300 - m + 1, m).orderBy("score", "cut").first()
    assert abs(seg["cut"] - 150) <= 20


def test_classes_ties_go_to_the_smaller_label(spark):
    p = spark.createDataFrame([("s", 0, 0.5), ("s", 1, 0.6)], "series_id string, start long, corr double")
    q = spark.createDataFrame([("s", 0, 0.5), ("s", 1, 0.7)], "series_id string, start long, corr double")
    got = {r["start"]: r["label"] for r in apps.classify({"b": q, "a": p}).collect()}
    assert got == {0: "a", 1: "b"}


def test_export_and_registry(spark, tmp_path):
    s = make(spark, noise(200, 8))
    model = motifs.train_motifs(s, profile.self_profile(s, 8), 8, 30, 0.95)
    k = export_motifs(model, str(tmp_path / "model.json"), 1000)
    assert 0 < k < 30 and (tmp_path / "model.json").stat().st_size <= 1000
    device = DevicePredictor(str(tmp_path / "model.json"))
    want = {r["start"]: r["corr"] for r in motifs.predict_motifs(s, motifs.truncate(model, k), 8).collect()}
    w = sliding(noise(200, 8).astype(float), 8)
    assert all(device(w[i]) == pytest.approx(want[i], abs=1e-5) for i in range(0, 190, 13))
    reg = Registry(spark, str(tmp_path / "models"))
    reg.publish(model, 1)
    reg.publish(motifs.truncate(model, 3), 2)
    assert reg.active_version() == 2 and reg.load().count() == 3 and reg.load(1).count() == 30
    motifs.save_model(model, str(tmp_path / "m"))
    assert motifs.load_model(spark, str(tmp_path / "m"), 5).count() == 5


def test_windows_of_tiles(spark):
    s = make(spark, range(50))
    got = sorted((r["start"], r["w"][0], r["w"][-1]) for r in tiles.windows(s, 7, 3, tile_len=10).collect())
    assert got == [(i, float(i), float(i + 6)) for i in range(0, 44, 3)]


@pytest.mark.parametrize("causal", [False, True])
def test_diagonals_equal_blocks(monkeypatch, causal):
    rng = np.random.default_rng(6)
    tiles = pd.DataFrame({"series_id": ["b", "a", "a"], "chunk": [0, 1, 0], "base_pos": [0, 200, 0], "vals": [rng.integers(0, 50, 400).astype(float), rng.integers(0, 9, 260).astype(float), np.r_[rng.integers(0, 9, 200), np.zeros(60)].astype(float)]})
    for m in (8, 60):
        w = profile.Windows(tiles, m)
        assert w.x.nbytes + w.at.nbytes + w.start.nbytes + w.code.nbytes <= 32 * len(w.x)  # no copy of windows
        monkeypatch.setattr(profile, "DIAGONAL_FROM", 10_000)
        by_blocks = profile.best_matches(w, w, m // 2, causal, block=64)
        monkeypatch.setattr(profile, "DIAGONAL_FROM", 1)
        pd.testing.assert_frame_equal(profile.best_matches(w, w, m // 2, causal), by_blocks)
    assert not profile.integral(np.array([0.5]), 8) and not profile.integral(np.full(1 << 20, 1e6), 1000)


def test_incremental_products_stay_exact():
    rng = np.random.default_rng(9)
    x = np.r_[rng.integers(0, 30, 300), np.full(40, 7), rng.integers(0, 30, 2000)].astype(float)
    a, b = IncrementalExact(16, 8), IncrementalExact(16, 8, x[:1000])
    for i, v in enumerate(x):
        got = a.add(v)
        if i >= 1000:
            assert b.add(v) == got
        if i > 40 and i % 97 == 0:
            w = np.lib.stride_tricks.sliding_window_view(x[: i + 1], 16)
            n = len(w) - 1 - 8
            c = np.round(correlations(w[-1:], np.ascontiguousarray(w[:n])), 6)[0]
            assert got == (len(w) - 1, c.max(), int(c.argmax()))
    assert a.state_bytes == 8 * len(x)


def test_windows_with_a_perfect_match_are_done(monkeypatch):
    """Of ten copies of a series most windows meet a copy early: few pairs are compared, and the results are those of all pairs."""
    from profilespark.functions import correlation

    x = np.random.default_rng(3).integers(1, 1000, 300)
    w = profile.Windows(pd.DataFrame([(f"s{i}", 0, 0, x) for i in range(10)], columns=["series_id", "chunk", "base_pos", "vals"]), 8)
    rows, pairs = w.rows(slice(0, len(w))), []
    c = rows @ rows.T
    same = w.code[:, None] == w.code[None, :]
    c[same & (np.abs(w.start[:, None] - w.start[None, :]) <= 4)] = -np.inf
    value, where = correlation.best_of(c)
    monkeypatch.setattr(profile, "improved", lambda c, best: pairs.append(c.size) or correlation.improved(c, best))
    got = profile.best_matches(w, w, 4)
    assert got["corr"].tolist() == value.tolist() and got["nn_start"].tolist() == w.start[where].tolist()
    assert got["nn_series"].tolist() == [w.names[k] for k in w.code[where]]
    assert sum(pairs) < 0.6 * len(w) ** 2
    best, rank = motifs.predict_block(w.view[w.at], w.view[w.at])
    assert rank.tolist() == [k % 293 for k in range(len(w))] and (best == 1.0).all()


@pytest.mark.parametrize("excl", [None, 4])
def test_windows_sought_by_angle_are_exact(monkeypatch, excl):
    """Leaves give the values and places of all pairs, with flat, repeated, multiplied and shifted windows, and leave next to nothing to the blocks."""
    from profilespark.operators import leaves

    rng = np.random.default_rng(5)
    x = rng.integers(1, 1000, 500)
    y = rng.integers(0, 3, 400)
    series = [x, 3 * x[:200] + 7, np.full(60, 4), x[100:300], y, np.tile([1, 2, 3], 120), np.concatenate([np.zeros(50), y[:90], np.zeros(40)]), rng.integers(1, 1000, 700) / 7]
    r = profile.Windows(pd.DataFrame([(f"s{i}", 0, 0, v) for i, v in enumerate(series)], columns=["series_id", "chunk", "base_pos", "vals"]), 8)
    q = r if excl else profile.Windows(pd.DataFrame([("t", 0, 0, np.concatenate([x[50:90], np.full(20, 9), y, rng.integers(1, 1000, 300)]))], columns=["series_id", "chunk", "base_pos", "vals"]), 8)
    want = profile.best_matches(q, r, excl)
    blocks, asked = profile._by_blocks, []
    monkeypatch.setattr(profile, "_by_blocks", lambda *a: (asked.append(len(a[-1])), blocks(*a)))
    for name, value in (("LEAF", 16), ("QUERIES", 32), ("SLAB", 701), ("TOGETHER", 2)):
        monkeypatch.setattr(leaves, name, value)
    monkeypatch.setattr(profile, "LEAVES_FROM", 1)
    assert profile.best_matches(q, r, excl).equals(want)
    assert sum(asked) < 0.01 * len(q)


def test_tied_blocks_are_decided_whole(monkeypatch):
    """Where all windows of a block are alike, one product in double decides it."""
    from profilespark.functions import correlation

    x = np.tile([1, 2, 4, 3, 1, 5], 200)
    w = profile.Windows(pd.DataFrame([("a", 0, 0, np.full(900, 2)), ("b", 0, 0, x)], columns=["series_id", "chunk", "base_pos", "vals"]), 12)
    rows, dense = w.rows(slice(0, len(w))), []
    c = rows @ rows.T
    c[(w.code[:, None] == w.code[None, :]) & (np.abs(w.start[:, None] - w.start[None, :]) <= 6)] = -np.inf
    value, where = correlation.best_of(c)
    monkeypatch.setattr(profile, "improved", lambda c, best: dense.append(c.size) or correlation.improved(c, best))
    got = profile.best_matches(w, w, 6)
    assert dense and got["corr"].tolist() == value.tolist() and got["nn_start"].tolist() == w.start[where].tolist()
