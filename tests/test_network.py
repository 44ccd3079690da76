import numpy as np
import pytest
from pyspark.sql import functions as F

from profilespark.net import scheme
from profilespark.net.layers import Net, dump, init, load, loss_of, quantise, trainable
from profilespark.net.train import predict_linear, predict_net, train_linear, train_net
from profilespark.operators import profile
from profilespark.sizing import NetSpec, net_parameters

SPEC = NetSpec(M=6, J=3, S=2, width=0.04)


@pytest.mark.parametrize("loss", ["mse", "bce"])
def test_gradients(loss):
    rng = np.random.default_rng(1)
    p = init(SPEC, 2)
    for k in p:
        if k.endswith((".g", ".b")):
            p[k] = p[k] + rng.normal(0, 0.3, p[k].shape)
    x, y = rng.normal(size=(5, SPEC.M, SPEC.J)), rng.uniform(size=(5, SPEC.n_out))
    net = Net(SPEC, dict(p))
    net.forward(x, train=True)
    grads = net.backward(y, loss)
    assert set(grads) == {k for k in p if trainable(k)}
    for name, g in grads.items():
        for i in rng.choice(g.size, min(3, g.size), replace=False):
            at = np.unravel_index(i, g.shape)
            f = []
            for e in (1e-5, -1e-5):
                q = {k: v.copy() for k, v in p.items()}
                q[name][at] += e
                f.append(loss_of(Net(SPEC, q).forward(x, train=True), y, loss))
            assert (f[0] - f[1]) / 2e-5 == pytest.approx(g[at], rel=1e-4, abs=1e-7), name


def test_parameters():
    p = init(SPEC)
    assert sum(v.size for k, v in p.items() if trainable(k)) == net_parameters(SPEC)
    back = load(dump(p))
    assert all((back[k] == p[k]).all() for k in p)
    q = quantise(p)
    assert max(np.abs(q[k] - p[k]).max() / np.abs(p[k]).max() for k in p if k.endswith(".w")) <= 1 / 250


def test_channels():
    x = np.arange(9.0)[None] ** 2
    c = scheme.channels(x, NetSpec(M=4, J=3, S=2))
    assert c.shape == (1, 4, 3)
    for j, start in enumerate((0, 2, 4)):
        w = x[0, start : start + 4]
        assert c[0, :, j] == pytest.approx((w - w.mean()) / w.std())
    assert (scheme.channels(np.ones((1, 9)), NetSpec(M=4, J=3, S=2)) == 0).all()


@pytest.fixture(scope="module")
def wave(spark):
    t = np.arange(600)
    v = (300 * ((t % 20) < 8) + 10 * (t % 7) + np.where((t // 100) % 2 == 0, 0, np.random.default_rng(3).integers(0, 400, 600))).astype(int)
    return spark.createDataFrame([("s", i, int(x)) for i, x in enumerate(v)], "series_id string, pos long, value long").persist()


def test_examples_and_targets(spark, wave):
    own = profile.self_profile(wave, SPEC.M)
    e = scheme.with_targets(wave, own, SPEC, hop=5, tile_len=50)
    got = {r["start"]: r for r in e.collect()}
    values = [r["value"] for r in wave.orderBy("pos").collect()]
    corr = {r["start"]: r["corr"] for r in own.collect()}
    assert sorted(got) == [s for s in range(0, 600 - SPEC.win_len + 1, 5)]
    for s, r in got.items():
        assert r["x"] == values[s : s + SPEC.win_len]
        assert r["y"] == pytest.approx([min(1, max(0, corr[s + i])) for i in range(SPEC.n_out)])
    assert scheme.examples(wave, SPEC, 5, 50).count() == len(got)


def test_training_learns_and_repeats(spark, wave):
    spec = NetSpec(M=20, J=4, S=2, width=0.1)
    data = scheme.with_targets(wave, profile.self_profile(wave, 20), spec).persist()
    weights, history = train_net(data, spec, epochs=6, seed=1, shards=2)
    assert history[-1] < 0.7 * history[0]
    again, h2 = train_net(data, spec, epochs=6, seed=1, shards=2)
    assert h2 == history and all((again[k] == weights[k]).all() for k in weights)
    a = {(r["start"]): r["corr"] for r in predict_net(wave, spec, weights, batch=1).collect()}
    b = {(r["start"]): r["corr"] for r in predict_net(wave.repartition(7), spec, weights, batch=128).collect()}
    assert a.keys() == b.keys() and max(abs(a[k] - b[k]) for k in a) < 1e-5
    net = Net(spec, weights)
    row = scheme.examples(wave, spec, spec.n_out).filter("start = 0").first()
    assert [a[i] for i in range(spec.n_out)] == pytest.approx(net.forward(scheme.channels(np.array([row["x"]]), spec))[0].tolist(), abs=1e-5)
    dense = predict_net(wave, spec, weights, hop=4)
    first = predict_net(wave, spec, weights, hop=4, merge="first")
    assert dense.count() == first.count() == dense.select("start").distinct().count()


def test_linear_head_matches_normal_equations(spark, wave):
    spec = NetSpec(M=6, J=2, S=2)
    data = scheme.with_targets(wave, profile.self_profile(wave, 6), spec, hop=3)
    head = train_linear(data, spec, 1.0)
    rows = data.collect()
    x = scheme.channels(np.array([r["x"] for r in rows]), spec).reshape(len(rows), -1)
    x = np.concatenate([x, np.ones((len(x), 1))], axis=1)
    want = np.linalg.solve(x.T @ x + np.eye(x.shape[1]), x.T @ np.array([r["y"] for r in rows]))
    assert head == pytest.approx(want)
    assert predict_linear(np.array([rows[0]["x"]]), spec, head).shape == (1, spec.n_out)


def test_sampling(spark, wave):
    p = profile.self_profile(wave, 6)
    s = scheme.contiguous_sample(p, 0.2, 595)
    assert sorted(r["start"] for r in s.collect()) == list(range(119))
    d = scheme.downsampled(wave, 3)
    assert d.agg(F.count("*"), F.max("pos")).first()[:] == (200, 199)
