"""Experiment workloads against brute force in numpy on the smallest tables, and the order relations that they report."""

import os
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from profilespark import experiments as ex
from profilespark import queries, sizing
from profilespark.operators import motifs
from profilespark.sizing import NetSpec
from profilespark.sources import series as src

SF = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="tables are missing")


def of(df):
    """{series: values by place} of a series."""
    out = defaultdict(dict)
    for r in df.collect():
        out[r["series_id"]][r["pos"]] = r["value"]
    return {k: np.array([v[i] for i in sorted(v)], float) for k, v in sorted(out.items())}


def windows(series, m):
    """(series, start) keys in order, and the windows."""
    keys, rows = [], []
    for k in sorted(series):
        for i in range(len(series[k]) - m + 1):
            keys.append((k, i))
            rows.append(series[k][i : i + m])
    return keys, np.array(rows).reshape(-1, m)


def correlate(a, b, digits=6):
    m = a.shape[1]
    da, db = (np.sqrt(np.maximum(m * (x * x).sum(axis=1) - x.sum(axis=1) ** 2, 0)) for x in (a, b))
    top, scale = m * (a @ b.T) - a.sum(axis=1)[:, None] * b.sum(axis=1)[None, :], da[:, None] * db[None, :]
    c = np.divide(top, scale, out=np.zeros_like(top), where=scale > 0)
    return np.round(c, digits) if digits else c


def self_scores(series, m, excl):
    """Best correlation of each window outside the zone around it."""
    keys, w = windows(series, m)
    names = np.array([k for k, _ in keys])
    at = np.array([i for _, i in keys])
    out = np.zeros(len(keys))
    for a in range(0, len(w), 1000):
        c = correlate(w[a : a + 1000], w)
        c[(names[a : a + 1000, None] == names[None]) & (np.abs(at[a : a + 1000, None] - at[None]) <= excl)] = -9
        out[a : a + 1000] = c.max(axis=1)
    return keys, w, out


def best(w, model):
    return np.concatenate([correlate(w[a : a + 2000], model).max(axis=1) for a in range(0, len(w), 2000)]) if len(model) else np.full(len(w), -1.0)


def greedy(keys, w, scores, k, d):
    """The rule itself: down the ranking, keep what is not too like anything kept."""
    kept = np.zeros((0, w.shape[1]))
    for i in sorted(range(len(keys)), key=lambda i: (-scores[i], *keys[i])):
        if len(kept) >= k:
            break
        if not len(kept) or correlate(w[i : i + 1], kept, None).max() <= d:
            kept = np.concatenate([kept, w[i : i + 1]])
    return kept


def runs(keys, values, t, gap):
    out = []
    for (s, i), v in zip(keys, values):
        if v >= t:
            if out and out[-1][0] == s and i - out[-1][2] <= gap:
                out[-1][2] = i
            else:
                out.append([s, i, i])
    return out


def test_capacity_plan(spark):
    flops = {}
    for width in (1.0, 0.25, 0.125):
        f, c, total = [max(2, round(x * width)) for x in (64, 128, 128)], 32, 0
        for n in f:
            total += (c * n if c != n else 0) + 8 * c * n + 5 * n * n + 3 * n * n
            c = n
        flops[width] = 2 * (total * 100 + c * 256)
    devices = dict(queries.DEVICES)
    got = ex.capacity_plan(spark, SF).collect()
    rates = {r["user_id"]: r["count"] for r in src.read(spark, SF, "events").groupBy("user_id").count().collect()}
    assert len(got) == 12 * len(rates) and all(r["rate"] == rates[r["user_id"]] for r in got)
    for r in got:
        budget = devices[r["device"]] / r["rate"]
        assert r["motifs"] == int(budget // 200) and r["motif_bytes"] == 800 * r["motifs"] and r["net_fits"] == int(flops[r["width"]] <= 256 * budget)


def test_shared_model_on_users(spark):
    s = of(src.per_user(spark, SF))
    train = {k: v for k, v in s.items() if int(k) % 3 == 0}
    model = greedy(*self_scores(train, 8, 4), 500, 0.95)
    want = {}
    for k, v in s.items():
        if int(k) % 3 and len(v) >= 8:
            c = best(windows({k: v}, 8)[1], model)
            want[k] = (round(float(c.mean()), 6), len(c))
    got = {r["series_id"]: (r["mean_corr"], r["n"]) for r in ex.shared_model_on_users(spark, SF).collect()}
    assert got.keys() == want.keys()
    assert all(got[k][1] == want[k][1] and abs(got[k][0] - want[k][0]) < 2e-6 for k in want)


@pytest.fixture(scope="module")
def passages(spark):
    shapes, stream = ex.passage_archive(spark, SF)
    cat = [r.asDict() for r in queries.passages(spark, SF).collect()]
    return of(shapes), of(stream), cat


def rates(hits):
    """{weight or None: (events, found)}."""
    out = defaultdict(lambda: [0, 0])
    for weight, found in hits:
        for key in (weight, None):
            out[key][0] += 1
            out[key][1] += found
    return {k: tuple(v) for k, v in out.items()}


def test_table4_rates(spark, passages):
    shapes, stream, cat = passages
    m = 32
    model = greedy(*self_scores(shapes, m, 16), 100_000, 0.95)
    keys, w = windows(stream, m)
    values = best(w, model)
    events = [c for c in cat if int(c["series_id"]) % 3]
    got = ex.table4_rates(spark, SF).collect()
    totals = []
    for t in (0.95, 0.9, 0.85, 0.8):
        found_runs = defaultdict(list)
        for s, a, b in runs(keys, values, t, m):
            found_runs[s].append((a, b))
        want = rates([(c["weight"], int(any(a <= c["last"] + m and b >= c["first"] - m for a, b in found_runs[c["series_id"]]))) for c in events])
        mine = [r for r in got if r["threshold"] == t]
        assert {r["weight"]: (r["events"], r["found"]) for r in mine} == want
        fired = defaultdict(bool)
        for (s, i), v in zip(keys, values):
            fired[s, i // 64] |= bool(v >= t)
        busy = {(c["series_id"], k) for c in events for k in range(c["first"] // 64, c["last"] // 64 + 1)}
        free = [v for k, v in fired.items() if k not in busy]
        assert {r["false_share"] for r in mine} == {round(sum(free) / len(free), 6)}
        totals.append(want[None][1])
    assert totals == sorted(totals)  # a lower threshold finds as much or more


def test_table4_graded(spark, passages):
    shapes, _, _ = passages
    m = 32
    model = greedy(*self_scores(shapes, m, 16), 100_000, 0.95)
    hits = {t: [] for t in (0.95, 0.9, 0.85, 0.8)}
    for v in shapes.values():
        for weight in range(5):
            j = np.arange(len(v))
            altered = v + np.where((j * 7) % 20 < 2 * weight, 1 + j % 3, 0)
            if len(v) >= m:
                c = best(np.lib.stride_tricks.sliding_window_view(altered, m), model)
                for t in hits:
                    hits[t].append((weight, int((c >= t).mean() >= 0.5)))
    got = defaultdict(dict)
    for r in ex.table4_graded(spark, SF).collect():
        got[r["threshold"]][r["weight"]] = (r["events"], r["found"])
    assert got == {t: rates(h) for t, h in hits.items()}
    for t in hits:  # weaker events are found less
        found = [got[t][w][1] for w in range(5)]
        assert found == sorted(found, reverse=True)


def test_grouped_detections(spark):
    keys, w, scores = self_scores(of(src.hourly(spark, SF)), 24, 12)
    fired = scores >= 0.55
    chosen = [k for k, f in zip(keys, fired) if f]
    leaders = greedy(chosen, w[fired], scores[fired], 1000, 0.6)
    c = correlate(w[fired], leaders)
    label = np.where(c.max(axis=1) >= 0.6, c.argmax(axis=1), -1)
    want = {int(k): (int((label == k).sum()), round(float(c.max(axis=1)[label == k].mean()), 6)) for k in np.unique(label)}
    got = {r["leader"]: (r["n"], r["mean_corr"]) for r in ex.grouped_detections(spark, SF).collect()}
    assert got.keys() == want.keys() and all(got[k][0] == want[k][0] and abs(got[k][1] - want[k][1]) < 2e-6 for k in want)


def test_station_and_superset(spark, passages):
    shapes, _, cat = passages
    m = 32
    texts = {str(r["doc_id"]): r["text"] or "" for r in src.read(spark, SF, "documents").collect()}
    words = of(src.words(spark, SF))
    copies = Counter(texts.values())
    inside = {k: v for k, v in words.items() if copies[texts[k]] > 1}
    archive = {**{k: v for k, v in inside.items() if int(k) % 3 == 0}, **shapes}
    _, r = windows(archive, m)
    station = {c["series_id"] for c in cat}
    only = found = 0
    for k, v in inside.items():
        if int(k) % 3 and k not in station:
            only += 1
            keys, w = windows({k: v}, m)
            found += int(len(w) > 0 and bool((best(w, r) >= 0.9).any()))
    got = ex.station_and_superset(spark, SF).first()
    assert (got["superset_only"], got["found"] or 0) == (only, found)


def test_superset_is_sought_in_all_archive_documents(spark, tmp_path):
    """A passage of two copies that stands in an archive document which is no copy itself is found there."""
    rng = np.random.default_rng(2)
    prose = lambda n: " ".join("x" * int(k) for k in rng.integers(1, 13, n))
    held, lone = prose(40), prose(40)
    texts = {1: held, 2: held, 3: prose(20) + " " + held, 4: lone, 5: lone}
    spark.createDataFrame(list(texts.items()), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(0, prose(40))], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert tuple(ex.station_and_superset(spark, str(tmp_path)).first()) == (4, 2)


def test_accuracy_by_k(spark):
    m, sizes = 16, [1, 10, 100, 400, 1600]
    a, b, test = ex.class_data(spark, SF)
    truth = dict((r["series_id"], r["truth"]) for r in test.select("series_id", "truth").distinct().collect())
    keys, w = windows(of(test.drop("truth")), m)
    models = {c: greedy(*self_scores(of(d), m, 8), max(sizes), 0.95) for c, d in (("A", a), ("B", b))}
    y = np.array([truth[k] == "A" for k, _ in keys])
    got = {r["k"]: (r["accuracy"], r["balanced"]) for r in ex.accuracy_by_k(spark, SF).collect()}
    for k in sizes:
        says = best(w, models["A"][:k]) >= best(w, models["B"][:k])
        ok = says == y
        assert got[k][0] == pytest.approx(ok.mean(), abs=2e-6)
        assert got[k][1] == pytest.approx((ok[y].mean() + ok[~y].mean()) / 2, abs=2e-6)


# Order relations


def test_detection_with_the_network(spark):
    got = defaultdict(dict)
    false = {}
    for r in ex.table4_network(spark, SF).collect():
        got[r["threshold"]][r["weight"]] = r["rate"]
        false[r["threshold"]] = r["false_share"]
    ts = sorted(got)
    assert all(got[lo][None] >= got[hi][None] and false[lo] >= false[hi] for lo, hi in zip(ts, ts[1:]))
    assert got[0.9][0] > got[0.9][4] and got[0.8][0] > 0.8 and false[0.95] < 0.1


def test_targets_are_made_for_the_learned_fifth_alone(spark, monkeypatch):
    """The profile of the other four fifths is not made, and the targets are those that the whole profile's fifth would give."""
    asked = []

    class Enough(Exception):
        pass

    def cross_profile(stream, archive, m):
        asked.append(stream.count())
        if len(asked) == 2:
            raise Enough
        return whole(stream, archive, m)

    whole = ex.profile.cross_profile
    monkeypatch.setattr(ex.profile, "cross_profile", cross_profile)
    with pytest.raises(Enough):
        ex.table4_network(spark, SF)
    monkeypatch.undo()
    shapes, _ = ex.passage_archive(spark, SF)
    archive = src.words(spark, SF).filter(F.col("series_id").cast("long") % 3 == 0)
    assert asked[1] < 0.4 * archive.count()
    some = archive.filter(F.col("series_id").cast("long") % 4 == 0)
    a = ex.scheme.contiguous_series(ex.profile.cross_profile(some, shapes, 16), 0.2)
    learned = ex.scheme.contiguous_series(some, 0.2, 16)
    assert sorted(a.collect()) == sorted(ex.profile.cross_profile(learned, shapes, 16).collect())


def test_blocks_screened_in_single_precision_are_exact():
    """Values and places of best matches are those of double precision, ties to the first included, and most products are made in single precision."""
    from profilespark.operators import profile

    rng = np.random.default_rng(3)
    m = 16
    series = {"a": rng.integers(1, 9, 900).astype(float), "b": rng.integers(1, 3, 900) * 1.0, "c": rng.normal(size=900).round(2)}
    series["d"] = np.concatenate([series["a"][100:700], np.full(40, 2.0)])
    import pandas as pd

    w = profile.Windows(pd.DataFrame([(k, 0, 0, v) for k, v in series.items()], columns=["series_id", "chunk", "base_pos", "vals"]), m)
    keys, raw = windows(series, m)
    c = correlate(raw, raw, None)
    for i, (name, at) in enumerate(keys):
        for j in range(max(0, i - 8), min(len(keys), i + 9)):
            if keys[j][0] == name and abs(keys[j][1] - at) <= 8:
                c[i, j] = -9
    value = np.round(c.max(axis=1), 6)
    place = (c >= (value - 0.5e-6)[:, None]).argmax(axis=1)
    kinds = []
    products, profile.np = profile.np, type("Np", (), {"__getattr__": lambda self, n: getattr(np, n), "matmul": lambda self, a, b, out: (kinds.append(a.dtype), np.matmul(a, b, out=out))[1]})()
    try:
        got = profile.best_matches(w, w, 8)
    finally:
        profile.np = products
    assert kinds and set(kinds) == {np.dtype("float32")}
    assert np.array_equal(got["corr"], value + 0.0)
    assert [(a, b) for a, b in zip(got["nn_series"], got["nn_start"])] == [keys[j] for j in place]


def test_tasks_use_one_thread_for_products(spark):
    """Workers of profiles, models and networks are started with one thread for matrix products."""
    from profilespark.session import one_thread

    one_thread(spark)
    named = spark.range(1).mapInPandas(lambda bs: (b.assign(n=__import__("os").environ.get("OPENBLAS_NUM_THREADS", "")) for b in bs), "id long, n string")
    assert named.first()["n"] == "1"


def test_curves_and_smoothness(spark):
    got = {r["model"]: r for r in ex.smoothness_by_model(spark, SF).collect()}
    assert got["exact"]["mae"] == 0 and len({r["n"] for r in got.values()}) == 1
    for d in ("0.95", "0.85"):
        far = [got[f"motifs d={d} k={k}"]["mae"] for k in (4, 16, 100)]
        assert far == sorted(far, reverse=True)
    # With little memory the lower threshold is nearer; the network's curve is the smoothest.
    assert got["motifs d=0.85 k=16"]["mae"] < got["motifs d=0.95 k=16"]["mae"]
    assert got["network"]["roughness"] < min(r["roughness"] for n, r in got.items() if n != "network")


def test_strides_cost_less(spark):
    got = sorted(ex.stride_sweep(spark, SF).collect())
    for a, b in zip(got, got[1:]):
        assert a["inputs"] > b["inputs"] and a["flops_per_value"] > b["flops_per_value"]
    assert all(r["mae"] < 0.1 for r in got)


def test_offsets_cover_the_output(spark):
    got = ex.network_offset_error(spark, SF).collect()
    assert sorted(r["offset"] for r in got) == list(range(ex.NET_DAYS.n_out)) and max(r["mae"] for r in got) < 0.2


def test_swap_on_a_stream_fits_again(spark):
    got = {(r["model"], r["version"]): r for r in ex.drift_and_swap(spark, SF).collect()}
    for model in ("motifs", "network"):
        assert got[model, 2]["mean_corr"] > got[model, 1]["mean_corr"]


def test_drift(spark):
    got = {r["archive"]: r for r in ex.drift_and_retrain(spark, SF).collect()}
    assert got["augmented"]["mean_corr"] > got["before"]["mean_corr"]


def test_planted_anomalies(spark):
    got = {(r["kind"], r["method"]): r for r in ex.anomalies_found(spark, SF).collect()}
    for kind in ("reversed", "replaced", "diminished"):
        assert got[kind, "exact"]["hit"] == 1 and got[kind, "exact"]["lowest"] < got["none", "exact"]["lowest"]


def test_index_recall(spark):
    r = ex.lsh_recall(spark, SF).first()
    assert 0.9 < r["recall"] <= 1.0 and r["queries"] == 720 - queries.TRAIN - 24 + 1


def test_dictionaries(spark):
    got = {r["method"]: r for r in ex.dictionary_fidelity(spark, SF).collect()}
    assert got.keys() == {"dictionary", "random", "motifs", "coverage"} and len({r["n"] for r in got.values()}) == 1
    assert got["motifs"]["mae"] < got["dictionary"]["mae"]


def test_catalogue_detector(spark):
    got = {r["weight"]: r for r in ex.catalogue_detector(spark, SF).collect()}
    assert got[0]["detector"] > 0.9 and got[0]["motifs"] == 1.0
    for w in range(4):
        assert got[w]["motifs"] >= got[w + 1]["motifs"]
    assert got[0]["detector"] > got[4]["detector"]


def test_small_weights(spark):
    got = {r["model"]: r for r in ex.quantised_network(spark, SF).collect()}
    assert got["8 bit"]["moved"] < 0.01 and abs(got["8 bit"]["mae"] - got["network"]["mae"]) < 0.01


def test_classes_compare_archives_once(spark, monkeypatch):
    """Each archive meets itself once, the other archive and the stream once; McNemar's table trains no network that it does not report."""
    asked, trained = [], []
    self_, cross = ex.profile.self_profile, ex.profile.cross_profile
    monkeypatch.setattr(ex.profile, "self_profile", lambda s, m: (asked.append(s.count() ** 2), self_(s, m))[1])
    monkeypatch.setattr(ex.profile, "cross_profile", lambda s, a, m, exclusion=None, **k: (asked.append(0 if k else s.count() * a.count()), cross(s, a, m, exclusion=exclusion, **k))[1])
    monkeypatch.setattr(ex, "train_net", lambda *a, **k: (trained.append(1), ({}, []))[1])
    monkeypatch.setattr(ex, "predict_net", lambda stream, *a: stream.select("series_id", F.col("pos").alias("start"), F.lit(0.0).alias("corr")))
    monkeypatch.setattr(ex.motifs, "train_motifs", lambda *a: None)
    monkeypatch.setattr(ex.motifs, "predict_motifs", lambda stream, *a: stream.select("series_id", F.col("pos").alias("start"), F.lit(0.0).alias("corr")))
    labels, _ = ex.table5_labels(spark, SF, with_direct=False)
    a, b, stream = (d.count() for d in ex.class_data(spark, SF))
    assert sum(asked) == stream * (a + b) + a * a + b * b + 2 * a * b
    assert len(trained) == 2 and "direct network" not in labels


def test_classes(spark):
    got = {r["method"]: r for r in ex.table5_accuracy(spark, SF).collect()}
    assert got["exact"]["accuracy"] > got["motifs k=1600"]["accuracy"] and got["exact"]["balanced"] > 0.5
    only = {r["method"]: r for r in ex.table5_mcnemar(spark, SF).collect()}
    assert all(r["only_exact"] > r["only_method"] and r["chi2"] > 3.84 for r in only.values())


def test_costs(spark):
    got = sorted(ex.upkeep_cost(spark, SF).collect())
    assert [r["exact_state"] for r in got] == sorted(r["exact_state"] for r in got) and len({r["model_state"] for r in got}) == 1
    spread = {r["model"]: r for r in ex.latency_spread(spark, SF).collect()}
    assert spread.keys() == {"motifs k=500", "network", "exact"} and all(r["p50"] <= r["p99"] <= r["most"] for r in spread.values())


def test_coverage_choice(spark):
    """Of the greedy pool, each step takes what covers most windows that are not covered yet (up to pairwise overlap)."""
    s = src.planted(spark, SF).filter(F.col("pos") < 200)
    from profilespark.operators import profile

    own = profile.self_profile(s, 24)
    pool = sorted(motifs.train_motifs(s, own, 24, 16, 0.9).collect(), key=lambda r: r["rank"])
    keys, w = windows(of(s), 24)
    near = correlate(w, np.array([r["w"] for r in pool]), None) > 0.9
    chosen = []
    while len(chosen) < min(4, len(pool)):
        left = [i for i in range(len(pool)) if i not in chosen]
        chosen.append(max(left, key=lambda i: (near[:, i].sum() - sum((near[:, i] & near[:, j]).sum() for j in chosen), -i)))
    got = sorted(motifs.coverage_motifs(s, own, 24, 4, 0.9).collect(), key=lambda r: r["rank"])
    assert [r["start"] for r in got] == [pool[i]["start"] for i in chosen]


def test_sizes():
    spec = NetSpec()
    assert sizing.fits(spec, sizing.net_flops(spec) / spec.n_out, 1.0) and not sizing.fits(spec, sizing.net_flops(spec) / spec.n_out * 0.99, 1.0)
