"""The experiment workloads on the given tables: fidelity, detection, classification, anomalies, rates, drift."""

from __future__ import annotations

import time
from uuid import uuid4

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from profilespark import measures, queries, sizing
from profilespark.apps import detect as apps
from profilespark.baselines import classic
from profilespark.functions.correlation import unit
from profilespark.models import NetRegistry, Registry, augment, last_segment, retrain, retrain_net
from profilespark.net import scheme
from profilespark.net.layers import init, quantise
from profilespark.net.train import predict_linear, predict_net, train_linear, train_net
from profilespark.operators import motifs, profile, tiles
from profilespark.session import cut, shared_dir
from profilespark.sizing import NetSpec
from profilespark.sources import series as src
from profilespark.streaming import stream as st

QUERIES: dict = {}
SQL: dict[str, str] = {}
#: Networks of the stand-in workloads: small, so that a few epochs fit a laptop.
NET_DAYS = NetSpec(M=24, J=8, S=4, width=0.125)
NET_WORDS = NetSpec(M=16, J=8, S=4, width=0.125)
TRAIN, START, LENGTH = queries.TRAIN, queries.START, queries.LENGTH


def query(f):
    QUERIES[f.__name__] = f
    return f


def rows(spark: SparkSession, data: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(data, schema)


# Fidelity to the oracle


def fidelity(name: str, train: DataFrame, test: DataFrame, m: int, k: int, spec: NetSpec, epochs: int) -> list[tuple]:
    """(series, method, size, pearson, mae, n): exact, network and motifs against the oracle that sees all data before."""
    oracle = profile.oracle_profile(train, test, m, "causal").persist()
    own = profile.self_profile(train, m).persist()
    weights, _ = train_net(scheme.with_targets(train, own, spec), spec, epochs=epochs, seed=1, shards=1)
    preds = {
        ("exact", 0): profile.cross_profile(test, train, m),
        ("network", sizing.net_parameters(spec)): predict_net(test, spec, weights, hop=spec.S),
        ("motifs", k): motifs.predict_motifs(test, motifs.train_motifs(train, own, m, k), m),
    }
    out = []
    for (method, size), p in preds.items():
        r = measures.correlation_to_oracle(p, oracle).first()
        out.append((name, method, size, round(r["pearson"] or 0.0, 6), round(r["mae"] or 0.0, 6), r["n"]))
    oracle.unpersist()
    own.unpersist()
    return out


@query
def table3_fidelity(spark: SparkSession, sf: str) -> DataFrame:
    """The planted wave (S8), shipped quantities (S4), and noise as a control (S1), against the causal oracle."""
    out = []
    for name, s, cut_, epochs in (("planted", src.planted(spark, sf), TRAIN, 40), ("ship_days", src.ship_days(spark, sf), 1940, 12), ("noise", src.hourly(spark, sf), TRAIN, 40)):
        out += fidelity(name, s.filter(F.col("pos") < cut_), s.filter(F.col("pos") >= cut_), 24, 128, NET_DAYS, epochs)
    return rows(spark, out, "series string, method string, size int, pearson double, mae double, n long")


@query
def table3_words(spark: SparkSession, sf: str) -> DataFrame:
    """The same on word lengths of all documents (S5, m = 32), where passages do repeat: every third document is the archive.

    The oracle is the best match of each test window in all documents, which makes this the one workload of quadratic cost: the better of its
    best match in the archive, which the exact values are, and of that in the other documents.
    """
    m, spec = 32, NetSpec(M=32, J=8, S=4, width=0.25)
    words = src.words(spark, sf).persist()
    first = F.col("series_id").cast("long") % 3 == 0
    train, test = words.filter(first), words.filter(~first)
    exact = profile.cross_profile(test, train, m).select("series_id", "start", "corr").persist()
    beside = profile.cross_profile(test, test, m, exclusion=profile.exclusion_zone(m)).select("series_id", "start", "corr")
    oracle = exact.unionByName(beside).groupBy("series_id", "start").agg(F.max("corr").alias("corr")).persist()
    own = profile.self_profile(train, m).persist()
    weights, _ = train_net(scheme.with_targets(train, own, spec, hop=16), spec, epochs=8, seed=1, shards=4)
    preds = {("exact", 0): exact, ("network", sizing.net_parameters(spec)): predict_net(test, spec, weights, hop=spec.n_out)}
    model = motifs.train_motifs(train, own, m, 4096).persist()
    for k in (128, 1024, 4096):
        preds["motifs", k] = motifs.predict_motifs(test, motifs.truncate(model, k), m)
    out = []
    for (method, size), p in preds.items():
        r = measures.correlation_to_oracle(p, oracle).first()
        out.append((method, size, round(r["pearson"], 6), round(r["mae"], 6), r["n"]))
    for d in (words, exact, oracle, own, model):
        d.unpersist()
    return rows(spark, out, "method string, size int, pearson double, mae double, n long")


def curves(spark: SparkSession, sf: str) -> DataFrame:
    """(series_id, start, model, corr): one stretch seen by several models, motifs at two diversity thresholds and several sizes, and a network, beside the
    exact values."""
    s = src.planted(spark, sf)
    train, test = s.filter(F.col("pos") < TRAIN), s.filter(F.col("pos") >= TRAIN)
    own, exact = profile.self_profile(train, 24).persist(), profile.cross_profile(test, train, 24)
    out = exact.select("series_id", "start", F.lit("exact").alias("model"), "corr")
    for d in (0.95, 0.85):
        model = motifs.train_motifs(train, own, 24, 100, d)
        part = motifs.predict_prefixes(test, model, 24, [4, 16, 100])
        out = out.unionByName(part.select("series_id", "start", F.format_string(f"motifs d={d} k=%d", "k").alias("model"), "corr"))
    weights, _ = train_net(scheme.with_targets(train, own, NET_DAYS), NET_DAYS, epochs=40, seed=1, shards=1)
    return out.unionByName(predict_net(test, NET_DAYS, weights, hop=1).select("series_id", "start", F.lit("network").alias("model"), "corr"))


@query
def fidelity_by_threshold(spark: SparkSession, sf: str) -> DataFrame:
    """The curves of all models over one stretch."""
    return curves(spark, sf).select("start", "model", "corr")


@query
def smoothness_by_model(spark: SparkSession, sf: str) -> DataFrame:
    """How rough each model's curve is, beside the exact one, and how far it lies from it."""
    c = cut(curves(spark, sf))
    rough = measures.smoothness(c.select(F.col("model").alias("series_id"), "start", "corr")).select(F.col("series_id").alias("model"), "roughness")
    exact = c.filter("model = 'exact'").select("start", F.col("corr").alias("e"))
    far = c.join(exact, "start").groupBy("model").agg(F.round(F.avg(F.abs(F.col("corr") - F.col("e"))), 6).alias("mae"), F.count("*").alias("n"))
    return rough.join(far, "model")


@query
def stride_sweep(spark: SparkSession, sf: str) -> DataFrame:
    """The stride as a knob: with J fixed, a larger S means fewer inputs and operations a value; error against the exact values and seconds of prediction."""
    s = src.planted(spark, sf)
    train, test = s.filter(F.col("pos") < TRAIN), s.filter(F.col("pos") >= TRAIN)
    own, exact = profile.self_profile(train, 24).persist(), profile.cross_profile(test, train, 24).persist()
    out = []
    for stride in (1, 2, 4, 8):
        spec = NetSpec(M=24, J=8, S=stride, width=0.125)
        weights, _ = train_net(scheme.with_targets(train, own, spec), spec, epochs=20, seed=1, shards=1)
        pred = predict_net(test, spec, weights, hop=spec.S)
        r = measures.correlation_to_oracle(pred, exact).first()
        inputs = scheme.examples(test, spec, spec.n_out).count()
        out.append((stride, inputs, sizing.net_flops(spec) // spec.n_out, round(r["mae"], 6), timed(predict_net(test, spec, weights))))
    return rows(spark, out, "stride int, inputs long, flops_per_value long, mae double, seconds double")


@query
def network_offset_error(spark: SparkSession, sf: str) -> DataFrame:
    """The network's error at each place of its output: values at the edges of an input see less around them."""
    s = src.planted(spark, sf)
    train, test = s.filter(F.col("pos") < TRAIN), s.filter(F.col("pos") >= TRAIN)
    weights, _ = train_net(scheme.with_targets(train, profile.self_profile(train, 24), NET_DAYS), NET_DAYS, epochs=40, seed=1, shards=1)
    return measures.error_by_offset(predict_net(test, NET_DAYS, weights), profile.cross_profile(test, train, 24), NET_DAYS.n_out)


# Detection


def passage_archive(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    """The known event shapes, which are all benchmark texts, and the stream: documents but every third, which are the archive's (``whole_archive``)."""
    words = src.words(spark, sf)
    benchmark = src.read(spark, sf, "benchmark").select(F.concat(F.lit("b"), F.col("item_id").cast("string")).alias("series_id"), F.posexplode(F.filter(F.split("text", "[ \\t\\n\\r]+"), lambda t: t != "")).alias("pos", "t"))
    shapes = benchmark.select("series_id", F.col("pos").cast("long").alias("pos"), F.char_length("t").cast("long").alias("value"))
    first = F.col("series_id").cast("long") % 3 == 0
    return shapes, words.filter(~first)


def whole_archive(spark: SparkSession, sf: str) -> DataFrame:
    """All documents with doc_id % 3 = 0, and the known event shapes."""
    return src.words(spark, sf).filter(F.col("series_id").cast("long") % 3 == 0).unionByName(passage_archive(spark, sf)[0])


@query
def table4_rates(spark: SparkSession, sf: str) -> DataFrame:
    """Detection of passages in word-length series (m = 32) at four thresholds, by weight, with the share of false slots.

    The model is a motif model of the known shapes; the catalogue is where passages really stand.
    """
    m = 32
    shapes, stream = passage_archive(spark, sf)
    own = profile.self_profile(shapes, m)
    model = motifs.train_motifs(shapes, own, m, 100_000, 0.95)
    found = motifs.predict_motifs(stream, model, m).select("series_id", "start", "corr").persist()
    cat = queries.passages(spark, sf).filter(F.col("series_id").cast("long") % 3 != 0).persist()
    out = None
    for t in (0.95, 0.9, 0.85, 0.8):
        runs = apps.detect(found, t, gap=m)
        rate = measures.detection_rates(apps.match_events(runs, cat, tol=m)).withColumn("threshold", F.lit(t))
        false = measures.false_share(found, cat, t, 64).select(F.col("share").alias("false_share"))
        part = rate.crossJoin(F.broadcast(false))
        out = part if out is None else out.unionByName(part)
    return out


def graded(shapes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Every known shape in five strengths, 0 unchanged to 4 most altered, as series of their own; and the catalogue of them."""
    w = F.explode(F.array(*[F.lit(i) for i in range(5)]))
    j = F.col("pos")
    lengths = F.col("value") + F.when((j * 7) % 20 < 2 * F.col("weight"), 1 + j % 3).otherwise(0)
    stream = shapes.withColumn("weight", w).select(F.concat_ws("@", "series_id", "weight").alias("series_id"), "pos", lengths.alias("value"), "weight")
    cat = stream.groupBy("series_id").agg(F.max("pos").alias("last"), F.first("weight").alias("weight"))
    return stream.drop("weight"), cat.select(F.col("series_id").alias("event_id"), "series_id", F.lit(0).cast("long").alias("first"), "last", "weight")


@query
def table4_graded(spark: SparkSession, sf: str) -> DataFrame:
    """Detection by threshold and weight where weights are real strengths: weaker events are found less, and lower thresholds find more."""
    m = 32
    shapes, _ = passage_archive(spark, sf)
    stream, cat = graded(shapes)
    cat = cat.filter(F.col("last") >= m - 1).persist()
    own = profile.self_profile(shapes, m)
    model = motifs.train_motifs(shapes, own, m, 100_000, 0.95)
    found = motifs.predict_motifs(stream, model, m).persist()
    out = None
    for t in (0.95, 0.9, 0.85, 0.8):
        # An event counts as found if half of its windows fire, as single windows of an altered shape may stay unaltered.
        fired = found.groupBy("series_id").agg(F.avg((F.col("corr") >= t).cast("double")).alias("share"))
        hit = cat.join(fired, "series_id").withColumn("found", (F.col("share") >= 0.5).cast("int"))
        part = measures.detection_rates(hit).withColumn("threshold", F.lit(t))
        out = part if out is None else out.unionByName(part)
    return out


@query
def table4_network(spark: SparkSession, sf: str) -> DataFrame:
    """Detection with the network: its targets are exact values against the known shapes, over a longer archive of which a
    contiguous fifth, whole series in the order of their ids, is learned from.

    The archive goes through all shapes five times, the strongest first, and through the first documents; so the fifth holds each shape once.
    Events are the shapes in all strengths; documents that hold no shape tell the false share of windows."""
    m, spec = 16, NetSpec(M=16, J=4, S=2, width=0.25)
    shapes, stream = passage_archive(spark, sf)
    altered, cat = graded(shapes)
    by_round = F.concat_ws("@", F.substring_index("series_id", "@", -1), F.substring_index("series_id", "@", 1))
    rounds = altered.withColumn("series_id", by_round)
    data = None
    for archive, hop in ((rounds, 1), (src.words(spark, sf).filter(F.col("series_id").cast("long") % 3 == 0), 4)):
        learned = scheme.contiguous_series(archive, 0.2, m)
        own = scheme.with_targets(learned, profile.cross_profile(learned, shapes, m), spec, hop=hop)
        data = own if data is None else data.unionByName(own)
    weights, _ = train_net(data, spec, epochs=12, seed=1, shards=2)
    found = predict_net(altered, spec, weights).join(cat.select("series_id", "weight"), "series_id").persist()
    busy = queries.passages(spark, sf).select("series_id").distinct()
    clean = predict_net(stream.join(busy, "series_id", "left_anti"), spec, weights)
    thresholds = [0.95, 0.9, 0.85, 0.8]
    shares = lambda d: d.select(*[F.round(F.avg((F.col("corr") >= t).cast("double")), 6).alias(str(t)) for t in thresholds])
    false = shares(clean).first()
    at = F.explode(F.array(*[F.struct(F.lit(t).alias("threshold"), F.lit(false[str(t)]).cast("double").alias("false_share")) for t in thresholds])).alias("at")
    fired = found.select("series_id", "weight", "corr", at).groupBy("series_id", "weight", "at").agg(F.avg((F.col("corr") >= F.col("at.threshold")).cast("double")).alias("share"))
    hit = fired.select("weight", "at.*", (F.col("share") >= 0.5).cast("int").alias("found"))
    return hit.groupingSets([["threshold", "false_share", "weight"], ["threshold", "false_share"]], "threshold", "false_share", "weight").agg(
        F.count("*").alias("events"), F.sum("found").alias("found"), F.round(F.sum("found") / F.count("*"), 6).alias("rate")
    )


@query
def catalogue_detector(spark: SparkSession, sf: str) -> DataFrame:
    """A network trained on the catalogue as a yes-or-no detector, beside the motif profile, on altered shapes against documents.

    The detector learns from unchanged shapes only, so it hands on what the catalogue misses."""
    m, spec = 16, NET_WORDS
    shapes, stream = passage_archive(spark, sf)
    altered, cat = graded(shapes)
    weights, _ = train_direct(shapes, stream, spec, (1, 512), epochs=30, shards=1)
    direct = predict_net(altered, spec, weights).join(cat.select("series_id", "weight"), "series_id").groupBy("weight").agg(F.round(F.avg((F.col("corr") >= 0.5).cast("double")), 6).alias("detector"))
    model = motifs.train_motifs(shapes, profile.self_profile(shapes, m), m, 100_000, 0.95)
    by_motif = motifs.predict_motifs(altered, model, m).join(cat.select("series_id", "weight"), "series_id").groupBy("weight").agg(F.round(F.avg((F.col("corr") >= 0.9).cast("double")), 6).alias("motifs"))
    return direct.join(by_motif, "weight")


@query
def grouped_detections(spark: SparkSession, sf: str) -> DataFrame:
    """What fires in no catalogue, grouped by likeness to leaders that are chosen among the detections themselves."""
    m = 24
    s = src.hourly(spark, sf)
    own = profile.self_profile(s, m).persist()
    fired = own.filter(F.col("corr") >= 0.55)
    leaders = motifs.train_motifs(s, fired, m, 1000, 0.6)
    keyed = tiles.windows(s, m).join(fired, ["series_id", "start"]).select(F.col("start").alias("key"), "w")
    return apps.group_detections(keyed, leaders, 0.6).groupBy("leader").agg(F.count("*").alias("n"), F.round(F.avg("corr"), 6).alias("mean_corr"))


def one_by_one(series: DataFrame, win_len: int, call, per: int, hop: int) -> DataFrame:
    """(took) of single predictions over all windows at every ``hop``-th place: seconds a value, timed where the tiles are."""

    def run(batches):
        work = call()
        for b in batches:
            for base, vals in zip(b["base_pos"], b["vals"]):
                x = np.asarray(vals, float)
                took = []
                for i in range(0, len(x) - win_len + 1):
                    if (base + i) % hop == 0:
                        t = time.perf_counter()
                        work(x[i : i + win_len][None, :])
                        took.append((time.perf_counter() - t) / per)
                yield pd.DataFrame({"took": took})

    return tiles.tile(series, win_len).mapInPandas(run, "took double")


def exact_times(series: DataFrame, m: int, shares: list[float], steps: int) -> DataFrame:
    """(history, took, state): seconds of each of ``steps`` values that exact upkeep takes after each share of a series.

    The history of a series stands in one task, as that is what the method holds."""

    def work(rows: pd.DataFrame) -> pd.DataFrame:
        from profilespark.baselines.incremental import IncrementalExact

        x = rows.sort_values("pos")["value"].to_numpy(float)
        out = []
        for share in shares:
            at = max(0, min(len(x) - steps, int(share * len(x))))
            exact = IncrementalExact(m, m // 2, x[:at])
            for v in x[at : at + steps]:
                t = time.perf_counter()
                exact.add(v)
                out.append((at, time.perf_counter() - t, exact.state_bytes))
        return pd.DataFrame(out, columns=["history", "took", "state"])

    return series.groupBy("series_id").applyInPandas(work, "history long, took double, state long")


@query
def latency_spread(spark: SparkSession, sf: str) -> DataFrame:
    """Seconds per value of single predictions over the whole tick series: median, 99th percentile and largest, for a motif model, a
    network and the exact baseline (which holds all of the series before its last 400 values)."""
    from profilespark.net.layers import Inference

    m, ticks = 100, src.ticks(spark, sf).persist()
    model = motifs.model_matrix(motifs.random_motifs(ticks, m, 500)).reshape(-1, m)
    spec = NetSpec(M=m, J=32, S=8, width=0.25)
    weights = init(spec)

    def by_motifs():
        of = unit(model)
        return lambda w: motifs.predict_block(w, model, of)

    def by_network():
        net = Inference(spec, weights)
        return lambda w: net(scheme.channels(w, spec))

    timed_ = one_by_one(ticks, m, by_motifs, 1, 1).withColumn("model", F.lit("motifs k=500"))
    timed_ = timed_.unionByName(one_by_one(ticks, spec.win_len, by_network, spec.n_out, spec.n_out).withColumn("model", F.lit("network")))
    timed_ = timed_.unionByName(exact_times(ticks, m, [1.0], 400).select("took", F.lit("exact").alias("model")))
    return timed_.groupBy("model").agg(F.percentile("took", 0.5).alias("p50"), F.percentile("took", 0.99).alias("p99"), F.max("took").alias("most"))


@query
def training_time(spark: SparkSession, sf: str) -> DataFrame:
    """Seconds to train both models on the planted series, exact profile included."""
    s = src.planted(spark, sf).filter(F.col("pos") < TRAIN)
    out, t = [], time.perf_counter()
    own = profile.self_profile(s, 24).persist()
    own.count()
    out.append(("exact profile", time.perf_counter() - t))
    t = time.perf_counter()
    motifs.train_motifs(s, own, 24, 128)
    out.append(("motifs k=128", time.perf_counter() - t))
    t = time.perf_counter()
    train_net(scheme.with_targets(s, own, NET_DAYS), NET_DAYS, epochs=10, shards=1)
    out.append(("network, 10 epochs", time.perf_counter() - t))
    own.unpersist()
    return rows(spark, out, "model string, seconds double")


@query
def station_and_superset(spark: SparkSession, sf: str) -> DataFrame:
    """Events that only the larger catalogue (documents that are exact copies) holds and that are found nevertheless, in all of the archive.

    Documents of the stream that hold no event have no part in this, so they are not compared."""
    m = 32
    words = src.words(spark, sf)
    copies = src.read(spark, sf, "documents").groupBy(F.sha2(F.col("text").cast("binary"), 256).alias("h")).agg(F.count("*").alias("n"), F.collect_list("doc_id").alias("ids")).filter("n > 1")
    ids = copies.select(F.explode("ids").alias("doc_id")).select(F.col("doc_id").cast("string").alias("series_id"))
    inside = words.join(ids, "series_id", "left_semi")
    lengths = inside.groupBy("series_id").agg(F.max("pos").alias("last"))
    superset = lengths.select(F.concat_ws(":", "series_id", F.lit("copy")).alias("event_id"), "series_id", F.lit(0).cast("long").alias("first"), "last")
    found = profile.cross_profile(inside.filter(F.col("series_id").cast("long") % 3 != 0), whole_archive(spark, sf), m)
    hit = apps.match_events(apps.detect(found, 0.9), superset.filter(F.col("series_id").cast("long") % 3 != 0))
    station = queries.passages(spark, sf).select("series_id").distinct()
    only = hit.join(station, "series_id", "left_anti")
    return only.agg(F.count("*").alias("superset_only"), F.sum("found").alias("found"))


# Classification


def class_data(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(archive A, archive B, labelled test) of word-length series by the quality label."""
    words = src.words(spark, sf)
    labels = src.read(spark, sf, "labels").select(F.col("doc_id").cast("string").alias("series_id"), F.when(F.col("quality") == 1, "A").otherwise("B").alias("truth"))
    known = words.join(labels, "series_id")
    first = F.col("series_id").cast("long") % 3 == 0
    part = lambda c: known.filter(first & (F.col("truth") == c)).drop("truth")
    return part("A"), part("B"), known.filter(~first)


def table5_labels(spark: SparkSession, sf: str, with_direct: bool = True) -> tuple[dict[str, DataFrame], DataFrame]:
    """(series_id, start, label) by each method, and (series_id, truth): two classes by the larger of two models, and, if asked for, by a directly trained
    network."""
    m = 16
    a, b, test = class_data(spark, sf)
    stream = test.drop("truth")
    both = a.withColumn("series_id", F.concat(F.lit("A"), "series_id")).unionByName(b.withColumn("series_id", F.concat(F.lit("B"), "series_id")))
    pooled = both.persist()
    # A class's archive against itself ranks its motifs, and is its own part of the targets of its network; it is made once.
    own = {c: profile.self_profile(d, m).select("series_id", "start", "corr").persist() for c, d in (("A", a), ("B", b))}
    out = {"exact": apps.classify({"A": profile.cross_profile(stream, a, m), "B": profile.cross_profile(stream, b, m)})}
    models = {c: motifs.train_motifs(d, own[c], m, 1600, 0.95) for c, d in (("A", a), ("B", b))}
    out["motifs k=1600"] = apps.classify({c: motifs.predict_motifs(stream, mod, m) for c, mod in models.items()})
    spec, hop = NET_WORDS, 32
    nets = {}
    for c, d, o, other in (("A", a, "B", b), ("B", b, "A", a)):
        across = profile.cross_profile(other, d, m).select(F.concat(F.lit(o), "series_id").alias("series_id"), "start", "corr")
        target = own[c].withColumn("series_id", F.concat(F.lit(c), "series_id")).unionByName(across)
        nets[c], _ = train_net(scheme.with_targets(pooled, target, spec, hop=hop), spec, epochs=2, seed=3, shards=4)
    out["network pair"] = apps.classify({c: predict_net(stream, spec, w) for c, w in nets.items()})
    if with_direct:
        direct, _ = train_direct(a, b, spec, (hop, 4), epochs=4)
        out["direct network"] = predict_direct(stream, spec, direct)
    for d in (pooled, *own.values()):
        d.unpersist()
    return {n: d.select("series_id", "start", "label") for n, d in out.items()}, test.select("series_id", "truth").distinct()


@query
def table5_accuracy(spark: SparkSession, sf: str) -> DataFrame:
    """Accuracy, plain and by class, of each method, beside the majority class."""
    labels, truth = table5_labels(spark, sf)
    out = []
    for method, d in labels.items():
        r = measures.accuracy(d.join(truth, "series_id")).first()
        out.append((method, r["accuracy"], r["balanced"], r["n"]))
    counts = class_data(spark, sf)[2].groupBy("truth").count().collect()
    n = sum(r["count"] for r in counts)
    out.append(("majority", round(max((r["count"] for r in counts), default=0) / max(n, 1), 6), 0.5, n))
    return rows(spark, out, "method string, accuracy double, balanced double, n long")


@query
def table5_mcnemar(spark: SparkSession, sf: str) -> DataFrame:
    """Whether two methods differ on the same windows: McNemar's statistic of the network pair and of the motifs against the exact values (3.84 is the
    5 per cent point)."""
    labels, truth = table5_labels(spark, sf, with_direct=False)
    exact = cut(labels["exact"].join(truth, "series_id").withColumnRenamed("label", "a"))
    out = None
    for method in ("network pair", "motifs k=1600"):
        both = exact.join(labels[method].withColumnRenamed("label", "b"), ["series_id", "start"])
        part = measures.mcnemar(both, "truth", "a", "b").select(F.lit(method).alias("method"), F.col("only_a").alias("only_exact"), F.col("only_b").alias("only_method"), "chi2")
        out = part if out is None else out.unionByName(part)
    return out


def train_direct(a: DataFrame, b: DataFrame, spec: NetSpec, hops: tuple[int, int] = (1, 1), epochs: int = 1, seed: int = 5, shards: int = 4) -> tuple[dict, list[float]]:
    """The same network trained on the labels themselves, with cross-entropy: output 1 means class A. Hops of the classes set their balance."""
    data = None
    for d, y, hop in ((a, 1.0, hops[0]), (b, 0.0, hops[1])):
        part = scheme.examples(d, spec, hop).withColumn("y", F.array_repeat(F.lit(y), spec.n_out))
        data = part if data is None else data.unionByName(part)
    return train_net(data, spec, epochs=epochs, seed=seed, loss="bce", shards=shards)


def predict_direct(stream: DataFrame, spec: NetSpec, weights: dict) -> DataFrame:
    return predict_net(stream, spec, weights).withColumn("label", F.when(F.col("corr") >= 0.5, "A").otherwise("B"))


@query
def accuracy_by_k(spark: SparkSession, sf: str) -> DataFrame:
    """Accuracy of motif pairs against their size: prefixes of one training."""
    m, sizes = 16, [1, 10, 100, 400, 1600]
    a, b, test = class_data(spark, sf)
    stream, truth = test.drop("truth"), test.select("series_id", "truth").distinct()
    preds = {}
    for c, d in (("A", a), ("B", b)):
        model = motifs.train_motifs(d, profile.self_profile(d, m), m, max(sizes), 0.95)
        preds[c] = motifs.predict_prefixes(stream, model, m, sizes)
    both = preds["A"].withColumnRenamed("corr", "a").join(preds["B"].withColumnRenamed("corr", "b"), ["series_id", "start", "k"])
    labelled = both.withColumn("label", F.when(F.col("a") >= F.col("b"), "A").otherwise("B")).join(truth, "series_id")
    ok = (F.col("label") == F.col("truth")).cast("int")
    per = labelled.groupBy("k", "truth").agg(F.avg(ok).alias("acc"), F.sum(ok).alias("ok"), F.count("*").alias("n"))
    return per.groupBy("k").agg(F.round(F.sum("ok") / F.sum("n"), 6).alias("accuracy"), F.round(F.avg("acc"), 6).alias("balanced"))


# Anomalies


@query
def anomalies_found(spark: SparkSession, sf: str) -> DataFrame:
    """Lowest predicted value with no altered stretch and with each kind (m = three days): where it lies, and by exact and network models."""
    m = queries.M_DAYS
    s = src.planted(spark, sf)
    train = s.filter(F.col("pos") < TRAIN)
    spec = NetSpec(M=m, J=4, S=4, width=0.125)
    own = profile.self_profile(train, m)
    weights, _ = train_net(scheme.with_targets(train, own, spec), spec, epochs=40, seed=2, shards=1)
    out = []
    for kind in (None, "reversed", "replaced", "diminished"):
        test = queries.altered(spark, sf, kind).filter(F.col("pos") >= TRAIN)
        for method, p in (("exact", profile.cross_profile(test, train, m)), ("network", predict_net(test, spec, weights, hop=1))):
            low = measures.anomaly_hit(apps.anomalies(p), START, START + LENGTH - 1, m).first()
            out.append((kind or "none", method, low["start"], round(low["score"], 6), low["hit"] if kind else None))
    return rows(spark, out, "kind string, method string, start long, lowest double, hit int")


@query
def anomalies_in_shipments(spark: SparkSession, sf: str) -> DataFrame:
    """The same on shipped quantities by day (S4), which have no planted wave: a stretch of eight weeks is altered in the last fifth."""
    m, length = 56, 56
    s = src.ship_days(spark, sf).persist()
    n = s.agg(F.max("pos") + 1).first()[0]
    cut_, start = int(0.8 * n), int(0.9 * n)
    train, spec = s.filter(F.col("pos") < cut_), NetSpec(M=m, J=4, S=4, width=0.125)
    weights, _ = train_net(scheme.with_targets(train, profile.self_profile(train, m), spec), spec, epochs=10, seed=2, shards=1)
    donor = src.order_days(spark, sf).select(F.lit("ship").alias("series_id"), "pos", "value")
    out = []
    for kind in (None, "reversed", "replaced", "diminished"):
        test = (s if kind is None else apps.inject(s, kind, start, length, donor if kind == "replaced" else None, 5)).filter(F.col("pos") >= cut_)
        for method, p in (("exact", profile.cross_profile(test, train, m)), ("network", predict_net(test, spec, weights, hop=1))):
            low = measures.anomaly_hit(apps.anomalies(p), start, start + length - 1, m).first()
            out.append((kind or "none", method, low["start"], round(low["score"], 6), low["hit"] if kind else None))
    return rows(spark, out, "kind string, method string, start long, lowest double, hit int")


# Baselines, drift, rates


@query
def lsh_recall(spark: SparkSession, sf: str) -> DataFrame:
    """Indexing as an answer: recall of the best match, and the spread of candidates per query."""
    s = src.planted(spark, sf)
    train, test = s.filter(F.col("pos") < TRAIN), s.filter(F.col("pos") >= TRAIN)
    found, spread = classic.lsh_profile(test, train, 24)
    exact = profile.cross_profile(test, train, 24)
    hit = exact.select("series_id", "start", F.col("corr").alias("c")).join(found, ["series_id", "start"], "left").agg(F.round(F.avg((F.coalesce("corr", F.lit(-2.0)) >= F.col("c") - 1e-9).cast("int")), 6).alias("recall"), F.count("*").alias("queries"))
    return hit.crossJoin(classic.spread_summary(spread, 1).drop("answered"))


@query
def dictionary_fidelity(spark: SparkSession, sf: str) -> DataFrame:
    """A dictionary of cluster centres, random motifs and diverse motifs of one size, against the exact values."""
    s = src.planted(spark, sf)
    train, test = s.filter(F.col("pos") < TRAIN), s.filter(F.col("pos") >= TRAIN)
    exact = profile.cross_profile(test, train, 24)
    own = profile.self_profile(train, 24)
    out = []
    for name, model in (("dictionary", classic.dictionary(train, 24, 8)), ("random", motifs.random_motifs(train, 24, 8)), ("motifs", motifs.train_motifs(train, own, 24, 8, 0.95)), ("coverage", motifs.coverage_motifs(train, own, 24, 8, 0.95))):
        r = measures.correlation_to_oracle(motifs.predict_motifs(test, model, 24), exact).first()
        out.append((name, round(r["mae"], 6), r["n"]))
    return rows(spark, out, "method string, mae double, n long")


@query
def drift_and_retrain(spark: SparkSession, sf: str) -> DataFrame:
    """A pattern changes its phase; an archive augmented with the last segment and retrained fits again."""
    s = src.planted(spark, sf)
    changed = apps.inject(s, "reversed", 360, 360)
    archive, seen, later = changed.filter("pos < 360"), changed.filter("pos >= 360 and pos < 540"), changed.filter("pos >= 540")
    out = []
    for name, a in (("before", archive), ("augmented", augment(archive, last_segment(seen, 144), "recent"))):
        model = motifs.train_motifs(a, profile.self_profile(a, 24), 24, 200, 0.95)
        r = motifs.predict_motifs(later, model, 24).agg(F.avg("corr").alias("mean"), F.avg((F.col("corr") < 0.9).cast("double")).alias("low")).first()
        out.append((name, round(r["mean"], 6), round(r["low"], 6)))
    return rows(spark, out, "archive string, mean_corr double, low_share double")


@query
def drift_and_swap(spark: SparkSession, sf: str) -> DataFrame:
    """The pattern turns round on a stream; motifs and network are retrained on the archive with the last segment, published, and swapped in
    between two batches, while state goes on: mean value and share of low values before and after, by version."""
    m, spec = 24, NetSpec(M=24, J=4, S=4, width=0.125)
    s = apps.inject(src.planted(spark, sf), "reversed", 360, 360)
    archive, seen, later = s.filter("pos < 360"), s.filter("pos >= 360 and pos < 540"), s.filter("pos >= 540")
    base = f"{shared_dir(spark)}/swap-{uuid4().hex}"
    registry, nets = Registry(spark, f"{base}/motifs"), NetRegistry(spark, f"{base}/nets")
    own = profile.self_profile(archive, m).persist()
    registry.publish(motifs.train_motifs(archive, own, m, 200, 0.95), 1)
    nets.publish(spec, train_net(scheme.with_targets(archive, own, spec), spec, epochs=40, seed=1, shards=1)[0], 1)
    out = None
    for name, reg, windows, sink, again in (
        ("motifs", registry, lambda d: st.stream_windows(d, m, begin=360), st.swap_sink, lambda: retrain(registry, archive, seen, m, 200, 0.95, 144, "recent")),
        ("network", nets, lambda d: st.stream_windows(d, spec.win_len, spec.n_out, begin=360), st.swap_net_sink, lambda: retrain_net(nets, archive, seen, 144, "recent", epochs=40, seed=1, shards=1)),
    ):
        write = sink(reg)

        def each(batch: DataFrame, number: int, path: str, write=write, again=again) -> None:
            if number == 1:
                again()
            write(batch, number, path)

        schema = "key string, corr double, best_rank int, version int" if name == "motifs" else "series_id string, start long, corr double, version int"
        got = st.drain(windows(st.in_turn([seen, later])), each=each, schema=schema)
        part = got.groupBy("version").agg(F.round(F.avg("corr"), 6).alias("mean_corr"), F.round(F.avg((F.col("corr") < 0.9).cast("double")), 6).alias("low_share"), F.count("*").alias("n"))
        part = part.select(F.lit(name).alias("model"), "version", "mean_corr", "low_share", "n")
        out = part if out is None else out.unionByName(part)
    return out


def timed(df: DataFrame) -> float:
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t


@query
def table2_rates(spark: SparkSession, sf: str) -> DataFrame:
    """Windows per second of motif models by k and of full-width networks by J, S and batch, m = 100, over the whole word-length series;
    large motif models over the whole tick series. A size for which there are not enough windows has no rate. The unbatched network is
    timed by ``unbatched_rate``, which the bench runs."""
    m = 100
    ticks, words = src.ticks(spark, sf).persist(), src.words(spark, sf).persist()
    n = ticks.count()
    per = words.groupBy("series_id").count().persist()
    covered = lambda spec: per.agg(F.sum(F.floor(F.greatest(F.col("count") - spec.win_len + spec.n_out, F.lit(0)) / spec.n_out) * spec.n_out)).first()[0] or 0
    long = per.agg(F.sum(F.greatest(F.col("count") - m + 1, F.lit(0)))).first()[0]
    out = []
    for k in (100, 1000, 10000, 60000):
        model = motifs.random_motifs(ticks if k > 1000 else words, m, k).persist()
        count, s = (n - m + 1, ticks) if k > 1000 else (long, words)
        rate = round(count / timed(motifs.predict_motifs(s, model, m, tile_len=1024)), 1) if model.count() == k else None
        out.append(("motifs", f"k={k}", sizing.motif_bytes(k, m), rate))
        model.unpersist()
    for j, st, batch in ((32, 8, 1), (32, 8, 128)):
        spec = NetSpec(M=m, J=j, S=st)
        out.append(("network", f"J={j} S={st} batch={batch}", 8 * sizing.net_parameters(spec), round(covered(spec) / timed(predict_net(words, spec, init(spec), batch=batch, tile_len=4096)), 1)))
    for d in (ticks, words, per):
        d.unpersist()
    return rows(spark, out, "method string, setting string, bytes long, windows_per_s double")


def unbatched_rate(spark: SparkSession, sf: str, values: int = 2000) -> tuple[str, float]:
    """Windows per second of the network with one window and one value a call, on the first ``values`` ticks: a bench, not a query."""
    part, spec = src.ticks(spark, sf).filter(F.col("pos") < values), NetSpec(M=100, J=1, S=1)
    return "network J=1 S=1 batch=1", round((part.count() - 99) / timed(predict_net(part, spec, init(spec), batch=1, tile_len=128)), 1)


@query
def rate_by_m(spark: SparkSession, sf: str) -> DataFrame:
    """Windows per second of the default network against the window length, on the tick series repeated ten times."""
    s = src.ticks(spark, sf).withColumn("series_id", F.explode(F.array(*[F.lit(f"tick{i}") for i in range(10)]))).persist()
    n = s.count()
    out = []
    for m in (16, 32, 64, 100, 256):
        spec = NetSpec(M=m)
        out.append((m, round(n / timed(predict_net(s, spec, init(spec), batch=128, tile_len=4096)), 1), sizing.net_flops(spec) // spec.n_out))
    s.unpersist()
    return rows(spark, out, "m int, windows_per_s double, flops_per_value long")


# Operations of a network of J = 32 windows of 100 values at stride 8, block by block, for filters f1, f2, f2.
SQL["capacity_plan"] = f"""WITH {queries._DEV}, {queries._RATE}, w AS (SELECT unnest([1.0::DOUBLE, 0.25::DOUBLE, 0.125::DOUBLE]) AS width),
f AS (SELECT width, greatest(2, round(64 * width))::BIGINT AS f1, greatest(2, round(128 * width))::BIGINT AS f2 FROM w),
o AS (SELECT width, 2 * ((CASE WHEN f1 <> 32 THEN 32 * f1 ELSE 0 END + 8 * 32 * f1 + 8 * f1 * f1 + CASE WHEN f1 <> f2 THEN f1 * f2 ELSE 0 END + 8 * f1 * f2 + 24 * f2 * f2) * 100 + f2 * 256) AS flops FROM f)
SELECT user_id, device, rate, width, floor(c / rate / 200)::BIGINT AS motifs, (flops <= c * 256 / rate)::INT AS net_fits, 800 * floor(c / rate / 200)::BIGINT AS motif_bytes FROM dev, r, o"""


@query
def capacity_plan(spark: SparkSession, sf: str) -> DataFrame:
    """Which models fit which devices at the rate of each user's stream."""
    nets = queries.each_of([(w, sizing.net_flops(NetSpec(width=w))) for w in (1.0, 0.25, 0.125)], ["width", "flops"])
    each = queries.user_rates(spark, sf).withColumn("d", queries.each_of(queries.DEVICES, ["device", "c"])).withColumn("n", nets).select("user_id", "rate", "d.*", "n.*")
    spec, c, rate = NetSpec(), F.col("c"), F.col("rate")
    most = sizing.max_motifs(c, rate, spec.M)
    fit = (F.col("flops") <= sizing.flop_budget(c, rate, spec.n_out)).cast("int")
    return each.select("user_id", "device", "rate", "width", most.alias("motifs"), fit.alias("net_fits"), (most * sizing.motif_bytes(1, spec.M)).alias("motif_bytes"))


@query
def upkeep_cost(spark: SparkSession, sf: str) -> DataFrame:
    """Seconds per value of exact upkeep after a 16th, a quarter and all of the tick series, beside a motif model's constant cost."""
    m, ticks = 24, src.ticks(spark, sf).persist()
    model = motifs.model_matrix(motifs.random_motifs(ticks, m, 100)).reshape(-1, m)

    def call():
        of = unit(model)
        return lambda w: motifs.predict_block(w, model, of)

    cost = one_by_one(ticks, m, call, 1, 1).agg(F.percentile("took", 0.5).alias("model_s"))
    per = exact_times(ticks, m, [1 / 16, 1 / 4, 1.0], 200).groupBy("history").agg(F.percentile("took", 0.5).alias("exact_s"), F.max("state").alias("exact_state"))
    return per.crossJoin(F.broadcast(cost)).select("history", "exact_s", "model_s", "exact_state", F.lit(8 * (m - 1)).cast("long").alias("model_state"))


@query
def shared_model_on_users(spark: SparkSession, sf: str) -> DataFrame:
    """One archive for many short series: every third user trains, the others are predicted."""
    s = src.per_user(spark, sf)
    first = F.col("series_id").cast("long") % 3 == 0
    train, test = s.filter(first), s.filter(~first)
    own = profile.self_profile(train, 8).persist()
    model = motifs.train_motifs(train, own, 8, 500, 0.95)
    own.unpersist()
    return motifs.predict_motifs(test, model, 8).groupBy("series_id").agg(F.round(F.avg("corr"), 6).alias("mean_corr"), F.count("*").alias("n"))


@query
def quantised_network(spark: SparkSession, sf: str) -> DataFrame:
    """How far predictions move when weights are rounded to 8 bits; and a linear head as a cheap model beside the network."""
    s = src.planted(spark, sf)
    train, test = s.filter(F.col("pos") < TRAIN), s.filter(F.col("pos") >= TRAIN)
    spec, own = NET_DAYS, profile.self_profile(train, 24)
    data = scheme.with_targets(train, own, spec)
    weights, _ = train_net(data, spec, epochs=40, seed=1, shards=1)
    exact = profile.cross_profile(test, train, 24)
    full, small = predict_net(test, spec, weights), predict_net(test, spec, quantise(weights))
    moved = measures.correlation_to_oracle(small, full).first()["mae"]
    errs = [measures.correlation_to_oracle(p, exact).first()["mae"] for p in (full, small)]
    head = train_linear(data, spec, 10.0)
    x = scheme.examples(test, spec, spec.n_out).collect()
    lin = np.clip(predict_linear(np.array([r["x"] for r in x]), spec, head), 0, 1)
    truth = {r["start"]: r["corr"] for r in exact.collect()}
    err = float(np.mean([abs(lin[i, o] - truth[r["start"] + o]) for i, r in enumerate(x) for o in range(spec.n_out)]))
    return rows(spark, [("network", errs[0], 0.0), ("8 bit", errs[1], float(moved)), ("linear", err, None)], "model string, mae double, moved double")
