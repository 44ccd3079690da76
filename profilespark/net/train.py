"""Data-parallel training and inference of the network."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from profilespark.net.layers import Adam, Inference, Net, dump, init, load, loss_of
from profilespark.net.scheme import channels, examples
from profilespark.operators.tiles import TILE_LEN
from profilespark.session import cut, one_thread
from profilespark.sizing import NetSpec

#: Learning rate and batch size of the reference set-up.
LEARNING_RATE, BATCH = 1e-3, 32


def _average(rows: list, key: str) -> dict[str, np.ndarray]:
    """Mean of the shards' arrays, weighted by their examples; shards without examples send none."""
    total = sum(r["n"] for r in rows)
    parts = [(r["n"] / total, load(bytes(r[key]))) for r in rows]
    return {name: sum(w * p[name] for w, p in parts) for name in parts[0][1]}


def train_net(data: DataFrame, spec: NetSpec, epochs: int = 1, seed: int = 0, lr: float = LEARNING_RATE, batch: int = BATCH, loss: str = "mse", shards: int | None = None) -> tuple[dict[str, np.ndarray], list[float]]:
    """Weights and the mean loss of each epoch for ``data(series_id, start, x, y)``.

    Every epoch each shard takes its own batches with Adam from common weights, and weights, moments and optimiser state
    are averaged after it: one small round trip an epoch. With one shard this is plain Adam with batches of ``batch``.
    Shards and their order come from a hash of the example, so a seed gives the same weights again.
    """
    spark = data.sparkSession
    one_thread(spark)
    n = shards or spark.sparkContext.defaultParallelism
    keyed = data.select(F.xxhash64("series_id", "start", F.lit(seed)).alias("h"), "x", "y")
    rows = cut(keyed.repartition(n, "h").sortWithinPartitions("h"))
    weights, state, history = init(spec, seed), {"t": np.zeros(1)}, []
    for epoch in range(epochs):
        shared = spark.sparkContext.broadcast((dump(weights), dump(state)))

        def work(batches: Iterator[pd.DataFrame], shared=shared, epoch=epoch) -> Iterator[pd.DataFrame]:
            net, adam = Net(spec, load(shared.value[0])), Adam(lr, load(shared.value[1]))
            seen, lost = 0, 0.0
            rng = np.random.default_rng(seed * 1000 + epoch)
            for b in batches:
                order = rng.permutation(len(b))
                xs, ys = np.stack(b["x"].to_numpy()), np.stack(b["y"].to_numpy())
                for at in range(0, len(b), batch):
                    take = order[at : at + batch]
                    out = net.forward(channels(xs[take], spec), train=True)
                    lost += loss_of(out, ys[take], loss) * len(take)
                    seen += len(take)
                    adam.step(net.p, net.backward(ys[take], loss))
            if seen:
                yield pd.DataFrame({"n": [seen], "loss": [lost], "weights": [dump(net.p)], "state": [dump(adam.state)]})

        parts = rows.mapInPandas(work, "n long, loss double, weights binary, state binary").collect()
        shared.unpersist()
        if not parts:
            break
        weights, state = _average(parts, "weights"), _average(parts, "state")
        history.append(sum(r["loss"] for r in parts) / sum(r["n"] for r in parts))
    return weights, history


def predict_examples(data: DataFrame, spec: NetSpec, weights: dict[str, np.ndarray], batch: int = 128) -> DataFrame:
    """(series_id, start, preds) of ``data(series_id, start, x)``; the batch size changes speed only, up to single precision."""
    one_thread(data.sparkSession)
    shared = data.sparkSession.sparkContext.broadcast(dump(weights))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        net = Inference(spec, load(shared.value))
        for b in batches:
            for at in range(0, len(b), batch):
                part = b.iloc[at : at + batch]
                out = net(channels(np.stack(part["x"].to_numpy()), spec)).astype(float)
                yield pd.DataFrame({"series_id": part["series_id"].to_numpy(), "start": part["start"].to_numpy(), "preds": out.tolist()})

    return data.select("series_id", "start", "x").mapInPandas(run, "series_id string, start long, preds array<double>")


def predict_net(series: DataFrame, spec: NetSpec, weights: dict[str, np.ndarray], hop: int | None = None, merge: str = "mean", batch: int = 128, tile_len: int = TILE_LEN) -> DataFrame:
    """(series_id, start, corr) of every window that an input covers. Inputs are disjoint unless ``hop`` says so; then overlapping
    outputs are averaged (``mean``) or the output nearest to the start of its input counts (``first``)."""
    step = hop or spec.n_out
    preds = predict_examples(examples(series, spec, step, tile_len), spec, weights, batch)
    rows = preds.select("series_id", "start", F.posexplode("preds").alias("o", "corr")).select("series_id", (F.col("start") + F.col("o")).alias("start"), "o", "corr")
    if step >= spec.n_out:
        return rows.drop("o")
    how = F.avg("corr") if merge == "mean" else F.min_by("corr", "o")
    return rows.groupBy("series_id", "start").agg(how.alias("corr"))


def train_linear(data: DataFrame, spec: NetSpec, ridge: float = 1e-2) -> np.ndarray:
    """A dense linear head on the flattened input: Gram sums per partition, solved on the driver (J M squared values)."""

    def gram(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        a = c = None
        for b in batches:
            if len(b):
                x = channels(np.stack(b["x"].to_numpy()), spec).reshape(len(b), -1)
                x = np.concatenate([x, np.ones((len(b), 1))], axis=1)
                y = np.stack(b["y"].to_numpy())
                a = x.T @ x if a is None else a + x.T @ x
                c = x.T @ y if c is None else c + x.T @ y
        if a is not None:
            yield pd.DataFrame({"a": [a.tobytes()], "c": [c.tobytes()]})

    parts = data.select("x", "y").mapInPandas(gram, "a binary, c binary").collect()
    d = spec.M * spec.J + 1
    a = sum(np.frombuffer(bytes(p["a"])).reshape(d, d) for p in parts)
    c = sum(np.frombuffer(bytes(p["c"])).reshape(d, spec.n_out) for p in parts)
    return np.linalg.solve(a + ridge * np.eye(d), c)


def predict_linear(x: np.ndarray, spec: NetSpec, head: np.ndarray) -> np.ndarray:
    flat = channels(x, spec).reshape(len(x), -1)
    return np.concatenate([flat, np.ones((len(x), 1))], axis=1) @ head
