"""How series become network inputs and targets."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from profilespark.operators.ranking import numbered
from profilespark.operators.tiles import TILE_LEN, tile
from profilespark.sizing import NetSpec


def examples(series: DataFrame, spec: NetSpec, hop: int = 1, tile_len: int = TILE_LEN) -> DataFrame:
    """(series_id, start, x): the raw extraction window of J S + M - 1 values at every ``hop``-th place.

    ``hop`` 1 slides for training, J S is disjoint for inference. Channels and z-normalisation are made in the workers.
    """
    tiles = tile(series, spec.win_len, max(tile_len, spec.win_len))
    size = max(tile_len, spec.win_len)
    offsets = F.sequence(F.lit(0), F.least(F.size("vals") - spec.win_len, F.lit(size - 1)))
    rows = tiles.select("series_id", "chunk", "base_pos", "vals", F.explode(offsets).alias("o")).filter((F.col("base_pos") + F.col("o")) % hop == 0)
    return rows.select("series_id", (F.col("base_pos") + F.col("o")).alias("start"), F.slice("vals", F.col("o") + 1, spec.win_len).alias("x"))


def with_targets(series: DataFrame, profile: DataFrame, spec: NetSpec, hop: int = 1, tile_len: int = TILE_LEN) -> DataFrame:
    """examples with y: the J S profile values, clamped to 0..1, and the number that were clamped.

    Series and profile are tiled by the same chunks and joined tile by tile, so targets cost one row per tile.
    """
    size = max(tile_len, spec.win_len)
    x = tile(series, spec.win_len, size)
    y = tile(profile.select("series_id", F.col("start").alias("pos"), F.col("corr").alias("value")), spec.n_out, size)
    both = x.join(y.select("series_id", "chunk", "base_pos", F.col("vals").alias("ys")), ["series_id", "chunk", "base_pos"])
    n = F.least(F.size("vals") - spec.win_len, F.size("ys") - spec.n_out, F.lit(size - 1))
    rows = both.filter(n >= 0).select("series_id", "base_pos", "vals", "ys", F.explode(F.sequence(F.lit(0), n)).alias("o")).filter((F.col("base_pos") + F.col("o")) % hop == 0)
    cutout = F.slice("ys", F.col("o") + 1, spec.n_out)
    return rows.select(
        "series_id",
        (F.col("base_pos") + F.col("o")).alias("start"),
        F.slice("vals", F.col("o") + 1, spec.win_len).alias("x"),
        F.transform(cutout, lambda v: F.greatest(F.lit(0.0), F.least(F.lit(1.0), v))).alias("y"),
        F.size(F.filter(cutout, lambda v: (v < 0) | (v > 1))).alias("clamped"),
    )


def contiguous_sample(profile: DataFrame, share: float, length: int) -> DataFrame:
    """The first ``share`` of ``length`` places of a profile: whole stretches, as random rows would tear windows apart."""
    return profile.filter(F.col("start") < int(share * length))


def contiguous_series(places: DataFrame, share: float, m: int = 1) -> DataFrame:
    """The first ``share`` of the places of many series, as whole series in the order of their ids: the cut is found from counts per id
    in a range-partitioned sort, not by ordering places.

    With ``m`` the places of series are counted as windows of m values; the series chosen are those of their profile, which then need not be made of the others."""
    sizes = places.groupBy("series_id").agg((F.count("*") - (m - 1)).alias("n")).filter("n > 0")
    total = sizes.agg(F.sum("n")).first()[0] or 0
    ids, _ = numbered(sizes, F.col("series_id"), name="at")
    edges = ids.withColumn("part", F.floor(F.col("at") / 1024))
    w = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    before = edges.groupBy("part").agg(F.sum("n").alias("s")).withColumn("base", F.coalesce(F.sum("s").over(w), F.lit(0))).drop("s")
    run = Window.partitionBy("part").orderBy("at").rowsBetween(Window.unboundedPreceding, -1)
    chosen = edges.withColumn("own", F.coalesce(F.sum("n").over(run), F.lit(0))).join(before, "part").filter(F.col("base") + F.col("own") < share * total)
    return places.join(chosen.select("series_id"), "series_id", "left_semi")


def downsampled(series: DataFrame, factor: int) -> DataFrame:
    """Every ``factor``-th value, numbered anew."""
    return series.filter(F.col("pos") % factor == 0).withColumn("pos", F.expr(f"pos div {factor}"))


def channels(x: np.ndarray, spec: NetSpec) -> np.ndarray:
    """(batch, M, J) z-normalised inputs of raw extraction windows (batch, J S + M - 1)."""
    view = np.lib.stride_tricks.sliding_window_view(x, spec.M, axis=1)[:, : spec.n_out : spec.S]
    mean, sd = view.mean(axis=2, keepdims=True), view.std(axis=2, keepdims=True)
    z = np.divide(view - mean, sd, out=np.zeros(view.shape), where=sd > 0)
    return np.ascontiguousarray(z.transpose(0, 2, 1))
