"""The ranked set of mutually dissimilar motifs: training, truncation, growth, and prediction."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from profilespark.functions.correlation import any_above, correlations, improved, sliding, unit
from profilespark.operators.ranking import numbered
from profilespark.operators.tiles import TILE_LEN, tile, windows
from profilespark.schemas import MODEL
from profilespark.session import one_thread, scratch, written

THRESHOLD = 0.95
#: Candidates looked at in one round.
BLOCK = 8192
#: Rounds whose windows are fetched together.
STRIDE_ROUNDS = 16
#: A model that is broadcast may have so many bytes of values; the driver holds them twice while it puts them together.
MODEL_BYTES = 256 << 20
PREDICTED = "series_id string, start long, corr double, best_rank int"


def rank_candidates(archive: DataFrame, profile: DataFrame, m: int) -> DataFrame:
    """(pos, series_id, start, score): places in the order in which they are considered, the most conserved first.

    The order is a range-partitioned sort of places and scores alone; they are numbered in two passes, counts per partition
    and then offsets, so nothing is ordered in one task and no window is moved.
    """
    rows = profile.select("series_id", "start", F.col("corr").alias("score"))
    return numbered(rows, F.col("score").desc(), F.col("series_id"), F.col("start"), name="pos")[0].select("pos", "series_id", "start", "score")


def windows_at(tiles: DataFrame, places: DataFrame, m: int, tile_len: int = TILE_LEN) -> DataFrame:
    """``places(series_id, start, ...)`` with ``w``: each place meets its own tile."""
    home = tiles.select(F.col("series_id").alias("_s"), F.floor(F.col("base_pos") / tile_len).alias("_c"), "base_pos", "vals")
    joined = places.join(home, (F.col("series_id") == F.col("_s")) & (F.floor(F.col("start") / tile_len) == F.col("_c")))
    whole = F.col("start") - F.col("base_pos") + m <= F.size("vals")
    cut_ = F.slice("vals", (F.col("start") - F.col("base_pos") + 1).cast("int"), m)
    return joined.filter(whole).withColumn("w", cut_).drop("_s", "_c", "base_pos", "vals")


def train_motifs(archive: DataFrame, profile: DataFrame, m: int, k: int, d: float = THRESHOLD, block: int = BLOCK) -> DataFrame:
    """The model: up to k windows (rank, series_id, start, w, score), no two of which correlate above ``d`` (equality is allowed).

    Rounds take the next block of candidates. Executors drop those too similar to any kept one; the at most
    ``block`` survivors are settled in rank order on the driver, which is exact, as a candidate only ever loses to windows kept
    before it. The loop ends at k kept ones or at the last candidate. What the driver holds is k + block windows.

    The windows of the next STRIDE_ROUNDS rounds are fetched together, written by round, and each is read once; the archive is
    passed once for that many rounds, and windows of later candidates are never made.
    """
    spark = archive.sparkSession
    one_thread(spark)
    ranked = rank_candidates(archive, profile, m)
    ranked = ranked.withColumn("round", F.floor(F.col("pos") / block).cast("int"))
    path = scratch(spark, "ranked")
    ranked.withColumn("stride", F.floor(F.col("round") / STRIDE_ROUNDS).cast("int")).write.partitionBy("stride").parquet(path)
    ranked = spark.read.schema("pos long, series_id string, start long, score double, round int, stride int").parquet(path)
    total = ranked.agg(F.coalesce(F.max("round") + 1, F.lit(0))).first()[0]
    tiles = written(tile(archive, m), "tiles") if total else None
    kept_w = np.zeros((0, m))
    kept: list[tuple] = []
    at, stride = 0, None
    while at < total and len(kept) < k:
        if at // STRIDE_ROUNDS != stride:
            stride = at // STRIDE_ROUNDS
            some = windows_at(tiles, ranked.filter(F.col("stride") == stride).drop("stride"), m)
            path = scratch(spark, "candidates")
            some.write.partitionBy("round").parquet(path)
            candidates = spark.read.schema("pos long, series_id string, start long, score double, w array<double>, round int").parquet(path)
        shared = spark.sparkContext.broadcast((kept_w, unit(kept_w)))

        def survive(batches: Iterator[pd.DataFrame], shared=shared) -> Iterator[pd.DataFrame]:
            model, of = shared.value
            for b in batches:
                if len(b) and len(model):
                    w = np.stack(b["w"].to_numpy())
                    b = b[~is_similar(w, model, d, of)]
                yield b

        part = candidates.filter(F.col("round") == at).drop("round")
        found = part.mapInPandas(survive, part.schema).toPandas().sort_values("pos", ignore_index=True)
        new = settle(np.stack(found["w"].to_numpy()) if len(found) else np.zeros((0, m)), d, k - len(kept))
        for i in new:
            r = found.iloc[i]
            kept.append((len(kept), r["series_id"], int(r["start"]), [float(x) for x in r["w"]], float(r["score"])))
        if new:
            kept_w = np.concatenate([kept_w, np.stack([found.iloc[i]["w"] for i in new])])
        shared.unpersist()
        at += 1
    return spark.createDataFrame(kept, MODEL)


def is_similar(w: np.ndarray, model: np.ndarray, d: float, of: np.ndarray | None = None) -> np.ndarray:
    """For every row of ``w`` whether it correlates above d with any row of the model; blocks of the model, in rank order, end early.

    ``of`` holds the model's unit rows, if they are at hand."""
    out = np.zeros(len(w), bool)
    own = unit(w)
    for a in range(0, len(model), 1024):
        open_ = np.flatnonzero(~out)
        if not len(open_):
            break
        out[open_] = any_above(w[open_], model[a : a + 1024], d, own[open_], None if of is None else of[a : a + 1024])
    return out


def settle(w: np.ndarray, d: float, most: int) -> list[int]:
    """Greedy choice in row order among survivors: places kept."""
    kept: list[int] = []
    alive = np.ones(len(w), bool)
    own = unit(w)
    for i in range(len(w)):
        if len(kept) >= most:
            break
        if alive[i]:
            kept.append(i)
            # As in any_above, the exact sums decide what lies within rounding of d.
            c = own[i + 1 :] @ own[i]
            close = np.flatnonzero((np.abs(c - d) <= 1e-9) & alive[i + 1 :]) + i + 1
            alive[i + 1 :] &= c <= d + 1e-9
            if len(close):
                alive[close] = correlations(w[i : i + 1], w[close])[0] <= d
    return kept


def is_diverse(candidates: DataFrame, model: DataFrame, d: float = THRESHOLD) -> DataFrame:
    """The rows of ``candidates(..., w)`` that correlate above d with no model window (strictly above)."""
    shared = candidates.sparkSession.sparkContext.broadcast(model_matrix(model))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield b[~is_similar(np.stack(b["w"].to_numpy()), shared.value, d)] if len(b) else b

    return candidates.mapInPandas(run, candidates.schema)


def coverage_motifs(archive: DataFrame, profile: DataFrame, m: int, k: int, d: float = THRESHOLD, block: int = 2048) -> DataFrame:
    """Another k-diversification: of the candidates that the threshold lets in, each step takes the one that covers most windows at d.

    The pool is the greedy set of 4 k; coverage is counted in one pass over the archive, as one small matrix.
    """
    pool = train_motifs(archive, profile, m, 4 * k, d, block)
    rows = sorted(pool.collect(), key=lambda r: r["rank"])
    if not rows:
        return pool
    matrix = np.array([r["w"] for r in rows])
    shared = archive.sparkSession.sparkContext.broadcast(matrix)

    def cover(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        pairs = np.zeros((len(shared.value), len(shared.value)))
        alone = np.zeros(len(shared.value))
        for b in batches:
            if len(b):
                near = (correlations(np.stack(b["w"].to_numpy()), shared.value) > d).astype(float)
                pairs += near.T @ near
                alone += near.sum(axis=0)
        yield pd.DataFrame({"pairs": [pairs.ravel().tolist()], "alone": [alone.tolist()]})

    parts = windows(archive, m).select("w").mapInPandas(cover, "pairs array<double>, alone array<double>").collect()
    pairs = sum(np.array(p["pairs"]) for p in parts).reshape(len(rows), len(rows))
    gain = sum(np.array(p["alone"]) for p in parts)
    chosen: list[int] = []
    while len(chosen) < min(k, len(rows)):
        left = [i for i in range(len(rows)) if i not in set(chosen)]
        # Windows that a candidate shares with chosen ones count once only, up to pairwise overlap.
        best = max(left, key=lambda i: (gain[i] - sum(pairs[i, j] for j in chosen), -i))
        chosen.append(best)
    return archive.sparkSession.createDataFrame([(r, rows[i]["series_id"], rows[i]["start"], rows[i]["w"], rows[i]["score"]) for r, i in enumerate(chosen)], MODEL)


def truncate(model: DataFrame, k: int | None = None, max_bytes: int | None = None, m: int | None = None) -> DataFrame:
    """The first k motifs, or as many as fit ``max_bytes`` at 8 bytes a value: a filter on rank, which a stored model skips row groups by."""
    if k is None:
        k = max_bytes // (8 * m)
    return model.filter(F.col("rank") < k)


def append(model: DataFrame, extra: DataFrame) -> DataFrame:
    """The model with ``extra(series_id, start, w)`` after its last rank, in order of (series_id, start). Models are small."""
    top = model.agg(F.coalesce(F.max("rank") + 1, F.lit(0)).alias("top"))
    rank = F.row_number().over(Window.orderBy("series_id", "start")) - 1
    new = extra.crossJoin(F.broadcast(top)).select((F.col("top") + rank).cast("int").alias("rank"), "series_id", "start", "w", F.lit(None).cast("double").alias("score"))
    return model.select("rank", "series_id", "start", "w", "score").unionByName(new)


def random_motifs(archive: DataFrame, m: int, k: int, seed: int = 0) -> DataFrame:
    """k windows by hash order: the floor to compare with."""
    rows = windows(archive, m).withColumn("h", F.xxhash64("series_id", "start", F.lit(seed))).orderBy("h", "series_id", "start").limit(k)
    rank = F.row_number().over(Window.orderBy("h", "series_id", "start")) - 1
    return rows.select(rank.cast("int").alias("rank"), "series_id", "start", "w", F.lit(None).cast("double").alias("score"))


def model_matrix(model: DataFrame) -> np.ndarray:
    """The model's windows by rank, as Arrow columns and never as rows. Its size is checked, as it goes to the driver and to every task."""
    size = model.agg(F.sum(F.size("w")) * 8).first()[0] or 0
    if size > MODEL_BYTES:
        raise ValueError(f"the model has {size} bytes; truncate it to {MODEL_BYTES}")
    rows = model.select("rank", F.col("w").cast("array<double>").alias("w")).toArrow().sort_by("rank").combine_chunks()
    if not rows.num_rows:
        return np.zeros(0)
    values = rows.column("w").combine_chunks()
    values = values.chunk(0) if hasattr(values, "chunk") else values
    return values.flatten().to_numpy().reshape(rows.num_rows, -1)


def predict_block(w: np.ndarray, model: np.ndarray, of: np.ndarray | None = None, stop_at: float | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Largest correlation with the model of every row, and its rank (the first of equals); -1 and -1 for an empty model.

    ``of`` holds the model's unit rows. With ``stop_at`` a row is done at the first block of ranks that reaches it: its value then
    only tells that it does. A row that has met a motif of correlation 1 is done in any case, as later ones cannot be better.
    """
    best, rank = np.full(len(w), -1.0), np.full(len(w), -1)
    if not len(model) or not len(w):
        return best, rank
    own, units = unit(w), unit(model) if of is None else of
    for a in range(0, len(model), 1024):
        rows = np.flatnonzero(best < (1.0 if stop_at is None else min(stop_at, 1.0)))
        if not len(rows):
            break
        for at in range(0, len(rows), 128):
            part = rows[at : at + 128]
            better, value, top = improved(own[part] @ units[a : a + 1024].T, np.where(rank[part] < 0, -np.inf, best[part]))
            best[part[better]], rank[part[better]] = value, top + a
    return best + 0.0, rank


def predict_motifs(series: DataFrame, model: DataFrame, m: int, stop_at: float | None = None, tile_len: int = TILE_LEN) -> DataFrame:
    """(series_id, start, corr, best_rank) of every window. The model (k windows) is broadcast; after tiling there is no shuffle."""
    spark = series.sparkSession
    one_thread(spark)
    matrix = model_matrix(model).reshape(-1, m)
    shared = spark.sparkContext.broadcast((matrix, unit(matrix)))
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own, of = shared.value
        for b in batches:
            for name, base, vals in zip(b["series_id"], b["base_pos"], b["vals"]):
                w = sliding(np.asarray(vals), m)
                best, rank = predict_block(w, own, of, stop_at)
                yield pd.DataFrame({"series_id": name, "start": base + np.arange(len(w)), "corr": best, "best_rank": rank.astype(np.int32)})

    return tile(series, m, tile_len).mapInPandas(run, PREDICTED)


def predict_windows(rows: DataFrame, model: DataFrame, key: str, column: str = "w", stop_at: float | None = None) -> DataFrame:
    """(key, corr, best_rank) for rows that are windows already."""
    matrix = model_matrix(model)
    shared = rows.sparkSession.sparkContext.broadcast((matrix, unit(matrix) if len(matrix) else None))
    kind = rows.schema[key].dataType.simpleString()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own, of = shared.value
        for b in batches:
            if len(b):
                best, rank = predict_block(np.stack(b[column].to_numpy()).astype(float), own, of, stop_at)
                yield pd.DataFrame({key: b[key].to_numpy(), "corr": best, "best_rank": rank.astype(np.int32)})

    return rows.select(key, column).mapInPandas(run, f"{key} {kind}, corr double, best_rank int")


def predict_prefixes(series: DataFrame, model: DataFrame, m: int, sizes: list[int], tile_len: int = TILE_LEN) -> DataFrame:
    """(series_id, start, k, corr) for all prefixes of the model in one pass: a running maximum over blocks of ranks."""
    spark = series.sparkSession
    one_thread(spark)
    matrix = model_matrix(model).reshape(-1, m)
    shared = spark.sparkContext.broadcast(matrix)
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for name, base, vals in zip(b["series_id"], b["base_pos"], b["vals"]):
                w = sliding(np.asarray(vals), m)
                best, at = np.full(len(w), -1.0), 0
                for k in sorted(sizes):
                    if len(shared.value[at:k]):
                        best = np.maximum(best, predict_block(w, shared.value[at:k])[0])
                    at = k
                    yield pd.DataFrame({"series_id": name, "start": base + np.arange(len(w)), "k": k, "corr": best})

    return tile(series, m, tile_len).mapInPandas(run, "series_id string, start long, k int, corr double")


def save_model(model: DataFrame, path: str) -> None:
    """Sorted by rank, so that a truncated read skips row groups."""
    model.repartitionByRange(1, "rank").sortWithinPartitions("rank").write.mode("overwrite").parquet(path)


def load_model(spark: SparkSession, path: str, k: int | None = None) -> DataFrame:
    model = spark.read.schema(MODEL).parquet(path)
    return model if k is None else model.filter(F.col("rank") < k)
