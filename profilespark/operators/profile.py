"""Exact profiles: for each window its best match, in the same series, in an archive, or in all that was seen before."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from profilespark.functions.correlation import DIGITS, corr_to_dist, improved, unit
from profilespark.operators import leaves
from profilespark.operators.tiles import TILE_LEN, tile
from profilespark.session import one_thread

#: An archive up to this many bytes of values is sent to every task; a larger one is dealt out in a grid.
BROADCAST_BYTES = 64 << 20
#: Points of a group of tiles in the grid; a task holds two groups, at some 40 bytes a point.
GROUP_POINTS = 1 << 20
#: Queries whose unit rows are held at once.
QUERY_ROWS = 4096
#: Windows of so many values or more are compared along diagonals.
DIAGONAL_FROM = 192
#: Windows of so many values or less are sought by angle if there are LEAVES_FROM or more on both sides; the angles of longer ones tell too little.
LEAVES_TO, LEAVES_FROM = 10, 1 << 14
OUT = "series_id string, start long, corr double, nn_series string, nn_start long"


def exclusion_zone(m: int, exclusion: int | None = None) -> int:
    """Windows at most so far away in the same series are trivial matches."""
    return math.ceil(m / 2) if exclusion is None else exclusion


class Windows:
    """The windows of some tiles, in order of series and place, as strided views: memory is a few numbers a value, whatever m is.

    ``rows`` makes unit rows for a block only when they are needed.
    """

    def __init__(self, tiles: pd.DataFrame, m: int):
        tiles = tiles.sort_values(["series_id", "chunk"], kind="stable")
        self.m, parts, codes, starts, first = m, [], [], [], []
        names: dict[str, int] = {}
        at = 0
        for name, base, vals in zip(tiles["series_id"], tiles["base_pos"], tiles["vals"]):
            x = np.asarray(vals, float)
            n = max(0, len(x) - m + 1)
            if n:
                parts.append(x)
                codes.append(np.full(n, names.setdefault(name, len(names)), np.int32))
                starts.append(base + np.arange(n))
                first.append(at + np.arange(n))
                at += len(x)
        self.x = np.concatenate(parts) if parts else np.zeros(0)
        self.at = np.concatenate(first).astype(np.int64) if parts else np.zeros(0, np.int64)
        self.code = np.concatenate(codes) if parts else np.zeros(0, np.int32)
        self.start = np.concatenate(starts).astype(np.int64) if parts else np.zeros(0, np.int64)
        self.names = list(names)
        self.view = np.lib.stride_tricks.sliding_window_view(self.x, m) if len(self.x) >= m else np.zeros((0, m))
        # Where runs of neighbouring windows begin: a tile each.
        self.runs = np.concatenate(([0], np.cumsum([len(c) for c in codes]))).astype(np.int64)

    def __len__(self) -> int:
        return len(self.at)

    def rows(self, block: slice | np.ndarray) -> np.ndarray:
        """Unit rows of a block of windows."""
        return unit(self.view[self.at[block]])

    def moments(self) -> tuple[np.ndarray, np.ndarray]:
        """Sum, and sqrt(m Sxx - Sx Sx), of every window, from running sums; exact, as values are scaled to integers."""
        s, ss = (np.concatenate(([0.0], np.cumsum(v))) for v in (self.x, self.x * self.x))
        sx, sxx = s[self.at + self.m] - s[self.at], ss[self.at + self.m] - ss[self.at]
        return sx, np.sqrt(np.maximum(self.m * sxx - sx * sx, 0.0))


def integral(x: np.ndarray, m: int) -> bool:
    """Whether running sums of products of the values are exact in double precision."""
    top = np.abs(x).max(initial=0.0)
    return bool((x == np.floor(x)).all()) and top * top * max(len(x), 1) * m < 2.0**53


def best_matches(q: Windows, r: Windows, excl: int | None, causal: bool = False, block: int = 128) -> pd.DataFrame:
    """The best match in ``r`` of every window in ``q``, rounded, ties to the smallest (series, start); windows without any are left out.

    ``excl`` None allows all matches; otherwise matches of the same series must be further away, and with
    ``causal`` lie before. Long windows of integers go along diagonals, where a product of two windows follows from the
    one before it in constant time; short windows, and values that are not integers, by blocks of matrix products. Of many very short ones
    only those near enough in angle are compared.
    """
    names = {n: i for i, n in enumerate(sorted({*q.names, *r.names}))}
    qc = np.array([names[n] for n in q.names], np.int64)[q.code] if len(q) else np.zeros(0, np.int64)
    rc = np.array([names[n] for n in r.names], np.int64)[r.code] if len(r) else np.zeros(0, np.int64)
    best, where = np.full(len(q), -np.inf), np.zeros(len(q), np.int64)
    if len(q) and len(r) and q.m >= DIAGONAL_FROM and integral(np.concatenate([q.x, r.x]), q.m):
        _along_diagonals(q, r, qc, rc, excl, causal, best, where)
    else:
        near = not causal and q.m <= LEAVES_TO and min(len(q), len(r)) >= LEAVES_FROM
        todo = leaves.search(q, r, qc, rc, excl, best, where) if near else np.arange(len(q))
        _by_blocks(q, r, qc, rc, excl, causal, block, best, where, todo)
    ok = np.isfinite(best)
    all_names = np.array([*names, ""], object)[:-1]
    return pd.DataFrame({"series_id": all_names[qc[ok]], "start": q.start[ok], "corr": best[ok] + 0.0, "nn_series": all_names[rc[where[ok]]], "nn_start": r.start[where[ok]]})


def _by_blocks(q: Windows, r: Windows, qc: np.ndarray, rc: np.ndarray, excl: int | None, causal: bool, block: int, best: np.ndarray, where: np.ndarray, todo: np.ndarray) -> None:
    """For the windows ``todo``, in order: products in single precision, whose error is bounded, tell which windows may gain from a block and where; double precision decides those."""
    half, error = 0.5 * 10.0**-DIGITS, (q.m + 4) * 2.0**-24
    many = max(2 * block, min(QUERY_ROWS, (1 << 20) // q.m))
    held = np.empty((2 * block, 8 * block), np.float32)
    for a in range(0, len(todo), many):
        open_ = todo[a : a + many]
        left = q.rows(open_)
        small = left.astype(np.float32)
        # Blocks go in the order in which ties are broken, so a window that has met a match of correlation 1 is done.
        for b in range(0, len(r), 8 * block):
            more = best[open_] < 1.0
            if not more.all():
                open_, left, small = open_[more], left[more], small[more]
                if not len(open_):
                    break
            rs = slice(b, b + 8 * block)
            right = r.rows(rs)
            other = right.astype(np.float32)
            for at in range(0, len(open_), 2 * block):
                qs = open_[at : at + 2 * block]
                c = np.matmul(small[at : at + 2 * block], other.T, out=held[: len(qs), : len(other)])
                # Windows stand in order of series, so most blocks have no series in common and nothing to leave out.
                out = None
                if excl is not None and qc[qs][0] <= rc[rs][-1] and rc[rs][0] <= qc[qs][-1]:
                    gap = q.start[qs][:, None] - r.start[rs][None, :]
                    out = (qc[qs][:, None] == rc[rs][None, :]) & (gap <= excl if causal else np.abs(gap) <= excl)
                    c[out] = -np.inf
                peak = c.max(axis=1)
                hot = np.flatnonzero((peak >= best[qs] + (half - error)) & (peak > -np.inf))
                if len(hot):
                    # All places that can be the best, or equal it when rounded.
                    i, j = np.nonzero(c[hot] >= (peak[hot] - (2 * half + 2 * error + 2.0**-22))[:, None])
                    if 8 * len(i) > len(hot) * len(right):
                        # So many places are alike that all products in double cost less than theirs alone.
                        exact = left[at + hot] @ right.T
                        if out is not None:
                            exact[out[hot]] = -np.inf
                        rows, value, top = improved(exact, best[qs[hot]])
                        best[qs[hot[rows]]], where[qs[hot[rows]]] = value, top + b
                        continue
                    value, top = _first_best(i, j, np.einsum("ij,ij->i", left[at + hot[i]], right[j]))
                    gain = value > best[qs[hot]]
                    best[qs[hot[gain]]], where[qs[hot[gain]]] = value[gain], top[gain] + b


def _first_best(row: np.ndarray, place: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """As ``best_of``, from pairs (row, place) in order, with one at least of each row."""
    first = np.flatnonzero(np.diff(row, prepend=-1))
    most = np.maximum.reduceat(c, first)
    value = np.round(most, DIGITS)
    near = (c >= (value - 0.5 * 10.0**-DIGITS)[row]) | (c == most[row])
    return value, place[np.minimum.reduceat(np.where(near, np.arange(len(c)), len(c)), first)]


def _along_diagonals(q: Windows, r: Windows, qc: np.ndarray, rc: np.ndarray, excl: int | None, causal: bool, best: np.ndarray, where: np.ndarray) -> None:
    """Tile by tile: row after row of the products of a query tile's windows with all windows of a tile, each row from the one above."""
    m = q.m
    (sq, dq), (sr, dr) = q.moments(), r.moments()
    for k in range(len(r.runs) - 1):
        lo, hi = int(r.runs[k]), int(r.runs[k + 1])
        y = r.x[r.at[lo] : r.at[hi - 1] + m]
        s, d, n = sr[lo:hi], dr[lo:hi], hi - lo
        inverse = np.divide(1.0, d, out=np.zeros(n), where=d > 0)
        for j in range(len(q.runs) - 1):
            first, last = int(q.runs[j]), int(q.runs[j + 1])
            x = q.x[q.at[first] : q.at[last - 1] + m]
            head = np.correlate(x, y[:m], "valid")
            dots = np.correlate(y, x[:m], "valid")
            for i in range(first, last):
                o = i - first
                if o:
                    dots[1:] = dots[:-1] - x[o - 1] * y[: n - 1] + x[o + m - 1] * y[m : m + n - 1]
                    dots[0] = head[o]
                c = (m * dots - sq[i] * s) * inverse / dq[i] if dq[i] > 0 else np.zeros(n)
                if excl is not None and qc[i] == rc[lo]:
                    gap = q.start[i] - r.start[lo:hi]
                    c = np.where(gap <= excl if causal else np.abs(gap) <= excl, -np.inf, c)
                value = np.round(c.max(), DIGITS)
                if value > best[i]:
                    best[i], where[i] = value, lo + int((c >= value - 0.5 * 10.0**-DIGITS).argmax())


def reduce_best(partial: DataFrame) -> DataFrame:
    """One row per window from partial bests; partial aggregation keeps the shuffle to one row per window and task."""
    best = F.min(F.struct((-F.col("corr")).alias("c"), "nn_series", "nn_start")).alias("b")
    return partial.groupBy("series_id", "start").agg(best).select("series_id", "start", (-F.col("b.c") + F.lit(0.0)).alias("corr"), "b.nn_series", "b.nn_start")


def _groups(n_points: int) -> int:
    return max(1, math.ceil(n_points / GROUP_POINTS))


def self_profile(series: DataFrame, m: int, exclusion: int | None = None, tile_len: int = TILE_LEN, causal: bool = False, groups: int | None = None) -> DataFrame:
    """Best match of every window outside the exclusion zone, over all series of ``series``.

    Tiles fall into G groups; a pair of groups is one task, so every tile is copied G times, and a task holds
    two groups whatever the total size. Matches in other series count as well. Series under BROADCAST_BYTES go to every task
    instead, as few groups would be few tasks.
    """
    one_thread(series.sparkSession)
    excl = exclusion_zone(m, exclusion)
    n = 0 if groups else series.count()
    if groups == 1 or not groups and n * 8 <= BROADCAST_BYTES:
        return cross_profile(series, series, m, exclusion=excl, tile_len=tile_len, causal=causal, broadcast=groups is None or None)
    tiles = tile(series, m, tile_len)
    g = groups or _groups(n)
    keyed = tiles.withColumn("g", F.pmod(F.xxhash64("series_id", "chunk"), F.lit(g)).cast("int")).withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(g - 1))))
    keyed = keyed.withColumn("a", F.least("g", "o")).withColumn("b", F.greatest("g", "o"))

    def work(key, rows: pd.DataFrame) -> pd.DataFrame:
        a, b = key
        if a == b:
            own = Windows(rows, m)
            return best_matches(own, own, excl, causal)
        x, y = Windows(rows[rows["g"] == a], m), Windows(rows[rows["g"] == b], m)
        return pd.concat([best_matches(x, y, excl, causal), best_matches(y, x, excl, causal)], ignore_index=True)

    return reduce_best(keyed.groupBy("a", "b").applyInPandas(work, OUT))


def cross_profile(
    stream: DataFrame, archive: DataFrame, m: int, exclusion: int | None = None, tile_len: int = TILE_LEN, causal: bool = False, broadcast: bool | None = None, groups: tuple[int, int] | None = None
) -> DataFrame:
    """Best match in ``archive`` of every window of ``stream``.

    An archive under BROADCAST_BYTES (its size is counted) goes to every task as tiles, and the stream's tiles are not
    shuffled again. A larger one is dealt out with the stream's tiles in a grid of groups. Without ``exclusion`` all matches
    count, as archive and stream are different data.
    """
    spark = stream.sparkSession
    one_thread(spark)
    own = tile(archive, m, tile_len)
    n = 0 if broadcast else archive.count()
    if broadcast if broadcast is not None else n * 8 <= BROADCAST_BYTES:
        shared = spark.sparkContext.broadcast(own.toPandas())
        short = min(tile_len, max(m, 256))

        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            r = Windows(shared.value, m)
            for b in batches:
                yield best_matches(Windows(b, m), r, exclusion, causal)

        # Short query tiles, dealt out evenly, keep all cores busy for a small stream.
        return tile(stream, m, short).repartition(spark.sparkContext.defaultParallelism).mapInPandas(run, OUT)
    gs, ga = groups or (_groups(stream.count()), _groups(n))
    left = tile(stream, m, tile_len).withColumn("a", F.pmod(F.xxhash64("series_id", "chunk"), F.lit(gs)).cast("int")).withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(ga - 1))))
    right = own.withColumn("b", F.pmod(F.xxhash64("series_id", "chunk"), F.lit(ga)).cast("int")).withColumn("a", F.explode(F.sequence(F.lit(0), F.lit(gs - 1))))

    def work(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        return best_matches(Windows(x, m), Windows(y, m), exclusion, causal)

    return reduce_best(left.groupBy("a", "b").cogroup(right.groupBy("a", "b")).applyInPandas(work, OUT))


def cross_by_series(stream: DataFrame, archive: DataFrame, m: int, tile_len: int = TILE_LEN, broadcast: bool | None = None, groups: tuple[int, int] | None = None) -> DataFrame:
    """As cross_profile, but the best match in each series of ``archive``: one row per window and archive series, in one pass."""
    spark = stream.sparkSession
    one_thread(spark)
    own, n = tile(archive, m, tile_len), archive.count()

    def matches(q: Windows, r: pd.DataFrame) -> Iterator[pd.DataFrame]:
        for _, part in r.groupby("series_id"):
            yield best_matches(q, Windows(part, m), None)

    if broadcast if broadcast is not None else n * 8 <= BROADCAST_BYTES:
        shared = spark.sparkContext.broadcast(own.toPandas())

        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for b in batches:
                yield from matches(Windows(b, m), shared.value)

        return tile(stream, m, min(tile_len, max(m, 256))).repartition(spark.sparkContext.defaultParallelism).mapInPandas(run, OUT)
    gs, ga = groups or (_groups(stream.count()), _groups(n))
    left = tile(stream, m, tile_len).withColumn("a", F.pmod(F.xxhash64("series_id", "chunk"), F.lit(gs)).cast("int")).withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(ga - 1))))
    right = own.withColumn("b", F.pmod(F.xxhash64("series_id", "chunk"), F.lit(ga)).cast("int")).withColumn("a", F.explode(F.sequence(F.lit(0), F.lit(gs - 1))))

    def work(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        found = list(matches(Windows(x, m), y))
        return pd.concat(found, ignore_index=True) if found else best_matches(Windows(x, m), Windows(y, m), None)

    partial = left.groupBy("a", "b").cogroup(right.groupBy("a", "b")).applyInPandas(work, OUT)
    best = F.min(F.struct((-F.col("corr")).alias("c"), "nn_start")).alias("b")
    return partial.groupBy("series_id", "start", "nn_series").agg(best).select("series_id", "start", (-F.col("b.c") + F.lit(0.0)).alias("corr"), "nn_series", F.col("b.nn_start").alias("nn_start"))


def oracle_profile(archive: DataFrame, test: DataFrame, m: int, mode: str = "causal", exclusion: int | None = None, tile_len: int = TILE_LEN) -> DataFrame:
    """What unlimited exact computation would give each window of ``test``.

    ``archive`` and ``test`` are parts of the same series (test goes on where the archive ends). ``causal`` matches windows
    that ended before; ``full`` all windows of both, in both directions.
    """
    if mode not in ("causal", "full"):
        raise ValueError(mode)
    excl = exclusion_zone(m, exclusion)
    whole = archive.unionByName(test)
    first = test.groupBy("series_id").agg(F.min("pos").alias("first"))
    found = self_profile(whole, m, excl, tile_len, causal=mode == "causal")
    return found.join(first, "series_id").filter(F.col("start") >= F.col("first")).drop("first")


def with_distance(profile: DataFrame, m: int) -> DataFrame:
    return profile.withColumn("dist", F.round(corr_to_dist(F.col("corr"), m), DIGITS))
