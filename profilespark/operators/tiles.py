"""Tiles: fixed stretches of a series with the m - 1 values after them, so that every window lies in one row."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from profilespark.functions.correlation import znorm as znorm_array

TILE_LEN = 4096


def tile(series: DataFrame, m: int, tile_len: int = TILE_LEN) -> DataFrame:
    """(series_id, chunk, base_pos, vals). The chunk is part of the key, so one long series spreads over all tasks.

    ``pos`` must be dense, from any first place; tiles that hold no whole window are left out.
    """
    chunk = F.floor(F.col("pos") / tile_len)
    own = F.when((F.col("pos") % tile_len < m - 1) & (chunk > 0), F.array(chunk, chunk - 1)).otherwise(F.array(chunk))
    if m - 1 > tile_len:
        raise ValueError("a tile must be at least as long as a window less one")
    rows = series.select("series_id", "pos", "value", F.explode(own).alias("chunk"))
    tiles = rows.groupBy("series_id", "chunk").agg(F.array_sort(F.collect_list(F.struct("pos", F.col("value").cast("double").alias("value")))).alias("p"))
    # A tile has a window for each of its own places; one with halo values alone is too short.
    return tiles.select("series_id", "chunk", F.col("p")[0]["pos"].alias("base_pos"), F.col("p.value").alias("vals")).filter(F.size("vals") >= m)


def windows(series: DataFrame, m: int, stride: int = 1, tile_len: int = TILE_LEN) -> DataFrame:
    """(series_id, start, w) of every ``stride``-th window."""
    tiles = tile(series, m, tile_len)
    offsets = F.sequence(F.lit(0), F.least(F.size("vals") - m, F.lit(tile_len - 1)))
    rows = tiles.select("series_id", "base_pos", "vals", F.explode(offsets).alias("o")).filter((F.col("base_pos") + F.col("o")) % stride == 0)
    return rows.select("series_id", (F.col("base_pos") + F.col("o")).alias("start"), F.slice("vals", F.col("o") + 1, m).alias("w"))


def haloed(series: DataFrame, before: int, after: int, pos: str = "pos", chunk_len: int = TILE_LEN) -> DataFrame:
    """Rows with ``chunk`` and ``own``: each chunk also holds copies (own is false) of the ``before`` and ``after`` places around it.

    Row frames over (series_id, chunk) then see their neighbours, and a series of any length is ordered chunk by chunk.
    """
    size = max(chunk_len, before, after)
    c, at = F.floor(F.col(pos) / size), F.col(pos) % size
    places = F.array(c, F.when((at >= size - before) & F.lit(before > 0), c + 1), F.when((at < after) & (c > 0), c - 1))
    rows = series.withColumn("_home", c).withColumn("chunk", F.explode(F.array_compact(places)))
    return rows.withColumn("own", F.col("chunk") == F.col("_home")).drop("_home")


def window_moments(series: DataFrame, m: int) -> DataFrame:
    """(series_id, start, sx, sxx) by row frames, for values kept as integers."""
    w = Window.partitionBy("series_id", "chunk").orderBy("pos").rowsBetween(0, m - 1)
    rows = haloed(series, 0, m - 1)
    rows = rows.select("series_id", F.col("pos").alias("start"), "own", F.sum("value").over(w).alias("sx"), F.sum(F.col("value") * F.col("value")).over(w).alias("sxx"), F.count("*").over(w).alias("n"))
    return rows.filter(F.col("own") & (F.col("n") == m)).drop("n", "own")


def znorm(windows_: DataFrame, column: str = "w", flat: str = "zero") -> DataFrame:
    return windows_.withColumn(column, znorm_array(F.col(column), flat))
