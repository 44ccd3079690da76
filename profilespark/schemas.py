"""Schemas of the data that operators exchange, and their validation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

SERIES = T.StructType([T.StructField("series_id", T.StringType()), T.StructField("pos", T.LongType()), T.StructField("value", T.LongType())])
TILE = T.StructType(
    [T.StructField("series_id", T.StringType()), T.StructField("chunk", T.LongType()), T.StructField("base_pos", T.LongType()), T.StructField("vals", T.ArrayType(T.DoubleType()))]
)
PROFILE = T.StructType(
    [T.StructField("series_id", T.StringType()), T.StructField("start", T.LongType()), T.StructField("corr", T.DoubleType()), T.StructField("nn_series", T.StringType()), T.StructField("nn_start", T.LongType())]
)
MODEL = T.StructType(
    [T.StructField("rank", T.IntegerType()), T.StructField("series_id", T.StringType()), T.StructField("start", T.LongType()), T.StructField("w", T.ArrayType(T.DoubleType())), T.StructField("score", T.DoubleType())]
)


def validate_series(series: DataFrame) -> DataFrame:
    """``series`` itself, or ValueError for missing columns, nulls or repeated (series_id, pos)."""
    missing = {"series_id", "pos", "value"} - set(series.columns)
    if missing:
        raise ValueError(f"columns are missing: {sorted(missing)}")
    nulls, = series.agg(F.count_if(F.col("series_id").isNull() | F.col("pos").isNull() | F.col("value").isNull())).first()
    if nulls:
        raise ValueError(f"{nulls} rows hold nulls")
    repeated = series.groupBy("series_id", "pos").count().filter("count > 1").limit(1).count()
    if repeated:
        raise ValueError("a place of a series occurs twice")
    return series
