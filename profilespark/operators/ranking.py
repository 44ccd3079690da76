"""Places in a total order without ordering everything in one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from profilespark.session import cut


def numbered(df: DataFrame, *order: Column | str, name: str = "place") -> tuple[DataFrame, int]:
    """``df`` with its place (from 0) in ``order``, and the number of rows.

    A range-partitioned sort is stored; counts per partition, one number each, give the offsets.
    """
    rows = df.repartitionByRange(*order).sortWithinPartitions(*order)
    rows = cut(rows.withColumn("_part", F.spark_partition_id()).withColumn("_id", F.monotonically_increasing_id()))
    counts = {r["_part"]: r["n"] for r in rows.groupBy("_part").agg(F.count("*").alias("n")).collect()}
    total, offsets = 0, []
    for part in sorted(counts):
        offsets += [F.lit(part), F.lit(total)]
        total += counts[part]
    offset = F.create_map(*offsets)[F.col("_part")] if offsets else F.lit(0)
    within = F.col("_id").bitwiseAND(F.lit((1 << 33) - 1))
    return rows.withColumn(name, (offset + within).cast("long")).drop("_part", "_id"), total


def ntiles(df: DataFrame, n: int, *order: Column | str, name: str = "tile") -> DataFrame:
    """``df`` with the n-tile (from 0) of each row, as the window function would give it."""
    rows, total = numbered(df, *order, name="_place")
    size, larger = divmod(total, n)
    border = larger * (size + 1)
    tile = F.when(F.col("_place") < border, F.expr(f"_place div {size + 1}")).otherwise(F.lit(larger) + F.expr(f"(_place - {border}) div {max(size, 1)}"))
    return rows.withColumn(name, tile.cast("int")).drop("_place")
