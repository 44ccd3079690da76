"""Connected components by alternating star contraction, on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from profilespark.llm.common import cut

#: Links of a partition, of 16 bytes each.
PART_LINKS = 1 << 17


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) of every node in ``edges(a, b)``; root is the smallest node reachable.

    Every round points the larger neighbours of a node at its smallest neighbour, then the smaller
    ones. Smallest neighbours are pre-aggregated before the shuffle and joined back, so that a hub
    with a third of all links is split by adaptive skew handling and never gathered in one task.
    An empty input gives an empty result; self links and nulls are ignored. Rounds keep about PART_LINKS links to a partition, so that
    few links are not spread over many small files. Links of one partition are not shuffled at all: they are grouped and made distinct where
    they are, by one task of PART_LINKS links at most, and joined with the broadcast smallest neighbours (2 MB at most).
    """
    e = edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u <> v").distinct()
    e, before = cut(e), None
    parts = max(1, -(-e.count() // PART_LINKS))
    e = e.coalesce(parts)
    together, small = (lambda d: d.coalesce(1), F.broadcast) if parts == 1 else (lambda d: d, lambda d: d)
    for _ in range(max_rounds):
        both = together(e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v"))))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.filter("v > u").join(small(low), "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        large = cut(large.coalesce(parts)).coalesce(parts)
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        fan = large.join(small(low), "u")
        e = together(fan.select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").unionByName(low.select("u", F.col("m").alias("v")))).distinct()
        e = cut(e.coalesce(parts)).coalesce(parts)
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    roots = e.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("root"))
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)
