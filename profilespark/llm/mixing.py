"""Mixing sources to target weights by exponential-key weighted sampling (Efraimidis and Spirakis)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from profilespark.llm.common import WORD, cut, packed, table

#: Weights of the sources in code-point order, repeating.
WEIGHTS = (5, 2, 1)
#: Usual length of a word with the space after it, in characters.
USUAL = 6.5
#: A source is taken at most so many times.
MAX_EPOCHS = 3
#: Key ranges for the histogram that finds each source's cut; only one range of a source is sorted.
RANGES = 4096


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def quality_weight(text: Column) -> Column:
    """A document's weight from its text alone: 1 where words (with the space around them) have USUAL characters on average, falling by a
    tenth for each character more or less, to 0.1; 1 for texts without words."""
    n, words = F.char_length(text).cast("double"), word_count(text).cast("double")
    return F.when(words > 0, F.greatest(F.lit(0.1), F.lit(1.0) - F.abs(n / words - F.lit(USUAL)) / F.lit(10.0))).otherwise(F.lit(1.0))


def exponential_key(doc_id: Column, weight: Column, seed: int) -> Column:
    """-ln(u) / weight with u in (0, 1) from an MD5 of the id and the seed: reruns agree on any partitioning."""
    digits = F.substring(F.md5(F.concat(F.coalesce(doc_id.cast("string"), F.lit("null")), F.lit(f":{seed}")).cast("binary")), 1, 13)
    u = (F.conv(digits, 16, 10).cast("double") + F.lit(0.5)) / F.lit(float(1 << 52))
    return -F.log(u) / weight


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """``sizes(source, source_size)`` with target: shares of the total by weight, capped, excess reshared.

    The capped shares are min(cap, level * weight) for one water level. Sources in order of
    cap / weight fill up first, so the level follows from running sums; it holds one row per source.
    """
    ordered = Window.orderBy(F.col("source").asc_nulls_last())
    n = len(weights)
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), ((F.row_number().over(ordered) - 1) % n + 1).cast("int"))
    capped = sizes.withColumn("w", w).withColumn("cap", (F.col("source_size") * max_epochs).cast("double"))
    by_ratio = Window.orderBy(F.col("cap") / F.col("w"), "w", F.col("source").asc_nulls_last())
    everything = Window.partitionBy()
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    level = (F.sum(F.col("source_size").cast("double")).over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / (F.sum("w").over(everything) - F.coalesce(F.sum("w").over(before), F.lit(0.0)))
    open_ = capped.withColumn("level", level).withColumn("open", F.col("level") * F.col("w") <= F.col("cap"))
    settled = open_.withColumn("water", F.min(F.when(F.col("open"), F.struct(F.col("cap") / F.col("w"), F.col("w"), F.col("level")))).over(everything)["level"])
    return settled.select("source", "source_size", F.when(F.col("water").isNull(), F.col("cap")).otherwise(F.least("cap", F.col("water") * F.col("w"))).alias("target"))


def mix_sources(docs: DataFrame, seed: int = 42, weights: tuple[int, ...] = WEIGHTS, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """One row per row of ``docs``: doc_id, source, size, source_size, target, epochs, chosen, taken.

    Size is the number of words (null text: 0). A source is taken whole floor(target / source_size)
    times; the rest of its budget goes to whole documents in the order of their exponential keys, as
    far as the running sum reaches it, with the crossing document if that comes nearer. Null sources
    form one source, last in order. Ties of the key (repeated rows) fall to doc_id, then size. A source
    without words has target 0 and nothing taken. An empty table gives an empty result.

    Only a histogram over key ranges and one key range of each source are ordered, so a source that holds
    a third of all rows is never sorted in one task.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", F.col("source").cast("string").alias("source"), word_count(text).alias("size"), exponential_key(F.col("doc_id"), quality_weight(text), seed).alias("key"))
    # Keys of weight 1 are exponential with mean 1: 1 - exp(-key) spreads them evenly over the ranges, and keeps order.
    rows = cut(rows.withColumn("bin", F.least(F.floor((1 - F.exp(-F.col("key"))) * RANGES), F.lit(RANGES - 1)).cast("int")))
    bins = cut(rows.groupBy("source", "bin").agg(F.sum("size").alias("words")))
    sizes = bins.groupBy("source").agg(F.sum("words").alias("source_size"))
    targets = source_targets(sizes, weights, max_epochs)
    targets = targets.withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size") + 1e-12)).otherwise(0).cast("long"))
    targets = cut(targets.withColumn("budget", F.col("target") - F.col("epochs") * F.col("source_size")))
    running = Window.partitionBy("source").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    edges = bins.withColumn("before", F.coalesce(F.sum("words").over(running), F.lit(0)))
    edges = edges.withColumnRenamed("source", "s").join(targets.select(F.col("source").alias("s2"), "budget"), F.col("s").eqNullSafe(F.col("s2")))
    edges = cut(edges.filter("before < budget and before + words >= budget").groupBy("s").agg(F.min("bin").alias("cut_bin"), F.min("before").alias("before")))
    per_source = targets.join(edges, F.col("source").eqNullSafe(F.col("s")), "left").drop("s").withColumnRenamed("source", "src")
    # One row per source; the hash join's small side is chosen at run time from its real size.
    joined = rows.join(per_source, F.col("source").eqNullSafe(F.col("src")), "left").drop("src")
    whole = joined.filter(F.coalesce(F.col("bin") != F.col("cut_bin"), F.lit(True))).withColumn("chosen", F.coalesce(F.col("bin") < F.col("cut_bin"), F.lit(False)))
    upto = Window.partitionBy("source").orderBy("key", F.col("doc_id").asc_nulls_last(), "size").rowsBetween(Window.unboundedPreceding, -1)
    split = joined.filter(F.col("bin") == F.col("cut_bin")).withColumn("sum", F.col("before") + F.coalesce(F.sum("size").over(upto), F.lit(0)))
    split = split.withColumn("chosen", (F.col("sum") < F.col("budget")) & (F.col("budget") - F.col("sum") >= F.col("sum") + F.col("size") - F.col("budget"))).drop("sum")
    done = whole.unionByName(split)
    return done.select("doc_id", "source", "size", "source_size", "target", "epochs", "chosen", ((F.col("epochs") + F.col("chosen").cast("long")) * F.col("size")).alias("taken"))


def mixed_rows(docs: DataFrame, seed: int = 42) -> DataFrame:
    """The rows of ``docs`` as the mix takes them: repeated for each time taken, absent when not taken.

    Rows are matched to decisions by doc_id; where a doc_id repeats, its rows share the largest number of
    times taken under that doc_id and source. Documents without words pass once, they cost no budget.
    """
    times = F.max(F.col("epochs") + F.col("chosen").cast("long"))
    takes = mix_sources(docs, seed).groupBy("doc_id", "source").agg(times.alias("times"), F.max("size").alias("size"))
    joined = packed(docs).join(takes, F.col("row.doc_id").eqNullSafe(F.col("doc_id")) & F.col("row.source").cast("string").eqNullSafe(F.col("source")))
    times = F.when(F.col("size") == 0, F.lit(1)).otherwise(F.col("times")).cast("int")
    return joined.select("row", F.explode(F.array_repeat(F.lit(0), times))).select("row.*")


def op2_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mix_sources(docs).select("doc_id", "size", "source_size", "target", "taken")


OP2_SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size, length(coalesce(text, '')) AS n
  FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
o AS (SELECT *, [5.0::DOUBLE, 2.0::DOUBLE, 1.0::DOUBLE][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT] AS w, 3.0::DOUBLE * source_size AS cap FROM s),
r AS (SELECT *, row_number() OVER (ORDER BY cap / w, w, source NULLS LAST) AS k FROM o),
l AS (SELECT *, ((SELECT sum(source_size) FROM o)::DOUBLE - coalesce(sum(cap) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) / ((SELECT sum(w) FROM o) - coalesce(sum(w) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS level FROM r),
t AS (SELECT source, source_size, least(cap, coalesce((SELECT level FROM l WHERE level * w <= cap ORDER BY k LIMIT 1) * w, cap)) AS target FROM l),
e AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size + 1e-12)::BIGINT ELSE 0 END AS epochs FROM t),
x AS (
  SELECT d.doc_id, d.size, e.source_size, e.target, e.epochs, e.target - e.epochs * e.source_size AS budget, d.source,
         -ln((('0x' || substr(md5(coalesce(doc_id::VARCHAR, 'null') || ':42'), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0)
           / (CASE WHEN size = 0 THEN 1.0::DOUBLE ELSE greatest(0.1::DOUBLE, 1.0::DOUBLE - abs(n::DOUBLE / size::DOUBLE - 6.5::DOUBLE) / 10.0::DOUBLE) END) AS key
  FROM d JOIN e ON d.source IS NOT DISTINCT FROM e.source),
c AS (SELECT *, coalesce(sum(size) OVER (PARTITION BY source ORDER BY key, doc_id NULLS LAST, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM x)
SELECT doc_id, size, source_size, target,
       ((epochs + CASE WHEN before < budget AND budget - before >= before + size - budget THEN 1 ELSE 0 END) * size)::BIGINT AS taken
FROM c
"""
