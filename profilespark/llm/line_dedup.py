"""Removal of repeated passages by content-defined chunks of lines (DataFrame functions only)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from profilespark.llm.common import cut, small, table

#: A line is a boundary if the rolling hash over the last WINDOW line hashes is 0 modulo DIVISOR; so chunks hold about DIVISOR + 1 lines.
#: Longer chunks mean fewer keys, but lose the ends of a passage, and passages without two boundaries.
WINDOW, DIVISOR, BASE = 2, 1, 31
#: Only chunks of at least so many lines are removed.
LEAST_LINES = 2
#: Line hashes are cut to so many bits, so that the rolling sum stays a long.
HASH_BITS = 48


def let(value: Column, use) -> Column:
    """use(value) with the value computed once: as a lambda's variable it is not copied into every place that names it."""
    return F.transform(F.array(value), use)[0]


def line_hashes(lines: Column) -> Column:
    return F.transform(lines, lambda line: F.xxhash64(line).bitwiseAND(F.lit((1 << HASH_BITS) - 1)))


def _times(factor: int):
    return lambda x: x * F.lit(factor)


def boundaries(hashes: Column, window: int, divisor: int) -> Column:
    """Places (from 0) of the boundary lines; the first and the last line always are.

    The rolling hash of a place is a polynomial in the last ``window`` line hashes, so it depends on those
    lines alone: lines put in or taken out move the boundaries near them only.
    """
    rolled, shifted, power = hashes, hashes, BASE
    for _ in range(1, window if divisor > 1 else 1):
        shifted = F.concat(F.array(F.lit(0).cast("long")), F.slice(shifted, 1, F.size(hashes) - 1))
        rolled = F.zip_with(rolled, F.transform(shifted, _times(power)), lambda a, b: a + b)
        power *= BASE
    places = F.transform(rolled, lambda r, i: F.when((r % divisor == 0) | (i == 0) | (i + 1 == F.size(hashes)), i))
    return F.filter(places, lambda p: p.isNotNull())


def chunk_spans(hashes: Column, window: int, divisor: int) -> Column:
    """Array of (start, lines, key): chunks from each boundary line to the next, both included, so that neighbours share a line."""

    def spans(ends: Column) -> Column:
        both = F.zip_with(F.slice(ends, 1, F.size(ends) - 1), F.slice(ends, 2, F.size(ends)), lambda s, e: F.struct(s.alias("start"), (e - s + 1).alias("lines")))
        return F.transform(both, lambda c: F.struct(c["start"].alias("start"), c["lines"].alias("lines"), F.xxhash64(F.slice(hashes, c["start"] + 1, c["lines"])).alias("key")))

    return let(boundaries(hashes, window, divisor), spans)


def with_lines(docs: DataFrame) -> DataFrame:
    """(doc_id, uid, lines); uid is a hash of the text, so that it is the same on every scan."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select("doc_id", F.xxhash64(text).alias("uid"), F.split(text, "\n", -1).alias("lines"))


def dedup_lines(docs: DataFrame, window: int = WINDOW, divisor: int = DIVISOR, least: int = LEAST_LINES) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_lines, n_removed_lines, n_removed_chunks, text (what remains).

    Texts are cut at newlines; null counts as empty (one empty line). Boundary lines are chosen by content, and a
    chunk runs from one to the next. Of a chunk of at least ``least`` lines that occurs more than once anywhere, the first
    occurrence by doc_id (null last), row and place stays; the others are removed. A line goes if a removed chunk
    holds it, so each line that goes stands elsewhere before. At divisor 1 all lines are boundaries and chunks are pairs of neighbours, so every
    passage of two lines or more goes whole. Rows that repeat both doc_id and text are the same document and get the same
    result. An empty table gives an empty result; other columns are ignored.

    Counting works on 8-byte keys, pre-aggregated per task. Only chunks whose key occurs again are compared by
    bytes, with the least and the greatest chunk of each key; keys that hold different chunks are
    counted again by the chunks themselves.
    """
    rows = with_lines(docs)
    chunks = rows.withColumn("c", F.explode(let(line_hashes(F.col("lines")), lambda h: chunk_spans(h, window, divisor)))).filter(F.col("c.lines") >= least)
    counted = chunks.groupBy(F.col("c.key").alias("key")).agg(F.count("*").alias("n")).filter("n > 1").select("key")
    found = cut(counted)
    order = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "uid", F.col("c.start").alias("start"))
    chunk = F.array_join(F.slice("lines", F.col("c.start") + 1, F.col("c.lines")), "\n")
    keyed = chunks.join(small(found, found.count(), 16), F.col("c.key") == F.col("key"))
    hits = cut(keyed.select("key", order.alias("order"), F.col("c.lines").alias("lines"), chunk.alias("chunk")))
    once = hits.groupBy("key").agg(F.min("order").alias("first"), F.min("chunk").alias("lo"), F.max("chunk").alias("hi"))
    once = cut(once.select("key", "first", (F.col("lo") != F.col("hi")).alias("clash")))
    gone = hits.join(once.filter("not clash").select("key", "first"), "key").filter(F.col("order") != F.col("first")).select("order", "lines")
    if not once.filter("clash").isEmpty():
        tied = hits.join(once.filter("clash").select("key"), "key", "left_semi")
        firsts = tied.groupBy("key", "chunk").agg(F.min("order").alias("first"))
        gone = gone.unionByName(tied.join(firsts, ["key", "chunk"]).filter(F.col("order") != F.col("first")).select("order", "lines"))
    gone = gone.select("order.doc_id", "order.uid", "order.start", "lines").distinct()
    gone = gone.groupBy("doc_id", "uid").agg(F.collect_list(F.struct("start", "lines")).alias("gone")).withColumnsRenamed({"doc_id": "_id", "uid": "_uid"})
    gone = cut(gone)
    cost = gone.agg(F.count("*"), F.sum(F.size("gone"))).first()
    side = small(gone, 1, 64 * cost[0] + 8 * (cost[1] or 0))
    joined = rows.join(side, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("uid") == F.col("_uid")), "left")
    places = F.array_sort(F.array_distinct(F.flatten(F.transform("gone", lambda c: F.sequence(c["start"], c["start"] + c["lines"] - 1)))))

    def kept(lost: Column) -> Column:
        """The stretches between lost lines, one slice each."""
        starts, ends = F.concat(F.array(F.lit(-1)), lost), F.concat(lost, F.array(F.size("lines")))
        return F.flatten(F.zip_with(starts, ends, lambda s, e: F.slice("lines", s + 2, e - s - 1)))

    n = F.size("lines").cast("long")
    out = joined.select("doc_id", "lines", n.alias("n_lines"), F.coalesce(F.size("gone"), F.lit(0)).alias("g"), F.when(F.col("gone").isNull(), F.col("lines")).otherwise(let(places, kept)).alias("left"))
    return out.select(
        "doc_id",
        "n_lines",
        (F.col("n_lines") - F.size("left")).cast("long").alias("n_removed_lines"),
        F.greatest("g", F.lit(0)).cast("long").alias("n_removed_chunks"),
        F.array_join("left", "\n").alias("text"),
    )


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_removed_lines", "n_removed_chunks", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


OP4_SQL = """
WITH l AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS i FROM documents),
p AS (SELECT *, lead(line) OVER (PARTITION BY doc_id ORDER BY i) AS follower FROM l),
g AS (SELECT doc_id, i, line, follower IS NOT NULL AND row_number() OVER (PARTITION BY line, follower ORDER BY doc_id, i) > 1 AS gone FROM p),
m AS (SELECT *, gone OR coalesce(lag(gone) OVER (PARTITION BY doc_id ORDER BY i), false) AS lost FROM g)
SELECT doc_id, count(*) AS n_lines, sum(lost::INT)::BIGINT AS n_removed_lines, sum(gone::INT)::BIGINT AS n_removed_chunks,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT lost), '')) AS kept_sha256
FROM m GROUP BY doc_id
"""
