"""Exact de-duplication with a log-structured merge index of digests (DataFrame functions only).

Rows are dealt to memtables. Each memtable takes equal digests together and flushes them as a sorted run, with a filter:
a bitmap of the positions that its digests hash to. Compaction merges the runs of a tier. A digest that occurs in one run
and whose position is set in no other run's filter is new, and stays out of the merge's shuffle. Digests that hit
more than once have their texts compared byte by byte before rows count as copies.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from profilespark.llm.common import ascii_lower, cut, packed, scratch, small, table

#: Memtables of one query, and runs of a tier that are merged.
MEMTABLES, FANOUT = 8, 4
#: Bits of a filter for each digest of the index; a single position a digest, so one in so many new digests is looked up in vain.
FILTER_BITS = 16
#: A filter is cut into pages of so many bits, the size of a built-in bitmap.
PAGE_SHIFT = 15


@dataclass
class Run:
    """A sorted run and its filter's pages, as paths in the shared folder."""

    rows: str
    pages: str


class DigestIndex:
    """A merge index in the shared folder: ``flush`` adds runs, ``compact`` merges all, ``probe`` looks up.

    ``keep`` is ``min`` or ``max``: which identifier of equal digests survives; a null one loses to any other.
    ``capacity`` is the number of digests that the filters are sized for; more only make them less selective.
    """

    def __init__(self, spark: SparkSession, keep: str = "min", fanout: int = FANOUT, capacity: int = 1 << 20):
        self.spark, self.fanout, self.keep = spark, fanout, keep
        self.shift = max(PAGE_SHIFT, (max(capacity, 1) * FILTER_BITS - 1).bit_length())
        self.levels: list[list[Run]] = []

    def picked(self) -> Column:
        """The struct (_, id, uid) of the row that survives, as an aggregate."""
        lost = F.col("id").isNull()
        return F.min(F.struct(lost.alias("_"), "id", "uid")) if self.keep == "min" else F.max(F.struct((~lost).alias("_"), "id", "uid"))

    def flush(self, keyed: DataFrame) -> None:
        """Add (digest, id, uid) rows as one run, or as a run for each ``table`` if there is such a column. All are flushed in one pass."""
        keyed = keyed if "table" in keyed.columns else keyed.withColumn("table", F.lit(0))
        merged = keyed.groupBy("table", "digest").agg(self.picked().alias("k"), F.count("*").alias("n")).select("table", "digest", "k.id", "k.uid", "n")
        at = scratch(self.spark, "runs")
        merged.sortWithinPartitions("table", "digest").write.partitionBy("table").parquet(at)
        runs = self.spark.read.schema(merged.schema).parquet(at)
        pages = f"{at}-filters"
        self._bitmaps(runs, "table").write.partitionBy("table").parquet(pages)
        found = sorted(r.table for r in self.spark.read.schema("bits binary, page long, table int").parquet(pages).select("table").distinct().collect())
        for number in found:
            self._place(Run(f"{at}/table={number}", f"{pages}/table={number}"), 0)

    def _position(self) -> Column:
        return F.xxhash64("digest").bitwiseAND(F.lit((1 << self.shift) - 1))

    def _bitmaps(self, rows: DataFrame, *by: str) -> DataFrame:
        at = self._position()
        paged = rows.select(*by, F.shiftright(at, PAGE_SHIFT).alias("page"), at.bitwiseAND(F.lit((1 << PAGE_SHIFT) - 1)).alias("bit"))
        return paged.groupBy("page", *by).agg(F.bitmap_construct_agg("bit").alias("bits")).select("bits", "page", *by)

    def _rows(self, run: Run) -> DataFrame:
        return self.spark.read.schema(self._schema()).parquet(run.rows)

    def _schema(self) -> str:
        return "digest binary, id long, uid long, n long"

    def marked(self, rows: DataFrame, pages: DataFrame, by: str | None = None) -> DataFrame:
        """``rows`` with ``maybe``: whether the digest's position is set in ``pages(page, bits)`` (of its own ``by``, if given)."""
        at = self._position()
        n = (1 << (self.shift - PAGE_SHIFT)) * (self.fanout if by else 1)
        side = small(pages.withColumnsRenamed({"page": "_page"} | ({by: "_by"} if by else {})), n, 4400)
        here = F.shiftright(at, PAGE_SHIFT) == F.col("_page")
        joined = rows.join(side, here & (F.col(by) == F.col("_by")) if by else here, "left")
        bit = at.bitwiseAND(F.lit((1 << PAGE_SHIFT) - 1))
        byte = F.conv(F.hex(F.substring("bits", F.shiftright(bit, 3).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
        power = F.element_at(F.array(*[F.lit(1 << k) for k in range(8)]), bit.bitwiseAND(F.lit(7)).cast("int") + 1)
        return joined.withColumn("maybe", F.coalesce(byte.bitwiseAND(power) > 0, F.lit(False))).drop("bits", "_page", "_by")

    def _merged(self, runs: list[Run]) -> DataFrame:
        """One row per digest over the runs. Only digests that the filters of the other runs may hold are shuffled and merged."""
        rows = [self._rows(r).withColumn("run", F.lit(i)) for i, r in enumerate(runs)]
        pages = [self.spark.read.schema("bits binary, page long").parquet(r.pages).withColumn("run", F.lit(i)) for i, r in enumerate(runs)]
        rows, pages = _union(rows), _union(pages)
        # The pages of a run's rivals, taken together.
        rivals = pages.withColumn("of", F.explode(F.array(*[F.lit(i) for i in range(len(runs))]))).filter("of <> run")
        rivals = rivals.groupBy("page", "of").agg(F.bitmap_or_agg("bits").alias("bits")).withColumnRenamed("of", "run")
        marked = self.marked(rows, rivals, "run")
        new = marked.filter("not maybe").select("digest", "id", "uid", "n")
        again = marked.filter("maybe").groupBy("digest").agg(self.picked().alias("k"), F.sum("n").alias("n")).select("digest", "k.id", "k.uid", "n")
        return new.unionByName(again)

    def _place(self, run: Run, level: int) -> None:
        while len(self.levels) <= level:
            self.levels.append([])
        self.levels[level].append(run)
        if len(self.levels[level]) >= self.fanout:
            runs, self.levels[level] = self.levels[level], []
            self._place(self._written(self._merged(runs)), level + 1)

    def _written(self, merged: DataFrame) -> Run:
        at = scratch(self.spark, "level")
        merged.sortWithinPartitions("digest").write.parquet(at)
        self._bitmaps(self.spark.read.schema(self._schema()).parquet(at)).write.parquet(f"{at}-filter")
        return Run(at, f"{at}-filter")

    def compact(self) -> DataFrame:
        """One row per digest (digest, id, uid, n) over everything flushed so far; leaves a single run."""
        runs = [r for level in self.levels for r in level]
        if not runs:
            return self.spark.createDataFrame([], self._schema())
        while len(runs) > 1:
            some, runs = runs[: self.fanout], runs[self.fanout :]
            runs.append(self._written(self._merged(some)))
        self.levels = [[] for _ in self.levels[:-1]] + [runs]
        return self._rows(runs[0])

    def probe(self, digests: DataFrame) -> DataFrame:
        """``digests(digest)`` with id and n of the index, null where it is new; what the filter does not hold skips the join."""
        found = self.compact().select("digest", "id", "n")
        if not self.levels:
            return digests.join(found, "digest", "left")
        marked = self.marked(digests, self.spark.read.schema("bits binary, page long").parquet(self.levels[-1][0].pages))
        hit = marked.filter("maybe").drop("maybe").join(found, "digest", "left")
        new = marked.filter("not maybe").drop("maybe").withColumn("id", F.lit(None).cast("long")).withColumn("n", F.lit(None).cast("long"))
        return hit.unionByName(new)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def normalised(docs: DataFrame) -> DataFrame:
    """(id, body, sha): null texts are empty, A-Z lower-cased, SHA-256 of the UTF-8 bytes."""
    body = ascii_lower(F.coalesce(F.col("text").cast("string"), F.lit("")))
    return docs.select(F.col("doc_id").cast("long").alias("id"), body.alias("body")).withColumn("sha", F.unhex(F.sha2(F.col("body").cast("binary"), 256)))


def exact_dedup(docs: DataFrame, keep: str = "max", memtables: int = MEMTABLES, digest: Callable[[Column], Column] = lambda sha: sha) -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256.

    Null texts count as empty, so they are copies of each other. Among rows that repeat the kept
    doc_id with the same text, one is kept. A null doc_id loses to any other. An empty table gives an
    empty result; other columns of ``docs`` are ignored. Texts whose digests collide but whose bytes
    differ are told apart by the byte comparison and grouped by text. ``digest`` makes the index key from a text's SHA-256.
    """
    spark = docs.sparkSession
    rows = normalised(docs)
    path = scratch(spark, "log")
    # The log holds every row once, so that row numbers are the same wherever they are read.
    rows.select("sha", "id", F.monotonically_increasing_id().alias("uid"), (F.spark_partition_id() % memtables).alias("table")).write.parquet(path)
    log = spark.read.schema("sha binary, id long, uid long, table int").parquet(path).withColumn("digest", digest(F.col("sha")))
    index = DigestIndex(spark, keep, capacity=log.count())
    index.flush(log.select("digest", "id", "uid", "table"))
    hits = cut(index.compact().filter("n > 1"))
    # Byte verification: texts of a digest are all equal exactly if the least and the greatest are. Partial
    # aggregation takes the copies of a hot text together before anything is shuffled.
    n_hits = hits.count()
    keyed = rows.withColumn("digest", digest(F.col("sha")))
    texts = keyed.join(small(hits.select("digest"), n_hits, 48), "digest", "left_semi")
    clash = cut(texts.groupBy("digest").agg(F.min("body").alias("lo"), F.max("body").alias("hi")).filter("lo <> hi").select("digest"))
    clashes = 0 if n_hits == 0 else clash.count()
    sure = hits.select(F.col("digest").alias("_digest"), F.col("id").alias("keep_id"), F.col("uid").alias("keep_uid"), F.col("n").alias("n"))
    alone = F.col("_digest").isNull()
    out = log.join(small(sure, n_hits, 96), F.col("digest") == F.col("_digest"), "left").select(
        "digest",
        F.col("id").alias("doc_id"),
        F.when(alone, F.col("id")).otherwise(F.col("keep_id")).alias("keep_id"),
        F.coalesce("n", F.lit(1).cast("long")).alias("group_size"),
        (alone | (F.col("uid") == F.col("keep_uid"))).alias("kept"),
        F.lower(F.hex("sha")).alias("text_sha256"),
    )
    if not clashes:
        return out.drop("digest")
    # Rows of clashing digests, grouped by their texts; written once, so that their numbers stay the same.
    tied = cut(keyed.join(small(clash, clashes, 48), "digest", "left_semi").withColumn("uid", F.monotonically_increasing_id()))
    best = tied.groupBy("digest", "body").agg(index.picked().alias("k"), F.count("*").alias("n"))
    again = tied.join(best, ["digest", "body"]).select(
        F.col("id").alias("doc_id"), F.col("k.id").alias("keep_id"), F.col("n").alias("group_size"), (F.col("uid") == F.col("k.uid")).alias("kept"), F.lower(F.hex("sha")).alias("text_sha256")
    )
    return out.join(small(clash, clashes, 48), "digest", "left_anti").drop("digest").unionByName(again)


def drop_exact_duplicates(docs: DataFrame, keep: str = "max") -> DataFrame:
    """The rows of ``docs`` that exact_dedup keeps, with all their columns.

    Rows are matched by (doc_id, digest), so a doc_id that stands for several texts loses only the
    copies; rows repeated under the kept doc_id are reduced to one.
    """
    verdicts = exact_dedup(docs, keep)
    body = ascii_lower(F.coalesce(F.col("row.text").cast("string"), F.lit("")))
    marked = packed(docs).withColumn("sha", F.sha2(body.cast("binary"), 256))
    # Per (doc_id, digest): whether its rows go, or are repeats of the kept one.
    lost = verdicts.filter("not kept").select("doc_id", F.col("text_sha256").alias("key"), (F.col("doc_id").eqNullSafe(F.col("keep_id"))).alias("same")).distinct()
    joined = marked.join(lost, F.col("doc_id").eqNullSafe(F.col("row.doc_id")) & (F.col("key") == F.col("sha")), "left")
    alone = joined.filter("key is null").select("row.*")
    repeated = joined.filter("same").repartition("sha").dropDuplicates(["sha"]).select("row.*")
    return alone.unionByName(repeated)


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))


OP8_SQL = """
WITH t AS (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS body FROM documents)
SELECT doc_id, max(doc_id) OVER (PARTITION BY body) AS keep_id, count(*) OVER (PARTITION BY body) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY body) AS kept, sha256(body) AS text_sha256
FROM t
"""
