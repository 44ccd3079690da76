"""Exact top-k inner products by norm-bucketed retrieval."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from profilespark.llm.common import cut, table

K = 5
#: Vectors of a bucket, and queries that are held at once.
BUCKET, CHUNK = 2048, 4096
#: From this local cosine threshold on, coordinates are compared before products.
COORDINATE_FROM = 0.75
FOCUS = 3
#: Products below this are exact in doubles.
EXACT = float(1 << 53)
NONE = np.iinfo(np.int64).min


def quantised(vectors: Column, scale: int = 256) -> Column:
    """floor(scale * x) of every component, as longs."""
    return F.transform(vectors, lambda x: F.floor(x.cast("double") * F.lit(float(scale))).cast("long"))


def usable(vectors: Column) -> Column:
    """Vectors that take part: not null, without null or non-finite components."""
    bad = F.exists(vectors, lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == F.lit(float("inf"))))
    return vectors.isNotNull() & ~F.coalesce(bad, F.lit(True))


def _pack(dim: int, size: int):
    """Rows (id, v) of a partition, in order of falling length, as blocks of ``size`` vectors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, rows = [], []

        def block() -> pa.RecordBatch:
            m = np.zeros((len(rows), dim), np.int64)
            for k, r in enumerate(rows):
                m[k, : len(r)] = r
            norms = np.sqrt((m.astype(float) ** 2).sum(axis=1))
            out = pa.record_batch([pa.array([float(norms.max())]), pa.array([np.array(ids, np.int64).tobytes()]), pa.array([m.tobytes()])], names=["top", "ids", "data"])
            ids.clear()
            rows.clear()
            return out

        for b in batches:
            for i, v in zip(b.column("id").to_pylist(), b.column("v")):
                ids.append(i)
                rows.append(v.values.to_numpy())
                if len(ids) == size:
                    yield block()
        if ids:
            yield block()

    return run


def blocks(rows: DataFrame, dim: int, size: int) -> DataFrame:
    """``rows(id, v)`` grouped by length: (top, ids, data), top being the largest length inside."""
    length = F.aggregate("v", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    ranged = rows.withColumn("len", length).repartitionByRange(F.col("len").desc(), F.col("id")).sortWithinPartitions(F.col("len").desc(), "id")
    return ranged.select("id", "v").mapInArrow(_pack(dim, size), "top double, ids binary, data binary")


def products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Inner products of integer rows, exact: in doubles where they must fit, else in integers of any size."""
    if not a.size or not b.size:
        return np.zeros((len(a), len(b)), np.int64)
    bound = float(np.abs(a).max()) * float(np.abs(b).max()) * a.shape[1]
    if bound < EXACT:
        return (a.astype(float) @ b.astype(float).T).astype(np.int64)
    if bound < 2.0**62:
        return a @ b.T
    return np.array(a.astype(object) @ b.astype(object).T).clip(-(2**63), 2**63 - 1).astype(np.int64)


class Searcher:
    """The k best of a chunk of queries over a stream of buckets of falling length."""

    def __init__(self, ids: np.ndarray, data: np.ndarray, k: int):
        self.ids, self.q, self.k = ids, data, k
        self.norm = np.sqrt((data.astype(float) ** 2).sum(axis=1))
        self.best = np.full((len(ids), k), NONE)
        self.found = np.full((len(ids), k), np.iinfo(np.int64).max)
        self.verified = 0

    def add(self, top: float, ids: np.ndarray, data: np.ndarray) -> None:
        """Local cosine threshold of a query: the product it needs over both lengths. Above 1 the bucket holds nothing for it.

        High thresholds compare the strongest coordinates of the query first, others cut the bucket at the
        least length that can reach; what remains is verified by its product.
        """
        need = np.where(self.best[:, -1] == NONE, -np.inf, self.best[:, -1].astype(float))
        reach = self.norm * top
        live = np.flatnonzero(need <= reach * (1 + 1e-9) + 1e-6)
        if not len(live):
            return
        lengths = np.sqrt((data.astype(float) ** 2).sum(axis=1))
        cosine = np.where(reach[live] > 0, need[live] / np.maximum(reach[live], 1e-300), -np.inf)
        by_coordinate = live[cosine >= COORDINATE_FROM]
        by_length = live[cosine < COORDINATE_FROM]
        if len(by_length):
            least = np.min(np.where(self.norm[by_length] > 0, need[by_length] / np.maximum(self.norm[by_length], 1e-300), -np.inf))
            n = int(np.searchsorted(-lengths, -(least * (1 - 1e-9) - 1e-6), side="right"))
            self._merge(by_length, ids[:n], products(self.q[by_length], data[:n]))
        if len(by_coordinate):
            unit = data / np.maximum(lengths, 1e-300)[:, None]
            rest = np.sqrt(np.maximum(0, 1 - unit**2))
            for r in by_coordinate:
                t = need[r] / np.maximum(self.norm[r] * lengths, 1e-300) * (1 - 1e-9) - 1e-9
                own = self.q[r] / self.norm[r]
                left = np.flatnonzero((t <= 1) & (lengths > 0))
                for f in np.argsort(-np.abs(own))[:FOCUS]:
                    left = left[own[f] * unit[left, f] + np.sqrt(max(0.0, 1 - own[f] ** 2)) * rest[left, f] >= t[left]]
                self._merge(np.array([r]), ids[left], products(self.q[r : r + 1], data[left]))

    def _merge(self, rows: np.ndarray, ids: np.ndarray, scores: np.ndarray) -> None:
        self.verified += scores.size
        if not scores.size:
            return
        hit = (scores >= self.best[rows, -1][:, None]) & (ids[None, :] != self.ids[rows][:, None])
        q, c = np.nonzero(hit)
        if not len(q):
            return
        touched = np.unique(q)
        q = np.concatenate([q, np.repeat(touched, self.k)])
        s = np.concatenate([scores[hit], self.best[rows[touched]].ravel()])
        i = np.concatenate([ids[c], self.found[rows[touched]].ravel()])
        order = np.lexsort((i, ~s, q))  # ~s falls as s rises, without overflow
        q, s, i = q[order], s[order], i[order]
        rank = np.arange(len(q)) - np.searchsorted(q, q, side="left")
        keep = rank < self.k
        self.best[rows[q[keep]], rank[keep]], self.found[rows[q[keep]], rank[keep]] = s[keep], i[keep]

    def done(self, top: float) -> bool:
        """Whether no bucket of vectors up to this length can change anything."""
        return bool((self.best[:, -1] != NONE).all() and (self.best[:, -1].astype(float) > self.norm * top * (1 + 1e-9) + 1e-6).all())

    def results(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        q, r = np.nonzero(self.best != NONE)
        return self.ids[q], self.found[q, r], self.best[q, r]


def _search(dim: int, k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows():
            for b in batches:
                for pair, kind, top, ids, data in zip(*(b.column(c).to_pylist() for c in ("pair", "kind", "top", "ids", "data"))):
                    yield pair, kind, top, np.frombuffer(ids, np.int64), np.frombuffer(data, np.int64).reshape(-1, dim)

        for _, group in groupby(rows(), key=lambda r: r[0]):
            tool, over = None, False
            for _, kind, top, ids, data in group:
                if kind == 0:
                    tool = Searcher(ids, data, k)
                elif tool is not None and not over:
                    over = tool.done(top)
                    if not over:
                        tool.add(top, ids, data)
            if tool is not None:
                q, v, s = tool.results()
                yield pa.record_batch([pa.array(q), pa.array(v), pa.array(s)], names=["query_id", "vec_id", "score"])

    return run


def top_k(queries: DataFrame, candidates: DataFrame, k: int = K) -> DataFrame:
    """``queries(id, v)`` against ``candidates(id, v)``, v arrays of longs: query_id, rank, vec_id, score.

    The k largest inner products of each query with vectors of another id, ties to the smaller id; all, if there are
    fewer. Shorter vectors count as padded with zeros. Null ids take no part; a query id that repeats is taken once,
    with its least vector; candidate rows that repeat count each. Empty tables give an empty result.

    Candidates are packed into buckets by length and dealt into stripes, queries into chunks of bounded size; every
    pair of chunk and stripe is one group, whose buckets stream past the chunk from the longest down. So memory holds a
    chunk and a bucket, and of each pair only k rows a query go on.
    """
    spark = queries.sparkSession
    queries = queries.filter("id is not null").groupBy("id").agg(F.min("v").alias("v"))
    candidates = candidates.filter("id is not null")
    dim = max(1, *(r[0] or 1 for r in (queries.agg(F.max(F.size("v"))).first(), candidates.agg(F.max(F.size("v"))).first())))
    stripes = int(spark.conf.get("spark.sql.shuffle.partitions"))
    q = cut(blocks(queries, dim, CHUNK).withColumn("block", F.monotonically_increasing_id()))
    n_chunks = q.count()
    # One row for CHUNK queries is numbered here, without the vectors.
    numbers = q.select(F.col("block").alias("b"), (F.row_number().over(Window.orderBy("block")) - 1).alias("chunk"))
    q = q.join(numbers, F.col("block") == F.col("b")).withColumn("stripe", F.explode(F.sequence(F.lit(0), F.lit(stripes - 1))))
    c = blocks(candidates, dim, BUCKET).withColumn("stripe", F.pmod(F.monotonically_increasing_id(), F.lit(stripes)).cast("int"))
    c = c.withColumn("chunk", F.explode(F.sequence(F.lit(0), F.lit(max(0, n_chunks - 1)))))
    both = q.select("chunk", "stripe", F.lit(0).alias("kind"), "top", "ids", "data").unionByName(c.select("chunk", "stripe", F.lit(1).alias("kind"), "top", "ids", "data"))
    both = both.withColumn("pair", F.col("chunk").cast("long") * stripes + F.col("stripe")).drop("chunk", "stripe")
    found = both.repartition("pair").sortWithinPartitions("pair", "kind", F.col("top").desc()).mapInArrow(_search(dim, k), "query_id long, vec_id long, score long")
    best = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op10_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings").filter(usable(F.col("embedding"))).select(F.col("vec_id").alias("id"), quantised(F.col("embedding")).alias("v"))
    return top_k(rows.filter("id % 50 = 0"), rows)


OP10_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS q FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT a.vec_id AS query_id, b.vec_id, list_inner_product(a.q, b.q)::BIGINT AS score FROM v a JOIN v b ON a.vec_id % 50 = 0 AND a.vec_id <> b.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, rank::INT AS rank, vec_id, score FROM r WHERE rank <= 5
"""
