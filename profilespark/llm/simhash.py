"""SimHash near-duplicate detection with bit-sliced comparison of fingerprints."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from profilespark.llm.common import cut, packed, released, small_batches, table
from profilespark.llm.components import connected_components

BITS = 64
SEED = 42
WIDTH = 3
RADIUS = 2
#: Rows compared with each other at once; larger buckets are cut into pairs of tiles of this size.
TILE = 2048
#: Shingles whose bits are counted at once, which bounds memory for very long texts.
CHUNK = 1 << 16


def spans(text: bytes | None, width: int) -> tuple[bytes, np.ndarray, np.ndarray]:
    """The words of a text joined by blanks, and where its shingles of ``width`` words start and end; a shorter text is one shingle.

    bytes.lower() changes A-Z only and bytes.split() splits at blank and tab to carriage return, which
    is what the word rule asks for.
    """
    words = (text or b"").lower().split()
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1)) if words else ends
    if len(words) > width:
        starts, ends = starts[: -(width - 1) or None], ends[width - 1 :]
    else:
        starts, ends = starts[:1], ends[-1:]
    return b" ".join(words), starts, ends


def fingerprint(text: bytes | None, width: int = WIDTH) -> int:
    """The 64-bit fingerprint of a text: bit set if it is set in over half the shingle hashes; 0 without words."""
    body, starts, ends = spans(text, width)
    digest, total, counts = xxhash.xxh64_digest, len(starts), np.zeros(BITS, np.int64)
    for at in range(0, total, CHUNK):
        hashes = b"".join([digest(body[s:e], SEED) for s, e in zip(starts[at : at + CHUNK].tolist(), ends[at : at + CHUNK].tolist())])
        bits = np.unpackbits(np.frombuffer(hashes, np.uint8).reshape(-1, 8), axis=1)
        counts += np.add.reduce(bits, axis=0, dtype=np.int64) if len(bits) > 255 else np.add.reduce(bits, axis=0, dtype=np.uint8)
    return int.from_bytes(np.packbits(2 * counts > total).tobytes(), "big")


@released
def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        texts = b.column("text").cast(pa.binary())
        out = np.fromiter((fingerprint(t.as_py()) for t in texts), np.uint64, len(texts)).view(np.int64)
        yield pa.record_batch([b.column("doc_id"), pa.array(out)], names=["doc_id", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fp) of every row; fp is the fingerprint as a signed long."""
    return small_batches(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))).mapInArrow(_fingerprints, "doc_id long, fp long")


def within_radius(fps: np.ndarray, queries: np.ndarray, radius: int = RADIUS) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs (query, column) whose distance is at most ``radius``, by bit-sliced comparison.

    Fingerprints are 64-bit words, or rows of several words. They stand as vertical bit planes, 64 columns to a machine
    word. A cell is one query against one word of columns; the differing bits of plane after plane enter a carry-save counter per
    column, which saturates one above the radius. Cells all of whose columns are saturated are abandoned.
    """
    fps, queries = fps.reshape(len(fps), -1), queries.reshape(len(queries), -1)
    n, words = fps.shape
    n_words = -(-n // 64)
    padded = np.zeros((n_words * 64, words), np.uint64)
    padded[:n] = fps
    planes = np.packbits(np.unpackbits(padded.view(np.uint8), axis=1, bitorder="little").T.copy(), axis=1, bitorder="little").view(np.uint64)
    valid = np.packbits(np.arange(n_words * 64) < n, bitorder="little").view(np.uint64)
    full = np.uint64(0xFFFFFFFFFFFFFFFF)
    q_of, w_of = (x.ravel() for x in np.meshgrid(np.arange(len(queries)), np.arange(n_words), indexing="ij"))
    depth = int(radius + 1).bit_length()
    counter = [np.zeros(len(q_of), np.uint64) for _ in range(depth)]
    over = ~valid[w_of]
    for plane in range(64 * words):
        flips = np.where((queries[q_of, plane // 64] >> np.uint64(plane % 64)) & np.uint64(1), full, np.uint64(0))
        carry = planes[plane][w_of] ^ flips
        for level in range(depth):
            carry, counter[level] = counter[level] & carry, counter[level] ^ carry
        over |= carry
        if plane % 8 == 7:
            over |= _exceeds(counter, radius)
            alive = over != full
            if not alive.all():
                q_of, w_of, over = q_of[alive], w_of[alive], over[alive]
                counter = [c[alive] for c in counter]
        if not len(q_of):
            break
    cell, lane = np.nonzero(np.unpackbits((~over).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little"))
    return q_of[cell], w_of[cell] * 64 + lane


def _exceeds(counter: list[np.ndarray], radius: int) -> np.ndarray:
    """Lanes whose counter is above the radius, by comparing from the highest bit down."""
    more, same = np.zeros_like(counter[0]), ~np.zeros_like(counter[0])
    for level in range(len(counter) - 1, -1, -1):
        if radius >> level & 1:
            same = same & counter[level]
        else:
            more, same = more | (same & counter[level]), same & ~counter[level]
    return more


def local_links(fps: np.ndarray, radius: int = RADIUS) -> tuple[np.ndarray, np.ndarray]:
    """A star for each group that links within ``fps`` form: (member, centre), which loses no connection."""
    label = np.arange(len(fps))
    pairs = [within_radius(fps, fps[at : at + 256], radius) for at in range(0, len(fps), 256)]
    a = np.concatenate([p[0] + 256 * k for k, p in enumerate(pairs)])
    b = np.concatenate([p[1] for p in pairs])
    a, b = a[a != b], b[a != b]
    while len(a):
        low = label.copy()
        np.minimum.at(low, a, label[b])
        low = np.minimum(low, low[low])
        if (low == label).all():
            break
        label = low
    other = np.nonzero(label != np.arange(len(fps)))[0]
    return fps[other], fps[label[other]]


def _linker(radius: int):
    def link(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows (bucket, fp) sorted by bucket: whole buckets are gathered until a tile is full, and compared together.

        Comparing several small buckets at once costs little and finds true links only. No bucket is
        larger than two tiles, so memory is bounded.
        """
        held, held_n = [], 0

        def flush():
            fps = np.unique(np.concatenate(held)).view(np.uint64)
            a, b = local_links(fps, radius)
            return pa.record_batch([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], names=["a", "b"])

        last, run = None, []
        for batch in batches:
            key = batch.column("bucket").to_numpy(zero_copy_only=False)
            fp = batch.column("fp").to_numpy(zero_copy_only=False)
            if not len(key):
                continue
            cuts = np.flatnonzero(np.diff(key)) + 1
            starts, ends = np.concatenate(([0], cuts)), np.concatenate((cuts, [len(key)]))
            lone = (ends - starts == 1).tolist()
            for k, (s, e) in enumerate(zip(starts.tolist(), ends.tolist())):
                if key[s] == last:
                    run.append(fp[s:e])
                    continue
                if run and (len(run) > 1 or len(run[0]) > 1):
                    held += run
                    held_n += sum(map(len, run))
                    if held_n >= TILE:
                        yield flush()
                        held, held_n = [], 0
                # A lone row inside a batch can link to nothing in its bucket; at the batch's end the bucket may go on.
                run, last = ([], None) if lone[k] and e < len(key) else ([fp[s:e]], key[s])
        if run:
            held += run
        if held:
            yield flush()

    return link


def bucketed(nodes: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(bucket, fp): fingerprints that may be within the radius share a bucket.

    The 64 bits are cut into radius + 2 blocks; two fingerprints within the radius agree in at least two
    of them, so every pair of blocks gives a bucket key. Buckets over a tile are cut into tiles by a
    hash of the fingerprint and every pair of tiles becomes a bucket of its own.
    """
    blocks = radius + 2
    edges = [round(i * BITS / blocks) for i in range(blocks + 1)]

    def block(i: int):
        return F.shiftrightunsigned("fp", edges[i]).bitwiseAND(F.lit((1 << (edges[i + 1] - edges[i])) - 1))

    keys = [F.xxhash64(F.lit(i * blocks + j), block(i), block(j)) for i in range(blocks) for j in range(i + 1, blocks)]
    rows = nodes.select("fp", F.explode(F.array(*keys)).alias("bucket"))
    large = cut(rows.groupBy("bucket").agg(F.count("*").alias("n")).filter(F.col("n") > TILE))
    if large.isEmpty():
        return rows.select("bucket", "fp")
    tiled = rows.join(large, "bucket", "left").withColumn("tiles", F.coalesce(F.ceil(F.col("n") * 2 / TILE).cast("int"), F.lit(1)))
    tiled = tiled.withColumn("tile", F.pmod(F.xxhash64("fp", F.lit(7)), F.col("tiles")).cast("int"))
    tiled = tiled.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)))
    return tiled.select(F.when(F.col("tiles") == 1, F.col("bucket")).otherwise(F.xxhash64("bucket", F.least("tile", "other"), F.greatest("tile", "other"))).alias("bucket"), "fp")


def fingerprint_groups(nodes: DataFrame, radius: int = RADIUS) -> DataFrame:
    """``nodes(fp, id)``, one row per distinct fingerprint, with root: the fingerprint that stands for its group."""
    rows = bucketed(nodes, radius)
    links = rows.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_linker(radius), "a long, b long")
    roots = connected_components(links)
    return nodes.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))


def simhash_components(docs: DataFrame, radius: int = RADIUS) -> DataFrame:
    """One row per row of ``docs``: doc_id, fingerprint (16 hex digits), component_id.

    Fingerprints at ``radius`` or fewer differing bits are linked; component_id is the smallest doc_id
    reachable. Null and empty texts have fingerprint zero and are linked like any other. Rows that
    repeat a doc_id each get a row; null doc_ids take part, but name a component only if it has no
    other. An empty table gives an empty result; other columns are ignored.

    Equal fingerprints are reduced to one node before any comparison, so a group of copies of any size
    costs one row; between different fingerprints every bucket emits stars, never all pairs.
    """
    fps = cut(fingerprints(docs))
    nodes = cut(fps.groupBy("fp").agg(F.min("doc_id").alias("id")))
    groups = fingerprint_groups(nodes, radius)
    named = groups.groupBy("root").agg(F.min("id").alias("component_id"))
    by_fp = groups.select("fp", "root").join(named, "root").select(F.col("fp").alias("_fp"), "component_id")
    return fps.join(by_fp, F.col("fp") == F.col("_fp")).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def drop_near_duplicates(docs: DataFrame, radius: int = RADIUS) -> DataFrame:
    """The rows of ``docs`` that stand for their group: the smallest doc_id of each, with all columns."""
    keep = simhash_components(docs, radius).filter(F.col("doc_id").eqNullSafe(F.col("component_id"))).select("doc_id").distinct()
    return packed(docs).join(keep, F.col("row.doc_id").eqNullSafe(F.col("doc_id")), "left_semi").select("row.*")


def op1_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_components(table(spark, sf_dir, "documents").select("doc_id", "text"))
