"""Passages by words: the windows of 51 words of a text that a different text holds as well.

Words are hashed to 64 bits. Every window names the least hashed 16 words inside it as its anchor, as the windows of bytes do in
``suffix``; windows whose anchor occurs once are in no other text. The rest are dealt out by anchor, and their hashes are compared among
those of one anchor, so anchor and window, 128 bits together, decide.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from profilespark.llm.common import cut, forget, gathered, released, remove, scratch, small, stored, written
from profilespark.llm.suffix import anchors, repeat_filter

WORDS = 51
#: Words of a gram; a power of two, at most WORDS.
GRAM = 16
#: Bytes of text whose words are hashed at once, and words of a longer text whose anchors are found at once.
SEGMENT, PIECE = 1 << 18, 1 << 16
#: Occurrences of an anchor that meet in one task; the windows of more frequent ones are aggregated by Spark.
GROUP = 2048
#: Bytes of shared windows of frequent anchors that are sent to the tasks at most.
SENT_BYTES = 16 << 20
#: Windows compared at once.
HELD = 1 << 19
BYTES = np.random.default_rng(51).integers(0, 1 << 64, 256, np.uint64, endpoint=False)
SPACE = np.isin(np.arange(256), [0x20, *range(0x09, 0x0E)])
BYTE_BASE, WORD_BASE = 0x9FB21C651E98DF25, 0xD1342543DE82EF95


@functools.lru_cache(4)
def powers(base: int, size: int) -> tuple[np.ndarray, np.ndarray]:
    """The first ``size`` powers of an odd base modulo 2**64, and of its inverse."""
    out = []
    for b in (base, pow(base, -1, 1 << 64)):
        steps = np.full(size, b, np.uint64)
        steps[0] = 1
        out.append(np.cumprod(steps, dtype=np.uint64))
    return out[0], out[1]


def sums(values: np.ndarray, first: np.ndarray, stop: np.ndarray, base: int) -> np.ndarray:
    """A 64-bit hash of the values from each ``first`` to before ``stop``, from running sums of values times powers."""
    up, down = powers(base, 1 << max(16, len(values).bit_length()))
    prefix = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values * up[: len(values)], out=prefix[1:])
    h = (prefix[stop] - prefix[first]) * down[first]
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def word_hashes(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash, place of the first byte) of every word."""
    edges = np.diff(np.concatenate(([0], (~SPACE[x]).view(np.int8), [0])))
    first, stop = np.flatnonzero(edges == 1), np.flatnonzero(edges == -1)
    return sums(BYTES[x], first, stop, BYTE_BASE), first


def long_words(x: np.ndarray) -> np.ndarray:
    """The word hashes of a long text, in slices that end between words."""
    out, at = [], 0
    while at < len(x):
        end = at + SEGMENT
        while end < len(x) and not (gap := SPACE[x[end : end + SEGMENT]]).any():
            end += SEGMENT
        end = end + int(gap.argmax()) if end < len(x) else len(x)
        out.append(word_hashes(x[at:end])[0])
        at = end
    return np.concatenate(out)


def joined_words(batches: Iterator[pa.RecordBatch], words: int) -> Iterator[tuple[np.ndarray, np.ndarray, list[tuple[int, int]]]]:
    """Words of about SEGMENT bytes of texts: (hashes, ends, (uid, offset in words) of each). Equal texts of a task are taken once, texts that are too short are left out."""
    seen: set[int] = set()
    raws: list[bytes] = []
    uids: list[int] = []
    size = 0

    def take():
        h, first = word_hashes(np.frombuffer(b" ".join(raws), np.uint8))
        ends = np.searchsorted(first, np.cumsum([len(r) + 1 for r in raws]))
        out = h, ends, [(u, 0) for u in uids]
        raws.clear()
        uids.clear()
        return out

    for b in batches:
        for uid, text in zip(b.column("uid").to_pylist(), b.column("text").cast(pa.binary())):
            raw = text.as_buffer()
            if raw is None or raw.size < 2 * words - 1 or uid in seen:
                continue
            seen.add(uid)
            if raw.size > SEGMENT:
                h = long_words(np.frombuffer(raw, np.uint8))
                for at in range(0, len(h) - words + 1, PIECE):
                    piece = h[at : at + PIECE + words - 1]
                    yield piece, np.array([len(piece)]), [(uid, at)]
                continue
            raws.append(raw.to_pybytes())
            uids.append(uid)
            size += raw.size
            if size >= SEGMENT:
                yield take()
                size = 0
    if raws:
        yield take()


def _counts(words: int, gram: int):
    @released
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x, ends, _ in joined_words(batches, words):
            h, n = np.unique(anchors(x, ends, words, gram)[3], return_counts=True)
            yield pa.record_batch([pa.array(h.view(np.int64)), pa.array(n)], names=["hash", "n"])

    return run


def _runs(filter_of, bits: int, words: int, gram: int):
    """Rows (hash, uid, place, windows, task): windows with one anchor in the filter, from a place of a text on, as packed hashes."""

    @released
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bitmap, task = filter_of.value, TaskContext.get().partitionId()
        for x, ends, owners in joined_words(batches, words):
            first, last, text, h, _ = anchors(x, ends, words, gram)
            place = h & np.uint64((1 << bits) - 1)
            hit = (bitmap[(place >> np.uint64(3)).astype(np.int64)] >> (place & np.uint64(7)).astype(np.uint8)) & 1 == 1
            if not hit.any():
                continue
            first, last, text, h = first[hit], last[hit], text[hit], h[hit]
            starts = np.arange(len(x) - words + 1)
            w = sums(x, starts, starts + words, WORD_BASE)
            uid, at = (np.array(v, np.int64) for v in zip(*owners))
            packed = [w[s : e + 1].tobytes() for s, e in zip(first.tolist(), last.tolist())]
            begin = np.concatenate(([0], ends[:-1]))
            yield pa.record_batch([pa.array(h.view(np.int64)), pa.array(uid[text]), pa.array(first - begin[text] + at[text]), pa.array(packed, pa.binary()), pa.array(np.full(len(h), task))], names=["hash", "uid", "place", "windows", "task"])

    return run


def shared_windows(h: np.ndarray, w: np.ndarray, uid: np.ndarray) -> np.ndarray:
    """Which windows (anchor, hash, text) stand in two texts or more."""
    order = np.argsort(w, kind="stable")
    h, w, uid = h[order], w[order], uid[order]
    new = np.ones(len(w), bool)
    new[1:] = (w[1:] != w[:-1]) | (h[1:] != h[:-1])
    at = np.flatnonzero(new)
    several = np.minimum.reduceat(uid, at) != np.maximum.reduceat(uid, at)
    out = np.empty(len(w), bool)
    out[order] = np.repeat(several, np.diff(np.append(at, len(w))))
    return out


@released
def _meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of ``_runs`` sorted by hash, uid and place: the number of shared windows by text. Rows of one hash are compared together; a run that several tasks sent counts once."""
    held: list[pa.RecordBatch] = []
    size = 0

    def work(b: pa.Table) -> pa.RecordBatch:
        h, uid, place = (b.column(c).to_numpy() for c in ("hash", "uid", "place"))
        new = np.ones(len(h), bool)
        new[1:] = (h[1:] != h[:-1]) | (uid[1:] != uid[:-1]) | (place[1:] != place[:-1])
        runs = b.column("windows").filter(pa.array(new)).to_pylist()
        each = np.array([len(r) // 8 for r in runs])
        w, texts = np.frombuffer(b"".join(runs), np.uint64), np.repeat(uid[new], each)
        found, n = np.unique(texts[shared_windows(np.repeat(h[new], each), w, texts)], return_counts=True)
        return pa.record_batch([pa.array(found, pa.int64()), pa.array(n, pa.int64())], names=["uid", "n"])

    for b in batches:
        if not b.num_rows:
            continue
        held.append(b)
        size += b.column("windows").nbytes // 8
        if size >= HELD:
            whole = pa.Table.from_batches(held)
            h = whole.column("hash").to_numpy()
            done = int(np.flatnonzero(h != h[-1])[-1]) + 1 if h[0] != h[-1] else 0
            if done:
                yield work(whole.slice(0, done))
                held = whole.slice(done).to_batches()
                size = sum(len(r) for r in whole.slice(done).column("windows").to_pylist()) // 8
    if held:
        yield work(pa.Table.from_batches(held))


def _flat(b: pa.RecordBatch) -> tuple[np.ndarray, ...]:
    """(hash, window, uid, place) of every window of rows of ``_runs``, and the row it comes from."""
    runs = b.column("windows").to_pylist()
    each = np.array([len(r) // 8 for r in runs], np.int64)
    row = np.repeat(np.arange(len(runs)), each)
    h, uid, place = (b.column(c).to_numpy()[row] for c in ("hash", "uid", "place"))
    return h, np.frombuffer(b"".join(runs), np.int64), uid, place + np.arange(len(row)) - np.repeat(np.cumsum(each) - each, each), row


def _extremes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of ``_runs``: the least and the greatest text of each window, by batch."""
    for b in batches:
        h, w, uid, _, _ = _flat(b)
        order = np.lexsort((w, h))
        h, w, uid = h[order], w[order], uid[order]
        at = np.flatnonzero(np.concatenate((np.ones(min(1, len(w)), bool), (h[1:] != h[:-1]) | (w[1:] != w[:-1]))))
        if len(at):
            yield pa.record_batch([pa.array(h[at]), pa.array(w[at]), pa.array(np.minimum.reduceat(uid, at)), pa.array(np.maximum.reduceat(uid, at))], names=["hash", "w", "a", "b"])


def _marked(shared_of):
    """Rows of ``_runs``: how many windows are among the shared ones, which come sorted by window, by text and by the task that sent it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, windows = shared_of.value
        for b in batches:
            h, w, _, _, row = _flat(b)
            at = np.minimum(np.searchsorted(windows, w), len(windows) - 1)
            hit = row[(windows[at] == w) & (hashes[at] == h)]
            texts, n = np.unique(np.stack([b.column("uid").to_numpy()[hit], b.column("task").to_numpy()[hit]]), axis=1, return_counts=True)
            yield pa.record_batch([pa.array(texts[0]), pa.array(texts[1]), pa.array(n, pa.int64())], names=["uid", "task", "n"])

    return run


def _single(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of ``_runs``, one for each window."""
    for b in batches:
        h, w, uid, place, _ = _flat(b)
        yield pa.record_batch([pa.array(h), pa.array(w), pa.array(uid), pa.array(place)], names=["hash", "w", "uid", "place"])


def frequent_passages(runs: DataFrame) -> DataFrame:
    """What ``_meet`` returns, for anchors of any number of occurrences: least and greatest texts are aggregated by window. The shared
    windows of frequent anchors are few and are sent to the tasks; should they be many, they are joined."""
    spark = runs.sparkSession
    several = runs.mapInArrow(_extremes, "hash long, w long, a long, b long").groupBy("hash", "w").agg(F.min("a").alias("a"), F.max("b").alias("b"))
    several, n = gathered(several.filter("a <> b").select("hash", "w"))
    if n * 16 > SENT_BYTES:
        found = runs.mapInArrow(_single, "hash long, w long, uid long, place long").join(several.hint("merge"), ["hash", "w"])
        return found.select("uid", "place").distinct().groupBy("uid").agg(F.count("*").alias("n"))
    if not n:
        return spark.createDataFrame([], "uid long, n long")
    pairs = several.toArrow()
    h, w = (pairs.column(c).to_numpy() for c in ("hash", "w"))
    order = np.argsort(w)
    found = runs.mapInArrow(_marked(spark.sparkContext.broadcast((h[order], w[order]))), "uid long, task long, n long")
    # Tasks that hold copies of a text send the same runs.
    return found.groupBy("uid", "task").agg(F.sum("n").alias("n")).groupBy("uid").agg(F.max("n").alias("n"))


def shared_passages(texts: DataFrame, words: int = WORDS, gram: int = GRAM) -> DataFrame:
    """(uid, n_passages) of the texts in ``texts(uid, text)`` that hold a passage of ``words`` words that a different text (another uid) holds too, with the
    number of places at which such a passage starts. Words are what stands between ASCII white space; which white space that is does not matter."""
    spark = texts.sparkSession
    counts = texts.mapInArrow(_counts(words, gram), "hash long, n long").groupBy("hash").agg(F.sum("n").alias("n")).filter("n > 1")
    counts = cut(counts)
    bitmap, bits = repeat_filter(counts)
    shared = spark.sparkContext.broadcast(bitmap)
    path = scratch(spark, "passages")
    runs = stored(texts.mapInArrow(_runs(shared, bits, words, gram), "hash long, uid long, place long, windows binary, task long"), path)
    frequent, n_frequent = gathered(counts.filter(F.col("n") > GROUP).select("hash"))
    usual = runs
    if n_frequent:
        usual = runs.join(small(frequent, n_frequent, 16), "hash", "left_anti")
    found = usual.repartition("hash").sortWithinPartitions("hash", "uid", "place").mapInArrow(_meet, "uid long, n long")
    if n_frequent:
        found = found.unionByName(frequent_passages(runs.join(small(frequent, n_frequent, 16), "hash")))
    out = written(found.groupBy("uid").agg(F.sum("n").alias("n_passages")), "shared")
    remove(spark, path)
    forget(spark)
    return out
