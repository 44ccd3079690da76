"""Removal of byte strings that occur more than once, by suffix sorting with difference covers.

Suffixes are compared only where that can matter. Every window of ``length`` bytes names the least
hashed gram inside it as its anchor, a choice that depends on the window's bytes alone; so equal windows have
anchors of equal hash at the same offset, and windows whose anchor's hash is unique in the corpus cannot repeat.
What is left - the contexts around repeated anchors - is dealt out by anchor hash, and every task sorts the suffixes
of its contexts with the difference-cover algorithm and compares the prefixes of neighbours.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from profilespark.llm.common import cut, released, small, table, written

LENGTH = 400
#: Bytes of a gram; a power of two, at most LENGTH.
GRAM = 64
#: Bytes of text whose anchors are found at once, so few that the arrays stay in a core's cache; longer texts are taken in segments.
SEGMENT = 1 << 18
#: Bytes of contexts sorted at once, and of one anchor's contexts; beyond the latter windows are counted by digest.
SORT_BYTES, GROUP_BYTES = 1 << 19, 1 << 18
#: Bytes of contexts that a task holds to send equal ones once.
HELD_BYTES = 1 << 23
#: Windows of a stretch, level by level, when an anchor's contexts are too many to be sorted together.
WIDTHS = (32, 1)
#: Bits of the filter of repeated hashes at most (32 MB); more repeats only make it less selective.
FILTER_BITS, PAGE_BITS = 28, 16
BASE = np.uint64(0x9E3779B97F4A7C15)
LOW = np.uint64(0xFFFFFF)
#: Value sizes in packed triples; SORT_BYTES + GROUP_BYTES stays below.
PACK = 21


def gram_hashes(x: np.ndarray, gram: int) -> np.ndarray:
    """A 64-bit hash of the ``gram`` bytes at every place, by doubling."""
    h, power, size = x.astype(np.uint64) + np.uint64(1), BASE, 1
    while size < gram:
        h = h[:-size] * power + h[size:]
        with np.errstate(over="ignore"):
            power = power * power
        size *= 2
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    return h


def window_minima(key: np.ndarray, width: int) -> np.ndarray:
    """The least of every ``width`` neighbours: running minima from block borders, forwards and backwards."""
    n = len(key)
    padded = np.full(-(-n // width) * width, np.uint64(0xFFFFFFFFFFFFFFFF))
    padded[:n] = key
    grid = padded.reshape(-1, width)
    forward = np.minimum.accumulate(grid, axis=1).ravel()
    backward = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(backward[: n - width + 1], forward[width - 1 : n])


def anchors(x: np.ndarray, ends: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """Runs of windows with one anchor in the joined texts ``x`` (text k ends at ``ends[k]``): first and last window, text, hash, and the anchor's place."""
    if len(x) < length:
        return (np.zeros(0, np.int64),) * 3 + (np.zeros(0, np.uint64), np.zeros(0, np.int64))
    h = gram_hashes(x, gram)
    at = window_minima((h & ~LOW) | np.arange(len(h), dtype=np.uint64), length - gram + 1) & LOW
    starts = np.arange(len(at))
    text = np.searchsorted(ends, starts, side="right")
    inside = starts + length <= ends[text]
    new = np.ones(len(at), bool)
    new[1:] = (at[1:] != at[:-1]) | (text[1:] != text[:-1])
    first = np.flatnonzero(new & inside)
    stop = np.flatnonzero(new | ~inside)
    last = np.append(stop, len(at))[np.searchsorted(stop, first, side="right")] - 1
    place = at[first].astype(np.int64)
    return first, last, text[first], h[place], place


def joined_texts(batches: Iterator[pa.RecordBatch], length: int) -> Iterator[tuple[np.ndarray, np.ndarray, list[tuple[int | None, int, int]]]]:
    """Texts joined to arrays of about SEGMENT bytes: (bytes, ends, (doc_id, uid, offset) of each). Short texts have no window and are left out."""
    parts, owners, size = [], [], 0

    def take():
        out = np.concatenate(parts), np.cumsum([len(p) for p in parts]), list(owners)
        parts.clear()
        owners.clear()
        return out

    for b in batches:
        for doc_id, uid, text in zip(b.column("doc_id").to_pylist(), b.column("uid").to_pylist(), b.column("text").cast(pa.binary())):
            raw = text.as_buffer()
            if raw is None or raw.size < length:
                continue
            x = np.frombuffer(raw, np.uint8)
            for at in range(0, len(x) - length + 1, SEGMENT):
                piece = x[at : at + SEGMENT + length - 1]
                parts.append(piece)
                owners.append((doc_id, uid, at))
                size += len(piece)
                if size >= SEGMENT:
                    yield take()
                    size = 0
    if parts:
        yield take()


def suffix_array(x: np.ndarray) -> np.ndarray:
    """The order of the suffixes of ``x`` (values from 1, below 2**PACK), by difference covers modulo three.

    Triples at places 1 and 2 modulo 3 are sorted and named; if names repeat, the suffixes of the string of
    names are sorted in the same way. Places 0 modulo 3 are sorted by their first value and the rank after it, and merged by
    counting, for each of them, the sampled suffixes that come before.
    """
    n = len(x)
    if n < 3:
        return np.array(sorted(range(n), key=lambda i: x[i:].tolist()), np.int64)
    v = np.concatenate([x.astype(np.int64), np.zeros(3, np.int64)])
    # A place past the end keeps the sample's first half apart from its second when n is 1 modulo 3.
    one, two, zero = np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3), np.arange(0, n, 3)
    sample = np.concatenate([one, two])
    triple = (v[sample] << 2 * PACK) | (v[sample + 1] << PACK) | v[np.minimum(sample + 2, n + 2)]
    order = np.argsort(triple)
    changes = np.ones(len(order), np.int64)
    changes[1:] = np.diff(triple[order]) != 0
    name = np.empty(len(order), np.int64)
    name[order] = np.cumsum(changes)
    if name.max() < len(sample):
        order = suffix_array(name)
    rank = np.zeros(n + 3, np.int64)
    rank[sample[order]] = np.arange(1, len(sample) + 1)
    sampled = sample[order]
    rest = zero[np.argsort((v[zero] << PACK) | rank[zero + 1])]
    ones, twos = sampled[sampled % 3 == 1], sampled[sampled % 3 == 2]
    before = np.searchsorted((v[ones] << PACK) | rank[ones + 1], (v[rest] << PACK) | rank[rest + 1])
    before += np.searchsorted((v[twos] << 2 * PACK) | (v[twos + 1] << PACK) | rank[twos + 2], (v[rest] << 2 * PACK) | (v[rest + 1] << PACK) | rank[rest + 2])
    out = np.full(len(rest) + len(sampled), -1, np.int64)
    out[before + np.arange(len(rest))] = rest
    out[out < 0] = sampled
    return out[out < n]


def repeated_windows(contexts: list[bytes], length: int) -> list[np.ndarray]:
    """Of each context, which windows occur again in any of them: compares neighbours in the order of suffixes.

    Contexts are joined with separators of their own. Neighbours that agree on a hash of their first ``length``
    bytes are compared by the bytes themselves, run by run of places at equal distance.
    """
    sizes = np.array([len(c) for c in contexts])
    starts = np.concatenate(([0], np.cumsum(sizes + 1)))
    x = np.empty(starts[-1], np.int64)
    for k, c in enumerate(contexts):
        x[starts[k] : starts[k] + len(c)] = np.frombuffer(c, np.uint8)
        x[starts[k] + len(c)] = 256 + k
    raw = (x & 0xFF).astype(np.uint8).tobytes()
    order = suffix_array(x + 1)
    left = np.repeat(starts[:-1] + sizes, sizes + 1) - np.arange(len(x))
    hashed = np.zeros(len(x), np.uint64)
    full = 1 << (length.bit_length() - 1)
    h = gram_hashes((x & 0xFF).astype(np.uint8), full)
    reach = np.arange(max(0, len(x) - length + 1))
    with np.errstate(over="ignore"):
        hashed[reach] = h[reach] * np.uint64(0xC2B2AE3D27D4EB4F) + h[reach + length - full]
    a, b = order[:-1], order[1:]
    same = (left[a] >= length) & (left[b] >= length) & (hashed[a] == hashed[b])
    a, b = a[same], b[same]
    by_place = np.argsort(a)
    a, b = a[by_place], b[by_place]
    marks = np.zeros(len(x), bool)
    if len(a):
        breaks = np.flatnonzero((np.diff(a) != 1) | (np.diff(b) != 1)) + 1
        for s, e in zip(np.concatenate(([0], breaks)).tolist(), np.concatenate((breaks, [len(a)])).tolist()):
            i, j, run = int(a[s]), int(b[s]), e - s
            if raw[i : i + run + length - 1] == raw[j : j + run + length - 1]:
                marks[i : i + run] = marks[j : j + run] = True
            else:
                for k in range(run):
                    if raw[i + k : i + k + length] == raw[j + k : j + k + length]:
                        marks[i + k] = marks[j + k] = True
    return [marks[starts[k] : starts[k] + max(0, sizes[k] - length + 1)] for k in range(len(contexts))]


def ranges(marks: np.ndarray) -> np.ndarray:
    """Flat (start, stop) pairs of the set stretches."""
    return np.flatnonzero(np.diff(np.concatenate(([0], marks.astype(np.int8), [0])))).astype(np.int64)


def same(a: bytes, b: bytes) -> None:
    """Contexts of one digest are compared by bytes wherever they meet. Should they ever differ, the job stops and gives no wrong rows."""
    if a != b:
        raise ValueError("two different contexts have one 128-bit digest")


def _hash_counts(length: int, gram: int):
    @released
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x, ends, _ in joined_texts(batches, length):
            h, n = np.unique(anchors(x, ends, length, gram)[3], return_counts=True)
            yield pa.record_batch([pa.array(h.view(np.int64)), pa.array(n)], names=["hash", "n"])

    return run


def repeat_filter(counts: DataFrame) -> tuple[np.ndarray, int]:
    """A bit for every repeated hash, in a filter of bounded size that is put together from pages."""
    repeated = cut(counts.groupBy("hash").agg(F.sum("n").alias("n")).filter("n > 1").select("hash"))
    bits = min(FILTER_BITS, max(PAGE_BITS, int(repeated.count() * 32).bit_length()))

    def page(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, bitmap = None, None
        for b in batches:
            places = b.column("place").to_numpy()
            for number in np.unique(places >> PAGE_BITS):
                if number != last:
                    if last is not None:
                        yield pa.record_batch([pa.array([last]), pa.array([np.packbits(bitmap, bitorder="little").tobytes()])], names=["page", "bits"])
                    last, bitmap = int(number), np.zeros(1 << PAGE_BITS, bool)
                bitmap[places[places >> PAGE_BITS == number] & ((1 << PAGE_BITS) - 1)] = True
        if last is not None:
            yield pa.record_batch([pa.array([last]), pa.array([np.packbits(bitmap, bitorder="little").tobytes()])], names=["page", "bits"])

    places = repeated.select(F.col("hash").bitwiseAND(F.lit((1 << bits) - 1)).alias("place")).withColumn("page", F.shiftright("place", PAGE_BITS))
    pages = places.repartition("page").sortWithinPartitions("place").select("place").mapInArrow(page, "page long, bits binary")
    out = np.zeros(1 << (bits - 3), np.uint8)
    for row in pages.toLocalIterator():
        at = row.page << (PAGE_BITS - 3)
        out[at : at + (1 << (PAGE_BITS - 3))] |= np.frombuffer(row.bits, np.uint8)
    return out, bits


def _contexts(filter_of, bits: int, length: int, gram: int):
    """Rows of two kinds: contexts around anchors in the filter (equal ones of a task once, as far as it holds them), with the
    anchor's offset in place of a doc_id; and the places they stand at."""
    names = ["hash", "digest", "n", "context", "doc_id", "uid", "places"]

    @released
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bitmap = filter_of.value
        seen: dict[bytes, list] = {}
        member: dict[tuple, list[int]] = {}
        size = 0

        def take() -> Iterator[pa.RecordBatch]:
            if seen:
                yield pa.record_batch(
                    [pa.array([v[0] for v in seen.values()]), pa.array(list(seen)), pa.array([v[2] for v in seen.values()], pa.int64()), pa.array([v[1] for v in seen.values()], pa.binary())]
                    + [pa.array([v[3] for v in seen.values()], pa.int64()), pa.nulls(len(seen), pa.int64()), pa.nulls(len(seen), pa.binary())],
                    names=names,
                )
                keys = list(member)
                yield pa.record_batch(
                    [pa.nulls(len(keys), pa.int64()), pa.array([k[2] for k in keys]), pa.nulls(len(keys), pa.int64()), pa.nulls(len(keys), pa.binary())]
                    + [pa.array([k[i] for k in keys], pa.int64()) for i in (0, 1)]
                    + [pa.array([np.array(v, np.int64).tobytes() for v in member.values()])],
                    names=names,
                )
            seen.clear()
            member.clear()

        for x, ends, owners in joined_texts(batches, length):
            first, last, text, h, anchor = anchors(x, ends, length, gram)
            place = h & np.uint64((1 << bits) - 1)
            hit = (bitmap[(place >> np.uint64(3)).astype(np.int64)] >> (place & np.uint64(7)).astype(np.uint8)) & 1 == 1
            first, last, text, h, anchor = first[hit], last[hit], text[hit], h[hit].view(np.int64), anchor[hit] - first[hit]
            raw = x.tobytes()
            starts = np.concatenate(([0], ends[:-1]))
            for s, e, t, a, o in zip(first.tolist(), last.tolist(), text.tolist(), h.tolist(), anchor.tolist()):
                context = raw[s : e + length]
                digest = xxhash.xxh3_128_digest(context)
                found = seen.get(digest)
                if found is None:
                    seen[digest] = [a, context, 1, o]
                    size += len(context)
                else:
                    same(found[1], context)
                    found[2] += 1
                doc_id, uid, at = owners[t]
                member.setdefault((doc_id, uid, digest), []).append(s - int(starts[t]) + at)
            if size >= HELD_BYTES or len(member) >= 1 << 16:
                yield from take()
                size = 0
        yield from take()

    return run


def _sorter(length: int):
    @released
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows (hash, digest, n, context) sorted by hash and digest: contexts of one hash stay together until they are sorted."""
        held: list[tuple[bytes, int, bytes]] = []
        group: list[tuple[bytes, int, bytes]] = []
        done: list[tuple[bytes, bytes]] = []
        size, last = 0, None

        def close() -> None:
            nonlocal size
            if len(group) > 1:
                held.extend(group)
                size += sum(len(c) for _, _, c in group)
            elif group and group[0][1] > 1:
                done.append((group[0][0], np.array([0, len(group[0][2]) - length + 1], np.int64).tobytes()))
            group.clear()

        def work() -> pa.RecordBatch:
            nonlocal size
            if held:
                for (digest, n, context), marks in zip(held, repeated_windows([c for _, _, c in held], length)):
                    found = np.array([0, len(context) - length + 1], np.int64) if n > 1 else ranges(marks)
                    if len(found):
                        done.append((digest, found.tobytes()))
            out = pa.record_batch([pa.array([d for d, _ in done], pa.binary()), pa.array([r for _, r in done], pa.binary())], names=["digest", "ranges"])
            held.clear()
            done.clear()
            size = 0
            return out

        for b in batches:
            for h, digest, n, context in zip(*(b.column(c).to_pylist() for c in ("hash", "digest", "n", "context"))):
                if h != last:
                    close()
                    last = h
                    if size >= SORT_BYTES or len(done) >= 10_000:
                        yield work()
                if group and group[-1][0] == digest:
                    same(group[-1][2], context)
                    group[-1] = (digest, group[-1][1] + n, context)
                else:
                    group.append((digest, n, context))
        close()
        yield work()

    return run


def _split(length: int, width: int):
    """Contexts cut into stretches of ``width`` windows, keyed by a hash of the bytes that all windows of a stretch share.

    Equal windows of contexts with one anchor have equal offsets from it, so they fall into the same stretch, counted from the
    anchor, whose offset comes with the context. The key covers the bytes that every window of the whole stretch
    holds, which a context has even where it ends inside the stretch.
    """
    names = ["key", "part", "n", "context", "digest", "at"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            seen: dict[bytes, list] = {}
            links: list[tuple[bytes, bytes, int]] = []
            for digest, n, offset, context in zip(*(b.column(c).to_pylist() for c in ("digest", "n", "anchor", "context"))):
                windows = len(context) - length + 1
                for s, e, whole in _stretches(windows, offset, width):
                    part = context[s : e + length - 1]
                    key = xxhash.xxh3_64_intdigest(context[whole + width - 1 : whole + length]) >> 1
                    name = xxhash.xxh3_128_digest(part + key.to_bytes(8, "little"))
                    found = seen.setdefault(name, [key, part, 0, offset - s])
                    same(found[1], part)
                    found[2] += n
                    links.append((name, digest, s))
            yield pa.record_batch(
                [pa.array([v[0] for v in seen.values()], pa.int64()), pa.array(list(seen), pa.binary()), pa.array([v[2] for v in seen.values()], pa.int64()), pa.array([v[1] for v in seen.values()], pa.binary())]
                + [pa.nulls(len(seen), pa.binary()), pa.array([v[3] for v in seen.values()], pa.int64())],
                names=names,
            )
            yield pa.record_batch(
                [pa.nulls(len(links), pa.int64()), pa.array([v[0] for v in links], pa.binary()), pa.nulls(len(links), pa.int64()), pa.nulls(len(links), pa.binary())]
                + [pa.array([v[1] for v in links], pa.binary()), pa.array([v[2] for v in links], pa.int64())],
                names=names,
            )

    return run


def _stretches(windows: int, anchor: int, width: int) -> Iterator[tuple[int, int, int]]:
    """(from, to, whole) of the stretches: windows from ``from`` to before ``to``, of the ``width`` windows from ``whole`` on that the
    stretch would hold if the context did not end. Borders stand where the distance to the anchor is a multiple of ``width``."""
    s = 0
    while s < windows:
        end = anchor - (anchor - s) // width * width + 1
        yield s, min(windows, end), end - width
        s = end


def _shift(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        moved = [(np.frombuffer(r, np.int64) + at).tobytes() for r, at in zip(b.column("ranges").to_pylist(), b.column("at").to_pylist())]
        yield pa.record_batch([b.column("digest"), pa.array(moved, pa.binary())], names=["digest", "ranges"])


def solve(contexts: DataFrame, length: int, widths: tuple[int, ...] = WIDTHS) -> DataFrame:
    """(digest, ranges) of the repeated windows of ``contexts(hash, digest, n, anchor, context)``; a digest may have several rows.

    Hashes whose different contexts exceed GROUP_BYTES are not gathered: their contexts are cut into shorter
    stretches that share more bytes, and those are solved in the same way. At width 1 a group holds equal
    windows only, which are counted as they stream by, so no group is too large.
    """
    cols = ("hash", "digest", "n", "context")
    order = lambda d: d.select(*cols).repartition("hash").sortWithinPartitions("hash", "digest").mapInArrow(_sorter(length), "digest binary, ranges binary")
    if not widths:
        return order(contexts)
    per_context = contexts.select("hash", "digest", F.octet_length("context").alias("size")).distinct()
    large = cut(per_context.groupBy("hash").agg(F.sum("size").alias("size")).filter(F.col("size") > GROUP_BYTES).select("hash"))
    n_large = large.count()
    if not n_large:
        return order(contexts)
    usual = order(contexts.join(small(large, n_large, 16), "hash", "left_anti"))
    split = contexts.join(small(large, n_large, 16), "hash").mapInArrow(_split(length, widths[0]), "key long, part binary, n long, context binary, digest binary, at long")
    split = written(split, "stretches")
    parts = split.filter("context is not null").select(F.col("key").alias("hash"), F.col("part").alias("digest"), "n", F.col("at").alias("anchor"), "context")
    links = split.filter("context is null").select("part", "digest", "at").distinct()
    found = solve(parts, length, widths[1:]).withColumnRenamed("digest", "part")
    return usual.unionByName(links.join(found, "part").mapInArrow(_shift, "digest binary, ranges binary"))


def repeated_spans(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, passages: DataFrame | None = None) -> DataFrame:
    """(doc_id, uid, starts, n_passages): the places in each text at which a repeated string of ``length`` bytes starts, as packed (from, to) pairs, and n_passages
    of ``passages(uid, n_passages)``, else null.

    ``docs`` has doc_id, uid and text; rows with equal doc_id and uid have equal texts.
    """
    spark = docs.sparkSession
    bitmap, bits = repeat_filter(docs.mapInArrow(_hash_counts(length, gram), "hash long, n long"))
    shared = spark.sparkContext.broadcast(bitmap)
    rows = written(docs.mapInArrow(_contexts(shared, bits, length, gram), "hash long, digest binary, n long, context binary, doc_id long, uid long, places binary"), "contexts")
    contexts = rows.filter("context is not null").select("hash", "digest", "n", F.col("doc_id").alias("anchor"), "context")
    found = solve(contexts, length)
    members = rows.filter("context is null").select("digest", "doc_id", "uid", "places")

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for places, found_ranges in zip(b.column("places").to_pylist(), b.column("ranges").to_pylist()):
                out.append((np.frombuffer(places, np.int64)[:, None] + np.frombuffer(found_ranges, np.int64)[None, :]).tobytes())
            yield pa.record_batch([b.column("doc_id"), b.column("uid"), pa.array(out, pa.binary())], names=["doc_id", "uid", "starts"])

    placed = members.join(found, "digest").mapInArrow(place, "doc_id long, uid long, starts binary")
    counted = spark.createDataFrame([], "doc_id long, uid long, n_passages long") if passages is None else docs.select("doc_id", "uid").join(passages, "uid")
    placed = placed.unionByName(counted.select("doc_id", "uid", "n_passages"), allowMissingColumns=True)
    return placed.groupBy("doc_id", "uid").agg(F.collect_list("starts").alias("starts"), F.max("n_passages").alias("n_passages"))


def removed_bytes(n: int, starts: list[bytes], length: int) -> np.ndarray:
    """Sorted, disjoint, non-touching (from, to) rows of the bytes covered by strings that start in ``starts``."""
    pairs = np.concatenate([np.frombuffer(s, np.int64) for s in starts]).reshape(-1, 2).copy() if starts else np.zeros((0, 2), np.int64)
    if not len(pairs):
        return pairs
    pairs[:, 1] += length - 1
    pairs = pairs[np.argsort(pairs[:, 0], kind="stable")]
    reach = np.maximum.accumulate(pairs[:, 1])
    new = np.ones(len(pairs), bool)
    new[1:] = pairs[1:, 0] > reach[:-1]
    firsts = np.flatnonzero(new)
    return np.stack([pairs[firsts, 0], reach[np.append(firsts[1:] - 1, len(pairs) - 1)]], axis=1)


def keyed(docs: DataFrame) -> DataFrame:
    """(doc_id, text, uid) of every row; null texts are empty, and uid is a hash of the text."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return rows.withColumn("uid", F.xxhash64("text"))


def remove_repeats(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, text: bool = True, passages: DataFrame | None = None) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_bytes, n_removed, n_spans, kept_sha256, spans, what remains as ``kept`` if ``text``, and n_passages of
    ``passages(uid, n_passages)`` (0 without) if that is given; it changes nothing that is removed.

    Every byte covered by a string of ``length`` bytes that also starts elsewhere (any row, the same row
    included) goes; strings are judged on the input. Null counts as empty; shorter texts lose nothing. Rows that
    repeat are copies of each other. Texts are bytes, so what is left may be cut inside a character. Any length of text, any
    repetition (one byte a million times) and empty tables are fine; other columns are ignored.
    """
    rows = keyed(docs)
    spans = repeated_spans(rows, length, gram, passages).withColumnsRenamed({"doc_id": "_id", "uid": "_uid"})
    # The spans grow with the input, so they are never broadcast by hint; texts are shuffled once.
    joined = rows.join(spans.hint("merge"), F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("uid") == F.col("_uid")), "left").select("doc_id", "text", "starts", F.coalesce("n_passages", F.lit(0)).cast("long").alias("n_passages"))

    @released
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: dict[str, list] = {k: [] for k in ("n_bytes", "n_removed", "n_spans", "kept_sha256", "spans", "kept")}
            for raw, starts in zip(b.column("text").cast(pa.binary()).to_pylist(), b.column("starts").to_pylist()):
                gone = removed_bytes(len(raw), starts or [], length)
                at, kept = 0, []
                for s, e in gone.tolist():
                    kept.append(raw[at:s])
                    at = e
                kept = b"".join([*kept, raw[at:]])
                for k, v in zip(out, (len(raw), len(raw) - len(kept), len(gone), hashlib.sha256(kept).hexdigest(), gone.ravel().tolist(), kept)):
                    out[k].append(v)
            types = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.list_(pa.int64()), pa.binary())
            names = list(out) if text else list(out)[:-1]
            yield pa.record_batch([b.column("doc_id"), *(pa.array(out[k], t) for k, t in zip(names, types)), b.column("n_passages")], names=["doc_id", *names, "n_passages"])

    found = joined.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<long>" + ", kept binary" * text + ", n_passages long")
    return found if passages is not None else found.drop("n_passages")


def op9_suffix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The removal of 400-byte strings; and beside it, in n_passages, the passages of over 50 words that different texts hold, many of which are shorter."""
    from profilespark.llm.passages import shared_passages

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return remove_repeats(docs, text=False, passages=shared_passages(keyed(docs).select("uid", "text"))).drop("spans")
