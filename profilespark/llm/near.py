"""Near-duplicate removal at a given similarity of word shingles, verified on the shingles themselves."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from profilespark.llm.common import cut, forget, gathered, packed, released, remove, scratch, slices, small, small_batches, stored, written
from profilespark.llm.components import connected_components
from profilespark.llm.simhash import SEED, fingerprint, fingerprint_groups, spans, within_radius

WIDTH = 5
#: Least Jaccard similarity of two near copies, in hundredths.
SIMILARITY = 80
#: Least hashes to a band, and bands. Sets at Jaccard 0.8 share no band with probability (1 - 0.8^6)^60 = 1.2e-8.
ROWS, BANDS = 6, 60
#: A fingerprint has a bit for each least hash, in words of 64 bits. Two sets' bits differ with half the probability that their least hashes do.
FP_WORDS = -(-ROWS * BANDS // 64)
#: Fingerprints of sets at Jaccard 0.8 differ in 36 of 360 bits on average (deviation 5.7); above this (6 deviations) no pair is checked.
RADIUS = 70
#: Nodes of a bucket that are compared in one cell, at most about so many on either side.
TILE = 4096
#: Pairs up to which a cell is compared directly; above, bit-sliced.
DIRECT = 1 << 13
#: Shingles times hash functions held at once.
CELLS = 1 << 17

_rng = np.random.default_rng(5)
_TIMES, _PLUS = (_rng.integers(0, 1 << 64, ROWS * BANDS, np.uint64)[:, None] for _ in range(2))
_TIMES |= np.uint64(1)
_MIX = _rng.integers(0, 1 << 64, ROWS, np.uint64) | np.uint64(1)
_BAND = _rng.integers(0, 1 << 64, BANDS, np.uint64)


def shingles(text: bytes | None, width: int = WIDTH) -> np.ndarray:
    """The distinct shingle hashes of a text, ascending; none without words."""
    body, starts, ends = spans(text, width)
    return np.unique(np.fromiter((xxhash.xxh64_intdigest(body[s:e], SEED) for s, e in zip(starts.tolist(), ends.tolist())), np.uint64, len(starts)))


def node_of(own: np.ndarray) -> int:
    """A number for the whole set, so that equal sets are one node."""
    return np.uint64(xxhash.xxh3_64_intdigest(own.tobytes(), SEED)).view(np.int64).item()


def least_hashes(own: np.ndarray) -> np.ndarray:
    """The least hash of the set under each function; two sets agree in one with the probability of their Jaccard similarity."""
    low, step = np.full(ROWS * BANDS, ~np.uint64(0)), CELLS // (ROWS * BANDS)
    for at in range(0, len(own), step):
        np.minimum(low, (own[at : at + step] * _TIMES + _PLUS).min(axis=1), out=low)
    return low


def bands(low: np.ndarray) -> np.ndarray:
    """A key for each band of least hashes."""
    key = (low.reshape(BANDS, ROWS) * _MIX).sum(axis=1, dtype=np.uint64) + _BAND
    return ((key ^ (key >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)).view(np.int64)


def set_fingerprint(low: np.ndarray) -> bytes:
    """One bit of each least hash."""
    bits = ((low ^ (low >> np.uint64(32))) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(63)
    return np.packbits(bits.astype(np.uint8)).tobytes().ljust(8 * FP_WORDS, b"\0")


def _sketcher(width: int, radius: int | None):
    @released
    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            rows, sims = [], []
            for t in b.column("text").cast(pa.binary()):
                own = shingles(t.as_py(), width)
                low = least_hashes(own)
                rows.append((node_of(own), len(own), set_fingerprint(low), bands(low)))
                if radius is not None:
                    sims.append(fingerprint(t.as_py()))
            columns = [pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] + r[3].astype(np.int32).tobytes() for r in rows], pa.binary())]
            keys = np.concatenate([r[3] for r in rows]) if rows else np.zeros(0, np.int64)
            keys = pa.ListArray.from_arrays(pa.array(np.arange(len(rows) + 1, dtype=np.int32) * BANDS), pa.array(keys))
            sims = pa.nulls(len(rows), pa.int64()) if radius is None else pa.array(np.array(sims, np.uint64).view(np.int64))
            yield pa.record_batch([b.column("doc_id"), *columns, keys, sims], names=["doc_id", "node", "n", "fp", "bands", "sim"])

    return sketch


def _gatherer(width: int):
    @released
    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            for t in b.column("text").cast(pa.binary()):
                own = shingles(t.as_py(), width)
                yield pa.record_batch([pa.array([node_of(own)]), pa.array([own.view(np.int64)], pa.list_(pa.int64()))], names=["node", "own"])

    return gather


def distance(x: str, y: str):
    """Differing bits of two fingerprint columns, as arrays of words."""
    return sum(F.bit_count(F.col(x)[k].bitwiseXOR(F.col(y)[k])) for k in range(FP_WORDS))


def words_of(fp: str):
    """A binary fingerprint as an array of long words."""
    word = lambda k: F.conv(F.hex(F.substring(fp, 8 * k + 1, 8)), 16, -10).cast("long")
    return F.array(*[word(k) for k in range(FP_WORDS)])


def sets_of(nodes: DataFrame, n: int, base: DataFrame, ids: DataFrame, width: int) -> DataFrame:
    """(node, own) of the distinct ``nodes(node)``, ``n`` at most: their shingles, computed again from one text each."""
    wanted = nodes.join(ids, "node").select(F.col("id").alias("_id")).distinct()
    texts = base.join(small(wanted, n, 16), F.col("doc_id").eqNullSafe(F.col("_id")), "left_semi")
    found = texts.select("text").mapInArrow(_gatherer(width), "node long, own array<long>")
    return found.join(small(nodes, n, 16), "node", "left_semi").dropDuplicates(["node"])


def verified(pairs: DataFrame, base: DataFrame, ids: DataFrame, width: int, similarity: int) -> DataFrame:
    """The pairs (a, b) whose shingles have at least the similarity. Shingles are computed again, for the nodes of ``pairs`` alone."""
    pairs, n = gathered(pairs.distinct())
    wanted = pairs.select(F.col("a").alias("node")).union(pairs.select(F.col("b").alias("node"))).distinct()
    path = scratch(base.sparkSession, "sets")
    sets = stored(sets_of(wanted, 2 * n, base, ids, width), path)
    both = pairs.join(sets.select(F.col("node").alias("a"), F.col("own").alias("x")), "a").join(sets.select(F.col("node").alias("b"), F.col("own").alias("y")), "b")
    common = F.size(F.array_intersect("x", "y"))
    found = cut(both.filter(common * 100 >= (F.size("x") + F.size("y") - common) * similarity).select("a", "b"))
    remove(base.sparkSession, path)
    return found


def in_cells(open_: DataFrame, left: DataFrame) -> DataFrame:
    """Rows of buckets dealt to cells (bucket, tq, tb): each query of ``left`` meets each row of ``open_`` in one cell.

    A bucket of many rows is cut into tiles by a hash of the node, and every tile of queries meets every tile of rows, so a
    cell is of bounded size and a large bucket spreads over tasks.
    """
    rows = open_.groupBy("bucket").agg(F.count("*").alias("m"))
    tiles = left.groupBy("bucket").agg(F.count("*").alias("l")).join(rows, "bucket")
    tiles = tiles.select("bucket", F.ceil(F.col("l") / TILE).cast("int").alias("nq"), F.ceil(F.col("m") / TILE).cast("int").alias("nb"))
    dealt = lambda d, own, other, count, side: d.join(tiles, "bucket").select(
        "*", F.pmod(F.xxhash64("node", F.lit(3)), F.col(count)).cast("int").alias(own), F.explode(F.sequence(F.lit(0), F.col("nb" if count == "nq" else "nq") - 1)).alias(other), F.lit(side).alias("side")
    )
    return dealt(open_, "tb", "tq", "nb", 0).unionByName(dealt(left, "tq", "tb", "nq", 1)).drop("nq", "nb")


def _near_pairs(cell: dict[str, np.ndarray], similarity: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places of (query, row) of a cell that are of different groups, and near by size and fingerprint; some queries at a time.

    Pairs that share an earlier band are left to its bucket."""
    base = np.flatnonzero(cell["side"] == 0)
    fb, keys = cell["fp"][base], cell["keys"]
    queries = np.flatnonzero(cell["side"] == 1)
    some = len(queries) if len(queries) * len(base) <= DIRECT else 64
    for at in range(0, len(queries), max(some, 1)):
        q = queries[at : at + some]
        if len(queries) * len(base) <= DIRECT:
            i, j = np.nonzero(np.bitwise_count(cell["fp"][q][:, None, :] ^ fb[None, :, :]).sum(axis=2, dtype=np.int64) <= RADIUS)
        else:
            i, j = within_radius(fb, cell["fp"][q], RADIUS)
        i, j = q[i], base[j]
        low, high = np.minimum(cell["n"][i], cell["n"][j]), np.maximum(cell["n"][i], cell["n"][j])
        fit = (cell["root"][i] != cell["root"][j]) & (low * 100 >= high * similarity)
        i, j = i[fit], j[fit]
        for k in range(0, len(i), 1 << 15):
            x, y = i[k : k + (1 << 15)], j[k : k + (1 << 15)]
            first = (keys[x] == keys[y]).argmax(axis=1)
            here = keys[x, first] == cell["own_key"]
            yield x[here], y[here]


def _links(cell: dict[str, np.ndarray], similarity: int) -> list[tuple[int, int]]:
    """Links of a cell between its groups: near pairs are checked on their shingles, unless the links found so far connect them."""
    group = {r: r for r in cell["root"].tolist()}

    def top(r: int) -> int:
        while group[r] != r:
            group[r] = group[group[r]]
            r = group[r]
        return r

    out, own, node, root = [], cell["own"], cell["node"], cell["root"]
    for i, j in ((i, j) for some in _near_pairs(cell, similarity) for i, j in zip(*(x.tolist() for x in some))):
        x, y = top(int(root[i])), top(int(root[j]))
        if x != y:
            common = len(np.intersect1d(own[i], own[j], assume_unique=True))
            if common * 100 >= (len(own[i]) + len(own[j]) - common) * similarity:
                group[x] = y
                out.append((int(node[i]), int(node[j])))
    return out


def _cell_worker(similarity: int, exact: bool):
    """Over rows sorted by cell: (a, b) of the links between groups, or (bucket, node) of what must be checked for them."""

    @released
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        last = None

        def close() -> list[tuple[int, int]]:
            rows = pa.Table.from_batches(held).combine_chunks()
            held.clear()
            cell = {c: rows.column(c).to_numpy() for c in ("bucket", "node", "root", "n", "side")}
            both = np.frombuffer(b"".join(rows.column("fp").to_pylist()), np.uint8).reshape(-1, 8 * FP_WORDS + 4 * BANDS)
            cell["fp"], cell["keys"] = (np.ascontiguousarray(both[:, : 8 * FP_WORDS]).view(np.uint64), np.ascontiguousarray(both[:, 8 * FP_WORDS :]).view(np.int32))
            cell["own_key"] = cell["bucket"][:1].astype(np.int32)[0]
            if exact:
                cell["own"] = [x.values.to_numpy() for x in rows.column("own").combine_chunks()] if rows.num_rows else []
                return _links(cell, similarity)
            near = np.zeros(len(cell["node"]), bool)
            for i, j in _near_pairs(cell, similarity):
                near[i] = near[j] = True
            return [(int(cell["bucket"][0]), x) for x in np.unique(cell["node"][near]).tolist()]

        out: list[tuple[int, int]] = []
        for b in batches:
            keys = np.stack([b.column(c).to_numpy().astype(np.int64) for c in ("bucket", "tq", "tb")], axis=1)
            if not len(keys):
                continue
            edges = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1).tolist(), len(keys)]
            for s, e in zip(edges, edges[1:]):
                if held and tuple(keys[s]) != last:
                    out += close()
                last = tuple(keys[s])
                held.append(b.slice(s, e - s))
                if len(out) >= 10_000:
                    yield pa.record_batch([pa.array([x[k] for x in out], pa.int64()) for k in range(2)], names=["a", "b"])
                    out = []
        if held:
            out += close()
        yield pa.record_batch([pa.array([x[k] for x in out], pa.int64()) for k in range(2)], names=["a", "b"])

    return run


def in_order(cells: DataFrame) -> DataFrame:
    return cells.repartition("bucket", "tq", "tb").sortWithinPartitions("bucket", "tq", "tb")


def links_between(members: DataFrame, base: DataFrame, ids: DataFrame, width: int, similarity: int) -> DataFrame:
    """(a, b): links between nodes of different groups of a bucket, enough to connect what is similar.

    ``members`` has bucket, node, n, fp and root. Rows outside their bucket's largest group are queries against all rows of
    the bucket. Fingerprints are compared cell by cell first; shingles are fetched only for the nodes that have a near one in
    another group, and a cell gives at most one link for each group that it joins.
    """
    counts = members.groupBy("bucket", "root").agg(F.count("*").alias("c"))
    mixed = counts.groupBy("bucket").agg(F.max_by("root", F.struct("c", "root")).alias("main"), F.count("*").alias("groups")).filter("groups > 1").select("bucket", "main")
    spark = base.sparkSession
    paths = scratch(spark, "open"), scratch(spark, "sets")
    open_ = stored(members.join(mixed, "bucket"), paths[0])
    forget(spark)
    query = F.col("root") != F.col("main")
    columns = ["bucket", "node", "n", "fp", "root"]
    flagged = in_order(in_cells(open_.select(*columns), open_.filter(query).select(*columns))).mapInArrow(_cell_worker(similarity, False), "a long, b long")
    flagged, _ = gathered(flagged.select(F.col("a").alias("bucket"), F.col("b").alias("node")).distinct())
    nodes, n = gathered(flagged.select("node").distinct())
    if not n:
        return nodes.select(F.col("node").alias("a"), F.col("node").alias("b"))
    sets = stored(sets_of(nodes, n, base, ids, width), paths[1])
    forget(spark)
    rest = open_.join(flagged, ["bucket", "node"], "left_semi").join(sets, "node")
    found = cut(in_order(in_cells(rest.select(*columns, "own"), rest.filter(query).select(*columns, "own"))).mapInArrow(_cell_worker(similarity, True), "a long, b long"))
    for path in paths:
        remove(spark, path)
    return found


def simhash_links(rows: DataFrame, radius: int) -> DataFrame:
    """(a, b): nodes of ``rows(doc_id, node, sim)`` whose SimHash fingerprints are in one group, each linked to the least node of its group."""
    groups = fingerprint_groups(gathered(rows.groupBy(F.col("sim").alias("fp")).agg(F.min("doc_id").alias("id")))[0], radius)
    member, _ = gathered(rows.select("node", "sim").distinct().join(groups.select(F.col("fp").alias("sim"), F.col("root").alias("group")), "sim").select("group", "node").distinct())
    least = member.groupBy("group").agg(F.min("node").alias("a"), F.max("node").alias("most")).filter("a <> most").select("group", "a")
    return member.join(least, "group").filter("node <> a").select("a", F.col("node").alias("b"))


def near_groups(docs: DataFrame, width: int = WIDTH, similarity: int = SIMILARITY, radius: int | None = None) -> DataFrame:
    """(doc_id, component_id) of every row: the smallest doc_id reachable by pairs of at least ``similarity`` hundredths, and, with ``radius``,
    by SimHash fingerprints (as in ``op1_simhash``) that differ in so many bits or fewer.

    Similarity is the Jaccard similarity of the sets of shingles of ``width`` words; null and empty texts are alike. Sets are
    equal, or share a band and are compared themselves, so without ``radius`` no pair below the similarity links. The bands and the radius suit
    similarities from 0.8 up. An empty table gives an empty result; other columns are ignored.

    Equal sets are one node. The nodes of a band's bucket are checked against its centre first, the node that meets most others in all its
    buckets, as an original meets its copies. The groups that this gives are not looked into again: only nodes of different groups are compared, in cells of bounded size. No
    step emits the pairs of a bucket.
    """
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    rows = written(small_batches(base).mapInArrow(_sketcher(width, radius), "doc_id long, node long, n long, fp binary, bands array<long>, sim long"), "sketches")
    ids, _ = gathered(rows.groupBy("node").agg(F.min("doc_id").alias("id")))
    keyed = rows.select("node", F.explode("bands").alias("bucket"))
    shared, n_shared = gathered(keyed.groupBy("bucket").agg(F.min("node").alias("low"), F.max("node").alias("high"), F.count("*").alias("size")).filter("low <> high").select("bucket", "size"))
    linked, _ = gathered(keyed.join(small(shared, n_shared, 32), "bucket").distinct())
    popular = linked.groupBy("node").agg(F.sum("size").alias("popular"))
    centres = linked.join(popular, "node").groupBy("bucket").agg(F.max_by("node", F.struct("popular", "node")).alias("centre"))
    forget(base.sparkSession)
    facts, _ = gathered(rows.join(popular.select("node"), "node", "left_semi").select("node", "n", "fp").dropDuplicates(["node"]))
    pairs = linked.join(centres, "bucket").filter("node <> centre").select(F.col("centre").alias("a"), F.col("node").alias("b")).distinct()
    pairs = pairs.join(facts.select(F.col("node").alias("a"), F.col("n").alias("na"), words_of("fp").alias("fa")), "a").join(facts.select(F.col("node").alias("b"), F.col("n").alias("nb"), words_of("fp").alias("fb")), "b")
    alike = (F.least("na", "nb") * 100 >= F.greatest("na", "nb") * similarity) & (distance("fa", "fb") <= RADIUS)
    forget(base.sparkSession)
    links = verified(pairs.filter(alike).select("a", "b"), base, ids, width, similarity)
    first = connected_components(links if radius is None else links.unionByName(simhash_links(rows, radius)))
    forget(base.sparkSession)
    grouped = linked.join(first, "node", "left").select("bucket", "node", F.coalesce("root", "node").alias("root"))
    more = links_between(grouped.join(facts, "node"), base, ids, width, similarity)
    forget(base.sparkSession)
    known = ids.join(first, "node", "left").select("node", "id", F.coalesce("root", "node").alias("root"))
    # What the second links join are the groups of the first.
    of = lambda c: first.select(F.col("node").alias(c), F.col("root").alias(f"r{c}"))
    joins = more.join(of("a"), "a", "left").join(of("b"), "b", "left").select(F.coalesce("ra", "a").alias("a"), F.coalesce("rb", "b").alias("b"))
    again = connected_components(joins).select(F.col("node").alias("root"), F.col("root").alias("top"))
    groups, _ = gathered(known.join(again, "root", "left").select("node", "id", F.coalesce("top", "root").alias("root")))
    named = groups.join(groups.groupBy("root").agg(F.min("id").alias("component_id")), "root").select("node", "component_id")
    return rows.select("doc_id", "node").join(named, "node").select("doc_id", "component_id")


def drop_near_copies(docs: DataFrame, width: int = WIDTH, similarity: int = SIMILARITY, radius: int | None = None) -> DataFrame:
    """The rows of ``docs`` that stand for their group: the smallest doc_id of each, with all columns."""
    keep = near_groups(docs, width, similarity, radius).filter(F.col("doc_id").eqNullSafe(F.col("component_id"))).select("doc_id").distinct()
    return packed(docs).join(keep, F.col("row.doc_id").eqNullSafe(F.col("doc_id")), "left_semi").select("row.*")
