"""Near copies against Jaccard similarity by brute force."""

import numpy as np

from profilespark.llm import near, simhash


def slow_groups(rows, width=5):
    sets = []
    for _, t in rows:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))} if w else set())
    group = list(range(len(rows)))
    for i, a in enumerate(sets):
        for j, b in enumerate(sets[:i]):
            if group[i] != group[j] and 10 * len(a & b) >= 8 * len(a | b):
                group = [group[j] if g == group[i] else g for g in group]
    least = {g: min(r[0] for r, h in zip(rows, group) if h == g) for g in group}
    return sorted((r[0], least[g]) for r, g in zip(rows, group))


def texts():
    """Copies with a few words changed on either side of 0.8, short ones, one passage in all, and a large group."""
    rng = np.random.default_rng(11)
    words = np.array([f"w{k}" for k in range(500)])
    common, rows = " ".join(rng.choice(words, 40)), []
    for g in range(12):
        base = rng.choice(words, int(rng.integers(6, 200)))
        for changed in (0, 0, 1, 2, 4, 8):
            own = base.copy()
            own[rng.choice(len(own), min(changed, len(own)), replace=False)] = "other" + str(len(rows))
            rows.append(" ".join(own) + (" " + common if g % 2 else ""))
    big = rng.choice(words, 150)
    for k in range(60):
        own = big.copy()
        own[rng.integers(0, 150)] = f"x{k}"
        rows.append(" ".join(own))
    rows += ["", None, " \n", "one", "ONE", "one two three four five", "one two three four five six", "É a b c d e", "é a b c d e"]
    return [(i, rows[k]) for i, k in enumerate(rng.permutation(len(rows)).tolist())]


def test_groups_equal_brute_force(spark):
    rows = texts()
    docs = spark.createDataFrame([(i, t, "k") for i, t in rows], "doc_id long, text string, node string")
    want = slow_groups(rows)
    assert sorted(map(tuple, near.near_groups(docs).collect())) == want
    left = near.drop_near_copies(docs)
    assert left.columns == docs.columns
    assert sorted(r.doc_id for r in left.collect()) == sorted({g for _, g in want})
    assert near.near_groups(docs.limit(0)).count() == 0


def test_pipeline_drops_near_copies(spark):
    import corpus_pipeline

    rows = texts()
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = {r.doc_id for r in corpus_pipeline.simhash(spark, docs, "").collect()}
    assert kept == {g for _, g in slow_groups(rows)}
    assert len(kept) < simhash.drop_near_duplicates(docs).count()


def test_tiles_of_large_buckets(spark, monkeypatch):
    monkeypatch.setattr(near, "TILE", 8)
    rows = texts()
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(map(tuple, near.near_groups(docs).collect())) == slow_groups(rows)


def test_wide_fingerprints_compare_bit_sliced(monkeypatch):
    rng = np.random.default_rng(3)
    fps = rng.integers(0, 1 << 64, (300, near.FP_WORDS), np.uint64)
    for k in range(1, 300, 3):  # some at known distances
        fps[k] = fps[k - 1]
        fps[k, rng.integers(near.FP_WORDS)] ^= np.uint64((1 << int(rng.integers(1, 64))) - 1)
    for radius in (3, 30, near.RADIUS):
        i, j = simhash.within_radius(fps, fps[:100], radius)
        want = np.bitwise_count(fps[:100, None] ^ fps[None]).sum(axis=2) <= radius
        assert sorted(zip(i.tolist(), j.tolist())) == sorted(zip(*(x.tolist() for x in np.nonzero(want))))
    # Pairs whose first common band is this cell's own; the others are left to the bucket of an earlier one.
    keys = rng.integers(0, 4, (300, near.BANDS)).astype(np.int32)
    keys[:, 5] = 77
    cell = {"side": rng.integers(0, 2, 300), "fp": fps, "n": rng.integers(50, 60, 300), "root": rng.integers(0, 40, 300), "node": np.arange(300), "keys": keys, "own_key": np.int32(77)}
    listed = lambda: sorted(p for i, j in near._near_pairs(cell, 80) for p in zip(i.tolist(), j.tolist()))
    direct = listed()
    monkeypatch.setattr(near, "DIRECT", 0)
    assert direct and listed() == direct
    for i, j in direct:
        assert cell["side"][i] == 1 and cell["side"][j] == 0 and not (keys[i, :5] == keys[j, :5]).any()


def test_radius_holds_what_is_similar():
    """Of pairs at Jaccard 0.8, none exceeds the radius; the mean distance is as stated."""
    rng, far = np.random.default_rng(2), []
    for n in (9, 45, 450):
        for _ in range(150):
            both = rng.integers(0, 1 << 64, n // 9 * 8, np.uint64)
            a, b = (np.unique(np.concatenate([both, rng.integers(0, 1 << 64, n // 9, np.uint64)])) for _ in range(2))
            x, y = (np.frombuffer(near.set_fingerprint(near.least_hashes(s)), np.uint64) for s in (a, b))
            far.append(int(np.bitwise_count(x ^ y).sum()))
    assert max(far) <= near.RADIUS and 30 < np.mean(far) < 42


def test_pipeline_links_by_simhash(spark):
    """Texts within 2 bits are one group although their sets of shingles are unlike; and what is near to either joins it."""
    import corpus_pipeline

    passage = " ".join(f"w{k}" for k in range(31))
    ends = [" ".join(f"{c}{k}" for k in range(40)) for c in "xyz"]
    texts = [f"{passage} " * 40 + e for e in ends] + [f"{passage} " * 40 + ends[1] + " z", " ".join(f"other{k}" for k in range(50)), None]
    rows = list(enumerate(texts, 10))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert len({g for _, g in slow_groups(rows[:3])}) == 3
    assert len({r.component_id for r in simhash.simhash_components(docs.filter("doc_id < 13")).collect()}) == 1
    assert sorted(r.doc_id for r in corpus_pipeline.simhash(spark, docs, "").collect()) == [10, 14, 15]
    assert sorted(r.doc_id for r in near.drop_near_copies(docs).collect()) == [10, 11, 12, 14, 15]


def test_few_links_are_not_shuffled(spark):
    """Shuffles of components of a chain: those of its first grouping, and none for each round, each of which left files for every partition on disk."""
    from profilespark.llm.components import connected_components

    edges = spark.createDataFrame([(k, k + 1) for k in range(100)], "a long, b long")
    made = spark.sparkContext._jsc.sc().newShuffleId
    first = made()
    got = connected_components(edges).collect()
    assert sorted(map(tuple, got)) == [(k, 0) for k in range(101)]
    last = made()
    assert last - first < 15


def test_gathered_rows_are_in_few_partitions(spark):
    from profilespark.llm.common import gathered

    cores = spark.sparkContext.defaultParallelism
    rows, n = gathered(spark.range(1000).repartition(10 * cores))
    assert n == rows.count() == 1000 and rows.rdd.getNumPartitions() == cores
    none, n = gathered(spark.range(0))
    assert n == none.count() == 0
