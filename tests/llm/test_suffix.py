import hashlib
import random

import numpy as np

from profilespark.llm import suffix
from profilespark.llm.suffix import remove_repeats, repeated_windows, suffix_array


def brute(rows, length):
    seen = {}
    raws = [(i, (t or "").encode()) for i, t in rows]
    for _, r in raws:
        for k in range(len(r) - length + 1):
            seen[r[k : k + length]] = seen.get(r[k : k + length], 0) + 1
    out = []
    for i, r in raws:
        gone = np.zeros(len(r), bool)
        for k in range(len(r) - length + 1):
            if seen[r[k : k + length]] > 1:
                gone[k : k + length] = True
        kept = bytes(b for b, g in zip(r, gone) if not g)
        n_spans = int(np.sum(np.diff(np.concatenate(([0], gone.astype(int)))) == 1))
        out.append((i is None, i or 0, len(r), int(gone.sum()), n_spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def test_suffix_array():
    rng = np.random.default_rng(3)
    for n in [1, 2, 3, 4, 5, 6, 7, 8, 9, 10, 50, 301, 302, 303]:
        for top in (1, 2, 3, 200):
            x = rng.integers(1, top + 1, n)
            want = sorted(range(n), key=lambda i: x[i:].tolist())
            assert suffix_array(x).tolist() == want, (n, top)


def test_windows():
    a, b = b"abcdefghij" * 4, b"xyz" + b"abcdefghij" * 2 + b"q"
    marks = repeated_windows([a, b], 16)
    for c, m in zip([a, b], marks):
        for i in range(len(c) - 15):
            w = c[i : i + 16]
            n = sum(d[k : k + 16] == w for d in (a, b) for k in range(len(d) - 15))
            assert m[i] == (n > 1)


def make(rng, n):
    words = ["".join(rng.choice("abcdeé") for _ in range(rng.randrange(1, 7))) for _ in range(60)]
    passages = [" ".join(rng.choice(words) for _ in range(rng.randrange(20, 60))) for _ in range(4)]
    rows = []
    for i in range(n):
        parts = [" ".join(rng.choice(words) for _ in range(rng.randrange(0, 40)))]
        if rng.random() < 0.5:
            parts.insert(rng.randrange(2), rng.choice(passages))
        rows.append((i, " ".join(parts)))
    rows += [(n, rows[3][1]), (n + 1, None), (n + 2, ""), (n + 3, "z" * 700), (n + 3, "z" * 700), (None, rows[4][1]), (n + 4, "ab" * 300), (5, rows[5][1])]
    return rows


def check(spark, rows, length, gram):
    got = remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), length, gram)
    out = sorted((r.doc_id is None, r.doc_id or 0, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got.collect())
    assert out == brute(rows, length)


def test_against_brute_force(spark):
    check(spark, make(random.Random(1), 60), 64, 16)
    check(spark, make(random.Random(2), 40), 50, 8)


def test_large_groups_and_segments(spark, monkeypatch):
    monkeypatch.setattr(suffix, "GROUP_BYTES", 600)
    check(spark, make(random.Random(4), 60), 64, 16)


def test_small_segments():
    rng = random.Random(6)
    text = "".join(rng.choice("abc ") for _ in range(5000)).encode()
    x = np.frombuffer(text + text[:3000], np.uint8)
    ends = np.array([5000, 8000])
    first, last, owner, h, place = suffix.anchors(x, ends, 100, 16)
    covered = np.zeros(len(x), bool)
    for s, e, t in zip(first, last, owner):
        assert not covered[s : e + 1].any() and e + 100 <= ends[t]
        covered[s : e + 1] = True
    assert covered.sum() == (5000 - 99) + (3000 - 99)


def test_empty(spark):
    assert remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0
