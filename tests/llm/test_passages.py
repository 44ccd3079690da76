"""Passages by words, against a brute force over all windows."""

import random
import re

import numpy as np

from profilespark.llm import passages
from profilespark.llm.passages import joined_words, long_words, shared_passages, word_hashes
from profilespark.llm.suffix import keyed, op9_suffix


def brute(texts, words):
    where, split = {}, {t: re.findall(r"[^\x20\x09-\x0D]+", t or "") for t in set(texts)}
    for t, w in split.items():
        for k in range(len(w) - words + 1):
            where.setdefault(tuple(w[k : k + words]), set()).add(t)
    return [sum(len(where[tuple(split[t][k : k + words])]) > 1 for k in range(len(split[t]) - words + 1)) for t in texts]


def make(rng, n, words):
    known = ["".join(rng.choice("abcdeéñ") for _ in range(rng.randrange(1, 7))) for _ in range(90)]
    draw = lambda k: [rng.choice(known) for _ in range(k)]
    shared = [draw(k) for k in (words - 1, words, words + 1, words + 9, 3 * words)]
    texts = []
    for i in range(n):
        parts = draw(rng.randrange(0, 90))
        if i % 2:
            at = rng.randrange(len(parts) + 1)
            parts[at:at] = rng.choice(shared)
        texts.append("".join(w + rng.choice([" ", "  ", "\n", "\t"]) for w in parts))
    repeated = draw(words + 5)
    return [*texts, texts[1], texts[1], "", None, " ".join(repeated + draw(3) + repeated), "z " * 400, "z " * 60, "y " * 400]


def counted(spark, texts, words, gram):
    rows = keyed(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3))
    found = {r.doc_id: r.n_passages for r in rows.select("doc_id", "uid").join(shared_passages(rows.select("uid", "text"), words, gram), "uid").collect()}
    return [found.get(i, 0) for i in range(len(texts))]


def test_equals_brute_force(spark):
    texts = make(random.Random(1), 60, 12)
    want = brute(texts, 12)
    assert sum(n > 0 for n in want) > 20
    assert counted(spark, texts, 12, 4) == want
    texts = make(random.Random(2), 40, 51)
    assert counted(spark, texts, 51, 16) == brute(texts, 51)


def test_frequent_anchors_and_small_holds(spark, monkeypatch):
    texts = make(random.Random(3), 60, 12)
    monkeypatch.setattr(passages, "GROUP", 4)
    monkeypatch.setattr(passages, "HELD", 8)
    assert counted(spark, texts, 12, 4) == brute(texts, 12)
    monkeypatch.setattr(passages, "SENT_BYTES", 0)
    assert counted(spark, texts, 12, 4) == brute(texts, 12)


def test_long_texts(monkeypatch):
    rng = np.random.default_rng(4)
    raw = rng.choice(np.frombuffer(b"abc \n", np.uint8), 20_000)
    raw[7_000:9_000] = ord("x")
    monkeypatch.setattr(passages, "SEGMENT", 500)
    monkeypatch.setattr(passages, "PIECE", 300)
    whole = word_hashes(raw)[0]
    assert (long_words(raw) == whole).all() and len(whole) > 3000
    import pyarrow as pa

    batch = pa.record_batch([pa.array([5]), pa.array([raw.tobytes().decode()])], names=["uid", "text"])
    for h, ends, owners in joined_words(iter([batch]), 51):
        at = owners[0][1]
        assert len(ends) == 1 and (h == whole[at : at + len(h)]).all() and at + len(h) <= len(whole)
    assert at + len(h) == len(whole)


def test_query_tells_short_passages(spark, tmp_path):
    """A passage of 55 words and under 400 bytes: nothing is removed by the contract, and n_passages shows it."""
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    shared, alone = [word() for _ in range(55)], lambda: [word() for _ in range(60)]
    rows = [(1, " ".join(alone() + shared)), (2, "\n".join(shared + alone())), (3, " ".join(alone())), (4, " ".join(shared[:50] + alone())), (5, None)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r.doc_id: (r.n_removed, r.n_passages) for r in op9_suffix(spark, str(tmp_path)).collect()}
    assert got == {1: (0, 5), 2: (0, 5), 3: (0, 0), 4: (0, 0), 5: (0, 0)}
