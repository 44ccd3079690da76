"""Nulls, empty tables, very long texts and clashing columns where other tests do not reach."""

import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from profilespark.llm import bpe, chat, suffix, topk, toxicity

CLASH = ["row", "key", "sha", "node", "bucket", "root", "uid", "_id", "starts", "digest", "size", "n", "text_sha256", "keep_id", "score", "vec", "part"]


def wide(df):
    """The table with columns that are named as operators' working columns."""
    return df.select("*", *[F.lit(f"{c}!").alias(c) for c in CLASH if c not in df.columns])


def slow_removed(rows, length):
    """What byte removal must leave: every string of ``length`` bytes that starts twice anywhere goes."""
    texts = [(i, (t or "").encode()) for i, t in rows]
    seen = {}
    for _, x in texts:
        for k in range(len(x) - length + 1):
            seen[x[k : k + length]] = seen.get(x[k : k + length], 0) + 1
    out = []
    for i, x in texts:
        gone = np.zeros(len(x), bool)
        for k in range(len(x) - length + 1):
            if seen[x[k : k + length]] > 1:
                gone[k : k + length] = True
        out.append((str(i), int(gone.sum()), hashlib.sha256(bytes(b for b, g in zip(x, gone) if not g)).hexdigest()))
    return sorted(out)


def test_suffix_with_clashing_columns_and_nulls(spark):
    rng = np.random.default_rng(1)
    body = "".join(rng.choice(list("abcdefgh"), 300))
    rows = [(1, "own " + body), (2, body[40:280] + " other"), (2, None), (None, body[:100]), (3, ""), (4, "x" * 200)]
    docs = wide(spark.createDataFrame(rows, "doc_id long, text string"))
    got = suffix.remove_repeats(docs, length=64, gram=16).collect()
    assert sorted((str(r.doc_id), r.n_removed, r.kept_sha256) for r in got) == slow_removed(rows, 64)
    assert suffix.remove_repeats(docs.limit(0), length=64, gram=16).count() == 0


def test_suffix_of_texts_longer_than_a_segment(spark):
    """Two texts of several segments share a stretch that crosses their borders."""
    rng = np.random.default_rng(2)
    draw = lambda n: bytes(rng.integers(97, 123, n, dtype=np.uint8)).decode()
    shared = draw(suffix.SEGMENT + 5000)
    a, b = draw(suffix.SEGMENT - 1000) + "<" + shared + ">" + draw(900), draw(77) + "[" + shared + "]" + draw(1234)
    docs = spark.createDataFrame([(1, a), (2, b), (3, draw(3000))], "doc_id long, text string")
    got = {r.doc_id: r for r in suffix.remove_repeats(docs).collect()}
    for i, x in ((1, a), (2, b)):
        assert got[i].n_removed == len(shared) and got[i].n_spans == 1
        assert got[i].kept_sha256 == hashlib.sha256(x.replace(shared, "").encode()).hexdigest()
    assert got[3].n_removed == 0


def test_codec_keeps_clashing_columns(spark):
    docs = spark.createDataFrame([(1, "some text", "s", 5), (None, None, None, None)], "doc_id long, text string, source string, lang int")
    out = bpe.encode_documents(wide(docs), keep=("lang", "source", "row", "n")).collect()
    assert {(r.doc_id, r.lang, r.source, r.row, r.n) for r in out} == {(1, 5, "s", "row!", "n!"), (None, None, None, "row!", "n!")}
    assert bpe.encode_documents(wide(docs).limit(0)).count() == 0


def test_search_and_chat_with_clashing_columns(spark, tmp_path):
    rng = np.random.default_rng(3)
    vectors = spark.createDataFrame([(i, [float(x) for x in rng.normal(size=8)]) for i in range(120)] + [(500, None), (550, [float("nan")] * 8)], "vec_id long, embedding array<float>")
    plain, more = str(tmp_path / "a"), str(tmp_path / "b")
    vectors.write.parquet(f"{plain}/embeddings.parquet")
    vectors.select("*", *[F.lit("!").alias(c) for c in CLASH]).write.parquet(f"{more}/embeddings.parquet")
    assert sorted(topk.op10_topk(spark, plain).collect()) == sorted(topk.op10_topk(spark, more).collect())
    turns = spark.createDataFrame([(1, 0, "user", "hi"), (1, 1, "assistant", "ok"), (2, 0, None, None)], "conv_id long, turn int, role string, text string")
    assert sorted(chat.read_back(chat.format_conversations(turns)).collect()) == sorted(chat.read_back(chat.format_conversations(wide(turns))).collect())


def test_toxicity_with_clashing_columns(spark):
    rows = [(i, "quiet words here" if i % 3 else "vile idiot scum words", 1 - min(i % 3, 1)) for i in range(80)]
    docs = spark.createDataFrame([(i, t) for i, t, _ in rows] + [(None, None), (900, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int")
    a, b = toxicity.score_documents(docs, labels).collect(), toxicity.score_documents(wide(docs), wide(labels)).collect()
    assert sorted((str(r.doc_id), round(r.score, 9)) for r in a) == sorted((str(r.doc_id), round(r.score, 9)) for r in b)
    left = toxicity.drop_toxic(wide(docs), labels)
    assert left.columns == wide(docs).columns and left.count() == sum(1 - r.predicted for r in b)


@pytest.mark.parametrize("kind", ["rows", "nothing"])
def test_pipeline_end_to_end(spark, tmp_path, kind):
    """All stages on nulls, empty and long texts, repeated rows and clashing columns, and on empty tables."""
    import corpus_pipeline

    rng = np.random.default_rng(4)
    words = np.array([f"w{k}" for k in range(400)])
    rows = [(i, " ".join(rng.choice(words, int(rng.integers(3, 60)))) + (" vile scum idiot" if i % 5 == 0 else ""), "en", ["a", "b", None][i % 3], 7) for i in range(90)]
    rows += [(200, rows[1][1].upper(), "en", "a", 7), (201, None, None, None, None), (202, "", "en", "b", 0), (None, "nobody's text of a few words", "en", "a", 1), rows[2], (203, "long " * 60_000, "en", "b", 300_000)]
    docs = wide(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long"))
    labels = spark.createDataFrame([(i, 1, int(i % 5 == 0)) for i in range(90)], "doc_id long, quality int, toxic int")
    docs, labels = (docs, labels) if kind == "rows" else (docs.limit(0), labels.limit(0))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    now = spark.read.parquet(f"{tmp_path}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, now, str(tmp_path))
        assert out.columns == docs.columns, name
        now = out
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    if kind == "nothing":
        assert got == []
        return
    ids = [r.doc_id for r in got]
    assert 200 in ids or 1 in ids or rows[1][3] != "a"
    assert not {0, 5, 10, 15} & {i for i in ids if i is not None} and 201 not in ids or 202 not in ids
    assert all(r.ids_sha256 and r.n_tokens >= 0 for r in got)
