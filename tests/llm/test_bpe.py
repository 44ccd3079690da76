import hashlib
import random
import sys

import numpy as np
from profilespark import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from profilespark.llm.bpe import BytePairCodec, encode_documents, vocabulary


@pytest.fixture(scope="module")
def tool():
    return BytePairCodec(vocabulary())


@pytest.fixture(scope="module")
def other():
    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def ids(tool, text):
    return np.frombuffer(tool.encode(text), "<u4").tolist()


def same(tool, other, text):
    want = other.encode(text, add_special_tokens=False).ids
    got = ids(tool, text)
    assert got == want, repr(text[:80])
    assert tool.decode(tool.encode(text)).decode() == other.decode(want, skip_special_tokens=False) == text


def test_texts(tool, other):
    for text in ["", " ", "\n\n  a", "it's we'll I'D", "aaaaaaaaaaaaaaaaaaaaaaa", "a<|endoftext|>b <|endoftext|>", "Ünïcödé 漢字 🎉🎉", "x" * 5000, " " * 3000 + "x", "\x1c\x1d a\x85b c ", "12345 67²³½", "!!!###$$$"]:
        same(tool, other, text)


def test_random_strings(tool, other):
    rng = random.Random(5)
    pools = ["abcde ", "etaoin shrdlu'\n", "".join(map(chr, range(32, 600))), "ab", "the and ing", "éèêàçñöß über "]
    for k in range(3000):
        pool = pools[k % len(pools)]
        same(tool, other, "".join(rng.choice(pool) for _ in range(rng.randrange(1, 60))))


def test_every_token_and_character_class(tool, other):
    for raw in tool.raw:
        text = raw.decode("utf-8", "replace")
        assert ids(tool, text) == other.encode(text, add_special_tokens=False).ids, raw
    for start in range(1, sys.maxunicode, 97):
        if not 0xD800 <= start <= 0xDFFF:
            same(tool, other, f"a{chr(start)}b {chr(start)}1{chr(start)} ")


def test_long_text_streams(tool, other):
    text = "Word after word, 123 more.\n" * 60_000
    same(tool, other, text)


def test_rows(spark, other):
    rows = [(1, "hello world", 1), (2, None, 2), (3, "", 3), (1, "hello world", 4), (None, "x", 5)]
    got = encode_documents(spark.createDataFrame(rows, "doc_id long, text string, n_tokens int"))
    out = sorted((r.doc_id is None, r.doc_id or 0, r.n_tokens, r.ids_sha256, r.decoded_sha256, tuple(r.token_ids)) for r in got.collect())
    want = []
    for i, t, _ in rows:
        x = other.encode(t or "", add_special_tokens=False).ids
        want.append((i is None, i or 0, len(x), hashlib.sha256(np.array(x, "<u4").tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest(), tuple(x)))
    assert out == sorted(want)
    assert encode_documents(spark.createDataFrame([], "doc_id long, text string")).count() == 0
