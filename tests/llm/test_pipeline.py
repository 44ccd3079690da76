"""The pipeline against a plain version of each stage, on the smallest tables."""

import os
from collections import Counter, defaultdict

import pytest

SF = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="tables are missing")


@pytest.fixture(scope="module")
def stages(spark):
    import corpus_pipeline
    from profilespark.llm.common import table, written

    docs, out = table(spark, SF, "documents"), []
    for name, f in corpus_pipeline.STAGES:
        new = written(f(spark, docs, SF), name)
        out.append((name, docs, new))
        docs = new
    return {n: (a, b) for n, a, b in out}


def test_columns(stages):
    for name, (a, b) in stages.items():
        if name != "bpe":
            assert a.columns == b.columns, name


def test_toxicity(spark, stages):
    from profilespark.llm.common import table
    from profilespark.llm.toxicity import score_documents

    a, b = stages["toxicity"]
    bad = {r.doc_id for r in score_documents(a, table(spark, SF, "labels")).collect() if r.predicted}
    assert {r.doc_id for r in b.collect()} == {r.doc_id for r in a.collect()} - bad


def test_exact(stages):
    a, b = stages["exact_dedup"]
    best = {}
    for r in a.collect():
        key = "".join(c.lower() if c.isascii() else c for c in r.text or "")
        best[key] = max(best.get(key, -1), r.doc_id)
    assert sorted(r.doc_id for r in b.collect()) == sorted(best.values())


def test_near(stages):
    """One document of each group at 5 words and Jaccard similarity 0.8, by brute force."""
    from tests.llm.test_near import slow_groups

    a, b = stages["simhash"]
    groups = slow_groups([(r.doc_id, r.text) for r in a.collect()])
    assert sorted(r.doc_id for r in b.collect()) == sorted({g for _, g in groups})


def test_mix(stages):
    a, b = stages["mixing"]
    sizes = {r.doc_id: (r.source, len((r.text or "").split())) for r in a.collect()}
    source, taken = Counter(), Counter()
    for s, n in sizes.values():
        source[s] += n
    copies = Counter(r.doc_id for r in b.collect())
    for i, c in copies.items():
        taken[sizes[i][0]] += c * sizes[i][1]
    assert max(copies.values()) <= 3
    total, weights = sum(source.values()), dict(zip(sorted(source), [5, 2, 1] * len(source)))
    target, open_ = {}, set(source)
    while open_:
        rest = total - sum(target.values())
        w = sum(weights[s] for s in open_)
        full = {s for s in open_ if rest * weights[s] / w > 3 * source[s]}
        if not full:
            target |= {s: rest * weights[s] / w for s in open_}
            break
        target |= {s: 3 * source[s] for s in full}
        open_ -= full
    largest = defaultdict(int)
    for s, n in sizes.values():
        largest[s] = max(largest[s], n)
    assert all(abs(taken[s] - t) <= largest[s] for s, t in target.items())


def test_bpe(stages):
    from profilespark import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    a, b = stages["bpe"]
    texts = {r.doc_id: r.text or "" for r in a.collect()}
    rows = b.collect()
    assert len(rows) == a.count()
    for r in rows:
        assert r.token_ids == t.encode(texts[r.doc_id], add_special_tokens=False).ids and r.n_tokens == len(r.token_ids)


def test_run(spark, stages):
    import corpus_pipeline

    got = corpus_pipeline.run(spark, SF)
    assert Counter((r.doc_id, r.ids_sha256) for r in got.collect()) == Counter((r.doc_id, r.ids_sha256) for r in stages["bpe"][1].collect())
