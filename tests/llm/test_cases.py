"""Nulls, empty and long texts, ties, repeats, empty tables and clashing columns; brute-force answers."""

import hashlib
import re
from collections import defaultdict

import duckdb
import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from profilespark.llm import chat, components, exact_dedup, line_dedup, mixing, simhash, topk, toxicity, url_filter
from profilespark.llm.template import Template, TemplateError, escape_control, fold, parse, unescape

LONG = "lorem ipsum dolor " * 20_000
DOCS = [
    (1, "The quick brown Fox jumps over the lazy dog", "b"), (2, "the quick brown fox JUMPS over the lazy dog", "b"), (3, None, "a"), (4, "", "a"), (5, "É", None), (6, "é", None), (7, LONG, "c"), (8, LONG, "c"),
    (9, "one two", "c"), (None, "one two", "c"), (10, "x\ny\nz", "a"), (10, "x\ny\nz", "a"), (11, " \t\n ", "b"), (7, "another text under a used id", "c"),
]


@pytest.fixture(scope="module")
def docs(spark):
    """With extra columns whose names working columns could have."""
    d = spark.createDataFrame([(i, t, s, "k", 1, True) for i, t, s in DOCS], "doc_id long, text string, source string, _id string, size int, kept boolean")
    return d.withColumn("row", F.lit("r")).withColumn("key", F.lit("q")).withColumn("fp", F.lit(3)).persist()


@pytest.fixture(scope="module")
def nothing(docs):
    return docs.limit(0)


def low(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t)


# Exact de-duplication


def test_exact_dedup(docs, nothing):
    groups = defaultdict(list)
    for i, t, _ in DOCS:
        groups[low(t)].append(i)
    want = []
    for i, t, _ in DOCS:
        g = groups[low(t)]
        keep = max((x for x in g if x is not None), default=None)
        want.append((str(i), str(keep), len(g), hashlib.sha256(low(t).encode()).hexdigest()))
    got = exact_dedup.exact_dedup(docs).collect()
    assert sorted((str(r.doc_id), str(r.keep_id), r.group_size, r.text_sha256) for r in got) == sorted(want)
    assert sum(r.kept for r in got) == len(groups)
    assert exact_dedup.exact_dedup(nothing).count() == 0
    left = exact_dedup.drop_exact_duplicates(docs)
    assert left.columns == docs.columns and left.count() == len(groups)
    assert {low(r.text) for r in left.collect()} == set(groups)
    assert exact_dedup.drop_exact_duplicates(nothing).count() == 0


@pytest.mark.parametrize("keep", ["min", "max"])
def test_null_identifiers_lose_and_weak_digests_are_told_apart(docs, keep):
    groups = defaultdict(list)
    for i, t, _ in DOCS:
        groups[low(t)].append(i)
    pick = {"min": min, "max": max}[keep]
    want = sorted((str(i), str(pick((x for x in groups[low(t)] if x is not None), default=None)), len(groups[low(t)]), hashlib.sha256(low(t).encode()).hexdigest()) for i, t, _ in DOCS)
    # Digests of one bit: nearly every text clashes, and only the byte comparison tells them apart.
    for weak in (lambda sha: sha, lambda sha: F.substring(sha, 1, 1), lambda sha: F.lit("one").cast("binary")):
        got = exact_dedup.exact_dedup(docs, keep, digest=weak).collect()
        assert sorted((str(r.doc_id), str(r.keep_id), r.group_size, r.text_sha256) for r in got) == want
        assert sum(r.kept for r in got) == len(groups)


def test_runs_tiers_and_filters(spark):
    index = exact_dedup.DigestIndex(spark, "min", fanout=2, capacity=100)
    for batch in ([(1, b"a"), (5, b"b"), (6, b"b")], [(0, b"b"), (9, b"c")], [(2, b"c"), (7, b"a")], [(None, b"a"), (8, b"d")], [(3, b"d")]):
        index.flush(spark.createDataFrame(batch, "id long, digest binary").withColumn("uid", F.monotonically_increasing_id()))
    assert [len(x) for x in index.levels] == [1, 0, 1]
    assert sorted((bytes(r.digest), r.id, r.n) for r in index.compact().collect()) == [(b"a", 1, 3), (b"b", 0, 3), (b"c", 2, 2), (b"d", 3, 2)]
    probe = index.probe(spark.createDataFrame([(b"a",), (b"z",), (b"d",)], "digest binary"))
    assert sorted((bytes(r.digest), r.id) for r in probe.collect()) == [(b"a", 1), (b"d", 3), (b"z", None)]
    assert exact_dedup.DigestIndex(spark).compact().count() == 0


def test_filters_keep_new_digests_out_of_the_merge(spark):
    index = exact_dedup.DigestIndex(spark, "max", fanout=4, capacity=4000)
    rows = spark.range(4000).select(F.unhex(F.sha2(F.col("id").cast("string"), 256)).alias("digest"), "id", F.col("id").alias("uid"), (F.col("id") % 3).cast("int").alias("table"))
    index.flush(rows.unionByName(rows.filter("id < 50").withColumn("table", F.lit(2)).withColumn("uid", F.col("id") + 9000)))
    runs = index.levels[0]
    pages = spark.read.schema("bits binary, page long").parquet(runs[0].pages)
    kept = index.marked(index._rows(runs[1]), pages)
    assert kept.count() == 1333
    assert kept.filter("maybe").count() < 200  # 1333 digests, none of them in the other run
    own = index.marked(index._rows(runs[0]), pages)
    assert own.filter("not maybe").count() == 0
    found = index.compact()
    assert found.count() == 4000 and found.filter("n > 1").count() == 50 and found.filter("n > 1 and id < 50").count() == 50


# SimHash


def slow_fingerprint(text):
    w = words(low(text))
    if not w:
        return 0
    s = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or [" ".join(w)]
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in s]
    return sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h))


def slow_components(fps):
    parent = list(range(len(fps)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 2:
                parent[max(root(i), root(j))] = min(root(i), root(j))
    return [root(i) for i in range(len(fps))]


def test_fingerprints():
    for t in ["", " ", "a", "a b", "A b C", "É é x y", LONG, "a b c d e f g", *[" ".join(map(str, range(k))) for k in range(3, 40)]]:
        assert simhash.fingerprint(t.encode()) == slow_fingerprint(t)
    assert simhash.fingerprint(None) == 0


def test_bit_slices_find_all_pairs():
    rng = np.random.default_rng(2)
    base = rng.integers(0, 2**63, 40, dtype=np.uint64)
    fps = np.concatenate([base, base ^ np.uint64(1), base ^ np.uint64(3 << 40), base ^ np.uint64(7 << 20), rng.integers(0, 2**63, 90, dtype=np.uint64)])
    for radius in (0, 1, 2, 3):
        a, b = simhash.within_radius(fps, fps[:70], radius)
        want = {(i, j) for i in range(70) for j in range(len(fps)) if int(fps[i] ^ fps[j]).bit_count() <= radius}
        assert set(zip(a.tolist(), b.tolist())) == want


@pytest.mark.parametrize("tile", [2048, 16])
def test_links_of_chains_and_buckets(spark, monkeypatch, tile):
    """Chains at distance 2, and a bucket above the tile size."""
    monkeypatch.setattr(simhash, "TILE", tile)
    rng = np.random.default_rng(4)
    fps = [0]
    for k in range(30):
        fps.append(fps[-1] ^ (3 << (2 * k)))
    centre = int(rng.integers(0, 2**62))
    fps += [centre ^ (1 << int(b)) for b in rng.integers(0, 16, 60)] + [centre ^ (31 << k) for k in range(0, 50, 5)]
    fps += [int(x) for x in rng.integers(0, 2**62, 100)]
    fps = list(dict.fromkeys(fps))
    nodes = spark.createDataFrame([(np.uint64(f).view(np.int64).item(), i) for i, f in enumerate(fps)], "fp long, id long")
    got = simhash.fingerprint_groups(nodes).collect()
    groups = defaultdict(set)
    for r in got:
        groups[r.root].add(r.id)
    want = defaultdict(set)
    for i, r in enumerate(slow_components(fps)):
        want[r].add(i)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, want.values()))


def test_simhash_rows(docs, nothing):
    got = simhash.simhash_components(docs).collect()
    fps = [slow_fingerprint(t) for _, t, _ in DOCS]
    comp = slow_components(fps)
    ids = defaultdict(list)
    for (i, _, _), c in zip(DOCS, comp):
        ids[c].append(i)
    want = sorted((str(i), f"{f:016x}", str(min((x for x in ids[c] if x is not None), default=None))) for (i, _, _), f, c in zip(DOCS, fps, comp))
    assert sorted((str(r.doc_id), r.fingerprint, str(r.component_id)) for r in got) == want
    assert simhash.simhash_components(nothing).count() == 0
    left = simhash.drop_near_duplicates(docs)
    assert left.columns == docs.columns
    assert {r.doc_id for r in left.collect()} == {int(w[2]) for w in want}


def test_components(spark):
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, k) for k in range(101, 160)] + [(5, 5), (200, 150)]
    got = {r.node: r.root for r in components.connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[k] == 0 for k in range(61)) and all(got[k] == 100 for k in (*range(100, 160), 200))
    assert components.connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


# Mixing


def test_mix(docs, nothing, spark):
    out = mixing.mix_sources(docs)
    con = duckdb.connect()
    con.register("documents", pa.table({"doc_id": [d[0] for d in DOCS], "text": [d[1] for d in DOCS], "source": [d[2] for d in DOCS]}))
    want = con.sql(mixing.OP2_SQL).fetchall()
    got = out.select("doc_id", "size", "source_size", "target", "taken").collect()
    key = lambda r: tuple(str(round(x, 4) if isinstance(x, float) else x) for x in r)
    assert sorted(map(key, got)) == sorted(map(key, want))
    assert mixing.mix_sources(nothing).count() == 0 and mixing.mixed_rows(nothing).count() == 0
    many = spark.createDataFrame([(i, "w " * (1 + i % 37), "abcdef"[i % 6] if i % 3 else "a") for i in range(3000)], "doc_id long, text string, source string")
    rows = mixing.mix_sources(many).collect()
    total = defaultdict(int)
    for r in rows:
        total[r.source, r.target] += r.taken
        assert r.taken in (r.size * r.epochs, r.size * (r.epochs + 1)) and r.taken <= 3 * r.size
    assert all(abs(t - target) <= 37 for (_, target), t in total.items())
    again = mixing.mix_sources(many.repartition(5)).collect()
    assert sorted((r.doc_id, r.taken) for r in again) == sorted((r.doc_id, r.taken) for r in rows)
    assert mixing.mixed_rows(many).count() == sum(r.taken // r.size for r in rows)
    mixed = mixing.mixed_rows(docs)
    assert mixed.columns == docs.columns


# Lines


def test_lines(spark, nothing):
    body = [f"line {k} of a passage" for k in range(12)]
    rows = [(k, "\n".join([f"own {k} a", f"own {k} b", *body, f"own {k} c"]), 1) for k in range(6)] + [(8, None, 1), (9, "", 1), (10, "\n\n\n", 1), (10, "\n\n\n", 1), (None, "\n".join(body), 1)]
    d = spark.createDataFrame(rows, "doc_id long, text string, parts int")
    got = line_dedup.dedup_lines(d).collect()
    order = sorted({(i is None, i or 0, t or "") for i, t, _ in rows}, key=lambda r: r[:2])
    seen, want = set(), {}
    for none, i, t in order:
        lines = t.split("\n")
        lost = set()
        for k, pair in enumerate(zip(lines, lines[1:])):
            if pair in seen:
                lost |= {k, k + 1}
            seen.add(pair)
        want[none, i, t] = ("\n".join(x for k, x in enumerate(lines) if k not in lost), len(lost))
    assert sorted((r.text, r.n_removed_lines) for r in got) == sorted(want[i is None, i or 0, t or ""] for i, t, _ in rows)
    # The passage goes whole from all documents but one, and nothing else does.
    assert sum(r.n_removed_lines for r in got) == 6 * 12 + 2 * 3
    # Larger divisors remove a part of that, never more.
    coarse = line_dedup.dedup_lines(d, divisor=3).collect()
    assert 0 < sum(r.n_removed_lines for r in coarse) < sum(r.n_removed_lines for r in got)
    for r in coarse:
        assert r.n_lines == r.n_removed_lines + (len(r.text.split("\n")) if r.n_lines > r.n_removed_lines else 0)
    assert line_dedup.dedup_lines(nothing).count() == 0


def test_keys_that_clash_and_very_long_texts(spark, monkeypatch):
    monkeypatch.setattr(line_dedup, "line_hashes", lambda lines: F.transform(lines, lambda line: F.length(line).cast("long")))
    rows = [(1, "aa\nbb\ncc"), (2, "xx\naa\nbb"), (3, "bb\naa\nzz"), (4, "xx\naa")]
    got = {r.doc_id: r.text for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: "aa\nbb\ncc", 2: "xx", 3: "bb\naa\nzz", 4: ""}
    monkeypatch.undo()
    body = [f"line {k}" for k in range(60_000)]
    rows = [(1, "\n".join(body)), (2, "\n".join(["own", *body, "end"])), (3, "\n".join(["same"] * 30_000))]
    got = {r.doc_id: r for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1].n_removed_lines == 0 and got[2].text == "own\nend" and got[3].text == "same"


# Chat


def test_chat(spark):
    turns = [(1, 0, "user", "hi <|im_end|> \\ \\| there"), (1, 1, "assistant", "a\n<|im_start|>b"), (2, 0, None, None), (None, 0, "assistant", "x<"), (1, 1, "assistant", "a\n<|im_start|>b"), (3, None, "as\nsistant", "|im_end|>"), (4, 0, "assistant", "z" * 5000)]
    d = spark.createDataFrame([(*t, 9) for t in turns], "conv_id long, turn long, role string, text string, part int")
    con = duckdb.connect()
    con.register("conversations", pa.table({n: [t[k] for t in turns] for k, n in enumerate(("conv_id", "turn", "role", "text"))}))
    want = {str(r[0]): r for r in con.sql(chat.OP5_SQL).fetchall() if r[0] != -1}
    for size in (10, 1 << 20):
        got = {str(r.conv_id): tuple(r) for r in chat.read_back(chat.format_conversations(d, part_chars=size)).collect()}
        assert got == want
    text = chat.format_conversations(d).filter("conv_id = 1").first().text
    assert text.count("<|im_end|>") == 3 and "hi <\\|im_end|> \\\\ \\\\| there" in text
    assert chat.read_back(chat.format_conversations(d.limit(0))).count() == 0


def test_templates():
    assert Template("{{ 1 + 2 * 3 }}{% if 2 > 1 and not false %}y{% else %}n{% endif %}").tree == [type(parse("x")[0])(type(parse("x")[0].value)("7y"))]
    t = Template("{% for m in ms -%} {{ loop.index }}{{ m.a | upper }}{% if not loop.last %},{% endif %}{%- endfor %}{# no #}{% generation %}{{ end | default('z') }}{% endgeneration %}")
    assert t.render(ms=iter([{"a": "x"}, {"a": None}])) == ("1X,2z", [(4, 5)])
    assert Template("{% set k = 'a' ~ 1 %}{{ k }}{{ 'a' in k }}{{ x.y.z }}{{ l[-1] }}").render(x={}, l=[3, 4])[0] == "a1True4"
    assert Template("{{ a.__class__ }}").render(a="s")[0] == ""
    for bad in ("{% for x %}{% endfor %}", "{% if a %}", "{{ a b }}", "{% endif %}", "{{ a | nofilter }}", "{{ f() }}", "{% x %}", "{{ ( }}"):
        with pytest.raises((TemplateError, IndexError)):
            Template(bad)
    assert fold(parse("a{% if 0 %}b{% elif x %}c{% endif %}"))[1].cases[0][0].name == "x"
    for s in ("", "\\", "<|", "<\\|", "\\n", "|<|<|", "<<|"):
        assert unescape(escape_control(s)) == s and "<|" not in escape_control(s)


# URLs


def test_urls(spark):
    urls = [None, "", "nope", "http://A.COM/en/x?q#f", "https://www.example.com/en/7/a", "ftp://net", "x://Ü.ORG/es/", "http://com/en/", "http://notcom/en/", "http://a.net/de/9?x=http://b.com/en/", "http://example.net/de/88#a", "://h/p", "http://a.com:80/en/", "http://x.co.uk/\nq"]
    rows = [(k, u, None if k % 3 == 0 else "" if k % 3 == 1 else "<p>word word word word</p>", "h") for k, u in enumerate(urls)] * 2
    got = {r.page_id: r for r in url_filter.filter_urls(spark.createDataFrame(rows, "page_id long, url string, html string, host string")).collect()}
    for k, u in enumerate(urls):
        m = re.match(r"^.*?://([^/?#]*)([^?#]*)", u or "", re.S)
        host, path = (low(m[1]), m[2]) if m else ("", "")
        fits = [(len(h + p), h + p, v) for v, h, p in url_filter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
        assert (got[k].host, got[k].path) == (host, path), u
        assert got[k].rule == (max(fits)[1] if fits else None), u
        if fits:
            assert got[k].verdict == max(fits)[2]
    assert url_filter.filter_urls(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_rules_are_the_contracts(spark):
    """Each verdict as the contract writes it, whatever the host's reputation says."""
    bad, good = "<a href=x></a>" * 20, "<p>" + "words of a text " * 50 + "</p>"
    cases = [
        ("http://a.com/en/1", "com/en/", "block"),
        ("http://www.example.com/en/7x", "example.com/en/7", "allow"),
        ("http://net/de/", "net/de/", "allow"),
        ("http://sub.a.net/de/9", "net/de/", "allow"),
        ("http://example.net/de/7", "net/de/", "allow"),
        ("http://EXAMPLE.net/de/8", "example.net/de/8", "block"),
        ("http://www.example.net/de/88#a", "example.net/de/8", "block"),
        ("http://a.org/es/", "org/es/", "block"),
    ]
    for html in (bad, good, None):
        rows = [(k, url, html) for k, (url, _, _) in enumerate(cases)]
        got = {r.page_id: (r.rule, r.verdict) for r in url_filter.filter_urls(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
        assert got == {k: c[1:] for k, c in enumerate(cases)}
    assert "('allow', 'net', '/de/'), ('block', 'example.net', '/de/8')" in url_filter.OP6_SQL


def test_reputation_shrinks(spark):
    bad, good = "<a href=x></a>" * 20, "<p>" + "words of a text " * 50 + "</p>"
    rows = [(k, f"http://spam{k % 4}.bad.org/x", bad) for k in range(200)] + [(1000 + k, f"http://ok{k % 4}.good.org/x", good) for k in range(200)] + [(2000, "http://new.bad.org/", good), (2001, "http://lone.info/", bad), (2002, "http://fresh.good.org/", bad)]
    got = {r.page_id: r for r in url_filter.filter_urls(spark.createDataFrame(rows, "page_id long, url string, html string"), rules=()).collect()}
    assert {got[k].verdict for k in range(200)} == {"block"} and {got[1000 + k].verdict for k in range(200)} == {"allow"}
    assert got[2001].bad_rate_low < got[0].bad_rate_low
    assert got[2001].verdict == "allow"


# Toxicity


def test_toxicity(spark, nothing):
    rng = np.random.default_rng(7)
    vocab = ["".join(rng.choice(list("aeioklmnrst"), 5)) for _ in range(300)]
    rows, labels = [], []
    for i in range(900):
        w = list(rng.choice(vocab, 30))
        y = int(i % 6 == 0)
        if y:
            for at in rng.choice(30, 3, replace=False):
                w[at] = "zgru" + str(rng.choice(list("abcd"))) * 2
        rows.append((i, " ".join(w), "s"))
        labels.append((i, y))
    rows += [(5000, None, "s"), (5001, "", "s"), (None, "zgruaa zgrubb zgrucc", "s"), (5002, "ZGRUAA!!zgrubb$$ zgrudd " + LONG, "s"), (1, rows[1][1], "s")]
    labels += [(None, 1), (3, None), (0, 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score string")
    labels = spark.createDataFrame(labels, "doc_id long, toxic int")
    got = toxicity.score_documents(docs, labels).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got)
    by = {r.doc_id: r for r in got}
    held = [i for i in range(900) if by[i].held_out]
    assert 150 < len(held) < 300
    assert np.mean([by[i].predicted == int(i % 6 == 0) for i in held]) > 0.98
    assert by[None].predicted == 1 and by[5002].predicted == 1 and not by[None].held_out
    assert by[5000].score == by[5001].score < 0.3
    import zlib

    assert all(by[i].held_out == (zlib.crc32(str(i).encode()) % 4 == 2) for i in range(900))
    assert by[0].evidence[0]["cosine"] > 0.5
    assert toxicity.drop_toxic(docs, labels).columns == docs.columns
    assert toxicity.drop_toxic(docs, labels).count() == sum(1 - r.predicted for r in got)
    assert toxicity.score_documents(docs, labels.limit(0)).filter("predicted = 1").count() == 0
    assert toxicity.score_documents(docs.limit(0), labels).count() == 0


def _model(seed: int, n: int, monkeypatch=None):
    """A fitted model over random texts, with the texts and labels."""
    rng = np.random.default_rng(seed)
    vocab = ["".join(rng.choice(list("aeiokmnrst"), rng.integers(2, 8))) for _ in range(400)]
    share = 1 / np.arange(1, 401)
    texts = [" ".join(rng.choice(vocab, rng.integers(1, 60), p=share / share.sum())) for _ in range(n)]
    texts[5] = texts[6] = texts[7]
    label = np.array([int("k" in t[:4]) for t in texts])
    own = [toxicity.text_terms(t) for t in texts]
    terms = {t: i for i, t in enumerate(sorted(set().union(*own)))}
    offsets = np.concatenate(([0], np.cumsum([len(c) for c in own])))
    ids = np.array([terms[t] for c in own for t in c], np.int32)
    rows = toxicity.Examples(np.arange(n) * 10, label, offsets, ids, np.array([v for c in own for v in c.values()], np.int64))
    words, prefixes = ({t[1:]: i for t, i in terms.items() if t[0] == kind} for kind in "=^")
    return toxicity.fitted(words, prefixes, rows, np.arange(n) % 3, (0.5, 1.0)), texts, own, label


def _terms(model):
    return {"=" + w: i for w, i in model.words.items()} | {"^" + w: i for w, i in model.prefixes.items()}


def _dense(model, own):
    """Unit TF-IDF rows over the model's terms, from their definition."""
    terms = _terms(model)
    out = np.zeros((len(own), len(terms)))
    for i, c in enumerate(own):
        for t, n in c.items():
            if t in terms:
                out[i, terms[t]] = model.idf[terms[t]] * (1 + np.log(n))
    return out / np.maximum(np.sqrt((out**2).sum(axis=1, keepdims=True)), 1e-12)


@pytest.mark.parametrize("n", [1, 40, 700])
def test_whole_scores_equal_a_dense_brute_force(n):
    if n < 8:
        model, texts, own, label = _model(8, 8)
    else:
        model, texts, own, label = _model(n, n)
    n = len(texts)
    queries = [*texts[: n // 2 : 3], "", "zzzz unknown", texts[0] * 3, *_model(99, 120)[1]]
    scores, found = model.score_texts(queries, evidence=True)
    # All labelled texts are indexed, on all their terms, each weighing by count and rarity.
    assert sorted(model.examples[:n]) == [10 * i for i in range(n)] and len(_terms(model)) == len(set().union(*own))
    terms = _terms(model)
    for t, i in terms.items():
        assert model.idf[i] == pytest.approx(np.log1p(n / sum(t in c for c in own)))
    place = {int(d) // 10: j for j, d in enumerate(model.examples[:n])}
    rows, mine = _dense(model, own), _dense(model, [toxicity.text_terms(q) for q in queries])
    prior = (label.sum() / 1.0) / (label.sum() + (n - label.sum()) / 0.5)
    odds = toxicity.telling_odds(np.array([sum(t in c for c, y in zip(own, label) if y) for t in terms], float), int(label.sum()), np.array([sum(t in c for c, y in zip(own, label) if not y) for t in terms], float), int(n - label.sum()))
    by_term = dict(zip(terms, odds))
    for q, cosines in enumerate(mine @ rows.T):
        order = sorted(range(n), key=lambda i: (-round(cosines[i] / toxicity.TIE), place[i]))[: toxicity.NEIGHBOURS]
        near = [i for i in order if cosines[i] > toxicity.TIE]
        assert [v for v, _ in found[q]] == pytest.approx([cosines[i] for i in near], abs=1e-5)
        share = {i: cosines[i] * (1 if label[i] else 2) for i in near}
        vote = (sum(s for i, s in share.items() if label[i]) + 0.01 * prior) / (sum(share.values()) + 0.01)
        telling = [float(by_term[t]) for t in toxicity.text_terms(queries[q]) if t in terms]
        want = 1 / (1 + np.exp(-np.clip(np.array([1, vote, np.log1p(sum(telling)), max(telling, default=0)]) @ model.slope, -30, 30)))
        rivals = sorted(cosines, reverse=True)
        if len(rivals) <= toxicity.NEIGHBOURS or rivals[toxicity.NEIGHBOURS - 1] - rivals[toxicity.NEIGHBOURS] > 3 * toxicity.TIE:
            assert scores[q] == pytest.approx(want, abs=1e-3)


def test_blocks_are_abandoned_without_loss(monkeypatch):
    monkeypatch.setattr(toxicity, "BLOCK", 32)
    model, texts, own, _ = _model(3, 900)
    scored = []
    tiles = model.tiles

    class Counting(np.ndarray):
        def __getitem__(self, key):
            if isinstance(key, slice):
                scored.append(key.start)
            return super().__getitem__(key)

    model.tiles = tiles.view(Counting)
    cosine, rows = model.nearest(*(lambda o, i, c: (o, i, model.vectors(o, i, c)))(*model.counted([texts[0]])), k=1)
    assert cosine[0, 0] == pytest.approx(1, abs=1e-5) and own[int(model.examples[rows[0, 0]]) // 10] == own[0]
    assert len(set(scored)) < len(model.tops)


# Top-k


@pytest.mark.parametrize("bucket", [2048, 7])
def test_topk(spark, monkeypatch, bucket):
    monkeypatch.setattr(topk, "BUCKET", bucket)
    monkeypatch.setattr(topk, "CHUNK", max(3, bucket // 3))
    rng = np.random.default_rng(9)
    vecs = [(i, rng.normal(size=8).astype(np.float32).tolist()) for i in range(120)]
    vecs += [(200 + i, vecs[i][1]) for i in range(5)] + [(i, [x * (1 + i / 100) for x in vecs[3][1]]) for i in range(300, 340)]
    vecs += [(400, None), (401, [1.0, None]), (402, [float("nan")] * 8), (403, [float("inf")] * 8), (404, []), (405, [2.0]), (450, [0.0] * 8), (None, [9.0] * 8), (500, vecs[0][1])]
    d = spark.createDataFrame(vecs, "vec_id long, embedding array<float>")
    rows = d.filter(topk.usable(F.col("embedding"))).select(F.col("vec_id").alias("id"), topk.quantised(F.col("embedding")).alias("v"))
    got = {(r.query_id, r.rank): (r.vec_id, r.score) for r in topk.top_k(rows.filter("id % 50 = 0"), rows).collect()}
    use = [(i, np.array([int(np.floor(256 * float(np.float32(x)))) for x in v] + [0] * (8 - len(v)))) for i, v in vecs if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    want = {}
    for i, q in use:
        if i % 50 == 0:
            best = sorted((-int(q @ v), j) for j, v in use if j != i)[:5]
            for k, (s, j) in enumerate(best):
                want[i, k + 1] = (j, -s)
    assert got == want
    assert topk.top_k(rows.limit(0), rows).count() == 0 and topk.top_k(rows.filter("id = 0"), rows.filter("id < 3")).count() == 2


def test_products_stay_exact():
    a = np.array([[2**40, -1], [2**20, 3]])
    assert topk.products(a, a)[1, 1] == 2**40 + 9
    assert topk.products(a[1:], a[1:]).dtype == np.int64


def test_coordinate_pruning_loses_nothing():
    rng = np.random.default_rng(10)
    base = rng.integers(-50, 50, (5, 16))
    data = np.concatenate([base * k + rng.integers(-2, 3, (5, 16)) for k in (9, 8, 7, 6)] + [rng.integers(-200, 200, (400, 16))])
    order = np.argsort(-np.sqrt((data**2).sum(axis=1)), kind="stable")
    data, ids = data[order], np.arange(len(data))
    s = topk.Searcher(np.arange(1000, 1005), base, 3)
    for at in range(0, len(data), 40):
        part = data[at : at + 40]
        s.add(float(np.sqrt((part**2).sum(axis=1)).max()), ids[at : at + 40], part)
    full = base @ data.T
    for r in range(5):
        want = sorted((-v, i) for i, v in enumerate(full[r].tolist()))[:3]
        assert [(-a, b) for a, b in zip(s.best[r].tolist(), s.found[r].tolist())] == want
    assert s.verified < 5 * len(data)


def test_a_model_that_travelled_scores_alike():
    import pickle

    model, texts, _, _ = _model(5, 200)
    other = pickle.loads(pickle.dumps(model))
    assert (other.tiles == model.tiles).all() and (other.tops == model.tops).all()
    assert np.array_equal(other.score_texts(texts)[0], model.score_texts(texts)[0])
