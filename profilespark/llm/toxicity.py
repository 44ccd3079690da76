"""Toxicity by nearest labelled examples: exact TF-IDF cosine over a block-max inverted index."""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from profilespark.llm.common import released, slices, small_batches, table, trim

#: Labelled rows that the model is fitted on, at most so many of each label, in the order of a hash of the doc_id.
EXAMPLES_PER_LABEL = 2500
#: A word's terms are the word and its prefix of so many letters, which stands for inflected forms.
PREFIX = 4
NEIGHBOURS = 30
#: Examples of a block, and texts scored together.
BLOCK, TOGETHER = 128, 64
#: A term in at least this share of the examples is stored in dense tiles, one for each block; others as postings.
DENSE_SHARE = 1 / 20
#: Blocks of highest bound that are scored before any is abandoned.
FIRST_BLOCKS = 1
#: The calibration counts a term as evidence if its G-squared statistic against the label is at least this.
MIN_G2 = 18.0
FOLDS = 3
THRESHOLD = 0.3
#: Cosines closer than this are ties.
TIE = 1e-5
WORDS = re.compile(r"[^\W\d_]+")
LONG_TEXT = 1 << 20


def word_counts(text: str) -> Counter:
    """Letter runs of a lower-cased text with their counts; long texts are streamed."""
    if len(text) <= LONG_TEXT:
        return Counter(WORDS.findall(text.lower()))
    found, matches = Counter(), (m.group().lower() for m in WORDS.finditer(text))
    while some := list(islice(matches, 1 << 16)):
        found.update(some)
    return found


def text_terms(text: str) -> Counter:
    """Terms of a text with their counts: ``=word`` and ``^prefix``."""
    out: Counter = Counter()
    for w, n in word_counts(text).items():
        out["=" + w] += n
        if len(w) >= PREFIX:
            out["^" + w[:PREFIX]] += n
    return out


def labelled(labels: DataFrame) -> DataFrame:
    """(doc_id, toxic) of the rows that may be learned from: crc32 of the doc_id's text modulo 4 is not 2."""
    known = labels.filter("doc_id is not null and toxic is not null").filter(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 != 2)
    return known.groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))


def ragged(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The places of stretches that begin at ``starts`` and hold ``sizes``, one after another."""
    ends = np.cumsum(sizes)
    return np.repeat(starts - ends + sizes, sizes) + np.arange(ends[-1] if len(ends) else 0)


@dataclass
class Examples:
    """Sparse rows of term counts (CSR) of labelled texts."""

    doc_id: np.ndarray
    label: np.ndarray
    offsets: np.ndarray
    ids: np.ndarray
    counts: np.ndarray

    def pick(self, rows: np.ndarray) -> Examples:
        sizes = np.diff(self.offsets)[rows]
        at = ragged(self.offsets[rows], sizes)
        return Examples(self.doc_id[rows], self.label[rows], np.concatenate(([0], np.cumsum(sizes))), self.ids[at], self.counts[at])


@dataclass
class Model:
    """A block-max index over labelled examples, and the calibration of its votes.

    Examples that are alike stand in one block. A common term is a column of ``tiles`` (one row an example) and of
    ``tops`` (one row a block: the largest weight there). Of any other term, ``entries`` says from where to where its blocks
    stand, each with its number, its largest weight ``peak`` and its postings. Weights are those of unit vectors.
    """

    words: dict[str, int]
    prefixes: dict[str, int]
    idf: np.ndarray
    column: np.ndarray
    tiles: np.ndarray
    tops: np.ndarray
    entries: np.ndarray
    block: np.ndarray
    peak: np.ndarray
    starts: np.ndarray
    postings: np.ndarray
    values: np.ndarray
    examples: np.ndarray
    label: np.ndarray
    mass: np.ndarray
    prior: float
    odds: np.ndarray
    slope: np.ndarray = field(default_factory=lambda: np.zeros(4))

    def __getstate__(self) -> dict:
        """For the broadcast: tiles travel as their few entries, and tops follow from them."""
        at = np.flatnonzero(self.tiles).astype(np.int32 if self.tiles.size < 1 << 31 else np.int64)
        return {k: v for k, v in self.__dict__.items() if k not in ("tiles", "tops")} | {"sparse": (self.tiles.shape, at, self.tiles.reshape(-1)[at])}

    def __setstate__(self, state: dict) -> None:
        shape, at, values = state.pop("sparse")
        self.__dict__.update(state)
        self.tiles = np.zeros(shape, np.float32)
        self.tiles.reshape(-1)[at] = values
        self.tops = self.tiles.reshape(shape[0] // BLOCK, BLOCK, shape[1]).max(axis=1)

    def counted(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(offsets, ids, counts) of the texts' known terms, by id."""
        word, prefix = self.words.get, self.prefixes.get
        keys, counts = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        size = len(self.idf)
        for i, text in enumerate(texts):
            own = word_counts(text)
            n = np.fromiter(own.values(), np.int64, len(own))
            for found in ([word(w, -1) for w in own], [prefix(w[:PREFIX], -1) if len(w) >= PREFIX else -1 for w in own]):
                ids = np.array(found, np.int64)
                known = ids >= 0
                keys.append(ids[known] + i * size)
                counts.append(n[known])
        key, place = np.unique(np.concatenate(keys), return_inverse=True)
        total = np.bincount(place, np.concatenate(counts), len(key))
        offsets = np.searchsorted(key, np.arange(len(texts) + 1) * size)
        return offsets, (key % max(size, 1)).astype(np.int32), total

    def nearest(self, offsets: np.ndarray, ids: np.ndarray, weights: np.ndarray, k: int = NEIGHBOURS) -> tuple[np.ndarray, np.ndarray]:
        """(cosines, examples), one row a text, its k largest cosines by fall, ties to the smaller example; 0 where there are fewer.

        Bounds of all blocks come from tops and peaks. The blocks of highest bound give a first k-th cosine; blocks whose
        bound stays below it are abandoned, and the others are scored.
        """
        n, blocks = len(offsets) - 1, len(self.tops)
        text = np.repeat(np.arange(n), np.diff(offsets))
        common = self.column[ids] >= 0
        query = np.zeros((n, self.tiles.shape[1]), np.float32)
        query[text[common], self.column[ids[common]]] = weights[common]
        rare, owner, weight = ids[~common], text[~common], weights[~common]
        sizes = self.entries[rare + 1] - self.entries[rare]
        entry, owner, weight = ragged(self.entries[rare], sizes).astype(np.int32), np.repeat(owner.astype(np.int32), sizes), np.repeat(weight.astype(np.float32), sizes)
        bound = query @ self.tops.T + np.bincount(owner * blocks + self.block[entry], weight * self.peak[entry], n * blocks).reshape(n, blocks)
        score = np.zeros((n, blocks * BLOCK), np.float32)
        done = np.zeros((n, blocks), bool)

        def fill(wanted: np.ndarray) -> None:
            for b in np.flatnonzero(wanted.any(axis=0)):
                rows = np.flatnonzero(wanted[:, b])
                score[rows, b * BLOCK : (b + 1) * BLOCK] = query[rows] @ self.tiles[b * BLOCK : (b + 1) * BLOCK].T
            hit = wanted[owner, self.block[entry]]
            e, size = entry[hit], (self.starts[entry + 1] - self.starts[entry])[hit]
            at = ragged(self.starts[e], size)
            cell = np.repeat(owner[hit], size) * (blocks * BLOCK) + self.postings[at]
            flat = score.reshape(-1)
            if len(cell):
                low = np.bincount(cell, np.repeat(weight[hit], size) * self.values[at], n * blocks * BLOCK)
                flat += low.astype(np.float32)
            done[wanted] = True

        first = min(FIRST_BLOCKS, blocks)
        wanted = np.zeros((n, blocks), bool)
        np.put_along_axis(wanted, np.argpartition(-bound, first - 1, axis=1)[:, :first], True, axis=1)
        fill(wanted & (bound > 0))
        k = min(k, blocks * BLOCK)
        least = np.maximum(-np.partition(-score, k - 1, axis=1)[:, k - 1], 0)
        fill((bound > 0) & (bound >= least[:, None] - 2 * TIE) & ~done)
        # Ties are ranked by example: all cells within a tie of the k-th stay in until they are sorted.
        rounded = np.round(score / TIE).astype(np.int64) * (blocks * BLOCK) + (blocks * BLOCK - 1 - np.arange(blocks * BLOCK))
        best = np.argpartition(-rounded, k - 1, axis=1)[:, :k]
        best = np.take_along_axis(best, np.argsort(-np.take_along_axis(rounded, best, 1), axis=1), 1)
        return np.take_along_axis(score, best, 1).astype(np.float64), best

    def vectors(self, offsets: np.ndarray, ids: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """Unit TF-IDF weights of rows of counts."""
        return unit(self.idf[ids] * (1 + np.log(counts)), offsets)

    def inputs(self, offsets: np.ndarray, ids: np.ndarray, near: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
        """What the calibration sees of each text: the neighbours' vote, weighted by cosine, and the log-odds of its telling terms, all and the strongest."""
        cosine, rows = near
        share = np.where(cosine > TIE, cosine, 0) * self.mass[rows]
        vote = ((share * self.label[rows]).sum(axis=1) + 0.01 * self.prior) / (share.sum(axis=1) + 0.01)
        odds, some = np.append(self.odds[ids], 0.0), np.diff(offsets) > 0
        telling, strongest = np.add.reduceat(odds, offsets[:-1]) * some, np.maximum.reduceat(odds, offsets[:-1]) * some
        return np.stack([np.ones(len(vote)), vote, np.log1p(telling), strongest], axis=1)

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(x @ self.slope, -30, 30)))

    def score_texts(self, texts: list[str], evidence: bool = False) -> tuple[np.ndarray, list[list[tuple[float, int]]]]:
        """Calibrated scores, and if asked for the evidence: each text's nearest examples as (cosine, doc_id)."""
        scores, found = [np.zeros(0)], []
        for at in range(0, len(texts), TOGETHER):
            offsets, ids, counts = self.counted(texts[at : at + TOGETHER])
            near = self.nearest(offsets, ids, self.vectors(offsets, ids, counts))
            scores.append(self.score(self.inputs(offsets, ids, near)))
            if evidence:
                found += [[(float(v), int(self.examples[j])) for v, j in zip(c, r) if v > TIE] for c, r in zip(*near)]
        return np.concatenate(scores), found


def unit(weights: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Each row's weights scaled to length one."""
    norm = np.sqrt(np.add.reduceat(np.append(weights**2, 0.0), offsets[:-1]) * (np.diff(offsets) > 0)) if len(offsets) > 1 else np.zeros(0)
    return weights / np.repeat(np.where(norm > 0, norm, 1), np.diff(offsets))


def telling_odds(pos: np.ndarray, n1: int, neg: np.ndarray, n0: int) -> np.ndarray:
    """Log-odds of terms in pos of n1 toxic and neg of n0 other examples; 0 unless they speak for toxic with G-squared MIN_G2."""
    total, out = pos + neg, np.zeros(len(pos))
    for seen, n in ((pos, n1), (neg, n0)):
        for x, expected in ((seen, total * n / max(n1 + n0, 1)), (n - seen, (n1 + n0 - total) * n / max(n1 + n0, 1))):
            out += 2 * np.where(x > 0, x * np.log(np.maximum(x, 1e-12) / np.maximum(expected, 1e-12)), 0)
    odds = np.log((pos + 0.5) / (n1 + 1)) - np.log((neg + 0.5) / (n0 + 1))
    return np.where((out >= MIN_G2) & (odds > 0), odds, 0)


def alike_order(rows: Examples, df: np.ndarray) -> np.ndarray:
    """Examples by their most weighty term among the 64 most common ones, then by size, so that a block's examples are alike."""
    common = np.full(len(df), -1)
    common[np.argsort(-df, kind="stable")[:64]] = np.arange(min(64, len(df)))
    owner = np.repeat(np.arange(len(rows.label)), np.diff(rows.offsets))
    value = np.where(common[rows.ids] >= 0, rows.counts, 0)
    leader = np.full(len(rows.label), -1)
    by = np.lexsort((-common[rows.ids], value, owner))
    leader[owner[by]] = np.where(value[by] > 0, common[rows.ids[by]], -1)
    return np.lexsort((rows.doc_id, np.diff(rows.offsets), leader))


def build(words: dict[str, int], prefixes: dict[str, int], rows: Examples, rates: tuple[float, float]) -> Model:
    """Index all ``rows`` on all their terms; ``rates`` are the shares of each label that the sample holds."""
    size = len(words) + len(prefixes)
    df = np.bincount(rows.ids, minlength=size)
    rows = rows.pick(alike_order(rows, df))
    n, blocks = len(rows.label), max(1, -(-len(rows.label) // BLOCK))
    idf = np.log1p(n / np.maximum(df, 1))
    owner = np.repeat(np.arange(n), np.diff(rows.offsets))
    value = unit(idf[rows.ids] * (1 + np.log(rows.counts)), rows.offsets)
    common = np.flatnonzero(df >= max(2, n * DENSE_SHARE))
    column = np.full(size, -1, np.int32)
    column[common] = np.arange(len(common))
    tiles = np.zeros((blocks * BLOCK, len(common)), np.float32)
    dense = column[rows.ids] >= 0
    tiles[owner[dense], column[rows.ids[dense]]] = value[dense]
    order = np.lexsort((owner[~dense], rows.ids[~dense]))
    term, place, weight = rows.ids[~dense][order].astype(np.int64), owner[~dense][order], value[~dense][order]
    key = term * blocks + place // BLOCK
    new = np.flatnonzero(np.diff(key, prepend=-1))
    label = rows.label.astype(float)
    pos = np.bincount(rows.ids, label[owner], minlength=size)
    n1 = int(label.sum())
    return Model(
        words, prefixes, idf, column, tiles, tiles.reshape(blocks, BLOCK, len(common)).max(axis=1),
        np.searchsorted(term[new], np.arange(size + 1)).astype(np.int32), (key[new] % blocks).astype(np.int32),
        np.maximum.reduceat(weight, new).astype(np.float32) if len(new) else np.zeros(0, np.float32),
        np.append(new, len(term)).astype(np.int32), place.astype(np.int32), weight.astype(np.float32),
        np.append(rows.doc_id, np.zeros(blocks * BLOCK - n, np.int64)), np.append(label, np.zeros(blocks * BLOCK - n)),
        np.append(np.where(label == 1, 1 / rates[1], 1 / rates[0]), np.zeros(blocks * BLOCK - n)),
        (n1 / rates[1]) / max(n1 / rates[1] + (n - n1) / rates[0], 1e-9), telling_odds(pos, n1, df - pos, n - n1),
    )


def calibrate(xs: np.ndarray, ys: np.ndarray, ws: np.ndarray) -> np.ndarray:
    """Logistic regression by Newton steps, lightly held to zero."""
    beta, ridge = np.zeros(xs.shape[1]), np.diag([1e-3] + [1e-2] * (xs.shape[1] - 1))
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(xs @ beta, -30, 30)))
        grad = xs.T @ (ws * (ys - p)) - ridge @ beta
        hess = (xs * (ws * p * (1 - p))[:, None]).T @ xs + ridge
        step = np.linalg.solve(hess, grad)
        beta = beta + np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return beta


def fitted(words: dict[str, int], prefixes: dict[str, int], rows: Examples, fold: np.ndarray, rates: tuple[float, float]) -> Model:
    """The index over all rows, calibrated on rows that are scored by indexes over the other folds."""
    n1 = int(rows.label.sum())
    if n1 in (0, len(rows.label)):
        final = build(words, prefixes, rows, rates)
        final.slope = np.array([30.0 if n1 else -30.0, 0, 0, 0])
        return final
    xs, ys = [], []
    for held in range(FOLDS):
        rest, out = rows.pick(np.flatnonzero(fold != held)), rows.pick(np.flatnonzero(fold == held))
        part, known = build(words, prefixes, rest, rates), np.bincount(rest.ids, minlength=len(words) + len(prefixes)) > 0
        for at in range(0, len(out.label), TOGETHER):
            some = out.pick(np.arange(at, min(at + TOGETHER, len(out.label))))
            owner, seen = np.repeat(np.arange(len(some.label)), np.diff(some.offsets)), known[some.ids]
            offsets = np.concatenate(([0], np.cumsum(np.bincount(owner[seen], minlength=len(some.label)))))
            ids, counts = some.ids[seen], some.counts[seen]
            xs.append(part.inputs(offsets, ids, part.nearest(offsets, ids, part.vectors(offsets, ids, counts))))
            ys.append(some.label)
        del part, rest, out
    ys = np.concatenate(ys).astype(float)
    final = build(words, prefixes, rows, rates)
    final.slope = calibrate(np.concatenate(xs), ys, np.where(ys == 1, 1 / rates[1], 1 / rates[0]))
    return final


def sample(docs: DataFrame, labels: DataFrame, per_label: int) -> tuple[pa.Table, dict[int, int]]:
    """(doc_id, toxic, fold, words, counts) of at most ``per_label`` rows of each label, by doc_id, and how many rows there are of each."""
    known = labelled(labels)
    sizes = {int(r.toxic): r["count"] for r in known.groupBy("toxic").count().collect()}
    rank = F.xxhash64("doc_id", F.lit(17))
    zero, one = (known.filter(F.col("toxic") == y).orderBy(rank, "doc_id").limit(per_label) for y in (0, 1))
    picked = zero.unionByName(one).withColumn("fold", F.pmod(F.xxhash64("doc_id", F.lit(18)), F.lit(FOLDS)).cast("int"))
    # The picked rows are at most 2 * per_label, 16 bytes each. One text for each doc_id: the smallest.
    texts = docs.join(F.broadcast(picked), "doc_id").groupBy("doc_id", "toxic", "fold").agg(F.min(F.coalesce("text", F.lit(""))).alias("text"))

    @released
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            own = [word_counts(t.as_py()) for t in b.column("text")]
            words, counts = pa.array([list(c) for c in own], pa.list_(pa.string())), pa.array([list(c.values()) for c in own], pa.list_(pa.int32()))
            yield pa.record_batch([*(b.column(c) for c in ("doc_id", "toxic", "fold")), words, counts], names=["doc_id", "toxic", "fold", "words", "counts"])

    return texts.mapInArrow(count, "doc_id long, toxic int, fold int, words array<string>, counts array<int>").toArrow().sort_by("doc_id").combine_chunks(), sizes


def _column(found: pa.Table, name: str) -> pa.Array:
    column = found.column(name).combine_chunks()
    return column.chunk(0) if isinstance(column, pa.ChunkedArray) else column


def with_prefixes(words: pa.DictionaryArray, counts: np.ndarray, owner: np.ndarray) -> tuple[dict[str, int], dict[str, int], np.ndarray, np.ndarray, np.ndarray]:
    """(words, prefixes, offsets, ids, counts): the counts of each text's words, and of its words' prefixes."""
    known = {w: i for i, w in enumerate(words.dictionary.to_pylist())}
    prefixes: dict[str, int] = {}
    of_word = np.array([prefixes.setdefault(w[:PREFIX], len(known) + len(prefixes)) if len(w) >= PREFIX else -1 for w in known], np.int64)
    size = len(known) + len(prefixes)
    ids = words.indices.to_numpy(zero_copy_only=False).astype(np.int64)
    of = of_word[ids] if len(ids) else ids
    both, more = owner * size + ids, (owner * size + of)[of >= 0]
    # Words are distinct within a text; prefixes are not, so their counts are summed.
    more, place = np.unique(more, return_inverse=True)
    summed = np.bincount(place, counts[of >= 0], len(more)).astype(np.int32)
    key = np.concatenate([both, more])
    order = np.argsort(key, kind="stable")
    key, total = key[order], np.concatenate([counts.astype(np.int32), summed])[order]
    n = int(owner[-1]) + 1 if len(owner) else 0
    return known, prefixes, np.searchsorted(key, np.arange(n + 1) * size), (key % max(size, 1)).astype(np.int32), total


def fit(docs: DataFrame, labels: DataFrame, per_label: int = EXAMPLES_PER_LABEL) -> Model:
    """Fit on at most ``per_label`` labelled rows of each label, on all their terms; what reaches the driver is bounded by that.

    For calibration every fold is scored by a model fitted on the other folds, weights of terms included.
    """
    found, sizes = sample(docs, labels, per_label)
    counts = _column(found, "counts")
    lengths = np.array(counts.value_lengths().to_numpy(zero_copy_only=False), np.int64)
    owner = np.repeat(np.arange(len(lengths)), lengths)
    words, prefixes, offsets, ids, total = with_prefixes(_column(found, "words").flatten().dictionary_encode(), counts.flatten().to_numpy(zero_copy_only=False), owner)
    # Texts without words at the end have no place in ``owner``.
    offsets = np.concatenate([offsets, np.full(len(lengths) + 1 - len(offsets), len(ids), np.int64)])
    rows = Examples(_column(found, "doc_id").to_numpy(zero_copy_only=False), _column(found, "toxic").to_numpy(zero_copy_only=False).astype(np.int64), offsets, ids, total)
    rates = tuple(min(1.0, min(per_label, sizes[y]) / sizes[y]) if sizes.get(y) else 1.0 for y in (0, 1))
    fold = _column(found, "fold").to_numpy(zero_copy_only=False)
    del found, counts, owner
    model = fitted(words, prefixes, rows, fold, rates)
    trim()
    return model


def _texts(column: pa.Array) -> Iterator[list[str]]:
    for at in range(0, len(column), TOGETHER):
        yield [t or "" for t in column.slice(at, TOGETHER).to_pylist()]


def score_documents(docs: DataFrame, labels: DataFrame, evidence: bool = True, per_label: int = EXAMPLES_PER_LABEL) -> DataFrame:
    """One row per row of ``docs``: doc_id, held_out, score, predicted, and evidence (nearest examples) if asked for.

    Null texts count as empty; texts without a term of the sample get the score of a vote at the prior.
    held_out is false for a null doc_id. Without labels of one kind every score is that of the other. The
    model (at most 2 * per_label examples) is broadcast; documents are scored where they are read.
    """
    model = fit(docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text")), labels, per_label)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @released
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = shared.value
        trim()  # what the model came in
        for b in slices(batches):
            scores, found = [np.zeros(0)], []
            for texts in _texts(b.column("text")):
                s, e = tool.score_texts(texts, evidence)
                scores.append(s)
                found += e
            columns = [b.column("doc_id"), b.column("held_out"), pa.array(np.concatenate(scores))]
            names = ["doc_id", "held_out", "score"]
            if evidence:
                columns.append(pa.array([[{"doc_id": i, "cosine": v} for v, i in e] for e in found], pa.list_(pa.struct([("doc_id", pa.int64()), ("cosine", pa.float64())]))))
                names.append("evidence")
            yield pa.record_batch(columns, names=names)

    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held.alias("held_out"), F.col("text").cast("string").alias("text"))
    out = small_batches(rows).mapInArrow(run, "doc_id long, held_out boolean, score double" + ", evidence array<struct<doc_id: long, cosine: double>>" * evidence)
    return out.withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))


def drop_toxic(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that are not predicted toxic, with all their columns; each row is judged by its own text."""
    model = fit(docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text")), labels)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    @released
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = shared.value
        trim()  # what the model came in
        for b in slices(batches):
            yield b.filter(pa.array(np.concatenate([np.zeros(0, bool), *(tool.score_texts(texts)[0] < THRESHOLD for texts in _texts(b.column(at).cast(pa.string())))])))

    return small_batches(docs).mapInArrow(run, docs.schema)


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels"), evidence=False)
