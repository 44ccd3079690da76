"""Byte-pair encoding by backtracking over longest matches, and decoding through an offset table."""

from __future__ import annotations

import hashlib
import json
import struct
from collections.abc import Iterator
from functools import lru_cache
from itertools import islice

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from profilespark.llm.common import released, slices, small_batches, table

#: Fixed value: the pattern by which byte-level vocabularies of this kind split text before merging.
PIECES = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Pieces kept with their ids, twice so many at most (a newer and an older half); longer pieces are encoded each time.
CACHE_PIECES, CACHE_LENGTH = 1 << 17, 32
#: Texts longer than this are split into pieces as a stream.
LONG_TEXT, STREAM = 1 << 20, 1 << 16
NEVER = 1 << 60


def byte_alphabet() -> dict[str, int]:
    """Printable stand-ins of bytes: visible Latin-1 characters stand for themselves, the others for 256 onwards."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class BytePairCodec:
    """Exact merges in linear time for one vocabulary file in the tokenizers JSON format.

    An automaton over all tokens gives the longest token at each place. The encoder goes forward by longest
    matches, checks each against the token before it, and steps back to shorter ones where the pair could
    not stand side by side in a merged text. A place once left as dead is never entered again.
    """

    def __init__(self, spec: str):
        config = json.loads(spec)
        model, alphabet = config["model"], byte_alphabet()
        if model["type"] != "BPE" or config["normalizer"] or config["pre_tokenizer"]["type"] != "ByteLevel":
            raise ValueError("a byte-level BPE vocabulary without normaliser is needed")
        self.special = {t["content"]: t["id"] for t in config["added_tokens"]}
        size = 1 + max([*model["vocab"].values(), *self.special.values()])
        raw = [b""] * size
        for text, i in model["vocab"].items():
            raw[i] = bytes(alphabet[c] for c in text)
        for text, i in self.special.items():
            raw[i] = text.encode()
        self.raw, self.length = raw, [len(x) for x in raw]
        self.made = [NEVER] * size  # the rank of the merge that makes a token; -1 for single bytes
        self.parts: list[tuple[int, int] | None] = [None] * size
        self.rank: dict[tuple[int, int], int] = {}
        for text, i in model["vocab"].items():
            if len(text) == 1:
                self.made[i] = -1
        for rank, merge in enumerate(model["merges"]):
            left, right = merge.split(" ") if isinstance(merge, str) else merge
            a, b, whole = model["vocab"][left], model["vocab"][right], model["vocab"][left + right]
            if self.parts[whole]:
                raise ValueError("two merges make one token")
            self.rank[a, b], self.parts[whole], self.made[whole] = rank, (a, b), rank
        self.fits = lru_cache(1 << 17)(self._fits)
        usable = [i for i in model["vocab"].values() if self.made[i] == -1]
        stands = set(usable)
        for i in sorted((i for i in model["vocab"].values() if 0 <= self.made[i] < NEVER), key=self.made.__getitem__):
            a, b = self.parts[i]
            if a in stands and b in stands and self._fits(a, b, self.made[i]):
                stands.add(i)
        self.automaton = ahocorasick.Automaton()
        by_text = {raw[i].decode("latin-1"): i for i in stands}
        for text, i in by_text.items():
            self.automaton.add_word(text, i)
        self.automaton.make_automaton()
        #: The longest token that is a proper prefix of each token.
        self.shorter = [-1] * size
        for text, i in by_text.items():
            self.shorter[i] = next((by_text[text[:k]] for k in range(len(text) - 1, 0, -1) if text[:k] in by_text), -1)
        self.offsets = np.concatenate(([0], np.cumsum(self.length)))[:-1]
        self.lengths, self.blob = np.array(self.length), np.frombuffer(b"".join(raw), np.uint8)
        self.pattern = regex.compile(PIECES)
        self.at_special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.cache: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def _fits(self, left: int, right: int, undone: int = NEVER) -> bool:
        """Whether the two tokens can be neighbours after all merges.

        Undoing merges from the latest to the earliest, a merge across the border must never have been due
        before the one just undone. Of equal ranks the left one comes first.
        """
        made, parts, rank = self.made, self.parts, self.rank
        while True:
            across = rank.get((left, right))
            if across is not None and across < undone:
                return False
            if made[left] > made[right]:
                undone = made[left]
                left = parts[left][1]
            elif made[right] >= 0:
                undone = made[right] + 1
                right = parts[right][0]
            else:
                return True

    def merge(self, piece: bytes) -> list[int]:
        """Token ids of one piece, as merging by rank gives them."""
        n, length, shorter, fits = len(piece), self.length, self.shorter, self.fits
        # The way by longest matches alone is right if each pair on it fits; else it is where backtracking starts.
        straight = [token for _, token in self.automaton.iter_long(piece.decode("latin-1"))]
        if all(map(fits, straight, straight[1:])):
            return straight
        longest = [-1] * (n + 1)
        for end, token in self.automaton.iter(piece.decode("latin-1")):
            start = end + 1 - length[token]
            if longest[start] < 0 or length[longest[start]] < length[token]:
                longest[start] = token
        open_, out, at, token = bytearray(b"\x01") * (n + 1), [], 0, longest[0]
        while at < n:
            end = at + length[token]
            if open_[end] and (not out or fits(out[-1], token)):
                out.append(token)
                at, token = end, longest[end]
            elif shorter[token] >= 0:
                token = shorter[token]
            else:
                open_[at] = 0
                if not out:
                    raise ValueError("a byte is missing in the vocabulary")
                token = out.pop()
                at -= length[token]
        return out

    def _packed(self, piece: str) -> bytes:
        """Ids of a piece that ``cache`` does not hold: from the older half of what is remembered, or merged."""
        found = self.cache.get(piece)
        if found is None:
            found = self.older.get(piece)
            if found is None:
                ids = self.merge(piece.encode("utf-8", "replace"))
                found = struct.pack(f"<{len(ids)}I", *ids)
            if len(piece) <= CACHE_LENGTH:
                if len(self.cache) >= CACHE_PIECES:
                    self.older, self.cache = self.cache, {}
                self.cache[piece] = found
        return found

    def encode(self, text: str) -> bytes:
        """Ids of a text as little-endian unsigned 32-bit integers; special tokens in it are recognised."""
        if self.at_special and any(s in text for s in self.special):
            spans = self.at_special.split(text)
        else:
            spans = [text]
        out, packed = [], self._packed
        for span in spans:
            if span in self.special:
                out.append(self.special[span].to_bytes(4, "little"))
            elif len(span) <= LONG_TEXT:
                known = self.cache.get
                out += [known(p) or packed(p) for p in self.pattern.findall(span)]
            else:
                pieces = (m.group() for m in self.pattern.finditer(span))
                while some := list(islice(pieces, STREAM)):
                    known = self.cache.get
                    out.append(b"".join([known(p) or packed(p) for p in some]))
        return b"".join(out)

    def decode(self, ids: bytes) -> bytes:
        """UTF-8 of the text that the ids stand for, gathered from the vocabulary's bytes by offset."""
        tokens, out = np.frombuffer(ids, "<u4"), []
        for at in range(0, len(tokens), STREAM):
            some = tokens[at : at + STREAM]
            n = self.lengths[some]
            ends = np.cumsum(n)
            out.append(self.blob[np.repeat(self.offsets[some] - ends + n, n) + np.arange(ends[-1])].tobytes())
        return b"".join(out).decode("utf-8", "replace").encode()


_codecs: dict[str, BytePairCodec] = {}


def codec(spec: str) -> BytePairCodec:
    """One codec for each vocabulary and worker."""
    key = hashlib.sha256(spec.encode()).hexdigest()
    if key not in _codecs:
        _codecs[key] = BytePairCodec(spec)
    return _codecs[key]


def vocabulary(path: str | None = None) -> str:
    """The vocabulary file's text; by default the public byte-level one of 50k tokens."""
    if path is None:
        from profilespark import _tokenizer_assets

        path = _tokenizer_assets.path("byte_bpe_50k.json")
    with open(path, encoding="utf-8") as f:
        return f.read()


def encode_documents(docs: DataFrame, path: str | None = None, ids: bool = True, keep: tuple[str, ...] = ()) -> DataFrame:
    """One row per row of ``docs``: doc_id, the columns ``keep``, n_tokens, ids_sha256, decoded_sha256, and token_ids if ``ids``.

    Null texts count as empty (no tokens). Whole texts are encoded, of any length, each row on its own, so
    there is no shuffle; an empty table gives an empty result. The vocabulary (1.5 MB) is read on the driver from
    ``path`` and broadcast.
    """
    spark = docs.sparkSession
    spec = spark.sparkContext.broadcast(vocabulary(path))
    kept = ["doc_id", *keep]

    @released
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = codec(spec.value)
        for b in slices(batches):
            counts, tokens, before, after = [], [], [], []
            for text in b.column("text"):
                packed = tool.encode(text.as_py() or "")
                counts.append(len(packed) // 4)
                before.append(hashlib.sha256(packed).hexdigest())
                after.append(hashlib.sha256(tool.decode(packed)).hexdigest())
                if ids:
                    tokens.append(packed)
            columns = [*(b.column(c) for c in kept), pa.array(counts, pa.int64()), pa.array(before), pa.array(after)]
            names = [*kept, "n_tokens", "ids_sha256", "decoded_sha256"]
            if ids:
                offsets = np.concatenate(([0], np.cumsum(counts))).astype(np.int32)
                values = np.frombuffer(b"".join(tokens), "<u4").view(np.int32)
                columns.append(pa.ListArray.from_arrays(pa.array(offsets), pa.array(values)))
                names.append("token_ids")
            yield pa.record_batch(columns, names=names)

    rows = docs.select(*kept, docs["text"].cast("string").alias("text"))
    types = ", ".join(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in kept)
    return small_batches(rows).mapInArrow(run, f"{types}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", token_ids array<int>" * ids)


def op3_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_documents(table(spark, sf_dir, "documents").select("doc_id", "text"), ids=False)
