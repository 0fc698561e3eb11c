"""Byte-level BPE encoding and decoding over a contiguous rank array.

A word is held as its parts' ids and the merge rank of each adjacent pair. The lowest rank is searched
by scanning the array, its boundary deleted, and the ranks left and right of it refreshed; this beats a
heap for words of usual length. Words of over ``LONG`` bytes keep linked parts and a heap instead, so
that a text without white space does not cost the square of its length. Encoded words are remembered.

Texts are cut as the vocabulary file says: special tokens first, then words by the file's usual pattern.
Cases: null and empty texts give no ids. Repeated rows give the same ids. An empty table gives an empty
result. Extra columns pass through `encode` and `decode`; a column called ``ids`` or ``decoded`` is replaced.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from fusekit.llm.blocks import map_chunks
from fusekit.session import table

LONG = 160
REMEMBERED = 400_000
_NONE = 1 << 60
#: Fixed values of the byte-level pre-tokeniser: white space, and how texts are cut into words.
SPACE = r"\t-\r\x20\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
#: Blocks whose letters and digits are old enough to be the same in every Unicode version in use. Texts with
#: other characters are cut by the library's own pre-tokeniser, whose tables differ from those of `regex`.
SETTLED = regex.compile(r"[^\x00-\u0557\u1e00-\u2070\u20a0-\u20bf\u3000-\u303f\u3041-\u3096\u4e00-\u9fa5\uac00-\ud7a3]")
WORD_PATTERN = rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{SPACE}\p{{L}}\p{{N}}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+"


def _visible_bytes() -> dict[str, int]:
    """The printable character by which byte-level vocabularies write each byte."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class ByteBpe:
    """Encoder and decoder for a byte-level BPE vocabulary file of the tokenizers library."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        if spec["normalizer"] is not None or spec["pre_tokenizer"]["type"] != "ByteLevel" or spec["pre_tokenizer"]["add_prefix_space"]:
            raise ValueError("only plain byte-level files are read")
        to_byte, vocab = _visible_bytes(), spec["model"]["vocab"]
        self.token_bytes: dict[int, bytes] = {i: bytes(to_byte[c] for c in t) for t, i in vocab.items()}
        self.byte_id = [vocab[c] for c, _ in sorted(to_byte.items(), key=lambda x: x[1])]
        self.pairs: dict[int, int] = {}  # left id and right id -> rank and merged id
        for rank, pair in enumerate(spec["model"]["merges"]):
            left, right = pair.split(" ") if isinstance(pair, str) else pair
            self.pairs[vocab[left] << 32 | vocab[right]] = rank << 32 | vocab[left + right]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.token_bytes |= {i: t.encode() for t, i in self.special.items()}
        self.cut = regex.compile("|".join(regex.escape(t) for t in sorted(self.special, key=len, reverse=True))) if self.special else None
        self.findall = regex.compile(WORD_PATTERN).findall
        self.known: dict[str, bytes] = {}

    def words(self, text: str) -> list[str]:
        if SETTLED.search(text) is None:
            return self.findall(text)
        from tokenizers.pre_tokenizers import ByteLevel

        return [text[a:b] for _, (a, b) in ByteLevel(add_prefix_space=False, use_regex=True).pre_tokenize_str(text)]

    def _word(self, word: bytes) -> list[int]:
        """Ids of one word: the contiguous array of ranks."""
        get, parts = self.pairs.get, [self.byte_id[b] for b in word]
        if len(parts) > LONG:
            return self._long_word(parts)
        ranks = [get(a << 32 | b, _NONE) for a, b in zip(parts, parts[1:])]
        while ranks:
            low = min(ranks)
            if low == _NONE:
                break
            i = ranks.index(low)
            parts[i] = low & 0xFFFFFFFF
            del parts[i + 1], ranks[i]
            if i < len(ranks):
                ranks[i] = get(parts[i] << 32 | parts[i + 1], _NONE)
            if i:
                ranks[i - 1] = get(parts[i - 1] << 32 | parts[i], _NONE)
        return parts

    def _long_word(self, parts: list[int]) -> list[int]:
        get, n = self.pairs.get, len(parts)
        after, before, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        heap = [(r, i) for i in range(n - 1) if (r := get(parts[i] << 32 | parts[i + 1], _NONE)) != _NONE]
        heapq.heapify(heap)
        while heap:
            rank, i = heapq.heappop(heap)
            j = after[i]
            if not alive[i] or j >= n or get(parts[i] << 32 | parts[j]) != rank:
                continue
            parts[i], alive[j], after[i] = rank & 0xFFFFFFFF, False, after[j]
            if after[j] < n:
                before[after[j]] = i
                if (r := get(parts[i] << 32 | parts[after[i]], _NONE)) != _NONE:
                    heapq.heappush(heap, (r, i))
            if before[i] >= 0 and (r := get(parts[before[i]] << 32 | parts[i], _NONE)) != _NONE:
                heapq.heappush(heap, (r, before[i]))
        return [p for p, a in zip(parts, alive) if a]

    def _plain(self, text: str) -> bytes:
        known, words = self.known, self.words(text)
        try:
            return b"".join([known[w] for w in words])
        except KeyError:
            pass
        if len(known) > REMEMBERED:
            known.clear()
        out = []
        for w in words:
            got = known.get(w)
            if got is None:
                got = np.array(self._word(w.encode()), dtype="<u4").tobytes()
                if len(w) <= LONG:
                    known[w] = got
            out.append(got)
        return b"".join(out)

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        if self.cut is None or (first := self.cut.search(text)) is None:
            return self._plain(text)
        out, at = [], 0
        while first is not None:
            out += [self._plain(text[at : first.start()]), np.array([self.special[first.group()]], dtype="<u4").tobytes()]
            at = first.end()
            first = self.cut.search(text, at)
        return b"".join([*out, self._plain(text[at:])])

    def decode(self, ids: bytes) -> str:
        table = self.token_bytes
        return b"".join([table[i] for i in memoryview(ids).cast("I")]).decode("utf-8", "replace")


@lru_cache(maxsize=4)
def load(path: str) -> ByteBpe:
    return ByteBpe(path)


def _default_path() -> str:
    from fusekit import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _texts(column: pa.Array) -> list[str]:
    return [t or "" for t in column.to_pylist()]


def encode(docs: DataFrame, vocab_path: str | None = None, text_column: str = "text") -> DataFrame:
    """The rows with ``ids``, a binary column of little-endian unsigned 32-bit token ids."""
    path, kept = vocab_path or _default_path(), [c for c in docs.columns if c != "ids"]

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        bpe = load(path)
        return pa.RecordBatch.from_arrays([*(batch.column(c) for c in kept), pa.array([bpe.encode(t) for t in _texts(batch.column(text_column))], pa.binary())], names=[*kept, "ids"])

    return map_chunks(docs.select(*kept), each, T.StructType([*(docs.schema[c] for c in kept), T.StructField("ids", T.BinaryType())]), text_column)


def decode(tokens: DataFrame, vocab_path: str | None = None) -> DataFrame:
    """The rows with ``decoded``, the text of their ``ids``."""
    path, kept = vocab_path or _default_path(), [c for c in tokens.columns if c != "decoded"]

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        bpe = load(path)
        return pa.RecordBatch.from_arrays([*(batch.column(c) for c in kept), pa.array([bpe.decode(i or b"") for i in batch.column("ids").to_pylist()], pa.string())], names=[*kept, "decoded"])

    return map_chunks(tokens.select(*kept), each, T.StructType([*(tokens.schema[c] for c in kept), T.StructField("decoded", T.StringType())]), "ids")


def digests(docs: DataFrame, vocab_path: str | None = None, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """Encode, decode and digest in one narrow pass, so that ids and texts need not leave the worker."""
    path = vocab_path or _default_path()

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        bpe, rows = load(path), []
        for text in _texts(batch.column(text_column)):
            ids = bpe.encode(text)
            rows.append((len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(bpe.decode(ids).encode()).hexdigest()))
        counts, a, b = zip(*rows)
        return pa.RecordBatch.from_arrays([batch.column(id_column), pa.array(counts, pa.int64()), pa.array(a), pa.array(b)], names=[id_column, "n_tokens", "ids_sha256", "decoded_sha256"])

    kind = docs.schema[id_column].dataType.simpleString()
    return map_chunks(docs.select(id_column, text_column), each, f"`{id_column}` {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string", text_column)


def op5_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))
