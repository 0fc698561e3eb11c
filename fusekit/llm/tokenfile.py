"""Token ids in files of patched frame-of-reference blocks.

A block holds up to 128 ids: the block minimum is subtracted, the differences are packed at the width
that 90 % of the block's values need at most (at the full width where exceptions would cost more), and the bits that
do not fit go to an exception list of places and high parts. A file has the ids of many documents one
after another in ascending id order, an index of block starts and an index of documents, so any range of
ids or any document is read from the few blocks that hold it.

Layout, little-endian: magic, counts (documents, ids, blocks), then document ids (int64), tokens of each
document (uint32), then of each block: start in the data (uint64), minimum (uint32), width (uint8),
exceptions (uint8); then the data, and the CRC-32 of all before it.

Files are written by the executors into the shared folder under names that no other attempt uses; only
those in the manifest (which Spark commits) count, so a lost executor's leavings are never read.

Cases: null and empty texts have the end id alone. Rows with one id stand next to each other, ordered by
text; a null id counts as the least integer and is read back as null. A text of any length is encoded as a
whole. An empty table gives an empty manifest. Only the id and text columns are read, so others may have
any names.
"""

from __future__ import annotations

import re
import struct
import uuid
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from fusekit.llm.blocks import TextBlock, chunks, text_block, word_hashes, words_of
from fusekit.session import scratch_path, shuffle_partitions, table, written

MAGIC = b"PFOR\x01\0\0\0"
BLOCK = 128
PERCENTILE = 90
IDS_PER_FILE = 1 << 20
SLAB = 1 << 17
CHUNK_BYTES = 1 << 20
_INDEX = np.dtype([("start", "<u8"), ("low", "<u4"), ("width", "u1"), ("exceptions", "u1")])


def bit_widths(values: np.ndarray) -> np.ndarray:
    return np.frexp(values.astype(np.float64))[1].astype(np.int8)


def pack_blocks(ids: np.ndarray) -> tuple[np.ndarray, bytes]:
    """Index and data of the blocks of ``ids`` (unsigned 32-bit)."""
    n = -(-len(ids) // BLOCK)
    index = np.zeros(n, dtype=_INDEX)
    if not n:
        return index, b""
    grid = np.full(n * BLOCK, ids[-1], dtype=np.int64)
    grid[: len(ids)] = ids
    grid = grid.reshape(n, BLOCK)
    low = grid.min(axis=1)
    delta = grid - low[:, None]
    widths = bit_widths(delta)
    need = np.sort(widths, axis=1)
    full = need[:, -1].astype(np.int64)
    # cost in bytes at the percentile's width and at the full width: an exception takes 5
    at = need[:, BLOCK * PERCENTILE // 100].astype(np.int64)
    over = (widths > at[:, None]).sum(axis=1)
    width = np.where(16 * at + 5 * over < 16 * full, at, full)
    late = widths > width[:, None]
    counts = late.sum(axis=1)
    index["low"], index["width"], index["exceptions"] = low, width, counts
    size = 16 * width + 5 * counts
    index["start"] = np.cumsum(size) - size
    data = np.zeros(int(size.sum()), dtype=np.uint8)
    for w in np.unique(width).tolist():
        same = np.flatnonzero(width == w) if w else ()
        for a in range(0, len(same), 1024):  # a bit takes a byte meanwhile
            rows = same[a : a + 1024]
            bits = np.empty((len(rows), BLOCK, w), dtype=np.uint8)
            for b in range(w):
                bits[:, :, b] = (delta[rows] >> (w - 1 - b)) & 1
            data[index["start"][rows].astype(np.int64)[:, None] + np.arange(16 * w)] = np.packbits(bits.reshape(len(rows), BLOCK * w), axis=1)
    row, place = np.nonzero(late)
    nth = np.arange(len(row)) - np.repeat(np.cumsum(counts) - counts, counts)
    base = index["start"][row].astype(np.int64) + 16 * width[row]
    data[base + nth] = place
    high = (delta[row, place] >> width[row]).astype("<u4").view(np.uint8).reshape(-1, 4)
    data[(base + counts[row] + 4 * nth)[:, None] + np.arange(4)] = high
    return index, data.tobytes()


def unpack_blocks(index: np.ndarray, data: np.ndarray, origin: int = 0) -> np.ndarray:
    """All values of the blocks in ``index``; ``data`` begins at the data offset ``origin``."""
    n = len(index)
    out = np.zeros((n, BLOCK), dtype=np.int64)
    start, width, counts = index["start"].astype(np.int64) - origin, index["width"].astype(np.int64), index["exceptions"].astype(np.int64)
    for w in np.unique(width).tolist():
        rows = np.flatnonzero(width == w)
        if w:
            bits = np.unpackbits(data[start[rows][:, None] + np.arange(16 * w)], axis=1).reshape(len(rows), BLOCK, w)
            value = np.zeros((len(rows), BLOCK), dtype=np.int64)
            for b in range(w):
                value = value << 1 | bits[:, :, b]
            out[rows] = value
    row = np.repeat(np.arange(n), counts)
    nth = np.arange(len(row)) - np.repeat(np.cumsum(counts) - counts, counts)
    base = start[row] + 16 * width[row]
    place = data[base + nth]
    high = np.ascontiguousarray(data[(base + counts[row] + 4 * nth)[:, None] + np.arange(4)]).view("<u4").ravel().astype(np.int64)
    out[row, place] |= high << width[row]
    return (out + index["low"].astype(np.int64)[:, None]).ravel()


def file_bytes(doc_ids: np.ndarray, counts: np.ndarray, ids: np.ndarray) -> bytes:
    slabs = [pack_blocks(ids[a : a + SLAB]) for a in range(0, len(ids), SLAB)] or [pack_blocks(ids)]
    base = 0
    for part, raw in slabs:
        part["start"] += np.uint64(base)
        base += len(raw)
    index, data = np.concatenate([part for part, _ in slabs]), b"".join([raw for _, raw in slabs])
    body = MAGIC + struct.pack("<QQQ", len(doc_ids), len(ids), len(index)) + doc_ids.astype("<i8").tobytes() + counts.astype("<u4").tobytes() + index.tobytes() + data
    return body + struct.pack("<I", zlib.crc32(body))


class TokenFile:
    """A file image: its documents, and their ids from the blocks that hold them."""

    def __init__(self, raw: bytes, verify: bool = True):
        if raw[:8] != MAGIC or verify and zlib.crc32(raw[:-4]) != struct.unpack("<I", raw[-4:])[0]:
            raise ValueError("not a whole token file")
        n_docs, self.n_ids, n_blocks = struct.unpack("<QQQ", raw[8:32])
        at = 32
        self.doc_ids = np.frombuffer(raw, "<i8", n_docs, at)
        self.counts = np.frombuffer(raw, "<u4", n_docs, at := at + 8 * n_docs).astype(np.int64)
        self.index = np.frombuffer(raw, _INDEX, n_blocks, at := at + 4 * n_docs)
        self.data = np.frombuffer(raw, np.uint8)[at + _INDEX.itemsize * n_blocks : -4]
        self.first = np.concatenate([[0], np.cumsum(self.counts)])

    def ids(self, first: int = 0, count: int | None = None) -> np.ndarray:
        last = self.n_ids if count is None else min(self.n_ids, first + count)
        if last <= first:
            return np.zeros(0, np.int64)
        a = first // BLOCK
        return unpack_blocks(self.index[a : -(-last // BLOCK)], self.data)[first - a * BLOCK : last - a * BLOCK]

    def document(self, i: int) -> np.ndarray:
        return self.ids(int(self.first[i]), int(self.counts[i]))


@lru_cache(maxsize=2)
def _library(path: str):
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a worker has one core
    from tokenizers import Tokenizer

    found = Tokenizer.from_file(path)
    found.no_padding()
    found.no_truncation()
    return found


class WordEncoder:
    """Encodes texts with the tokenizers library, each run of bytes between ASCII white space once.

    For vocabularies that drop white space and fold case, as word-BPE files do: no rule of theirs looks
    across white space. Runs are told apart by 64-bit hashes of their folded bytes; those not met before
    go to the library together and are remembered by the worker, over tasks too.
    """

    #: Runs that the vocabulary's pattern cuts into one piece, or two with the mark at the end.
    SIMPLE = re.compile("[a-z\u00e0-\u00f6\u00f8-\u00ff]+([.,;:!?]?)")

    def __init__(self, path: str, remembered: int = 1_000_000):
        self.library, self.remembered = _library(path), remembered
        special = [(t.content, i) for i, t in self.library.get_added_tokens_decoder().items() if t.special]
        self.between, self.between_id = special[-1]
        self.marks = tuple(s for s, _ in special)
        vocab = self.library.get_vocab()
        self.ends = np.zeros(max(vocab.values()) + 1, dtype=bool)
        self.ends[[i for t, i in vocab.items() if t.endswith("</w>")]] = True
        self.forget()

    def forget(self) -> None:
        self.keys, self.slots = np.zeros(0, np.uint64), np.zeros(0, np.int32)  # sorted hashes of known runs
        self.first, self.flat = np.zeros(1, np.int64), np.zeros(0, np.uint32)

    def _find(self, kinds: np.ndarray) -> np.ndarray:
        """Slots of the hashes, -1 for those not met before."""
        if not len(self.keys):
            return np.full(len(kinds), -1, np.int64)
        at = np.minimum(np.searchsorted(self.keys, kinds), len(self.keys) - 1)
        return np.where(self.keys[at] == kinds, self.slots[at], -1)

    def _ids(self, text: str) -> np.ndarray:
        return np.array(self.library.encode_batch_fast([text], add_special_tokens=False)[0].ids, dtype=np.uint32)

    def _encode_runs(self, runs: list[str]) -> tuple[list[int], np.ndarray, np.ndarray]:
        """Places of the runs in the order in which they were encoded, their numbers of ids, and the ids."""
        order: list[int] = []
        sizes: list[np.ndarray] = []
        flat: list[np.ndarray] = []
        match, pieces, rest = self.SIMPLE.fullmatch, [], []
        for i, r in enumerate(runs):
            m = match(r)
            if m is None:
                rest.append(i)
            else:
                pieces.append((i, 2 if m[1] else 1))
        for a in range(0, len(pieces), 5000):
            some = pieces[a : a + 5000]
            ids = self._ids(" ".join([runs[i] for i, _ in some]))
            cut = np.flatnonzero(self.ends[ids]) + 1
            last = np.cumsum([n for _, n in some])
            if len(cut) != last[-1]:
                rest += [i for i, _ in some]
                continue
            order += [i for i, _ in some]
            sizes.append(np.diff(cut[last - 1], prepend=0))
            flat.append(ids)
        alone = [i for i in rest if any(m in runs[i] for m in self.marks)]
        rest = [i for i in rest if not any(m in runs[i] for m in self.marks)] if alone else rest
        for a in range(0, len(rest), 2000):
            some = rest[a : a + 2000]
            ids = self._ids(self.between.join([runs[i] for i in some]))
            cut = np.flatnonzero(ids == self.between_id)
            order += some
            sizes.append(np.diff(cut, prepend=-1, append=len(ids)) - 1)
            flat.append(ids[ids != self.between_id])
        for i in alone:
            flat.append(self._ids(runs[i]))
            sizes.append(np.array([len(flat[-1])]))
            order.append(i)
        return order, np.concatenate(sizes), np.concatenate(flat)

    def encode(self, block: TextBlock) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts, one after another, and where each text's begin."""
        words = words_of(block)
        raw = block.data.tobytes()
        fold = b"<|" not in raw and not any(m.encode() in raw for m in self.marks)  # special tokens heed case
        kinds, at, which = np.unique(word_hashes(words, lower=fold), return_index=True, return_inverse=True)
        found = self._find(kinds)
        new = np.flatnonzero(found < 0)
        if len(new) and len(self.keys) + len(new) > self.remembered:
            self.forget()
            new = np.arange(len(kinds))
        if len(new):
            begin, end = words.start[at[new]].tolist(), words.end[at[new]].tolist()
            if fold:
                raw = raw.lower()
            order, sizes, flat = self._encode_runs([raw[a:b].decode() for a, b in zip(begin, end)])
            base = len(self.first) - 1
            keys = np.concatenate([self.keys, kinds[new[order]]])
            by = np.argsort(keys, kind="stable")
            self.keys, self.slots = keys[by], np.concatenate([self.slots, np.arange(base, base + len(order), dtype=np.int32)])[by]
            self.first = np.concatenate([self.first, self.first[-1] + np.cumsum(sizes)])
            self.flat = np.concatenate([self.flat, flat])
            found = self._find(kinds)
        slots = found[which]
        begin = self.first[slots]
        size = self.first[slots + 1] - begin
        total = np.concatenate([[0], np.cumsum(size)])
        ids = self.flat[np.arange(total[-1]) + np.repeat(begin - total[:-1], size)]
        return ids, total[words.first]


@lru_cache(maxsize=2)
def encoder(path: str) -> WordEncoder:
    return WordEncoder(path)


def _default_path() -> str:
    from fusekit import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


_MANIFEST = "part int, seq int, file string, n_docs long, n_ids long"


def write_token_files(docs: DataFrame, path: str, vocab_path: str | None = None, end_id: int = 1, id_column: str = "doc_id", text_column: str = "text", partitions: int | None = None) -> DataFrame:
    """Encode the documents in ascending id order into files under ``path``; returns the manifest.

    Equal ids keep their rows next to each other, ordered by text; a null id counts as the least integer.
    """
    vocab = vocab_path or _default_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow.fs import FileSystem

        fs, root = FileSystem.from_uri(path)
        encode, part, seq = encoder(vocab).encode, TaskContext.get().partitionId(), 0
        doc_ids: list[int] = []
        sizes: list[np.ndarray] = []
        ids: list[np.ndarray] = []
        held, made = 0, False

        def flush():
            name = f"part-{part:06d}-{seq:05d}-{uuid.uuid4().hex}.pfor"
            with fs.open_output_stream(f"{root}/{name}") as out:
                out.write(file_bytes(np.array(doc_ids, dtype=np.int64), np.concatenate(sizes), np.concatenate(ids)))
            return pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "seq": pa.array([seq], pa.int32()), "file": [name], "n_docs": [len(doc_ids)], "n_ids": [held]})

        for batch in batches:
            for some in chunks(batch, text_column, CHUNK_BYTES):
                if not made:
                    fs.create_dir(root, recursive=True)
                    made = True
                got, first = encode(text_block(some.column(text_column)))
                doc_ids += [-(1 << 63) if i is None else i for i in some.column(id_column).to_pylist()]
                sizes.append(np.diff(first) + 1)
                ids.append(np.insert(got, first[1:], np.uint32(end_id)))
                held += len(ids[-1])
                if held >= IDS_PER_FILE:
                    yield flush()
                    seq, held, doc_ids, sizes, ids = seq + 1, 0, [], [], []
        if doc_ids:
            yield flush()

    n = partitions or 2 * shuffle_partitions(docs.sparkSession)
    ordered = docs.select(id_column, text_column).repartitionByRange(n, id_column).sortWithinPartitions(id_column, text_column)
    return written(ordered.mapInArrow(run, _MANIFEST), "token-manifest")


def read_token_files(manifest: DataFrame, path: str, id_column: str = "doc_id") -> DataFrame:
    """From the files: each document's id, start among all ids, number of ids and their CRC-32."""
    # one row a file, not a document: a running sum over it is small at any size of the corpus
    placed = manifest.withColumn("start", F.sum("n_ids").over(Window.orderBy("part", "seq").rowsBetween(Window.unboundedPreceding, -1)))
    schema = f"`{id_column}` long, start long, n_tokens long, ids_crc32 long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow.fs import FileSystem

        fs, root = FileSystem.from_uri(path)
        for batch in batches:
            for name, start in zip(batch.column("file").to_pylist(), batch.column("start").to_pylist()):
                with fs.open_input_stream(f"{root}/{name}") as source:
                    found = TokenFile(source.read())
                raw = memoryview(b"".join([found.ids(a, SLAB).astype("<u4").tobytes() for a in range(0, found.n_ids, SLAB)]))
                first = (found.first * 4).tolist()
                crc = [zlib.crc32(raw[a:b]) for a, b in zip(first, first[1:])]
                null = pa.array(found.doc_ids == -(1 << 63))
                ids = pc.if_else(null, None, pa.array(found.doc_ids))
                yield pa.RecordBatch.from_arrays([ids, pa.array(found.first[:-1] + (start or 0)), pa.array(found.counts), pa.array(crc, pa.int64())], names=[id_column, "start", "n_tokens", "ids_crc32"])

    many = max(2, shuffle_partitions(manifest.sparkSession))
    return placed.select("file", "start").repartition(many).mapInArrow(run, schema)


def op8_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch_path(spark, "tokens")
    return read_token_files(write_token_files(table(spark, sf_dir, "documents"), path), path)
