"""Media columns: texts stored as FLAC streams, read back, and their PCM blocks with sample offsets.

A payload is the text's UTF-8 bytes (null: none) with zero bytes appended up to a positive multiple of
64; byte b is the sample b - 128. `store` adds the binary column ``media`` to the rows, `pcm_blocks`
decodes such a column into blocks with the places of their first samples, `write_pcm_blocks` stores these
as a table in which `seek` finds any samples, and `describe` computes features of what is read back from
it. Damaged streams raise, as a checksum says so.

Cases: null and empty texts give 64 zero bytes. Equal texts give equal streams, and repeated rows equal
rows. An empty table gives an empty result. Extra columns pass through `store`, which replaces columns that
are called ``media`` or ``n_bytes``.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from fusekit.llm.blocks import map_chunks, text_block
from fusekit.llm.flac import FlacError, decode_many, encode_many
from fusekit.session import scratch_path, table

UNIT = 64
PCM_BLOCK = 1 << 15
_ROWS = 512


def payloads(column: pa.Array) -> list[bytes]:
    block = text_block(column)
    raw, bounds = block.data.tobytes(), block.bounds.tolist()
    return [raw[a:b] + b"\0" * ((a - b) % UNIT if b > a else UNIT) for a, b in zip(bounds, bounds[1:])]


def store(docs: DataFrame, text_column: str = "text") -> DataFrame:
    """The rows with ``media`` (a FLAC stream of the text) and ``n_bytes`` (of the text itself)."""
    kept = [c for c in docs.columns if c not in ("media", "n_bytes")]

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        sizes = np.diff(text_block(batch.column(text_column)).bounds)
        streams = pa.array(encode_many(payloads(batch.column(text_column))), pa.binary())
        return pa.RecordBatch.from_arrays([*(batch.column(c) for c in kept), pa.array(sizes), streams], names=[*kept, "n_bytes", "media"])

    schema = T.StructType([*(docs.schema[c] for c in kept), T.StructField("n_bytes", T.LongType()), T.StructField("media", T.BinaryType())])
    return map_chunks(docs.select(*kept), each, schema, text_column)


def _nested(part: pa.RecordBatch, id_column: str, block: int) -> pa.RecordBatch:
    streams = part.column("media").to_pylist()
    payloads = decode_many(streams)
    counts = np.array([-(-len(d) // block) for d in payloads], dtype=np.int64)
    offsets = np.concatenate([[0], np.cumsum(counts)])
    first = (np.arange(offsets[-1]) - np.repeat(offsets[:-1], counts)) * block
    sizes = np.minimum(block, np.repeat([len(d) for d in payloads], counts) - first)
    pcm = pa.array([d[a : a + block] for d in payloads for a in range(0, len(d), block)], pa.binary())
    blocks = pa.StructArray.from_arrays([pa.array(first, pa.int64()), pa.array(sizes, pa.int64()), pcm], names=["first_sample", "n_samples", "pcm"])
    digests = [hashlib.sha256(m).hexdigest() for m in streams]
    cols = [part.column(id_column), part.column("n_bytes"), pa.array([len(m) for m in streams], pa.int64()), pa.array(digests), pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), blocks)]
    return pa.RecordBatch.from_arrays(cols, names=[id_column, "n_bytes", "media_bytes", "media_sha256", "blocks"])


def pcm_blocks(media: DataFrame, id_column: str = "doc_id", block: int = PCM_BLOCK) -> DataFrame:
    """id, n_bytes, length and digest of the stream, and its decoded blocks (first_sample, n_samples, pcm) in order."""
    kind = media.schema[id_column].dataType.simpleString()
    schema = f"`{id_column}` {kind}, n_bytes long, media_bytes long, media_sha256 string, blocks array<struct<first_sample: long, n_samples: long, pcm: binary>>"
    return map_chunks(media.select(id_column, "n_bytes", "media"), lambda part: _nested(part, id_column, block), schema, "media")


def write_pcm_blocks(media: DataFrame, path: str, id_column: str = "doc_id", block: int = PCM_BLOCK) -> DataFrame:
    """Store `pcm_blocks` as Parquet and read it back: row groups tell their ids, and blocks where their samples are."""
    blocks = pcm_blocks(media, id_column, block)
    blocks.write.option("compression", "zstd").parquet(path)
    return media.sparkSession.read.schema(blocks.schema).parquet(path)


def seek(spark: SparkSession, path: str, doc_id: int, first: int, count: int, id_column: str = "doc_id") -> bytes:
    """Stored bytes ``first`` to ``first + count`` of one document; the id filter reaches the Parquet scan."""
    row = spark.read.parquet(path).filter(f"`{id_column}` = {int(doc_id)}")
    near = row.select(F.explode(F.filter("blocks", lambda b: (b["first_sample"] < first + count) & (b["first_sample"] + b["n_samples"] > first))).alias("b")).select("b.*")
    rows = near.orderBy("first_sample").collect()  # a request's own blocks
    return b"".join(r.pcm for r in rows)[first - rows[0].first_sample :][:count] if rows else b""


def _feature(data: bytes) -> str:
    x = np.frombuffer(data, dtype=np.uint8).astype(np.int64) - 128
    crossings = int(np.count_nonzero((x[1:] >= 0) != (x[:-1] >= 0)))
    return f"samples={len(x)};min={x.min()};max={x.max()};sum={x.sum()};energy={(x * x).sum()};crossings={crossings};travel={np.abs(np.diff(x)).sum()}"


def describe(blocks: DataFrame, id_column: str = "doc_id") -> DataFrame:
    """Checksums of the stored blocks of each stream, and a string of waveform features."""
    fields = "payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        lists = batch.column("blocks")
        ends = lists.offsets.to_numpy() - lists.offsets[0].as_py()
        starts, sizes, pcm = lists.flatten().flatten()
        stored = text_block(pcm)
        raw, bounds, begin, many = stored.data.tobytes(), stored.bounds, starts.to_numpy(), sizes.to_numpy()
        rows = []
        for a, b in zip(ends[:-1].tolist(), ends[1:].tolist()):
            d = raw[bounds[a] : bounds[b]]
            if (begin[a:b] != np.cumsum(many[a:b]) - many[a:b]).any() or (np.diff(bounds[a : b + 1]) != many[a:b]).any():
                raise FlacError("stored blocks don't join")
            rows.append((len(d), hashlib.sha256(d).hexdigest(), zlib.crc32(d[-UNIT:]), _feature(d)))
        size, digest, tail, feature = zip(*rows)
        cols = [pa.array(size, pa.int64()), pa.array(digest), pa.array(tail, pa.int64()), batch.column("media_bytes"), batch.column("media_sha256"), pa.array(feature)]
        return pa.RecordBatch.from_arrays([batch.column(id_column), batch.column("n_bytes"), *cols], names=[id_column, "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    kind = blocks.schema[id_column].dataType.simpleString()
    return map_chunks(blocks, each, f"`{id_column}` {kind}, n_bytes long, {fields}", "media_sha256", limit=64 * _ROWS)


def op2_flac(spark: SparkSession, sf_dir: str) -> DataFrame:
    return describe(write_pcm_blocks(store(table(spark, sf_dir, "documents").select("doc_id", "text")), scratch_path(spark, "pcm-blocks")))
