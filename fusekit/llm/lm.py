"""Stupid-backoff scores from n-gram count tables that are partitioned by hash.

The words of all texts (ASCII case folded) give counts of 1-, 2- and 3-grams. A word's score is the share
of its longest counted n-gram among the occurrences of that n-gram's context, times BACKOFF for every
order given up; n-grams of two and three words count as seen from ``min_count`` occurrences on. A document's
score is the sum of its words' logarithms.

The tables are relational, with columns packed: the texts are cut into blocks; a block's distinct n-grams
are exploded, ordered by hash and sent to their hash partitions with their counts there, at most one entry
a block, so the commonest n-gram costs its partition no more than the number of blocks. There are as many
hash partitions as the texts' bytes need, each with about BUCKET_BYTES of texts' n-grams, and as many
tasks, so that none holds more in a larger corpus. A partition adds up its count table (`count_tables`
returns these as rows), joins it to the exploded n-grams of each block and returns the counts to the
block, which sums its documents' scores. A block's texts wait in the shared folder under a name of its own.

Cases: null and empty texts have 0 words and score 0. The first words of a text have shorter contexts and
no penalty for it. Repeated rows count and are scored each. Extra columns don't matter. An empty table
gives an empty result. Rows with a null id are scored like others.
"""

from __future__ import annotations

import struct
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fusekit.llm.blocks import chunks, text_block, window_hashes, word_hashes, words_of
from fusekit.session import forget_path, scratch_path, shuffle_partitions, table, written

ORDER = 3
BACKOFF = 0.4
MIN_COUNT = 2
BLOCK_BYTES = 7 << 20
_PACKED_AT_ONCE = 1 << 14  # a multiple of 8, so runs end on whole bytes
#: Bytes of text whose n-grams share a hash partition.
BUCKET_BYTES = 4 << 20
_BUCKETS_A_TASK, _BLOCKS_A_TASK = 2, 6


def packed_hashes(values: np.ndarray) -> bytes:
    """Rising 64-bit values as the first one and the differences, bit-packed at the width that nearly all
    of them need; the high parts of the others follow with their places."""
    if not len(values):
        return b""
    steps = np.diff(values)
    n = len(steps)
    width = max(1, int(np.partition(steps, n * 199 // 200)[n * 199 // 200]).bit_length()) if n else 1
    far = np.flatnonzero(steps >> np.uint64(width)) if width < 64 else np.zeros(0, np.int64)
    bits = [np.packbits(np.unpackbits(steps[i : i + _PACKED_AT_ONCE].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)[:, 64 - width :]).tobytes() for i in range(0, n, _PACKED_AT_ONCE)]
    head = struct.pack("<BQII", width, int(values[0]), n, len(far))
    return b"".join([head, far.astype("<u4").tobytes(), (steps[far] >> np.uint64(width)).astype("<u8").tobytes(), *bits])


def unpacked_hashes(raw: bytes) -> np.ndarray:
    if not raw:
        return np.zeros(0, np.uint64)
    width, first, n, many = struct.unpack_from("<BQII", raw)
    at = struct.calcsize("<BQII")
    far, high = np.frombuffer(raw, "<u4", many, at), np.frombuffer(raw, "<u8", many, at + 4 * many)
    packed = np.frombuffer(raw, np.uint8)[at + 12 * many :]
    steps = np.zeros(n, np.uint64)
    for i in range(0, n, _PACKED_AT_ONCE):
        m = min(_PACKED_AT_ONCE, n - i)
        full = np.zeros((m, 64), np.uint8)
        full[:, 64 - width :] = np.unpackbits(packed[i * width // 8 : (i * width + m * width + 7) // 8], count=m * width).reshape(m, width)
        steps[i : i + m] = np.packbits(full, axis=1).view(">u8").ravel()
    steps[far] |= high << np.uint64(width)
    return np.concatenate([[np.uint64(first)], np.uint64(first) + np.cumsum(steps, dtype=np.uint64)])


def packed_counts(counts: np.ndarray) -> bytes:
    """A byte each; 0 stands for the next entry of the list of counts over 255 at the end."""
    large = counts > 255
    body = np.where(large, 0, counts).astype(np.uint8).tobytes()
    return body + counts[large].astype("<u8").tobytes()


def unpacked_counts(raw: bytes, n: int) -> np.ndarray:
    out = np.frombuffer(raw, np.uint8, n).astype(np.int64)
    out[out == 0] = np.frombuffer(raw, "<u8", offset=n).astype(np.int64)
    return out


def grams(column: pa.Array) -> tuple[list[np.ndarray], np.ndarray]:
    """Hashes of the n-grams that end at each word (0 where the text is too short before it), and the word bounds."""
    words = words_of(text_block(column))
    h = word_hashes(words, lower=True)
    place = np.arange(len(h)) - np.repeat(words.first[:-1], words.counts)
    out = [window_hashes(h, 1, salt=1)]
    for k in range(2, ORDER + 1):
        g = np.zeros(len(h), np.uint64)
        if len(h) >= k:
            g[k - 1 :] = window_hashes(h, k, salt=k)
        out.append(np.where(place >= k - 1, g, np.uint64(0)))
    return out, words.first


def _bounds(buckets: int) -> np.ndarray:
    return np.array([(i << 64) // buckets for i in range(1, buckets)], dtype=np.uint64)


def exploded(docs: DataFrame, path: str, buckets: int, id_column: str, text_column: str) -> DataFrame:
    """(bucket, block, hashes, counts): the distinct n-grams of each block, by hash partition."""
    schema = "bucket int, block string, hashes binary, counts binary"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow.fs import FileSystem

        fs, root = FileSystem.from_uri(path)
        bounds, held, size = _bounds(buckets), [], 0

        def flush():
            rows = pa.Table.from_batches(held).select([id_column, text_column]).combine_chunks()
            name = uuid.uuid4().hex
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, rows.schema) as writer:
                writer.write_table(rows)
            fs.create_dir(root, recursive=True)
            with fs.open_output_stream(f"{root}/{name}") as out:
                out.write(zstandard.ZstdCompressor(level=6).compress(sink.getvalue()))
            g, _ = grams(rows.column(text_column))
            values, n = np.unique(np.concatenate([x[x != 0] for x in g]), return_counts=True)
            cut = [0, *np.searchsorted(values, bounds).tolist(), len(values)]
            if not len(values):
                values, n, cut = np.zeros(0, np.uint64), np.zeros(0, np.int64), [0] * (buckets + 1)
            some = [i for i in range(buckets) if cut[i + 1] > cut[i]] or [0]  # a block without words still has its documents
            cols = [pa.array(some, pa.int32()), pa.array([name] * len(some)), pa.array([packed_hashes(values[cut[i] : cut[i + 1]]) for i in some], pa.binary()), pa.array([packed_counts(n[cut[i] : cut[i + 1]]) for i in some], pa.binary())]
            return pa.RecordBatch.from_arrays(cols, names=["bucket", "block", "hashes", "counts"])

        for batch in batches:
            for part in chunks(batch, text_column, BLOCK_BYTES // 2):
                held.append(part)
                size += part.column(text_column).nbytes
                if size >= BLOCK_BYTES:
                    yield flush()
                    held, size = [], 0
        if held:
            yield flush()

    return docs.select(id_column, text_column).mapInArrow(run, schema)


def _bucket_table(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[tuple[str, int]]]:
    """The count table of one hash partition (hashes, counts), where each request's entries are in it, and
    each request's block and size."""
    entries: list[tuple[str, np.ndarray, np.ndarray]] = []
    for batch in batches:
        for block, hashes, counts in zip(*(batch.column(c).to_pylist() for c in ("block", "hashes", "counts"))):
            values = unpacked_hashes(hashes)
            entries.append((block, values, unpacked_counts(counts, len(values))))
    keys, where = np.unique(np.concatenate([v for _, v, _ in entries]), return_inverse=True)
    total = np.zeros(len(keys), np.int64)
    np.add.at(total, where, np.concatenate([c for _, _, c in entries]))
    return keys, total, where, [(block, len(values)) for block, values, _ in entries]


def _dealt(requests: DataFrame, buckets: int):
    tasks = max(shuffle_partitions(requests.sparkSession), buckets // _BUCKETS_A_TASK)
    return requests.repartition(tasks, "bucket").groupBy("bucket")


def counted(requests: DataFrame, buckets: int) -> DataFrame:
    """(block, bucket, totals): corpus counts of each block's n-grams, in the order they were sent."""

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _, total, where, sizes = _bucket_table(batches)
        at = 0
        for block, n in sizes:
            yield pa.RecordBatch.from_arrays([pa.array([block]), pa.array([key[0].as_py()], pa.int32()), pa.array([packed_counts(total[where[at : at + n]])], pa.binary())], names=["block", "bucket", "totals"])
            at += n

    return _dealt(requests, buckets).applyInArrow(run, "block string, bucket int, totals binary")


def count_tables(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", min_count: int = MIN_COUNT) -> DataFrame:
    """The n-gram counts of all texts as rows (ngram: the hash, n) from ``min_count`` occurrences on."""
    path = scratch_path(docs.sparkSession, "lm-blocks")
    buckets = bucket_count(docs, text_column)

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, total, _, _ = _bucket_table(batches)
        some = total >= min_count
        yield pa.RecordBatch.from_arrays([pa.array(keys[some].view(np.int64)), pa.array(total[some])], names=["ngram", "n"])

    out = written(_dealt(exploded(docs, path, buckets, id_column, text_column), buckets).applyInArrow(run, "ngram long, n long"), "ngram-counts")
    forget_path(docs.sparkSession, path)
    return out


def bucket_count(docs: DataFrame, text_column: str = "text") -> int:
    size = docs.agg(F.sum(F.octet_length(text_column))).first()[0] or 0  # one number
    return max(shuffle_partitions(docs.sparkSession), -(-size // BUCKET_BYTES))


def scored(totals: DataFrame, path: str, buckets: int, kind: str, id_column: str, text_column: str, min_count: int = MIN_COUNT) -> DataFrame:
    """Of each document: words, the sum of logarithms without the corpus size, and the words scored by single words."""

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow.fs import FileSystem

        fs, root = FileSystem.from_uri(path)
        got = {}
        for batch in batches:
            got |= dict(zip(batch.column("bucket").to_pylist(), batch.column("totals").to_pylist()))
        with fs.open_input_stream(f"{root}/{key[0].as_py()}") as source:
            rows = pa.ipc.open_stream(zstandard.ZstdDecompressor().decompress(source.read())).read_all().combine_chunks()
        g, first = grams(rows.column(text_column))
        present = np.concatenate([x[x != 0] for x in g])
        keys, where = np.unique(present, return_inverse=True)
        cut = np.concatenate([[0], np.searchsorted(keys, _bounds(buckets)), [len(keys)]])
        counts = np.concatenate([np.zeros(0, np.int64), *(unpacked_counts(got[i], int(cut[i + 1] - cut[i])) for i in range(buckets) if cut[i + 1] > cut[i])])
        of, at = [], 0
        for x in g:
            c = np.zeros(len(x), np.int64)
            n = int(np.count_nonzero(x))
            c[x != 0] = counts[where[at : at + n]]
            of.append(c)
            at += n
        value, single = _word_scores(of, g, min_count)
        n = len(first) - 1
        doc = np.repeat(np.arange(n), np.diff(first))
        sums, alone = np.bincount(doc, weights=value, minlength=n), np.bincount(doc[single], minlength=n)
        ids = rows.column(id_column).combine_chunks()
        yield pa.RecordBatch.from_arrays([ids, pa.array(np.diff(first)), pa.array(sums), pa.array(alone.astype(np.int64))], names=[id_column, "n_words", "part", "n_single"])

    tasks = max(shuffle_partitions(totals.sparkSession), buckets * BUCKET_BYTES // (BLOCK_BYTES * _BLOCKS_A_TASK))
    return totals.repartition(tasks, "block").groupBy("block").applyInArrow(run, f"`{id_column}` {kind}, n_words long, part double, n_single long")


def _word_scores(counts: list[np.ndarray], g: list[np.ndarray], min_count: int = MIN_COUNT) -> tuple[np.ndarray, np.ndarray]:
    """Logarithm of each word's score (without the corpus size where a single word decides), and where it does."""
    n = len(counts[0])
    value, open_, penalty = np.zeros(n), np.ones(n, dtype=bool), np.zeros(n)
    for k in range(ORDER - 1, 0, -1):
        seen = open_ & (counts[k] >= min_count)
        context = np.zeros(n, np.int64)
        context[1:] = counts[k - 1][:-1]
        value[seen] = np.log(counts[k][seen] / context[seen]) + penalty[seen]
        open_ &= ~seen
        penalty[open_ & (g[k] != 0)] += np.log(BACKOFF)
    value[open_] = np.log(counts[0][open_]) + penalty[open_]
    return value, open_


def backoff_scores(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", min_count: int = MIN_COUNT) -> DataFrame:
    """id, n_words, mean_log_score (a word) and log_score (the sum over the words) of each document."""
    spark = docs.sparkSession
    path = scratch_path(spark, "lm-blocks")
    buckets = bucket_count(docs, text_column)
    requests = exploded(docs, path, buckets, id_column, text_column)
    parts = written(scored(counted(requests, buckets), path, buckets, docs.schema[id_column].dataType.simpleString(), id_column, text_column, min_count), "lm-parts")
    forget_path(spark, path)
    total = parts.agg(F.sum("n_words")).first()[0] or 1  # one number
    log_score = F.col("part") - F.col("n_single") * F.log(F.lit(float(total)))
    return parts.select(id_column, "n_words", F.round(F.when(F.col("n_words") > 0, log_score / F.col("n_words")).otherwise(F.lit(0.0)), 5).alias("mean_log_score"), F.round(log_score, 4).alias("log_score"))


def op9_backoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    return backoff_scores(table(spark, sf_dir, "documents"))


ORACLE = rf"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
t AS (SELECT doc_id, i, w[i] AS c, CASE WHEN i > 1 THEN w[i - 1] END AS b, CASE WHEN i > 2 THEN w[i - 2] END AS a FROM d, unnest(range(1, len(w) + 1)) AS r(i)),
u1 AS (SELECT c, count(*) AS n FROM t GROUP BY c), u2 AS (SELECT b, c, count(*) AS n FROM t WHERE b IS NOT NULL GROUP BY b, c),
u3 AS (SELECT a, b, c, count(*) AS n FROM t WHERE a IS NOT NULL GROUP BY a, b, c), z AS (SELECT count(*) AS n FROM t),
s AS (SELECT t.doc_id, CASE WHEN u3.n >= {MIN_COUNT} THEN ln(u3.n / x.n) WHEN u2.n >= {MIN_COUNT} THEN ln(u2.n / y.n) + CASE WHEN t.a IS NOT NULL THEN ln({BACKOFF}) ELSE 0 END
  ELSE ln(u1.n / z.n) + CASE WHEN t.a IS NOT NULL THEN 2 * ln({BACKOFF}) WHEN t.b IS NOT NULL THEN ln({BACKOFF}) ELSE 0 END END AS v
  FROM t CROSS JOIN z JOIN u1 ON u1.c = t.c LEFT JOIN u1 y ON y.c = t.b LEFT JOIN u2 ON u2.b = t.b AND u2.c = t.c LEFT JOIN u2 x ON x.b = t.a AND x.c = t.b LEFT JOIN u3 ON u3.a = t.a AND u3.b = t.b AND u3.c = t.c)
SELECT d.doc_id, len(w)::BIGINT AS n_words, round(coalesce(m.v, 0), 4) AS log_score, round(CASE WHEN len(w) > 0 THEN m.v / len(w) ELSE 0 END, 5) AS mean_log_score
FROM d LEFT JOIN (SELECT doc_id, sum(v) AS v FROM s GROUP BY doc_id) m USING (doc_id)"""
