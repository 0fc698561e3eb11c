"""Conflict-constrained best-fit packing of documents into sequences of fixed length.

Pieces go in by falling size, each into the bin with the least room that still fits and whose bitmaps
show neither its source nor its duplicate cluster. Bins stand in order of their residual room; the search
starts at the first that is large enough and goes on to its successors until one is compatible, and a new
bin is opened only when none is. A document longer than a bin is cut: whole stretches fill bins of their
own, the rest is packed. Nothing is dropped, cut short or repeated.

Rows are dealt by a hash of their id into shards of about ``items_per_shard`` pieces, so a source or
cluster that holds a third of all rows is spread evenly; a shard is packed by itself in bounded memory,
and the bins of a shard have numbers of their own.

Cases: null and empty texts have 0 tokens and take a place without room. A null source conflicts with
none. Ties in size go by id, then by fingerprint. Repeated rows are packed once each (as one cluster, into different bins).
Extra columns don't matter. An empty table gives an empty result.
"""

from __future__ import annotations

from bisect import bisect_left, insort
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fusekit.llm.blocks import map_chunks, mix, text_block, word_hashes, words_of
from fusekit.session import table

CAPACITY = 2048
ITEMS_PER_SHARD = 4096
_SIZED = "source string, n_tokens long, cluster long"
_PACKED = "n_tokens long, piece int, first_token long, bin_id long, bin_offset long, bin_tokens long"


def sized(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", source_column: str = "source") -> DataFrame:
    """Id, source, number of words, and a fingerprint of the case-folded words as duplicate cluster."""

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        words = words_of(text_block(batch.column(text_column)))
        n = words.counts
        place = (np.arange(len(words.start)) - np.repeat(words.first[:-1], n)).astype(np.uint64)
        sums = np.zeros(len(place) + 1, dtype=np.uint64)
        np.cumsum(mix(word_hashes(words, lower=True) ^ mix(place)), out=sums[1:])
        cluster = mix(sums[words.first[1:]] - sums[words.first[:-1]] + n.astype(np.uint64)).view(np.int64)
        return pa.RecordBatch.from_arrays([batch.column(id_column), batch.column(source_column), pa.array(n), pa.array(cluster)], names=[id_column, "source", "n_tokens", "cluster"])

    chosen = docs.select(id_column, text_column, F.col(source_column).cast("string").alias(source_column))
    return map_chunks(chosen, each, f"`{id_column}` {docs.schema[id_column].dataType.simpleString()}, {_SIZED}", text_column)


def best_fit(sizes: list[int], sources: list, clusters: list, capacity: int) -> tuple[list[int], int]:
    """Bin of each item (sizes fall, none over ``capacity``) and the number of bins."""
    source_bit = {s: 1 << i for i, s in enumerate(sorted({s for s in sources if s is not None}))}
    repeated = [c for c, n in Counter(clusters).items() if n > 1]
    cluster_bit = {c: 1 << i for i, c in enumerate(sorted(repeated))}
    order: list[tuple[int, int]] = []  # (residual, bin), rising
    in_sources: list[int] = []
    in_clusters: list[int] = []
    out = []
    for size, source, cluster in zip(sizes, sources, clusters):
        s, c = source_bit.get(source, 0), cluster_bit.get(cluster, 0)
        at = bisect_left(order, (size, -1))
        n = len(order)
        while at < n and (in_sources[order[at][1]] & s or in_clusters[order[at][1]] & c):
            at += 1
        if at < n:
            residual, b = order.pop(at)
        else:
            residual, b = capacity, len(in_sources)
            in_sources.append(0)
            in_clusters.append(0)
        in_sources[b] |= s
        in_clusters[b] |= c
        insort(order, (residual - size, b))
        out.append(b)
    return out, len(in_sources)


def pack(items: DataFrame, id_column: str = "doc_id", capacity: int = CAPACITY, items_per_shard: int = ITEMS_PER_SHARD, avoid_same_source: bool = True, rows: int | None = None) -> DataFrame:
    """One row for each piece: id, piece, first token and length, bin, offset in it, tokens in the bin.

    ``items`` has the columns of `sized`; a bin's number is its shard's times 2^32 plus its own.
    ``rows`` is the number of items where it is known, which saves making them twice.
    """
    shards = max(1, -(-(items.select(id_column).count() if rows is None else rows) // items_per_shard))
    kind = items.schema[id_column].dataType.simpleString()

    def shard(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = pa.Table.from_batches(list(batches))  # about items_per_shard rows of numbers
        base = got.column("shard")[0].as_py() << 32
        ids, sources, totals, clusters = (got.column(c).to_pylist() for c in (id_column, "source", "n_tokens", "cluster"))
        rest = [t % capacity if t % capacity or not t else capacity for t in totals]
        key = [(-r, i is None, i if i is not None else 0, c) for r, i, c in zip(rest, ids, clusters)]
        by = sorted(range(len(ids)), key=key.__getitem__)
        bins, used = best_fit([rest[i] for i in by], [sources[i] if avoid_same_source else None for i in by], [clusters[i] for i in by], capacity)
        fill, out = [0] * used, []
        for i, b in zip(by, bins):
            out.append([ids[i], rest[i], (totals[i] - rest[i]) // capacity, totals[i] - rest[i], b, fill[b]])
            fill[b] += rest[i]
        for i in by:  # whole stretches of long documents
            for piece in range((totals[i] - rest[i]) // capacity):
                out.append([ids[i], capacity, piece, piece * capacity, len(fill), 0])
                fill.append(capacity)
        cols = list(zip(*out))
        kinds = [got.schema.field(id_column).type, pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64()]
        cols = [*cols[:4], [base + b for b in cols[4]], cols[5], [fill[b] for b in cols[4]]]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=[id_column, *(x.split()[0] for x in _PACKED.split(", "))])

    dealt = items.select(id_column, "source", "n_tokens", "cluster", F.pmod(F.xxhash64(F.col(id_column), F.col("cluster")), F.lit(shards)).alias("shard"))
    return dealt.groupBy("shard").applyInArrow(shard, f"`{id_column}` {kind}, {_PACKED}")


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return pack(sized(docs), rows=docs.count())
