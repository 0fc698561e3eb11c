"""Self-join of word-shingle sets at a Jaccard threshold, by grouped prefixes.

A set is the distinct runs of five case-folded words of a text (the whole text where it has fewer). Its
members are ordered from rare to frequent by a fixed-size count sketch over all texts, ties by hash; two
sets over the threshold share a member among the first n - ceil(t n) + 1 of each.

1. Texts with equal sets form one class, and classes with equal prefixes and sizes one group; only the
   group goes on.
2. Prefix members that occur in one group only are dropped: blocks of groups exchange one entry for each
   member and block, so frequent members cost no more than rare ones.
3. Each member's groups are paired with its most central one (the member stands earliest there), filtered
   by size and position, and expanded: every class of a group is verified against the central class, and
   against the first class of its own group. A linear number of pairs joins dense clusters.
4. Groups are then expanded to classes under those members whose classes are not yet all in one component,
   and what is left is paired, so no link between different components is lost. Exact sets, from whole
   texts, decide every pair.

Cases: null and empty texts and those without words have size 0 and stay alone, as do rows with a null id. Equal sets are one class
from the start. Rows that share an id count as linked. Extra columns are ignored. An empty table gives
an empty result.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from fusekit.llm.blocks import chunks, map_chunks, mix, text_block, unpacked_rising, window_hashes, word_hashes, words_of
from fusekit.operators.components import connected_components
from fusekit.session import shuffle_partitions, table, written

WORDS = 5
PERCENT = 80
#: Cells of the frequency sketch: 4 bytes each, whatever the size of the corpus.
CELLS = 1 << 20
_CELLS_A_ROW = 1 << 14
_ENTRIES_AT_ONCE = 3 << 20


def shingles(column: pa.Array, size: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the shingles of several texts, repeats included, and where each text's begin."""
    words = words_of(text_block(column))
    h, n = word_hashes(words, lower=True), words.counts
    last = np.repeat(words.first[1:], n)
    whole = np.flatnonzero(np.arange(len(h)) + size <= last)
    values = window_hashes(h, size)[whole] if len(h) >= size else np.zeros(0, np.uint64)
    doc = words.doc[whole]
    short = np.flatnonzero((n > 0) & (n < size))
    if len(short):
        some = np.zeros(len(short), np.uint64)
        for i in range(size - 1):
            more = n[short] > i
            some[more] = mix(some[more] * np.uint64(0x9E3779B97F4A7C15) + h[words.first[short[more]] + i] + np.uint64(77))
        by = np.argsort(np.concatenate([doc, short]), kind="stable")
        doc, values = np.concatenate([doc, short])[by], np.concatenate([values, some])[by]
    return values, np.searchsorted(doc, np.arange(len(words.text) + 1))


def frequency_sketch(docs: DataFrame, text_column: str = "text") -> np.ndarray:
    """Shingle counts of all texts, folded to CELLS cells. Partial sums move, a fixed size from each task."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(CELLS, dtype=np.int64)
        for batch in batches:
            for part in chunks(batch, text_column):
                values, _ = shingles(part.column(text_column))
                total += np.bincount((values & np.uint64(CELLS - 1)).view(np.int64), minlength=CELLS)
        yield from _rows(total)

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for row, raw in zip(batch.column("row").to_pylist(), batch.column("counts").to_pylist()):
                got = np.frombuffer(raw[1:], dtype=f"<u{raw[0]}").astype(np.int64)
                sums[row] = sums[row] + got if row in sums else got
        for row, got in sums.items():
            yield _row(row, got)

    def _row(row, got):
        width = 1 if got.max(initial=0) < 1 << 8 else 2 if got.max(initial=0) < 1 << 16 else 8
        return pa.RecordBatch.from_arrays([pa.array([row], pa.int32()), pa.array([bytes([width]) + got.astype(f"<u{width}").tobytes()], pa.binary())], names=["row", "counts"])

    def _rows(total):
        for row in range(CELLS // _CELLS_A_ROW):
            yield _row(row, total[row * _CELLS_A_ROW : (row + 1) * _CELLS_A_ROW])

    schema = "row int, counts binary"
    parts = docs.select(text_column).mapInArrow(count, schema).repartition(shuffle_partitions(docs.sparkSession), "row").mapInArrow(add, schema)
    out = np.zeros(CELLS, dtype=np.int64)
    for r in parts.toLocalIterator():  # CELLS numbers in all
        out[r["row"] * _CELLS_A_ROW : (r["row"] + 1) * _CELLS_A_ROW] = np.frombuffer(r["counts"][1:], dtype=f"<u{r['counts'][0]}")
    return out


def rarity_levels(sketch: np.ndarray) -> np.ndarray:
    """Two levels for each doubling of a cell's count."""
    return np.minimum(63, 2 * np.log2(sketch + 1.0)).astype(np.uint8)


def least_overlap(a, b, percent: int = PERCENT):
    """The least common size at which 100 * common >= percent * union."""
    return -(-percent * (a + b) // (100 + percent))


def prefix_size(n: int, percent: int = PERCENT) -> int:
    return n + (-percent * n // 100) + 1


def set_prefixes(docs: DataFrame, levels: np.ndarray, id_column: str = "doc_id", text_column: str = "text", percent: int = PERCENT, size: int = WORDS) -> DataFrame:
    """Id, set size, digest of the set, and the packed prefix of each text."""

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        values, first = shingles(batch.column(text_column), size)
        keys = levels[(values & np.uint64(CELLS - 1)).view(np.int64)].astype(np.uint64) << np.uint64(57) | mix(values) >> np.uint64(7)
        sizes, digests, prefixes = [], [], []
        for a, b in zip(first[:-1].tolist(), first[1:].tolist()):
            members = np.unique(keys[a:b])
            n = len(members)
            sizes.append(n)
            digests.append(hashlib.blake2b(members.tobytes(), digest_size=16).digest())
            prefixes.append(members[: prefix_size(n, percent)].tobytes() if n else b"")
        return pa.RecordBatch.from_arrays([batch.column(id_column), pa.array(sizes, pa.int32()), pa.array(digests, pa.binary()), pa.array(prefixes, pa.binary())], names=[id_column, "n", "digest", "prefix"])

    kind = docs.schema[id_column].dataType.simpleString()
    return map_chunks(docs.select(id_column, text_column), each, f"`{id_column}` {kind}, n int, digest binary, prefix binary", text_column)


def _narrow(values: np.ndarray) -> tuple[int, bytes]:
    """Numbers that aren't negative, in as few half bytes each as the largest needs."""
    halves = -(-int(values.max(initial=0)).bit_length() // 4)
    wide = np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, : halves // 2]).tobytes()
    if halves % 2:
        top = np.zeros(len(values) + len(values) % 2, np.uint8)
        top[: len(values)] = (values >> np.uint64(halves // 2 * 8)) & np.uint64(15)
        wide += (top[::2] | top[1::2] << 4).tobytes()
    return halves, wide


def _widened(raw: bytes, at: int, count: int, halves: int) -> tuple[np.ndarray, int]:
    """What `_narrow` made of ``count`` numbers, and where it ends."""
    out = np.zeros((count, 8), np.uint8)
    whole = halves // 2
    out[:, :whole] = np.frombuffer(raw, np.uint8, whole * count, at).reshape(count, whole)
    at += whole * count
    if halves % 2:
        two = np.frombuffer(raw, np.uint8, -(-count // 2), at)
        out[::2, whole], out[1::2, whole] = two & 15, (two >> 4)[: count // 2]
        at += len(two)
    return out.view("<u8").ravel(), at


def packed_entries(member: np.ndarray, ident: np.ndarray, n: np.ndarray, pos: np.ndarray) -> bytes:
    """The entries of one bucket, by rising member: differences of the members' lower six bytes, ids as differences
    from the least, sizes and places."""
    base = int(ident.min())
    low = member & np.uint64((1 << 48) - 1)
    shift = 8 if not (low & np.uint64(255)).any() else 0
    steps = np.diff(low >> np.uint64(shift), prepend=np.uint64(0))
    parts = [_narrow(v) for v in (steps, (ident - base).astype(np.uint64), n.astype(np.uint64), pos.astype(np.uint64))]
    return b"".join([struct.pack("<Iq5B", len(member), base, shift, *(w for w, _ in parts)), *(raw for _, raw in parts)])


def unpacked_entries(raw: bytes) -> tuple[np.ndarray, ...]:
    count, base, shift, *widths = struct.unpack_from("<Iq5B", raw)
    at, out = struct.calcsize("<Iq5B"), []
    for width in widths:
        values, at = _widened(raw, at, count, width)
        out.append(values)
    return (np.cumsum(out[0], dtype=np.uint64) << np.uint64(shift), out[1].astype(np.int64) + base, *(v.astype(np.int64) for v in out[2:]))


_BUCKET_BYTES = 24 << 20
_BYTES_AN_ENTRY = 14


def shared_members(groups: DataFrame, members: int, at_once: int = _ENTRIES_AT_ONCE, coarse: bool = False) -> DataFrame:
    """Postings (member, id, n, pos) of the members that occur in two groups or more.

    ``groups`` has id, n and the packed members as ``prefix``, ``members`` in all; pos is a member's place
    there, or what the column ``places`` (`packed_rising`) says where there is one. In the postings a member is known
    by its bucket and 48 bits of its hash (``coarse``: 40, for callers that look at the texts). A task packs
    ``at_once`` entries at a time. There are as many buckets as the entries' bytes need, so that
    one fits a task whatever the size of the corpus.
    """
    spark = groups.sparkSession
    buckets, placed = max(shuffle_partitions(spark), -(-members * _BYTES_AN_ENTRY // _BUCKET_BYTES)), "places" in groups.columns
    raw_schema = "bucket int, member long, id long, n int, pos int, packed binary"
    names = ["bucket", "member", "id", "n", "pos", "packed"]

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Members that one block has twice are known to be shared: they go as rows, and only their names to
        the bucket. The others' entries go to the bucket, packed."""
        held: list[tuple[np.ndarray, ...]] = []
        n_held = 0

        def flush():
            member, ident, n, pos = (np.concatenate(c) for c in zip(*held))
            h = mix(member.view(np.uint64))
            bucket = (h % np.uint64(buckets)).astype(np.int64)
            member = (bucket.astype(np.uint64) << np.uint64(48)) | (h >> np.uint64(16) & ~np.uint64(255 if coarse else 0))
            by = np.argsort(member, kind="stable")
            member, ident, n, pos = member[by], ident[by], n[by], pos[by]
            same = member[1:] == member[:-1]
            twice = np.concatenate([[False], same]) | np.concatenate([same, [False]])
            known = np.unique(member[twice])
            single = ~twice
            lone = member[single], ident[single], n[single], pos[single]
            lone_cut = np.searchsorted(lone[0], np.arange(buckets + 1, dtype=np.uint64) << np.uint64(48))
            known_cut = np.searchsorted(known, np.arange(buckets + 1, dtype=np.uint64) << np.uint64(48))
            out: list[tuple[int, bytes]] = []
            for b in np.flatnonzero((np.diff(lone_cut) > 0) | (np.diff(known_cut) > 0)).tolist():
                c, d = lone_cut[b], lone_cut[b + 1]
                raw = packed_entries(*(v[c:d] for v in lone)) if d > c else b""
                low = np.ascontiguousarray(known[known_cut[b] : known_cut[b + 1]].astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6]).tobytes()
                out.append((b, struct.pack("<I", len(raw)) + raw + low))
            if out:
                none = [pa.nulls(len(out), t) for t in (pa.int64(), pa.int64(), pa.int32(), pa.int32())]
                yield pa.RecordBatch.from_arrays([pa.array([b for b, _ in out], pa.int32()), *none, pa.array([r for _, r in out], pa.binary())], names=names)
            again = member[twice].view(np.int64), ident[twice], n[twice], pos[twice]
            for a in range(0, len(again[0]), 50_000):
                m, i, k, p = (v[a : a + 50_000] for v in again)
                spread = (np.arange(len(m)) + a) % buckets  # they need no bucket: any will do
                yield pa.RecordBatch.from_arrays([pa.array(spread, pa.int32()), pa.array(m), pa.array(i), pa.array(k), pa.array(p), pa.nulls(len(m), pa.binary())], names=names)

        for batch in batches:
            places = batch.column("places").to_pylist() if placed else [None] * batch.num_rows
            for i, n, raw, at in zip(batch.column("id").to_pylist(), batch.column("n").to_pylist(), batch.column("prefix").to_pylist(), places):
                m = np.frombuffer(raw, "<i8")
                held.append((m, np.full(len(m), i, np.int64), np.full(len(m), n, np.int32), np.arange(len(m), dtype=np.int32) if at is None else unpacked_rising(at).astype(np.int32)))
                n_held += len(m)
                if n_held >= at_once:
                    yield from flush()
                    held, n_held = [], 0
        if held:
            yield from flush()

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A bucket at a time: the entries whose members another entry has, too."""
        out_names = ["member", "id", "n", "pos"]
        now, packed = -1, []

        def close():
            parts, known = [], []
            for raw in packed:
                size = struct.unpack_from("<I", raw)[0]
                if size:
                    parts.append(unpacked_entries(raw[4 : 4 + size]))
                low = np.frombuffer(raw, np.uint8, offset=4 + size).reshape(-1, 6)
                wide = np.zeros((len(low), 8), np.uint8)
                wide[:, :6] = low
                known.append(wide.view("<u8").ravel())
            if not parts:
                return
            member, ident, n, pos = (np.concatenate(c) for c in zip(*parts))
            by = np.argsort(member, kind="stable")
            sort = member[by]
            same = sort[1:] == sort[:-1]
            keep = np.concatenate([[False], same]) | np.concatenate([same, [False]])
            twice = np.unique(np.concatenate(known))
            if len(twice):
                at = np.minimum(np.searchsorted(twice, sort), len(twice) - 1)
                keep |= twice[at] == sort
            some = by[keep]
            member = (member[some] | np.uint64(now << 48)).view(np.int64)
            for a in range(0, len(some), 100_000):
                part = some[a : a + 100_000]
                yield pa.RecordBatch.from_arrays([pa.array(member[a : a + 100_000]), pa.array(ident[part]), pa.array(n[part].astype(np.int32)), pa.array(pos[part].astype(np.int32))], names=out_names)

        for batch in batches:
            loose = batch.filter(batch.column("packed").is_null())
            if loose.num_rows:
                yield pa.RecordBatch.from_arrays([loose.column(c) for c in out_names], names=out_names)
            rest = batch.filter(batch.column("packed").is_valid())
            for b, raw in zip(rest.column("bucket").to_pylist(), rest.column("packed").to_pylist()):
                if b != now:
                    yield from close()
                    now, packed = b, []
                packed.append(raw)
        yield from close()

    dealt = groups.mapInArrow(deal, raw_schema)
    return dealt.repartition(buckets, "bucket").sortWithinPartitions("bucket").mapInArrow(meet, "member long, id long, n int, pos int")


def verified(pairs: DataFrame, docs: DataFrame, id_column: str, text_column: str, percent: int = PERCENT, size: int = WORDS) -> DataFrame:
    """Those of the pairs (a, b) of ids whose whole texts' sets are over the threshold."""
    texts = docs.select(F.col(id_column).alias("id"), F.col(text_column).alias("text"))
    both = pairs.join(texts.select(F.col("id").alias("a"), F.col("text").alias("left")), "a").join(texts.select(F.col("id").alias("b"), F.col("text").alias("right")), "b")

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        (x, fx), (y, fy) = shingles(batch.column("left"), size), shingles(batch.column("right"), size)
        keep = np.zeros(batch.num_rows, dtype=bool)
        for i, (a, b, c, d) in enumerate(zip(fx[:-1].tolist(), fx[1:].tolist(), fy[:-1].tolist(), fy[1:].tolist())):
            left, right = np.unique(x[a:b]), np.unique(y[c:d])
            n = len(left) + len(right)
            common = n - len(np.unique(np.concatenate([left, right])))
            keep[i] = 100 * common >= percent * (n - common)
        return pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], names=["a", "b"]).filter(pa.array(keep))

    return map_chunks(both.select("a", "b", "left", "right"), each, "a long, b long", "left", limit=2 << 20)


def _large_enough(percent: int, x: str = "n", y: str = "m") -> str:
    return f"100 * least({x}, {y}) >= {percent} * greatest({x}, {y})"


def near_duplicates(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", percent: int = PERCENT, size: int = WORDS) -> DataFrame:
    """``id``, ``n_shingles`` and ``component_id`` (the least id that links reach) of each row."""
    docs = docs.select(id_column, text_column)
    sets = written(set_prefixes(docs, rarity_levels(frequency_sketch(docs, text_column)), id_column, text_column, percent, size), "sets").withColumnRenamed(id_column, "id")
    filled = sets.filter("n > 0 AND id IS NOT NULL")
    # written, so that the joins below meet plain exchanges, whose hot partitions Spark can split
    classes = written(filled.groupBy("digest").agg(F.min("id").alias("rep")), "classes")
    sole = filled.groupBy("digest").agg(F.min(F.struct("id", "n", "prefix")).alias("least")).select("least.id", "least.n", "least.prefix", F.md5("least.prefix").alias("key"))
    sole = written(sole, "class-prefixes")
    groups = sole.groupBy("n", "key").agg(F.min(F.struct("id", "prefix")).alias("least"), F.count("*").alias("size")).select("least.id", "n", "least.prefix", "key", "size")
    # of groups with several classes only: which classes they hold
    held = groups.filter("size > 1").select("n", "key", F.col("id").alias("group"))
    held = written(sole.select("id", "n", "key").join(held, ["n", "key"]).select("group", F.col("id").alias("class"), "n"), "group-classes")
    groups = groups.select("id", "n", "prefix")
    members = (sole.agg(F.sum(F.length("prefix"))).first()[0] or 0) // 8
    postings = written(shared_members(groups, members), "postings")

    central = written(postings.groupBy("member").agg(F.min(F.struct("pos", "id", "n")).alias("c")), "central")
    need = f"-floor(-{percent} * (n + m) / {100 + percent})"
    first = postings.join(central.select("member", F.col("c.id").alias("other"), F.col("c.n").alias("m"), F.col("c.pos").alias("at")), "member")
    first = first.filter(f"id <> other AND {_large_enough(percent)} AND least(pos, at) + least(n - pos, m - at) >= {need}")
    paired = first.select(F.col("id").alias("x"), F.col("other").alias("y"))
    wider = paired.join(held, paired["x"] == held["group"]).select(F.col("class").alias("x"), "y")
    inside = held.select(F.col("class").alias("x"), F.col("group").alias("y"))
    paired = paired.unionByName(wider).unionByName(inside).filter("x <> y")
    tried = written(paired.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), "pairs")
    links = written(verified(tried, docs, id_column, text_column, percent, size), "links")
    parts = connected_components(links, "a", "b")

    # classes in place of groups; those of one group have its whole prefix in common, which the group's id stands for
    others = postings.join(held.withColumnRenamed("n", "_n"), postings["id"] == held["group"]).filter("class <> id").select("member", F.col("class").alias("id"), "n", "pos")
    own = held.select(F.xxhash64(F.lit("group"), "group").alias("member"), F.col("class").alias("id"), "n", F.lit(0).alias("pos"))
    postings = postings.unionByName(others).unionByName(own)
    labelled = written(postings.join(parts.select(F.col("vertex").alias("id"), "component"), "id", "left").withColumn("component", F.coalesce("component", "id")), "labelled")
    mixed = labelled.groupBy("member").agg(F.min("component").alias("low"), F.max("component").alias("high")).filter("low < high").select("member")
    mixed = written(mixed, "mixed")
    left = labelled.join(mixed, "member", "left_semi")
    # two texts of different components have at most so many common members before this one
    left = left.withColumn("before", F.row_number().over(Window.partitionBy("id").orderBy("pos")) - 1)
    right = left.select("member", F.col("id").alias("other"), F.col("n").alias("m"), F.col("pos").alias("at"), F.col("component").alias("others"), F.col("before").alias("ahead"))
    met = left.join(right, "member").filter(f"id < other AND component <> others AND {_large_enough(percent)} AND least(before, ahead) + least(n - pos, m - at) >= {need}")
    met = met.groupBy("id", "other", "n", "m").agg(F.min("pos").alias("pos"), F.min("at").alias("at"))
    # now the first common member is known: what follows it bounds the overlap
    rest = met.filter(f"least(n - pos, m - at) >= {need}").select(F.col("id").alias("a"), F.col("other").alias("b")).join(tried, ["a", "b"], "left_anti")
    more = written(verified(written(rest, "pairs"), docs, id_column, text_column, percent, size), "links")

    twins = sets.groupBy("id").agg(F.count("*").alias("rows"), F.min("digest").alias("low"), F.max("digest").alias("high")).filter("rows > 1 AND low <> high")
    same_id = filled.join(twins.select("id"), "id", "left_semi").join(classes, "digest").select(F.col("id").alias("a"), F.col("rep").alias("b"))
    final = connected_components(links.unionByName(more).unionByName(same_id), "a", "b").select(F.col("vertex").alias("rep"), "component")
    members = filled.select("id", "n", "digest").join(classes, "digest").select("id", "n", "rep").join(final, "rep", "left")
    members = members.select("id", F.col("n").cast("long").alias("n_shingles"), F.coalesce("component", "rep").alias("component_id"))
    alone = sets.filter("n = 0 OR id IS NULL").select("id", F.col("n").cast("long").alias("n_shingles"), F.col("id").alias("component_id"))
    return members.unionByName(alone).withColumnRenamed("id", id_column)


def op7_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))


ORACLE = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(regexp_replace_all_lower, '[^\x20\x09-\x0D]+') AS w FROM (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS regexp_replace_all_lower FROM documents)),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(w) < 5 THEN w ELSE list_slice(w, i, i + 4) END AS g FROM d, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS r(i) WHERE len(w) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
c AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS common FROM s x JOIN s y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY 1, 2),
e AS (SELECT a, b FROM c JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * common >= 80 * (p.n + q.n - common)),
u AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
r(v, m) AS (SELECT doc_id, doc_id FROM documents UNION SELECT u.b, r.m FROM r JOIN u ON u.a = r.v WHERE r.m < u.b)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, (SELECT min(m) FROM r WHERE r.v = d.doc_id) AS component_id FROM d LEFT JOIN n USING (doc_id)"""
ORACLE = ORACLE.replace("regexp_replace_all_lower", "folded")
