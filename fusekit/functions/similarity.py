"""Similarities of values, and similarity joins of distinct values that lose no pair."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from fusekit.session import written


def edit_similarity(a: Column, b: Column) -> Column:
    """1 - edit distance / longer length; 1 for two empty strings."""
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest == 0, 1.0).otherwise(1 - F.levenshtein(a, b) / longest)


def number_similarity(a: Column, b: Column) -> Column:
    """1 - relative distance, 0 at least; 1 where both are 0."""
    a, b = a.cast("double"), b.cast("double")
    largest = F.greatest(F.abs(a), F.abs(b))
    return F.when(largest == 0, 1.0).otherwise(1 - F.least(F.lit(1.0), F.abs(a - b) / largest))


def jaro_winkler_value(a: str, b: str) -> float:
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    reach = max(max(len(a), len(b)) // 2 - 1, 0)
    used, hits = [False] * len(b), []
    for i, x in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not used[j] and b[j] == x:
                used[j] = True
                hits.append(x)
                break
    if not hits:
        return 0.0
    swapped = sum(x != y for x, y in zip(hits, (y for y, u in zip(b, used) if u)))
    m = len(hits)
    jaro = (m / len(a) + m / len(b) + (m - swapped // 2) / m) / 3
    prefix = 0
    while prefix < min(4, len(a), len(b)) and a[prefix] == b[prefix]:
        prefix += 1
    return jaro + prefix * 0.1 * (1 - jaro) if jaro > 0.7 else jaro


def jaro_winkler(a: Column, b: Column) -> Column:
    """Spark has no such function, so this one runs in Python, a batch at a time."""
    @F.pandas_udf("double")
    def run(x: pd.Series, y: pd.Series) -> pd.Series:
        return pd.Series([None if i is None or j is None else jaro_winkler_value(i, j) for i, j in zip(x, y)], dtype="float64")

    return run(a, b)


def is_number(kind: T.DataType) -> bool:
    return isinstance(kind, T.NumericType)


def similarity(kind: T.DataType, a: Column, b: Column) -> Column:
    """The measure for a type: edit distance for text, relative for numbers and times, equality for truth values."""
    if is_number(kind):
        return number_similarity(a, b)
    if is_time(kind):
        return number_similarity(as_number(kind, a), as_number(kind, b))
    if isinstance(kind, T.BooleanType):
        return (a == b).cast("double")
    return edit_similarity(a.cast("string"), b.cast("string"))


def as_number(kind: T.DataType, c: Column) -> Column:
    """Numbers and times on the scale of their similarity."""
    return F.unix_micros(c.cast("timestamp")) / 86_400_000_000.0 if is_time(kind) else c.cast("double")


def is_time(kind: T.DataType) -> bool:
    return isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType))


def number_bucket(x: Column, tau: float) -> Column:
    """A whole number for each sign and range of magnitudes: similar numbers' differ by 1 at most, the signs not at all."""
    width = -math.log(tau) * (1 + 1e-9) if tau < 1 else 1e-9
    return F.when(x == 0, F.lit(0)).otherwise(F.signum(x) * (F.floor(F.log(F.abs(x)) / width) + F.lit(1 << 40))).cast("long")


_EDGE = 1e-9


def count_similar_numbers(counts: DataFrame, tau: float) -> DataFrame:
    """``counts(v double, c)`` of distinct numbers -> (v, n): rows whose number has similarity at least ``tau``.

    The similar numbers of one lie in a range, whose count is the difference of two running sums over the
    order of all numbers: no pair is made. The order is cut in ranges, each with the sums of those before it,
    so no task sorts everything. Numbers within a billionth of a range's ends, where rounding decides, are
    met and compared.
    """
    given = counts.filter(F.col("v").isNotNull() & ~F.isnan("v") & (F.abs("v") < F.lit(float("inf"))))
    if tau >= 1 - 10 * _EDGE:
        return given.select("v", F.col("c").alias("n"))
    zero = given.filter("v = 0").select("v", F.col("c").alias("n"))
    rest = given.filter("v <> 0").select("v", "c", F.signum("v").alias("g"), F.abs("v").alias("m"))
    events = [
        rest.select("g", F.col("m").alias("x"), F.lit(1).alias("o"), "c", F.lit(None).cast("double").alias("v")),
        rest.select("g", (F.col("m") * tau * (1 + _EDGE)).alias("x"), F.lit(0).alias("o"), F.lit(0).cast("long").alias("c"), "v"),
        rest.select("g", (F.col("m") / tau * (1 - _EDGE)).alias("x"), F.lit(2).alias("o"), F.lit(0).cast("long").alias("c"), "v"),
    ]
    every = events[0].unionByName(events[1]).unionByName(events[2])
    ranged = written(every.repartitionByRange("g", "x", "o", "v").withColumn("_part", F.spark_partition_id()), "number-ranges")
    sizes = ranged.groupBy("_part").agg(F.sum("c").alias("_n"))
    before = sizes.select("_part", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))  # a row a range
    upto = F.sum("c").over(Window.partitionBy("_part").orderBy("g", "x", "o").rowsBetween(Window.unboundedPreceding, 0))
    summed = ranged.join(F.broadcast(before), "_part").select("v", "o", (upto + F.col("_before")).alias("t")).filter("v IS NOT NULL")
    sure = summed.groupBy("v").agg(F.sum(F.when(F.col("o") == 2, F.col("t")).otherwise(-F.col("t"))).alias("n"))
    key = lambda x: F.floor(F.log(x) / (4 * _EDGE))
    ends = F.array((F.col("m") * tau).alias("e"), F.col("m") / tau)
    asked = rest.select(F.col("v").alias("u"), "g", F.col("m").alias("mine"), F.posexplode(ends).alias("side", "e")).select("*", F.explode(F.transform(F.array(F.lit(-1), F.lit(0), F.lit(1)), lambda i: key(F.col("e")) + i)).alias("k"))
    met = asked.join(rest.withColumn("k", key(F.col("m"))), ["g", "k"])
    outside = F.when(F.col("side") == 0, F.col("m") < F.col("mine") * tau * (1 + _EDGE)).otherwise(F.col("m") > F.col("mine") / tau * (1 - _EDGE))
    edge = met.filter(outside & (number_similarity(F.col("u"), F.col("v")) >= tau)).groupBy(F.col("u").alias("v")).agg(F.sum("c").alias("n"))
    return sure.unionByName(edge).unionByName(zero).groupBy("v").agg(F.sum("n").alias("n"))


def _segments(size: int, parts: int) -> list[tuple[int, int]]:
    """Start and length of ``parts`` nearly equal segments."""
    short, out, at = size // parts, [], 0
    for i in range(parts):
        n = short + (i >= parts - size % parts)
        out.append((at, n))
        at += n
    return out


def allowed(size: int, tau: float) -> int:
    return int(math.floor((1 - tau) * size + 1e-9))


_BASE = 0x9E3779B97F4A7C15
#: Up to this distance pairs are found by halves with one edit, beyond it by equal segments.
_BY_HALVES = 3


def _powers(n: int) -> np.ndarray:
    return np.cumprod(np.full(n + 1, _BASE, np.uint64)) * np.uint64(pow(_BASE, -1, 1 << 64))


def _salted(h: np.ndarray, *what: int) -> np.ndarray:
    """``h`` (a row a string), told apart by what the hashed characters stand for."""
    salt = 0
    for w in what:
        salt = ((salt ^ w) * 0xBF58476D1CE4E5B9 + 0x94D049BB133111EB) % (1 << 64)
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9) + np.uint64(salt)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(32))


def _whole(part: np.ndarray) -> np.ndarray:
    return (part * _powers(part.shape[1])[: part.shape[1]]).sum(axis=1, dtype=np.uint64)[:, None]


def _one_replaced(part: np.ndarray) -> list[np.ndarray]:
    """Hashes that leave out what stands at a place, a column a place."""
    terms = part * _powers(part.shape[1])[: part.shape[1]]
    rest = terms.sum(axis=1, dtype=np.uint64)[:, None] - terms
    return [rest[:, i : i + 1] for i in range(part.shape[1])]


def _one_deleted(part: np.ndarray) -> np.ndarray:
    """Hashes of the strings with one character less, a column a place."""
    power = _powers(part.shape[1])
    terms, moved = part * power[: part.shape[1]], part.copy()
    moved[:, 1:] *= power[: part.shape[1] - 1]
    moved[:, 0] = 0
    before = np.cumsum(terms, axis=1, dtype=np.uint64) - terms
    after = moved.sum(axis=1, dtype=np.uint64)[:, None] - np.cumsum(moved, axis=1, dtype=np.uint64)
    return before + after


def _edits(distance: int) -> set[tuple[int, int]]:
    """The sides, 0 and 1, with the edits (0 or 1) that one of them has at most, where both have ``distance`` at most."""
    return {(0, distance // 2), (1, (distance - 1) // 2)}


def _halves(codes: np.ndarray, size: int, edits: set[tuple[int, int]], shorter: bool) -> list[np.ndarray]:
    """Keys of the halves of a pair's shorter string, of ``size`` characters, or of what may meet them in the longer one."""
    n, out = codes.shape[1], []
    for side, k in sorted(edits):
        p = size - size // 2 if side else size // 2
        part = lambda m: codes[:, :m] if side == 0 else codes[:, n - m :]
        if not k or not p:
            out.append(_salted(_whole(part(p)), size, side, 0))
        if not k:
            continue
        out += [_salted(h, size, side, 1, i) for i, h in enumerate(_one_replaced(part(p)))]
        if shorter:
            out.append(_salted(_whole(part(p)), size, side, 2))
            if p:
                out.append(_salted(_one_deleted(part(p)), size, side, 3))
        else:
            if p < n:
                out.append(_salted(_one_deleted(part(p + 1)), size, side, 2))
            if p:
                out.append(_salted(_whole(part(p - 1)), size, side, 3))
    return out


def _by_segments(codes: np.ndarray, size: int, distance: int, shorter: bool) -> list[np.ndarray]:
    """The same by ``distance`` + 1 segments of the shorter string, of which one occurs in the longer one: as the first
    i segments take an edit each, the i-th is shifted by i places at most, seen from either end."""
    n, out = codes.shape[1], []
    if distance >= size:
        return [_salted(np.zeros((len(codes), 1), np.uint64), size, distance, 4)]
    for i, (a, w) in enumerate(_segments(size, distance + 1)):
        more = 0 if shorter else n - size
        low, high = (a, a) if shorter else (max(a - i, a + more - (distance - i), 0), min(a + i, a + more + distance - i, n - w))
        out += [_salted(_whole(codes[:, s : s + w]), size, distance, 5, i) for s in range(low, high + 1)]
    return out


def block_keys(codes: np.ndarray, tau: float, sizes: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit block keys of strings of one length, ``codes`` (a row a string, a column a character): those under which
    they are found as the shorter of a pair, and those under which they look for shorter ones. ``sizes`` are the
    lengths that there are.

    A pair with 1 - distance / L >= tau for the longer length L has distance at most d = (1 - tau) L. Cut at any
    place of the shorter string, the d edits fall to two halves, which meet the longer one's start and end: up to
    d = 3 one of the halves has at most one edit, so both have a string in common with one character replaced or
    deleted. A larger d leaves one of d + 1 segments equal.
    """
    n = codes.shape[1]

    def keys(size: int, distances: set[int], shorter: bool) -> list[np.ndarray]:
        out = [k for d in sorted(distances) if d > _BY_HALVES or d >= size for k in _by_segments(codes, size, d, shorter)]
        out += [_salted(_whole(codes), size, 6)] if 0 in distances and size else []
        return out + _halves(codes, size, set().union(*[_edits(d) for d in distances if 0 < d <= _BY_HALVES and d < size]), shorter)

    mine = keys(n, {allowed(m, tau) for m in sizes if n <= m <= n / tau + 1e-6}, True)
    theirs = [k for size in sizes if tau * n - 1e-6 <= size <= n for k in keys(size, {allowed(n, tau)}, False)]
    flat = lambda found: np.concatenate(found, axis=1) if found else np.zeros((len(codes), 0), np.uint64)
    return flat(mine), flat(theirs)


def _codes(texts: list[str], n: int) -> np.ndarray:
    return np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), "<u4").reshape(len(texts), n).astype(np.uint64) + np.uint64(1)


def segment_keys(value: str, tau: float) -> tuple[list[int], list[int]]:
    """The `block_keys` of one string, whatever other lengths there are."""
    n = len(value)
    mine, theirs = block_keys(_codes([value], n), tau, list(range(int(n / tau) + 2)))
    return mine[0].tolist(), theirs[0].tolist()


_STRINGS_AT_ONCE = 2000


def similar_strings(values: DataFrame, tau: float) -> DataFrame:
    """``values(v)`` distinct strings -> (u, v, s): all pairs with similarity at least ``tau``, both ways, u = v too.

    Keys are dealt with numbers of the strings. Equal hashes of different keys only make candidates more, as the
    strings of each candidate are compared.
    """
    # written, so that a string keeps its number
    known = written(values.select(F.monotonically_increasing_id().alias("h"), "v").filter("v IS NOT NULL"), "strings")
    sizes = sorted(r.n for r in known.select(F.length("v").alias("n")).distinct().collect())  # no more than the longest string has characters

    def keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            by_size: dict[int, list[int]] = {}
            texts, ids = batch.column("v").to_pylist(), batch.column("h").to_numpy()
            for i, v in enumerate(texts):
                by_size.setdefault(len(v), []).append(i)
            for n, places in by_size.items():
                at_once = max(1, _STRINGS_AT_ONCE * 16 // max(16, n * n // 16))
                for a in range(0, len(places), at_once):
                    some = places[a : a + at_once]
                    for mine, found in zip((True, False), block_keys(_codes([texts[i] for i in some], n), tau, sizes)):
                        k = found.shape[1]
                        if k:
                            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids[some], k)), pa.array(found.view(np.int64).ravel()), pa.array(np.full(found.size, mine))], names=["h", "k", "mine"])

    dealt = known.mapInArrow(keys, "h long, k long, mine boolean")
    short, long = dealt.filter("mine").select(F.col("h").alias("a"), "k"), dealt.filter("NOT mine").select(F.col("h").alias("b"), "k")
    # no size is known of what Python makes: a broadcast would be planned by that of the strings
    met = short.join(long.hint("merge"), "k").filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    pairs = met.join(known.select(F.col("h").alias("a"), F.col("v").alias("u")).hint("merge"), "a").join(known.select(F.col("h").alias("b"), "v").hint("merge"), "b")
    near = pairs.withColumn("s", edit_similarity(F.col("u"), F.col("v"))).filter(F.col("s") >= tau).select("u", "v", "s")
    both = near.unionByName(near.select(F.col("v").alias("u"), F.col("u").alias("v"), "s"))
    return both.unionByName(known.select(F.col("v").alias("u"), "v", F.lit(1.0).alias("s")))


def similar_numbers(values: DataFrame, tau: float) -> DataFrame:
    """The same for distinct numbers: like signs, and logarithms no further apart than -ln(tau)."""
    width = -math.log(tau) if tau < 1 else 1e-9
    v = F.col("v").cast("double")
    bucket = F.when(v == 0, F.lit(None)).otherwise(F.floor(F.log(F.abs(v)) / width))
    keyed = values.withColumn("b", bucket).withColumn("g", F.signum(v))
    left = keyed.select(F.col("v").alias("u"), F.col("g"), F.explode(F.array(F.col("b") - 1, F.col("b"), F.col("b") + 1)).alias("b"))
    near = left.join(keyed, ["g", "b"]).select("u", "v", number_similarity(F.col("u"), F.col("v")).alias("s")).filter(F.col("s") >= tau)
    return near.unionByName(values.filter("v = 0").select(F.col("v").alias("u"), "v", F.lit(1.0).alias("s")))
