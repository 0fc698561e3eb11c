"""Schema matching by a few duplicates, its variants, and matchers of other kinds to compare with."""

from __future__ import annotations

import warnings
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from fusekit.functions.similarity import edit_similarity, jaro_winkler
from fusekit.operators.transform import Correspondence
from fusekit.session import written
from fusekit.sources.catalog import SourceCatalog

_SPLIT = r"[^\p{L}\p{N}.]+"


def cell_text(df: DataFrame, column: str) -> Column:
    """Canonical text of a cell, the same in every engine: doubles with two decimals."""
    kind = df.schema[column].dataType
    c = F.col(column)
    text = c.cast("decimal(18,2)").cast("string") if isinstance(kind, (T.DoubleType, T.FloatType)) else c.cast("string")
    return F.lower(F.coalesce(text, F.lit("")))


def words(text: Column) -> Column:
    return F.filter(F.split(text, _SPLIT), lambda x: x != "")


def grams(text: Column, q: int = 3) -> Column:
    """Overlapping runs of ``q`` characters."""
    return F.transform(F.sequence(F.lit(1), F.greatest(F.length(text) - q + 1, F.lit(1))), lambda i: F.substr(text, i, F.lit(q)))


def tokens(df: DataFrame, id_col: str, cols: list[str] | None = None, tokenizer: str = "word") -> DataFrame:
    """Each record as one string, cut to tokens: (tuple_id, token, tf)."""
    cols = cols or [c for c in df.columns if c != id_col]
    text = F.concat_ws(" ", *[cell_text(df, c) for c in cols])
    cut = words(text) if tokenizer == "word" else grams(text)
    return df.select(F.col(id_col).alias("tuple_id"), F.explode(cut).alias("token")).groupBy("tuple_id", "token").agg(F.count("*").alias("tf"))


def document_frequency(*token_tables: DataFrame) -> DataFrame:
    sides = [t.select("token") for t in token_tables]
    every = sides[0]
    for s in sides[1:]:
        every = every.unionByName(s)
    return every.groupBy("token").agg(F.count("*").alias("df"))


def tfidf(token_table: DataFrame, df: DataFrame, n_docs: int) -> DataFrame:
    """Weights (1 + ln tf) ln(1 + N / df), of length 1 for each record."""
    raw = token_table.join(df, "token").withColumn("r", (1 + F.log("tf")) * F.log(1 + F.lit(n_docs) / F.col("df")))
    norm = raw.groupBy("tuple_id").agg(F.sqrt(F.sum(F.col("r") * F.col("r"))).alias("norm"))
    return raw.join(norm, "tuple_id").select("tuple_id", "token", "df", (F.col("r") / F.col("norm")).alias("w"))


def default_max_df(n_docs: int) -> int:
    return max(50, n_docs // 100)


def _vectors(weights: DataFrame) -> DataFrame:
    """(id, h, w): each record's tokens, by 64-bit hashes, and weights, rare ones first."""
    listed = weights.groupBy("tuple_id").agg(F.array_sort(F.collect_list(F.struct("df", F.xxhash64("token").alias("h"), "w"))).alias("v"))  # of one record
    return listed.select(F.col("tuple_id").alias("id"), F.col("v.h").alias("h"), F.col("v.w").alias("w"))


_LOOKS = 4
_HEAVY = 4


def _look_keys(level: int, h: list[int], w: list[float]) -> list[tuple[int, float]]:
    """(key, weight of its tokens): all of a record's tokens, all but one, two of the heaviest, or each one."""
    if level == 0:
        return [(hash(tuple(h)), 1.0)]
    if level == 1:
        every = [(hash((*h[:i], *h[i + 1 :])), 1 - x * x) for i, x in enumerate(w)] if len(h) > 1 else []
        return [(hash(tuple(h)), 1.0), *every]
    if level == 2:
        heavy = sorted(sorted(range(len(h)), key=lambda i: -w[i])[:_HEAVY])
        return [(hash((h[i], h[j])), w[i] * w[i] + w[j] * w[j]) for i, j in combinations(heavy, 2)]
    return [(x, y * y) for x, y in zip(h, w)]


def _prefixes(least: float, most: int, w: list[float]) -> tuple[int, dict[int, int]]:
    """A record's level and, from it to ``most``, the tokens c to share -> the first tokens among which they are.

    What two records share has a square weight of ``least`` squared in each of them. A record has the level c, up to
    ``most``, if no c - 1 of its tokens reach that: it shares c tokens with any such partner. The first c of these,
    rare ones first, are in both records where the c - 1 heaviest before and all from there on reach it.
    """
    bar, mass = least * least - 1e-9, [x * x for x in w]
    falling = sorted(mass, reverse=True)
    level = 1
    while level < most and sum(falling[:level]) < bar:
        level += 1
    ends = {}
    for c in range(level, most + 1):
        rest, heads, end = sum(mass), [], 0
        while end < len(mass) and sum(heads) + rest >= bar:
            rest -= mass[end]
            heads = sorted([*heads, mass[end]], reverse=True)[: c - 1]
            end += 1
        ends[c] = end
    return level, ends


def _sharing_keys(least: float, most: int, h: list[int], w: list[float]) -> list[tuple[int, bool]]:
    """(key, own) of runs of tokens; two records with a score of ``least`` have one in common that is an own one of either."""
    level, ends = _prefixes(least, most, w)
    return [(hash((c, *found)), c == level) for c, end in ends.items() for found in combinations(h[:end], c)]


def _keyed(vectors: DataFrame, keys: Callable[[list[int], list[float]], list[tuple]], value: str, wide: bool = False) -> DataFrame:
    """A row (k, id, x) for each key of a record and what comes with it; ``wide`` rows have the tokens, too."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a in range(0, batch.num_rows, 2000):
                part = batch.slice(a, 2000)
                at, found = [], []
                for i, (h, w) in enumerate(zip(part.column("h").to_pylist(), part.column("w").to_pylist())):
                    got = keys(h, w)
                    found += got
                    at += [i] * len(got)
                more = [part.column(c).take(pa.array(at, pa.int64())) for c in (("id", "h", "w") if wide else ("id",))]
                cols = [pa.array([k for k, _ in found], pa.int64()), pa.array([x for _, x in found], pa.bool_() if value == "boolean" else pa.float64()), *more]
                yield pa.RecordBatch.from_arrays(cols, names=["k", "x", "id", "h", "w"][: len(cols)])

    kind = vectors.schema["id"].dataType.simpleString()
    return vectors.mapInArrow(run, f"k long, x {value}, id {kind}" + (", h array<long>, w array<double>" if wide else ""))


def _dots(met: DataFrame, least: float) -> DataFrame:
    """(id_a, id_b, score) of rows with both records' tokens, if they share one and the score is at least ``least``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            row, h, w = [], [], []
            for side in "ab":
                lists = batch.column(f"h{side}")
                row.append(np.repeat(np.arange(batch.num_rows), lists.value_lengths().to_numpy()))
                h.append(lists.flatten().to_numpy())
                w.append(batch.column(f"w{side}").flatten().to_numpy())
            row, h, w = (np.concatenate(c) for c in (row, h, w))
            by = np.lexsort((h, row))
            row, h, w = row[by], h[by], w[by]
            same = np.flatnonzero((row[1:] == row[:-1]) & (h[1:] == h[:-1]))
            score = np.bincount(row[same], w[same] * w[same + 1], batch.num_rows)
            keep = (np.bincount(row[same], minlength=batch.num_rows) > 0) & (score >= least - 1e-6)
            yield pa.RecordBatch.from_arrays([batch.column("id_a"), batch.column("id_b"), pa.array(score)], names=["id_a", "id_b", "score"]).filter(pa.array(keep))

    kinds = [met.schema[c].dataType.simpleString() for c in ("id_a", "id_b")]
    scores = met.select("id_a", "id_b", "ha", "wa", "hb", "wb").mapInArrow(run, f"id_a {kinds[0]}, id_b {kinds[1]}, score double")
    return scores.select("id_a", "id_b", F.round("score", 6).alias("score"))


def _looked(va: DataFrame, vb: DataFrame, k: int, many: int) -> float:
    """A score that k pairs reach, or 0: each record of one side is met with one of the other for each key."""
    for level in range(_LOOKS):
        keys = lambda h, w, level=level: _look_keys(level, h, w)
        one = _keyed(vb, keys, "double").groupBy("k").agg(F.max(F.struct("x", "id")).alias("b"))
        met = _keyed(va, keys, "double").join(one.hint("merge"), "k").select(F.col("id").alias("id_a"), F.col("b.id").alias("id_b"), (F.col("x") + F.col("b.x")).alias("x"))
        few = F.broadcast(written(met.orderBy(F.desc("x")).limit(many).select("id_a", "id_b").distinct(), "looked"))  # at most ``many``
        both = va.select(F.col("id").alias("id_a"), F.col("h").alias("ha"), F.col("w").alias("wa")).join(few, "id_a")
        both = vb.select(F.col("id").alias("id_b"), F.col("h").alias("hb"), F.col("w").alias("wb")).join(F.broadcast(both), "id_b")
        top = _dots(both, 0.0).orderBy(F.desc("score")).limit(k).select("score").collect()  # k rows
        if len(top) == k:
            return max(0.0, top[-1].score - 1e-5)
    return 0.0


def _reaching(va: DataFrame, vb: DataFrame, least: float) -> DataFrame:
    """(id_a, id_b, score) of all pairs that share a token and have a score of ``least``.

    They meet on the keys of most tokens of which there are no more than four a record, and are scored where they meet.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = batch.column("w").to_pylist()
            many = [sum(comb(end, c) for w in rows for c, end in _prefixes(least, most, w)[1].items()) for most in (1, 2, 3)]
            yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in (batch.num_rows, *many)], names=["n", "c1", "c2", "c3"])

    sums = va.select("w").unionByName(vb.select("w")).mapInArrow(count, "n long, c1 long, c2 long, c3 long").groupBy().sum().first()
    n, *many = [x or 0 for x in sums]
    most = max(c for c in (1, 2, 3) if c == 1 or many[c - 1] <= 4 * n)
    keys = lambda h, w: _sharing_keys(least, most, h, w)
    a = _keyed(va, keys, "boolean", True).select("k", F.col("x").alias("xa"), F.col("id").alias("id_a"), F.col("h").alias("ha"), F.col("w").alias("wa"))
    b = _keyed(vb, keys, "boolean", True).select("k", F.col("x").alias("xb"), F.col("id").alias("id_b"), F.col("h").alias("hb"), F.col("w").alias("wb"))
    return _dots(a.join(b.hint("merge"), "k").filter("xa OR xb"), least).distinct()


def _same_text(df: DataFrame, id_col: str, cols: list[str] | None) -> DataFrame:
    """(id, first): each record with the least id of those with the same text."""
    text = F.concat_ws(" ", *[cell_text(df, c) for c in cols or [c for c in df.columns if c != id_col]])
    known = df.select(F.col(id_col).alias("id"), text.alias("text"))
    least = known.groupBy("text").agg(F.min("id").alias("first"))
    return known.join(least.hint("merge"), "text").select("id", "first")


def seed_candidates(a: DataFrame, b: DataFrame, id_a: str, id_b: str, k: int = 10, max_df: int | None = None, cols_a=None, cols_b=None, overfetch: int = 50, sample_tokens: float = 1.0) -> DataFrame:
    """The most similar cross-source pairs (id_a, id_b, score), best first; the first ``k`` rows are the best of all pairs.

    A first look at one partner of each record for all of its tokens, for all but one, and so on, gives k scores
    (`_looked`). What reaches the k-th of them shares so much weight that up to three tokens, rare ones first, are
    known to be common: all such pairs meet on these and are scored where they meet (`_reaching`). No pairs are
    written but those that reach it.

    ``sample_tokens`` is for very large sources: candidates share one of that share of the rare tokens (of at most
    ``max_df`` records, raised while there are fewer than ``k``), by hash: both records of a duplicate keep the same
    ones, which a sample of records would not. The first ``k`` rows are then the best of these candidates.

    Records of one source with the same text have the same scores: all of this is done with the least id of each
    text, and the best pairs of texts are then told for their records, so copies make no pairs.
    """
    n = a.count() + b.count()
    max_df = max_df or default_max_df(n)
    ta, tb = tokens(a, id_a, cols_a), tokens(b, id_b, cols_b)
    df = document_frequency(ta, tb)
    same_a, same_b = written(_same_text(a, id_a, cols_a), "same"), written(_same_text(b, id_b, cols_b), "same")
    least_ids = lambda t, same: t.join(same.select(F.col("first").alias("tuple_id")).distinct().hint("merge"), "tuple_id", "left_semi")

    def scored(pairs: DataFrame) -> DataFrame:
        full_a = pairs.select("id_a", "id_b").join(wa.select(F.col("tuple_id").alias("id_a"), "token", F.col("w").alias("x")), "id_a")
        both = full_a.join(wb.select(F.col("tuple_id").alias("id_b"), "token", F.col("w").alias("y")), ["id_b", "token"])
        return both.groupBy("id_a", "id_b").agg(F.round(F.sum(F.col("x") * F.col("y")), 6).alias("score")).orderBy(F.desc("score"), "id_a", "id_b")

    def expanded(best: DataFrame) -> DataFrame:
        """The k best pairs of records of the k best pairs of texts: a text's pairs with another begin with its k least ids."""
        best = written(best.limit(k), "best")

        def members(same: DataFrame, name: str) -> DataFrame:
            some = same.join(F.broadcast(best.select(F.col(name).alias("first")).distinct()), "first")  # k texts
            nth = F.row_number().over(Window.partitionBy("first").orderBy("id"))
            return some.withColumn("_nth", nth).filter(F.col("_nth") <= k).select(F.col("first").alias(name), F.col("id").alias(f"_{name}"))

        out = best.join(members(same_a, "id_a"), "id_a").join(members(same_b, "id_b"), "id_b")
        return out.select(F.col("_id_a").alias("id_a"), F.col("_id_b").alias("id_b"), "score").orderBy(F.desc("score"), "id_a", "id_b")

    if sample_tokens >= 1:
        va, vb = (written(_vectors(tfidf(least_ids(t, same), df, n)), "vectors") for t, same in ((ta, same_a), (tb, same_b)))
        least = _looked(va, vb, k, max(1000, overfetch * k))
        return expanded(written(_reaching(va, vb, least), "partial").orderBy(F.desc("score"), "id_a", "id_b"))
    wa, wb = written(tfidf(least_ids(ta, same_a), df, n), "weights"), written(tfidf(least_ids(tb, same_b), df, n), "weights")
    sampled = F.conv(F.substring(F.md5("token"), 1, 5), 16, 10).cast("int") < int(sample_tokens * (1 << 20))

    def side(t: DataFrame, name: str, w: str, keep: Column) -> DataFrame:
        rest = t.groupBy("tuple_id").agg(F.sqrt(F.sum(F.when(~keep, F.col("w") * F.col("w")).otherwise(0.0))).alias(f"{w}_rest"))
        return t.filter(keep).join(rest, "tuple_id").select(F.col("tuple_id").alias(name), "token", F.col("w").alias(w), f"{w}_rest")

    while True:
        keep = (F.col("df") <= max_df) & sampled
        met = side(wa, "id_a", "x", keep).join(side(wb, "id_b", "y", keep), "token")
        partial = met.groupBy("id_a", "id_b").agg(F.sum(F.col("x") * F.col("y")).alias("p"), F.first(F.col("x_rest") * F.col("y_rest")).alias("rest"))
        partial = written(partial, "partial")
        top = scored(partial.orderBy(F.desc("p"), "id_a", "id_b").limit(max(1000, overfetch * k))).limit(k).select("score").collect()  # k rows
        if len(top) == k or max_df >= 2 * n:
            break
        max_df *= 10
    if len(top) < k:
        return expanded(scored(partial))
    least = top[-1].score - 1e-5
    return expanded(scored(partial.filter(F.col("p") + F.col("rest") >= least)))


def seed_duplicates(a: DataFrame, b: DataFrame, id_a: str, id_b: str, k: int = 10, one_to_one: bool = True, **options) -> DataFrame:
    """(id_a, id_b, score, rank) of the k best pairs; with ``one_to_one`` no record is used twice. There are
    fewer only where there are no more pairs with a common token."""
    wanted = 20 * k if one_to_one else k
    while True:
        top = seed_candidates(a, b, id_a, id_b, wanted, **options).limit(wanted).collect()  # few by construction
        used_a, used_b, out = set(), set(), []
        for r in top:
            if one_to_one and (r.id_a in used_a or r.id_b in used_b):
                continue
            used_a.add(r.id_a)
            used_b.add(r.id_b)
            out.append((r.id_a, r.id_b, r.score, len(out) + 1))
            if len(out) == k:
                break
        if len(out) == k or len(top) < wanted:
            break
        wanted *= 8
    kind = lambda df, c: df.schema[c].dataType.simpleString()
    return a.sparkSession.createDataFrame(out, f"id_a {kind(a, id_a)}, id_b {kind(b, id_b)}, score double, rank int")


def seed_duplicates_multi(sources: list[tuple[str, DataFrame, str]], k: int = 10, all_pairs: bool = False, **options) -> dict[tuple[str, str], DataFrame]:
    """Seeds of every other source with the preferred one, or of all pairs of sources."""
    pairs = combinations(sources, 2) if all_pairs else [(sources[0], s) for s in sources[1:]]
    return {(x[0], y[0]): seed_duplicates(x[1], y[1], x[2], y[2], k, **options) for x, y in pairs}


Closeness = Callable[[Column, Column], Column]
INNER: dict[str, Closeness] = {"lev": edit_similarity, "jaro_winkler": jaro_winkler}


def _fields(df: DataFrame, id_col: str, groups: list[tuple[str, ...]]) -> DataFrame:
    """(id, attr, text) in long form; attr is a group's names joined by '+'."""
    cells = [F.struct(F.lit("+".join(g)).alias("attr"), F.concat_ws(" ", *[cell_text(df, c) for c in g]).alias("text")) for g in groups]
    return df.select(F.col(id_col).alias("id"), F.explode(F.array(*cells)).alias("x")).select("id", "x.*")


def soft_tfidf_pairs(x: DataFrame, y: DataFrame, df: DataFrame, n_docs: int, inner: str = "lev", theta: float = 0.9) -> DataFrame:
    """SoftTFIDF of field texts. ``x`` (pair, left_attr, text) and ``y`` (pair, right_attr, text) for a few
    pairs; the score adds, for each token of x, the product of its weight, its closest token's and their
    closeness, if that is at least ``theta``. Null for two empty fields, 0 for one."""

    def weights(t: DataFrame, attr: str) -> DataFrame:
        cut = t.select("pair", attr, F.explode(words(F.col("text"))).alias("token")).groupBy("pair", attr, "token").agg(F.count("*").alias("tf"))
        raw = cut.join(df, "token", "left").withColumn("r", (1 + F.log("tf")) * F.log(1 + F.lit(n_docs) / F.coalesce("df", F.lit(1))))
        norm = F.sqrt(F.sum(F.col("r") * F.col("r")).over(Window.partitionBy("pair", attr)))
        return raw.select("pair", attr, "token", (F.col("r") / norm).alias("w"))

    wx, wy = weights(x, "left_attr"), weights(y, "right_attr")
    met = wx.join(wy.select("pair", "right_attr", F.col("token").alias("other"), F.col("w").alias("v")), "pair")
    near = met.withColumn("c", INNER[inner](F.col("token"), F.col("other"))).filter(F.col("c") >= theta)
    closest = near.groupBy("pair", "left_attr", "right_attr", "token").agg(F.min_by(F.struct("w", "v", "c"), F.struct(-F.col("c"), F.col("other"))).alias("b"))
    score = closest.groupBy("pair", "left_attr", "right_attr").agg(F.sum(F.col("b.w") * F.col("b.v") * F.col("b.c")).alias("score"))
    cells = x.select("pair", "left_attr", (F.size(words(F.col("text"))) == 0).alias("no_x")).join(y.select("pair", "right_attr", (F.size(words(F.col("text"))) == 0).alias("no_y")), "pair")
    full = cells.join(score, ["pair", "left_attr", "right_attr"], "left")
    return full.select("pair", "left_attr", "right_attr", F.when(F.col("no_x") & F.col("no_y"), None).otherwise(F.coalesce("score", F.lit(0.0))).alias("score"))


def similarity_matrix(
    a: DataFrame, b: DataFrame, id_a: str, id_b: str, seeds: DataFrame, inner: str = "lev", theta: float = 0.9, symmetric: bool = False,
    groups_a: list[tuple[str, ...]] | None = None, groups_b: list[tuple[str, ...]] | None = None, null_policy: str = "zero", frequencies: tuple[DataFrame, int] | None = None,
) -> DataFrame:
    """Attribute similarities averaged over the seed pairs: (left_attr, right_attr, score)."""
    groups_a = groups_a or [(c,) for c in a.columns if c != id_a]
    groups_b = groups_b or [(c,) for c in b.columns if c != id_b]
    df, n = frequencies or (document_frequency(tokens(a, id_a), tokens(b, id_b)), a.count() + b.count())
    seeds = F.broadcast(seeds.select("id_a", "id_b", F.concat_ws("|", F.col("id_a").cast("string"), F.col("id_b").cast("string")).alias("pair")))  # k rows
    x = _fields(a, id_a, groups_a).join(seeds, F.col("id") == F.col("id_a")).select("pair", F.col("attr").alias("left_attr"), "text")
    y = _fields(b, id_b, groups_b).join(seeds, F.col("id") == F.col("id_b")).select("pair", F.col("attr").alias("right_attr"), "text")
    cells = soft_tfidf_pairs(x, y, df, n, inner, theta)
    if symmetric:
        back = soft_tfidf_pairs(y.withColumnRenamed("right_attr", "left_attr"), x.withColumnRenamed("left_attr", "right_attr"), df, n, inner, theta)
        back = back.select("pair", F.col("left_attr").alias("r"), F.col("right_attr").alias("left_attr"), F.col("score").alias("back")).withColumnRenamed("r", "right_attr")
        cells = cells.join(back, ["pair", "left_attr", "right_attr"]).select("pair", "left_attr", "right_attr", ((F.col("score") + F.col("back")) / 2).alias("score"))
    mean = F.sum(F.coalesce("score", F.lit(0.0))) / F.count("*") if null_policy == "zero" else F.coalesce(F.avg("score"), F.lit(0.0))
    return cells.groupBy("left_attr", "right_attr").agg(F.round(mean, 6).alias("score"))


def hungarian(score: list[list[float]]) -> list[tuple[int, int]]:
    """Row and column pairs of a maximum-weight assignment; pairs of weight 0 are left out.

    Shortest augmenting paths with potentials on the square matrix of costs. Its sides are column counts.
    """
    rows, cols = len(score), len(score[0]) if score else 0
    n = max(rows, cols)
    top = max((x for r in score for x in r), default=0.0)
    cost = [[top - (score[i][j] if i < rows and j < cols else 0.0) for j in range(n)] for i in range(n)]
    row_price, col_price, owner = [0.0] * n, [0.0] * n, [-1] * n
    for start in range(n):
        slack, via, done = [float("inf")] * n, [-1] * n, [False] * n
        row, col = start, -1
        while True:
            low, nearest = float("inf"), -1
            for j in range(n):
                if not done[j]:
                    reduced = cost[row][j] - row_price[row] - col_price[j]
                    if reduced < slack[j] - 1e-15:
                        slack[j], via[j] = reduced, col
                    if slack[j] < low - 1e-15:
                        low, nearest = slack[j], j
            row_price[start] += low
            for j in range(n):
                if done[j]:
                    row_price[owner[j]] += low
                    col_price[j] -= low
                else:
                    slack[j] -= low
            done[nearest], col = True, nearest
            if owner[nearest] < 0:
                break
            row = owner[nearest]
        while col >= 0:
            before = via[col]
            owner[col] = owner[before] if before >= 0 else start
            col = before
    return sorted((i, j) for j, i in enumerate(owner) if i < rows and j < cols and score[i][j] > 0)


def greedy(score: list[list[float]]) -> list[tuple[int, int]]:
    """Best first; the baseline that optimal assignment is compared with."""
    order = sorted((-s, i, j) for i, r in enumerate(score) for j, s in enumerate(r) if s > 0)
    rows, cols, out = set(), set(), []
    for _, i, j in order:
        if i not in rows and j not in cols:
            rows.add(i)
            cols.add(j)
            out.append((i, j))
    return sorted(out)


def assign(matrix: DataFrame | dict[tuple[str, str], float], method: str = "optimal") -> list[Correspondence]:
    """1:1 correspondences of most total weight, attributes in name order so that ties fall the same way."""
    cells = matrix if isinstance(matrix, dict) else {(r.left_attr, r.right_attr): r.score for r in matrix.collect()}  # columns x columns
    left, right = sorted({k[0] for k in cells}), sorted({k[1] for k in cells})
    table = [[cells.get((x, y), 0.0) for y in right] for x in left]
    pairs = (hungarian if method == "optimal" else greedy)(table)
    return [Correspondence(tuple(left[i].split("+")), tuple(right[j].split("+")), table[i][j], method) for i, j in pairs]


def prune(corr: list[Correspondence], min_score: float = 0.3) -> list[Correspondence]:
    return [c for c in corr if c.score >= min_score]


def edit_correspondences(corr: list[Correspondence], add: list[Correspondence] = (), drop: list[tuple[tuple[str, ...], tuple[str, ...]]] = ()) -> list[Correspondence]:
    """A user's corrections: false ones go, missing ones come in and replace what shares an attribute with them."""
    kept = [c for c in corr if (c.left, c.right) not in {(tuple(x), tuple(y)) for x, y in drop}]
    kept = [c for c in kept if not any(set(c.left) & set(n.left) or set(c.right) & set(n.right) for n in add)]
    return [*kept, *(Correspondence(c.left, c.right, c.score, "user") for c in add)]


def edit_many(found: dict[str, list[Correspondence]], edits: dict[str, dict]) -> dict[str, list[Correspondence]]:
    """Corrections for several sources at once."""
    return {s: edit_correspondences(c, **edits.get(s, {})) for s, c in found.items()}


def match(a: DataFrame, b: DataFrame, id_a: str, id_b: str, k: int = 10, min_score: float = 0.3, method: str = "optimal", **options) -> list[Correspondence]:
    """Seeds, matrix, assignment, pruning."""
    seeds = seed_duplicates(a, b, id_a, id_b, k)
    return prune(assign(similarity_matrix(a, b, id_a, id_b, seeds, **options), method), min_score)


def as_table(spark, corr: list[Correspondence], left: str = "left", right: str = "right") -> DataFrame:
    rows = [(left, list(c.left), right, list(c.right), float(c.score), c.origin) for c in corr]
    return spark.createDataFrame(rows, "left_src string, left_attrs array<string>, right_src string, right_attrs array<string>, score double, origin string")


def match_complex(a: DataFrame, b: DataFrame, id_a: str, id_b: str, seeds: DataFrame, max_group: int = 3, gain: float = 1e-6, max_states: int = 500, min_score: float = 0.3) -> list[Correspondence]:
    """1:n and m:n correspondences: attributes of a side are merged as long as the best matching gains by it.

    A state is a partition of both sides' attributes; a merge that doesn't raise the total weight ends its
    branch. Each round's new groups are scored together in one Spark job, on the seed pairs only. A group has
    at most ``max_group`` attributes; a search that meets ``max_states`` states ends with a warning.
    """
    frequencies = (document_frequency(tokens(a, id_a), tokens(b, id_b)).cache(), a.count() + b.count())
    known: dict[tuple[str, str], float] = {}
    tried: tuple[set, set] = (set(), set())

    def learn(left: set[tuple[str, ...]], right: set[tuple[str, ...]]) -> None:
        new = (left - tried[0], right - tried[1])
        if new[0] or new[1]:
            tried[0].update(new[0])
            tried[1].update(new[1])
            m = similarity_matrix(a, b, id_a, id_b, seeds, groups_a=sorted(tried[0]), groups_b=sorted(tried[1]), frequencies=frequencies)
            known.update({(r.left_attr, r.right_attr): r.score for r in m.collect()})

    def value(state) -> tuple[float, list[Correspondence]]:
        cells = {("+".join(x), "+".join(y)): known.get(("+".join(x), "+".join(y)), 0.0) for x in state[0] for y in state[1]}
        found = assign(cells)
        return sum(c.score for c in found), found

    start = (frozenset((c,) for c in a.columns if c != id_a), frozenset((c,) for c in b.columns if c != id_b))
    learn(set(start[0]), set(start[1]))
    best_value, best = value(start)
    frontier, seen = [(start, best_value)], {start}
    while frontier and len(seen) < max_states:
        steps = []
        for state, worth in frontier:
            for side in (0, 1):
                partners = lambda g: {k[1 - side] for k, s in known.items() if k[side] == "+".join(g) and s > 0}  # noqa: B023, E731
                for x, y in combinations(sorted(state[side]), 2):
                    if len(x) + len(y) <= max_group and partners(x) & partners(y):
                        merged = frozenset(state[side] - {x, y} | {tuple(sorted(x + y))})
                        child = (merged, state[1]) if side == 0 else (state[0], merged)
                        if child not in seen:
                            seen.add(child)
                            steps.append((child, worth))
        learn({g for s, _ in steps for g in s[0]}, {g for s, _ in steps for g in s[1]})
        frontier = []
        for child, worth in steps:
            got, found = value(child)
            if got > worth + gain:
                frontier.append((child, got))
                if got > best_value:
                    best_value, best = got, found
    frequencies[0].unpersist()
    if frontier:
        warnings.warn(f"the search for merged attributes ended after {len(seen)} states; the best of them is given", stacklevel=2)
    order = lambda cols, side: tuple(c for c in side.columns if c in cols)
    return [Correspondence(order(c.left, a), order(c.right, b), c.score, "complex") for c in prune(best, min_score)]


def match_crawl(catalog: SourceCatalog, start: tuple[str, str], k: int = 10, min_score: float = 0.3, min_table_score: float = 0.3) -> dict[tuple[str, str], list[Correspondence]]:
    """Correspondences across whole schemas: from one matched pair of tables along foreign keys, to the tables
    that refer to them and to those that they refer to. A pair of neighbours is matched on the rows that
    already found duplicates lead to, and only so few are read."""
    spark = catalog.spark
    key = lambda s: catalog.sources[s].key[0]
    a, b = start
    seeds = seed_duplicates(catalog.frame(a), catalog.frame(b), key(a), key(b), 5 * k)
    found: dict[tuple[str, str], list[Correspondence]] = {}
    queue: list[tuple[str, str, DataFrame]] = [(a, b, seeds)]
    while queue:
        x, y, pairs = queue.pop(0)
        if (x, y) in found or pairs.isEmpty():
            continue
        corr = prune(assign(similarity_matrix(catalog.frame(x), catalog.frame(y), key(x), key(y), pairs)), min_score)
        if not corr or sum(c.score for c in corr) / len(corr) < min_table_score:
            continue
        found[x, y] = corr
        for e in catalog.foreign_keys:
            for f in catalog.foreign_keys:
                if e.parent == x and f.parent == y and (e.child, f.child) not in found:
                    queue.append((e.child, f.child, _child_pairs(spark, catalog, e, f, pairs, k)))
                if e.child == x and f.child == y and (e.parent, f.parent) not in found:
                    queue.append((e.parent, f.parent, _parent_pairs(catalog, e, f, pairs, k)))
    return found


def _parent_pairs(catalog: SourceCatalog, e, f, pairs: DataFrame, k: int) -> DataFrame:
    """The rows that both sides of duplicates refer to, those of most duplicates first."""
    ka, kb = catalog.sources[e.child].key[0], catalog.sources[f.child].key[0]
    few = F.broadcast(pairs.select("id_a", "id_b"))
    left = catalog.frame(e.child).select(F.col(ka).alias("id_a"), F.col(e.columns[0]).alias("parent_a")).join(few, "id_a")
    both = left.join(F.broadcast(catalog.frame(f.child).join(few.select(F.col("id_b").alias(kb)).distinct(), kb, "left_semi").select(F.col(kb).alias("id_b"), F.col(f.columns[0]).alias("parent_b"))), "id_b")  # of a few pairs
    counts = both.filter("parent_a IS NOT NULL AND parent_b IS NOT NULL").groupBy(F.col("parent_a").alias("id_a"), F.col("parent_b").alias("id_b")).agg(F.count("*").cast("double").alias("score"))
    top = counts.orderBy(F.desc("score"), "id_a", "id_b").limit(k).collect()  # k rows
    kinds = ", ".join(f"{c.name} {c.dataType.simpleString()}" for c in counts.schema)
    return catalog.spark.createDataFrame([(*r, i) for i, r in enumerate(top, 1)], f"{kinds}, rank int")


def _child_pairs(spark, catalog: SourceCatalog, e, f, pairs: DataFrame, k: int) -> DataFrame:
    """The most similar pairs of child rows below parents that are duplicates."""
    ka, kb = catalog.sources[e.child].key[0], catalog.sources[f.child].key[0]
    few = F.broadcast(pairs)
    left = catalog.frame(e.child).join(few.select(F.col("id_a").alias(e.columns[0])).distinct(), e.columns[0], "left_semi")
    right = catalog.frame(f.child).join(few.select(F.col("id_b").alias(f.columns[0])).distinct(), f.columns[0], "left_semi")
    return seed_duplicates(left, right, ka, kb, k, max_df=10**9)


def described(df: DataFrame, key: str) -> tuple[T.StructType, str | None]:
    """The attributes that some row gives, and ``key`` if every row has one of its own: what the rows bear out of the
    declared schema, in one scan."""
    cells = [F.count(F.col(c)).alias(f"n{i}") for i, c in enumerate(df.columns)]
    found = df.agg(*cells, F.count("*").alias("rows"), F.count_distinct(F.col(key)).alias("kinds")).first()
    return T.StructType([f for i, f in enumerate(df.schema) if found[f"n{i}"]]), key if found["kinds"] == found["rows"] > 0 else None


def match_labels(a: T.StructType, b: T.StructType, min_score: float = 0.5) -> list[Correspondence]:
    """By the attributes' names alone."""
    from fusekit.functions.similarity import jaro_winkler_value

    cells = {(x.name, y.name): round(jaro_winkler_value(x.name.lower(), y.name.lower()), 6) for x in a for y in b}
    return prune(assign(cells), min_score)


def match_metadata(a: T.StructType, b: T.StructType, key_a: str | None, key_b: str | None) -> list[Correspondence]:
    """By declared types, place and key role alone."""
    cells = {}
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            same = x.dataType == y.dataType or isinstance(x.dataType, T.NumericType) and isinstance(y.dataType, T.NumericType)
            role = (x.name == key_a) == (y.name == key_b)
            cells[x.name, y.name] = round((0.6 + 0.3 * role + 0.1 * (1 - abs(i / len(a) - j / len(b)))) if same and role else 0.0, 6)
    return prune(assign(cells), 0.3)


def value_overlap(a: DataFrame, b: DataFrame, exact: bool = True) -> DataFrame:
    """Jaccard overlap of the attributes' distinct values: exactly, or from their approximate counts."""

    def long(df: DataFrame, name: str) -> DataFrame:
        cells = F.array(*[F.struct(F.lit(c).alias(name), cell_text(df, c).alias("v")) for c in df.columns])
        return df.select(F.explode(cells).alias("x")).select("x.*").filter("v <> ''")

    x, y = long(a, "left_attr"), long(b, "right_attr")
    if exact:
        x, y = x.distinct(), y.distinct()
        common = x.join(y, "v").groupBy("left_attr", "right_attr").agg(F.count("*").alias("common"))
        sizes = x.groupBy("left_attr").agg(F.count("*").alias("n")), y.groupBy("right_attr").agg(F.count("*").alias("m"))
        full = common.join(sizes[0], "left_attr").join(sizes[1], "right_attr")
        return full.select("left_attr", "right_attr", F.round(F.col("common") / (F.col("n") + F.col("m") - F.col("common")), 6).alias("score"))
    sx = x.groupBy("left_attr").agg(F.theta_sketch_agg("v").alias("s"))
    sy = y.groupBy("right_attr").agg(F.theta_sketch_agg("v").alias("t"))
    both = sx.crossJoin(F.broadcast(sy))  # attributes x attributes
    overlap = F.theta_sketch_estimate(F.theta_intersection("s", "t")) / F.greatest(F.theta_sketch_estimate(F.theta_union("s", "t")), F.lit(1))
    return both.select("left_attr", "right_attr", F.round(overlap, 6).alias("score"))


def match_profiles(a: DataFrame, b: DataFrame, min_score: float = 0.1, exact: bool = True) -> list[Correspondence]:
    """By the attributes' values in general, without duplicates."""
    return prune(assign(value_overlap(a, b, exact)), min_score)


@dataclass(frozen=True)
class ChildGroup:
    left: str
    right: str
    correspondences: tuple[Correspondence, ...]
    score: float


def match_children(catalog: SourceCatalog, a: str, b: str, k: int = 10, min_score: float = 0.3, min_table_score: float = 0.2) -> list[ChildGroup]:
    """Every child of one table with every child of the other; pairs below the table threshold don't correspond."""
    out = []
    for x in catalog.children(a):
        for y in catalog.children(b):
            kx, ky = catalog.sources[x].key[0], catalog.sources[y].key[0]
            corr = match(catalog.frame(x), catalog.frame(y), kx, ky, k, min_score)
            share = 2 * len(corr) / max(1, len(catalog.frame(x).columns) + len(catalog.frame(y).columns) - 2)
            score = sum(c.score for c in corr) / max(1, len(corr)) * share
            if score >= min_table_score:
                out.append(ChildGroup(x, y, tuple(corr), round(score, 6)))
    return out


@dataclass(frozen=True)
class ChildTable:
    """A child table's part in a class of corresponding ones: its source, its reference to that, and its columns
    by their common names."""

    source: str
    table: str
    reference: str
    columns: tuple[tuple[str, str], ...]


def child_classes(catalog: SourceCatalog, sources: list[str], **options) -> list[list[ChildTable]]:
    """The sources' children, every two sources' matched, and classes of them by transitive closure over the
    matches, tables as well as attributes. Common names are those of the first table. References aren't
    attributes: what they refer to is already compared."""
    refers = {(f.parent, f.child): f.columns[0] for f in catalog.foreign_keys}
    order = [(s, t) for s in sources for t in catalog.children(s)]
    leader: dict = {}

    def find(x):
        leader.setdefault(x, x)
        while leader[x] != x:
            x = leader[x]
        return x

    def unite(x, y) -> None:
        x, y = find(x), find(y)
        if x != y:
            leader[max(x, y, key=rank)] = min(x, y, key=rank)

    place = {table: i for i, table in enumerate(order)}

    def rank(x):
        return (place[x[:2]], x[2:])

    for a, b in combinations(sources, 2):
        for g in match_children(catalog, a, b, **options):
            unite((a, g.left), (b, g.right))
            for c in g.correspondences:
                if len(c.left) == len(c.right) == 1 and c.left[0] != refers[a, g.left] and c.right[0] != refers[b, g.right]:
                    unite((a, g.left, c.left[0]), (b, g.right, c.right[0]))
    classes: dict = {}
    for table in order:
        classes.setdefault(find(table), []).append(table)
    out = []
    for tables in classes.values():
        members = []
        for source, table in tables:
            mine = [x for x in list(leader) if x[:2] == (source, table) and len(x) == 3]
            columns = tuple(sorted((find(x)[2], x[2]) for x in mine))
            if columns:
                members.append(ChildTable(source, table, refers[source, table], columns))
        if len(members) > 1:
            out.append(members)
    return out


def with_child_sets(rows: DataFrame, catalog: SourceCatalog, classes: list[list[ChildTable]], tuple_id: str = "tuple_id") -> tuple[DataFrame, list[str]]:
    """The integrated rows with a set of canonical texts for each common attribute of each class of children."""
    from fusekit.operators.detect import child_descriptions

    names: list[str] = []
    for members in classes:
        kids = None
        common = sorted({c for m in members for c, _ in m.columns})
        for m in members:
            df, own = catalog.frame(m.table), dict(m.columns)
            cells = [F.when(F.col(own[c]).isNotNull(), cell_text(df, own[c])).alias(c) if c in own else F.lit(None).cast("string").alias(c) for c in common]
            part = df.select(F.concat_ws(":", F.lit(m.source), F.col(m.reference).cast("string")).alias("_parent"), *cells)
            kids = part if kids is None else kids.unionByName(part)
        new = {f"{members[0].table}_{c}": c for c in common}
        rows = child_descriptions(rows, kids, tuple_id, "_parent", new)
        names += new
    return rows, names
