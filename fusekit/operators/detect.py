"""Duplicate detection: descriptions, soft IDF, candidates, upper bound, measure, classes, object ids.

The similarity of two rows is the weighted mean of the similarities of their comparable attributes, where
an attribute that both rows give counts with its similarity if that reaches the attribute's threshold
(then it is similar) and with 0 otherwise (then it is contradictory); the weight is the lesser of the two
values' soft IDF. What one of the rows doesn't give has no influence.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from fusekit.functions.similarity import as_number, count_similar_numbers, is_number, is_time, number_bucket, similar_numbers, similar_strings, similarity
from fusekit.operators.components import connected_components
from fusekit.operators.fuse import OBJECT_ID, data_columns
from fusekit.operators.resolve import SOURCE, TUPLE
from fusekit.session import written

SURE, POSSIBLE, NON = "sure", "possible", "non"


@dataclass(frozen=True)
class Attribute:
    name: str
    tau: float = 0.8
    is_set: bool = False


@dataclass(frozen=True)
class Config:
    attributes: tuple[Attribute, ...]
    theta_sure: float = 0.6
    theta_poss: float = 0.5
    weights: str = "soft_idf"  # or "uniform"

    @property
    def single(self) -> list[Attribute]:
        return [a for a in self.attributes if not a.is_set]

    @property
    def sets(self) -> list[Attribute]:
        return [a for a in self.attributes if a.is_set]


# ---- descriptions


@dataclass(frozen=True)
class SelectionPolicy:
    """Which attributes may describe a row: type, share of nulls, distinctness, depth in the schema, sets or not."""

    max_null_share: float = 0.9
    min_distinctness: float = 0.0
    max_depth: int = 1
    multi_valued: bool = True
    types: tuple[type, ...] = (T.StringType, T.NumericType, T.DateType, T.TimestampType, T.TimestampNTZType, T.BooleanType, T.ArrayType)


def select_descriptions(integrated: DataFrame, exclude: list[str] = (), policy: SelectionPolicy = SelectionPolicy()) -> list[str]:
    """Attributes that rows of every source give: the matched ones; padded ones say nothing about duplicates."""
    names = [c for c in data_columns(integrated) if c not in exclude and isinstance(integrated.schema[c].dataType, policy.types)]
    given = integrated.groupBy(SOURCE).agg(F.count("*").alias("_n"), *[F.count(c).alias(c) for c in names]).collect()  # a row a source
    total = sum(r["_n"] for r in given) or 1
    return [c for c in names if all(r[c] > 0 for r in given) and 1 - sum(r[c] for r in given) / total <= policy.max_null_share]


def score_attributes(df: DataFrame, exact: bool = True) -> DataFrame:
    """(attribute, usable, null_share, distinctness) in one scan."""
    names = data_columns(df)
    distinct = F.count_distinct if exact else F.approx_count_distinct
    wide = df.agg(F.count("*").alias("_n"), *[F.struct(F.count(c).alias("given"), distinct(c).alias("kinds")).alias(c) for c in names])
    usable = {c: isinstance(df.schema[c].dataType, SelectionPolicy().types) for c in names}
    cells = [F.struct(F.lit(c).alias("attribute"), F.lit(usable[c]).alias("usable"), F.round(1 - F.col(f"{c}.given") / F.col("_n"), 6).alias("null_share"), F.round(F.col(f"{c}.kinds") / F.greatest(F.col(f"{c}.given"), F.lit(1)), 6).alias("distinctness")) for c in names]
    return wide.select(F.explode(F.array(*cells)).alias("x")).select("x.*")


def with_descriptions(chosen: list[str], add: list[str] = (), drop: list[str] = ()) -> list[str]:
    return [*(c for c in chosen if c not in drop), *(c for c in add if c not in chosen)]


def child_descriptions(parents: DataFrame, children: DataFrame, parent_ref: str, child_ref: str, attributes: dict[str, str]) -> DataFrame:
    """Sets of the children's values as attributes of the parents: ``attributes`` maps new names to columns."""
    sets = children.groupBy(F.col(child_ref).alias("_ref")).agg(*[F.array_sort(F.collect_set(c)).alias(name) for name, c in attributes.items()])
    return parents.join(sets, F.col(parent_ref) == F.col("_ref"), "left").drop("_ref")


def from_nested(df: DataFrame, key: str, text: str | None, child_paths: dict[str, str]) -> DataFrame:
    """Rows for nested elements: their own text, and as sets the texts at ``child_paths`` (arrays of the element)."""
    own = [F.col(text).alias("text")] if text else []
    return df.select(F.col(key), *own, *[F.array_sort(F.array_distinct(F.filter(F.col(p).cast("array<string>"), lambda x: x.isNotNull()))).alias(n) for n, p in child_paths.items()])


# ---- soft IDF


def value_pairs(df: DataFrame, attr: Attribute, mode: str = "banded") -> DataFrame:
    """(u, v, s) of an attribute's distinct values with similarity at least tau."""
    kind = df.schema[attr.name].dataType
    kind = kind.elementType if isinstance(kind, T.ArrayType) else kind
    column = F.explode(attr.name) if attr.is_set else F.col(attr.name)
    values = df.select(column.alias("v")).filter("v IS NOT NULL").distinct()
    if mode == "hard":
        return values.select(F.col("v").alias("u"), "v", F.lit(1.0).alias("s"))
    if mode == "exact":
        if (n := values.count()) > 20_000:
            raise ValueError(f"{n} distinct values make {n * n} comparisons; more than 20000 values need the banded mode")
        return values.select(F.col("v").alias("u")).join(values, similarity(kind, F.col("u"), F.col("v")) >= attr.tau).select("u", "v", similarity(kind, F.col("u"), F.col("v")).alias("s"))
    if is_number(kind):
        return similar_numbers(values, attr.tau)
    if isinstance(kind, T.StringType):
        return similar_strings(values, attr.tau)
    if isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType)):
        # like numbers, on days since the epoch: similar_numbers works on micros, which are proportional
        micros = values.select(F.unix_micros(F.col("v").cast("timestamp")).alias("v"))
        back = lambda c: F.timestamp_micros(c).cast(kind)
        return similar_numbers(micros, attr.tau).select(back(F.col("u")).alias("u"), back(F.col("v")).alias("v"), "s")
    return values.select(F.col("v").alias("u"), "v", F.lit(1.0).alias("s"))


def soft_idf(df: DataFrame, attr: Attribute, n: int, mode: str = "banded", pairs: DataFrame | None = None) -> DataFrame:
    """(value, n_similar, w): ln(N / number of rows whose value is similar), never below 0."""
    column = F.explode(F.array_distinct(attr.name)) if attr.is_set else F.col(attr.name)
    counts = df.select(column.alias("v")).filter("v IS NOT NULL").groupBy("v").agg(F.count("*").alias("c"))
    kind = counts.schema["v"].dataType
    if pairs is None and mode == "banded" and (is_number(kind) or is_time(kind)):
        counts = counts.withColumn("x", as_number(kind, F.col("v")))
        found = count_similar_numbers(counts.groupBy(F.col("x").alias("v")).agg(F.sum("c").alias("c")), attr.tau).withColumnRenamed("v", "x")
        total = counts.join(found, "x").select(F.col("v").alias("value"), F.col("n").alias("n_similar"))
        return total.select("value", "n_similar", F.greatest(F.log(F.lit(n) / F.col("n_similar")), F.lit(0.0)).alias("w"))
    pairs = value_pairs(df, attr, mode) if pairs is None else pairs
    total = pairs.join(counts, "v").groupBy(F.col("u").alias("value")).agg(F.sum("c").alias("n_similar"))
    return total.select("value", "n_similar", F.greatest(F.log(F.lit(n) / F.col("n_similar")), F.lit(0.0)).alias("w"))


def weighted(df: DataFrame, config: Config, mode: str = "banded", pairs: dict[str, DataFrame] | None = None) -> DataFrame:
    """The rows with a weight column ``a__w`` (for sets an array in step with the values) for each attribute a."""
    if config.weights == "uniform":
        out = df
        for a in config.attributes:
            out = out.withColumn(f"{a.name}__w", F.transform(a.name, lambda x: F.lit(1.0)) if a.is_set else F.when(F.col(a.name).isNotNull(), F.lit(1.0)))
        return out
    n, out = df.count(), df
    for a in config.attributes:
        # written: the plans of all attributes' weights, joined to one, fill a driver whatever the number of rows
        idf = written(soft_idf(df, a, n, mode, (pairs or {}).get(a.name)), "idf")
        if a.is_set:
            long = df.select(TUPLE, F.posexplode(a.name).alias("_p", "value")).join(idf, "value")
            lists = long.groupBy(TUPLE).agg(F.transform(F.array_sort(F.collect_list(F.struct("_p", "w"))), lambda x: x["w"]).alias(f"{a.name}__w"))
            out = out.join(lists, TUPLE, "left")
        else:
            out = out.join(idf.select(F.col("value").alias(a.name), F.col("w").alias(f"{a.name}__w")), a.name, "left")
    # a value that is similar to none, not even itself (not a number), weighs nothing
    single = {a.name for a in config.single}
    weight = lambda a: F.when(F.col(a).isNotNull(), F.coalesce(f"{a}__w", F.lit(0.0))).alias(f"{a}__w") if a in single else F.col(f"{a}__w")
    return out.select(*df.columns, *[weight(a.name) for a in config.attributes])


# ---- measure and bound over pairs


def sides(rows: DataFrame, config: Config) -> tuple[DataFrame, DataFrame]:
    cols = [c for a in config.attributes for c in (a.name, f"{a.name}__w")]
    left = rows.select(F.col(TUPLE).alias("id1"), *[F.col(c).alias(f"l_{c}") for c in cols])
    right = rows.select(F.col(TUPLE).alias("id2"), *[F.col(c).alias(f"r_{c}") for c in cols])
    return left, right


def _both(a: Attribute) -> Column:
    return F.col(f"l_{a.name}").isNotNull() & F.col(f"r_{a.name}").isNotNull()


def _weight(a: Attribute) -> Column:
    return F.when(_both(a), F.least(f"l_{a.name}__w", f"r_{a.name}__w")).otherwise(0.0)


def _sum(parts: list[Column]) -> Column:
    return reduce(lambda x, y: x + y, parts, F.lit(0.0))


def _set_terms(config: Config, kinds: dict[str, T.DataType]) -> list[tuple[Column, Column]]:
    """For set-valued attributes: (similar weight x similarity, compared weight) by greedy best 1:1 pairing.

    What is left on both sides pairs off as contradictions of the least weights; the surplus is missing.
    """
    out = []
    for a in config.sets:
        number = is_number(kinds[a.name].elementType)
        cast = "array<double>" if number else "array<string>"
        got = _set_udf(a.tau, number)(F.col(f"l_{a.name}").cast(cast), F.col(f"l_{a.name}__w"), F.col(f"r_{a.name}").cast(cast), F.col(f"r_{a.name}__w"))
        out.append((got["similar"], got["compared"]))
    return out


def _set_udf(tau: float, number: bool):
    @F.pandas_udf("similar double, compared double")
    def run(x: pd.Series, wx: pd.Series, y: pd.Series, wy: pd.Series) -> pd.DataFrame:
        rows = [set_terms(p, pw, q, qw, tau, number) for p, pw, q, qw in zip(x, wx, y, wy)]
        return pd.DataFrame(rows, columns=["similar", "compared"])

    return run


def set_terms(x, wx, y, wy, tau: float, number: bool) -> tuple[float, float]:
    if x is None or y is None or not len(x) or not len(y):
        return 0.0, 0.0
    near, rest = [], list(enumerate(y))
    if not number and (1 - tau) * max(map(len, [*x, *y])) < 1:  # only equal values are near: no need to meet all
        places: dict[str, list[int]] = {}
        for j, q in rest:
            places.setdefault(q, []).append(j)
        near, rest = [(-1.0, min(wx[i], wy[j]), i, j) for i, p in enumerate(x) for j in places.get(p, ())], []
    for i, p in enumerate(x):
        for j, q in rest:
            if p == q:
                s = 1.0
            elif not number and abs(len(p) - len(q)) > (1 - tau) * max(len(p), len(q)) or not number and (1 - tau) * max(len(p), len(q)) < 1:
                continue  # not even one edit is allowed
            else:
                s = _near(p, q, number)
            if s >= tau:
                near.append((-s, min(wx[i], wy[j]), i, j))
    used_x, used_y, similar, compared = set(), set(), 0.0, 0.0
    for s, w, i, j in sorted(near, key=lambda t: (t[0], -t[1], t[2], t[3])):
        if i not in used_x and j not in used_y:
            used_x.add(i)
            used_y.add(j)
            similar -= s * w
            compared += w
    left = sorted(w for i, w in enumerate(wx) if i not in used_x)
    right = sorted(w for j, w in enumerate(wy) if j not in used_y)
    compared += sum(min(a, b) for a, b in zip(left, right))
    return similar, compared


def _near(p, q, number: bool) -> float:
    if number:
        top = max(abs(p), abs(q))
        return 1.0 if top == 0 else 1 - min(1.0, abs(p - q) / top)
    longest = max(len(p), len(q))
    return 1.0 if not longest else 1 - _edit(p, q) / longest


def _edit(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def pair_similarity(pairs: DataFrame, kinds: dict[str, T.DataType], config: Config) -> DataFrame:
    """``pairs`` with both rows' columns (l_, r_) -> the same with ``sim``, rounded to 6 places."""
    top, bottom = [], []
    for a in config.single:
        s = similarity(kinds[a.name], F.col(f"l_{a.name}"), F.col(f"r_{a.name}"))
        top.append(F.when(_both(a) & (s >= a.tau), _weight(a) * s).otherwise(0.0))
        bottom.append(_weight(a))
    for similar, compared in _set_terms(config, kinds):
        top.append(similar)
        bottom.append(compared)
    total = _sum(bottom)
    return pairs.withColumn("sim", F.round(F.when(total > 0, _sum(top) / total).otherwise(0.0), 6))


_CLASSES, _LEVELS = 16, 4


def signature(column: str) -> Column:
    """A text's characters in 16 classes, counted up to 4, as runs of bits: two texts are at least half as many
    edits apart as these differ in bits."""
    text = F.col(column).cast("string")

    def counted(bits: Column, i: Column) -> Column:
        # one pass: a class's run of bits grows by one, as far as it goes
        at = F.pmod(F.ascii(F.substr(text, i, F.lit(1))), F.lit(_CLASSES)) * _LEVELS
        full = F.lit((1 << _LEVELS) - 1).cast("long")
        run = F.call_function("shiftright", bits, at).bitwiseAND(full)
        return bits.bitwiseOR(F.call_function("shiftleft", F.shiftleft(run, 1).bitwiseOR(F.lit(1).cast("long")).bitwiseAND(full), at))

    none = F.lit(0).cast("long")
    return F.when(F.length(text) > 0, F.aggregate(F.sequence(F.lit(1), F.length(text)), none, counted)).when(text.isNotNull(), none)


def with_signatures(rows: DataFrame, config: Config) -> DataFrame:
    """What the bound needs of each row, so that a pair costs no more than a few operations on numbers."""
    for a in config.single:
        if isinstance(rows.schema[a.name].dataType, T.StringType):
            rows = rows.withColumn(f"{a.name}__g", signature(a.name)).withColumn(f"{a.name}__n", F.length(a.name))
    for a in config.sets:
        w = F.col(f"{a.name}__w")
        rows = rows.withColumn(f"{a.name}__t", F.aggregate(w, F.lit(0.0), lambda p, q: p + q)).withColumn(f"{a.name}__lo", F.array_min(w)).withColumn(f"{a.name}__hi", F.array_max(w))
        longest = F.array_max(F.transform(a.name, F.length)) if isinstance(rows.schema[a.name].dataType.elementType, T.StringType) else F.lit(None).cast("int")
        # where an element comes again, the bound can't count common ones: it is taken as long
        rows = rows.withColumn(f"{a.name}__m", F.when(F.size(F.array_distinct(a.name)) < F.size(a.name), F.lit((1 << 31) - 1)).otherwise(longest))
    return rows


def filter_bound(kinds: dict[str, T.DataType], config: Config) -> Column:
    """An upper bound of ``sim`` from lengths, character counts and exact numbers: no edit distance is computed.

    The denominator doesn't depend on which attributes are similar, so replacing each similarity by one
    that is no less can only raise the quotient. A set's similar weight is taken as the most, its contradictory
    weight as the least that it can be: x / (x + c) rises with x and falls with c.
    """
    top, bottom = [], []
    for a in config.single:
        w = _weight(a)
        if isinstance(kinds[a.name], T.StringType):
            n, m = F.col(f"l_{a.name}__n"), F.col(f"r_{a.name}__n")
            apart = F.bit_count(F.col(f"l_{a.name}__g").bitwiseXOR(F.col(f"r_{a.name}__g")))
            least = F.greatest(F.abs(n - m), F.ceil(apart / 2))
            best = F.when(F.greatest(n, m) == 0, 1.0).otherwise(1 - least / F.greatest(n, m))
        else:
            best = similarity(kinds[a.name], F.col(f"l_{a.name}"), F.col(f"r_{a.name}"))
        top.append(F.when(_both(a) & (best >= a.tau), w * best).otherwise(0.0))
        bottom.append(w)
    for a in config.sets:
        x, y = F.col(f"l_{a.name}"), F.col(f"r_{a.name}")
        both = _both(a) & (F.size(x) > 0) & (F.size(y) > 0)
        most = F.least(f"l_{a.name}__t", f"r_{a.name}__t")
        against = F.lit(0.0)
        if isinstance(kinds[a.name].elementType, T.StringType) and a.tau < 1:
            # short values are similar only if equal: no more pairs than common values, the rest contradict
            short = F.greatest(f"l_{a.name}__m", f"r_{a.name}__m") * (1 - a.tau) < 1
            common = F.size(F.array_intersect(x, y))
            rest = F.least(F.size(x), F.size(y)) - common
            against = F.when(short, rest * F.least(f"l_{a.name}__lo", f"r_{a.name}__lo")).otherwise(0.0)
            most = F.when(short, F.least(most, common * F.least(f"l_{a.name}__hi", f"r_{a.name}__hi"))).otherwise(most)
        top.append(F.when(both, most).otherwise(0.0))
        bottom.append(F.when(both, most + against).otherwise(0.0))
    total = _sum(bottom)
    # rounding of sim may raise it by half a millionth
    return F.when(total > 0, _sum(top) / total + 1e-6).otherwise(0.0)


_CELL_ROWS = 1 << 16
_LOOKED_AT = 1 << 18


def count_bounds(rows: DataFrame, config: Config) -> DataFrame:
    """``rows`` with weights and signatures -> (all_pairs, compared): how many pairs there are, and of how many the
    `filter_bound` reaches theta_poss. No pair is left out and none becomes a row: blocks of rows meet in cells, and
    a cell's pairs are looked at as arrays. A row is sent to as many cells as there are blocks.
    """
    if config.sets:
        raise ValueError("bounds of sets are counted pair by pair")
    kinds = {a.name: rows.schema[a.name].dataType for a in config.single}
    text = {a.name for a in config.single if isinstance(kinds[a.name], T.StringType)}
    cells, columns = [], []
    for i, a in enumerate(config.single):
        if a.name not in text and not is_number(kinds[a.name]) and not is_time(kinds[a.name]):
            raise ValueError(f"bounds of {kinds[a.name].simpleString()} are counted pair by pair")
        cells += [F.coalesce(f"{a.name}__w", F.lit(0.0)).alias(f"w{i}"), F.col(a.name).isNotNull().alias(f"o{i}")]
        if a.name in text:
            cells += [F.coalesce(f"{a.name}__g", F.lit(0).cast("long")).alias(f"g{i}"), F.coalesce(f"{a.name}__n", F.lit(0)).alias(f"n{i}")]
        else:
            cells += [F.coalesce(as_number(kinds[a.name], F.col(a.name)), F.lit(0.0)).alias(f"v{i}")]
    packed = rows.select(F.xxhash64(TUPLE).alias("_h"), *cells)
    n = packed.count()
    blocks = max(8, -(-n // _CELL_ROWS))
    dealt = packed.withColumn("_b", F.pmod("_h", F.lit(blocks))).drop("_h")
    others = F.sequence(F.lit(0), F.lit(blocks - 1))
    met = dealt.withColumn("_c", F.explode(others)).select(F.least("_b", "_c").alias("_i"), F.greatest("_b", "_c").alias("_j"), (F.col("_b") > F.col("_c")).alias("_right"), *[c for c in dealt.columns if c != "_b"])
    shape = [(a.tau, a.name in text) for a in config.single]
    theta = config.theta_poss

    def count(key: tuple, cell: pd.DataFrame) -> pd.DataFrame:
        sides = [{c: part[c].to_numpy() for c in part.columns if not c.startswith("_")} for part in (cell[~cell["_right"]], cell[cell["_right"]])]
        one = key[0] == key[1]
        left, right = sides[0], sides[0] if one else sides[1]
        every, kept = _count_cell(left, right, one, shape, theta)
        return pd.DataFrame({"all_pairs": [every], "compared": [kept]})

    counted = met.groupBy("_i", "_j").applyInPandas(count, "all_pairs long, compared long")
    return counted.agg(F.coalesce(F.sum("all_pairs"), F.lit(0)).alias("all_pairs"), F.coalesce(F.sum("compared"), F.lit(0)).alias("compared"))


def _count_cell(left: dict, right: dict, one: bool, shape: list[tuple[float, bool]], theta: float) -> tuple[int, int]:
    """Pairs of a left and a right row (``one``: of two rows of the same block), and those whose bound reaches ``theta``."""
    n, m = len(left["w0"]), len(right["w0"])
    if not n or not m:
        return 0, 0
    names = range(len(shape))
    # a pair whose texts differ needs other attributes that outweigh them, and each row's weights of these are known
    needed, light = None, (np.ones(n, bool), np.ones(m, bool))
    for i in (i for i in names if shape[i][1]):
        least = min((side[f"w{i}"][side[f"o{i}"]].min() if side[f"o{i}"].all() else 0.0) for side in (left, right))
        rest = [sum((side[f"w{c}"] for c in names if c != i), np.zeros(len(side["w0"]))) for side in (left, right)]
        found = tuple(r / (r + least) + 1e-5 >= theta for r in rest) if least > 0 else light
        if found[0].sum() * found[1].sum() < light[0].sum() * light[1].sum():
            needed, light = i, found
    if needed is not None:  # characters tell apart most pairs; the others' bounds are computed
        p, q = left[f"g{needed}"].view(np.uint64), right[f"g{needed}"].view(np.uint64)
        longest = max(int(side[f"n{needed}"].max()) for side in (left, right))
        apart = min(64, 2 * int((1 - shape[needed][0]) * longest + 1e-6))
    at_once, every, kept = max(1, _LOOKED_AT // m), 0, 0
    for a in range(0, n, at_once):
        rows = np.arange(a, min(n, a + at_once))
        if needed is not None:
            x, y = np.divmod(np.flatnonzero((np.bitwise_count(p[rows, None] ^ q) <= apart) | (light[0][rows, None] & light[1])), m)
            x += a
        else:
            x, y = np.repeat(rows, m), np.tile(np.arange(m), len(rows))
        every += int((np.arange(m)[None, :] > rows[:, None]).sum()) if one else len(rows) * m
        if one:
            x, y = x[y > x], y[y > x]
        top, bottom = np.zeros(len(x)), np.zeros(len(x))
        for i, (tau, is_text) in enumerate(shape):
            w = np.where(left[f"o{i}"][x] & right[f"o{i}"][y], np.minimum(left[f"w{i}"][x], right[f"w{i}"][y]), 0.0)
            best = _best_text(left, right, i, x, y) if is_text else _best_number(left[f"v{i}"][x], right[f"v{i}"][y])
            top += np.where(best >= tau, w * best, 0.0)
            bottom += w
        given = bottom > 0
        kept += int((top[given] / bottom[given] + 1e-6 >= theta).sum()) + (int((~given).sum()) if theta <= 0 else 0)
    return every, kept


def _best_text(left: dict, right: dict, i: int, x, y) -> np.ndarray:
    apart = np.bitwise_count((left[f"g{i}"][x] ^ right[f"g{i}"][y]).view(np.uint64)).astype(np.int32)
    p, q = left[f"n{i}"][x].astype(np.int32), right[f"n{i}"][y].astype(np.int32)
    longest = np.maximum(p, q)
    least = np.maximum(np.abs(p - q), (apart + 1) // 2)
    return np.where(longest == 0, 1.0, 1 - least / np.maximum(longest, 1))


def _best_number(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    largest = np.maximum(np.abs(p), np.abs(q))
    with np.errstate(invalid="ignore", divide="ignore"):
        return np.where(largest == 0, 1.0, 1 - np.minimum(1.0, np.abs(p - q) / largest))


# ---- candidates


def all_pairs(rows: DataFrame, config: Config, limit: int = 50_000) -> DataFrame:
    """Every pair, in a nested loop over hash blocks; refused beyond ``limit`` rows."""
    n = rows.count()
    if n > limit:
        raise ValueError(f"{n} rows make {n * (n - 1) // 2} pairs; more than {limit} rows need another mode")
    left, right = sides(rows, config)
    return left.join(F.broadcast(right), F.col("id1") < F.col("id2"))  # at most ``limit`` rows


def _minimal_sets(theta: float, low: dict[str, float], high: dict[str, float], against: float = 0.0) -> list[tuple[str, ...]]:
    """The least sets of attributes whose similarity could make a pair possible, if all of these are comparable, and
    ``against`` is the weight of other attributes that contradict."""
    from itertools import combinations

    out: list[tuple[str, ...]] = []
    for size in range(1, len(low) + 1):
        for some in combinations(low, size):
            if any(set(x) <= set(some) for x in out):
                continue
            rest = sum(low[a] for a in low if a not in some) + against
            most = sum(high[a] for a in some)
            if most > 0 and most >= theta * (most + rest) - 1e-9:
                out.append(some)
    return out


_PROFILES = 96
_FEW = 3


def _profiled(rows: DataFrame, config: Config, alone: list[Attribute] = ()) -> tuple[DataFrame, list]:
    """The rows with ``_p``, which stands for the attributes that a row gives and the ranges of their weights; and
    of each such profile its number, its rows, the attributes' least and largest weights, and the least sizes of the
    sets ``alone``, of which those with few elements are told from others."""
    step = 0.5
    few = reduce(lambda x, y: x | y, [F.coalesce(F.size(a.name) < _FEW, F.lit(False)) for a in alone], F.lit(False))
    while True:
        code = F.lit(0).cast("long")
        for a in config.attributes:
            level = F.lit(1) if a.is_set else 1 + F.least(F.floor(F.col(f"{a.name}__w") / step), F.lit(61))
            code = code * 64 + F.when(F.col(a.name).isNull(), 0).otherwise(level)
        if step <= 64:
            code = code * 2 + few.cast("long")
        marked = rows.withColumn("_p", code)
        weight = lambda a: F.aggregate(f"{a.name}__w", F.lit(0.0), lambda x, y: x + y) if a.is_set else F.col(f"{a.name}__w")
        cells = [F.struct(F.min(weight(a)).alias("low"), F.max(weight(a)).alias("high")).alias(a.name) for a in config.attributes]
        least = [F.min(F.when(F.col(a.name).isNotNull(), F.size(a.name))).alias(f"{a.name}__size") for a in alone]
        found = marked.groupBy("_p").agg(F.count("*").alias("_n"), *cells, *least)
        found = (found.limit(_PROFILES + 1) if step <= 64 else found).collect()
        if len(found) <= _PROFILES or step > 64:
            return marked, found
        step *= 2


def blocked_pairs(rows: DataFrame, config: Config, pairs: dict[str, DataFrame]) -> DataFrame:
    """Candidate pairs (id1, id2) that lose none with sim >= theta_poss > 0.

    Such a pair is similar in enough weight. Rows are put in profiles by the attributes they give and by how
    much these weigh. For each two profiles, the least sets of attributes that could carry a pair follow from
    the ranges of the weights: a rare name on both sides that differs can't be outweighed by a nation. Each set
    is one equi-join on keys of all its attributes: similar strings from ``pairs``, magnitudes of numbers, any
    two elements of sets, and the profiles. Set-valued attributes whose elements are similar only if equal are
    left out of these: pairs in which one of them is nearly enough by itself are found by `_outweighing`, and in all
    others a quarter of the least that as many elements could weigh contradicts.
    """
    alone = [a for a in config.sets if a.name in pairs and pairs[a.name].filter("u <> v").isEmpty()]
    sums = {a.name: _least_sums(rows, a) for a in alone}
    marked, profiles = _profiled(rows, config, alone)
    # written, so that a row keeps its number
    marked = written(marked.select(F.monotonically_increasing_id().alias("_i"), TUPLE, "_p", *[a.name for a in config.attributes], *[f"{a.name}__w" for a in alone]), "profiled")
    attributes = {a.name: a for a in config.attributes if a not in alone}
    work: dict[tuple[str, ...], set[tuple[int, int]]] = {}
    known: dict[tuple, list[tuple[str, ...]]] = {}
    for i, x in enumerate(profiles):
        for y in profiles[i:]:
            given = [c for c in attributes if x[c]["low"] is not None and y[c]["low"] is not None]
            low = {c: 0.0 if attributes[c].is_set else min(x[c]["low"], y[c]["low"]) for c in given}
            high = {c: min(x[c]["high"], y[c]["high"]) for c in given}
            both = [(c, min(x[f"{c}__size"], y[f"{c}__size"])) for c in sums if x[f"{c}__size"] is not None and y[f"{c}__size"] is not None]
            against = sum(_least_sum(sums[c], k) / 4 for c, k in both)
            key = (tuple(low.items()), tuple(high.values()), against)
            if key not in known:
                known[key] = _minimal_sets(config.theta_poss - _ROUNDED, low, high, against)
            for some in known[key]:
                work.setdefault(some, set()).update({(x["_p"], y["_p"]), (y["_p"], x["_p"])})
    sizes = {p["_p"]: p["_n"] for p in profiles}
    # each is written by itself: one plan of all of them has more stages and threads at once than a driver's memory holds
    found = [written(_block(marked, [attributes[c] for c in some], met, sizes, pairs), "block") for some, met in sorted(work.items())]
    found += [written(_outweighing(marked, a, config.theta_poss, sums[a.name]), "block") for a in alone]
    if not found:
        return rows.select(F.col(TUPLE).alias("id1"), F.col(TUPLE).alias("id2")).limit(0)
    return reduce(DataFrame.unionByName, found).distinct()


def _block(marked: DataFrame, some: list[Attribute], met: set[tuple[int, int]], sizes: dict[int, int], pairs: dict[str, DataFrame]) -> DataFrame:
    """Pairs of rows, of profiles that may meet, that are similar in all of the attributes."""
    partners: dict[int, list[int]] = {}
    for p, q in sorted(met):
        partners.setdefault(p, []).append(q)
    taking = marked.filter(F.col("_p").isin(sorted(partners)))
    x = taking.select(F.col(TUPLE).alias("id1"), F.col("_p").alias("_px"), *[F.col(a.name).alias(f"x{i}") for i, a in enumerate(some)])
    y = taking.select(F.col(TUPLE).alias("id2"), F.col("_p").alias("_py"), *[F.col(a.name).alias(f"y{i}") for i, a in enumerate(some)])
    on, exact = [], F.lit(True)
    for i, a in enumerate(some):
        if a.is_set:
            x, y = x.withColumn(f"x{i}", F.explode(F.array_distinct(f"x{i}"))), y.withColumn(f"y{i}", F.explode(F.array_distinct(f"y{i}")))
        kind = x.schema[f"x{i}"].dataType
        if is_number(kind) or is_time(kind):
            x = x.withColumn(f"k{i}", number_bucket(as_number(kind, F.col(f"x{i}")), a.tau))
            k = number_bucket(as_number(kind, F.col(f"y{i}")), a.tau)
            y = y.withColumn(f"k{i}", F.explode(F.when(k == 0, F.array(k)).otherwise(F.array(k - 1, k, k + 1))))
            exact = exact & (similarity(kind, F.col(f"x{i}"), F.col(f"y{i}")) >= a.tau)
        elif a.name in pairs:
            near = pairs[a.name].select(F.col("u").alias(f"x{i}"), F.col("v").alias(f"k{i}"))
            x, y = x.join(near, f"x{i}"), y.withColumn(f"k{i}", F.col(f"y{i}"))
        else:
            x, y = x.withColumn(f"k{i}", F.col(f"x{i}")), y.withColumn(f"k{i}", F.col(f"y{i}"))
        on.append(f"k{i}")
    spread = sum(sizes[p] * len(q) for p, q in partners.items()) / max(1, sum(sizes[p] for p in partners))
    allowed = x.sparkSession.createDataFrame(sorted(met), "_px long, _py long")  # at most _PROFILES squared
    # rows are multiplied by keys that no plan knows of: neither side is broadcast
    if spread <= 12:  # else nearly all may meet: the attributes' keys select, and profiles are looked at afterwards
        x, on = x.join(F.broadcast(allowed), "_px"), [*on, "_py"]
        joined = x.join(y.hint("merge"), on)
    else:
        joined = x.join(y.hint("merge"), on).join(F.broadcast(allowed), ["_px", "_py"], "left_semi")
    return joined.filter((F.col("id1") < F.col("id2")) & exact).select("id1", "id2")


_LEAST = 256
_PAIRED = 32
_ROUNDED = 2e-6  # sim is


def _least_sums(rows: DataFrame, a: Attribute) -> list[float]:
    """Sums of the k least weights that k elements of one row's set can have, from k = 0 on."""
    places = rows.select(F.posexplode(F.slice(F.array_sort(f"{a.name}__w"), 1, _LEAST)).alias("at", "w")).groupBy("at").agg(F.min("w").alias("w"))
    return np.cumsum([0.0, *(r["w"] for r in sorted(places.collect()))]).tolist()  # a few numbers


def _least_sum(sums: list[float], k: int) -> float:
    at = min(k, len(sums) - 1)
    return sums[at] + (k - at) * (sums[-1] - sums[-2] if at else 0.0)


def _prefix(weights: list[float], least: Callable[[int], float]) -> tuple[int, int]:
    """(p, t) of a set's falling weights: a set that is no smaller has t of the first p elements, if what is common
    and a quarter of ``least(n)`` reach ``least(k)``, k elements being in this set only. The first p for t = 3, else 2, else 1."""
    n = len(weights)
    tail = [0.0] * (n + 1)
    for i in range(n - 1, -1, -1):
        tail[i] = tail[i + 1] + weights[i]
    for t in (3, 2, 1):
        head = sum(weights[: t - 1])
        for p in range(t, n + 1):
            if head + tail[p] < least(p - t + 1) - least(n) / 4:  # with t - 1 of them and all others it is still too little
                return p, t
    return n, 1


def _outweighing(marked: DataFrame, a: Attribute, theta: float, sums: list[float]) -> DataFrame:
    """Pairs of rows whose common elements of the set ``a``, by weight S, outweigh what contradicts in it, C, or nearly:
    none with (1 - theta) S >= theta (C - M / 4) is lost, where M is the least that as many elements as the smaller
    set's can weigh (``sums``). ``marked`` numbers the rows (``_i``).

    Of the smaller set all elements take part. C is not less than the sum of as many least weights as of its
    elements are not in the other one; so in the order of falling weights t of the first p must be. Rows
    meet on pairs of elements, which even frequent elements seldom share, or on single ones where t is 1 or the
    larger set has over 32 elements, and must do so as often as t says.
    """
    w, ratio = f"{a.name}__w", (theta - _ROUNDED) / (1 - theta + _ROUNDED) * (1 - 1e-9)
    given = marked.filter(F.size(a.name) > 0).select("_i", F.transform(a.name, lambda v: F.xxhash64(v)).alias("h"), F.col(w).alias("w"))
    wide = len(sums) - 1 > _PAIRED

    def least(k: int) -> float:
        return ratio * _least_sum(sums, k)

    def keys(small: bool):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                found, rows = [], []
                for i, hashes, weights in zip(batch.column("_i").to_pylist(), batch.column("h").to_pylist(), batch.column("w").to_pylist()):
                    n = len(hashes)
                    order = sorted(zip([-x for x in weights], hashes))
                    falling = [-x for x, _ in order]
                    h = np.array([x for _, x in order], np.int64).view(np.uint64)
                    if len(set(hashes)) < n:  # an element that comes again meets only one that does so too
                        seen: dict[int, int] = {}
                        for j, x in enumerate(h.tolist()):
                            seen[x] = seen.get(x, -1) + 1
                            h[j] = (x + seen[x] * 0x94D049BB133111EB) % (1 << 64)
                    p, t = _prefix(falling, least) if small else (n, 0)
                    h = h[: min(p, sum(x > 0 for x in falling))]  # what weighs nothing carries no pair
                    one = h * np.uint64(0x9E3779B97F4A7C15)
                    parts = []
                    if t < 2:
                        parts.append((one, 1))
                    if wide and (t > 1 or not small and n > _PAIRED):
                        parts.append((one ^ np.uint64(1 << 63), t))
                    if n <= _PAIRED and t != 1:
                        x, y = np.triu_indices(len(h), 1)
                        both = (one[x] ^ (one[x] >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) + h[y]
                        parts.append(((both ^ (both >> np.uint64(32))) * np.uint64(0x94D049BB133111EB), t * (t - 1) // 2))
                    for part, need in parts:
                        found.append(part)
                        rows.append((i, n, need, len(part)))
                if not found:
                    continue
                ids, sizes, needs, many = (np.array(c) for c in zip(*rows))
                cells = [np.concatenate(found).view(np.int64), np.repeat(ids, many), np.repeat(sizes, many).astype(np.int32), np.repeat(needs, many).astype(np.int32)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cells], names=["k", "i", "n", "need"])

        return given.mapInArrow(run, "k long, i long, n int, need int")

    x = keys(True).select("k", F.col("i").alias("x"), F.col("n").alias("nx"), "need")
    y = keys(False).select("k", F.col("i").alias("y"), F.col("n").alias("ny"))
    met = x.join(y.hint("merge"), "k").filter("x <> y AND nx <= ny").groupBy("x", "y").agg(F.count("*").alias("c"), F.max("need").alias("need")).filter("c >= need")
    named = met.select("x", "y").join(marked.select(F.col("_i").alias("x"), F.col(TUPLE).alias("a")).hint("merge"), "x").join(marked.select(F.col("_i").alias("y"), F.col(TUPLE).alias("b")).hint("merge"), "y")
    return named.select(F.least("a", "b").alias("id1"), F.greatest("a", "b").alias("id2")).distinct()


def sorted_neighborhood(rows: DataFrame, key: Column | str, window: int = 5) -> DataFrame:
    """Pairs of rows within a window of the order by ``key``: the classic domain-dependent method.

    The order is cut in ranges; each row's rank is its place in the range after the counts of those before,
    so no single task sorts everything. Windows reach over range ends by joining on ranks.
    """
    keyed = rows.select(F.col(TUPLE), (F.col(key) if isinstance(key, str) else key).alias("_k"))
    ranged = keyed.repartitionByRange("_k", TUPLE).withColumn("_part", F.spark_partition_id())
    ranged = written(ranged, "ranges")
    place = F.row_number().over(Window.partitionBy("_part").orderBy("_k", TUPLE))
    sizes = ranged.groupBy("_part").agg(F.count("*").alias("_n"))
    before = sizes.withColumn("_before", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))  # a row a range
    ranked = ranged.join(F.broadcast(before), "_part").select(TUPLE, (place + F.col("_before")).alias("rank"))
    ahead = ranked.select(F.col(TUPLE).alias("other"), F.explode(F.transform(F.sequence(F.lit(1), F.lit(window - 1)), lambda i: F.col("rank") - i)).alias("rank"))
    met = ranked.join(ahead, "rank").select(F.least(TUPLE, "other").alias("id1"), F.greatest(TUPLE, "other").alias("id2"))
    return met.distinct()


_LSH_STEP = 1 << 18


def least_hashes(text: str, many: int, shingle: int) -> np.ndarray:
    """The least of each of ``many`` hashes over all runs of ``shingle`` characters; a shorter text is one run."""
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64) + np.uint64(1)
    if len(codes) < shingle:
        codes = np.concatenate([codes, np.zeros(shingle - len(codes), np.uint64)])
    factors = np.random.default_rng(7).integers(1 << 62, 1 << 63, many, dtype=np.uint64) | np.uint64(1)
    out = np.full(many, np.iinfo(np.uint64).max, dtype=np.uint64)
    for a in range(0, len(codes) - shingle + 1, _LSH_STEP):
        part = codes[a : a + _LSH_STEP + shingle - 1]
        h = np.zeros(len(part) - shingle + 1, dtype=np.uint64)
        for i in range(shingle):
            h = h * np.uint64(0x9E3779B97F4A7C15) + part[i : i + len(h)]
        h ^= h >> np.uint64(31)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(29)
        for k in range(many):
            out[k] = min(out[k], (h * factors[k]).min())
    return out.view(np.int64)


def lsh_pairs(rows: DataFrame, text: str, bands: int = 16, rows_a_band: int = 4, shingle: int = 3, to_least: bool = False) -> DataFrame:
    """Pairs that share a band of minimum hashes of a long text's character runs. It may lose some.

    With ``to_least`` a bucket's least id is paired with each other one: pairs grow with the rows, and their
    connected components are those of all pairs.
    """

    @F.pandas_udf("array<long>")
    def least(texts: pd.Series) -> pd.Series:
        return texts.map(lambda t: least_hashes(t, bands * rows_a_band, shingle))

    hashed = rows.filter(F.col(text).isNotNull()).select(TUPLE, least(F.col(text)).alias("m"))
    hashed = written(hashed, "least")
    cells = F.array(*[F.struct(F.lit(b).alias("band"), F.xxhash64(*[F.col("m")[i] for i in range(b * rows_a_band, (b + 1) * rows_a_band)]).alias("h")) for b in range(bands)])
    keyed = hashed.select(TUPLE, F.explode(cells).alias("x")).select(TUPLE, "x.*")
    first = keyed.groupBy("band", "h").agg(F.min(TUPLE).alias("id1")) if to_least else keyed.select(F.col(TUPLE).alias("id1"), "band", "h")
    return first.join(keyed.select(F.col(TUPLE).alias("id2"), "band", "h"), ["band", "h"]).filter("id1 < id2").select("id1", "id2").distinct()


def with_rows(pairs: DataFrame, rows: DataFrame, config: Config) -> DataFrame:
    left, right = sides(rows, config)
    return pairs.join(left, "id1").join(right, "id2")


def compare(rows: DataFrame, config: Config, mode: str = "blocked", idf_mode: str = "banded", **options) -> DataFrame:
    """(id1, id2, sim) of the pairs that the mode compares: all, filtered, blocked, sorted_neighborhood or lsh.

    all, filtered and blocked give the same pairs with sim >= theta_poss; filtered and blocked leave out
    others whose bound shows that they can't reach it.
    """
    kinds = {a.name: rows.schema[a.name].dataType for a in config.attributes}
    texts = [a for a in config.attributes if isinstance(kinds[a.name].elementType if a.is_set else kinds[a.name], T.StringType)]
    near = {a.name: value_pairs(rows, a, "banded" if mode == "blocked" else idf_mode) for a in texts} if config.weights != "uniform" or mode == "blocked" else {}
    if mode == "blocked":
        near = {k: written(v, "near") for k, v in near.items()}
    ready = weighted(rows, config, idf_mode, near if idf_mode == "banded" else {})
    if mode == "all":
        return pair_similarity(all_pairs(ready, config, **options), kinds, config).select("id1", "id2", "sim")
    if mode in ("sorted_neighborhood", "lsh"):
        ready = written(ready, "weighted")  # read three times
    if mode == "sorted_neighborhood":
        return pair_similarity(with_rows(sorted_neighborhood(ready, **options), ready, config), kinds, config).select("id1", "id2", "sim")
    if mode == "lsh":
        return pair_similarity(with_rows(lsh_pairs(ready, **options), ready, config), kinds, config).select("id1", "id2", "sim")
    # written: the signatures' and the candidates' code, joined to one plan, fills a driver whatever the number of rows
    signed = written(with_signatures(ready, config), "signed")
    wide = [c for c in signed.columns if c.split("__")[0] in kinds]
    left = signed.select(F.col(TUPLE).alias("id1"), *[F.col(c).alias(f"l_{c}") for c in wide])
    right = signed.select(F.col(TUPLE).alias("id2"), *[F.col(c).alias(f"r_{c}") for c in wide])
    if mode == "filtered":
        limit = options.get("limit", 50_000)
        n = rows.count()
        if n > limit:
            raise ValueError(f"{n} rows make {n * (n - 1) // 2} pairs; more than {limit} rows need the blocked mode")
        met = left.join(F.broadcast(right), F.col("id1") < F.col("id2"))
    elif mode == "blocked":
        met = written(blocked_pairs(signed.select(*ready.columns), config, near), "candidates").join(left, "id1").join(right, "id2")
    else:
        raise ValueError(f"no mode is called {mode!r}")
    kept = met.filter(filter_bound(kinds, config) >= config.theta_poss)
    return pair_similarity(kept, kinds, config).select("id1", "id2", "sim")


# ---- classes, closure, review


def classify(pairs: DataFrame, theta_sure: float, theta_poss: float) -> DataFrame:
    """sure above the upper threshold, possible from the lower to the upper one, both included, else non."""
    return pairs.withColumn("class", F.when(F.col("sim") > theta_sure, SURE).when(F.col("sim") >= theta_poss, POSSIBLE).otherwise(NON))


def assign_object_ids(rows: DataFrame, sure: DataFrame) -> DataFrame:
    """Every row with ``object_id``, the least tuple id that sure duplicates lead to."""
    found = connected_components(sure, "id1", "id2")
    return rows.join(found, rows[TUPLE] == found["vertex"], "left").withColumn(OBJECT_ID, F.coalesce("component", TUPLE)).drop("vertex", "component")


def review_queue(classified: DataFrame) -> DataFrame:
    """Possible pairs, the most similar first."""
    return classified.filter(F.col("class") == POSSIBLE).orderBy(F.desc("sim"), "id1", "id2")


def segments(classified: DataFrame) -> dict[str, DataFrame]:
    return {c: classified.filter(F.col("class") == c) for c in (SURE, POSSIBLE, NON)}


def apply_decisions(classified: DataFrame, decisions: DataFrame, reject_below: float | None = None) -> DataFrame:
    """Hand-made classes (id1, id2, is_duplicate); ``reject_below``: the user stopped, the rest are no duplicates."""
    hand = decisions.select(F.least("id1", "id2").alias("id1"), F.greatest("id1", "id2").alias("id2"), F.when(F.col("is_duplicate"), SURE).otherwise(NON).alias("_hand"))
    out = classified.join(hand, ["id1", "id2"], "left")
    rest = F.col("class")
    if reject_below is not None:
        rest = F.when((F.col("class") == POSSIBLE) & (F.col("sim") < reject_below), NON).otherwise(F.col("class"))
    return out.select("id1", "id2", "sim", F.coalesce("_hand", rest).alias("class"))


def edit_clusters(sure: DataFrame, must_link: DataFrame | None = None, cannot_link: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Sure pairs after edits, and the forbidden pairs that others still connect."""
    norm = lambda d: d.select(F.least("id1", "id2").alias("id1"), F.greatest("id1", "id2").alias("id2"))
    pairs = norm(sure)
    if must_link is not None:
        pairs = pairs.unionByName(norm(must_link)).distinct()
    if cannot_link is None:
        return pairs, pairs.limit(0)
    pairs = written(pairs.join(norm(cannot_link), ["id1", "id2"], "left_anti"), "sure")
    label = connected_components(pairs, "id1", "id2")
    x, y = label.select(F.col("vertex").alias("id1"), F.col("component").alias("c1")), label.select(F.col("vertex").alias("id2"), F.col("component").alias("c2"))
    return pairs, norm(cannot_link).join(x, "id1").join(y, "id2").filter("c1 = c2").select("id1", "id2")


@dataclass
class Detection:
    pairs: DataFrame
    rows: DataFrame


def detect(rows: DataFrame, config: Config, mode: str = "blocked", decisions: DataFrame | None = None, **options) -> Detection:
    classified = written(classify(compare(rows, config, mode, **options), config.theta_sure, config.theta_poss), "classified")
    if decisions is not None:
        classified = apply_decisions(classified, decisions)
    return Detection(classified, assign_object_ids(rows, classified.filter(F.col("class") == SURE)))


CRM = Config((Attribute("name"), Attribute("nation"), Attribute("balance"), Attribute("segment")))


def linkage_config(config: Config) -> Config:
    """Early record linkage: the same measure with every weight 1 and no children."""
    return Config(tuple(config.single), config.theta_sure, config.theta_poss, "uniform")


def largest_components(rows: DataFrame) -> DataFrame:
    """How many objects have how many rows: closure that merges unrelated objects shows at the large end."""
    return rows.groupBy(OBJECT_ID).count().groupBy(F.col("count").alias("n_rows")).agg(F.count("*").alias("n_objects"))


