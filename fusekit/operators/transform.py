"""One common schema: rename after correspondences, tag sources, outer union."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from fusekit.operators.resolve import SOURCE, SOURCE_ORD, TUPLE

_NUMBERS = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.DecimalType, T.FloatType, T.DoubleType)


@dataclass(frozen=True)
class Correspondence:
    left: tuple[str, ...]
    right: tuple[str, ...]
    score: float = 1.0
    origin: str = "matcher"


def preferred(sources: list[str], override: str | None = None) -> list[str]:
    """Source names, the preferred one first: the first mentioned unless another is named."""
    if override is None:
        return list(sources)
    return [override, *(s for s in sources if s != override)]


def rename_to(df: DataFrame, corr: list[Correspondence], alias: str, taken: list[str], separator: str = " ") -> DataFrame:
    """The preferred names for corresponding attributes. An unmatched attribute whose name the preferred
    schema uses becomes ``alias__name``, so that it can't merge by accident."""
    out: dict[str, Column] = {}
    used: set[str] = set()
    for c in corr:
        if len(c.left) == 1:
            out[c.left[0]] = materialise(c.right, separator)
            used |= set(c.right)
    for name in df.columns:
        if name not in used:
            clash = any(name.lower() == x.lower() for x in [*taken, *out])
            out[f"{alias}__{name}" if clash else name] = F.col(name)
    return df.select(*[v.alias(k) for k, v in out.items()])


def materialise(columns: tuple[str, ...], separator: str = " ") -> Column:
    """Several attributes as one, in their order; null only where all of them are."""
    if len(columns) == 1:
        return F.col(columns[0])
    whole = F.concat_ws(separator, *[F.col(c).cast("string") for c in columns])
    return F.when(F.coalesce(*[F.col(c).cast("string") for c in columns]).isNotNull(), whole)


def tag_source(df: DataFrame, alias: str, ord: int, key: str | list[str]) -> DataFrame:
    """``source_id``, ``source_ord`` and a ``tuple_id`` made of the source's own key, the same at any retry."""
    keys = [key] if isinstance(key, str) else list(key)
    return df.select(F.concat_ws(":", F.lit(alias), *[F.col(k).cast("string") for k in keys]).alias(TUPLE), F.lit(alias).alias(SOURCE), F.lit(ord).alias(SOURCE_ORD), *df.columns)


def widen(a: T.DataType, b: T.DataType) -> T.DataType:
    """int < bigint < decimal < double < string; date < timestamp; anything else meets in string."""
    if a == b:
        return a
    if isinstance(a, T.NullType):
        return b
    if isinstance(b, T.NullType):
        return a
    if isinstance(a, _NUMBERS) and isinstance(b, _NUMBERS):
        if isinstance(a, T.DecimalType) and isinstance(b, T.DecimalType):
            scale = max(a.scale, b.scale)
            return T.DecimalType(min(38, max(a.precision - a.scale, b.precision - b.scale) + scale), scale)
        if any(isinstance(x, (T.FloatType, T.DoubleType)) for x in (a, b)):
            return T.DoubleType()
        if any(isinstance(x, T.DecimalType) for x in (a, b)):
            d = a if isinstance(a, T.DecimalType) else b
            return T.DecimalType(min(38, max(d.precision, 19 + d.scale)), d.scale)
        return max((a, b), key=lambda x: _NUMBERS.index(type(x)))
    times = (T.DateType, T.TimestampNTZType, T.TimestampType)
    if isinstance(a, times) and isinstance(b, times):
        return max((a, b), key=lambda x: times.index(type(x)))
    return T.StringType()


def outer_union(*tables: DataFrame) -> DataFrame:
    """All rows under all attributes, null where a table lacks one; types are widened explicitly."""
    kinds: dict[str, T.DataType] = {}
    for t in tables:
        for f in t.schema:
            kinds[f.name] = widen(kinds[f.name], f.dataType) if f.name in kinds else f.dataType
    ready = [t.select(*[F.col(f.name).cast(kinds[f.name]).alias(f.name) if f.dataType != kinds[f.name] else F.col(f.name) for f in t.schema]) for t in tables]
    return reduce(lambda x, y: x.unionByName(y, allowMissingColumns=True), ready)


def integrated_parts(sources: list[tuple[str, DataFrame, str]], correspondences: dict[str, list[Correspondence]]) -> list[DataFrame]:
    """Each source, tagged and under the preferred names: what `integrate` unites."""
    alias, first, key = sources[0]
    parts = [tag_source(first, alias, 0, key)]
    for i, (name, df, k) in enumerate(sources[1:], 1):
        tagged = df.withColumn("_tuple", F.concat_ws(":", F.lit(name), F.col(k).cast("string")))
        renamed = rename_to(tagged, correspondences.get(name, []), name, first.columns)
        parts.append(renamed.select(F.col("_tuple").alias(TUPLE), F.lit(name).alias(SOURCE), F.lit(i).alias(SOURCE_ORD), *(c for c in renamed.columns if c != "_tuple")))
    return parts


def integrate(sources: list[tuple[str, DataFrame, str]], correspondences: dict[str, list[Correspondence]]) -> DataFrame:
    """``sources`` as (alias, table, key), the preferred first; correspondences of each other alias to it."""
    return outer_union(*integrated_parts(sources, correspondences))
