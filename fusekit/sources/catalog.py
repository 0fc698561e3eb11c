"""Metadata repository: sources by alias, how each becomes relational, their keys and foreign keys."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from datetime import datetime

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FORMATS = ("parquet", "csv", "json", "orc", "xml", "text", "jdbc")


@dataclass(frozen=True)
class ForeignKey:
    child: str
    columns: tuple[str, ...]
    parent: str
    parent_columns: tuple[str, ...]


@dataclass(frozen=True)
class Source:
    alias: str
    read: Callable[[], DataFrame]
    key: tuple[str, ...] = ()
    origin: str = "query"
    trust: int = 0
    loaded_at: datetime | None = None
    clean: bool = False


@dataclass
class SourceCatalog:
    spark: SparkSession
    sources: dict[str, Source] = field(default_factory=dict)
    foreign_keys: list[ForeignKey] = field(default_factory=list)
    statistics: dict[str, object] = field(default_factory=dict)  # of analyzed sources, by alias
    views: dict[str, object] = field(default_factory=dict)  # statements of fused views, by name

    def register(self, alias: str, data: DataFrame | str, key: str | tuple[str, ...] = (), relationalise: Callable[[DataFrame], DataFrame] | None = None, **about) -> Source:
        """A DataFrame, or SQL text over what Spark knows; ``relationalise`` turns it into a table."""
        read = (lambda: self.spark.sql(data)) if isinstance(data, str) else (lambda: data)
        made = (lambda: relationalise(read())) if relationalise else read
        found = Source(alias, made, (key,) if isinstance(key, str) else tuple(key), **about)
        self.sources[alias] = found
        return found

    def register_files(self, alias: str, format: str, path: str | None = None, options: dict | None = None, **rest) -> Source:
        """Files or a database table. Files without labels get the columns _c0, _c1, ..."""
        if format not in FORMATS and "." not in format:
            self.spark.dataSource  # registered Python sources are read by their short names
        reader = self.spark.read.format(format).options(**(options or {}))
        return self.register(alias, reader.load(path) if path else reader.load(), origin=format, **rest)

    def relate(self, child: str, columns: str | tuple[str, ...], parent: str, parent_columns: str | tuple[str, ...]) -> None:
        many = lambda c: (c,) if isinstance(c, str) else tuple(c)
        self.foreign_keys.append(ForeignKey(child, many(columns), parent, many(parent_columns)))

    def frame(self, alias: str) -> DataFrame:
        try:
            return self.sources[alias].read()
        except KeyError:
            raise KeyError(f"no source is registered as {alias!r}; known: {', '.join(sorted(self.sources))}") from None

    def drop(self, alias: str) -> None:
        del self.sources[alias]
        self.foreign_keys = [k for k in self.foreign_keys if alias not in (k.child, k.parent)]

    def mark_clean(self, alias: str) -> None:
        """Declare that the key holds each object once."""
        self.sources[alias] = replace(self.sources[alias], clean=True)

    def analyze(self, alias: str) -> None:
        """Measure a source's rows and distinct values once, for the choice of plans."""
        from fusekit.plans.algebra import Stats

        self.statistics[alias] = Stats.measure({alias: self.frame(alias)})

    def verify_clean(self, alias: str) -> bool:
        found = self.sources[alias]
        return self.frame(alias).groupBy(*found.key).count().filter("count > 1").isEmpty()

    def children(self, alias: str, depth: int = 1) -> list[str]:
        """Tables that hold a foreign key to ``alias``; by default only those that do so directly."""
        found, edge = [], [alias]
        for _ in range(depth):
            edge = [k.child for k in self.foreign_keys if k.parent in edge and k.child not in found]
            found += dict.fromkeys(edge)
        return found

    def infer_foreign_key(self, child: str, column: str, parent: str, parent_column: str) -> bool:
        """Whether every value of the child's column is one of the parent's."""
        mine = self.frame(child).select(F.col(column).alias("k")).filter("k IS NOT NULL")
        theirs = self.frame(parent).select(F.col(parent_column).alias("k"))
        return mine.join(theirs, "k", "left_anti").isEmpty()

    def describe(self) -> DataFrame:
        rows = [(s.alias, s.origin, ",".join(s.key), s.trust, s.clean, ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in s.read().schema)) for s in self.sources.values()]
        return self.spark.createDataFrame(rows, "alias string, origin string, key string, trust int, clean boolean, attributes string")
