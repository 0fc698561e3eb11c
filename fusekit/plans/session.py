"""Step by step: match, transform, detect, fuse, each stage a DataFrame or list that a user may look at and edit."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fusekit.operators.detect import Config, apply_decisions, assign_object_ids, classify, compare
from fusekit.operators.fuse import OBJECT_ID, fuse
from fusekit.operators.match import edit_many, match
from fusekit.operators.resolve import Resolver
from fusekit.operators.transform import Correspondence, integrate
from fusekit.plans.statement import detection_config, with_related
from fusekit.session import written
from fusekit.sources.catalog import SourceCatalog


class FusionSession:
    """The first source named is the preferred one. Stages that weren't called run with their defaults."""

    def __init__(self, catalog: SourceCatalog, sources: list[str]):
        self.catalog, self.sources = catalog, sources
        self.correspondences: dict[str, list[Correspondence]] | None = None
        self.rows: DataFrame | None = None
        self.classified: DataFrame | None = None
        self.config: Config | None = None

    def _key(self, alias: str) -> str:
        return self.catalog.sources[alias].key[0]

    def match(self, edits: dict[str, dict] | None = None, **options) -> dict[str, list[Correspondence]]:
        first, *others = self.sources
        found = {s: match(self.catalog.frame(first), self.catalog.frame(s), self._key(first), self._key(s), **options) for s in others}
        self.correspondences = edit_many(found, edits or {})
        return self.correspondences

    def transform(self) -> DataFrame:
        if self.correspondences is None:
            self.match()
        self.rows = integrate([(s, self.catalog.frame(s), self._key(s)) for s in self.sources], self.correspondences)
        return self.rows

    def detect(self, config: Config | None = None, mode: str = "blocked", decisions: DataFrame | None = None) -> DataFrame:
        """The classified pairs: sure, possible and (compared) non-duplicates, after the user's decisions."""
        rows = self.rows if self.rows is not None else self.transform()
        keys = [self._key(s) for s in self.sources]
        self.config = config
        if config is None:
            rows, self.config = with_related(rows, self.catalog, self.sources, detection_config(rows, [c for c in rows.columns if c in keys or "__" in c]))
        pairs = written(classify(compare(rows, self.config, mode), self.config.theta_sure, self.config.theta_poss), "classified")
        self.classified = apply_decisions(pairs, decisions) if decisions is not None else pairs
        return self.classified

    def fuse(self, resolve: dict[str, Resolver] | None = None, annotate: bool = True) -> DataFrame:
        pairs = self.classified if self.classified is not None else self.detect()
        rows = assign_object_ids(self.rows, pairs.filter(F.col("class") == "sure"))
        return fuse(rows, OBJECT_ID, resolve, annotate=annotate)
