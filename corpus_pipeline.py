"""Training-data pipeline over the documents table, stage by stage.

Quality rules, language, near duplicates and repeated passages take documents or words away; what is left
is packed. Each stage's rows are written to the shared folder and read again by the next one, so a failed
stage is run anew from its predecessor's table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from fusekit.llm import chaining, jaccard, langid, packing, quality
from fusekit.session import ship, table, written


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that fail the base rules or repeat themselves."""
    ship(spark)
    return quality.kept_rows(docs)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents whose language isn't recognised. Where no row has a label, none can be, and all stay."""
    ship(spark)
    model = langid.fit(docs.filter(~F.coalesce(langid.held_out(), F.lit(True))))
    return langid.confident(docs, model) if model.languages else docs


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document with the least id of each group, once; documents without an id stay, and so do
    different texts under one id that stays."""
    ship(spark)
    found = jaccard.near_duplicates(docs)
    gone = written(found.filter("doc_id <> component_id").select("doc_id").distinct(), "gone")
    rows = docs.filter("doc_id IS NOT NULL").withColumn("_copy", F.row_number().over(Window.partitionBy("doc_id", F.md5("text")).orderBy("source", "lang")))
    kept = rows.filter("_copy = 1").drop("_copy").join(gone, "doc_id", "left_anti").select(*docs.columns)
    return kept.unionByName(docs.filter("doc_id IS NULL"))


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cuts passages out that a document of lesser id has; a document that was nothing else goes."""
    ship(spark)
    found = written(chaining.repeated_passages(docs), "passages")
    return chaining.without_repeats(docs, found)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents' pieces with their bins."""
    ship(spark)
    return packing.pack(packing.sized(docs), rows=docs.count())


STAGES = [
    ("quality rules", quality_rules),
    ("language", language),
    ("near duplicates", near_duplicates),
    ("repeated passages", repeated_passages),
    ("packing", packed),
]

#: The stages for language, near passages and packing aren't expressible in SQL; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
