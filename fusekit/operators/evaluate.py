"""Measures: accuracy of seeds, correspondences, pairs, clusters and values; work saved; quality of a fused table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from fusekit.operators.fuse import OBJECT_ID, data_columns, mark
from fusekit.operators.transform import Correspondence


def precision_at_k(seeds: DataFrame, truth: DataFrame, ks: list[int]) -> DataFrame:
    """Share of true duplicates among the k best pairs; ``truth`` has id_a, id_b."""
    ranked = seeds.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("score"), "id_a", "id_b")))  # a few seeds
    hit = ranked.join(truth.select("id_a", "id_b").distinct().withColumn("hit", F.lit(1)), ["id_a", "id_b"], "left")
    cells = [F.struct(F.lit(k).alias("k"), F.round(F.count_if((F.col("rank") <= k) & (F.col("hit") == 1)) / F.greatest(F.count_if(F.col("rank") <= k), F.lit(1)), 6).alias("precision")) for k in ks]
    return hit.agg(F.array(*cells).alias("x")).select(F.explode("x").alias("x")).select("x.*")


def prf(corr: list[Correspondence], truth: set[tuple[tuple[str, ...], tuple[str, ...]]]) -> dict[str, float]:
    found = {(c.left, c.right) for c in corr}
    hits = len(found & truth)
    p, r = hits / len(found) if found else 0.0, hits / len(truth) if truth else 0.0
    return {"precision": p, "recall": r, "f1": 2 * p * r / (p + r) if p + r else 0.0}


def pair_prf(pairs: DataFrame, truth: DataFrame, thetas: list[float]) -> DataFrame:
    """Precision, recall and F1 of the pairs above each threshold; ``truth`` has id1, id2."""
    both = pairs.select("id1", "id2", "sim").join(truth.select("id1", "id2").distinct().withColumn("hit", F.lit(1)), ["id1", "id2"], "full_outer")
    cells = [F.struct(F.lit(t).alias("theta"), F.count_if((F.col("sim") > t) & (F.col("hit") == 1)).alias("tp"), F.count_if((F.col("sim") > t) & F.col("hit").isNull()).alias("fp"), F.count_if((F.col("hit") == 1) & ~F.coalesce(F.col("sim") > t, F.lit(False))).alias("fn")) for t in thetas]
    long = both.agg(F.array(*cells).alias("x")).select(F.explode("x").alias("x")).select("x.*")
    p, r = F.col("tp") / F.greatest(F.col("tp") + F.col("fp"), F.lit(1)), F.col("tp") / F.greatest(F.col("tp") + F.col("fn"), F.lit(1))
    return long.select("theta", "tp", "fp", "fn", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(F.when(p + r > 0, 2 * p * r / (p + r)).otherwise(0.0), 6).alias("f1"))


def cluster_quality(rows: DataFrame, truth: str) -> DataFrame:
    """``rows`` with object_id and a column of the true object: purity, and share of objects found exactly."""
    cells = rows.groupBy(OBJECT_ID, truth).agg(F.count("*").alias("n"))
    clusters = cells.groupBy(OBJECT_ID).agg(F.max("n").alias("best"), F.sum("n").alias("size"), F.count("*").alias("kinds"), F.min(truth).alias("of"))
    real = cells.groupBy(truth).agg(F.sum("n").alias("real_size"))
    exact = clusters.filter("kinds = 1").join(real, clusters["of"] == real[truth]).filter("size = real_size")
    share = exact.agg(F.count("*").alias("exact"))
    return clusters.agg(F.round(F.sum("best") / F.sum("size"), 6).alias("purity"), F.count("*").alias("clusters")).crossJoin(share).crossJoin(real.agg(F.count("*").alias("objects")))  # one row each


def filter_stats(bounds: DataFrame, theta_poss: float) -> DataFrame:
    """``bounds`` has a pair's ``bound``: all pairs, those compared exactly, and the share saved."""
    kept = F.count_if(F.col("bound") >= theta_poss)
    return bounds.agg(F.count("*").alias("all_pairs"), kept.alias("compared"), F.round(1 - kept / F.greatest(F.count("*"), F.lit(1)), 6).alias("saved"))


def review_effort(queue: DataFrame, truth: DataFrame) -> DataFrame:
    """Pairs a user looks at in ranked order until the last true duplicate, and how many there are."""
    place = F.struct((-F.col("sim")).alias("s"), "id1", "id2")
    hits = queue.join(truth.select("id1", "id2").distinct(), ["id1", "id2"]).agg(F.count("*").alias("true_pairs"), F.max(place).alias("last"))  # one row
    met = queue.select(place.alias("place")).crossJoin(F.broadcast(hits.select("last"))).agg(F.count("*").alias("queued"), F.count_if(F.col("place") <= F.col("last")).cast("int").alias("reviewed"))
    return met.crossJoin(F.broadcast(hits.select("true_pairs"))).select("queued", "reviewed", "true_pairs")


def fusion_quality(fused: DataFrame, rows: DataFrame, key: str) -> DataFrame:
    """Objects covered, rows an object (1 is right), density before and after, conflicts met."""
    columns = [c for c in data_columns(rows, [key]) if c in fused.columns]
    density = lambda cols: F.round(sum((F.count(c) for c in cols[1:]), F.count(cols[0])) / F.greatest(F.count("*") * len(cols), F.lit(1)), 6)
    after = fused.agg(F.count("*").alias("fused_rows"), F.count_distinct(key).alias("fused_objects"), density(columns).alias("density_after"))
    before = rows.agg(F.count("*").alias("source_rows"), F.count_distinct(key).alias("source_objects"), density(columns).alias("density_before"))
    marks = rows.filter(F.col(key).isNotNull()).groupBy(key).agg(*[mark(c).alias(c) for c in columns])
    met = marks.agg(sum((F.count_if(F.col(c) == "contradiction") for c in columns[1:]), F.count_if(F.col(columns[0]) == "contradiction")).alias("contradictions"), sum((F.count_if(F.col(c) == "uncertain") for c in columns[1:]), F.count_if(F.col(columns[0]) == "uncertain")).alias("uncertainties"))
    return after.crossJoin(before).crossJoin(met)  # one row each


def value_accuracy(fused: DataFrame, truth: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """Share of an attribute's fused values that equal the true ones."""
    real = truth.select(F.col(key), *[F.col(c).alias(f"_{c}") for c in columns])
    met = fused.join(real, key)
    cells = [F.struct(F.lit(c).alias("attribute"), F.count("*").alias("objects"), F.round(F.count_if(F.col(c).eqNullSafe(F.col(f"_{c}"))) / F.greatest(F.count("*"), F.lit(1)), 6).alias("accuracy")) for c in columns]
    return met.agg(F.array(*cells).alias("x")).select(F.explode("x").alias("x")).select("x.*")
