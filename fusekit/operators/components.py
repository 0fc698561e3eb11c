"""Connected components of a graph given by its edges, in logarithmically many joins.

Every part of the edges is first contracted by itself; then large-star and small-star steps alternate:
each vertex hangs its larger neighbours, then its smaller ones, under the least vertex it knows. Each
round is written to the shared folder, so lineage stays short and a lost executor costs one round.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fusekit.session import written

_EDGES_AT_ONCE = 1 << 20


def _contracted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Stars that connect what the given edges connect, for a bounded number of edges at a time."""
    parent: dict = {}
    seen = 0

    def root(v):
        top = v
        while parent[top] != top:
            top = parent[top]
        while parent[v] != top:
            parent[v], v = top, parent[v]
        return top

    def stars():
        pairs = [(v, r) for v in parent if (r := root(v)) != v]
        return pa.RecordBatch.from_arrays([pa.array([p[i] for p in pairs], kind) for i in (0, 1)], names=["u", "v"])

    kind = None
    for batch in batches:
        kind = batch.schema.field("u").type
        for u, v in zip(batch.column("u").to_pylist(), batch.column("v").to_pylist()):
            parent.setdefault(u, u)
            parent.setdefault(v, v)
            a, b = root(u), root(v)
            if a != b:
                parent[max(a, b)] = min(a, b)
        seen += batch.num_rows
        if seen >= _EDGES_AT_ONCE:
            yield stars()
            parent.clear()
            seen = 0
    if parent:
        yield stars()


def _least_neighbour(edges: DataFrame) -> DataFrame:
    return edges.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    return both.join(_least_neighbour(both), "u").filter("v > u AND v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """``edges`` point from the larger vertex u to the smaller v."""
    hung = edges.join(_least_neighbour(edges), "u")
    return hung.select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").unionByName(hung.select("u", F.col("m").alias("v"))).distinct()


def connected_components(edges: DataFrame, u: str = "u", v: str = "v", most_rounds: int = 60) -> DataFrame:
    """``vertex``, ``component`` (its least vertex) for every vertex with an edge to another one."""
    current = edges.select(F.col(u).alias("u"), F.col(v).alias("v")).filter("u <> v")
    kind = current.schema["u"].dataType.simpleString()
    current = written(current.mapInArrow(_contracted, f"u {kind}, v {kind}"), "edges")
    state = None
    for _ in range(most_rounds):
        current = written(_small_star(_large_star(current)), "edges")
        now = tuple(current.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if now == state:
            break
        state = now
    else:
        raise RuntimeError("components did not settle")
    stars = current.groupBy("u").agg(F.min("v").alias("component")).withColumnRenamed("u", "vertex")
    return stars.unionByName(current.select(F.col("v").alias("vertex"), F.col("v").alias("component")).distinct())
