import random

import pytest

from fusekit.operators import components as c


def brute(pairs):
    label = {x: x for p in pairs for x in p}
    changed = True
    while changed:
        changed = False
        for a, b in pairs:
            m = min(label[a], label[b])
            changed |= label[a] != m or label[b] != m
            label[a] = label[b] = m
    return label


RANDOM = random.Random(5)
GRAPHS = [
    [],
    [(1, 1)],
    [(i, i + 1) for i in range(60)],
    [(0, i) for i in range(1, 40)] + [(99, i) for i in range(100, 130)],
    [(i, (i + 1) % 30) for i in range(30)] + [(5, 5), (7, 8), (8, 7)],
    [(RANDOM.randrange(300), RANDOM.randrange(300)) for _ in range(200)],
]


@pytest.mark.parametrize("pairs", GRAPHS)
def test_components(spark, pairs, monkeypatch):
    monkeypatch.setattr(c, "_EDGES_AT_ONCE", 10)
    df = spark.createDataFrame(pairs, "a long, b long").repartition(3)
    got = {r.vertex: r.component for r in c.connected_components(df, "a", "b").collect()}
    assert got == brute([p for p in pairs if p[0] != p[1]])
