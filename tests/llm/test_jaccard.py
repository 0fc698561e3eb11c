import random

import pytest

from fusekit.llm import jaccard as j
from tests.oracles import assert_equal


def sets_of(rows):
    out = []
    for i, text in rows:
        w = [x.lower() for x in (text or "").encode().split()]
        out.append((i, {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()))
    return out


def brute(rows):
    sets = sets_of(rows)
    label = {i: i for i, _ in rows}
    edges = [(a, b) for k, (a, x) in enumerate(sets) for b, y in sets[:k] if a == b or x and y and 100 * len(x & y) >= 80 * len(x | y)]
    changed = True
    while changed:
        changed = False
        for a, b in edges:
            m = min(label[a], label[b])
            changed |= label[a] != m or label[b] != m
            label[a] = label[b] = m
    return sorted((i, len(s), label[i]) for i, s in sets)


def corpus(seed, n=140):
    rnd = random.Random(seed)
    words = [f"w{k}" for k in range(60)]
    base = [[rnd.choice(words) for _ in range(rnd.choice([3, 5, 12, 40, 90]))] for _ in range(12)]
    passage = [rnd.choice(words) for _ in range(30)]
    rows = []
    for i in range(n):
        t = list(rnd.choice(base))
        for _ in range(rnd.choice([0, 0, 1, 1, 2, 4])):
            t[rnd.randrange(len(t))] = f"x{rnd.randrange(10**6)}"
        if rnd.random() < 0.3:
            t = [f"u{rnd.randrange(10**6)}" for _ in range(40)] + passage
        rows.append((i * 3 + 1, " ".join(t).replace("w1", "W1") if rnd.random() < 0.3 else " \n".join(t)))
    # equal prefixes and sizes, different frequent ends
    ends = [[f"common{k}" for k in range(j, j + 40)] for j in range(0, 12, 2)]
    rows += [(2000 + i, " ".join(e)) for i, e in enumerate(ends * 3)]
    head = [f"rare{k}" for k in range(60)]
    rows += [(3000 + i, " ".join(head + e[:n])) for i, (e, n) in enumerate((e, n) for e in ends for n in (9, 14))]
    return rows + [(5000, None), (5001, ""), (5002, " \t "), (5003, "only three words"), (5004, "Only THREE words"), (5005, "a " * 3000), (5006, "a a a a a")]


@pytest.mark.parametrize("seed", [1, 2])
def test_brute_force(spark, seed):
    rows = corpus(seed)
    df = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, n string").repartition(5)
    got = sorted(map(tuple, j.near_duplicates(df).collect()))
    assert got == brute(rows)


def test_groups_of_several_classes(spark, monkeypatch):
    """Equal prefixes and sizes, different frequent members behind."""
    hot, sizes = [f"h{k}" for k in range(300)], []
    rows = [(3000 + i, " ".join(hot[0:30]) + f" y{i}") for i in range(80)] + [(3200 + i, f"x{i} " + " ".join(hot[80:140])) for i in range(80)]
    rows += [(4000 + t, " ".join(hot[t : 100 + t])) for t in range(0, 30, 3)]
    real = j.written

    def watch(df, name):
        out = real(df, name)
        sizes.extend([out.count()] if name == "group-classes" else [])
        return out

    monkeypatch.setattr(j, "written", watch)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert sorted(map(tuple, j.near_duplicates(df).collect())) == brute(rows) and sizes[0] > 1


def test_rows_that_share_an_id_and_no_rows(spark):
    rows = [(1, "a b c d e f"), (1, "a b c d e f"), (1, "q r s t u v"), (2, "q r s t u v"), (3, "z z z z z z z")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(map(tuple, j.near_duplicates(df).collect())) == brute(rows)
    assert j.near_duplicates(df.limit(0)).count() == 0


def test_oracle(spark, sf_dir):
    assert_equal(j.op7_jaccard(spark, sf_dir), sf_dir, j.ORACLE)
