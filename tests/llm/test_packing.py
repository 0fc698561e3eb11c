from collections import defaultdict

from hypothesis import given, settings
from hypothesis import strategies as st

from fusekit.llm import packing as p


def brute(items, capacity):
    bins, out = [], []
    for size, source, cluster in items:
        fit = [(b["room"], i) for i, b in enumerate(bins) if b["room"] >= size and (source is None or source not in b["s"]) and cluster not in b["c"]]
        if not fit:
            bins.append({"room": capacity, "s": set(), "c": set()})
            fit = [(capacity, len(bins) - 1)]
        b = bins[min(fit)[1]]
        b["room"] -= size
        b["s"].add(source)
        b["c"].add(cluster)
        out.append(min(fit)[1])
    return out, len(bins)


@settings(max_examples=200, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 40), st.sampled_from([None, "a", "b", "c"]), st.integers(0, 9)), max_size=80))
def test_tightest_compatible_bin(items):
    items.sort(key=lambda x: -x[0])
    assert p.best_fit([i[0] for i in items], [i[1] for i in items], [i[2] for i in items], 40) == brute(items, 40)


def check(packed, totals, meta, capacity):
    pieces, bins = defaultdict(list), defaultdict(list)
    for r in packed:
        pieces[r.doc_id].append((r.first_token, r.n_tokens))
        bins[r.bin_id].append((r.bin_offset, r.n_tokens, r.doc_id, r.bin_tokens))
    assert set(pieces) == set(totals)
    for i, got in pieces.items():
        at = 0
        for first, n in sorted(got):
            assert first == at
            at += n
        assert at == totals[i]
    for rows in bins.values():
        at = 0
        for offset, n, _, _ in sorted(rows):
            assert offset == at
            at += n
        assert at == rows[0][3] <= capacity
        docs = [d for _, _, d, _ in rows]
        for k in (0, 1):
            seen = [meta[d][k] for d in docs if meta[d][k] is not None]
            assert len(seen) == len(set(seen))


def test_operator(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    totals = {r.doc_id: len((r.text or "").encode().split()) for r in docs.collect()}
    meta = {r.doc_id: (r.source, tuple((r.text or "").lower().split())) for r in docs.collect()}
    check(p.op1_packing(spark, sf_dir).collect(), totals, meta, p.CAPACITY)
    small = p.pack(p.sized(docs), capacity=300, items_per_shard=60)
    check(small.collect(), totals, meta, 300)
    assert small.select((small.bin_id / 2**32).cast("int")).distinct().count() > 1


def test_edges(spark):
    rows = [(1, None, "s", 1), (2, "", None, 1), (3, "a b c", None, 1), (4, "A b  c", None, 2), (5, "x " * 5000, "s", 1), (6, "y " * 4096, "t", 1), (7, "z", None, 0), (7, "z", None, 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, bin_id int")
    got = p.pack(p.sized(docs)).collect()
    assert sorted((r.doc_id, r.n_tokens) for r in got) == [(1, 0), (2, 0), (3, 3), (4, 3), (5, 904), (5, 2048), (5, 2048), (6, 2048), (6, 2048), (7, 1), (7, 1)]
    of = lambda i: {r.bin_id for r in got if r.doc_id == i}
    assert not of(3) & of(4) and len(of(7)) == 2
    assert p.pack(p.sized(docs.limit(0))).count() == 0
