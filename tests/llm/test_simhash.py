import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from tracemart.llm import kernels as K
from tracemart.llm import simhash as S


def brute(rows, max_bits=18):
    rows = [r for r in rows if r[0] is not None]
    sig = S.signatures(*K.text_buffers(pa.array([r[1] for r in rows], pa.string())))
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if int(np.bitwise_count(sig[i] ^ sig[j]).sum()) <= max_bits:
                root[find(i)] = find(j)
    groups = {}
    for i in range(len(rows)):
        groups.setdefault(find(i), []).append(rows[i][0])
    return {(d, min(g)) for g in groups.values() for d in g if d != min(g)}


def test_groups_equal_all_pairs(spark, docs, corpus):
    got = {tuple(r) for r in S.near_duplicates(docs).collect()}
    assert got == brute(corpus[0])
    assert {(40, 3), (41, 3), (42, 5)} <= got


def test_guaranteed_distance_always_meets():
    rng = np.random.default_rng(0)
    for _ in range(200):
        a = rng.integers(0, 2**63, 2).astype(np.uint64)
        b = a.copy()
        for bit in rng.choice(128, 13, replace=False):
            b[bit // 64] ^= np.uint64(1) << np.uint64(bit % 64)
        k = S.variant_keys(np.stack([a, b]), 7)
        assert set(k[0]) & set(k[1])


def test_large_bucket_keeps_components():
    rng = np.random.default_rng(1)
    n = 300
    hi = np.where(np.arange(n) < 150, np.uint64(0), np.uint64(0xFFFFFFFFFF))
    lo = (np.uint64(1) << rng.integers(0, 3, n).astype(np.uint64))
    u, v = S.bucket_edges(np.zeros(n, np.int64), np.arange(n), hi, lo, 18, hold=1000)
    assert len(u) == n - 2 and set(v) == {0, 150}


def test_odd_tables(spark, docs, empty):
    assert S.near_duplicates(empty).count() == 0
    more = docs.withColumn("kept_id", F.lit(1)).withColumn("hi", F.lit("x")).withColumn("__gone", F.lit(2))
    kept = S.drop_near_duplicates(more)
    assert kept.columns == more.columns
    ids = [r["doc_id"] for r in kept.select("doc_id").collect()]
    assert None in ids and 40 not in ids and 3 in ids
    twice = docs.union(docs)
    assert {tuple(r) for r in S.near_duplicates(twice).collect()} == {tuple(r) for r in S.near_duplicates(docs).collect()}
