import numpy as np
from pyspark.sql import functions as F

from tracemart.llm import substring as S

from fixtures_llm import DOC


def brute(rows, t):
    import re

    docs = {}
    for i, text, *_ in rows:
        if i is not None:
            docs.setdefault(i, []).append(re.findall(r"[^\W_]+", (text or "").lower()))
    where = {}
    for i, versions in docs.items():
        for w in versions:
            for k in range(len(w) - t + 1):
                where.setdefault(tuple(w[k : k + t]), set()).add(i)
    out = set()
    for i, versions in docs.items():
        hit = set()
        for w in versions:
            for k in range(len(w) - t + 1):
                if len(where[tuple(w[k : k + t])]) > 1:
                    hit |= set(range(k, k + t))
        run = sorted(hit)
        start = None
        for a, b in zip([None, *run], [*run, None]):
            if a is None or b != a + 1:
                if a is not None:
                    out.add((i, start, a + 1))
                start = b
    return out


def spans(df, t):
    return {(r.doc_id, r.first_word, r.past_word) for r in S.repeated_spans(df, t).collect()}


def test_equals_brute_force(spark, docs, corpus):
    got = spans(docs, 50)
    assert got == brute(corpus[0], 50)
    assert any(i == 44 for i, *_ in got) and any(i == 45 for i, *_ in got)


def test_edited_copies_and_periodic_text(spark):
    rng = np.random.default_rng(4)
    base = [f"w{rng.integers(0, 900)}" for _ in range(400)]
    rows = []
    for i in range(12):
        w = list(base[int(rng.integers(0, 100)) : int(rng.integers(200, 400))])
        for k in rng.integers(0, len(w), int(rng.integers(0, 6))):
            w[k] = f"edit{rng.integers(0, 5)}"
        rows.append((i, " ".join(w), None, None, None))
    rows += [(50, "again " * 120, None, None, None), (51, "again " * 70, None, None, None), (52, "alone " * 90, None, None, None)]
    df = spark.createDataFrame(rows, DOC)
    for t in (16, 33, 50):
        assert spans(df, t) == brute(rows, t)


def test_random_small_alphabets(spark):
    rng = np.random.default_rng(8)
    rows = [(i, " ".join(rng.choice(["a", "b"], int(rng.integers(0, 90)))), None, None, None) for i in range(60)]
    df = spark.createDataFrame(rows, DOC)
    assert spans(df, 16) == brute(rows, 16)


def test_fm_index_counts():
    rng = np.random.default_rng(2)
    text = rng.integers(1, 5, 300).astype(np.int64)
    text[-1] = 0
    index = S.FMIndex(text, np.zeros(300, np.int64), 20)
    for _ in range(50):
        a = int(rng.integers(0, 280))
        p = text[a : a + int(rng.integers(1, 8))]
        lo, hi = np.array([0]), np.array([300])
        for c in p[::-1]:
            lo, hi = index.step(np.array([c]), lo, hi)
        want = sum((text[k : k + len(p)] == p).all() for k in range(300 - len(p) + 1))
        assert hi[0] - lo[0] == want


def test_odd_tables(spark, docs, empty):
    assert S.repeated_spans(empty).count() == 0
    assert spans(docs.union(docs), 50) == spans(docs, 50)
    assert spans(docs.withColumn("anchor", F.lit(1)).withColumn("marks", F.lit(2)), 50) == spans(docs, 50)
