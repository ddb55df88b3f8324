import re

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tracemart.llm import decontaminate as D

from fixtures_llm import DOC, prose


@settings(max_examples=200, deadline=None)
@given(st.lists(st.lists(st.integers(0, 2), max_size=7), max_size=4), st.lists(st.integers(0, 3), max_size=20))
def test_automaton_tracks_the_longest_match(items, words):
    a = D.Automaton(items)
    subs = {tuple(x[i:j]) for x in items for i in range(len(x)) for j in range(i + 1, len(x) + 1)}
    want = set()
    for i in range(len(words)):
        for j in range(i + 1, len(words) + 1):
            inside = tuple(words[i:j]) in subs
            wider = (i > 0 and tuple(words[i - 1 : j]) in subs) or (j < len(words) and tuple(words[i : j + 1]) in subs)
            if inside and not wider:
                want.add((i, j, min(len(x) for x in items if any(tuple(x[k : k + j - i]) == tuple(words[i:j]) for k in range(len(x))))))
    assert set(a.matches(words)) == want


def brute(rows, items, min_words, least, share):
    toks = [re.findall(r"[^\W_]+", (t or "").lower()) for t in items]
    out = {}
    for n, (i, text, *_) in enumerate(rows):
        w = re.findall(r"[^\W_]+", (text or "").lower())
        hit = set()
        for a in range(len(w)):
            for b in range(a + 1, len(w) + 1):
                having = [len(x) for x in toks if any(x[k : k + b - a] == w[a:b] for k in range(len(x) - (b - a) + 1))]
                if not having:
                    break
                if b - a >= min_words or (b - a >= least and b - a >= share * min(having)):
                    hit |= set(range(a, b))
        if hit:
            out[n] = (i, len(hit))
    return sorted(out.values(), key=str)


def test_equals_brute_force(spark):
    rng = np.random.default_rng(5)
    items = [prose(rng, 30), prose(rng, 14), "tiny item of five words", prose(rng, 25), None, "", "..."]
    rows = []
    for i in range(30):
        t = prose(rng, 40).split()
        if i % 3 == 0:
            src = items[i % 4].upper().replace(" ", ", ").split()
            cut = src[: int(rng.integers(3, len(src) + 1))]
            t[10:10] = cut
        rows.append((i, " ".join(t), "en", "s", 1))
    rows += [(None, items[0], None, None, None), (31, None, None, None, None), (32, "", None, None, None), (33, items[1], None, None, None), (33, items[1], None, None, None)]
    df, bench = spark.createDataFrame(rows, DOC), spark.createDataFrame([(i, t) for i, t in enumerate(items)], "item_id long, text string")
    got = [(r.doc_id, r.removed_words) for r in D.leaks(df, bench).collect()]
    assert sorted(got, key=str) == brute(rows, items, 10, 5, 0.8)
    kept = D.remove_leaks(df.withColumn("spans", F.lit(7)), bench).collect()
    assert all(r.spans == 7 for r in kept) and 33 not in [r.doc_id for r in kept] and {31, 32} <= {r.doc_id for r in kept}
    again = D.leaks(spark.createDataFrame([tuple(r)[:5] for r in kept], DOC), bench)
    assert again.count() == 0
    changed = {r.doc_id: r for r in kept}
    assert all(changed[i].n_chars == len(changed[i].text) for i in (0, 3) if i in changed and changed[i].text != rows[i][1])


def test_short_items_nested_in_longer_ones(spark):
    six = "alpha beta gamma delta epsilon zeta"
    long = f"{six} eta " + " ".join(f"tail{i}" for i in range(13))
    rows = [(1, f"{six} eta other words follow", "en", "s", 1), (2, f"before it {six} eta tail0 stop", "en", "s", 1), (3, "beta gamma delta epsilon zeta eta tail0 x", "en", "s", 1), (4, "gamma delta epsilon zeta eta tail0 tail1 x", "en", "s", 1)]
    bench = spark.createDataFrame([(1, six), (2, long)], "item_id long, text string")
    got = {r.doc_id: [(s.first_word, s.past_word) for s in r.spans] for r in D.leaks(spark.createDataFrame(rows, DOC), bench).collect()}
    assert got == {1: [(0, 6)], 2: [(2, 8)], 3: [(0, 5)]}


@settings(max_examples=300, deadline=None)
@given(st.lists(st.lists(st.sampled_from("abc"), min_size=1, max_size=8), max_size=5), st.lists(st.sampled_from("abcd"), max_size=25), st.integers(2, 7), st.integers(1, 4))
def test_nested_items_equal_brute_force(items, words, min_words, least):
    items, doc = [" ".join(x) for x in items], " ".join(words)
    data, off = D.K.text_buffers(D.pa.array([doc], D.pa.string()))
    found, _ = D.Leaks(items, min_words, least, 0.8).find(data, off)
    spans = found.get(0, [])
    assert all(a[1] < b[0] for a, b in zip(spans, spans[1:]))
    assert [(0, n) for n in [sum(e - s for s, e, *_ in spans)] if n] == brute([(0, doc)], items, min_words, least, 0.8)


def test_several_automata_find_what_one_does():
    rng = np.random.default_rng(12)
    items = [prose(rng, int(rng.integers(4, 30))) for _ in range(40)] + [None, ""]
    doc = " ".join(prose(rng, 5) + " " + items[int(rng.integers(0, 40))] for _ in range(60))
    data, off = D.K.text_buffers(D.pa.array([doc, None, doc.upper()], D.pa.string()))
    one, some = D.Leaks(items, 10, 5, 0.8), D.Leaks(items, 10, 5, 0.8, group_words=60)
    assert len(one.automata) == 1 < len(some.automata)
    assert one.find(data, off)[0] == some.find(data, off)[0] and set(one.find(data, off)[0]) == {0, 2}


def test_items_are_checked_for_size():
    with pytest.raises(ValueError, match="pass 1000 bytes"):
        D.Leaks(["some words of an item " * 50], 10, 5, 0.8, most_bytes=1000)


def test_the_automaton_is_built_on_the_driver_alone(spark, docs, monkeypatch):
    built = []
    real = D.Automaton
    monkeypatch.setattr(D, "Automaton", lambda items: built.append(len(items)) or real(items))
    bench = spark.createDataFrame([(1, "one item of some words that nobody has said before now")], "item_id long, text string")
    assert D.leaks(docs.repartition(6), bench).count() == 0 and built == [1]


def test_odd_tables(spark, docs, empty):
    none = spark.createDataFrame([], "item_id long, text string")
    assert D.leaks(docs, none).count() == 0 and D.remove_leaks(docs, none).count() == docs.count()
    assert D.leaks(empty, none).count() == 0
