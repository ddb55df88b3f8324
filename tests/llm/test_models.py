"""Language ID, quality and secrets: held-out accuracy and odd inputs."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tracemart.llm import kernels as K
from tracemart.llm import language, quality, sample, secrets

from fixtures_llm import WORDS, prose


@pytest.fixture(scope="module")
def given(spark, data):
    d = data.replace("sf0.001", "sf0.01")
    return spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")


def test_language_accuracy_and_rejection(spark, given, docs, empty):
    train_docs, test_docs = given[0].where("doc_id % 2 = 0"), given[0].where("doc_id % 2 = 1")
    net = language.fit(train_docs, 60)
    got = language.identify(test_docs, net).toPandas()
    long = got[got["n_windows"] > 1]
    assert (long["lang"] == long["declared_lang"]).mean() > 0.97
    assert got["keep"].mean() > 0.97
    odd = {r.doc_id: r for r in language.identify(docs.withColumn("keep", F.lit("x")), net).collect()}
    assert odd[90].lang is None and not odd[90].keep and odd[91].probability == 0 and odd[43].n_windows > 100
    assert language.identify(empty, net).count() == 0
    kept = language.keep_languages(docs.withColumn("probability", F.lit(1)), net)
    assert kept.columns[-1] == "probability" and not {90, 91} & {r.doc_id for r in kept.collect()}
    blank = language.fit(empty)
    assert language.keep_languages(docs, blank).count() == 0


def test_language_windows_cover_all_bytes():
    data, off = K.text_buffers(pa.array(["a" * 500, "", None, "b"]))
    w, row, filled = language.cut_windows(data, off)
    assert filled.sum() == 501 and row.tolist() == [0, 0, 0, 3] and (w[:1, 3] == ord("b")).all()


def test_language_tables_equal_plain_convolution():
    rng = np.random.default_rng(0)
    net = language.train([(0, "abc abd " * 30, "x"), (1, "zyx zyy " * 30, "y")], steps=5)
    w = rng.integers(0, 256, (language.WINDOW, 3)).astype(np.uint8)
    vec = net.vectors[w.T]
    hidden = []
    for k, width in enumerate(language.WIDTHS):
        span = language.WINDOW - width + 1
        conv = sum(vec[:, i : i + span] @ net.filters[k][i] for i in range(width))
        hidden.append(np.maximum(conv.max(axis=1) + net.bias[k], 0))
    z = np.concatenate(hidden, axis=1) @ net.out + net.out_bias
    z -= z.max(axis=1, keepdims=True)
    want = z - np.log(np.exp(z).sum(axis=1, keepdims=True))
    assert np.allclose(net.log_probabilities(w, net.tables()), want, atol=1e-4)


def test_quality_accuracy_and_shrinkage(spark, given, docs, empty):
    d, labels = given
    model = quality.fit(d.where("doc_id % 2 = 0"), labels)
    test = d.where("doc_id % 2 = 1")
    got = quality.classify(test, labels.where("doc_id % 2 = 0"), model).toPandas().merge(labels.toPandas(), on="doc_id")
    assert (got["keep"] == (got["quality"] == 1)).mean() > 0.95
    assert got[got["quality"] == 1]["keep"].mean() > 0.98
    odd = {r.doc_id: r for r in quality.classify(docs.withColumn("p_doc", F.lit(1)), labels, model).collect()}
    assert len(odd) == docs.count() and not odd[90].keep and not odd[91].keep and odd[92].host == ""
    assert quality.classify(empty, labels, model).count() == 0
    none = labels.where("doc_id < 0")
    assert quality.classify(docs, none, quality.fit(docs, none)).count() == docs.count()


def test_quality_posteriors_equal_plain_arithmetic(spark):
    rng = np.random.default_rng(3)
    rows = [(f"h{i % 7}", f"h{i % 7}/{i % 3}", float(rng.random() < 0.2 + 0.1 * (i % 7))) for i in range(500)] + [("rare", "rare/0", 1.0)]
    got = {r.path: r for r in quality._posteriors(spark.createDataFrame(rows, "host string, path string, y double")).collect()}
    import pandas as pd

    t = pd.DataFrame(rows, columns=["host", "path", "y"])
    prior = t["y"].mean()

    def strength(n, mean, centre):
        pq = centre * (1 - centre)
        between = (n * ((mean - centre) ** 2 - pq / n)).sum() / n.sum()
        return min(max(((n * pq).sum() / n.sum()) / max(between, 1e-9) - 1, 1), 1e6)

    h = t.groupby("host")["y"].agg(["size", "sum"])
    m = strength(h["size"], h["sum"] / h["size"], pd.Series(prior, h.index))
    h["post"] = (h["sum"] + m * prior) / (h["size"] + m)
    p = t.groupby(["host", "path"])["y"].agg(["size", "sum"]).reset_index().merge(h["post"], left_on="host", right_index=True)
    mp = strength(p["size"], p["sum"] / p["size"], p["post"])
    for r in p.itertuples():
        want = (r[4] + mp * r.post) / (r[3] + mp)
        assert abs(got[r.path].path_post - want) < 1e-9
    assert abs(got["rare/0"].path_post - prior) < abs(1 - prior)


def test_secrets_held_out(spark, given, docs, empty):
    d = given[0]
    model = secrets.fit(d.where("doc_id % 2 = 0"), 400)
    test = d.where("doc_id % 2 = 1")
    found = {(r.doc_id, r.first_byte, r.past_byte) for r in secrets.scan(test, model).collect()}
    truth = set()
    for r in test.collect():
        data, off = K.text_buffers(pa.array([r.text]))
        c = secrets.Candidates(data, off)
        truth |= {(r.doc_id, int(a), int(b)) for a, b in zip(c.s, c.e) if secrets.label_findings(c.data[a:b].tobytes())}
    assert truth and len(found & truth) >= 0.9 * len(truth) and len(found - truth) <= 0.1 * len(truth)
    token = "9f86d081884c7d659a2feaa0c55ad015a3bf4f1b"
    rows = spark.createDataFrame([(1, f'the ed token = "{token}" ou'), (1, f'the ed token = "{token}" ou'), (None, None), (2, ""), (3, "a" * 5000), (4, "x" * 70_000 + " the")], "doc_id long, text string").withColumn("masked", F.lit(0))
    got = secrets.scan(rows, model).collect()
    assert [(r.doc_id, r.first_byte, r.past_byte) for r in got] == [(1, 16, 56)] * 2 and token not in str(got)
    assert secrets.scan(empty, model).count() == 0 and secrets.scan(docs, secrets.fit(empty)).count() == 0


def reviewed_texts(spark, first, n, seed):
    """Texts with a 40-digit number each, a secret after `token =` or `key:` and a checksum after `commit` or in a path; all are a scanner's findings."""
    rng = np.random.default_rng(seed)
    rows, findings = [], []
    for i in range(first, first + n):
        digits = "".join(rng.choice(list("0123456789abcdef"), 40))
        secret = int(rng.integers(0, 2))
        lead = (['token = "', "key: "] if secret else ["commit ", "see build/out/"])[int(rng.integers(0, 2))]
        before = f"{prose(rng, 12)} é {lead}"
        rows.append((i, before + digits + ('" ' if lead.endswith('"') else " ") + prose(rng, 8)))
        start = len(before.encode()) - (len("build/out/") if lead.endswith("/") else 0)
        findings.append((i, start, len(before.encode()) + 40, secret))
    return spark.createDataFrame(rows, "doc_id long, text string"), findings


def test_secrets_learn_a_scanners_false_positives(spark):
    schema = "doc_id long, first_byte long, past_byte long, verdict int"
    docs, findings = reviewed_texts(spark, 0, 400, 1)
    test, truth = reviewed_texts(spark, 1000, 200, 2)
    odd = [(None, 1, 2, 1), (0, None, 2, 1), (1, 1, 2, None), (2, 1, 2, 7), (99_999, 0, 9, 1), findings[3], findings[3]]
    model = secrets.fit(docs, findings=spark.createDataFrame(findings + odd, schema))
    got = {(r.doc_id, r.first_byte, r.past_byte) for r in secrets.scan(test, model).collect()}
    secret = {f[:3] for f in truth if f[3]}
    before = len(secret) / len(truth)  # the scanner's own precision
    after = len(got & secret) / len(got)
    assert before < 0.6 and after > 0.97 and len(got & secret) > 0.97 * len(secret)
    assert secrets.scan(test, secrets.fit(docs, findings=spark.createDataFrame([], schema))).count() == 0
    few = secrets.fit(docs, sample_docs=5, findings=spark.createDataFrame(findings, schema))
    assert set(few) == set(model)


def test_secrets_learn_from_every_row(spark):
    rng = np.random.default_rng(6)
    ids = spark.range(4300).withColumnRenamed("id", "doc_id")
    first = set(sample.chosen_ids(ids, F.lit(0), 4000))  # what a sample of 4000 documents would hold
    token = lambda: "".join(rng.choice(list("0123456789abcdef"), 40))
    rows = [(i, f"{prose(rng, 6)} see build/{WORDS[i % 140]}/{WORDS[i % 139]}/out here" if i in first else f'{prose(rng, 6)} token = "{token()}" here') for i in range(4300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    model = secrets.fit(docs)
    got = {r.doc_id for r in secrets.scan(docs, model).collect()}
    assert got == set(range(4300)) - first and len(got) == 300
    other = secrets.fit(docs.orderBy(F.desc("doc_id")).repartition(7))
    assert other["forest"] == model["forest"] and all(np.array_equal(other[k], model[k]) for k in ("pairs", "fragments", "before", "after"))


def test_secret_verdicts_equal_plain_overlaps():
    rng = np.random.default_rng(9)
    texts = ["é of " + " ".join("x" * int(n) for n in rng.integers(10, 30, 40)) for _ in range(6)] + ["", "none here", "y" * 20]
    data, off = K.text_buffers(pa.array(texts))
    c = secrets.Candidates(data, off)
    for n in (0, 1, 30, 3000):
        row, first, verdict = np.sort(rng.integers(0, len(texts), n)), rng.integers(-5, 900, n), rng.integers(0, 2, n)
        past = first + rng.integers(-3, 60, n)  # empty, reversed and beyond the text too
        want = [max((v for r, s, e, v in zip(row, first, past, verdict) if r == k and s + off[r] < b and e + off[r] > a), default=-1) for k, a, b in zip(c.row, c.s, c.e)]
        assert secrets.verdicts_of(c, off, row, first, past, verdict).tolist() == want
    odd = secrets.Candidates(*K.text_buffers(pa.array(["none"])))
    assert len(secrets.verdicts_of(odd, np.array([0, 4]), np.array([0]), np.array([0]), np.array([4]), np.array([1]))) == 0


def test_secret_tables_equal_plain_counts(spark, corpus):
    token = "9f86d081884c7d659a2feaa0c55ad015a3bf4f1b"
    texts = [t for t in corpus[1].values()] + [f"the key = {token} ou"] * 5 + ["the see/some/path/of-words/x ou"] * 4 + [None, "", "é"]
    model, n, secret = secrets._learned(spark.createDataFrame([(0, t) for t in texts], "h long, text string").repartition(3))
    assert (n, secret) == (9, 5)
    count, times = np.ones((256, 256)), np.zeros(1 << 20)
    at = lambda low: secrets._buckets(K.mix(np.array([int.from_bytes(low, "little")], np.uint64)), 20)[0]
    for t in texts:
        low = K.fold_case(np.frombuffer((t or "").encode(), np.uint8)).tobytes()
        for p, q in zip(low, low[1:]):
            count[p, q] += 1
        for run in low.split(token.encode()):
            for i in range(len(run) - 3):
                times[at(run[i : i + 4])] += 1
    assert np.allclose(model["pairs"], np.log(count / count.sum(axis=1, keepdims=True)))
    assert np.array_equal(model["fragments"], times >= max(5, times.mean()))
    word = lambda w: secrets._buckets(K.run_hashes(np.frombuffer(w, np.uint8), np.array([0]), np.array([len(w)])), 16)[0]
    rate = 6 / 11
    score = lambda n, s: np.log((s + 4 * rate) / (n - s + 4 * (1 - rate))) - np.log(rate / (1 - rate))
    assert np.allclose([model["before"][word(b"key")], model["before"][word(b"the")], model["after"][word(b"ou")]], [score(5, 5), score(4, 0), score(9, 5)])


def test_secret_trees_split_as_plain_ones(spark):
    rng = np.random.default_rng(8)
    x = np.round(rng.normal(size=(300, 3)) * [1, 5, 0.1], 1) + 0.0
    y = ((x[:, 0] > 0.3) ^ (rng.random(300) < 0.2)).astype(int)
    seed = rng.integers(-(1 << 62), 1 << 62, 300)
    rows = [(int(s), int(v), *map(int, k)) for s, v, k in zip(seed, y, secrets.keys_of(x, 52))]
    table = spark.createDataFrame(rows, "seed long, y long, p long, q long, r long").repartition(3)
    got = secrets.forest(table, 0.5, trees=4, depth=5, bits=52, features=3)
    for t, tree in enumerate(got):

        class Drawn:
            choice = staticmethod(lambda n, size, replace: np.arange(3))
            integers = staticmethod(lambda *_: np.repeat(np.arange(300), secrets.weights(seed, t)))

        whole = secrets.grow(x, y.astype(float), Drawn, 5)
        drawn = secrets.weights(seed, t) > 0
        assert np.array_equal(secrets.vote([tree], x)[drawn], secrets.vote([whole], x)[drawn]) and len(tree) == len(whole) > 5


def test_secret_features_and_votes_equal_plain_ones():
    texts = ['of the key = "aB3_xY7/0.9+qWe=rt" and the end', "http://host.example/some/path-of-words/x1 then", "a" * 40 + " b", None, ""]
    data, off = K.text_buffers(pa.array(texts, pa.string()))
    rng = np.random.default_rng(4)
    model = {"pairs": rng.normal(size=(256, 256)), "fragments": rng.random(1 << 20) < 0.5, "before": rng.normal(size=1 << 16), "after": rng.normal(size=1 << 16)}
    c = secrets.Candidates(data, off)
    x = secrets.matrix(c, model)
    kind = lambda b: 1 if 97 <= b <= 122 else 2 if 65 <= b <= 90 else 3 if 48 <= b <= 57 else 0
    assert [c.data[a:b].tobytes() for a, b in zip(c.s, c.e)] == [b"aB3_xY7/0.9+qWe=rt", b"//host.example/some/path-of-words/x1", b"a" * 40]
    for k, (a, b) in enumerate(zip(c.s, c.e)):
        raw = data[a:b].tobytes()
        low, n = raw.lower(), len(raw)
        known = [bool(model["fragments"][secrets._buckets(K.mix(np.array([int.from_bytes(low[i : i + 4], "little")], np.uint64)), 20)[0]]) for i in range(n - 3)]
        covered = sum(any(known[max(0, i - 3) : i + 1]) for i in range(n))
        share = [raw.lower().count(v) / n for v in set(low)]
        want = {
            "length": n,
            "class_changes": sum(kind(p) != kind(q) for p, q in zip(raw, raw[1:])) / n,
            "pair_score": sum(model["pairs"][p, q] for p, q in zip(low, low[1:])) / n,
            "dictionary": covered / n,
            "digits": sum(kind(p) == 3 for p in raw) / n,
            "upper": sum(kind(p) == 2 for p in raw) / n,
            "entropy": -sum(p * np.log2(p) for p in share),
            "path": sum(p in b"/." for p in raw) / n,
            "quoted": float(k == 0),
            "assigned": float(k in (0, 1)),
        }
        for name, value in want.items():
            assert abs(x[k, secrets.NAMES.index(name)] - value) < 1e-9, name
    y = (x[:, 0] > 30).astype(float)
    big, label = np.tile(x, (20, 1)) + rng.normal(size=(60, x.shape[1])) * 0.1, np.tile(y, 20)
    forest = [secrets.grow(big, label, rng, 4) for _ in range(5)]

    def walk(tree, row):
        at = 0
        while tree[at][0] >= 0:
            at = tree[at][2] if row[tree[at][0]] <= tree[at][1] else tree[at][3]
        return tree[at][4]

    assert np.allclose(secrets.vote(forest, big), [np.mean([walk(t, r) for t in forest]) for r in big])


def test_repeated_rows_are_judged_alike(spark, given):
    docs, labels = given[0].limit(60), given[1]
    net, model = language.fit(given[0], 20), quality.fit(given[0], labels, 100)
    once = sorted(map(tuple, language.identify(docs, net).collect()))
    assert sorted(map(tuple, language.identify(docs.union(docs), net).collect())) == sorted(once * 2)
    both = quality.classify(docs.union(docs), labels, model).collect()
    assert len(both) == 120 and len({r.doc_id for r in both}) == 60
    assert all(len({(r.probability, r.keep) for r in both if r.doc_id == i}) == 1 for i in {r.doc_id for r in both})


def test_every_label_has_its_sample(spark):
    rows = [(i, f"l{i % 70:02}") for i in range(210)]
    of = sample.chosen_ids(spark.createDataFrame(rows, "doc_id long, lang string"), F.col("lang"), 2)
    assert len(of) == 140 and len(set(of.values())) == 70
