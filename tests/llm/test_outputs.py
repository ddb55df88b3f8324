"""Mixture, wavelet shards, embeddings, chat and the pipeline."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from tracemart.llm import chat, embedding, mixture, wavelet


# ---------------------------------------------------------------- mixture
def water(children, budget):
    """{name: (weight, capacity)} -> whole shares, plain loop."""
    left, out = dict(children), {}
    while left:
        total = sum(w for w, _ in left.values())
        full = [n for n, (w, c) in left.items() if c * total <= w * budget]
        if not full:
            return out | {n: w * budget // total for n, (w, _) in left.items()}
        first = min(full, key=lambda n: (left[n][1] / left[n][0], n))
        out[first] = left[first][1]
        budget -= left.pop(first)[1]
    return out


def test_quotas_equal_a_plain_loop(spark):
    rng = np.random.default_rng(6)
    leaves = [(f"d{a}", lang, f"src{s}", int(rng.integers(1, 3000))) for a in range(4) for lang in ("en", "de", "xx") for s in range(int(rng.integers(1, 5)))]
    t = mixture.Targets()
    got = {tuple(r)[:3]: r.quota for r in mixture.quotas(spark.createDataFrame(leaves, "domain string, language string, origin string, tokens long"), t).collect()}
    cap = lambda p: sum(x[3] * t.max_epochs for x in leaves if x[: len(p)] == p)
    weight = lambda level, n: getattr(t, level).get(n, t.other)
    want = {(): sum(x[3] for x in leaves) * t.budget_percent // 100}
    for depth, level in enumerate(mixture.LEVELS):
        for p in [k for k in want if len(k) == depth]:
            names = {x[depth] for x in leaves if x[:depth] == p}
            for n, q in water({n: (weight(level, n), cap((*p, n))) for n in names}, want[p]).items():
                want[(*p, n)] = q
    assert got == {k: v for k, v in want.items() if len(k) == 3}


def test_selection_equals_sql_and_mix_repeats_it(spark, docs, corpus, empty):
    con = duckdb.connect()
    con.register("documents", docs.where("doc_id IS NOT NULL").toPandas())
    want = sorted(con.execute(mixture.SQL).fetchall())
    cols = [x[0] for x in con.description]
    got = mixture.mixture(docs.where("doc_id IS NOT NULL")).select(*cols).collect()
    assert sorted(map(tuple, got)) == want and want
    mixed = mixture.mix(docs.where("doc_id IS NOT NULL").withColumn("copies", F.lit("x")))
    count = {}
    for r in mixed.collect():
        count[r.doc_id] = count.get(r.doc_id, 0) + 1
    assert count == {r.doc_id: r.copies for r in got} and mixed.columns[-1] == "copies"
    assert mixture.mixture(empty).count() == 0 and mixture.mix(empty).count() == 0
    assert 90 not in count and 91 not in count and 92 not in count
    assert mixture.mixture(docs.union(docs)).count() > 0


# ---------------------------------------------------------------- wavelet
@pytest.mark.parametrize("n", [0, 1, 7, 1000, wavelet.BLOCK + 3])
def test_wavelet_answers(n):
    rng = np.random.default_rng(n)
    ids = rng.choice(np.array([0, 5, 262, 50256, 40000, 65535], np.uint16), n)
    f = wavelet.WaveletFile(wavelet.build(ids, np.array([7]), np.array([0])))
    assert (f.tokens() == ids).all() and f.n == n
    for i in rng.integers(0, max(n, 1), 20):
        if n:
            assert f.access(int(i)) == ids[i]
            a, b = sorted(rng.integers(0, n + 1, 2).tolist())
            t = int(ids[i])
            assert f.count(t, a, b) == (ids[a:b] == t).sum()
            where = np.flatnonzero(ids == t)
            k = int(rng.integers(0, len(where)))
            assert f.select(t, k) == where[k]
    assert f.count(3) == 0 and f.occurrences(3) == []
    with pytest.raises(IndexError):
        f.access(n)


def test_tokens_equal_the_library(spark, docs, corpus, empty, tmp_path):
    extra = ["  two  spaces", "\n\nlines\n \n end ", "tab\tand\r\nreturn", "don't we'll", "é ü 漢字 emoji 😀 ok", " lead", "trail ", "a b", "x" * 3000, "12 345", " wide "]
    rows = docs.select("doc_id", "text").union(spark.createDataFrame([(200 + i, t) for i, t in enumerate(extra)], "doc_id long, text string"))
    table = wavelet.shards(rows.withColumn("shard", F.lit(1)), shard_tokens=5000)
    enc, seen = wavelet.encoder(wavelet.vocabulary()), []
    texts = {r.doc_id: r.text or "" for r in rows.collect()}
    for r in table.collect():
        f = wavelet.WaveletFile(r.file)
        all_ids = f.tokens()
        assert r.n_tokens == f.n and [(-1 if d is None else d) for d in r.doc_ids] == f.doc_ids.tolist()
        ends = [*f.doc_starts[1:], f.n]
        for d, a, b in zip(r.doc_ids, f.doc_starts, ends):
            seen.append(d)
            assert all_ids[a:b].tolist() == [*enc.encode_ordinary(texts[d]), enc.n_vocab]
    assert len(seen) == rows.count()
    assert wavelet.shards(empty).count() == 0
    made = wavelet.write_files(table, str(tmp_path)).collect()
    assert {open(m.path, "rb").read() for m in made} == {bytes(r.file) for r in table.collect()}


def test_tokenizer_cache_may_be_small(corpus):
    import pyarrow as pa

    from tracemart.llm import kernels as K

    texts = [t for _, t in sorted(corpus[1].items())][:30]
    data, off = K.text_buffers(pa.array(texts))
    big, small = wavelet.Tokenizer(wavelet.vocabulary()), wavelet.Tokenizer(wavelet.vocabulary(), most_cached=50)
    for _ in range(2):
        a, b = big.encode(data, off), small.encode(data, off)
        assert (a[0] == b[0]).all() and (a[1] == b[1]).all()


def test_large_vocabularies(spark, docs, tmp_path):
    import base64

    path = tmp_path / "large.ranks"
    words = [bytes([b]) for b in range(256)] + [b"~%d" % i for i in range(70_000)]
    path.write_bytes(b"\n".join(base64.b64encode(w) + b" %d" % i for i, w in enumerate(words)))
    few = docs.where("doc_id < 20")
    r = wavelet.shards(few.union(few), str(path)).collect()
    files = [wavelet.WaveletFile(x.file) for x in r]
    assert all(f.bits == 17 for f in files) and sum(f.count(len(words)) for f in files) == sum(x.n_docs for x in r) == 40
    texts = {x.doc_id: x.text for x in few.collect()}
    assert bytes(files[0].document(0)[:-1].astype(np.uint8)).decode() == texts[files[0].doc_ids[0]] and files[0].document(0)[-1] == len(words)
    ids = np.array([70_000, 3, 70_000], np.uint32)
    assert (wavelet.WaveletFile(wavelet.build(ids, np.array([7]), np.array([0]), 17)).tokens() == ids).all()
    with pytest.raises(ValueError, match="more than 16 bits"):
        wavelet.build(ids, np.array([7]), np.array([0]))


# ---------------------------------------------------------------- embeddings
def test_embedding_recall_against_all_pairs(spark):
    rng = np.random.default_rng(9)
    x = rng.normal(size=(3000, 16))
    near = x[:400] + rng.normal(size=(400, 16)) * 0.05
    v = np.concatenate([x, near])
    rows = [(i, [float(a) for a in r]) for i, r in enumerate(v)]
    odd = [(None, rows[0][1]), (9001, None), (9002, []), (9003, [1.0]), (9004, [0.0] * 16), (9005, [float("nan")] * 16), (3, rows[3][1]), (9006, [2 * a for a in rows[5][1]])]
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<double>").withColumn("cell", F.lit("x"))
    got = {r.vec_id: r for r in embedding.near_duplicates(df, least=0.97, cell_size=200).collect()}
    u = v / np.linalg.norm(v, axis=1, keepdims=True)
    i, j = np.nonzero(np.triu(u @ u.T >= 0.97, 1))
    assert len(i) > 300
    assert sum(got[int(a)].group_id == got[int(b)].group_id for a, b in zip(i, j)) >= 0.9 * len(i)
    joined = {(int(a), int(b)) for a, b in zip(i, j)}
    for k, r in got.items():
        if r.group_id != k and k < 9000:
            assert any(k in p for p in joined)
    assert all(got[k].keep for k in range(9001, 9006)) and got[9006].group_id == got[5].group_id and None not in got
    assert embedding.near_duplicates(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_embeddings_in_hundreds_of_cells_lose_no_pair(spark):
    rng = np.random.default_rng(10)
    x = rng.normal(size=(4000, 64))
    u = x[:2000] / np.linalg.norm(x[:2000], axis=1, keepdims=True)
    side = rng.normal(size=(2000, 64))
    side -= (side * u).sum(axis=1, keepdims=True) * u
    side /= np.linalg.norm(side, axis=1, keepdims=True)
    cosine = rng.uniform(0.94, 0.97, (2000, 1))
    v = np.concatenate([x, u * cosine + side * np.sqrt(1 - cosine**2)]).astype(np.float32)
    df = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(v)], "vec_id long, embedding array<float>")
    got = {r.vec_id: r.group_id for r in embedding.near_duplicates(df, cell_size=20).collect()}
    w = v / np.linalg.norm(v, axis=1, keepdims=True)
    i, j = np.nonzero(np.triu(w @ w.T >= 0.95, 1))
    assert len(i) > 1000
    want = {k: k for k in range(len(v))} | {int(b): int(a) for a, b in zip(i, j)}
    assert got == want


def test_equal_vectors_are_compared_once(spark, monkeypatch):
    rng = np.random.default_rng(13)
    x = rng.normal(size=(300, 8)).astype(np.float32)
    rows = [(i, x[i % 300].tolist()) for i in range(1500)] + [(5000 + i, [0.0] * 8) for i in range(2)] + [(6000 + i, [float("inf")] * 8) for i in range(2)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    seen = []
    real = embedding.fit
    monkeypatch.setattr(embedding, "fit", lambda v, dim, n, *rest: seen.append((n, v.count())) or real(v, dim, n, *rest))
    got = {r.vec_id: (r.group_id, r.keep) for r in embedding.near_duplicates(df, least=0.9999, cell_size=10).collect()}
    assert seen == [(300, 300)]
    assert all(got[i] == (i % 300, i < 300) for i in range(1500))
    assert all(got[i] == (i, True) for i in (5000, 5001, 6000, 6001))


# ---------------------------------------------------------------- chat
def test_chat_equals_sql(spark):
    rows = [(i % 50, t, ["user", "assistant", None][(i + t) % 3], "é text " * (i % 4) if i % 5 else None) for i in range(120) for t in range(i % 4 + 1)] + [(None, 0, "user", "lost"), (None, None, "system", ""), (7, None, "system", "x" * 200_000), (8, 1, "user", "same"), (8, 1, "user", "same")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("formatted", F.lit(3))
    con = duckdb.connect()
    con.register("conversations", df.drop("formatted").toPandas().astype({"conv_id": "Int64", "turn": "Int64"}))
    want = sorted(con.execute(chat.SQL).fetchall(), key=str)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        got = sorted((tuple(r) for r in chat.format_chats(df).select("conv_id", "n_turns", "formatted").collect()), key=str)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert got == want
    assert chat.format_chats(df.limit(0)).count() == 0


# ---------------------------------------------------------------- pipeline
def test_pipeline_stages(spark, data):
    import corpus_pipeline
    from tracemart.llm import decontaminate, simhash

    docs = spark.read.parquet(f"{data}/documents.parquet")
    before = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before[name] = docs
        docs = corpus_pipeline.written(stage(spark, docs, data), name)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        ids = {r[0] for r in docs.select("doc_id").collect()}
        assert ids <= {r[0] for r in before[name].select("doc_id").collect()} and ids
        if name == "near_copies":
            assert simhash.near_duplicates(docs).count() == 0
        if name == "without_leaks":
            assert decontaminate.leaks(docs, spark.read.parquet(f"{data}/benchmark.parquet")).count() == 0
    last = corpus_pipeline.STAGES[-1][1](spark, docs, data).collect()
    kept = sorted(r[0] for r in docs.select("doc_id").collect())
    assert sorted(d for r in last for d in r.doc_ids) == kept
    assert sorted(d for r in corpus_pipeline.run(spark, data).collect() for d in r.doc_ids) == kept


def test_pipeline_on_odd_tables(spark, data, docs, tmp_path):
    import os

    import corpus_pipeline
    from tracemart.llm import shared

    more = docs.union(docs.where("doc_id IN (1, 90)")).withColumn("kept_id", F.lit(1)).withColumn("head", F.lit("x")).withColumn("__cut", F.lit(2)).withColumn("spans", F.lit(3))
    more.write.parquet(f"{tmp_path}/a/documents.parquet")
    more.limit(0).write.parquet(f"{tmp_path}/none/documents.parquet")
    for d in ("a", "none"):
        spark.createDataFrame([(1, None), (2, "")], "item_id long, text string").write.parquet(f"{tmp_path}/{d}/benchmark.parquet")
    before = set(shared.tables())
    out = corpus_pipeline.run(spark, f"{tmp_path}/a").collect()
    ids = [i for r in out for i in r.doc_ids]
    assert not {90, 91, 92, 40, 41} & set(ids) and {i for i in ids if i is not None} <= set(range(44)) | {44, 45}
    left = [t for t in shared.tables() if t not in before]
    assert len(left) == 1 and "pipeline-mixed" in left[0]  # what the result is read from
    assert corpus_pipeline.run(spark, f"{tmp_path}/none").count() == 0
    shared.drop_tables(spark, [t for t in shared.tables() if t not in before])
    assert not os.path.exists(left[0].removeprefix("file://"))


def test_a_shared_folder_is_needed_on_a_cluster():
    from types import SimpleNamespace

    from tracemart.llm import shared

    context = SimpleNamespace(master="spark://host:7077", getCheckpointDir=lambda: None)
    session = lambda value: SimpleNamespace(conf=SimpleNamespace(get=lambda k, d=None: value), sparkContext=context)
    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        shared.shared_dir(session(None))
    assert shared.shared_dir(session("hdfs:///x")) == "hdfs:///x"
