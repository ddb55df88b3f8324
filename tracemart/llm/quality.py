"""Quality classifier with hierarchical empirical Bayes.

1. A logistic regression over a text's shape (case, digits, symbols, repetition, word
   and line lengths) gives each document a probability, fitted on labelled documents.
2. Every document is evidence on its host (source) and path (source and language): its
   label where it has one, its probability otherwise.  Grouped sums over all documents
   give each site's mean; a site's posterior is its mean shrunk toward its host's
   posterior, a host's toward the global mean.  How strongly is estimated from the
   spread of the hosts (paths) themselves, so sparse sites follow the prior.
3. A document's odds are the classifier's times the odds that its path adds to the
   global ones, to the power `site_weight`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .sample import chosen_ids, texts_of
from .shared import written

FEATURES = ("log_words", "upper", "digit", "symbol", "bang", "word_length", "log_line", "repeat_next", "distinct", "ends_symbol", "short_share", "line_repeat")

_UPPER = np.zeros(256, bool)
_UPPER[65:91] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[48:58] = True
_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#$%&*+/<=>@\\^_`{|}~"]] = True
_BANG = np.zeros(256, bool)
_BANG[[ord("!"), ord("?")]] = True


def _sums(flags: np.ndarray, off: np.ndarray) -> np.ndarray:
    total = np.r_[0, np.cumsum(flags, dtype=np.int64)]
    return total[off[1:]] - total[off[:-1]]


def features(data: np.ndarray, off: np.ndarray) -> np.ndarray:
    """(rows, features) of whole texts; an empty text has zeros."""
    n = np.diff(off).astype(float)
    low = K.fold_case(data)
    starts, ends, ptr = K.word_bounds(low, off)
    h = K.run_hashes(low, starts, ends)
    words = np.diff(ptr).astype(float)
    row = np.repeat(np.arange(len(n)), np.diff(ptr))
    chars, some = np.maximum(n, 1), np.maximum(words, 1)
    same = np.zeros(len(h), bool)
    if len(h) > 1:
        same[1:] = (h[1:] == h[:-1]) & (row[1:] == row[:-1])
    order = np.lexsort((h, row))
    first = np.ones(len(h), bool)
    first[1:] = (h[order][1:] != h[order][:-1]) | (row[order][1:] != row[order][:-1])
    after = np.zeros(len(h), bool)
    if len(h):
        after = _SYMBOL[low[np.minimum(ends, len(low) - 1)]] & (ends < off[row + 1])
    per = lambda x: np.bincount(row, x, len(n)) if len(row) else np.zeros(len(n))
    breaks = data == 10
    lines_s, lines_e, lines_p = K.word_bounds(data, off, _NOT_BREAK)
    lh = K.run_hashes(data, lines_s, lines_e)
    lrow = np.repeat(np.arange(len(n)), np.diff(lines_p))
    lo = np.lexsort((lh, lrow))
    again = np.zeros(len(lh))
    if len(lh) > 1:
        again[1:] = (lh[lo][1:] == lh[lo][:-1]) & (lrow[lo][1:] == lrow[lo][:-1])
    lines = np.maximum(np.diff(lines_p), 1)
    return np.stack(
        [
            np.log1p(words),
            _sums(_UPPER[data], off) / chars,
            _sums(_DIGIT[data], off) / chars,
            _sums(_SYMBOL[data], off) / chars,
            _sums(_BANG[data], off) / chars,
            per((ends - starts).astype(float)) / some,
            np.log1p(n / (1 + _sums(breaks, off))),
            per(same.astype(float)) / some,
            per(first[np.argsort(order)].astype(float)) / some,
            per(after.astype(float)) / some,
            per((ends - starts <= 2).astype(float)) / some,
            (np.bincount(lrow, again[np.argsort(lo)], len(n)) if len(lrow) else np.zeros(len(n))) / lines,
        ],
        axis=1,
    ) * (n > 0)[:, None]


_NOT_BREAK = np.ones(256, bool)
_NOT_BREAK[10] = False


def _expand(x: np.ndarray, mean: np.ndarray, scale: np.ndarray) -> np.ndarray:
    z = np.clip((x - mean) / scale, -6, 6)
    return np.concatenate([np.ones((len(z), 1)), z, z * z], axis=1)


def train(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, rounds: int = 40) -> dict:
    """Newton's method for a ridge logistic regression; without both labels the model is the mean."""
    mean, scale = (x.mean(axis=0), x.std(axis=0) + 1e-6) if len(x) else (np.zeros(len(FEATURES)), np.ones(len(FEATURES)))
    z = _expand(x, mean, scale)
    rate = (y.sum() + 1) / (len(y) + 2)
    w = np.zeros(z.shape[1])
    w[0] = np.log(rate / (1 - rate))
    if len(set(y)) == 2:
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
            g = z.T @ (p - y) + ridge * np.r_[0, w[1:]]
            hess = (z * (p * (1 - p))[:, None]).T @ z + ridge * np.eye(len(w))
            step = np.linalg.solve(hess, g)
            w -= step
            if np.abs(step).max() < 1e-6:
                break
    return {"mean": mean, "scale": scale, "w": w}


def probabilities(model: dict, data: np.ndarray, off: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(_expand(features(data, off), model["mean"], model["scale"]) @ model["w"], -30, 30)))


def _score(model: dict):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, off = K.text_buffers(batch.column(3))
            parts = [probabilities(model, data[off[i] : off[j]], off[i : j + 1] - off[i]) for i, j in K.row_chunks(off)]
            p = np.concatenate(parts) if parts else np.zeros(0)
            p[np.diff(off) == 0] = 0
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(p)], ["doc_id", "host", "lang", "p_doc"])

    return run


def _describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        data, off = K.text_buffers(batch.column(1))
        for i, j in K.row_chunks(off):
            x = features(data[off[i] : off[j]], off[i : j + 1] - off[i])
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), *(pa.array(x[:, k]) for k in range(x.shape[1]))], ["doc_id", *FEATURES])


def _known(labels: DataFrame) -> DataFrame:
    return labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("q")).where("q IN (0, 1)").groupBy("doc_id").agg(F.min("q").alias("q"))


def fit(docs: DataFrame, labels: DataFrame, per_label: int = 3000) -> dict:
    """Trains on at most `per_label` labelled documents of each quality; only their features reach the driver."""
    of = chosen_ids(_known(labels), F.col("q"), per_label)
    if not of:
        return train(np.zeros((0, len(FEATURES))), np.zeros(0))
    rows = texts_of(docs, of).mapInArrow(_describe, "doc_id long, " + ", ".join(f"{n} double" for n in FEATURES)).toPandas().drop_duplicates("doc_id").sort_values("doc_id")
    return train(rows[list(FEATURES)].to_numpy(), rows["doc_id"].map(of).to_numpy(float))


_CLIP = "least(greatest({}, 1e-6), 1 - 1e-6)"


def _posteriors(evidence: DataFrame) -> DataFrame:
    """(host, path, n_path, prior, host_post, path_post) from evidence (host, path, y).

    Method of moments at each level: with n units of weight, the variance between units
    beyond their sampling variance gives the prior's strength m = p (1 - p) / variance - 1.
    """
    path = evidence.groupBy("host", "path").agg(F.count("*").alias("n_path"), F.sum("y").alias("s_path"))
    host = path.groupBy("host").agg(F.sum("n_path").alias("n_host"), F.sum("s_path").alias("s_host"))
    total = host.agg(F.sum("n_host").alias("n"), F.sum("s_host").alias("s")).select((F.col("s") / F.col("n")).alias("prior"))

    def strength(units: DataFrame, n: str, mean: str, center: str) -> DataFrame:
        """Of units with n members and a mean around a center."""
        v = units.selectExpr(f"{n} AS n", f"({mean} - {center}) * ({mean} - {center}) AS d2", f"{center} * (1 - {center}) AS pq")
        v = v.selectExpr("n", "d2 - pq / n AS extra", "pq").agg(F.expr("sum(n * extra) / sum(n)").alias("between"), F.expr("sum(n * pq) / sum(n)").alias("pq"))
        return v.selectExpr("least(greatest(pq / greatest(between, 1e-9) - 1, 1.0), 1e6) AS m")

    h = host.crossJoin(F.broadcast(total))
    hm = strength(h.withColumn("mean", F.expr("s_host / n_host")), "n_host", "mean", "prior").withColumnRenamed("m", "m_host")
    h = h.crossJoin(F.broadcast(hm)).selectExpr("host", "prior", "(s_host + m_host * prior) / (n_host + m_host) AS host_post")
    p = path.join(h, "host")
    pm = strength(p.withColumn("mean", F.expr("s_path / n_path")), "n_path", "mean", "host_post").withColumnRenamed("m", "m_path")
    return p.crossJoin(F.broadcast(pm)).selectExpr("host", "path", "n_path", "prior", "host_post", "(s_path + m_path * host_post) / (n_path + m_path) AS path_post")


def classify(docs: DataFrame, labels: DataFrame, model: dict, site_weight: float = 0.5, least: float = 0.5) -> DataFrame:
    """(doc_id, host, path, p_doc, host_post, path_post, probability, keep) for every row of docs.

    A null source or language is the empty name.  A null or empty text has features of
    zero and is never kept.  Labels of unknown documents, or neither 0 nor 1, don't
    count; of several labels of a document the least does.  An empty table gives no rows.
    """
    q = _known(labels)
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("source").cast("string"), F.lit("")).alias("host"), F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("lang"), F.col("text").cast("string").alias("text"))
    scored = base.mapInArrow(_score(model), "doc_id long, host string, lang string, p_doc double")
    scored = written(scored.selectExpr("doc_id", "host", "concat_ws('/', host, lang) AS path", "p_doc"), "quality-scores")
    # a probability is rounded for the sums, so that their order can't show
    evidence = scored.join(q, "doc_id", "left").selectExpr("host", "path", "CAST(coalesce(CAST(q AS DOUBLE), round(p_doc, 6)) AS DECIMAL(12,6)) AS y").selectExpr("host", "path", "y")
    sites = written(_posteriors(evidence.withColumn("y", F.col("y").cast("decimal(20,6)"))).selectExpr("host AS h", "path AS p", "n_path", "CAST(prior AS DOUBLE) AS prior", "CAST(host_post AS DOUBLE) AS host_post", "CAST(path_post AS DOUBLE) AS path_post"), "quality-sites")
    logit = lambda c: f"ln({_CLIP.format(c)} / (1 - {_CLIP.format(c)}))"
    out = scored.join(sites, (scored["host"] == sites["h"]) & (scored["path"] == sites["p"]))
    out = out.selectExpr("doc_id", "host", "path", "p_doc", "host_post", "path_post", f"1 / (1 + exp(-({logit('p_doc')} + {site_weight} * ({logit('path_post')} - {logit('prior')})))) AS probability")
    return out.withColumn("keep", (F.col("probability") >= least) & (F.col("p_doc") > 0))


def query(spark, sf_dir: str) -> DataFrame:
    docs, labels = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    return classify(docs, labels, fit(docs, labels))
