"""Language identification with a byte convolutional network, trained in numpy.

A text is cut into windows of `WINDOW` bytes, all of it.  Each byte has a small
vector; filters over 2, 3 and 4 neighbouring bytes run along the window, each
filter keeps its greatest value, and a softmax layer turns these into languages.
For prediction, the two-byte sums of filter and vectors are tabulated, so a filter
of width 4 costs two table rows per byte.  A document's probabilities are those of
its windows' mean logarithms, weighted by the windows' bytes.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .sample import labelled_texts

WINDOW = 192
WIDTHS = (2, 3, 4)


@dataclass
class Network:
    languages: list[str]
    vectors: np.ndarray  # 256 x E
    filters: list[np.ndarray]  # per width: width x E x F
    bias: list[np.ndarray]
    out: np.ndarray  # 3F x languages
    out_bias: np.ndarray

    def tables(self) -> dict:
        single = [np.einsum("be,wef->wbf", self.vectors, f).astype(np.float32) for f in self.filters]
        pair = lambda a, b: (a[:, None, :] + b[None, :, :]).reshape(65536, -1)
        return {"pairs": [pair(single[0][0], single[0][1]), pair(single[1][0], single[1][1]), pair(single[2][0], single[2][1]), pair(single[2][2], single[2][3])], "third": single[1][2]}

    def log_probabilities(self, windows: np.ndarray, t: dict) -> np.ndarray:
        """windows: WINDOW x n bytes, padded with zero bytes."""
        two = windows[:-1].astype(np.int32) << 8
        two |= windows[1:]
        p = t["pairs"]
        x = p[0][two].max(axis=0), (p[1][two[:-1]] + t["third"][windows[2:]]).max(axis=0), (p[2][two[:-2]] + p[3][two[2:]]).max(axis=0)
        hidden = np.maximum(np.concatenate([a + b for a, b in zip(x, self.bias)], axis=1), 0)
        z = hidden @ self.out + self.out_bias
        z -= z.max(axis=1, keepdims=True)
        return z - np.log(np.exp(z).sum(axis=1, keepdims=True))


def cut_windows(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """WINDOW x n bytes, each window's row and its bytes; a row without bytes has no window."""
    size = np.diff(off)
    count = (size + WINDOW - 1) // WINDOW
    row = np.repeat(np.arange(len(size)), count)
    nth = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
    start = off[row] + nth * WINDOW
    filled = np.minimum(WINDOW, off[row + 1] - start)
    at = start[None, :] + np.arange(WINDOW)[:, None]
    inside = np.arange(WINDOW)[:, None] < filled[None, :]
    padded = np.zeros(at.shape, np.uint8)
    padded[inside] = data[at[inside]]
    return padded, row, filled


def train(rows: list[tuple[int, str, str]], embed: int = 8, filters: int = 10, steps: int = 400, batch: int = 96, rate: float = 0.01, seed: int = 7) -> Network:
    """Fits the network with Adam on windows of labelled texts."""
    languages = sorted({r[2] for r in rows})
    data, off = K.text_buffers(pa.array([r[1] for r in rows], pa.string()))
    windows, row, filled = cut_windows(data, off)
    target = np.array([languages.index(rows[i][2]) for i in row], np.int64) if len(row) else np.zeros(0, np.int64)
    good = filled >= 24
    windows, target = windows[:, good], target[good]
    rng = np.random.default_rng(seed)
    par = [rng.normal(0, 0.5, (256, embed))] + [rng.normal(0, 0.4, (w, embed, filters)) for w in WIDTHS] + [np.zeros(filters) for _ in WIDTHS] + [rng.normal(0, 0.3, (3 * filters, len(languages))), np.zeros(len(languages))]
    par = [p.astype(np.float32) for p in par]
    m, v = [np.zeros_like(p) for p in par], [np.zeros_like(p) for p in par]
    if target.size == 0 or len(languages) < 2:
        return Network(languages, par[0], par[1:4], par[4:7], par[7], par[8])
    by = [np.flatnonzero(target == k) for k in range(len(languages))]
    by = [b for b in by if len(b)]
    for step in range(1, steps + 1):
        pick = np.concatenate([rng.choice(b, batch // len(by) + 1) for b in by])
        x, y = windows[:, pick].T, target[pick]
        n = len(pick)
        vec, grads = par[0][x], [np.zeros_like(p) for p in par]
        pooled, best = [], []
        for k, w in enumerate(WIDTHS):
            span = WINDOW - w + 1
            conv = sum(vec[:, i : i + span] @ par[1 + k][i] for i in range(w))
            at = conv.argmax(axis=1)
            best.append(at)
            pooled.append(np.take_along_axis(conv, at[:, None, :], 1)[:, 0] + par[4 + k])
        raw = np.concatenate(pooled, axis=1)
        hidden = np.maximum(raw, 0)
        z = hidden @ par[7] + par[8]
        z -= z.max(axis=1, keepdims=True)
        prob = np.exp(z)
        prob /= prob.sum(axis=1, keepdims=True)
        dz = prob.copy()
        dz[np.arange(n), y] -= 1
        dz /= n
        grads[7], grads[8] = hidden.T @ dz, dz.sum(axis=0)
        dh = (dz @ par[7].T) * (raw > 0)
        for k, w in enumerate(WIDTHS):
            d = dh[:, k * filters : (k + 1) * filters]
            grads[4 + k] = d.sum(axis=0)
            for i in range(w):
                at = best[k] + i
                byte = np.take_along_axis(x, at, 1)
                e = par[0][byte]  # n x F x E
                grads[1 + k][i] = np.einsum("nfe,nf->ef", e, d)
                np.add.at(grads[0], byte.ravel(), (d[:, :, None] * par[1 + k][i].T[None]).reshape(-1, embed))
        for i, g in enumerate(grads):
            m[i] = 0.9 * m[i] + 0.1 * g
            v[i] = 0.999 * v[i] + 0.001 * g * g
            par[i] = (par[i] - rate * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
    return Network(languages, par[0], par[1:4], par[4:7], par[7], par[8])


def classify(net: Network, data: np.ndarray, off: np.ndarray, tables: dict, block: int = 256) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Per row: number of the likeliest language (-1 without bytes), its probability, windows."""
    rows = len(off) - 1
    score, weight = np.zeros((rows, len(net.languages))), np.zeros(rows)
    count = (np.diff(off) + WINDOW - 1) // WINDOW
    if len(net.languages):
        for i, j in K.row_chunks(off, 1 << 20):
            windows, row, filled = cut_windows(data[off[i] : off[j]], off[i : j + 1] - off[i])
            for a in range(0, len(row), block):
                lp = net.log_probabilities(windows[:, a : a + block], tables)
                np.add.at(score, row[a : a + block] + i, lp * filled[a : a + block, None])
                np.add.at(weight, row[a : a + block] + i, filled[a : a + block])
    best = np.where(weight > 0, score.argmax(axis=1) if len(net.languages) else -1, -1)
    mean = score / np.maximum(weight, 1)[:, None]
    prob = np.exp(mean - mean.max(axis=1, keepdims=True)) if len(net.languages) else np.zeros((rows, 1))
    top = np.where(weight > 0, prob.max(axis=1) / prob.sum(axis=1), 0.0) if len(net.languages) else np.zeros(rows)
    return best, top, count


def _apply(net: Network, text_at: int, least: float, wanted: tuple[str, ...] | None, filter_rows: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables = net.tables()
        names = np.array([*net.languages, None], object)
        for batch in batches:
            data, off = K.text_buffers(batch.column(text_at))
            best, top, count = classify(net, data, off, tables)
            found = names[best]
            keep = (best >= 0) & (top >= least)
            if wanted is not None:
                keep &= np.isin(found.astype(str), wanted)
            if filter_rows:
                yield batch.filter(pa.array(keep))
            else:
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, pa.string()), pa.array(top), pa.array(count, pa.int64()), pa.array(keep)], ["doc_id", "declared_lang", "lang", "probability", "n_windows", "keep"])

    return run


def fit(docs: DataFrame, per_language: int = 150) -> Network:
    """Trains on at most `per_language` documents of each declared language (column lang)."""
    return train([(i, t, str(l)) for i, t, l in labelled_texts(docs, F.col("lang").cast("string"), per_language)])


def identify(docs: DataFrame, net: Network, least: float = 0.5, wanted: tuple[str, ...] | None = None) -> DataFrame:
    """(doc_id, declared_lang, lang, probability, n_windows, keep) for every row.

    A null or empty text has lang null, probability 0 and keep false.  `wanted` limits
    the languages that are kept.  A network fitted on no row keeps nothing.
    """
    return docs.select(F.col("doc_id").cast("long"), F.col("lang").cast("string"), F.col("text").cast("string")).mapInArrow(
        _apply(net, 2, least, wanted, False), "doc_id long, declared_lang string, lang string, probability double, n_windows long, keep boolean"
    )


def keep_languages(docs: DataFrame, net: Network, least: float = 0.5, wanted: tuple[str, ...] | None = None) -> DataFrame:
    """The rows of docs that identify() keeps, with all their columns as they are."""
    return docs.mapInArrow(_apply(net, docs.columns.index("text"), least, wanted, True), docs.schema)


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return identify(docs, fit(docs))
