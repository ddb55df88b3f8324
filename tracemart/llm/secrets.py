"""Secret scan: candidates from whole texts, false positives removed by a random forest.

A candidate is a run of at least `LEAST` bytes of letters, digits and _/+=.- .  The
forest judges its length, its character transitions (class changes, and how usual its
byte pairs are in prose), how much of it a dictionary of prose fragments covers, how
much it looks like a path, and the words beside it.  Findings teach it: a scanner's, with
a reviewer's verdict each, so that the forest learns which of them are false.  Where none
are given, every candidate counts as a finding, and `label_findings` gives the verdict by
known formats.

Everything that is learned is learned from all rows.  One pass over the texts counts byte
pairs, fragments and the words beside candidates; a second one writes every labelled
candidate's features as a table; the trees then grow a level at a time, all of them in
one job, from sums over all those candidates for each value of a feature.  Counts are
whole numbers, so neither the order nor the partitions of the rows show in a model.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernels as K
from .sample import chosen_ids
from .shared import drop_table, write_table

LEAST = 16
NAMES = ("length", "class_changes", "pair_score", "dictionary", "digits", "upper", "entropy", "path", "word_before", "word_after", "quoted", "assigned")
_CLASS = np.zeros(256, np.int8)
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58] = 1, 2, 3
_CAND = np.zeros(256, bool)
_CAND[[ord(c) for c in "_/+=.-"]] = True
_CAND[_CLASS > 0] = True
PAIRS, FRAGMENTS, BEFORE, AFTER = range(4)
_BLOCK = 1 << 20
_POISSON = np.cumsum([math.exp(-1) / math.factorial(k) for k in range(18)])
_KNOWN = re.compile(rb"(?:[0-9a-fA-F]{32,}|AKIA[0-9A-Z]{16}|gh[pousr]_[0-9A-Za-z]{30,}|sk-[0-9A-Za-z-]{20,}|xox[abprs]-[0-9A-Za-z-]{10,}|eyJ[\w-]{10,}\.[\w-]{10,}\.[\w-]{10,})")


def label_findings(candidate: bytes) -> int:
    """1 for a candidate that has a known secret's format, else 0."""
    return int(_KNOWN.fullmatch(candidate.strip(b"=.-/+_")) is not None)


def _buckets(h: np.ndarray, bits: int) -> np.ndarray:
    return (h >> np.uint64(64 - bits)).astype(np.int64)


def _fragment_buckets(low: np.ndarray) -> np.ndarray:
    """Buckets of the four bytes that begin at each byte but the last three."""
    x = low.astype(np.uint64)
    return _buckets(K.mix(x[:-3] | x[1:-2] << np.uint64(8) | x[2:-1] << np.uint64(16) | x[3:] << np.uint64(24)), 20)


class Candidates:
    """Candidates of a batch with the raw material of their features."""

    def __init__(self, data: np.ndarray, off: np.ndarray):
        self.data = data
        s, e, _ = K.word_bounds(data, off, _CAND)
        long = e - s >= LEAST
        self.s, self.e = s[long], e[long]
        self.row = np.searchsorted(off, self.s, "right") - 1
        self.n = self.e - self.s
        if not len(self.s):
            return
        low = K.fold_case(data)
        ws, we, _ = K.word_bounds(low, off)
        h = K.run_hashes(low, ws, we)
        wrow = np.searchsorted(off, ws, "right") - 1
        before, after = np.searchsorted(we, self.s, "right") - 1, np.searchsorted(ws, self.e)
        none = np.uint64(0)
        at = lambda k: np.where((k >= 0) & (k < len(h)) & (wrow[np.clip(k, 0, max(0, len(h) - 1))] == self.row), h[np.clip(k, 0, max(0, len(h) - 1))], none) if len(h) else np.zeros(len(self.s), np.uint64)
        self.before, self.after = _buckets(at(before), 16), _buckets(at(after), 16)
        # the three bytes before: quotes and an assignment
        back = [np.where(self.s - k >= off[self.row], data[np.maximum(self.s - k, 0)], 32) for k in (1, 2, 3, 4)]
        self.quoted = np.isin(back[0], (34, 39, 96)).astype(float)
        self.assigned = np.isin(np.stack(back), (61, 58)).any(axis=0).astype(float)
        end = np.cumsum(self.n)
        self.flat = data[np.repeat(self.s - (end - self.n), self.n) + np.arange(end[-1])]
        self.at = end - self.n

    def fragments(self) -> np.ndarray:
        """Buckets of each byte's four-byte fragment (lower case); the last three of a candidate are cut short."""
        return _fragment_buckets(np.r_[K.fold_case(self.flat), np.zeros(3, np.uint8)])


def matrix(c: Candidates, model: dict) -> np.ndarray:
    n, at = c.n.astype(float), c.at
    kind = _CLASS[c.flat]
    inner = np.ones(len(c.flat), bool)
    inner[at] = False
    change = np.r_[False, kind[1:] != kind[:-1]] & inner
    low = K.fold_case(c.flat)
    pair = np.r_[0.0, model["pairs"][low[:-1], low[1:]]] * inner
    known = model["fragments"][c.fragments()]
    tail = np.r_[at[1:], len(known)]
    for k in (1, 2, 3):  # a fragment must lie within the candidate
        known[np.maximum(tail - k, at)] = False
    cover = known.copy()
    for k in (1, 2, 3):
        cover[k:] |= known[:-k]
    total = lambda x: np.add.reduceat(x.astype(float), at)
    cand = np.repeat(np.arange(len(n)), c.n)
    seen = np.bincount(cand * 256 + low, minlength=len(n) * 256).reshape(len(n), 256) / n[:, None] if len(n) <= 4096 else None
    if seen is None:
        key, count = np.unique(cand * 256 + low, return_counts=True)
        p = count / n[key // 256]
        entropy = np.bincount(key // 256, -p * np.log2(p), len(n))
    else:
        entropy = -(seen * np.log2(np.where(seen > 0, seen, 1))).sum(axis=1)
    return np.stack(
        [n, total(change) / n, total(pair) / n, total(cover) / n, total(kind == 3) / n, total(kind == 2) / n, entropy, total((c.flat == 47) | (c.flat == 46)) / n, model["before"][c.before], model["after"][c.after], c.quoted, c.assigned], axis=1
    )


# ---------------------------------------------------------------- forest
def grow(x: np.ndarray, y: np.ndarray, rng: np.random.Generator, depth: int, least: int = 4) -> list[tuple]:
    """A tree as (feature, threshold, left, right, value) nodes; gini, random features at each node.

    Of rows in memory: the plain form of a tree of forest(), which the tests hold against it.
    """
    nodes: list[tuple] = []

    def node(rows: np.ndarray, level: int) -> int:
        me = len(nodes)
        value = float(y[rows].mean())
        nodes.append((-1, 0.0, -1, -1, value))
        if level == depth or len(rows) < 2 * least or value in (0.0, 1.0):
            return me
        best = (value * (1 - value) - 1e-9, -1, 0.0)
        for f in rng.choice(x.shape[1], max(1, int(np.sqrt(x.shape[1]) + 0.5)), replace=False):
            order = np.argsort(x[rows, f], kind="stable")
            v, t = x[rows, f][order], np.cumsum(y[rows][order])
            k = np.flatnonzero(v[1:] > v[:-1]) + 1
            k = k[(k >= least) & (k <= len(rows) - least)]
            if not len(k):
                continue
            a, b = t[k - 1] / k, (t[-1] - t[k - 1]) / (len(rows) - k)
            gini = (k * a * (1 - a) + (len(rows) - k) * b * (1 - b)) / len(rows)
            i = int(gini.argmin())
            if gini[i] < best[0]:
                best = (float(gini[i]), int(f), float((v[k[i] - 1] + v[k[i]]) / 2))
        if best[1] < 0:
            return me
        go = x[rows, best[1]] <= best[2]
        nodes[me] = (best[1], best[2], node(rows[go], level + 1), node(rows[~go], level + 1), value)
        return me

    node(rng.integers(0, len(y), len(y)), 0)
    return nodes


def vote(forest: list[list[tuple]], x: np.ndarray) -> np.ndarray:
    """Mean of the trees' leaf values."""
    out = np.zeros(len(x))
    for tree in forest:
        feature, cut, left, right, value = (np.array(c) for c in zip(*tree))
        at = np.zeros(len(x), np.int64)
        while (live := np.flatnonzero(feature[at] >= 0)).size:
            k = at[live]
            at[live] = np.where(x[live, feature[k]] <= cut[k], left[k], right[k])
        out += value[at]
    return out / max(1, len(forest))


def verdicts_of(c: Candidates, off: np.ndarray, row: np.ndarray, first: np.ndarray, past: np.ndarray, verdict: np.ndarray) -> np.ndarray:
    """Per candidate the greatest verdict of the findings (their row, bytes from its start, 1 or 0) that overlap it, or -1 without one."""
    # a finding's candidates follow each other
    begin = np.maximum(np.searchsorted(c.e, first + off[row], "right"), np.searchsorted(c.row, row, "left"))
    end = np.minimum(np.searchsorted(c.s, past + off[row], "left"), np.searchsorted(c.row, row, "right"))

    def hit(of: np.ndarray) -> np.ndarray:
        step = np.bincount(begin[of], minlength=len(c.s) + 1) - np.bincount(end[of], minlength=len(c.s) + 1)
        return np.cumsum(step)[:-1] > 0

    some = end > begin
    return np.where(hit(some & (verdict == 1)), 1.0, np.where(hit(some), 0.0, -1.0))


# ---------------------------------------------------------------- learning from all rows
def _parts(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray, Candidates, np.ndarray]]:
    """(first row, bytes, offsets, candidates, their verdicts) of parts of a batch (h, text[, found])."""
    data, off = K.text_buffers(batch.column(1))
    found = batch.num_columns > 2
    if found:
        lists = batch.column(2)
        row = np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy())
        first, past, verdict = (lists.flatten().field(f).to_numpy() for f in ("a", "b", "y"))
    for i, j in K.row_chunks(off, _BLOCK):
        part, at = data[off[i] : off[j]], off[i : j + 1] - off[i]
        c = Candidates(part, at)
        if found:
            own = slice(*np.searchsorted(row, (i, j)))
            y = verdicts_of(c, at, row[own] - i, first[own], past[own], verdict[own])
        else:
            y = np.array([label_findings(part[a:b].tobytes()) for a, b in zip(c.s, c.e)], float)
        yield i, part, at, c, y


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(kind, key, n, s): `PAIRS` of bytes, `FRAGMENTS` of what isn't a secret, and the labelled candidates (s: secrets) by the word `BEFORE` and `AFTER`."""
    n, s = {PAIRS: np.zeros(1 << 16, np.int64), FRAGMENTS: np.zeros(1 << 20, np.int64), BEFORE: np.zeros(1 << 16, np.int64), AFTER: np.zeros(1 << 16, np.int64)}, {BEFORE: np.zeros(1 << 16, np.int64), AFTER: np.zeros(1 << 16, np.int64)}
    for batch in batches:
        for _, data, off, c, y in _parts(batch):
            low, last, secret = K.fold_case(data), np.zeros(len(data), bool), np.zeros(len(data), bool)
            last[off[1:][np.diff(off) > 0] - 1] = True
            for a, b in zip(c.s[y == 1], c.e[y == 1]):
                secret[a:b] = True
            for at in range(0, len(low), _BLOCK):
                x, ends, hidden = low[at : at + _BLOCK + 3], last[at : at + _BLOCK + 3], secret[at : at + _BLOCK + 3]
                if len(x) > 1:
                    pair = x[:-1].astype(np.int64) << 8 | x[1:]
                    n[PAIRS] += np.bincount(pair[:_BLOCK][~ends[:-1][:_BLOCK]], minlength=1 << 16)
                if len(x) > 3:
                    cut = ends[:-3] | ends[1:-2] | ends[2:-1] | hidden[:-3] | hidden[1:-2] | hidden[2:-1] | hidden[3:]
                    n[FRAGMENTS] += np.bincount(_fragment_buckets(x)[~cut], minlength=1 << 20)
            for kind, word in ((BEFORE, c.before), (AFTER, c.after)) if (y >= 0).any() else ():
                n[kind] += np.bincount(word[y >= 0], minlength=1 << 16)
                s[kind] += np.bincount(word[y == 1], minlength=1 << 16)
    for kind, of in n.items():
        key = np.flatnonzero(of)
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(key), kind, np.int32)), pa.array(key.astype(np.int32)), pa.array(of[key]), pa.array(s[kind][key] if kind in s else np.zeros(len(key), np.int64))], ["kind", "key", "n", "s"])


def _learned(texts: DataFrame) -> tuple[dict, int, int]:
    """The model's tables without trees, the number of labelled candidates and that of secrets."""
    sums = texts.mapInArrow(_count, "kind int, key int, n long, s long").groupBy("kind", "key").agg(F.sum("n").alias("n"), F.sum("s").alias("s")).toArrow()
    kind, key, n, s = (sums.column(c).to_numpy() for c in ("kind", "key", "n", "s"))

    def table(of: int, size: int) -> tuple[np.ndarray, np.ndarray]:
        both = np.zeros((2, size), np.int64)
        both[:, key[kind == of]] = n[kind == of], s[kind == of]
        return both[0], both[1]

    count = 1.0 + table(PAIRS, 1 << 16)[0].reshape(256, 256)
    times = table(FRAGMENTS, 1 << 20)[0]
    # known is what prose has more often than chance has a bucket, else all would be known in a large corpus
    model = {"pairs": np.log(count / count.sum(axis=1, keepdims=True)), "fragments": times >= max(5, times.mean()), "forest": []}
    for name, of in (("before", BEFORE), ("after", AFTER)):
        words, secrets = table(of, 1 << 16)
        rate = (secrets.sum() + 1) / (words.sum() + 2)
        p = (secrets + 4 * rate) / (words + 4)
        model[name] = np.where(words >= 3, np.log(p / (1 - p)) - np.log(rate / (1 - rate)), 0.0)
    return model, int(words.sum()), int(secrets.sum())


def keys_of(x: np.ndarray, bits: int) -> np.ndarray:
    """Whole numbers in the order of x: its sign, exponent and first `bits` of 52 binary places."""
    raw = (np.asarray(x, np.float64) + 0.0).view(np.int64)  # + 0.0: no negative zero
    return np.where(raw < 0, raw ^ np.int64(0x7FFFFFFFFFFFFFFF), raw) >> np.int64(52 - bits)


def _number(raw: int) -> float:
    return float(np.array(raw if raw >= 0 else raw ^ 0x7FFFFFFFFFFFFFFF, np.int64).view(np.float64))


def _between(low: int, high: int, bits: int) -> int:
    """The key of the number halfway from one key's to the next's; less than `high`."""
    middle = (_number(low << (52 - bits)) + _number(high << (52 - bits))) / 2
    return min(max(int(keys_of(np.array([middle]), bits)[0]), low), high - 1)


def _greatest(key: int, bits: int) -> float:
    """The greatest number of a key: x <= it where x has that key or a lesser one."""
    return _number(((key + 1) << (52 - bits)) - 1)


def _describe(model: dict, bits: int):
    """(seed, y, k): the features' keys of every labelled candidate; the seed is of the text's hash and the place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h = batch.column(0).to_numpy().view(np.uint64)
            for i, _, off, c, y in _parts(batch):
                if (y >= 0).any():
                    seed = K.mix(h[i + c.row] ^ K.mix((c.s - off[c.row]).astype(np.uint64) + np.uint64(1))).view(np.int64)
                    k = keys_of(matrix(c, model), bits)[y >= 0]
                    yield pa.RecordBatch.from_arrays([pa.array(seed[y >= 0]), pa.array(y[y >= 0].astype(np.int64)), *(pa.array(np.ascontiguousarray(x)) for x in k.T)], ["seed", "y", *NAMES])

    return run


def weights(seed: np.ndarray, tree: int) -> np.ndarray:
    """How often each row is drawn for a tree: Poisson with mean 1, as drawing as many rows as there are does."""
    u = K.mix(seed.view(np.uint64) ^ K.mix(np.array([tree + 1], np.uint64)))
    return np.searchsorted(_POISSON, (u >> np.uint64(11)).astype(float) * 2.0**-53, "right")


def _summed(rows: list[np.ndarray]) -> np.ndarray:
    """Columns (place, j, key, n, s) with n and s summed for each place, j and key."""
    x = np.concatenate(rows, axis=1)
    x = x[:, np.lexsort((x[2], x[1], x[0]))]
    first = np.flatnonzero(np.r_[True, (x[:3, 1:] != x[:3, :-1]).any(axis=0)])
    return np.concatenate([x[:3, first], np.add.reduceat(x[3:], first, axis=1)])


def _sums(trees: list[list[list]], place: list[np.ndarray], chosen: np.ndarray):
    """(place, j, key, n, s): rows and secrets in each open node by the value of its j-th feature; place: of a tree's nodes, -1 where closed."""
    names = ["place", "j", "key", "n", "s"]
    out = lambda x: pa.RecordBatch.from_arrays([pa.array(c) for c in x], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        many = 0
        for batch in batches:
            seed, y, *k = (batch.column(c).to_numpy() for c in range(batch.num_columns))
            k = np.stack(k, axis=1)
            for t, tree in enumerate(trees):
                feature, cut, left, right = (np.array(c) for c in zip(*(node[:4] for node in tree)))
                w, at = weights(seed, t), np.zeros(len(y), np.int64)
                while (live := np.flatnonzero(feature[at] >= 0)).size:
                    f = at[live]
                    at[live] = np.where(k[live, feature[f]] <= cut[f], left[f], right[f])
                row = np.flatnonzero((w > 0) & (place[t][at] >= 0))
                if not len(row):
                    continue
                p = place[t][at[row]]
                for j in range(chosen.shape[1]):
                    held.append(_summed([np.stack([p, np.full(len(row), j), k[row, chosen[p, j]], w[row], w[row] * y[row]])]))
                    many += held[-1].shape[1]
            if many > _BLOCK:
                held = [_summed(held)]
                many = held[0].shape[1]
                if many > _BLOCK // 2:
                    yield out(held[0])
                    held, many = [], 0
        if held:
            yield out(_summed(held))

    return run


def forest(rows: DataFrame, rate: float, trees: int = 30, depth: int = 7, seed: int = 3, bits: int = 40, features: int | None = None, least: int = 4) -> list[list[tuple]]:
    """Trees of the whole table (seed, y, keys of features) of _describe; gini over every value, `features` random ones at each node.

    One job a level for all trees; the driver gets a row for each open node.  rate: the value of a tree for which no row was drawn.
    """
    names = rows.columns[2:]
    features = features or max(1, int(np.sqrt(len(names)) + 0.5))
    grown: list[list[list]] = [[[-1, 0, -1, -1, rate]] for _ in range(trees)]
    open_ = [(t, 0) for t in range(trees)]
    for level in range(depth):
        if not open_:
            break
        place = [np.full(len(tree), -1) for tree in grown]
        for p, (t, node) in enumerate(open_):
            place[t][node] = p
        chosen = np.array([np.sort(np.random.default_rng([seed, t, node]).choice(len(names), features, replace=False)) for t, node in open_])
        h = rows.mapInArrow(_sums(grown, place, chosen), "place long, j long, key long, n long, s long").groupBy("place", "j", "key").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))
        all_ = Window.partitionBy("place", "j")
        upto = all_.orderBy("key")
        h = h.select("place", "j", "key", F.lead("key").over(upto).alias("next"), *(F.sum(c).over(w).alias(a) for c, w, a in (("n", upto, "k"), ("s", upto, "t"), ("n", all_, "n"), ("s", all_, "s"))))
        h = h.selectExpr("*", "t / k AS a", "(s - t) / nullif(n - k, 0) AS b").selectExpr("*", "(k * a * (1 - a) + (n - k) * b * (1 - b)) / n AS gini")
        best = F.expr(f"CASE WHEN k >= {least} AND n - k >= {least} THEN struct(gini, j, key, next, k, t) END")
        split = h.groupBy("place").agg(F.max("n").alias("n"), F.max("s").alias("s"), F.min(best).alias("best")).collect()
        now, open_ = open_, []
        for r in sorted(split, key=lambda r: r["place"]):
            t, node = now[r["place"]]
            tree, value, b = grown[t], r["s"] / r["n"], r["best"]
            tree[node][4] = value
            if b is None or not b["gini"] < value * (1 - value) - 1e-9:
                continue
            tree[node][:4] = int(chosen[r["place"], b["j"]]), _between(b["key"], b["next"], bits), len(tree), len(tree) + 1
            for n, s in ((b["k"], b["t"]), (r["n"] - b["k"], r["s"] - b["t"])):
                if level + 1 < depth and n >= 2 * least and 0 < s < n:
                    open_.append((t, len(tree)))
                tree.append([-1, 0, -1, -1, s / n])
    return [[(f, _greatest(cut, bits) if f >= 0 else 0.0, left, right, value) for f, cut, left, right, value in tree] for tree in grown]


def findings(model: dict, data: np.ndarray, off: np.ndarray) -> tuple[Candidates, np.ndarray]:
    c = Candidates(data, off)
    return c, vote(model["forest"], matrix(c, model)) if len(c.s) else np.zeros(0)


def _scan(model: dict, least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, off = K.text_buffers(batch.column(1))
            for i, j in K.row_chunks(off):
                c, p = findings(model, data[off[i] : off[j]], off[i : j + 1] - off[i])
                hit = np.flatnonzero(p >= least)
                if len(hit):
                    zero = off[i : j + 1][c.row[hit]] - off[i]
                    shown = [c.data[s : s + 4].tobytes().decode() + "***" for s in c.s[hit]]
                    yield pa.RecordBatch.from_arrays(
                        [batch.column(0).take(pa.array(i + c.row[hit])), pa.array(c.s[hit] - zero), pa.array(c.e[hit] - zero), pa.array(shown), pa.array(p[hit])], ["doc_id", "first_byte", "past_byte", "masked", "probability"]
                    )

    return run


def fit(docs: DataFrame, sample_docs: int | None = None, findings: DataFrame | None = None, trees: int = 30, depth: int = 7, seed: int = 3, bits: int = 40) -> dict:
    """Trains on every row of docs; each row of a repeated one counts.

    findings: (doc_id, first_byte, past_byte, verdict), bytes as scan() counts them, verdict 1 for a
    secret and 0 for a false positive; rows with a null don't count.  It trains on all documents with
    findings then.  Of several verdicts on a place the secret counts.
    sample_docs: for trials, so many documents (with findings) at most.
    bits: binary places that tell a feature's values apart; 40 joins only those that differ by rounding.
    The values of one feature in one node meet in one task: at 10^9 candidates and more lower it, to 8 or so.
    """
    text = F.col("text").cast("string").alias("text")
    id_ = F.col("doc_id").cast("long").alias("doc_id")
    texts = docs.select(id_, text).where("text IS NOT NULL")
    hashed = F.xxhash64("doc_id", "text").alias("h")
    if findings is None:
        if sample_docs is not None:
            texts = texts.where(F.col("doc_id").isin(list(chosen_ids(docs, F.lit(0), sample_docs))))
        texts = texts.select(hashed, "text")
    else:
        known = findings.select(id_, F.col("first_byte").cast("long").alias("a"), F.col("past_byte").cast("long").alias("b"), F.col("verdict").cast("int").alias("y")).where("doc_id IS NOT NULL AND a IS NOT NULL AND b IS NOT NULL AND y IN (0, 1)")
        if sample_docs is not None:
            known = known.where(F.col("doc_id").isin(list(chosen_ids(known, F.lit(0), sample_docs))))
        known = known.distinct().groupBy("doc_id").agg(F.collect_list(F.struct("a", "b", "y")).alias("found"))
        texts = texts.join(known, "doc_id").select(hashed, "text", "found")
    model, n, secret = _learned(texts)
    if 0 < secret < n:
        path = write_table(texts.mapInArrow(_describe(model, bits), "seed long, y long, " + ", ".join(f"{x} long" for x in NAMES)), "secret-features")
        model["forest"] = forest(docs.sparkSession.read.parquet(path), (secret + 1) / (n + 2), trees, depth, seed, bits)
        drop_table(docs.sparkSession, path)
    return model


def scan(docs: DataFrame, model: dict, least: float = 0.5) -> DataFrame:
    """(doc_id, first_byte, past_byte, masked, probability) of each finding that is kept.

    Bytes count from the text's start in UTF-8.  Null and empty texts have none; a null
    doc_id is reported as null; repeated rows are reported each.  A model that saw no
    secret, or nothing else, keeps nothing.
    """
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(_scan(model, least), "doc_id long, first_byte long, past_byte long, masked string, probability double")


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return scan(docs, fit(docs))
