"""Substring dedup: passages of `threshold` words or more that recur in another document.

1. Anchors.  Of each `threshold - GRAM + 1` neighbouring GRAM-word hashes the least is
   an anchor, so every passage of `threshold` words holds one, the same in each copy.
2. Anchors that two documents share are kept; around each, the words that any
   passage of `threshold` words through it can reach form a window.
3. Windows go to shards by anchor.  Equal windows are one string of the index.  A
   shard's FM-index is the Burrows-Wheeler transform of its distinct windows in a
   wavelet matrix, with the document of each row.  The windows that only one document
   has are streamed through it: backward search extends a match to the left while
   another document has it; where that fails, the match is cut on the right, by
   backward searches again, and goes on.  This walks through the matching statistics'
   maximal matches; those of `threshold` words or more are reported.
4. A document's reported intervals are merged.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernels as K
from .shared import written

GRAM = 8
_PLACE = 24


# ---------------------------------------------------------------- anchors and windows
def _words(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    low = K.fold_case(data)
    starts, ends, ptr = K.word_bounds(low, off)
    return K.run_hashes(low, starts, ends), ptr


def anchors(hashes: np.ndarray, ptr: np.ndarray, threshold: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions (over all rows' words) of the anchors, and their hashes."""
    if len(hashes) < threshold:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    g = K.gram_hashes(hashes, GRAM)
    ranked = (g >> np.uint64(_PLACE) << np.uint64(_PLACE)) | (np.arange(len(g), dtype=np.uint64) & np.uint64((1 << _PLACE) - 1))
    least = K.sliding_min(ranked, threshold - GRAM + 1)
    inside = np.zeros(len(least) + 1, np.int32)
    long = np.flatnonzero(np.diff(ptr) >= threshold)
    np.add.at(inside, ptr[long], 1)
    np.add.at(inside, ptr[long + 1] - threshold + 1, -1)
    first = np.flatnonzero(np.cumsum(inside[:-1]) > 0)  # windows within one row
    base = first >> _PLACE << _PLACE
    at = (least[first] & np.uint64((1 << _PLACE) - 1)).astype(np.int64) + base
    at[at < first] += 1 << _PLACE
    at = np.unique(at)
    return at, g[at]


def _anchor_rows(threshold: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            data, off = K.text_buffers(batch.column(1))
            for i, j in K.row_chunks(off):
                h, ptr = _words(data[off[i] : off[j]], off[i : j + 1] - off[i])
                at, g = anchors(h, ptr, threshold)
                row = np.searchsorted(ptr, at, "right") - 1
                yield pa.RecordBatch.from_arrays([pa.array(g.view(np.int64)), pa.array(ids[i + row]), pa.array((at - ptr[row]).astype(np.int32))], ["anchor", "doc_id", "place"])

    return run


def _window_rows(threshold: int):
    """(doc_id, text, places, anchors) -> one row per anchor with the words around it."""
    left, right = threshold - GRAM, threshold

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            data, off = K.text_buffers(batch.column(1))
            marks = batch.column(2)
            cut = marks.offsets.to_numpy() - marks.offsets[0].as_py()
            fields = marks.flatten()
            place, anchor = (fields.field(k).to_numpy(zero_copy_only=False) for k in (0, 1))
            for i, j in K.row_chunks(off):
                h, ptr = _words(data[off[i] : off[j]], off[i : j + 1] - off[i])
                a, b = cut[i], cut[j]
                row = np.repeat(np.arange(j - i), np.diff(cut[i : j + 1]))
                mid = ptr[row] + place[a:b]
                start, stop = np.maximum(ptr[row], mid - left), np.minimum(ptr[row + 1], mid + right)
                size = stop - start
                end = np.cumsum(size)
                word = (h >> np.uint64(32)).astype(np.uint32)
                flat = word[np.repeat(start - (end - size), size) + np.arange(end[-1] if len(end) else 0)]
                if len(flat) >= 1 << 29:
                    raise ValueError("a batch's windows pass 2 GB; lower spark.sql.execution.arrow.maxRecordsPerBatch")
                raw = pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(np.r_[0, end * 4].astype(np.int32).tobytes()), pa.py_buffer(flat.tobytes())])
                yield pa.RecordBatch.from_arrays([pa.array(anchor[a:b]), pa.array(ids[i + row]), pa.array((start - ptr[row]).astype(np.int32)), pa.array((mid - start).astype(np.int32)), raw], ["anchor", "doc_id", "start", "at", "words"])

    return run


# ---------------------------------------------------------------- FM-index
def suffix_order(text: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes sorted by their first `depth` (or more) symbols, by prefix doubling."""
    n = len(text)
    rank = np.unique(text, return_inverse=True)[1].astype(np.int64)
    order = np.argsort(rank, kind="stable")
    step = 1
    while step < depth:
        key = rank * (n + 1)
        key[: n - step] += rank[step:] + 1
        order = np.argsort(key)
        sorted_key = key[order]
        fresh = np.r_[False, sorted_key[1:] != sorted_key[:-1]]
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(fresh)
        if rank[order[-1]] == n - 1:
            break
        step *= 2
    return order


class FMIndex:
    """Symbols 0 .. size - 1 in a wavelet matrix of the transform; vectorised backward steps."""

    def __init__(self, text: np.ndarray, owner: np.ndarray, depth: int):
        order = suffix_order(text, depth)
        bwt = text[order - 1]
        self.n = len(text)
        self.first = np.r_[0, np.cumsum(np.bincount(text))]
        self.bits = max(1, int(text.max()).bit_length())
        self.words, self.counts, self.zeros = [], [], []
        cur = bwt.astype(np.uint32)
        for level in range(self.bits - 1, -1, -1):
            bit = (cur >> np.uint32(level) & np.uint32(1)).astype(bool)
            packed = np.packbits(bit, bitorder="little")
            packed = np.pad(packed, (0, 8 - len(packed) % 8)).view(np.uint64)
            self.words.append(packed)
            self.counts.append(np.r_[0, np.cumsum(np.bitwise_count(packed), dtype=np.int64)][:-1].astype(np.int32))
            self.zeros.append(int(self.n - bit.sum()))
            cur = np.concatenate([cur[~bit], cur[bit]])
        symbols = np.arange(len(self.first) - 1)
        self.base = self.first[:-1] - self.rank(symbols, np.zeros(len(symbols), np.int64))
        own = owner[order]
        change = np.flatnonzero(own[1:] != own[:-1]) + 1
        after = np.r_[change, self.n + 1]
        self.other = after[np.searchsorted(change, np.arange(self.n), "right")]  # next row of another document
        many = np.flatnonzero(own == -1)  # a string of several documents counts as another one at once
        self.other[many] = many
        nxt = np.minimum.accumulate(np.where(own == -1, np.arange(self.n), self.n + 1)[::-1])[::-1]
        self.other = np.minimum(self.other, nxt)

    def rank(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        """Place, in the last plane's order, of the first i rows' symbols; two calls' difference counts them."""
        for p in range(self.bits):
            w = i >> 6
            ones = self.counts[p][w] + np.bitwise_count(self.words[p][w] & ((np.uint64(1) << (i & 63).astype(np.uint64)) - np.uint64(1)))
            bit = (symbol >> (self.bits - 1 - p)) & 1
            i = np.where(bit == 1, self.zeros[p] + ones, i - ones)
        return i

    def step(self, symbol: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows of the pattern with symbol put before it."""
        both = self.rank(np.concatenate([symbol, symbol]), np.concatenate([lo, hi]))
        base = self.base[symbol]
        return base + both[: len(symbol)], base + both[len(symbol) :]

    def shared(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Whether the rows lo .. hi - 1 belong to two documents or more."""
        ok = lo < hi
        return ok & (self.other[np.where(ok, lo, 0)] < hi)


def long_matches(index: FMIndex, text: np.ndarray, base: np.ndarray, size: np.ndarray, threshold: int) -> tuple[np.ndarray, np.ndarray]:
    """For each query text[base : base + size]: first start and last end of its maximal matches
    of `threshold` symbols or more that two documents have (start -1 without one).

    All queries advance together, one backward step a round.
    """
    m = len(base)
    best_s, best_e = np.full(m, -1), np.full(m, -1)
    lane = np.flatnonzero(size >= threshold)
    st = {k: np.zeros(len(lane), np.int64) for k in ("lo", "f", "good", "gl", "gh", "bad", "m", "probe", "gap")}
    st |= {"lane": lane, "e": size[lane].astype(np.int64), "s": size[lane].astype(np.int64), "hi": np.full(len(lane), index.n, np.int64)}
    while len(st["lane"]):
        pos = st["s"] - 1
        lo, hi = index.step(text[base[st["lane"]] + pos], st["lo"], st["hi"])
        ok = index.shared(lo, hi)
        probe = st["probe"] == 1
        done = np.zeros(len(ok), bool)
        st["s"] = np.where(ok, pos, st["s"])
        st["lo"], st["hi"] = np.where(ok, lo, st["lo"]), np.where(ok, hi, st["hi"])
        # main: a match ends on the left where it fails or at the window's border
        over = ~probe & (~ok | (pos == 0))
        hit = np.flatnonzero(over & (st["e"] - st["s"] >= threshold))
        who = st["lane"][hit]
        best_s[who] = st["s"][hit]
        best_e[who] = np.maximum(best_e[who], st["e"][hit])
        done |= over & ok
        fall = over & ~ok
        # probe: [f, m) recurs or doesn't
        yes, no = probe & ok & (pos == st["f"]), probe & ~ok
        st["f"] = np.where(fall, pos, st["f"])
        st["good"] = np.where(fall, pos, np.where(yes, st["m"], st["good"]))
        st["bad"] = np.where(fall, st["e"], np.where(no, st["m"], st["bad"]))
        st["gl"] = np.where(fall, 0, np.where(yes, st["lo"], st["gl"]))
        st["gh"] = np.where(fall, index.n, np.where(yes, st["hi"], st["gh"]))
        turn = fall | yes | no
        done |= turn & (st["bad"] <= threshold)  # what is left can't be long enough
        settled = turn & (st["bad"] - st["good"] == 1)
        back = settled & ~done
        st["e"] = np.where(back, st["good"], st["e"])
        st["s"] = np.where(back, st["f"], st["s"])
        st["lo"], st["hi"] = np.where(back, st["gl"], st["lo"]), np.where(back, st["gh"], st["hi"])
        st["probe"] = np.where(back, 0, st["probe"])
        done |= back & ((st["e"] < threshold) | (st["s"] == 0))
        again = turn & ~settled & ~done
        # most cuts are short: probe near the old end first, in doubling steps, then by halves
        st["gap"] = np.where(fall, 1, np.where(no, 2 * st["gap"], st["gap"]))
        middle = np.maximum((st["good"] + st["bad"]) // 2, st["bad"] - st["gap"])
        middle = np.where(st["good"] < threshold, np.maximum(np.minimum(threshold, st["bad"] - 1), st["f"] + 1), middle)
        st["m"] = np.where(again, middle, st["m"])
        st["s"] = np.where(again, middle, st["s"])
        st["lo"], st["hi"] = np.where(again, 0, st["lo"]), np.where(again, index.n, st["hi"])
        st["probe"] = np.where(again, 1, st["probe"])
        # a window that just settled on [0, e) has been recorded only if it is long enough
        edge = np.flatnonzero(back & (st["s"] == 0) & (st["e"] >= threshold))
        who = st["lane"][edge]
        best_s[who] = 0
        best_e[who] = np.maximum(best_e[who], st["e"][edge])
        if done.any():
            st = {k: v[~done] for k, v in st.items()}
    return best_s, best_e


def reach(text: np.ndarray, owner: np.ndarray, base: np.ndarray, size: np.ndarray, at: np.ndarray, gram: int = 16) -> tuple[np.ndarray, np.ndarray]:
    """How far a match through the anchor at `at` may go in each window, (from, to).

    A run of `gram` symbols that one document alone has lies in no match: one that begins
    at the anchor or later bounds the end, one that ends with it or before the start.
    """
    last = len(text) - gram + 1
    if last < 1:
        return np.zeros(len(base), np.int64), size
    who = np.unique(owner, return_inverse=True)[1].astype(np.int32)
    several = np.int32(-2 if owner.min() != -1 else 0)  # the number of "several documents"
    bits = max(10, (2 * last - 1).bit_length())
    # two runs in one slot look like a run that is shared, which only bounds less
    low, top = np.full(1 << bits, np.iinfo(np.int32).max, np.int32), np.full(1 << bits, -1, np.int32)

    def slots(a: int) -> np.ndarray:
        part = text[a : min(a + (1 << 20), last) + gram - 1]
        return (K.gram_hashes(K.mix(part.astype(np.uint64) + np.uint64(1)), gram) >> np.uint64(64 - bits)).astype(np.int64)

    for a in range(0, last, 1 << 20):
        k = slots(a)
        np.minimum.at(low, k, who[a : a + len(k)])
        np.maximum.at(top, k, who[a : a + len(k)])
    alone = []
    for a in range(0, last, 1 << 20):
        k = slots(a)
        ends = np.cumsum(text[a : a + len(k) + gram] == 0, dtype=np.int32)
        ends = np.r_[np.int32(0), ends]
        within = ends[gram : gram + len(k)] == ends[: len(k)]
        alone.append(a + np.flatnonzero((low[k] == top[k]) & (low[k] != several) & within))
    alone = np.concatenate(alone)
    if not len(alone):
        return np.zeros(len(base), np.int64), size
    after = np.searchsorted(alone, base + at)
    stop = np.where(after < len(alone), alone[np.minimum(after, len(alone) - 1)] + gram - 1 - base, size)
    before = np.searchsorted(alone, base + at + GRAM - gram, "right") - 1
    first = np.where(before >= 0, alone[np.maximum(before, 0)] + 1 - base, 0)
    return np.maximum(first, 0), np.minimum(stop, size)


def shard_intervals(anchor: np.ndarray, doc: np.ndarray, start: np.ndarray, place: np.ndarray, words: list[np.ndarray] | tuple, threshold: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc, from, to) of one shard's windows; place is the anchor's in the window, words is (flat, offsets)."""
    flat, off = words
    size = np.diff(off)
    none = np.zeros(0, np.int64)
    if not len(size):
        return none, none, none
    # equal windows of an anchor
    total = np.r_[np.uint64(0), np.cumsum(K.mix(flat.astype(np.uint64) + np.uint64(1)) * _ladder(size))]
    digest = K.mix(total[off[1:]] - total[off[:-1]] + anchor.view(np.uint64) * np.uint64(3) + size.astype(np.uint64) + place.astype(np.uint64) * np.uint64(1009))
    del total
    _, head, group = np.unique(digest, return_index=True, return_inverse=True)
    low = np.full(len(head), np.iinfo(np.int64).max)
    top = np.full(len(head), np.iinfo(np.int64).min)
    np.minimum.at(low, group, doc)
    np.maximum.at(top, group, doc)
    many = low != top
    whole = many[group] & (size >= threshold)
    out = [(doc[whole], start[whole], start[whole] + size[whole])]
    # an anchor whose windows are all equal has nothing to search for
    anchors_of = anchor[head]
    kinds, inverse, count = np.unique(anchors_of, return_inverse=True, return_counts=True)
    listed = np.flatnonzero(count[inverse] > 1)
    single = np.flatnonzero((count[inverse] > 1) & ~many)
    if len(single):
        n = size[head[listed]]
        end = np.cumsum(n + 1)
        text = np.zeros(end[-1], np.uint32)
        inner = np.repeat(off[:-1][head[listed]] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        spot = np.repeat(end - n - 1 - (np.cumsum(n) - n), n) + np.arange(n.sum())
        symbols, dense = np.unique(flat[inner], return_inverse=True)
        text[spot] = dense + 1
        owner = np.repeat(np.where(many[listed], -1, low[listed]), n + 1)
        text = text.astype(np.int64)
        del inner, spot, dense, symbols
        at = np.searchsorted(listed, single)
        left, right = reach(text, owner, (end - n - 1)[at], n[at], place[head[single]])
        open_ = right - left >= threshold
        at, left, right = at[open_], left[open_], right[open_]
        index = FMIndex(text, owner, 2 * threshold + GRAM) if len(at) else None
        del owner
        for a in range(0, len(at), 1 << 15):
            q, zero = at[a : a + (1 << 15)], left[a : a + (1 << 15)]
            s, e = long_matches(index, text, (end - n - 1)[q] + zero, right[a : a + (1 << 15)] - zero, threshold)
            hit = s >= 0
            s, e = s + zero, e + zero
            w = head[listed[q[hit]]]
            members = np.flatnonzero(np.isin(group, group[w])) if len(w) else none
            if len(members):  # a document may hold the same window at several places
                of = {int(g): k for k, g in enumerate(group[w])}
                k = np.array([of[int(g)] for g in group[members]])
                out.append((doc[members], start[members] + s[hit][k], start[members] + e[hit][k]))
    return tuple(np.concatenate([x[k] for x in out]).astype(np.int64) for k in range(3))


def _ladder(size: np.ndarray) -> np.ndarray:
    """1, M, M^2 .. within each window."""
    most = int(size.max()) if len(size) else 0
    power = np.full(max(most, 1), 0x9E3779B97F4A7C15, np.uint64)
    power[0] = 1
    power = np.multiply.accumulate(power)
    end = np.cumsum(size)
    return power[np.arange(end[-1]) - np.repeat(end - size, size)]


def _search(threshold: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        anchor, doc, start, place, flat, size = [], [], [], [], [], []
        for batch in batches:
            for to, k in ((anchor, 0), (doc, 1), (start, 2), (place, 3)):
                to.append(batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64))
            data, off = K.text_buffers(batch.column(4))
            flat.append(data.view(np.uint32).copy())
            size.append(np.diff(off) // 4)
        if anchor:
            off = np.r_[0, np.cumsum(np.concatenate(size))]
            d, s, e = shard_intervals(np.concatenate(anchor), np.concatenate(doc), np.concatenate(start), np.concatenate(place), (np.concatenate(flat), off), threshold)
            yield pa.RecordBatch.from_arrays([pa.array(d), pa.array(s), pa.array(e)], ["doc_id", "s", "e"])

    return run


def repeated_spans(docs: DataFrame, threshold: int = 50) -> DataFrame:
    """(doc_id, first_word, past_word, n_words): words of a document that lie in a passage of
    `threshold` words or more which another document has too; spans of a document don't touch.

    Words are runs of letters and digits, case folded, counted from 0.  Texts that are
    null or shorter than the threshold have no span; rows of null id are left out; rows
    that repeat an id are one document, so they are no repetition.  Repetition within
    one document alone isn't reported.  An empty table gives no rows.
    """
    if threshold < 2 * GRAM:
        raise ValueError(f"threshold must be {2 * GRAM} at least")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where("doc_id IS NOT NULL")
    found = rows.mapInArrow(_anchor_rows(threshold), "anchor long, doc_id long, place int")
    both = Window.partitionBy("anchor")
    shared = found.select("*", F.min("doc_id").over(both).alias("a"), F.max("doc_id").over(both).alias("b")).where("a < b")
    marks = written(shared.groupBy("doc_id").agg(F.collect_list(F.struct("place", "anchor")).alias("marks")), "substring-anchors")
    windows = rows.join(marks, "doc_id").select("doc_id", "text", "marks").mapInArrow(_window_rows(threshold), "anchor long, doc_id long, start int, at int, words binary")
    spans = windows.repartition("anchor").mapInArrow(_search(threshold), "doc_id long, s long, e long")
    order = Window.partitionBy("doc_id").orderBy("s", "e")
    island = spans.withColumn("new", (F.col("s") > F.coalesce(F.max("e").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(-1))).cast("int"))
    island = island.withColumn("island", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    merged = island.groupBy("doc_id", "island").agg(F.min("s").alias("first_word"), F.max("e").alias("past_word"))
    return merged.select("doc_id", "first_word", "past_word", (F.col("past_word") - F.col("first_word")).alias("n_words"))


def query(spark, sf_dir: str) -> DataFrame:
    return repeated_spans(spark.read.parquet(f"{sf_dir}/documents.parquet"))
