"""Benchmark decontamination with a generalised suffix automaton of the test items.

Items and documents are normalised the same way: case folded, words are runs of
letters and digits.  The automaton holds every substring of every item over word
numbers.  A document's words run through it and keep the length of the longest
substring of an item that ends at each word.  A substring is removed if it has
`min_words` words or more, or if it has `least_words` or more and covers
`item_coverage` of an item that it is part of (short items).  The longest such one at
each word counts, be it the match itself or a suffix of it that a shorter item holds
too; those that touch are one span.  A document that has lost `doc_coverage` of its
words or more goes as a whole.

A match of n words is a run of n - 1 word pairs that the items also have, so a
vectorised test of each pair picks the runs the automaton has to read.

The driver builds the automaton once and flattens it to sorted arrays, which are
broadcast; a worker keeps them over its tasks.  Items of more words than one automaton
should hold are split into several: a match lies in one item, so their spans add up.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import kernels as K

_PAIR_BITS = 22


class Automaton:
    """Generalised suffix automaton; each item is entered from the root."""

    def __init__(self, items: list[list[int]]):
        self.next: list[dict[int, int]] = [{}]
        self.link, self.size, self.item = [-1], [0], [1 << 60]
        for words in items:
            last = 0
            for w in words:
                last = self._extend(last, w)
                self.item[last] = min(self.item[last], len(words))
        for s in sorted(range(1, len(self.size)), key=self.size.__getitem__, reverse=True):
            p = self.link[s]
            self.item[p] = min(self.item[p], self.item[s])

    def _new(self, size: int) -> int:
        self.next.append({})
        self.link.append(0)
        self.size.append(size)
        self.item.append(1 << 60)
        return len(self.size) - 1

    def _split(self, p: int, q: int, w: int) -> int:
        """A state for the part of q that is one word longer than p."""
        c = self._new(self.size[p] + 1)
        self.next[c] = dict(self.next[q])
        self.link[c], self.link[q] = self.link[q], c
        while p >= 0 and self.next[p].get(w) == q:
            self.next[p][w] = c
            p = self.link[p]
        return c

    def _extend(self, last: int, w: int) -> int:
        q = self.next[last].get(w)
        if q is not None:
            return q if self.size[q] == self.size[last] + 1 else self._split(last, q, w)
        new = self._new(self.size[last] + 1)
        p = last
        while p >= 0 and w not in self.next[p]:
            self.next[p][w] = new
            p = self.link[p]
        if p >= 0:
            q = self.next[p][w]
            self.link[new] = q if self.size[q] == self.size[p] + 1 else self._split(p, q, w)
        return new

    def run(self, words: list[int]) -> Iterator[tuple[int, int]]:
        """For each word the state and the length of the longest match that ends there."""
        state, n = 0, 0
        for w in words:
            while (t := self.next[state].get(w)) is None and state > 0:
                state = self.link[state]
                n = self.size[state]
            state, n = (0, 0) if t is None else (t, n + 1)
            yield state, n

    def matches(self, words: list[int]) -> list[tuple[int, int, int]]:
        """Maximal matches as (first, past the last, least words of an item that has it)."""
        out, state, n = [], 0, 0
        for i, (s, m) in enumerate(self.run(words)):
            if n and m <= n:
                out.append((i - n, i, self.item[state]))
            state, n = s, m
        if n:
            out.append((len(words) - n, len(words), self.item[state]))
        return out

    def longest(self, limit: list[int]) -> list[int]:
        """For each state the longest whole substring of it or of its suffixes' states that reaches its state's limit, else 0."""
        out = [0] * len(self.size)
        for s in sorted(range(1, len(self.size)), key=self.size.__getitem__):
            out[s] = self.size[s] if self.size[s] >= limit[s] else out[self.link[s]]
        return out


class FlatAutomaton:
    """The automaton of some items as arrays: transitions sorted by state and word, and the states' limits.

    longest is what a state's whole substring, or one of its suffixes' states, gives.
    """

    def __init__(self, items: list[list[int]], min_words: int, least_words: int, item_coverage: float):
        a = Automaton(items)
        limit = [min(min_words, max(least_words, int(np.ceil(item_coverage * n)))) for n in a.item]
        self.longest = np.array(a.longest(limit), np.int32)
        self.limit, self.link, self.size = (np.array(x, np.int32) for x in (limit, a.link, a.size))
        each = np.array([len(n) for n in a.next])
        total = int(each.sum())
        words = np.fromiter((w for n in a.next for w in n), np.int64, total)
        to = np.fromiter((t for n in a.next for t in n.values()), np.int32, total)
        keys = np.repeat(np.arange(len(each), dtype=np.int64), each) << 32 | words
        order = np.argsort(keys)
        self.keys, self.to = keys[order], to[order]

    @property
    def nbytes(self) -> int:
        return sum(x.nbytes for x in (self.keys, self.to, self.link, self.size, self.limit, self.longest))

    def _next(self, state: np.ndarray, word: np.ndarray) -> np.ndarray:
        """The states that the words lead to, -1 without one."""
        key = state.astype(np.int64) << 32 | word
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where((self.keys[at] == key) & (word >= 0), self.to[at], -1)

    def lengths(self, words: np.ndarray, base: np.ndarray, size: np.ndarray) -> np.ndarray:
        """For each word the length of the longest substring to remove that ends there, else 0.

        Runs words[base : base + size] advance together, one word a round.
        """
        out = np.zeros(len(words), np.int32)
        if not len(self.keys) or not len(base):
            return out
        order = np.argsort(-size, kind="stable")
        base, size = base[order], size[order]
        live = len(base) - np.searchsorted(size[::-1], np.arange(size[0]), "right")  # runs that have a word at each round
        state, n = np.zeros(len(base), np.int32), np.zeros(len(base), np.int32)
        for t, k in enumerate(live.tolist()):
            at = base[:k] + t
            w, s, m = words[at], state[:k], n[:k]
            to = self._next(s, w)
            miss = np.flatnonzero((to < 0) & (s > 0) & (w >= 0))
            while len(miss):
                s[miss] = self.link[s[miss]]
                m[miss] = self.size[s[miss]]
                to[miss] = self._next(s[miss], w[miss])
                miss = miss[(to[miss] < 0) & (s[miss] > 0)]
            m[:] = np.where(to < 0, 0, m + 1)
            s[:] = np.maximum(to, 0)
            out[at] = np.where(m >= self.limit[s], m, np.where(s > 0, self.longest[self.link[s]], 0))
        return out


class Leaks:
    """The automata with the tables that number words and test word pairs."""

    def __init__(self, texts: list[str | None], min_words: int, least_words: int, item_coverage: float, group_words: int = 400_000, most_bytes: int = 256 << 20):
        data, off = K.text_buffers(pa.array(texts, pa.string()))
        low = K.fold_case(data)
        starts, ends, ptr = K.word_bounds(low, off)
        h = K.run_hashes(low, starts, ends)
        self.vocabulary = np.unique(h)
        number = np.searchsorted(self.vocabulary, h)
        self.automata: list[FlatAutomaton] = []
        words, used, shortest = np.diff(ptr), self.vocabulary.nbytes, min_words
        for i, j in K.row_chunks(ptr, group_words):
            items = [number[a:b].tolist() for a, b in zip(ptr[i:j].tolist(), ptr[i + 1 : j + 1].tolist()) if b > a]
            if not items:
                continue
            self.automata.append(FlatAutomaton(items, min_words, least_words, item_coverage))
            used += self.automata[-1].nbytes
            if used > most_bytes:
                raise ValueError(f"the items' automata pass {most_bytes} bytes; decontaminate in several passes over parts of the items")
        some = words[words > 0]
        if len(some):
            shortest = min(shortest, max(least_words, int(np.ceil(item_coverage * some.min()))))
        self.shortest = shortest
        self.pairs = np.zeros(1 << _PAIR_BITS, bool)
        if len(h) > 1:
            g = self._slots(h)
            inside = np.ones(len(g), bool)
            border = ptr[1:-1]
            inside[border[(border > 0) & (border < len(h))] - 1] = False
            self.pairs[g[inside]] = True

    @staticmethod
    def _slots(h: np.ndarray) -> np.ndarray:
        g = h[:-1] * np.uint64(0x9E3779B97F4A7C15)
        g += h[1:]
        g *= np.uint64(0xD6E8FEB86659FD93)
        return (g >> np.uint64(64 - _PAIR_BITS)).astype(np.int64)

    def find(self, data: np.ndarray, off: np.ndarray) -> tuple[dict[int, list[tuple[int, int, int, int]]], np.ndarray]:
        """Row -> merged spans (first word, past the last, first byte, past the last), and words per row."""
        low = K.fold_case(data)
        starts, ends, ptr = K.word_bounds(low, off)
        words = np.diff(ptr)
        if not self.automata or len(starts) < max(2, self.shortest) and self.shortest > 1:
            return {}, words
        h = K.run_hashes(low, starts, ends)
        if self.shortest > 1:
            on = np.zeros(len(h) + 1, bool)
            on[1:-1] = self.pairs[self._slots(h)]
            on[ptr] = False  # a pair doesn't cross rows
            flips = np.flatnonzero(on[1:] != on[:-1])
            a, b = flips[0::2], flips[1::2] + 1  # words of the run
        else:
            a, b = ptr[:-1], ptr[1:]
        keep = b - a >= max(1, self.shortest)
        a, size = a[keep], (b - a)[keep]
        end = np.cumsum(size)
        place = np.repeat(a - (end - size), size) + np.arange(end[-1] if len(end) else 0)  # words of all runs
        at = np.searchsorted(self.vocabulary, h[place])
        at[at == len(self.vocabulary)] = 0
        number = np.where(self.vocabulary[at] == h[place], at, -1)
        longest = np.zeros(len(number), np.int32)
        for automaton in self.automata:
            np.maximum(longest, automaton.lengths(number, end - size, size), out=longest)
        hit = np.flatnonzero(longest)
        row = np.searchsorted(ptr, place[hit], "right") - 1
        found: dict[int, list] = {}
        for r, e, n in zip(row.tolist(), (place[hit] + 1 - ptr[row]).tolist(), longest[hit].tolist()):
            spans = found.setdefault(r, [])
            s = e - n
            while spans and s <= spans[-1][1]:
                s = min(s, spans.pop()[0])
            spans.append([s, e])
        for r, spans in found.items():
            base, zero = int(ptr[r]), int(off[r])
            found[r] = [(s, e, int(starts[base + s]) - zero, int(ends[base + e - 1]) - zero) for s, e in spans]
        return found, words


def item_texts(benchmark: DataFrame, most_bytes: int = 64 << 20) -> list[str]:
    """The distinct test items; they are checked to fit the driver."""
    texts = benchmark.select(F.col("text").cast("string").alias("text")).where("text IS NOT NULL").distinct()
    size = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    if size > most_bytes:
        raise ValueError(f"benchmark items have {size} bytes, more than {most_bytes}; decontaminate in several passes over parts of them")
    return sorted(r[0] for r in texts.collect())


def _cut(raw: bytes, spans: list[tuple[int, int, int, int]]) -> bytes:
    out, at = [], 0
    for *_, s, e in spans:
        out.append(raw[at:s])
        at = e
    return b"".join([*out, raw[at:]])


def _scan(spark: SparkSession, texts: list[str], id_at: int | None, text_at: int, count_at: int | None, limits: tuple, doc_coverage: float, report: bool):
    built = spark.sparkContext.broadcast(Leaks(texts, *limits))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        leaks = built.value
        for batch in batches:
            data, off = K.text_buffers(batch.column(text_at))
            rows, cleaned, facts = [], [], []
            for i, j in K.row_chunks(off):
                found, words = leaks.find(data[off[i] : off[j]], off[i : j + 1] - off[i])
                for row, spans in sorted(found.items()):
                    gone = sum(e - s for s, e, *_ in spans)
                    raw = data[off[i + row] : off[i + row + 1]].tobytes()
                    rows.append(i + row)
                    cleaned.append(_cut(raw, spans).decode("utf-8", "replace"))
                    facts.append((int(words[row]), gone, gone >= doc_coverage * words[row], spans))
            if report:
                if rows:
                    yield pa.RecordBatch.from_arrays(
                        [
                            batch.column(id_at).take(pa.array(rows)),
                            pa.array([f[0] for f in facts], pa.int64()),
                            pa.array([f[1] for f in facts], pa.int64()),
                            pa.array([[{"first_word": s, "past_word": e, "first_byte": a, "past_byte": b} for s, e, a, b in f[3]] for f in facts], pa.list_(pa.struct([(n, pa.int64()) for n in ("first_word", "past_word", "first_byte", "past_byte")]))),
                            pa.array([bool(f[2]) for f in facts]),
                            pa.array([None if f[2] else c for f, c in zip(facts, cleaned)], pa.string()),
                        ],
                        ["doc_id", "n_words", "removed_words", "spans", "dropped", "clean_text"],
                    )
                continue
            if rows:
                mask = np.zeros(batch.num_rows, bool)
                mask[rows] = True
                columns = list(batch.columns)
                columns[text_at] = _replaced(columns[text_at], mask, pa.array(cleaned, columns[text_at].type))
                if count_at is not None:
                    columns[count_at] = _replaced(columns[count_at], mask, pa.array([len(c) for c in cleaned]).cast(columns[count_at].type))
                keep = np.ones(batch.num_rows, bool)
                keep[[r for r, f in zip(rows, facts) if f[2]]] = False
                batch = pa.RecordBatch.from_arrays(columns, schema=batch.schema).filter(pa.array(keep))
            yield batch

    return run


def _replaced(column: pa.Array, mask: np.ndarray, values: pa.Array) -> pa.Array:
    import pyarrow.compute as pc

    return pc.replace_with_mask(column, pa.array(mask), values)


SPANS = "array<struct<first_word: bigint, past_word: bigint, first_byte: bigint, past_byte: bigint>>"


def leaks(docs: DataFrame, benchmark: DataFrame, min_words: int = 10, least_words: int = 5, item_coverage: float = 0.8, doc_coverage: float = 0.8) -> DataFrame:
    """One row per document with a leak: doc_id, n_words, removed_words, spans, dropped, clean_text.

    Spans are maximal and don't overlap; bytes count from the text's start in UTF-8.
    clean_text is null where the whole document is dropped.  Null and empty texts have
    no leak; a null doc_id is reported as null; repeated rows are reported each.
    Without items, or with null or empty ones only, nothing is a leak.
    """
    texts = item_texts(benchmark)
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(
        _scan(docs.sparkSession, texts, 0, 1, None, (min_words, least_words, item_coverage), doc_coverage, True),
        f"doc_id long, n_words long, removed_words long, spans {SPANS}, dropped boolean, clean_text string",
    )


def remove_leaks(docs: DataFrame, benchmark: DataFrame, min_words: int = 10, least_words: int = 5, item_coverage: float = 0.8, doc_coverage: float = 0.8) -> DataFrame:
    """docs with the leaks cut from text (and n_chars set anew), without the documents that are mostly leak.

    All other columns and rows are as they were, nulls included.
    """
    names = docs.columns
    texts = item_texts(benchmark)
    return docs.mapInArrow(
        _scan(docs.sparkSession, texts, None, names.index("text"), names.index("n_chars") if "n_chars" in names else None, (min_words, least_words, item_coverage), doc_coverage, False), docs.schema
    )


def query(spark, sf_dir: str) -> DataFrame:
    return leaks(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
