"""SimHash near-duplicates by one-wildcard segment variants.

A signature has 128 bits.  It is cut into `segments` pieces; two signatures that
differ in at most 2 * segments - 1 bits have a piece that differs in one bit at
most, so both own the same variant of that piece with one bit struck out.  The
variants are the keys of an equality join; every pair that meets is verified on
the whole signatures.  Pairs up to 2 * segments - 1 bits are found for certain;
`max_bits` may lie a little higher, where the chance of meeting is still high.

Features are a document's distinct words (case folded); words of under four bytes
weigh a quarter.  Equal signatures are collapsed before variants are made, so
thousands of exact copies cost one signature.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .shared import components, written

BITS = 128


def _spread_table() -> np.ndarray:
    """Each byte's eight bits as +1 / -1."""
    return (np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1).astype(np.float32) * 2 - 1)


def signatures(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """(rows, 2) uint64 signatures; a row without words gets zeros."""
    low = K.fold_case(data)
    starts, ends, ptr = K.word_bounds(low, offsets)
    rows = len(offsets) - 1
    out = np.zeros((rows, 2), np.uint64)
    if not len(starts):
        return out
    h = K.run_hashes(low, starts, ends)
    weight = np.where(ends - starts >= 4, np.float32(1), np.float32(0.25))
    row = np.repeat(np.arange(rows), np.diff(ptr))
    order = np.lexsort((h, row))
    hs, rs = h[order], row[order]
    first = np.r_[True, (hs[1:] != hs[:-1]) | (rs[1:] != rs[:-1])]
    hs, rs, ws = hs[first], rs[first], weight[order][first]
    table = _spread_table()
    for a in range(0, len(hs), 1 << 14):  # rows may cross the border; the sums are added up
        b = min(len(hs), a + (1 << 14))
        part = np.stack([hs[a:b], K.mix(hs[a:b] + np.uint64(0x51ED))], axis=1).view(np.uint8).reshape(b - a, 16)
        spread = table[part].reshape(b - a, BITS) * ws[a:b, None]
        at = np.flatnonzero(np.r_[True, rs[a + 1 : b] != rs[a : b - 1]])
        sums = np.add.reduceat(spread, at, axis=0)
        if a == 0:
            total = np.zeros((rows, BITS), np.float32)
        total[rs[a:b][at]] += sums
    packed = np.packbits(total > 0, axis=1)
    out[:] = packed.view(np.uint64).reshape(rows, 2)
    out[np.diff(ptr) == 0] = 0
    return out


def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        data, off = K.text_buffers(batch.column(1))
        parts = [signatures(data[off[i] : off[j]], off[i : j + 1] - off[i]) for i, j in K.row_chunks(off, 2 << 20)]
        sig = (np.concatenate(parts) if parts else np.zeros((0, 2), np.uint64)).view(np.int64)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sig[:, 0]), pa.array(sig[:, 1])], ["doc_id", "hi", "lo"])


def segment_bounds(segments: int) -> np.ndarray:
    return np.linspace(0, BITS, segments + 1).round().astype(int)


def variant_keys(sig: np.ndarray, segments: int) -> np.ndarray:
    """(rows, 128) keys: for each bit, its segment with that bit struck out, and the bit's number."""
    cuts = segment_bounds(segments)
    out = np.empty((len(sig), BITS), np.int64)
    big = [sig[:, 0].astype(np.uint64), sig[:, 1].astype(np.uint64)]
    for a, b in zip(cuts[:-1], cuts[1:]):
        low, shift = divmod(int(a), 64)
        piece = big[low] >> np.uint64(shift)
        if b > 64 > a:
            piece = piece | (big[1] << np.uint64(64 - a))
        piece &= np.uint64((1 << int(b - a)) - 1)
        for bit in range(a, b):
            cleared = piece & np.uint64(~(1 << int(bit - a)) & 0xFFFFFFFFFFFFFFFF)
            out[:, bit] = ((cleared << np.uint64(7)) | np.uint64(bit)).view(np.int64)
    return out


def _variants(segments: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sig = np.stack([batch.column(c).to_numpy(zero_copy_only=False).view(np.uint64) for c in (0, 1)], axis=1)
            for a in range(0, len(sig), 512):
                s = sig[a : a + 512]
                both = np.repeat(s, BITS, axis=0).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(variant_keys(s, segments).ravel()), pa.array(both[:, 0].copy()), pa.array(both[:, 1].copy())], ["key", "hi", "lo"])

    return run


def forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Star edges (node, least id of its component) that keep the components of the edges (u, v)."""
    nodes, flat = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = flat[: len(u)], flat[len(u) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[a], label[b])
        before = label.copy()
        np.minimum.at(label, label[a], low)
        np.minimum.at(label, label[b], low)
        label = label[label]
        while not np.array_equal(label, label[label]):
            label = label[label]
        if np.array_equal(before, label):
            break
    away = label != np.arange(len(nodes))
    return nodes[away], nodes[label[away]]


def bucket_edges(key: np.ndarray, head: np.ndarray, hi: np.ndarray, lo: np.ndarray, max_bits: int, hold: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
    """Verified pairs among rows of equal key, thinned to a forest; memory stays at the input's size."""
    order = np.argsort(key, kind="stable")
    key, head, hi, lo = key[order], head[order], hi[order], lo[order]
    us, vs, held = [], [], 0
    at, step = np.flatnonzero(key[1:] == key[:-1]) if len(key) else np.zeros(0, np.int64), 1
    while len(at):
        for c in range(0, len(at), hold):
            i = at[c : c + hold]
            j = i + step
            bits = np.bitwise_count(hi[i] ^ hi[j]).astype(np.int16) + np.bitwise_count(lo[i] ^ lo[j])
            ok = (bits <= max_bits) & (head[i] != head[j])
            us.append(head[i[ok]])
            vs.append(head[j[ok]])
            held += int(ok.sum())
            if held > hold:
                u, v = forest(np.concatenate(us), np.concatenate(vs))
                us, vs, held = [u], [v], 0
        step += 1
        at = at[at + step < len(key)]
        at = at[key[at] == key[at + step]]
    if not us:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return forest(np.concatenate(us), np.concatenate(vs))


def _edges_of(key: np.ndarray, hi: np.ndarray, lo: np.ndarray, max_bits: int) -> pa.RecordBatch:
    order = np.lexsort((lo, hi))
    fresh = np.r_[False, (hi[order][1:] != hi[order][:-1]) | (lo[order][1:] != lo[order][:-1])]
    number = np.empty(len(key), np.int64)
    number[order] = np.cumsum(fresh)
    first = order[np.r_[0, np.flatnonzero(fresh)]]
    u, v = bucket_edges(key, number, hi.view(np.uint64), lo.view(np.uint64), max_bits)
    return pa.RecordBatch.from_arrays([pa.array(x) for x in (hi[first[u]], lo[first[u]], hi[first[v]], lo[first[v]])], ["hi", "lo", "hi2", "lo2"])


def _match(max_bits: int):
    """Signatures stand for themselves in the shuffle; edges come out as pairs of signatures."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [tuple(b.column(k).to_numpy(zero_copy_only=False) for k in range(3)) for b in batches if b.num_rows]
        if held:
            yield _edges_of(*(np.concatenate(x) for x in zip(*held)), max_bits)

    return run


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", segments: int = 7, max_bits: int = 18) -> DataFrame:
    """(doc_id, kept_id): one row for each document that a group's kept document makes redundant.

    A group is a connected component of pairs at most `max_bits` apart; its least
    doc_id is kept.  Documents that stay have no row.  Null or empty texts, and
    texts without a letter or digit, have the zero signature: they form one group.
    Rows of null id are in no pair.  Rows that repeat an id are one document and
    stay or go together.  An empty table gives no rows.
    """
    ids = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("doc_id IS NOT NULL")
    sigs = written(ids.mapInArrow(_sign, "doc_id long, hi long, lo long"), "simhash-signatures")
    heads = sigs.groupBy("hi", "lo").agg(F.min("doc_id").alias("head"))
    met = heads.select("hi", "lo").mapInArrow(_variants(segments), "key long, hi long, lo long").repartition("key").mapInArrow(_match(max_bits), "hi long, lo long, hi2 long, lo2 long").distinct()
    other = heads.select(F.col("hi").alias("hi2"), F.col("lo").alias("lo2"), F.col("head").alias("v"))
    edges = met.join(heads, ["hi", "lo"]).select(F.col("head").alias("u"), "hi2", "lo2").join(other, ["hi2", "lo2"]).select("u", "v")
    roots = components(edges, "simhash-groups")
    member = sigs.join(heads, ["hi", "lo"]).select("doc_id", "head")
    return (
        member.join(roots, member["head"] == roots["node"], "left")
        .select("doc_id", F.coalesce("root", "head").alias("kept_id"))
        .where("doc_id <> kept_id")
        .groupBy("doc_id")
        .agg(F.min("kept_id").alias("kept_id"))
    )


def drop_near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """The rows of docs that stay, with all their columns; rows of null doc_id stay."""
    gone = near_duplicates(docs, **options).select(F.col("doc_id").alias("__gone"))
    return docs.join(gone, docs["doc_id"] == gone["__gone"], "left_anti")


def query(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
