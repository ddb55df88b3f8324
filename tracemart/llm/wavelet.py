"""Token ids as one compressed wavelet-matrix file per shard.

A document is tokenised with a public byte-level BPE vocabulary and ends with the
end-of-text id.  The ids of a shard are stored as a wavelet matrix: one bit-plane
per bit of an id, most significant first, each plane stably ordering the next one
by its bits.  With rank and select on the planes, the file answers access(i),
rank(id, i), count(id, from, to) and select(id, n) without being unpacked: planes
are zstd blocks of `BLOCK` bits, opened as they are needed.

File, little endian: magic, number of ids, bits, zeros of each plane, documents;
then two zstd tables (document ids and their first positions), the ranks before
each block, the blocks' sizes, and the blocks.
"""

from __future__ import annotations

import base64
import os
import struct
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K

MAGIC = b"WVMX0001"
BLOCK = 1 << 17
#: A byte-level BPE vocabulary as ranks, read on the driver; another one is a parameter of shards().
VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
_PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


# ---------------------------------------------------------------- tokens
def vocabulary(path: str = VOCABULARY) -> bytes:
    """The vocabulary file's bytes, which go to the tasks with the plan: no worker needs the file."""
    with open(path, "rb") as f:
        return f.read()


@lru_cache(maxsize=2)
def encoder(ranks_file: bytes):
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in ranks_file.splitlines() if line.strip())}
    return tiktoken.Encoding("public", pat_str=_PATTERN, mergeable_ranks=ranks, special_tokens={})


class Tokenizer:
    """Encodes whole columns; a piece of text that recurs is encoded once.

    A text may be cut before a single white-space byte between two that aren't white
    space: no pre-token crosses that place, so the pieces' ids can be put together.
    """

    def __init__(self, ranks_file: bytes, most_cached: int = 1 << 19):
        self.encoding = encoder(ranks_file)
        self.end = self.encoding.n_vocab  # end of text is the id after the last
        self.bits = max(16, self.end.bit_length())
        self.type = np.uint16 if self.bits == 16 else np.uint32
        self.width = np.zeros(self.encoding.n_vocab, np.int64)
        for token, rank in self.encoding._mergeable_ranks.items():
            self.width[rank] = len(token)
        self.newline = self.encoding.encode_ordinary("\n")[0]
        self.most = most_cached
        self._clear()

    def _clear(self) -> None:
        self.known = np.zeros(0, np.uint64)  # sorted hashes of pieces
        self.at = np.zeros(0, np.int64)  # their ids are flat[at : at + n]
        self.n = np.zeros(0, np.int64)
        self.flat = np.zeros(0, self.type)

    def _learn(self, hashes: np.ndarray, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
        """Encodes new pieces, the plain ones in one call; ids are told apart by their widths in bytes."""
        size = ends - starts
        plain = (size > 1) & _SPACE[data[starts]] & ~_SPACE[data[np.minimum(starts + 1, ends - 1)]] & ~_SPACE[data[ends - 1]]
        order = np.r_[np.flatnonzero(plain), np.flatnonzero(~plain)]
        s, n = starts[order], size[order]
        fast = int(plain.sum())
        total = np.cumsum(n[:fast])
        flat, at, count = [], np.zeros(len(s), np.int64), np.zeros(len(s), np.int64)
        have = len(self.flat)
        if fast:
            joined = data[np.repeat(s[:fast] - (total - n[:fast]), n[:fast]) + np.arange(total[-1])]
            tokens = np.array(self.encoding.encode_ordinary(joined.tobytes().decode("utf-8")), np.int64)
            cut = np.searchsorted(np.cumsum(self.width[tokens]), total, "left") + 1
            at[:fast], count[:fast] = have + np.r_[0, cut[:-1]], np.diff(cut, prepend=0)
            flat.append(tokens.astype(self.type))
            have += len(tokens)
        for k in range(fast, len(s)):
            ids = np.array(self.encoding.encode_ordinary(data[s[k] : s[k] + n[k]].tobytes().decode("utf-8")), self.type)
            at[k], count[k] = have, len(ids)
            flat.append(ids)
            have += len(ids)
        self.flat = np.concatenate([self.flat, *flat])
        h = hashes[order]
        sort = np.argsort(h)
        place = np.searchsorted(self.known, h[sort])
        self.known, self.at, self.n = np.insert(self.known, place, h[sort]), np.insert(self.at, place, at[sort]), np.insert(self.n, place, count[sort])

    def encode(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows, each row closed with the end-of-text id, and rows + 1 offsets."""
        rows = len(off) - 1
        size = np.diff(off)
        if not len(data):
            return np.full(rows, self.end, self.type), np.arange(rows + 1)
        space = _SPACE[data]
        cut = np.zeros(len(data), bool)
        cut[1:-1] = space[1:-1] & ~space[:-2] & ~space[2:]
        inner = off[:-1][size > 0]
        cut[off[1:][size > 0] - 1] = False
        cut[inner] = True
        starts = np.flatnonzero(cut)
        ends = np.r_[starts[1:], len(data)]
        h = K.run_hashes(data, starts, ends)
        unique, first, back = np.unique(h, return_index=True, return_inverse=True)
        where = np.searchsorted(self.known, unique)
        where[where == len(self.known)] = 0
        new = np.ones(len(unique), bool) if not len(self.known) else self.known[where] != unique
        if new.any():
            if len(self.known) + int(new.sum()) > self.most:
                self._clear()
                new[:] = True
            pick = np.flatnonzero(new)
            self._learn(unique[pick], data, starts[first[pick]], ends[first[pick]])
            where = np.searchsorted(self.known, unique)
        at, n = self.at[where][back], self.n[where][back]
        ptr = np.searchsorted(starts, off)
        total = np.r_[0, np.cumsum(n)]
        per_row = total[ptr[1:]] - total[ptr[:-1]]
        out_off = np.r_[0, np.cumsum(per_row + 1)]
        out = np.empty(out_off[-1], self.type)
        out[out_off[1:] - 1] = self.end
        body = np.ones(len(out), bool)
        body[out_off[1:] - 1] = False
        out[body] = self.flat[np.repeat(at - total[:-1], n) + np.arange(total[-1])]
        return out, out_off


# ---------------------------------------------------------------- the file
def build(ids: np.ndarray, doc_ids: np.ndarray, doc_starts: np.ndarray, bits: int = 16) -> bytes:
    """The compressed file of one shard; doc_starts are the documents' first positions."""
    pack = zstandard.ZstdCompressor(level=1)
    n = len(ids)
    if n and int(ids.max()) >> bits:
        raise ValueError(f"an id needs more than {bits} bits")
    kind = np.uint16 if bits <= 16 else np.uint32
    blocks_each = (n + BLOCK - 1) // BLOCK
    zeros, ranks, sizes, blocks = [], [], [], []
    cur = np.ascontiguousarray(ids, kind)
    for level in range(bits - 1, -1, -1):
        bit = (cur & kind(1 << level)) != 0
        packed = np.packbits(bit, bitorder="little")
        ones = np.bitwise_count(np.pad(packed, (0, -len(packed) % (BLOCK // 8))).reshape(blocks_each, BLOCK // 8)).sum(axis=1, dtype=np.int64) if n else np.zeros(0, np.int64)
        ranks.append(np.r_[0, np.cumsum(ones)][:-1] if n else ones)
        raw = packed.tobytes()
        for b in range(blocks_each):
            c = pack.compress(raw[b * BLOCK // 8 : (b + 1) * BLOCK // 8])
            sizes.append(len(c))
            blocks.append(c)
        zeros.append(int(n - ones.sum()))
        cur = np.concatenate([cur[~bit], cur[bit]])
    tables = [pack.compress(np.asarray(x, t).tobytes()) for x, t in ((doc_ids, np.int64), (doc_starts, np.int64), (np.concatenate(ranks) if n else [], np.int64), (sizes, np.uint32))]
    head = MAGIC + struct.pack("<QII", n, bits, len(doc_ids)) + struct.pack(f"<{bits}Q", *zeros) + struct.pack("<4I", *map(len, tables))
    return b"".join([head, *tables, *blocks])


class WaveletFile:
    """Reads a file made by build(); only the blocks that an answer needs are opened."""

    def __init__(self, raw: bytes, cached_blocks: int = 256):
        if raw[:8] != MAGIC:
            raise ValueError("not a wavelet-matrix file")
        self.n, self.bits, docs = struct.unpack_from("<QII", raw, 8)
        self.zeros = struct.unpack_from(f"<{self.bits}Q", raw, 24)
        at = 24 + 8 * self.bits
        lengths = struct.unpack_from("<4I", raw, at)
        at += 16
        un, parts = zstandard.ZstdDecompressor(), []
        for length, t in zip(lengths, (np.int64, np.int64, np.int64, np.uint32)):
            parts.append(np.frombuffer(un.decompress(raw[at : at + length]), t))
            at += length
        self.doc_ids, self.doc_starts, self.ranks, sizes = parts
        self.each = (self.n + BLOCK - 1) // BLOCK
        self.where = at + np.r_[0, np.cumsum(sizes, dtype=np.int64)]
        self.raw, self.un = raw, un
        self._block = lru_cache(maxsize=cached_blocks)(self._open)

    def _open(self, number: int) -> np.ndarray:
        return np.frombuffer(self.un.decompress(self.raw[self.where[number] : self.where[number + 1]]), np.uint8)

    def _ones(self, plane: int, i: int) -> int:
        """Ones among the first i bits of a plane."""
        b, r = divmod(i, BLOCK)
        if b == self.each:
            return self.n - self.zeros[plane]
        k = plane * self.each + b
        block = self._block(k)
        full = int(np.bitwise_count(block[: r // 8]).sum())
        rest = int(block[r // 8] & ((1 << (r % 8)) - 1)).bit_count() if r % 8 else 0
        return int(self.ranks[k]) + full + rest

    def _bit(self, plane: int, i: int) -> int:
        b, r = divmod(i, BLOCK)
        return int(self._block(plane * self.each + b)[r // 8]) >> (r % 8) & 1

    def access(self, i: int) -> int:
        """The id at position i."""
        if not 0 <= i < self.n:
            raise IndexError(i)
        value = 0
        for p in range(self.bits):
            bit = self._bit(p, i)
            ones = self._ones(p, i)
            i = self.zeros[p] + ones if bit else i - ones
            value = value << 1 | bit
        return value

    def _range(self, token: int, a: int, b: int) -> tuple[int, int]:
        if token >> self.bits:
            return 0, 0
        for p in range(self.bits):
            x, y = self._ones(p, a), self._ones(p, b)
            a, b = (self.zeros[p] + x, self.zeros[p] + y) if token >> (self.bits - 1 - p) & 1 else (a - x, b - y)
        return a, b

    def count(self, token: int, start: int = 0, stop: int | None = None) -> int:
        """Occurrences of an id in positions start .. stop - 1."""
        a, b = self._range(token, max(0, start), self.n if stop is None else min(stop, self.n))
        return max(0, b - a)

    def rank(self, token: int, i: int) -> int:
        return self.count(token, 0, i)

    def _select_bit(self, plane: int, bit: int, nth: int) -> int:
        """Position of the nth (from 0) such bit of a plane."""
        ranks = self.ranks[plane * self.each : (plane + 1) * self.each]
        before = ranks if bit else np.arange(self.each, dtype=np.int64) * BLOCK - ranks
        b = int(np.searchsorted(before, nth, "right")) - 1
        on = np.unpackbits(self._block(plane * self.each + b), bitorder="little")
        return b * BLOCK + int(np.flatnonzero(on == bit)[nth - int(before[b])])

    def select(self, token: int, nth: int) -> int:
        """Position of the nth (from 0) occurrence of an id."""
        a, b = self._range(token, 0, self.n)
        if not 0 <= nth < b - a:
            raise IndexError(nth)
        i = a + nth
        for p in range(self.bits - 1, -1, -1):
            bit = token >> (self.bits - 1 - p) & 1
            i = self._select_bit(p, bit, i - self.zeros[p] if bit else i)
        return i

    def occurrences(self, token: int) -> list[int]:
        return [self.select(token, k) for k in range(self.count(token))]

    def tokens(self) -> np.ndarray:
        """All ids, by undoing the planes' orders from the last to the first."""
        planes = []
        for p in range(self.bits):
            bits = [self._block(p * self.each + b) for b in range(self.each)]
            planes.append(np.unpackbits(np.concatenate(bits), bitorder="little")[: self.n].astype(bool) if bits else np.zeros(0, bool))
        kind = np.uint16 if self.bits <= 16 else np.uint32
        value = np.zeros(self.n, kind)
        for p in range(self.bits - 1, -1, -1):
            on = planes[p]
            up = np.empty(self.n, kind)
            z = self.zeros[p]
            up[~on], up[on] = value[:z], value[z:] | kind(1 << (self.bits - 1 - p))
            value = up
        return value

    def document(self, k: int) -> np.ndarray:
        stop = self.doc_starts[k + 1] if k + 1 < len(self.doc_starts) else self.n
        return np.array([self.access(i) for i in range(int(self.doc_starts[k]), int(stop))], np.uint16 if self.bits <= 16 else np.uint32)


# ---------------------------------------------------------------- Spark
SCHEMA = "shard string, n_docs long, n_tokens long, doc_ids array<long>, n_bytes long, file binary"


def _shards(ranks_file: bytes, shard_tokens: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, serial, tok = TaskContext.get().partitionId(), 0, Tokenizer(ranks_file)
        ids, sizes, docs, held = [], [], [], 0

        def flush() -> pa.RecordBatch:
            nonlocal ids, sizes, docs, held, serial
            n = np.concatenate(sizes)
            keys = pa.concat_arrays(docs)
            blob = build(np.concatenate(ids), keys.fill_null(-1).to_numpy(zero_copy_only=False), np.cumsum(n) - n, tok.bits)
            name = f"{part:06d}-{serial:04d}"
            out = pa.RecordBatch.from_arrays(
                [pa.array([name]), pa.array([len(keys)], pa.int64()), pa.array([int(n.sum())], pa.int64()), pa.ListArray.from_arrays([0, len(keys)], keys), pa.array([len(blob)], pa.int64()), pa.array([blob], pa.binary())],
                ["shard", "n_docs", "n_tokens", "doc_ids", "n_bytes", "file"],
            )
            ids, sizes, docs, held, serial = [], [], [], 0, serial + 1
            return out

        for batch in batches:
            data, off = K.text_buffers(batch.column(1))
            key = batch.column(0)
            for i, j in K.row_chunks(off):
                t, o = tok.encode(data[off[i] : off[j]], off[i : j + 1] - off[i])
                ids.append(t)
                sizes.append(np.diff(o))
                docs.append(key.slice(i, j - i))
                held += len(t)
                if held >= shard_tokens:
                    yield flush()
        if docs:
            yield flush()

    return run


def shards(docs: DataFrame, path: str = VOCABULARY, shard_tokens: int = 4 << 20) -> DataFrame:
    """One row per shard: shard, n_docs, n_tokens, doc_ids, n_bytes and the compressed file.

    A shard holds whole documents of one input split, in order; a retried task makes
    the same ones.  Null and empty texts are documents of the end-of-text id alone; a
    null doc_id is null in doc_ids and -1 in the file; repeated rows are documents each.
    Ids take 16 bits, or as many as the vocabulary at `path` needs.  An empty table gives no shard.
    """
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(_shards(vocabulary(path), shard_tokens), SCHEMA)


def write_files(table: DataFrame, folder: str) -> DataFrame:
    """Sink: writes each shard's file as folder/shard-<name>.wvm (a folder all executors share); (shard, path, n_bytes).

    A file is written under a task's own name and renamed, so a lost or repeated task leaves no half file.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import uuid

        os.makedirs(folder, exist_ok=True)
        for batch in batches:
            out = []
            for name, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                path = os.path.join(folder, f"shard-{name}.wvm")
                with open(own := f"{path}.{uuid.uuid4().hex}", "wb") as f:
                    f.write(blob)
                os.replace(own, path)
                out.append((name, path, len(blob)))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in zip(*out)], ["shard", "path", "n_bytes"])

    return table.select("shard", "file").mapInArrow(run, "shard string, path string, n_bytes long")


def query(spark, sf_dir: str) -> DataFrame:
    return shards(spark.read.parquet(f"{sf_dir}/documents.parquet"))
