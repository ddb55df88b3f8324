"""Chat formatting by columnar byte assembly.

Turns of a conversation are brought together in order; then a batch of turns is
assembled without any Python string: the lengths of each turn's header, content and
footer give the offsets of one preallocated buffer, and each kind of segment is
scattered into it with one indexed copy.  The buffer becomes an Arrow string column.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K

OPEN, MIDDLE, CLOSE = "<|im_start|>", "\n", "<|im_end|>\n"


def _scatter(out: np.ndarray, at: np.ndarray, data: np.ndarray, off: np.ndarray) -> None:
    """Copies run k of data to out[at[k] :]."""
    n = np.diff(off)
    out[np.repeat(at - off[:-1], n) + np.arange(off[-1])] = data


def assemble(role: pa.Array, text: pa.Array, first: np.ndarray) -> tuple[pa.Array, np.ndarray]:
    """One text per conversation; first holds each conversation's first turn."""
    rd, ro = K.text_buffers(role)
    td, to = K.text_buffers(text)
    fixed = [np.frombuffer(x.encode(), np.uint8) for x in (OPEN, MIDDLE, CLOSE)]
    turns = len(role)
    length = np.diff(ro) + np.diff(to) + sum(map(len, fixed))
    off = np.r_[0, np.cumsum(length)]
    out = np.empty(off[-1], np.uint8)
    at = off[:-1]
    out[at[:, None] + np.arange(len(fixed[0]))] = fixed[0]
    at = at + len(fixed[0])
    _scatter(out, at, rd, ro)
    at = at + np.diff(ro)
    out[at[:, None] + np.arange(len(fixed[1]))] = fixed[1]
    at = at + len(fixed[1])
    _scatter(out, at, td, to)
    at = at + np.diff(to)
    out[at[:, None] + np.arange(len(fixed[2]))] = fixed[2]
    bounds = np.r_[off[first], off[-1]]
    column = pa.Array.from_buffers(pa.large_string(), len(first), [None, pa.py_buffer(bounds.astype(np.int64)), pa.py_buffer(out)])
    return column, np.diff(np.r_[first, turns])


def _format(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows in order of conv_id, turn; a conversation that a batch cuts waits for the next one."""
    held: list[pa.RecordBatch] = []

    def emit(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        conv = rows.column("conv_id").combine_chunks()
        ids = conv.fill_null(0).to_numpy(zero_copy_only=False)
        gone = conv.is_null().to_numpy(zero_copy_only=False)
        first = np.flatnonzero(np.r_[True, (ids[1:] != ids[:-1]) | (gone[1:] != gone[:-1])])
        text, turns = assemble(rows.column("role").combine_chunks(), rows.column("text").combine_chunks(), first)
        yield pa.RecordBatch.from_arrays([conv.take(pa.array(first)), pa.array(turns, pa.int64()), text.cast(pa.string())], ["conv_id", "n_turns", "formatted"])

    last = object()
    for batch in batches:
        if not batch.num_rows:
            continue
        ids = batch.column(0)
        start = ids[0].as_py()
        if held and start != last:
            yield from emit(pa.Table.from_batches(held))
            held = []
        last = ids[batch.num_rows - 1].as_py()
        n = ids.fill_null(0).to_numpy(zero_copy_only=False)
        gone = ids.is_null().to_numpy(zero_copy_only=False)
        change = np.flatnonzero((n[1:] != n[:-1]) | (gone[1:] != gone[:-1])) + 1
        if not len(change):
            held.append(batch)
            continue
        cut = int(change[-1])
        held.append(batch.slice(0, cut))
        yield from emit(pa.Table.from_batches(held))
        held = [batch.slice(cut)]
    if held:
        yield from emit(pa.Table.from_batches(held))


def format_chats(turns: DataFrame) -> DataFrame:
    """(conv_id, n_turns, formatted): one row per conversation, turns in order.

    Each turn is `<|im_start|>role\\ncontent<|im_end|>\\n`.  A null role or text is empty.
    Turns of null number come first; equal numbers go by role, then text (nulls first);
    repeated rows are repeated turns.  Turns of null conv_id form one conversation of
    null id.  An empty table gives no rows.
    """
    rows = turns.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    return rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text").mapInArrow(_format, "conv_id long, n_turns long, formatted string")


def query(spark, sf_dir: str) -> DataFrame:
    return format_chats(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


SQL = """SELECT conv_id, count(*) AS n_turns,
string_agg('<|im_start|>' || coalesce(role, '') || chr(10) || coalesce(text, '') || '<|im_end|>' || chr(10), '' ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS formatted
FROM conversations GROUP BY conv_id"""
