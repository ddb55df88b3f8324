"""A laid-out trace set: dictionary, wide parts with measures and bits, families of view columns, packed presence.

Storage: `long` (rec_id, elem_id, part_no and measures); a table for each part (rec_id, and for
each of at most `max_cols` elements its measures and its bit), which has the traces with an element of
the part; a table for each family of views (rec_id, the views' bits and partial aggregates), which has the
traces with any of them; `packed` (elem_id, bucket, bits).  Parts and families are bucketed alike by
rec_id, so they are joined without an exchange, and a new view writes its own columns only.

Input rows (rec_id, elem, measures): rows with a null rec_id or elem are left out; rows that
repeat both are one element, measures summed (nulls skipped); a null measure is unknown, which doesn't
make the element absent.  Other columns are ignored.  Element names must be `[X]` or `A->B` with
node names that don't hold `->`, aren't empty and don't begin with `[`; others raise ValueError.
An empty table makes a store that answers every pattern with no rows.
"""

from __future__ import annotations

import os
import re
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator, Sequence
from contextlib import contextmanager
from dataclasses import dataclass, field, replace
from functools import reduce
from itertools import groupby, pairwise

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.folds import PARTIALS, Fold
from ..plans.pattern import Element, Expr, Pattern, element_name, parse_element
from ..plans.rewrite import View, cover, tile
from ..plans.trail import Trail, maximal

_own: dict[str, str] = {}

def work_dir(spark: SparkSession) -> str:
    """The shared folder of the session; where none is set, a temporary one of a local master (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return found or _own.setdefault("dir", "file://" + tempfile.mkdtemp(prefix="tracemart-"))


def delete(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


@contextmanager
def _one_writer_each(spark: SparkSession) -> Iterator[None]:
    """Tasks hold one bucket each, so that wide rows needn't be sorted by bucket."""
    key = "spark.sql.maxConcurrentOutputFileWriters"
    old = spark.conf.get(key, None)
    spark.conf.set(key, "8")
    try:
        yield
    finally:
        spark.conf.unset(key) if old is None else spark.conf.set(key, old)


@dataclass(frozen=True)
class Stored:
    """Where an element lies, and how many traces have it, and have it with each measure."""

    id: int
    part: int
    traces: int
    known: tuple[int, ...]


@dataclass
class Store:
    spark: SparkSession
    path: str
    elements: dict[Element, Stored]
    parts: list[str]  # table names
    views: list[View] = field(default_factory=list)
    families: list[str] = field(default_factory=list)  # table names
    view_family: dict[int, int] = field(default_factory=dict)
    max_cols: int = 1000
    rec_type: str = "long"
    measures: tuple[str, ...] = ("m",)
    buckets: int = 8
    files: bool = False

    # ------------------------------------------------------------ building
    @staticmethod
    def build(
        long: DataFrame, name: str, max_cols: int = 1000, cluster: str | Sequence[Pattern] = "name", measures: Sequence[str] = ("m",), buckets: int | None = None, most_elements: int = 200_000, unique: bool = False, files: bool = False
    ) -> Store:
        """Lays out all elements of long.

        cluster: which elements share a part: neighbours by name, by falling frequency ('frequency', which
        leaves the fewest rows), or those of a workload's patterns before all others.  buckets: of
        the parts' tables, the session's shuffle partitions by default.  unique: no rows repeat a
        rec_id and elem, and reading long is cheap (a table), so that it isn't summed and written first.  files: tasks write the parts' files themselves,
        all parts in one job (`_write_files`); for a work folder that is a path of every executor's file system.
        """
        spark = long.sparkSession
        path = f"{work_dir(spark)}/{name}-{uuid.uuid4().hex[:8]}"
        store = Store(spark, path, {}, [], max_cols=max_cols, rec_type=long.schema["rec_id"].dataType.simpleString(), measures=tuple(measures), buckets=buckets or int(spark.conf.get("spark.sql.shuffle.partitions")), files=files)
        store._load(long, cluster, most_elements, unique)
        return store

    def _load(self, long: DataFrame, cluster: str | Sequence[Pattern], most_elements: int, unique: bool = False) -> None:
        """Adds rows of new traces: new elements get columns in new parts, known ones rows in their parts."""
        raw_path = f"{self.path}/raw-{uuid.uuid4().hex[:8]}"
        raw = long.where("rec_id IS NOT NULL AND elem IS NOT NULL").select("rec_id", "elem", *(F.col(m).cast("long").alias(m) for m in self.measures))
        if not unique:
            rows = raw.groupBy("rec_id", "elem").agg(*(F.sum(m).alias(m) for m in self.measures))
            rows.write.parquet(raw_path)
            raw = self.spark.read.schema(rows.schema).parquet(raw_path)
        counts = raw.groupBy("elem").agg(F.count("*").alias("n"), *(F.count(m).alias(f"n_{m}") for m in self.measures)).orderBy("elem").limit(most_elements + 1).collect()
        if len(counts) > most_elements:
            raise ValueError(f"more than {most_elements} elements: raise most_elements, or lay out a coarser universe")
        found = {}
        for r in counts:
            e = parse_element(r["elem"])
            if element_name(e) != r["elem"] or len(e) > 2 or not all(e) or any(n.startswith("[") for n in e):
                raise ValueError(f"{r['elem']!r} is no element name: [X] or A->B, without -> or a leading [ in a node's name")
            found[e] = (r["n"], tuple(r[f"n_{m}"] for m in self.measures))
        fresh = [e for e in found if e not in self.elements]
        if cluster == "frequency":
            fresh.sort(key=lambda e: -found[e][0])
        elif not isinstance(cluster, str):
            order: dict[Element, int] = {}
            for p in cluster:
                for e in sorted(p.elements):
                    order.setdefault(e, len(order))
            fresh.sort(key=lambda e: order.get(e, len(order)))
        place = {e: len(self.parts) + k // self.max_cols for k, e in enumerate(fresh)}
        first = 1 + max((s.id for s in self.elements.values()), default=0)
        number = {e: first + k for k, e in enumerate(sorted(fresh, key=element_name))}
        for e, (n, known) in found.items():
            old = self.elements.get(e)
            self.elements[e] = Stored(old.id, old.part, old.traces + n, tuple(a + b for a, b in zip(old.known, known))) if old else Stored(number[e], place[e], n, known)
        for p, table in enumerate(list(self.parts)):  # an element measured for the first time gets its column
            self._widen(p, table)
        ids = self.spark.createDataFrame([(element_name(e), self.elements[e].id, self.elements[e].part) for e in found], "elem string, elem_id int, part_no int")
        if found:
            raw.join(F.broadcast(ids), "elem").select("rec_id", "elem_id", "part_no", *self.measures).repartitionByRange("part_no", "elem_id").sortWithinPartitions("part_no", "elem_id", "rec_id").write.mode("append").parquet(f"{self.path}/long/{raw_path[-8:]}")
        delete(self.spark, raw_path)
        numbers, rows = sorted({self.elements[e].part for e in found}), self._long(f"{self.path}/long/{raw_path[-8:]}")
        if self.files and numbers:
            self._write_files(numbers, rows)
        else:
            for p in numbers:
                self._write_part(p, rows)

    def grow(self, long: DataFrame, most_elements: int = 200_000) -> Store:
        """The store with more traces: parts, view families and the dictionary are extended in place, none is rewritten.

        A new element opens a new part.  A rec_id that the store has already raises ValueError: traces don't change.
        The packed index has to be built anew.
        """
        if self.parts and long.select("rec_id").join(self.long().select("rec_id"), "rec_id", "left_semi").limit(1).count():
            raise ValueError("the store has some of these traces already")
        self._load(long, "name", most_elements)
        if self.views:
            ids = long.select("rec_id").distinct()
            self._write_views([v for v in self.views if v.view_id in self.view_family], ids)
        return self

    def _long(self, path: str) -> DataFrame:
        measures = "".join(f", {m} long" for m in self.measures)
        return self.spark.read.option("recursiveFileLookup", "true").schema(f"rec_id {self.rec_type}, elem_id int, part_no int{measures}").parquet(path)

    def long(self) -> DataFrame:
        return self._long(f"{self.path}/long") if self.parts else self.spark.createDataFrame([], f"rec_id {self.rec_type}, elem_id int, part_no int" + "".join(f", {m} long" for m in self.measures))

    def names(self) -> DataFrame:
        """The dictionary as rows: elem, elem_id, part_no, traces."""
        return self.spark.createDataFrame([(element_name(e), s.id, s.part, s.traces) for e, s in self.elements.items()], "elem string, elem_id int, part_no int, traces long")

    def column(self, e: Element, measure: str = "m") -> str | None:
        """The element's measure column; None if no trace has such a measure, as then there is no column."""
        s = self.elements[e]
        k = self.measures.index(measure)
        return (f"m_{s.id}" if k == 0 else f"{measure}_{s.id}") if s.known[k] else None

    def _m(self, e: Element, measure: str | None = None) -> Column:
        name = self.column(e, measure or self.measures[0])
        return F.col(name) if name else F.lit(None).cast("long")

    def _complete(self, e: Element, measure: str) -> bool:
        """Whether every trace that has the element has its measure."""
        s = self.elements[e]
        return s.known[self.measures.index(measure)] == s.traces

    def _columns(self, p: int) -> list[tuple[str, int, str]]:
        """(column, element, measure or '' for the bit) of a part."""
        out = []
        for e, s in sorted(((e, s) for e, s in self.elements.items() if s.part == p), key=lambda x: x[1].id):
            out += [(c, s.id, m) for m in self.measures if (c := self.column(e, m))] + [(f"b_{s.id}", s.id, "")]
        return out

    def _widen(self, p: int, table: str) -> None:
        have = set(self.spark.table(table).columns)
        new = [c for c, *_ in self._columns(p) if c not in have]
        if new:
            self.spark.sql(f"ALTER TABLE {table} ADD COLUMNS ({', '.join(f'{c} bigint' for c in new)})")

    def _save(self, df: DataFrame, table: str) -> None:
        """Appends to a bucketed table; each task has one bucket."""
        with _one_writer_each(self.spark):
            df.write.format("parquet").mode("append").option("path", self._folder(table)).bucketBy(self.buckets, "rec_id").saveAsTable(table)

    def _folder(self, table: str) -> str:
        return f"{self.path}/{table.split('_')[-1]}"

    def _table(self, kind: str) -> str:
        return f"tm_{self.path.rsplit('-', 1)[-1]}_{kind}"

    def _filler(self, p: int) -> tuple[str, Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]]:
        """The part's columns, and what makes one wide row of a trace's rows.  Dense vectors are filled in numpy, as a pivot
        of hundreds of columns leaves code generation."""
        columns = self._columns(p)
        ids = sorted({i for _, i, _ in columns})
        place = np.full(max(ids) + 1, -1)
        place[ids] = np.arange(len(ids))
        measures, n, most = self.measures, len(ids), 4 << 20
        schema = f"rec_id {self.rec_type}, " + ", ".join(f"{c} {'long' if m else 'boolean'}" for c, _, m in columns)

        def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: list[pa.RecordBatch] = []

            def emit(rows: pa.Table) -> Iterator[pa.RecordBatch]:
                code = rows.column(0).combine_chunks().dictionary_encode()
                at, e = code.indices.to_numpy(), place[rows.column(1).to_numpy()]
                k = len(code.dictionary)
                on = np.zeros((n, k), bool)
                on[e, at] = True
                of = {}
                for j, name in enumerate(measures):
                    m = rows.column(2 + j).combine_chunks()
                    values, known = np.zeros((n, k), np.int64), np.zeros((n, k), bool)
                    values[e, at] = m.fill_null(0).to_numpy(zero_copy_only=False)
                    known[e, at] = m.is_valid().to_numpy(zero_copy_only=False)
                    of[name] = values, known
                out = [code.dictionary]
                for _, i, m in columns:
                    x = place[i]
                    out.append(pa.array(of[m][0][x], mask=~of[m][1][x]) if m else pa.array(on[x]))
                yield pa.RecordBatch.from_arrays(out, names=["rec_id", *(c for c, *_ in columns)])

            recs, last = 0, None  # traces held, at most; wide batches are large in bytes, so that long ones are gathered to some million cells
            for b in batches:  # rows come sorted by rec_id; the last trace waits for the next batch
                if not b.num_rows:
                    continue
                codes = b.column(0).dictionary_encode()
                recs, last = recs + len(codes.dictionary), codes.indices[b.num_rows - 1].as_py()
                if recs * n < most or len(codes.dictionary) == 1:
                    held.append(b)
                    continue
                cut = int(np.flatnonzero(codes.indices.to_numpy() == last)[0])
                held.append(b.slice(0, cut))
                yield from emit(pa.Table.from_batches(held))
                held, recs = [b.slice(cut)], 1
            if held:
                yield from emit(pa.Table.from_batches(held))

        return schema, fill

    def _write_part(self, p: int, long: DataFrame) -> None:
        schema, fill = self._filler(p)
        table = self._table(f"p{p:03d}")
        rows = long.where(F.col("part_no") == p).select("rec_id", "elem_id", *self.measures).repartition(self.buckets, "rec_id").sortWithinPartitions("rec_id")
        self._save(rows.mapInArrow(fill, schema), table)
        if table not in self.parts:
            self.parts.append(table)

    def _write_files(self, numbers: Sequence[int], long: DataFrame) -> None:
        """All parts in one job: a task gets buckets of parts and writes a file for each, named as Spark names a bucket's.

        Thousands of columns then neither pass through Spark's rows (over half of the time that laying out takes) nor through a plan for each part.
        A file gets its name once it is whole, the same one when a task is repeated.
        """
        buckets, load = self.buckets, uuid.uuid4().hex[:8]
        tables = {p: self._table(f"p{p:03d}") for p in numbers}
        fillers = {p: self._filler(p) for p in numbers}
        fills = {p: (re.sub("^file:/+", "/", self._folder(tables[p])), fill) for p, (_, fill) in fillers.items()}

        def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            def pieces() -> Iterator[tuple[tuple[int, int], pa.RecordBatch]]:
                for b in batches:
                    part, bucket = b.column(0).to_numpy(), b.column(1).to_numpy()
                    cuts = [0, *(np.flatnonzero((part[1:] != part[:-1]) | (bucket[1:] != bucket[:-1])) + 1), b.num_rows]
                    for i, j in pairwise(cuts):
                        if j > i:
                            yield (int(part[i]), int(bucket[i])), pa.RecordBatch.from_arrays(b.columns[2:], names=b.schema.names[2:]).slice(i, j - i)

            for (p, bucket), some in groupby(pieces(), lambda x: x[0]):
                folder, fill = fills[p]
                os.makedirs(folder, exist_ok=True)
                name = f"part-{bucket:05d}-{load}_{bucket:05d}.c000.snappy.parquet"
                now, writer, n = f"{folder}/.{name}.{uuid.uuid4().hex}", None, 0
                for wide in fill(b for _, b in some):
                    writer = writer or pq.ParquetWriter(now, wide.schema, compression="snappy", store_schema=False)
                    writer.write_batch(wide)
                    n += wide.num_rows
                if writer:
                    writer.close()
                    os.replace(now, f"{folder}/{name}")
                yield pa.RecordBatch.from_arrays([pa.array([p], pa.int32()), pa.array([n], pa.int64())], ["part_no", "traces"])

        bucket = F.expr(f"pmod(hash(rec_id), {buckets})")
        rows = long.where(F.col("part_no").isin(list(numbers))).select("part_no", bucket.alias("bucket"), "rec_id", "elem_id", *self.measures)
        rows = rows.repartition(len(numbers) * buckets, "part_no", "bucket").sortWithinPartitions("part_no", "bucket", "rec_id")
        rows.mapInArrow(write, "part_no int, traces long").write.format("noop").mode("overwrite").save()
        for p, (schema, _) in fillers.items():
            if tables[p] in self.parts:
                self.spark.sql(f"REFRESH TABLE {tables[p]}")
                continue
            self.spark.sql(f"CREATE TABLE {tables[p]} ({schema}) USING parquet CLUSTERED BY (rec_id) INTO {buckets} BUCKETS LOCATION '{self._folder(tables[p])}'")
            self.parts.append(tables[p])

    def drop(self) -> None:
        """Deletes all that the store has written."""
        for t in [*self.parts, *self.families]:
            self.spark.sql(f"DROP TABLE IF EXISTS {t}")
        delete(self.spark, self.path)

    def build_packed(self) -> DataFrame:
        """(elem_id, bucket, bits): presence in bitmaps of 32768 traces.

        A trace's number is its rec_id where those are whole numbers from 0 that fill their range by
        a 32nd at least; other ids (texts, negative or scattered ones) are numbered densely in the
        table `numbers` (rec_id, n), and matches are mapped back.
        """
        long, path = self.long(), f"{self.path}/packed"
        delete(self.spark, f"{self.path}/numbers")
        self.numbered = False
        if self.rec_type in ("bigint", "int", "smallint", "tinyint"):
            low, high, n = long.agg(F.min("rec_id"), F.max("rec_id"), F.approx_count_distinct("rec_id")).first()
            self.numbered = n > 0 and (low < 0 or high >= 32 * n + 32768)
        else:
            self.numbered = True
        if self.numbered:
            ids = long.select("rec_id").distinct().repartitionByRange("rec_id").sortWithinPartitions("rec_id").withColumn("at", F.monotonically_increasing_id())
            ids.write.parquet(f"{self.path}/numbers-raw")
            ids = self.spark.read.schema(ids.schema).parquet(f"{self.path}/numbers-raw").selectExpr("rec_id", "shiftright(at, 33) AS p", "at & 8589934591 AS k")
            sizes = sorted((r["p"], r["n"]) for r in ids.groupBy("p").agg(F.count("*").alias("n")).collect())
            starts = [(p, sum(n for q, n in sizes if q < p)) for p, _ in sizes]
            ids.join(F.broadcast(self.spark.createDataFrame(starts, "p long, start long")), "p").selectExpr("rec_id", "start + k AS n").write.parquet(f"{self.path}/numbers")
            delete(self.spark, f"{self.path}/numbers-raw")
            rows = long.join(self._numbers(), "rec_id").select("elem_id", (F.col("n") + 1).alias("n"))
        else:
            rows = long.select("elem_id", (F.col("rec_id").cast("long") + 1).alias("n"))
        packed = rows.groupBy("elem_id", F.bitmap_bucket_number("n").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("n")).alias("bits"))
        packed.repartitionByRange("bucket", "elem_id").sortWithinPartitions("elem_id").write.mode("overwrite").parquet(path)
        return self.packed()

    numbered = False

    def _numbers(self) -> DataFrame:
        return self.spark.read.schema(f"rec_id {self.rec_type}, n long").parquet(f"{self.path}/numbers")

    def packed(self) -> DataFrame:
        return self.spark.read.schema("elem_id int, bucket long, bits binary").parquet(f"{self.path}/packed")

    # ------------------------------------------------------------ columns
    def id(self, e: Element) -> int | None:
        found = self.elements.get(e)
        return found.id if found else None

    def part(self, p: int) -> DataFrame:
        return self.spark.table(self.parts[p])

    def family(self, k: int) -> DataFrame:
        return self.spark.table(self.families[k])

    def _source(self, key: tuple[str, int]) -> DataFrame:
        return self.part(key[1]) if key[0] == "p" else self.family(key[1])

    def _none(self, more: str = "") -> DataFrame:
        return self.spark.createDataFrame([], f"rec_id {self.rec_type}{more}")

    def frame(self, sources: Iterable[tuple[str, int]]) -> DataFrame:
        """The given parts ('p', number) and families ('v', number) side by side by rec_id (full outer: a trace may lack one)."""
        frames = [self._source(k) for k in sorted(set(sources))]
        return reduce(lambda a, b: a.join(b, "rec_id", "full"), frames) if frames else self._none()

    def wide(self, names: Sequence[str], bits: bool = True) -> DataFrame:
        """All traces: rec_id, and for each named element its measure `m <name>` and, if asked, its bit `b <name>`; an unknown element is nobody's."""
        elements = [parse_element(n) for n in names]
        columns = []
        for n, e in zip(names, elements):
            known = e in self.elements
            columns.append((self._m(e) if known else F.lit(None).cast("long")).alias(f"m {n}"))
            if bits:
                columns.append((F.coalesce(F.col(f"b_{self.id(e)}"), F.lit(False)) if known else F.lit(False)).alias(f"b {n}"))
        return self.frame(("p", k) for k in range(len(self.parts))).select("rec_id", *columns)

    def _need(self, elements: Iterable[Element], views: Iterable[View] = ()) -> set[tuple[str, int]]:
        return {("p", self.elements[e].part) for e in elements if e in self.elements} | {("v", self.view_family[v.view_id]) for v in views}

    def _all(self, terms: list[Column]) -> Column:
        return reduce(lambda a, b: a & b, terms) if terms else F.lit(True)

    def _bits(self, items: frozenset, views: Sequence[View]) -> tuple[list[View], list[Element], list[Column]]:
        chosen, single = cover(items, [v for v in views if v.view_id in self.view_family])
        # rarest first, so that a false bit is met early
        single = sorted(single, key=lambda e: self.elements[e].traces)
        return chosen, single, [F.col(v.bit) for v in chosen] + [F.col(f"b_{self.id(e)}") for e in single]

    # ------------------------------------------------------------ queries
    def match(self, p: Pattern, measures: bool = True, views: Sequence[View] = ()) -> DataFrame:
        """Traces with every element of p: rec_id, and a column per element with its (first) measure.

        An unknown element matches nothing; the empty pattern matches every trace.
        """
        items = p.elements
        if any(e not in self.elements for e in items):
            return self._none("".join(f", `{element_name(e)}` long" for e in sorted(items) if measures))
        if not items:
            return self.long().select("rec_id").distinct()
        chosen, single, bits = self._bits(items, views)
        need = self._need(single, chosen) | (self._need(items) if measures else set())
        rows = self._joined(need, chosen, single)
        return rows.select("rec_id", *([self._m(e).alias(element_name(e)) for e in sorted(items)] if measures else []))

    def _joined(self, need: set[tuple[str, int]], chosen: Sequence[View], single: Sequence[Element]) -> DataFrame:
        """The needed sources, each cut to traces that pass its own bits before the join, which needs no exchange."""
        frames = []
        for k in sorted(need, reverse=True):  # families first
            own = [F.col(v.bit) for v in chosen if k == ("v", self.view_family[v.view_id])] + [F.col(f"b_{self.id(e)}") for e in single if k == ("p", self.elements[e].part)]
            frames.append(self._source(k).where(self._all(own)) if own else self._source(k))
        return reduce(lambda a, b: a.join(b, "rec_id"), frames)

    def match_ids(self, p: Expr, views: Sequence[View] = ()) -> DataFrame:
        """rec_id of the traces that satisfy a pattern or a Boolean combination, in one scan."""
        if isinstance(p, Pattern):
            return self.match(p, False, views)
        plans = {leaf: self._bits(leaf.elements, views) for leaf in p.leaves() if all(e in self.elements for e in leaf.elements)}

        def column(x: Expr) -> Column:
            if isinstance(x, Pattern):
                if x not in plans:
                    return F.lit(False)
                return self._all([F.coalesce(c, F.lit(False)) for c in plans[x][2]])
            a, b = map(column, x.args)
            return {"and": a & b, "or": a | b, "minus": a & ~b}[x.op]

        need = set().union(*(self._need(single, chosen) for chosen, single, _ in plans.values())) if plans else set()
        if any(not leaf.elements for leaf in p.leaves()):
            need |= {("p", k) for k in range(len(self.parts))}
        return self.frame(need).where(column(p)).select("rec_id") if need else self._none()

    def match_count(self, p: Expr, views: Sequence[View] = ()) -> DataFrame:
        return self.match_ids(p, views).agg(F.count("*").alias("matches"))

    def match_packed(self, p: Pattern) -> DataFrame:
        """match_ids on the packed index: buckets where all bitmaps exist are ANDed, then unpacked."""
        ids = [self.id(e) for e in p.elements]
        if None in ids or not ids:
            return self.match_ids(p)
        hit = self.packed().where(F.col("elem_id").isin(ids)).groupBy("bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("n")).where((F.col("n") == len(ids)) & (F.bitmap_count("bits") > 0))

        def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for bucket, bits in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                    at = np.flatnonzero(np.unpackbits(np.frombuffer(bits, np.uint8), bitorder="little"))
                    yield pa.RecordBatch.from_arrays([pa.array((bucket - 1) * 32768 + at, pa.int64())], ["n"])

        found = hit.select("bucket", "bits").mapInArrow(unpack, "n long")
        return self._numbers().join(found, "n", "left_semi").select("rec_id") if self.numbered else found.select(F.col("n").cast(self.rec_type).alias("rec_id"))

    def count_packed(self, p: Pattern) -> DataFrame:
        ids = [self.id(e) for e in p.elements]
        if None in ids or not ids:
            return self.match_count(p)
        hit = self.packed().where(F.col("elem_id").isin(ids)).groupBy("bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("n")).where(F.col("n") == len(ids))
        return hit.agg(F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0)).alias("matches"))

    def _fold(self, t: Trail, fold: Fold, views: Sequence[View], node_measures: bool, measure: str) -> tuple[Column, list[View], list[Element]]:
        """The trail's value, and the views and elements whose columns it reads.

        Unknown measures are skipped, as SQL's aggregates do; without a known one the value is null and the count 0.
        """
        elements = t.elements(node_measures)
        if fold.whole is not None:
            return fold.whole([self._m(e, measure) for e in elements]), [], elements
        partial = [e for e in elements if not self._complete(e, measure)]
        stored = (*fold.stored, "count") if "count" in fold.partials and partial else fold.stored
        fits = [v for v in views if v.view_id in self.view_family and v.measure == measure]
        pieces = tile(t, fits, stored, fold.idempotent) if not node_measures and stored and t.edges else list(elements)
        used = [x for x in pieces if isinstance(x, View)]
        bare = [x for x in pieces if not isinstance(x, View)]
        loose = lambda x: any(not self._complete(e, measure) for e in (x.trail.edges if isinstance(x, View) else [x]))
        merged = {}
        for name in fold.partials:
            start, merge = PARTIALS[name]
            if name == "count":
                sure = sum(len(x.trail.edges) if isinstance(x, View) else 1 for x in pieces if not loose(x))
                rest = [F.col(x.column("count")) if isinstance(x, View) else self._m(x, measure).isNotNull().cast("long") for x in pieces if loose(x)]
                merged[name] = reduce(lambda a, b: a + b, rest, F.lit(sure).cast("long"))
                continue
            terms = [(F.col(x.column(name)) if isinstance(x, View) else start(self._m(x, measure)), loose(x)) for x in pieces]
            if name in ("sum", "sumsq") and any(l for _, l in terms):
                total = merge([F.coalesce(c, F.lit(0)) if l else c for c, l in terms])
                merged[name] = total if not all(l for _, l in terms) else F.when(F.coalesce(*(c for c, _ in terms)).isNotNull(), total)
            else:
                merged[name] = merge([c for c, _ in terms])
        reads = bare if fold.stored or partial else []
        return fold.finish(merged), used, reads

    def aggregate(self, p: Pattern, fold: Fold, views: Sequence[View] = (), node_measures: bool = False, paths: Sequence[Trail] | None = None, measure: str | None = None) -> DataFrame:
        """(rec_id, path, value): the fold along each maximal path (or the given ones) of the traces that match p.

        All of p has to be there, not only one path of it.  measure: one of the store's, the first by default.
        """
        measure = measure or self.measures[0]
        trails = list(maximal(p) if paths is None else paths)
        items = p.elements | {e for t in trails for e in t.elements(node_measures)}
        if not trails or any(e not in self.elements for e in items):
            return self._none(f", path string, value {'double' if fold.name in ('AVG', 'VAR', 'STDDEV') else 'long'}")
        chosen, single, _ = self._bits(p.elements, views)
        more = [e for e in sorted(items - p.elements, key=lambda e: self.elements[e].traces)]
        single = [*single, *more]
        values, used, bare = [], [], []
        for t in trails:
            value, u, b = self._fold(t, fold, views, node_measures, measure)
            values.append(F.struct(F.lit(str(t)).alias("path"), value.alias("value")))
            used, bare = used + u, bare + b
        frame = self._joined(self._need([*single, *bare], [*chosen, *used]), chosen, single)
        if len(values) == 1:
            return frame.select("rec_id", values[0]["path"].alias("path"), values[0]["value"].alias("value"))
        return frame.select("rec_id", F.explode(F.array(*values)).alias("x")).select("rec_id", "x.path", "x.value")

    def answers(self, patterns: Sequence[Pattern], views: Sequence[View] = (), totals: str | None = "elements", each: int = 10) -> DataFrame:
        """(query_id, matches, total) of a whole workload.  total: the sum of the matches' measures (over a single
        path, its SUM), read from trail views where a path has one ('trails'), from the measure columns ('elements'), or none (None).

        Patterns that read the same sources are answered `each` at a time by one conditional aggregation: small enough
        for compiled code, in one job all together.  Those over several parts, without views, share one scan of each part
        (`_across`).  They are put as SQL text, as building
        thousands of columns one by one takes longer than the query.
        """
        groups: dict[tuple, list[tuple[int, str, str]]] = {}
        across: dict[int, tuple[list[Element], list[Element]]] = {}
        empty = []
        plus = lambda e: (c if self._complete(e, self.measures[0]) else f"coalesce({c}, 0)") if (c := self.column(e, self.measures[0])) else "0"
        for k, p in enumerate(patterns):
            if any(e not in self.elements for e in p.elements):
                empty.append(k)
                continue
            chosen, single, _ = self._bits(p.elements, views)
            need, terms, read = self._need(single, chosen), [], []
            if totals == "trails" and len(ts := maximal(p)) == 1 and ts[0].edges:
                fits = [v for v in views if v.view_id in self.view_family and v.measure == self.measures[0]]
                read = tile(ts[0], fits, ("sum",))
                for x in read:
                    terms.append(f"coalesce({x.column('sum')}, 0)" if isinstance(x, View) else plus(x))
                    need |= self._need([], [x]) if isinstance(x, View) else self._need([x])
            elif totals:
                read = sorted(p.elements)
                terms, need = [plus(e) for e in read], need | self._need(p.elements)
            if len(need) > 1 and all(kind == "p" for kind, _ in need):
                across[k] = single, read
                continue
            bits = " AND ".join([v.bit for v in chosen] + [f"b_{self.id(e)}" for e in single]) or "true"
            groups.setdefault(tuple(sorted(need or {("p", q) for q in range(len(self.parts))})), []).append((k, bits, " + ".join(terms) or "0"))
        out = [self.spark.createDataFrame([(k, 0, 0) for k in empty], "query_id int, matches long, total long")] if empty else []
        for need, members in groups.items():
            frame = self.frame(need)
            for a in range(0, len(members), each):
                some = members[a : a + each]
                sums = [x for k, bits, value in some for x in (f"count_if({bits}) AS n{k}", f"coalesce(sum(CASE WHEN {bits} THEN {value} END), 0) AS v{k}")]
                rows = ", ".join(f"struct({k} AS query_id, n{k} AS matches, CAST(v{k} AS BIGINT) AS total)" for k, *_ in some)
                out.append(frame.selectExpr(*sums).selectExpr(f"inline(array({rows}))"))
        if across:
            out.append(self._across(across, plus))
        answer = reduce(lambda a, b: a.union(b), out) if out else self.spark.createDataFrame([], "query_id int, matches long, total long")
        return answer if totals else answer.drop("total")

    def _across(self, patterns: dict[int, tuple[list[Element], list[Element]]], plus: Callable[[Element], str]) -> DataFrame:
        """(query_id, matches, total) of patterns (elements, those whose measures are summed) over several parts each.

        A part is scanned once for all patterns and gives (rec_id, query_id, sum) where all bits are set that a pattern has
        in it; a trace matches if each of the pattern's parts gives such a row.  Only these rows are exchanged, and a plan has
        only the columns that are read.  (Joining the
        parts for each pattern reads a part as often as patterns need it, and plans thousands of columns for each.)
        """
        where: dict[int, list[tuple[str, str]]] = {}
        for k, (elements, read) in patterns.items():
            own: dict[int, tuple[list[str], list[str]]] = {}
            for e in elements:
                own.setdefault(self.elements[e].part, ([], []))[0].append(f"b_{self.id(e)}")
            for e in read:
                own[self.elements[e].part][1].append(plus(e))
            for p, (bits, terms) in own.items():
                on = " AND ".join(bits)
                where.setdefault(p, []).append((on, f"CASE WHEN {on} THEN struct({k} AS query_id, {len(own)} AS parts, CAST({' + '.join(terms) or '0'} AS BIGINT) AS v) END"))
        hits, wanted = [], {self.id(e) for elements, _ in patterns.values() for e in elements}
        for p, some in sorted(where.items()):
            columns = [c for c in self._columns(p) if c[1] in wanted]
            schema = f"rec_id {self.rec_type}, " + ", ".join(f"{c} {'long' if m else 'boolean'}" for c, _, m in columns)
            rows = self.spark.read.schema(schema).parquet(self._folder(self.parts[p])).where(" OR ".join(f"({on})" for on, _ in some)).selectExpr("rec_id", f"array({', '.join(x for _, x in some)}) AS x")
            hits.append(rows.selectExpr("rec_id", "inline(x)").where("query_id IS NOT NULL"))
        found = reduce(lambda a, b: a.union(b), hits).groupBy("rec_id", "query_id", "parts").agg(F.count("*").alias("n"), F.sum("v").alias("v")).where("n = parts").selectExpr("query_id", "1L AS n", "v")
        none = self.spark.createDataFrame([(k, 0, 0) for k in patterns], "query_id int, n long, v long")
        return found.union(none).groupBy("query_id").agg(F.sum("n").alias("matches"), F.sum("v").alias("total"))

    # ------------------------------------------------------------ views
    def materialize(self, views: Sequence[View]) -> Store:
        """A store with the views as well: a family of new columns for each set of parts that views span; nothing is rewritten.

        Views of an element that the store doesn't have are listed and never used.
        """
        new = replace(self, views=[*self.views, *views], families=list(self.families), view_family=dict(self.view_family))
        new.numbered = self.numbered
        new._write_views(views)
        return new

    def _write_views(self, views: Sequence[View], only: DataFrame | None = None) -> None:
        """only: the rec_ids of new traces, whose rows are added to families that are there."""
        home: dict[tuple, list[View]] = {}
        for v in views:
            if all(e in self.elements for e in v.items):
                home.setdefault(self.view_family[v.view_id] if only is not None else tuple(sorted(self._need(v.items))), []).append(v)
        for key, vs in home.items():
            need = self._need({e for v in vs for e in v.items})
            frames = []
            for kind, p in sorted(need):
                own = sorted({e for v in vs for e in v.items if self.elements[e].part == p})
                used = {self.column(e, v.measure) for v in vs if v.trail for e in v.trail.edges if self.elements[e].part == p} - {None}
                f = self.part(p).select("rec_id", *(f"b_{self.id(e)}" for e in own), *sorted(used))
                frames.append(f.join(only, "rec_id", "left_semi") if only is not None else f)
            frame = reduce(lambda a, b: a.join(b, "rec_id", "full"), frames)
            columns, bits = [], []
            for v in sorted(vs, key=lambda v: v.view_id):
                bit = self._all([F.coalesce(F.col(f"b_{self.id(e)}"), F.lit(False)) for e in sorted(v.items)])
                bits.append(F.col(v.bit))
                columns.append(bit.alias(v.bit))
                for partial in v.partials:
                    columns.append(F.when(bit, self._partial(v, partial)).alias(v.column(partial)))
            k = key if only is not None else len(self.families)
            table = self.families[k] if only is not None else self._table(f"v{uuid.uuid4().hex[:6]}")
            rows = frame.select("rec_id", *columns).where(reduce(lambda a, b: a | b, bits)).repartition(self.buckets, "rec_id")
            self._save(rows, table)
            if only is None:
                self.families.append(table)
                self.view_family |= {v.view_id: k for v in vs}

    def _partial(self, v: View, partial: str) -> Column:
        start, merge = PARTIALS[partial]
        ms = [self._m(e, v.measure) for e in v.trail.edges]
        if partial == "count":
            return merge([m.isNotNull().cast("long") for m in ms])
        if partial in ("sum", "sumsq") and not all(self._complete(e, v.measure) for e in v.trail.edges):
            return F.when(F.coalesce(*ms).isNotNull(), merge([F.coalesce(start(m), F.lit(0)) for m in ms]))
        return merge([start(m) for m in ms])

    def view(self, items: Iterable[Element], kind: str = "V", number: int | None = None) -> View:
        return View(len(self.views) + 1 if number is None else number, kind, frozenset(items))

    def trail_view(self, t: Trail, fold: Fold, number: int | None = None, measure: str | None = None) -> View:
        """A view of the fold's partials along t; the number of known measures too where some are unknown."""
        measure = measure or self.measures[0]
        loose = "count" in fold.partials and any(e in self.elements and not self._complete(e, measure) for e in t.edges)
        return View(len(self.views) + 1 if number is None else number, "T", frozenset(t.edges), t, fold.name, (*fold.stored, "count") if loose else fold.stored, measure)

    # ------------------------------------------------------------ cost measures
    def bytes(self) -> dict[str, int]:
        """Bytes on disk of the parts, of the view families and of the packed index."""
        out = {"parts": 0, "views": 0, "packed": 0}
        p = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.path)
        fs = p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        for f in fs.listStatus(p):
            name = f.getPath().getName()
            kind = "packed" if name == "packed" else {"p": "parts", "v": "views"}.get(name[0]) if name != "long" else None
            if kind:
                out[kind] += fs.getContentSummary(f.getPath()).getLength()
        return out

    def bitmaps(self, p: Pattern, views: Sequence[View] = ()) -> int:
        """Bit columns that matching p fetches."""
        chosen, single = cover(p.elements, views)
        return len(chosen) + len(single)

    def columns(self, p: Pattern, fold: Fold, views: Sequence[View] = ()) -> int:
        """Bit, measure and aggregate columns that a trail query fetches."""
        read = set()
        for t in maximal(p):
            for x in tile(t, views, fold.stored, fold.idempotent) if fold.stored else []:
                read |= {(x.view_id, c) for c in fold.stored} if isinstance(x, View) else {(x, "m")}
        return self.bitmaps(p, views) + len(read)
