"""Generated traces: random walks on a base graph, with an integer generator that SQL can repeat."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

from ..plans.pattern import flatten_walk

A, C, M = 1103515245, 12345, 1 << 31


def step(x: int) -> int:
    return (A * x + C) % M


def neighbours(n: int) -> list[list[int]]:
    """Ascending out-neighbours of each node of the base graph on n nodes."""
    return [sorted({(u + 1) % n, (u + 17) % n, (2 * u + 5) % n} - {u}) for u in range(n)]


def walk(rec: int, number: int, steps: int, ways: Sequence[Sequence[int]]) -> list[tuple[int, int]]:
    """(node, measure of the hop that led there) of one walk; the first node has measure 0."""
    x = step(42 + 7919 * rec + 104729 * number)
    out = [((x >> 16) % len(ways), 0)]
    for _ in range(steps):
        x = step(x)
        out.append((ways[out[-1][0]][(x >> 16) % len(ways[out[-1][0]])], 1 + (x >> 8) % 1000))
    return out


def walks(spark: SparkSession, records: int, nodes: int = 300, per_record: int = 12, steps: int = 8, parts: int | None = None) -> DataFrame:
    """(rec_id, walk, step, src, dst, m) hops, made inside one projection: no shuffle, no Python."""
    ways = F.array(*(F.array(*map(F.lit, w)) for w in neighbours(nodes)))

    def lcg(x: Column) -> Column:
        return (x * F.lit(A).cast("long") + F.lit(C)) % F.lit(M).cast("long")

    def advance(acc: Column, _: Column) -> Column:
        x = lcg(acc["x"])
        options = F.element_at(ways, (acc["node"] + 1).cast("int"))
        to = F.element_at(options, (F.shiftright(x, 16) % F.size(options) + 1).cast("int"))
        hop = F.struct((F.size(acc["hops"]) + 1).cast("long").alias("step"), acc["node"].cast("long").alias("src"), to.cast("long").alias("dst"), (F.shiftright(x, 8) % 1000 + 1).alias("m"))
        return F.struct(x.alias("x"), to.cast("long").alias("node"), F.concat(acc["hops"], F.array(hop)).alias("hops"))

    ids = spark.range(0, records * per_record, 1, parts) if parts else spark.range(records * per_record)
    ids = ids.select(F.expr(f"id div {per_record}").alias("rec_id"), (F.col("id") % per_record).alias("walk"))
    x0 = lcg(F.lit(42).cast("long") + F.col("rec_id") * 7919 + F.col("walk") * 104729)
    start = F.struct(F.col("x0").alias("x"), (F.shiftright("x0", 16) % nodes).alias("node"), F.expr("cast(array() as array<struct<step: bigint, src: bigint, dst: bigint, m: bigint>>)").alias("hops"))
    done = ids.withColumn("x0", x0).withColumn("hops", F.aggregate(F.sequence(F.lit(1), F.lit(steps)), start, advance, lambda acc: acc["hops"]))
    return done.select("rec_id", "walk", F.inline("hops"))


def walk_elements(spark: SparkSession, records: int, flatten: bool = False, **options) -> DataFrame:
    """(rec_id, elem, m): distinct edges of each trace, measures of repeats summed; flattened copies on demand."""
    w = walks(spark, records, **options)
    if not flatten:
        return w.groupBy("rec_id", F.concat_ws("->", F.col("src").cast("string"), F.col("dst").cast("string")).alias("elem")).agg(F.sum("m").alias("m"))
    return w.groupBy("rec_id", F.concat(F.col("src").cast("string"), F.lit("#1->"), F.col("dst").cast("string"), F.lit("#1")).alias("elem")).agg(F.sum("m").alias("m"))


def draw(pool: Sequence, n: int, dist: str = "uniform", theta: float = 1.0, seed: int = 42) -> list:
    """n draws from the pool in its text order, uniformly or by Zipf's law over ranks."""
    pool = sorted(pool, key=str)
    weight = [1.0 if dist == "uniform" else (i + 1) ** -theta for i in range(len(pool))]
    total, out, x = sum(weight), [], step(seed)
    for _ in range(n):
        x = step(x)
        at, k = x / M * total, 0
        while k + 1 < len(pool) and at >= weight[k]:
            at -= weight[k]
            k += 1
        out.append(pool[k])
    return out


def walked_paths(records: int, count: int, low: int, high: int, nodes: int = 300, seed: int = 42, flatten: bool = False) -> list[list[str]]:
    """Paths of low..high edges that traces really hold: simple prefixes of their walks."""
    ways, out, x = neighbours(nodes), [], step(seed)
    while len(out) < count:
        x = step(x)
        rec = (x >> 8) % records
        x = step(x)
        size = low + (x >> 16) % (high - low + 1)
        path = [str(n) for n, _ in walk(rec, (x >> 4) % 12, 8, ways)][: size + 1]
        if len(set(path)) == len(path) > low:
            out.append(flatten_walk(path) if flatten else path)
    return out


def density_elements(spark: SparkSession, records: int, elements: int, percent: int) -> DataFrame:
    """(rec_id, elem, m): each element in about percent % of the traces, by an integer hash."""
    base = spark.range(records).select(F.col("id").alias("rec_id"), F.explode(F.sequence(F.lit(0), F.lit(elements - 1))).alias("e"))
    x = ((F.col("rec_id") * 7919 + F.col("e") * 104729 + 42) * F.lit(A).cast("long") + C) % F.lit(M).cast("long")
    y = (x * F.lit(A).cast("long") + C) % F.lit(M).cast("long")
    return base.withColumn("y", y).where((F.shiftright("y", 12) % 100) < percent).select("rec_id", F.concat(F.lit("n"), F.col("e").cast("string"), F.lit("->x")).alias("elem"), (F.shiftright("y", 8) % 1000 + 1).alias("m"))


def density_row(rec: int, elements: int, percent: int) -> list[int]:
    """The elements of one of density_elements' traces, in order."""
    return [e for e in range(elements) if (step(step(rec * 7919 + e * 104729 + 42)) >> 12) % 100 < percent]


class _Range(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.o = options

    def partitions(self):
        n, k = int(self.o.get("records", 100)), int(self.o.get("partitions", 4))
        return [_Range(i * n // k, (i + 1) * n // k) for i in range(k)]

    def read(self, p: _Range):
        ways = neighbours(int(self.o.get("nodes", 300)))
        for rec in range(p.low, p.high):
            for w in range(int(self.o.get("per_record", 12))):
                path = walk(rec, w, int(self.o.get("steps", 8)), ways)
                for i, ((a, _), (b, m)) in enumerate(zip(path, path[1:])):
                    yield rec, w, i + 1, a, b, m


class _Stream(SimpleDataSourceStreamReader):
    """Each batch has the next `batch` records; it ends after `records`."""

    def __init__(self, options: dict):
        self.o = options

    def initialOffset(self):
        return {"at": 0}

    def read(self, start: dict):
        end = min(start["at"] + int(self.o.get("batch", 20)), int(self.o.get("records", 100)))
        return self.readBetweenOffsets(start, {"at": end}), {"at": end}

    def readBetweenOffsets(self, start: dict, end: dict):
        return iter(_Reader(self.o).read(_Range(start["at"], end["at"])))


class WalkSource(DataSource):
    """spark.read.format('walks') / readStream: the generator as a source."""

    @classmethod
    def name(cls):
        return "walks"

    def schema(self):
        return "rec_id long, walk long, step long, src long, dst long, m long"

    def reader(self, schema):
        return _Reader(self.options)

    def simpleStreamReader(self, schema):
        return _Stream(self.options)
