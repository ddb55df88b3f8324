"""The experiment workloads: each system's answers and costs as queries; the times are bench.py's.

Patterns are drawn from walks that exist, with a fixed integer generator, so that both
engines see the same ones.  A workload over generated traces has the generator in SQL; the
number of traces follows the given tables (a twelfth of the line items, at three sizes in X1).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import folds
from ..operators import baselines, fragments
from ..operators.store import Store, delete, work_dir
from ..plans import candidates, selection
from ..plans.pattern import Pattern, element_name
from ..plans.rewrite import View, cover
from ..plans.trail import maximal
from ..sources import tables, walks
from .base import C, J, S, kept, long_rows, query

#: Traces whose walks the workload's paths are drawn from.
POOL = 1000
QUERIES = 100


# ---------------------------------------------------------------- generated traces
def walk_sql(records: int | str, nodes: int, per_record: int, steps: int, name: str = "w") -> str:
    ways = ", ".join(str(w) for w in walks.neighbours(nodes))
    lcg = "({} * 1103515245 + 12345) % 2147483648"
    return f"""WITH RECURSIVE {name}ways AS (SELECT [{ways}] AS w),
{name}alk(rec_id, walk, step, src, dst, x, m) AS (
  SELECT rec_id, walk, CAST(0 AS BIGINT), CAST(-1 AS BIGINT), (x >> 16) % {nodes}, x, CAST(0 AS BIGINT)
  FROM (SELECT r.rec_id, k.walk, {lcg.format("(42 + 7919 * r.rec_id + 104729 * k.walk)")} AS x FROM (SELECT unnest(range({records})) AS rec_id) r, range({per_record}) k(walk))
  UNION ALL
  SELECT rec_id, walk, step + 1, dst, CAST(o[(y >> 16) % len(o) + 1] AS BIGINT), y, 1 + (y >> 8) % 1000
  FROM (SELECT {name}alk.*, {lcg.format("x")} AS y, w[dst + 1] AS o FROM {name}alk, {name}ways WHERE step < {steps})),
{name}u AS (SELECT rec_id, src || '->' || dst AS elem, CAST(sum(m) AS BIGINT) AS m FROM {name}alk WHERE step > 0 GROUP BY 1, 2)"""


def traces(spark: SparkSession, d: str) -> int:
    """How many traces W has beside the given tables: a twelfth of the line items."""
    return kept(spark, ("traces", d), lambda: tables.table(spark, d, "lineitem").count() // 12)


_N = "(SELECT count(*) // 12 FROM lineitem)"
W = walk_sql(_N, 300, 12, 8)
#: Long traces, for patterns of hundreds of edges.
LONG = {"per_record": 60, "steps": 16}
WL = walk_sql("(SELECT count(*) // 240 FROM lineitem)", 300, 60, 16)


def walk_store(spark: SparkSession, records: int, packed: bool = False, **options) -> Store:
    def make() -> Store:
        s = Store.build(walks.walk_elements(spark, records, **options), "store-W")
        if packed:
            s.build_packed()
        return s

    return kept(spark, ("W", records, packed, *sorted(options.items())), make)


def walk_rows(spark: SparkSession, records: int, **options) -> DataFrame:
    """The traces as row triplets, written once."""

    def make() -> str:
        path = f"{work_dir(spark)}/walk-rows-{records}-{spark.sparkContext.applicationId}-{'-'.join(map(str, options.values()))}"
        walks.walk_elements(spark, records, **options).write.mode("overwrite").parquet(path)
        return path

    return spark.read.schema("rec_id long, elem string, m long").parquet(kept(spark, ("walk rows", records, *sorted(options.items())), make))


def workload(kind: str = "uniform", n: int = QUERIES, theta: float = 1.0, low: int = 4, high: int = 7) -> list[Pattern]:
    """n path patterns that traces of W hold, from a pool of as many walked paths."""
    pool = walks.walked_paths(POOL, n, low, high)
    paths = pool if kind == "uniform" else walks.draw(pool, n, "zipf", theta)
    return [Pattern.of(zip(p, p[1:])) for p in paths]


def items_of(patterns: Sequence[Pattern]) -> list[frozenset]:
    return [p.elements for p in patterns]


def answers_sql(cte: str, table: str, patterns: Sequence[Pattern]) -> str:
    rows = ", ".join(f"({k}, '{element_name(e)}', {len(p.elements)})" for k, p in enumerate(patterns) for e in sorted(p.elements))
    return f"""{cte}, q(query_id, elem, size) AS (VALUES {rows}), hit AS (SELECT rec_id, query_id, CAST(sum(m) AS BIGINT) AS v FROM {table} JOIN q USING (elem) GROUP BY rec_id, query_id, size HAVING count(*) = size)
SELECT q.query_id, count(DISTINCT hit.rec_id) AS matches, CAST(coalesce(sum(v), 0) AS BIGINT) AS total FROM (SELECT DISTINCT query_id FROM q) q LEFT JOIN hit USING (query_id) GROUP BY 1"""


def sized_sql(cte: str, table: str, patterns: Sequence[Pattern], sizes: str) -> str:
    """answers_sql for the traces below each of some numbers; sizes: SELECT .. AS records."""
    rows = ", ".join(f"({k}, '{element_name(e)}', {len(p.elements)})" for k, p in enumerate(patterns) for e in sorted(p.elements))
    return f"""{cte}, z AS ({sizes}), q(query_id, elem, size) AS (VALUES {rows}), hit AS (SELECT rec_id, query_id, CAST(sum(m) AS BIGINT) AS v FROM {table} JOIN q USING (elem) GROUP BY rec_id, query_id, size HAVING count(*) = size)
SELECT records, q.query_id, count(hit.rec_id) AS matches, CAST(coalesce(sum(v), 0) AS BIGINT) AS total FROM z CROSS JOIN (SELECT DISTINCT query_id FROM q) q LEFT JOIN hit ON hit.query_id = q.query_id AND hit.rec_id < records GROUP BY 1, 2"""


@query("src_walks", walk_sql(200, 300, 12, 8) + " SELECT rec_id, walk, step, src, dst, m FROM walk WHERE step > 0")
def _(spark, d):
    return walks.walks(spark, 200)


@query("src_walks_source", walk_sql(50, 300, 12, 8) + " SELECT rec_id, walk, step, src, dst, m FROM walk WHERE step > 0")
def _(spark, d):
    spark.dataSource.register(walks.WalkSource)
    return spark.read.format("walks").option("records", 50).load()


_UNIFORM, _ZIPF = workload(), workload("zipf")
#: What the two systems answer that need a join for each element of each pattern.
FEW = _UNIFORM[:10]


# ---------------------------------------------------------------- one workload on every system
def predicate_tables(spark: SparkSession, records: int) -> DataFrame:
    def make() -> DataFrame:
        path = f"{work_dir(spark)}/walk-predicates-{records}-{spark.sparkContext.applicationId}"
        baselines.write_predicates(walk_rows(spark, records), path, "overwrite")
        return baselines.predicate_tables(spark, path)

    return kept(spark, ("walk predicates", records), make)


def adjacency_table(spark: SparkSession, records: int) -> DataFrame:
    def make() -> str:
        path = f"{work_dir(spark)}/walk-adjacency-{records}-{spark.sparkContext.applicationId}"
        baselines.adjacency_map(walk_rows(spark, records)).write.mode("overwrite").parquet(path)
        return path

    return spark.read.schema("rec_id long, out map<string, bigint>").parquet(kept(spark, ("walk adjacency", records), make))


#: System -> (query over the first `records` traces of W, patterns); every one has been laid out beforehand.
SYSTEMS: dict[str, tuple[Callable[[SparkSession, int, Sequence[Pattern]], DataFrame], Sequence[Pattern]]] = {
    "bits": (lambda spark, n, ps: walk_store(spark, n).answers(ps), _UNIFORM),
    "triplet_division": (lambda spark, n, ps: baselines.division_answers(walk_rows(spark, n), ps), _UNIFORM),
    "adjacency": (lambda spark, n, ps: baselines.adjacency_answers(adjacency_table(spark, n), ps), _UNIFORM),
    "triplet_joins": (lambda spark, n, ps: baselines.joined_answers(ps, lambda p: baselines.triplet_join(walk_rows(spark, n), p)), FEW),
    "predicate_joins": (lambda spark, n, ps: baselines.joined_answers(ps, lambda p: baselines.predicate_match(predicate_tables(spark, n), p)), FEW),
}


def three_sizes(n: int) -> tuple[int, int, int]:
    return n // 10, n // 2, n


for _name, (_run, _patterns) in SYSTEMS.items():

    @query(f"x1_{_name}", sized_sql(W, "wu", _patterns, f"SELECT {_N} // unnest([10, 2, 1]) AS records"))
    def _(spark, d, run=_run, ps=_patterns):
        """(records, query_id, matches, total) at a tenth, a half and all of the traces, measures fetched."""
        return reduce(lambda a, b: a.union(b), [run(spark, n, ps).select(F.lit(n).cast("long").alias("records"), "query_id", "matches", "total") for n in three_sizes(traces(spark, d))])


_C_QUERIES = [Pattern.parse(x) for x in ("9->6", "6->9->11", "{9->6, 6->9, 9->11}", "{9->14, 14->11, 9->6, 6->11}", "{9->9, 9->11, 11->9}", "{19->9, 9->19}", "{9->6, 6->9, 9->11, 11->9}")]


@query("x1_history_bits", answers_sql(C, "cu", _C_QUERIES))
def _(spark, d):
    from .base import store

    return store(spark, d, "C").answers(_C_QUERIES)


@query("x1_history_division", answers_sql(C, "cu", _C_QUERIES))
def _(spark, d):
    return baselines.division_answers(long_rows(spark, d, "C", False), _C_QUERIES)


def sized_pattern(size: int, rec: int = 0) -> Pattern:
    """A sub-graph of one long trace with `size` edges."""
    ways, found = walks.neighbours(300), {}
    for w in range(LONG["per_record"]):
        path = [str(n) for n, _ in walks.walk(rec, w, LONG["steps"], ways)]
        found |= dict.fromkeys(zip(path, path[1:]))
    if len(found) < size:
        raise ValueError(f"trace {rec} has {len(found)} edges")
    return Pattern.of(list(found)[:size])


SIZES = (1, 2, 5, 10, 50, 100, 250, 500)
_SIZED = [sized_pattern(n) for n in SIZES]


@query("x2_size_bits", answers_sql(WL, "wu", _SIZED))
def _(spark, d):
    """Matches against pattern size, of traces with up to 960 hops: they fall as patterns grow."""
    return walk_store(spark, traces(spark, d) // 20, **LONG).answers(_SIZED, each=2)


@query("x2_size_division", answers_sql(WL, "wu", _SIZED))
def _(spark, d):
    return baselines.division_answers(walk_rows(spark, traces(spark, d) // 20, **LONG), _SIZED)


def density_sql(records: int | str, elements: int, percent: int) -> str:
    return f"""SELECT rec_id, 'n' || e || '->x' AS elem, 1 + (y >> 8) % 1000 AS m FROM (SELECT rec_id, e, (((rec_id * 7919 + e * 104729 + 42) * 1103515245 + 12345) % 2147483648 * 1103515245 + 12345) % 2147483648 AS y FROM (SELECT unnest(range({records})) AS rec_id) r, range({elements}) x(e)) WHERE (y >> 12) % 100 < {percent}"""


DENSITIES = (5, 10, 20, 50)


def dense_patterns(percent: int) -> list[Pattern]:
    """Ten queries as dense as the data: of 20 elements that one trace in five-hundredths of all has, so many percent."""
    return [Pattern.of((f"n{e}", "x") for e in walks.density_row(rec, 1000, percent)[: max(1, percent // 5)]) for rec in range(10)]


def density_store(spark: SparkSession, records: int, percent: int) -> Store:
    return kept(spark, ("density", records, percent), lambda: Store.build(walks.density_elements(spark, records, 1000, percent), f"density-{percent}"))


def _density_sql() -> str:
    one = lambda p: answers_sql(f"WITH t AS ({density_sql('(SELECT count(*) // 240 FROM lineitem)', 1000, p)})", "t", dense_patterns(p))
    return " UNION ALL ".join(f"SELECT CAST({p} AS BIGINT) AS density, * FROM ({one(p)})" for p in DENSITIES)


@query("x3_density_bits", _density_sql())
def _(spark, d):
    """Patterns as dense as the traces, at four densities."""
    n = traces(spark, d) // 20
    return reduce(lambda a, b: a.union(b), [density_store(spark, n, p).answers(dense_patterns(p)).select(F.lit(p).cast("long").alias("density"), "query_id", "matches", "total") for p in DENSITIES])


@query("x3_density_division", _density_sql())
def _(spark, d):
    n = traces(spark, d) // 20
    return reduce(lambda a, b: a.union(b), [baselines.division_answers(walks.density_elements(spark, n, 1000, p), dense_patterns(p)).select(F.lit(p).cast("long").alias("density"), "query_id", "matches", "total") for p in DENSITIES])


def folder_bytes(spark: SparkSession, path: str) -> int:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p).getLength()


@query("x4_layout_bytes")
def _(spark, d):
    """Bytes on disk of each layout against density (sizes depend on the writer, so rows only)."""
    rows, n = [], traces(spark, d) // 20
    for p in DENSITIES:
        s = density_store(spark, n, p)
        s.build_packed()
        base, long = f"{s.path}/x", walks.density_elements(spark, n, 1000, p)
        long.repartition("rec_id").write.mode("overwrite").parquet(f"{base}-triplets")
        baselines.adjacency(long).write.mode("overwrite").parquet(f"{base}-adjacency")
        baselines.write_predicates(long, f"{base}-predicates", "overwrite")
        rows += [("wide", p, s.bytes()["parts"]), ("packed", p, s.bytes()["packed"])]
        rows += [(k, p, folder_bytes(spark, f"{base}-{k}")) for k in ("triplets", "adjacency", "predicates")]
    return spark.createDataFrame(rows, "layout string, density int, bytes long")


@query("x4_view_overhead")
def _(spark, d):
    """Bytes that views add, in percent of the parts: presence views and trail views, by budget."""
    rows, n = [], traces(spark, d)
    for k in (25, 50, 100):
        for kind in ("V", "T"):
            before, after = walk_store(spark, n).bytes(), with_views(spark, k, n, kinds=kind)
            size = sum(folder_bytes(spark, f"{after.path}/{t.split('_')[-1]}") for t in after.families)
            rows.append((kind, k, len(after.views), size, round(100 * size / before["parts"], 3)))
    return spark.createDataFrame(rows, "kind string, budget int, views int, bytes long, percent_of_parts double")


# ---------------------------------------------------------------- growing universes
DOMAINS = (1000, 5000, 20000)
_CLEAN = "translate({}, '[>', '()')"
_DOMAIN_SQL = f"""WITH bv AS (SELECT doc_id, string_split_regex(lower(text), '[ \n]+') AS w FROM documents), bx AS (SELECT doc_id, w, unnest(range(1, len(w) + 1)) AS i FROM bv), bt AS (SELECT doc_id, {_CLEAN.format('w[i]')} AS word, i FROM bx WHERE w[i] <> ''),
be AS (SELECT doc_id, lag(word) OVER (PARTITION BY doc_id ORDER BY i) AS a, word AS b FROM bt), bp AS (SELECT doc_id AS rec_id, a || '->' || b AS elem, count(*) AS m FROM be WHERE a IS NOT NULL GROUP BY 1, 2),
bf AS (SELECT elem, row_number() OVER (ORDER BY count(*) DESC, elem) AS k FROM bp GROUP BY elem), cells AS (SELECT rec_id, elem, m, k FROM bp JOIN bf USING (elem)),
dom AS (SELECT unnest([{', '.join(map(str, DOMAINS))}]) AS domain), mine AS (SELECT domain, rec_id, elem, k, row_number() OVER (PARTITION BY domain, rec_id ORDER BY k) AS up, row_number() OVER (PARTITION BY domain, rec_id ORDER BY k DESC) AS down, count(*) OVER (PARTITION BY domain, rec_id) AS n FROM cells JOIN dom ON k <= domain),
chosen AS (SELECT domain, rec_id AS query_id FROM (SELECT DISTINCT domain, rec_id FROM mine WHERE n >= 6) QUALIFY row_number() OVER (PARTITION BY domain ORDER BY rec_id) <= 20), q AS (SELECT m.domain, c.query_id, m.elem FROM chosen c JOIN mine m ON m.domain = c.domain AND m.rec_id = c.query_id WHERE up <= 3 OR down <= 3),
hit AS (SELECT q.domain, q.query_id, cells.rec_id, CAST(sum(m) AS BIGINT) AS v FROM q JOIN cells USING (elem) GROUP BY ALL HAVING count(*) = 6)
SELECT CAST(domain AS BIGINT) AS domain, query_id, count(*) AS matches, CAST(sum(v) AS BIGINT) AS total FROM hit GROUP BY ALL"""


def word_pairs(spark: SparkSession, d: str, only: DataFrame | None = None) -> DataFrame:
    """(rec_id, elem, m): a document's neighbouring words with their number; [ and > in words are replaced.  only: doc_ids.

    Rows that share a doc_id are one document, their words in the order of their places; other documents
    are taken apart block by block (`domain_cells`).
    """
    v = tables.words(spark, d).withColumn("node", F.expr(_CLEAN.format("node")))
    if only is not None:
        v = v.join(only, F.col("rec_id").eqNullSafe(F.col("doc_id")), "left_semi")
    w = Window.partitionBy("rec_id").orderBy("at")
    return v.select("rec_id", F.lag("node").over(w).alias("a"), F.col("node").alias("b")).where("a IS NOT NULL").groupBy("rec_id", F.concat("a", F.lit("->"), "b").alias("elem")).agg(F.count("*").alias("m"))


#: Text that is taken apart at once, and the pairs that may be candidates for the most frequent ones.
_TEXT_BYTES = 8 << 20
MOST_CANDIDATES = 200_000
_CELL = "rec_id long, elem string, m long"


def _pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.Array, pa.Array, np.ndarray, np.ndarray, np.ndarray]]:
    """From (doc_id, text split by single spaces): ids, distinct words, and for each place in a document its row and its two words' numbers."""
    for batch in batches:
        todo = [batch]
        while todo:
            b = todo.pop()
            half = b.num_rows // 2
            if half and b.nbytes > _TEXT_BYTES:
                todo += [b.slice(half), b.slice(0, half)]
                continue
            lists = pc.split_pattern(b.column(1), " ")
            words, row = lists.flatten(), pc.list_parent_indices(lists)
            there = pc.not_equal(words, "")
            code, row = words.filter(there).dictionary_encode(), row.filter(there).to_numpy()
            if half and len(code.dictionary) ** 2 * b.num_rows >= 1 << 63:  # a pair and its row have to fit a number
                todo += [b.slice(half), b.slice(0, half)]
                continue
            at = code.indices.to_numpy()
            same = row[:-1] == row[1:]
            yield b.column(0), code.dictionary, row[:-1][same], at[:-1][same], at[1:][same]


def _runs(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct values, ascending, and their numbers; sorts in place."""
    x.sort()
    first = np.flatnonzero(np.concatenate(([True], x[1:] != x[:-1]))) if len(x) else np.zeros(0, np.int64)
    return x[first], np.diff(np.append(first, len(x)))


def _count_pairs(least: int = 0, total: int = 1, most: int | None = None) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """(elem, n, documents): how many of the documents at hand have a pair, of pairs that as large a share of these have as `least` is of `total`; the `most` frequent ones if given."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, words, row, a, b in _pairs(batches):
            size, rows = len(words), len(ids)
            pairs, n = _runs(_runs((a.astype(np.int64) * size + b) * rows + row)[0] // rows)
            enough = n * total >= least * rows
            pairs, n = pairs[enough], n[enough]
            if most is not None and len(n) > most:
                top = np.argpartition(n, len(n) - most)[-most:]
                pairs, n = pairs[top], n[top]
            for i in range(0, len(pairs), 100_000):
                x = pairs[i : i + 100_000]
                elem = pc.binary_join_element_wise(words.take(pa.array(x // size)), words.take(pa.array(x % size)), "->")
                yield pa.RecordBatch.from_arrays([elem, pa.array(n[i : i + 100_000]), pa.array(np.full(len(x), rows))], ["elem", "n", "documents"])

    return count


def _keep_pairs(elems: Sequence[str]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """(rec_id, elem, m) of the given pairs."""

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        both = [e.split("->") for e in elems]
        vocabulary = pa.array(sorted({w for ab in both for w in ab}), pa.string())
        of = {w: i for i, w in enumerate(vocabulary.to_pylist())}
        keys = np.array([of[a] * len(of) + of[b] for a, b in both], np.int64)
        order = np.argsort(keys)
        keys, names = keys[order], pa.array(elems, pa.string()).take(pa.array(order))
        for ids, words, row, a, b in _pairs(batches):
            known = pc.fill_null(pc.index_in(words, vocabulary), -1).to_numpy(zero_copy_only=False).astype(np.int64)
            a, b = known[a], known[b]
            both_known = (a >= 0) & (b >= 0)
            key, row = a[both_known] * len(of) + b[both_known], row[both_known]
            at = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
            hit = keys[at] == key
            cells, m = _runs(row[hit].astype(np.int64) * len(keys) + at[hit])
            for i in range(0, len(cells), 100_000):
                x = cells[i : i + 100_000]
                yield pa.RecordBatch.from_arrays([ids.take(pa.array(x // len(keys))), names.take(pa.array(x % len(keys))), pa.array(m[i : i + 100_000])], ["rec_id", "elem", "m"])

    return keep


def domain_cells(spark: SparkSession, d: str) -> DataFrame:
    """(rec_id, elem, m, k) of the most frequent word pairs, k their rank; written once.

    All pairs are many times the input, so that only those which can be frequent enough are exchanged.  The sums of each
    block's most frequent pairs give a number of documents that the last pair sought has at least; blocks report pairs
    with their share of that number.  A pair's sum and the shares of blocks that don't report it bound its number from above, and
    those whose bound reaches the last one's sum are counted exactly.  Where these are too many, all pairs are reported.
    """

    def make() -> str:
        path, size = f"{work_dir(spark)}/domain-{abs(hash(d))}-{spark.sparkContext.applicationId}", max(DOMAINS)
        docs = tables.table(spark, d, "documents")
        by_id = docs.groupBy("doc_id").count()
        again = by_id.where("count > 1").select("doc_id")
        total, many = by_id.agg(F.count("*"), F.coalesce(F.sum((F.col("count") > 1).cast("long")), F.lit(0))).first()
        repeated = word_pairs(spark, d, again) if many else None
        if many:
            docs = docs.alias("x").join(again.alias("y"), F.expr("x.doc_id <=> y.doc_id"), "left_anti")
        texts = docs.select("doc_id", F.translate(F.lower("text"), "[>\n", "() ").alias("text"))
        count = "elem string, n long, documents long"

        def reported(least: int) -> DataFrame:
            found = texts.mapInArrow(_count_pairs(least, total), count)
            if many:
                found = found.union(repeated.groupBy("elem").agg(F.count("*").alias("n")).where(F.col("n") * total >= least * many).select("elem", "n", F.lit(many).cast("long")))
            found.groupBy("elem").agg(F.sum("n").alias("n"), F.sum("documents").alias("documents")).write.mode("overwrite").parquet(f"{path}/sums")
            return spark.read.schema(count).parquet(f"{path}/sums")

        def cells(elems: Sequence[str]) -> DataFrame:
            if not elems:
                return spark.createDataFrame([], _CELL)
            found = texts.mapInArrow(_keep_pairs(elems), _CELL)
            return found.union(repeated.join(F.broadcast(spark.createDataFrame([(e,) for e in elems], "elem string")), "elem").select("rec_id", "elem", "m")) if many else found

        def last(sums: DataFrame) -> int:
            """The number of the last pair sought, by these sums; 0 if they have fewer pairs."""
            n, least = sums.orderBy(F.desc("n")).limit(size).agg(F.count("*"), F.min("n")).first()
            return least if n == size else 0

        least = last(texts.mapInArrow(_count_pairs(most=size), count).groupBy("elem").agg(F.sum("n").alias("n")))
        some: list[str] | None = None
        if least:
            sums = reported(least)
            able = sums.where(F.col("n") * total + least * (total - F.col("documents")) >= last(sums) * total)
            some = [r["elem"] for r in able.select("elem").limit(MOST_CANDIDATES + 1).collect()]
        if some is None or len(some) > MOST_CANDIDATES:
            some = [r["elem"] for r in reported(0).orderBy(F.desc("n"), "elem").limit(size).select("elem").collect()]
        delete(spark, f"{path}/sums")
        cells(some).write.mode("overwrite").parquet(f"{path}/candidates")
        kept_cells = spark.read.schema(_CELL).parquet(f"{path}/candidates")
        top = kept_cells.groupBy("elem").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "elem").limit(size).collect()
        ranked = spark.createDataFrame([(r["elem"], k + 1) for k, r in enumerate(top)], "elem string, k int")
        kept_cells.join(F.broadcast(ranked), "elem").select("rec_id", "elem", "m", "k").write.mode("overwrite").parquet(f"{path}/cells")
        delete(spark, f"{path}/candidates")
        return f"{path}/cells"

    return spark.read.schema(f"{_CELL}, k int").parquet(kept(spark, ("domain cells", d), make))


def domain_workload(spark: SparkSession, d: str, domain: int) -> dict[int, Pattern]:
    """For each of 20 documents its three most and three least frequent pairs within the domain: patterns over many parts."""
    from ..plans.pattern import parse_element

    mine = domain_cells(spark, d).where((F.col("k") <= domain) & F.col("rec_id").isNotNull())
    ids = [r["rec_id"] for r in mine.groupBy("rec_id").count().where("count >= 6").orderBy("rec_id").limit(20).collect()]
    w = Window.partitionBy("rec_id")
    ends = mine.where(F.col("rec_id").isin(ids)).select("rec_id", "elem", F.row_number().over(w.orderBy("k")).alias("up"), F.row_number().over(w.orderBy(F.desc("k"))).alias("down")).where("up <= 3 OR down <= 3")
    found: dict[int, list] = {}
    for r in ends.collect():
        found.setdefault(r["rec_id"], []).append(parse_element(r["elem"]))
    return {i: Pattern.of(found[i]) for i in sorted(found)}


#: Traces in a bucket of the domains' parts: a file of 2000 columns costs the same for a few rows as for thousands.
BUCKET = 20_000


def domain_store(spark: SparkSession, d: str) -> Store:
    """The pairs in parts of 1000 columns, the most frequent ones first: a domain is the first parts of it, as a store of its own would have them."""

    def make() -> Store:
        cells = domain_cells(spark, d)
        buckets = min(int(spark.conf.get("spark.sql.shuffle.partitions")), 1 + tables.table(spark, d, "documents").count() // BUCKET)
        return Store.build(cells, "domain", 1000, "frequency", buckets=buckets, unique=True, files=work_dir(spark).startswith("file:"))

    return kept(spark, ("domain store", d), make)


def _named(answers: DataFrame, ids: Sequence[int]) -> DataFrame:
    names = answers.sparkSession.createDataFrame(list(enumerate(ids)), "query_id int, id long")
    return answers.join(F.broadcast(names), "query_id").select(F.col("id").alias("query_id"), "matches", "total")


def _domains(spark: SparkSession, d: str, run: Callable[[int, list[Pattern]], DataFrame]) -> DataFrame:
    out = []
    for n in DOMAINS:
        w = domain_workload(spark, d, n)
        out.append(_named(run(n, list(w.values())), list(w)).select(F.lit(n).cast("long").alias("domain"), "query_id", "matches", "total"))
    return reduce(lambda a, b: a.union(b), out)


@query("x5_domain_bits", _DOMAIN_SQL)
def _(spark, d):
    """The most frequent word pairs of the documents as ever larger universes: patterns over 1, 5 and 20 parts, put together by record."""
    return _domains(spark, d, lambda n, ps: domain_store(spark, d).answers(ps))


@query("x5_domain_division", _DOMAIN_SQL)
def _(spark, d):
    return _domains(spark, d, lambda n, ps: baselines.division_answers(domain_cells(spark, d).where(F.col("k") <= n).drop("k"), ps))


# ---------------------------------------------------------------- view budgets
BUDGETS = (0, 10, 25, 50, 75, 100)


def presence_costs(patterns: Sequence[Pattern], budgets: Sequence[int] = BUDGETS, **options) -> list[tuple[int, int, int]]:
    """(budget, views picked, bits fetched by the workload)."""
    w = items_of(patterns)
    pool = candidates.closure(w)
    out = []
    for k in budgets:
        views = [View(i, "V", p.items) for i, p in enumerate(selection.greedy(w, pool, k, **options))]
        out.append((k, len(views), sum(len(c) + len(s) for c, s in (cover(q, views) for q in w))))
    return out


def trail_costs(patterns: Sequence[Pattern], budgets: Sequence[int] = BUDGETS, **options) -> list[tuple[int, int, int]]:
    """(budget, views picked, bit, measure and aggregate columns fetched by the workload)."""
    w = [maximal(p) for p in patterns]
    pool = candidates.trails(w)
    empty = Store(None, "", {}, [])
    out = []
    for k in budgets:
        views = [View(i, "T", p.items, p.trail, "SUM", ("sum",)) for i, p in enumerate(selection.greedy_trails(w, pool, k, **options))]
        out.append((k, len(views), sum(empty.columns(p, folds.SUM, views) for p in patterns)))
    return out


@query("x6_presence_budget")
def _(spark, d):
    return spark.createDataFrame([("uniform", rule, *r) for rule, o in (("literal", {}), ("no_stop", {"stop_on_atomic": False}), ("saved", {"gain": "saved_fetches"})) for r in presence_costs(_UNIFORM, **o)], "kind string, rule string, budget int, views int, bits int")


@query("x7_trail_budget")
def _(spark, d):
    return spark.createDataFrame([("uniform", *r) for r in trail_costs(_UNIFORM, stop_on_atomic=False)], "kind string, budget int, views int, columns int")


@query("x8_zipf_budget")
def _(spark, d):
    rows = []
    for theta in (0.5, 1.0, 1.5):
        w = workload("zipf", theta=theta)
        base_b, base_t = presence_costs(w, (0,))[0][2], trail_costs(w, (0,))[0][2]
        rows += [(theta, k, round(b / base_b, 4), round(t / base_t, 4)) for (k, _, b), (_, _, t) in zip(presence_costs(w, stop_on_atomic=False), trail_costs(w, stop_on_atomic=False))]
    return spark.createDataFrame(rows, "theta double, budget int, relative_bits double, relative_columns double")


def _paths_sql(patterns: Sequence[Pattern]) -> str:
    rows = ", ".join(f"({k}, [{', '.join(repr(n) for n in maximal(p)[0].nodes)}])" for k, p in enumerate(patterns))
    return f"p(q, nodes) AS (VALUES {rows})"


def _candidates_sql(patterns: Sequence[Pattern]) -> str:
    """Every query and every intersection of queries, with the number of queries that contain it."""
    rows = ", ".join(f"({k}, [{', '.join(repr(n) for n in p.names())}])" for k, p in enumerate(patterns))
    return f"""WITH RECURSIVE q(q, items) AS (VALUES {rows}), c AS (SELECT DISTINCT items FROM q UNION SELECT list_sort(list_intersect(c.items, q.items)) FROM c, q WHERE len(list_intersect(c.items, q.items)) > 1),
s AS (SELECT c.items, count(*) AS support FROM c, q WHERE len(list_intersect(c.items, q.items)) = len(c.items) GROUP BY 1)
SELECT CAST(k AS BIGINT) AS min_sup, count(items) AS candidates FROM range(1, 11) r(k) LEFT JOIN s ON support >= k GROUP BY 1"""


def _trail_candidates_sql(patterns: Sequence[Pattern]) -> str:
    """Pieces of two edges or more between ends of paths and nodes where paths part or meet."""
    return f"""WITH {_paths_sql(patterns)}, u AS (SELECT DISTINCT nodes FROM p), e AS (SELECT nodes, nodes[i] AS a, nodes[i + 1] AS b FROM (SELECT nodes, unnest(range(1, len(nodes))) AS i FROM u)),
marks AS (SELECT nodes[1] AS n FROM u UNION SELECT nodes[-1] FROM u UNION SELECT a FROM e GROUP BY a HAVING count(DISTINCT b) > 1 AND count(DISTINCT nodes) > 1 UNION SELECT b FROM e GROUP BY b HAVING count(DISTINCT a) > 1 AND count(DISTINCT nodes) > 1),
places AS (SELECT q, nodes, i FROM (SELECT q, nodes, unnest(range(1, len(nodes) + 1)) AS i FROM p) x JOIN marks ON nodes[i] = n),
pieces AS (SELECT a.nodes[a.i:b.i] AS piece, count(DISTINCT a.q) AS support FROM places a JOIN places b ON a.q = b.q AND b.i - a.i > 1 GROUP BY 1)
SELECT CAST(k AS BIGINT) AS min_sup, count(piece) AS candidates FROM range(1, 11) r(k) LEFT JOIN pieces ON support >= k GROUP BY 1"""


for _kind, _w in (("uniform", _UNIFORM), ("zipf", _ZIPF)):

    @query(f"x9_candidates_{_kind}", _candidates_sql(_w))
    def _(spark, d, w=_w):
        """Presence candidates against minSup, by frequent item sets without those that a larger one replaces."""
        return spark.createDataFrame([(k, len(candidates.presence(items_of(w), k))) for k in range(1, 11)], "min_sup long, candidates long")

    @query(f"x9_trail_candidates_{_kind}", _trail_candidates_sql(_w))
    def _(spark, d, w=_w):
        return spark.createDataFrame([(k, len(candidates.trails([maximal(p) for p in w], min_sup=k))) for k in range(1, 11)], "min_sup long, candidates long")


def with_views(spark: SparkSession, k: int, records: int, patterns: Sequence[Pattern] = _UNIFORM, kinds: str = "VT") -> Store:
    """W with up to k presence views and k trail views (SUM), picked greedily for the patterns."""

    def make() -> Store:
        w, views = items_of(patterns), []
        if "V" in kinds:
            views += [View(i + 1, "V", p.items) for i, p in enumerate(selection.greedy(w, candidates.closure(w), k, stop_on_atomic=False))]
        if "T" in kinds:
            t = [maximal(p) for p in patterns]
            views += [View(len(views) + i + 1, "T", p.items, p.trail, "SUM", ("sum",)) for i, p in enumerate(selection.greedy_trails(t, candidates.trails(t), k, stop_on_atomic=False))]
        return walk_store(spark, records).materialize(views)

    return kept(spark, ("W views", k, records, kinds, "|".join(sorted(map(str, patterns)))), make)


#: Answers of a workload from W with so many views of either kind; bench.py times the same.
for _kind, _w in (("uniform", _UNIFORM), ("zipf", _ZIPF)):
    for _k in (0, 50, 100):
        _x = "x8_zipf" if _kind == "zipf" else "x6"

        @query(f"{_x}_patterns_{_k}_views", answers_sql(W, "wu", _w))
        def _(spark, d, k=_k, w=_w):
            """Patterns with their measures fetched; presence views stand in for bits."""
            s = with_views(spark, k, traces(spark, d), w, "V") if k else walk_store(spark, traces(spark, d))
            return s.answers(w, s.views)

        @query(f"{'x8_zipf' if _kind == 'zipf' else 'x7'}_trails_{_k}_views", answers_sql(W, "wu", _w))
        def _(spark, d, k=_k, w=_w):
            """SUM along the patterns' paths; trail views stand in for bits and measures."""
            s = with_views(spark, k, traces(spark, d), w, "T") if k else walk_store(spark, traces(spark, d))
            return s.answers(w, s.views, "trails")


def mined(spark: SparkSession, records: int) -> dict[str, list[frozenset]]:
    """Fragments of W by training sample, best first: mined over all elements of the sampled traces, from 2 % of them on."""
    long, w, out = walk_rows(spark, records), items_of(_UNIFORM), {}
    for mode, sample in (("Q", fragments.sample_answers(long, w)), ("Q+D", fragments.sample_mixed(long, w))):
        n = sample.select("rec_id").distinct().count()
        out[mode] = [fragments.as_items(f) for f in fragments.discriminative(fragments.mine(sample, max(2, n // 50), 3), 1.1, 100)]
    return out


def fragment_costs(spark: SparkSession, records: int, budgets: Sequence[int] = (10, 25, 50, 100)) -> list[tuple]:
    """(mode, columns, bits, trail columns): fragments by training sample, views, and both."""
    w, trails = items_of(_UNIFORM), [maximal(p) for p in _UNIFORM]
    rows, empty = [], Store(None, "", {}, [])
    picks_v, picks_t = selection.greedy(w, candidates.closure(w), max(budgets), stop_on_atomic=False), selection.greedy_trails(trails, candidates.trails(trails), max(budgets), stop_on_atomic=False)
    found = kept(spark, ("mined", records), lambda: mined(spark, records))
    for k in budgets:
        sets = {m: [View(i, "F", f) for i, f in enumerate(fs[:k])] for m, fs in found.items()}
        sets["views"] = [View(1000 + i, "V", p.items) for i, p in enumerate(picks_v[:k])]
        sets["Q and views"] = sets["Q"][: k // 2] + sets["views"][: k - k // 2]
        for mode, vs in sets.items():
            tv = [View(2000 + i, "T", p.items, p.trail, "SUM", ("sum",)) for i, p in enumerate(picks_t[: k // 2])] if "views" in mode else []
            rows.append((mode, k, sum(len(c) + len(s) for c, s in (cover(q, vs) for q in w)), sum(empty.columns(p, folds.SUM, [*vs, *tv]) for p in _UNIFORM)))
    return rows


@query("x10_fragments")
def _(spark, d):
    rows = kept(spark, ("fragment costs", d), lambda: fragment_costs(spark, traces(spark, d) // 10))
    return spark.createDataFrame(rows, "mode string, budget int, bits int, trail_columns int")


@query("x11_fragments_trails")
def _(spark, d):
    rows = kept(spark, ("fragment costs", d), lambda: fragment_costs(spark, traces(spark, d) // 10))
    return spark.createDataFrame([(m, k, t) for m, k, _, t in rows], "mode string, budget int, trail_columns int")


_STATS = "SELECT '{0}' AS name, count(*) AS records, min(n) AS lo, max(n) AS hi, CAST(sum(n) AS BIGINT) AS measures FROM (SELECT rec_id, count(*) AS n FROM {1} GROUP BY 1)"


@query("x12_statistics", f"{W}, {S.removeprefix('WITH RECURSIVE ')}, {C.removeprefix('WITH RECURSIVE ')}, {J.removeprefix('WITH RECURSIVE ')} " + " UNION ALL ".join(_STATS.format(a, b) for a, b in (("W", "wu"), ("S", "su"), ("C", "cu"), ("J", "ju"))))
def _(spark, d):
    out = None
    for name, rows in (("W", walk_rows(spark, traces(spark, d))), *((s, long_rows(spark, d, s, False)) for s in "SCJ")):
        one = rows.groupBy("rec_id").agg(F.count("*").alias("n")).agg(F.lit(name).alias("name"), F.count("*").alias("records"), F.min("n").alias("lo"), F.max("n").alias("hi"), F.sum("n").alias("measures"))
        out = one if out is None else out.union(one)
    return out


@query("c16_density", f"{C} SELECT rec_id, round(count(*) * 1.0 / (SELECT count(DISTINCT elem) FROM cu), 6) AS density FROM cu GROUP BY rec_id")
def _(spark, d):
    e = long_rows(spark, d, "C", False)
    n = e.agg(F.count_distinct("elem").alias("all"))
    return e.groupBy("rec_id").agg(F.count("*").alias("n")).crossJoin(F.broadcast(n)).select("rec_id", F.round(F.col("n") / F.col("all"), 6).alias("density"))


