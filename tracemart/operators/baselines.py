"""The competing layouts, each answering the same pattern; and the recursion over rows."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.pattern import Element, Pattern, element_name


def _names(items: Sequence[Element]) -> list[str]:
    return sorted(element_name(e) for e in items)


def triplet_join(long: DataFrame, items: Sequence[Element], hint: str | None = None, frequency: dict[str, int] | None = None) -> DataFrame:
    """Row triplets (rec_id, elem, m): one self join per further element, rarest element first."""
    names = sorted(_names(items), key=lambda n: ((frequency or {}).get(n, 0), n))
    sides = [long.where(F.col("elem") == n).select("rec_id", F.col("m").alias(n)) for n in names]
    out = reduce(lambda a, b: a.join(b.hint(hint) if hint else b, "rec_id"), sides)
    return out.select("rec_id", *(f"`{n}`" for n in sorted(names)))


def triplet_division(long: DataFrame, items: Sequence[Element]) -> DataFrame:
    """The same triplets by relational division: one exchange whatever the pattern's size."""
    names = _names(items)
    got = long.where(F.col("elem").isin(names)).groupBy("rec_id").agg(F.count_distinct("elem").alias("n"), *(F.max(F.when(F.col("elem") == n, F.col("m"))).alias(n) for n in names))
    return got.where(F.col("n") == len(names)).drop("n")


def division_answers(long: DataFrame, patterns: Sequence[Pattern]) -> DataFrame:
    """(query_id, matches, total) of a whole workload by one division: long rows meet the queries' elements.

    The queries' elements are joined as Catalyst sees fit: they are rows of the driver, not broadcast by force.
    """
    spark = long.sparkSession
    want = spark.createDataFrame([(k, element_name(e), len(p.elements)) for k, p in enumerate(patterns) for e in p.elements], "query_id int, elem string, size long")
    hit = long.join(want, "elem").groupBy("rec_id", "query_id", "size").agg(F.count("*").alias("n"), F.sum("m").alias("v")).where("n = size")
    ids = spark.createDataFrame([(k,) for k in range(len(patterns))], "query_id int")
    got = hit.groupBy("query_id").agg(F.count("*").alias("matches"), F.sum("v").alias("total"))
    return ids.join(got, "query_id", "left").select("query_id", F.coalesce("matches", F.lit(0)).alias("matches"), F.coalesce("total", F.lit(0)).alias("total"))


def joined_answers(patterns: Sequence[Pattern], match: Callable[[list[Element]], DataFrame]) -> DataFrame:
    """(query_id, matches, total) of a workload on a layout that matches one pattern at a time."""

    def one(k: int, p: Pattern) -> DataFrame:
        total = reduce(lambda a, b: a + b, [F.coalesce(F.col(f"`{n}`"), F.lit(0)) for n in p.names()])
        return match(sorted(p.elements)).agg(F.lit(k).alias("query_id"), F.count("*").alias("matches"), F.coalesce(F.sum(total), F.lit(0)).alias("total"))

    return reduce(lambda a, b: a.union(b), [one(k, p) for k, p in enumerate(patterns)])


def adjacency_map(long: DataFrame) -> DataFrame:
    """One nested row per trace with a map from element to measure; null elements are left out, of repeated ones the measures are summed."""
    one = long.where("elem IS NOT NULL").groupBy("rec_id", "elem").agg(F.sum("m").alias("m"))
    return one.groupBy("rec_id").agg(F.map_from_entries(F.collect_list(F.struct("elem", "m"))).alias("out"))


def adjacency_answers(nested: DataFrame, patterns: Sequence[Pattern], each: int = 8) -> DataFrame:
    """(query_id, matches, total) of a workload over nested rows: every trace's map is searched for every element."""
    out, text = [], lambda n: "'" + n.replace("\\", "\\\\").replace("'", "\\'") + "'"
    for a in range(0, len(patterns), each):
        sums, rows = [], []
        for k, p in enumerate(patterns[a : a + each], a):
            has = " AND ".join(f"map_contains_key(out, {text(n)})" for n in p.names()) or "true"
            total = " + ".join(f"coalesce(try_element_at(out, {text(n)}), 0)" for n in p.names()) or "0"
            sums += [f"count_if({has}) AS n{k}", f"coalesce(sum(CASE WHEN {has} THEN {total} END), 0) AS v{k}"]
            rows.append(f"struct({k} AS query_id, n{k} AS matches, CAST(v{k} AS BIGINT) AS total)")
        out.append(nested.selectExpr(*sums).selectExpr(f"inline(array({', '.join(rows)}))"))
    return reduce(lambda a, b: a.union(b), out)


def adjacency(long: DataFrame) -> DataFrame:
    """One nested row per trace, as a graph store holds it."""
    return long.groupBy("rec_id").agg(F.array_sort(F.collect_list(F.struct("elem", "m"))).alias("out"))


def adjacency_match(nested: DataFrame, items: Sequence[Element]) -> DataFrame:
    """Each trace's array is searched for every element: a full scan without a shuffle."""
    names = _names(items)

    def is_named(n: str):
        return lambda x: x["elem"] == n

    has = reduce(lambda a, b: a & b, [F.exists("out", is_named(n)) for n in names])
    get = lambda n: F.filter("out", is_named(n))[0]["m"]
    return nested.where(has).select("rec_id", *(get(n).alias(n) for n in names))


def write_predicates(long: DataFrame, path: str, mode: str = "error") -> None:
    """A two-column table per predicate (element): directories that a query's elements pick."""
    long.select("rec_id", "m", "elem").repartition("elem").write.mode(mode).partitionBy("elem").parquet(path)


def predicate_tables(spark: SparkSession, path: str, rec_type: str = "long") -> DataFrame:
    """All predicates' tables as one relation, whose folders are listed once; a filter on elem picks a folder."""
    return spark.read.schema(f"rec_id {rec_type}, m long, elem string").parquet(path)


def predicate_match(t: DataFrame, items: Sequence[Element]) -> DataFrame:
    """Star join of the elements' tables; t: predicate_tables()."""
    names = _names(items)
    return reduce(lambda a, b: a.join(b, "rec_id"), [t.where(F.col("elem") == n).select("rec_id", F.col("m").alias(n)) for n in names])


def full_scan(wide: DataFrame, columns: dict[str, str]) -> DataFrame:
    """No bits: the measures themselves tell presence.  columns: element name -> measure column."""
    has = reduce(lambda a, b: a & b, [F.col(c).isNotNull() for c in columns.values()])
    return wide.where(has).select("rec_id", *(F.col(c).alias(n) for n, c in sorted(columns.items())))


def recursive_paths(edges: DataFrame, start: str, end: str) -> DataFrame:
    """(rec_id, path, hops, cents): simple paths of any length from one node of a trace to another, by recursive SQL over rows.

    Hops between the same nodes are paths of their own.  Null nodes are on no path; a null measure makes the path's null.
    """
    edges.select("rec_id", "src", "dst", "cents").createOrReplaceTempView("__hops")
    return edges.sparkSession.sql(f"""
      WITH RECURSIVE walk(rec_id, node, p, cents) AS (
        SELECT rec_id, dst, array(src, dst), cents FROM __hops WHERE src = '{start}' AND dst <> '{start}'
        UNION ALL
        SELECT w.rec_id, h.dst, array_append(w.p, h.dst), w.cents + h.cents
        FROM walk w JOIN __hops h ON h.rec_id = w.rec_id AND h.src = w.node
        WHERE w.node <> '{end}' AND NOT array_contains(w.p, h.dst))
      SELECT rec_id, array_join(p, '>') AS path, CAST(size(p) - 1 AS BIGINT) AS hops, cents FROM walk WHERE node = '{end}'""")
