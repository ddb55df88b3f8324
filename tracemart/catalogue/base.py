"""The registry of named queries, the trace sets as SQL, and stores kept per table directory."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import ingest
from ..operators.store import Store
from ..plans.pattern import Pattern, element_name
from ..plans.trail import Trail, maximal
from ..sources import tables

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable:
    def add(f: Callable) -> Callable:
        if name in QUERIES:
            raise ValueError(f"two queries named {name}")
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


# ---------------------------------------------------------------- trace sets as SQL
def _edges(p: str, visits: str) -> str:
    return f"""{p}v AS ({visits}),
{p}n AS (SELECT *, row_number() OVER (PARTITION BY rec_id, node ORDER BY pos) AS occ FROM {p}v),
{p}e AS (SELECT * FROM (SELECT rec_id, pos - 1 AS pos, lag(node) OVER w AS src, lag(occ) OVER w AS src_occ, node AS dst, occ AS dst_occ, cents,
  CAST(datediff('day', lag(day) OVER w, day) AS BIGINT) AS days, qty FROM {p}n WINDOW w AS (PARTITION BY rec_id ORDER BY pos)) WHERE pos > 0),
{p}u AS (SELECT rec_id, src || '->' || dst AS elem, CAST(sum(cents) AS BIGINT) AS m FROM {p}e GROUP BY 1, 2),
{p}f AS (SELECT rec_id, src || '#' || src_occ || '->' || dst || '#' || dst_occ AS elem, cents AS m FROM {p}e)"""


_LINE = "CAST(s_nationkey AS VARCHAR) AS node, CAST(l_shipdate AS DATE) AS day, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents, CAST(l_quantity AS BIGINT) AS qty FROM lineitem JOIN supplier ON l_suppkey = s_suppkey"
S = "WITH RECURSIVE " + _edges("s", f"SELECT l_orderkey AS rec_id, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_shipdate, l_linenumber, l_partkey, l_suppkey) AS pos, {_LINE}")
C = "WITH RECURSIVE " + _edges("c", f"SELECT o_custkey AS rec_id, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey, l_shipdate, l_linenumber, l_partkey, l_suppkey) AS pos, {_LINE} JOIN orders ON l_orderkey = o_orderkey")
J = "WITH RECURSIVE " + _edges(
    "j",
    "SELECT user_id || '/' || CAST(CAST(ts AS DATE) AS VARCHAR) AS rec_id, row_number() OVER (PARTITION BY user_id, CAST(ts AS DATE) ORDER BY ts, event_id) AS pos, event_type AS node, CAST(ts AS DATE) AS day, CAST(round(value * 100) AS BIGINT) AS cents, CAST(1 AS BIGINT) AS qty FROM events",
)
D = "WITH RECURSIVE " + _edges("d", "SELECT conv_id AS rec_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn, text) AS pos, role AS node, CAST(NULL AS DATE) AS day, CAST(length(text) AS BIGINT) AS cents, CAST(NULL AS BIGINT) AS qty FROM conversations")
SETS = {"S": S, "C": C, "J": J, "D": D}


def quoted(names: Sequence[str]) -> str:
    return ", ".join(f"'{n}'" for n in sorted(names))


def match_sql(cte: str, table: str, p: Pattern) -> str:
    names = p.names()
    cols = "".join(f', max(m) FILTER (elem = \'{n}\') AS "{n}"' for n in names)
    return f"{cte} SELECT rec_id{cols} FROM {table} WHERE elem IN ({quoted(names)}) GROUP BY rec_id HAVING count(DISTINCT elem) = {len(names)}"


def ids_sql(table: str, p: Pattern) -> str:
    return f"SELECT rec_id FROM {table} WHERE elem IN ({quoted(p.names())}) GROUP BY rec_id HAVING count(DISTINCT elem) = {len(p.elements)}"


FOLD_SQL = {
    "SUM": "CAST(sum(m) AS BIGINT)",
    "MAX": "max(m)",
    "MIN": "min(m)",
    "COUNT": "count(m)",
    "AVG": "CAST(sum(m) AS DOUBLE) / count(m)",
    "VAR": "CAST(sum(m * m) AS DOUBLE) / count(m) - power(CAST(sum(m) AS DOUBLE) / count(m), 2)",
    "STDDEV": "sqrt(greatest(CAST(sum(m * m) AS DOUBLE) / count(m) - power(CAST(sum(m) AS DOUBLE) / count(m), 2), 0.0))",
}


def trail_sql(cte: str, table: str, p: Pattern, fold: str, paths: Sequence[Trail] | None = None, node_measures: bool = False, digits: int = 3) -> str:
    trails = list(maximal(p) if paths is None else paths)
    value = FOLD_SQL[fold] if fold in ("SUM", "MAX", "MIN", "COUNT") else f"round({FOLD_SQL[fold]}, {digits})"
    items = sorted({element_name(e) for e in p.elements} | {element_name(e) for t in trails for e in t.elements(node_measures)})
    parts = [f"SELECT rec_id, '{t}' AS path, {value} AS value FROM {table} JOIN hit USING (rec_id) WHERE elem IN ({quoted([element_name(e) for e in t.elements(node_measures)])}) GROUP BY rec_id" for t in trails]
    return f"{cte}, hit AS (SELECT rec_id FROM {table} WHERE elem IN ({quoted(items)}) GROUP BY rec_id HAVING count(DISTINCT elem) = {len(items)}) " + " UNION ALL ".join(parts)


# ---------------------------------------------------------------- kept stores
_kept: dict[tuple, object] = {}


def kept(spark: SparkSession, key: tuple, make: Callable):
    """One laid-out store per session and directory: later queries read what the first one wrote."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _kept:
        _kept[key] = make()
    return _kept[key]


def edges(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ingest.from_visits(tables.VISITS[name](spark, sf_dir))


def long_rows(spark: SparkSession, sf_dir: str, name: str, flatten: bool, nodes: bool = False) -> DataFrame:
    rows = ingest.edge_elements(edges(spark, sf_dir, name), flatten)
    return rows.union(ingest.node_elements(tables.VISITS[name](spark, sf_dir), flatten)) if nodes else rows


def store(spark: SparkSession, sf_dir: str, name: str, max_cols: int = 1000, nodes: bool = False, packed: bool = False) -> Store:
    """The trace set laid out whole, edges without copy numbers (with the sum of a repeated one's cents)."""

    def make() -> Store:
        s = Store.build(long_rows(spark, sf_dir, name, False, nodes), f"store-{name}", max_cols)
        if packed:
            s.build_packed()
        return s

    return kept(spark, ("store", sf_dir, name, max_cols, nodes, packed), make)


def flat_store(spark: SparkSession, sf_dir: str) -> Store:
    """Set S flattened, laid out whole: edges with cents and days, nodes with their quantity, by falling frequency."""

    def make() -> Store:
        e = edges(spark, sf_dir, "S")
        name = F.concat("src", F.lit("#"), "src_occ", F.lit("->"), "dst", F.lit("#"), "dst_occ")
        rows = e.select("rec_id", name.alias("elem"), F.col("cents").alias("m"), "days")
        n = ingest.node_elements(tables.VISITS["S"](spark, sf_dir), True).withColumn("days", F.lit(None).cast("long"))
        return Store.build(rows.union(n), "store-flat-S", 250, "frequency", ("m", "days"))

    return kept(spark, ("flat store", sf_dir), make)
