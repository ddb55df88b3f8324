"""The methods: ingestion, matching, trails, views, baselines, and the worked example."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import folds
from ..operators import baselines, fragments, ingest
from ..operators import regions as rg
from ..operators.store import Store, work_dir
from ..plans import candidates, selection
from ..plans.pattern import Expr, Pattern, element_name
from ..plans.rewrite import View
from ..plans.trail import Trail, maximal, via
from ..sources import tables
from . import base
from .base import C, FOLD_SQL, J, S, SETS, edges, flat_store, ids_sql, kept, long_rows, match_sql, query, store, trail_sql

# ---------------------------------------------------------------- ingestion and layout
for _set in ("S", "C", "J", "D"):
    _p = _set.lower()

    @query(f"m_ingest_{_set}", f"{SETS[_set]} SELECT rec_id, pos, src, src_occ, dst, dst_occ, cents, days FROM {_p}e")
    def _(spark, d, s=_set):
        return edges(spark, d, s).select("rec_id", "pos", "src", "src_occ", "dst", "dst_occ", "cents", "days")


_TOP = f"top AS (SELECT elem FROM su GROUP BY elem ORDER BY count(*) DESC, elem LIMIT 5)"


@query("m_dictionary_C", f"{C} SELECT elem, row_number() OVER (ORDER BY elem) AS elem_id, (row_number() OVER (ORDER BY elem) - 1) // 100 AS part_no, count(*) AS traces FROM cu GROUP BY elem")
def _(spark, d):
    return store(spark, d, "C", max_cols=100).names().selectExpr("elem", "CAST(elem_id AS BIGINT) AS elem_id", "CAST(part_no AS BIGINT) AS part_no", "traces")


WIDE = ["9->9", "9->6", "6->9", "9->11", "11->9"]


@query("m_wide_S", f"{S} SELECT rec_id, " + ", ".join(f"max(m) FILTER (elem = '{n}') AS \"m {n}\", count(*) FILTER (elem = '{n}') > 0 AS \"b {n}\"" for n in WIDE) + " FROM su GROUP BY rec_id")
def _(spark, d):
    return store(spark, d, "S").wide(WIDE)


@query("m_split_edges_C", f"{C}, k AS (SELECT rec_id, src || '->' || dst AS e, row_number() OVER (PARTITION BY rec_id, src, dst ORDER BY pos) AS k, cents FROM ce) SELECT rec_id, e || CASE WHEN k > 1 THEN '@' || k ELSE '' END AS elem, cents AS m FROM k")
def _(spark, d):
    return ingest.edge_elements(edges(spark, d, "C"), False, multi="split")


@query("m_two_measures_S", f"{S} SELECT src || '->' || dst AS elem, count(*) AS hops, CAST(sum(cents) AS BIGINT) AS cents, CAST(sum(days) AS BIGINT) AS days FROM se GROUP BY 1")
def _(spark, d):
    return edges(spark, d, "S").groupBy(F.concat_ws("->", "src", "dst").alias("elem")).agg(F.count("*").alias("hops"), F.sum("cents").alias("cents"), F.sum("days").alias("days"))


_CYCLE = "rec_id IN (SELECT rec_id FROM su GROUP BY rec_id HAVING count(*) >= 4)"


@query("m_flatten_bfs")
def _(spark, d):
    return _traversal(spark, d, "bfs")


@query("m_flatten_dfs")
def _(spark, d):
    return _traversal(spark, d, "dfs")


def _traversal(spark, d, order):
    e = long_rows(spark, d, "C", False)
    ends = F.split("elem", "->")
    return ingest.flatten_traversal(e.select("rec_id", ends[0].alias("src"), ends[1].alias("dst"), "m"), order)


# ---------------------------------------------------------------- matching
PATTERNS = {"1": "9->11", "2": "6->9->11", "3": "{9->6, 6->9, 9->11}", "5": "{9->6, 6->9, 9->11, 11->9, 9->9}", "unknown": "{9->6, 9->nowhere}", "nodes": "{9->6, [9], [6]}"}


def _pattern(k: str) -> Pattern:
    return Pattern.parse(PATTERNS[k])


def _match_oracle(k: str) -> str:
    if k == "nodes":
        return match_sql(C + ", cn2 AS (SELECT rec_id, '[' || node || ']' AS elem, CAST(sum(qty) AS BIGINT) AS m FROM cv GROUP BY 1, 2), ca AS (SELECT * FROM cu UNION ALL SELECT * FROM cn2)", "ca", _pattern(k))
    return match_sql(C, "cu", _pattern(k))


for _k in PATTERNS:

    @query(f"m_match_C_{_k}", _match_oracle(_k))
    def _(spark, d, k=_k):
        return store(spark, d, "C", nodes=k == "nodes").match(_pattern(k))


@query("m_match_C_empty", f"{C} SELECT DISTINCT rec_id FROM cu")
def _(spark, d):
    return store(spark, d, "C").match(Pattern())


@query("m_match_ids_C", f"{C} {ids_sql('cu', _pattern('3'))}")
def _(spark, d):
    return store(spark, d, "C").match_ids(_pattern("3"))


@query("m_match_count_C", f"{C} SELECT count(*) AS matches FROM ({ids_sql('cu', _pattern('3'))})")
def _(spark, d):
    return store(spark, d, "C").match_count(_pattern("3"))


@query("m_packed_match", f"{C} {ids_sql('cu', _pattern('3'))}")
def _(spark, d):
    return store(spark, d, "C", packed=True).match_packed(_pattern("3"))


@query("m_packed_count", f"{C} SELECT count(*) AS matches FROM ({ids_sql('cu', _pattern('3'))})")
def _(spark, d):
    return store(spark, d, "C", packed=True).count_packed(_pattern("3"))


@query("m_parts_match", _match_oracle("3"))
def _(spark, d):
    return store(spark, d, "C", max_cols=100).match(_pattern("3"))


_A, _B, _X = Pattern.parse("6->9->11"), Pattern.parse("{9->9}"), Pattern.parse("{11->9}")
BOOLEAN: dict[str, tuple[Expr, str]] = {
    "m_and": (_A & _B, f"{ids_sql('cu', _A)} INTERSECT {ids_sql('cu', _B)}"),
    "m_or": (_A | _B, f"{ids_sql('cu', _A)} UNION {ids_sql('cu', _B)}"),
    "m_andnot": (_A - _B, f"{ids_sql('cu', _A)} EXCEPT {ids_sql('cu', _B)}"),
    "m_nested": ((_A | _B) - _X, f"({ids_sql('cu', _A)} UNION {ids_sql('cu', _B)}) EXCEPT {ids_sql('cu', _X)}"),
}
for _name, (_expr, _sql) in BOOLEAN.items():

    @query(_name, f"{C} {_sql}")
    def _(spark, d, e=_expr):
        return store(spark, d, "C").match_ids(e)


# ---------------------------------------------------------------- trails
CHAIN = Pattern.parse("18#1->9#1->9#2")
CHAIN3 = Pattern.parse("11#1->22#1->19#1->9#1")
DIAMOND = Pattern.parse("{9->14, 14->11, 9->6, 6->11}")


for _f in ("SUM", "MAX", "MIN", "COUNT", "AVG", "VAR", "STDDEV"):

    @query(f"m_trail_{_f.lower()}", trail_sql(S, "sf", CHAIN, _f, digits=0 if _f == "VAR" else 3))
    def _(spark, d, f=_f):
        out = flat_store(spark, d).aggregate(CHAIN, folds.FOLDS[f])
        return out if f in ("SUM", "MAX", "MIN", "COUNT") else out.withColumn("value", F.round("value", 0 if f == "VAR" else 3))


@query("m_trail_sum3", trail_sql(S, "sf", CHAIN3, "SUM"))
def _(spark, d):
    return flat_store(spark, d).aggregate(CHAIN3, folds.SUM)


@query("m_trail_user_fold", trail_sql(S, "sf", CHAIN, "SUM").replace("CAST(sum(m) AS BIGINT) AS value", "CAST(max(m) - min(m) AS BIGINT) AS value"))
def _(spark, d):
    """A caller's own fold: the spread of the measures, from base columns only."""
    init = F.struct(F.lit(-(2**62)).alias("hi"), F.lit(2**62).alias("lo"))
    spread = folds.user_fold("SPREAD", init, lambda a, m: F.struct(F.greatest(a["hi"], m).alias("hi"), F.least(a["lo"], m).alias("lo")), lambda a: a["hi"] - a["lo"])
    return flat_store(spark, d).aggregate(CHAIN, spread)


@query("m_trail_multi", trail_sql(C, "cu", DIAMOND, "SUM"))
def _(spark, d):
    return store(spark, d, "C").aggregate(DIAMOND, folds.SUM)


@query("m_trail_best", f"SELECT rec_id, max(value) AS best FROM ({trail_sql(C, 'cu', DIAMOND, 'SUM')}) GROUP BY rec_id")
def _(spark, d):
    return store(spark, d, "C").aggregate(DIAMOND, folds.SUM).groupBy("rec_id").agg(F.max("value").alias("best"))


_ENDS = {"closed": Trail(("18#1", "9#1", "9#2")), "open_left": Trail(("18#1", "9#1", "9#2"), True), "open_right": Trail(("18#1", "9#1", "9#2"), False, True), "open": Trail(("18#1", "9#1", "9#2"), True, True)}
_NODES = S + ", sa AS (SELECT * FROM sf UNION ALL SELECT rec_id, '[' || node || '#' || occ || ']' AS elem, qty AS m FROM sn)"
for _end, _t in _ENDS.items():

    @query(f"m_trail_{_end}", trail_sql(_NODES, "sa", CHAIN, "SUM", [_t], True))
    def _(spark, d, t=_t):
        return flat_store(spark, d).aggregate(CHAIN, folds.SUM, node_measures=True, paths=[t])


@query("m_consolidate", f"SELECT o_orderpriority, c_mktsegment, count(*) AS n, round(avg(value), 3) AS mean, round(stddev_samp(value), 3) AS sd FROM ({trail_sql(S, 'sf', Pattern.parse('9#1->9#2'), 'SUM')}) JOIN orders ON o_orderkey = rec_id JOIN customer ON c_custkey = o_custkey GROUP BY ALL")
def _(spark, d):
    p = Pattern.parse("9#1->9#2")
    t = flat_store(spark, d).aggregate(p, folds.SUM)
    o, c = tables.table(spark, d, "orders"), tables.table(spark, d, "customer")
    j = t.join(o, t["rec_id"] == o["o_orderkey"]).join(c, o["o_custkey"] == c["c_custkey"])
    return j.groupBy("o_orderpriority", "c_mktsegment").agg(F.count("*").alias("n"), F.round(F.avg("value"), 3).alias("mean"), F.round(F.stddev_samp("value"), 3).alias("sd"))


# ---------------------------------------------------------------- motivating queries
_R = "regions AS (SELECT CAST(n_nationkey AS VARCHAR) AS node, r_name AS grp FROM nation JOIN region ON n_regionkey = r_regionkey)"


def regions(spark: SparkSession, d: str) -> DataFrame:
    n, r = tables.table(spark, d, "nation"), tables.table(spark, d, "region")
    return n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"]).select(F.col("n_nationkey").cast("string").alias("node"), F.col("r_name").alias("grp"))


ROUTES = [Pattern.parse(x) for x in ("18#1->9#1->9#2", "9#1->14#1->9#2", "9#1->9#2->6#1")]
_DAYS = ", sd AS (SELECT rec_id, src || '#' || src_occ || '->' || dst || '#' || dst_occ AS elem, days AS m FROM se)"


@query("m_q1", " UNION ALL ".join([f"{S}{_DAYS}, x AS ({' UNION ALL '.join(f'SELECT rec_id, CAST(sum(m) AS BIGINT) AS days FROM sd WHERE elem IN ({base.quoted(p.names())}) GROUP BY rec_id HAVING count(*) = {len(p.elements)}' for p in ROUTES)}) SELECT rec_id, CAST(sum(days) AS BIGINT) AS days FROM x GROUP BY rec_id"]))
def _(spark, d):
    """Total days of traces along a set of routes, from the store's second measure."""
    s = flat_store(spark, d)
    found = reduce(lambda a, b: a.union(b), [s.aggregate(p, folds.SUM, measure="days") for p in ROUTES])
    return found.groupBy("rec_id").agg(F.sum("value").alias("days"))


@query("m_q1_hops", f"{S}, one AS (SELECT a.rec_id, a.days + b.days AS days FROM se a JOIN se b ON a.rec_id = b.rec_id AND b.pos = a.pos + 1 WHERE (a.src, a.dst, b.dst) IN (('18', '9', '9'), ('9', '14', '9'), ('9', '9', '6'))) SELECT rec_id, CAST(sum(days) AS BIGINT) AS days FROM one GROUP BY rec_id")
def _(spark, d):
    """The same for routes at any visit of their nodes, by a self join of hops: the way without a store."""
    e = edges(spark, d, "S")
    a = e.select("rec_id", "pos", "src", F.col("dst").alias("mid"), F.col("days").alias("d1"))
    b = e.select("rec_id", (F.col("pos") - 1).alias("pos"), F.col("dst").alias("end"), F.col("days").alias("d2"))
    routes = F.concat_ws(">", "src", "mid", "end").isin("18>9>9", "9>14>9", "9>9>6")
    return a.join(b, ["rec_id", "pos"]).where(routes).groupBy("rec_id").agg(F.sum(F.col("d1") + F.col("d2")).alias("days"))


@query("m_numbered", f"{S} SELECT rec_id, m AS \"18#1->9#1\" FROM sf WHERE elem = '18#1->9#1'")
def _(spark, d):
    """A query on bare names, flattened as the data are."""
    return flat_store(spark, d).match(Pattern.parse("18->9").numbered())


_LEG1, _LEG2 = Pattern.parse("9#1->6#1"), Pattern.parse("18#1->9#1->9#2")


@query("m_q2", f"{S}, l1 AS (SELECT rec_id, m FROM sf WHERE elem = '9#1->6#1'), l2 AS (SELECT rec_id, CAST(sum(m) AS BIGINT) AS m FROM sf WHERE elem IN ('18#1->9#1', '9#1->9#2') GROUP BY rec_id HAVING count(*) = 2) SELECT coalesce(l1.rec_id, l2.rec_id) AS rec_id, coalesce(l1.m, 0) + coalesce(l2.m, 0) AS cost FROM l1 FULL JOIN l2 ON l1.rec_id = l2.rec_id")
def _(spark, d):
    """Cost on leased legs: the legs a trace has, of one edge and of two."""
    s = flat_store(spark, d)
    one = s.aggregate(_LEG1, folds.SUM).select("rec_id", F.col("value").alias("v1"))
    two = s.aggregate(_LEG2, folds.SUM).select("rec_id", F.col("value").alias("v2"))
    return one.join(two, "rec_id", "full").select("rec_id", (F.coalesce("v1", F.lit(0)) + F.coalesce("v2", F.lit(0))).alias("cost"))


def _runs_sql(start: str, inside: str, end: str) -> str:
    """Walks with a phase: before, in and after the region; start is of src, inside and end of dst."""
    return f"""{S}, {_R}, h AS (SELECT se.*, coalesce({start}, false) AS s, coalesce({inside}, false) AS i, coalesce({end}, false) AS t FROM se LEFT JOIN regions a ON a.node = src LEFT JOIN regions b ON b.node = dst),
walk AS (SELECT rec_id, pos, src || '>' || dst AS path, cents, days, CASE WHEN i THEN 1 ELSE 0 END AS phase, 0 AS past, t FROM h WHERE s
 UNION ALL SELECT w.rec_id, h.pos, w.path || '>' || h.dst, w.cents + h.cents, w.days + h.days, CASE WHEN h.i THEN CASE WHEN w.phase < 2 THEN 1 ELSE 3 END ELSE CASE WHEN w.phase = 0 THEN 0 WHEN w.phase = 3 THEN 3 ELSE 2 END END, w.phase, h.t FROM walk w JOIN h ON h.rec_id = w.rec_id AND h.pos = w.pos + 1),
runs AS (SELECT rec_id, pos, path, CAST(cents AS BIGINT) AS cents, CAST(days AS BIGINT) AS days FROM walk WHERE t AND past IN (1, 2))"""


def _marked(spark, d) -> DataFrame:
    """Hops with the regions of their ends, rs and rd."""
    r = F.broadcast(regions(spark, d))
    e = edges(spark, d, "S").join(r.select(F.col("node").alias("src"), F.col("grp").alias("rs")), "src", "left")
    return e.join(r.select(F.col("node").alias("dst"), F.col("grp").alias("rd")), "dst", "left")


@query("m_q3", f"{_runs_sql("a.grp = 'ASIA'", "b.grp = 'EUROPE'", "dst = '9'")} SELECT rec_id, max(days) AS longest FROM runs GROUP BY rec_id")
def _(spark, d):
    """Longest days from a nation of one region to nation 9 through nations of another, along paths of any length."""
    e = _marked(spark, d)
    return rg.runs_through(e, e["rs"] == "ASIA", e["rd"] == "EUROPE", e["dst"] == "9").groupBy("rec_id").agg(F.max("days").alias("longest"))


@query("m_via_region", f"{_runs_sql("src = '9'", "b.grp = 'EUROPE'", "dst = '11'")} SELECT rec_id, pos, path, cents FROM runs")
def _(spark, d):
    """From nation 9 into a region, through it, and out to nation 11; legs of any length."""
    e = _marked(spark, d)
    return rg.runs_through(e, e["src"] == "9", e["rd"] == "EUROPE", e["dst"] == "11").select("rec_id", "pos", "path", "cents")


_CR = f"{C}, {_R}, cr AS (SELECT * FROM cu UNION ALL SELECT rec_id, '[' || a.grp || ']' AS elem, CAST(sum(cents) AS BIGINT) AS m FROM ce JOIN regions a ON a.node = src JOIN regions b ON b.node = dst AND a.grp = b.grp GROUP BY 1, 2)"


def region_store(spark: SparkSession, d: str) -> Store:
    """C with each region's hidden inner part as a node element, and presence views of what queries through regions share."""

    def make() -> Store:
        hops = edges(spark, d, "C")
        inner = rg.region_elements(hops, F.broadcast(regions(spark, d)))
        s = Store.build(ingest.edge_elements(hops, False).union(inner), "store-C-regions")
        return s.materialize([s.view([("ASIA",), ("EUROPE",)], number=1)])

    return kept(spark, ("region store", d), make)


THROUGH = {"1": Pattern.of([("ASIA",), ("EUROPE",), ("9", "6")]), "2": Pattern.of([("ASIA",), ("EUROPE",), ("6", "9"), ("9", "11")])}
for _k, _p in THROUGH.items():

    @query(f"m_region_match_{_k}", match_sql(_CR, "cr", _p))
    def _(spark, d, p=_p):
        """A pattern over hidden regions and edges; the regions' presence view is shared by both patterns."""
        s = region_store(spark, d)
        return s.match(p, views=s.views)


@query("m_region_trail", trail_sql(_CR, "cr", Pattern.parse("{9->6, [ASIA]}"), "SUM"))
def _(spark, d):
    """An edge's and a hidden region's totals of the traces that have both."""
    return region_store(spark, d).aggregate(Pattern.parse("{9->6, [ASIA]}"), folds.SUM)


@query("m_zoom_region", f"{S}, {_R} SELECT rec_id, a.grp AS src, b.grp AS dst, CAST(sum(cents) AS BIGINT) AS cents, count(*) AS hops FROM se JOIN regions a ON a.node = src JOIN regions b ON b.node = dst GROUP BY rec_id, a.grp, b.grp")
def _(spark, d):
    return ingest.zoom_out(edges(spark, d, "S"), F.broadcast(regions(spark, d)))


@query("m_region_node", f"{S}, {_R} SELECT rec_id, '[ASIA]' AS elem, CAST(sum(cents) AS BIGINT) AS cents, CAST(sum(days) AS BIGINT) AS days, count(*) AS hops FROM se JOIN regions a ON a.node = src AND a.grp = 'ASIA' JOIN regions b ON b.node = dst AND b.grp = 'ASIA' GROUP BY rec_id")
def _(spark, d):
    return ingest.region_node(edges(spark, d, "S"), F.broadcast(regions(spark, d)), "ASIA")


@query("m_units", f"{S} SELECT o_custkey AS unit_id, count(DISTINCT rec_id) AS traces, count(*) AS hops, CAST(sum(cents) AS BIGINT) AS cents FROM se JOIN orders ON o_orderkey = rec_id GROUP BY o_custkey")
def _(spark, d):
    o = tables.table(spark, d, "orders")
    return ingest.link_units(edges(spark, d, "S"), o.select(F.col("o_orderkey").alias("rec_id"), F.col("o_custkey").alias("unit_id")))


_UNIT = f"{S}, ue AS (SELECT o_custkey AS rec_id, elem, CAST(sum(m) AS BIGINT) AS m FROM su JOIN orders ON o_orderkey = rec_id GROUP BY 1, 2)"


@query("m_units_match", match_sql(_UNIT, "ue", Pattern.parse("{9->6, 6->9, 9->11}")))
def _(spark, d):
    """Customers as units of their orders' traces, matched as one record each."""
    o = tables.table(spark, d, "orders").select(F.col("o_orderkey").alias("rec_id"), F.col("o_custkey").alias("unit_id"))
    s = kept(spark, ("units", d), lambda: Store.build(rg.unit_elements(long_rows(spark, d, "S", False), o), "store-units"))
    return s.match(Pattern.parse("{9->6, 6->9, 9->11}"))


# ---------------------------------------------------------------- views
VIEWED = [Pattern.parse(x) for x in ("{9->6, 6->9, 9->11}", "{9->6, 6->9, 9->9}", "{6->9, 9->11, 11->9}", "{9->6, 6->9, 9->11, 11->9, 9->9}")]


def viewed_store(spark: SparkSession, d: str, max_cols: int = 1000) -> Store:
    """C with presence views picked for VIEWED."""

    def make() -> Store:
        s = store(spark, d, "C", max_cols=max_cols)
        known = [p.elements for p in VIEWED]
        picks = selection.greedy(known, candidates.presence(known), 3, stop_on_atomic=False)
        return s.materialize([View(i + 1, "V", p.items) for i, p in enumerate(picks)])

    return kept(spark, ("viewed", d, max_cols), make)


@query("m_view_presence", _match_oracle("3"))
def _(spark, d):
    s = viewed_store(spark, d)
    return s.match(_pattern("3"), views=s.views)


@query("m_match_with_views", _match_oracle("5"))
def _(spark, d):
    s = viewed_store(spark, d)
    return s.match(_pattern("5"), views=s.views)


@query("m_parts_with_views", _match_oracle("5"))
def _(spark, d):
    s = viewed_store(spark, d, 100)
    return s.match(_pattern("5"), views=s.views)


@query("m_boolean_with_views", f"{C} {BOOLEAN['m_nested'][1]}")
def _(spark, d):
    s = viewed_store(spark, d)
    return s.match_ids(BOOLEAN["m_nested"][0], s.views)


def trail_viewed(spark: SparkSession, d: str, fold: folds.Fold) -> Store:
    def make() -> Store:
        s = flat_store(spark, d)
        t3 = maximal(CHAIN3)[0]
        return s.materialize([s.trail_view(maximal(CHAIN)[0], fold, 1), s.trail_view(Trail(t3.nodes[1:]), fold, 2)])

    return kept(spark, ("trail_viewed", d, fold.name), make)


for _f in ("SUM", "MAX", "AVG", "STDDEV"):

    @query(f"m_trail_with_views_{_f.lower()}", trail_sql(S, "sf", CHAIN, _f))
    def _(spark, d, f=_f):
        s = trail_viewed(spark, d, folds.FOLDS[f])
        out = s.aggregate(CHAIN, folds.FOLDS[f], s.views)
        return out if f in ("SUM", "MAX") else out.withColumn("value", F.round("value", 3))


@query("m_trail_with_tiles", trail_sql(S, "sf", CHAIN3, "SUM"))
def _(spark, d):
    s = trail_viewed(spark, d, folds.SUM)
    return s.aggregate(CHAIN3, folds.SUM, s.views)


@query("m_view_trail", f"{S} SELECT rec_id, CAST(sum(m) AS BIGINT) AS total FROM sf WHERE elem IN ('18#1->9#1', '9#1->9#2') GROUP BY rec_id HAVING count(*) = 2")
def _(spark, d):
    s = trail_viewed(spark, d, folds.SUM)
    v = s.views[0]
    if v.view_id not in s.view_family:
        return spark.createDataFrame([], "rec_id long, total long")
    return s.family(s.view_family[v.view_id]).where(F.col(v.bit)).select("rec_id", F.col(v.column("sum")).alias("total"))


# ---------------------------------------------------------------- the worked example
FIG = {
    "r1": {"A->B": 3, "A->C": 4, "C->E": 2, "A->D": 1, "D->E": 2},
    "r2": {"A->C": 1, "C->E": 2, "A->D": 2, "D->E": 1, "E->F": 4, "F->G": 1},
    "r3": {"A->D": 5, "D->E": 4, "E->F": 3, "F->G": 1},
}
FIG_PATTERNS = [Pattern.of(tuple(e.split("->")) for e in r) for r in FIG.values()]


def figure(spark: SparkSession) -> Store:
    rows = [(k + 1, e, m) for k, r in enumerate(FIG.values()) for e, m in r.items()]
    return kept(spark, ("fig",), lambda: Store.build(spark.createDataFrame(rows, "rec_id long, elem string, m long"), "figure"))


def _named(items) -> str:
    return " ".join(sorted(element_name(e) for e in items))


def _values(rows: list[tuple], columns: str) -> str:
    return f"SELECT * FROM (VALUES {', '.join(str(r) if len(r) > 1 else str(r).replace(',)', ')') for r in rows)}) AS t({columns})"


@query("m_fig_sum", _values([(2, "[A,C,E,F]", 7)], "rec_id, path, value").replace("SELECT *", "SELECT CAST(rec_id AS BIGINT) AS rec_id, path, CAST(value AS BIGINT) AS value"))
def _(spark, d):
    return figure(spark).aggregate(Pattern.parse("A->C->E->F"), folds.SUM)


_FIG_ALL = [(1, "[A,B]", 3, 3), (1, "[A,C,E]", 6, 4), (1, "[A,D,E]", 3, 2), (2, "[A,C,E,F,G]", 8, 4), (2, "[A,D,E,F,G]", 8, 4), (3, "[A,D,E,F,G]", 13, 5)]


@query("m_fig_maximal", _values(_FIG_ALL, "rec_id, path, total, most").replace("SELECT *", "SELECT CAST(rec_id AS BIGINT) AS rec_id, path, CAST(total AS BIGINT) AS total, CAST(most AS BIGINT) AS most"))
def _(spark, d):
    s, out = figure(spark), []
    for k, p in enumerate(FIG_PATTERNS):
        a = s.aggregate(p, folds.SUM).withColumnRenamed("value", "total")
        b = s.aggregate(p, folds.MAX).withColumnRenamed("value", "most")
        out.append(a.join(b, ["rec_id", "path"]).where(F.col("rec_id") == k + 1))
    return reduce(lambda a, b: a.union(b), out)


_FIG_CANDIDATES = [(frozenset(c), n) for c, n in (("12345", 1), ("234567", 1), ("4567", 2), ("2345", 2), ("45", 3))]
_NUMBER = dict(zip("1234567", ("A->B", "A->C", "C->E", "A->D", "D->E", "E->F", "F->G")))


@query("m_candidates_fig2", _values([(" ".join(sorted(_NUMBER[x] for x in c)), n) for c, n in _FIG_CANDIDATES], "items, support").replace("SELECT *", "SELECT items, CAST(support AS BIGINT) AS support"))
def _(spark, d):
    w = [p.elements for p in FIG_PATTERNS]
    return spark.createDataFrame([(_named(c), candidates.support(w, c)) for c in candidates.closure(w)], "items string, support long")


@query("m_trail_candidates_fig2", _values([("[A,C,E]",), ("[A,D,E]",), ("[A,C,E,F,G]",), ("[A,D,E,F,G]",), ("[E,F,G]",)], "path"))
def _(spark, d):
    return spark.createDataFrame([(str(t),) for t in candidates.trails([maximal(p) for p in FIG_PATTERNS])], "path string")


@query("m_all_subpaths_fig2", "SELECT CAST(11 AS BIGINT) AS n")
def _(spark, d):
    return spark.createDataFrame([(len(candidates.all_subpaths([maximal(p) for p in FIG_PATTERNS])),)], "n long")


_PICKS = [(1, "2345", 8), (2, "4567", 6), (3, "12345", 1)]


@query("m_greedy_fig2", _values([(i, " ".join(sorted(_NUMBER[x] for x in c)), g) for i, c, g in _PICKS], "place, items, gain").replace("SELECT *", "SELECT CAST(place AS BIGINT) AS place, items, CAST(gain AS BIGINT) AS gain"))
def _(spark, d):
    w = [p.elements for p in FIG_PATTERNS]
    return spark.createDataFrame([(i + 1, _named(p.items), p.gain) for i, p in enumerate(selection.greedy(w, candidates.closure(w), 5))], "place long, items string, gain long")


@query("m_fig_costs", "SELECT * FROM (VALUES ('bits', 15, 5), ('columns', 30, 12)) AS t(measure, without_views, with_views)")
def _(spark, d):
    s = figure(spark)
    pv = [View(1, "V", frozenset(tuple(_NUMBER[x].split("->")) for x in "2345")), View(2, "V", frozenset(tuple(_NUMBER[x].split("->")) for x in "4567"))]
    w = [maximal(p) for p in FIG_PATTERNS]
    tv = [View(i + 1, "T", p.items, p.trail, "SUM", ("sum",)) for i, p in enumerate(selection.greedy_trails(w, candidates.trails(w), 4))]
    bits = [sum(s.bitmaps(p, v) for p in FIG_PATTERNS) for v in ((), pv)]
    cols = [sum(s.columns(p, folds.SUM, v) for p in FIG_PATTERNS) for v in ((), tv)]
    return spark.createDataFrame([("bits", *bits), ("columns", *cols)], "measure string, without_views int, with_views int")


# ---------------------------------------------------------------- baselines
_BASE = match_sql(C, "cu", _pattern("3"))


def c_long(spark: SparkSession, d: str) -> DataFrame:
    def make() -> str:
        path = f"{work_dir(spark)}/c-long-{abs(hash(d))}-{spark.sparkContext.applicationId}"
        long_rows(spark, d, "C", False).write.mode("overwrite").parquet(path)
        return path

    return spark.read.schema("rec_id long, elem string, m long").parquet(kept(spark, ("c_long", d), make))


@query("b_triplet_join", _BASE)
def _(spark, d):
    return baselines.triplet_join(c_long(spark, d), list(_pattern("3").elements))


@query("b_triplet_merge", _BASE)
def _(spark, d):
    return baselines.triplet_join(c_long(spark, d), list(_pattern("3").elements), "merge")


@query("b_triplet_division", _BASE)
def _(spark, d):
    return baselines.triplet_division(c_long(spark, d), list(_pattern("3").elements))


@query("b_adjacency", _BASE)
def _(spark, d):
    return baselines.adjacency_match(baselines.adjacency(c_long(spark, d)), list(_pattern("3").elements))


@query("b_predicate_tables", _BASE)
def _(spark, d):
    def make() -> str:
        path = f"{work_dir(spark)}/c-predicates-{abs(hash(d))}-{spark.sparkContext.applicationId}"
        baselines.write_predicates(c_long(spark, d), path)
        return path

    return baselines.predicate_match(baselines.predicate_tables(spark, kept(spark, ("predicates", d), make)), list(_pattern("3").elements))


@query("b_full_scan", _BASE)
def _(spark, d):
    s = store(spark, d, "C")
    if any(s.id(e) is None for e in _pattern("3").elements):
        return s.match(_pattern("3"))
    return baselines.full_scan(s.frame(s._need(_pattern("3").elements)), {element_name(e): s.column(e) for e in _pattern("3").elements})


@query("b_no_views", _BASE)
def _(spark, d):
    return store(spark, d, "C").match(_pattern("3"), views=())


@query("b_one_view_per_query", _BASE)
def _(spark, d):
    s = kept(spark, ("own views", d), lambda: store(spark, d, "C").materialize([View(i + 1, "V", p.elements) for i, p in enumerate(VIEWED)]))
    return s.match(_pattern("3"), views=s.views)


@query("b_recursive", f"{S}, walk AS (SELECT rec_id, dst AS node, [src, dst] AS p, cents FROM se WHERE src = '9' AND dst <> '9' UNION ALL SELECT w.rec_id, h.dst, list_append(w.p, h.dst), w.cents + h.cents FROM walk w JOIN se h ON h.rec_id = w.rec_id AND h.src = w.node WHERE w.node <> '11' AND NOT list_contains(w.p, h.dst)) SELECT rec_id, array_to_string(p, '>') AS path, CAST(len(p) - 1 AS BIGINT) AS hops, CAST(cents AS BIGINT) AS cents FROM walk WHERE node = '11'")
def _(spark, d):
    return baselines.recursive_paths(edges(spark, d, "S"), "9", "11")


# ---------------------------------------------------------------- fragments
_MIN_SUP = 20


@query("m_fragments_pairs", f"{C}, x AS (SELECT rec_id, elem, split_part(elem, '->', 1) AS a, split_part(elem, '->', 2) AS b FROM cu), one AS (SELECT elem FROM x GROUP BY elem HAVING count(*) >= {_MIN_SUP}), y AS (SELECT * FROM x SEMI JOIN one USING (elem)) SELECT p.elem || ' ' || q.elem AS items, count(*) AS support FROM y p JOIN y q ON p.rec_id = q.rec_id AND p.elem < q.elem AND (p.a IN (q.a, q.b) OR p.b IN (q.a, q.b)) GROUP BY 1 HAVING count(*) >= {_MIN_SUP}")
def _(spark, d):
    found = fragments.mine(c_long(spark, d), _MIN_SUP, 2)
    return spark.createDataFrame([(" ".join(sorted(s)), n) for s, n in found.items() if len(s) == 2], "items string, support long")


@query("b_dfi", _match_oracle("5"))
def _(spark, d):
    return _fragment_match(spark, d, "Q", False)


@query("b_dfi_mixed", _match_oracle("5"))
def _(spark, d):
    return _fragment_match(spark, d, "Q+D", False)


@query("b_dfi_plus_views", _match_oracle("5"))
def _(spark, d):
    return _fragment_match(spark, d, "Q", True)


def _fragment_match(spark, d, mode, with_views):
    def make() -> Store:
        workload = [p.elements for p in VIEWED]
        rows = c_long(spark, d)
        sample = fragments.sample_answers(rows, workload) if mode == "Q" else fragments.sample_mixed(rows, workload)
        n = sample.select("rec_id").distinct().count()
        found = fragments.mine(sample, max(2, n // 4), 3)
        picks = fragments.discriminative(found, 1.05, 6)
        s = viewed_store(spark, d) if with_views else store(spark, d, "C")
        first = len(s.views) + 1
        return s.materialize([View(first + i, "F", fragments.as_items(f)) for i, f in enumerate(picks)])

    s = kept(spark, ("dfi", d, mode, with_views), make)
    return s.match(_pattern("5"), views=s.views)
