"""The relational surface around traces: scans, filters, joins, aggregates, windows, sorts, sets."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import ingest
from ..operators.store import work_dir
from ..sources import tables
from ..sources.tables import table
from .base import C, J, S, edges, long_rows, query, store

W = Window


def se(spark, d) -> DataFrame:
    return edges(spark, d, "S")


def _tmp(spark, name: str) -> str:
    return f"{work_dir(spark)}/{name}-{uuid.uuid4().hex[:8]}"


def flat(spark, d) -> DataFrame:
    return se(spark, d).select("rec_id", "pos", "src", "dst", "cents", "days")


_FLAT = f"{S} SELECT rec_id, pos, src, dst, cents, days FROM se"

# ---------------------------------------------------------------- scans, sources, sinks
_COUNTS = " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in sorted(tables.SCHEMAS))


@query("src_parquet", _COUNTS)
def _(spark, d):
    out = None
    for t in sorted(tables.SCHEMAS):
        one = table(spark, d, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        out = one if out is None else out.union(one)
    return out


for _fmt in ("csv", "json", "orc", "text"):

    @query(f"src_{_fmt}", _FLAT)
    def _(spark, d, fmt=_fmt):
        rows, path = flat(spark, d), _tmp(spark, fmt)
        if fmt == "text":
            rows.select(F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in rows.columns]).alias("value")).write.text(path)
            parts = F.split("value", r"\|")
            return spark.read.text(path).select(*[F.when(parts[i] != "", parts[i]).cast(rows.schema[c].dataType).alias(c) for i, c in enumerate(rows.columns)])
        rows.write.format(fmt).save(path)
        return spark.read.format(fmt).schema(rows.schema).load(path)


_CU = f"{C} SELECT rec_id, elem, m FROM cu"


@query("src_wide", _CU)
def _(spark, d):
    return _unpivot(store(spark, d, "C"))


@query("src_parts", _CU)
def _(spark, d):
    return _unpivot(store(spark, d, "C", max_cols=100))


def _unpivot(s) -> DataFrame:
    out = None
    for p in range(len(s.parts)):
        mine = sorted((x.id, e) for e, x in s.elements.items() if x.part == p)
        cells = F.array(*(F.when(F.col(f"b_{i}"), F.struct(F.lit(i).alias("elem_id"), s._m(e).alias("m"))) for i, e in mine))
        rows = s.part(p).select("rec_id", F.explode(F.filter(cells, lambda x: x.isNotNull())).alias("x")).select("rec_id", "x.elem_id", "x.m")
        out = rows if out is None else out.union(rows)
    return out.join(F.broadcast(s.names()), "elem_id").select("rec_id", "elem", "m")


@query("src_long", _CU)
def _(spark, d):
    s = store(spark, d, "C")
    return s.long().join(F.broadcast(s.names()), "elem_id").select("rec_id", "elem", "m")


@query("src_packed", f"{C} SELECT elem, count(*) AS traces FROM cu GROUP BY elem")
def _(spark, d):
    s = store(spark, d, "C", packed=True)
    return s.packed().groupBy("elem_id").agg(F.sum(F.bitmap_count("bits")).alias("n")).join(F.broadcast(s.names()), "elem_id").select("elem", F.col("n").alias("traces"))


@query("src_pruned_partition", f"{_FLAT} WHERE src = '9'")
def _(spark, d):
    """Hops stored by their source node: a query on one node reads that node's directory alone."""
    path = _tmp(spark, "nodes")
    flat(spark, d).withColumn("at", F.col("src")).repartition("at").write.partitionBy("at").parquet(path)
    return spark.read.schema("rec_id long, pos long, src string, dst string, cents long, days long, at string").parquet(path).where("at = '9'").drop("at")


@query("src_grown_schema", f"{S} SELECT rec_id, src, dst, cents, CASE WHEN rec_id % 2 = 1 THEN days END AS days FROM se")
def _(spark, d):
    path, rows = _tmp(spark, "grown"), flat(spark, d)
    rows.where("rec_id % 2 = 0").select("rec_id", "src", "dst", "cents").write.parquet(f"{path}/v=1")
    rows.where("rec_id % 2 = 1").select("rec_id", "src", "dst", "cents", "days").write.parquet(f"{path}/v=2")
    return spark.read.option("mergeSchema", True).parquet(path).drop("v")


@query("src_pages_links", "WITH h AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS src, regexp_extract_all(html, 'href=\"/([^/\"]*)', 1) AS links FROM pages), x AS (SELECT page_id, src, links, unnest(range(1, len(links) + 1)) AS pos FROM h) SELECT page_id AS rec_id, pos, src, links[pos] AS dst FROM x")
def _(spark, d):
    return tables.page_links(spark, d).drop("cents")


@query("sink_parquet", _FLAT)
def _(spark, d):
    path = _tmp(spark, "sink")
    flat(spark, d).write.parquet(path)
    return spark.read.parquet(path)


@query("sink_partitioned", _FLAT)
def _(spark, d):
    path = _tmp(spark, "by-src")
    flat(spark, d).repartition("src").write.partitionBy("src").parquet(path)
    return spark.read.schema("rec_id long, pos long, dst string, cents long, days long, src string").parquet(path)


@query("sink_bucketed", f"{S} SELECT a.rec_id, count(*) AS n FROM se a JOIN su b ON a.rec_id = b.rec_id GROUP BY 1")
def _(spark, d):
    """Two tables bucketed alike join without an exchange."""
    tag = uuid.uuid4().hex[:8]
    flat(spark, d).write.bucketBy(8, "rec_id").sortBy("rec_id").option("path", _tmp(spark, "ba")).saveAsTable(f"bucket_a_{tag}")
    long_rows(spark, d, "S", False).write.bucketBy(8, "rec_id").sortBy("rec_id").option("path", _tmp(spark, "bb")).saveAsTable(f"bucket_b_{tag}")
    return spark.table(f"bucket_a_{tag}").join(spark.table(f"bucket_b_{tag}"), "rec_id").groupBy("rec_id").agg(F.count("*").alias("n"))


# ---------------------------------------------------------------- one-table queries: name -> (SQL over se, function of the edges)
def simple(name: str, sql: str, f) -> None:
    query(name, f"{S} {sql}")(lambda spark, d: f(se(spark, d)))




def rec() -> W:
    """A trace's hops in order (a function, as a window needs a session)."""
    return W.partitionBy("rec_id").orderBy("pos")


def by_src() -> W:
    return W.partitionBy("src").orderBy("cents", "rec_id", "pos")


simple("proj_trail_sum", "SELECT rec_id, pos, cents + coalesce(days, 0) * 100 AS score FROM se", lambda e: e.select("rec_id", "pos", (F.col("cents") + F.coalesce("days", F.lit(0)) * 100).alias("score")))
simple("proj_unpivot", "SELECT rec_id, pos, 'cents' AS measure, cents AS value FROM se UNION ALL SELECT rec_id, pos, 'days', days FROM se", lambda e: e.select("rec_id", "pos", "cents", "days").unpivot(["rec_id", "pos"], ["cents", "days"], "measure", "value"))
simple("proj_struct", "SELECT rec_id, src, dst, cents FROM se", lambda e: e.groupBy("rec_id").agg(F.collect_list(F.struct("src", "dst", "cents")).alias("t")).select("rec_id", F.inline("t")))
simple("flt_measure_range", "SELECT rec_id, pos, cents FROM se WHERE cents BETWEEN 1000000 AND 2000000", lambda e: e.where(F.col("cents").between(1000000, 2000000)).select("rec_id", "pos", "cents"))
simple("flt_in_elements", "SELECT rec_id, pos FROM se WHERE src || '->' || dst IN ('9->6', '6->9')", lambda e: e.where(F.concat_ws("->", "src", "dst").isin("9->6", "6->9")).select("rec_id", "pos"))
simple("flt_label_like", "SELECT rec_id, pos FROM se WHERE src LIKE '1%' AND regexp_matches(dst, '^[0-4]$')", lambda e: e.where(F.col("src").like("1%") & F.col("dst").rlike("^[0-4]$")).select("rec_id", "pos"))
simple("flt_case", "SELECT CASE WHEN days > 60 THEN 'late' WHEN days > 20 THEN 'slow' ELSE 'fast' END AS band, count(*) AS n FROM se GROUP BY 1", lambda e: e.groupBy(F.when(F.col("days") > 60, "late").when(F.col("days") > 20, "slow").otherwise("fast").alias("band")).agg(F.count("*").alias("n")))
simple("agg_distinct", "SELECT rec_id, count(DISTINCT src) AS n FROM se GROUP BY rec_id", lambda e: e.groupBy("rec_id").agg(F.count_distinct("src").alias("n")))
simple("agg_multi_distinct", "SELECT rec_id, count(DISTINCT src) AS a, count(DISTINCT dst) AS b, CAST(sum(DISTINCT cents) AS BIGINT) AS c FROM se GROUP BY rec_id", lambda e: e.groupBy("rec_id").agg(F.count_distinct("src").alias("a"), F.count_distinct("dst").alias("b"), F.sum_distinct("cents").alias("c")))
simple("agg_filter_clause", "SELECT src, count(*) FILTER (days > 10) AS late, CAST(sum(cents) FILTER (days <= 10) AS BIGINT) AS cents FROM se GROUP BY src", lambda e: e.groupBy("src").agg(F.count_if(F.col("days") > 10).alias("late"), F.sum(F.when(F.col("days") <= 10, F.col("cents"))).alias("cents")))
simple("agg_max_by", "SELECT rec_id, arg_max(src || '->' || dst, days * 1000 - pos) AS slowest FROM se GROUP BY rec_id", lambda e: e.groupBy("rec_id").agg(F.max_by(F.concat_ws("->", "src", "dst"), F.col("days") * 1000 - F.col("pos")).alias("slowest")))
simple("agg_min_by", "SELECT rec_id, arg_min(src || '->' || dst, cents * 100 + pos) AS cheapest FROM se GROUP BY rec_id", lambda e: e.groupBy("rec_id").agg(F.min_by(F.concat_ws("->", "src", "dst"), F.col("cents") * 100 + F.col("pos")).alias("cheapest")))
simple("agg_percentile", "SELECT src, round(quantile_cont(days, 0.9), 4) AS p90 FROM se GROUP BY src", lambda e: e.groupBy("src").agg(F.round(F.percentile("days", 0.9), 4).alias("p90")))
simple("agg_median", "SELECT src, median(days) AS mid FROM se GROUP BY src", lambda e: e.groupBy("src").agg(F.median("days").alias("mid")))
simple("agg_pivot", "SELECT rec_id, CAST(sum(cents) FILTER (src = '9') AS BIGINT) AS \"9\", CAST(sum(cents) FILTER (src = '6') AS BIGINT) AS \"6\" FROM se GROUP BY rec_id", lambda e: e.groupBy("rec_id").pivot("src", ["9", "6"]).agg(F.sum("cents")))
simple("agg_bool", "SELECT rec_id FROM se GROUP BY rec_id HAVING bool_and(days < 40)", lambda e: e.groupBy("rec_id").agg(F.bool_and(F.col("days") < 40).alias("ok")).where("ok").select("rec_id"))
simple("agg_collect", "SELECT rec_id, string_agg(src, '>' ORDER BY pos) AS route FROM se GROUP BY rec_id", lambda e: e.groupBy("rec_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", "src"))), lambda x: x["src"]), ">").alias("route")))
simple("agg_sort", "SELECT src, string_agg(DISTINCT dst, ',' ORDER BY dst) AS ways FROM se GROUP BY src", lambda e: e.groupBy("src").agg(F.array_join(F.array_sort(F.collect_set("dst")), ",").alias("ways")))
simple("agg_corr", "SELECT round(corr(days, cents), 6) AS r, round(covar_samp(days, cents), 1) AS cov FROM se", lambda e: e.agg(F.round(F.corr(F.col("days").cast("double"), F.col("cents").cast("double")), 6).alias("r"), F.round(F.covar_samp(F.col("days").cast("double"), F.col("cents").cast("double")), 1).alias("cov")))
simple("agg_moments", "SELECT round(stddev_pop(cents), 2) AS sd, round(kurtosis_pop(cents), 5) AS kurt FROM se", lambda e: e.agg(F.round(F.stddev_pop("cents"), 2).alias("sd"), F.round(F.kurtosis("cents"), 5).alias("kurt")))
simple("agg_two_level", "SELECT round(avg(m), 4) AS mean FROM (SELECT rec_id, max(days) AS m FROM se GROUP BY rec_id)", lambda e: e.groupBy("rec_id").agg(F.max("days").alias("m")).agg(F.round(F.avg("m"), 4).alias("mean")))
simple("agg_approx_distinct", "", lambda e: e.agg(F.approx_count_distinct(F.concat_ws("->", "src", "dst"), 0.02).alias("n")))
from .base import SQL as _SQL  # noqa: E402

_SQL.pop("agg_approx_distinct")
simple("win_lead_lag", "SELECT rec_id, pos, lag(cents) OVER w AS before, lead(cents) OVER w AS after FROM se WINDOW w AS (PARTITION BY rec_id ORDER BY pos)", lambda e: e.select("rec_id", "pos", F.lag("cents").over(rec()).alias("before"), F.lead("cents").over(rec()).alias("after")))
simple("win_occurrence", "SELECT rec_id, pos, row_number() OVER (PARTITION BY rec_id, dst ORDER BY pos) AS k FROM se", lambda e: e.select("rec_id", "pos", F.row_number().over(W.partitionBy("rec_id", "dst").orderBy("pos")).alias("k")))
simple("win_rank_all", "SELECT rec_id, pos, rank() OVER d AS r, dense_rank() OVER d AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(4) OVER w AS q FROM se WINDOW d AS (PARTITION BY src ORDER BY days), w AS (PARTITION BY src ORDER BY cents, rec_id, pos)", lambda e: e.select("rec_id", "pos", F.rank().over(W.partitionBy("src").orderBy("days")).alias("r"), F.dense_rank().over(W.partitionBy("src").orderBy("days")).alias("dr"), F.round(F.percent_rank().over(by_src()), 6).alias("pr"), F.round(F.cume_dist().over(by_src()), 6).alias("cd"), F.ntile(4).over(by_src()).alias("q")))
simple("win_running_sum", "SELECT rec_id, pos, CAST(sum(days) OVER (PARTITION BY rec_id ORDER BY pos ROWS UNBOUNDED PRECEDING) AS BIGINT) AS elapsed FROM se", lambda e: e.select("rec_id", "pos", F.sum("days").over(rec().rowsBetween(W.unboundedPreceding, 0)).alias("elapsed")))
simple("win_moving_avg", "SELECT rec_id, pos, round(avg(cents) OVER (PARTITION BY rec_id ORDER BY pos ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 3) AS mean FROM se", lambda e: e.select("rec_id", "pos", F.round(F.avg("cents").over(rec().rowsBetween(-1, 1)), 3).alias("mean")))
simple("win_first_last_nth", "SELECT DISTINCT rec_id, first_value(src) OVER w AS source, last_value(dst) OVER w AS terminal, nth_value(dst, 2) OVER w AS second FROM se WINDOW w AS (PARTITION BY rec_id ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)", lambda e: e.select("rec_id", F.first_value("src").over(rec().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("source"), F.last_value("dst").over(rec().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("terminal"), F.nth_value("dst", 2).over(rec().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("second")).distinct())
simple("win_share", "SELECT rec_id, pos, round(CAST(cents AS DOUBLE) / sum(cents) OVER (PARTITION BY rec_id), 6) AS share FROM se", lambda e: e.select("rec_id", "pos", F.round(F.col("cents").cast("double") / F.sum("cents").over(W.partitionBy("rec_id")), 6).alias("share")))
simple("sort_total", "SELECT rec_id, pos, cents FROM se ORDER BY cents DESC, rec_id, pos", lambda e: e.select("rec_id", "pos", "cents").orderBy(F.desc("cents"), "rec_id", "pos"))
simple("sort_multi_nulls", "SELECT rec_id, pos, days FROM se ORDER BY days DESC NULLS LAST, rec_id, pos", lambda e: e.select("rec_id", "pos", "days").orderBy(F.desc_nulls_last("days"), "rec_id", "pos"))
simple("topk_global", "SELECT rec_id, CAST(sum(days) AS BIGINT) AS total FROM se GROUP BY rec_id ORDER BY total DESC, rec_id LIMIT 10", lambda e: e.groupBy("rec_id").agg(F.sum("days").alias("total")).orderBy(F.desc("total"), "rec_id").limit(10))
simple("topk_per_group", "SELECT src, rec_id, pos, cents FROM se QUALIFY row_number() OVER (PARTITION BY src ORDER BY cents DESC, rec_id, pos) <= 3", lambda e: e.select("src", "rec_id", "pos", "cents", F.row_number().over(W.partitionBy("src").orderBy(F.desc("cents"), "rec_id", "pos")).alias("k")).where("k <= 3").drop("k"))
simple("topk_elements", "SELECT src || '->' || dst AS elem, count(*) AS n FROM se GROUP BY 1 ORDER BY n DESC, elem LIMIT 20", lambda e: e.groupBy(F.concat_ws("->", "src", "dst").alias("elem")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "elem").limit(20))
simple("limit_offset", "SELECT rec_id, pos, cents FROM se ORDER BY rec_id, pos LIMIT 50 OFFSET 100", lambda e: e.select("rec_id", "pos", "cents").orderBy("rec_id", "pos").offset(100).limit(50))
_a, _b = "src = '9'", "dst = '9'"
for _n, _kw, _m in (("intersect", "INTERSECT", "intersect"), ("except", "EXCEPT", "subtract"), ("intersect_all", "INTERSECT ALL", "intersectAll"), ("except_all", "EXCEPT ALL", "exceptAll"), ("union_all", "UNION ALL", "unionAll")):
    simple(f"set_{_n}", f"SELECT rec_id FROM se WHERE {_a} {_kw} SELECT rec_id FROM se WHERE {_b}", lambda e, m=_m: getattr(e.where(_a).select("rec_id"), m)(e.where(_b).select("rec_id")))
simple("set_union", f"SELECT rec_id FROM se WHERE {_a} UNION SELECT rec_id FROM se WHERE {_b}", lambda e: e.where(_a).select("rec_id").union(e.where(_b).select("rec_id")).distinct())
simple("set_distinct", "SELECT DISTINCT src, dst FROM se", lambda e: e.select("src", "dst").distinct())
simple("set_dedupe", "SELECT count(*) AS shapes FROM (SELECT DISTINCT string_agg(src || '->' || dst, ' ' ORDER BY pos) AS s FROM se GROUP BY rec_id)", lambda e: e.groupBy("rec_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", F.concat_ws("->", "src", "dst").alias("x")))), lambda x: x["x"]), " ").alias("s")).dropDuplicates(["s"]).agg(F.count("*").alias("shapes")))


@query("proj_measures", f"{C} SELECT rec_id, max(m) FILTER (elem = '9->6') AS a, max(m) FILTER (elem = '6->9') AS b FROM cu GROUP BY rec_id")
def _(spark, d):
    return store(spark, d, "C").wide(["9->6", "6->9"], bits=False).toDF("rec_id", "a", "b")


@query("flt_presence", f"{C} SELECT rec_id FROM cu WHERE elem IN ('9->6', '6->9') GROUP BY rec_id HAVING count(*) = 2")
def _(spark, d):
    from ..plans.pattern import Pattern

    return store(spark, d, "C").match_ids(Pattern.parse("{9->6, 6->9}"))


@query("flt_absence", f"{C} SELECT DISTINCT rec_id FROM cu EXCEPT SELECT rec_id FROM cu WHERE elem = '9->6'")
def _(spark, d):
    from ..plans.pattern import Pattern

    return store(spark, d, "C").match_ids(Pattern() - Pattern.parse("9->6"))


@query("flt_time", "SELECT l_orderkey AS rec_id, min(CAST(l_shipdate AS DATE)) AS started FROM lineitem GROUP BY 1 HAVING min(l_shipdate) >= TIMESTAMP '1995-01-01' AND min(l_shipdate) < TIMESTAMP '1996-01-01'")
def _(spark, d):
    t = table(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("rec_id")).agg(F.min("l_shipdate").alias("s"))
    return t.where("s >= TIMESTAMP_NTZ '1995-01-01' AND s < TIMESTAMP_NTZ '1996-01-01'").select("rec_id", F.col("s").cast("date").alias("started"))


# ---------------------------------------------------------------- joins
@query("join_parts", f"{C} SELECT count(*) AS n, CAST(sum(m) AS BIGINT) AS total FROM cu WHERE elem IN ('9->6', '6->9') AND rec_id IN (SELECT rec_id FROM cu WHERE elem IN ('9->6', '6->9') GROUP BY 1 HAVING count(*) = 2)")
def _(spark, d):
    from ..plans.pattern import Pattern

    m = store(spark, d, "C", max_cols=100).match(Pattern.parse("{9->6, 6->9}"))
    return m.agg((F.count("*") * 2).alias("n"), F.sum(F.col("`9->6`") + F.col("`6->9`")).alias("total"))


@query("join_broadcast_meta", f"{S} SELECT n_name, r_name, count(*) AS n FROM se JOIN nation ON CAST(n_nationkey AS VARCHAR) = src JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def _(spark, d):
    n, r = table(spark, d, "nation"), table(spark, d, "region")
    meta = n.join(r, n["n_regionkey"] == r["r_regionkey"]).select(F.col("n_nationkey").cast("string").alias("src"), "n_name", "r_name")
    return se(spark, d).join(F.broadcast(meta), "src").groupBy("n_name", "r_name").agg(F.count("*").alias("n"))


for _h in ("merge", "shuffle_hash"):

    @query(f"join_{'sort_merge' if _h == 'merge' else _h}", f"{S} SELECT a.rec_id, a.m AS x, b.m AS y FROM su a JOIN su b USING (rec_id) WHERE a.elem = '9->6' AND b.elem = '9->9'")
    def _(spark, d, h=_h):
        e = long_rows(spark, d, "S", False)
        return e.where("elem = '9->6'").select("rec_id", F.col("m").alias("x")).join(e.where("elem = '9->9'").select("rec_id", F.col("m").alias("y")).hint(h), "rec_id")


@query("join_semi", f"{S} SELECT rec_id, elem, m FROM su WHERE rec_id IN (SELECT rec_id FROM su WHERE elem = '9->6')")
def _(spark, d):
    e = long_rows(spark, d, "S", False)
    return e.join(e.where("elem = '9->6'").select("rec_id"), "rec_id", "left_semi")


@query("join_anti", f"{S} SELECT rec_id, elem, m FROM su WHERE rec_id NOT IN (SELECT rec_id FROM su WHERE elem = '9->6')")
def _(spark, d):
    e = long_rows(spark, d, "S", False)
    return e.join(e.where("elem = '9->6'").select("rec_id"), "rec_id", "left_anti")


for _j in ("left", "full"):

    @query(f"join_{_j}", f"{S}, a AS (SELECT rec_id, m AS x FROM su WHERE elem = '9->6'), b AS (SELECT rec_id, m AS y FROM su WHERE elem = '9->9') SELECT coalesce(a.rec_id, b.rec_id) AS rec_id, coalesce(x, 0) + coalesce(y, 0) AS cost FROM a {_j} JOIN b ON a.rec_id = b.rec_id")
    def _(spark, d, j=_j):
        e = long_rows(spark, d, "S", False)
        a, b = e.where("elem = '9->6'").select("rec_id", F.col("m").alias("x")), e.where("elem = '9->9'").select("rec_id", F.col("m").alias("y"))
        return a.join(b, "rec_id", j).select("rec_id", (F.coalesce("x", F.lit(0)) + F.coalesce("y", F.lit(0))).alias("cost"))


@query("join_right", f"{S} SELECT o_orderkey AS rec_id, count(src) AS hops FROM se RIGHT JOIN orders ON o_orderkey = rec_id GROUP BY 1")
def _(spark, d):
    e, o = se(spark, d), table(spark, d, "orders").select(F.col("o_orderkey").alias("k"))
    return e.join(o, e["rec_id"] == o["k"], "right").groupBy(F.col("k").alias("rec_id")).agg(F.count("src").alias("hops"))


@query("join_cross", f"{S} SELECT a.r_name AS x, b.r_name AS y FROM region a CROSS JOIN region b".replace(S, ""))
def _(spark, d):
    r = table(spark, d, "region")
    return r.select(F.col("r_name").alias("x")).crossJoin(F.broadcast(r.select(F.col("r_name").alias("y"))))


@query("join_theta", f"{S}, a AS (SELECT src, avg(days) AS mean FROM se GROUP BY src) SELECT se.src, count(*) AS slow FROM se JOIN a ON se.src = a.src AND se.days > a.mean * 2 GROUP BY 1")
def _(spark, d):
    e = se(spark, d)
    a = e.groupBy("src").agg(F.avg("days").alias("mean"))
    return e.join(a, "src").where("days > mean * 2").groupBy("src").agg(F.count("*").alias("slow"))


_BANDS = "bands(low, high, band) AS (VALUES (0, 10, 'a'), (10, 40, 'b'), (40, 100000, 'c'))"


@query("join_range", f"{S}, {_BANDS} SELECT band, count(*) AS n FROM se JOIN bands ON days >= low AND days < high GROUP BY band")
def _(spark, d):
    bands = spark.createDataFrame([(0, 10, "a"), (10, 40, "b"), (40, 100000, "c")], "low long, high long, band string")
    return se(spark, d).join(F.broadcast(bands), (F.col("days") >= F.col("low")) & (F.col("days") < F.col("high"))).groupBy("band").agg(F.count("*").alias("n"))


_SPAN = "span AS (SELECT o_custkey AS c, l_orderkey AS k, min(l_shipdate) AS s, max(l_shipdate) AS e FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL)"


@query("join_interval", f"WITH {_SPAN} SELECT a.c AS unit_id, count(*) AS overlaps FROM span a JOIN span b ON a.c = b.c AND a.k < b.k AND a.s <= b.e AND b.s <= a.e GROUP BY 1")
def _(spark, d):
    o, li = table(spark, d, "orders"), table(spark, d, "lineitem")
    span = li.join(o, li["l_orderkey"] == o["o_orderkey"]).groupBy(F.col("o_custkey").alias("c"), F.col("l_orderkey").alias("k")).agg(F.min("l_shipdate").alias("s"), F.max("l_shipdate").alias("e"))
    a, b = span.alias("a"), span.alias("b")
    return a.join(b, F.expr("a.c = b.c AND a.k < b.k AND a.s <= b.e AND b.s <= a.e")).groupBy(F.col("a.c").alias("unit_id")).agg(F.count("*").alias("overlaps"))


@query("join_asof", "SELECT a.event_id, b.event_id AS prior_id FROM (SELECT * FROM events WHERE event_type = (SELECT min(event_type) FROM events)) a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = (SELECT max(event_type) FROM events)) b ON a.user_id = b.user_id AND a.ts >= b.ts")
def _(spark, d):
    """Latest earlier event of another type of the same user, by one window instead of a range join."""
    e = table(spark, d, "events")
    ends = e.agg(F.min("event_type").alias("lo"), F.max("event_type").alias("hi"))
    both = e.crossJoin(F.broadcast(ends)).where("event_type IN (lo, hi)")
    side = (F.col("event_type") == F.col("lo")).cast("int")
    w = W.partitionBy("user_id").orderBy("ts", "side", "event_id").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn("side", side).withColumn("prior_id", F.last(F.when(F.col("side") == 0, F.col("event_id")), True).over(w)).where("side = 1").select("event_id", "prior_id")


@query("join_unit", f"{S} SELECT o_custkey AS unit_id, count(DISTINCT src) AS places FROM se JOIN orders ON o_orderkey = rec_id GROUP BY 1")
def _(spark, d):
    e, o = se(spark, d), table(spark, d, "orders")
    return e.join(o, e["rec_id"] == o["o_orderkey"]).groupBy(F.col("o_custkey").alias("unit_id")).agg(F.count_distinct("src").alias("places"))


@query("join_pathjoin", f"{S}, p AS (SELECT DISTINCT src AS a, dst AS b, (CAST(src AS INTEGER) % 2 = 0) AS ol, (CAST(dst AS INTEGER) % 2 = 1) AS orr FROM se) SELECT x.a, x.b AS meet, y.b FROM p x JOIN p y ON x.b = y.a AND x.orr <> y.ol")
def _(spark, d):
    p = se(spark, d).select(F.col("src").alias("a"), F.col("dst").alias("b"), (F.col("src").cast("int") % 2 == 0).alias("ol"), (F.col("dst").cast("int") % 2 == 1).alias("orr")).distinct()
    y = p.select(F.col("a").alias("ya"), F.col("b").alias("yb"), F.col("ol").alias("yol"))
    return p.join(y, (F.col("b") == F.col("ya")) & (F.col("orr") != F.col("yol"))).select("a", F.col("b").alias("meet"), F.col("yb").alias("b"))


# ---------------------------------------------------------------- aggregates with metadata
_META = f"{S}, m AS (SELECT r_name, c_mktsegment, o_orderstatus, cents FROM se JOIN orders ON o_orderkey = rec_id JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey)"


def meta(spark, d) -> DataFrame:
    e, o, c, n, r = se(spark, d), *(table(spark, d, t) for t in ("orders", "customer", "nation", "region"))
    return e.join(o, e["rec_id"] == o["o_orderkey"]).join(c, o["o_custkey"] == c["c_custkey"]).join(F.broadcast(n), c["c_nationkey"] == n["n_nationkey"]).join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"]).select("r_name", "c_mktsegment", "o_orderstatus", "cents")


@query("agg_hash_by_meta", f"{_META} SELECT r_name, c_mktsegment, round(avg(cents), 3) AS mean, round(stddev_samp(cents), 3) AS sd FROM m GROUP BY ALL")
def _(spark, d):
    return meta(spark, d).groupBy("r_name", "c_mktsegment").agg(F.round(F.avg("cents"), 3).alias("mean"), F.round(F.stddev_samp("cents"), 3).alias("sd"))


for _g, _s in (("rollup", "ROLLUP (r_name, c_mktsegment)"), ("cube", "CUBE (r_name, c_mktsegment)"), ("grouping_sets", "GROUPING SETS ((r_name), (c_mktsegment, o_orderstatus), ())")):

    @query(f"agg_{_g}", f"{_META} SELECT r_name, c_mktsegment{', o_orderstatus' if _g == 'grouping_sets' else ''}, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM m GROUP BY {_s}")
    def _(spark, d, g=_g):
        m = meta(spark, d)
        aggs = (F.count("*").alias("n"), F.sum("cents").alias("cents"))
        if g == "grouping_sets":
            return m.groupingSets([[F.col("r_name")], [F.col("c_mktsegment"), F.col("o_orderstatus")], []], F.col("r_name"), F.col("c_mktsegment"), F.col("o_orderstatus")).agg(*aggs)
        return getattr(m, g)("r_name", "c_mktsegment").agg(*aggs)


for _set, _cte in (("S", S), ("C", C), ("J", J)):

    @query(f"agg_stats_{_set}", f"{_cte}, k AS (SELECT rec_id, count(DISTINCT src || '->' || dst) AS n FROM {_set.lower()}e GROUP BY 1) SELECT count(*) AS records, min(n) AS lo, max(n) AS hi, round(avg(n), 4) AS mean, (SELECT count(DISTINCT src || '->' || dst) FROM {_set.lower()}e) AS edges FROM k")
    def _(spark, d, s=_set):
        pair = edges(spark, d, s).select("rec_id", F.concat_ws("->", "src", "dst").alias("elem")).distinct()
        k = pair.groupBy("rec_id").agg(F.count("*").alias("n"))
        return k.agg(F.count("*").alias("records"), F.min("n").alias("lo"), F.max("n").alias("hi"), F.round(F.avg("n"), 4).alias("mean")).crossJoin(pair.agg(F.count_distinct("elem").alias("edges")))


@query("agg_bitmap", f"{C} SELECT elem, count(*) AS n FROM cu GROUP BY elem")
def _(spark, d):
    b = long_rows(spark, d, "C", False).withColumn("n", F.col("rec_id") + 1).groupBy("elem", F.bitmap_bucket_number("n").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("n")).alias("bits"))
    return b.groupBy("elem").agg(F.sum(F.bitmap_count("bits")).alias("n"))


@query("win_range_frame", f"SELECT o_custkey, o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY day RANGE BETWEEN 30 PRECEDING AND CURRENT ROW) AS recent FROM (SELECT *, datediff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS day FROM orders)")
def _(spark, d):
    o = table(spark, d, "orders").withColumn("day", F.datediff(F.col("o_orderdate").cast("date"), F.lit("1970-01-01").cast("date")))
    return o.select("o_custkey", "o_orderkey", F.count("*").over(W.partitionBy("o_custkey").orderBy("day").rangeBetween(-30, 0)).alias("recent"))


# ---------------------------------------------------------------- scalar functions
def fn(name: str, sql: str, frame, columns) -> None:
    query(f"fn_{name}", sql)(lambda spark, d: frame(spark, d).select(*columns()))


fn(
    "string",
    "SELECT page_id, concat_ws('|', lower(url), upper(substr(url, 1, 4))) AS a, split_part(url, '/', 3) AS b, regexp_replace(url, '[0-9]+', '#', 'g') AS c, lpad(CAST(page_id AS VARCHAR), 6, '0') AS d, CAST(length(url) AS BIGINT) AS e, CAST(instr(url, 'example') AS BIGINT) AS f, translate(url, 'abc', 'xyz') AS g, trim(substr(url, 1, 8)) AS h, CAST(levenshtein(substr(url, 1, 10), 'http://www') AS BIGINT) AS i FROM pages",
    lambda s, d: table(s, d, "pages"),
    lambda: (
        "page_id", F.concat_ws("|", F.lower("url"), F.upper(F.substring("url", 1, 4))).alias("a"), F.split_part(F.col("url"), F.lit("/"), F.lit(3)).alias("b"), F.regexp_replace("url", "[0-9]+", "#").alias("c"), F.lpad(F.col("page_id").cast("string"), 6, "0").alias("d"),
        F.length("url").cast("long").alias("e"), F.instr("url", "example").cast("long").alias("f"), F.translate("url", "abc", "xyz").alias("g"), F.trim(F.substring("url", 1, 8)).alias("h"), F.levenshtein(F.substring("url", 1, 10), F.lit("http://www")).cast("long").alias("i"),
    ),
)
fn(
    "date",
    "SELECT o_orderkey, datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS a, CAST(date_trunc('month', o_orderdate) AS DATE) AS b, CAST(o_orderdate AS DATE) + 30 AS c, CAST(year(o_orderdate) AS BIGINT) AS d, CAST(month(o_orderdate) AS BIGINT) AS e, CAST(dayofweek(o_orderdate) + 1 AS BIGINT) AS f, last_day(CAST(o_orderdate AS DATE)) AS g, CAST(epoch(o_orderdate) AS BIGINT) AS h FROM orders",
    lambda s, d: table(s, d, "orders").withColumn("day", F.col("o_orderdate").cast("date")),
    lambda: (
        "o_orderkey", F.datediff("day", F.lit("1992-01-01").cast("date")).cast("long").alias("a"), F.trunc("day", "month").alias("b"), F.date_add("day", 30).alias("c"), F.year("day").cast("long").alias("d"), F.month("day").cast("long").alias("e"), F.dayofweek("day").cast("long").alias("f"), F.last_day("day").alias("g"), F.unix_timestamp(F.col("o_orderdate").cast("timestamp")).alias("h"),
    ),
)
fn(
    "math",
    f"{S} SELECT rec_id, pos, round(sqrt(cents), 6) AS a, round(ln(cents + 1), 6) AS b, cents % 7 AS c, abs(days - 30) AS d, greatest(cents, 1500000) AS e, least(days, 10) AS f, CAST(floor(cents / 1000.0) AS BIGINT) AS g, CAST(bit_count(cents) AS BIGINT) AS h, (cents & 255) AS i, xor(cents, 7) AS j, (pos << 3) AS k, round(power(pos, 1.5), 6) AS l, CAST(sign(days - 5) AS BIGINT) AS m FROM se",
    se,
    lambda: (
        "rec_id", "pos", F.round(F.sqrt("cents"), 6).alias("a"), F.round(F.log(F.col("cents") + 1), 6).alias("b"), F.pmod("cents", F.lit(7)).alias("c"), F.abs(F.col("days") - 30).alias("d"), F.greatest("cents", F.lit(1500000)).alias("e"), F.least("days", F.lit(10)).alias("f"), F.floor(F.col("cents") / 1000).alias("g"),
        F.bit_count("cents").cast("long").alias("h"), F.col("cents").bitwiseAND(255).alias("i"), F.col("cents").bitwiseXOR(7).alias("j"), F.shiftleft("pos", 3).alias("k"), F.round(F.pow(F.col("pos").cast("double"), F.lit(1.5)), 6).alias("l"), F.signum(F.col("days") - 5).cast("long").alias("m"),
    ),
)
fn(
    "conditional",
    f"{S} SELECT rec_id, pos, coalesce(nullif(days, 0), -1) AS a, CASE WHEN days IS NOT NULL THEN 1 ELSE 0 END AS b, nullif(src, dst) IS NOT DISTINCT FROM NULL AS c FROM se",
    se,
    lambda: (
        "rec_id", "pos", F.coalesce(F.nullif(F.col("days"), F.lit(0)), F.lit(-1)).alias("a"), F.nvl2(F.col("days"), F.lit(1), F.lit(0)).alias("b"), F.nullif(F.col("src"), F.col("dst")).eqNullSafe(F.lit(None)).alias("c"),
    ),
)


def nested(spark, d) -> DataFrame:
    return se(spark, d).groupBy("rec_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "cents"))), lambda x: x["cents"]).alias("v"), F.array_sort(F.collect_set("src")).alias("s"))


query(
    "fn_array",
    f"{S}, n AS (SELECT rec_id, list(cents ORDER BY pos) AS v, list(DISTINCT src ORDER BY src) AS s FROM se GROUP BY 1) SELECT rec_id, CAST(list_sum(v) AS BIGINT) AS a, CAST(len(list_filter(v, lambda x: x > 1000000)) AS BIGINT) AS b, list_has_any(s, ['9', '6']) AS c, CAST(coalesce(list_position(s, '9'), 0) AS BIGINT) AS d, array_to_string(list_slice(s, 1, 2), ',') AS e, CAST(len(list_intersect(s, ['9', '6', '1'])) AS BIGINT) AS f, list_max(v) AS g FROM n",
)(
    lambda spark, d: nested(spark, d).select(
        "rec_id", F.aggregate("v", F.lit(0).cast("long"), lambda a, x: a + x).alias("a"), F.size(F.filter("v", lambda x: x > 1000000)).cast("long").alias("b"), F.arrays_overlap("s", F.array(F.lit("9"), F.lit("6"))).alias("c"), F.array_position("s", "9").alias("d"),
        F.array_join(F.slice("s", 1, 2), ",").alias("e"), F.size(F.array_intersect("s", F.array(F.lit("9"), F.lit("6"), F.lit("1")))).cast("long").alias("f"), F.array_max("v").alias("g"),
    )
)
query("fn_map", f"{S} SELECT rec_id, max(m) FILTER (elem = '9->9') AS a, count(*) AS b, CAST(sum(m) FILTER (m > 1000000) AS BIGINT) AS c FROM su GROUP BY rec_id")(
    lambda spark, d: long_rows(spark, d, "S", False).groupBy("rec_id").agg(F.map_from_entries(F.collect_list(F.struct("elem", "m"))).alias("t")).select(
        "rec_id", F.try_element_at("t", F.lit("9->9")).alias("a"), F.size(F.map_keys("t")).cast("long").alias("b"), F.expr("aggregate(map_values(map_filter(t, (k, v) -> v > 1000000)), cast(null as bigint), (a, x) -> coalesce(a, 0) + x)").alias("c")
    )
)
query("fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")(lambda spark, d: table(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k")))
query("fn_json_path", "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")(lambda spark, d: table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k")))
query("fn_hash_lcg", "SELECT o_orderkey, (o_orderkey * 1103515245 + 12345) % 2147483648 AS x FROM orders")(lambda spark, d: table(spark, d, "orders").select("o_orderkey", ((F.col("o_orderkey") * 1103515245 + 12345) % 2147483648).alias("x")))
query("fn_xxhash")(lambda spark, d: table(spark, d, "orders").select("o_orderkey", F.xxhash64("o_orderkey").alias("x")))
