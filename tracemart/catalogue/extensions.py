"""Streams of journeys, user functions, recursion and rendered SQL."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import folds
from ..operators.store import Store, work_dir
from ..plans.pattern import Pattern, element_name
from ..plans.trail import Trail, maximal
from ..sources import walks
from ..sources.tables import table
from ..streaming import journeys as js
from . import methods
from .base import J, S, edges, match_sql, query, store, trail_sql

# ---------------------------------------------------------------- streaming; SQL is the batch twin's
_HOUR = "CAST(epoch(date_trunc('hour', ts)) AS BIGINT)"


def _seconds(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.unix_timestamp("start"))


@query("str_tumbling", f"SELECT {_HOUR} AS start, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events GROUP BY ALL")
def _(spark, d):
    return _seconds(js.run_to_table(js.windows(js.event_stream(spark, d), "1 hour"), "complete"))


@query("str_sliding", f"SELECT {_HOUR} - k * 3600 AS start, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events, (VALUES (0), (1)) t(k) GROUP BY ALL")
def _(spark, d):
    return _seconds(js.run_to_table(js.windows(js.event_stream(spark, d), "2 hours", "1 hour"), "complete"))


@query("str_session", "WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 6 HOURS THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT CAST(floor(epoch(min(ts))) AS BIGINT) AS start, user_id, count(*) AS n FROM s GROUP BY user_id, k")
def _(spark, d):
    return _seconds(js.run_to_table(js.sessions(js.event_stream(spark, d), "6 hours"), "complete"))


@query("str_dedupe", "SELECT DISTINCT event_id, user_id FROM events")
def _(spark, d):
    e = js.event_stream(spark, d)
    twice = e.union(e).withWatermark("ts", "1 hour")
    return js.run_to_table(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"))


@query("str_static_join", "SELECT event_id, event_type, k AS code FROM events JOIN (SELECT event_type, row_number() OVER (ORDER BY event_type) AS k FROM (SELECT DISTINCT event_type FROM events)) USING (event_type)")
def _(spark, d):
    from pyspark.sql import Window

    names = table(spark, d, "events").select("event_type").distinct()
    codes = names.withColumn("code", F.row_number().over(Window.orderBy("event_type")).cast("long"))
    return js.run_to_table(js.event_stream(spark, d).join(F.broadcast(codes), "event_type").select("event_id", "event_type", "code"))


@query("str_stream_join", "SELECT a.event_id AS first_id, b.event_id AS next_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type < b.event_type AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTES")
def _(spark, d):
    a = js.event_stream(spark, d).withWatermark("ts", "1 hour").select("user_id", F.col("event_id").alias("first_id"), F.col("ts").alias("ta"), F.col("event_type").alias("ka"))
    b = js.event_stream(spark, d).withWatermark("ts", "1 hour").select(F.col("user_id").alias("u"), F.col("event_id").alias("next_id"), F.col("ts").alias("tb"), F.col("event_type").alias("kb"))
    return js.run_to_table(a.join(b, F.expr("user_id = u AND ka < kb AND tb >= ta AND tb <= ta + INTERVAL 10 MINUTES")).select("first_id", "next_id"))


@query("str_watermark_late")
def _(spark, d):
    """Events come in two files, the second one late by days: its rows are dropped, those of the first counted."""
    base = f"{work_dir(spark)}/late-{uuid.uuid4().hex[:8]}"
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    mid = e.agg(F.expr("timestamp_millis(cast(avg(unix_millis(ts)) as bigint))").alias("mid")).first()["mid"]
    e.where(F.col("ts") >= F.lit(mid)).coalesce(1).write.parquet(f"{base}/a")
    e.where(F.col("ts") < F.lit(mid) - F.expr("INTERVAL 2 DAYS")).coalesce(1).write.parquet(f"{base}/b")
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/*")
    counts = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return _seconds(js.run_to_table(counts.select(F.col("w.start").alias("start"), "n")))


_TRACE = "WITH g AS (SELECT *, CASE WHEN (epoch_us(ts) // 1000) - lag((epoch_us(ts) // 1000)) OVER w <= 1800000 THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY (epoch_us(ts) // 1000), event_id)), s AS (SELECT *, (epoch_us(ts) // 1000) AS ms, sum(fresh) OVER (PARTITION BY user_id ORDER BY (epoch_us(ts) // 1000), event_id) AS k FROM g), h AS (SELECT user_id, min(ms) OVER (PARTITION BY user_id, k) AS start_ms, row_number() OVER (PARTITION BY user_id, k ORDER BY ms, event_id) - 1 AS pos, lag(event_type) OVER (PARTITION BY user_id, k ORDER BY ms, event_id) AS src, event_type AS dst, ms - lag(ms) OVER (PARTITION BY user_id, k ORDER BY ms, event_id) AS gap_ms FROM s)"


def _closed(spark, d) -> DataFrame:
    """Traces assembled from the stream; a last event far ahead closes those still open."""
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    base = f"{work_dir(spark)}/assemble-{uuid.uuid4().hex[:8]}"
    e.select("event_id", "ts", "user_id", "event_type").coalesce(1).write.parquet(f"{base}/a")
    last = e.agg(F.max("event_id").alias("event_id"), (F.max("ts") + F.expr("INTERVAL 30 DAYS")).alias("ts")).select((F.col("event_id") + 1).alias("event_id"), "ts", F.lit(-1).cast("long").alias("user_id"), F.lit("end").alias("event_type"))
    last.write.parquet(f"{base}/b")
    stream = spark.readStream.schema("event_id long, ts timestamp, user_id long, event_type string").option("maxFilesPerTrigger", 1).parquet(f"{base}/*")
    return js.run_to_table(js.assemble(stream.withWatermark("ts", "1 minute")))


@query("str_assemble", f"{_TRACE} SELECT user_id, start_ms, pos, src, dst, gap_ms FROM h WHERE pos > 0")
def _(spark, d):
    return _closed(spark, d)


@query("str_match_live", f"{_TRACE} SELECT user_id, start_ms FROM h WHERE pos > 0 AND src = 'click' AND dst = 'view' GROUP BY ALL")
def _(spark, d):
    """A standing pattern over assembled traces: a narrow filter on the hops as they close."""
    return _closed(spark, d).where("src = 'click' AND dst = 'view'").select("user_id", "start_ms").distinct()


@query("str_index_append")
def _(spark, d):
    """Presence bitmaps kept on append: two batches of traces, the second one merged into the open bucket."""
    base = f"{work_dir(spark)}/append-{uuid.uuid4().hex[:8]}"
    w = walks.walk_elements(spark, 400)
    ids = w.select("elem").distinct().select("elem", (F.abs(F.xxhash64("elem")) % 2**31).cast("int").alias("elem_id"))
    rows = w.join(ids, "elem").select("elem_id", (F.col("rec_id") + 1).alias("rec_no"))
    for part in (0, 1):
        rows.where(F.col("rec_no") % 2 == part).write.parquet(f"{base}/in/{part}")
    stream = spark.readStream.schema("elem_id int, rec_no long").option("maxFilesPerTrigger", 4).parquet(f"{base}/in/*")
    q = stream.writeStream.foreachBatch(lambda df, n: js.append_presence(df, f"{base}/index")).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return js.presence_counts(spark, f"{base}/index")


@query("sink_stream_parquet", "SELECT event_id, event_type FROM events")
def _(spark, d):
    return js.run_to_table(js.event_stream(spark, d).select("event_id", "event_type"))


@query("sink_foreach_batch", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def _(spark, d):
    return js.run_to_table(js.event_stream(spark, d).groupBy("event_type").agg(F.count("*").alias("n")), "complete")


@query("sink_memory", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def _(spark, d):
    name = f"mem_{uuid.uuid4().hex[:8]}"
    q = js.event_stream(spark, d).groupBy("event_type").agg(F.count("*").alias("n")).writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


# ---------------------------------------------------------------- user functions
@query("udf_trail_parse", "SELECT * FROM (VALUES ('[A,D,E)', '[A] A->D [D] D->E'), ('(D,E)', 'D->E'), ('[A,A]', '[A]')) t(trail, elements)")
def _(spark, d):
    @F.udf(T.StringType())
    def parts(text: str) -> str:
        return " ".join(element_name(e) for e in Trail.parse(text).elements())

    return spark.createDataFrame([("[A,D,E)",), ("(D,E)",), ("[A,A]",)], "trail string").select("trail", parts("trail").alias("elements"))


@query("udf_vector_fold", f"{S} SELECT rec_id, CAST(max(cents) - min(cents) AS BIGINT) AS spread FROM se GROUP BY rec_id")
def _(spark, d):
    @F.pandas_udf("long")
    def spread(values: pd.Series) -> pd.Series:
        return values.map(lambda v: int(max(v) - min(v)))

    return edges(spark, d, "S").groupBy("rec_id").agg(F.collect_list("cents").alias("v")).select("rec_id", spread("v").alias("spread"))


_TRIM = "SELECT src, count(*) AS n, CAST((sum(cents) - max(cents) - min(cents)) AS BIGINT) AS trimmed FROM se GROUP BY src HAVING count(*) > 2"


@query("udaf_custom", f"{S} {_TRIM}")
def _(spark, d):
    @F.pandas_udf("long")
    def trimmed(values: pd.Series) -> int:
        return int(values.sum() - values.max() - values.min())

    @F.pandas_udf("long")
    def number(values: pd.Series) -> int:
        return len(values)

    return edges(spark, d, "S").groupBy("src").agg(number("cents").alias("n"), trimmed("cents").alias("trimmed")).where("n > 2")


@query("udaf_native", f"{S} {_TRIM}")
def _(spark, d):
    return edges(spark, d, "S").groupBy("src").agg(F.count("*").alias("n"), (F.sum("cents") - F.max("cents") - F.min("cents")).alias("trimmed")).where("n > 2")


@query("udaf_grouped_map", f"{S} SELECT rec_id, string_agg(src, '>' ORDER BY pos) AS route FROM se GROUP BY rec_id")
def _(spark, d):
    def route(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"rec_id": [pdf["rec_id"].iloc[0]], "route": [">".join(pdf.sort_values("pos")["src"])]})

    return edges(spark, d, "S").select("rec_id", "pos", "src").groupBy("rec_id").applyInPandas(route, "rec_id long, route string")


@F.udtf(returnType="path string, hops int")
class SimplePaths:
    """All simple paths between two nodes of a trace given as `A->B` texts."""

    def eval(self, elements: list, start: str, end: str):
        ways: dict = {}
        for e in sorted(elements):
            a, b = e.split("->")
            ways.setdefault(a, []).append(b)
        todo = [(start,)]
        while todo:
            path = todo.pop()
            for n in ways.get(path[-1], []):
                if n == end:
                    yield ">".join((*path, n)), len(path)
                elif n not in path:
                    todo.append((*path, n))


@query("udtf_paths", f"{S}, w AS (SELECT rec_id, dst AS node, [src, dst] AS p FROM (SELECT DISTINCT rec_id, src, dst FROM se WHERE src = '9' AND dst <> '9') UNION ALL SELECT w.rec_id, e.dst, list_append(w.p, e.dst) FROM w JOIN (SELECT DISTINCT rec_id, src, dst FROM se) e ON e.rec_id = w.rec_id AND e.src = w.node WHERE w.node <> '6' AND NOT list_contains(w.p, e.dst)) SELECT rec_id, array_to_string(p, '>') AS path, CAST(len(p) - 1 AS INTEGER) AS hops FROM w WHERE node = '6'")
def _(spark, d):
    spark.udtf.register("simple_paths", SimplePaths)
    edges(spark, d, "S").groupBy("rec_id").agg(F.collect_set(F.concat_ws("->", "src", "dst")).alias("e")).createOrReplaceTempView("__traces")
    return spark.sql("SELECT rec_id, path, hops FROM __traces, LATERAL simple_paths(e, '9', '6')")


@query("rec_paths", f"{S}, w AS (SELECT rec_id, pos, dst, src || '>' || dst AS path FROM se WHERE src = '9' UNION ALL SELECT w.rec_id, e.pos, e.dst, w.path || '>' || e.dst FROM w JOIN se e ON e.rec_id = w.rec_id AND e.pos = w.pos + 1) SELECT rec_id, path FROM w WHERE dst = '6'")
def _(spark, d):
    edges(spark, d, "S").select("rec_id", "pos", "src", "dst").createOrReplaceTempView("__hop")
    return spark.sql("WITH RECURSIVE w AS (SELECT rec_id, pos, dst, concat(src, '>', dst) AS path FROM __hop WHERE src = '9' UNION ALL SELECT w.rec_id, e.pos, e.dst, concat(w.path, '>', e.dst) FROM w JOIN __hop e ON e.rec_id = w.rec_id AND e.pos = w.pos + 1) SELECT rec_id, path FROM w WHERE dst = '6'")


# ---------------------------------------------------------------- rendered SQL and costs
def render_match(s: Store, p: Pattern, view: str, views=()) -> str:
    """The rewritten query as SQL text over a temporary view of the sources that it needs, side by side."""
    chosen, single, _ = s._bits(p.elements, views)
    bits = [v.bit for v in chosen] + [f"b_{s.id(e)}" for e in single]
    cols = "".join(f", {s.column(e) or 'CAST(NULL AS BIGINT)'} AS `{element_name(e)}`" for e in sorted(p.elements))
    return f"SELECT rec_id{cols} FROM {view} WHERE {' AND '.join(bits) or 'true'}"


@query("sql_match", match_sql("WITH RECURSIVE " + S.removeprefix("WITH RECURSIVE "), "su", Pattern.parse("9->6->9")))
def _(spark, d):
    s = store(spark, d, "S")
    p = Pattern.parse("9->6->9")
    if any(s.id(e) is None for e in p.elements):
        return s.match(p)
    s.frame(s._need(p.elements)).createOrReplaceTempView("__wide")
    return spark.sql(render_match(s, p, "__wide"))


@query("sql_trail", trail_sql(S, "sf", methods.CHAIN, "SUM"))
def _(spark, d):
    s = methods.trail_viewed(spark, d, folds.SUM)
    p, t = methods.CHAIN, maximal(methods.CHAIN)[0]
    if any(s.id(e) is None for e in p.elements):
        return s.aggregate(p, folds.SUM)
    v = s.views[0]
    s.family(s.view_family[v.view_id]).createOrReplaceTempView("__trails")
    return spark.sql(f"SELECT rec_id, '{t}' AS path, {v.column('sum')} AS value FROM __trails WHERE {v.bit}")


def read_columns(df: DataFrame) -> list[str]:
    """Columns that the scans of a plan read."""
    import re

    plan = df._jdf.queryExecution().executedPlan().toString()
    return sorted({c.split(":")[0] for m in re.findall(r"ReadSchema: struct<([^>]*)>", plan) for c in m.split(",")})


@query("explain_cost")
def _(spark, d):
    """Columns of the physical scan with and without views."""
    s, p = methods.viewed_store(spark, d), Pattern.parse(methods.PATTERNS["5"])
    rows = [(name, s.bitmaps(p, v), len(read_columns(s.match_ids(p, v)))) for name, v in (("no views", ()), ("views", s.views))]
    return spark.createDataFrame(rows, "plan string, bits int, columns_read int")


@query("m_live_dictionary", f"{J} SELECT src || '->' || dst AS elem, count(*) AS n FROM je GROUP BY 1")
def _(spark, d):
    return edges(spark, d, "J").groupBy(F.concat_ws("->", "src", "dst").alias("elem")).agg(F.count("*").alias("n"))
