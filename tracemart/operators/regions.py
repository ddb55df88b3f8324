"""Regions: groups of nodes as one virtual node, for runs of a trace through them and as elements of a store."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def runs_through(edges: DataFrame, start: Column, inside: Column, end: Column) -> DataFrame:
    """(rec_id, pos, path, cents, days): runs of a trace's hops from a start into the region, through it once, and out to an end.

    start is a condition on a hop's src, inside and end on its dst.  The nodes between the ends
    lie before, in and after one stretch of the region that has at least one node, and each leg
    may have any number of hops; pos is the last hop's.  edges: from_visits() rows; hops with a null node, and
    traces without a run, give nothing.  A null measure of a hop is left out of the sum, which is null without a known one.
    """
    flag = lambda c: F.coalesce(c, F.lit(False))
    hop = F.struct("pos", "src", "dst", "cents", "days", flag(start).alias("start"), flag(inside).alias("inside"), flag(end).alias("end"))
    known = edges.where("src IS NOT NULL AND dst IS NOT NULL")
    h = known.groupBy("rec_id").agg(F.array_sort(F.collect_list(hop)).alias("h")).where("exists(h, x -> x.start) AND exists(h, x -> x.end)")
    starts = h.select("rec_id", "h", F.posexplode("h").alias("i", "x")).where("x.start").select("rec_id", "h", "i")
    ends = starts.select("rec_id", "h", "i", F.posexplode("h").alias("j", "y")).where("y.end AND j > i")
    part = ends.select("rec_id", F.expr("slice(h, i + 1, j - i + 1)").alias("p")).withColumn("f", F.expr("transform(slice(p, 1, size(p) - 1), x -> x.inside)"))
    first, last = "array_position(f, true)", "size(f) - array_position(reverse(f), true) + 1"
    ok = part.where(f"exists(f, x -> x) AND forall(slice(f, CAST({first} AS INT), CAST({last} - {first} + 1 AS INT)), x -> x)")
    total = lambda m: F.expr(f"aggregate(filter(transform(p, x -> x.{m}), v -> v IS NOT NULL), CAST(NULL AS BIGINT), (a, v) -> coalesce(a, 0L) + v)")
    return ok.select("rec_id", F.expr("element_at(p, -1).pos").alias("pos"), F.expr("concat(p[0].src, '>', array_join(transform(p, x -> x.dst), '>'))").alias("path"), total("cents").alias("cents"), total("days").alias("days"))


def region_elements(edges: DataFrame, groups: DataFrame, measure: str = "cents") -> DataFrame:
    """(rec_id, elem, m): for each region that a trace has inner hops of, one node element `[region]` with their total.

    To be laid out beside the trace's own elements, so that a hidden region is matched and viewed like
    any other.  groups: (node, grp), one group a node at most; nodes without one and null groups are in no region.
    """
    a = groups.where("grp IS NOT NULL").select(F.col("node").alias("src"), F.col("grp").alias("g"))
    b = groups.where("grp IS NOT NULL").select(F.col("node").alias("dst"), F.col("grp").alias("g"))
    inner = edges.join(a, "src").join(b, ["dst", "g"])
    return inner.groupBy("rec_id", F.concat(F.lit("["), "g", F.lit("]")).alias("elem")).agg(F.sum(measure).alias("m"))


def unit_elements(long: DataFrame, units: DataFrame) -> DataFrame:
    """(rec_id, elem, m) of logical units: a unit has every element of its traces, measures summed; rec_id is the unit's.

    units: (rec_id, unit_id); a trace in several units counts in each, one in none, or in a null unit, is left out.
    """
    u = units.where("unit_id IS NOT NULL").distinct()
    return long.join(u, "rec_id").groupBy(F.col("unit_id").alias("rec_id"), "elem").agg(F.sum("m").alias("m"))
