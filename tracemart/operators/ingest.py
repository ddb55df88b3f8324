"""Visits or edges to elements with measures, flattened so that no trace has a cycle."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def from_visits(visits: DataFrame) -> DataFrame:
    """(rec_id, pos, src, src_occ, dst, dst_occ, cents, days, qty): one row per hop, in order.

    visits: rec_id, node, at (the order), day, cents, qty; other columns are ignored.  The copy number counts a
    node's visits in the trace.  One exchange on rec_id serves all windows: that of (rec_id, node) is partitioned
    well enough by rec_id.  Visits of a null trace or node are left out, so their neighbours become one hop; visits
    that repeat a place in the order are visits each, in any order among themselves; a trace of one visit has no hop.
    """
    v = numbered(visits)
    order = Window.partitionBy("rec_id").orderBy("pos")
    hop = v.select(
        "rec_id",
        (F.col("pos") - 1).alias("pos"),
        F.lag("node").over(order).alias("src"),
        F.lag("occ").over(order).alias("src_occ"),
        F.col("node").alias("dst"),
        F.col("occ").alias("dst_occ"),
        "cents",
        F.datediff("day", F.lag("day").over(order)).cast("long").alias("days"),
        "qty",
    )
    return hop.where("pos > 0")


def numbered(visits: DataFrame) -> DataFrame:
    """Visits with their place in the trace and the node's copy number; null traces and nodes are left out."""
    order = Window.partitionBy("rec_id").orderBy("at")
    pos = visits.where("rec_id IS NOT NULL AND node IS NOT NULL").select("rec_id", "node", "at", "day", "cents", "qty").withColumn("pos", F.row_number().over(order).cast("long"))
    return pos.withColumn("occ", F.row_number().over(Window.partitionBy("rec_id", "node").orderBy("pos")).cast("long"))


def node_elements(visits: DataFrame, flatten: bool = True) -> DataFrame:
    """(rec_id, elem, m): a node element per visit with qty as its measure."""
    v = numbered(visits)
    name = F.concat("node", F.lit("#"), F.col("occ").cast("string")) if flatten else F.col("node")
    out = v.select("rec_id", F.concat(F.lit("["), name, F.lit("]")).alias("elem"), F.col("qty").alias("m"))
    return out if flatten else out.groupBy("rec_id", "elem").agg(F.sum("m").alias("m"))


def edge_elements(edges: DataFrame, flatten: bool = True, measure: str = "cents", multi: str = "combine") -> DataFrame:
    """(rec_id, elem, m) of hops.

    Hops with a null end are left out.  Flattened elements are unique in a trace.  Without flattening a repeated edge is
    combined by sum, or kept apart by an instance number (multi='split').
    """
    edges = edges.where("src IS NOT NULL AND dst IS NOT NULL")
    if flatten:
        name = F.concat(F.col("src"), F.lit("#"), F.col("src_occ").cast("string"), F.lit("->"), F.col("dst"), F.lit("#"), F.col("dst_occ").cast("string"))
        return edges.select("rec_id", name.alias("elem"), F.col(measure).alias("m"))
    named = edges.select("rec_id", "pos", F.concat(F.col("src"), F.lit("->"), F.col("dst")).alias("elem"), F.col(measure).alias("m"))
    if multi == "combine":
        return named.groupBy("rec_id", "elem").agg(F.sum("m").alias("m"))
    nth = F.row_number().over(Window.partitionBy("rec_id", "elem").orderBy("pos"))
    return named.select("rec_id", F.concat(F.col("elem"), F.when(nth > 1, F.concat(F.lit("@"), nth.cast("string"))).otherwise(F.lit(""))).alias("elem"), "m")


def flatten_traversal(edges: DataFrame, order: str = "bfs") -> DataFrame:
    """Cyclic edge sets without a sequence: copies numbered by a breadth- or depth-first traversal.

    A trace is small, so each is walked in memory.  Edges are followed in the order of
    their names, from nodes without an incoming edge from elsewhere (else from the least
    name).  An edge to a node that the traversal's path already holds, a self hop too,
    leads to a new copy of it, which isn't walked further.
    """
    schema = "rec_id long, src string, src_occ long, dst string, dst_occ long, m long"

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        ways: dict[str, list[tuple[str, int]]] = {}
        for s, d, m in sorted(zip(pdf["src"], pdf["dst"], pdf["m"])):
            ways.setdefault(s, []).append((d, m))
        targets = {d for s, d in zip(pdf["src"], pdf["dst"]) if s != d}
        roots = [n for n in sorted(ways) if n not in targets]
        out, count, seen = [], {}, {}

        def copy(n: str) -> int:
            count[n] = count.get(n, 0) + 1
            return count[n]

        rest = sorted(ways)
        while roots or any(n not in seen for n in rest):
            root = roots.pop(0) if roots else next(n for n in rest if n not in seen)
            if root in seen:
                continue
            seen[root] = copy(root)
            todo = [(root, frozenset([root]))]
            while todo:
                n, above = todo.pop(0) if order == "bfs" else todo.pop()
                nxt = []
                for d, m in ways.get(n, []):
                    if d in above:
                        out.append((n, seen[n], d, copy(d), m))
                        continue
                    if d not in seen:
                        seen[d] = copy(d)
                        nxt.append((d, above | {d}))
                    out.append((n, seen[n], d, seen[d], m))
                todo = todo + nxt if order == "bfs" else todo + nxt[::-1]
        frame = pd.DataFrame(out, columns=["src", "src_occ", "dst", "dst_occ", "m"])
        frame.insert(0, "rec_id", pdf["rec_id"].iloc[0])
        return frame

    def acyclic(pdf: pd.DataFrame) -> pd.DataFrame:
        """Back edges by rank: an edge that would close a cycle over the kept ones goes to a new copy."""
        out = walk(pdf)
        kept: dict[str, set[str]] = {}
        fixed, extra = [], {}
        for r in out.itertuples(index=False):
            a, b = f"{r.src}#{r.src_occ}", f"{r.dst}#{r.dst_occ}"
            reach, stack = set(), [b]
            while stack:
                x = stack.pop()
                if x not in reach:
                    reach.add(x)
                    stack += kept.get(x, ())
            if a in reach:
                extra[r.dst] = max(extra.get(r.dst, 0), int(out.loc[out["dst"] == r.dst, "dst_occ"].max())) + 1
                fixed.append((r.rec_id, r.src, r.src_occ, r.dst, extra[r.dst], r.m))
            else:
                kept.setdefault(a, set()).add(b)
                fixed.append(tuple(r))
        return pd.DataFrame(fixed, columns=out.columns)

    return edges.select(F.col("rec_id").cast("long"), "src", "dst", F.col("m").cast("long")).groupBy("rec_id").applyInPandas(acyclic, schema)


def zoom_out(edges: DataFrame, groups: DataFrame) -> DataFrame:
    """Nodes replaced by their group (node, grp); parallel edges summed, inner ones too.

    Hops with an end in no group are left out; null groups are a group; null measures are skipped.
    """
    a = groups.select(F.col("node").alias("src"), F.col("grp").alias("gsrc"))
    b = groups.select(F.col("node").alias("dst"), F.col("grp").alias("gdst"))
    return edges.join(a, "src").join(b, "dst").groupBy("rec_id", F.col("gsrc").alias("src"), F.col("gdst").alias("dst")).agg(F.sum("cents").alias("cents"), F.count("*").alias("hops"))


def region_node(edges: DataFrame, groups: DataFrame, region: str) -> DataFrame:
    """A hidden region as one node element: totals of its inner edges per trace; traces without any have no row."""
    g = groups.where(F.col("grp") == region).select("node")
    inner = edges.join(g.withColumnRenamed("node", "src"), "src", "left_semi").join(g.withColumnRenamed("node", "dst"), "dst", "left_semi")
    return inner.groupBy("rec_id").agg(F.sum("cents").alias("cents"), F.sum("days").alias("days"), F.count("*").alias("hops")).withColumn("elem", F.lit(f"[{region}]"))


def link_units(edges: DataFrame, units: DataFrame) -> DataFrame:
    """Traces of one logical unit together: units has (rec_id, unit_id); a null unit is one, a trace in several counts in each."""
    return edges.join(units, "rec_id").groupBy("unit_id").agg(F.count_distinct("rec_id").alias("traces"), F.count("*").alias("hops"), F.sum("cents").alias("cents"))
