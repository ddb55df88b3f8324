"""Discriminative fragments: an external index's columns, mined on a sample of traces.

Labels are unique in a trace, so a subgraph is its edge set; frequent connected sets
are grown edge by edge with joins on the sample.  A fragment is discriminative if its
support is well below what its best known part leads to expect.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import parse_element

Items = frozenset


def sample_answers(long: DataFrame, patterns: Sequence[Items], names: Sequence[Sequence[str]] | None = None) -> DataFrame:
    """Traces that answer some query of the workload (mode Q), in one pass over the long rows."""
    spark = long.sparkSession
    rows = [(k, "->".join(e)) for k, p in enumerate(patterns) for e in p]
    want = spark.createDataFrame(rows, "q int, elem string")
    size = spark.createDataFrame([(k, len(p)) for k, p in enumerate(patterns)], "q int, size long")
    hit = long.join(want, "elem").groupBy("rec_id", "q").agg(F.count("*").alias("n")).join(size, "q").where("n = size").select("rec_id").distinct()
    return long.join(hit, "rec_id", "left_semi")


def sample_mixed(long: DataFrame, patterns: Sequence[Items], random_share: float = 0.8) -> DataFrame:
    """Mode Q+D: answers, and random traces (by hash) that make up `random_share` of the sample."""
    answers = sample_answers(long, patterns)
    n = answers.select("rec_id").distinct().count()
    total = long.select("rec_id").distinct().count()
    share = min(1.0, n * random_share / (1 - random_share) / max(1, total))
    drawn = long.where(F.pmod(F.xxhash64(F.lit(7), "rec_id"), F.lit(1_000_000)) < int(share * 1_000_000))
    return answers.union(drawn).distinct()


def mine(sample: DataFrame, min_sup: int, most_edges: int = 3, limit: int = 200_000) -> dict[Items, int]:
    """Connected edge sets of up to most_edges edges in min_sup traces or more, with their supports.

    Level n joins each trace's occurrences with its frequent edges; only supports reach the driver, and
    more than `limit` of them raise ValueError.  Rows of a null trace or element are left out, repeated ones count once;
    node elements aren't mined.  An empty sample has no fragment.
    """
    spark = sample.sparkSession
    edges = sample.where(F.col("elem").contains("->") & F.col("rec_id").isNotNull()).select("rec_id", "elem").distinct()
    one = edges.groupBy("elem").agg(F.count("*").alias("n")).where(F.col("n") >= min_sup)
    edges = edges.join(one.select("elem"), "elem", "left_semi").select("rec_id", "elem", F.split("elem", "->")[0].alias("a"), F.split("elem", "->")[1].alias("b"))
    out = {frozenset([r["elem"]]): r["n"] for r in _within(one, limit)}
    occ = edges.select("rec_id", F.array("elem").alias("set"), F.array_distinct(F.array("a", "b")).alias("nodes"))
    for _ in range(1, most_edges):
        grown = occ.join(edges, "rec_id").where(~F.array_contains("set", F.col("elem")) & (F.array_contains("nodes", F.col("a")) | F.array_contains("nodes", F.col("b"))))
        grown = grown.select("rec_id", F.array_sort(F.array_append("set", F.col("elem"))).alias("set"), F.array_sort(F.array_distinct(F.concat("nodes", F.array("a", "b")))).alias("nodes")).distinct()
        counts = grown.groupBy("set").agg(F.count("*").alias("n")).where(F.col("n") >= min_sup)
        found = {frozenset(r["set"]): r["n"] for r in _within(counts, limit - len(out))}
        if not found:
            break
        out |= found
        keep = spark.createDataFrame([(sorted(s),) for s in found], "set array<string>")
        occ = grown.join(keep, "set", "left_semi").select("rec_id", "set", "nodes")
    return out


def _within(rows: DataFrame, limit: int) -> list:
    got = rows.limit(limit + 1).collect()
    if len(got) > limit:
        raise ValueError(f"more than {limit} fragments are frequent; raise min_sup")
    return got


def discriminative(found: dict[Items, int], gamma: float = 2.0, k: int | None = None) -> list[Items]:
    """Fragments of two edges or more whose support is `gamma` times below the least support of their chosen
    parts (single edges always count as chosen); larger ratio first, cut to k.

    Not below that of the traces with all chosen parts: names are unique in a trace, so the traces with
    all of a fragment's edges are those with the fragment, and that ratio is 1 for every one.
    """
    chosen: dict[Items, int] = {s: n for s, n in found.items() if len(s) == 1}
    ratio: dict[Items, float] = {}
    for s in sorted((s for s in found if len(s) > 1), key=lambda s: (len(s), sorted(s))):
        best = min((n for c, n in chosen.items() if c < s), default=None)
        if best is not None and best / found[s] >= gamma:
            chosen[s], ratio[s] = found[s], best / found[s]
    order = sorted(ratio, key=lambda s: (-ratio[s], sorted(s)))
    return order[:k]


def as_items(fragment: Items) -> Items:
    return frozenset(parse_element(e) for e in fragment)
