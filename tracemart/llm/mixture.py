"""Mixing sources to target weights by hierarchical budgeting.

Documents are leaves' members in a tree domain > language > source.  The token budget
runs from the root down: a node shares its budget among its children by weight, but
no child gets more than its leaves can give in `max_epochs` epochs; what a child can't
take goes to its siblings by weight, and only what all siblings can't take is left to
the ancestors' other children (a node is never given more than all its leaves hold).
A leaf's quota is so many whole epochs and the prefix of one more: its documents in
the seeded order of that epoch, as long as their tokens fit.

Only the last document of each leaf's prefix has to be known to select documents, so
texts are never shuffled.  All sums are integers.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import written

LEVELS = ("domain", "language", "origin")
_WORD = r"[^ \t\n\r\f]+"


@dataclass(frozen=True)
class Targets:
    """Weights are whole numbers of at least 1; a node that isn't listed weighs `other`."""

    domain: Mapping[str, int] = field(default_factory=lambda: {"d0": 4, "d1": 3, "d2": 2, "d3": 1})
    language: Mapping[str, int] = field(default_factory=lambda: {"en": 6, "de": 2, "fr": 2, "es": 2})
    origin: Mapping[str, int] = field(default_factory=lambda: {"src0": 3})
    other: int = 1
    budget_percent: int = 60
    max_epochs: int = 3
    seed: int = 17

    def weight(self, level: str) -> Column:
        out = F.lit(self.other)
        for name, w in sorted(getattr(self, level).items()):
            out = F.when(F.col(level) == name, F.lit(w)).otherwise(out)
        return out.cast("long")


def domain_of_source(source: Column) -> Column:
    """The default domains: the number that ends the source's name, modulo 4; `dx` without one."""
    digits = F.regexp_extract(F.coalesce(source, F.lit("")), "([0-9]{1,15})$", 1)
    return F.when(digits == "", F.lit("dx")).otherwise(F.concat(F.lit("d"), (digits.cast("long") % 4).cast("string")))


def _leaf(docs: DataFrame) -> dict[str, Column]:
    source = docs["source"].cast("string")
    return {"domain": domain_of_source(source), "language": F.coalesce(docs["lang"].cast("string"), F.lit("")), "origin": F.coalesce(source, F.lit(""))}


def _tokens(docs: DataFrame) -> Column:
    return F.coalesce(F.regexp_count(docs["text"].cast("string"), F.lit(_WORD)), F.lit(0)).cast("long")


def _share(nodes: DataFrame, parents: list[str], level: str, targets: Targets) -> DataFrame:
    """Adds each child's budget from its parent's column `budget`; nodes has level, cap, budget of the parent."""
    by = ", ".join(parents) or "1"
    w = nodes.withColumn("w", targets.weight(level))
    over = f"OVER (PARTITION BY {by} ORDER BY cap / w, {level} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)"
    w = w.selectExpr("*", f"sum(cap) {over} - cap AS cap_before", f"sum(w) {over} - w AS w_before", f"sum(w) OVER (PARTITION BY {by}) AS w_all")
    w = w.selectExpr("*", "CAST(cap AS DECIMAL(19,0)) * CAST(w_all - w_before AS DECIMAL(18,0)) <= CAST(w AS DECIMAL(18,0)) * CAST(budget - cap_before AS DECIMAL(19,0)) AS full")
    w = w.selectExpr("*", f"coalesce(sum(CASE WHEN full THEN cap END) OVER (PARTITION BY {by}), 0) AS cap_full", f"coalesce(sum(CASE WHEN full THEN w END) OVER (PARTITION BY {by}), 0) AS w_full")
    given = "CASE WHEN full THEN cap ELSE CAST(w AS DECIMAL(18,0)) * CAST(budget - cap_full AS DECIMAL(19,0)) div (w_all - w_full) END"
    return w.selectExpr(*parents, level, f"CAST({given} AS BIGINT) AS budget")


def quotas(leaves: DataFrame, targets: Targets) -> DataFrame:
    """leaves: domain, language, origin, tokens -> with quota (tokens to take over all epochs)."""
    lv = leaves.withColumn("cap", F.col("tokens") * targets.max_epochs)
    total = lv.agg(F.coalesce(F.floor(F.sum("tokens") * targets.budget_percent / F.lit(100)), F.lit(0)).cast("long").alias("budget"))
    up, parents = total, []
    for level in LEVELS:
        caps = lv.groupBy(*parents, level).agg(F.sum("cap").alias("cap"))
        nodes = caps.join(up, parents) if parents else caps.crossJoin(up)
        up = _share(nodes, parents, level, targets)
        parents = [*parents, level]
    return leaves.join(up, list(LEVELS)).withColumnRenamed("budget", "quota")


def _order_key(targets: Targets, epoch: Column, doc_id: Column) -> Column:
    return F.md5(F.concat_ws("|", F.lit(str(targets.seed)), epoch.cast("string"), F.coalesce(doc_id.cast("string"), F.lit(""))))


def cutoffs(members: DataFrame, targets: Targets) -> DataFrame:
    """Per leaf: epochs taken whole, and the order key and doc_id of the last document of the prefix after them.

    members: doc_id, domain, language, origin, n_tokens (> 0).  Each leaf is cut into 4096
    ranges of the order key, whose sums tell the one range that holds the prefix's end;
    so a leaf of any size is spread over the cluster.
    """
    levels = list(LEVELS)
    leaves = members.groupBy(*levels).agg(F.sum("n_tokens").alias("tokens"))
    plan = written(
        quotas(leaves, targets).selectExpr(*levels, "tokens", "quota", "quota div tokens AS epochs", "quota - (quota div tokens) * tokens AS rest"),
        "mixture-quotas",
    )
    keyed = members.join(plan, levels).where("rest > 0").withColumn("key", _order_key(targets, F.col("epochs"), F.col("doc_id"))).withColumn("slice", F.substring("key", 1, 3))
    at = ", ".join(levels)
    slices = keyed.groupBy(*levels, "slice", "rest").agg(F.sum("n_tokens").alias("held"))
    slices = slices.selectExpr(*levels, "slice", "rest", "held", f"sum(held) OVER (PARTITION BY {at} ORDER BY slice) - held AS before")
    border = slices.where("before < rest AND before + held > rest").select(*levels, "slice", "before")
    inside = keyed.join(border, [*levels, "slice"]).selectExpr(
        *levels, "key", "doc_id", "rest", f"before + sum(n_tokens) OVER (PARTITION BY {at} ORDER BY key, doc_id, n_tokens ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto"
    )
    ends = inside.where("upto <= rest").groupBy(*levels).agg(F.max(F.struct("key", "doc_id")).alias("last"))
    whole = border.selectExpr(*levels, "slice AS end_slice")
    cut = plan.join(whole, levels, "left").join(ends, levels, "left")
    return written(
        # before the border slice everything is in; without a border slice the prefix is the whole leaf or nothing
        cut.selectExpr(*levels, "epochs", "rest", "coalesce(last.key, end_slice) AS key", "last.doc_id AS last_id"),
        "mixture-cutoffs",
    )


def _copies(targets: Targets, doc_id: Column) -> Column:
    key = _order_key(targets, F.col("epochs"), doc_id)
    taken = (F.col("rest") > 0) & (F.col("key").isNull() | (key < F.col("key")) | ((key == F.col("key")) & doc_id.eqNullSafe(F.col("last_id"))))
    return (F.col("epochs") + F.when(taken, 1).otherwise(0)).cast("long")


def mixture(docs: DataFrame, targets: Targets | None = None) -> DataFrame:
    """(doc_id, domain, language, origin, n_tokens, copies) of the selected documents.

    copies is the number of epochs that take the document.  Tokens are runs of
    non-white-space.  A document without tokens (null, empty or blank text) is never
    selected.  A null source or language is the empty name, in domain dx.  Ties in the
    seeded order go by doc_id; rows that repeat a doc_id are taken or left together,
    at the place of the first.  An empty table gives no rows.
    """
    targets = targets or Targets()
    members = written(docs.select(docs["doc_id"].cast("long").alias("doc_id"), *(c.alias(n) for n, c in _leaf(docs).items()), _tokens(docs).alias("n_tokens")).where("n_tokens > 0"), "mixture-members")
    cut = cutoffs(members, targets)
    return members.join(cut, list(LEVELS)).withColumn("copies", _copies(targets, F.col("doc_id"))).where("copies > 0").select("doc_id", *LEVELS, "n_tokens", "copies")


def mix(docs: DataFrame, targets: Targets | None = None) -> DataFrame:
    """The selected rows of docs with their columns, each as often as epochs take it; texts stay where they are."""
    targets = targets or Targets()
    members = written(docs.select(docs["doc_id"].cast("long").alias("doc_id"), *(c.alias(n) for n, c in _leaf(docs).items()), _tokens(docs).alias("n_tokens")).where("n_tokens > 0"), "mixture-members")
    free = lambda n: n if n.lower() not in map(str.lower, docs.columns) else free(n + "_")
    names, at, copy = [free(f"__{n}") for n in LEVELS], free("__cut"), free("__copy")
    cut = cutoffs(members, targets).select(*(F.col(c).alias(n) for c, n in zip(LEVELS, names)), F.struct("epochs", "rest", "key", "last_id").alias(at))
    on = [F.col(n) == c for n, c in zip(names, _leaf(docs).values())]
    of = F.col(at)
    key = _order_key(targets, of["epochs"], docs["doc_id"].cast("long"))
    last = of["key"]
    taken = (of["rest"] > 0) & (last.isNull() | (key < last) | ((key == last) & docs["doc_id"].cast("long").eqNullSafe(of["last_id"])))
    copies = (of["epochs"] + F.when(taken, 1).otherwise(0)).cast("int")
    chosen = docs.join(cut, on).where(docs["text"].cast("string").rlike(_WORD))
    return chosen.withColumn(copy, F.explode(F.array_repeat(F.lit(1), copies))).select(*(docs[f"`{c}`"] for c in docs.columns))


def query(spark, sf_dir: str) -> DataFrame:
    return mixture(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def _weight_sql(level: str, t: Targets) -> str:
    return "CASE " + " ".join(f"WHEN {level} = '{n}' THEN {w}" for n, w in sorted(getattr(t, level).items())) + f" ELSE {t.other} END"


def _level_sql(parents: list[str], level: str, t: Targets) -> str:
    name, up = f"b_{level}", f"b_{parents[-1]}" if parents else "root"
    by, cols = ", ".join(parents) or "1", ", ".join([*parents, level])
    join = f"JOIN {up} USING ({', '.join(parents)})" if parents else "CROSS JOIN root"
    over = f"OVER (PARTITION BY {by} ORDER BY cap / w, {level} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)"
    return f"""{name}_0 AS (SELECT *, {_weight_sql(level, t)} AS w FROM (SELECT {cols}, sum(tokens) * {t.max_epochs} AS cap FROM leaf GROUP BY ALL) {join}),
{name}_1 AS (SELECT *, sum(cap) {over} - cap AS cap_before, sum(w) {over} - w AS w_before, sum(w) OVER (PARTITION BY {by}) AS w_all FROM {name}_0),
{name}_2 AS (SELECT *, cap * (w_all - w_before) <= w * (budget - cap_before) AS fits FROM {name}_1),
{name}_3 AS (SELECT *, coalesce(sum(cap) FILTER (fits) OVER (PARTITION BY {by}), 0) AS cap_full, coalesce(sum(w) FILTER (fits) OVER (PARTITION BY {by}), 0) AS w_full FROM {name}_2),
{name} AS (SELECT {cols}, CASE WHEN fits THEN cap ELSE w * (budget - cap_full) // (w_all - w_full) END AS budget FROM {name}_3)"""


def _sql(t: Targets) -> str:
    levels = ",\n".join(_level_sql(list(LEVELS[:i]), level, t) for i, level in enumerate(LEVELS))
    at = ", ".join(LEVELS)
    return f"""WITH named AS (SELECT doc_id, coalesce(source, '') AS origin, coalesce(lang, '') AS language, regexp_extract(coalesce(source, ''), '([0-9]{{1,15}})$', 1) AS digits,
    CAST(coalesce(len(regexp_extract_all(text, '[^ \\t\\n\\r\\f]+')), 0) AS BIGINT) AS n_tokens FROM documents),
members AS (SELECT doc_id, CASE WHEN digits = '' THEN 'dx' ELSE 'd' || (CAST(digits AS BIGINT) % 4) END AS domain, language, origin, n_tokens FROM named WHERE n_tokens > 0),
leaf AS (SELECT {at}, sum(n_tokens) AS tokens FROM members GROUP BY ALL),
root AS (SELECT sum(tokens) * {t.budget_percent} // 100 AS budget FROM leaf),
{levels},
plan AS (SELECT {at}, budget // tokens AS epochs, budget - (budget // tokens) * tokens AS rest FROM leaf JOIN b_origin USING ({at})),
keyed AS (SELECT *, md5('{t.seed}|' || CAST(CAST(epochs AS BIGINT) AS VARCHAR) || '|' || CAST(doc_id AS VARCHAR)) AS key FROM members JOIN plan USING ({at})),
placed AS (SELECT *, sum(n_tokens) OVER (PARTITION BY {at} ORDER BY key, doc_id, n_tokens ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto FROM keyed)
SELECT doc_id, {at}, n_tokens, CAST(epochs + CASE WHEN upto <= rest THEN 1 ELSE 0 END AS BIGINT) AS copies FROM placed WHERE epochs > 0 OR upto <= rest"""


SQL = _sql(Targets())
