"""Tables written in the folder that all executors share, in place of cached lineage."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own: dict[str, str] = {}
_tables: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The session's spark.checkpoint.dir; where it is unset, a temporary folder of a local master, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return found or _own.setdefault("dir", "file://" + tempfile.mkdtemp(prefix="shared-"))


def written(df: DataFrame, name: str) -> DataFrame:
    """Writes df as a Parquet table in the shared folder and reads it back: a lost executor costs no recomputation."""
    return df.sparkSession.read.schema(df.schema).parquet(write_table(df, name))


def write_table(df: DataFrame, name: str) -> str:
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _tables.append(path)
    return path


def tables() -> list[str]:
    """The tables written and not dropped since, oldest first."""
    return list(_tables)


def drop_table(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    if path in _tables:
        _tables.remove(path)


def drop_tables(spark: SparkSession, paths: Iterable[str] | None = None) -> None:
    """Drops the given tables, else all: what was read from them and not yet computed is lost."""
    for path in tables() if paths is None else list(paths):
        drop_table(spark, path)


def components(edges: DataFrame, name: str, most_rounds: int = 60) -> DataFrame:
    """(node, root) for each node of the undirected edges (u, v): root is the component's least id.

    Alternating star contraction: each round halves the depth of every tree, so a few rounds do.
    Nulls and self loops are left out.  Each round is a written table; the former one is deleted.
    """
    spark = edges.sparkSession
    e = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct()
    path, mark = write_table(e, name), None
    for _ in range(most_rounds):
        e = spark.read.schema(e.schema).parquet(path)
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = both.select("u", "v", F.expr("least(u, min(v) OVER (PARTITION BY u))").alias("m")).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        small = large.select("u", "v", F.expr("min(v) OVER (PARTITION BY u)").alias("m"))
        nxt = small.select("u", F.col("m").alias("v")).union(small.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))).distinct()
        new = write_table(nxt, name)
        drop_table(spark, path)
        path = new
        now = spark.read.schema(e.schema).parquet(path).agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == mark:
            break
        mark = now
    else:
        raise RuntimeError(f"components: no fixed point after {most_rounds} rounds")
    e = spark.read.schema(e.schema).parquet(path)
    return e.select(F.col("u").alias("node"), F.col("v").alias("root"))
