"""Named queries over the given tables, each with SQL where SQL can express it."""

from pyspark.sql import DataFrame, SparkSession

from ..functions import folds
from ..plans.pattern import Pattern
from ..plans.trail import maximal
from . import extensions, methods, relational, workloads
from .base import QUERIES, SQL, flat_store, kept

__all__ = ["QUERIES", "SQL", "extensions", "flagship", "relational", "workloads"]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(rec_id, path, value) of SUM along the most supported simple chain of two edges, answered from a trail view."""
    chain = Pattern.parse("12#1->18#1->13#1")

    def make():
        s = flat_store(spark, sf_dir)
        return s.materialize([s.trail_view(maximal(chain)[0], folds.SUM, 1)])

    s = kept(spark, ("flagship", sf_dir), make)
    return s.aggregate(chain, folds.SUM, s.views)
