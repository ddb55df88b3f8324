"""Folds along a trail, as column expressions.

A fold has distributive partials: each is a column of one number per edge, merged over
edges; finish turns the merged partials into the value.  A fold that merges
idempotently may see an edge twice.  Null (unknown) measures are skipped by every fold, as
SQL's aggregates do: COUNT counts known measures, the others are null without one.  A
user's own fold gets the nulls.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def _plus(xs: list[Column]) -> Column:
    return reduce(lambda a, b: a + b, xs)


def _greatest(xs: list[Column]) -> Column:
    return F.greatest(*xs) if len(xs) > 1 else xs[0]


def _least(xs: list[Column]) -> Column:
    return F.least(*xs) if len(xs) > 1 else xs[0]


PARTIALS: dict[str, tuple[Callable[[Column], Column], Callable[[list[Column]], Column]]] = {
    "sum": (lambda m: m, _plus),
    "sumsq": (lambda m: m * m, _plus),
    "count": (lambda m: F.lit(1).cast("long"), _plus),
    "max": (lambda m: m, _greatest),
    "min": (lambda m: m, _least),
}


@dataclass(frozen=True)
class Fold:
    name: str
    partials: tuple[str, ...]
    finish: Callable[[dict[str, Column]], Column]
    idempotent: bool = False
    #: Only for folds that can't be split: gets the measures of the whole trail.
    whole: Callable[[list[Column]], Column] | None = None

    @property
    def stored(self) -> tuple[str, ...]:
        """The partials a trail view stores; a count follows from the trail where all measures are known."""
        return tuple(p for p in self.partials if p != "count")


def _per(total: Column, n: Column) -> Column:
    return total.cast("double") / F.nullif(n, F.lit(0))


SUM = Fold("SUM", ("sum",), lambda p: p["sum"])
MAX = Fold("MAX", ("max",), lambda p: p["max"], idempotent=True)
MIN = Fold("MIN", ("min",), lambda p: p["min"], idempotent=True)
COUNT = Fold("COUNT", ("count",), lambda p: p["count"])
AVG = Fold("AVG", ("sum", "count"), lambda p: _per(p["sum"], p["count"]))
VARIANCE = Fold("VAR", ("sum", "sumsq", "count"), lambda p: _per(p["sumsq"], p["count"]) - F.pow(_per(p["sum"], p["count"]), F.lit(2)))
STDDEV = Fold("STDDEV", ("sum", "sumsq", "count"), lambda p: F.when(VARIANCE.finish(p).isNotNull(), F.sqrt(F.greatest(VARIANCE.finish(p), F.lit(0.0)))))
FOLDS = {f.name: f for f in (SUM, MAX, MIN, COUNT, AVG, VARIANCE, STDDEV)}


def user_fold(name: str, init: Column, merge: Callable, finish: Callable | None = None) -> Fold:
    """A fold of the caller's own, over the array of measures in trail order; read from base columns only."""
    return Fold(name, (), lambda p: F.lit(None), whole=lambda ms: F.aggregate(F.array(*ms), init, merge, finish) if finish else F.aggregate(F.array(*ms), init, merge))
