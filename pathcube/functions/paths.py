"""Column functions on paths: rolling up, prefixes, predicates. All are built-in expressions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

from pathcube.spec import Cut

EMPTY = "cast(array() as array<struct<loc:string,dur:int>>)"
SEP = ">"


def stage(loc: Column, dur: Column) -> Column:
    return F.struct(loc.cast("string").alias("loc"), dur.cast("int").alias("dur"))


def merge_runs(path: Column, rule: str = "sum") -> Column:
    """Neighbours at one place become one stage; dwell by ``sum``, ``max`` or ``first``. The end (null) stays the end."""

    def absorb(kept: Column, x: Column) -> Column:
        last = F.try_element_at(kept, F.lit(-1))
        if rule == "first":
            dur = last["dur"]
        elif rule == "max":
            dur = F.when(last["dur"].isNull() | x["dur"].isNull(), F.lit(None)).otherwise(F.greatest(last["dur"], x["dur"]))
        else:
            dur = last["dur"] + x["dur"]
        joined = F.concat(F.slice(kept, 1, F.size(kept) - 1), F.array(stage(last["loc"], dur)))
        return F.when((F.size(kept) > 0) & (last["loc"] == x["loc"]), joined).otherwise(F.concat(kept, F.array(x)))

    return F.aggregate(path, F.expr(EMPTY), absorb)


def roll_path(path: Column, cut: Cut, ladder: Callable[[Column], Column] = lambda d: d, merge: str = "bucket", dwell: bool = True) -> Column:
    """Places to ``cut``, equal neighbours merged, then dwells: ``bucket`` sums before the ladder, other rules after it.

    ``dwell=False`` is the dwell level ``*``: every dwell is null.
    """
    if merge == "bucket":
        rolled = merge_runs(F.transform(path, lambda x: stage(cut.of(x["loc"]), x["dur"])), "sum")
        rolled = F.transform(rolled, lambda x: stage(x["loc"], ladder(x["dur"])))
    else:
        rolled = merge_runs(F.transform(path, lambda x: stage(cut.of(x["loc"]), ladder(x["dur"]))), merge)
    return rolled if dwell else F.transform(rolled, lambda x: stage(x["loc"], F.lit(None)))


def places(path: Column) -> Column:
    return F.transform(path, lambda x: x["loc"])


def prefix(path: Column, upto: Column) -> Column:
    """The places of the first ``upto`` stages as one string."""
    return F.array_join(F.slice(places(path), F.lit(1), upto), SEP)


def show(path: Column) -> Column:
    """f5>d2 style text of a path; the end is written without dwell."""
    return F.array_join(F.transform(path, lambda x: F.concat(x["loc"], F.lit(":"), F.coalesce(x["dur"].cast("string"), F.lit("-")))), SEP)


def visits(path: Column, place: str) -> Column:
    return F.exists(path, lambda x: x["loc"] == place)


def visits_before(path: Column, first: str, then: str) -> Column:
    at, to = F.array_position(places(path), first), F.array_position(F.reverse(places(path)), then)
    return (at > 0) & (to > 0) & (at < F.size(path) - to + 1)


def starts_with(path: Column, place: str) -> Column:
    return F.get(path, F.lit(0))["loc"] == place


def ends_with(path: Column, place: str) -> Column:
    return F.try_element_at(path, F.lit(-1))["loc"] == place


def length_between(path: Column, low: int, high: int) -> Column:
    return F.size(path).between(low, high)


def length_band(chars: Column, bounds: tuple[int, ...]) -> Column:
    out = F.lit(len(bounds))
    for i in range(len(bounds) - 1, -1, -1):
        out = F.when(chars < bounds[i], i).otherwise(out)
    return out
