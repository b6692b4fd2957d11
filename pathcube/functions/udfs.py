"""Functions that a user may call by name: SQL functions, a table function and a grouped aggregate."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType


@F.udtf(returnType="pos int, loc string, dur int")
class PathStages:
    """path text (loc:dur joined by >) -> its stages."""

    def eval(self, path: str):
        for i, part in enumerate((path or "").split(">") if path else []):
            loc, _, dur = part.rpartition(":")
            yield i + 1, loc, None if dur == "-" else int(dur)


@F.pandas_udf(DoubleType())
def tree_entropy(n: pd.Series) -> float:
    """Entropy of counts, as a grouped aggregate."""
    total = float(n.sum())
    return -sum(x / total * math.log(x / total) for x in n if x > 0) if total else 0.0


def pandas_phi(distance):
    """A user's similarity of two probability vectors as a column function of two array columns."""

    @F.pandas_udf(DoubleType())
    def apply(p: pd.Series, q: pd.Series) -> pd.Series:
        return pd.Series([float(distance(a, b)) for a, b in zip(p, q, strict=True)])

    return apply


def register(spark: SparkSession) -> None:
    """roll_place(place, map), merge_runs(places), path_stages(text), tree_entropy(n) for SQL."""
    spark.udtf.register("path_stages", PathStages)
    spark.udf.register("tree_entropy", tree_entropy)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION roll_place(place STRING, cut MAP<STRING, STRING>) RETURNS STRING RETURN coalesce(element_at(cut, place), '*')")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION merge_runs(places ARRAY<STRING>) RETURNS ARRAY<STRING> "
        "RETURN filter(places, (x, i) -> i = 0 OR x <> get(places, i - 1))"
    )
