"""Algebra of the measure: what can be summed, and what has to be mined anew."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathcube.functions.paths import SEP
from pathcube.operators.tree import BASE
from pathcube.spec import Cut


def merge_trees(*trees: DataFrame, cell: tuple[str, ...] = ()) -> DataFrame:
    """Flow counts of disjoint sets of paths add up."""
    return reduce(DataFrame.unionByName, trees).groupBy(*cell, *BASE).agg(F.sum("n").alias("n"))


def rollup_items(fc: DataFrame, keep: list[str]) -> DataFrame:
    """Flow counts of a coarser item level, from those of a finer one; paths are not read again."""
    return fc.groupBy(*keep, *BASE).agg(F.sum("n").alias("n"))


def rollup_dwell(fc: DataFrame, *cell: str) -> DataFrame:
    return fc.withColumn("dur", F.lit(None).cast("int")).groupBy(*cell, *BASE).agg(F.sum("n").alias("n"))


def coarse_node(node, cut: Cut):
    parts = F.transform(F.split(node, SEP), cut.of)
    return F.array_join(F.filter(parts, lambda x, i: (i == 0) | (F.get(parts, i - 1) != x)), SEP)


def rollup_places(fc: DataFrame, cut: Cut, *cell: str) -> tuple[DataFrame, DataFrame]:
    """(nodes, transitions) on a coarser cut, from counts alone.

    A fine node counts for its coarse one where its run begins there; stops add up over the whole run. Dwells of merged
    stages are sums of joint values and cannot be had from counts: roll the paths for those.
    """
    parts = F.split("node", SEP)
    begins = (F.col("depth") == 1) | (cut.of(F.try_element_at(parts, F.lit(-1))) != cut.of(F.get(parts, F.size(parts) - 2)))
    rows = fc.withColumns({"coarse": coarse_node(F.col("node"), cut), "begins": begins, "to": cut.of(F.col("nxt"))})
    rows = rows.withColumn("to", F.when(F.col("nxt").isNotNull(), F.col("to")))
    stop = F.sum(F.when(F.col("nxt").isNull(), F.col("n")).otherwise(0)).alias("n_stop")
    nodes = rows.groupBy(*cell, F.col("coarse").alias("node")).agg(F.sum(F.when(F.col("begins"), F.col("n")).otherwise(0)).alias("n"), stop)
    leaves = F.col("nxt").isNull() | (F.col("to") != F.element_at(F.split("coarse", SEP), -1))
    moves = rows.where(leaves).groupBy(*cell, F.col("coarse").alias("node"), F.col("to").alias("nxt")).agg(F.sum("n").alias("n"))
    return nodes, moves


def measure_kinds(df: DataFrame, group: str, value: str) -> DataFrame:
    """Distributive (count, sum), algebraic (mean from both) and holistic (exact median) measures of groups."""
    return df.groupBy(group).agg(
        F.count(value).alias("n"), F.sum(value).alias("total"), (F.sum(value) / F.count(value)).alias("mean"), F.percentile(value, F.lit(0.5)).alias("median")
    )
