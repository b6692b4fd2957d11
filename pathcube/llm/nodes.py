"""Connected components on DataFrames: alternating stars, one written table per round."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathcube.llm.store import discard, materialise

#: Edges that one file of a round holds.
ROWS = 500_000


def files_for(rows: int) -> int:
    return 1 + rows // ROWS


def components(edges: DataFrame, most_rounds: int = 60, written: bool = False) -> DataFrame:
    """node, root (the smallest node that it reaches) of every node of ``edges`` (a, b).

    Each round hangs larger neighbours on a node's smallest neighbour, then smaller ones
    likewise. Minima are combined before the shuffle and the hub side of a join may be split
    by AQE, so a node with very many edges is no bottleneck. Rounds grow with the logarithm
    of the longest path. Every round is written in as many files as its edges fill. ``written``: ``edges`` come from a table
    and cost little to read again.
    """
    now = edges.where("a != b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    now, first = (now, True) if written else (materialise(now, "cc"), False)
    seen, files = None, None
    for _ in range(most_rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u")
        step = small.where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v"))).distinct()
        nxt = materialise(step if files is None else step.coalesce(files), "cc")
        state = nxt.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v") % 1000003)).first()
        if not first:
            discard(now)
        now, first = nxt, False
        if state == seen:
            break
        seen, files = state, files_for(state[0])
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(
        now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    )
