"""Exceptions of a flow tree: conditions on dwells under which a node's distributions move.

A condition is a set of (position, dwell) with at least ``delta`` paths; ``dwell`` exceptions look at positions before the node,
``move`` exceptions at positions up to it. A condition is grown a position at a time and dropped as soon as it is
infrequent. Rows are first compacted to (node, dwells so far, next place), so work follows distinct contents, not paths.
Deviations are compared as exact integers: |a N - b n| against eps n N.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathcube.operators.tree import explode_nodes
from pathcube.sources.store import materialise

STOP = "<stop>"
COND = "array<struct<pos:int,dur:int>>"


def contents(paths: DataFrame, cell: tuple[str, ...]) -> DataFrame:
    durs = F.transform("path", lambda s: s["dur"])
    rows = explode_nodes(paths.withColumn("__d", durs), *cell, "__d")
    return (
        rows.select(*cell, "node", "depth", F.slice("__d", F.lit(1), F.col("depth")).alias("durs"), F.coalesce("nxt", F.lit(STOP)).alias("nxt"), "w")
        .groupBy(*cell, "node", "depth", "durs", "nxt")
        .agg(F.sum("w").alias("w"))
    )


def _grow(rows: DataFrame, cell, delta: int, max_cond: int | None, longest: int) -> list[tuple[DataFrame, DataFrame]]:
    """For each size the rows with their frequent conditions, and the conditions with their counts."""
    keys = [*cell, "node", "cond"]
    now = rows.withColumn("cond", F.expr(f"cast(array() as {COND})"))
    out = []
    for _ in range(min(longest, max_cond or longest)):
        last = F.coalesce(F.try_element_at("cond", F.lit(-1))["pos"], F.lit(0))
        more = F.filter(F.transform(F.sequence(F.lit(1), F.col("depth")), lambda i: F.struct(i.cast("int").alias("pos"), F.get("durs", i - 1).cast("int").alias("dur"))), lambda c: (c["pos"] > last) & c["dur"].isNotNull())
        grown = now.withColumn("__c", F.explode(more)).withColumn("cond", F.concat("cond", F.array("__c"))).drop("__c")
        counted = grown.groupBy(*keys).agg(F.sum("w").alias("cond_n")).where(F.col("cond_n") >= delta)
        counted = materialise(counted, "conditions")
        now = materialise(grown.join(counted.select(*keys), keys, "left_semi"), "conditions")
        if not counted.head(1):
            break
        out.append((now, counted))
    return out or [(now, counted)]


def frequent_conditions(paths: DataFrame, delta: int, *cell: str, max_cond: int | None = None, longest: int | None = None) -> DataFrame:
    """cell..., node, cond, cond_n of every frequent condition, up to the longest path's length."""
    if longest is None:
        longest = paths.agg(F.max(F.size("path"))).first()[0] or 1
    rows = materialise(contents(paths, cell), "contents")
    parts = [c for _, c in _grow(rows, cell, delta, max_cond, longest)]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def find_exceptions(
    paths: DataFrame, eps: float | str, delta: int, *cell: str, max_cond: int | None = None, inclusive: bool = False, minimal: bool = False, longest: int | None = None
) -> DataFrame:
    """cell..., kind, node, cond, outcome, cond_n, out_n, base_n, node_n, p, q, dev of every exception.

    ``longest`` bounds the depth of conditions; by default it is the longest path's (one number is asked of the data).
    """
    if longest is None:
        longest = paths.agg(F.max(F.size("path"))).first()[0] or 1
    return exceptions_of(materialise(contents(paths, cell), "contents"), eps, delta, *cell, max_cond=max_cond, inclusive=inclusive, minimal=minimal, longest=longest)


def exceptions_of(
    rows: DataFrame, eps: float | str, delta: int, *cell: str, max_cond: int | None = None, inclusive: bool = False, minimal: bool = False, longest: int | None = None
) -> DataFrame:
    """The same of compacted contents (cell..., node, depth, durs, nxt, w), which are read several times."""
    if longest is None:
        longest = rows.agg(F.max("depth")).first()[0] or 1
    levels = _grow(rows, cell, delta, max_cond, longest)
    at, conds = levels[0]
    for a, c in levels[1:]:
        at, conds = at.unionByName(a), conds.unionByName(c)
    return _tested(rows, at, conds, eps, cell, inclusive, minimal)


def frequent_nodes(rows: DataFrame, delta: int, *cell: str) -> DataFrame:
    """Contents of nodes with at least ``delta`` paths: at others no condition can be frequent, so they have no exceptions."""
    often = rows.groupBy(*cell, "node").agg(F.sum("w").alias("__n")).where(F.col("__n") >= delta).select(*cell, "node")
    return rows.join(F.broadcast(often), [*cell, "node"], "left_semi")


def exceptions_from_patterns(paths: DataFrame, conds: DataFrame, eps: float | str, *cell: str, inclusive: bool = False, minimal: bool = False) -> DataFrame:
    """The same of conditions that mining found (cell..., node, cond, cond_n): none is grown or counted again.

    What remains is one pass over the compacted contents, in which each row meets the conditions of its node.
    """
    rows = materialise(contents(paths, cell), "contents")
    holds = F.forall("cond", lambda c: F.get("durs", c["pos"] - 1) == c["dur"])
    at = materialise(rows.join(conds.drop("cond_n"), [*cell, "node"]).where(holds), "conditions")
    return _tested(rows, at, conds, eps, cell, inclusive, minimal)


def _tested(rows: DataFrame, at: DataFrame, conds: DataFrame, eps: float | str, cell: tuple[str, ...], inclusive: bool, minimal: bool) -> DataFrame:
    """``at``: contents with each frequent condition that they meet; ``conds``: those conditions and their counts."""
    here = F.get("durs", F.col("depth") - 1).cast("string")
    keys = [*cell, "node"]

    def of(kind: str, outcome, occurrences: DataFrame) -> DataFrame:
        base = rows.select(*keys, outcome.alias("outcome"), "w").groupBy(*keys, "outcome").agg(F.sum("w").alias("base_n"))
        total = rows.groupBy(*keys).agg(F.sum("w").alias("node_n"))
        hit = occurrences.select(*keys, "cond", outcome.alias("outcome"), "w").groupBy(*keys, "cond", "outcome").agg(F.sum("w").alias("out_n"))
        able = conds if kind == "move" else conds.where(F.try_element_at("cond", F.lit(-1))["pos"] < F.size(F.split("node", ">")))
        full = able.join(base, keys).join(total, keys).join(hit, [*keys, "cond", "outcome"], "left")
        return full.select(F.lit(kind).alias("kind"), *keys, "cond", "outcome", "cond_n", F.coalesce("out_n", F.lit(0)).cast("long").alias("out_n"), "base_n", "node_n")

    before = at.where(F.try_element_at("cond", F.lit(-1))["pos"] < F.col("depth"))
    both = of("dwell", here, before).where("outcome is not null").unionByName(of("move", F.col("nxt"), at))
    big = lambda c: F.col(c).cast("decimal(17,0)")
    share = Fraction(str(eps))
    gap = F.abs(big("out_n") * big("node_n") - big("base_n") * big("cond_n")) * F.lit(share.denominator).cast("decimal(4,0)")
    edge = big("cond_n") * big("node_n") * F.lit(share.numerator).cast("decimal(4,0)")
    found = both.where(gap >= edge if inclusive else gap > edge).withColumns(
        {"p": F.col("base_n") / F.col("node_n"), "q": F.col("out_n") / F.col("cond_n")}
    )
    found = found.withColumn("dev", F.col("q") - F.col("p"))
    return drop_implied(found, *cell) if minimal else found


def drop_implied(found: DataFrame, *cell: str) -> DataFrame:
    """Without exceptions of which a smaller condition already says the same outcome moves the same way."""
    less = found.select(*cell, "kind", "node", "outcome", F.col("cond").alias("small"), F.signum("dev").alias("way"))
    more = found.withColumn("way", F.signum("dev"))
    smaller = F.size("small") < F.size("cond")
    inside = F.size(F.array_except("small", "cond")) == 0
    keys = [*cell, "kind", "node", "outcome", "way"]
    implied = more.join(less, keys).where(smaller & inside).select(*keys, "cond").distinct()
    return more.join(implied, [*keys, "cond"], "left_anti").drop("way")


def show_condition(cond):
    return F.array_join(F.transform(cond, lambda c: F.concat(c["pos"].cast("string"), F.lit("="), c["dur"].cast("string"))), ",")


def slow_exceptions(found: DataFrame, k: int) -> DataFrame:
    """The k dwell exceptions that add most expected dwell: deviation times dwell times paths under the condition."""
    gain = F.col("dev") * F.col("outcome").cast("int") * F.col("cond_n")
    return found.where("kind = 'dwell'").withColumn("gain", gain).orderBy(F.col("gain").desc(), "node", show_condition(F.col("cond")), "outcome").limit(k)
