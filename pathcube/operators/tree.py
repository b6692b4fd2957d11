"""Flow trees: prefix trees of places with counts of dwells and moves.

``flow_counts`` is the one algebraic base: cell columns, node (places joined by >), depth, loc, dur, nxt (null: stops), n.
Everything else is summed from it. A tree's rows grow with distinct prefixes, not with paths.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathcube.functions.paths import SEP, places, roll_path
from pathcube.spec import Cut, PathSpec

BASE = ["node", "depth", "loc", "dur", "nxt"]


def rolled(paths: DataFrame, spec: PathSpec, cut: Cut, dwell: bool = True) -> DataFrame:
    return paths.withColumn("path", roll_path(F.col("path"), cut, spec.ladder, spec.merge, dwell))


def explode_nodes(paths: DataFrame, *keep: str) -> DataFrame:
    """A row per stage: keep..., w, node, depth, loc, dur, nxt. Narrow."""
    rows = paths.select(*keep, "w", "path", places(F.col("path")).alias("__p"), F.posexplode("path").alias("__i", "__s"))
    i = F.col("__i")
    return rows.select(
        *keep,
        "w",
        F.array_join(F.slice("__p", F.lit(1), i + 1), SEP).alias("node"),
        (i + 1).alias("depth"),
        F.col("__s.loc").alias("loc"),
        F.col("__s.dur").alias("dur"),
        F.get("__p", i + 1).alias("nxt"),
    )


def flow_counts(paths: DataFrame, *cell: str) -> DataFrame:
    """One scan and one shuffle of partial sums; a hot root node is summed before it moves."""
    return explode_nodes(paths, *cell).groupBy(*cell, *BASE).agg(F.sum("w").alias("n"))


def nodes(fc: DataFrame, *cell: str) -> DataFrame:
    stop = F.sum(F.when(F.col("nxt").isNull(), F.col("n")).otherwise(0))
    return fc.groupBy(*cell, "node", "depth", "loc").agg(F.sum("n").alias("n"), stop.alias("n_stop"))


def durations(fc: DataFrame, *cell: str) -> DataFrame:
    return fc.groupBy(*cell, "node", "dur").agg(F.sum("n").alias("n"))


def transitions(fc: DataFrame, *cell: str) -> DataFrame:
    """nxt null is the share that stops."""
    return fc.groupBy(*cell, "node", "nxt").agg(F.sum("n").alias("n"))


def shares(counts: DataFrame, *cell: str) -> DataFrame:
    """``counts`` with ``p``, the share of n among the rows of a node."""
    total = F.sum("n").over(Window.partitionBy(*cell, "node"))
    return counts.withColumn("p", F.col("n") / total)


def tree_by_stage(paths: DataFrame, *cell: str) -> DataFrame:
    """The larger model that was rejected: a node for each prefix of (place, dwell) pairs."""
    rows = paths.select(*cell, "w", F.posexplode("path").alias("__i", "__s"), "path")
    named = F.array_join(F.transform(F.slice("path", F.lit(1), F.col("__i") + 1), lambda s: F.concat(s["loc"], F.lit(":"), F.coalesce(s["dur"].cast("string"), F.lit("-")))), SEP)
    return rows.select(*cell, "w", named.alias("node")).groupBy(*cell, "node").agg(F.sum("w").alias("n"))


def path_probability(paths: DataFrame, fc: DataFrame, rules: DataFrame | None = None) -> DataFrame:
    """tid, log_p, p of each (rolled) path under a tree.

    ``rules`` (exceptions: node, kind, cond, outcome, q): where conditions hold, the outcome share of the longest one, the first in
    order among equals, replaces the general share.
    """
    steps = explode_nodes(paths.withColumn("full", F.col("path")), "tid", "full")
    d = shares(durations(fc)).select(F.col("node").alias("dn"), F.col("dur").alias("dd"), F.col("p").alias("pd"))
    t = shares(transitions(fc)).select(F.col("node").alias("tn"), F.col("nxt").alias("tt"), F.col("p").alias("pt"))
    joined = (
        steps.join(d, (F.col("node") == F.col("dn")) & F.col("dur").eqNullSafe(F.col("dd")), "left")
        .join(t, (F.col("node") == F.col("tn")) & F.col("nxt").eqNullSafe(F.col("tt")), "left")
        .select("tid", "full", "node", "depth", "dur", "nxt", "pd", "pt")
    )
    if rules is not None:
        ok = F.forall("cond", lambda c: F.get("full", c["pos"] - 1)["dur"].eqNullSafe(c["dur"]))
        for kind, share, value in (("dwell", "pd", F.col("dur").cast("string")), ("move", "pt", F.coalesce("nxt", F.lit("<stop>")))):
            mine = rules.where(F.col("kind") == kind).select(F.col("node").alias("rn"), F.col("outcome").alias("ro"), "cond", "q")
            best = (
                joined.select("tid", "full", "node", value.alias("v"))
                .join(mine, (F.col("node") == F.col("rn")) & (F.col("v") == F.col("ro")))
                .where(ok)
                .groupBy("tid", "node")
                .agg(F.min_by("q", F.struct(-F.size("cond"), F.to_json(F.struct("cond")))).alias("better"))
            )
            joined = joined.join(best, ["tid", "node"], "left").withColumn(share, F.coalesce("better", share)).drop("better")
    log = F.sum(F.when((F.col("pd") > 0) & (F.col("pt") > 0), F.log("pd") + F.log("pt")).otherwise(F.lit(float("-inf"))))
    return joined.groupBy("tid").agg(log.alias("log_p")).withColumn("p", F.exp("log_p"))


def typical_paths(fc: DataFrame, k: int, *cell: str) -> DataFrame:
    """The k sequences of places that most paths take in full, with their share of all paths."""
    n = nodes(fc, *cell)
    root = n.where("depth = 1").groupBy(*cell).agg(F.sum("n").alias("all_n")) if cell else n.where("depth = 1").agg(F.sum("n").alias("all_n"))
    stops = n.where("n_stop > 0").select(*cell, "node", "n_stop")
    rows = stops.join(root, list(cell)) if cell else stops.crossJoin(F.broadcast(root))
    order = Window.partitionBy(*cell).orderBy(F.col("n_stop").desc(), "node")
    if cell:
        rows = rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    else:
        rows = rows.orderBy(F.col("n_stop").desc(), "node").limit(k).withColumn("rank", F.row_number().over(Window.orderBy(F.col("n_stop").desc(), "node")))
    return rows.select(*cell, F.col("rank").cast("int").alias("rank"), "node", F.col("n_stop").alias("n"), (F.col("n_stop") / F.col("all_n")).alias("p"))


def typical_times(paths: DataFrame, k: int) -> DataFrame:
    """rank, node, n, p, pos, loc, mean_dwell, lead: the k commonest whole sequences, the mean dwell of each stage and of the whole.

    Dwells that are not known (null or below 0) count 0, as in ``lead_time``.
    """
    known = lambda s: F.greatest(F.coalesce(s["dur"], F.lit(0)), F.lit(0)).cast("long")
    rows = paths.select("w", F.array_join(places(F.col("path")), SEP).alias("node"), "path", F.aggregate("path", F.lit(0).cast("long"), lambda a, s: a + known(s)).alias("total"))
    best = rows.groupBy("node").agg(F.sum("w").alias("n"), F.sum(F.col("w") * F.col("total")).alias("all_dwell")).orderBy(F.col("n").desc(), "node").limit(k)
    best = best.withColumn("rank", F.row_number().over(Window.orderBy(F.col("n").desc(), "node")))
    whole = paths.agg(F.sum("w").alias("all_n"))
    stages = rows.join(F.broadcast(best.select("node")), "node").select("node", "w", F.posexplode("path").alias("i", "s"))
    means = stages.groupBy("node", (F.col("i") + 1).alias("pos"), F.col("s.loc").alias("loc")).agg(F.sum(F.col("w") * known(F.col("s"))).alias("dwell"))
    return best.join(means, "node").crossJoin(F.broadcast(whole)).select(
        "rank", "node", "n", (F.col("n") / F.col("all_n")).alias("p"), "pos", "loc", (F.col("dwell") / F.col("n")).alias("mean_dwell"), (F.col("all_dwell") / F.col("n")).alias("lead")
    )


def lead_time(fc: DataFrame, *cell: str) -> DataFrame:
    """Per node the mean dwell, the expected dwell still to come (this stage and later) and n; ends count 0.

    Expected remaining dwell of a node = sum over its subtree of dwells, divided by n: each path below passes the node once.
    """
    own = fc.groupBy(*cell, "node").agg(F.sum("n").alias("n"), F.sum(F.when(F.col("dur") > 0, F.col("dur")).otherwise(0) * F.col("n")).alias("dwell"))
    parts = F.split("node", SEP)
    above = own.select(
        *cell, "dwell", F.explode(F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.array_join(F.slice(parts, F.lit(1), i), SEP))).alias("node")
    )
    rest = above.groupBy(*cell, "node").agg(F.sum("dwell").alias("subtree"))
    return own.join(rest, [*cell, "node"]).select(
        *cell, "node", "n", (F.col("dwell") / F.col("n")).alias("mean_dwell"), (F.col("subtree") / F.col("n")).alias("remaining")
    )


def dwell_reach(paths: DataFrame, at: Column, value: Column, reach: Column) -> DataFrame:
    """Per dwell value at a place: how many paths, how many reach the other place, and the correlation over all."""
    rows = paths.where(at).select(value.cast("double").alias("v"), reach.cast("int").cast("double").alias("r"), "w")
    s = [F.sum(c).alias(a) for a, c in (("w", F.col("w")), ("v", F.col("w") * F.col("v")), ("r", F.col("w") * F.col("r")), ("vv", F.col("w") * F.col("v") * F.col("v")), ("vr", F.col("w") * F.col("v") * F.col("r")))]
    sums = rows.agg(*s)
    top = F.col("w") * F.col("vr") - F.col("v") * F.col("r")
    low = F.sqrt((F.col("w") * F.col("vv") - F.col("v") * F.col("v")) * (F.col("w") * F.col("r") - F.col("r") * F.col("r")))
    corr = sums.select((top / low).alias("corr"))
    rates = rows.groupBy(F.col("v").cast("int").alias("dwell")).agg(F.sum("w").alias("n"), F.sum(F.col("w") * F.col("r")).cast("long").alias("n_reach"))
    return rates.crossJoin(F.broadcast(corr))


def contrast(a: DataFrame, b: DataFrame) -> DataFrame:
    """Node by node: counts in two trees and the shares of their roots."""
    x = nodes(a).select("node", F.col("n").alias("n_a"))
    y = nodes(b).select("node", F.col("n").alias("n_b"))
    both = x.join(y, "node", "full_outer").na.fill(0, ["n_a", "n_b"])
    ra = nodes(a).where("depth = 1").agg(F.sum("n").alias("all_a"))
    rb = nodes(b).where("depth = 1").agg(F.sum("n").alias("all_b"))
    out = both.crossJoin(F.broadcast(ra)).crossJoin(F.broadcast(rb))
    return out.select("node", "n_a", "n_b", (F.col("n_b") / F.col("all_b") - F.col("n_a") / F.col("all_a")).alias("shift"))


def independence(paths: DataFrame) -> DataFrame:
    """Mutual information and chi-square, per node, between its dwell and its parent's, and between its dwell and the next place."""
    steps = explode_nodes(paths.withColumn("full", F.col("path")), "full")
    earlier = F.get("full", F.col("depth") - 2)["dur"].cast("string")
    pairs = steps.select("node", "w", F.lit("dwell").alias("kind"), earlier.alias("x"), F.col("dur").cast("string").alias("y")).where("x is not null and y is not null")
    moves = steps.select("node", "w", F.lit("move").alias("kind"), F.col("dur").cast("string").alias("x"), F.coalesce("nxt", F.lit("<stop>")).alias("y")).where("x is not null")
    joint = pairs.unionByName(moves).groupBy("node", "kind", "x", "y").agg(F.sum("w").alias("n"))
    by = lambda *c: F.sum("n").over(Window.partitionBy("node", "kind", *c))
    j = joint.withColumns({"nx": by("x"), "ny": by("y"), "nn": by()})
    expected = F.col("nx") * F.col("ny") / F.col("nn")
    seen = F.sum(F.pow(F.col("n") - expected, F.lit(2)) / expected - expected)
    # cells that never occur add their expectation to chi-square; expectations of all cells sum to nn
    return j.groupBy("node", "kind").agg(
        F.max("nn").alias("n"),
        F.sum(F.col("n") / F.col("nn") * F.log(F.col("n") * F.col("nn") / (F.col("nx") * F.col("ny")))).alias("mi"),
        (seen + F.max("nn")).alias("chi2"),
    )


def entropy(fc: DataFrame) -> DataFrame:
    return shares(transitions(fc)).groupBy("node").agg((-F.sum(F.col("p") * F.log("p"))).alias("entropy"))


def to_json(fc: DataFrame, *cell: str) -> DataFrame:
    """A row per node with its distributions nested; depth-bounded by the paths."""
    d = durations(fc, *cell).groupBy(*cell, "node").agg(F.array_sort(F.collect_list(F.struct("dur", "n"))).alias("durations"))
    t = transitions(fc, *cell).groupBy(*cell, "node").agg(F.array_sort(F.collect_list(F.struct("nxt", "n"))).alias("moves"))
    whole = nodes(fc, *cell).join(d, [*cell, "node"]).join(t, [*cell, "node"])
    return whole.select(*cell, "node", F.to_json(F.struct("n", "n_stop", "durations", "moves")).alias("json"))


def to_dot(fc: DataFrame, most: int = 200) -> str:
    """DOT text of the ``most`` largest nodes of one tree."""
    rows = nodes(fc).orderBy(F.col("n").desc(), "node").limit(most).collect()
    lines = [f'  "{r.node}" [label="{r.loc} {r.n}"];' for r in rows]
    known = {r.node for r in rows}
    lines += [f'  "{r.node.rpartition(SEP)[0]}" -> "{r.node}";' for r in rows if r.node.rpartition(SEP)[0] in known]
    return "digraph tree {\n" + "\n".join(lines) + "\n}"
