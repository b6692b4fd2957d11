"""The path cube: cells of all item levels, their flow trees, and three ways to keep it small.

A cell is named by its item level (depths joined by |) and its values (joined by |, ``*`` where depth is 0). Only one scan
of the paths is made per cut, at the finest level; coarser cells are sums. Frequency is judged after rolling up.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathcube.functions.paths import SEP
from pathcube.operators.exceptions import contents, exceptions_of, frequent_nodes
from pathcube.operators.lattice import ItemLattice
from pathcube.operators.tree import BASE, explode_nodes, rolled
from pathcube.sources.store import materialise
from pathcube.spec import ANY, PathBase, PathSpec

CELL = ["level", "cell"]


def level_name(level: Iterable[int]) -> str:
    return "|".join(map(str, level))


def cell_name(spec: PathSpec, level: tuple[int, ...]) -> Column:
    return F.concat_ws("|", *[F.coalesce(F.col(d.column(k)).cast("string"), F.lit("null")) if k else F.lit(ANY) for d, k in zip(spec.dims, level, strict=True)])


def with_cells(df: DataFrame, spec: PathSpec, levels: list[tuple[int, ...]], *keep: str) -> DataFrame:
    """A row of ``df`` for each level that it is summed into; use on aggregated rows."""
    cells = F.array(*[F.struct(F.lit(level_name(x)).alias("level"), cell_name(spec, x).alias("cell")) for x in levels])
    return df.select(*keep, F.explode(cells).alias("__c")).select(F.col("__c.level").alias("level"), F.col("__c.cell").alias("cell"), *keep)


def frequent_cells(rows: DataFrame, spec: PathSpec, delta: int, *keep: str, held=None) -> DataFrame:
    """level, cell, keep... of ``rows`` (w, the attribute columns) for every cell of at least ``delta``, one attribute after another.

    ``held``: transactions of the rows by depth and their dictionary (``tokens.by_depth``). Cells are then counted on those, as
    one token of each attribute, and come once each with the tokens' ids in place of what is kept; no row is multiplied.

    After each attribute the cells so far are counted and infrequent ones go, with all that would be made of them: rows are
    never multiplied by the whole lattice, only by the frequent part of it.
    """
    if held is not None:
        return _counted_cells(rows.sparkSession, spec, delta, *held)
    columns = spec.columns()
    now = rows.select(*keep, *columns, F.lit(None).cast("string").alias("level"), F.lit(None).cast("string").alias("cell"))
    for d in spec.dims:
        value = lambda k, d=d: F.lit(ANY) if k == 0 else F.coalesce(F.col(d.column(k)).cast("string"), F.lit("null"))
        depths = F.array(*[F.struct(F.lit(str(k)).alias("k"), value(k).alias("v")) for k in range(d.depth + 1)])
        columns = [c for c in columns if c not in {d.column(k) for k in range(1, d.depth + 1)}]
        now = now.select(*keep, *now.columns[len(keep) : -2], "level", "cell", F.explode(depths).alias("__d"))
        now = now.select(*keep, *columns, F.concat_ws("|", "level", "__d.k").alias("level"), F.concat_ws("|", "cell", "__d.v").alias("cell"))
        often = now.groupBy(*CELL).agg(F.sum("w").alias("n")).where(F.col("n") >= delta).select(*CELL)
        now = materialise(now.join(materialise(often, "cells"), CELL, "left_semi").select(*keep, *columns, *CELL), "grown")
    return now.select(*CELL, *keep)


def _counted_cells(spark, spec: PathSpec, delta: int, tx: DataFrame, known) -> DataFrame:
    from pathcube.operators.miner import count_by_kernel

    cells = np.zeros((1, 0), np.int32)
    for d in spec.dims:
        depth = {f"{d.name}#{k}": k for k in range(d.depth + 1)}
        mine = np.array([i for i, t in enumerate(known.tokens) if t["kind"] == "A" and t["owner"] in depth], np.int32)
        cells = np.concatenate([np.repeat(cells, len(mine), 0), np.tile(mine, len(cells))[:, None]], 1)
        if len(cells):
            cells = cells[count_by_kernel(tx, known.size, cells) >= delta]
    told = {i: (t["owner"].rpartition("#")[2], t["code"]) for i, t in enumerate(known.tokens)}
    out = [("|".join(told[i][0] for i in ids), "|".join(told[i][1] for i in ids), ids) for ids in cells.tolist()]
    return spark.createDataFrame(out, "level string, cell string, ids array<int>")


def all_cells(base: PathBase, levels: list[tuple[int, ...]] | None = None) -> DataFrame:
    """level, cell, n of all cells: the finest cuboid once, the others summed from it."""
    finest = base.paths.groupBy(*base.spec.columns()).agg(F.sum("w").alias("n"))
    return with_cells(finest, base.spec, levels or base.spec.item_levels, "n").groupBy(*CELL).agg(F.sum("n").alias("n"))


def grouping_set_cells(base: PathBase) -> DataFrame:
    """The same by GROUPING SETS; a column absent from a set is null in its rows."""
    spec = base.spec
    finest = base.paths.groupBy(*spec.columns()).agg(F.sum("w").alias("n"))
    sets = [[F.col(d.column(k)) for d, top in zip(spec.dims, level, strict=True) for k in range(1, top + 1)] for level in spec.item_levels]
    got = finest.groupingSets(sets, *[F.col(c) for c in spec.columns()]).agg(F.sum("n").alias("n"), *[F.grouping(c).alias(f"g_{c}") for c in spec.columns()])
    depth = [reduce(lambda a, b: a + b, [1 - F.col(f"g_{d.column(k)}").cast("int") for k in range(1, d.depth + 1)]) for d in spec.dims]
    value = [
        reduce(lambda rest, k, d=d: F.when(F.col(f"g_{d.column(k)}") == 0, F.coalesce(F.col(d.column(k)), F.lit("null"))).otherwise(rest), range(1, d.depth + 1), F.lit(ANY))
        for d in spec.dims
    ]
    return got.select(F.concat_ws("|", *depth).alias("level"), F.concat_ws("|", *value).alias("cell"), "n")


def iceberg_cells(base: PathBase, delta: int, how: str = "sets", strict: bool = False) -> DataFrame:
    """Cells of at least ``delta`` paths (more, if strict). ``how``: sets, levelwise or buc."""
    enough = F.col("n") > delta if strict else F.col("n") >= delta
    if how == "sets":
        return all_cells(base).where(enough)
    if how not in ("levelwise", "buc"):
        raise ValueError(how)
    spec, lattice = base.spec, ItemLattice(base.spec)
    finest = materialise(base.paths.groupBy(*spec.columns()).agg(F.sum("w").alias("n")), "finest")

    def ups(level):
        """Cells that must be frequent first: every parent, or under ``buc`` the one before the last attribute was split."""
        if how == "levelwise":
            return lattice.parents(level)
        last = max((i for i, k in enumerate(level) if k), default=None)
        return [] if last is None else [level[:last] + (level[last] - 1,) + level[last + 1 :]]

    kept = None
    for rank in range(max(map(sum, spec.item_levels)) + 1):
        levels = [x for x in spec.item_levels if sum(x) == rank]
        named = [
            F.struct(
                F.lit(level_name(x)).alias("level"),
                cell_name(spec, x).alias("cell"),
                F.array(*[F.concat(F.lit(level_name(u) + "#"), cell_name(spec, u)) for u in ups(x)]).cast("array<string>").alias("ups"),
            )
            for x in levels
        ]
        rows = finest.select("n", F.explode(F.array(*named)).alias("c")).select("c.*", "n")
        if kept is not None:
            # a cell whose parent is infrequent is never counted
            wanted = rows.select("level", "cell", F.explode("ups").alias("up"), F.size("ups").alias("need")).distinct()
            ok = wanted.join(kept.select(F.concat_ws("#", *CELL).alias("up")), "up", "left_semi").groupBy(*CELL, "need").agg(F.count(F.lit(1)).alias("have"))
            rows = rows.join(ok.where("have = need").select(*CELL), CELL, "left_semi")
        got = materialise(rows.groupBy(*CELL).agg(F.sum("n").alias("n")).where(enough), "cells")
        kept = got if kept is None else kept.unionByName(got)
    return kept


def star_base(base: PathBase, delta: int) -> PathBase:
    """Infrequent attribute values become ``*`` (with all below them) and equal rows one, before cubing."""
    spec, paths = base.spec, base.paths
    for d in spec.dims:
        for k in range(1, d.depth + 1):
            c = d.column(k)
            often = paths.groupBy(F.col(c).alias("__v")).agg(F.sum("w").alias("__n")).where(F.col("__n") >= delta).select("__v")
            marked = paths.join(often, F.col(c) == F.col("__v"), "left")
            paths = marked.withColumns({d.column(j): F.when(F.col("__v").isNotNull(), F.col(d.column(j))).otherwise(F.lit("<star>")) for j in range(k, d.depth + 1)}).drop("__v")
    return PathBase(paths.groupBy(*spec.columns()).agg(F.sum("w").alias("w")), spec)


def star_cells(base: PathBase, delta: int) -> DataFrame:
    return iceberg_cells(star_base(base, delta), delta).where(~F.col("cell").contains("<star>"))


@dataclass(frozen=True)
class LayerPlan:
    """What to build: the layers of least and of usual interest, and chains of levels between them."""

    spec: PathSpec
    minimum: tuple[int, ...]
    observed: tuple[int, ...]
    popular: tuple[tuple[int, ...], ...] = field(default=())

    def levels(self) -> list[tuple[int, ...]]:
        for x in self.popular:
            if not (ItemLattice.coarser(self.observed, x) and ItemLattice.coarser(x, self.minimum)):
                raise ValueError(f"{x} is not between the layers")
        return sorted({self.minimum, self.observed, *self.popular})


@dataclass
class Spread:
    """Frequent cells by number, and flow counts that are multiplied by them only after rows of one node are together.

    ``named``: level, cell, at. ``parts``: (path level, at, node, depth, loc, dur, nxt, n), each dealt by node, so that whatever is
    summed by cell and node moves no rows again.
    """

    base: PathBase
    named: DataFrame
    paths: DataFrame
    held: DataFrame
    rolls: dict[str, DataFrame] = field(default_factory=dict)

    @classmethod
    def of(cls, base: PathBase, cells: DataFrame, levels: list[tuple[int, ...]] | None = None) -> Spread:
        spec = base.spec
        levels = levels or spec.item_levels
        named = cells.where(F.col("level").isin([level_name(x) for x in levels])).select(*CELL).coalesce(1)
        named = materialise(named.withColumn("at", F.monotonically_increasing_id()), "named")
        kinds = base.paths.select(*spec.columns()).distinct().withColumn("kind", F.monotonically_increasing_id())
        kinds = materialise(kinds, "kinds")
        # frequent cells are few: at most paths / delta of each level
        held = with_cells(kinds, spec, levels, "kind").join(F.broadcast(named), CELL).groupBy("kind").agg(F.array_sort(F.collect_list("at")).alias("ats"))
        k = kinds.select("kind", *[F.col(c).alias(f"__{c}") for c in spec.columns()])
        same = reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.col(f"__{c}")) for c in spec.columns()])
        return cls(base, named, base.paths.join(k, same).select("kind", "w", "path"), materialise(held, "held"))

    def multiplied(self, rows: DataFrame, *keys: str) -> DataFrame:
        """at, keys..., n: ``rows`` (kind, keys..., n) summed into their frequent cells."""
        return rows.join(self.held, "kind").select(F.explode("ats").alias("at"), *keys, "n").groupBy("at", *keys).agg(F.sum("n").alias("n"))

    def content(self, cut: str) -> DataFrame:
        """kind, path (rolled), w of distinct contents, written once."""
        if cut not in self.rolls:
            rows = rolled(self.paths, self.base.spec, self.base.spec.cut(cut)).groupBy("kind", "path").agg(F.sum("w").alias("w"))
            self.rolls[cut] = materialise(rows, "content")
        return self.rolls[cut]

    def parts(self, path_levels: list[tuple[str, int]]) -> list[tuple[str, DataFrame]]:
        out = []
        for cut in dict.fromkeys(c for c, _ in path_levels):
            # paths are rolled once for all dwell levels: equal plans with lambdas are not told to be equal
            finest = explode_nodes(self.content(cut), "kind").repartition("node").groupBy("kind", *BASE).agg(F.sum("w").alias("n"))
            for name, keeps in path_levels:
                if name == cut:
                    few = finest if keeps else finest.withColumn("dur", F.lit(None).cast("int")).groupBy("kind", *BASE).agg(F.sum("n").alias("n"))
                    out.append((f"{cut}/{keeps}", self.multiplied(few, *BASE)))
        return out

    def whole_paths(self, cut: str) -> DataFrame:
        """at, path, n: contents of whole (rolled) paths in every frequent cell, dealt by path."""
        spec = self.base.spec
        content = rolled(self.paths, spec, spec.cut(cut)).groupBy("kind", "path").agg(F.sum("w").alias("n"))
        return self.multiplied(content.repartition("path"), "path")

    def upward(self, pairs: DataFrame) -> DataFrame:
        """at, ups: the numbers of each cell's parents."""
        up = self.named.select(F.col("level").alias("parent_level"), F.col("cell").alias("parent"), F.col("at").alias("up"))
        numbered = pairs.join(F.broadcast(self.named), CELL).join(F.broadcast(up), ["parent_level", "parent"])
        return materialise(numbered.groupBy("at").agg(F.collect_list("up").alias("ups")), "upward")

    def names(self, phi: DataFrame) -> DataFrame:
        """Numbers of a cell (at) and of its parent (up) back to names."""
        up = self.named.select(F.col("level").alias("parent_level"), F.col("cell").alias("parent"), F.col("at").alias("up"))
        return phi.join(F.broadcast(self.named), "at").join(F.broadcast(up), "up").select(*PAIR, "phi")


def frequent_spread(base: PathBase, delta: int, levels: list[tuple[int, ...]] | None = None) -> Spread:
    """The base is written once: cells, kinds and contents all read it."""
    base = PathBase(materialise(base.paths, "paths"), base.spec)
    return Spread.of(base, iceberg_cells(base, delta), levels)


def materialize(base: PathBase, delta: int, levels: list[tuple[int, ...]] | None = None, path_levels: list[tuple[str, int]] | None = None) -> DataFrame:
    """level, cell, path_level, node, depth, loc, dur, nxt, n for every frequent cell of ``levels``."""
    spread = frequent_spread(base, delta, levels)
    out = [part.withColumn("path_level", F.lit(at)) for at, part in spread.parts(path_levels or [(c.name, d) for c in base.spec.cuts for d in (1, 0)])]
    return reduce(DataFrame.unionByName, [x.join(F.broadcast(spread.named), "at").select(*CELL, *BASE, "n", "path_level") for x in out])


def cube_exceptions(base: PathBase, delta: int, eps: float, cut: str, levels: list[tuple[int, ...]], max_cond: int = 2) -> DataFrame:
    """Exceptions of all frequent cells at once; holistic, so taken from paths.

    Contents are multiplied by their cells only at nodes that are frequent in the base, of which there are at most longest path / fraction.
    """
    return spread_exceptions(frequent_spread(base, delta, levels), delta, eps, cut, max_cond)


def spread_exceptions(spread: Spread, delta: int, eps: float, cut: str, max_cond: int | None) -> DataFrame:
    spec = spread.base.spec
    content = rolled(spread.paths, spec, spec.cut(cut)).groupBy("kind", "path").agg(F.sum("w").alias("w"))
    rows = frequent_nodes(contents(content, ("kind",)), delta).withColumnRenamed("w", "n")
    rows = spread.multiplied(rows, "node", "depth", "durs", "nxt").withColumnRenamed("n", "w")
    rows = materialise(frequent_nodes(rows, delta, "at"), "contents")
    found = exceptions_of(rows, eps, delta, "at", max_cond=max_cond)
    return found.join(F.broadcast(spread.named), "at").select("kind", *CELL, *[c for c in found.columns if c not in ("kind", "at")])


# ---- similarity of two cells' trees --------------------------------------------------------------
def outcome_counts(fc: DataFrame) -> DataFrame:
    """level, cell, node, kind, outcome, n, total: dwell and move distributions; a virtual root moves to the first places."""
    key = [*CELL]
    d = fc.select(*key, "node", F.lit("dwell").alias("kind"), F.coalesce(F.col("dur").cast("string"), F.lit(ANY)).alias("outcome"), "n")
    m = fc.select(*key, "node", F.lit("move").alias("kind"), F.coalesce("nxt", F.lit("<stop>")).alias("outcome"), "n")
    r = fc.where("depth = 1").select(*key, F.lit("").alias("node"), F.lit("move").alias("kind"), F.col("loc").alias("outcome"), "n")
    counts = d.unionByName(m).unionByName(r).groupBy(*key, "node", "kind", "outcome").agg(F.sum("n").alias("n"))
    return counts.withColumn("total", F.sum("n").over(Window.partitionBy(*key, "node", "kind")))


def parent_pairs(base: PathBase, cells: DataFrame, built: list[tuple[int, ...]] | None = None) -> DataFrame:
    """level, cell, parent_level, parent: for every cell its parents, one attribute a depth up; the nearest built ancestors if levels are missing."""
    spec, lattice = base.spec, ItemLattice(base.spec)
    built = built or spec.item_levels

    def above(level):
        ups, seen = list(lattice.parents(level)), []
        while ups:
            up = ups.pop()
            if up in built:
                seen.append(up)
            else:
                ups += lattice.parents(up)
        keep = set(seen)
        return sorted(x for x in keep if not any(y != x and ItemLattice.coarser(x, y) for y in keep))

    finest = base.paths.select(*spec.columns()).distinct()
    rows = []
    for level in built:
        for up in above(level):
            rows.append(F.struct(F.lit(level_name(level)).alias("level"), cell_name(spec, level).alias("cell"), F.lit(level_name(up)).alias("parent_level"), cell_name(spec, up).alias("parent")))
    if not rows:
        return cells.limit(0).select(*CELL, F.lit("").alias("parent_level"), F.lit("").alias("parent"))
    pairs = finest.select(F.explode(F.array(*rows)).alias("p")).select("p.*").distinct()
    return pairs.join(cells.select(*CELL), CELL, "left_semi")


def _matched(fc: DataFrame, pairs: DataFrame) -> DataFrame:
    o = outcome_counts(fc)
    o = materialise(o, "outcomes")
    child = pairs.join(o, CELL)
    parent = o.select(F.col("level").alias("parent_level"), F.col("cell").alias("parent"), "node", "kind", "outcome", F.col("n").alias("pn"), F.col("total").alias("ptotal"))
    return materialise(child.join(parent, ["parent_level", "parent", "node", "kind", "outcome"]), "matched")


PAIR = [*CELL, "parent_level", "parent"]


def _roots(fc: DataFrame) -> DataFrame:
    return fc.where("depth = 1").groupBy(*CELL).agg(F.sum("n").alias("root_n"))


def phi_kl(fc: DataFrame, pairs: DataFrame) -> DataFrame:
    """exp(-KL(child || parent)), by the chain rule over the tree; finite, as the parent has all paths of the child."""
    m = _matched(fc, pairs)
    term = F.col("n") * F.log(F.col("n") * F.col("ptotal") / (F.col("total") * F.col("pn")))
    kl = m.groupBy(*PAIR).agg(F.sum(term).alias("s")).join(_roots(fc), CELL).withColumn("kl", F.col("s") / F.col("root_n"))
    return kl.select(*PAIR, F.exp(-F.greatest(F.col("kl"), F.lit(0.0))).alias("phi"))


def phi_js(fc: DataFrame, pairs: DataFrame) -> DataFrame:
    """1 - Jensen-Shannon divergence (base 2) of the node distributions, weighted by how often the child reaches a node."""
    m = _matched(fc, pairs)
    p, q = F.col("n") / F.col("total"), F.col("pn") / F.col("ptotal")
    mid = (p + q) / 2
    part = p * F.log2(p / mid) + q * F.log2(q / mid)
    # outcomes of the parent that the child lacks give q * log2(2) each: 1 - sum of matched q
    each = m.groupBy(*PAIR, "node", "kind").agg(((F.sum(part) + 1 - F.sum(q)) / 2).alias("js"), F.max("total").alias("reach"))
    w = each.groupBy(*PAIR).agg((F.sum(F.col("js") * F.col("reach")) / F.sum("reach")).alias("js"))
    return w.select(*PAIR, (1 - F.col("js")).alias("phi"))


def phi_coemission(fc: DataFrame, pairs: DataFrame) -> DataFrame:
    """Cosine of two trees as emitters of (place, dwell) paths: products along the branches of shared stops."""
    same = fc.select(*CELL).distinct().select("level", "cell", F.col("level").alias("parent_level"), F.col("cell").alias("parent"))
    up = pairs.select(F.col("parent_level").alias("level"), F.col("parent").alias("cell"), "parent_level", "parent").distinct()
    wanted = pairs.select(*PAIR).unionByName(same.unionByName(up).distinct().join(pairs.select(*CELL).unionByName(up.select(*CELL)).distinct(), CELL, "left_semi")).distinct()
    m = _matched(fc, wanted)
    prob = F.col("n") * F.col("pn") / (F.col("total") * F.col("ptotal"))
    inner = m.where("kind = 'dwell'").groupBy(*PAIR, "node").agg(F.log(F.sum(prob)).alias("ln_dwell"))
    into = m.where("kind = 'move' and outcome <> '<stop>'").select(*PAIR, F.when(F.col("node") == "", F.col("outcome")).otherwise(F.concat_ws(SEP, "node", "outcome")).alias("node"), F.log(prob).alias("ln_move"))
    step = inner.join(into, [*PAIR, "node"]).select(*PAIR, "node", (F.col("ln_dwell") + F.col("ln_move")).alias("ln"))
    stops = m.where("kind = 'move' and outcome = '<stop>'").select(*PAIR, F.col("node").alias("stop"), F.log(prob).alias("ln_stop"))
    parts = F.split("stop", SEP)
    line = stops.select(*PAIR, "stop", "ln_stop", F.explode(F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.array_join(F.slice(parts, F.lit(1), i), SEP))).alias("node"))
    whole = line.join(step, [*PAIR, "node"]).groupBy(*PAIR, "stop").agg((F.sum("ln") + F.first("ln_stop")).alias("ln"))
    co = materialise(whole.groupBy(*PAIR).agg(F.sum(F.exp("ln")).alias("co")), "emitted")
    own = co.where("level = parent_level and cell = parent").select("level", "cell", F.col("co").alias("self"))
    a = co.join(pairs.select(*PAIR), PAIR, "left_semi").join(own, CELL)
    b = own.select(F.col("level").alias("parent_level"), F.col("cell").alias("parent"), F.col("self").alias("other"))
    return a.join(b, ["parent_level", "parent"]).select(*PAIR, (F.col("co") / F.sqrt(F.col("self") * F.col("other"))).alias("phi"))


def phi_tv(base: PathBase, cut: str, pairs: DataFrame) -> DataFrame:
    """1 - total variation of the distributions over whole (place, dwell) paths."""
    up = pairs.select(F.col("parent_level").alias("level"), F.col("parent").alias("cell"))
    spread = Spread.of(base, pairs.select(*CELL).unionByName(up).distinct())
    return spread.names(spread_tv(spread, cut, spread.upward(pairs)))


def phi_by(fc: DataFrame, pairs: DataFrame, distance: Callable[[Column, Column], Column]) -> DataFrame:
    """1 - a distance of the caller's: ``distance(p, q)`` of an outcome's shares in child and parent, summed over the parent's
    outcomes of a distribution and weighted by how often the child reaches it. Any function that gives level, cell, parent_level,
    parent and phi can take the place of these measures in all that follows.
    """
    o = materialise(outcome_counts(fc), "outcomes")
    reached = o.groupBy(*CELL, "node", "kind").agg(F.max("total").alias("total"))
    parent = o.select(F.col("level").alias("parent_level"), F.col("cell").alias("parent"), "node", "kind", "outcome", (F.col("n") / F.col("total")).alias("q"))
    faced = pairs.select(*PAIR).join(reached, CELL).join(parent, ["parent_level", "parent", "node", "kind"])
    met = faced.join(o.select(*CELL, "node", "kind", "outcome", "n"), [*CELL, "node", "kind", "outcome"], "left")
    p = F.coalesce("n", F.lit(0)) / F.col("total")
    each = met.groupBy(*PAIR, "node", "kind").agg(F.sum(distance(p, F.col("q"))).alias("far"), F.max("total").alias("reach"))
    return each.groupBy(*PAIR).agg((1 - F.sum(F.col("far") * F.col("reach")) / F.sum("reach")).alias("phi"))


def with_exceptions(phi: DataFrame, found: DataFrame, share: float) -> DataFrame:
    """``phi`` with the cells' exceptions as ``share`` of it.

    Two cells agree on exceptions by the common part of their deviations over all of them: of each kind, node, condition, outcome and
    direction the smaller deviation over the larger one, summed. Cells without any exception agree.
    """
    key = ["kind", "node", "cond", "outcome", "way"]
    e = found.select(*CELL, *key[:3], "outcome", F.signum("dev").alias("way"), F.abs("dev").alias("far"))
    up = [F.col("level").alias("parent_level"), F.col("cell").alias("parent")]
    total = e.groupBy(*CELL).agg(F.sum("far").alias("own"))
    same = phi.select(*PAIR).join(e, CELL).join(e.select(*up, *key, F.col("far").alias("other_far")), ["parent_level", "parent", *key])
    both = same.groupBy(*PAIR).agg(F.sum(F.least("far", "other_far")).alias("both"))
    rows = phi.join(total, CELL, "left").join(total.select(*up, F.col("own").alias("other")), ["parent_level", "parent"], "left").join(both, PAIR, "left").na.fill(0.0, ["own", "other", "both"])
    every = F.col("own") + F.col("other") - F.col("both")
    agreed = F.when(every > 0, F.col("both") / every).otherwise(1.0)
    return rows.select(*PAIR, ((1 - share) * F.col("phi") + share * agreed).alias("phi"))


def redundant_cells(phi: DataFrame, tau: float) -> DataFrame:
    """level, cell, phi: cells more alike than ``tau`` to every parent. The apex has none and is never redundant."""
    return phi.groupBy(*CELL).agg(F.min("phi").alias("phi")).where(F.col("phi") > tau)


def rank_of(level: str) -> Column:
    """How far down a named level is: the sum of its depths. What follows an @ in the name does not count."""
    return F.aggregate(F.split(F.split_part(level, F.lit("@"), F.lit(1)), "\\|"), F.lit(0), lambda a, x: a + x.cast("int"))


def redundant_against_kept(phi: DataFrame, tau: float) -> DataFrame:
    """Coarse to fine, compared with kept parents only; a cell all of whose parents went is kept."""
    gone = None
    phi = phi.withColumn("__rank", rank_of("level"))
    for rank in sorted(r[0] for r in phi.select("__rank").distinct().collect()):
        mine = phi.where(F.col("__rank") == rank).drop("__rank")
        if gone is not None:
            mine = mine.join(gone.select(F.col("level").alias("parent_level"), F.col("cell").alias("parent")), ["parent_level", "parent"], "left_anti")
        new = materialise(redundant_cells(mine, tau), "redundant")
        gone = new if gone is None else gone.unionByName(new)
    return redundant_cells(phi, tau).limit(0) if gone is None else gone


def prune_redundant(fc: DataFrame, redundant: DataFrame) -> DataFrame:
    return fc.join(redundant.select(*CELL), CELL, "left_anti")


def read_through(cells: DataFrame, redundant: DataFrame, pairs: DataFrame, rounds: int) -> DataFrame:
    """level, cell, from_level, from_cell: the kept cell that answers for each cell, through the first parent in name order."""
    at = cells.select(*CELL, F.col("level").alias("from_level"), F.col("cell").alias("from_cell"))
    gone = redundant.select(F.col("level").alias("from_level"), F.col("cell").alias("from_cell"), F.lit(True).alias("gone"))
    first = pairs.groupBy(*CELL).agg(F.min(F.struct("parent_level", "parent")).alias("up")).select(F.col("level").alias("from_level"), F.col("cell").alias("from_cell"), "up")
    for _ in range(rounds):
        at = at.join(gone, ["from_level", "from_cell"], "left").join(first, ["from_level", "from_cell"], "left")
        go = F.col("gone") & F.col("up").isNotNull()
        at = at.select(*CELL, F.when(go, F.col("up.parent_level")).otherwise(F.col("from_level")).alias("from_level"), F.when(go, F.col("up.parent")).otherwise(F.col("from_cell")).alias("from_cell"))
    return at


def deviating_cells(phi: DataFrame, k: int) -> DataFrame:
    """The k cells that differ most from the parent most like them."""
    return phi.groupBy(*CELL).agg(F.max("phi").alias("phi")).orderBy("phi", *CELL).limit(k)


def cube_size(fc: DataFrame, cell: tuple[str, ...] = ("level", "cell")) -> DataFrame:
    """Nodes are counted first, so that counts dealt by node move once per cell."""
    nodes = fc.groupBy("path_level", *cell, "node").agg(F.count(F.lit(1)).alias("r"))
    cells = nodes.groupBy("path_level", *cell).agg(F.count(F.lit(1)).alias("d"), F.sum("r").alias("r"))
    return cells.groupBy("path_level").agg(F.count(F.lit(1)).alias("n_cells"), F.sum("d").alias("n_nodes"), F.sum("r").alias("n_rows"))


# ---- similarity of all cells to their parents without a join of trees ------------------------------
def _beside(counts: DataFrame, upward: DataFrame, *key: str) -> DataFrame:
    """at, up, n, total, pn, ptotal of every outcome a cell shares with a parent.

    The cells that have an outcome stand in one map, and each looks its parents up there: ``counts`` (at, key..., n, total) must be dealt
    by a part of ``key``, and then moves no more.
    """
    here = counts.groupBy(*key).agg(F.map_from_entries(F.collect_list(F.struct("at", F.struct("n", "total")))).alias("m"))
    rows = here.select("m", F.explode("m").alias("at", "c")).join(F.broadcast(upward), "at").select("m", "at", "c", F.explode("ups").alias("up"))
    rows = rows.select("at", "up", "c", F.try_element_at("m", F.col("up")).alias("q")).where("q is not null")
    return rows.select("at", "up", F.col("c.n").alias("n"), F.col("c.total").alias("total"), F.col("q.n").alias("pn"), F.col("q.total").alias("ptotal"))


def _tree_sums(part: DataFrame, upward: DataFrame, **sums: Column) -> DataFrame:
    """at, up and ``sums`` over the outcomes of all distributions of a cell's tree, the virtual root among them."""
    total = F.sum("n").over(Window.partitionBy("at", "node", "what"))
    both = F.array(
        F.struct(F.lit("dwell").alias("what"), F.coalesce(F.col("dur").cast("string"), F.lit(ANY)).alias("outcome")),
        F.struct(F.lit("move").alias("what"), F.coalesce("nxt", F.lit("<stop>")).alias("outcome")),
    )
    rows = part.select("at", "node", "n", F.explode(both).alias("o")).select("at", "node", "n", "o.*").groupBy("at", "node", "what", "outcome").agg(F.sum("n").alias("n"))
    root = part.where("depth = 1").groupBy("at", F.col("loc").alias("outcome")).agg(F.sum("n").alias("n"))
    root = root.withColumn("total", F.sum("n").over(Window.partitionBy("at")))
    met = [_beside(rows.withColumn("total", total), upward, "node", "what", "outcome"), _beside(root, upward, "outcome")]
    summed = [x.groupBy("at", "up").agg(*[f.alias(k) for k, f in sums.items()]) for x in met]
    return summed[0].unionByName(summed[1]).groupBy("at", "up").agg(*[F.sum(k).alias(k) for k in sums])


def _totals(part: DataFrame) -> DataFrame:
    return part.where("depth = 1").groupBy("at").agg(F.sum("n").alias("root_n"))


def spread_kl(part: DataFrame, upward: DataFrame) -> DataFrame:
    """``phi_kl`` by numbers: at, up, phi."""
    s = _tree_sums(part, upward, s=F.sum(F.col("n") * F.log(F.col("n") * F.col("ptotal") / (F.col("total") * F.col("pn")))))
    return s.join(F.broadcast(_totals(part)), "at").select("at", "up", F.exp(-F.greatest(F.col("s") / F.col("root_n"), F.lit(0.0))).alias("phi"))


def spread_js(part: DataFrame, upward: DataFrame) -> DataFrame:
    """``phi_js`` by numbers. A distribution's reach is the sum of its n, so that all is one sum over outcomes."""
    p, q = F.col("n") / F.col("total"), F.col("pn") / F.col("ptotal")
    mid = (p + q) / 2
    far = F.col("total") * (p * F.log2(p / mid) + q * F.log2(q / mid) - q) / 2 + F.col("n") / 2
    return _tree_sums(part, upward, far=F.sum(far), reach=F.sum("n")).select("at", "up", (1 - F.col("far") / F.col("reach")).alias("phi"))


def spread_tv(spread: Spread, cut: str, upward: DataFrame) -> DataFrame:
    """``phi_tv`` by numbers: 1 - total variation of the distributions over whole (place, dwell) paths."""
    paths = spread.whole_paths(cut)
    sizes = materialise(spread.multiplied(spread.paths.groupBy("kind").agg(F.sum("w").alias("n"))).withColumnRenamed("n", "total"), "sizes")
    met = _beside(paths.join(F.broadcast(sizes), "at"), upward, "path")
    p, q = F.col("n") / F.col("total"), F.col("pn") / F.col("ptotal")
    # paths of the parent that the child lacks add up to 1 - sum of matched q
    got = met.groupBy("at", "up").agg(F.sum(F.abs(p - q)).alias("s"), F.sum(q).alias("q"))
    return got.select("at", "up", (1 - (F.col("s") + 1 - F.col("q")) / 2).alias("phi"))


@dataclass
class PathCube:
    """Queries on materialised flow counts. A view is a level, a cell and a path level."""

    base: PathBase
    counts: DataFrame

    def cell(self, level: tuple[int, ...], cell: str, path_level: str) -> DataFrame:
        return self.counts.where((F.col("level") == level_name(level)) & (F.col("cell") == cell) & (F.col("path_level") == path_level))

    def slice(self, level: tuple[int, ...], dim: str, value: str, path_level: str) -> DataFrame:
        i = [d.name for d in self.base.spec.dims].index(dim)
        got = F.get(F.split("cell", "\\|"), F.lit(i))
        return self.counts.where((F.col("level") == level_name(level)) & (F.col("path_level") == path_level) & (got == value))

    def dice(self, level: tuple[int, ...], path_level: str, condition: Callable[[Column], Column]) -> DataFrame:
        return self.counts.where((F.col("level") == level_name(level)) & (F.col("path_level") == path_level) & condition(F.split("cell", "\\|")))

    def drill(self, level: tuple[int, ...], cell: str, dim: str, path_level: str) -> DataFrame:
        """The cells one depth below in ``dim`` that the cell is made of."""
        spec = self.base.spec
        i = [d.name for d in spec.dims].index(dim)
        down = level[:i] + (level[i] + 1,) + level[i + 1 :]
        mine = self.base.paths.select(cell_name(spec, down).alias("cell"), cell_name(spec, level).alias("up")).where(F.col("up") == cell).select("cell").distinct()
        return self.counts.where((F.col("level") == level_name(down)) & (F.col("path_level") == path_level)).join(mine, "cell", "left_semi")

    def rollup(self, level: tuple[int, ...], to: tuple[int, ...], path_level: str) -> DataFrame:
        """A coarser level summed from a built finer one. Refused if the finer level lacks cells: their paths would be missing."""
        spec = self.base.spec
        if not self.complete(level, path_level):
            raise ValueError(f"{level_name(level)} lacks cells below the support; sum {level_name(to)} from a level that is complete")
        names = self.base.paths.select(cell_name(spec, level).alias("cell"), cell_name(spec, to).alias("up")).distinct()
        rows = self.counts.where((F.col("level") == level_name(level)) & (F.col("path_level") == path_level)).join(names, "cell")
        return rows.groupBy(F.lit(level_name(to)).alias("level"), F.col("up").alias("cell"), "path_level", *BASE).agg(F.sum("n").alias("n"))

    def complete(self, level: tuple[int, ...], path_level: str) -> bool:
        """Whether the built cells of a level hold all paths."""
        held = self.counts.where((F.col("level") == level_name(level)) & (F.col("path_level") == path_level) & (F.col("depth") == 1))
        return (held.agg(F.sum("n")).first()[0] or 0) == (self.base.paths.agg(F.sum("w")).first()[0] or 0)

    def route(self, to: tuple[int, ...], built: list[tuple[int, ...]]) -> tuple[int, ...] | None:
        """The built level from which ``to`` is summed at least cost: the coarsest one at or below it."""
        able = [x for x in built if ItemLattice.coarser(to, x)]
        return min(able, key=lambda x: (sum(x), x)) if able else None
