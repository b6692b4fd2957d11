"""Concept hierarchies, the item lattice and the path lattice. Lattices are metadata: their size follows the spec, not the data."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathcube.spec import ANY, Cut, PathSpec

HIER = "dim string, leaf string, depth int, code string"


class Hierarchy:
    """Long table (dim, leaf, depth, code): what a leaf is called at each depth, 0 being ``*``."""

    def __init__(self, table: DataFrame, name: str):
        self.table, self.name = table, name

    @classmethod
    def from_columns(cls, df: DataFrame, name: str, columns: list[str]) -> Hierarchy:
        """``columns`` from coarse to fine."""
        codes = F.array(F.lit(ANY), *[F.col(c).cast("string") for c in columns])
        rows = df.select(F.col(columns[-1]).cast("string").alias("leaf"), F.posexplode(codes).alias("depth", "code")).distinct()
        return cls(rows.select(F.lit(name).alias("dim"), "leaf", F.col("depth").cast("int").alias("depth"), "code"), name)

    @classmethod
    def from_edges(cls, spark: SparkSession, edges: DataFrame, name: str, most: int = 16) -> Hierarchy:
        """``edges`` (child, parent; parent null at the top). One join per depth."""
        level = edges.where("parent is null").select(F.array("child").alias("chain"), F.col("child").alias("at"))
        found = level
        for _ in range(most):
            level = level.join(edges.select(F.col("child").alias("c"), "parent"), F.col("at") == F.col("parent")).select(
                F.concat("chain", F.array("c")).alias("chain"), F.col("c").alias("at")
            )
            if not level.head(1):
                break
            found = found.unionByName(level)
        else:
            raise ValueError(f"{name} is deeper than {most} levels, or its edges form a circle")
        leaves = found.join(edges.select(F.col("parent").alias("p")).where("p is not null").distinct(), F.col("at") == F.col("p"), "left_anti")
        rows = leaves.select(F.col("at").alias("leaf"), F.posexplode(F.concat(F.array(F.lit(ANY)), "chain")).alias("depth", "code"))
        return cls(rows.select(F.lit(name).alias("dim"), "leaf", F.col("depth").cast("int").alias("depth"), "code"), name)

    def validate(self) -> None:
        """A tree: each leaf has one code per depth, each code one parent."""
        double = self.table.groupBy("leaf", "depth").agg(F.count_distinct("code").alias("n")).where("n > 1")
        up = self.table.alias("a").join(self.table.select("leaf", (F.col("depth") + 1).alias("depth"), F.col("code").alias("above")), ["leaf", "depth"])
        split = up.groupBy("depth", "code").agg(F.count_distinct("above").alias("n")).where("n > 1")
        if double.head(1) or split.head(1):
            raise ValueError(f"{self.name} is not a tree")

    def at(self, df: DataFrame, column: str, depth: int, into: str) -> DataFrame:
        mine = self.table.where(F.col("depth") == depth).select(F.col("leaf").alias("__l"), F.col("code").alias(into))
        return df.join(mine, F.col(column) == F.col("__l"), "left").drop("__l")

    def ancestors(self) -> DataFrame:
        """(code, depth, ancestor, above): every code with every code over it."""
        low = self.table.select("leaf", "depth", "code")
        high = self.table.select("leaf", F.col("depth").alias("above"), F.col("code").alias("ancestor"))
        return low.join(high, "leaf").where("above < depth").select("code", "depth", "ancestor", "above").distinct()


@dataclass(frozen=True)
class ItemLattice:
    spec: PathSpec

    def nodes(self) -> list[tuple[int, ...]]:
        return self.spec.item_levels

    def parents(self, level: tuple[int, ...]) -> list[tuple[int, ...]]:
        return [level[:i] + (d - 1,) + level[i + 1 :] for i, d in enumerate(level) if d]

    def children(self, level: tuple[int, ...]) -> list[tuple[int, ...]]:
        return [level[:i] + (d + 1,) + level[i + 1 :] for i, d in enumerate(level) if d < self.spec.dims[i].depth]

    @staticmethod
    def coarser(a: tuple[int, ...], b: tuple[int, ...]) -> bool:
        """a is at or above b."""
        return all(x <= y for x, y in zip(a, b, strict=True))

    def table(self, spark: SparkSession) -> DataFrame:
        rows = [("|".join(map(str, x)), sum(x), len(self.parents(x)), len(self.children(x))) for x in self.nodes()]
        return spark.createDataFrame(rows, "level string, rank int, n_parents int, n_children int")


def uniform_cut(name: str, columns: Iterable[tuple[str, str]]) -> Cut:
    return Cut(name, dict(columns))


@dataclass(frozen=True)
class PathLattice:
    """Levels are (cut, dwell kept or ``*``); one is coarser if its cut refines no further and it keeps no more dwell."""

    spec: PathSpec

    def levels(self) -> list[tuple[str, int]]:
        return [(c.name, d) for c in self.spec.cuts for d in (1, 0)]

    def cut_coarser(self, a: Cut, b: Cut, places: Iterable[str]) -> bool:
        """Every node of b falls into one node of a."""
        into: dict[str, str] = {}
        return all(into.setdefault(b.node(p), a.node(p)) == a.node(p) for p in places)

    def coarser(self, a: tuple[str, int], b: tuple[str, int], places: Iterable[str]) -> bool:
        return a[1] <= b[1] and self.cut_coarser(self.spec.cut(a[0]), self.spec.cut(b[0]), places)

    def table(self, spark: SparkSession, places: list[str]) -> DataFrame:
        rows = [(f"{a[0]}/{a[1]}", f"{b[0]}/{b[1]}") for a in self.levels() for b in self.levels() if a != b and self.coarser(a, b, places)]
        return spark.createDataFrame(rows, "coarser string, finer string")
