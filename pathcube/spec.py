"""Descriptions of a path base: attributes with their depths, cuts of the place hierarchy, dwell ladder."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ANY = "*"


@dataclass(frozen=True)
class Dim:
    """An attribute; depth 0 is ``*``, ``depth`` the finest. Its value at depth d is the column ``name_d``."""

    name: str
    depth: int

    def column(self, depth: int) -> str:
        return f"{self.name}_{depth}"


@dataclass(frozen=True)
class Cut:
    """An antichain of the place hierarchy: what each place is called on it. None: places as they are."""

    name: str
    mapping: dict | None = None

    def __post_init__(self):
        if self.mapping is not None:
            nodes = set(self.mapping.values())
            for leaf, node in self.mapping.items():
                if leaf in nodes and self.mapping.get(leaf) != leaf and node != leaf:
                    raise ValueError(f"{leaf} and {node} of cut {self.name} are not an antichain")

    def of(self, place: Column) -> Column:
        if self.mapping is None:
            return place
        pairs = [F.lit(x) for kv in self.mapping.items() for x in kv]
        return F.coalesce(F.element_at(F.create_map(*pairs), place), F.lit(ANY))

    def node(self, place: str) -> str:
        return place if self.mapping is None else self.mapping.get(place, ANY)


@dataclass(frozen=True)
class PathSpec:
    name: str
    dims: tuple[Dim, ...]
    cuts: tuple[Cut, ...]
    ladder: Callable[[Column], Column] = field(default=lambda d: d)
    merge: str = "bucket"

    @cached_property
    def item_levels(self) -> list[tuple[int, ...]]:
        return [tuple(x) for x in product(*[range(d.depth + 1) for d in self.dims])]

    def cut(self, name: str) -> Cut:
        return next(c for c in self.cuts if c.name == name)

    def columns(self) -> list[str]:
        return [d.column(k) for d in self.dims for k in range(1, d.depth + 1)]


@dataclass
class PathBase:
    """paths: tid, w, the attribute columns of ``spec``, path array<struct<loc string, dur int>> with raw dwells (null: the end)."""

    paths: DataFrame
    spec: PathSpec
