"""Every cell of the lattice beside its parents, a branch of the tree at a time.

Flow counts are dealt by the first places of their nodes, so that a task has whole branches. There cells and parents are numbers, and what a
distribution adds to the similarity of a pair is summed into that pair: rows multiplied by cells are never shuffled, sorted or
written by Spark, and stay in the task's memory for one branch. The driver holds the frequent cells, their pairs and the cells of each combination of
attribute values.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathcube.functions.paths import SEP
from pathcube.operators.tree import BASE, explode_nodes

#: Branches are as deep as it takes to have so many of them; rows of a branch multiplied by cells are summed in slabs of so many.
BRANCHES, SLAB = 64, 1 << 21


def _ragged(ptr: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each of ``at`` the positions ptr[at] to ptr[at + 1]: whose they are, and they themselves."""
    n = ptr[at + 1] - ptr[at]
    whose = np.repeat(np.arange(len(at)), n)
    return whose, np.arange(len(whose)) - np.repeat(np.cumsum(n) - n, n) + ptr[at][whose]


def _summed(key: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(key):
        return key, n
    order = np.argsort(key, kind="stable")
    key = key[order]
    starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    return key[starts], np.add.reduceat(n[order], starts)


@dataclass
class Facing:
    """Metadata of a spread: cells of each kind, and the pairs (cell, parent) by number."""

    kinds: np.ndarray
    ptr: np.ndarray
    ats: np.ndarray
    size: int
    child: np.ndarray
    parent: np.ndarray
    up: np.ndarray

    @classmethod
    def of(cls, spread, upward: DataFrame, itself: bool = False) -> Facing:
        """``itself``: each cell is also paired with itself, too."""
        held = spread.held.toArrow()
        order = np.argsort(held["kind"].to_numpy())
        lists = [held["ats"][int(i)].values.to_numpy() for i in order]
        ptr = np.concatenate([[0], np.cumsum([len(x) for x in lists])]).astype(np.int64)
        size = 1 + max((int(x.max()) for x in lists), default=0)
        pairs = sorted((r["at"], u) for r in upward.collect() for u in r["ups"])
        if itself:
            pairs = sorted(pairs + [(r["at"], r["at"]) for r in spread.named.select("at").collect()])
        child, parent = np.array(pairs, np.int64).reshape(-1, 2).T
        up = np.searchsorted(child, np.arange(size + 1))
        return cls(held["kind"].to_numpy()[order], ptr, np.concatenate([np.zeros(0, np.int64), *lists]), size, child, parent, up)

    def summed(self, kind: np.ndarray, key: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(key * cells + cell, sum of n), sorted, of rows multiplied by the cells of their kind."""
        at = np.searchsorted(self.kinds, kind)
        at = np.minimum(at, max(0, len(self.kinds) - 1))
        mine = self.kinds[at] == kind if len(self.kinds) else np.zeros(len(kind), bool)
        at, key, n = at[mine], key[mine], n[mine]
        parts, lo = [], 0
        ends = np.cumsum(self.ptr[at + 1] - self.ptr[at])
        while lo < len(at):
            hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + SLAB, "right")))
            whose, where = _ragged(self.ptr, at[lo:hi])
            parts.append(_summed(key[lo:hi][whose] * self.size + self.ats[where], n[lo:hi][whose]))
            lo = hi
        if len(parts) == 1:
            return parts[0]
        return _summed(np.concatenate([np.zeros(0, np.int64), *[k for k, _ in parts]]), np.concatenate([np.zeros(0, np.int64), *[c for _, c in parts]]))

    def met(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of ``keys`` (key * cells + cell): positions of the cell's and the parent's, and the pair's number, wherever both have the key."""
        whose, pair = _ragged(self.up, keys % self.size)
        want = keys[whose] // self.size * self.size + self.parent[pair]
        there = np.minimum(np.searchsorted(keys, want), max(0, len(keys) - 1))
        hit = keys[there] == want
        return whose[hit], there[hit], pair[hit]


@dataclass
class Branch:
    """One branch's rows: kind, node (number), dur, nxt, n; the nodes' names."""

    kind: np.ndarray
    node: np.ndarray
    dur: np.ndarray
    nxt: np.ndarray
    n: np.ndarray
    names: list[str]

    @classmethod
    def of(cls, table: pa.Table) -> Branch:
        def coded(name):
            got = table[name].combine_chunks().dictionary_encode(null_encoding="encode")
            got = got.combine_chunks() if isinstance(got, pa.ChunkedArray) else got
            return got.indices.to_numpy().astype(np.int64), got.dictionary.to_pylist()

        node, names = coded("node")
        nxt, places = coded("nxt")
        stop = places.index(None) if None in places else -1
        return cls(table["kind"].to_numpy(), node, coded("dur")[0], np.where(nxt == stop, 0, nxt + 1), table["n"].to_numpy(), names)

    def outcomes(self, facing: Facing, which: str):
        """n, total, pn, ptotal, pair, node of every outcome of a node's dwells (moves) that cell and parent share."""
        told = getattr(self, which)
        wide = int(told.max(initial=0)) + 1
        keys, n = facing.summed(self.kind, self.node * wide + told, self.n)
        if not len(keys):
            return (np.zeros(0),) * 4 + (np.zeros(0, np.int64),) * 2
        node, at = keys // facing.size // wide, keys % facing.size
        cells, inverse = np.unique(node * facing.size + at, return_inverse=True)
        total = np.bincount(inverse, n, len(cells))[inverse]
        mine, other, pair = facing.met(keys)
        return n[mine].astype(float), total[mine], n[other].astype(float), total[other], pair, node[mine]


def _branches(spread, cut: str, keeps: int) -> tuple[DataFrame, int]:
    """branch, kind, tree columns, n, dealt by branch; nodes above a branch's beginning are branches themselves. And how deep branches begin."""
    content = spread.content(cut)
    rows = explode_nodes(content, "kind")
    if not keeps:
        rows = rows.withColumn("dur", F.lit(None).cast("int"))
    depths = content.select(F.transform("path", lambda s: s["loc"]).alias("p")).agg(*[F.count_distinct(F.slice("p", 1, i)).alias(str(i)) for i in (1, 2, 3)]).first()
    deep = next((i for i in (1, 2, 3) if depths[str(i)] >= BRANCHES), 3)
    rows = rows.withColumn("branch", F.substring_index("node", SEP, deep)).repartition("branch")
    return rows.groupBy("branch", "kind", *BASE).agg(F.sum("w").alias("n")), deep


def _by_pair(rows: DataFrame, facing: Facing, names: list[str], f) -> np.ndarray:
    """(names, pairs): what ``f`` (a branch) gives for each pair, summed over branches."""
    sent = rows.sparkSession.sparkContext.broadcast(facing)

    def run(table: pa.Table) -> pa.Table:
        got = f(Branch.of(table), sent.value)
        some = np.flatnonzero(np.any(got != 0, axis=0))
        return pa.table([pa.array(some, pa.int64()), *[pa.array(x[some], pa.float64()) for x in got]], names=["pair", *names])

    schema = "pair long, " + ", ".join(f"{c} double" for c in names)
    got = rows.groupBy("branch").applyInArrow(run, schema).groupBy("pair").agg(*[F.sum(c).alias(c) for c in names]).toArrow()
    sent.destroy()
    out = np.zeros((len(names), len(facing.child)))
    out[:, got["pair"].to_numpy()] = [got[c].to_numpy() for c in names]
    return out


def _roots(spread, facing: Facing, cut: str) -> tuple[Branch, np.ndarray]:
    """The virtual root, which moves to the first places, and each cell's paths."""
    first = F.get("path", F.lit(0))["loc"]
    rows = spread.content(cut).where(F.size("path") > 0).groupBy("kind", first.alias("nxt")).agg(F.sum("w").alias("n"))
    branch = Branch.of(rows.select("kind", F.lit("").alias("node"), F.lit(None).cast("int").alias("dur"), "nxt", "n").toArrow())
    keys, n = facing.summed(branch.kind, np.zeros(len(branch.kind), np.int64), branch.n)
    totals = np.zeros(facing.size)
    totals[keys] = n
    return branch, totals


def _phi(spread, facing: Facing, phi: np.ndarray, which: np.ndarray) -> DataFrame:
    spark = spread.named.sparkSession
    rows = list(zip(facing.child[which].tolist(), facing.parent[which].tolist(), phi[which].tolist(), strict=True))
    return spark.createDataFrame(rows, "at long, up long, phi double")


def _kl(n, total, pn, ptotal, pair, size):
    return np.bincount(pair, n * np.log(n * ptotal / (total * pn)), size)[None, :]


def _js(n, total, pn, ptotal, pair, size):
    p, q = n / total, pn / ptotal
    mid = (p + q) / 2
    far = total * (p * np.log2(p / mid) + q * np.log2(q / mid) - q) / 2 + n / 2
    return np.stack([np.bincount(pair, far, size), np.bincount(pair, n, size)])


def _of_tree(spread, upward: DataFrame, cut: str, keeps: int, names: list[str], terms) -> tuple[Facing, np.ndarray, np.ndarray]:
    """Sums of ``terms`` over all outcomes of a tree, the virtual root among them; each cell's paths."""
    facing = Facing.of(spread, upward)

    def added(branch: Branch, facing: Facing) -> np.ndarray:
        return sum(terms(*branch.outcomes(facing, which)[:5], len(facing.child)) for which in ("dur", "nxt"))

    root, totals = _roots(spread, facing, cut)
    sums = _by_pair(_branches(spread, cut, keeps)[0], facing, names, added)
    return facing, sums + terms(*root.outcomes(facing, "nxt")[:5], len(facing.child)), totals


def facing_kl(spread, upward: DataFrame, cut: str, keeps: int) -> DataFrame:
    """``cube.phi_kl`` by numbers: at, up, phi."""
    facing, (s,), totals = _of_tree(spread, upward, cut, keeps, ["s"], _kl)
    return _phi(spread, facing, np.exp(-np.maximum(s / np.maximum(totals[facing.child], 1), 0)), totals[facing.child] > 0)


def facing_js(spread, upward: DataFrame, cut: str, keeps: int) -> DataFrame:
    """``cube.phi_js`` by numbers. A distribution's reach is the sum of its n, so that all is one sum over outcomes."""
    facing, (far, reach), totals = _of_tree(spread, upward, cut, keeps, ["far", "reach"], _js)
    return _phi(spread, facing, 1 - far / np.maximum(reach, 1), totals[facing.child] > 0)


def facing_coemission(spread, upward: DataFrame, cut: str, keeps: int) -> DataFrame:
    """``cube.phi_coemission`` by numbers.

    Along a branch the shares of moves and of the stop multiply to the share of paths that stop at its end; what is left is a product
    of the dwells in common, carried from a node to those below it. Nodes above the branches' beginnings are taken first.
    """
    facing = Facing.of(spread, upward, itself=True)
    pairs = len(facing.child)
    rows, deep = _branches(spread, cut, keeps)
    sent = rows.sparkSession.sparkContext.broadcast(facing)

    def dwells(branch: Branch, facing: Facing) -> tuple[np.ndarray, np.ndarray]:
        n, total, pn, ptotal, pair, node = branch.outcomes(facing, "dur")
        return _summed(node * pairs + pair, n * pn / (total * ptotal))

    def upper(table: pa.Table) -> pa.Table:
        branch = Branch.of(table)
        keys, share = dwells(branch, sent.value)
        return pa.table([pa.array([branch.names[i] for i in keys // pairs], pa.string()), pa.array(keys % pairs, pa.int64()), pa.array(share, pa.float64())], names=["node", "pair", "share"])

    above: dict[str, np.ndarray] = {}
    got = rows.where(F.col("depth") < deep).groupBy("branch").applyInArrow(upper, "node string, pair long, share double").toArrow()
    sent.destroy()
    named = got["node"].to_numpy(zero_copy_only=False)
    for name in sorted(set(named.tolist()), key=lambda x: x.count(SEP)):
        mine = np.flatnonzero(named == name)
        over = above[name.rpartition(SEP)[0]] if SEP in name else np.ones(pairs)
        above[name] = np.zeros(pairs)
        above[name][got["pair"].to_numpy()[mine]] = got["share"].to_numpy()[mine]
        above[name] *= over
    known = rows.sparkSession.sparkContext.broadcast(above)

    def emitted(branch: Branch, facing: Facing) -> np.ndarray:
        above = known.value
        keys, held = dwells(branch, facing)
        if not len(keys):
            return np.zeros((1, pairs))
        number = {x: i for i, x in enumerate(branch.names)}
        depth = np.array([x.count(SEP) for x in branch.names])
        node, pair = keys // pairs, keys % pairs
        for d in np.unique(depth):
            mine = np.flatnonzero(depth[node] == d)
            names = [branch.names[i] for i in np.unique(node[mine])]
            over = np.full(len(branch.names), -1)
            for x in names:
                parent = x.rpartition(SEP)[0]
                if parent in number:
                    over[number[x]] = number[parent]
                else:
                    here = mine[node[mine] == number[x]]
                    held[here] *= above[parent][pair[here]] if parent else 1.0
            below = mine[over[node[mine]] >= 0]
            held[below] *= held[np.searchsorted(keys, over[node[below]] * pairs + pair[below])]
        stops = branch.nxt == 0
        at, n = facing.summed(branch.kind[stops], branch.node[stops], branch.n[stops])
        if not len(at):
            return np.zeros((1, pairs))
        mine, other, pair = facing.met(at)
        where = np.searchsorted(keys, at[mine] // facing.size * pairs + pair)
        return np.bincount(pair, n[mine].astype(float) * n[other] * held[where], pairs)[None, :]

    co = _by_pair(rows, facing, ["co"], emitted)[0]
    known.destroy()
    totals = _roots(spread, facing, cut)[1]
    co = co / np.maximum(totals[facing.child] * totals[facing.parent], 1)
    own = np.zeros(facing.size)
    same = facing.child == facing.parent
    own[facing.child[same]] = co[same]
    phi = co / np.sqrt(np.maximum(own[facing.child] * own[facing.parent], np.finfo(float).tiny))
    return _phi(spread, facing, phi, ~same & (co > 0))
