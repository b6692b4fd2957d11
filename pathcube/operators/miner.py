"""Frequent combinations of cells and stages, of all levels at once, and the methods it is compared with.

Rounds are planned on the driver over the dictionary and the frequent patterns (metadata); supports are counted by one pass
over the transactions per round. Two ways of counting: ``vector`` packs each batch as a boolean matrix and
multiplies (one partial per candidate and task is shuffled), ``join`` carries supported patterns along in DataFrames.
"""

from __future__ import annotations

import math
import time
from collections import defaultdict
from dataclasses import dataclass, field
from enum import Flag, auto
from functools import cached_property
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathcube.functions.paths import SEP
from pathcube.operators.tokens import Dictionary, by_depth, dictionary, reindex, transactions
from pathcube.sources.store import discard, materialise
from pathcube.spec import PathBase


class Prune(Flag):
    NONE = 0
    APEX = auto()
    ANCESTOR = auto()
    UNLINKABLE = auto()
    PRECOUNT = auto()
    SUBSET = auto()
    SAME_ATTR = auto()
    PAPER = APEX | ANCESTOR | UNLINKABLE | PRECOUNT | SUBSET
    ALL = PAPER | SAME_ATTR


@dataclass
class Mined:
    """``rounds``: of each length the frequent patterns, a row of ids each, and their supports."""

    dictionary: Dictionary
    rounds: list[tuple[np.ndarray, np.ndarray]]
    metrics: list[dict]
    delta: int
    status: str = "ran"

    @cached_property
    def patterns(self) -> list[tuple[tuple[int, ...], int]]:
        return [(tuple(ids), n) for rows, support in self.rounds for ids, n in zip(rows.tolist(), support.tolist(), strict=True)]

    def named(self) -> dict[tuple[str, ...], int]:
        show = self.dictionary.show
        return {tuple(sorted(show(i) for i in ids)): n for ids, n in self.patterns}

    def table(self, spark: SparkSession) -> DataFrame:
        rows = [(len(ids), list(ids), " & ".join(sorted(self.dictionary.show(i) for i in ids)), n) for ids, n in self.patterns]
        return spark.createDataFrame(rows, "k int, ids array<int>, pattern string, support long")

    def metrics_table(self, spark: SparkSession) -> DataFrame:
        cols = "k generated pruned_ancestor pruned_unlinkable pruned_same_attr pruned_mixing pruned_precount pruned_subset counted frequent scans precounted".split()
        rows = [tuple(int(m.get(c, 0)) for c in cols) + (float(m["seconds"]),) for m in self.metrics]
        return spark.createDataFrame(rows, ", ".join(f"{c} int" for c in cols) + ", seconds double")


# ---- pair rules ---------------------------------------------------------------------------------
@dataclass
class Rules:
    """Boolean matrices over the dictionary (metadata): which pairs each rule excludes."""

    known: Dictionary
    roll: dict = field(default_factory=dict)

    def __post_init__(self):
        spec = self.known.spec
        self.single = {}
        for c in spec.cuts:
            if c.mapping is not None:
                times = defaultdict(int)
                for node in c.mapping.values():
                    times[node] += 1
                self.single[c.name] = {n for n, k in times.items() if k == 1}
        for a in spec.cuts:
            for b in spec.cuts:
                if a is not b and b.mapping is not None:
                    if a.mapping is None:
                        self.roll[a.name, b.name] = dict(b.mapping)
                    elif len(set(a.mapping.values())) > len(set(b.mapping.values())):
                        self.roll[a.name, b.name] = {a.mapping[p]: b.node(p) for p in a.mapping}

    def rolled(self, code: str, a: str, b: str) -> str | None:
        into = self.roll.get((a, b))
        if into is None:
            return None
        out: list[str] = []
        for p in code.split(SEP):
            q = into.get(p, "*")
            if not out or out[-1] != q:
                out.append(q)
        return SEP.join(out)

    def above(self, x: dict, y: dict) -> bool:
        """x is implied by y."""
        if x["kind"] != y["kind"]:
            return False
        if x["kind"] == "A":
            return x["owner"] == y["owner"] and (x["depth"] == 0 < y["depth"] or y["code"].startswith(x["code"] + "/"))
        if x["owner"] == y["owner"]:
            return x["code"] == y["code"] and x["dur"] is None and y["dur"] is not None
        if self.rolled(y["code"], y["owner"], x["owner"]) != x["code"]:
            return False
        if x["dur"] is None:
            return True
        # a concrete coarse dwell follows only where its place stands for one finer place
        return x["dur"] == y["dur"] and x["code"].split(SEP)[-1] in self.single.get(x["owner"], ())

    def linkable(self, x: dict, y: dict) -> bool:
        if x["kind"] == "A" or y["kind"] == "A":
            return True
        if x["owner"] == y["owner"]:
            if x["code"] == y["code"]:
                return (x["dur"] is None) != (y["dur"] is None)
            return _extends(x["code"], y["code"])
        for a, b in ((x, y), (y, x)):
            r = self.rolled(a["code"], a["owner"], b["owner"])
            if r is not None:
                return r == b["code"] or _extends(r, b["code"])
        return True

    def image(self, i: int) -> dict | None:
        """One attribute depth up; stages without dwell."""
        t = self.known.tokens[i]
        if t["kind"] == "S":
            return t | {"dur": None}
        return t | {"depth": t["depth"] - 1, "code": t["code"].rpartition("/")[0]} if t["depth"] > 1 else t

    def matrices(self, mixing: str) -> dict[str, np.ndarray]:
        """For i < j whether a rule excludes the pair. Ancestors are looked up by code; comparable places come from the prefixes of codes."""
        tokens = self.known.tokens
        n = len(tokens)
        is_stage = np.array([t["kind"] == "S" for t in tokens], bool)
        owner = np.array([t["owner"] for t in tokens], object)
        starred = np.array([t["dur"] is None for t in tokens], bool)
        at = {(t["kind"], t["owner"], t["code"], t["dur"]): i for i, t in enumerate(tokens)}
        over = np.zeros((n, n), bool)
        for j, y in enumerate(tokens):
            for key in self._above_keys(y):
                i = at.get(key)
                if i is not None and i != j and self.above(tokens[i], y):
                    over[i, j] = True
        over |= over.T
        linked = np.ones((n, n), bool)
        by_owner = {c.name: np.flatnonzero(is_stage & (owner == c.name)) for c in self.known.spec.cuts}
        for name, mine in by_owner.items():
            codes = [tokens[i]["code"] for i in mine]
            near = _comparable(codes, codes)
            same = np.array(codes, object)[:, None] == np.array(codes, object)[None, :]
            linked[np.ix_(mine, mine)] = np.where(same, starred[mine][:, None] != starred[mine][None, :], near)
            for other, theirs in by_owner.items():
                if (name, other) in self.roll:
                    both = _comparable([self.rolled(c, name, other) for c in codes], [tokens[i]["code"] for i in theirs])
                    linked[np.ix_(mine, theirs)] = both
                    linked[np.ix_(theirs, mine)] = both.T
        same_owner = owner[:, None] == owner[None, :]
        attrs = ~is_stage
        mixed = np.zeros((n, n), bool)
        if mixing != "all":
            mixed = ~same_owner
            if mixing == "none":
                mixed = mixed | (starred[:, None] != starred[None, :])
            mixed = mixed & is_stage[:, None] & is_stage[None, :]
        upper = np.triu(np.ones((n, n), bool), 1)
        return {
            "ancestor": over & upper,
            "unlinkable": ~linked & ~over & upper,
            "same_attr": attrs[:, None] & attrs[None, :] & same_owner & linked & ~over & upper,
            "mixing": mixed & upper,
        }

    def _above_keys(self, y: dict):
        """Where tokens above y may stand in the dictionary."""
        if y["kind"] == "A":
            parts = y["code"].split("/")
            yield "A", y["owner"], "*", None
            for k in range(1, len(parts)):
                yield "A", y["owner"], "/".join(parts[:k]), None
            return
        yield "S", y["owner"], y["code"], None
        for c in self.known.spec.cuts:
            r = self.rolled(y["code"], y["owner"], c.name)
            if r is not None:
                yield "S", c.name, r, None
                if y["dur"] is not None:
                    yield "S", c.name, r, y["dur"]


def _comparable(rows: list[str], cols: list[str]) -> np.ndarray:
    """Where one code is a prefix of the other, or both are equal."""
    names = {c: i for i, c in enumerate(dict.fromkeys([*rows, *cols]))}
    under = np.zeros((len(names), len(names)), bool)
    for c, i in names.items():
        parts = c.split(SEP)
        for k in range(1, len(parts) + 1):
            j = names.get(SEP.join(parts[:k]))
            if j is not None:
                under[i, j] = True
    under |= under.T
    return under[np.ix_([names[c] for c in rows], [names[c] for c in cols])] if rows and cols else np.zeros((len(rows), len(cols)), bool)


def _extends(a: str, b: str) -> bool:
    return a.startswith(b + SEP) or b.startswith(a + SEP)


# ---- counting -----------------------------------------------------------------------------------
def _bits(column, w: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(tokens, words) of 64 rows each, and (planes, words): the rows with each binary digit of what their weight is above 1."""
    n = np.asarray(column.value_lengths())
    wide = -(-max(1, len(n)) // 64) * 64
    held = np.zeros((size, wide), bool)
    held[np.asarray(column.flatten()), np.repeat(np.arange(len(n)), n)] = True
    held[:, : len(w)][:, w < 1] = False
    over = np.maximum(w, 1) - 1
    planes = np.zeros((int(over.max(initial=0)).bit_length(), wide), bool)
    for k in range(len(planes)):
        planes[k, : len(w)] = (over >> k) & 1
    return np.packbits(held, axis=1).view(np.uint64), np.packbits(planes, axis=1).view(np.uint64)


def _grouped(cands: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted candidates as their distinct beginnings, the number of each one's beginning, and its last token."""
    edge = _edges(cands)
    return np.ascontiguousarray(cands[edge[:-1], :-1]), np.repeat(np.arange(len(edge) - 1, dtype=np.int32), np.diff(edge)), np.ascontiguousarray(cands[:, -1])


def _begun(bits: np.ndarray, lead: np.ndarray) -> np.ndarray:
    """The rows that hold each of ``lead`` (sorted, distinct): what beginnings share is intersected once."""
    rows = np.full((1, bits.shape[1]), ~np.uint64(0))
    if not lead.shape[1]:
        return rows
    at = np.zeros(len(lead), np.int64)
    new = np.zeros(len(lead), bool)
    new[0] = True
    for j in range(lead.shape[1]):
        new[1:] |= lead[1:, j] != lead[:-1, j]
        rows = rows[at[new]]
        rows &= bits[lead[new, j]]
        at = np.cumsum(new) - 1
    return rows


def _weighed(hit: np.ndarray) -> np.ndarray:
    # a product sums bytes several times as fast; exact below 2**24 rows
    return (np.bitwise_count(hit).astype(np.float32) @ np.ones(hit.shape[1], np.float32)).astype(np.int64)


def _tally(bits: np.ndarray, planes: np.ndarray, cands, totals: np.ndarray, step: int = 1 << 17) -> None:
    """Add to ``totals`` the weight of the rows that hold each candidate (sorted rows, or those ``_grouped``): the shared beginning once, then one AND each.

    A candidate with a token that none of these rows has, or whose beginning none has, is not looked at again.
    """
    lead, group, last = cands if isinstance(cands, tuple) else _grouped(cands)
    if not len(last):
        return
    words = bits.shape[1]
    present = bits.any(1)
    begins = present[lead].all(1) if lead.shape[1] else np.ones(len(lead), bool)
    alive = np.flatnonzero(begins[group] & present[last])
    heavy = [(b, np.flatnonzero(plane), plane) for b, plane in enumerate(planes)]
    some = max(1, step // words)
    for lo in range(0, len(alive), some):
        mine = alive[lo : lo + some]
        g = group[mine]
        new = np.ones(len(mine), bool)
        new[1:] = g[1:] != g[:-1]
        rows, at = _begun(bits, lead[g[new]]), np.cumsum(new) - 1
        met = rows.any(1)[at]
        if not met.all():
            mine, at = mine[met], at[met]
        hit = rows[at]
        hit &= bits[last[mine]]
        n = _weighed(hit)
        for b, where, plane in heavy:
            if len(where):
                n += _weighed(hit[:, where] & plane[where]) << b
        totals[mine] += n


def count_by_kernel(tx: DataFrame, size: int, cands: np.ndarray, chunk: int = 2_000_000, more: np.ndarray | None = None, cells: np.ndarray | None = None):
    """Supports of ``cands`` and, if given, of ``more``, in one pass. Above ``chunk`` numbers sent candidates are counted in several passes.

    ``cells``: sets of tokens, a row each, whose numbers stand before all tokens in candidates; their rows are made of the tokens' once per slice.
    """
    spark = tx.sparkSession
    out = [np.zeros(len(c), np.int64) for c in ([cands] if more is None else [cands, more])]
    jobs = []
    for which, c in enumerate([cands] if more is None else [cands, more]):
        # beginnings are sent once
        numbers = max(1, 2 * len(c) + (c.shape[1] - 1) * (len(_edges(c)) - 1)) if len(c) else 1
        step = max(1, len(c) // -(-numbers // chunk))
        jobs += [(which, first, _grouped(c[first : first + step])) for first in range(0, len(c), step)]
    while jobs:
        # what fits in one broadcast is counted in one scan
        now, room = [], chunk
        while jobs and (not now or sum(x.size for x in jobs[0][2]) <= room):
            now.append(jobs.pop(0))
            room -= sum(x.size for x in now[-1][2])
        sent = spark.sparkContext.broadcast(([c for _, _, c in now], cells))

        def run(batches, sent=sent):
            lists, cells = sent.value
            totals = [np.zeros(len(c[2]), np.int64) for c in lists]
            for ids, w in _slices(batches):
                bits, planes = _bits(ids, w, size)
                if cells is not None:
                    bits = np.concatenate([_begun(bits, cells), bits])
                for c, t in zip(lists, totals, strict=True):
                    _tally(bits, planes, c, t)
            for k, t in enumerate(totals):
                some = np.flatnonzero(t)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), k, np.int32)), pa.array(some), pa.array(t[some])], ["list", "cand", "n"])

        got = tx.select("w", "ids").mapInArrow(run, "list int, cand long, n long").groupBy("list", "cand").agg(F.sum("n").alias("n")).toArrow()
        sent.destroy()
        which, at, n = (got[c].to_numpy() for c in ("list", "cand", "n"))
        for k, (target, first, _) in enumerate(now):
            mine = which == k
            out[target][first + at[mine]] = n[mine]
    return out[0] if more is None else tuple(out)


def _slices(batches, rows: int = 8192):
    """ids and w of ``rows`` rows at a time, however many a batch has."""
    held, have = [], 0
    for b in batches:
        held.append(b)
        have += b.num_rows
        if have >= rows:
            t = pa.Table.from_batches(held).combine_chunks()
            for lo in range(0, have - rows + 1, rows):
                part = t.slice(lo, rows).combine_chunks()
                yield part["ids"].chunk(0), part["w"].to_numpy()
            t = t.slice(have - have % rows)
            held, have = t.to_batches(), t.num_rows
    if have:
        part = pa.Table.from_batches(held).combine_chunks()
        yield part["ids"].chunk(0), part["w"].to_numpy()


class JoinCounter:
    """The DataFrame way: each row keeps the ids of the frequent patterns it holds; a candidate is two of those."""

    def __init__(self, tx: DataFrame):
        self.spark = tx.sparkSession
        self.occ = tx.select(F.monotonically_increasing_id().alias("rid"), "w", F.col("ids").alias("sup"))
        self.occ = materialise(self.occ, "occ")

    def count(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Supports of candidates made of the patterns numbered ``left`` and ``right`` in the last round."""
        cand = self.spark.createDataFrame(list(zip(range(len(left)), left.tolist(), right.tolist(), strict=True)), "cand long, a int, b int")
        held = self.occ.select("rid", "w", "sup", F.explode("sup").alias("a")).join(F.broadcast(cand), "a").where(F.expr("array_contains(sup, b)"))
        self.held = materialise(held.select("rid", "w", "cand"), "held")
        got = self.held.groupBy("cand").agg(F.sum("w").alias("n")).collect()
        out = np.zeros(len(left), np.int64)
        for r in got:
            out[r["cand"]] = r["n"]
        return out

    def advance(self, keep: np.ndarray) -> None:
        """Candidates that were frequent, in order, become the patterns of the next round."""
        number = self.spark.createDataFrame([(int(c), i) for i, c in enumerate(keep)], "cand long, id int")
        nxt = self.held.join(F.broadcast(number), "cand").groupBy("rid", "w").agg(F.array_sort(F.collect_list("id")).alias("sup"))
        old, self.occ = self.occ, materialise(nxt, "occ")
        discard(old)
        discard(self.held)


class Coarse:
    """Patterns of coarse tokens (attributes a depth up, stages without dwell), counted a round ahead.

    A candidate whose image is a coarse pattern of the same length that turned out rare cannot be frequent.
    """

    def __init__(self, known: Dictionary, rules: Rules, names: dict, bars: dict):
        self.size = known.size
        images = [rules.image(i) for i in range(known.size)]
        self.at = np.array([names.get((t["kind"], t["owner"], t["depth"], t["code"], t["dur"]), -1) for t in images], np.int32)
        # coarse tokens that are implied by, or never meet, one another need no counts
        self.bar = bars["ancestor"] | bars["unlinkable"] | bars["mixing"]
        self.bar = self.bar | self.bar.T
        self.level = np.unique(self.at[self.at >= 0]).astype(np.int32)[:, None]
        self.rare: dict[int, np.ndarray] = {}

    def grow(self) -> np.ndarray:
        """Coarse patterns one longer than the frequent ones so far."""
        k = self.level.shape[1]
        if len(self.level) < 2:
            return np.zeros((0, k + 1), np.int32)
        cands, _, _ = join_prefix(self.level)
        cands = cands[~self.bar[cands[:, -2], cands[:, -1]]]
        return cands[_subsets_frequent(cands, self.level)] if k > 1 and len(cands) else cands

    def learn(self, cands: np.ndarray, n: np.ndarray, delta: int) -> None:
        self.rare[cands.shape[1]] = np.sort(_key(cands[n < delta], self.size)) if len(cands) else np.zeros(0, object)
        self.level = cands[n >= delta]

    def rules_out(self, cands: np.ndarray) -> np.ndarray:
        """Candidates with a rare image: of the whole candidate, or of a pair of it."""
        out = np.zeros(len(cands), bool)
        for width in {2, cands.shape[1]} & set(self.rare):
            rare = self.rare[width]
            if not len(rare):
                continue
            for cols in [(i, j) for i in range(cands.shape[1]) for j in range(i)] if width == 2 < cands.shape[1] else [tuple(range(cands.shape[1]))]:
                part = cands[:, cols]
                image = np.sort(self.at[part], axis=1)
                # an image in which tokens fall together is shorter; a candidate that is its own image is one like any other
                ok = (image >= 0).all(1) & (image[:, 1:] != image[:, :-1]).all(1) & (image != np.sort(part, axis=1)).any(1)
                key = _key(image, self.size)
                out |= ok & (rare[np.minimum(np.searchsorted(rare, key), len(rare) - 1)] == key)
        return out


def _key(rows: np.ndarray, size: int) -> np.ndarray:
    """One number for each sorted pattern, exact at every length."""
    kind = np.int64 if rows.shape[1] * max(1, size).bit_length() < 62 else object
    acc = np.zeros(len(rows), kind)
    for j in range(rows.shape[1]):
        acc = acc * size + np.maximum(rows[:, j], 0).astype(kind)
    return acc


# ---- candidates ---------------------------------------------------------------------------------
def _edges(level: np.ndarray) -> np.ndarray:
    """Where groups of sorted patterns that share all but the last token begin, and the end."""
    new = np.ones(len(level), bool)
    new[1:] = (level[1:, :-1] != level[:-1, :-1]).any(1)
    return np.concatenate([np.flatnonzero(new), [len(level)]]).astype(np.int64)


def join_prefix(level: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Candidates one longer from sorted frequent patterns, and the two patterns that each is made of."""
    edge = _edges(level)
    # each pattern with all that follow it in its group
    follow = np.repeat(edge[1:], np.diff(edge)) - np.arange(len(level)) - 1
    left = np.repeat(np.arange(len(level)), follow)
    right = left + 1 + np.arange(len(left)) - np.repeat(np.cumsum(follow) - follow, follow)
    return np.concatenate([level[left], level[right][:, -1:]], 1), left, right


def _row_hash(rows: np.ndarray) -> np.ndarray:
    acc = np.full(len(rows), 0x9E3779B97F4A7C15, np.uint64)
    for j in range(rows.shape[1]):
        acc = (acc ^ rows[:, j].astype(np.uint64)) * np.uint64(0xBF58476D1CE4E5B9)
        acc ^= acc >> np.uint64(29)
    return acc


def _subsets_frequent(cands: np.ndarray, level: np.ndarray) -> np.ndarray:
    """Whether every pattern one shorter is frequent (the two that a candidate is made of are). By hash: one kept by a collision is only counted in vain."""
    known = np.sort(_row_hash(level))
    ok = np.ones(len(cands), bool)
    for drop in range(cands.shape[1] - 2):
        h = _row_hash(np.delete(cands, drop, 1))
        ok &= known[np.minimum(np.searchsorted(known, h), len(known) - 1)] == h
    return ok


def threshold(n: int, fraction: float) -> int:
    """One absolute support for every method."""
    return max(1, math.ceil(round(n * fraction, 9)))


def mine_joint(
    base: PathBase, delta: int, prune: Prune = Prune.ALL, mixing: str = "cut", strategy: str = "vector", max_k: int | None = None,
    max_candidates: int = 5_000_000, tx: DataFrame | None = None, known: Dictionary | None = None,
) -> Mined:
    """All frequent token sets. ``prune`` switches rules off one by one; ``mixing``: may a pattern mix path levels (all), dwell levels (cut) or none."""
    began = time.time()
    if tx is None:
        raw = transactions(base, apex=Prune.APEX not in prune)
        known = dictionary(raw, base.spec, delta)
        tx = reindex(raw, known)
    rules = Rules(known)
    bars = rules.matrices(mixing)
    m = known.size
    names = {(t["kind"], t["owner"], t["depth"], t["code"], t["dur"]): i for i, t in enumerate(known.tokens)}
    metrics = [{"k": 1, "generated": m, "counted": m, "frequent": m, "scans": 1, "seconds": time.time() - began}]
    level = np.arange(m, dtype=np.int32)[:, None]
    rounds = [(level, np.array([t["support"] for t in known.tokens], np.int64))]
    coarse = Coarse(known, rules, names, bars) if Prune.PRECOUNT in prune and m else None
    scans, ahead = 1, 0
    if coarse:
        # P_1: pairs of coarse tokens, counted ahead of the pairs that they stand over
        pairs = coarse.grow()
        coarse.learn(pairs, count_by_kernel(tx, m, pairs) if len(pairs) else np.zeros(0, np.int64), delta)
        scans, ahead = scans + 1, len(pairs)
    counter = JoinCounter(tx) if strategy == "join" else None
    status = "ran"
    k = 1
    while len(level) > 1 and (max_k is None or k < max_k):
        began = time.time()
        k += 1
        sizes = np.diff(_edges(level))
        if int((sizes * (sizes - 1) // 2).sum()) > 4 * max_candidates:
            status = "infeasible"
            break
        cands, left, right = join_prefix(level)
        row = {"k": k, "generated": len(cands)}
        pair = cands[:, -2], cands[:, -1]
        for rule, name in ((Prune.ANCESTOR, "ancestor"), (Prune.UNLINKABLE, "unlinkable"), (Prune.SAME_ATTR, "same_attr"), (None, "mixing")):
            if rule is None or rule in prune:
                drop = bars[name][pair]
                row[f"pruned_{name}"] = int(drop.sum())
                cands, left, right = cands[~drop], left[~drop], right[~drop]
                pair = cands[:, -2], cands[:, -1]
        if coarse:
            drop = coarse.rules_out(cands)
            row["pruned_precount"] = int(drop.sum())
            cands, left, right = cands[~drop], left[~drop], right[~drop]
        if Prune.SUBSET in prune and k > 2 and len(cands):
            ok = _subsets_frequent(cands, level)
            row["pruned_subset"] = int((~ok).sum())
            cands, left, right = cands[ok], left[ok], right[ok]
        if len(cands) > max_candidates:
            status = "infeasible"
            break
        row["counted"] = len(cands)
        if not len(cands):
            metrics.append(row | {"frequent": 0, "scans": scans, "precounted": ahead, "seconds": time.time() - began})
            break
        # P_k: coarse patterns one longer are counted in the same scan
        nxt = coarse.grow() if coarse and not counter else np.zeros((0, k + 1), np.int32)
        if counter:
            n = counter.count(left, right)
        else:
            n, soon = count_by_kernel(tx, m, cands, more=nxt)
        scans += 1
        if coarse and not counter:
            coarse.learn(nxt, soon, delta)
            ahead += len(nxt)
        keep = np.flatnonzero(n >= delta)
        level = cands[keep]
        rounds.append((level, n[keep]))
        metrics.append(row | {"frequent": len(level), "scans": scans, "precounted": ahead, "seconds": time.time() - began})
        if counter and len(level):
            counter.advance(keep)
    return Mined(known, rounds, metrics, delta, status)


def mine_unpruned(base: PathBase, delta: int, subset_check: bool = False, apex: bool = False, mixing: str = "all", **more) -> Mined:
    """The same rounds with no rule at work."""
    prune = (Prune.SUBSET if subset_check else Prune.NONE) | (Prune.NONE if apex else Prune.APEX)
    return mine_joint(base, delta, prune, mixing, **more)


def without_implied(mined: Mined) -> dict[tuple[str, ...], int]:
    """The patterns of an unpruned run that hold neither an apex token nor a token with its ancestor."""
    rules = Rules(mined.dictionary)
    tokens = mined.dictionary.tokens
    out = {}
    for ids, n in mined.patterns:
        mine = [tokens[i] for i in ids]
        if any(t["depth"] == 0 for t in mine) or any(rules.above(x, y) or rules.above(y, x) for x, y in combinations(mine, 2)):
            continue
        out[tuple(sorted(mined.dictionary.show(i) for i in ids))] = n
    return out


def split_patterns(mined: Mined, spark: SparkSession) -> DataFrame:
    """cell, cut, node, cond, support: each pattern as a cell and, on its cut, the node reached and the dwells on the way."""
    spec = mined.dictionary.spec
    rows = []
    for ids, n in mined.patterns:
        tokens = [mined.dictionary.tokens[i] for i in ids]
        stages = [t for t in tokens if t["kind"] == "S"]
        if len({t["owner"] for t in stages}) > 1:
            continue
        cell = "|".join(next((t["code"] for t in tokens if t["kind"] == "A" and t["owner"] == d.name), "*") for d in spec.dims)
        node = max((t["code"] for t in stages), key=lambda c: c.count(SEP), default="")
        cond = ",".join(f"{t['depth']}={t['dur']}" for t in sorted(stages, key=lambda t: t["depth"]) if t["dur"] is not None)
        rows.append((cell, stages[0]["owner"] if stages else "", node, cond, n))
    return spark.createDataFrame(rows, "cell string, cut string, node string, cond string, support long").distinct()


def pattern_conditions(mined: Mined, spark: SparkSession, cut: str, cells: bool = False) -> DataFrame:
    """Patterns read as conditions of exceptions on one cut: node, cond, cond_n, with level and cell if ``cells``, else of the whole base.

    A condition is a set of dwells on the way to a node; its pattern holds those stages and, where the node's own
    dwell is not among them, the node with any dwell. Patterns of other shapes say nothing new.
    """
    spec = mined.dictionary.spec
    rows = []
    for ids, n in mined.patterns:
        tokens = [mined.dictionary.tokens[i] for i in ids]
        stages = [t for t in tokens if t["kind"] == "S"]
        attrs = {t["owner"]: t for t in tokens if t["kind"] == "A"}
        if len(attrs) + len(stages) != len(tokens) or attrs and not cells or any(t["owner"] != cut for t in stages):
            continue
        told = sorted((t["depth"], t["dur"]) for t in stages if t["dur"] is not None)
        node = max(stages, key=lambda t: t["depth"], default=None)
        if not told or any(t["dur"] is None and t is not node for t in stages) or len({t["depth"] for t in stages}) != len(stages):
            continue
        level = "|".join(str(attrs[d.name]["depth"] if d.name in attrs else 0) for d in spec.dims)
        cell = "|".join(attrs[d.name]["code"].rpartition("/")[2] if d.name in attrs else "*" for d in spec.dims)
        rows.append((level, cell, node["code"], told, n))
    out = spark.createDataFrame(rows, "level string, cell string, node string, cond array<struct<pos:int,dur:int>>, cond_n long")
    return out if cells else out.drop("level", "cell")


# ---- the cell-by-cell competitor ------------------------------------------------------------------
def percell_patterns(base: PathBase, delta: int, cuber: str = "grown", mixing: str = "cut", max_k: int | None = None) -> tuple[DataFrame, Dictionary, list[dict]]:
    """(level, cell, k, pat, n) of the frequent stage sets of every frequent cell, the dictionary of ``pat``, and a row of counts per round.

    Each cell is mined on its own: no count is shared between cells, and a stage that is rare everywhere is checked again in every cell
    that it occurs in (``rechecked``). Cells come by iceberg, so an infrequent one is never entered. Instead of tid lists,
    rows of a cell with equal stage sets are one row with a weight. Rounds stay DataFrames; the driver sees one row of counts each.
    """
    from pathcube.operators.cube import CELL, frequent_cells, iceberg_cells, with_cells

    spec = base.spec
    spark = base.paths.sparkSession
    raw = transactions(base, kinds="S")
    known = dictionary(raw, spec, delta)
    stages = reindex(raw, known, by="tid")
    bars = Rules(known).matrices(mixing)
    barred = bars["ancestor"] | bars["unlinkable"] | bars["same_attr"] | bars["mixing"]
    # for each token the smaller ones that it may stand with: metadata of the dictionary's size squared at most
    allowed = spark.createDataFrame([(int(t), np.flatnonzero(~barred[:t, t]).tolist()) for t in range(known.size)], "t int, with array<int>")
    finest = base.paths.select("tid", "w", *spec.columns()).join(stages, "tid").groupBy(*spec.columns(), "ids").agg(F.sum("w").alias("w"))
    cells = iceberg_cells(base, delta, cuber).select(*CELL) if cuber != "grown" else None
    occ = frequent_cells(finest, spec, delta, "ids", "w") if cells is None else with_cells(finest, spec, spec.item_levels, "ids", "w").join(cells, CELL, "left_semi")
    occ = occ.groupBy(*CELL, "ids").agg(F.sum("w").alias("w"))
    occ = materialise(occ.withColumn("pat", F.expr("cast(array() as array<int>)")), "percell")
    parts, rounds, k = [], [], 0
    while max_k is None or k < max_k:
        began = time.time()
        k += 1
        last = F.coalesce(F.try_element_at("pat", F.lit(-1)), F.lit(-1))
        grown = occ.withColumn("t", F.explode(F.filter("ids", lambda x: x > last)))
        if k > 1:
            grown = grown.join(F.broadcast(allowed), "t").where(F.size(F.array_except("pat", "with")) == 0).drop("with")
        grown = grown.withColumn("pat", F.concat("pat", F.array("t"))).drop("t")
        counted = materialise(grown.groupBy(*CELL, "pat").agg(F.sum("w").alias("n")), "percell")
        frequent = counted.where(F.col("n") >= delta)
        seen = counted.agg(F.count(F.lit(1)).alias("c"), F.count_if(F.col("n") >= delta).alias("f"), F.count_distinct("pat").alias("p")).first()
        if seen["c"]:
            rounds.append({"k": k, "counted": seen["c"], "frequent": seen["f"], "rechecked": seen["c"] - seen["p"], "seconds": time.time() - began})
        if not seen["f"]:
            break
        parts.append(frequent.select(*CELL, F.lit(k).alias("k"), "pat", "n"))
        old, occ = occ, materialise(grown.join(frequent.select(*CELL, "pat"), [*CELL, "pat"], "left_semi"), "percell")
        discard(old)
    if not parts:
        return occ.limit(0).select(*CELL, F.lit(0).alias("k"), F.expr("cast(array() as array<int>)").alias("pat"), F.lit(0).cast("long").alias("n")), known, rounds
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out, known, rounds


def percell_vector(base: PathBase, delta: int, mixing: str = "cut", max_candidates: int = 5_000_000) -> tuple[list[np.ndarray], list[np.ndarray], list[str], Dictionary, list[dict], str]:
    """The cell-by-cell miner with the joint miner's way of counting: patterns and supports per round (cell number, stage ids...), cell names, dictionary, counts, status.

    Attributes and stages of a path are one transaction; a cell is a set of attribute values, found attribute by attribute, whose rows
    each slice makes once. All cells advance together, but each has candidates
    of its own: what is frequent or rare in one cell says nothing about another, and nothing of the path levels
    prunes a cell. ``rechecked`` counts stage sets that were counted in more than one cell.
    """
    from pathcube.operators.cube import CELL, frequent_cells

    spec, began = base.spec, time.time()
    flat = by_depth(base)
    raw = transactions(flat)
    both = dictionary(raw, flat.spec, delta)
    tx = reindex(raw, both)
    known = Dictionary([t for t in both.tokens if t["kind"] == "S"], spec)
    bars = Rules(known).matrices(mixing)
    barred = bars["ancestor"] | bars["unlinkable"] | bars["same_attr"] | bars["mixing"]
    occ = frequent_cells(base.paths.select("w", *spec.columns()), spec, delta, held=(tx, both))
    found = sorted((f"{r['level']}#{r['cell']}", r["ids"]) for r in occ.select(*CELL, "ids").collect())
    names = [x for x, _ in found]
    # cells first, then stages, which follow the attributes in the dictionary: a candidate is a cell and a sorted stage set
    n_cells, m, skip = len(names), known.size, both.size - known.size
    sets = np.array([ids for _, ids in found], np.int32).reshape(n_cells, len(spec.dims))
    order = np.lexsort(sets.T[::-1])
    place = np.argsort(order).astype(np.int32)
    level = np.stack([np.repeat(np.arange(n_cells), m), np.tile(np.arange(m) + n_cells, n_cells)], 1).astype(np.int32)
    patterns, supports, rounds, status, k = [], [], [], "ran", 1
    while len(level):
        if len(level) > max_candidates:
            status = "infeasible"
            break
        # cells are sent in the order of their tokens
        sent = np.concatenate([place[level[:, :1]], level[:, 1:] + skip], 1)
        sorted_ = np.lexsort(sent.T[::-1])
        n = np.empty(len(level), np.int64)
        n[sorted_] = count_by_kernel(tx, both.size, sent[sorted_], cells=sets[order])
        keep = n >= delta
        distinct = len(np.unique(_row_hash(level[:, 1:])))
        rounds.append({"k": k, "counted": len(level), "frequent": int(keep.sum()), "rechecked": len(level) - distinct, "seconds": time.time() - began})
        level, began = level[keep], time.time()
        patterns.append(level)
        supports.append(n[keep])
        if len(level) < 2:
            break
        k += 1
        sizes = np.unique(_row_hash(level[:, :-1]), return_counts=True)[1].astype(np.int64)
        if int((sizes * (sizes - 1) // 2).sum()) > 4 * max_candidates:
            status = "infeasible"
            break
        level, _, _ = join_prefix(level)
        if level.shape[1] > 2:
            level = level[~barred[level[:, -2] - n_cells, level[:, -1] - n_cells]]
    discard(tx)
    return patterns, supports, names, known, rounds, status


def named_vector(found) -> dict[tuple[str, tuple[str, ...]], int]:
    """What ``percell_vector`` found, keyed like ``mine_percell``."""
    patterns, supports, names, known, _, _ = found
    out = {}
    for level, n in zip(patterns, supports, strict=True):
        for row, s in zip(level.tolist(), n.tolist(), strict=True):
            out[names[row[0]], tuple(sorted(known.show(i - len(names)) for i in row[1:]))] = s
    return out


def mine_percell(base: PathBase, delta: int, cuber: str = "grown", mixing: str = "cut", max_k: int | None = None) -> dict[tuple[str, tuple[str, ...]], int]:
    """``percell_patterns`` on the driver, named: (cell, stage tokens) -> support. For comparisons of small results."""
    found, known, _ = percell_patterns(base, delta, cuber, mixing, max_k)
    return {(f"{r['level']}#{r['cell']}", tuple(sorted(known.show(i) for i in r["pat"]))): r["n"] for r in found.collect()}


def cell_of(mined: Mined) -> dict[tuple[str, tuple[str, ...]], int]:
    """The joint result keyed as the competitor's: patterns with at least one stage."""
    spec = mined.dictionary.spec
    out = {}
    for ids, n in mined.patterns:
        tokens = [mined.dictionary.tokens[i] for i in ids]
        attrs = {t["owner"]: t for t in tokens if t["kind"] == "A"}
        if sum(t["kind"] == "A" for t in tokens) != len(attrs):
            continue
        stages = tuple(sorted(mined.dictionary.show(i) for i, t in zip(ids, tokens, strict=True) if t["kind"] == "S"))
        if stages:
            level = "|".join(str(attrs[d.name]["depth"] if d.name in attrs else 0) for d in spec.dims)
            cell = "|".join(attrs[d.name]["code"].rpartition("/")[2] if d.name in attrs else "*" for d in spec.dims)
            out[f"{level}#{cell}", stages] = n
    return out


def tid_volume(base: PathBase, delta: int) -> DataFrame:
    """Entries of all frequent cells' tid lists against the paths themselves."""
    from pathcube.operators.cube import iceberg_cells

    total = base.paths.agg(F.sum("w").alias("n_paths"))
    return iceberg_cells(base, delta).agg(F.sum("n").alias("tid_entries"), F.count(F.lit(1)).alias("n_cells")).crossJoin(F.broadcast(total))


# ---- other miners -------------------------------------------------------------------------------
def mine_fpgrowth(base: PathBase, delta: int, apex: bool = False) -> dict[tuple[str, ...], int]:
    """Spark's FP-growth on the same transactions: equals the unpruned miner."""
    from pyspark.ml.fpm import FPGrowth

    raw = transactions(base, apex)
    known = dictionary(raw, base.spec, delta)
    tx = reindex(raw, known, pack=False)
    n = tx.count()
    found = FPGrowth(itemsCol="ids", minSupport=(delta - 0.5) / n).fit(tx).freqItemsets.collect()
    return {tuple(sorted(known.show(i) for i in r["items"])): r["freq"] for r in found}


def mine_prefixspan(base: PathBase, delta: int, cut: str, longest: int = 6) -> DataFrame:
    """Frequent subsequences of places, contiguous or not: sequence string, freq."""
    from pyspark.ml.fpm import PrefixSpan

    from pathcube.operators.tree import rolled

    spec = base.spec
    seq = rolled(base.paths, spec, spec.cut(cut)).select(F.transform("path", lambda s: F.array(s["loc"])).alias("sequence"))
    n = seq.count()
    found = PrefixSpan(minSupport=(delta - 0.5) / n, maxPatternLength=longest).findFrequentSequentialPatterns(seq)
    return found.select(F.array_join(F.flatten("sequence"), SEP).alias("sequence"), F.col("freq").alias("n"))


def mine_bruteforce(base: PathBase, delta: int, apex: bool = False, longest: int = 3) -> dict[tuple[str, ...], int]:
    """All subsets up to ``longest`` of each transaction; for bases of a few rows."""
    raw = transactions(base, apex)
    known = dictionary(raw, base.spec, delta)
    out: dict[tuple[int, ...], int] = defaultdict(int)
    for r in reindex(raw, known).collect():
        for k in range(1, longest + 1):
            for c in combinations(r["ids"], k):
                out[c] += r["w"]
    return {tuple(sorted(known.show(i) for i in c)): n for c, n in out.items() if n >= delta}


def _local_frequent(bits: np.ndarray, planes: np.ndarray, least: float, bar: np.ndarray):
    """Frequent sets of one part, by the same rounds in memory."""
    every = np.arange(len(bits), dtype=np.int32)[:, None]
    n = np.zeros(len(bits), np.int64)
    _tally(bits, planes, every, n)
    level = every[n >= least]
    while len(level):
        yield from (tuple(int(i) for i in r) for r in level)
        if len(level) < 2:
            return
        cands, _, _ = join_prefix(level)
        cands = cands[~bar[cands[:, -2], cands[:, -1]]]
        if not len(cands):
            return
        totals = np.zeros(len(cands), np.int64)
        _tally(bits, planes, cands, totals)
        level = cands[totals >= least]


def mine_partitioned(base: PathBase, delta: int, parts: int = 4, mixing: str = "cut") -> Mined:
    """Two scans: what is frequent in some part at its share of ``delta`` is a superset of the answer, which a second scan counts exactly."""
    raw = transactions(base)
    known = dictionary(raw, base.spec, delta)
    tx = reindex(raw, known)
    bars = Rules(known).matrices(mixing)
    bar = bars["ancestor"] | bars["unlinkable"] | bars["same_attr"] | bars["mixing"]
    size, total = known.size, tx.agg(F.sum("w")).first()[0]

    def run(batches):
        tables = [b for b in batches if b.num_rows]
        if tables:
            t = pa.Table.from_batches(tables).combine_chunks()
            ids = t["ids"].chunk(0)
            w = t["w"].to_numpy()
            found = list(_local_frequent(*_bits(ids, w, size), delta * float(w.sum()) / total - 1e-9, bar))
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.list_(pa.int32()))], ["ids"])

    local = tx.repartition(parts).mapInArrow(run, "ids array<int>").distinct().collect()
    by_size = defaultdict(list)
    for r in local:
        by_size[len(r["ids"])].append(tuple(r["ids"]))
    rounds, metrics = [], []
    for k in sorted(by_size):
        began = time.time()
        cands = np.array(sorted(by_size[k]), np.int32)
        n = count_by_kernel(tx, size, cands)
        rounds.append((cands[n >= delta], n[n >= delta]))
        metrics.append({"k": k, "counted": len(cands), "frequent": int((n >= delta).sum()), "seconds": time.time() - began})
    return Mined(known, rounds, metrics, delta)
