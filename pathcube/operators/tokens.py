"""Transactions: every path as the set of its attribute values at all depths and its stages at all path levels.

A token is (kind, owner, depth, code, dur). Attributes: kind A, owner the attribute, code its values from depth 1 down, joined by /.
Stages: kind S, owner the cut, code the places from the start, joined by >, dur null for dwell ``*``. One scan counts all levels.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pathcube.functions.paths import SEP, places, roll_path
from pathcube.sources.store import materialise
from pathcube.spec import ANY, Dim, PathBase, PathSpec

FIELDS = ["kind", "owner", "depth", "code", "dur"]


def _token(kind: str, owner: str, depth, code: Column, dur: Column) -> Column:
    return F.struct(
        F.lit(kind).alias("kind"), F.lit(owner).alias("owner"), depth.cast("int").alias("depth"), code.cast("string").alias("code"), dur.cast("int").alias("dur")
    )


def dim_tokens(spec: PathSpec, apex: bool = False) -> Column:
    null = F.lit(None)
    out = []
    for d in spec.dims:
        if apex:
            out.append(_token("A", d.name, F.lit(0), F.lit("*"), null))
        for k in range(1, d.depth + 1):
            code = F.concat_ws("/", *[F.coalesce(F.col(d.column(j)).cast("string"), F.lit("null")) for j in range(1, k + 1)])
            out.append(_token("A", d.name, F.lit(k), code, null))
    return F.array(*out)


def stage_tokens(path: Column, cut: str) -> Column:
    """Each stage of a rolled path with its dwell and with ``*``; none of a path without stages, whose attributes count all the same."""
    names = places(path)
    code = lambda i: F.array_join(F.slice(names, F.lit(1), i), SEP)
    both = F.transform(
        F.when(F.size(path) > 0, F.sequence(F.lit(1), F.size(path))).otherwise(F.expr("cast(array() as array<int>)")),
        lambda i: F.array(_token("S", cut, i, code(i), F.get(path, i - 1)["dur"]), _token("S", cut, i, code(i), F.lit(None))),
    )
    return F.array_distinct(F.flatten(both))


def transactions(base: PathBase, apex: bool = False, kinds: str = "AS") -> DataFrame:
    """tid, w, tokens: the closed set of each path; each cut's roll-up is made once. ``kinds``: attributes (A), stages (S) or both.

    What tokens are made of stands beside them, ``A:attribute:depth`` (a value) and ``S:cut`` (a rolled path), so that
    counting and numbering need not make them row by row; columns nobody reads are not made.
    """
    spec, df = base.spec, base.paths
    made, parts = [], {}
    if "A" in kinds:
        made.append(dim_tokens(spec, apex))
        for d in spec.dims:
            if apex:
                parts[f"A:{d.name}:0"] = F.lit("*")
            parts |= {f"A:{d.name}:{k}": F.coalesce(F.col(d.column(k)).cast("string"), F.lit("null")) for k in range(1, d.depth + 1)}
    if "S" in kinds:
        for cut in spec.cuts:
            df = df.withColumn(f"__{cut.name}", roll_path(F.col("path"), cut, spec.ladder, spec.merge))
            made.append(stage_tokens(F.col(f"__{cut.name}"), cut.name))
            parts[f"S:{cut.name}"] = F.col(f"__{cut.name}")
    return df.select("tid", "w", F.concat(*made).alias("tokens"), *[c.alias(n) for n, c in parts.items()])


def by_depth(base: PathBase) -> PathBase:
    """The base with an attribute of one value for each depth of each attribute, ``*`` among them: a cell is one token of each."""
    spec = base.spec
    value = lambda d, k: F.coalesce(F.col(d.column(k)).cast("string"), F.lit("null")) if k else F.lit(ANY)
    flat = {Dim(f"{d.name}#{k}", 1): value(d, k) for d in spec.dims for k in range(d.depth + 1)}
    paths = base.paths.select("tid", "w", "path", *[c.alias(x.column(1)) for x, c in flat.items()])
    return PathBase(paths, replace(spec, dims=tuple(flat)))


def _parts(tx: DataFrame) -> tuple[list[tuple[str, int, list[str]]], list[str]]:
    """Attributes as (owner, depth, columns whose values make the code) and cuts that ``tx`` holds the parts of."""
    at = [c.rpartition(":") for c in tx.columns if c.startswith("A:")]
    dims = [(a[2:], int(k), [f"{a}:{j}" for j in range(1, int(k) + 1)] or [f"{a}:0"]) for a, _, k in at]
    return dims, [c[2:] for c in tx.columns if c.startswith("S:")]


def _codes(batch, columns: list[str]):
    held = [batch.column(c) for c in columns]
    return held[0] if len(held) == 1 else pc.binary_join_element_wise(*held, "/")


#: Slot of the dwell ``*`` beside the slots of all 32-bit dwells.
STAR = 1 << 32


def _stages(column) -> tuple[np.ndarray, np.ndarray, pa.Array, np.ndarray]:
    """Of a column of rolled paths: stages of each row, where they begin, and of every stage the place and the dwell's slot."""
    n = np.asarray(pc.fill_null(pc.list_value_length(column), 0)).astype(np.int64)
    loc, dur = column.flatten().flatten()
    slot = np.asarray(pc.fill_null(dur.cast(pa.int64()), STAR - (1 << 31))) + (1 << 31)
    return n, np.cumsum(n) - n, loc, slot


def _summed(keys: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    found, at = np.unique(keys, return_inverse=True)
    total = np.zeros(len(found), np.int64)
    np.add.at(total, at, w)
    return found, total


class _Counts:
    """Supports of the tokens of one task's rows. Stages are nodes of a prefix tree per cut that grows with the rows."""

    def __init__(self, dims, cuts):
        self.dims, self.cuts = dims, cuts
        self.clear()

    def clear(self) -> None:
        self.attributes: dict = {}
        self.child: dict = {c: {} for c in self.cuts}
        self.locs: dict = {c: {} for c in self.cuts}
        #: of each node its depth and code; the root has none
        self.nodes: dict = {c: [(0, None)] for c in self.cuts}
        self.seen: dict = {c: [] for c in self.cuts}

    def size(self) -> int:
        return sum(map(len, self.nodes.values())) + sum(len(k) for s in self.seen.values() for k, _ in s)

    def add(self, batch) -> None:
        w = batch.column("w").to_numpy()
        for owner, depth, columns in self.dims:
            code = _codes(batch, columns).dictionary_encode()
            total = np.zeros(len(code.dictionary), np.int64)
            np.add.at(total, np.asarray(code.indices), w)
            for c, s in zip(code.dictionary.to_pylist(), total.tolist(), strict=True):
                key = owner, depth, c
                self.attributes[key] = self.attributes.get(key, 0) + s
        for cut in self.cuts:
            self._walk(cut, batch.column(f"S:{cut}"), w)

    def _walk(self, cut: str, column, w: np.ndarray) -> None:
        n, first, loc, slot = _stages(column)
        coded = loc.dictionary_encode()
        known, child, nodes = self.locs[cut], self.child[cut], self.nodes[cut]
        names = [*coded.dictionary.to_pylist(), None]
        number = np.array([known.setdefault(x, len(known)) for x in names], np.int64)
        place = number[np.asarray(pc.fill_null(coded.indices.cast(pa.int64()), len(names) - 1))]
        named = dict(zip(number.tolist(), names, strict=True))
        row, at = np.flatnonzero(n > 0), np.zeros(len(n), np.int64)
        keys, weights, pos = [], [], 0
        while len(row):
            here = first[row] + pos
            edge, which = np.unique((at[row] << 32) | place[here], return_inverse=True)
            found = np.empty(len(edge), np.int64)
            for i, e in enumerate(edge.tolist()):
                node = child.get(e)
                if node is None:
                    node = child[e] = len(nodes)
                    depth, code = nodes[e >> 32]
                    x = named[e & 0xFFFFFFFF]
                    # places that are null leave no trace in a code
                    nodes.append((depth + 1, x if code is None else code if x is None else code + SEP + x))
                found[i] = node
            at[row] = found[which]
            base = at[row] * (2 * STAR)
            told = slot[here] != STAR
            keys += [base + STAR, (base + slot[here])[told]]
            weights += [w[row], w[row][told]]
            pos += 1
            row = row[n[row] > pos]
        if keys:
            self.seen[cut].append(_summed(np.concatenate(keys), np.concatenate(weights)))
            if len(self.seen[cut]) > 32:
                self.seen[cut] = [_summed(*map(np.concatenate, zip(*self.seen[cut], strict=True)))]

    def batch(self):
        rows = [("A", owner, depth, code, None, n) for (owner, depth, code), n in self.attributes.items()]
        kind, owner, depth, code, dur, n = map(list, zip(*rows, strict=True)) if rows else ([], [], [], [], [], [])
        for cut in self.cuts:
            if self.seen[cut]:
                keys, total = _summed(*map(np.concatenate, zip(*self.seen[cut], strict=True)))
                slot = (keys % (2 * STAR)).tolist()
                told = [self.nodes[cut][i] for i in (keys // (2 * STAR)).tolist()]
                kind += ["S"] * len(keys)
                owner += [cut] * len(keys)
                depth += [d for d, _ in told]
                code += ["" if c is None else c for _, c in told]
                dur += [None if s == STAR else s - (1 << 31) for s in slot]
                n += total.tolist()
        types = [pa.string(), pa.string(), pa.int32(), pa.string(), pa.int32(), pa.int64()]
        return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip([kind, owner, depth, code, dur, n], types, strict=True)], [*FIELDS, "n"])


def count_tokens(tx: DataFrame, most: int = 1_000_000) -> DataFrame:
    """Supports of all tokens in one scan, summed before they move. A task holds about ``most`` sums, then hands them on."""
    dims, cuts = _parts(tx)
    if not dims and not cuts:
        one = tx.select("w", F.explode("tokens").alias("t")).select("w", "t.*")
        return one.groupBy(*FIELDS).agg(F.sum("w").alias("support"))

    def run(batches):
        counts = _Counts(dims, cuts)
        for b in batches:
            counts.add(b)
            if counts.size() > most:
                yield counts.batch()
                counts.clear()
        yield counts.batch()

    part = tx.drop("tid", "tokens").mapInArrow(run, "kind string, owner string, depth int, code string, dur int, n long")
    return part.groupBy(*FIELDS).agg(F.sum("n").alias("support"))


@dataclass
class Dictionary:
    """Frequent tokens by id: attributes before stages, coarse before fine. At most tokens-per-row / fraction of them, whatever N."""

    tokens: list[dict]
    spec: PathSpec

    @property
    def size(self) -> int:
        return len(self.tokens)

    def show(self, i: int) -> str:
        t = self.tokens[i]
        if t["kind"] == "A":
            return f"{t['owner']}={t['code']}"
        return f"{t['owner']}:{t['code']}:{'*' if t['dur'] is None else t['dur']}"

    def table(self, spark) -> DataFrame:
        rows = [(i, t["kind"], t["owner"], t["depth"], t["code"], t["dur"], t["support"], self.show(i)) for i, t in enumerate(self.tokens)]
        return spark.createDataFrame(rows, "id int, kind string, owner string, depth int, code string, dur int, support long, name string")


def dictionary(tx: DataFrame, spec: PathSpec, delta: int) -> Dictionary:
    key = F.xxhash64(*[F.col(c) for c in FIELDS])
    rows = [r.asDict() for r in count_tokens(tx).where(F.col("support") >= delta).withColumn("key", key).collect()]
    owner = {d.name: i for i, d in enumerate(spec.dims)} | {c.name: len(spec.dims) + len(spec.cuts) - i for i, c in enumerate(spec.cuts)}
    rows.sort(key=lambda t: (t["kind"], owner[t["owner"]], t["depth"], t["code"], -(10**9) if t["dur"] is None else t["dur"]))
    if len({t["key"] for t in rows}) != len(rows):
        raise RuntimeError("two frequent tokens share a hash")
    return Dictionary(rows, spec)


def reindex(tx: DataFrame, known: Dictionary, pack: bool = True, by: str = "w") -> DataFrame:
    """w, ids (sorted array<int>) of frequent tokens only; equal rows become one. The dictionary is what is sent to executors.

    ``by``: the column to carry in place of w, whatever its type; such rows are not packed.
    """
    dims, cuts = _parts(tx)
    stages = [t for t in known.tokens if t["kind"] == "S"]
    # a place that is null or holds the separator cannot be told from a code; tokens are then made row by row
    if (dims or cuts) and all(t["code"].count(SEP) + 1 == t["depth"] for t in stages):
        out = _numbered(tx, known, dims, cuts, by)
    else:
        out = _hashed(tx, known, by)
    if pack and by == "w":
        out = dealt_out(out.groupBy("ids").agg(F.sum("w").alias("w")).select("w", "ids"))
    return materialise(out, "transactions")


def _listed(row: np.ndarray, ids: np.ndarray, n: int) -> pa.Array:
    """``ids`` of rows 0 to n - 1 as sorted lists."""
    order = np.lexsort((ids, row))
    cut = np.concatenate([[0], np.cumsum(np.bincount(row, minlength=n))]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(cut), pa.array(ids[order].astype(np.int32)))


def _numbered(tx: DataFrame, known: Dictionary, dims, cuts, by: str) -> DataFrame:
    """Ids from the parts of ``tx``: a code is looked up whole, a path is followed down the prefix tree of frequent stages."""
    codes, trees = [], {}
    for owner, depth, columns in dims:
        mine = {t["code"]: i for i, t in enumerate(known.tokens) if t["kind"] == "A" and t["owner"] == owner and t["depth"] == depth}
        if mine:
            codes.append((columns, list(mine), np.array(list(mine.values()), np.int32)))
    for cut in cuts:
        mine = [(i, t) for i, t in enumerate(known.tokens) if t["kind"] == "S" and t["owner"] == cut]
        # the beginnings of a frequent code are frequent with dwell *
        node = {c: i + 1 for i, c in enumerate(dict.fromkeys(t["code"] for _, t in mine))}
        locs = {x: i for i, x in enumerate(dict.fromkeys(c.rpartition(SEP)[2] for c in node))}
        up = lambda c, node=node: node[c.rpartition(SEP)[0]] if SEP in c else 0
        edges = sorted((up(c) * len(locs) + locs[c.rpartition(SEP)[2]], i) for c, i in node.items())
        ids = sorted((node[t["code"]] * (2 * STAR) + (STAR if t["dur"] is None else t["dur"] + (1 << 31)), i) for i, t in mine)
        trees[cut] = list(locs), np.array(edges, np.int64).reshape(-1, 2), np.array(ids, np.int64).reshape(-1, 2)
    sent = tx.sparkSession.sparkContext.broadcast((codes, trees))

    def find(table: np.ndarray, keys: np.ndarray) -> np.ndarray:
        if not len(table):
            return np.full(len(keys), -1)
        at = np.minimum(np.searchsorted(table[:, 0], keys), len(table) - 1)
        return np.where(table[at, 0] == keys, table[at, 1], -1)

    def run(batches):
        codes, trees = sent.value
        for b in batches:
            rows, ids = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            for columns, names, number in codes:
                at = np.asarray(pc.fill_null(pc.index_in(_codes(b, columns), value_set=pa.array(names)), -1))
                hit = np.flatnonzero(at >= 0)
                rows.append(hit)
                ids.append(number[at[hit]])
            for cut, (locs, edges, numbers) in trees.items():
                n, first, loc, slot = _stages(b.column(f"S:{cut}"))
                place = np.asarray(pc.fill_null(pc.index_in(loc, value_set=pa.array(locs, pa.string())), -1))
                if loc.null_count and "" in locs:
                    # array_join of a single null is the empty code
                    lone = first[n > 0]
                    place = place.copy()
                    place[lone[np.asarray(loc.is_null())[lone]]] = locs.index("")
                row, at, pos = np.flatnonzero(n > 0), np.zeros(len(n), np.int64), 0
                while len(row):
                    here = first[row] + pos
                    at[row] = np.where(place[here] >= 0, find(edges, at[row] * len(locs) + place[here]), -1)
                    alive = at[row] >= 0
                    row, here = row[alive], here[alive]
                    for key in (np.full(len(row), STAR), slot[here]):
                        got = find(numbers, at[row] * (2 * STAR) + key)
                        hit = got >= 0
                        rows.append(row[hit])
                        ids.append(got[hit])
                    pos += 1
                    row = row[n[row] > pos]
            row, got = np.concatenate(rows), np.concatenate(ids)
            # a stage without a dwell is its own stage with dwell *
            once = np.unique(row * known_size + got) if known_size else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([b.column(by), _listed(once // max(1, known_size), once % max(1, known_size), b.num_rows)], [by, "ids"])

    known_size = known.size
    return tx.select(by, *[c for c in tx.columns if c[:2] in ("A:", "S:")]).mapInArrow(run, f"{by} {tx.schema[by].dataType.simpleString()}, ids array<int>")


def _hashed(tx: DataFrame, known: Dictionary, by: str) -> DataFrame:
    """Ids by the hashes of all tokens of a row."""
    keys = np.array([t["key"] for t in known.tokens], np.int64)
    order = np.argsort(keys)
    sent = tx.sparkSession.sparkContext.broadcast((keys[order], order.astype(np.int32)))

    def run(batches):
        ordered, ids = sent.value
        for b in batches:
            column = b.column("keys")
            n = np.asarray(column.value_lengths())
            flat = np.asarray(column.flatten())
            row = np.repeat(np.arange(len(n)), n)
            if not len(ordered):
                hit = np.zeros(len(flat), bool)
                at = np.zeros(len(flat), np.int64)
            else:
                at = np.minimum(np.searchsorted(ordered, flat), len(ordered) - 1)
                hit = ordered[at] == flat
            got, row = ids[at[hit]], row[hit]
            yield pa.RecordBatch.from_arrays([b.column(by), _listed(row, got, len(n))], [by, "ids"])

    hashed = F.transform("tokens", lambda t: F.xxhash64(*[t[c] for c in FIELDS]))
    return tx.select(by, hashed.alias("keys")).mapInArrow(run, f"{by} {tx.schema[by].dataType.simpleString()}, ids array<int>")


def dealt_out(tx: DataFrame) -> DataFrame:
    """In a part for each core: packed rows are small and would be written as one, but each is met by every candidate.

    Rows that end in the same stages are neighbours, so that a slice of rows has few of all tokens.
    """
    return tx.repartition(tx.sparkSession.sparkContext.defaultParallelism).sortWithinPartitions(F.reverse("ids"))
