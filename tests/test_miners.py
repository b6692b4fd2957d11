"""Every way of mining gives the same patterns; rules, pre-counts and exceptions agree with their plain definitions."""

from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathcube.operators import cube as C
from pathcube.operators import exceptions as X
from pathcube.operators import miner as M
from pathcube.operators import tokens as K
from pathcube.operators import tree as T
from pathcube.sources import bases as B
from pathcube.sources import synth as S
from pathcube.sources.store import materialise
from pathcube.spec import PathBase


@pytest.fixture(scope="module")
def dense(spark):
    base = S.synth(spark, S.SynthSpec(n=900, d=2, n_seq=6, fanout=(2, 2, 3)))
    return PathBase(materialise(base.paths, "dense"), base.spec)


def test_pair_rules_equal_their_definitions(dense):
    known = K.dictionary(K.transactions(dense), dense.spec, 25)
    rules = M.Rules(known)
    for mixing in ("all", "cut", "none"):
        got = rules.matrices(mixing)
        for i, j in combinations(range(known.size), 2):
            x, y = known.tokens[i], known.tokens[j]
            over = rules.above(x, y) or rules.above(y, x)
            linked = rules.linkable(x, y)
            assert got["ancestor"][i, j] == over
            assert got["unlinkable"][i, j] == (not over and not linked)
            assert got["same_attr"][i, j] == (not over and linked and x["kind"] == y["kind"] == "A" and x["owner"] == y["owner"])
            both = x["kind"] == y["kind"] == "S"
            apart = x["owner"] != y["owner"] or mixing == "none" and (x["dur"] is None) != (y["dur"] is None)
            assert got["mixing"][i, j] == (both and mixing != "all" and apart)


def test_counting_on_bits_with_weights():
    import pyarrow as pa

    rng = np.random.default_rng(3)
    rows = [sorted(rng.choice(12, rng.integers(0, 9), replace=False).tolist()) for _ in range(200)]
    w = rng.integers(1, 20, 200)
    bits, planes = M._bits(pa.array(rows, pa.list_(pa.int32())), w, 12)
    for k in (1, 2, 3, 4):
        cands = np.array(list(combinations(range(12), k)), np.int32)
        totals = np.zeros(len(cands), np.int64)
        M._tally(bits, planes, cands, totals, step=8)
        want = [sum(int(x) for r, x in zip(rows, w, strict=True) if set(c) <= set(r)) for c in cands.tolist()]
        assert totals.tolist() == want


def test_cell_by_cell_ways_equal_the_joint_miner(dense):
    joint = M.cell_of(M.mine_joint(dense, 60))
    found = M.percell_vector(dense, 60)
    assert M.named_vector(found) == joint
    assert M.mine_percell(dense, 60) == joint
    assert M.mine_percell(dense, 60, "buc") == joint
    assert found[5] == "ran" and found[4][0]["rechecked"] > 0
    assert M.percell_vector(dense, 60, max_candidates=5)[5] == "infeasible"


def test_precounts_of_any_length_lose_nothing(dense):
    P = M.Prune
    plain = M.mine_joint(dense, 40, P.ALL & ~P.PRECOUNT)
    early = M.mine_joint(dense, 40, P.ALL)
    assert plain.named() == early.named()
    cut = {m["k"]: m.get("pruned_precount", 0) for m in early.metrics}
    assert cut[2] > 0
    only = M.mine_joint(dense, 40, P.APEX | P.PRECOUNT, "cut")
    none = M.mine_joint(dense, 40, P.APEX, "cut")
    assert only.named() == none.named()
    assert sum(m["counted"] for m in only.metrics) < sum(m["counted"] for m in none.metrics)
    # one scan for single tokens, one for coarse pairs, one a round
    assert early.metrics[-1]["scans"] <= early.metrics[-1]["k"] + 1


def test_frequent_cells_equal_the_iceberg(dense):
    grown = C.frequent_cells(dense.paths, dense.spec, 40, "w").groupBy(*C.CELL).agg(F.sum("w").alias("n"))
    want = C.iceberg_cells(dense, 40)
    assert {tuple(r) for r in grown.collect()} == {(r.level, r.cell, r.n) for r in want.collect()}


@pytest.mark.parametrize("cut", ["place", "group"])
def test_exceptions_read_off_patterns(spark, dense, cut):
    """Conditions of every size, in every frequent cell, without growing or counting one again."""
    paths = T.rolled(dense.paths, dense.spec, dense.spec.cut(cut))
    mined = M.mine_joint(dense, 40)
    name = ["kind", "node", "cond", "outcome", "cond_n", "out_n", "base_n", "node_n"]
    show = lambda df, *keys: {tuple(r) for r in df.select(*keys, *[X.show_condition(F.col("cond")).alias("cond") if c == "cond" else c for c in name]).collect()}
    whole = show(X.find_exceptions(paths, "0.05", 40))
    assert whole and whole == show(X.exceptions_from_patterns(paths, M.pattern_conditions(mined, spark, cut), "0.05"))
    cells = C.iceberg_cells(dense, 40).select(*C.CELL)
    rows = C.with_cells(paths, dense.spec, dense.spec.item_levels, "w", "path").join(cells, C.CELL, "left_semi")
    grown = show(C.cube_exceptions(dense, 40, "0.05", cut, dense.spec.item_levels, max_cond=None), *C.CELL)
    assert grown == show(X.exceptions_from_patterns(rows, M.pattern_conditions(mined, spark, cut, cells=True), "0.05", *C.CELL), *C.CELL)


def test_typical_times_of_the_demo(spark):
    b = B.demo(spark, 1)
    rows = T.typical_times(T.rolled(b.paths, b.spec, b.spec.cuts[0]), 1).orderBy("pos").collect()
    assert [r.loc for r in rows] == list("fdtsc") and rows[0].n == 3 and rows[0].p == 3 / 8
    assert [round(r.mean_dwell, 6) for r in rows] == [25 / 3, 5 / 3, 4 / 3, 20 / 3, 0] or abs(sum(r.mean_dwell for r in rows) - rows[0].lead) < 1e-9


def test_frequent_conditions_have_no_longest(spark):
    n = 40
    rows = [(i, 1, [(f"p{k}", 1) for k in range(n)]) for i in range(3)]
    paths = spark.createDataFrame(rows, "tid long, w long, path array<struct<loc:string,dur:int>>")
    got = X.frequent_conditions(paths, 3, max_cond=1)
    assert got.agg(F.max(F.get("cond", F.lit(0))["pos"])).first()[0] == n


def test_dot_of_the_demo(spark):
    b = B.demo(spark, 1)
    text = T.to_dot(T.flow_counts(T.rolled(b.paths, b.spec, b.spec.cuts[0])))
    assert text.startswith("digraph tree {") and '"f" -> "f>d";' in text and '"f" [label="f 8"];' in text


def test_tokens_are_counted_from_their_parts(spark):
    """Odd rows too: an empty path keeps its attributes, null dwells, negative ones, and places that are null or hold the separator."""
    from pathcube.spec import Cut, Dim, PathSpec

    odd = spark.sql(
        """SELECT tid, 1L AS w, 'x' AS a_1, CAST(NULL AS string) AS a_2, array(named_struct('loc', if(tid % 3 = 0, NULL, 'p'), 'dur', CAST(tid % 2 AS int)),
        named_struct('loc', if(tid % 4 = 0, NULL, if(tid % 5 = 0, '', 'q')), 'dur', CAST(NULL AS int)), named_struct('loc', 'r>s', 'dur', CAST(-tid % 3 AS int))) AS path
        FROM (SELECT id AS tid FROM range(30)) UNION ALL SELECT 99L, 2L, 'x', 'y', CAST(array() AS array<struct<loc:string,dur:int>>)"""
    )
    base = PathBase(odd, PathSpec("odd", (Dim("a", 2),), (Cut("leaf"),)))
    tx = K.transactions(base)
    plain = tx.select("tid", "w", "tokens")
    rows = lambda df: sorted(map(tuple, df.collect()), key=repr)
    assert "explode" not in K.count_tokens(tx)._jdf.queryExecution().executedPlan().toString()
    assert rows(K.count_tokens(tx)) == rows(K.count_tokens(tx, most=10)) == rows(K.count_tokens(plain))
    assert ("A", "a", 2, "x/y", None, 2) in rows(K.count_tokens(tx))
    for delta in (2, 8, 25):
        known = K.dictionary(tx, base.spec, delta)
        ids = lambda df, known=known: sorted((r["tid"], *r["ids"]) for r in K.reindex(df, known, by="tid").collect())
        assert ids(tx) == ids(plain)


def test_slices_without_a_token_are_not_counted():
    """Rows of a slice in which no candidate can occur are not intersected, and the totals are those of plain counting."""
    rng = np.random.default_rng(5)
    held = rng.random((12, 640)) < 0.5
    held[:6, 320:], held[6:, :320] = False, False
    bits = np.packbits(held, axis=1).view(np.uint64)
    planes = np.packbits(rng.random((2, 640)) < 0.2, axis=1).view(np.uint64)
    w = 1 + sum(np.unpackbits(p.view(np.uint8)).astype(int) << k for k, p in enumerate(planes))
    cands = np.array(list(combinations(range(12), 4)), np.int32)
    totals = np.zeros(len(cands), np.int64)
    M._tally(bits, planes, M._grouped(cands), totals, step=64)
    assert totals.tolist() == [int(w[held[c].all(0)].sum()) for c in cands]
    level = np.array([c for c in combinations(range(9), 3) if sum(c) % 2], np.int32)
    joined, left, right = M.join_prefix(level)
    want = [(i, j) for i, j in combinations(range(len(level)), 2) if (level[i, :-1] == level[j, :-1]).all()]
    assert list(zip(left.tolist(), right.tolist(), strict=True)) == want and joined.tolist() == [[*level[i], level[j][-1]] for i, j in want]


def test_cells_are_counted_without_multiplying_rows(spark, dense):
    """The same cells from packed transactions, and nothing written per row and cell."""
    from pathcube.sources import store

    flat = K.by_depth(dense)
    raw = K.transactions(flat)
    known = K.dictionary(raw, flat.spec, 40)
    tx = K.reindex(raw, known)
    before = len(store._made)
    cells = C.frequent_cells(dense.paths, dense.spec, 40, held=(tx, known))
    assert len(store._made) == before
    assert {(r.level, r.cell) for r in cells.collect()} == {(r.level, r.cell) for r in C.iceberg_cells(dense, 40).collect()}
