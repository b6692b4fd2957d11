"""Worked values of the running example. Counts that a printed table gives otherwise are recounted (see FIXTURES.md)."""

from itertools import combinations

import pytest
from pyspark.sql import functions as F

from pathcube.functions.paths import SEP, show
from pathcube.operators import algebra as A
from pathcube.operators import cube as C
from pathcube.operators import exceptions as X
from pathcube.operators import miner as M
from pathcube.operators import tokens as K
from pathcube.operators import tree as T
from pathcube.sources import bases as B
from pathcube.spec import Cut, PathBase


@pytest.fixture(scope="module")
def demo(spark):
    return B.demo(spark, 1)


@pytest.fixture(scope="module")
def leaf(demo):
    return T.rolled(demo.paths, demo.spec, demo.spec.cuts[0]).cache()


def counts(fc):
    return {r.node.replace(SEP, ""): (r.n, r.n_stop) for r in T.nodes(fc).collect()}


def test_tree_of_all_rows(leaf):
    fc = T.flow_counts(leaf)
    assert counts(fc) == {"f": (8, 0), "fd": (5, 0), "fdt": (5, 0), "fdts": (5, 1), "fdtsc": (3, 3), "fdtsd": (1, 1), "ft": (3, 0), "fts": (2, 0), "ftsc": (2, 2), "ftw": (1, 1)}
    d = {(r.node.replace(SEP, ""), r.dur): r.n for r in T.durations(fc).collect()}
    assert (d["f", 10], d["f", 5], d["fd", 2], d["fd", 1], d["fdt", 3]) == (5, 3, 4, 1, 1)
    p = {(r.node, r.nxt): r.p for r in T.shares(T.transitions(fc)).collect()}
    assert p["f>t", "w"] == pytest.approx(1 / 3)
    for shares in (T.shares(T.durations(fc)), T.shares(T.transitions(fc))):
        assert all(abs(r.s - 1) < 1e-9 for r in shares.groupBy("node").agg(F.sum("p").alias("s")).collect())


def test_rolling_up_places_sums_dwells(demo):
    rolled = {r.tid: r.s for r in T.rolled(demo.paths, demo.spec, demo.spec.cuts[1]).select("tid", show(F.col("path")).alias("s")).collect()}
    assert rolled[8] == "F:5>T:5>S:10>T:5"
    assert rolled[5] == "F:10>T:2>S:6"
    assert rolled[6] == "F:10>T:6"
    fc = T.flow_counts(T.rolled(demo.paths, demo.spec, demo.spec.cuts[1]))
    assert counts(fc) == {"F": (8, 0), "FT": (8, 1), "FTS": (7, 6), "FTST": (1, 1)}
    nodes, _ = A.rollup_places(T.flow_counts(T.rolled(demo.paths, demo.spec, demo.spec.cuts[0])), demo.spec.cuts[1])
    assert {r.node.replace(SEP, ""): (r.n, r.n_stop) for r in nodes.collect()} == counts(fc)


@pytest.mark.parametrize(
    ("delta", "eps", "strict", "inclusive"), [(2, "0.10", 61, 76), (2, "0.15", 51, 53), (2, "0.20", 26, 47), (3, "0.10", 22, 25), (3, "0.20", 10, 12), (3, "0.25", 8, 8)]
)
def test_exceptions(leaf, delta, eps, strict, inclusive):
    assert X.find_exceptions(leaf, eps, delta).count() == strict
    assert X.find_exceptions(leaf, eps, delta, inclusive=True).count() == inclusive


def test_named_exceptions(leaf):
    show_cond = X.show_condition(F.col("cond"))
    a = X.find_exceptions(leaf, "0.15", 2).where((F.col("node") == "f>t") & (show_cond == "2=1") & (F.col("outcome") == "w")).first()
    assert (a.p, a.q) == (pytest.approx(1 / 3), 0.5)
    b = X.find_exceptions(leaf, "0.1", 3).where((F.col("node") == "f>d") & (show_cond == "1=5") & (F.col("outcome") == "2") & (F.col("kind") == "dwell")).first()
    assert (b.p, b.q) == (0.8, 1.0)
    assert X.find_exceptions(leaf, "1", 2).count() == 0
    assert X.find_exceptions(leaf, "0.15", 2, minimal=True).count() < 51


def test_exceptions_override_path_probability(leaf):
    fc = T.flow_counts(leaf)
    plain = {r.tid: r.p for r in T.path_probability(leaf, fc).collect()}
    rules = X.find_exceptions(leaf, "0.1", 2)
    better = {r.tid: r.p for r in T.path_probability(leaf, fc, rules).collect()}
    assert plain.keys() == better.keys() and sum(better.values()) > sum(plain.values())


def test_token_supports(spark):
    base = B.demo(spark)
    tx = K.transactions(base)
    rows = [{(t.owner, t.code, t.dur) for t in r.tokens} for r in tx.collect()]
    n = lambda *t: sum(all(x in r for x in t) for r in rows)
    tennis, shoes, nike = ("product", "shoes/tennis", None), ("product", "shoes", None), ("brand", "n-group/nike", None)
    f10, fany, fd2, fdany = ("leaf", "f", 10), ("leaf", "f", None), ("leaf", "f>d", 2), ("leaf", "f>d", None)
    assert (n(tennis), n(shoes), n(f10), n(fany), n(fd2)) == (4, 5, 5, 8, 4)
    assert (n(shoes, nike), n(nike, f10), n(("leaf", "f", 5), fd2), n(fany, fdany)) == (3, 5, 3, 5)


@pytest.mark.parametrize(("delta", "mixing", "want"), [(2, "cut", [34, 208, 524, 679, 516, 224, 44]), (3, "cut", [22, 96, 164, 141, 72, 24, 4])])
def test_joint_miner(spark, delta, mixing, want):
    base = B.demo(spark)
    for prune in (M.Prune.ALL, M.Prune.PAPER, M.Prune.APEX | M.Prune.ANCESTOR | M.Prune.UNLINKABLE):
        got = M.mine_joint(base, delta, prune, mixing)
        assert [m["frequent"] for m in got.metrics if m["frequent"]] == want


def test_both_ways_of_counting_agree(spark):
    base = B.demo(spark)
    assert M.mine_joint(base, 3, strategy="join").named() == M.mine_joint(base, 3).named()


def test_unpruned_minus_implied_is_joint(spark):
    base = B.demo(spark)
    for apex in (False, True):
        wide = M.mine_unpruned(base, 4, apex=apex)
        assert M.without_implied(wide) == M.mine_joint(base, 4, mixing="all").named()
    assert [m["frequent"] for m in M.mine_unpruned(base, 4).metrics if m["frequent"]] == [14, 67, 172, 279, 308, 238, 128, 46, 10, 1]
    assert M.mine_fpgrowth(base, 4) == M.mine_unpruned(base, 4).named()


def test_bruteforce_and_parts(spark):
    base = B.demo(spark)
    brute = M.mine_bruteforce(base, 3, longest=3)
    wide = {k: v for k, v in M.mine_unpruned(base, 3, max_k=3).named().items() if len(k) <= 3}
    assert brute == wide
    assert M.mine_partitioned(base, 3).named() == M.mine_joint(base, 3).named()


@pytest.mark.parametrize("cuber", ["buc", "levelwise", "sets"])
def test_cell_by_cell_equals_joint(spark, cuber):
    base = B.demo(spark)
    assert M.mine_percell(base, 3, cuber) == M.cell_of(M.mine_joint(base, 3))


def test_too_many_candidates_end_with_a_status(spark):
    assert M.mine_unpruned(B.demo(spark), 2, max_candidates=10).status == "infeasible"


def test_support_only_falls_as_patterns_grow(spark):
    named = M.mine_joint(B.demo(spark), 2).named()
    for p, n in named.items():
        for sub in combinations(p, len(p) - 1):
            assert not sub or named[sub] >= n


PHI = {
    ("*|nike", "*|*"): 0.498375, ("*|adidas", "*|*"): 0.024, ("outerwear|*", "*|*"): 0.234375, ("shoes|*", "*|*"): 0.563555, ("outerwear|nike", "*|nike"): 0.416667,
    ("outerwear|nike", "outerwear|*"): 1, ("shoes|nike", "*|nike"): 0.460504, ("shoes|nike", "shoes|*"): 0.282599, ("shoes|adidas", "*|adidas"): 1,
    ("shoes|adidas", "shoes|*"): 0.06144, ("jacket|*", "outerwear|*"): 0.628539, ("jacket|nike", "outerwear|nike"): 0.628539, ("jacket|nike", "jacket|*"): 1,
    ("tennis|*", "shoes|*"): 0.674944, ("tennis|nike", "shoes|nike"): 0.395062, ("tennis|nike", "tennis|*"): 0.153093, ("tennis|adidas", "shoes|adidas"): 1, ("tennis|adidas", "tennis|*"): 0.132583,
}


def test_similarity_and_redundancy(demo):
    fc = C.materialize(demo, 2, path_levels=[("leaf", 1)]).cache()
    cells = C.iceberg_cells(demo, 2)
    assert cells.count() == 13
    pairs = C.parent_pairs(demo, cells).cache()
    phi = C.phi_kl(fc, pairs).cache()
    got = {(r.cell, r.parent): r.phi for r in phi.collect()}
    assert got.keys() == PHI.keys() and all(got[k] == pytest.approx(v, abs=1e-6) for k, v in PHI.items())
    gone = {r.cell for r in C.redundant_cells(phi, 0.4).collect()}
    assert gone == {"*|nike", "shoes|*", "outerwear|nike", "jacket|*", "jacket|nike", "tennis|*"}
    assert C.redundant_cells(phi, 0.9).count() <= C.redundant_cells(phi, 0.4).count()
    kept = C.prune_redundant(fc, C.redundant_cells(phi, 0.4))
    assert kept.select("cell").distinct().count() == 7
    answer = {r.cell: r.from_cell for r in C.read_through(cells, C.redundant_cells(phi, 0.4), pairs, 4).collect()}
    assert answer["shoes|*"] == "*|*" and answer["tennis|nike"] == "tennis|nike" and not set(answer.values()) & gone
    for f in (C.phi_js, C.phi_coemission):
        assert all(0 <= r.phi <= 1 + 1e-9 for r in f(fc, pairs).collect())
    same = C.phi_coemission(fc, pairs).where("cell = 'tennis|adidas' and parent = 'shoes|adidas'").first()
    assert same.phi == pytest.approx(1)
    assert all(0 <= r.phi <= 1 + 1e-9 for r in C.phi_tv(demo, "leaf", pairs).collect())


def test_table2_and_iceberg(demo):
    cells = {r.cell: r.n for r in C.iceberg_cells(demo, 2).collect()}
    assert cells["outerwear|nike"] == 3 and cells["shoes|adidas"] == 2 and cells["shoes|nike"] == 3 and "shirt|*" not in cells
    assert "shoes|adidas" not in {r.cell for r in C.iceberg_cells(demo, 2, strict=True).collect()}
    for how in ("levelwise", "buc"):
        assert {r.cell: r.n for r in C.iceberg_cells(demo, 2, how).collect()} == cells
    assert {r.cell: r.n for r in C.star_cells(demo, 2).collect()} == cells


def test_odd_bases(spark, demo):
    empty = PathBase(demo.paths.limit(0), demo.spec)
    assert M.mine_joint(empty, 1).patterns == [] and C.iceberg_cells(empty, 1).count() == 0
    assert X.find_exceptions(empty.paths, "0.1", 1).count() == 0
    one = PathBase(demo.paths.where("tid = 1"), demo.spec)
    assert len(M.mine_joint(one, 2).patterns) == 0 and C.all_cells(one).agg(F.sum("n")).first()[0] == 6
    other = T.rolled(demo.paths, demo.spec, Cut("few", {"f": "F"}))
    assert {s.loc for r in other.select("path").collect() for s in r.path} == {"F", "*"}
    with pytest.raises(ValueError, match="antichain"):
        Cut("bad", {"a": "b", "b": "c"})
