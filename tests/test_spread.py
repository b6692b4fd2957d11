"""Cells by number: similarities without joins of trees equal those by join, and multiplied rows are not dealt again."""

import math
from collections import Counter

import pytest

from pathcube.operators import cube as C
from pathcube.operators import tree as T
from pathcube.sources import bases as B


@pytest.fixture(scope="module")
def demo(spark):
    base = B.demo(spark, 1)
    spread = C.frequent_spread(base, 2)
    pairs = C.parent_pairs(base, spread.named.select(*C.CELL))
    return base, spread, pairs, spread.upward(pairs)


def phis(df):
    return {(r.level, r.cell, r.parent_level, r.parent): r.phi for r in df.collect()}


def test_spread_similarities_equal_joined_ones(demo):
    base, spread, pairs, upward = demo
    levels = [(c.name, k) for c in base.spec.cuts for k in (1, 0)]
    cube = C.materialize(base, 2)
    for at, part in spread.parts(levels):
        fc = cube.where(f"path_level = '{at}'").drop("path_level")
        for joined, spreaded in ((C.phi_kl, C.spread_kl), (C.phi_js, C.spread_js)):
            want, got = phis(joined(fc, pairs)), phis(spread.names(spreaded(part, upward)))
            assert got.keys() == want.keys() and got
            assert all(abs(got[k] - want[k]) < 1e-9 for k in want)


def test_spread_tv_by_hand(demo):
    base, spread, pairs, upward = demo
    rows = T.rolled(base.paths, base.spec, base.spec.cut("top")).collect()
    cell = lambda r, level: "|".join("*" if not k else r[d.column(k)] for d, k in zip(base.spec.dims, level, strict=True))
    of = {}
    for level in base.spec.item_levels:
        for r in rows:
            of.setdefault((C.level_name(level), cell(r, level)), Counter())[str(r.path)] += 1
    got = phis(spread.names(C.spread_tv(spread, "top", upward)))
    assert len(got) == pairs.count()
    for (level, name, up, parent), phi in got.items():
        a, b = of[level, name], of[up, parent]
        far = sum(abs(a[x] / a.total() - b[x] / b.total()) for x in a.keys() | b.keys()) / 2
        assert math.isclose(phi, 1 - far, abs_tol=1e-9)


def test_multiplied_rows_are_not_dealt_again(demo):
    """Above the rows multiplied by cells the plan of a part has no exchange but broadcasts."""
    _, spread, _, _ = demo
    for _, part in spread.parts([("top", 1), ("top", 0)]):
        above = part._jdf.queryExecution().executedPlan().toString().split("Generate explode(ats")[0]
        assert "Exchange hashpartitioning" not in above


def test_whole_size_is_the_sql_one(spark):
    import duckdb

    from pathcube.plans import methods

    sf, con = "/root/testdata/sf0.001", duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "orders", "lineitem"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = sorted(con.sql(methods.SQL["whole_cube_size"]).fetchall())
    assert sorted(tuple(r) for r in methods.whole_cube_size(spark, sf).select("path_level", "n_cells", "n_nodes", "n_rows").collect()) == want
    want = {tuple(r[:5]): r[5] for r in con.sql(methods.SQL["whole_similarity_kl"]).fetchall()}
    got = {(r.path_level, r.level, r.cell, r.parent_level, r.parent): r.phi for r in methods.QUERIES["whole_similarity_kl"](spark, sf).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 2e-6 for k in want)


def test_readings_are_dealt_by_tag_once(spark):
    paths = B.shipments(spark, "/root/testdata/sf0.001").paths
    plan = paths._jdf.queryExecution().executedPlan().toString()
    assert plan.count("hashpartitioning(epc#") == 1 and "hashpartitioning(epc#" in plan and ", loc#" not in "".join(x for x in plan.splitlines() if "Exchange" in x)


def test_exceptions_of_cells_only_where_nodes_are_frequent(demo, monkeypatch):
    from pyspark.sql import functions as F

    from pathcube.operators import exceptions as X

    base, _, _, _ = demo
    paths = T.rolled(base.paths, base.spec, base.spec.cut("top"))
    cells = C.iceberg_cells(base, 2).select(*C.CELL)
    want = X.find_exceptions(C.with_cells(paths, base.spec, base.spec.item_levels, "w", "path").join(cells, C.CELL, "left_semi"), "0.1", 2, *C.CELL)
    seen = []
    monkeypatch.setattr(C, "exceptions_of", lambda rows, *a, **k: seen.append(rows) or X.exceptions_of(rows, *a, **k))
    got = C.cube_exceptions(base, 2, "0.1", "top", base.spec.item_levels, max_cond=None)
    cols = [*C.CELL, "kind", "node", X.show_condition(F.col("cond")).alias("cond"), "outcome", "cond_n", "out_n", "base_n", "node_n", "dev"]
    rows = lambda df: sorted((tuple(r) for r in df.select(*cols).collect()), key=repr)
    assert rows(got) == rows(want) and rows(got)
    assert seen and seen[0].groupBy("at", "node").agg(F.sum("w").alias("n")).where("n < 2").count() == 0


def test_numbered_similarities_equal_joined_ones(demo, monkeypatch):
    """Branch by branch, with branches of several depths, each measure is the one by joins of trees."""
    from pathcube.operators import facing as N

    base, spread, pairs, upward = demo
    cube = C.materialize(base, 2)
    for branches, slab, cut, keeps in ((1, 1 << 21, "top", 1), (64, 3, "top", 0)):
        monkeypatch.setattr(N, "BRANCHES", branches)
        monkeypatch.setattr(N, "SLAB", slab)
        fc = cube.where(f"path_level = '{cut}/{keeps}'").drop("path_level").cache()
        for joined, numbered in ((C.phi_kl, N.facing_kl), (C.phi_js, N.facing_js), (C.phi_coemission, N.facing_coemission)):
            want, got = phis(joined(fc, pairs)), phis(spread.names(numbered(spread, upward, cut, keeps)))
            assert got.keys() == want.keys() and got
            assert all(abs(got[k] - want[k]) < 1e-9 for k in want)


def test_whole_similarities_shuffle_no_row_per_cell(spark, monkeypatch):
    """Neither joins of trees nor rows multiplied by cells: the whole lattice's measures build no cube."""
    from pathcube.plans import methods

    def never(*_, **__):
        raise AssertionError("rows multiplied by cells in Spark")

    for name in ("materialize", "phi_coemission", "outcome_counts", "_beside"):
        monkeypatch.setattr(C, name, never)
    monkeypatch.setattr(C.Spread, "multiplied", never)
    got = methods.QUERIES["whole_similarity_cos"](spark, "/root/testdata/sf0.001")
    assert got.count() and got.where("phi < 0 or phi > 1.000001").count() == 0
