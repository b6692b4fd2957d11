"""Similarity by a caller's distance and with exceptions, planted truth, miners over paths whose ids are texts."""

import math
from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from pathcube.operators import cube as C
from pathcube.operators import miner as M
from pathcube.plans import workloads
from pathcube.sources import bases as B
from pathcube.sources import synth as S
from pathcube.sources.store import materialise
from pathcube.spec import PathBase

LEVELS = [(0, 0), (1, 0), (0, 1), (1, 1)]


@pytest.fixture(scope="module")
def small(spark):
    base = S.synth(spark, S.SynthSpec(n=1500, d=2, n_seq=6))
    base = PathBase(materialise(base.paths, "small"), base.spec)
    fc = materialise(C.materialize(base, 60, LEVELS, [("group", 1)]), "cube").drop("path_level")
    pairs = materialise(C.parent_pairs(base, fc.select(*C.CELL).distinct(), LEVELS), "pairs")
    return base, fc, pairs


def test_a_callers_distance_meets_all_outcomes_of_the_parent(small):
    _, fc, pairs = small
    counts = defaultdict(lambda: defaultdict(int))
    for r in C.outcome_counts(fc).collect():
        counts[r.level, r.cell][r.node, r.kind, r.outcome] += r.n
    got = {tuple(r)[:4]: r.phi for r in C.phi_by(fc, pairs, lambda p, q: F.abs(p - q) / 2).collect()}
    assert len(got) == pairs.count() > 10
    for (level, cell, up_level, up), phi in got.items():
        own, other = counts[level, cell], counts[up_level, up]
        total = lambda c, node, kind: sum(n for (a, b, _), n in c.items() if (a, b) == (node, kind))
        far = reach = 0.0
        for node, kind in {k[:2] for k in own}:
            mine, theirs = total(own, node, kind), total(other, node, kind)
            seen = {k[2] for k in other if k[:2] == (node, kind)}
            far += mine * sum(abs(own.get((node, kind, o), 0) / mine - other[node, kind, o] / theirs) for o in seen) / 2
            reach += mine
        assert math.isclose(phi, 1 - far / reach, abs_tol=1e-9)


def test_exceptions_are_a_part_of_similarity(spark, small):
    _, fc, pairs = small
    phi = C.phi_kl(fc, pairs)
    none = spark.createDataFrame([], "level string, cell string, kind string, node string, cond array<struct<pos:int,dur:int>>, outcome string, dev double")
    before = {tuple(r)[:4]: r.phi for r in phi.collect()}
    alone = {tuple(r)[:4]: r.phi for r in C.with_exceptions(phi, none, 0.25).collect()}
    assert alone.keys() == before.keys() and all(math.isclose(alone[k], 0.75 * before[k] + 0.25, abs_tol=1e-12) for k in before)
    (level, cell, up_level, up), was = next(iter(sorted(before.items())))
    rows = [(level, cell, "dwell", "x", [(1, 1)], "2", 0.4), (up_level, up, "dwell", "x", [(1, 1)], "2", 0.1), (level, cell, "move", "x", [(1, 1)], "y", 0.2), (up_level, up, "move", "x", [(1, 1)], "y", -0.2)]
    after = {tuple(r)[:4]: r.phi for r in C.with_exceptions(phi, spark.createDataFrame(rows, none.schema), 0.25).collect()}
    assert math.isclose(after[level, cell, up_level, up], 0.75 * was + 0.25 * 0.1 / (0.6 + 0.3 - 0.1), abs_tol=1e-12)


def test_what_was_planted_is_found(spark):
    got = {r.kind: (r.planted, r.found, r.hits, r.precision, r.recall) for r in workloads.planted_scores(spark, None).collect()}
    assert got == {k: (1, 1, 1, 1.0, 1.0) for k in ("cell", "exception")}


def test_miners_take_text_ids(small):
    base = small[0]
    some = PathBase(base.paths.limit(300).withColumn("tid", F.concat(F.lit("order "), F.col("tid").cast("string"))), base.spec)
    some = PathBase(materialise(some.paths, "texts"), some.spec)
    plain = PathBase(some.paths.withColumn("tid", F.substring("tid", 7, 20).cast("long")), some.spec)
    sizes = lambda b: [(m["counted"], m["frequent"]) for m in M.percell_vector(b, 30)[4]]
    assert sizes(some) == sizes(plain) and len(sizes(some)) > 2


def test_slices_take_their_regions(spark):
    base = B.fulfilment(spark, "/root/testdata/sf0.001")
    n = [B.of_regions(base, list(workloads.REGIONS[:k])).paths.count() for k in (0, 1, 3, 5)]
    assert n[0] == 0 < n[1] < n[2] < n[3] == base.paths.count() == 3185


def test_sweeps_share_what_miners_have_in_common(spark, monkeypatch):
    """One making of the transactions for the joint and the unpruned miner, one base for settings of one size, the same rows."""
    from pathcube.plans import workloads as W

    base = W.synth_base(spark, n=400, d=2, n_seq=4)
    made, packed = [], W.reindex
    monkeypatch.setattr(W, "reindex", lambda *a: made.append(1) or packed(*a))
    held = W.shared(base)
    plain = lambda got: (got[0], [(m["k"], m["counted"], m["frequent"]) for m in got[2]])
    for algo in ("joint", "unpruned"):
        assert plain(W.run(held, 0.05, algo)) == plain(W.run(base, 0.05, algo))
    assert len(made) == 1
    tx = held.held(20)["tx"]
    assert len({f.rsplit("/", 1)[1] for f in tx.inputFiles()}) > 1
    bases = []
    monkeypatch.setattr(W, "scale_rows", lambda *_: 400)
    monkeypatch.setattr(W, "synth_base", lambda _, **spec: bases.append(spec))
    monkeypatch.setattr(W, "run", lambda *_: ("ran", 0.0, [{"k": 1}]))
    W.QUERIES["w2_support"](spark, "")
    assert bases == [{"n": 400}]
