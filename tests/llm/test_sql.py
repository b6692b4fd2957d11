"""The SQL of substring removal and near-duplicates on the odd fixture, and the ordinal fit against plain arithmetic."""

import math
import random

import duckdb
import numpy as np
import pyarrow as pa
import pytest

from pathcube.llm import neardup, ordinal, substrings
from tests.llm.test_text import DOCS, corpus


@pytest.fixture(scope="module")
def odd():
    """The fixture without its repeated rows: one row per id, as the SQL has it."""
    return corpus(seed=5)[:-2]


@pytest.mark.parametrize("report,sql", [(substrings.substring_report, substrings.SUBSTRING_SQL), (neardup.neardup_report, neardup.NEARDUP_SQL)])
def test_sql_gives_the_operators_rows(spark, odd, report, sql):
    con = duckdb.connect()
    con.register("documents", pa.table({"doc_id": pa.array([r[0] for r in odd], pa.int64()), "text": pa.array([r[1] for r in odd], pa.string())}))
    cursor = con.execute(sql)
    names = [c[0] for c in cursor.description]
    want = {tuple(r) for r in cursor.fetchall()}
    got = report(spark.createDataFrame(odd, DOCS).repartition(3))
    assert sorted(got.columns) == sorted(names)
    assert {tuple(r) for r in got.select(*names).collect()} == want and len(want) == len(odd)


def loss(rows, grade, weights, thresholds):
    """Weighted mean log-loss of graded rows (lists of slots), by the definition."""
    share = [grade.count(g) / len(grade) for g in range(3)]
    cost = [1 / math.sqrt(max(share[g], 1e-3)) for g in grade]
    at_most = lambda t, z: 1 / (1 + math.exp(-(t - z)))
    total = 0.0
    for slots, g, c in zip(rows, grade, cost, strict=True):
        z = sum(weights.get(s, 0.0) for s in slots)
        ends = [0.0, *(at_most(t, z) for t in thresholds), 1.0]
        total -= c * math.log(ends[g + 1] - ends[g])
    return total / sum(cost)


def test_ordinal_fit_minimises_the_loss():
    rng = random.Random(2)
    rows = [sorted(rng.sample(range(6), rng.randint(1, 4))) for _ in range(300)]
    pull = [-1.5, -0.7, 0.0, 0.4, 0.9, 1.6]
    grade = [min(2, max(0, round(1 + sum(pull[s] for s in r) / 2 + rng.gauss(0, 0.8)))) for r in rows]
    offs = np.concatenate([[0], np.cumsum([len(r) for r in rows])])
    model = ordinal.CumulativeLink.fit(np.array([s for r in rows for s in r], np.int32), offs, grade, bits=4, steps=4000, rate=0.02, lasso=0.0)
    weights = {s: float(model.weights[s]) for s in range(6)}
    thresholds = model.thresholds.tolist()
    best = loss(rows, grade, weights, thresholds)
    assert thresholds[0] < thresholds[1]
    for name, step in [(n, x) for n in [*range(6), "t0", "t1"] for x in (-0.05, 0.05)]:
        w, t = dict(weights), list(thresholds)
        if isinstance(name, int):
            w[name] += step
        else:
            t[int(name[1])] += step
        assert loss(rows, grade, w, t) > best - 1e-5
    z = model.score(np.array(rows[0], np.int32), np.array([0, len(rows[0])]))
    assert abs(z[0] - sum(weights[s] for s in rows[0])) < 1e-5
    expected, tail = model.grade(z)
    above = [1 - 1 / (1 + math.exp(-(t - z[0]))) for t in thresholds]
    assert abs(expected[0] - sum(above)) < 1e-9 and abs(tail[0] - above[1]) < 1e-9


def test_features_of_a_batch_are_those_of_each_text(odd):
    texts = [r[1] for r in odd]
    slots, offs = ordinal.features(pa.array(texts, pa.string()))
    for i in range(0, len(texts), 7):
        alone, ends = ordinal.features(pa.array([texts[i]], pa.string()))
        assert ends.tolist() == [0, len(alone)]
        assert sorted(slots[offs[i] : offs[i + 1]].tolist()) == sorted(alone.tolist())
