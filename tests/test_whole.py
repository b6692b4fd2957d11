"""Queries take every row of their tables, and no prefix, sample or chosen subset of them."""

from datetime import datetime, timedelta

import duckdb
import pytest

from pathcube.operators import meet
from pathcube.plans import methods, surface, workloads

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "orders", "lineitem", "events"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


def test_table_function_reads_all_paths(spark, duck):
    want = duck.sql(f"{methods.SHIP_STAGES} SELECT tid, CAST(pos AS INTEGER), loc, dur FROM ship_top").fetchall()
    assert max(r[0] for r in want) >= 400
    assert rows(surface.udtf_path_stages(spark, SF)) == sorted(want, key=repr)


def test_entropy_of_every_node(spark, duck):
    counts = duck.sql(f"""{methods.SHIP_STAGES}, m AS (SELECT node, coalesce(next, '<stop>') AS nxt, count(*) AS n FROM ship_top GROUP BY ALL),
        s AS (SELECT *, n / sum(n) OVER (PARTITION BY node) AS p FROM m) SELECT node, -sum(p * ln(p)) FROM s GROUP BY node""").fetchall()
    want = dict(counts)
    assert any(n.count(">") > 1 for n in want)
    for f in (surface.node_entropy, surface.udaf_tree_entropy):
        got = {r.node: r.entropy for r in f(spark, SF).collect()}
        assert got.keys() == want.keys() and all(abs(got[n] - want[n]) < 2e-6 for n in want)


def test_short_stays_meet_too(spark, duck):
    want = duck.sql(f"""{surface.SES}, s AS (SELECT split_part(tid, '|', 1) AS usr, loc, t_in, t_out, n FROM ses_stay)
        SELECT a.usr, b.usr, a.loc, greatest(a.t_in, b.t_in), a.n = 1 OR b.n = 1 FROM s a JOIN s b
        ON a.loc = b.loc AND a.usr < b.usr AND a.t_in <= b.t_out AND b.t_in <= a.t_out""").fetchall()
    assert any(r[4] for r in want)
    assert rows(surface.join_interval_copresence(spark, SF)) == sorted((r[:4] for r in want), key=repr)


def test_stays_meet_where_the_later_one_starts(spark, duck):
    """Only stays that last are cut into hours: one-reading stays of one hour are not compared with each other."""
    plan = surface.join_interval_copresence(spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("explode(") == 1
    points = spark.sql("SELECT CAST(id AS STRING) AS usr, 'x' AS loc, t AS t_in, t AS t_out FROM (SELECT id, timestamp_ntz '2024-01-01 10:00:00' + make_dt_interval(0, 0, 0, id / 100) AS t FROM range(300000))")
    assert meet.started_within(points)[0].count() == 0 and meet.copresence(points).count() == 0


@pytest.mark.parametrize("zone", ["UTC", "America/New_York", "Australia/Lord_Howe"])
def test_overlaps_on_edges_are_found_once(spark, zone):
    """Ends on whole hours, equal starts, touching ends, nights, hours that a zone skips, times before 1970, one user's own stays."""
    minutes = [(0, 0), (0, 60), (0, 60), (60, 60), (59, 61), (30, 1500), (60, 120), (120, 120), (120, 180), (121, 122), (1440, 1500), (1500, 1500)]
    begins = [datetime(1969, 12, 31, 22), datetime(2024, 3, 10, 1), datetime(2024, 11, 3, 0), datetime(2024, 10, 6, 1)]
    at = [(str(7 * i % 11), loc, t + timedelta(minutes=m), t + timedelta(minutes=n)) for t in begins for loc in "xy" for i, (m, n) in enumerate(minutes)]
    want = sorted((a[0], b[0], a[1], max(a[2], b[2])) for a in at for b in at if a[1] == b[1] and a[0] < b[0] and a[2] <= b[3] and b[2] <= a[3])
    before = spark.conf.get("spark.sql.session.timeZone")
    spark.conf.set("spark.sql.session.timeZone", zone)
    try:
        stays = spark.createDataFrame(at, "usr string, loc string, t_in timestamp_ntz, t_out timestamp_ntz")
        assert len(want) > 200 and rows(meet.copresence(stays)) == sorted(want, key=repr)
    finally:
        spark.conf.set("spark.sql.session.timeZone", before)


def test_cube_over_the_whole_lattice(spark, duck):
    assert len({r.level for r in methods.C.all_cells(methods.B.shipments(spark, SF)).collect()}) == 36
    got = rows(methods.whole_cube_flow_counts(spark, SF).select("level", "cell", "node", "depth", "loc", "dur", "nxt", "n", "path_level"))
    assert got == sorted(duck.sql(methods.SQL["whole_cube_flow_counts"]).fetchall(), key=repr)
    assert {r[8] for r in got} == {"nation/1", "nation/0", "region/1", "region/0"} and len({r[0] for r in got}) > 4


def test_experiments_follow_the_table_with_all_miners(spark, monkeypatch):
    class Table:
        def count(self):
            return 600_000

    sizes, algos = [], []
    monkeypatch.setattr(workloads, "table", lambda *_: Table())
    monkeypatch.setattr(workloads, "synth_base", lambda _, **spec: sizes.append(spec["n"]))
    monkeypatch.setattr(workloads, "run", lambda _base, _fraction, algo: algos.append(algo) or ("ran", 0.0, [{"k": 1}]))
    for name in ("w1_size", "w1_three_miners", "w2_support", "w3_attributes", "w4_item_density", "w5_path_density"):
        sizes.clear()
        algos.clear()
        workloads.QUERIES[name](spark, SF)
        assert max(sizes) == 600_000 and set(algos) == {"joint", "percell", "unpruned"}
        assert name == "w1_size" or set(sizes) == {600_000}


def test_paths_are_rolled_once_per_cut(spark):
    """All dwell levels of a cut read contents that are written once."""
    spread, _ = methods.whole_spread(spark, SF)
    parts = spread.parts(methods.PATH_LEVELS)
    assert sorted(spread.rolls) == ["nation", "region"]
    for _, part in parts:
        assert "aggregate(" not in part._jdf.queryExecution().executedPlan().toString()
