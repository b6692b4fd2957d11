"""Counts on the given tables, plans, the generator and streams."""

import hashlib

import duckdb
import pytest
from pyspark.sql import functions as F

from pathcube.operators import algebra as A
from pathcube.operators import cube as C
from pathcube.operators import exceptions as X
from pathcube.operators import ingest as I
from pathcube.operators import lattice as L
from pathcube.operators import miner as M
from pathcube.operators import tree as T
from pathcube.sources import bases as B
from pathcube.sources import synth as S
from pathcube.sources import tables
from pathcube.streaming import stream

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def ship(spark):
    base = B.shipments(spark, SF)
    base.paths = base.paths.cache()
    return base


def test_sizes_of_the_bases(spark, ship):
    assert ship.paths.count() == 1473 and ship.paths.agg(F.max(F.size("path"))).first()[0] == 12
    assert B.sessions(spark, SF).paths.count() == 397
    assert B.fulfilment(spark, SF).paths.count() == 3185
    assert B.dialogs(spark, SF).paths.count() == 20


def test_mining_counts_on_shipments(ship):
    want = {"cut": [264, 1342, 1105, 113, 1], "all": [264, 1541, 1298, 120, 1]}
    for mixing, frequent in want.items():
        got = M.mine_joint(ship, 15, M.Prune.PAPER, mixing)
        assert [m["frequent"] for m in got.metrics if m["frequent"]] == frequent
        if mixing == "cut":
            cells = C.iceberg_cells(ship, 15).count()
            attributes = sum(all(got.dictionary.tokens[i]["kind"] == "A" for i in ids) for ids, _ in got.patterns)
            assert cells == attributes + 1 == 654


def test_percell_equals_joint_on_shipments(ship):
    assert M.mine_percell(ship, 60) == M.cell_of(M.mine_joint(ship, 60))


def test_parts_add_up(ship):
    paths = T.rolled(ship.paths, ship.spec, ship.spec.cuts[1])
    whole = {tuple(r) for r in T.flow_counts(paths).collect()}
    part = F.pmod(F.xxhash64("tid"), F.lit(3))
    assert {tuple(r) for r in A.merge_trees(*[T.flow_counts(paths.where(part == i)) for i in range(3)]).collect()} == whole
    assert I.compact(paths.select("tid", "w", "path")).agg(F.sum("w")).first()[0] == 1473


def test_merge_rules(spark):
    df = spark.createDataFrame([([("a", 1), ("a", 5), ("b", 2), ("a", None)],)], "path array<struct<loc:string,dur:int>>")
    from pathcube.functions.paths import merge_runs, show

    text = {r: df.select(show(merge_runs(F.col("path"), r)).alias("s")).first().s for r in ("sum", "max", "first")}
    assert text == {"sum": "a:6>b:2>a:-", "max": "a:5>b:2>a:-", "first": "a:1>b:2>a:-"}


def test_cleaning_and_stays(spark):
    rows = [("t", "a", 1), ("t", "a", 1), ("t", "a", 2), ("t", "b", 3), ("t", None, 4), (None, "a", 1), ("t", "a", 50), ("t", "a", 1000)]
    df = spark.createDataFrame(rows, "epc string, loc string, s int").withColumn("ts", F.timestamp_seconds("s").cast("timestamp_ntz"))
    clean = I.clean_readings(df, "epc", "loc", "ts")
    assert clean.count() == 5
    stays = I.build_stays(clean)
    assert [(r.loc, r.n) for r in stays.orderBy("pos").collect()] == [("a", 2), ("b", 1), ("a", 2)]
    assert I.build_stays(clean, 100).count() == 4
    assert [r.dur for r in I.dwell(stays, unit_seconds=1).orderBy("pos").collect()] == [2, 47, None]
    assert [r.dur for r in I.dwell(stays, "observed", unit_seconds=1).orderBy("pos").collect()] == [1, 0, 950]


def test_hierarchy_must_be_a_tree(spark):
    ok = spark.createDataFrame([("x", "a"), ("y", "a"), ("z", "b")], "leaf string, up string")
    L.Hierarchy.from_columns(ok, "h", ["up", "leaf"]).validate()
    bad = spark.createDataFrame([("x", "a"), ("x", "b")], "leaf string, up string")
    with pytest.raises(ValueError, match="not a tree"):
        L.Hierarchy.from_columns(bad, "h", ["up", "leaf"]).validate()


def test_lattices(ship):
    item = L.ItemLattice(ship.spec)
    assert len(item.nodes()) == 36 and item.parents((0, 0, 0, 0)) == [] and len(item.children((0, 0, 0, 0))) == 4
    plan = C.LayerPlan(ship.spec, (2, 1, 1, 0), (0, 0, 0, 0), ((1, 1, 0, 0),))
    assert len(plan.levels()) == 3
    with pytest.raises(ValueError, match="between"):
        C.LayerPlan(ship.spec, (1, 1, 0, 0), (0, 0, 0, 0), ((2, 2, 1, 1),)).levels()


def test_cube_routes_and_partial_builds(ship):
    part = C.materialize(ship, 15, [(1, 0, 0, 0), (0, 0, 0, 0)], [("region", 1)])
    cube = C.PathCube(ship, part)
    up = {tuple(r) for r in cube.rollup((1, 0, 0, 0), (0, 0, 0, 0), "region/1").select("node", "dur", "nxt", "n").collect()}
    assert up == {tuple(r) for r in cube.cell((0, 0, 0, 0), "*|*|*|*", "region/1").select("node", "dur", "nxt", "n").collect()}
    assert cube.route((0, 0, 0, 0), [(1, 0, 0, 0), (2, 1, 0, 0)]) == (1, 0, 0, 0) and cube.route((0, 0, 1, 0), [(1, 0, 0, 0)]) is None
    pairs = C.parent_pairs(ship, C.iceberg_cells(ship, 15), [(0, 0, 0, 0), (2, 0, 0, 0)])
    assert {r.parent_level for r in pairs.collect()} == {"0|0|0|0"}


def test_plans(spark, ship):
    scan = tables.table(spark, SF, "events").where("event_type = 'view'").select("event_id")
    text = scan._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(event_type), EqualTo(event_type,view)]" in text and "ReadSchema: struct<event_id:bigint,event_type:string>" in text
    fc = T.flow_counts(T.rolled(ship.paths, ship.spec, ship.spec.cuts[1]))
    text = fc._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in text and "Python" not in text and text.count("Exchange hashpartitioning(node") == 1


def test_cube_on_disk_prunes_to_a_cell(spark, ship, tmp_path):
    fc = C.materialize(ship, 15, [(1, 0, 0, 0), (0, 0, 0, 0)], [("region", 1)]).withColumnsRenamed({"level": "cuboid_id", "path_level": "level_id"})
    tables.write_cube(fc, f"{tmp_path}/cube")
    got = spark.read.parquet(f"{tmp_path}/cube").where("cuboid_id = '1|0|0|0' and level_id = 'region/1'")
    assert "PartitionFilters: [isnotnull(cuboid_id" in got._jdf.queryExecution().executedPlan().toString()
    assert got.count() == fc.where("cuboid_id = '1|0|0|0'").count()


def test_generator_is_the_same_everywhere(spark):
    assert int(hashlib.md5(b"42|7|1").hexdigest()[:8], 16) == 822391949
    spec = S.SynthSpec(n=200, d=2, n_seq=7)
    from pathcube.functions.paths import show

    b = S.synth(spark, spec)
    a = sorted(tuple(r) for r in b.paths.select("tid", *b.spec.columns(), show(F.col("path")).alias("path")).collect())
    assert a == sorted(duckdb.sql(S.synth_sql(spec)).fetchall())


def test_planted_exception_is_found(spark):
    spec = S.SynthSpec(n=4000, d=2, n_seq=6, plant=True)
    b = S.synth(spark, spec)
    first, node = spec.planted()
    found = X.find_exceptions(b.paths, "0.4", 40, max_cond=1, longest=3).where(F.col("kind") == "dwell").collect()
    hits = {(r.node, tuple((c.pos, c.dur) for c in r.cond), r.outcome) for r in found if r.q > r.p}
    assert (node, ((1, 1),), "4") in hits
    assert all(n == node or n.startswith(node) for n, _, _ in hits)


def test_stream_closes_the_same_paths(spark):
    folder = stream.split_events(spark, SF, 3)
    got = {tuple(r) for r in stream.replay(stream.close_paths(stream.read_events(spark, folder))).collect()}
    want = {tuple(r) for r in stream.closed_paths_batch(tables.table(spark, SF, "events")).collect()}
    assert got <= want and len(got) > 0.9 * len(want)


def test_stream_counts_equal_a_rebuild(spark):
    from pathcube.plans import surface

    b = B.sessions(spark, SF)
    want = {tuple(r) for r in T.flow_counts(T.rolled(b.paths, b.spec, b.spec.cuts[0])).collect()}
    assert {tuple(r) for r in surface.stream_counts_upkeep(spark, SF).collect()} == want


def test_late_rows_are_left_out(spark, tmp_path):
    rows = lambda *t: spark.createDataFrame([(i, x, 1, "view", 1.0, "{}") for i, x in t], "event_id long, s string, user_id long, event_type string, value double, props string").select(
        "event_id", F.col("s").cast("timestamp_ntz").alias("ts"), "user_id", "event_type", "value", "props"
    )
    for n, part in enumerate([[(1, "2024-01-01 00:10:00"), (2, "2024-01-03 00:00:00")], [(3, "2024-01-01 00:20:00"), (4, "2024-01-03 00:10:00")], [(5, "2024-01-01 00:30:00"), (6, "2024-01-05 00:00:00")]]):
        rows(*part).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in{n}")
    import glob
    import os
    import shutil

    os.makedirs(f"{tmp_path}/all")
    for n in range(3):
        at = f"{tmp_path}/all/part-{n}.parquet"
        shutil.copy(glob.glob(f"{tmp_path}/in{n}/*.parquet")[0], at)
        os.utime(at, (1_700_000_000 + n, 1_700_000_000 + n))
    got = {str(r.start): r.n for r in stream.replay(stream.tumbling_places(stream.read_events(spark, f"{tmp_path}/all"))).collect()}
    # reading 3 comes before the watermark that batch 1 sets is in force, reading 5 after it
    assert got == {"2024-01-01 00:00:00": 2, "2024-01-03 00:00:00": 2}


def test_stream_join_meets_by_slot_and_loses_no_pair(spark):
    from pathcube.plans import surface

    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{SF}/events.parquet'")
    want = con.sql(surface.SQL["stream_join_stream"]).fetchall()
    assert want and sorted(map(tuple, surface.stream_join_stream(spark, SF).collect())) == sorted(want)
    # on the edges of slots, in both directions and before 1970, over a table of nothing but edges
    edges = spark.sql("SELECT id AS user_id, 'x' AS event_type, timestamp_micros((id - 6) * 300000000 - id % 3) AS ts FROM range(12)").cache()
    met = stream.copresence(edges)
    rows = [(r.user_id, r.ts.timestamp()) for r in edges.collect()]
    pairs = sorted((a, b) for a, t in rows for b, u in rows if a < b and abs(round((t - u) * 1e6)) <= 600_000_000)
    assert sorted((r.user_id, r.other) for r in met.collect()) == pairs
    join = next(x for x in met._jdf.queryExecution().optimizedPlan().toString().splitlines() if "Join Inner" in x)
    assert "slot" in join and met.count() == len(pairs)


def test_generator_draws_each_number_once(spark):
    """Shares are found among the same numbers as in Python, and no number is hashed again for each of them."""
    spec = S.SynthSpec(n=300, d=2, n_seq=20)
    rows = S.synth(spark, spec).paths
    seqs, cuts = spec.sequences(), S.zipf_cuts(spec.n_seq, spec.alpha)
    for r in rows.collect():
        want = seqs[S.pick_py(S.unit_py(spec.seed, r.tid, "seq"), cuts)]
        assert [s["loc"] for s in r.path] == want
        assert r.a0_1 == f"v{S.pick_py(S.unit_py(spec.seed, r.tid, 'a0l1'), S.zipf_cuts(4, spec.alpha))}"
    plan = rows._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("md5(") == 2 * 3 + 1 + max(map(len, seqs))
