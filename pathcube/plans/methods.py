"""Queries of the methods: ingest, hierarchies, trees, algebra, cube and mining, each with the SQL that must give its rows."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathcube.functions.paths import SEP, show
from pathcube.operators import algebra as A
from pathcube.operators import cube as C
from pathcube.operators import exceptions as X
from pathcube.operators import facing as N
from pathcube.operators import ingest as I
from pathcube.operators import lattice as L
from pathcube.operators import miner as M
from pathcube.operators import tokens as K
from pathcube.operators import tree as T
from pathcube.sources import bases as B
from pathcube.sources.store import materialise
from pathcube.sources.tables import table
from pathcube.spec import PathBase

QUERIES, SQL = {}, {}
FRACTION = 0.01


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def delta_of(base) -> int:
    return M.threshold(base.paths.agg(F.sum("w")).first()[0] or 0, FRACTION)


def top(base):
    return base.spec.cuts[1]


def ship(spark, d):
    """The shipments' base, made from the tables in one scan and written: for queries whose plans read it more than once."""
    b = B.shipments(spark, d)
    return PathBase(materialise(b.paths, "paths"), b.spec)


SHIP = f"WITH {B.BASE_SQL['ship']}"
SHIP_STAGES = f"{SHIP},\n{B.stage_ctes('ship')}"
DEMO = f"WITH {B.BASE_SQL['demo']}"
DELTA = f"(SELECT CAST(ceil(round(count(*) * {FRACTION}, 9)) AS BIGINT) FROM ship_dims)"
LEVELS = """
lv AS (SELECT a.i AS a, b.i AS b, c.i AS c, d.i AS d FROM (VALUES (0), (1), (2)) a(i), (VALUES (0), (1), (2)) b(i), (VALUES (0), (1)) c(i), (VALUES (0), (1)) d(i)),
ship_cells AS (
  SELECT tid, concat_ws('|', a, b, c, d) AS level,
    concat_ws('|', CASE a WHEN 0 THEN '*' WHEN 1 THEN home_1 ELSE home_2 END, CASE b WHEN 0 THEN '*' WHEN 1 THEN priority_1 ELSE priority_2 END,
      CASE c WHEN 0 THEN '*' ELSE segment_1 END, CASE d WHEN 0 THEN '*' ELSE year_1 END) AS cell
  FROM ship_dims, lv)"""
CELLS = f"{SHIP},{LEVELS}"
ICE = f"SELECT level, cell, count(*) AS n FROM ship_cells GROUP BY level, cell HAVING count(*) >= {DELTA}"

# ---- ingest ---------------------------------------------------------------------------------------


@query("readings_clean", """
SELECT CAST(user_id AS VARCHAR) AS epc, event_type AS loc, ts, event_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos
FROM (SELECT DISTINCT user_id, event_type, ts, event_id FROM events WHERE user_id IS NOT NULL AND event_type IS NOT NULL AND ts IS NOT NULL)""")
def readings_clean(spark, d):
    return I.clean_readings(table(spark, d, "events").withColumn("user_id", F.col("user_id").cast("string")), "user_id", "event_type", "ts", ("event_id",))


@query("stays_sessions", f"WITH {B.BASE_SQL['ses']} SELECT tid AS epc, pos, loc, t_in, t_out, n FROM ses_stay")
def stays_sessions(spark, d):
    return B.session_stays(spark, d).withColumn("pos", F.col("pos").cast("long"))


@query("stages_shipments", f"{SHIP} SELECT tid, pos, loc, CAST(coalesce(units, -1) AS INTEGER) AS dur FROM ship_raw")
def stages_shipments(spark, d):
    paths = B.shipments(spark, d).paths
    return paths.select("tid", F.posexplode("path").alias("i", "s")).select("tid", (F.col("i") + 1).cast("long").alias("pos"), "s.loc", F.coalesce("s.dur", F.lit(-1)).alias("dur"))


@query("paths_shipments", f"{SHIP} SELECT tid, string_agg(loc || ':' || coalesce(CAST(units AS VARCHAR), '-'), '>' ORDER BY pos) AS path FROM ship_raw GROUP BY tid")
def paths_shipments(spark, d):
    return B.shipments(spark, d).paths.select("tid", show(F.col("path")).alias("path"))


@query("path_base_shipments", f"""{SHIP}, p AS (SELECT tid, string_agg(loc, '>' ORDER BY pos) AS places FROM ship_raw GROUP BY tid)
SELECT tid, home_1, home_2, priority_1, priority_2, segment_1, year_1, places FROM p JOIN ship_dims USING (tid)""")
def path_base_shipments(spark, d):
    b = B.shipments(spark, d)
    return b.paths.select("tid", *b.spec.columns(), F.array_join(F.transform("path", lambda s: s["loc"]), SEP).alias("places"))


@query("paths_compact", f"""{SHIP_STAGES}, p AS (SELECT tid, string_agg(loc || ':' || coalesce(CAST(dur AS VARCHAR), '-'), '>' ORDER BY pos) AS path FROM ship_top GROUP BY tid)
SELECT home_1, path, count(*) AS w FROM p JOIN ship_dims USING (tid) GROUP BY home_1, path""")
def paths_compact(spark, d):
    b = B.shipments(spark, d)
    return I.compact(T.rolled(b.paths, b.spec, top(b)).select("tid", "w", "home_1", "path")).select("home_1", show(F.col("path")).alias("path"), "w")


@query("path_profile", f"""{SHIP}, p AS (SELECT tid, count(*) AS n, string_agg(loc, '>' ORDER BY pos) AS places FROM ship_raw GROUP BY tid)
SELECT n AS n_stages, count(*) AS n_paths FROM p GROUP BY n UNION ALL SELECT 0, count(DISTINCT places) FROM p""")
def path_profile(spark, d):
    return I.profile(B.shipments(spark, d).paths)


@query("dwell_quantile_bands", f"""{SHIP}, x AS (SELECT units FROM ship_raw WHERE units IS NOT NULL), b AS (SELECT quantile_cont(units, [0.25, 0.5, 0.75]) AS q FROM x)
SELECT CAST((units >= q[1])::INT + (units >= q[2])::INT + (units >= q[3])::INT AS INTEGER) AS band, count(*) AS n FROM x, b GROUP BY band""")
def dwell_quantile_bands(spark, d):
    stages = stages_shipments(spark, d).where("dur >= 0")
    band = I.Discretizer.quantile(stages, "dur", 4, exact=True)
    return stages.groupBy(band(F.col("dur")).alias("band")).agg(F.count(F.lit(1)).alias("n"))


@query("dwell_kmeans_bands")
def dwell_kmeans_bands(spark, d):
    stages = stages_shipments(spark, d).where("dur >= 0")
    band = I.Discretizer.kmeans(stages, "dur", 4)
    return stages.groupBy(band(F.col("dur")).alias("band")).agg(F.count(F.lit(1)).alias("n"), F.min("dur").alias("low"), F.max("dur").alias("high"))


# ---- hierarchies and levels -----------------------------------------------------------------------


@query("hier_place", """
SELECT 'place' AS dim, n_name AS leaf, CAST(depth AS INTEGER) AS depth, CASE depth WHEN 0 THEN '*' WHEN 1 THEN r_name ELSE n_name END AS code
FROM nation JOIN region ON n_regionkey = r_regionkey, (VALUES (0), (1), (2)) x(depth)""")
def hier_place(spark, d):
    nation, region = table(spark, d, "nation"), table(spark, d, "region")
    edges = nation.join(region, F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_name").alias("child"), F.col("r_name").alias("parent"))
    tops = region.select(F.col("r_name").alias("child"), F.lit(None).cast("string").alias("parent"))
    found = L.Hierarchy.from_edges(spark, edges.unionByName(tops), "place")
    found.validate()
    return found.table


@query("dim_ancestors", """
WITH h AS (SELECT n_name AS leaf, depth, CASE depth WHEN 0 THEN '*' WHEN 1 THEN r_name ELSE n_name END AS code
  FROM nation JOIN region ON n_regionkey = r_regionkey, (VALUES (0), (1), (2)) x(depth))
SELECT DISTINCT a.code, CAST(a.depth AS INTEGER) AS depth, b.code AS ancestor, CAST(b.depth AS INTEGER) AS above FROM h a JOIN h b ON a.leaf = b.leaf AND b.depth < a.depth""")
def dim_ancestors(spark, d):
    rows = table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return L.Hierarchy.from_columns(rows, "place", ["r_name", "n_name"]).ancestors()


@query("item_lattice", CELLS + """
SELECT concat_ws('|', a.i, b.i, c.i, d.i) AS level, CAST(a.i + b.i + c.i + d.i AS INTEGER) AS rank,
  CAST((a.i > 0)::INT + (b.i > 0)::INT + (c.i > 0)::INT + (d.i > 0)::INT AS INTEGER) AS n_parents,
  CAST((a.i < 2)::INT + (b.i < 2)::INT + (c.i < 1)::INT + (d.i < 1)::INT AS INTEGER) AS n_children, n_cells
FROM (VALUES (0), (1), (2)) a(i), (VALUES (0), (1), (2)) b(i), (VALUES (0), (1)) c(i), (VALUES (0), (1)) d(i)
  JOIN (SELECT level, count(DISTINCT cell) AS n_cells FROM ship_cells GROUP BY level) n ON n.level = concat_ws('|', a.i, b.i, c.i, d.i)""")
def item_lattice(spark, d):
    b = B.shipments(spark, d)
    cells = C.all_cells(b).groupBy("level").agg(F.count(F.lit(1)).alias("n_cells"))
    return L.ItemLattice(b.spec).table(spark).join(cells, "level")


@query("path_lattice", """
SELECT * FROM (VALUES ('nation/0', 'nation/1'), ('region/0', 'region/1'), ('region/0', 'nation/0'), ('region/0', 'nation/1'), ('region/1', 'nation/1')) t(coarser, finer)""")
def path_lattice(spark, d):
    b = B.shipments(spark, d)
    return L.PathLattice(b.spec).table(spark, sorted(top(b).mapping))


@query("rollup_region", f"""{SHIP_STAGES}
SELECT tid, string_agg(loc || ':' || CAST(dur AS VARCHAR), '>' ORDER BY pos) AS path FROM ship_top GROUP BY tid""")
def rollup_region(spark, d):
    b = B.shipments(spark, d)
    return T.rolled(b.paths, b.spec, top(b)).select("tid", show(F.col("path")).alias("path"))


@query("table2_cells", """SELECT p_type AS product_1, p_brand AS brand_1, string_agg(CAST(p_partkey AS VARCHAR), ',' ORDER BY p_partkey) AS tids FROM part GROUP BY p_type, p_brand""")
def table2_cells(spark, d):
    part = table(spark, d, "part").select(F.col("p_type").alias("product_1"), F.col("p_brand").alias("brand_1"), F.col("p_partkey").alias("tid"))
    rows = part.groupBy("product_1", "brand_1").agg(F.array_sort(F.collect_list("tid")).alias("t"))
    return rows.select("product_1", "brand_1", F.array_join(F.transform("t", lambda x: x.cast("string")), ",").alias("tids"))


# ---- trees ----------------------------------------------------------------------------------------


def ship_top(spark, d, base=None):
    b = base or B.shipments(spark, d)
    return T.rolled(b.paths, b.spec, top(b)), b


@query("flow_counts", f"{SHIP_STAGES} SELECT node, CAST(pos AS INTEGER) AS depth, loc, dur, next AS nxt, count(*) AS n FROM ship_leaf GROUP BY node, pos, loc, dur, next")
def flow_counts_query(spark, d):
    b = B.shipments(spark, d)
    return T.flow_counts(T.rolled(b.paths, b.spec, b.spec.cuts[0]))


@query("tree_moves", f"""{SHIP_STAGES}, m AS (SELECT node, next AS nxt, count(*) AS n FROM ship_top GROUP BY node, next)
SELECT node, nxt, n, n / sum(n) OVER (PARTITION BY node) AS p FROM m""")
def tree_moves(spark, d):
    return T.shares(T.transitions(T.flow_counts(ship_top(spark, d)[0])))


@query("tree_dwells", f"""{SHIP_STAGES}, m AS (SELECT node, dur, count(*) AS n FROM ship_top GROUP BY node, dur)
SELECT node, dur, n, n / sum(n) OVER (PARTITION BY node) AS p FROM m""")
def tree_dwells(spark, d):
    return T.shares(T.durations(T.flow_counts(ship_top(spark, d)[0])))


@query("tree_nodes", f"{SHIP_STAGES} SELECT node, CAST(pos AS INTEGER) AS depth, loc, count(*) AS n, CAST(sum((next IS NULL)::INT) AS BIGINT) AS n_stop FROM ship_top GROUP BY node, pos, loc")
def tree_nodes(spark, d):
    return T.nodes(T.flow_counts(ship_top(spark, d)[0]))


@query("tree_locdur_size", f"""{SHIP_STAGES}, x AS (SELECT string_agg(loc || ':' || CAST(dur AS VARCHAR), '>') OVER (PARTITION BY tid ORDER BY pos ROWS UNBOUNDED PRECEDING) AS k, node FROM ship_top)
SELECT count(DISTINCT k) AS by_stage, count(DISTINCT node) AS by_place FROM x""")
def tree_locdur_size(spark, d):
    paths, _ = ship_top(spark, d)
    big = T.tree_by_stage(paths).agg(F.count(F.lit(1)).alias("by_stage"))
    return big.crossJoin(F.broadcast(T.flow_counts(paths).agg(F.count_distinct("node").alias("by_place"))))


def exceptions_sql(delta: str, size: int = 1, eps: tuple[int, int] = (3, 100), of: str = "ship_top", key: str = "", ending: str = "SELECT * FROM dev") -> str:
    """CTEs and SELECT of the exceptions of ``of`` (stages with tid) with conditions of ``size``; ``key``: columns of a cell, each followed by a comma."""
    on = lambda x, y: " AND ".join([f"{x}.node = {y}.node", *[f"{x}.{c.strip()} = {y}.{c.strip()}" for c in key.split(",") if c.strip()]])
    same = "".join(f" AND s.{c.strip()} = {{0}}.{c.strip()}" for c in key.split(",") if c.strip())
    show = lambda c: f"CAST({c}.pos AS VARCHAR) || '=' || CAST({c}.dur AS VARCHAR)"
    if size == 1:
        cond, joins, last = show("c1"), f"JOIN {of} c1 ON s.tid = c1.tid AND c1.pos <= s.pos{same.format('c1')}", "c1.pos"
    else:
        cond = f"{show('c1')} || ',' || {show('c2')}"
        joins, last = f"JOIN {of} c1 ON s.tid = c1.tid{same.format('c1')} JOIN {of} c2 ON s.tid = c2.tid AND c1.pos < c2.pos AND c2.pos <= s.pos{same.format('c2')}", "c2.pos"
    k = "".join(f"s.{c.strip()}, " for c in key.split(",") if c.strip())
    b = k.replace("s.", "b.")
    return f"""
steps AS (SELECT {k}s.node, s.pos, s.dur, coalesce(s.next, '<stop>') AS nxt, {last} AS cp, {cond} AS cond FROM {of} s {joins}),
cn AS (SELECT {key}node, cond, max(cp) AS cp, count(*) AS cond_n FROM steps GROUP BY {key}node, cond HAVING count(*) >= {delta}),
nn AS (SELECT {key}node, count(*) AS node_n FROM {of} GROUP BY {key}node),
dev AS (
  SELECT {b}'dwell' AS kind, b.node, c.cond, b.outcome, c.cond_n, coalesce(h.out_n, 0) AS out_n, b.base_n, nn.node_n
  FROM (SELECT {key}node, pos, CAST(dur AS VARCHAR) AS outcome, count(*) AS base_n FROM {of} GROUP BY ALL) b
    JOIN cn c ON {on('c', 'b')} AND c.cp < b.pos JOIN nn ON {on('nn', 'b')}
    LEFT JOIN (SELECT {key}node, cond, CAST(dur AS VARCHAR) AS outcome, count(*) AS out_n FROM steps GROUP BY ALL) h ON {on('h', 'b')} AND h.cond = c.cond AND h.outcome = b.outcome
  UNION ALL
  SELECT {b}'move', b.node, c.cond, b.outcome, c.cond_n, coalesce(h.out_n, 0), b.base_n, nn.node_n
  FROM (SELECT {key}node, coalesce(next, '<stop>') AS outcome, count(*) AS base_n FROM {of} GROUP BY ALL) b
    JOIN cn c ON {on('c', 'b')} JOIN nn ON {on('nn', 'b')}
    LEFT JOIN (SELECT {key}node, cond, nxt AS outcome, count(*) AS out_n FROM steps GROUP BY ALL) h ON {on('h', 'b')} AND h.cond = c.cond AND h.outcome = b.outcome)
{ending} WHERE abs(out_n * node_n - base_n * cond_n) * {eps[1]} > {eps[0]} * cond_n * node_n"""


def _exceptions(spark, d, size):
    paths, b = ship_top(spark, d, ship(spark, d))
    found = X.find_exceptions(paths, "0.03", delta_of(b), max_cond=size).where(F.size("cond") == size)
    return found.select("kind", "node", X.show_condition(F.col("cond")).alias("cond"), "outcome", "cond_n", "out_n", "base_n", "node_n")


@query("exceptions_1cond", f"{SHIP_STAGES},{exceptions_sql(DELTA)}")
def exceptions_1cond(spark, d):
    return _exceptions(spark, d, 1)


@query("exceptions_2cond", f"{SHIP_STAGES},{exceptions_sql(DELTA, 2)}")
def exceptions_2cond(spark, d):
    return _exceptions(spark, d, 2)


def _pattern_exceptions(size):
    def run(spark, d):
        b = ship(spark, d)
        mined = M.mine_joint(b, delta_of(b), max_k=size + 1)
        conds = M.pattern_conditions(mined, spark, "region").where(F.size("cond") == size)
        found = X.exceptions_from_patterns(ship_top(spark, d, b)[0], conds, "0.03")
        return found.select("kind", "node", X.show_condition(F.col("cond")).alias("cond"), "outcome", "cond_n", "out_n", "base_n", "node_n")

    return run


query("exceptions_from_patterns", f"{SHIP_STAGES},{exceptions_sql(DELTA)}")(_pattern_exceptions(1))
query("exceptions_from_patterns_2cond", f"{SHIP_STAGES},{exceptions_sql(DELTA, 2)}")(_pattern_exceptions(2))


@query("exceptions_minimal")
def exceptions_minimal(spark, d):
    b = B.demo(spark, 1)
    found = X.find_exceptions(T.rolled(b.paths, b.spec, b.spec.cuts[0]), "0.15", 2, minimal=True)
    return found.select("kind", "node", X.show_condition(F.col("cond")).alias("cond"), "outcome", "cond_n", "out_n", "base_n", "node_n")


@query("independence_mi", f"""{SHIP_STAGES},
j AS (SELECT s.node, 'dwell' AS kind, CAST(p.dur AS VARCHAR) AS x, CAST(s.dur AS VARCHAR) AS y, count(*) AS n FROM ship_top s JOIN ship_top p ON s.tid = p.tid AND p.pos = s.pos - 1 GROUP BY ALL
  UNION ALL SELECT node, 'move', CAST(dur AS VARCHAR), coalesce(next, '<stop>'), count(*) FROM ship_top GROUP BY ALL),
k AS (SELECT *, sum(n) OVER (PARTITION BY node, kind, x) AS nx, sum(n) OVER (PARTITION BY node, kind, y) AS ny, sum(n) OVER (PARTITION BY node, kind) AS nn FROM j)
SELECT node, kind, CAST(max(nn) AS BIGINT) AS n, round(sum(n / nn * ln(n * nn / (nx * ny))) + 0.000000001, 6) AS mi,
  round(sum(pow(n - nx * ny / nn, 2) / (nx * ny / nn) - nx * ny / nn) + max(nn) + 0.0000001, 4) AS chi2 FROM k GROUP BY node, kind""")
def independence_mi(spark, d):
    got = T.independence(ship_top(spark, d)[0])
    return got.select("node", "kind", "n", F.round(F.col("mi") + 0.000000001, 6).alias("mi"), F.round(F.col("chi2") + 0.0000001, 4).alias("chi2"))


@query("path_prob", f"""{SHIP_STAGES},
dd AS (SELECT node, dur, count(*) / sum(count(*)) OVER (PARTITION BY node) AS p FROM ship_top GROUP BY node, dur),
mm AS (SELECT node, next, count(*) / sum(count(*)) OVER (PARTITION BY node) AS p FROM ship_top GROUP BY node, next)
SELECT s.tid, round(sum(ln(dd.p) + ln(mm.p)), 6) AS log_p FROM ship_top s JOIN dd ON dd.node = s.node AND dd.dur IS NOT DISTINCT FROM s.dur
  JOIN mm ON mm.node = s.node AND mm.next IS NOT DISTINCT FROM s.next GROUP BY s.tid""")
def path_prob(spark, d):
    paths, _ = ship_top(spark, d)
    return T.path_probability(paths, T.flow_counts(paths)).select("tid", F.round("log_p", 6).alias("log_p"))


@query("typical_paths", f"""{SHIP_STAGES}, s AS (SELECT node, count(*) AS n FROM ship_top WHERE next IS NULL GROUP BY node)
SELECT CAST(row_number() OVER (ORDER BY n DESC, node) AS INTEGER) AS rank, node, n, n / (SELECT count(*) FROM ship_top WHERE pos = 1) AS p FROM s ORDER BY n DESC, node LIMIT 10""")
def typical_paths(spark, d):
    return T.typical_paths(T.flow_counts(ship_top(spark, d)[0]), 10)


@query("typical_times", f"""{SHIP_STAGES}, p AS (SELECT tid, string_agg(loc, '>' ORDER BY pos) AS node, sum(greatest(dur, 0)) AS total FROM ship_top GROUP BY tid),
t AS (SELECT node, count(*) AS n, sum(total) AS all_dwell, row_number() OVER (ORDER BY count(*) DESC, node) AS rank FROM p GROUP BY node ORDER BY n DESC, node LIMIT 5)
SELECT CAST(rank AS INTEGER) AS rank, t.node, n, n / (SELECT count(*) FROM p) AS p, CAST(pos AS INTEGER) AS pos, loc, sum(greatest(dur, 0)) / n AS mean_dwell, all_dwell / n AS lead
FROM t JOIN p ON p.node = t.node JOIN ship_top s ON s.tid = p.tid GROUP BY rank, t.node, n, pos, loc, all_dwell""")
def typical_times(spark, d):
    return T.typical_times(ship_top(spark, d)[0], 5)


@query("lead_time", f"""{SHIP_STAGES},
o AS (SELECT node, count(*) AS n, sum(CASE WHEN dur > 0 THEN dur ELSE 0 END) AS dwell FROM ship_top GROUP BY node),
r AS (SELECT a.node, sum(CASE WHEN b.dur > 0 THEN b.dur ELSE 0 END) AS rest FROM ship_top a JOIN ship_top b ON a.tid = b.tid AND b.pos >= a.pos GROUP BY a.node)
SELECT node, n, dwell / n AS mean_dwell, rest / n AS remaining FROM o JOIN r USING (node)""")
def lead_time(spark, d):
    return T.lead_time(T.flow_counts(ship_top(spark, d)[0]))


@query("dwell_reach", f"""WITH {B.FULFIL_SQL.strip()}
SELECT CAST(lead AS INTEGER) AS dwell, count(*) AS n, CAST(sum((flag = 'R')::INT) AS BIGINT) AS n_reach,
  round((SELECT corr(CAST(lead AS DOUBLE), CAST((flag = 'R')::INT AS DOUBLE)) FROM ful), 6) AS corr FROM ful GROUP BY lead""")
def dwell_reach(spark, d):
    b = B.fulfilment(spark, d)
    first = F.get("path", F.lit(0))
    got = T.dwell_reach(b.paths, F.lit(True), first["dur"], F.exists("path", lambda s: s["loc"] == "flag:R"))
    return got.withColumn("corr", F.round("corr", 6))


@query("contrast_years", f"""{SHIP_STAGES},
x AS (SELECT node, pos, year_1 FROM ship_top JOIN ship_dims USING (tid) WHERE year_1 IN ('1999', '2000')),
g AS (SELECT node, CAST(sum((year_1 = '1999')::INT) AS BIGINT) AS n_a, CAST(sum((year_1 = '2000')::INT) AS BIGINT) AS n_b FROM x GROUP BY node),
r AS (SELECT sum((year_1 = '1999')::INT) AS ra, sum((year_1 = '2000')::INT) AS rb FROM x WHERE pos = 1)
SELECT node, n_a, n_b, round(n_b / rb - n_a / ra, 9) AS shift FROM g, r""")
def contrast_years(spark, d):
    paths, _ = ship_top(spark, d)
    of = lambda y: T.flow_counts(paths.where(F.col("year_1") == y))
    return T.contrast(of("1999"), of("2000")).withColumn("shift", F.round("shift", 9))


@query("tree_json")
def tree_json(spark, d):
    b = B.dialogs(spark, d)
    return T.to_json(T.flow_counts(T.rolled(b.paths, b.spec, b.spec.cuts[0])))


# ---- algebra --------------------------------------------------------------------------------------
_FC = f"SELECT node, CAST(pos AS INTEGER) AS depth, loc, dur, next AS nxt, count(*) AS n FROM ship_top GROUP BY node, pos, loc, dur, next"


@query("merge_partitions", f"{SHIP_STAGES} {_FC}")
def merge_partitions(spark, d):
    paths, _ = ship_top(spark, d)
    part = F.pmod(F.xxhash64("tid"), F.lit(3))
    return A.merge_trees(*[T.flow_counts(paths.where(part == i)) for i in range(3)])


@query("rollup_items", f"{SHIP_STAGES} SELECT home_1, node, CAST(pos AS INTEGER) AS depth, loc, dur, next AS nxt, count(*) AS n FROM ship_top JOIN ship_dims USING (tid) GROUP BY home_1, node, pos, loc, dur, next")
def rollup_items(spark, d):
    paths, b = ship_top(spark, d)
    return A.rollup_items(T.flow_counts(paths, *b.spec.columns()), ["home_1"])


@query("rollup_dwell", f"{SHIP_STAGES} SELECT node, CAST(pos AS INTEGER) AS depth, loc, '*' AS dur, next AS nxt, count(*) AS n FROM ship_top GROUP BY node, pos, loc, next")
def rollup_dwell(spark, d):
    return A.rollup_dwell(T.flow_counts(ship_top(spark, d)[0])).withColumn("dur", F.coalesce(F.col("dur").cast("string"), F.lit("*")))


@query("rollup_places", f"""{SHIP_STAGES}, n AS (SELECT node, count(*) AS n, CAST(sum((next IS NULL)::INT) AS BIGINT) AS n_stop FROM ship_top GROUP BY node)
SELECT node, '' AS nxt, n, n_stop FROM n UNION ALL SELECT node, coalesce(next, '<stop>'), count(*), 0 FROM ship_top GROUP BY node, next""")
def rollup_places(spark, d):
    b = B.shipments(spark, d)
    nodes, moves = A.rollup_places(T.flow_counts(T.rolled(b.paths, b.spec, b.spec.cuts[0])), top(b))
    nodes = nodes.select("node", F.lit("").alias("nxt"), "n", F.col("n_stop").cast("long").alias("n_stop"))
    return nodes.unionByName(moves.select("node", F.coalesce("nxt", F.lit("<stop>")).alias("nxt"), "n", F.lit(0).cast("long").alias("n_stop")))


@query("measure_kinds", f"{SHIP} SELECT loc, count(units) AS n, CAST(sum(units) AS BIGINT) AS total, sum(units) / count(units) AS mean, CAST(median(units) AS DOUBLE) AS median FROM ship_raw GROUP BY loc")
def measure_kinds(spark, d):
    return A.measure_kinds(stages_shipments(spark, d).withColumn("dur", F.when(F.col("dur") >= 0, F.col("dur"))), "loc", "dur")


# ---- cube -----------------------------------------------------------------------------------------


@query("cells_all", f"{CELLS} SELECT level, cell, count(*) AS n FROM ship_cells GROUP BY level, cell")
def cells_all(spark, d):
    return C.all_cells(B.shipments(spark, d))


@query("cells_grouping_sets", f"{CELLS} SELECT level, cell, count(*) AS n FROM ship_cells GROUP BY level, cell")
def cells_grouping_sets(spark, d):
    return C.grouping_set_cells(B.shipments(spark, d))


def _ice(how):
    def run(spark, d):
        b = ship(spark, d)
        return C.star_cells(b, delta_of(b)) if how == "star" else C.iceberg_cells(b, delta_of(b), how)

    return run


for _how in ("sets", "levelwise", "buc", "star"):
    query("iceberg_cells" if _how == "sets" else f"iceberg_{_how}", f"{CELLS} {ICE}")(_ice(_how))

_OBSERVED = [(0, 0, 0, 0), (1, 0, 0, 0), (0, 1, 0, 0), (1, 1, 0, 0)]
_PICK = "('0|0|0|0', '1|0|0|0', '0|1|0|0', '1|1|0|0')"
CUBE = f"""{SHIP_STAGES},{LEVELS}, ice AS ({ICE}),
cube AS (SELECT level, cell, node, CAST(pos AS INTEGER) AS depth, loc, dur, next AS nxt, count(*) AS n FROM ship_top JOIN ship_cells USING (tid)
  WHERE level IN {_PICK} AND (level, cell) IN (SELECT (level, cell) FROM ice) GROUP BY level, cell, node, pos, loc, dur, next)"""


def ship_cube(spark, d, levels=None, path_levels=(("region", 1),)):
    b = ship(spark, d)
    return materialise(C.materialize(b, delta_of(b), levels or _OBSERVED, list(path_levels)), "cube"), b


@query("cube_flow_counts", f"{CUBE} SELECT level, cell, node, depth, loc, CAST(dur AS VARCHAR) AS dur, nxt, n, 'region/1' AS path_level FROM cube UNION ALL SELECT level, cell, node, depth, loc, '*', nxt, CAST(sum(n) AS BIGINT), 'region/0' FROM cube GROUP BY level, cell, node, depth, loc, nxt")
def cube_flow_counts(spark, d):
    fc = ship_cube(spark, d, path_levels=(("region", 1), ("region", 0)))[0]
    return fc.withColumn("dur", F.coalesce(F.col("dur").cast("string"), F.lit("*")))


_OUT = f"""{CUBE},
raw AS (SELECT level, cell, node, 'dwell' AS kind, CAST(dur AS VARCHAR) AS outcome, n FROM cube UNION ALL SELECT level, cell, node, 'move', coalesce(nxt, '<stop>'), n FROM cube
  UNION ALL SELECT level, cell, '', 'move', loc, n FROM cube WHERE depth = 1),
outc AS (SELECT level, cell, node, kind, outcome, sum(n) AS n, sum(sum(n)) OVER (PARTITION BY level, cell, node, kind) AS total FROM raw GROUP BY level, cell, node, kind, outcome),
roots AS (SELECT level, cell, sum(n) AS root_n FROM cube WHERE depth = 1 GROUP BY level, cell),
pairs AS (SELECT DISTINCT a.level, a.cell, b.level AS parent_level, b.cell AS parent FROM ship_cells a JOIN ship_cells b ON a.tid = b.tid
  AND (a.level, b.level) IN (('1|0|0|0', '0|0|0|0'), ('0|1|0|0', '0|0|0|0'), ('1|1|0|0', '1|0|0|0'), ('1|1|0|0', '0|1|0|0')) WHERE (a.level, a.cell) IN (SELECT (level, cell) FROM ice)),
mat AS (SELECT p.*, c.node, c.kind, c.outcome, c.n, c.total, q.n AS pn, q.total AS pt FROM pairs p JOIN outc c USING (level, cell)
  JOIN outc q ON q.level = p.parent_level AND q.cell = p.parent AND q.node = c.node AND q.kind = c.kind AND q.outcome = c.outcome)"""
_KL = f"{_OUT}, kl AS (SELECT level, cell, parent_level, parent, exp(-sum(n * ln(n * pt / (total * pn))) / max(root_n)) AS phi FROM mat JOIN roots USING (level, cell) GROUP BY ALL)"


def ship_pairs(b, cells):
    return C.parent_pairs(b, cells, _OBSERVED)


def _phi(f):
    def run(spark, d):
        fc, b = ship_cube(spark, d)
        fc = fc.drop("path_level")
        got = f(fc, ship_pairs(b, fc.select("level", "cell").distinct()))
        return got.withColumn("phi", F.round("phi", 6))

    return run


query("similarity_kl", f"{_KL} SELECT level, cell, parent_level, parent, round(phi, 6) AS phi FROM kl")(_phi(C.phi_kl))
query("similarity_js", f"""{_OUT},
e AS (SELECT level, cell, parent_level, parent, node, kind, max(total) AS reach,
  (sum(n / total * log2(2 * (n / total) / (n / total + pn / pt)) + pn / pt * log2(2 * (pn / pt) / (n / total + pn / pt))) + 1 - sum(pn / pt)) / 2 AS js FROM mat GROUP BY ALL)
SELECT level, cell, parent_level, parent, round(1 - sum(js * reach) / sum(reach), 6) AS phi FROM e GROUP BY ALL""")(_phi(C.phi_js))
_CO = f"""{_OUT},
pr AS (SELECT * FROM pairs UNION SELECT DISTINCT level, cell, level, cell FROM cube),
mm AS (SELECT p.*, c.node, c.kind, c.outcome, CAST(c.n AS DOUBLE) * q.n / (CAST(c.total AS DOUBLE) * q.total) AS pq FROM pr p JOIN outc c USING (level, cell)
  JOIN outc q ON q.level = p.parent_level AND q.cell = p.parent AND q.node = c.node AND q.kind = c.kind AND q.outcome = c.outcome),
dw AS (SELECT level, cell, parent_level, parent, node, ln(sum(pq)) AS l FROM mm WHERE kind = 'dwell' GROUP BY ALL),
mv AS (SELECT level, cell, parent_level, parent, CASE WHEN node = '' THEN outcome ELSE node || '>' || outcome END AS node, ln(pq) AS m FROM mm WHERE kind = 'move' AND outcome <> '<stop>'),
st AS (SELECT level, cell, parent_level, parent, node, l + m AS l FROM dw JOIN mv USING (level, cell, parent_level, parent, node)),
sp AS (SELECT level, cell, parent_level, parent, node AS stop, ln(pq) AS ls,
  unnest(list_transform(range(1, len(string_split(node, '>')) + 1), lambda i: array_to_string(list_slice(string_split(node, '>'), 1, i), '>'))) AS node FROM mm WHERE kind = 'move' AND outcome = '<stop>'),
wh AS (SELECT level, cell, parent_level, parent, stop, sum(l) + min(ls) AS l FROM sp JOIN st USING (level, cell, parent_level, parent, node) GROUP BY ALL),
co AS (SELECT level, cell, parent_level, parent, sum(exp(l)) AS co FROM wh GROUP BY ALL)
SELECT p.level, p.cell, p.parent_level, p.parent, round(c.co / sqrt(a.co * b.co), 6) AS phi FROM pairs p JOIN co c USING (level, cell, parent_level, parent)
  JOIN co a ON a.level = p.level AND a.cell = p.cell AND a.parent_level = p.level AND a.parent = p.cell
  JOIN co b ON b.level = p.parent_level AND b.cell = p.parent AND b.parent_level = p.parent_level AND b.parent = p.parent"""
query("similarity_cos", _CO)(_phi(C.phi_coemission))


@query("similarity_tv", f"""{SHIP_STAGES},{LEVELS}, ice AS ({ICE}),
pp AS (SELECT tid, string_agg(loc || ':' || CAST(dur AS VARCHAR), '>' ORDER BY pos) AS path FROM ship_top GROUP BY tid),
dist AS (SELECT level, cell, path, count(*) / sum(count(*)) OVER (PARTITION BY level, cell) AS p FROM pp JOIN ship_cells USING (tid) WHERE level IN {_PICK} GROUP BY level, cell, path),
pairs AS (SELECT DISTINCT a.level, a.cell, b.level AS parent_level, b.cell AS parent FROM ship_cells a JOIN ship_cells b ON a.tid = b.tid
  AND (a.level, b.level) IN (('1|0|0|0', '0|0|0|0'), ('0|1|0|0', '0|0|0|0'), ('1|1|0|0', '1|0|0|0'), ('1|1|0|0', '0|1|0|0')) WHERE (a.level, a.cell) IN (SELECT (level, cell) FROM ice))
SELECT x.level, x.cell, parent_level, parent, round(1 - (sum(abs(c.p - q.p)) + 1 - sum(q.p)) / 2, 6) AS phi FROM pairs x JOIN dist c USING (level, cell)
  JOIN dist q ON q.level = parent_level AND q.cell = parent AND q.path = c.path GROUP BY ALL""")
def similarity_tv(spark, d):
    b = ship(spark, d)
    cells = C.iceberg_cells(b, delta_of(b)).where(F.col("level").isin([C.level_name(x) for x in _OBSERVED]))
    return C.phi_tv(b, "region", ship_pairs(b, cells)).withColumn("phi", F.round("phi", 6))


#: Hellinger's distance as a user's measure: half the squared difference of roots; the SQL has its closed form over shared outcomes.
query("similarity_user", f"""{_OUT}, e AS (SELECT level, cell, parent_level, parent, node, kind, max(total) AS reach, 1 - sum(sqrt(n / total * pn / pt)) AS far FROM mat GROUP BY ALL)
SELECT level, cell, parent_level, parent, round(1 - sum(far * reach) / sum(reach), 6) AS phi FROM e GROUP BY ALL""")(
    _phi(lambda fc, pairs: C.phi_by(fc, pairs, lambda p, q: F.pow(F.sqrt(p) - F.sqrt(q), 2) / 2))
)


TAU = 0.3


@query("redundant_cells", f"{_KL} SELECT level, cell, round(min(phi), 6) AS phi FROM kl GROUP BY level, cell HAVING min(phi) > {TAU}")
def redundant_cells(spark, d):
    fc, b = ship_cube(spark, d)
    phi = C.phi_kl(fc, ship_pairs(b, fc.select("level", "cell").distinct()))
    return C.redundant_cells(phi, TAU).withColumn("phi", F.round("phi", 6))


_AGAINST = f"""{_KL}, r1 AS (SELECT level, cell, min(phi) AS phi FROM kl WHERE level IN ('1|0|0|0', '0|1|0|0') GROUP BY level, cell HAVING min(phi) > {TAU}),
r2 AS (SELECT level, cell, min(phi) AS phi FROM kl WHERE level = '1|1|0|0' AND (parent_level, parent) NOT IN (SELECT (level, cell) FROM r1) GROUP BY level, cell HAVING min(phi) > {TAU})
SELECT level, cell, round(phi, 6) AS phi FROM (SELECT * FROM r1 UNION ALL SELECT * FROM r2)"""


@query("redundant_against_kept", _AGAINST)
def redundant_against_kept(spark, d):
    fc, b = ship_cube(spark, d)
    phi = C.phi_kl(fc, ship_pairs(b, fc.select("level", "cell").distinct()))
    return C.redundant_against_kept(phi, TAU).withColumn("phi", F.round("phi", 6))


_THROUGH = f"""{_KL}, red AS (SELECT level, cell FROM kl GROUP BY level, cell HAVING min(phi) > {TAU}),
up AS (SELECT level, cell, min({{'l': parent_level, 'c': parent}}) AS u FROM pairs GROUP BY level, cell),
s0 AS (SELECT DISTINCT level, cell, level AS fl, cell AS fc FROM cube),
s1 AS (SELECT s0.level, s0.cell, CASE WHEN red.cell IS NULL OR u IS NULL THEN fl ELSE u.l END AS fl, CASE WHEN red.cell IS NULL OR u IS NULL THEN fc ELSE u.c END AS fc
  FROM s0 LEFT JOIN red ON red.level = fl AND red.cell = fc LEFT JOIN up ON up.level = fl AND up.cell = fc)
SELECT s1.level, s1.cell, CASE WHEN red.cell IS NULL OR u IS NULL THEN fl ELSE u.l END AS from_level, CASE WHEN red.cell IS NULL OR u IS NULL THEN fc ELSE u.c END AS from_cell
  FROM s1 LEFT JOIN red ON red.level = fl AND red.cell = fc LEFT JOIN up ON up.level = fl AND up.cell = fc"""


@query("read_through", _THROUGH)
def read_through(spark, d):
    fc, b = ship_cube(spark, d)
    cells = fc.select("level", "cell").distinct()
    pairs = ship_pairs(b, cells)
    return C.read_through(cells, C.redundant_cells(C.phi_kl(fc, pairs), TAU), pairs, 2)


@query("layered_cells", f"{CELLS}, ice AS ({ICE}) SELECT level, cell, n FROM ice WHERE level IN ('2|1|1|0', '1|1|0|0', '0|0|0|0')")
def layered_cells(spark, d):
    b = ship(spark, d)
    plan = C.LayerPlan(b.spec, minimum=(2, 1, 1, 0), observed=(0, 0, 0, 0), popular=((1, 1, 0, 0),))
    return C.all_cells(b, plan.levels()).where(F.col("n") >= delta_of(b))


@query("slice_cell", f"{CUBE} SELECT *, 'region/1' AS path_level FROM cube WHERE level = '1|1|0|0' AND cell LIKE 'ASIA|%'")
def slice_cell(spark, d):
    fc, b = ship_cube(spark, d)
    return C.PathCube(b, fc).slice((1, 1, 0, 0), "home", "ASIA", "region/1")


@query("drill_down", f"{CUBE} SELECT *, 'region/1' AS path_level FROM cube WHERE level = '1|1|0|0' AND cell LIKE '%|urgent|*|*'")
def drill_down(spark, d):
    fc, b = ship_cube(spark, d)
    return C.PathCube(b, fc).drill((0, 1, 0, 0), "*|urgent|*|*", "home", "region/1")


@query("roll_up", f"{CUBE} SELECT *, 'region/1' AS path_level FROM cube WHERE level = '1|0|0|0'")
def roll_up(spark, d):
    fc, b = ship_cube(spark, d)
    return C.PathCube(b, fc).rollup((1, 1, 0, 0), (1, 0, 0, 0), "region/1")


@query("dice_cells", f"{CUBE} SELECT *, 'region/1' AS path_level FROM cube WHERE level = '1|1|0|0' AND (cell LIKE 'ASIA|urgent%' OR cell LIKE 'EUROPE|urgent%')")
def dice_cells(spark, d):
    fc, b = ship_cube(spark, d)
    return C.PathCube(b, fc).dice((1, 1, 0, 0), "region/1", lambda c: F.get(c, F.lit(0)).isin("ASIA", "EUROPE") & (F.get(c, F.lit(1)) == "urgent"))


@query("deviating_cells", f"{_KL} SELECT level, cell, round(max(phi), 6) AS phi FROM kl GROUP BY level, cell ORDER BY max(phi), level, cell LIMIT 5")
def deviating_cells(spark, d):
    fc, b = ship_cube(spark, d)
    phi = C.phi_kl(fc, ship_pairs(b, fc.select("level", "cell").distinct()))
    return C.deviating_cells(phi, 5).withColumn("phi", F.round("phi", 6))


@query("cube_size", f"{CUBE} SELECT 'region/1' AS path_level, count(DISTINCT level || cell) AS n_cells, count(DISTINCT level || cell || '#' || node) AS n_nodes, count(*) AS n_rows FROM cube")
def cube_size(spark, d):
    return C.cube_size(ship_cube(spark, d)[0])


_IN_CELLS = f"""{SHIP_STAGES},{LEVELS}, ice AS ({ICE}),
top_cells AS (SELECT c.level, c.cell, s.* FROM ship_top s JOIN ship_cells c USING (tid) WHERE c.level IN {_PICK} AND (c.level, c.cell) IN (SELECT (level, cell) FROM ice))"""


@query("cube_exceptions_from_patterns", f"{_IN_CELLS},{exceptions_sql(DELTA, of='top_cells', key='level, cell, ')}")
def cube_exceptions_from_patterns(spark, d):
    """The exceptions of all cells of four cuboids, their conditions read off the jointly mined patterns."""
    b = ship(spark, d)
    mined = M.mine_joint(b, delta_of(b), max_k=4)
    conds = M.pattern_conditions(mined, spark, "region", cells=True).where((F.size("cond") == 1) & F.col("level").isin([C.level_name(x) for x in _OBSERVED]))
    cells = C.iceberg_cells(b, delta_of(b)).select(*C.CELL)
    rows = C.with_cells(ship_top(spark, d, b)[0], b.spec, _OBSERVED, "w", "path").join(cells, C.CELL, "left_semi")
    got = X.exceptions_from_patterns(rows, conds, "0.03", *C.CELL)
    return got.select("level", "cell", "kind", "node", X.show_condition(F.col("cond")).alias("cond"), "outcome", "cond_n", "out_n", "base_n", "node_n")


@query("cube_exceptions", f"{_IN_CELLS},{exceptions_sql(DELTA, of='top_cells', key='level, cell, ')}")
def cube_exceptions(spark, d):
    b = ship(spark, d)
    got = C.cube_exceptions(b, delta_of(b), "0.03", "region", _OBSERVED, max_cond=1)
    return got.select("level", "cell", "kind", "node", X.show_condition(F.col("cond")).alias("cond"), "outcome", "cond_n", "out_n", "base_n", "node_n")


_WITH_EXC = f"""{_KL},
top_cells AS (SELECT c.level, c.cell, s.* FROM ship_top s JOIN ship_cells c USING (tid) WHERE c.level IN {_PICK} AND (c.level, c.cell) IN (SELECT (level, cell) FROM ice)),
{exceptions_sql(DELTA, of='top_cells', key='level, cell, ', ending=', ex AS (SELECT * FROM dev')}),
xs AS (SELECT level, cell, kind, node, cond, outcome, out_n / cond_n - base_n / node_n AS far FROM ex),
own AS (SELECT level, cell, sum(abs(far)) AS t FROM xs GROUP BY ALL),
same AS (SELECT p.level, p.cell, p.parent_level, p.parent, sum(least(abs(c.far), abs(q.far))) AS m FROM kl p JOIN xs c USING (level, cell)
  JOIN xs q ON q.level = p.parent_level AND q.cell = p.parent AND q.kind = c.kind AND q.node = c.node AND q.cond = c.cond AND q.outcome = c.outcome AND sign(q.far) = sign(c.far) GROUP BY ALL),
sums AS (SELECT p.level, p.cell, p.parent_level, p.parent, p.phi, coalesce(s.m, 0) AS m, coalesce(c.t, 0) + coalesce(q.t, 0) - coalesce(s.m, 0) AS every FROM kl p
  LEFT JOIN own c USING (level, cell) LEFT JOIN own q ON q.level = p.parent_level AND q.cell = p.parent LEFT JOIN same s ON s.level = p.level AND s.cell = p.cell AND s.parent_level = p.parent_level AND s.parent = p.parent)
SELECT level, cell, parent_level, parent, round(0.8::DOUBLE * phi + 0.2::DOUBLE * CASE WHEN every > 0 THEN m / every ELSE 1 END, 6) AS phi FROM sums"""


@query("similarity_with_exceptions", _WITH_EXC)
def similarity_with_exceptions(spark, d):
    """Similarity over the full measure: a fifth of it is how far two cells agree on exceptions of one condition."""
    fc, b = ship_cube(spark, d)
    fc = fc.drop("path_level")
    phi = C.phi_kl(fc, ship_pairs(b, fc.select("level", "cell").distinct()))
    found = materialise(C.cube_exceptions(b, delta_of(b), "0.03", "region", _OBSERVED, max_cond=1), "exceptions")
    return C.with_exceptions(phi, found, 0.2).withColumn("phi", F.round("phi", 6))


# ---- the whole lattice: all item levels on all path levels ----------------------------------------
def whole_cube(spark, d):
    b = B.shipments(spark, d)
    return ship_cube(spark, d, b.spec.item_levels, [(c.name, keeps) for c in b.spec.cuts for keeps in (1, 0)])


_WHOLE = f"""{SHIP_STAGES},{LEVELS}, ice AS ({ICE}),
leaf AS (SELECT level, cell, node, CAST(pos AS INTEGER) AS depth, loc, dur, next AS nxt, count(*) AS n FROM ship_leaf JOIN ship_cells USING (tid) WHERE (level, cell) IN (SELECT (level, cell) FROM ice) GROUP BY level, cell, node, pos, loc, dur, next),
top AS (SELECT level, cell, node, CAST(pos AS INTEGER) AS depth, loc, dur, next AS nxt, count(*) AS n FROM ship_top JOIN ship_cells USING (tid) WHERE (level, cell) IN (SELECT (level, cell) FROM ice) GROUP BY level, cell, node, pos, loc, dur, next),
whole AS (SELECT level, cell, node, depth, loc, CAST(dur AS VARCHAR) AS dur, nxt, n, 'nation/1' AS path_level FROM leaf
  UNION ALL SELECT level, cell, node, depth, loc, '*', nxt, CAST(sum(n) AS BIGINT), 'nation/0' FROM leaf GROUP BY level, cell, node, depth, loc, nxt
  UNION ALL SELECT level, cell, node, depth, loc, CAST(dur AS VARCHAR), nxt, n, 'region/1' FROM top
  UNION ALL SELECT level, cell, node, depth, loc, '*', nxt, CAST(sum(n) AS BIGINT), 'region/0' FROM top GROUP BY level, cell, node, depth, loc, nxt)"""


def _parents() -> str:
    """Every level with each of its parents, as SQL pairs."""
    from itertools import product

    depths = [d.depth for d in B.SHIP_DIMS]
    return ", ".join(f"('{C.level_name(x)}', '{C.level_name(x[:i] + (x[i] - 1,) + x[i + 1 :])}')" for x in product(*[range(k + 1) for k in depths]) for i in range(len(x)) if x[i])


_WHOLE_KL = f"""{_WHOLE},
raw AS (SELECT path_level, level, cell, node, 'dwell' AS kind, dur AS outcome, n FROM whole UNION ALL SELECT path_level, level, cell, node, 'move', coalesce(nxt, '<stop>'), n FROM whole
  UNION ALL SELECT path_level, level, cell, '', 'move', loc, n FROM whole WHERE depth = 1),
outc AS (SELECT path_level, level, cell, node, kind, outcome, sum(n) AS n, sum(sum(n)) OVER (PARTITION BY path_level, level, cell, node, kind) AS total FROM raw GROUP BY path_level, level, cell, node, kind, outcome),
roots AS (SELECT path_level, level, cell, sum(n) AS root_n FROM whole WHERE depth = 1 GROUP BY ALL),
pairs AS (SELECT DISTINCT a.level, a.cell, b.level AS parent_level, b.cell AS parent FROM ship_cells a JOIN ship_cells b ON a.tid = b.tid
  AND (a.level, b.level) IN ({_parents()}) WHERE (a.level, a.cell) IN (SELECT (level, cell) FROM ice)),
kl AS (SELECT c.path_level, p.level, p.cell, p.parent_level, p.parent, exp(-greatest(sum(c.n * ln(c.n * q.total / (c.total * q.n))) / max(root_n), 0)) AS phi
  FROM pairs p JOIN outc c USING (level, cell) JOIN outc q ON q.path_level = c.path_level AND q.level = p.parent_level AND q.cell = p.parent AND q.node = c.node AND q.kind = c.kind AND q.outcome = c.outcome
  JOIN roots r ON r.path_level = c.path_level AND r.level = c.level AND r.cell = c.cell GROUP BY ALL)"""
_WHOLE_SQL = {
    "whole_similarity_kl": f"{_WHOLE_KL} SELECT path_level, level, cell, parent_level, parent, round(phi, 6) AS phi FROM kl",
    "whole_redundant_cells": f"{_WHOLE_KL} SELECT path_level, level, cell, round(min(phi), 6) AS phi FROM kl GROUP BY path_level, level, cell HAVING min(phi) > {TAU}",
    "whole_deviating_cells": f"""{_WHOLE_KL}, f AS (SELECT path_level, level, cell, max(phi) AS phi FROM kl GROUP BY ALL)
SELECT path_level, level, cell, round(phi, 6) AS phi FROM f QUALIFY row_number() OVER (PARTITION BY path_level ORDER BY phi, level, cell) <= 5""",
}


@query("whole_cube_flow_counts", f"{_WHOLE} SELECT * FROM whole")
def whole_cube_flow_counts(spark, d):
    return whole_cube(spark, d)[0].withColumn("dur", F.coalesce(F.col("dur").cast("string"), F.lit("*")))


@query("whole_cube_size", f"{_WHOLE} SELECT path_level, count(DISTINCT level || '#' || cell) AS n_cells, count(DISTINCT level || '#' || cell || '#' || node) AS n_nodes, count(*) AS n_rows FROM whole GROUP BY path_level")
def whole_cube_size(spark, d):
    parts = whole_spread(spark, d)[0].parts(PATH_LEVELS)
    return reduce(DataFrame.unionByName, [C.cube_size(part.withColumn("path_level", F.lit(at)), ("at",)) for at, part in parts])


PATH_LEVELS = [("nation", 1), ("nation", 0), ("region", 1), ("region", 0)]


def whole_spread(spark, d):
    """The whole lattice's frequent cells by number, and pairs of cells and parents."""
    b = ship(spark, d)
    spread = C.frequent_spread(b, delta_of(b))
    return spread, materialise(C.parent_pairs(spread.base, spread.named.select(*C.CELL)), "pairs")


def _whole_phi(spark, d, measure):
    """Similarity of all cells to their parents on all path levels; a path level is a part of its levels' names. Few rows: pairs of cells."""
    spread, pairs = whole_spread(spark, d)
    upward = spread.upward(pairs)
    phi = [spread.names(measure(spread, upward, *at)).withColumn("path_level", F.lit(f"{at[0]}/{at[1]}")) for at in PATH_LEVELS]
    phi = reduce(DataFrame.unionByName, [materialise(x, "phi") for x in phi])
    levels = spark.createDataFrame([(f"{c}/{keeps}",) for c, keeps in PATH_LEVELS], "path_level string")
    return _at(phi), _at(spread.named.crossJoin(levels)), _at(pairs.crossJoin(levels))


def _at(df):
    named = {c: F.concat_ws("@", c, "path_level") for c in ("level", "parent_level") if c in df.columns}
    return df.withColumns(named).drop("path_level")


def _whole(f, measure=N.facing_kl):
    """``f`` (similarities, cells, pairs of cells and parents) on the whole cube."""

    def run(spark, d):
        got = f(*_whole_phi(spark, d, measure))
        got = got.withColumn("path_level", F.split_part("level", F.lit("@"), F.lit(2)))
        got = got.withColumns({c: F.split_part(c, F.lit("@"), F.lit(1)) for c in got.columns if c in ("level", "parent_level", "from_level")})
        return got.withColumn("phi", F.round("phi", 6)) if "phi" in got.columns else got

    return run


def _whole_deviating(phi, *_):
    far = phi.groupBy(*C.CELL).agg(F.max("phi").alias("phi"))
    order = Window.partitionBy(F.split_part("level", F.lit("@"), F.lit(2))).orderBy("phi", *C.CELL)
    return far.withColumn("__r", F.row_number().over(order)).where("__r <= 5").drop("__r")


query("whole_similarity_kl", _WHOLE_SQL["whole_similarity_kl"])(_whole(lambda phi, *_: phi))
query("whole_similarity_js")(_whole(lambda phi, *_: phi, N.facing_js))
query("whole_similarity_cos")(_whole(lambda phi, *_: phi, N.facing_coemission))
query("whole_redundant_cells", _WHOLE_SQL["whole_redundant_cells"])(_whole(lambda phi, *_: C.redundant_cells(phi, TAU)))
query("whole_redundant_against_kept")(_whole(lambda phi, *_: C.redundant_against_kept(phi, TAU)))
query("whole_read_through")(_whole(lambda phi, cells, pairs: C.read_through(cells, C.redundant_cells(phi, TAU), pairs, 6)))
query("whole_deviating_cells", _WHOLE_SQL["whole_deviating_cells"])(_whole(_whole_deviating))


@query("whole_similarity_tv")
def whole_similarity_tv(spark, d):
    spread, pairs = whole_spread(spark, d)
    upward = spread.upward(pairs)
    parts = [spread.names(C.spread_tv(spread, c.name, upward)).withColumn("path_level", F.lit(f"{c.name}/1")) for c in spread.base.spec.cuts]
    return reduce(DataFrame.unionByName, parts).withColumn("phi", F.round("phi", 6))


@query("whole_cube_exceptions")
def whole_cube_exceptions(spark, d):
    """Conditions of any size, in all frequent cells, on both cuts."""
    b = ship(spark, d)
    spread = C.frequent_spread(b, delta_of(b))
    parts = [C.spread_exceptions(spread, delta_of(b), "0.03", c.name, None).withColumn("path_level", F.lit(f"{c.name}/1")) for c in b.spec.cuts]
    got = reduce(DataFrame.unionByName, parts)
    return got.select("level", "cell", "path_level", "kind", "node", X.show_condition(F.col("cond")).alias("cond"), "outcome", "cond_n", "out_n", "base_n", "node_n")


# ---- tokens and mining ----------------------------------------------------------------------------
_TOKENS = f"""{SHIP_STAGES},
tok AS (
  SELECT tid, 'home=' || home_1 AS t, 1 AS kind FROM ship_dims UNION ALL SELECT tid, 'home=' || home_1 || '/' || home_2, 1 FROM ship_dims
  UNION ALL SELECT tid, 'priority=' || priority_1, 2 FROM ship_dims UNION ALL SELECT tid, 'priority=' || priority_1 || '/' || priority_2, 2 FROM ship_dims
  UNION ALL SELECT tid, 'segment=' || segment_1, 3 FROM ship_dims UNION ALL SELECT tid, 'year=' || year_1, 4 FROM ship_dims
  UNION ALL SELECT tid, 'nation:' || node || ':' || CAST(dur AS VARCHAR), 5 FROM ship_leaf UNION ALL SELECT tid, 'nation:' || node || ':*', 5 FROM ship_leaf
  UNION ALL SELECT tid, 'region:' || node || ':' || CAST(dur AS VARCHAR), 6 FROM ship_top UNION ALL SELECT tid, 'region:' || node || ':*', 6 FROM ship_top)"""
_L1 = f"{_TOKENS}, l1 AS (SELECT t, kind, count(*) AS support FROM tok GROUP BY t, kind HAVING count(*) >= {DELTA})"
_FT = f"{_L1}, ft AS (SELECT tid, t, kind, regexp_replace(t, ':[^:]*$', '') AS place FROM tok WHERE t IN (SELECT t FROM l1))"
#: Two tokens that may stand in one pattern: not of one attribute, not of two cuts, not one place with and without dwell.
_PAIR = "{a}.t < {b}.t AND NOT ({a}.kind = {b}.kind AND {a}.kind < 5) AND NOT ({a}.kind >= 5 AND {b}.kind >= 5 AND ({a}.kind <> {b}.kind OR {a}.place = {b}.place))"


def name_of(t):
    stage = F.concat(t["owner"], F.lit(":"), t["code"], F.lit(":"), F.coalesce(t["dur"].cast("string"), F.lit("*")))
    return F.when(t["kind"] == "A", F.concat(t["owner"], F.lit("="), t["code"])).otherwise(stage)


@query("transactions", f"{_TOKENS} SELECT tid, string_agg(t, ' ' ORDER BY t) AS tokens FROM tok GROUP BY tid")
def transactions_query(spark, d):
    tx = K.transactions(B.shipments(spark, d))
    return tx.select("tid", F.array_join(F.array_sort(F.transform("tokens", name_of)), " ").alias("tokens"))


@query("l1_tokens", f"{_L1} SELECT t AS token, support FROM l1")
def l1_tokens(spark, d):
    b = ship(spark, d)
    got = K.count_tokens(K.transactions(b)).where(F.col("support") >= delta_of(b))
    return got.select(name_of({c: F.col(c) for c in K.FIELDS}).alias("token"), "support")


#: Conversations in digits: the opening role, then short or long.
_OPENING = {"system": "11", "user": "12", "assistant": "13"}


def _table3() -> str:
    opening = "CASE min_by(loc, pos) " + " ".join(f"WHEN '{k}' THEN '{v}'" for k, v in _OPENING.items()) + " ELSE '10' END"
    return f"""WITH {B.BASE_SQL['dia']}, x AS (SELECT tid, pos, coalesce(loc, '*') AS loc, coalesce(units, 0) AS units FROM dia_raw),
p AS (SELECT tid, pos, loc, '(' || string_agg(substr(loc, 1, 1), '') OVER (PARTITION BY tid ORDER BY pos ROWS UNBOUNDED PRECEDING) || ',' || CAST(units AS VARCHAR) || ')' AS t FROM x)
SELECT tid, {opening} || ',' || CASE WHEN count(*) <= 4 THEN '21' ELSE '22' END || ',' || string_agg(t, ',' ORDER BY pos) AS tokens FROM p GROUP BY tid"""


@query("table3_tokens", _table3())
def table3_tokens(spark, d):
    """Conversations in digits: attributes by dimension and depth digits, stages by place prefix and dwell."""
    rows = B.dialogs(spark, d).paths
    codes = F.create_map(*[F.lit(x) for kv in _OPENING.items() for x in kv])
    names = F.transform("path", lambda s: F.substring(s["loc"], 1, 1))
    stages = F.transform(F.sequence(F.lit(1), F.size("path")), lambda i: F.concat(F.lit("("), F.array_join(F.slice(names, F.lit(1), i), ""), F.lit(","), F.get("path", i - 1)["dur"].cast("string"), F.lit(")")))
    opening = F.coalesce(F.try_element_at(codes, F.col("opening_1")), F.lit("10"))
    return rows.select("tid", F.concat_ws(",", opening, F.when(F.col("turns_1") == "short", "21").otherwise("22"), F.array_join(stages, ",")).alias("tokens"))


def ship_mined(spark, d, **more):
    b = ship(spark, d)
    return M.mine_joint(b, delta_of(b), **more)


def _of_size(k):
    def run(spark, d):
        return ship_mined(spark, d, max_k=k).table(spark).where(F.col("k") == k).select("pattern", "support")

    return run


query("joint_k2", f"{_FT} SELECT a.t || ' & ' || b.t AS pattern, count(*) AS support FROM ft a JOIN ft b ON a.tid = b.tid AND {_PAIR.format(a='a', b='b')} GROUP BY a.t, b.t HAVING count(*) >= {DELTA}")(_of_size(2))
_K3 = f"""{_FT}, l2 AS (SELECT a.t AS x, b.t AS y FROM ft a JOIN ft b ON a.tid = b.tid AND {_PAIR.format(a='a', b='b')} GROUP BY a.t, b.t HAVING count(*) >= {DELTA}),
tw AS (SELECT a.tid, a.t AS x, b.t AS y FROM ft a JOIN ft b ON a.tid = b.tid AND a.t < b.t JOIN l2 ON l2.x = a.t AND l2.y = b.t)"""
query("joint_k3", f"""{_K3}
SELECT p.x || ' & ' || p.y || ' & ' || q.y AS pattern, count(*) AS support FROM tw p JOIN tw q ON p.tid = q.tid AND p.x = q.x AND p.y < q.y JOIN l2 ON l2.x = p.y AND l2.y = q.y
GROUP BY p.x, p.y, q.y HAVING count(*) >= {DELTA}""")(_of_size(3))


@query("joint_by_join", f"{_FT} SELECT a.t || ' & ' || b.t AS pattern, count(*) AS support FROM ft a JOIN ft b ON a.tid = b.tid AND {_PAIR.format(a='a', b='b')} GROUP BY a.t, b.t HAVING count(*) >= {DELTA}")
def joint_by_join(spark, d):
    return ship_mined(spark, d, strategy="join", max_k=2).table(spark).where("k = 2").select("pattern", "support")


_ALL = f"""{_K3}, l3 AS (SELECT p.x, p.y, q.y AS z, count(*) AS n FROM tw p JOIN tw q ON p.tid = q.tid AND p.x = q.x AND p.y < q.y JOIN l2 ON l2.x = p.y AND l2.y = q.y GROUP BY p.x, p.y, q.y HAVING count(*) >= {DELTA}),
th AS (SELECT p.tid, p.x, p.y, q.y AS z FROM tw p JOIN tw q ON p.tid = q.tid AND p.x = q.x AND p.y < q.y JOIN l3 ON l3.x = p.x AND l3.y = p.y AND l3.z = q.y),
l4 AS (SELECT a.x, a.y, a.z, b.z AS u, count(*) AS n FROM th a JOIN th b ON a.tid = b.tid AND a.x = b.x AND a.y = b.y AND a.z < b.z JOIN l2 ON l2.x = a.z AND l2.y = b.z GROUP BY ALL HAVING count(*) >= {DELTA}),
fo AS (SELECT a.tid, a.x, a.y, a.z, b.z AS u FROM th a JOIN th b ON a.tid = b.tid AND a.x = b.x AND a.y = b.y AND a.z < b.z JOIN l4 ON l4.x = a.x AND l4.y = a.y AND l4.z = a.z AND l4.u = b.z),
l5 AS (SELECT a.x, a.y, a.z, a.u, b.u AS v, count(*) AS n FROM fo a JOIN fo b ON a.tid = b.tid AND a.x = b.x AND a.y = b.y AND a.z = b.z AND a.u < b.u JOIN l2 ON l2.x = a.u AND l2.y = b.u GROUP BY ALL HAVING count(*) >= {DELTA})
SELECT CAST(1 AS INTEGER) AS k, t AS pattern, support FROM l1
UNION ALL SELECT 2, a.t || ' & ' || b.t, count(*) FROM ft a JOIN ft b ON a.tid = b.tid AND {_PAIR.format(a='a', b='b')} GROUP BY a.t, b.t HAVING count(*) >= {DELTA}
UNION ALL SELECT 3, x || ' & ' || y || ' & ' || z, n FROM l3
UNION ALL SELECT 4, x || ' & ' || y || ' & ' || z || ' & ' || u, n FROM l4
UNION ALL SELECT 5, x || ' & ' || y || ' & ' || z || ' & ' || u || ' & ' || v, n FROM l5"""


@query("joint_all", _ALL)
def joint_all(spark, d):
    return ship_mined(spark, d).table(spark).select("k", "pattern", "support")


@query("unpruned_k2", f"{_FT} SELECT a.t || ' & ' || b.t AS pattern, count(*) AS support FROM ft a JOIN ft b ON a.tid = b.tid AND a.t < b.t GROUP BY a.t, b.t HAVING count(*) >= {DELTA}")
def unpruned_k2(spark, d):
    b = ship(spark, d)
    return M.mine_unpruned(b, delta_of(b), max_k=2).table(spark).where("k = 2").select("pattern", "support")


@query("percell_k2", f"""{_FT},{LEVELS}, ice AS ({ICE}),
oc AS (SELECT level || '#' || cell AS cell, tid FROM ship_cells WHERE (level, cell) IN (SELECT (level, cell) FROM ice)),
st AS (SELECT * FROM ft WHERE kind >= 5)
SELECT oc.cell, a.t AS stages, count(*) AS support FROM oc JOIN st a USING (tid) GROUP BY oc.cell, a.t HAVING count(*) >= {DELTA}
UNION ALL SELECT oc.cell, a.t || ' & ' || b.t, count(*) FROM oc JOIN st a USING (tid) JOIN st b ON a.tid = b.tid AND {_PAIR.format(a='a', b='b')} GROUP BY oc.cell, a.t, b.t HAVING count(*) >= {DELTA}""")
def percell_k2(spark, d):
    b = ship(spark, d)
    got, known, _ = M.percell_patterns(b, delta_of(b), max_k=2)
    names = F.array(*[F.lit(known.show(i)) for i in range(known.size)])
    stages = F.array_join(F.array_sort(F.transform("pat", lambda i: F.get(names, i))), " & ")
    return got.select(F.concat_ws("#", "level", "cell").alias("cell"), stages.alias("stages"), F.col("n").alias("support"))


@query("cell_segments")
def cell_segments(spark, d):
    return M.split_patterns(ship_mined(spark, d), spark)


@query("mining_metrics")
def mining_metrics(spark, d):
    return ship_mined(spark, d).metrics_table(spark).drop("seconds")


@query("partitioned_k2", f"{_FT} SELECT a.t || ' & ' || b.t AS pattern, count(*) AS support FROM ft a JOIN ft b ON a.tid = b.tid AND {_PAIR.format(a='a', b='b')} GROUP BY a.t, b.t HAVING count(*) >= {DELTA}")
def partitioned_k2(spark, d):
    b = ship(spark, d)
    return M.mine_partitioned(b, delta_of(b)).table(spark).where("k = 2").select("pattern", "support")


@query("fpgrowth_demo")
def fpgrowth_demo(spark, d):
    got = M.mine_fpgrowth(B.demo(spark), 4)
    return spark.createDataFrame([(len(p), " & ".join(p), n) for p, n in got.items()], "k int, pattern string, support long")


@query("bruteforce_demo")
def bruteforce_demo(spark, d):
    b = B.customers(spark, d)
    got = M.mine_bruteforce(b, delta_of(b))
    return spark.createDataFrame([(len(p), " & ".join(p), n) for p, n in got.items()], "k int, pattern string, support long")


_SEQ = f"""{SHIP_STAGES},
s1 AS (SELECT DISTINCT tid, loc AS sequence FROM ship_top),
s2 AS (SELECT DISTINCT a.tid, a.loc || '>' || b.loc AS sequence FROM ship_top a JOIN ship_top b ON a.tid = b.tid AND a.pos < b.pos),
s3 AS (SELECT DISTINCT a.tid, a.loc || '>' || b.loc || '>' || c.loc AS sequence FROM ship_top a JOIN ship_top b ON a.tid = b.tid AND a.pos < b.pos JOIN ship_top c ON a.tid = c.tid AND b.pos < c.pos)
SELECT sequence, count(*) AS n FROM (SELECT * FROM s1 UNION ALL SELECT * FROM s2 UNION ALL SELECT * FROM s3) GROUP BY sequence HAVING count(*) >= {DELTA}"""


@query("prefixspan_places", _SEQ)
def prefixspan_places(spark, d):
    b = ship(spark, d)
    return M.mine_prefixspan(b, delta_of(b), "region", 3)


@query("tid_volume", f"{CELLS}, ice AS ({ICE}) SELECT CAST(sum(n) AS BIGINT) AS tid_entries, count(*) AS n_cells, (SELECT count(*) FROM ship_dims) AS n_paths FROM ice")
def tid_volume(spark, d):
    b = ship(spark, d)
    return M.tid_volume(b, delta_of(b))
