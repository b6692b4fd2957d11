"""Queries of the surrounding operators: scans, joins, aggregates, windows, sets, scalars, functions and streams."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from pathcube.functions import paths as P
from pathcube.functions import udfs
from pathcube.operators import miner as M
from pathcube.operators import tree as T
from pathcube.operators.meet import copresence
from pathcube.plans.methods import _FT, _PAIR, CELLS, DELTA, ICE, SHIP, SHIP_STAGES, delta_of, ship_mined, ship_top
from pathcube.sources import bases as B
from pathcube.sources import synth as S
from pathcube.sources.store import materialise
from pathcube.sources.tables import as_struct_json, read_readings, table, write_bucketed, write_csv, write_cube, write_json
from pathcube.streaming import stream

QUERIES, SQL = {}, {}


def query(name, sql=None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


SES = f"WITH {B.BASE_SQL['ses']}"


@query("scan_prune_filter", "SELECT event_type, ts, value FROM events WHERE event_type = 'purchase' AND ts >= TIMESTAMP '2024-01-10' AND ts < TIMESTAMP '2024-01-20'")
def scan_prune_filter(spark, d):
    day = lambda x: F.lit(x).cast("timestamp_ntz")
    return table(spark, d, "events").where((F.col("event_type") == "purchase") & (F.col("ts") >= day("2024-01-10")) & (F.col("ts") < day("2024-01-20"))).select("event_type", "ts", "value")


@query("path_predicates", f"""{SHIP_STAGES}, p AS (SELECT tid, list(loc ORDER BY pos) AS l FROM ship_top GROUP BY tid)
SELECT tid FROM p WHERE list_contains(l, 'ASIA') AND l[1] = 'EUROPE' AND l[-1] <> 'EUROPE' AND len(l) BETWEEN 3 AND 5
  AND list_position(l, 'ASIA') > 0 AND len(l) + 1 - list_position(list_reverse(l), 'AFRICA') > list_position(l, 'ASIA') AND list_contains(l, 'AFRICA')""")
def path_predicates(spark, d):
    paths, _ = ship_top(spark, d)
    p = F.col("path")
    return paths.where(P.visits(p, "ASIA") & P.starts_with(p, "EUROPE") & ~P.ends_with(p, "EUROPE") & P.length_between(p, 3, 5) & P.visits_before(p, "ASIA", "AFRICA")).select("tid")


# ---- joins ----------------------------------------------------------------------------------------
@query("join_dims_broadcast", "SELECT n_name, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
def join_dims_broadcast(spark, d):
    nation = F.broadcast(table(spark, d, "nation"))  # 25 rows at every scale
    sup = table(spark, d, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name")
    return table(spark, d, "lineitem").select("l_suppkey").join(sup, F.col("l_suppkey") == F.col("s_suppkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@query("join_tag_sortmerge", "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority")
def join_tag_sortmerge(spark, d):
    o, line = table(spark, d, "orders").select("o_orderkey", "o_orderpriority"), table(spark, d, "lineitem").select("l_orderkey")
    return o.hint("merge").join(line, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query("join_semi_frequent", f"{CELLS}, ice AS ({ICE}) SELECT tid, cell FROM ship_cells WHERE level = '2|1|0|0' AND (level, cell) IN (SELECT (level, cell) FROM ice)")
def join_semi_frequent(spark, d):
    from pathcube.operators import cube as C

    b = B.shipments(spark, d)
    rows = C.with_cells(b.paths, b.spec, [(2, 1, 0, 0)], "tid")
    return rows.join(C.iceberg_cells(b, delta_of(b)), C.CELL, "left_semi").select("tid", "cell")


@query("join_anti_pruned", f"{CELLS}, ice AS ({ICE}) SELECT DISTINCT level, cell FROM ship_cells WHERE level = '2|2|0|0' AND (level, cell) NOT IN (SELECT (level, cell) FROM ice)")
def join_anti_pruned(spark, d):
    from pathcube.operators import cube as C

    b = B.shipments(spark, d)
    return C.all_cells(b, [(2, 2, 0, 0)]).join(C.iceberg_cells(b, delta_of(b)), C.CELL, "left_anti").select(*C.CELL)


@query("join_full_contrast", f"""{SHIP_STAGES}, x AS (SELECT node, year_1 FROM ship_top JOIN ship_dims USING (tid)),
a AS (SELECT node, count(*) AS n_a FROM x WHERE year_1 = '1995' GROUP BY node), b AS (SELECT node, count(*) AS n_b FROM x WHERE year_1 = '2001' GROUP BY node)
SELECT coalesce(a.node, b.node) AS node, coalesce(n_a, 0) AS n_a, coalesce(n_b, 0) AS n_b FROM a FULL OUTER JOIN b ON a.node = b.node""")
def join_full_contrast(spark, d):
    paths, _ = ship_top(spark, d)
    of = lambda y, n: T.nodes(T.flow_counts(paths.where(F.col("year_1") == y))).select("node", F.col("n").alias(n))
    return of("1995", "n_a").join(of("2001", "n_b"), "node", "full_outer").na.fill(0, ["n_a", "n_b"])


LADDER = [(0, 30, "month"), (30, 180, "half"), (180, 720, "years"), (720, 100000, "long")]


@query("join_range_ladder", f"""{SHIP}, lad(low, high, band) AS (VALUES {', '.join(str(x) for x in LADDER)})
SELECT band, count(*) AS n FROM ship_raw JOIN lad ON units >= low AND units < high GROUP BY band""")
def join_range_ladder(spark, d):
    stages = B.shipments(spark, d).paths.select(F.explode("path.dur").alias("units"))
    lad = spark.createDataFrame(LADDER, "low int, high int, band string")
    return stages.join(F.broadcast(lad), (F.col("units") >= F.col("low")) & (F.col("units") < F.col("high"))).groupBy("band").agg(F.count(F.lit(1)).alias("n"))


@query("join_interval_copresence", f"""{SES}, s AS (SELECT split_part(tid, '|', 1) AS usr, loc, t_in, t_out FROM ses_stay)
SELECT a.usr AS a, b.usr AS b, a.loc, greatest(a.t_in, b.t_in) AS since FROM s a JOIN s b ON a.loc = b.loc AND a.usr < b.usr AND a.t_in <= b.t_out AND b.t_in <= a.t_out""")
def join_interval_copresence(spark, d):
    stays = B.session_stays(spark, d).select(F.split("epc", "\\|")[0].alias("usr"), "loc", "t_in", "t_out")
    return copresence(materialise(stays, "stays"))


_ASOF = """SELECT event_id, prev FROM (SELECT event_id, event_type, ts, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM events) WHERE event_type = 'purchase'"""


@query("join_asof_last_place", _ASOF)
def join_asof_last_place(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events").withColumn("prev", F.lag("event_type").over(w)).where("event_type = 'purchase'").select("event_id", "prev")


@query("join_asof_by_max", _ASOF)
def join_asof_by_max(spark, d):
    """The latest earlier row as a running maximum of (ts, event_id, event_type): one sort per user, no pairs."""
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    e = table(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    rows = e.withColumn("last", F.max(F.struct("ts", "event_id", "event_type")).over(before))
    return rows.where("event_type = 'purchase'").select("event_id", F.col("last.event_type").alias("prev"))


@query("join_cross_levels", "SELECT item, path FROM (SELECT DISTINCT c_mktsegment AS item FROM customer), (SELECT DISTINCT event_type AS path FROM events)")
def join_cross_levels(spark, d):
    items = table(spark, d, "customer").select(F.col("c_mktsegment").alias("item")).distinct()
    return items.crossJoin(F.broadcast(table(spark, d, "events").select(F.col("event_type").alias("path")).distinct()))


# ---- aggregates -----------------------------------------------------------------------------------
@query("agg_partial_final", f"{SHIP_STAGES} SELECT loc, count(*) AS n, CAST(sum(dur) AS BIGINT) AS total, min(dur) AS low, max(dur) AS high FROM ship_leaf GROUP BY loc")
def agg_partial_final(spark, d):
    b = B.shipments(spark, d)
    s = T.rolled(b.paths, b.spec, b.spec.cuts[0]).select(F.explode("path").alias("s")).select("s.*")
    return s.groupBy("loc").agg(F.count(F.lit(1)).alias("n"), F.sum("dur").alias("total"), F.min("dur").alias("low"), F.max("dur").alias("high"))


@query("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
def agg_distinct(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"))


@query("agg_conditional", "SELECT user_id, count(*) FILTER (WHERE event_type = 'view') AS views, count(*) FILTER (WHERE event_type = 'purchase') AS buys FROM events GROUP BY user_id")
def agg_conditional(spark, d):
    return table(spark, d, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "view").alias("views"), F.count_if(F.col("event_type") == "purchase").alias("buys"))


def _grouped(kind):
    def run(spark, d):
        table(spark, d, "orders").select("o_orderpriority", "o_orderstatus").createOrReplaceTempView("o_view")
        return spark.sql(f"SELECT o_orderpriority AS p, o_orderstatus AS s, CAST(grouping_id(o_orderpriority, o_orderstatus) AS BIGINT) AS g, count(*) AS n FROM o_view GROUP BY {kind}")

    return run


for _name, _kind in (("agg_grouping_sets", "GROUPING SETS ((o_orderpriority), (o_orderstatus), ())"), ("agg_cube", "CUBE (o_orderpriority, o_orderstatus)"), ("agg_rollup", "ROLLUP (o_orderpriority, o_orderstatus)")):
    query(_name, f"SELECT o_orderpriority AS p, o_orderstatus AS s, CAST(grouping_id(o_orderpriority, o_orderstatus) AS BIGINT) AS g, count(*) AS n FROM orders GROUP BY {_kind}")(_grouped(_kind))


@query("agg_percentiles", f"{SHIP} SELECT top, quantile_cont(CAST(units AS DOUBLE), 0.5) AS p50, quantile_cont(CAST(units AS DOUBLE), 0.9) AS p90 FROM ship_raw GROUP BY top")
def agg_percentiles(spark, d):
    b = B.shipments(spark, d)
    s = b.paths.select(F.explode("path").alias("s")).select(b.spec.cuts[1].of(F.col("s.loc")).alias("top"), F.col("s.dur").alias("units"))
    return s.groupBy("top").agg(F.percentile("units", F.lit(0.5)).alias("p50"), F.percentile("units", F.lit(0.9)).alias("p90"))


@query("agg_approx_distinct")
def agg_approx_distinct(spark, d):
    return T.explode_nodes(B.shipments(spark, d).paths).groupBy("depth").agg(F.approx_count_distinct("node", 0.02).alias("nodes"))


@query("agg_correlation", "SELECT round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem")
def agg_correlation(spark, d):
    return table(spark, d, "lineitem").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"))


# ---- windows and top-k ----------------------------------------------------------------------------
_USERS = "(SELECT user_id, count(*) AS n FROM events GROUP BY user_id)"


@query("win_rank", f"SELECT user_id, n, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr, round(percent_rank() OVER w, 9) AS pr FROM {_USERS} WINDOW w AS (ORDER BY n DESC)")
def win_rank(spark, d):
    """Ranks of the distinct counts are windowed, not the users: a count is at most a user's events, whatever the number of users."""
    users = table(spark, d, "events").groupBy("user_id").agg(F.count(F.lit(1)).alias("n"))
    w = Window.orderBy(F.col("n").desc())
    ranked = users.groupBy("n").agg(F.count(F.lit(1)).alias("m")).select(
        "n", (F.sum("m").over(w) - F.col("m") + 1).cast("int").alias("r"), F.dense_rank().over(w).alias("dr"), F.sum("m").over(Window.partitionBy()).alias("all")
    )
    return users.join(ranked, "n").select("user_id", "n", "r", "dr", F.round(F.when(F.col("all") > 1, (F.col("r") - 1) / (F.col("all") - 1)).otherwise(0.0), 9).alias("pr"))


_W = "WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"


@query("win_lag_lead", f"SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after, first_value(event_type) OVER w AS first FROM events {_W}")
def win_lag_lead(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"), F.first("event_type").over(w).alias("first"))


@query("win_rows_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n, max(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS top FROM events")
def win_rows_frame(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return table(spark, d, "events").select("event_id", F.count(F.lit(1)).over(w).alias("n"), F.max("value").over(w).alias("top"))


@query("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range_frame(spark, d):
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
    return table(spark, d, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp"))).select("event_id", F.count(F.lit(1)).over(w).alias("n"))


@query("win_ntile", f"SELECT user_id, CAST(ntile(4) OVER (ORDER BY n DESC, user_id) AS INTEGER) AS band FROM {_USERS}")
def win_ntile(spark, d):
    """Users are numbered inside the windows of equal counts; sums over the distinct counts place the windows."""
    users = table(spark, d, "events").groupBy("user_id").agg(F.count(F.lit(1)).alias("n"))
    w = Window.orderBy(F.col("n").desc())
    sums = users.groupBy("n").agg(F.count(F.lit(1)).alias("m")).select("n", (F.sum("m").over(w) - F.col("m")).alias("before"), F.sum("m").over(Window.partitionBy()).alias("all"))
    at = (F.col("before") + F.row_number().over(Window.partitionBy("n").orderBy("user_id")) - 1).alias("at")
    placed = users.join(sums, "n").select("user_id", "all", at)
    # the first all % 4 bands hold one more
    small, rest = F.floor(F.col("all") / 4), F.col("all") % 4
    long = rest * (small + 1)
    band = F.when(F.col("at") < long, F.floor(F.col("at") / (small + 1))).otherwise(rest + F.floor((F.col("at") - long) / F.greatest(small, F.lit(1))))
    return placed.select("user_id", (band + 1).cast("int").alias("band"))


@query("topk_paths_global", f"{SHIP_STAGES}, p AS (SELECT tid, string_agg(loc, '>' ORDER BY pos) AS path FROM ship_top GROUP BY tid) SELECT path, count(*) AS n FROM p GROUP BY path ORDER BY n DESC, path LIMIT 10")
def topk_paths_global(spark, d):
    paths, _ = ship_top(spark, d)
    rows = paths.groupBy(F.array_join(P.places(F.col("path")), P.SEP).alias("path")).agg(F.sum("w").alias("n"))
    return rows.orderBy(F.col("n").desc(), "path").limit(10)


@query("topk_paths_per_cell", f"""{SHIP_STAGES}, s AS (SELECT home_1, node, count(*) AS n FROM ship_top JOIN ship_dims USING (tid) WHERE next IS NULL GROUP BY home_1, node),
a AS (SELECT home_1, count(*) AS all_n FROM ship_dims GROUP BY home_1), r AS (SELECT *, row_number() OVER (PARTITION BY home_1 ORDER BY n DESC, node) AS rank FROM s)
SELECT home_1, CAST(rank AS INTEGER) AS rank, node, n, n / all_n AS p FROM r JOIN a USING (home_1) WHERE rank <= 3""")
def topk_paths_per_cell(spark, d):
    paths, _ = ship_top(spark, d)
    return T.typical_paths(T.flow_counts(paths, "home_1"), 3, "home_1")


@query("topk_slowest_places", f"{SHIP_STAGES} SELECT loc, sum(dur) / count(*) AS mean FROM ship_leaf WHERE dur >= 0 GROUP BY loc ORDER BY mean DESC, loc LIMIT 5")
def topk_slowest_places(spark, d):
    b = B.shipments(spark, d)
    s = T.rolled(b.paths, b.spec, b.spec.cuts[0]).select(F.explode("path").alias("s")).select("s.*").where("dur >= 0")
    return s.groupBy("loc").agg((F.sum("dur") / F.count(F.lit(1))).alias("mean")).orderBy(F.col("mean").desc(), "loc").limit(5)


# ---- sets -----------------------------------------------------------------------------------------
def _demo_tables(spark):
    b = B.demo(spark)
    joint = M.mine_joint(b, 3)
    one = spark.createDataFrame([(c, " & ".join(s), n) for (c, s), n in M.cell_of(joint).items()], "cell string, stages string, support long")
    two = spark.createDataFrame([(c, " & ".join(s), n) for (c, s), n in M.mine_percell(b, 3).items()], "cell string, stages string, support long")
    return one, two


@query("set_union_levels", f"""{_FT} SELECT CAST(1 AS INTEGER) AS k, t AS pattern, support FROM l1
UNION ALL SELECT 2, a.t || ' & ' || b.t, count(*) FROM ft a JOIN ft b ON a.tid = b.tid AND {_PAIR.format(a='a', b='b')} GROUP BY a.t, b.t HAVING count(*) >= {DELTA}""")
def set_union_levels(spark, d):
    t = ship_mined(spark, d, max_k=2).table(spark)
    return t.where("k = 1").unionByName(t.where("k = 2")).select("k", "pattern", "support")


@query("set_intersect_miners")
def set_intersect_miners(spark, d):
    one, two = _demo_tables(spark)
    return one.intersectAll(two)


@query("set_except_miners", "SELECT '' AS cell, '' AS stages, CAST(0 AS BIGINT) AS support WHERE false")
def set_except_miners(spark, d):
    one, two = _demo_tables(spark)
    return one.exceptAll(two).unionByName(two.exceptAll(one))


# ---- scalars and functions ------------------------------------------------------------------------
@query("fn_string", "SELECT o_orderkey, split_part(o_orderpriority, '-', 2) AS word, concat_ws('/', o_orderstatus, o_orderpriority) AS both, starts_with(o_orderpriority, '1') AS urgent, translate(o_orderstatus, 'FOP', 'xyz') AS t FROM orders")
def fn_string(spark, d):
    return table(spark, d, "orders").select("o_orderkey", F.split_part("o_orderpriority", F.lit("-"), F.lit(2)).alias("word"), F.concat_ws("/", "o_orderstatus", "o_orderpriority").alias("both"), F.startswith("o_orderpriority", F.lit("1")).alias("urgent"), F.translate("o_orderstatus", "FOP", "xyz").alias("t"))


@query("fn_date", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, strftime(o_orderdate, '%Y-%m') AS ym, CAST(date_diff('day', TIMESTAMP '1995-01-01', o_orderdate) AS INTEGER) AS days FROM orders")
def fn_date(spark, d):
    t = F.col("o_orderdate")
    return table(spark, d, "orders").select("o_orderkey", F.year(t).alias("y"), F.quarter(t).alias("q"), F.date_format(t, "yyyy-MM").alias("ym"), F.datediff(t, F.lit("1995-01-01").cast("date")).alias("days"))


@query("fn_math", "SELECT event_id, round(ln(value + 1), 6) AS l, CAST(floor(value / 10) AS BIGINT) AS b, least(value, 50.0) AS c, md5(CAST(event_id AS VARCHAR)) AS h FROM events WHERE value IS NOT NULL")
def fn_math(spark, d):
    v = F.col("value")
    return table(spark, d, "events").where("value is not null").select("event_id", F.round(F.log(v + 1), 6).alias("l"), F.floor(v / 10).alias("b"), F.least(v, F.lit(50.0)).alias("c"), F.md5(F.col("event_id").cast("string")).alias("h"))


@query("fn_array", f"{SHIP_STAGES}, p AS (SELECT tid, list(loc ORDER BY pos) AS l, list(dur ORDER BY pos) AS d FROM ship_top GROUP BY tid) SELECT tid, CAST(len(l) AS INTEGER) AS n, l[1] AS first, array_to_string(list_sort(list_distinct(l)), ',') AS uniq, CAST(coalesce(list_sum(list_filter(d, lambda x: x > 0)), 0) AS BIGINT) AS total FROM p")
def fn_array(spark, d):
    paths, _ = ship_top(spark, d)
    l, dur = P.places(F.col("path")), F.transform("path", lambda s: s["dur"])  # noqa: E741
    pos = F.filter(dur, lambda x: x > 0)
    total = F.aggregate(pos, F.lit(0).cast("long"), lambda a, x: a + x)
    return paths.select("tid", F.size(l).alias("n"), F.get(l, F.lit(0)).alias("first"), F.array_join(F.array_sort(F.array_distinct(l)), ",").alias("uniq"), total.alias("total"))


@query("fn_map", "SELECT event_id, CASE event_type WHEN 'view' THEN 'browse' WHEN 'click' THEN 'browse' WHEN 'error' THEN 'fault' ELSE 'commit' END AS kind FROM events")
def fn_map(spark, d):
    from pathcube.spec import Cut

    return table(spark, d, "events").select("event_id", Cut("kind", B.EVENT_GROUPS).of(F.col("event_type")).alias("kind"))


@query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def fn_json(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("udf_merge_runs", f"{SHIP_STAGES} SELECT tid, string_agg(loc, '>' ORDER BY pos) AS path FROM ship_top GROUP BY tid")
def udf_merge_runs(spark, d):
    udfs.register(spark)
    b = B.shipments(spark, d)
    cut = b.spec.cuts[1]
    b.paths.select("tid", F.transform("path", lambda s: cut.of(s["loc"])).alias("places")).createOrReplaceTempView("ship_places")
    return spark.sql("SELECT tid, array_join(merge_runs(places), '>') AS path FROM ship_places")


@query("udtf_path_stages", f"{SHIP_STAGES} SELECT tid, CAST(pos AS INTEGER) AS pos, loc, dur FROM ship_top")
def udtf_path_stages(spark, d):
    udfs.register(spark)
    paths, _ = ship_top(spark, d)
    paths.select("tid", P.show(F.col("path")).alias("path")).createOrReplaceTempView("ship_text")
    return spark.sql("SELECT t.tid, s.pos, s.loc, s.dur FROM ship_text t, LATERAL path_stages(t.path) s")


_ENT = f"""{SHIP_STAGES}, m AS (SELECT node, coalesce(next, '<stop>') AS nxt, count(*) AS n FROM ship_top GROUP BY ALL), s AS (SELECT *, n / sum(n) OVER (PARTITION BY node) AS p FROM m)
SELECT node, round(-sum(p * ln(p)), 6) AS entropy FROM s GROUP BY node"""


@query("udaf_tree_entropy", _ENT)
def udaf_tree_entropy(spark, d):
    t = T.transitions(T.flow_counts(ship_top(spark, d)[0]))
    return t.groupBy("node").agg(F.round(udfs.tree_entropy("n"), 6).alias("entropy"))


@query("node_entropy", _ENT)
def node_entropy(spark, d):
    return T.entropy(T.flow_counts(ship_top(spark, d)[0])).select("node", F.round(F.col("entropy"), 6).alias("entropy"))


_TV = f"""{SHIP_STAGES}, m AS (SELECT home_1, next, count(*) AS n FROM ship_top JOIN ship_dims USING (tid) WHERE pos = 1 AND next IS NOT NULL GROUP BY home_1, next),
p AS (SELECT h.home_1, r.r_name, coalesce(n, 0) / sum(coalesce(n, 0)) OVER (PARTITION BY h.home_1) AS p FROM (SELECT DISTINCT home_1 FROM m) h CROSS JOIN region r LEFT JOIN m ON m.home_1 = h.home_1 AND m.next = r.r_name)
SELECT a.home_1, b.home_1 AS other, round(1 - sum(abs(a.p - b.p)) / 2, 6) AS phi FROM p a JOIN p b ON a.home_1 < b.home_1 AND a.r_name = b.r_name GROUP BY a.home_1, b.home_1"""


@query("pandas_phi", _TV)
def pandas_phi(spark, d):
    paths, b = ship_top(spark, d)
    regions = sorted(set(b.spec.cuts[1].mapping.values()))
    t = T.transitions(T.flow_counts(paths, "home_1").where("depth = 1"), "home_1").groupBy("home_1").pivot("nxt", regions).agg(F.sum("n"))
    vec = F.array(*[F.coalesce(F.col(f"`{r}`"), F.lit(0)).cast("double") for r in regions])
    p = t.select("home_1", F.transform(vec, lambda x: x / F.aggregate(vec, F.lit(0.0), lambda a, y: a + y)).alias("p"))
    q = p.select(F.col("home_1").alias("other"), F.col("p").alias("q"))
    phi = udfs.pandas_phi(lambda a, c: 1 - sum(abs(x - y) for x, y in zip(a, c, strict=True)) / 2)
    return p.join(q, F.col("home_1") < F.col("other")).select("home_1", "other", F.round(phi("p", "q"), 6).alias("phi"))


# ---- generator ------------------------------------------------------------------------------------
SMALL = S.SynthSpec(n=2000, d=3, n_seq=12)


@query("synth_paths", S.synth_sql(SMALL, "SELECT c_custkey AS tid FROM customer"))
def synth_paths(spark, d):
    """A generated path for every customer."""
    rows = S.synth_rows(table(spark, d, "customer").select(F.col("c_custkey").alias("tid")), SMALL)
    return rows.select("tid", *SMALL.path_spec().columns(), P.show(F.col("path")).alias("path"))


@query("synth_source", f"SELECT tid, path FROM ({S.synth_sql(S.SynthSpec(n=300), 'SELECT s_suppkey AS tid FROM supplier')})")
def synth_source(spark, d):
    """Paths of the suppliers, whatever their number; those of other keys go."""
    spark.dataSource.register(S.SynthPathSource)
    keys = table(spark, d, "supplier").select(F.col("s_suppkey").alias("tid"))
    last = keys.agg(F.max("tid")).first()[0]
    made = spark.read.format("synthpaths").option("n", 0 if last is None else last + 1).load()
    return keys.join(made, "tid").select("tid", P.show(F.col("path")).alias("path"))


# ---- streams --------------------------------------------------------------------------------------
@query("stream_tumbling", "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, d):
    return stream.replay(stream.tumbling_places(stream.read_events(spark, stream.split_events(spark, d))), "complete")


@query("stream_sliding", "SELECT date_trunc('day', ts) - to_days(k) AS start, event_type, count(*) AS n FROM events, (VALUES (0), (1)) t(k) GROUP BY ALL")
def stream_sliding(spark, d):
    return stream.replay(stream.sliding_places(stream.read_events(spark, stream.split_events(spark, d))), "complete")


_SESSION = """WITH m AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w >= INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
r AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS part FROM m) SELECT min(ts) AS start, user_id, count(*) AS n FROM r GROUP BY user_id, part"""


@query("stream_session", _SESSION)
def stream_session(spark, d):
    return stream.replay(stream.tag_sessions(stream.read_events(spark, stream.split_events(spark, d))), "complete")


@query("session_windows", _SESSION)
def session_windows(spark, d):
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    w = F.session_window("ts", "6 hours")
    return e.groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "user_id", "n")


@query("stream_stateful_paths")
def stream_stateful_paths(spark, d):
    return stream.replay(stream.close_paths(stream.read_events(spark, stream.split_events(spark, d, 3))))


@query("closed_paths_batch", """WITH m AS (SELECT *, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER w) > 43200000000 THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
r AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS part FROM m),
v AS (SELECT *, lag(event_type) OVER (PARTITION BY user_id, part ORDER BY ts, event_id) IS DISTINCT FROM event_type AS moved FROM r)
SELECT user_id, epoch_us(min(ts)) AS start, count(*) FILTER (WHERE moved) AS n_stages, string_agg(event_type, '>' ORDER BY ts, event_id) FILTER (WHERE moved) AS path, epoch_us(max(ts)) - epoch_us(min(ts)) AS dwell_us FROM v GROUP BY user_id, part""")
def closed_paths_batch(spark, d):
    return stream.closed_paths_batch(table(spark, d, "events"))


@query("stream_counts_upkeep", f"{SES}, {B.stage_ctes('ses')} SELECT node, CAST(pos AS INTEGER) AS depth, loc, dur, next AS nxt, count(*) AS n FROM ses_leaf GROUP BY node, pos, loc, dur, next")
def stream_counts_upkeep(spark, d):
    """Closed paths arrive in files; each batch adds its own counts."""
    b = B.sessions(spark, d)
    folder = stream.shared_dir(spark) + "/closed-" + stream.uuid.uuid4().hex
    T.rolled(b.paths, b.spec, b.spec.cuts[0]).select("w", "path").repartition(3).write.parquet(folder)
    arriving = spark.readStream.schema("w long, path array<struct<loc:string,dur:int>>").option("maxFilesPerTrigger", 1).parquet(folder)
    return stream.CountsUpkeep(spark).run(arriving)


_LATE = """WITH b AS (SELECT (min(epoch_us(ts)) + max(epoch_us(ts))) // 2 AS middle FROM events),
w AS (SELECT max(epoch_us(ts)) // 1000 - 3600000 AS mark FROM events, b WHERE epoch_us(ts) <= middle AND event_type <> 'error')
SELECT event_type, count(*) AS n FROM events, b, w WHERE NOT (event_type = 'error' AND epoch_us(ts) <= middle AND epoch_us(ts) <= mark * 1000) GROUP BY event_type"""


@query("stream_late_rows", _LATE)
def stream_late_rows(spark, d):
    """Copies of one batch count once; rows that come a batch late and lie before the watermark are gone."""
    seen = stream.distinct_readings(stream.read_events(spark, stream.late_events(spark, d)))
    return stream.replay(seen.select("event_id", "event_type")).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("stream_join_static", "SELECT user_id, c_mktsegment AS segment, count(*) AS n FROM events LEFT JOIN customer ON user_id = c_custkey GROUP BY user_id, c_mktsegment")
def stream_join_static(spark, d):
    dims = table(spark, d, "customer").select(F.col("c_custkey").cast("long").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    joined = stream.with_dims(stream.read_events(spark, stream.split_events(spark, d)).select("user_id"), dims, "user_id")
    return stream.replay(joined).groupBy("user_id", "segment").agg(F.count(F.lit(1)).alias("n"))


@query("stream_join_stream", """SELECT a.user_id, b.user_id AS other, a.event_type, a.ts, b.ts AS ts2 FROM events a JOIN events b ON a.event_type = b.event_type AND a.user_id < b.user_id
AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000""")
def stream_join_stream(spark, d):
    got = stream.replay(stream.copresence(stream.read_events(spark, stream.split_events(spark, d))))
    return got.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("ts", "ts2")})


# ---- sources and sinks ----------------------------------------------------------------------------
_READ = "SELECT CAST(user_id AS VARCHAR) AS epc, event_type AS loc, ts FROM events"


def _readings_through(fmt):
    def run(spark, d):
        at = f"{stream.shared_dir(spark)}/readings-{stream.uuid.uuid4().hex}"
        rows = table(spark, d, "events").select(F.col("user_id").cast("string").alias("epc"), F.col("event_type").alias("loc"), "ts")
        (write_csv if fmt == "csv" else write_json)(rows, at)
        return read_readings(spark, at, fmt)

    return run


query("source_csv", _READ)(_readings_through("csv"))
query("source_json", _READ)(_readings_through("json"))


@query("sink_bucketed", "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority")
def sink_bucketed(spark, d):
    """Both sides written in buckets of the tag: their join moves no rows."""
    tag = stream.uuid.uuid4().hex
    for name, key in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        write_bucketed(table(spark, d, name).select(*([key, "o_orderpriority"] if name == "orders" else [key])), f"{name}_{tag}", key, 8)
    o, line = spark.table(f"orders_{tag}"), spark.table(f"lineitem_{tag}")
    got = o.hint("merge").join(line, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))
    out = materialise(got, "bucketed")
    for name in ("orders", "lineitem"):
        spark.sql(f"DROP TABLE {name}_{tag}")
    return out


@query("sink_cube", f"{CELLS}, c AS (SELECT level, cell, count(*) AS n FROM ship_cells GROUP BY level, cell) SELECT cell, n FROM c WHERE level = '1|1|0|0'")
def sink_cube(spark, d):
    """Cells in a folder for each level: a query of one level reads its folder alone."""
    from pathcube.operators import cube as C

    at = f"{stream.shared_dir(spark)}/cube-{stream.uuid.uuid4().hex}"
    write_cube(C.all_cells(B.shipments(spark, d)), at, ("level",))
    return spark.read.parquet(at).where("level = '1|1|0|0'").select("cell", "n")


@query("sink_struct_json", "SELECT event_type, to_json({n: count(*), users: count(DISTINCT user_id)}) AS json FROM events GROUP BY event_type")
def sink_struct_json(spark, d):
    rows = table(spark, d, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("user_id").alias("users"))
    return as_struct_json(rows, "event_type")


@query("join_lateral_asof", _ASOF)
def join_lateral_asof(spark, d):
    """The row before each purchase by a lateral subquery over the user's own rows, gathered once per user."""
    e = table(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    rows = e.groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("r"))
    name = f"asof_{stream.uuid.uuid4().hex}"
    rows.createOrReplaceTempView(name)
    return spark.sql(f"""SELECT x.event_id, x.prev FROM {name}, LATERAL (
        SELECT s.c.event_id AS event_id, get(r, s.pos - 1).event_type AS prev, s.c.event_type AS kind FROM (SELECT posexplode(r) AS (pos, c)) s) x WHERE x.kind = 'purchase'""")
