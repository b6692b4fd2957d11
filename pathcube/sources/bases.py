"""The path bases of the given tables, and the same stages in DuckDB SQL.

Each ``*_SQL`` text is a list of common table expressions that ends in ``<base>_raw`` (tid, pos, loc, top, days or
units to the next stage, null at the end) and ``<base>_dims``; ``stage_ctes`` adds the rolled stages of every cut.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathcube.functions.paths import stage
from pathcube.operators.ingest import Discretizer, attach_dims, build_stays, clean_readings, compact, dwell, to_paths
from pathcube.sources.tables import table
from pathcube.spec import Cut, Dim, PathBase, PathSpec

# ---- demo: fixed values of the running example -------------------------------------------------
DEMO_ROWS = [
    (1, "tennis", "nike", "f10 d2 t1 s5 c0"),
    (2, "tennis", "nike", "f5 d2 t1 s10 c0"),
    (3, "sandals", "nike", "f10 d1 t2 s5 c0"),
    (4, "shirt", "nike", "f10 t1 s5 c0"),
    (5, "jacket", "nike", "f10 t2 s5 c1"),
    (6, "jacket", "nike", "f10 t1 w5"),
    (7, "tennis", "adidas", "f5 d2 t2 s20"),
    (8, "tennis", "adidas", "f5 d2 t3 s10 d5"),
]
DEMO_GROUP = {"tennis": "shoes", "sandals": "shoes", "shirt": "outerwear", "jacket": "outerwear"}
DEMO_CODES = {"tennis": "121", "sandals": "122", "shirt": "111", "jacket": "112", "nike": "211", "adidas": "221"}
#: w under T, and s and c under S, are assumptions about a drawn hierarchy.
DEMO_PLACES = {"f": "F", "d": "T", "t": "T", "w": "T", "s": "S", "c": "S"}


def demo(spark: SparkSession, brand_depth: int = 2) -> PathBase:
    """Eight paths. ``brand_depth`` 2 keeps the brand's one-to-one middle level, 1 leaves it out."""
    rows = []
    for tid, product, brand, text in DEMO_ROWS:
        path = [(s[0], int(s[1:])) for s in text.split()]
        middle = {"nike": "n-group", "adidas": "a-group"}[brand]
        brands = (middle, brand) if brand_depth == 2 else (brand,)
        rows.append((tid, 1, DEMO_GROUP[product], product, *brands, path))
    names = "product_1 string, product_2 string, " + ("brand_1 string, brand_2 string" if brand_depth == 2 else "brand_1 string")
    df = spark.createDataFrame(rows, f"tid long, w long, {names}, path array<struct<loc:string,dur:int>>")
    spec = PathSpec("demo", (Dim("product", 2), Dim("brand", brand_depth)), (Cut("leaf"), Cut("top", DEMO_PLACES)), merge="bucket")
    return PathBase(df, spec)


DEMO_SQL = (
    "demo_raw(tid, pos, loc, top, units) AS (VALUES "
    + ", ".join(
        f"({tid}, {i + 1}, '{s[0]}', '{DEMO_PLACES[s[0]]}', {int(s[1:])})" for tid, _, _, text in DEMO_ROWS for i, s in enumerate(text.split())
    )
    + "),\ndemo_dims(tid, product_1, product_2, brand_1) AS (VALUES "
    + ", ".join(f"({tid}, '{DEMO_GROUP[p]}', '{p}', '{b}')" for tid, p, b, _ in DEMO_ROWS)
    + ")"
)


# ---- shipments: orders moving between suppliers' nations ----------------------------------------
def _regions(spark: SparkSession, sf_dir: str) -> dict[str, str]:
    """nation -> region: 25 rows whatever the scale."""
    pairs = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return {r.n_name: r.r_name for r in pairs.select("n_name", "r_name").collect()}


def shipment_readings(spark: SparkSession, sf_dir: str) -> DataFrame:
    place = table(spark, sf_dir, "supplier").join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name")
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_partkey", "l_linenumber", "l_shipdate")
    return lines.join(place, F.col("l_suppkey") == F.col("s_suppkey"))


def shipment_dims(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    who = table(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_mktsegment", "n_name", "r_name")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_orderdate")
    return orders.join(who, F.col("o_custkey") == F.col("c_custkey")).select(
        F.col("o_orderkey").alias("tid"),
        F.col("r_name").alias("home_1"),
        F.col("n_name").alias("home_2"),
        F.when(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH"), "urgent").otherwise("normal").alias("priority_1"),
        F.col("o_orderpriority").alias("priority_2"),
        F.col("c_mktsegment").alias("segment_1"),
        F.year("o_orderdate").cast("string").alias("year_1"),
    )


SHIP_DIMS = (Dim("home", 2), Dim("priority", 2), Dim("segment", 1), Dim("year", 1))


def shipments(spark: SparkSession, sf_dir: str) -> PathBase:
    readings = clean_readings(shipment_readings(spark, sf_dir), "l_orderkey", "n_name", "l_shipdate", ("l_linenumber", "l_partkey", "l_suppkey"))
    stays = readings.select("epc", "pos", "loc", F.col("ts").alias("t_in"), F.col("ts").alias("t_out"))
    paths = attach_dims(to_paths(dwell(stays)), shipment_dims(spark, sf_dir))
    spec = PathSpec("shipments", SHIP_DIMS, (Cut("nation"), Cut("region", _regions(spark, sf_dir))), Discretizer.width(180, 4))
    return PathBase(paths, spec)


SHIP_SQL = """
ship_raw AS (
  SELECT l_orderkey AS tid, row_number() OVER w AS pos, n_name AS loc, r_name AS top,
    date_diff('day', l_shipdate, lead(l_shipdate) OVER w) AS units
  FROM (SELECT DISTINCT l_orderkey, l_shipdate, l_linenumber, l_partkey, l_suppkey FROM lineitem) l
    JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
  WINDOW w AS (PARTITION BY l_orderkey ORDER BY l_shipdate, l_linenumber, l_partkey, l_suppkey)),
ship_dims AS (
  SELECT o_orderkey AS tid, r_name AS home_1, n_name AS home_2,
    CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 'urgent' ELSE 'normal' END AS priority_1,
    o_orderpriority AS priority_2, c_mktsegment AS segment_1, CAST(year(o_orderdate) AS VARCHAR) AS year_1
  FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
  WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem))"""


#: Ten attributes of an order; a run over d of them takes the first d.
WIDE_DIMS = (*SHIP_DIMS, *(Dim(name, 1) for name in ("status", "price", "balance", "brand", "type", "size")))


def shipments_wide(spark: SparkSession, sf_dir: str, d: int = 10) -> PathBase:
    """``shipments`` with the first ``d`` of ten attributes: the four, the order's status and price, the customer's balance, the first line's part."""
    base = shipments(spark, sf_dir)
    more = (
        table(spark, sf_dir, "orders")
        .join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
        .select(
            F.col("o_orderkey").alias("tid"),
            F.col("o_orderstatus").alias("status_1"),
            F.floor(F.col("o_totalprice") / 100000).cast("string").alias("price_1"),
            F.floor(F.col("c_acctbal") / 2000).cast("string").alias("balance_1"),
        )
    )
    lines = table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("tid")).agg(F.min(F.struct("l_shipdate", "l_linenumber", "l_partkey")).alias("line"))
    part = table(spark, sf_dir, "part").select("p_partkey", F.col("p_brand").alias("brand_1"), F.col("p_type").alias("type_1"), F.floor((F.col("p_size") - 1) / 10).cast("string").alias("size_1"))
    first = lines.join(part, F.col("line.l_partkey") == F.col("p_partkey")).drop("line", "p_partkey")
    spec = PathSpec("shipments_wide", WIDE_DIMS[:d], base.spec.cuts, base.spec.ladder, base.spec.merge)
    return PathBase(base.paths.join(more, "tid").join(first, "tid").select("tid", "w", "path", *spec.columns()), spec)


WIDE_SQL = SHIP_SQL + """,
wide_dims AS (
  SELECT d.*, o_orderstatus AS status_1, CAST(CAST(floor(o_totalprice / 100000) AS BIGINT) AS VARCHAR) AS price_1, CAST(CAST(floor(c_acctbal / 2000) AS BIGINT) AS VARCHAR) AS balance_1,
    p_brand AS brand_1, p_type AS type_1, CAST((p_size - 1) // 10 AS VARCHAR) AS size_1
  FROM ship_dims d JOIN orders ON o_orderkey = d.tid JOIN customer ON c_custkey = o_custkey
    JOIN (SELECT l_orderkey, l_partkey FROM lineitem QUALIFY row_number() OVER (PARTITION BY l_orderkey ORDER BY l_shipdate, l_linenumber, l_partkey) = 1) l ON l_orderkey = d.tid
    JOIN part ON p_partkey = l_partkey)"""


# ---- sessions: users moving between kinds of events ---------------------------------------------
EVENT_GROUPS = {"view": "browse", "click": "browse", "signup": "commit", "purchase": "commit", "error": "fault"}


def session_stays(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events").withColumn("tag", F.concat_ws("|", F.col("user_id").cast("string"), F.date_format("ts", "yyyy-MM-dd")))
    return build_stays(clean_readings(events, "tag", "event_type", "ts", ("event_id",)))


def session_dims(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events").withColumn("tid", F.concat_ws("|", F.col("user_id").cast("string"), F.date_format("ts", "yyyy-MM-dd")))
    first = events.groupBy("tid").agg(F.min(F.struct("ts", "event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), "value")).alias("e"))
    hour = F.hour("e.ts")
    day = F.dayofweek("e.ts")
    return first.select(
        "tid",
        (F.floor(hour / 6)).cast("string").alias("hour_1"),
        hour.cast("string").alias("hour_2"),
        F.when(day.isin(1, 7), "weekend").otherwise("workday").alias("day_1"),
        day.cast("string").alias("day_2"),
        F.floor(F.col("e.k") / 10).cast("string").alias("key_1"),
    )


def sessions(spark: SparkSession, sf_dir: str) -> PathBase:
    paths = attach_dims(to_paths(dwell(session_stays(spark, sf_dir), last="zero", unit_seconds=4 * 3600)), session_dims(spark, sf_dir))
    spec = PathSpec("sessions", (Dim("hour", 2), Dim("day", 2), Dim("key", 1)), (Cut("event"), Cut("kind", EVENT_GROUPS)), Discretizer.width(1, 3, 0))
    return PathBase(paths, spec)


SESSION_SQL = """
ses_ev AS (
  SELECT CAST(user_id AS VARCHAR) || '|' || strftime(ts, '%Y-%m-%d') AS tid, ts, event_id, event_type FROM events),
ses_mark AS (
  SELECT *, CASE WHEN lag(event_type) OVER w IS DISTINCT FROM event_type THEN 1 ELSE 0 END AS new FROM ses_ev
  WINDOW w AS (PARTITION BY tid ORDER BY ts, event_id)),
ses_run AS (SELECT *, sum(new) OVER (PARTITION BY tid ORDER BY ts, event_id) AS run FROM ses_mark),
ses_stay AS (SELECT tid, CAST(run AS BIGINT) AS pos, min(event_type) AS loc, min(ts) AS t_in, max(ts) AS t_out, count(*) AS n FROM ses_run GROUP BY tid, run),
ses_raw AS (
  SELECT tid, pos, loc, CASE loc WHEN 'view' THEN 'browse' WHEN 'click' THEN 'browse' WHEN 'error' THEN 'fault' ELSE 'commit' END AS top,
    coalesce((epoch_us(lead(t_in) OVER w) - epoch_us(t_in)) // 14400000000, 0) AS units
  FROM ses_stay WINDOW w AS (PARTITION BY tid ORDER BY pos))"""


# ---- fulfilment: a line item's desk, source and outcome -----------------------------------------
def fulfilment(spark: SparkSession, sf_dir: str) -> PathBase:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_returnflag")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_orderdate")
    nation = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    source = table(spark, sf_dir, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", F.col("n_name").alias("source"))
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type", "p_size")
    who = table(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_mktsegment", "n_name", "r_name")
    rows = (
        lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        .where("l_shipdate >= o_orderdate")
        .join(source, F.col("l_suppkey") == F.col("s_suppkey"))
        .join(part, F.col("l_partkey") == F.col("p_partkey"))
        .join(who, F.col("o_custkey") == F.col("c_custkey"))
    )
    years = F.least(F.floor(F.datediff("l_shipdate", "o_orderdate") / 365), F.lit(3))
    path = F.array(
        stage(F.concat(F.lit("desk:"), F.col("o_orderpriority")), years),
        stage(F.col("source"), F.least(F.floor((F.col("l_quantity") - 1) / 10), F.lit(4))),
        stage(F.concat(F.lit("flag:"), F.col("l_returnflag")), F.lit(0)),
    )
    paths = rows.select(
        F.concat_ws("|", "l_orderkey", F.date_format("l_shipdate", "yyyyMMdd"), "l_linenumber", "l_partkey", "l_suppkey").alias("tid"),
        F.lit(1).cast("long").alias("w"),
        path.alias("path"),
        F.col("p_brand").alias("brand_1"),
        F.col("p_type").alias("type_1"),
        F.floor((F.col("p_size") - 1) / 10).cast("string").alias("size_1"),
        F.col("c_mktsegment").alias("segment_1"),
        F.col("r_name").alias("home_1"),
        F.col("n_name").alias("home_2"),
    )
    regions = _regions(spark, sf_dir)
    groups = regions | {f"flag:{f}": "outcome" for f in "ANR"} | {f"desk:{p}": "desk" for p in ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")}
    spec = PathSpec("fulfilment", (Dim("brand", 1), Dim("type", 1), Dim("size", 1), Dim("segment", 1), Dim("home", 2)), (Cut("place"), Cut("group", groups)))
    return PathBase(paths, spec)


def of_regions(base: PathBase, regions: list[str]) -> PathBase:
    """``fulfilment`` from sources in some regions: fewer distinct sequences of places."""
    groups = base.spec.cut("group").mapping
    inside = [place for place, group in groups.items() if group in regions]
    return PathBase(base.paths.where(F.get("path", F.lit(1))["loc"].isin(inside)), base.spec)


FULFIL_SQL = """
ful AS (
  SELECT least(date_diff('day', o_orderdate, l_shipdate) // 365, 3) AS lead, CAST(least(floor((l_quantity - 1) / 10), 4) AS BIGINT) AS band,
    l_returnflag AS flag, o_orderpriority AS priority, n_name AS source, r_name AS region, c_mktsegment AS segment
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey
    JOIN region ON n_regionkey = r_regionkey JOIN customer ON o_custkey = c_custkey
  WHERE l_shipdate >= o_orderdate)"""


# ---- customers: one stage, equal contents as one row ---------------------------------------------
def customers(spark: SparkSession, sf_dir: str) -> PathBase:
    """A customer's segment, place and balance. Contents are few (segments x nations x bands) whatever the scale."""
    rows = table(spark, sf_dir, "customer").join(table(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    one = F.array(stage(F.col("n_name"), F.floor(F.col("c_acctbal") / 2000)))
    rows = rows.select(F.col("c_custkey").alias("tid"), F.lit(1).cast("long").alias("w"), F.col("c_mktsegment").alias("segment_1"), one.alias("path"))
    return PathBase(compact(rows), PathSpec("customers", (Dim("segment", 1),), (Cut("nation"), Cut("region", _regions(spark, sf_dir)))))


# ---- dialogs: conversations as paths over roles -------------------------------------------------
ROLE_GROUPS = {"user": "dialogue", "assistant": "dialogue", "system": "setup"}
LENGTH_BOUNDS = (79, 159, 296, 812, 1434)


def dialogs(spark: SparkSession, sf_dir: str) -> PathBase:
    turns = table(spark, sf_dir, "conversations")
    chars = F.length(F.coalesce("text", F.lit("")))
    steps = F.lit(0)
    for b in LENGTH_BOUNDS:
        steps = steps + (chars >= b).cast("int")
    stages = turns.select(F.col("conv_id").alias("epc"), F.col("turn").alias("pos"), F.coalesce("role", F.lit("*")).alias("loc"), steps.alias("dur"))
    paths = to_paths(stages)
    opening = F.get("path", F.lit(0))["loc"]
    paths = paths.withColumns({"opening_1": opening, "turns_1": F.when(F.size("path") <= 4, "short").otherwise("long")})
    return PathBase(paths, PathSpec("dialogs", (Dim("opening", 1), Dim("turns", 1)), (Cut("role"), Cut("part", ROLE_GROUPS))))


DIALOG_SQL = """
dia_raw AS (
  SELECT conv_id AS tid, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS pos, role AS loc, CASE role WHEN 'system' THEN 'setup' ELSE 'dialogue' END AS top,
    (length(text) >= 79)::INT + (length(text) >= 159)::INT + (length(text) >= 296)::INT + (length(text) >= 812)::INT + (length(text) >= 1434)::INT AS units
  FROM conversations)"""

SQL_BUCKET = {
    "ship": "CASE WHEN {d} IS NULL THEN -1 ELSE least({d} // 180, 4) END",
    "ses": "least({d}, 3)",
    "demo": "{d}",
    "dia": "{d}",
}


def stage_ctes(base: str) -> str:
    """``<base>_leaf`` and ``<base>_top``: tid, pos, loc, dur (ladder applied after merging), node, next, parent."""
    out = []
    for cut, col in (("leaf", "loc"), ("top", "top")):
        n = f"{base}_{cut}"
        dur = SQL_BUCKET[base].format(d="units")
        out.append(f"""
{n}_m AS (SELECT tid, pos, {col} AS loc, units, CASE WHEN lag({col}) OVER w IS DISTINCT FROM {col} THEN 1 ELSE 0 END AS new FROM {base}_raw WINDOW w AS (PARTITION BY tid ORDER BY pos)),
{n}_r AS (SELECT *, sum(new) OVER (PARTITION BY tid ORDER BY pos) AS run FROM {n}_m),
{n}_s AS (SELECT tid, CAST(run AS BIGINT) AS pos, min(loc) AS loc, CASE WHEN count(*) = count(units) THEN CAST(sum(units) AS BIGINT) END AS units FROM {n}_r GROUP BY tid, run),
{n} AS (SELECT tid, pos, loc, CAST({dur} AS INTEGER) AS dur, string_agg(loc, '>') OVER w AS node, lead(loc) OVER (PARTITION BY tid ORDER BY pos) AS next
  FROM {n}_s WINDOW w AS (PARTITION BY tid ORDER BY pos ROWS UNBOUNDED PRECEDING))""")
    return ",".join(out).strip()


BASE_SQL = {"ship": SHIP_SQL.strip(), "ses": SESSION_SQL.strip(), "demo": DEMO_SQL, "dia": DIALOG_SQL.strip()}


def with_stages(base: str, body: str) -> str:
    return f"WITH {BASE_SQL[base]},\n{stage_ctes(base)}\n{body}"
