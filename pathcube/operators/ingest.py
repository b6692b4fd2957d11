"""From readings to a path base."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathcube.functions.paths import stage
from pathcube.sources.store import materialise


def clean_readings(df: DataFrame, epc: str, loc: str, ts: str, tie: tuple[str, ...] = ()) -> DataFrame:
    """epc, loc, ts, tie..., pos: no null tags, places or times, no exact copies, and a total order per tag."""
    order = Window.partitionBy("epc").orderBy("ts", *tie)
    kept = df.select(F.col(epc).alias("epc"), F.col(loc).alias("loc"), F.col(ts).alias("ts"), *tie)
    # dealt by tag once: copies, order, dwells and paths are all found inside a tag
    kept = kept.where("epc is not null and loc is not null and ts is not null").repartition("epc").dropDuplicates()
    return kept.withColumn("pos", F.row_number().over(order).cast("long"))


def build_stays(readings: DataFrame, max_gap_seconds: int | None = None) -> DataFrame:
    """epc, pos, loc, t_in, t_out, n: runs of readings at one place; a longer gap than ``max_gap_seconds`` parts them."""
    order = Window.partitionBy("epc").orderBy("pos")
    changed = F.lag("loc").over(order).isNull() | (F.lag("loc").over(order) != F.col("loc"))
    if max_gap_seconds is not None:
        gap = F.unix_micros(F.col("ts").cast("timestamp")) - F.lag(F.unix_micros(F.col("ts").cast("timestamp"))).over(order)
        changed = changed | (gap > max_gap_seconds * 1_000_000)
    runs = readings.withColumn("new", changed.cast("int")).withColumn("run", F.sum("new").over(order))
    return runs.groupBy("epc", F.col("run").alias("pos")).agg(
        F.min_by("loc", "pos").alias("loc"), F.min("ts").alias("t_in"), F.max("ts").alias("t_out"), F.count(F.lit(1)).alias("n")
    )


def dwell(stays: DataFrame, mode: str = "to_next", last: str = "end", unit_seconds: int = 86_400) -> DataFrame:
    """``stays`` with ``dur`` in whole units: ``observed`` (out - in) or ``to_next`` (next in - in).

    The last stage under ``to_next``: ``end`` (null), ``zero`` or ``observed``.
    """
    micros = lambda c: F.unix_micros(c.cast("timestamp"))
    units = lambda a, b: F.floor((micros(b) - micros(a)) / (unit_seconds * 1_000_000)).cast("int")
    observed = units(F.col("t_in"), F.col("t_out"))
    if mode == "observed":
        return stays.withColumn("dur", observed)
    nxt = F.lead("t_in").over(Window.partitionBy("epc").orderBy("pos"))
    closing = {"end": F.lit(None).cast("int"), "zero": F.lit(0), "observed": observed}[last]
    return stays.withColumn("dur", F.when(nxt.isNull(), closing).otherwise(units(F.col("t_in"), nxt)))


class Discretizer:
    """Fewer distinct dwells; each maker gives a function of a column, or one fitted on data."""

    @staticmethod
    def width(size: int, cap: int | None = None, end: int | None = -1):
        def apply(d: Column) -> Column:
            b = F.floor(d / size).cast("int")
            b = F.least(b, F.lit(cap)) if cap is not None else b
            return F.when(d.isNull(), F.lit(end).cast("int")).otherwise(b)

        return apply

    @staticmethod
    def ladder(bounds: tuple[int, ...], end: int | None = -1):
        """Number of bounds that the dwell reaches."""

        def apply(d: Column) -> Column:
            steps = F.lit(0)
            for b in bounds:
                steps = steps + (d >= b).cast("int")
            return F.when(d.isNull(), F.lit(end).cast("int")).otherwise(steps)

        return apply

    @staticmethod
    def quantile(df: DataFrame, column: str, bands: int, exact: bool = False):
        """Bounds at equal shares of the data; ``exact`` sorts all values, else a sketch does."""
        shares = [i / bands for i in range(1, bands)]
        agg = F.percentile(column, F.array(*map(F.lit, shares))) if exact else F.percentile_approx(column, F.array(*map(F.lit, shares)), 10_000)
        bounds = df.agg(agg.alias("b")).first()["b"] or []
        return Discretizer.ladder(tuple(bounds))

    @staticmethod
    def kmeans(df: DataFrame, column: str, k: int, rounds: int = 20):
        """Bounds half way between the centres of one-dimensional clusters of the value counts."""
        # centres move on aggregated value counts, which are few once dwells are whole units
        counts = materialise(df.where(F.col(column).isNotNull()).groupBy(F.col(column).cast("double").alias("x")).agg(F.count(F.lit(1)).alias("n")), "values")
        centres = sorted(set(counts.agg(F.percentile_approx("x", F.array(*[F.lit((i + 0.5) / k) for i in range(k)]), 10_000)).first()[0] or []))
        for _ in range(rounds):
            at = F.array_position(F.array(*[F.abs(F.col("x") - c) for c in centres]), F.array_min(F.array(*[F.abs(F.col("x") - c) for c in centres])))
            moved = sorted(r["c"] for r in counts.groupBy(at.alias("g")).agg((F.sum(F.col("x") * F.col("n")) / F.sum("n")).alias("c")).collect())
            if moved == centres:
                break
            centres = moved
        return Discretizer.ladder(tuple((a + b) / 2 for a, b in zip(centres, centres[1:], strict=False)))


def to_paths(stages: DataFrame, tag: str = "epc", max_len: int | None = None) -> DataFrame:
    """tid, w, path: the stages of each tag in order. One aggregation on the tag, after which a path is one row."""
    cells = F.array_sort(F.collect_list(F.struct("pos", "loc", "dur")))
    path = F.transform(cells, lambda x: stage(x["loc"], x["dur"]))
    if max_len is not None:
        path = F.slice(path, 1, max_len)
    return stages.groupBy(F.col(tag).alias("tid")).agg(path.alias("path")).withColumn("w", F.lit(1).cast("long"))


def attach_dims(paths: DataFrame, dims: DataFrame, on: str = "tid") -> DataFrame:
    """Attributes that do not change along the way, one row per tag."""
    return paths.join(dims, on)


def compact(paths: DataFrame) -> DataFrame:
    """Equal rows become one of weight w; legal because every count is a sum over paths."""
    keys = [c for c in paths.columns if c not in ("tid", "w")]
    return paths.groupBy(*keys).agg(F.sum("w").alias("w"), F.min("tid").alias("tid"))


def profile(paths: DataFrame) -> DataFrame:
    """n_stages, n_paths: lengths; with totals of distinct place sequences in row 0."""
    lengths = paths.groupBy(F.size("path").cast("long").alias("n_stages")).agg(F.sum("w").cast("long").alias("n_paths"))
    places = F.array_join(F.transform("path", lambda x: x["loc"]), ">")
    distinct = paths.agg(F.count_distinct(places).cast("long").alias("n_paths")).select(F.lit(0).cast("long").alias("n_stages"), "n_paths")
    return lengths.unionByName(distinct)
