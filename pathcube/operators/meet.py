"""Tags that are at one place at one time."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _hours(ts: Column) -> Column:
    """Whole hours since 1970 of a time without a zone, the same in every session's zone."""
    return F.unix_date(ts.cast("date")) * 24 + F.hour(ts)


def started_within(stays: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The stays that last, once in every hour they reach, and every stay's start in its own hour: what meets by place and hour."""
    lasting = stays.where("t_in < t_out").select("loc", F.explode(F.sequence(_hours(F.col("t_in")), _hours(F.col("t_out")))).alias("slot"), F.col("usr").alias("stayer"), "t_in", "t_out")
    return lasting, stays.select("loc", _hours(F.col("t_in")).alias("slot"), F.col("usr").alias("comer"), F.col("t_in").alias("since"))


def copresence(stays: DataFrame) -> DataFrame:
    """a, b, loc, since of stays (usr, loc, t_in, t_out) that overlap at one place, a < b.

    Of two such stays one starts while the other lasts, or they start together. The first meet by equality on place and hour, in the hour of the later
    start only, so that a pair is made once and a stay of one reading is never cut nor compared with another; the second by equality on place and start.
    Both are merge joins: a group is walked in order, while a hash table's chains cost more per pair than its rows.
    """
    lasting, starts = started_within(stays)
    within = lasting.hint("merge").join(starts, ["loc", "slot"]).where("since > t_in and since <= t_out and stayer <> comer")
    within = within.select(F.least("stayer", "comer").alias("a"), F.greatest("stayer", "comer").alias("b"), "loc", "since")
    a, b = (stays.select("loc", F.col("t_in").alias("since"), F.col("usr").alias(x)) for x in "ab")
    together = a.hint("merge").join(b, ["loc", "since"]).where("a < b").select("a", "b", "loc", "since")
    return within.union(together)
