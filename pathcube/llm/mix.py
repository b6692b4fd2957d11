"""Mixing sources to target weights by weighted fair queueing (native).

Every source is a flow whose documents stand in a random, repeatable order, queued
``epochs`` times. A document's virtual finish time is the flow's words up to and with it,
divided by the flow's target. All flows are merged by finish time and the stream is cut
where the budget is reached. A cut point, not a list of rows, is what crosses the cluster: sums over
``GRAIN`` ranges of finish times find the range that holds it, which is divided again until few copies or
one finish time are left; only those are sorted.

Nulls: a null text has size 0; null sources form one source, the last. Empty texts are
taken or not with size 0. Equal rows share one place in the order. An empty table gives none.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathcube.llm.store import materialise

#: Fixed by the mixing contract.
WEIGHTS = (3.0, 1.0, 2.0)
SHARE = 1.5
MOST = 2.0
#: Ranges that a search step sums, and copies that are sorted at its end.
GRAIN, FEW = 4096, 50_000
WORD = "[^\\x20\\x09-\\x0D]+"


def source_targets(
    sized: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = SHARE, most: float = MOST
) -> DataFrame:
    """source, source_size, target: ``share`` of all words by weight, no source above ``most`` times its size.

    Level filling: with sources ordered by capacity per weight, the first level that no further
    source falls below is the common words-per-weight of all sources that are not full.
    """
    cycle = F.array(*[F.lit(w) for w in weights])
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    whole = Window.orderBy("per_weight", F.col("source").asc_nulls_last())
    filled = (
        sized.groupBy("source")
        .agg(F.sum("size").alias("source_size"))
        .withColumn("weight", F.element_at(cycle, ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int")))
        .withColumn("per_weight", F.lit(most) * F.col("source_size") / F.col("weight"))
        .withColumn("full", F.sum(F.lit(most) * F.col("source_size")).over(whole) - F.lit(most) * F.col("source_size"))
        .withColumn("open", F.sum("weight").over(Window.partitionBy()) - (F.sum("weight").over(whole) - F.col("weight")))
        .withColumn("all_words", F.sum("source_size").over(Window.partitionBy()))
        .withColumn("level", (F.lit(share) * F.col("all_words") - F.col("full")) / F.col("open"))
        .withColumn("common", F.first(F.when(F.col("level") <= F.col("per_weight"), F.col("level")), ignorenulls=True).over(whole.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    )
    cap = F.lit(most) * F.col("source_size")
    return filled.select("source", "source_size", F.least(cap, F.coalesce(F.col("common") * F.col("weight"), cap)).alias("target"))


def _places(sized: DataFrame, pieces: int) -> DataFrame:
    """``sized`` with __words: the words of its source up to and with each row, in the queue's order.

    The queue is cut in ``pieces`` by its first digits; sums of pieces come first, so that no window holds a whole source.
    """
    cut = sized.withColumn("__at", F.conv(F.substring("__queue", 1, 8), 16, 10).cast("long") % F.lit(2**32) * F.lit(pieces) / F.lit(2**32)).withColumn("__at", F.floor("__at"))
    before = (
        cut.groupBy(F.col("__source").alias("__t"), F.col("__at").alias("__b"))
        .agg(F.sum("size").alias("n"))
        .withColumn("__before", F.sum("n").over(Window.partitionBy("__t").orderBy("__b")) - F.col("n"))
        .drop("n")
    )
    inside = Window.partitionBy("__source", "__at").orderBy("__queue").rangeBetween(Window.unboundedPreceding, 0)
    return (
        cut.withColumn("__run", F.sum("size").over(inside))
        .join(before, F.col("__source").eqNullSafe(F.col("__t")) & (F.col("__at") == F.col("__b")))
        .withColumn("__words", F.col("__run") + F.col("__before"))
        .drop("__t", "__b", "__run", "__before", "__at")
    )


def _cut(copies: DataFrame, budget: float, few: int = FEW) -> tuple | None:
    """(finish, source is null, source, queue) of the last copy within the budget; None if all are. ``copies``: finish, source, queue, size > 0."""
    low, high, below = 0.0, None, 0
    top = copies.agg(F.max("finish"), F.sum("size")).first()
    if top[0] is None or top[1] <= budget:
        return None
    high = top[0]
    within = copies
    while True:
        # ranges of finish times, the last one closed; what they hold is a fixed number of rows
        width = (high - low) / GRAIN
        if width <= 0 or low + width == low:
            break
        bucket = F.least(F.floor((F.col("finish") - F.lit(low)) / F.lit(width)), F.lit(GRAIN - 1)).cast("int")
        sums = within.groupBy(bucket.alias("b")).agg(F.sum("size").alias("n"), F.count(F.lit(1)).alias("c"), F.min("finish").alias("low"), F.max("finish").alias("high"))
        for r in sorted(sums.collect(), key=lambda r: r["b"]):
            if below + r["n"] > budget:
                break
            below += r["n"]
        same = (r["low"], r["high"]) == (low, high)
        low, high = r["low"], r["high"]
        within = copies.where((F.col("finish") >= low) & (F.col("finish") <= high))
        if r["c"] <= few or low == high or same:
            break
    order = [F.col("finish"), F.col("source").asc_nulls_last(), F.col("queue")]
    placed = within.groupBy("finish", "source", "queue").agg(F.sum("size").alias("size")).withColumn("upto", F.lit(below) + F.sum("size").over(Window.orderBy(*order)))
    last = placed.where(F.col("upto") <= budget).agg(F.max_by(F.struct("finish", F.col("source").isNull().cast("int").alias("none"), F.coalesce("source", F.lit("")).alias("source"), "queue"), "upto")).first()[0]
    if last is not None:
        return tuple(last)
    return (low, -1, "", "")  # the first copy of this range is already too much: what finishes before it is taken


def mix_sources(
    docs: DataFrame, text: str = "text", source: str = "source", key: str = "doc_id", seed: int = 5, epochs: int = 2, rows: int = 1 << 20
) -> DataFrame:
    """A row for each of ``docs``: its key and source, size, source_size, target and ``copies``, how often the mix takes it.

    Only key, source and size are kept and moved; ``take`` joins them back to whole rows. A window sorts about ``rows`` rows at most.
    """
    sized = materialise(
        docs.select(
            F.col(key).alias("__key"),
            F.col(source).alias("__source"),
            F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long").alias("size"),
            F.md5(F.concat_ws(":", F.lit(str(seed)), F.coalesce(F.col(key).cast("string"), F.lit("null")))).alias("__queue"),
        ),
        "mix",
    )
    targets = materialise(source_targets(sized.select(F.col("__source").alias("source"), "size")).withColumnRenamed("source", "__s").repartition(1), "targets")
    placed = _places(sized, max(16, -(-sized.count() // rows))).join(targets, F.col("__source").eqNullSafe(F.col("__s"))).drop("__s")
    for e in range(epochs):
        placed = placed.withColumn(
            f"__f{e}",
            F.when(F.col("target") > 0, (F.col("__words") + F.lit(e) * F.col("source_size")) / F.col("target")),
        )
    timed = materialise(placed, "timed")
    each = F.explode(F.array(*[F.col(f"__f{e}") for e in range(epochs)]))
    copies = timed.where("size > 0").select("size", F.col("__source").alias("source"), F.col("__queue").alias("queue"), each.alias("finish")).where("finish is not null")
    cut = _cut(copies, targets.agg(F.sum("target")).first()[0] or 0.0)
    total = F.lit(0)
    for e in range(epochs):
        f = F.col(f"__f{e}")
        inside = F.lit(True)
        if cut is not None:
            at = F.struct(f.alias("finish"), F.col("__source").isNull().cast("int").alias("none"), F.coalesce("__source", F.lit("")).alias("source"), F.col("__queue").alias("queue"))
            inside = at <= F.struct(*[F.lit(v).alias(n) for n, v in zip(("finish", "none", "source", "queue"), cut, strict=True)])
        total = total + F.when(f.isNotNull() & inside, 1).otherwise(0)
    return timed.select(F.col("__key").alias(key), F.col("__source").alias(source), "size", "source_size", "target", total.alias("copies"))


def take(docs: DataFrame, mixed: DataFrame, key: str = "doc_id") -> DataFrame:
    """The rows of ``docs``, each as often as the mix takes its key."""
    many = mixed.where("copies > 0").groupBy(F.col(key).alias("__k")).agg(F.max("copies").alias("__copies"))
    joined = docs.join(many, docs[key].eqNullSafe(F.col("__k")))
    return joined.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__copies")))).drop("__k", "__copies", "__copy")


def mix_report(docs: DataFrame) -> DataFrame:
    return mix_sources(docs.withColumn("doc_id", F.col("doc_id").cast("long"))).select(
        "doc_id",
        F.col("source"),
        "size",
        F.col("source_size").cast("long").alias("source_size"),
        F.col("target").cast("double").alias("target"),
        (F.col("size") * F.col("copies")).cast("long").alias("taken"),
    )


MIX_SQL = r"""
WITH sized AS (
  SELECT doc_id, source, CASE WHEN text IS NULL THEN 0 ELSE len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) END AS size,
         md5(concat_ws(':', '5', coalesce(CAST(doc_id AS VARCHAR), 'null'))) AS queue
  FROM documents),
per AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size,
         [3.0::DOUBLE, 1.0::DOUBLE, 2.0::DOUBLE][1 + (row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3] AS weight
  FROM sized GROUP BY source),
ratio AS (SELECT *, 2.0::DOUBLE * source_size / weight AS per_weight FROM per),
run AS (
  SELECT *,
    sum(2.0::DOUBLE * source_size) OVER (ORDER BY per_weight, source ASC NULLS LAST) - 2.0::DOUBLE * source_size AS full_words,
    sum(weight) OVER () - (sum(weight) OVER (ORDER BY per_weight, source ASC NULLS LAST) - weight) AS open_weight,
    sum(source_size) OVER () AS all_words
  FROM ratio),
lev AS (SELECT *, (1.5::DOUBLE * CAST(all_words AS DOUBLE) - full_words) / open_weight AS lvl FROM run),
com AS (SELECT *, (SELECT lvl FROM lev WHERE lvl <= per_weight ORDER BY per_weight, source ASC NULLS LAST LIMIT 1) AS common FROM lev),
tgt AS (SELECT source, source_size, least(2.0::DOUBLE * source_size, coalesce(common * weight, 2.0::DOUBLE * source_size)) AS target FROM com),
timed AS (
  SELECT s.doc_id, s.source, s.size, s.queue, t.source_size, t.target, e.epoch,
    CASE WHEN t.target > 0 THEN CAST(sum(s.size) OVER (PARTITION BY s.source, e.epoch ORDER BY s.queue) + e.epoch * t.source_size AS DOUBLE) / t.target END AS finish
  FROM sized s JOIN tgt t ON s.source IS NOT DISTINCT FROM t.source CROSS JOIN (VALUES (0), (1)) e(epoch)),
merged AS (
  SELECT *, sum(size) OVER (ORDER BY finish, source ASC NULLS LAST, queue) AS upto FROM timed WHERE finish IS NOT NULL)
SELECT t.doc_id, t.source, CAST(t.size AS BIGINT) AS size, CAST(t.source_size AS BIGINT) AS source_size, t.target,
  CAST(sum(CASE WHEN m.upto <= (SELECT sum(target) FROM tgt) THEN t.size ELSE 0 END) AS BIGINT) AS taken
FROM timed t LEFT JOIN merged m ON m.doc_id = t.doc_id AND m.epoch = t.epoch AND m.source IS NOT DISTINCT FROM t.source
GROUP BY t.doc_id, t.source, t.size, t.source_size, t.target
"""
