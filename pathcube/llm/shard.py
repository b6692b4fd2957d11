"""Sharding by a hypergeometric communication matrix (native).

Rows are dealt to ``parts`` source parts by a hash. How many rows of each part go to
each shard is drawn exactly (multivariate hypergeometric, row by row of the matrix), so
that shard sizes are fixed beforehand and differ by one at most. Each part is permuted
and cut at those counts, the rows are exchanged, and every shard is permuted again:
every assignment with these sizes is equally likely.

Nulls: a null key or text is a value like any other (size 1, crc of the empty string).
Repeated rows are separate rows. An empty table gives an empty result.
"""

from __future__ import annotations

import json
import math
import random

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

LAW = "rows"


def _stirling(n: int) -> float:
    """log n! without Stirling's leading terms, to full precision at every size."""
    if n < 16:
        return math.lgamma(n + 1) - (n + 0.5) * math.log(n) + n - 0.5 * math.log(2 * math.pi) if n else 0.0
    x = 1 / (n * n)
    return (1 / 12 - (1 / 360 - (1 / 1260 - (1 / 1680 - x / 1188) * x) * x) * x) / n


def _deviance(x: float, m: float) -> float:
    """x log(x / m) + m - x without cancellation where x and m are close."""
    if abs(x - m) >= 0.1 * (x + m):
        return x * math.log(x / m) + m - x
    v = (x - m) / (x + m)
    out, term, j = (x - m) * v, 2 * x * v, 1
    while True:
        term *= v * v
        nxt = out + term / (2 * j + 1)
        if nxt == out:
            return out
        out, j = nxt, j + 1


def _binomial(x: int, n: int, p: float) -> float:
    """Probability of x of n by the saddle-point expansion; its error does not grow with n."""
    q = 1 - p
    if x == 0:
        return math.exp(n * math.log1p(-p))
    if x == n:
        return math.exp(n * math.log(p))
    c = _stirling(n) - _stirling(x) - _stirling(n - x) - _deviance(x, n * p) - _deviance(n - x, n * q)
    return math.exp(c) * math.sqrt(n / (2 * math.pi * x * (n - x)))


def hypergeometric(x: int, good: int, bad: int, n: int) -> float:
    """Probability of x good ones among n drawn, 0 < n < good + bad, as a quotient of binomials."""
    p = n / (good + bad)
    return _binomial(x, good, p) * _binomial(n - x, bad, p) / _binomial(n, good + bad, p)


def draw_hypergeometric(rng: random.Random, good: int, bad: int, n: int) -> int:
    """Number of good ones among ``n`` drawn without replacement; inversion outward from the mode."""
    low, high = max(0, n - bad), min(n, good)
    if low == high:
        return low
    total = good + bad
    mode = min(high, max(low, ((n + 1) * (good + 1)) // (total + 2)))
    at_mode = hypergeometric(mode, good, bad, n)
    u = rng.random() - at_mode
    up = down = mode
    p_up = p_down = at_mode
    while u > 0 and (up < high or down > low):
        if up < high:
            p_up *= (good - up) * (n - up) / ((up + 1) * (bad - n + up + 1))
            up += 1
            u -= p_up
            if u <= 0:
                return up
        if down > low:
            p_down *= down * (bad - n + down) / ((good - down + 1) * (n - down + 1))
            down -= 1
            u -= p_down
            if u <= 0:
                return down
    return mode


def communication_matrix(part_rows: list[int], shard_rows: list[int], seed: int) -> list[list[int]]:
    """Rows of each part that go to each shard; row and column sums are the two arguments."""
    rng = random.Random(seed)
    free = list(shard_rows)
    matrix = []
    for n in part_rows:
        left, rest, row = n, sum(free), []
        for s, room in enumerate(free):
            take = draw_hypergeometric(rng, room, rest - room, left) if left else 0
            row.append(take)
            rest -= room
            left -= take
            free[s] -= take
        matrix.append(row)
    return matrix


def shard_uniformly(
    df: DataFrame, keys: list[Column], n_shards: int = 16, seed: int = 20, parts: int = 256, rows: int = 1 << 22
) -> DataFrame:
    """``df`` with ``shard`` (0 to n_shards - 1) and ``slot`` (0, 1, ... in each shard).

    ``keys`` identify a row; equal keys may trade places. There are ``parts`` source parts, doubled until none
    holds over about ``rows`` rows, and a shard is permuted in pieces of that size at most. The matrix has parts x n_shards
    entries and the slot offsets n_shards x pieces: 3 MB for 10**11 rows, which is broadcast.
    """
    spark = df.sparkSession
    n_rows = df.count()
    while parts * rows < n_rows:
        parts *= 2
    buckets = max(parts // n_shards, 16)
    row = F.struct(*[k.alias(f"k{i}") for i, k in enumerate(keys)])
    marked = df.withColumns(
        {
            "__key": row,
            "__part": F.pmod(F.xxhash64(F.lit(seed), row), F.lit(parts)).cast("int"),
            "__first": F.xxhash64(F.lit(seed + 1), row),
            "__second": F.xxhash64(F.lit(seed + 2), row),
        }
    )
    counted = {r["__part"]: r["n"] for r in marked.groupBy("__part").agg(F.count(F.lit(1)).alias("n")).collect()}
    part_rows = [counted.get(p, 0) for p in range(parts)]
    total = sum(part_rows)
    sizes = [total // n_shards + (s < total % n_shards) for s in range(n_shards)]
    bounds = []
    for p, sent in enumerate(communication_matrix(part_rows, sizes, seed)):
        ends, run = [], 0
        for n in sent:
            run += n
            ends.append(run)
        bounds.append({"__part": p, "__ends": ends})
    cuts = spark.range(1).select(
        F.inline(F.from_json(F.lit(json.dumps(bounds)), "array<struct<__part:int,__ends:array<bigint>>>"))
    )
    in_part = Window.partitionBy("__part").orderBy("__first", "__key")
    sent = (
        marked.withColumn("__rank", F.row_number().over(in_part))
        .join(F.broadcast(cuts), "__part")
        .withColumn("shard", F.size(F.filter("__ends", lambda e: e < F.col("__rank"))))
        .withColumn("__bucket", F.pmod(F.shiftrightunsigned("__second", 20), F.lit(buckets)))
        .drop("__part", "__first", "__rank", "__ends")
    )
    offsets = (
        sent.groupBy("shard", "__bucket")
        .agg(F.count(F.lit(1)).alias("__n"))
        .withColumn(
            "__before",
            F.sum("__n").over(Window.partitionBy("shard").orderBy("__bucket")) - F.col("__n"),
        )
        .drop("__n")
    )
    in_bucket = Window.partitionBy("shard", "__bucket").orderBy("__second", "__key")
    return (
        sent.withColumn("__place", F.row_number().over(in_bucket))
        .join(F.broadcast(offsets), ["shard", "__bucket"])
        .withColumn("slot", (F.col("__before") + F.col("__place") - 1).cast("long"))
        .drop("__key", "__second", "__bucket", "__place", "__before")
    )


def shard_documents(docs: DataFrame, n_shards: int = 16, seed: int = 20) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every document."""
    text = F.coalesce(F.col("text"), F.lit(""))
    slim = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
    )
    keys = [F.col("doc_id"), F.col("text_crc32"), F.col("size")]
    return shard_uniformly(slim, keys, n_shards, seed).select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit(LAW).alias("law"),
        F.col("shard").cast("int").alias("shard"),
        "slot",
        F.lit(None).cast("int").alias("grown_shard"),
    )
