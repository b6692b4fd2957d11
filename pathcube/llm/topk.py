"""Exact top-k search: exhaustive term-at-a-time accumulation.

Vectors become integers, floor(``scale`` * x). Dimensions are terms: candidates are turned to
postings (per term the rows with a weight, and the weights), and each query adds its weight
times a term's postings to a dense array of scores, one entry per candidate of the block. The
k best of a block are found by partition selection, and the blocks' winners are merged.

Queries go in groups of ``group`` (a fixed bound on what is broadcast), each against all
candidates in blocks; nothing is joined pairwise. Scores are exact: 64-bit integers, or
Python integers where a bound on the sums says that 64 bits might not do.

Vectors that are null, or hold a null or non-finite component, and rows without an id take no
part. Vectors of other lengths count as padded with zeros. Ties go to the smaller id. Rows that
share a query's id are its own and no candidates; the smallest of their vectors asks. An empty table gives none.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SCALE, TOP = 256, 5


def quantised(df: DataFrame, key: str = "vec_id", vector: str = "embedding", scale: int = SCALE) -> DataFrame:
    """key, q array<long>; only vectors that take part."""
    v = F.col(vector)
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    whole = F.transform(v, lambda x: F.floor(F.lit(scale) * x.cast("double")).cast("long"))
    return df.where(v.isNotNull() & F.col(key).isNotNull() & ~bad).select(F.col(key).cast("long").alias(key), whole.alias("q"))


def _matrix(column) -> tuple[np.ndarray, int]:
    """(rows, terms) of int64, short rows padded with zeros."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    sizes = np.asarray(column.value_lengths())
    flat = np.asarray(column.flatten())
    d = int(sizes.max(initial=0))
    if len(sizes) and (sizes == d).all():
        return flat.reshape(len(sizes), d), d
    out = np.zeros((len(sizes), d), np.int64)
    out[np.repeat(np.arange(len(sizes)), sizes), np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)] = flat
    return out, d


def accumulate(queries: np.ndarray, candidates: np.ndarray) -> np.ndarray:
    """(queries, candidates) inner products, a term at a time over its postings."""
    d = min(queries.shape[1], candidates.shape[1])
    kind = np.int64
    if d and queries.size and candidates.size:
        top = [max(abs(int(m.min())), abs(int(m.max()))) for m in (queries[:, :d], candidates[:, :d])]
        if top[0] * top[1] * d >= 2**63:
            kind = object
    scores = np.zeros((len(queries), len(candidates)), kind)
    for t in range(d):
        postings = np.flatnonzero(candidates[:, t])
        weights = candidates[postings, t].astype(kind)
        asking = np.flatnonzero(queries[:, t])
        if len(postings) == len(candidates):
            for q in asking.tolist():
                scores[q] += queries[q, t] * weights
        else:
            for q in asking.tolist():
                scores[q, postings] += queries[q, t] * weights
    return scores


def select(scores: np.ndarray, ids: np.ndarray, own: np.ndarray, k: int) -> Iterator[tuple[int, int, int]]:
    """(query row, candidate id, score) of the k best per query; ids ascend, so the first of equals wins."""
    for q in range(len(scores)):
        row = scores[q]
        ok = ids != own[q]
        at = np.flatnonzero(ok) if not ok.all() else None
        r = row if at is None else row[at]
        if len(r) > k:
            edge = np.partition(r, len(r) - k)[len(r) - k]
            above, level = np.flatnonzero(r > edge), np.flatnonzero(r == edge)
            pick = np.concatenate([above, level[: k - len(above)]])
        else:
            pick = np.arange(len(r))
        pick = pick if at is None else at[pick]
        for c in pick.tolist():
            yield q, int(ids[c]), int(row[c])


def _search(asked, k: int, block: int):
    def run(batches):
        ids, queries = asked.value
        best: dict[int, list[tuple[int, int]]] = {}
        for b in batches:
            for lo in range(0, b.num_rows, block):
                part = b.slice(lo, block)
                own = part.column(0).to_numpy()
                order = np.argsort(own, kind="stable")
                vectors, _ = _matrix(part.column(1))
                vectors, own = vectors[order], own[order]
                for at in range(0, len(ids), 256):
                    scores = accumulate(queries[at : at + 256], vectors)
                    for q, c, s in select(scores, own, ids[at : at + 256], k):
                        best.setdefault(at + q, []).append((-s, c))
            for q, found in best.items():
                if len(found) > 8 * k:
                    best[q] = sorted(found)[:k]
        rows = [(int(ids[q]), c, -s) for q, found in best.items() for s, c in sorted(found)[:k]]
        if rows:
            q, c, s = zip(*rows, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array(c, pa.int64()), pa.array(s, pa.int64())], ["query_id", "vec_id", "score"])

    return run


def top_k(vectors: DataFrame, asking, k: int = TOP, group: int = 16_384, block: int = 4096) -> DataFrame:
    """query_id, rank, vec_id, score. ``asking``: condition on ``vec_id`` that picks the queries.

    ``vectors`` has vec_id and q. A group of queries is gathered by range of ids, ``group`` rows
    at most, and searched in one pass over the candidates; more queries take more passes.
    """
    spark = vectors.sparkSession
    # rows that share an id ask once, with the first of their vectors in order
    asked = vectors.where(asking).groupBy("vec_id").agg(F.min("q").alias("q"))
    out, last = None, None
    while True:
        rest = asked if last is None else asked.where(F.col("vec_id") > last)
        rows = rest.orderBy("vec_id").limit(group).toArrow()
        if not rows.num_rows:
            break
        ids = rows.column("vec_id").to_numpy()
        full, last = len(ids) == group, int(ids[-1])
        matrix, _ = _matrix(rows.column("q"))
        sent = spark.sparkContext.broadcast((ids, matrix))
        found = vectors.mapInArrow(_search(sent, k, block), "query_id long, vec_id long, score long")
        out = found if out is None else out.unionByName(found)
        if not full:
            break
    if out is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return out.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def topk_report(embeddings: DataFrame) -> DataFrame:
    vectors = quantised(embeddings)
    return top_k(vectors, F.col("vec_id") % 50 == 0)


TOPK_SQL = """
WITH ok AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS q
  FROM embeddings
  WHERE embedding IS NOT NULL AND vec_id IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0),
scored AS (
  SELECT a.vec_id AS query_id, b.vec_id, CAST(list_inner_product(CAST(a.q AS DOUBLE[]), CAST(b.q AS DOUBLE[])) AS BIGINT) AS score
  FROM ok a JOIN ok b ON a.vec_id <> b.vec_id WHERE a.vec_id % 50 = 0),
ranked AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM scored)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM ranked WHERE rank <= 5
"""
