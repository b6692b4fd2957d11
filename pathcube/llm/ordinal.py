"""Quality classifier: ordinal cumulative-link regression on graded ratings.

A rating is a grade: 0 toxic, 1 poor, 2 good. One vector of weights over hashed text features
gives a document's score z; ordered thresholds t1 < t2 give P(grade <= g) = logistic(t(g+1) - z).
All grades share the weights. From the scores come the expected grade and the tail probability
P(grade = 2), by which documents are selected.

Features are the distinct lower-cased runs of letters and digits of the whole text and bins of its counts, hashed to
``2**BITS`` slots. The model is fitted on the driver from at most ``most_rows`` labelled documents,
chosen by hash; that bound is a parameter and the only sample. Every document is scored.

Nulls: a null text has no words; null labels are left out; of repeated labels of a document the
lowest grade counts. Without any label the score is 0 and all are kept. Repeated documents get equal
scores. A text is scored whole, however long, a few megabytes of texts at a time. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathcube.llm import textkit as K
from pathcube.llm.quality import count_texts
from pathcube.llm.store import table

BITS = 22
GRADES = 3
MOST_ROWS = 8000


def _bins(counts: dict[str, np.ndarray]) -> np.ndarray:
    """(rows, kinds) of feature hashes: binned ratios of a text's counts."""
    n = np.maximum(counts["n_words"], 1).astype(float)
    lines = np.maximum(counts["n_lines"], 1).astype(float)
    kinds = [
        np.digitize(counts["n_symbols"] / n, [0.02, 0.05, 0.1, 0.2, 0.5, 1, 2]),
        np.digitize(counts["n_repeat_words"] / n, [0.05, 0.1, 0.2, 0.3, 0.5]),
        np.digitize(counts["n_dup_lines"] / lines, [0.05, 0.1, 0.2, 0.3, 0.5]),
        np.digitize(n, [5, 10, 20, 40]),
        np.digitize(n / lines, [1.5, 3, 6]),
        np.digitize(counts["word_chars"] / n, [2, 3, 4, 6, 8, 10, 15]),
        np.digitize(counts["n_upper"] / n, [0.02, 0.3, 0.6, 1, 2]),
    ]
    return np.stack([K.mix64(np.full(len(n), 977 * (i + 1), np.uint64) + b.astype(np.uint64)) for i, b in enumerate(kinds)], 1)


def features(column, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """Distinct slots of each row and their offsets."""
    slots, sizes = [np.zeros(0, np.int32)], []
    extra = _bins(count_texts(column))
    for lo, hi, buf, offs in K.chunks(column):
        buf = K.LOWER[buf]
        ws, we, row = K.words(buf, offs, K.MARK)
        h = K.range_hash(K.prefix_hash(buf), ws, we)
        own = np.repeat(np.arange(hi - lo), extra.shape[1])
        h = np.concatenate([h, extra[lo:hi].ravel()])
        key = (np.concatenate([row, own]).astype(np.uint64) << np.uint64(bits)) | (h >> np.uint64(64 - bits))
        key = np.unique(key)
        slots.append((key & np.uint64((1 << bits) - 1)).astype(np.int32))
        sizes.append(np.bincount((key >> np.uint64(bits)).astype(np.int64), minlength=hi - lo))
    sizes = np.concatenate(sizes) if sizes else np.zeros(0, np.int64)
    return np.concatenate(slots), np.concatenate([[0], np.cumsum(sizes)])


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


class CumulativeLink:
    """weights (float32, 2**bits) and thresholds (GRADES - 1, ascending)."""

    def __init__(self, weights: np.ndarray, thresholds: np.ndarray):
        self.weights, self.thresholds = weights, thresholds

    @classmethod
    def fit(cls, slots, offs, grade, bits: int = BITS, grades: int = GRADES, steps: int = 600, rate: float = 0.05, lasso: float = 0.009, seen: int = 8):
        """Full-batch Adam on the mean log-loss, classes weighted by the root of their rarity.

        The weights bear an absolute penalty, ``lasso`` over the root
        of the number of documents, as noise in the gradient falls likewise. Slots of fewer than ``seen`` documents keep weight 0.
        """
        grade = np.asarray(grade)
        lasso /= max(1, len(grade)) ** 0.5
        used, index, times = np.unique(slots, return_inverse=True, return_counts=True)
        live = times >= seen
        row = np.repeat(np.arange(len(grade)), np.diff(offs))
        keep = live[index]
        index, row = (np.cumsum(live) - 1)[index[keep]], row[keep]
        n = int(live.sum())
        share = np.bincount(grade, minlength=grades) / max(1, len(grade))
        cost = 1 / np.sqrt(np.maximum(share, 1e-3))[grade]
        cost /= cost.sum()
        w = np.zeros(n)
        cut = np.linspace(-1, 1, grades - 1)
        # thresholds as a first one and the logarithms of the gaps, so that they stay in order
        t = np.concatenate([cut[:1], np.log(np.maximum(np.diff(cut), 1e-3))])
        params = np.concatenate([w, t])
        m1, m2 = np.zeros_like(params), np.zeros_like(params)
        at = np.arange(len(grade))
        for step in range(1, steps + 1):
            w, t = params[:n], params[n:]
            theta = np.concatenate([t[:1], t[:1] + np.cumsum(np.exp(t[1:]))])
            z = np.bincount(row, weights=w[index], minlength=len(grade))
            upto = np.concatenate([np.zeros((len(z), 1)), _sigmoid(theta[None, :] - z[:, None]), np.ones((len(z), 1))], 1)
            slope = upto * (1 - upto)
            p = np.maximum(upto[at, grade + 1] - upto[at, grade], 1e-9)
            high, low = slope[at, grade + 1] / p * cost, slope[at, grade] / p * cost
            dz = high - low
            dtheta = np.zeros(grades + 1)
            np.add.at(dtheta, grade + 1, -high)
            np.add.at(dtheta, grade, low)
            dtheta = dtheta[1:grades]
            dt = np.concatenate([[dtheta.sum()], [dtheta[j:].sum() * np.exp(t[j]) for j in range(1, grades - 1)]])
            g = np.concatenate([np.bincount(index, weights=dz[row], minlength=n), dt])
            m1, m2 = 0.9 * m1 + 0.1 * g, 0.999 * m2 + 0.001 * g * g
            pace = rate / (np.sqrt(m2 / (1 - 0.999**step)) + 1e-5)
            params = params - pace * m1 / (1 - 0.9**step)
            # proximal step of the penalty: what carries no signal stays exactly 0
            params[:n] = np.sign(params[:n]) * np.maximum(np.abs(params[:n]) - pace[:n] * lasso, 0)
        w, t = params[:n], params[n:]
        weights = np.zeros(1 << bits, np.float32)
        weights[used[live]] = w
        return cls(weights, np.concatenate([t[:1], t[:1] + np.cumsum(np.exp(t[1:]))]))

    def score(self, slots, offs) -> np.ndarray:
        run = np.concatenate([[0.0], np.cumsum(self.weights[slots], dtype=np.float64)])
        return run[offs[1:]] - run[offs[:-1]]

    def grade(self, z) -> tuple[np.ndarray, np.ndarray]:
        """Expected grade, probability of the highest."""
        above = 1 - _sigmoid(self.thresholds[None, :] - np.asarray(z)[:, None])
        return above.sum(1), above[:, -1]


def grades(labels: DataFrame) -> DataFrame:
    """doc_id, grade of each rated document: 0 toxic, 1 poor, 2 good."""
    rated = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isNotNull() & F.col("toxic").isNotNull())
    grade = F.when(F.col("toxic") == 1, 0).when(F.col("quality") == 0, 1).otherwise(2)
    return rated.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.min(grade).alias("grade"))


def train(docs: DataFrame, labels: DataFrame, most_rows: int = MOST_ROWS, text: str = "text") -> CumulativeLink:
    """Fit on at most ``most_rows`` rated documents; only their feature slots reach the driver."""
    chosen = grades(labels).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most_rows)

    def run(batches):
        for b in (x for whole in batches for x in K.pieces_of(whole, "text")):
            slots, offs = features(b.column("text"))
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), b.column("grade"), pa.ListArray.from_arrays(pa.array(offs.astype(np.int32)), pa.array(slots))], ["doc_id", "grade", "slots"]
            )

    sample = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).alias("text")).join(F.broadcast(chosen), "doc_id")
    got = sample.select("doc_id", "grade", "text").mapInArrow(run, "doc_id long, grade int, slots array<int>").toArrow()
    order = np.argsort(got["doc_id"].to_numpy(), kind="stable")
    got = got.take(pa.array(order)).combine_chunks()
    if not got.num_rows:
        return CumulativeLink(np.zeros(1 << BITS, np.float32), np.array([-1.0, 0.0]))
    lists = got["slots"].combine_chunks() if isinstance(got["slots"], pa.ChunkedArray) else got["slots"]
    lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
    size = np.asarray(lists.value_lengths())
    return CumulativeLink.fit(np.asarray(lists.flatten()), np.concatenate([[0], np.cumsum(size)]), got["grade"].to_numpy())


def classify(docs: DataFrame, model: CumulativeLink, keep_from: float = 0.5, text: str = "text") -> DataFrame:
    """doc_id, score, expected_grade, tail_probability and kept of every document."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        m = sent.value
        for b in (x for whole in batches for x in K.pieces_of(whole, "text")):
            z = np.round(m.score(*features(b.column("text"))), 9)
            expected, tail = m.grade(z)
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), pa.array(z), pa.array(expected), pa.array(tail), pa.array(tail >= keep_from)],
                ["doc_id", "score", "expected_grade", "tail_probability", "kept"],
            )

    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).alias("text"))
    return slim.mapInArrow(run, "doc_id long, score double, expected_grade double, tail_probability double, kept boolean")


def ordinal_query(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return classify(docs, train(docs, table(spark, sf_dir, "labels")))
