"""Quality rules: robust multivariate outliers per language and source.

Every document gets counts of its whole text and, from them, a vector of transformed
statistics. For each (language, source) pair, for each language and for all documents a minimum-covariance-determinant
estimate is found:

1. Several fixed starts, all from medians and absolute deviations (plain; spatial signs; the documents central in every statistic).
2. Concentration steps: the h-subset is the ``share`` of documents nearest under the last estimate, whose mean and covariance
   are the next one. Distances are compared as integer codes, ``STEP`` to a doubling; the h-subset is exactly the documents
   up to the code of rank h, whatever the partitioning. Steps go on until no determinant falls any more.
3. The start that reached the smallest determinant wins. Its scale comes from the median distance, and
   documents within the 97.5 % point of chi-square give the reweighted mean and covariance.
4. A group is estimated as if ``prior`` documents of its language's estimate were added to it, and a language with as many
   of all documents: small groups lean on the wider ones without a threshold.

Documents whose squared Mahalanobis distance exceeds ``cut`` (36: 3 in a million of a normal group) are rejected, as are those of the base rules.

All documents count in every step; only sums per group and code are gathered, after partial sums, so a group
that holds a third of all rows costs no more than the rest. Lines, words and windows that a hash calls equal are compared by their bytes.

Nulls: a null text has no words and fails the base rules; null language or source is a
value of its own. Repeated rows count each. Very long texts are read whole, one at a time. An empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathcube.llm import textkit as K
from pathcube.llm.store import materialise

#: Fixed by the rules' contract.
SYMBOLS = b"#*$%&|<>"
WINDOW = 8
LEAST_WORDS, MOST_REPEATED = 20, 30

COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper"]
#: Statistics, and the smallest spread that each is credited with: many documents share one value.
VECTOR = {"word_length": 0.10, "symbols": 0.50, "dup_lines": 0.50, "repeats": 0.60, "line_words": 0.60, "upper": 0.35}


def count_texts(column) -> dict[str, np.ndarray]:
    n = len(column)
    out = {k: np.zeros(n, np.int64) for k in COUNTS}
    symbol = np.zeros(256, bool)
    symbol[list(SYMBOLS)] = True
    upper = np.zeros(256, bool)
    upper[65:91] = True
    for lo, hi, buf, offs in K.chunks(column):
        k = hi - lo
        out["word_chars"][lo:hi] = K.per_row(K.HEAD[buf] & ~K.SPACE[buf], offs)
        out["n_symbols"][lo:hi] = K.per_row(symbol[buf], offs)
        out["n_upper"][lo:hi] = K.per_row(upper[buf], offs)
        ws, we, row = K.words(buf, offs)
        if not len(ws):
            continue
        out["n_words"][lo:hi] = np.bincount(row, minlength=k)
        prefix = K.prefix_hash(buf)
        ids = K.word_ids(buf, ws, we, prefix)
        breaks = np.flatnonzero(buf == 10)
        line = np.searchsorted(breaks, ws)
        new = np.ones(len(ws), bool)
        new[1:] = (line[1:] != line[:-1]) | (row[1:] != row[:-1])
        line, lrow = line[new], row[new]
        edge = np.concatenate([[-1], breaks, [len(buf)]])
        start, end = np.maximum(edge[line] + 1, offs[lrow]), np.minimum(edge[line + 1], offs[lrow + 1])
        lines = K.range_ids(buf, start, end, K.range_hash(prefix, start, end))
        own = np.unique(lrow * (int(lines.max()) + 1) + lines) // (int(lines.max()) + 1)
        out["n_lines"][lo:hi] = np.bincount(lrow, minlength=k)
        out["n_dup_lines"][lo:hi] = out["n_lines"][lo:hi] - np.bincount(own, minlength=k)
        wh, at = K.windows(K.mix64(ids.astype(np.uint64)), row, WINDOW)
        if len(at):
            gram = row[at] * len(at) * 2 + K.window_ids(ids, at, WINDOW, wh)  # numbers stay below twice the windows
            order = np.argsort(gram)
            same = gram[order[1:]] == gram[order[:-1]]
            twice = np.zeros(len(at), bool)
            twice[order[1:][same]] = True
            twice[order[:-1][same]] = True
            d = np.zeros(len(ws) + 1, np.int64)
            d[at[twice]] += 1
            d[at[twice] + WINDOW] -= 1
            out["n_repeat_words"][lo:hi] = np.bincount(row[np.cumsum(d[:-1]) > 0], minlength=k)
    return out


def text_counts(docs: DataFrame, keep: list[str], text: str = "text") -> DataFrame:
    """``keep`` and the counts of every document's whole text."""
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*keep).schema.fields] + [f"{c} long" for c in COUNTS])

    def count(batches):
        for whole in batches:
            for b in K.pieces_of(whole, text):
                got = count_texts(b.column(b.schema.get_field_index(text)))
                yield pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index(c)) for c in keep] + [pa.array(got[c]) for c in COUNTS], [*keep, *COUNTS])

    return docs.select(*dict.fromkeys([*keep, text])).mapInArrow(count, schema)


def base_failed():
    return (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED * F.col("n_words"))


def vector_columns() -> dict:
    n = F.greatest(F.col("n_words"), F.lit(1)).cast("double")
    return {
        "word_length": F.log((F.col("word_chars") + 1) / n),
        "symbols": F.log(F.lit(0.02) + F.col("n_symbols") / n),
        "dup_lines": F.log(F.lit(0.05) + F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1))),
        "repeats": F.log(F.lit(0.05) + F.col("n_repeat_words") / n),
        "line_words": F.log(n / F.greatest(F.col("n_lines"), F.lit(1))),
        "upper": F.log(F.lit(0.05) + F.col("n_upper") / n),
    }


#: Distances and statistics as integers: codes to a doubling of a squared distance, and steps to a unit of a statistic.
STEP, GRID = 256, 1024
STARTS = ("median", "sign", "middle")
P = len(VECTOR)
PAIRS = [(i, j) for i in range(P) for j in range(i, P)]
FLOOR = np.array(list(VECTOR.values())) ** 2


def chi_square(p: int, z: float) -> float:
    """The point of chi-square with p degrees that lies as the normal point z, by the cube-root approximation."""
    return p * (1 - 2 / (9 * p) + z * math.sqrt(2 / (9 * p))) ** 3


def solid(cov: np.ndarray) -> np.ndarray:
    """A covariance in which every statistic has its least spread."""
    return cov + np.diag(np.maximum(0.0, FLOOR - np.diag(cov)) + 1e-9)


def _moments(rows: DataFrame, *keys: str) -> DataFrame:
    """Mean, covariance, its inverse and the logarithm of its determinant of each group; n documents."""
    x = lambda i: F.col("x")[i]
    sums = rows.groupBy(*keys).agg(
        F.count(F.lit(1)).alias("n"), F.array(*[F.avg(x(i)) for i in range(P)]).alias("mu"), F.array(*[F.avg(x(i) * x(j)) for i, j in PAIRS]).alias("cross")
    )

    def invert(frames):
        for f in frames:
            out = []
            for r in f.itertuples(index=False):
                mu = np.array(r.mu, float)
                cov = np.zeros((P, P))
                for (i, j), v in zip(PAIRS, r.cross, strict=True):
                    cov[i, j] = cov[j, i] = v - mu[i] * mu[j]
                out.append((*[getattr(r, k) for k in keys], r.n, mu.tolist(), *_described(cov)))
            yield pd.DataFrame(out, columns=[*keys, "n", "mu", "cov", "inv", "log_det"])

    types = {f.name: f.dataType.simpleString() for f in rows.schema.fields}
    return sums.mapInPandas(invert, ", ".join(f"{k} {types[k]}" for k in keys) + ", n long, mu array<double>, cov array<double>, inv array<double>, log_det double")


def _described(cov: np.ndarray) -> tuple[list, list, float]:
    cov = solid(cov)
    return cov.ravel().tolist(), np.linalg.inv(cov).ravel().tolist(), round(float(np.linalg.slogdet(cov)[1]), 9)


def mahalanobis():
    """Squared distance of x from mu under inv."""
    total = F.lit(0.0)
    for i, j in PAIRS:
        term = (F.col("x")[i] - F.col("mu")[i]) * (F.col("x")[j] - F.col("mu")[j]) * F.col("inv")[i * P + j]
        total = total + (term if i == j else 2 * term)
    return F.greatest(total, F.lit(0.0))


def distance_code(d2):
    """Integers that rise with a squared distance."""
    return F.floor(F.log2(d2 + F.lit(2.0**-20)) * STEP).cast("int")


def _written(sums: DataFrame) -> DataFrame:
    """A row per group, as one file."""
    return materialise(sums.repartition(1), "mcd")


def _rank(codes: DataFrame, share: float, *keys: str) -> DataFrame:
    """The smallest code that at least ``share`` of a group's rows do not exceed, exactly."""
    sums = codes.groupBy(*keys, "code").agg(F.count(F.lit(1)).alias("c"))
    w = Window.partitionBy(*keys)
    upto = sums.withColumn("upto", F.sum("c").over(w.orderBy("code"))).withColumn("all", F.sum("c").over(w))
    return upto.where(F.col("upto") >= F.ceil(F.lit(share) * F.col("all"))).groupBy(*keys).agg(F.min("code").alias("edge"))


def _centres(stats: DataFrame) -> DataFrame:
    """pool, m, s: medians and scaled median deviations of the statistics, on the grid."""

    def middles(rows, value, name):
        long = rows.select("pool", F.posexplode(value).alias("i", "v")).select("pool", "i", F.floor(F.col("v") * GRID).cast("int").alias("code"))
        got = _rank(long, 0.5, "pool", "i").groupBy("pool").agg(F.array_sort(F.collect_list(F.struct("i", "edge"))).alias("e"))
        return _written(got.select("pool", F.transform("e", lambda e: (e["edge"] + 0.5) / GRID).alias(name)))

    m = middles(stats, F.col("x"), "m")
    off = stats.join(m, "pool").select("pool", F.transform(F.sequence(F.lit(0), F.lit(P - 1)), lambda i: F.abs(F.get("x", i) - F.get("m", i))).alias("off"))
    s = middles(off, F.col("off"), "s")
    least = F.array(*[F.lit(v) for v in VECTOR.values()])
    return _written(m.join(s, "pool").select("pool", "m", F.zip_with("s", least, lambda a, b: F.greatest(F.lit(1.4826) * a, b)).alias("s")))


def _starts(stats: DataFrame) -> DataFrame:
    """pool, start, mu, inv: where concentration begins."""
    centres = _centres(stats)
    seen = stats.join(centres, "pool").withColumn("u", F.transform(F.sequence(F.lit(0), F.lit(P - 1)), lambda i: (F.get("x", i) - F.get("m", i)) / F.get("s", i)))
    size = F.sqrt(F.aggregate("u", F.lit(0.0), lambda a, u: a + u * u))
    sign = F.transform(F.sequence(F.lit(0), F.lit(P - 1)), lambda i: F.get("m", i) + F.get("s", i) * F.get("u", i) * F.lit(math.sqrt(P)) / F.greatest(F.col("size"), F.lit(1e-9)))
    cases = F.array(F.struct(F.lit("sign").alias("start"), sign.alias("x")), F.struct(F.when(F.forall("u", lambda u: F.abs(u) <= 1.5), F.lit("middle")).alias("start"), F.col("x")))
    rows = seen.withColumn("size", size).select("pool", F.explode(cases).alias("c")).select("pool", "c.*").where("start is not null")
    plain = centres.select(
        "pool", F.lit("median").alias("start"), F.col("m").alias("mu"),
        F.flatten(F.array(*[F.array(*[1 / (F.col("s")[i] * F.col("s")[i]) if i == j else F.lit(0.0) for j in range(P)]) for i in range(P)])).alias("inv"),
    )
    return _written(plain.unionByName(_moments(rows, "pool", "start").select("pool", "start", "mu", "inv")))


def concentrate(stats: DataFrame, share: float = 0.75, most: int = 40, least: float = 1e-4) -> DataFrame:
    """pool, n, mu, cov, inv, log_det: of each pool's h-subset with the smallest determinant that any start leads to.

    A start goes on while the logarithm of its determinant falls by over ``least``.
    """
    keys, what = ["pool", "start"], ["n", "mu", "cov", "inv", "log_det"]
    state = _starts(stats).select(*keys, F.lit(0).cast("long").alias("n"), "mu", F.col("inv").alias("cov"), "inv", F.lit(float("inf")).alias("log_det"), F.lit(True).alias("live"))
    for _ in range(most):
        now = state.where("live").select(*keys, "mu", "inv")
        coded = stats.join(now, "pool").select(*keys, "x", distance_code(mahalanobis()).alias("code"))
        edge = _written(_rank(coded, share, *keys))
        new = _moments(coded.join(edge, keys).where("code <= edge").select(*keys, "x"), *keys).select(*keys, *[F.col(c).alias(f"new_{c}") for c in what])
        fell = F.coalesce(F.col("new_log_det") < F.col("log_det") - least, F.lit(False))
        # what no longer falls keeps the estimate it had and takes no further steps
        state = _written(state.join(new, keys, "left").select(*keys, *[F.when(fell, F.col(f"new_{c}")).otherwise(F.col(c)).alias(c) for c in what], fell.alias("live")))
        if not state.where("live").head(1):
            break
    return state.groupBy("pool").agg(F.min_by(F.struct(*what), F.struct("log_det", "start")).alias("b")).select("pool", "b.*")


def reweighted(stats: DataFrame, raw: DataFrame) -> DataFrame:
    """pool, n, mu, cov: of the documents within the 97.5 % point, the raw estimate's scale taken from its median distance."""
    far = stats.join(raw.select("pool", "mu", "inv"), "pool").select("pool", "x", mahalanobis().alias("d2"))
    middle = _written(_rank(far.select("pool", distance_code(F.col("d2")).alias("code")), 0.5, "pool"))
    scale = F.greatest(F.pow(F.lit(2.0), (F.col("edge") + 0.5) / STEP) / F.lit(chi_square(P, 0.0)), F.lit(1.0))
    near = far.join(middle, "pool").where(F.col("d2") <= scale * F.lit(chi_square(P, 1.96)))
    return _moments(near.select("pool", "x"), "pool").drop("inv", "log_det")


def leaning(group: tuple, wider: tuple | None, prior: float) -> tuple[np.ndarray, np.ndarray]:
    """Mean and covariance of a group (n, mu, cov) to which ``prior`` documents of the wider estimate (mu, cov) are added."""
    n, mu, cov = group[0], np.asarray(group[1], float), np.asarray(group[2], float).reshape(P, P)
    if wider is None:
        return mu, solid(cov)
    w = n / (n + prior)
    gap = mu - wider[0]
    return w * mu + (1 - w) * wider[0], solid(w * cov + (1 - w) * wider[1] + w * (1 - w) * np.outer(gap, gap))


def _estimates(found: DataFrame, cells: DataFrame, prior: float) -> DataFrame:
    """cell, mu, inv of every (language, source), leaning on its language, which leans on all."""
    own = lambda name: found.select(F.col("pool").alias(name), F.struct("n", "mu", "cov").alias(f"of_{name}"))
    lined = cells.join(own("cell"), "cell").join(own("lang"), "lang").crossJoin(F.broadcast(own("every").where("every = 'all'")))

    def lean(frames):
        for f in frames:
            out = []
            for r in f.itertuples(index=False):
                take = lambda v: (v["n"], v["mu"], v["cov"])
                wider = leaning(take(r.of_lang), leaning(take(r.of_every), None, prior), prior)
                mu, cov = leaning(take(r.of_cell), wider, prior)
                out.append((r.cell, mu.tolist(), np.linalg.inv(cov).ravel().tolist()))
            yield pd.DataFrame(out, columns=["cell", "mu", "inv"])

    return lined.mapInPandas(lean, "cell string, mu array<double>, inv array<double>")


def judge(docs: DataFrame, keep: list[str], share: float = 0.75, cut: float = 36.0, prior: float = 200.0) -> DataFrame:
    """``keep``, counts, base_failed, distance and kept of every document."""
    tag = lambda *c: F.to_json(F.struct(*c), {"ignoreNullFields": "false"})
    counted = text_counts(docs.withColumns({"__cell": tag("lang", "source"), "__lang": tag("lang")}), [*keep, "__cell", "__lang"])
    vector = F.array(*vector_columns().values())
    stats = materialise(counted.withColumn("x", vector).withColumn("base_failed", base_failed()), "quality")
    good = stats.where(~F.col("base_failed"))
    pools = good.select("x", F.explode(F.array(F.col("__cell"), F.col("__lang"), F.lit("all"))).alias("pool"))
    found = _written(reweighted(pools, _written(concentrate(pools, share))))
    cells = good.select(F.col("__cell").alias("cell"), F.col("__lang").alias("lang")).distinct()
    params = _written(_estimates(found, cells, prior))
    # nothing is dealt out again: a row per group goes to every row
    scored = stats.join(params, F.col("__cell") == F.col("cell"), "left").withColumn("distance", F.when(~F.col("base_failed"), mahalanobis()))
    out = scored.withColumn("kept", ~F.col("base_failed") & (F.col("distance") <= cut))
    return out.drop("x", "mu", "inv", "cell", "__cell", "__lang")


def quality_report(docs: DataFrame) -> DataFrame:
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "lang", "source", "text")
    return judge(slim, ["doc_id"]).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "distance"
    )
