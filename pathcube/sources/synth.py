"""Synthetic path bases: a pool of place sequences, attributes with Zipf levels, Zipf dwells, and planted deviations.

Every random number is a hash of (seed, row, slot), so Spark, SQL and Python make the same rows in any order.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from pathcube.functions.paths import stage
from pathcube.spec import Cut, Dim, PathBase, PathSpec


def unit(seed: int, tid: Column, slot: str) -> Column:
    """A number in [0, 1) that depends on seed, row and slot alone."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), tid.cast("string"), F.lit(slot))), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def unit_py(seed: int, tid, slot: str) -> float:
    return int(hashlib.md5(f"{seed}:{tid}:{slot}".encode()).hexdigest()[:8], 16) / 4294967296.0


def unit_sql(seed: int, tid: str, slot: str) -> str:
    return f"(CAST(concat('0x', substr(md5(concat_ws(':', '{seed}', CAST({tid} AS VARCHAR), '{slot}')), 1, 8)) AS BIGINT) / 4294967296.0::DOUBLE)"


def zipf_cuts(n: int, alpha: float) -> list[float]:
    """Upper ends of n shares proportional to rank ** -alpha, without the last."""
    weights = [(i + 1) ** -alpha for i in range(n)]
    total, run, out = sum(weights), 0.0, []
    for w in weights[:-1]:
        run += w
        out.append(round(run / total, 12))
    return out


def pick(u: Column, cuts: list[float]) -> Column:
    """Index of the share that u falls in, by halving. ``u`` is named several times: where it is dear it should be a column."""
    if not cuts:
        return F.lit(0)

    def among(lo: int, hi: int) -> Column:
        mid = (lo + hi) // 2
        return F.lit(lo) if lo == hi else F.when(u < F.lit(cuts[mid]), among(lo, mid)).otherwise(among(mid + 1, hi))

    return among(0, len(cuts))


def pick_py(u: float, cuts: list[float]) -> int:
    return sum(c <= u for c in cuts)


def pick_sql(u: str, cuts: list[float]) -> str:
    if not cuts:
        return "0"
    return f"len(list_filter([{', '.join(f'{c!r}::DOUBLE' for c in cuts)}], lambda c: c <= {u}))"


@dataclass(frozen=True)
class SynthSpec:
    n: int
    d: int = 5
    fanout: tuple[int, int, int] = (4, 4, 6)
    n_seq: int = 50
    groups: int = 6
    per_group: int = 5
    n_dur: int = 5
    alpha: float = 0.8
    seed: int = 42
    plant: bool = False

    def sequences(self) -> list[list[str]]:
        """Distinct place sequences of 3 to 6 stages without equal neighbours."""
        out: list[list[str]] = []
        i = 0
        while len(out) < self.n_seq:
            length = 3 + int(4 * unit_py(self.seed, f"q{i}", "len"))
            seq: list[str] = []
            for j in range(length):
                g = int(self.groups * unit_py(self.seed, f"q{i}", f"g{j}"))
                p = f"g{g}p{int(self.per_group * unit_py(self.seed, f'q{i}', f'p{j}'))}"
                if not seq or seq[-1] != p:
                    seq.append(p)
            i += 1
            if seq not in out:
                out.append(seq)
        return out

    def path_spec(self) -> PathSpec:
        places = {f"g{g}p{p}": f"g{g}" for g in range(self.groups) for p in range(self.per_group)}
        dims = tuple(Dim(f"a{i}", len(self.fanout)) for i in range(self.d))
        return PathSpec("synth", dims, (Cut("place"), Cut("group", places)))

    #: Planted truth: paths of sequence 0 whose first dwell is 1 always dwell 4 at stage 2; rows of a0 = v1 swap sequences 0 and 1.
    def planted(self) -> tuple[str, str]:
        s = self.sequences()[0]
        return s[0], ">".join(s[:2])


def synth_rows(ids: DataFrame, spec: SynthSpec) -> DataFrame:
    """``ids`` has tid. Narrow: every column is an expression of tid."""
    tid, seqs = F.col("tid"), spec.sequences()
    longest = max(map(len, seqs))
    # numbers are columns before they are compared, or each comparison would hash its row anew
    slots = [f"a{a}l{k}" for a in range(spec.d) for k in range(1, len(spec.fanout) + 1)] + ["seq"] + [f"d{i}" for i in range(longest)]
    ids = ids.withColumns({f"__u_{s}": unit(spec.seed, tid, s) for s in slots})
    drawn = lambda s, cuts: pick(F.col(f"__u_{s}"), cuts)
    cols = {}
    for a in range(spec.d):
        code = F.lit("v")
        for k, f in enumerate(spec.fanout, 1):
            at = drawn(f"a{a}l{k}", zipf_cuts(f, spec.alpha)).cast("string")
            code = F.concat(code, at) if k == 1 else F.concat(code, F.lit("."), at)
            cols[f"a{a}_{k}"] = code
    rows = ids.withColumns(cols).withColumn("__q", drawn("seq", zipf_cuts(spec.n_seq, spec.alpha)))
    if spec.plant:
        rows = rows.withColumn("__q", F.when((F.col("a0_1") == "v1") & (F.col("__q") < 2), 1 - F.col("__q")).otherwise(F.col("__q")))
    pool = F.array(*[F.array(*map(F.lit, s)) for s in seqs])
    rows = rows.withColumn("__s", F.get(pool, F.col("__q")))
    cuts = zipf_cuts(spec.n_dur, spec.alpha)
    durs = [drawn(f"d{i}", cuts) for i in range(longest)]
    if spec.plant:
        durs[1] = F.when((F.col("__q") == 0) & (durs[0] == 1), 4).otherwise(durs[1])
    whole = F.array(*[stage(F.get("__s", F.lit(i)), d) for i, d in enumerate(durs)])
    path = F.slice(whole, F.lit(1), F.size("__s"))
    return rows.select("tid", F.lit(1).cast("long").alias("w"), *cols, path.alias("path"))


def synth(spark: SparkSession, spec: SynthSpec) -> PathBase:
    ids = spark.range(spec.n).withColumnRenamed("id", "tid")
    return PathBase(synth_rows(ids, spec), spec.path_spec())


def synth_sql(spec: SynthSpec, ids: str | None = None) -> str:
    """SELECT with tid, the attribute columns and ``path`` (place:dwell joined by >); ``ids``: a SELECT of tid, else a range of ``n``."""
    seqs = spec.sequences()
    cols = []
    for a in range(spec.d):
        code = "'v'"
        for k, f in enumerate(spec.fanout, 1):
            at = f"CAST({pick_sql(unit_sql(spec.seed, 'tid', f'a{a}l{k}'), zipf_cuts(f, spec.alpha))} AS VARCHAR)"
            code = f"{code} || {at}" if k == 1 else f"{code} || '.' || {at}"
            cols.append(f"{code} AS a{a}_{k}")
    pool = "[" + ", ".join("[" + ", ".join(f"'{p}'" for p in s) + "]" for s in seqs) + "]"
    durs = ", ".join(pick_sql(unit_sql(spec.seed, "tid", f"d{i}"), zipf_cuts(spec.n_dur, spec.alpha)) for i in range(max(map(len, seqs))))
    q = pick_sql(unit_sql(spec.seed, "tid", "seq"), zipf_cuts(spec.n_seq, spec.alpha))
    return f"""SELECT tid, {', '.join(c.rpartition(' AS ')[2] for c in cols)},
  array_to_string(list_transform(range(1, len(s) + 1), lambda i: s[i] || ':' || CAST(d[i] AS VARCHAR)), '>') AS path
FROM (SELECT tid, {', '.join(cols)}, {pool}[{q} + 1] AS s, [{durs}] AS d FROM ({ids or f'SELECT range AS tid FROM range({spec.n})'}))"""


class SynthPathSource(DataSource):
    """``spark.read.format("synthpaths").option("n", ...)``: tid, w, a0 codes and path, made on executors."""

    @classmethod
    def name(cls) -> str:
        return "synthpaths"

    def schema(self) -> str:
        return "tid long, w long, a0 string, path array<struct<loc:string,dur:int>>"

    def reader(self, schema) -> DataSourceReader:
        return _SynthReader(dict(self.options))


class _SynthReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.parts = int(options.get("n", 1000)), int(options.get("partitions", 4))
        self.spec = SynthSpec(n=self.n, n_seq=int(options.get("n_seq", 50)), seed=int(options.get("seed", 42)))

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        spec, seqs = self.spec, self.spec.sequences()
        seq_cuts, dur_cuts = zipf_cuts(spec.n_seq, spec.alpha), zipf_cuts(spec.n_dur, spec.alpha)
        for tid in range(partition.value, self.n, self.parts):
            s = seqs[pick_py(unit_py(spec.seed, tid, "seq"), seq_cuts)]
            code = "v" + ".".join(str(pick_py(unit_py(spec.seed, tid, f"a0l{k}"), zipf_cuts(f, spec.alpha))) for k, f in enumerate(spec.fanout, 1))
            yield tid, 1, code, [(p, pick_py(unit_py(spec.seed, tid, f"d{i}"), dur_cuts)) for i, p in enumerate(s)]
