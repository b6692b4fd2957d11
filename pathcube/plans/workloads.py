"""The experiments: run time and candidates of the joint, the cell-by-cell and the unpruned miner as one parameter moves.

Rows are (setting, algo, status, k, counted, frequent, scans, rechecked); seconds are taken by ``bench.py``. Sizes follow the folder's scale.
``scans`` counts the passes over the transactions up to and with a round, ``rechecked`` the stage sets that the cell-by-cell miner
counted in more than one cell. A run with too many candidates ends with a status row.
"""

from __future__ import annotations

import dataclasses
import time

from pyspark.sql import functions as F

from pathcube.operators import cube as C
from pathcube.operators import exceptions as X
from pathcube.operators import miner as M
from pathcube.operators import tree as T
from pathcube.operators.tokens import dictionary, reindex, transactions
from pathcube.plans.methods import _KL, CELLS, DELTA, SHIP_STAGES, delta_of, exceptions_sql, ship_cube, ship_pairs, ship_top
from pathcube.sources import bases as B
from pathcube.sources import synth as S
from pathcube.sources.store import discard, materialise
from pathcube.sources.tables import table
from pathcube.spec import PathBase

QUERIES, SQL = {}, {}
ROWS = "setting string, algo string, status string, k int, counted long, frequent long, scans int, rechecked long"
#: Fixed values of the experiments.
FANOUTS = {"a": (2, 2, 5), "b": (4, 4, 6), "c": (5, 5, 10)}


def query(name, sql=None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def scale_rows(spark, sf_dir: str) -> int:
    """Rows of ``lineitem``, the size that the synthetic base takes at a scale."""
    return table(spark, sf_dir, "lineitem").count()


def synth_base(spark, **spec) -> PathBase:
    base = S.synth(spark, S.SynthSpec(**spec))
    return PathBase(materialise(base.paths, "synth"), base.spec)


class Shared(PathBase):
    """A base whose transactions and dictionary at a support are made once for the joint and the unpruned miner, which read the same ones."""

    def held(self, delta: int) -> dict:
        kept = self.__dict__.setdefault("_held", {})
        if delta not in kept:
            raw = transactions(self)
            known = dictionary(raw, self.spec, delta)
            kept[delta] = {"tx": reindex(raw, known), "known": known}
        return kept[delta]

    def release(self) -> None:
        for made in self.__dict__.pop("_held", {}).values():
            discard(made["tx"])


def shared(base: PathBase) -> PathBase:
    return Shared(base.paths, base.spec) if isinstance(base, PathBase) else base


def run(base: PathBase, fraction: float, algo: str, max_candidates: int = 1_500_000):
    """(status, seconds, metrics) of one algorithm; too many candidates end it with a status."""
    n = base.paths.agg(F.sum("w")).first()[0]
    delta = M.threshold(n, fraction)
    began = time.time()
    if algo == "percell":
        *_, rounds, status = M.percell_vector(base, delta, max_candidates=max_candidates)
        return status, time.time() - began, rounds or [{"k": 0}]
    held = base.held(delta) if isinstance(base, Shared) else {}
    if algo == "joint":
        got = M.mine_joint(base, delta, max_candidates=max_candidates, **held)
    else:
        got = M.mine_unpruned(base, delta, max_candidates=max_candidates, **held)
    return got.status, time.time() - began, got.metrics


def rows_of(spark, runs):
    out = []
    for setting, algo, (status, _, metrics) in runs:
        out += [(setting, algo, status, int(m["k"]), int(m.get("counted", 0)), int(m.get("frequent", 0)), int(m.get("scans", 0)), int(m.get("rechecked", 0))) for m in metrics]
    return spark.createDataFrame(out, ROWS)


ALGOS = ("joint", "percell", "unpruned")


def _sweep(name: str, settings):
    def f(spark, d):
        n = scale_rows(spark, d)
        runs, made = [], {}
        for label, fraction, spec in settings(n):
            # settings that differ in support alone have one base
            key = repr(spec)
            if key not in made:
                made[key] = shared(synth_base(spark, **spec))
            base = made[key]
            runs += [(label, a, run(base, fraction, a)) for a in ALGOS]
            if isinstance(base, Shared):
                base.release()
        return rows_of(spark, runs)

    query(name)(f)


_sweep("w1_size", lambda n: [(f"n={k}", 0.01, {"n": k}) for k in (n // 4, n)])
_sweep("w1_three_miners", lambda n: [(f"n={n}", 0.02, {"n": n, "d": 2, "n_seq": 10})])
_sweep("w2_support", lambda n: [(f"delta={p}%", p / 100, {"n": n}) for p in (0.3, 0.5, 1.0, 1.5, 2.0)])
_sweep("w3_attributes", lambda n: [(f"d={d}", 0.01, {"n": n, "d": d, "fanout": (5, 5, 10)}) for d in (2, 4, 6, 8, 10)])
_sweep("w4_item_density", lambda n: [(k, 0.01, {"n": n, "fanout": f}) for k, f in FANOUTS.items()])
_sweep("w5_path_density", lambda n: [(f"n_seq={q}", 0.01, {"n": n, "n_seq": q}) for q in (10, 25, 50, 100, 150)])


@query("path_base_wide", f"""WITH {B.WIDE_SQL.strip()}, p AS (SELECT tid, string_agg(loc, '>' ORDER BY pos) AS places FROM ship_raw GROUP BY tid)
SELECT * FROM wide_dims JOIN p USING (tid)""")
def path_base_wide(spark, d):
    """Orders with ten attributes."""
    base = B.shipments_wide(spark, d)
    return base.paths.select("tid", *base.spec.columns(), F.array_join(F.transform("path", lambda s: s["loc"]), ">").alias("places"))


@query("w3_shipments")
def w3_shipments(spark, d):
    """The three miners on orders as attributes are added."""
    whole = B.shipments_wide(spark, d)
    paths, spec = materialise(whole.paths, "wide"), whole.spec
    runs = []
    for k in (2, 6, 10):
        some = dataclasses.replace(spec, dims=spec.dims[:k])
        base = shared(PathBase(paths.select("tid", "w", "path", *some.columns()), some))
        runs += [(f"d={k}", a, run(base, 0.01, a)) for a in ALGOS]
    return rows_of(spark, runs)


#: Regions that line items come from, and how many the slices take.
REGIONS = ("AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST")
SLICES = (1, 3, 5)
_SLICE = "SELECT {k} AS regions, count(*) AS n_paths, count(DISTINCT priority || '>' || source || '>' || flag) AS n_sequences FROM ful WHERE region IN ({names})"


def _slice_sql() -> str:
    return " UNION ALL ".join(_SLICE.format(k=k, names=", ".join(f"'{r}'" for r in REGIONS[:k])) for k in SLICES)


@query("fulfilment_slices", f"WITH {B.FULFIL_SQL.strip()} {_slice_sql()}")
def fulfilment_slices(spark, d):
    """Paths and distinct place sequences as more regions take part."""
    base = B.fulfilment(spark, d)
    out = None
    for k in SLICES:
        places = F.array_join(F.transform("path", lambda s: s["loc"]), ">")
        row = B.of_regions(base, list(REGIONS[:k])).paths.agg(F.lit(k).alias("regions"), F.count(F.lit(1)).alias("n_paths"), F.count_distinct(places).alias("n_sequences"))
        out = row if out is None else out.unionByName(row)
    return out


@query("w5_fulfilment")
def w5_fulfilment(spark, d):
    """The joint and the cell-by-cell miner on line items as more regions, hence more distinct sequences, take part."""
    base = B.fulfilment(spark, d)
    base = PathBase(materialise(base.paths, "fulfilment"), base.spec)
    return rows_of(spark, [(f"regions={k}", a, run(B.of_regions(base, list(REGIONS[:k])), 0.01, a)) for k in SLICES for a in ALGOS[:2]])


@query("base_bytes")
def base_bytes(spark, d):
    """Size on disk of the path base as Parquet, by number of paths."""
    from pathcube.sources.store import bytes_of

    n = scale_rows(spark, d)
    out = [(f"synth n={k}", k, bytes_of(synth_base(spark, n=k).paths)) for k in (n // 10, n)]
    b = B.shipments(spark, d)
    paths = materialise(b.paths, "paths")
    out.append(("shipments", paths.count(), bytes_of(paths)))
    return spark.createDataFrame(out, "base string, n long, bytes long")


@query("w6_pruning")
def w6_pruning(spark, d):
    """Candidates per length with all rules, with none, with each alone and with each left out."""
    base = B.shipments(spark, d)
    delta = delta_of(base)
    P = M.Prune
    settings = {"all": P.PAPER, "none": P.APEX, "extra": P.ALL}
    for rule in (P.ANCESTOR, P.UNLINKABLE, P.PRECOUNT, P.SUBSET):
        settings[f"only {rule.name}"] = P.APEX | rule
        settings[f"without {rule.name}"] = P.PAPER & ~rule
    raw = transactions(base)
    known = dictionary(raw, base.spec, delta)
    tx = reindex(raw, known)
    runs = [(name, "joint", ("ran", 0.0, M.mine_joint(base, delta, p, "all", tx=tx, known=known).metrics)) for name, p in settings.items()]
    return rows_of(spark, runs)


@query("w7_path_levels", f"""{SHIP_STAGES},
x AS (SELECT 'nation/1' AS lv, node, dur, next FROM ship_leaf UNION ALL SELECT 'nation/0', node, NULL, next FROM ship_leaf UNION ALL SELECT 'region/1', node, dur, next FROM ship_top UNION ALL SELECT 'region/0', node, NULL, next FROM ship_top)
SELECT lv AS path_level, count(DISTINCT node) AS n_nodes, count(*) AS n_stages FROM x GROUP BY lv""")
def w7_path_levels(spark, d):
    b = B.shipments(spark, d)
    out = None
    for cut in b.spec.cuts:
        fc = T.flow_counts(T.rolled(b.paths, b.spec, cut))
        for keeps in (1, 0):
            row = fc.agg(F.lit(f"{cut.name}/{keeps}").alias("path_level"), F.count_distinct("node").alias("n_nodes"), F.sum("n").alias("n_stages"))
            out = row if out is None else out.unionByName(row)
    return out


@query("w8_running_example", f"WITH {B.BASE_SQL['dia']},\n{B.stage_ctes('dia')} SELECT node, CAST(pos AS INTEGER) AS depth, loc, count(*) AS n, CAST(sum((next IS NULL)::INT) AS BIGINT) AS n_stop FROM dia_leaf GROUP BY node, pos, loc")
def w8_running_example(spark, d):
    b = B.dialogs(spark, d)
    return T.nodes(T.flow_counts(T.rolled(b.paths, b.spec, b.spec.cuts[0])))


@query("w9_question1", f"""{SHIP_STAGES}, x AS (SELECT * FROM ship_top JOIN ship_dims USING (tid) WHERE segment_1 = 'BUILDING' AND home_1 = 'ASIA'),
s AS (SELECT node, count(*) AS n FROM x WHERE next IS NULL GROUP BY node)
SELECT CAST(row_number() OVER (ORDER BY n DESC, node) AS INTEGER) AS rank, node, n, n / (SELECT count(*) FROM x WHERE pos = 1) AS p FROM s ORDER BY n DESC, node LIMIT 5""")
def w9_question1(spark, d):
    """Typical routes of one segment to one region; their slow exceptions come from ``slow_exceptions``."""
    paths, _ = ship_top(spark, d)
    return T.typical_paths(T.flow_counts(paths.where("segment_1 = 'BUILDING' and home_1 = 'ASIA'")), 5)


_SLOW = f"""{SHIP_STAGES},{exceptions_sql(DELTA, eps=(2, 100), ending="SELECT node, cond, outcome, cond_n, (out_n / cond_n - base_n / node_n) * CAST(outcome AS INTEGER) * cond_n AS gain FROM (SELECT * FROM dev WHERE kind = 'dwell')")}
ORDER BY gain DESC, node, cond, outcome LIMIT 10"""


@query("w9_slow_exceptions", _SLOW)
def w9_slow_exceptions(spark, d):
    paths, b = ship_top(spark, d)
    found = X.slow_exceptions(X.find_exceptions(paths, "0.02", delta_of(b), max_cond=1), 10)
    return found.select("node", X.show_condition(F.col("cond")).alias("cond"), "outcome", "cond_n", "gain")


@query("w9_question2", f"""WITH {B.FULFIL_SQL.strip()} SELECT source AS place, CAST(lead AS INTEGER) AS dwell, count(*) AS n, CAST(sum((flag = 'R')::INT) AS BIGINT) AS n_back FROM ful GROUP BY source, lead""")
def w9_question2(spark, d):
    """How often items come back, by where they are from and how long they waited."""
    p = B.fulfilment(spark, d).paths
    rows = p.select("w", F.get("path", F.lit(1))["loc"].alias("place"), F.get("path", F.lit(0))["dur"].alias("dwell"), F.get("path", F.lit(2))["loc"].alias("end"))
    return rows.groupBy("place", "dwell").agg(F.sum("w").alias("n"), F.sum(F.when(F.col("end") == "flag:R", F.col("w")).otherwise(0)).alias("n_back"))


@query("w9_question3", f"""{SHIP_STAGES}, x AS (SELECT node, pos, year_1 FROM ship_top JOIN ship_dims USING (tid) WHERE year_1 IN ('1996', '2000')),
r AS (SELECT sum((year_1 = '1996')::INT) AS ra, sum((year_1 = '2000')::INT) AS rb FROM x WHERE pos = 1)
SELECT node, CAST(sum((year_1 = '1996')::INT) AS BIGINT) AS n_a, CAST(sum((year_1 = '2000')::INT) AS BIGINT) AS n_b, round(sum((year_1 = '2000')::INT) / max(rb) - sum((year_1 = '1996')::INT) / max(ra), 9) AS shift FROM x, r GROUP BY node""")
def w9_question3(spark, d):
    paths, _ = ship_top(spark, d)
    of = lambda y: T.flow_counts(paths.where(F.col("year_1") == y))
    return T.contrast(of("1996"), of("2000")).withColumn("shift", F.round("shift", 9))


@query("w10_compaction", f"""{_KL}, m AS (SELECT level, cell, min(phi) AS p FROM kl GROUP BY level, cell), c AS (SELECT DISTINCT level, cell FROM cube)
SELECT tau, (SELECT count(*) FROM c) AS cells, CAST(sum((p > tau)::INT) AS BIGINT) AS redundant FROM m, (VALUES (0.5::DOUBLE), (0.8::DOUBLE), (0.9::DOUBLE), (0.95::DOUBLE), (0.99::DOUBLE)) t(tau) GROUP BY tau""")
def w10_compaction(spark, d):
    """Cells kept as the similarity threshold moves."""
    fc, b = ship_cube(spark, d)
    cells = materialise(fc.select("level", "cell").distinct(), "cells")
    phi = materialise(C.phi_kl(fc, ship_pairs(b, cells)), "phi")
    out = None
    for tau in (0.5, 0.8, 0.9, 0.95, 0.99):
        gone = C.redundant_cells(phi, tau).agg(F.count(F.lit(1)).alias("redundant"))
        row = gone.crossJoin(cells.agg(F.count(F.lit(1)).alias("cells"))).select(F.lit(tau).alias("tau"), "cells", "redundant")
        out = row if out is None else out.unionByName(row)
    return out


@query("w10_iceberg", f"""{CELLS}, c AS (SELECT level, cell, count(*) AS n FROM ship_cells GROUP BY level, cell), t AS (SELECT count(*) AS nn FROM ship_dims)
SELECT p AS percent, CAST(sum((n >= ceil(round(nn * p / 100, 9)))::INT) AS BIGINT) AS cells FROM c, t, (VALUES (0.3::DOUBLE), (1.0::DOUBLE), (2.0::DOUBLE)) x(p) GROUP BY p""")
def w10_iceberg(spark, d):
    b = B.shipments(spark, d)
    cells = C.all_cells(b)
    n = b.paths.agg(F.sum("w")).first()[0]
    cuts = spark.createDataFrame([(p, M.threshold(n, p / 100)) for p in (0.3, 1.0, 2.0)], "percent double, least long")
    return cells.crossJoin(F.broadcast(cuts)).groupBy("percent").agg(F.count_if(F.col("n") >= F.col("least")).alias("cells"))


@query("w11_stream_upkeep", f"WITH {B.BASE_SQL['ses']}, {B.stage_ctes('ses')} SELECT node, CAST(count(*) AS BIGINT) AS n FROM ses_leaf GROUP BY node")
def w11_stream_upkeep(spark, d):
    from pathcube.plans.surface import stream_counts_upkeep

    return stream_counts_upkeep(spark, d).groupBy("node").agg(F.sum("n").alias("n"))


@query("planted_exceptions")
def planted_exceptions(spark, d):
    """What was planted in the generator, found again: one dwell that another one forces."""
    spec = S.SynthSpec(n=5000, d=2, n_seq=8, plant=True)
    b = S.synth(spark, spec)
    found = X.find_exceptions(b.paths, "0.3", 50, max_cond=1, longest=4)
    return found.where(F.col("kind") == "dwell").select("node", X.show_condition(F.col("cond")).alias("cond"), "outcome", "cond_n", "dev")


#: The generator's planted base: rows of one value of the first attribute swap their two commonest sequences.
PLANTED = S.SynthSpec(n=20_000, d=2, n_seq=8, plant=True)


@query("planted_scores")
def planted_scores(spark, d):
    """Planted exceptions and deviating cells sought: as many cells are asked for as were planted, exceptions by (node, condition)."""
    levels = [(0, 0), (1, 0), (0, 1)]
    base = S.synth(spark, PLANTED)
    base = PathBase(materialise(base.paths, "planted"), base.spec)
    fc = materialise(C.materialize(base, 200, levels, [("place", 1)]), "cube").drop("path_level")
    phi = C.phi_kl(fc, C.parent_pairs(base, fc.select(*C.CELL).distinct(), levels))
    cells = C.deviating_cells(phi, 1).select(F.lit("cell").alias("kind"), F.concat_ws(" ", "level", "cell").alias("what"))
    found = X.find_exceptions(base.paths, "0.3", 200, max_cond=1)
    _, node = PLANTED.planted()
    told = found.where("kind = 'dwell'").select(F.lit("exception").alias("kind"), F.concat_ws(" ", "node", X.show_condition(F.col("cond"))).alias("what")).distinct()
    truth = spark.createDataFrame([("cell", f"{C.level_name((1, 0))} v1|*"), ("exception", f"{node} 1=1")], "kind string, what string").withColumn("true", F.lit(1))
    both = cells.unionByName(told).withColumn("said", F.lit(1)).join(truth, ["kind", "what"], "full").na.fill(0, ["said", "true"])
    hits = F.sum(F.col("said") * F.col("true"))
    return both.groupBy("kind").agg(F.sum("true").alias("planted"), F.sum("said").alias("found"), hits.alias("hits"), (hits / F.sum("said")).alias("precision"), (hits / F.sum("true")).alias("recall"))
