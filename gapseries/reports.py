"""Reports of the experiments: tables of predicate pruning, sweeps over size, cardinality and corpus, cost model, times."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import store
from .operators import structure as st
from .plans import index as ix
from .plans import routing
from .plans import strategies as sg
from .runtime import fresh_path, written
from .settings import DEFAULT, z_critical
from .workloads import (
    _TAKEN, _UNIT, BATCH, CASES, CORPORA, by_index, corpus, down, query, replicated, scan, sql_corpus, sql_features, sql_ranked, sql_routes, sql_side, sql_tests, stored_index,
)

KEYS = ["probe_id", "sid"]
KEEPS = (60, 50, 40, 30, 20)
Z5, Z25 = f"z <= {-z_critical(0.05)}", f"z <= {-z_critical(0.25)}"


def scored(spark, sets: DataFrame, truth: str) -> DataFrame:
    """Per strategy: answers, and recall and precision against the strategy ``truth``, averaged over the probes it has answers for."""
    exact = sets.where(F.col("strategy") == truth).select(*KEYS, F.lit(1).alias("e"))
    names = sets.select("strategy").distinct()
    hits = sets.join(exact, KEYS, "left").groupBy("strategy", "probe_id").agg(F.count(F.lit(1)).alias("n"), F.count("e").alias("hit"))
    base = exact.groupBy("probe_id").agg(F.count(F.lit(1)).alias("t"))
    # as many rows as strategies times probes
    every = base.join(F.broadcast(names)).join(hits, ["strategy", "probe_id"], "left")
    recall = every.groupBy("strategy").agg(F.round(F.avg(F.coalesce("hit", F.lit(0)) / F.col("t")), 6).alias("recall"))
    found = sets.join(exact, KEYS, "left").groupBy("strategy").agg(F.count(F.lit(1)).alias("found"), F.round(F.count("e") / F.count(F.lit(1)), 6).alias("precision"))
    return recall.join(found, "strategy", "left").select("strategy", F.coalesce("found", F.lit(0)).alias("found"), "recall", "precision")


def sql_scored(truth: str) -> str:
    """DuckDB form of :func:`scored` over a table ``sets`` (strategy, probe_id, sid)."""
    return f"""exact AS (SELECT probe_id, sid FROM sets WHERE strategy = '{truth}'),
every AS (SELECT k.strategy AS strategy, e.probe_id AS probe_id, count(s.sid) / count(*) AS recall FROM exact e CROSS JOIN (SELECT DISTINCT strategy FROM sets) k LEFT JOIN sets s ON s.strategy = k.strategy AND s.probe_id = e.probe_id AND s.sid = e.sid GROUP BY ALL),
tally AS (SELECT strategy, count(*) AS found, round(count(e.sid) / count(*), 6) AS "precision" FROM sets s LEFT JOIN exact e USING (probe_id, sid) GROUP BY strategy)"""


# ---- predicate pruning, both cases ----------------------------------------------------------


def sql_pruning(side: str, fn: str, op: str, theta: float) -> str:
    """DuckDB: leaves, answers and recalls of the exact scan, the index, and five shares of kept episodes."""
    value = lambda source, tag: f"val{tag} AS (SELECT probe_id, sid, {fn}(sqrt(dkey / 1000.0)) AS x FROM {source} GROUP BY ALL)"
    parts = [f"WITH {sql_corpus('k2')}, {sql_routes()}, {sql_features()}{sql_tests(tag='x')}, {value('tp', 'x')}{sql_tests(source='fp', tag='f')}, {value('fp', 'f')}"]
    sets = [f"SELECT 'full_scan' AS strategy, probe_id, sid FROM testx JOIN valx USING (probe_id, sid) WHERE {Z5} AND {_UNIT} {op} {theta}", f"SELECT 'indexed_single', probe_id, sid FROM testf JOIN valf USING (probe_id, sid) WHERE {Z25} AND {_UNIT} {op} {theta}"]
    leaves = ["SELECT 'full_scan' AS strategy, CAST((SELECT count(DISTINCT leaf) FROM leafed) AS DOUBLE) AS leaves", "SELECT 'indexed_single', count(DISTINCT (probe_id, leaf)) / count(DISTINCT probe_id) FROM route"]
    for keep in KEEPS:
        edge = f"q_idx > q_car - ceil(round({keep / 100} * q_car, 6))" if side == "tail" else f"q_idx <= ceil(round({keep / 100} * q_car, 6))"
        parts.append(f", {sql_side('fp', f'cut{keep}', side, keep / 100)}{sql_tests('as_ties', _TAKEN, f'cut{keep}', tag=str(keep))}, {value(f'cut{keep}', str(keep))}")
        sets.append(f"SELECT '{side}_{keep}', probe_id, sid FROM test{keep} JOIN val{keep} USING (probe_id, sid) WHERE {Z25} AND {_UNIT} {op} {theta}")
        leaves.append(f"SELECT '{side}_{keep}', count(DISTINCT (probe_id, leaf)) / count(DISTINCT probe_id) FROM route WHERE {edge}")
    one = sql_scored("full_scan").replace("exact AS", "sets AS (" + " UNION ALL ".join(sets) + "),\nexact AS", 1)
    two = sql_scored("indexed_single").replace("exact", "exact2").replace("every AS", "every2 AS").replace("tally AS", "tally2 AS")
    return "".join(parts) + f",\n{one},\n{two},\nloaded AS ({' UNION ALL '.join(leaves)})\nSELECT strategy, round(leaves, 6) AS leaves, found, r1.recall AS recall_full, r2.recall AS recall_indexed FROM loaded JOIN tally USING (strategy) JOIN (SELECT strategy, round(avg(recall), 6) AS recall FROM every GROUP BY ALL) r1 USING (strategy) JOIN (SELECT strategy, round(avg(recall), 6) AS recall FROM every2 GROUP BY ALL) r2 USING (strategy)"


def pruning_report(spark, sf, side: str, fn: str, op: str, theta: float) -> DataFrame:
    """Leaves per probe, answers, recall against the exact scan and against the unpruned index, for each strategy."""
    flat, index = corpus(spark, sf, "k2"), stored_index(spark, sf)
    rows = routing.collected(st.probes_of(flat, BATCH))
    name = lambda df, s: df.select(F.lit(s).alias("strategy"), *KEYS)
    sets = name(sg.predicates(down(scan(spark, sf), 0.05), fn, op, theta), "full_scan").unionByName(name(sg.predicates(down(ix.converging(spark, index, rows), 0.25), fn, op, theta), "indexed_single"))
    probes = sorted({r["probe_id"] for r in rows})
    mine = {p: [r for r in rows if r["probe_id"] == p] for p in probes}
    per_probe = lambda **how: sum(len(ix.selection(index, mine[p], **how).leaves) for p in probes) / len(probes)
    leaves = [("full_scan", float(ix.stats(spark, index).count())), ("indexed_single", per_probe())]
    for keep in KEEPS:
        sets = sets.unionByName(name(sg.predicates(down(ix.converging(spark, index, rows, side=side, keep=keep / 100), 0.25), fn, op, theta), f"{side}_{keep}"))
        leaves.append((f"{side}_{keep}", per_probe(side=side, keep=keep / 100)))
    sets = written(sets, "pruning")
    both = scored(spark, sets, "full_scan").select("strategy", "found", F.col("recall").alias("recall_full")).join(scored(spark, sets, "indexed_single").select("strategy", F.col("recall").alias("recall_indexed")), "strategy")
    return spark.createDataFrame(leaves, "strategy string, leaves double").join(both, "strategy").select("strategy", F.round("leaves", 6).alias("leaves"), "found", "recall_full", "recall_indexed")


for _side, _fn, _op, _theta in CASES:
    query(f"pruning_report_{_side}", sql_pruning(_side, _fn, _op, _theta))(lambda spark, sf, case=(_side, _fn, _op, _theta): pruning_report(spark, sf, *case))


# ---- strategies over size, cardinality and corpus -------------------------------------------


def sql_strategies(name: str, m: int | None = None, occupied: int | None = None, copies: int = 1) -> str:
    """DuckDB: answers, recall and precision of the exact scan, the shared and the ranked batch and the kNN route."""
    length = m or CORPORA[name][6]
    mean = "mean AS (SELECT tr.probe_id, tr.sid, CAST(sum(dkey) // count(*) AS BIGINT) AS dist FROM trf tr JOIN fp USING (probe_id, sid) GROUP BY ALL)"
    return f"""WITH {sql_corpus(name, m, occupied, copies=copies)}, {sql_routes(length)}, {sql_features(length)}{sql_tests('drop', tag='x')}{sql_tests('drop', source='fp', tag='f')}, {sql_ranked('fp', 'cut')}{sql_tests('drop', _TAKEN, 'cut', tag='r')},
truth AS (SELECT probe_id, sid FROM testx WHERE {Z5}), {mean},
near AS (SELECT probe_id, sid FROM (SELECT *, row_number() OVER (PARTITION BY probe_id ORDER BY dist, sid) AS r FROM mean) WHERE r <= (SELECT ceil({DEFAULT.knn_factor} * (SELECT count(*) FROM truth) / (SELECT count(*) FROM probe)))),
sets AS (SELECT 'full_scan' AS strategy, probe_id, sid FROM truth UNION ALL SELECT 'shared_batch', probe_id, sid FROM testf WHERE {Z25} UNION ALL SELECT 'ranked_batch', probe_id, sid FROM testr WHERE {Z25}
  UNION ALL SELECT 'knn_then_trend', probe_id, sid FROM testf JOIN near USING (probe_id, sid) WHERE {Z25}),
{sql_scored('full_scan')}
SELECT strategy, (SELECT count(DISTINCT sid) FROM ep) AS series, (SELECT count(*) FROM ep) AS episodes, found, recall, "precision" FROM tally JOIN (SELECT strategy, round(avg(recall), 6) AS recall FROM every GROUP BY ALL) USING (strategy)"""


def knn_k(mean_answers: float) -> int:
    """Neighbours that the kNN route takes: a multiple of the mean number of converging series."""
    return int(-(-DEFAULT.knn_factor * mean_answers // 1))


def strategies_report(spark, sf, name: str, m: int | None = None, occupied: int | None = None, copies: int = 1) -> DataFrame:
    """Answers, recall and precision of every strategy on one corpus."""
    flat, index = replicated(spark, sf, name, m, occupied, copies), stored_index(spark, sf, name, m, occupied, copies)
    length = m or CORPORA[name][6]
    rows = routing.collected(st.probes_of(flat, BATCH))
    label = lambda df, s: df.select(F.lit(s).alias("strategy"), *KEYS)
    truth = written(label(down(scan(spark, sf, name, "drop", m, occupied, copies=copies), 0.05), "full_scan"), "truth")
    k = knn_k(truth.count() / max(1, len({r["probe_id"] for r in rows})))
    shared = written(ix.converging(spark, index, rows, "drop"), "shared")
    ranked = ix.converging(spark, index, rows, "drop", skip=DEFAULT.skip_share)
    sets = truth.unionByName(label(down(shared, 0.25), "shared_batch")).unionByName(label(down(ranked, 0.25), "ranked_batch")).unionByName(label(down(sg.knn(shared, k), 0.25), "knn_then_trend"))
    size = flat.agg(F.count_distinct("sid").alias("series"), F.count(F.lit(1)).alias("episodes"))
    return scored(spark, written(sets, "strategies"), "full_scan").where("found > 0").join(F.broadcast(size)).select("strategy", "series", "episodes", "found", "recall", "precision")


#: Report -> (corpus, episode length, least occupied slots, copies of the series).
SWEEPS = {f"size_sweep_{c}": ("k2w", None, None, c) for c in (1, 2, 4)}
SWEEPS |= {f"cardinality_sweep_{m}_{o}": ("k2", m, o, 1) for m, o in ((16, 14), (16, 12), (16, 11), (10, 8))}
SWEEPS |= {f"corpus_sweep_{c}": (c, None, None, 1) for c in ("k1", "k1m", "k2", "k3")}
for _name, _args in SWEEPS.items():
    query(_name, sql_strategies(*_args))(lambda spark, sf, args=_args: strategies_report(spark, sf, *args))


# ---- cost -----------------------------------------------------------------------------------


@query("cost_model", f"""WITH {sql_corpus('k2')}, {sql_routes()}, sizes AS (SELECT leaf, count(*) AS n FROM leafed GROUP BY leaf),
looked AS (SELECT probe_id, sum(n) AS looked, count(DISTINCT leaf) AS leaves FROM route JOIN sizes USING (leaf) GROUP BY probe_id),
met AS (SELECT probe_id, count(*) AS pairs FROM tp GROUP BY probe_id), kept AS (SELECT probe_id, count(*) AS candidates FROM (SELECT probe_id, sid, 2.0 * count(*) / (max(q_car) + max(t_car)) AS s FROM tp GROUP BY ALL) WHERE s >= 0.5 GROUP BY ALL)
SELECT probe_id, CAST((SELECT count(*) FROM ep) AS BIGINT) AS episodes, CAST((SELECT count(*) FROM sizes) AS BIGINT) AS total_leaves, leaves, CAST(looked AS BIGINT) AS looked, pairs, candidates, round(pairs / looked, 6) AS rho, round((SELECT count(*) FROM sizes) / (pairs / looked), 3) AS gain_bound FROM looked JOIN met USING (probe_id) JOIN kept USING (probe_id)""")
def cost_model(spark, sf):
    """Work of each probe in the index: episodes in its leaves, pairs that overlap, candidates after the structural filter, share rho of what was looked at, and the bound leaves / rho of the gain."""
    flat, index = corpus(spark, sf, "k2"), stored_index(spark, sf)
    probes = st.probes_of(flat, BATCH)
    sizes = ix.stats(spark, index).select("leaf", "n")
    total = sizes.agg(F.sum("n").alias("episodes"), F.count(F.lit(1)).alias("total_leaves"))
    looked = sg.routes(probes, index.lows, 0.5, 8).join(F.broadcast(sizes), "leaf").groupBy("probe_id").agg(F.sum("n").alias("looked"), F.count_distinct("leaf").alias("leaves"))
    pairs = sg.trails(ix.lookup(spark, index, probes).drop("leaf"), 8).groupBy("probe_id").agg(F.sum(F.col("n").cast("bigint")).alias("pairs"), F.count(F.when(F.col("structure") >= 0.5, 1)).alias("candidates"))
    rows = looked.join(pairs, "probe_id").join(F.broadcast(total))
    return rows.select("probe_id", "episodes", "total_leaves", "leaves", "looked", "pairs", "candidates", F.round(F.col("pairs") / F.col("looked"), 6).alias("rho"), F.round(F.col("total_leaves") / (F.col("pairs") / F.col("looked")), 3).alias("gain_bound"))


def seconds(df: DataFrame) -> float:
    """Wall time of computing all rows."""
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


@query("times_report")
def times_report(spark, sf):
    """Seconds of the strategies (per batch, per probe), relative to the unpruned index and as a multiple of the exact scan; build time and size of the index."""
    flat = corpus(spark, sf, "k2")
    rows = routing.collected(st.probes_of(flat, BATCH))
    ids = sorted({r["probe_id"] for r in rows})
    n = len(ids)
    began = time.time()
    index = ix.build(flat, fresh_path(spark, "index-timed"), 8, 2, 2)
    build = time.time() - began
    # compiled code and caches are not what is compared: one plan of each kind first runs on all series, the others,
    # which share its code, on the probes' own series, stored and indexed alike; what is timed is a run on all
    table, _ = store.save(flat.where(F.col("sid").isin(ids)), "warm")
    few = store.table(spark, table, st.uniform_length(flat))
    few_index = ix.build(few, fresh_path(spark, "index-warm"), 8, 2, 2, share=1.0)
    batch = st.local_probes(spark, rows, st.uniform_length(flat))
    plans = {
        "full_scan": lambda x, _: down(sg.full_scan(x, batch, 8), 0.05),
        "shared_batch": lambda _, x: down(ix.converging(spark, x, rows), 0.25),
        "ranked_batch": lambda _, x: down(ix.converging(spark, x, rows, skip=DEFAULT.skip_share), 0.25),
    }
    for side in ("tail", "head"):
        for keep in KEEPS:
            plans[f"{side}_{keep}"] = lambda _, x, side=side, keep=keep: down(ix.converging(spark, x, rows, side=side, keep=keep / 100), 0.25)
    taken = {}
    for name, plan in plans.items():
        seconds(plan(flat, index) if name in ("full_scan", "shared_batch") else plan(few, few_index))
        taken[name] = seconds(plan(flat, index))
    spark.sql(f"DROP TABLE {table}")
    size = lambda df: df.select(F.col("_metadata.file_path").alias("f"), F.col("_metadata.file_size").alias("s")).distinct().agg(F.sum("s")).first()[0]
    share = size(ix.rows(spark, index)) / size(flat)
    base, full = taken["shared_batch"], taken["full_scan"]
    out = [(k, round(v, 3), round(v / n, 4), round(100 * v / base, 1), round(full / v, 3)) for k, v in taken.items()]
    out += [("index_build", round(build, 3), None, None, None), ("index_share_of_data", None, None, round(100 * share, 1), None)]
    return spark.createDataFrame(out, "strategy string, seconds double, seconds_per_probe double, percent double, speedup double")
