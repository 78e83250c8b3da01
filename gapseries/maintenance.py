"""Registered queries of the stored index, of the trend variants, of the SQL functions and of cost."""

from __future__ import annotations

import time

from pyspark.sql import Window
from pyspark.sql import functions as F

from .functions import sqlapi, trendbatch
from .operators import structure as st
from .plans import index as ix
from .plans import strategies as sg
from .runtime import fresh_path
from .settings import z_critical
from .workloads import (
    _DRAWN, _FULL, BATCH, PIECES, RESULT, SHARE, SQL, _index, by_index, corpus, query, result, scan, sql_corpus, sql_features, sql_leaves, sql_tests, stored_index,
)

# ---- stored index -------------------------------------------------------------------------


def halves(spark, sf) -> ix.Index:
    """Index of the even series of the K2w corpus to which the odd ones are appended."""
    flat = corpus(spark, sf, "k2w")
    index = ix.build(flat.where("sid % 2 = 0"), fresh_path(spark, "index"), 16, *PIECES[16], share=SHARE)
    return ix.append(spark, index, flat.where("sid % 2 = 1"))


@query("index_append_rows", f"WITH {sql_corpus('k2w')} SELECT sid, CAST(idx AS INTEGER) AS idx, start, CAST(car AS INTEGER) AS car FROM ep")
def index_append_rows(spark, sf):
    index = halves(spark, sf)
    return ix.rows(spark, index).select("sid", "idx", "start").join(ix.cardinalities(spark, index), "sid")


@query("index_split_rows", SQL["cardinality"].replace(", min(start) AS t0", ""))
def index_split_rows(spark, sf):
    index = ix.balanced(spark, halves(spark, sf), 1.2)
    return ix.rows(spark, index).groupBy("sid").agg(F.count(F.lit(1)).cast("int").alias("car"))


@query("index_stats", f"WITH {sql_corpus('k2w')}, {sql_leaves()} SELECT CAST(leaf AS INTEGER) AS leaf, count(*) AS n FROM leafed GROUP BY leaf")
def index_stats(spark, sf):
    """Rows of every leaf; :func:`ix.stats` also gives files and bytes."""
    return ix.stats(spark, stored_index(spark, sf, "k2w")).select("leaf", "n")


@query("index_drift", f"WITH {sql_corpus('k2w')}, {sql_features(16)}, least AS (SELECT hist, min(d) AS d FROM apart GROUP BY hist) SELECT round(avg(sqrt(d)) FILTER (sid % 2 = 1), 6) AS error, round(avg(sqrt(d)) FILTER ({_DRAWN}), 6) AS base FROM feat JOIN least USING (hist)")
def index_drift(spark, sf):
    """Coding error of the odd series against that of the sample."""
    rows = ix.drift(stored_index(spark, sf, "k2w"), corpus(spark, sf, "k2w").where("sid % 2 = 1"))
    return rows.select(F.round("error", 6).alias("error"), F.round("base", 6).alias("base"))


@query("index_rebuild", f"WITH {sql_corpus('k2w')} SELECT sid, CAST(idx AS INTEGER) AS idx, start, CAST(car AS INTEGER) AS car FROM ep")
def index_rebuild(spark, sf):
    """An index of the even series takes the odd ones and is built anew because their codes have drifted (here at any drift)."""
    flat = corpus(spark, sf, "k2w")
    index = ix.append(spark, ix.build(flat.where("sid % 2 = 0"), fresh_path(spark, "index"), 16, *PIECES[16]), flat.where("sid % 2 = 1"))
    return ix.rows(spark, ix.rebuilt(spark, index, flat, most=-1.0)).select("sid", "idx", "start", "car")


@query("index_local_topk", f"WITH {sql_corpus('k2w')}, {sql_features(16)}, {sql_leaves()} SELECT probe_id, sid, CAST(q_idx AS INTEGER) AS q_idx, CAST(leaf AS INTEGER) AS leaf, dkey FROM (SELECT fp.*, l.leaf AS leaf, row_number() OVER (PARTITION BY probe_id, q_idx, l.leaf ORDER BY dkey, fp.sid) AS r FROM fp JOIN leafed l ON l.sid = fp.sid AND l.frame = fp.frame) WHERE r <= 5")
def index_local_topk(spark, sf):
    return ix.lookup(spark, stored_index(spark, sf, "k2w"), st.probes_of(corpus(spark, sf, "k2w"), BATCH), "local_topk", 5).select("probe_id", "sid", "q_idx", "leaf", "dkey")


# ---- refinement ---------------------------------------------------------------------------


@query("refined_tail_40", f"WITH survivor AS ({SQL['side_pruning_tail_40']}), {sql_corpus('k2')}{sql_tests()} SELECT {RESULT} FROM test SEMI JOIN survivor USING (probe_id, sid)")
def refined_tail_40(spark, sf):
    leafed, probes, bounds = _index(spark, sf)
    some = sg.predicates(by_index(spark, sf, side="tail", keep=0.4), "min", "<", 0.1)
    return result(sg.refined(leafed, probes, some, bounds, 8))


# ---- trend variants -----------------------------------------------------------------------


@query("trend_variants")
def trend_variants(spark, sf):
    flat = corpus(spark, sf, "k2")
    rows = trendbatch.variants(sg.full_scan(flat, st.probes_of(flat, BATCH), 8, "drop"))
    return rows.select("probe_id", "sid", *(F.round(c, 6).alias(c) for c in ("z", "z_autocorr", "z_prewhitened")))


# ---- SQL functions ------------------------------------------------------------------------


@query("sql_functions", f"{_FULL} SELECT probe_id, sid, CAST(s AS BIGINT) AS s, round(z, 6) AS z, strict, round(s / (n * (n - 1) / 2.0), 6) AS tau FROM test")
def sql_functions(spark, sf):
    sqlapi.register(spark)
    rows = scan(spark, sf).selectExpr("probe_id", "sid", "CAST(d AS ARRAY<DOUBLE>) AS d", "g")
    return rows.selectExpr("probe_id", "sid", "trail_s(d) AS s", "round(trail_z(d, g), 6) AS z", "trail_strict(d) AS strict", "round(trail_tau(d), 6) AS tau")


@query("sql_table_function", f"WITH {sql_corpus('k2')}{sql_tests('drop', structure_min=0.0)} SELECT probe_id, sid, CAST(n AS INTEGER) AS n, CAST(s AS BIGINT) AS s, round(z, 6) AS z FROM test WHERE z <= {-z_critical(0.05)}")
def sql_table_function(spark, sf):
    sqlapi.register(spark)
    flat = corpus(spark, sf, "k2")
    points = sg.trail_points(st.probes_of(flat, BATCH), flat, 8).select("probe_id", "sid", "q_idx", "dkey")
    return spark.sql("SELECT probe_id, sid, n, s, round(z, 6) AS z FROM converging(TABLE({points}) PARTITION BY (probe_id, sid) ORDER BY (q_idx), 0.05)", points=points)


@query("sql_table_function_gaps", f"WITH {sql_corpus('k2')}{sql_tests(structure_min=0.0)} SELECT probe_id, sid, CAST(n AS INTEGER) AS n, CAST(s AS BIGINT) AS s, round(z, 6) AS z FROM test WHERE z <= {-z_critical(0.05)}")
def sql_table_function_gaps(spark, sf):
    """The table function with gap points in the variance."""
    sqlapi.register(spark)
    flat = corpus(spark, sf, "k2")
    before = F.lag("q_start").over(Window.partitionBy("probe_id", "sid").orderBy("q_idx"))
    points = sg.trail_points(st.probes_of(flat, BATCH), flat, 8).select("probe_id", "sid", "q_idx", "dkey", F.coalesce(F.floor((F.col("q_start") - before) / 8) - 1, F.lit(0)).cast("bigint").alias("gap"))
    return spark.sql("SELECT probe_id, sid, n, s, round(z, 6) AS z FROM converging(TABLE({points}) PARTITION BY (probe_id, sid) ORDER BY (q_idx), 0.05)", points=points)


_STEPS = (
    "'probes: one'", "'leave out probes that cannot reach |Z| = 1.1503'", "'leaves: those of the probes'' episodes, ' || CASE WHEN early THEN 'head' ELSE 'tail' END || ' 40% only'", "'feature distances of overlapping episodes, one grouping by probe and series'",
    "'at least ' || CASE WHEN strict THEN '2' ELSE '3' END || ' points'", "CASE WHEN strict THEN 'strict test' ELSE 'trend test at 0.25' END", "CASE WHEN early THEN 'max' ELSE 'min' END || '(trail) < 0.1'",
)
_LINES = " UNION ALL ".join(f"SELECT strict, {i} AS rule, {what} AS what FROM asked" for i, what in enumerate(_STEPS, 1))


@query("explain_plan", f"WITH asked AS (SELECT c_custkey % 2 = 1 AS strict, c_nationkey % 2 = 1 AS early FROM customer), line AS ({_LINES}) SELECT CAST(CASE WHEN strict AND rule > 2 THEN rule - 1 ELSE rule END AS INTEGER) AS step, what, count(*) AS n FROM line WHERE NOT (strict AND rule = 2) GROUP BY ALL")
def explain_plan(spark, sf):
    """Plans of one question for each customer, counted by step: odd customers ask for strict convergence, odd nations for an early maximum."""
    sqlapi.register(spark)
    how, measure = "if(c_custkey % 2 = 1, 'STRICT', 'STATISTICAL(0.25)')", "if(c_nationkey % 2 = 1, 'MAX', 'MIN')"
    asked = spark.read.parquet(f"{sf}/customer.parquet").selectExpr(f"concat('CONVERGE c TO ', c_custkey, ' BY ', {how}, ' IF ', {measure}, '(TRAIL) < 0.1 USING INDEX KEEP 0.4') AS question")
    return spark.sql("SELECT step, what, count(*) AS n FROM {asked} a, LATERAL explain_convergence(a.question, 8) GROUP BY step, what", asked=asked)


# ---- cost ---------------------------------------------------------------------------------


@query("cost_counts", f"WITH {sql_corpus('k2')} SELECT probe_id, count(*) AS pairs, count(DISTINCT sid) AS candidates, count(DISTINCT q_idx) AS episodes FROM tp GROUP BY probe_id")
def cost_counts(spark, sf):
    flat = corpus(spark, sf, "k2")
    points = sg.trail_points(st.probes_of(flat, BATCH), flat, 8)
    each = points.groupBy("probe_id", "sid").agg(F.count(F.lit(1)).alias("n"), F.collect_set("q_idx").alias("q"))
    return each.groupBy("probe_id").agg(F.sum("n").alias("pairs"), F.count(F.lit(1)).alias("candidates"), F.size(F.array_distinct(F.flatten(F.collect_list("q")))).cast("bigint").alias("episodes"))


@query("index_cost")
def index_cost(spark, sf):
    """Seconds of the build, of one query by the index and of one full scan; bytes of index and corpus."""
    flat = corpus(spark, sf, "k2w")
    where = fresh_path(spark, "corpus")
    flat.write.parquet(where)
    flat = spark.read.parquet(where)
    probe = st.probes_of(flat, 1)

    def seconds(work) -> float:
        began = time.time()
        work()
        return round(time.time() - began, 3)

    made: list[ix.Index] = []
    build = seconds(lambda: made.append(ix.build(flat, fresh_path(spark, "index"), 16, *PIECES[16])))
    indexed = seconds(lambda: ix.converging(spark, made[0], probe).write.format("noop").mode("overwrite").save())
    full = seconds(lambda: sg.full_scan(flat, probe, 16).write.format("noop").mode("overwrite").save())
    size = flat.select(F.col("_metadata.file_path").alias("f"), F.col("_metadata.file_size").alias("s")).distinct().agg(F.sum("s").alias("corpus_bytes"))
    mine = ix.stats(spark, made[0]).agg(F.sum("bytes").alias("index_bytes"), F.count(F.lit(1)).alias("leaves"))
    return mine.crossJoin(size).select("leaves", "index_bytes", "corpus_bytes", F.lit(build).alias("build_seconds"), F.lit(indexed).alias("indexed_seconds"), F.lit(full).alias("full_seconds"))
