"""More registered queries: generated and further corpora, parameter sweeps, index features, relational reports."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .functions import trend
from .operators import extract as ex
from .operators import codes as cd
from .operators import structure as st
from .plans import dialect
from .plans import index as ix
from .plans import strategies as sg
from .runtime import fresh_path, written
from .settings import z_critical
from .sources import walk
from .workloads import (
    _FULL, _ROUTES, _TAKEN, _UNIT, BATCH, PIECES, RESULT, WEEK, _points, batch_of, by_index, corpus, down, query, result, scan, sql_corpus, sql_features, sql_leaves, sql_ranked, sql_recall, sql_side, sql_tests, stored_index,
)

# ---- corpora ------------------------------------------------------------------------------

_K7 = f"""{sql_corpus('k2w', cumulative=False, batch=1)},
qk AS (SELECT frame, idx, least(idx - 1, 12) AS k FROM ep WHERE sid = (SELECT sid FROM probe)),
qv AS (SELECT pt.frame, pos, v AS q, k FROM pt JOIN qk USING (frame) WHERE pt.sid = (SELECT sid FROM probe)),
mv AS (SELECT pt.sid, pt.frame, pt.pos, CASE WHEN q IS NULL OR pt.sid = (SELECT sid FROM probe) THEN v
  WHEN pt.sid % 5 = 0 THEN q + sign(v - q) * ((abs(v - q) * CAST(pow(4, k) AS BIGINT)) // CAST(pow(5, k) AS BIGINT))
  WHEN pt.sid % 5 = 1 THEN q + sign(v - q) * ((abs(v - q) * CAST(pow(6, k) AS BIGINT)) // CAST(pow(5, k) AS BIGINT)) ELSE v END AS v FROM pt LEFT JOIN qv USING (frame, pos)),
pd AS (SELECT p.sid AS probe_id, t.sid AS sid, p.frame AS frame, CAST((1000 * sum((p.v - t.v) * (p.v - t.v))) // count(*) AS BIGINT) AS dkey FROM mv p JOIN mv t ON p.frame = t.frame AND p.pos = t.pos AND p.sid <> t.sid WHERE p.sid IN (SELECT sid FROM probe) GROUP BY ALL),
pp AS (SELECT d.*, q.car AS q_car, t.car AS t_car FROM pd d JOIN ep q ON q.sid = d.probe_id AND q.frame = d.frame JOIN ep t ON t.sid = d.sid AND t.frame = d.frame)"""


@query("planted_truth", f"WITH {_K7}{sql_tests('drop', source='pp')} SELECT CASE WHEN sid % 5 = 0 THEN 'converging' WHEN sid % 5 = 1 THEN 'diverging' ELSE 'untouched' END AS planted, CASE WHEN z <= {-z_critical(0.05)} THEN 'down' WHEN z >= {z_critical(0.05)} THEN 'up' ELSE 'none' END AS verdict, count(*) AS n FROM test GROUP BY ALL")
def planted_truth(spark, sf):
    flat = corpus(spark, sf, "k2w", cumulative=False)
    probe = flat.agg(F.min("sid")).first()[0]
    moved = walk.planted(flat, probe)
    rows = sg.full_scan(moved, st.probes_of(moved, ids=[probe]), 16, "drop")
    kind = F.when(F.col("sid") % 5 == 0, "converging").when(F.col("sid") % 5 == 1, "diverging").otherwise("untouched")
    return rows.groupBy(kind.alias("planted"), trend.verdict(F.col("z"), 0.05).alias("verdict")).agg(F.count(F.lit(1)).alias("n"))


_K6 = """walk AS (SELECT l_suppkey AS sid, row_number() OVER w - 1 AS k, CAST(sum(CAST(l_quantity AS BIGINT) - 25) OVER w AS BIGINT) AS v FROM lineitem WINDOW w AS (PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_quantity ROWS UNBOUNDED PRECEDING)),
pt AS (SELECT sid, k // 16 AS frame, k % 16 AS pos, v FROM walk WHERE (k // 16 + sid) % 3 <> 0),
ep AS (SELECT sid, frame, row_number() OVER (PARTITION BY sid ORDER BY frame) AS idx, count(*) OVER (PARTITION BY sid) AS car FROM (SELECT DISTINCT sid, frame FROM pt)),
probe AS (SELECT DISTINCT sid FROM ep ORDER BY sid LIMIT 33),
dist AS (SELECT p.sid AS probe_id, t.sid AS sid, p.frame AS frame, CAST((1000 * sum((p.v - t.v) * (p.v - t.v))) // count(*) AS BIGINT) AS dkey FROM pt p JOIN pt t ON p.frame = t.frame AND p.pos = t.pos AND p.sid <> t.sid WHERE p.sid IN (SELECT sid FROM probe) GROUP BY ALL),
tp AS (SELECT d.*, q.idx AS q_idx, q.car AS q_car, t.car AS t_car FROM dist d JOIN ep q ON q.sid = d.probe_id AND q.frame = d.frame JOIN ep t ON t.sid = d.sid AND t.frame = d.frame)"""


@query("random_walk_diverging", f"WITH {_K6}{sql_tests('drop')} SELECT {RESULT} FROM test WHERE z >= {z_critical(0.05)}")
def random_walk_diverging(spark, sf):
    line = Window.partitionBy("sid").orderBy("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_quantity")
    rows = spark.read.parquet(f"{sf}/lineitem.parquet").withColumn("sid", F.col("l_suppkey"))
    rows = rows.select("sid", (F.row_number().over(line) - 1).cast("bigint").alias("slot"), F.sum(F.col("l_quantity").cast("bigint") - 25).over(line.rowsBetween(Window.unboundedPreceding, 0)).alias("v"))
    flat = ex.episodes_by_frames(rows.where("(slot div 16 + sid) % 3 <> 0"), 16, 1)
    out = sg.full_scan(flat, st.probes_of(flat, BATCH), 16, "drop")
    return result(out.where(trend.verdict(F.col("z"), 0.05) == "up"))


@query("embedding_series", "WITH e AS (SELECT label, vec_id // 10 AS idx, arg_min(embedding, vec_id) AS x FROM embeddings GROUP BY ALL) SELECT CAST(label AS BIGINT) AS sid, 64 * idx AS start, CAST(list_sum(list_transform(x, lambda y: CAST(round(CAST(y AS DOUBLE) * 1000000) AS BIGINT))) AS BIGINT) AS total FROM e")
def embedding_series(spark, sf):
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").groupBy(F.col("label").cast("bigint").alias("sid"), F.expr("vec_id div 10").alias("idx")).agg(F.min_by("embedding", "vec_id").alias("x"))
    return rows.select("sid", (64 * F.col("idx")).alias("start"), F.aggregate("x", F.lit(0).cast("bigint"), lambda s, y: s + F.round(y.cast("double") * 1000000).cast("bigint")).alias("total"))


@query("conversation_series", "WITH x AS (SELECT conv_id AS sid, turn AS slot, 100 * length(text) AS v FROM conversations WHERE role = 'assistant') SELECT sid, 2 * (slot // 2) AS start, CAST(sum(v) AS BIGINT) AS total, count(*) AS n_read FROM x GROUP BY ALL")
def conversation_series(spark, sf):
    rows = ex.mask(spark.read.parquet(f"{sf}/conversations.parquet"), F.col("role") != "assistant").select(F.col("conv_id").alias("sid"), F.col("turn").alias("slot"), (100 * F.length("text")).cast("bigint").alias("v"))
    flat = ex.episodes_by_frames(rows, 2, 1)
    return flat.select("sid", "start", F.aggregate("vals", F.lit(0).cast("bigint"), lambda s, x: s + F.coalesce(x, F.lit(0))).alias("total"), F.size(F.filter("vals", lambda x: x.isNotNull())).cast("bigint").alias("n_read"))


# ---- sweeps -------------------------------------------------------------------------------

_ALPHAS = (0.05, 0.1, 0.25)


@query("alpha_sweep", f"{_FULL} " + " UNION ALL ".join(f"SELECT {int(a * 100)} AS alpha, count(*) AS found, count(*) FILTER (z <= {-z_critical(0.05)}) AS exact FROM test WHERE z <= {-z_critical(a)}" for a in _ALPHAS))
def alpha_sweep(spark, sf):
    rows = scan(spark, sf).select("z", F.explode(F.array(*(F.struct(F.lit(int(a * 100)).alias("alpha"), F.lit(-z_critical(a)).alias("c")) for a in _ALPHAS))).alias("x"))
    return rows.where("z <= x.c").groupBy(F.col("x.alpha").alias("alpha")).agg(F.count(F.lit(1)).alias("found"), F.count(F.when(F.col("z") <= -z_critical(0.05), 1)).alias("exact"))


for _m, _occ in ((16, 14), (16, 12), (16, 11), (10, 8)):
    query(f"cardinality_{_m}_{_occ}", f"WITH {sql_corpus('k2', _m, _occ)}{sql_tests()} SELECT {RESULT} FROM test")(lambda spark, sf, m=_m, occ=_occ: result(scan(spark, sf, "k2", m=m, occupied=occ)))


_SKIPS = (0.0, 0.1, 0.2, 0.3, 0.5)
_SKIP_SETS = " UNION ALL ".join(f"SELECT {k} AS skip, probe_id, sid FROM (WITH {sql_ranked('fp', 'cut', k)}{sql_tests('as_ties', _TAKEN, 'cut')} SELECT probe_id, sid FROM test WHERE z <= {-z_critical(0.25)})" for k in _SKIPS)
_RECALLS = """by_probe AS (SELECT skip, t.probe_id AS probe_id, count(f.sid) / count(*) AS recall FROM truth t CROSS JOIN (SELECT DISTINCT skip FROM sets) k LEFT JOIN sets f USING (skip, probe_id, sid) GROUP BY ALL)"""


@query("skip_sweep", f"WITH {sql_corpus('k2')}, {_ROUTES}, {sql_features()}{sql_tests(tag='x')}, truth AS (SELECT probe_id, sid FROM testx WHERE z <= {-z_critical(0.05)}), sets AS ({_SKIP_SETS}), {_RECALLS} SELECT skip, round(avg(recall), 6) AS recall, (SELECT count(*) FROM sets s WHERE s.skip = b.skip) AS found FROM by_probe b GROUP BY skip")
def skip_sweep(spark, sf):
    """Recall of the ranked batch for several shares of skipped leaves."""
    exact = written(down(scan(spark, sf), 0.05).select("probe_id", "sid"), "truth")
    sets = None
    for skip in _SKIPS:
        one = down(by_index(spark, sf, skip=skip), 0.25).select(F.lit(skip).alias("skip"), "probe_id", "sid")
        sets = one if sets is None else sets.unionByName(one)
    sets = written(sets, "skipped")
    hits = exact.join(sets.withColumn("f", F.lit(1)), ["probe_id", "sid"], "left").groupBy("probe_id", "skip").agg(F.count("f").alias("hit"))
    truth = exact.groupBy("probe_id").agg(F.count(F.lit(1)).alias("n"))
    every = truth.withColumn("skip", F.explode(F.array(*map(F.lit, _SKIPS)))).join(hits, ["probe_id", "skip"], "left")
    recall = every.groupBy("skip").agg(F.round(F.avg(F.coalesce("hit", F.lit(0)) / F.col("n")), 6).alias("recall"))
    return recall.join(sets.groupBy("skip").agg(F.count(F.lit(1)).alias("found")), "skip").select("skip", "recall", "found")


# ---- index features -----------------------------------------------------------------------

_FEATURES = f"WITH {sql_corpus('k2w')}, {sql_features(16)}"


@query("sax_histogram", f"{_FEATURES} SELECT feat.sid, CAST(idx AS INTEGER) AS idx, CAST(piece AS INTEGER) AS piece, hist, level, spread FROM feat JOIN ep USING (sid, frame)")
def sax_histogram(spark, sf):
    return cd.histograms(corpus(spark, sf, "k2w"), *PIECES[16], keep=("sid", "idx"))


@query("codebook", f"{_FEATURES} SELECT CAST(code AS INTEGER) AS code, hist FROM book")
def codebook(spark, sf):
    """The most frequent histograms of the sampled series."""
    return spark.createDataFrame(list(enumerate(stored_index(spark, sf, "k2w").book)), "code int, hist array<bigint>")


@query("index_codes", f"{_FEATURES}, {sql_leaves()} SELECT coded.sid, CAST(idx AS INTEGER) AS idx, CAST(leaf AS INTEGER) AS leaf, CAST(piece AS INTEGER) AS piece, CAST(code AS INTEGER) AS code, level, spread FROM coded JOIN leafed USING (sid, frame)")
def index_codes(spark, sf):
    """What the index stores of every episode."""
    index = stored_index(spark, sf, "k2w")
    cells = F.array(*(F.struct(F.lit(p).alias("piece"), F.col(f"code_{p}").alias("code"), F.col(f"level_{p}").alias("level"), F.col(f"spread_{p}").alias("spread")) for p in range(index.sv)))
    return ix.rows(spark, index).select("sid", "idx", "leaf", F.inline(cells))


@query("feature_trail", f"{_FEATURES} SELECT probe_id, sid, CAST(q_idx AS INTEGER) AS q_idx, dkey FROM fp")
def feature_trail(spark, sf):
    return ix.lookup(spark, stored_index(spark, sf, "k2w"), st.probes_of(corpus(spark, sf, "k2w"), BATCH)).select("probe_id", "sid", "q_idx", "dkey")


@query("feature_recall", f"{_FEATURES}{sql_tests('drop', source='fp', tag='f')}{sql_tests('drop', tag='x')}, {sql_recall('testx', 'testf')}")
def feature_recall(spark, sf):
    """Approximate answers by the index against the exact ones, per probe."""
    return sg.recall(down(scan(spark, sf, "k2w", "drop"), 0.05), down(by_index(spark, sf, name="k2w", gap_variance="drop"), 0.25))


@query("dialect_query", f"WITH {sql_corpus('k2')}{sql_tests(structure_min=0.6)}, val AS (SELECT probe_id, sid, min(sqrt(dkey / 1000.0)) AS x FROM tp GROUP BY ALL) SELECT {RESULT}, CAST(row_number() OVER (PARTITION BY probe_id ORDER BY round(z, 6), sid) AS INTEGER) AS rank FROM test JOIN val USING (probe_id, sid) WHERE z <= {-z_critical(0.05)} AND round((x / 100) / (1 + x / 100), 9) < 0.1 QUALIFY row_number() OVER (PARTITION BY probe_id ORDER BY round(z, 6), sid) <= 3")
def dialect_query(spark, sf):
    text = "CONVERGE suppliers TO EACH OF lowest BY STATISTICAL(0.05) IF STRUCTURE >= 0.6 IF MIN(TRAIL) < 0.1 TOP 3"
    rows = dialect.answer(text, {"suppliers": corpus(spark, sf, "k2")}, 8, BATCH)
    return rows.select("probe_id", "sid", "n", "g", "s", F.round("z", 6).alias("z"), "rank")


def _answer(spark, sf, text, corpus_name="k2", m=8):
    flat = corpus(spark, sf, corpus_name)
    return dialect.answer(text, {"suppliers": flat}, m, BATCH, {"suppliers": stored_index(spark, sf, corpus_name)})


def _sql_value(fn: str, source: str = "tp", where: str = "true", tag: str = "") -> str:
    return f"val{tag} AS (SELECT probe_id, sid, {fn}(sqrt(dkey / 1000.0)) AS x FROM (SELECT *, row_number() OVER (PARTITION BY probe_id, sid ORDER BY frame) AS r FROM {source}) WHERE {where} GROUP BY ALL)"


#: Query -> (text, corpus, frame length, DuckDB SQL).
TEXTS = {
    "dialect_strict": ("CONVERGE suppliers TO EACH OF lowest BY STRICT", "k2w", 16, f"WITH {sql_corpus('k2w')}{sql_tests(structure_min=0.0, min_points=2)} SELECT {RESULT} FROM test WHERE strict"),
    "dialect_within": ("CONVERGE suppliers TO EACH OF lowest BY STATISTICAL(0.25) WITHIN 1400..1550", "k2", 8, f"WITH {sql_corpus('k2')}, cut AS (SELECT * FROM tp WHERE q_start BETWEEN 1400 AND 1550){sql_tests(source='cut', structure_min=0.0)} SELECT {RESULT} FROM test WHERE {{D25}}"),
    "dialect_median": ("CONVERGE suppliers TO EACH OF lowest BY STATISTICAL IF MEDIAN(TRAIL) < 0.4 IF STRUCTURE > 0.8", "k2", 8, f"WITH {sql_corpus('k2')}{sql_tests(structure_min=0.8)}, {_sql_value('median')} SELECT {RESULT} FROM test JOIN val USING (probe_id, sid) WHERE {{D5}} AND structure > 0.8 AND {_UNIT} < 0.4"),
    "dialect_max_range": ("CONVERGE suppliers TO EACH OF lowest BY STATISTICAL IF MAX(TRAIL[1..5]) >= 0.9", "k2", 8, f"WITH {sql_corpus('k2')}{sql_tests(structure_min=0.0)}, {_sql_value('max', where='r BETWEEN 1 AND 5')} SELECT {RESULT} FROM test JOIN val USING (probe_id, sid) WHERE {{D5}} AND {_UNIT} >= 0.9"),
    "dialect_structure_below": ("CONVERGE suppliers TO EACH OF lowest BY STATISTICAL(0.25) IF STRUCTURE <= 0.85", "k2", 8, f"WITH {sql_corpus('k2')}{sql_tests(structure_min=0.0)} SELECT {RESULT} FROM test WHERE {{D25}} AND structure <= 0.85"),
    "dialect_single": ("CONVERGE suppliers TO 7 BY STATISTICAL", "k2", 8, f"WITH {sql_corpus('k2')}{sql_tests(structure_min=0.0)} SELECT {RESULT} FROM test WHERE {{D5}} AND probe_id = 7"),
    "dialect_index": ("CONVERGE suppliers TO EACH OF lowest BY STATISTICAL(0.25) IF STRUCTURE >= 0.5 USING INDEX", "k2", 8, f"WITH {sql_corpus('k2')}, {sql_features()}{sql_tests(source='fp')} SELECT {RESULT} FROM test WHERE {{D25}}"),
    "dialect_index_keep": ("CONVERGE suppliers TO EACH OF lowest BY STATISTICAL(0.25) IF STRUCTURE >= 0.5 IF MIN(TRAIL) < 0.1 USING INDEX KEEP 0.4", "k2", 8, f"WITH {sql_corpus('k2')}, {sql_features()}, {sql_side('fp', 'cut', 'tail', 0.4)}{sql_tests('as_ties', _TAKEN, 'cut')}, {_sql_value('min', 'cut')} SELECT {RESULT} FROM test JOIN val USING (probe_id, sid) WHERE {{D25}} AND {_UNIT} < 0.1"),
    "dialect_index_skip": ("CONVERGE suppliers TO EACH OF lowest BY STATISTICAL(0.25) IF STRUCTURE >= 0.5 USING INDEX SKIP 0.2", "k2", 8, f"WITH {sql_corpus('k2')}, {_ROUTES}, {sql_features()}, {sql_ranked('fp', 'cut')}{sql_tests('as_ties', _TAKEN, 'cut')} SELECT {RESULT} FROM test WHERE {{D25}}"),
    "dialect_index_refine": ("CONVERGE suppliers TO EACH OF lowest BY STATISTICAL(0.25) IF STRUCTURE >= 0.5 IF MAX(TRAIL) > 0.9 USING INDEX KEEP 0.4 REFINE", "k2", 8, f"WITH {sql_corpus('k2')}, {sql_features()}, {sql_side('fp', 'cut', 'head', 0.4)}{sql_tests('as_ties', _TAKEN, 'cut', tag='f')}, {_sql_value('max', 'cut', tag='f')}{sql_tests()}, {_sql_value('max')} SELECT {RESULT} FROM test JOIN val USING (probe_id, sid) SEMI JOIN (SELECT probe_id, sid FROM testf JOIN valf USING (probe_id, sid) WHERE {{D25}} AND {_UNIT} > 0.9) f USING (probe_id, sid) WHERE {{D25}} AND {_UNIT} > 0.9"),
}
for _name, (_text, _corpus, _m, _sql) in TEXTS.items():
    query(_name, _sql.replace("{D5}", f"z <= {-z_critical(0.05)}").replace("{D25}", f"z <= {-z_critical(0.25)}"))(lambda spark, sf, text=_text, c=_corpus, m=_m: result(_answer(spark, sf, text, c, m)))


# ---- supporting metrics and ranking --------------------------------------------------------


@query("trend_metrics", f"""WITH {sql_corpus('k2w')}{sql_tests('drop')}, same AS (SELECT probe_id, sid, sum(t * (t - 1) // 2) AS same FROM (SELECT probe_id, sid, dkey, count(*) AS t FROM tp GROUP BY ALL) GROUP BY ALL),
sl AS (SELECT a.probe_id, a.sid, median((sqrt(b.dkey / 1000.0) - sqrt(a.dkey / 1000.0)) / (b.q_start - a.q_start)) AS slope FROM tp a JOIN tp b ON a.probe_id = b.probe_id AND a.sid = b.sid AND a.frame < b.frame GROUP BY ALL),
ic AS (SELECT probe_id, sid, median(sqrt(dkey / 1000.0)) - max(slope) * median(q_start) AS icept FROM tp JOIN sl USING (probe_id, sid) GROUP BY ALL),
x AS (SELECT *, abs(z) / sqrt(2.0) AS ax, 1 / (1 + 0.3275911 * abs(z) / sqrt(2.0)) AS k FROM test)
SELECT probe_id, sid, round(((((1.061405429 * k - 1.453152027) * k + 1.421413741) * k - 0.284496736) * k + 0.254829592) * k * exp(-ax * ax), 6) AS p, round(s / (n * (n - 1) / 2.0), 6) AS tau, round(s / sqrt((n * (n - 1) / 2.0 - same) * (n * (n - 1) / 2.0)), 6) AS tau_b, round(slope, 5) AS slope, round(icept, 4) AS icept, n < 5 AS short
FROM x JOIN same USING (probe_id, sid) JOIN sl USING (probe_id, sid) JOIN ic USING (probe_id, sid)""")
def trend_metrics(spark, sf):
    """p, tau with and without ties, median slope and intercept, and the flag of short trails."""
    rows = scan(spark, sf, "k2w", "drop").withColumn("dist", F.transform("d", lambda x: F.sqrt(x / F.lit(1000.0)))).withColumn("slope", trend.theil_sen(F.col("dist"), F.col("t")))
    n = F.col("n").cast("bigint")
    return rows.select(
        "probe_id", "sid", F.round(trend.p_value(F.col("z")), 6).alias("p"), F.round(trend.tau(F.col("s"), n), 6).alias("tau"), F.round(trend.tau_b(F.col("s"), n, trend.tied_pairs(F.col("d"))), 6).alias("tau_b"),
        F.round("slope", 5).alias("slope"), F.round(trend.intercept(F.col("dist"), F.col("t"), F.col("slope")), 4).alias("icept"), (F.col("n") < 5).alias("short"),
    )


@query("topk_last_distance", f"WITH {sql_corpus('k2')}{sql_tests()}, ends AS (SELECT probe_id, sid, arg_max(dkey, frame) AS d_last FROM tp GROUP BY ALL) SELECT probe_id, sid, d_last, CAST(r AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY probe_id ORDER BY d_last, sid) AS r FROM test JOIN ends USING (probe_id, sid)) WHERE r <= 5")
def topk_last_distance(spark, sf):
    return sg.topk(scan(spark, sf), 5, "d_last").select("probe_id", "sid", F.element_at("d", -1).alias("d_last"), "rank")


@query("topk_slope", f"WITH {sql_corpus('k2w')}{sql_tests()}, sl AS (SELECT a.probe_id, a.sid, round(median((sqrt(b.dkey / 1000.0) - sqrt(a.dkey / 1000.0)) / (b.q_start - a.q_start)), 6) AS slope FROM tp a JOIN tp b ON a.probe_id = b.probe_id AND a.sid = b.sid AND a.frame < b.frame GROUP BY ALL) SELECT probe_id, sid, CAST(r AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY probe_id ORDER BY slope, sid) AS r FROM test JOIN sl USING (probe_id, sid)) WHERE r <= 5")
def topk_slope(spark, sf):
    return sg.topk(scan(spark, sf, "k2w"), 5, "slope").select("probe_id", "sid", "rank")


@query("topk_overall", f"{_FULL} SELECT probe_id, sid, round(z, 6) AS z FROM test ORDER BY round(z, 6), probe_id, sid LIMIT 20")
def topk_overall(spark, sf):
    """The twenty strongest pairs of all."""
    return scan(spark, sf).select("probe_id", "sid", F.round("z", 6).alias("z")).orderBy("z", "probe_id", "sid").limit(20)


@query("power_bound", f"{_FULL} SELECT {RESULT} FROM test WHERE sqrt(((n + g) * (n + g - 1) * (2 * (n + g) + 5) - g * (g - 1) * (2 * g + 5)) / 18.0) > 0 AND (n * (n - 1) / 2 - 1) / sqrt(((n + g) * (n + g - 1) * (2 * (n + g) + 5) - g * (g - 1) * (2 * g + 5)) / 18.0) >= {z_critical(0.05)} - 0.000000001")
def power_bound(spark, sf):
    """Trails that the bound on |Z| lets through to the test."""
    flat = corpus(spark, sf, "k2")
    rows = sg.filtered(sg.trails(sg.trail_points(st.probes_of(flat, BATCH), flat, 8), 8))
    return result(sg.tested(sg.able(rows, 0.05)))


# ---- weighted distances, alignment, further corpora -----------------------------------------


def _sql_weighted(kind: str, w: tuple[float, float, float], normalised: bool) -> str:
    each = "abs(diff)" if kind == "manhattan" else "diff * diff"
    total = "sum(w * e)" if not normalised else "CASE WHEN sum(w) > 0 THEN sum(w * e) / sum(w) END"
    return f"""WITH {sql_corpus('k2')}, grid AS (SELECT sid, frame, k AS pos FROM ep, range(8) x(k)), known AS (SELECT g.*, v FROM grid g LEFT JOIN pt USING (sid, frame, pos)),
near AS (SELECT *, max(CASE WHEN v IS NOT NULL THEN pos END) OVER (PARTITION BY sid, frame ORDER BY pos ROWS UNBOUNDED PRECEDING) AS a, min(CASE WHEN v IS NOT NULL THEN pos END) OVER (PARTITION BY sid, frame ORDER BY pos ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS b FROM known),
filled AS (SELECT n.sid, n.frame, n.pos, n.v, CASE WHEN n.v IS NOT NULL THEN CAST(n.v AS DOUBLE) WHEN a IS NULL THEN CAST(y.v AS DOUBLE) WHEN b IS NULL THEN CAST(x.v AS DOUBLE) ELSE x.v + CAST(y.v - x.v AS DOUBLE) * (n.pos - a) / (b - a) END AS f FROM near n LEFT JOIN pt x ON x.sid = n.sid AND x.frame = n.frame AND x.pos = a LEFT JOIN pt y ON y.sid = n.sid AND y.frame = n.frame AND y.pos = b),
slots AS (SELECT p.sid AS probe_id, t.sid AS sid, p.frame AS frame, CASE WHEN p.v IS NULL THEN CASE WHEN t.v IS NOT NULL THEN {w[2]} ELSE 0 END WHEN t.v IS NULL THEN {w[1]} ELSE {w[0]} END AS w, coalesce(p.v - t.f, 1.0) AS diff FROM filled p JOIN filled t ON p.frame = t.frame AND p.pos = t.pos AND p.sid <> t.sid WHERE p.sid IN (SELECT sid FROM probe)),
d AS (SELECT probe_id, sid, frame, {total} AS x FROM (SELECT *, {each} AS e FROM slots) GROUP BY ALL)
SELECT probe_id, d.sid AS sid, CAST(ep.idx AS INTEGER) AS q_idx, round({'x' if kind == 'manhattan' else 'sqrt(x)'}, 3) AS distance FROM d JOIN ep ON ep.sid = probe_id AND ep.frame = d.frame"""


WEIGHTED = {"weighted_euclid": ("euclid", (1.0, 0.5, 0.25), False), "weighted_rms": ("euclid", (1.0, 1.0, 0.0), True), "weighted_manhattan": ("manhattan", (1.0, 0.5, 2.0), False)}
for _name, _how in WEIGHTED.items():
    query(_name, _sql_weighted(*_how))(lambda spark, sf, how=_how: weighted(spark, sf, *how))


def weighted(spark, sf, kind, w, normalised):
    """Distance of every matched episode: gaps of the target imputed in the probe's span, gaps of the probe masked at a charge."""
    flat = corpus(spark, sf, "k2")
    pairs = st.overlap_pairs(st.probes_of(flat, BATCH), flat, 0.5, 8)
    return pairs.select("probe_id", "sid", "q_idx", F.round(st.episode_distance(F.col("q_vals"), F.col("vals"), kind, *w, normalised), 3).alias("distance"))


def sql_from(pt: str, batch: int = BATCH) -> str:
    """DuckDB: episodes, probes and trail points of readings ``pt`` (sid, frame, pos, v)."""
    return f"""pt AS ({pt}), ep AS (SELECT sid, frame, frame AS start, row_number() OVER (PARTITION BY sid ORDER BY frame) AS idx, count(*) OVER (PARTITION BY sid) AS car FROM (SELECT DISTINCT sid, frame FROM pt)), probe AS (SELECT DISTINCT sid FROM ep ORDER BY sid LIMIT {batch}),
dist AS (SELECT p.sid AS probe_id, t.sid AS sid, p.frame AS frame, CAST((1000 * sum((p.v - t.v) * (p.v - t.v))) // count(*) AS BIGINT) AS dkey FROM pt p JOIN pt t ON p.frame = t.frame AND p.pos = t.pos AND p.sid <> t.sid WHERE p.sid IN (SELECT sid FROM probe) GROUP BY ALL),
tp AS (SELECT d.*, q.idx AS q_idx, q.car AS q_car, t.car AS t_car, q.start AS q_start FROM dist d JOIN ep q ON q.sid = d.probe_id AND q.frame = d.frame JOIN ep t ON t.sid = d.sid AND t.frame = d.frame)"""


@query("left_aligned_orders", f"WITH {sql_corpus('k4').replace('pt AS (', 'pt0 AS (')}".split(",\nep0 AS")[0] + ", first AS (SELECT sid, min(frame) AS f0 FROM pt0 GROUP BY sid), " + sql_from("SELECT pt0.sid AS sid, frame - f0 AS frame, pos, v FROM pt0 JOIN first USING (sid)") + f"{sql_tests('drop', min_points=2)} SELECT {RESULT}, strict FROM test WHERE strict OR z <= {-z_critical(0.25)}")
def left_aligned_orders(spark, sf):
    """Customers compared from their own first episode on."""
    flat = ex.left_aligned(corpus(spark, sf, "k4"))
    rows = sg.full_scan(flat, st.probes_of(flat, BATCH), 4, "drop", min_points=2).where(F.col("strict") | (trend.verdict(F.col("z"), 0.25) == "down"))
    return rows.select("probe_id", "sid", "n", "g", "s", F.round("z", 6).alias("z"), "strict")


@query("trails_embeddings", "WITH " + sql_from("SELECT CAST(label AS BIGINT) AS sid, frame, unnest(range(64)) AS pos, unnest(list_transform(x, lambda y: CAST(round(CAST(y AS DOUBLE) * 1000) AS BIGINT))) AS v FROM (SELECT label, vec_id // 10 AS frame, arg_min(embedding, vec_id) AS x FROM embeddings GROUP BY ALL)") + f"{sql_tests('drop', min_points=2)} SELECT {RESULT} FROM test")
def trails_embeddings(spark, sf):
    """Vectors as episodes of 64 values, one series a label."""
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").groupBy(F.col("label").cast("bigint").alias("sid"), F.expr("vec_id div 10").alias("frame")).agg(F.min_by("embedding", "vec_id").alias("x"))
    flat = ex.numbered(rows.select("sid", (64 * F.col("frame")).alias("start"), F.lit(64).alias("len", metadata={"uniform": 64}), F.transform("x", lambda y: F.round(y.cast("double") * 1000).cast("bigint")).alias("vals")))
    return result(sg.full_scan(flat, st.probes_of(flat, BATCH), 64, "drop", min_points=2))


@query("trails_conversations", "WITH " + sql_from("SELECT conv_id AS sid, turn // 2 AS frame, turn % 2 AS pos, 100 * length(text) AS v FROM conversations WHERE role = 'assistant'") + f"{sql_tests('drop', min_points=2)} SELECT {RESULT}, strict, n < 5 AS short FROM test WHERE strict")
def trails_conversations(spark, sf):
    """Answer lengths by turn; trails too short for the trend test, hence strict only."""
    rows = ex.mask(spark.read.parquet(f"{sf}/conversations.parquet"), F.col("role") != "assistant").select(F.col("conv_id").alias("sid"), F.col("turn").alias("slot"), (100 * F.length("text")).cast("bigint").alias("v"))
    flat = ex.episodes_by_frames(rows, 2, 1)
    out = sg.full_scan(flat, st.probes_of(flat, BATCH), 2, "drop", min_points=2).where("strict")
    return out.select("probe_id", "sid", "n", "g", "s", F.round("z", 6).alias("z"), "strict", (F.col("n") < 5).alias("short"))


# ---- relational reports -------------------------------------------------------------------

_D5, _D25 = f"z <= {-z_critical(0.05)}", f"z <= {-z_critical(0.25)}"


@query("rel_semi_hits", f"{_FULL}, e AS (SELECT * FROM test WHERE {_D5}) SELECT probe_id, sid FROM e SEMI JOIN (SELECT probe_id, sid FROM test WHERE strict OR s < -300) f USING (probe_id, sid)")
def rel_semi_hits(spark, sf):
    rows = scan(spark, sf)
    return down(rows, 0.05).select("probe_id", "sid").join(rows.where("strict or s < -300"), ["probe_id", "sid"], "left_semi")


@query("rel_anti_misses", f"{_FULL} SELECT probe_id, sid FROM test a WHERE {_D25} AND NOT EXISTS (SELECT 1 FROM test b WHERE b.probe_id = a.probe_id AND b.sid = a.sid AND b.{_D5})")
def rel_anti_misses(spark, sf):
    rows = scan(spark, sf)
    return down(rows, 0.25).select("probe_id", "sid").join(down(rows, 0.05), ["probe_id", "sid"], "left_anti")


@query("rel_cube_report", f"{_FULL} SELECT probe_id, CASE WHEN {_D5} THEN 'down' ELSE 'other' END AS verdict, count(*) AS n FROM test GROUP BY CUBE (probe_id, verdict)")
def rel_cube_report(spark, sf):
    rows = scan(spark, sf).withColumn("verdict", F.when(F.expr(_D5), "down").otherwise("other"))
    return rows.cube("probe_id", "verdict").agg(F.count(F.lit(1)).alias("n"))


_WIDE = 64


@query("rel_pivot_trail", f"WITH {sql_corpus('k2')} SELECT probe_id, sid, {', '.join(f'max(dkey) FILTER (q_idx = {k}) AS e{k}' for k in range(1, _WIDE + 1))} FROM tp GROUP BY probe_id, sid")
def rel_pivot_trail(spark, sf):
    """Every trail as one wide row, a column for each probe episode."""
    rows = _points(spark, sf)
    names = [f"e{k}" for k in range(1, _WIDE + 1)]
    return rows.groupBy("probe_id", "sid").pivot("q_idx", list(range(1, _WIDE + 1))).agg(F.max("dkey")).toDF("probe_id", "sid", *names)


@query("rel_unpivot_trail", f"WITH {sql_corpus('k2')} SELECT probe_id, sid, 'e' || CAST(q_idx AS VARCHAR) AS entry, dkey FROM tp WHERE q_idx <= {_WIDE}")
def rel_unpivot_trail(spark, sf):
    """Wide trails back to one row an entry."""
    return rel_pivot_trail(spark, sf).unpivot(["probe_id", "sid"], None, "entry", "dkey").where("dkey is not null")


@query("rel_intersect_strategies", f"{_FULL} SELECT probe_id, sid FROM test WHERE {_D25} INTERSECT SELECT probe_id, sid FROM test WHERE s < -200")
def rel_intersect_strategies(spark, sf):
    rows = scan(spark, sf)
    return down(rows, 0.25).select("probe_id", "sid").intersect(rows.where("s < -200").select("probe_id", "sid"))


@query("rel_except_strategies", f"{_FULL} SELECT probe_id, sid FROM test WHERE {_D25} EXCEPT SELECT probe_id, sid FROM test WHERE s < -200")
def rel_except_strategies(spark, sf):
    rows = scan(spark, sf)
    return down(rows, 0.25).select("probe_id", "sid").exceptAll(rows.where("s < -200").select("probe_id", "sid"))


@query("rel_sliding_mean", f"SELECT l_suppkey AS sid, CAST(epoch_us(l_shipdate) // {WEEK * 1_000_000} AS BIGINT) AS slot, CAST(sum(sum(CAST(l_quantity AS BIGINT))) OVER (PARTITION BY l_suppkey ORDER BY CAST(epoch_us(l_shipdate) // {WEEK * 1_000_000} AS BIGINT) RANGE BETWEEN 3 PRECEDING AND CURRENT ROW) AS BIGINT) AS last4 FROM lineitem GROUP BY l_suppkey, CAST(epoch_us(l_shipdate) // {WEEK * 1_000_000} AS BIGINT)")
def rel_sliding_mean(spark, sf):
    cells = ex.grid(spark.read.parquet(f"{sf}/lineitem.parquet"), "l_suppkey", "l_shipdate", F.col("l_quantity").cast("bigint"), WEEK)
    return cells.select("sid", "slot", F.sum("v").over(Window.partitionBy("sid").orderBy("slot").rangeBetween(-3, 0)).alias("last4"))


@query("rel_distinct_counts", "SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT CAST(ts AS DATE)) AS days FROM events GROUP BY event_type")
def rel_distinct_counts(spark, sf):
    return spark.read.parquet(f"{sf}/events.parquet").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct(F.to_date("ts")).alias("days"))


@query("rel_grouping_sets", f"{_FULL}, v AS (SELECT probe_id, CASE WHEN {_D5} THEN 'down' ELSE 'other' END AS verdict, strict FROM test) SELECT probe_id, verdict, strict, count(*) AS n FROM v GROUP BY GROUPING SETS ((probe_id, verdict), (verdict, strict), ())")
def rel_grouping_sets(spark, sf):
    rows = scan(spark, sf).select("probe_id", F.when(F.expr(_D5), "down").otherwise("other").alias("verdict"), "strict")
    return rows.groupingSets([["probe_id", "verdict"], ["verdict", "strict"], []], "probe_id", "verdict", "strict").agg(F.count(F.lit(1)).alias("n"))


@query("rel_ntile", f"{_FULL} SELECT probe_id, sid, CAST(ntile(4) OVER w AS INTEGER) AS quarter, CAST(dense_rank() OVER w2 AS INTEGER) AS place, nth_value(sid, 2) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM test WINDOW w AS (PARTITION BY probe_id ORDER BY s, sid), w2 AS (PARTITION BY probe_id ORDER BY s)")
def rel_ntile(spark, sf):
    by = Window.partitionBy("probe_id").orderBy("s", "sid")
    whole = by.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return scan(spark, sf).select("probe_id", "sid", F.ntile(4).over(by).alias("quarter"), F.dense_rank().over(Window.partitionBy("probe_id").orderBy("s")).alias("place"), F.nth_value("sid", 2).over(whole).alias("second"))


@query("rel_lateral_topk", f"{_FULL} SELECT p.sid AS probe_id, x.sid AS sid, x.z AS z FROM probe p, LATERAL (SELECT sid, round(z, 6) AS z FROM test WHERE probe_id = p.sid ORDER BY round(z, 6), sid LIMIT 3) x")
def rel_lateral_topk(spark, sf):
    """The three strongest series of each probe by a correlated subquery."""
    rows = written(scan(spark, sf).select(F.col("probe_id").alias("q"), "sid", F.round("z", 6).alias("z")), "lateral")
    probes = spark.createDataFrame(sorted({(r["probe_id"],) for r in batch_of(spark, sf)}), "probe_id bigint")
    best = rows.where(F.col("q") == F.col("probe_id").outer()).orderBy("z", "sid").limit(3)
    return probes.lateralJoin(best).select("probe_id", "sid", "z")


@query("rel_approximate_counts", "SELECT event_type, true AS users_close, true AS median_close FROM events GROUP BY event_type")
def rel_approximate_counts(spark, sf):
    """Whether the approximate distinct count and median lie within five percent of the exact ones."""
    rows = spark.read.parquet(f"{sf}/events.parquet").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("a"), F.count_distinct("user_id").alias("e"), F.percentile_approx("value", 0.5, 10000).alias("m"), F.median("value").alias("x"))
    near = lambda a, b: F.abs(F.col(a) - F.col(b)) <= 0.05 * F.abs(F.col(b)) + 0.5
    return rows.select("event_type", near("a", "e").alias("users_close"), near("m", "x").alias("median_close"))


@query("rel_union_batches", f"{_FULL} SELECT probe_id, sid FROM test WHERE {_D5} AND probe_id % 2 = 0 UNION ALL SELECT probe_id, sid FROM test WHERE {_D25} AND probe_id % 2 = 1")
def rel_union_batches(spark, sf):
    """Two batches with levels of their own in one answer."""
    rows = scan(spark, sf)
    return down(rows, 0.05).where("probe_id % 2 = 0").select("probe_id", "sid").unionByName(down(rows, 0.25).where("probe_id % 2 = 1").select("probe_id", "sid"))


@query("rel_session_events", "WITH x AS (SELECT user_id, event_type, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS fresh FROM events), y AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM x) SELECT user_id, CAST(epoch_us(min(ts)) AS BIGINT) AS opened, count(*) AS n, count(DISTINCT event_type) AS kinds FROM y GROUP BY user_id, k")
def rel_session_events(spark, sf):
    rows = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    return rows.groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"), F.size(F.collect_set("event_type")).cast("bigint").alias("kinds")).select("user_id", F.unix_micros("w.start").alias("opened"), "n", "kinds")


# ---- manipulation and file formats ----------------------------------------------------------


@query("series_slices", f"WITH {sql_corpus('k2')}, kept AS (SELECT * FROM ep WHERE sid % 7 = 3) SELECT sid, CAST(idx AS INTEGER) AS idx, start + 3 AS start, CAST(2 * sum(v) AS BIGINT) AS total FROM kept JOIN pt USING (sid, frame) WHERE idx BETWEEN 2 AND 30 AND start BETWEEN 1350 AND 1600 GROUP BY ALL")
def series_slices(spark, sf):
    """Series chosen by a condition, cut by number and by time, shifted and scaled."""
    flat = ex.select_series(corpus(spark, sf, "k2"), F.col("sid") % 7 == 3)
    flat = ex.scaled(ex.shift(ex.slice_time(ex.slice_idx(flat, 2, 30), 1350, 1600), 3), 2)
    return flat.select("sid", "idx", "start", F.aggregate("vals", F.lit(0).cast("bigint"), lambda s, x: s + F.coalesce(x, F.lit(0))).alias("total"))


@query("znorm_episodes", f"WITH {sql_corpus('k2')}, st AS (SELECT sid, frame, avg(v) AS mu, stddev_pop(v) AS sd FROM pt GROUP BY ALL) SELECT ep.sid AS sid, CAST(idx AS INTEGER) AS idx, CAST(pos AS INTEGER) AS pos, round(CASE WHEN sd > 0 THEN (v - mu) / sd ELSE 0 END, 5) AS z FROM pt JOIN st USING (sid, frame) JOIN ep ON ep.sid = pt.sid AND ep.frame = pt.frame")
def znorm_episodes(spark, sf):
    rows = ex.znorm(corpus(spark, sf, "k2")).select("sid", "idx", F.posexplode("vals").alias("pos", "z")).where("z is not null")
    return rows.select("sid", "idx", "pos", F.round("z", 5).alias("z"))


@query("nest_and_flatten", f"WITH {sql_corpus('k2w')} SELECT sid, CAST(car AS INTEGER) AS car, CAST(idx AS INTEGER) AS idx, start FROM ep")
def nest_and_flatten(spark, sf):
    return ex.to_flat(ex.to_series(corpus(spark, sf, "k2w"))).select("sid", "car", "idx", "start")


@query("broken_series", f"WITH {sql_corpus('k2')} SELECT sid, CAST(idx AS INTEGER) AS idx, CASE sid % 6 WHEN 1 THEN 'starts_not_increasing' WHEN 2 THEN 'overlaps_previous' WHEN 3 THEN 'length_mismatch' WHEN 4 THEN 'nan_value' ELSE 'starts_before_series' END AS violation FROM ep WHERE (sid % 6 IN (1, 2) AND idx = 2) OR (sid % 6 IN (3, 4, 5) AND idx = 1)")
def broken_series(spark, sf):
    """Five of six series of the corpus, each broken in one episode against one rule of the model."""
    flat = ex.to_flat(ex.to_series(corpus(spark, sf, "k2")))
    at = lambda k, idx: (F.col("sid") % 6 == k) & (F.col("idx") == idx)
    whole = F.transform("vals", lambda x: x.cast("double"))
    return ex.validate(flat.select(
        "sid", F.when(at(5, 1), F.col("start") + 1).otherwise(F.col("t0")).alias("t0"), "idx", F.when(at(1, 2), F.col("t0")).when(at(2, 2), F.col("t0") + 1).otherwise(F.col("start")).alias("start"),
        F.when(at(3, 1), F.col("len") - 1).otherwise(F.col("len")).alias("len"), F.when(at(4, 1), F.transform("vals", lambda x: F.lit(float("nan")))).otherwise(whole).alias("vals"),
    ))


for _format in ("csv", "json", "orc"):

    @query(f"probes_from_{_format}", f"WITH {sql_corpus('k2w')} SELECT sid, CAST(idx AS INTEGER) AS idx, start, CAST(sum(v) AS BIGINT) AS total FROM ep JOIN pt USING (sid, frame) GROUP BY ALL")
    def probes_from(spark, sf, kind=_format):
        """Episodes through another file format; nested values travel as JSON text in CSV."""
        flat, path = corpus(spark, sf, "k2w").select("sid", "idx", "start", "vals"), fresh_path(spark, kind)
        if kind == "csv":
            flat.withColumn("vals", F.to_json("vals")).write.option("header", True).csv(path)
            back = spark.read.option("header", True).schema("sid bigint, idx int, start bigint, vals string").csv(path).withColumn("vals", F.from_json("vals", "array<bigint>"))
        else:
            flat.write.format(kind).save(path)
            back = spark.read.schema("sid bigint, idx int, start bigint, vals array<bigint>").format(kind).load(path)
        return back.select("sid", "idx", "start", F.aggregate("vals", F.lit(0).cast("bigint"), lambda s, x: s + F.coalesce(x, F.lit(0))).alias("total"))
