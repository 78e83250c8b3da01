"""Registered queries of the convergence engine and the DuckDB SQL that they must equal.

Corpora come from the given tables (frames of running means, integer values throughout), so the
trend statistics are exact in both engines up to the final division.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import store
from .functions import trend
from .operators import extract as ex
from .operators import structure as st
from .plans import index as ix
from .plans import routing
from .plans import strategies as sg
from .runtime import fresh_path, written
from .settings import DEFAULT, z_critical

BATCH = DEFAULT.batch
WEEK, MONTH, QUARTER_DAY = 7 * 86400, 30 * 86400, 21600

#: Corpus -> (table, series column, time column, Spark measure, DuckDB measure, slot seconds, frame length, least occupied, filter).
CORPORA = {
    "k1": ("events", "user_id", "ts", "cast(round(value * 100) as bigint)", "CAST(round(value * 100) AS BIGINT)", QUARTER_DAY, 4, 2, None),
    "k1m": ("events", "user_id", "ts", "cast(round(value * 100) as bigint)", "CAST(round(value * 100) AS BIGINT)", QUARTER_DAY, 4, 2, "event_type <> 'error'"),
    "k2": ("lineitem", "l_suppkey", "l_shipdate", "cast(l_quantity as bigint) * 100", "CAST(l_quantity AS BIGINT) * 100", WEEK, 8, 6, None),
    "k2w": ("lineitem", "l_suppkey", "l_shipdate", "cast(l_quantity as bigint) * 100", "CAST(l_quantity AS BIGINT) * 100", WEEK, 16, 13, None),
    "k3": ("lineitem", "l_partkey", "l_shipdate", "cast(l_quantity as bigint) * 100", "CAST(l_quantity AS BIGINT) * 100", MONTH, 4, 2, None),
    "k4": ("orders", "o_custkey", "o_orderdate", "cast(round(o_totalprice * 100) as bigint)", "CAST(round(o_totalprice * 100) AS BIGINT)", 60 * 86400, 4, 1, None),
}


#: Distance between the ids of a series and of its copy.
COPY = 1_000_000_000


def readings(spark: SparkSession, sf: str, name: str, cumulative: bool = True) -> DataFrame:
    """Gridded readings of a corpus, as running means or raw sums."""
    table, sid, ts, measure, _, seconds, _, _, keep = CORPORA[name]
    rows = spark.read.parquet(f"{sf}/{table}.parquet")
    rows = ex.mask(rows, ~F.expr(keep)) if keep else rows
    cells = ex.grid(rows, sid, ts, F.expr(measure), seconds)
    return ex.running_mean(cells) if cumulative else cells.select("sid", "slot", "v")


def extracted(spark: SparkSession, sf: str, name: str, m: int | None = None, occupied: int | None = None, cumulative: bool = True) -> DataFrame:
    """Flat episodes of a corpus, from the given tables."""
    return ex.episodes_by_frames(readings(spark, sf, name, cumulative), m or CORPORA[name][6], occupied or CORPORA[name][7])


def corpus(spark: SparkSession, sf: str, name: str, m: int | None = None, occupied: int | None = None, cumulative: bool = True) -> DataFrame:
    """Flat episodes of a corpus, stored at its first use."""
    return store.corpus(spark, (sf, name, m, occupied, cumulative), lambda: extracted(spark, sf, name, m, occupied, cumulative), name)


def scan(spark: SparkSession, sf: str, name: str = "k2", gap_variance: str = "as_ties", m: int | None = None, occupied: int | None = None, min_points: int = DEFAULT.min_points, copies: int = 1) -> DataFrame:
    """Exact full scan of a corpus for the batch of its lowest ids."""
    flat = replicated(spark, sf, name, m, occupied, copies)
    probes = st.local_probes(spark, batch_of(spark, sf, name, m, occupied, copies), st.uniform_length(flat))
    return sg.full_scan(flat, probes, m or CORPORA[name][6], gap_variance, min_points=min_points)


def sql_corpus(name: str, m: int | None = None, occupied: int | None = None, cumulative: bool = True, batch: int = BATCH, copies: int = 1) -> str:
    """DuckDB: cells, episodes, probes, and the distances of matched frames; ``copies`` repeats all series under new ids."""
    table, sid, ts, _, measure, seconds, m0, occ0, keep = CORPORA[name]
    m, occupied = m or m0, occupied or occ0
    value = "CAST(sum(v) OVER w // sum(c) OVER w AS BIGINT)" if cumulative else "v"
    return f"""cell0 AS (SELECT {sid} AS sid, CAST(epoch_us({ts}) // {seconds * 1_000_000} AS BIGINT) AS slot, sum({measure}) AS v, count(*) AS c
  FROM {table} {'WHERE ' + keep if keep else ''} GROUP BY ALL),
cell AS (SELECT sid, slot, {value} AS v FROM cell0 WINDOW w AS (PARTITION BY sid ORDER BY slot ROWS UNBOUNDED PRECEDING)),
framed AS (SELECT sid, slot // {m} AS frame, slot % {m} AS pos, v, count(*) OVER (PARTITION BY sid, slot // {m}) AS occ FROM cell),
pt AS (SELECT * {f"REPLACE (sid + r * {COPY} AS sid)" if copies > 1 else ""} FROM framed {f", range({copies}) x(r)" if copies > 1 else ""} WHERE occ >= {occupied}),
ep0 AS (SELECT DISTINCT sid, frame FROM pt),
ep AS (SELECT sid, frame, frame * {m} AS start, row_number() OVER (PARTITION BY sid ORDER BY frame) AS idx, count(*) OVER (PARTITION BY sid) AS car FROM ep0),
probe AS (SELECT DISTINCT sid FROM ep ORDER BY sid LIMIT {batch}),
dist AS (SELECT p.sid AS probe_id, t.sid AS sid, p.frame AS frame, CAST((1000 * sum((p.v - t.v) * (p.v - t.v))) // count(*) AS BIGINT) AS dkey
  FROM pt p JOIN pt t ON p.frame = t.frame AND p.pos = t.pos AND p.sid <> t.sid WHERE p.sid IN (SELECT sid FROM probe) GROUP BY ALL),
tp AS (SELECT d.*, q.idx AS q_idx, q.car AS q_car, t.car AS t_car, q.start AS q_start FROM dist d JOIN ep q ON q.sid = d.probe_id AND q.frame = d.frame JOIN ep t ON t.sid = d.sid AND t.frame = d.frame)"""


def sql_tests(gap_variance: str = "as_ties", structure: str = "least(1.0, 2.0 * n / (q_car + t_car))", source: str = "tp", structure_min: float = 0.5, tag: str = "", min_points: int = DEFAULT.min_points) -> str:
    """DuckDB: trails of ``source``, S, ties, variance, Z; ``tag`` keeps the names of several tests apart."""
    var = {"as_ties": "(N * (N - 1) * (2 * N + 5) - g * (g - 1) * (2 * g + 5) - ties) / 18.0", "drop": "(n_ * (n_ - 1) * (2 * n_ + 5) - ties) / 18.0"}[gap_variance].replace("N", "(n_ + g)")
    return f""",
tr{tag} AS (SELECT * FROM (SELECT *, {structure} AS structure FROM (SELECT probe_id, sid, max(q_car) AS q_car, max(t_car) AS t_car, count(*) AS n, max(frame) - min(frame) + 1 - count(*) AS g FROM {source} GROUP BY ALL)) WHERE structure >= {structure_min} AND n >= {min_points}),
pairs{tag} AS (SELECT a.probe_id, a.sid, sum(sign(b.dkey - a.dkey)) AS s, bool_and(b.frame IS NULL OR true) AS dummy FROM {source} a JOIN {source} b ON a.probe_id = b.probe_id AND a.sid = b.sid AND a.frame < b.frame GROUP BY ALL),
steps{tag} AS (SELECT probe_id, sid, bool_and(prior IS NULL OR dkey < prior) AS strict, bool_and(prior IS NULL OR dkey > prior) AS rising FROM
  (SELECT *, lag(dkey) OVER (PARTITION BY probe_id, sid ORDER BY frame) AS prior FROM {source}) GROUP BY ALL),
tied{tag} AS (SELECT probe_id, sid, sum(t * (t - 1) * (2 * t + 5)) AS ties FROM (SELECT probe_id, sid, dkey, count(*) AS t FROM {source} GROUP BY ALL) GROUP BY ALL),
mk{tag} AS (SELECT tr.*, tr.n AS n_, s, ties, strict, rising FROM tr{tag} tr JOIN pairs{tag} USING (probe_id, sid) JOIN tied{tag} USING (probe_id, sid) JOIN steps{tag} USING (probe_id, sid)),
mkv{tag} AS (SELECT *, {var} AS var FROM mk{tag}),
test{tag} AS (SELECT *, CASE WHEN s = 0 OR var <= 0 THEN 0.0 WHEN s > 0 THEN (s - 1) / sqrt(var) ELSE (s + 1) / sqrt(var) END AS z FROM mkv{tag})"""


RESULT = "probe_id, sid, CAST(n AS INTEGER) AS n, CAST(g AS BIGINT) AS g, CAST(s AS BIGINT) AS s, round(z, 6) AS z"


def result(rows: DataFrame) -> DataFrame:
    """Columns of a verdict table."""
    return rows.select("probe_id", "sid", "n", "g", "s", F.round("z", 6).alias("z"))


def down(rows: DataFrame, alpha: float) -> DataFrame:
    """Significantly converging trails."""
    return rows.where(trend.verdict(F.col("z"), alpha) == "down")


def sql_down(alpha: float, where: str = "") -> str:
    """DuckDB form of :func:`down`."""
    return f" SELECT {RESULT} FROM test WHERE z <= {-z_critical(alpha)} {where}"


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Register a query and its SQL."""

    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


# ---- model construction -------------------------------------------------------------------

for _name in ("k1", "k1m", "k2", "k2w", "k3", "k4"):
    query(f"episodes_{_name}", f"WITH {sql_corpus(_name)} SELECT ep.sid, CAST(ep.car AS INTEGER) AS car, CAST(ep.idx AS INTEGER) AS idx, start, CAST(sum(v) AS BIGINT) AS total, count(*) AS n_read FROM ep JOIN pt ON ep.sid = pt.sid AND ep.frame = pt.frame GROUP BY ALL")(
        lambda spark, sf, name=_name: extracted(spark, sf, name).select("sid", "car", "idx", "start", F.aggregate("vals", F.lit(0).cast("bigint"), lambda s, x: s + F.coalesce(x, F.lit(0))).alias("total"), F.size(F.filter("vals", lambda x: x.isNotNull())).cast("bigint").alias("n_read"))
    )


@query(
    "episodes_events_runs",
    f"""WITH cell AS (SELECT user_id AS sid, CAST(epoch_us(ts) // {43200 * 1_000_000} AS BIGINT) AS slot, sum(CAST(round(value * 100) AS BIGINT)) AS v FROM events GROUP BY ALL),
run AS (SELECT *, slot - row_number() OVER (PARTITION BY sid ORDER BY slot) AS r FROM cell)
SELECT sid, min(slot) AS start, CAST(count(*) AS INTEGER) AS len, CAST(sum(v) AS BIGINT) AS total FROM run GROUP BY sid, r""",
)
def episodes_events_runs(spark, sf):
    cells = ex.grid(spark.read.parquet(f"{sf}/events.parquet"), "user_id", "ts", F.expr("cast(round(value * 100) as bigint)"), 43200)
    return ex.episodes_by_runs(cells).select("sid", "start", "len", F.aggregate("vals", F.lit(0).cast("bigint"), lambda s, x: s + x).alias("total"))


@query(
    "episodes_events_silence",
    """WITH x AS (SELECT user_id AS sid, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 12 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS fresh FROM events),
y AS (SELECT *, sum(fresh) OVER (PARTITION BY sid ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM x)
SELECT sid, CAST(epoch_us(min(ts)) AS BIGINT) AS opened, count(*) AS n FROM y GROUP BY sid, k""",
)
def episodes_events_silence(spark, sf):
    return ex.episodes_by_silence(spark.read.parquet(f"{sf}/events.parquet"), "user_id", "ts", "12 hours").select("sid", F.unix_micros("opened").alias("opened"), "n")


@query("rests", f"WITH {sql_corpus('k2')} SELECT * FROM (SELECT sid, CAST(idx AS INTEGER) AS idx, lead(start) OVER (PARTITION BY sid ORDER BY idx) - start - 8 AS rest FROM ep) WHERE rest IS NOT NULL")
def rests(spark, sf):
    return ex.rests(corpus(spark, sf, "k2"))


@query("cardinality", f"WITH {sql_corpus('k2w')} SELECT sid, CAST(max(car) AS INTEGER) AS car, min(start) AS t0 FROM ep GROUP BY sid")
def cardinality(spark, sf):
    return ex.to_series(corpus(spark, sf, "k2w")).select("sid", "car", "t0")


@query("validate_series", "SELECT CAST(0 AS BIGINT) AS sid, 0 AS idx, '' AS violation WHERE false")
def validate_series(spark, sf):
    return ex.validate(corpus(spark, sf, "k2"))


# ---- structure ----------------------------------------------------------------------------

@query("allen_relations", """WITH line AS (SELECT l_orderkey AS k, l_linenumber AS i, CAST(epoch_us(l_shipdate) // 86400000000 AS BIGINT) AS s, CAST(l_quantity AS BIGINT) AS n FROM lineitem),
v AS (SELECT q.s AS qs, q.s + q.n AS qe, t.s AS ts, t.s + t.n AS te FROM line q JOIN line t ON q.k = t.k AND q.i + 1 = t.i)
SELECT CASE WHEN qe < ts THEN 'b' WHEN te < qs THEN 'bi' WHEN qe = ts THEN 'm' WHEN te = qs THEN 'mi' WHEN qs = ts AND qe = te THEN 'eq'
 WHEN qs = ts AND qe < te THEN 's' WHEN qs = ts THEN 'si' WHEN qe = te AND qs > ts THEN 'f' WHEN qe = te THEN 'fi' WHEN qs > ts AND qe < te THEN 'd' WHEN qs < ts AND qe > te THEN 'di' WHEN qs < ts THEN 'o' ELSE 'oi' END AS relation,
 count(*) AS n, CAST(sum(greatest(0, least(qe, te) - greatest(qs, ts))) AS BIGINT) AS shared FROM v GROUP BY ALL""")
def allen_relations(spark, sf):
    """Relations of the intervals that begin with the shipping of a line and of the next line of its order and last a day for each piece, and the days that they share."""
    line = spark.read.parquet(f"{sf}/lineitem.parquet").selectExpr("l_orderkey AS k", "l_linenumber AS i", "unix_micros(cast(l_shipdate as timestamp)) div 86400000000 AS s", "cast(l_quantity as bigint) AS n")
    pairs = line.selectExpr("k", "i + 1 AS i", "s AS qs", "s + n AS qe").join(line.selectExpr("k", "i", "s AS ts", "s + n AS te"), ["k", "i"])
    c = [F.col(x) for x in ("qs", "qe", "ts", "te")]
    return pairs.groupBy(st.allen(*c).alias("relation")).agg(F.count(F.lit(1)).alias("n"), F.sum(st.overlap_points(*c)).alias("shared"))


_RUNS = f"""cell AS (SELECT user_id AS sid, CAST(epoch_us(ts) // {43200 * 1_000_000} AS BIGINT) AS slot FROM events GROUP BY ALL),
run AS (SELECT *, slot - row_number() OVER (PARTITION BY sid ORDER BY slot) AS r FROM cell),
ep AS (SELECT sid, start, len, row_number() OVER (PARTITION BY sid ORDER BY start) AS idx, count(*) OVER (PARTITION BY sid) AS car FROM (SELECT sid, min(slot) AS start, count(*) AS len FROM run GROUP BY sid, r)),
probe AS (SELECT DISTINCT sid FROM ep ORDER BY sid LIMIT {BATCH}),
pair AS (SELECT * FROM (SELECT q.sid AS probe_id, t.sid AS sid, q.idx AS q_idx, t.idx AS idx, q.start AS q_start, t.start AS start, q.car AS q_car, t.car AS t_car, greatest(0, least(q.start + q.len, t.start + t.len) - greatest(q.start, t.start)) AS ov, 2.0 * greatest(0, least(q.start + q.len, t.start + t.len) - greatest(q.start, t.start)) / (q.len + t.len) AS frac
  FROM ep q JOIN ep t ON q.sid <> t.sid AND t.start < q.start + q.len AND t.start + t.len > q.start WHERE q.sid IN (SELECT sid FROM probe)) WHERE frac > 0.5)"""


def _runs(spark, sf):
    flat = ex.episodes_by_runs(ex.grid(spark.read.parquet(f"{sf}/events.parquet"), "user_id", "ts", F.expr("cast(round(value * 100) as bigint)"), 43200))
    return st.overlap_pairs(st.probes_of(flat, BATCH), flat, 0.5, 4)


@query("overlap_pairs", f"WITH {_RUNS} SELECT probe_id, sid, CAST(q_idx AS INTEGER) AS q_idx, CAST(idx AS INTEGER) AS idx, ov, round(frac, 6) AS frac FROM pair")
def overlap_pairs(spark, sf):
    return _runs(spark, sf).select("probe_id", "sid", "q_idx", "idx", "ov", F.round("frac", 6).alias("frac"))


@query("structural_score", f"WITH {_RUNS}, best AS (SELECT *, row_number() OVER (PARTITION BY probe_id, sid, q_idx ORDER BY ov DESC, start) AS r FROM pair) SELECT probe_id, sid, count(*) AS matched, round(least(1.0, 2.0 * count(*) / (max(q_car) + max(t_car))), 6) AS structure FROM best WHERE r = 1 GROUP BY ALL")
def structural_score(spark, sf):
    rows = st.resolve(_runs(spark, sf)).groupBy("probe_id", "sid").agg(F.count(F.lit(1)).alias("matched"), F.max("q_car").alias("q"), F.max("car").alias("t"))
    return rows.select("probe_id", "sid", "matched", F.round(st.structural_score(F.col("matched"), F.col("q"), F.col("t")), 6).alias("structure"))


@query("structural_score_one_to_one", f"WITH {_RUNS}, best AS (SELECT *, row_number() OVER (PARTITION BY probe_id, sid, q_idx ORDER BY ov DESC, start) AS r FROM pair), back AS (SELECT *, row_number() OVER (PARTITION BY probe_id, sid, idx ORDER BY ov DESC, q_start) AS b FROM best WHERE r = 1) SELECT probe_id, sid, count(*) AS matched FROM back WHERE b = 1 GROUP BY ALL")
def structural_score_one_to_one(spark, sf):
    return st.resolve(_runs(spark, sf), "one_to_one").groupBy("probe_id", "sid").agg(F.count(F.lit(1)).alias("matched"))


@query("match_kinds", f"""WITH {sql_corpus('k2')}, slots AS (SELECT p.sid AS probe_id, t.sid AS sid, p.frame AS frame, k FROM ep p JOIN ep t ON p.frame = t.frame AND p.sid <> t.sid, range(8) r(k) WHERE p.sid IN (SELECT sid FROM probe)),
x AS (SELECT s.*, a.v AS qv, b.v AS tv FROM slots s LEFT JOIN pt a ON a.sid = probe_id AND a.frame = s.frame AND a.pos = k LEFT JOIN pt b ON b.sid = s.sid AND b.frame = s.frame AND b.pos = k)
SELECT probe_id, sid, count(*) FILTER (qv IS NOT NULL AND tv IS NOT NULL) AS value_value, count(*) FILTER (qv IS NOT NULL AND tv IS NULL) AS value_gap, count(*) FILTER (qv IS NULL AND tv IS NOT NULL) AS gap_value, count(*) FILTER (qv IS NULL AND tv IS NULL) AS gap_gap FROM x GROUP BY ALL""")
def match_kinds(spark, sf):
    flat = corpus(spark, sf, "k2")
    pairs = st.overlap_pairs(st.probes_of(flat, BATCH), flat, 0.5, 8)
    kinds = pairs.select("probe_id", "sid", st.match_kinds(F.col("q_vals"), F.col("vals")).alias("k")).select("probe_id", "sid", "k.*")
    return kinds.groupBy("probe_id", "sid").agg(*(F.sum(c).alias(c) for c in ("value_value", "value_gap", "gap_value", "gap_gap")))


# ---- trails and trends --------------------------------------------------------------------


def _points(spark, sf, name="k2"):
    flat = corpus(spark, sf, name)
    return sg.trail_points(st.probes_of(flat, BATCH), flat, CORPORA[name][6])


@query("trail_raw", f"WITH {sql_corpus('k2')} SELECT probe_id, sid, CAST(q_idx AS INTEGER) AS q_idx, q_start, dkey FROM tp")
def trail_raw(spark, sf):
    return _points(spark, sf).select("probe_id", "sid", "q_idx", "q_start", "dkey")


@query("gap_points", f"WITH {sql_corpus('k2w')} SELECT probe_id, sid, count(*) AS n, max(frame) - min(frame) + 1 - count(*) AS g FROM tp GROUP BY ALL")
def gap_points(spark, sf):
    return sg.trails(_points(spark, sf, "k2w"), 16).select("probe_id", "sid", F.col("n").cast("bigint").alias("n"), "g")


_TESTS = {
    "mk_statistics": ("k2", "as_ties", None), "mk_statistics_strict_corpus": ("k2w", "as_ties", None), "mk_converging_as_ties": ("k2", "as_ties", 0.05), "mk_converging_drop": ("k2", "drop", 0.05),
    "mk_converging_alpha_25": ("k2", "as_ties", 0.25), "mk_converging_alpha_10": ("k2", "as_ties", 0.10), "mk_events": ("k1", "drop", 0.05), "mk_events_masked": ("k1m", "drop", 0.05),
    "mk_parts": ("k3", "drop", 0.05), "mk_wide_frames": ("k2w", "as_ties", 0.05),
}
for _q, (_name, _gaps, _alpha) in _TESTS.items():
    query(_q, f"WITH {sql_corpus(_name)}{sql_tests(_gaps)}" + (sql_down(_alpha) if _alpha else f" SELECT {RESULT} FROM test"))(
        lambda spark, sf, name=_name, gaps=_gaps, alpha=_alpha: result(down(scan(spark, sf, name, gaps), alpha) if alpha else scan(spark, sf, name, gaps))
    )


@query("strict_converging", f"WITH {sql_corpus('k2w')}{sql_tests(min_points=2)} SELECT {RESULT} FROM test WHERE strict")
def strict_converging(spark, sf):
    return result(scan(spark, sf, "k2w", min_points=DEFAULT.min_points_strict).where("strict"))


@query("strict_short_trails", f"WITH {sql_corpus('k3')}{sql_tests(min_points=2)} SELECT {RESULT}, n < 5 AS short FROM test WHERE strict")
def strict_short_trails(spark, sf):
    """Strict answers on short series; trails too short for the trend test are flagged."""
    rows = scan(spark, sf, "k3", min_points=DEFAULT.min_points_strict).where("strict")
    return rows.select("probe_id", "sid", "n", "g", "s", F.round("z", 6).alias("z"), (F.col("n") < DEFAULT.short_points).alias("short"))


@query("diverging", f"WITH {sql_corpus('k2')}{sql_tests('drop')} SELECT {RESULT} FROM test WHERE z >= {z_critical(0.05)}")
def diverging(spark, sf):
    return result(scan(spark, sf, "k2", "drop").where(trend.verdict(F.col("z"), 0.05) == "up"))


@query("strict_diverging", f"WITH {sql_corpus('k2w')}{sql_tests(min_points=2)} SELECT {RESULT} FROM test WHERE rising")
def strict_diverging(spark, sf):
    return result(scan(spark, sf, "k2w", min_points=DEFAULT.min_points_strict).where(trend.is_strictly_diverging(F.col("d"))))


@query("theil_sen", f"WITH {sql_corpus('k2w')}{sql_tests()} SELECT a.probe_id, a.sid, round(median((sqrt(b.dkey / 1000.0) - sqrt(a.dkey / 1000.0)) / (b.q_start - a.q_start)), 6) AS slope FROM tp a JOIN tp b ON a.probe_id = b.probe_id AND a.sid = b.sid AND a.frame < b.frame WHERE (a.probe_id, a.sid) IN (SELECT (probe_id, sid) FROM tr) GROUP BY ALL")
def theil_sen(spark, sf):
    d = F.transform("d", lambda x: F.sqrt(x / F.lit(1000.0)))
    return scan(spark, sf, "k2w").select("probe_id", "sid", F.round(trend.theil_sen(d, F.col("t")), 6).alias("slope"))


@query("kendall_tau", f"WITH {sql_corpus('k2')}{sql_tests()} SELECT probe_id, sid, round(s / (n * (n - 1) / 2), 6) AS tau FROM test")
def kendall_tau(spark, sf):
    return scan(spark, sf).select("probe_id", "sid", F.round(trend.tau(F.col("s"), F.col("n")), 6).alias("tau"))


@query("topk_converging", f"WITH {sql_corpus('k2')}{sql_tests()} SELECT probe_id, sid, round(z, 6) AS z, CAST(r AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY probe_id ORDER BY round(z, 6), sid) AS r FROM test) WHERE r <= 5")
def topk_converging(spark, sf):
    rows = scan(spark, sf).withColumn("z", F.round("z", 6))
    return rows.withColumn("rank", F.row_number().over(Window.partitionBy("probe_id").orderBy("z", "sid"))).where("rank <= 5").select("probe_id", "sid", "z", "rank")


# ---- predicates ---------------------------------------------------------------------------

_UNIT = "round((x / 100) / (1 + x / 100), 9)"
for _fn, _op, _theta in (("min", "<", 0.1), ("max", ">", 0.9), ("median", "<", 0.4)):
    query(f"pred_{_fn}", f"WITH {sql_corpus('k2')}{sql_tests()}, val AS (SELECT probe_id, sid, {_fn}(sqrt(dkey / 1000.0)) AS x FROM tp GROUP BY ALL) SELECT {RESULT} FROM test JOIN val USING (probe_id, sid) WHERE {_UNIT} {_op} {_theta}")(
        lambda spark, sf, fn=_fn, op=_op, theta=_theta: result(sg.predicates(scan(spark, sf), fn, op, theta))
    )


@query("pred_min_range", f"WITH {sql_corpus('k2')}{sql_tests()}, val AS (SELECT probe_id, sid, min(sqrt(dkey / 1000.0)) AS x FROM (SELECT *, row_number() OVER (PARTITION BY probe_id, sid ORDER BY frame) AS r FROM tp) WHERE r BETWEEN 3 AND 8 GROUP BY ALL) SELECT {RESULT} FROM test JOIN val USING (probe_id, sid) WHERE {_UNIT} < 0.2")
def pred_min_range(spark, sf):
    return result(sg.predicates(scan(spark, sf), "min", "<", 0.2, 3, 8))


@query("pred_window", f"WITH {sql_corpus('k2')}, cut AS (SELECT * FROM tp WHERE q_start BETWEEN 1400 AND 1550){sql_tests('as_ties', '1.0', 'cut')} SELECT {RESULT} FROM test")
def pred_window(spark, sf):
    points = _points(spark, sf).where("q_start between 1400 and 1550")
    return result(sg.tested(sg.filtered(sg.trails(points, 8), 0.0)))


@query("pred_structure", f"WITH {sql_corpus('k2')}{sql_tests(structure_min=0.9)} SELECT {RESULT} FROM test")
def pred_structure(spark, sf):
    flat = corpus(spark, sf, "k2")
    return result(sg.full_scan(flat, st.probes_of(flat, BATCH), 8, structure_min=0.9))


# ---- index and strategies -----------------------------------------------------------------

_LEAVES = DEFAULT.leaves
#: Share of the whole series that leaf bounds and codebook come from.
SHARE = 0.5
#: Episode length -> (sub-vectors, window) of the index.
PIECES = {4: (2, 2), 8: (2, 2), 10: (2, 2), 16: (4, 2)}
_DRAWN = f"CAST('0x' || substr(md5(CAST(sid AS VARCHAR)), 1, 4) AS INTEGER) < {int(SHARE * 65536)}"


def sql_leaves(leaves: int = _LEAVES) -> str:
    """DuckDB: leaf bounds from the sampled series, and every episode's leaf."""
    cuts = " UNION ALL ".join(f"SELECT {i} AS leaf, quantile_disc(start, {i / leaves}) AS lo FROM ep WHERE {_DRAWN}" for i in range(1, leaves))
    return f"bounds AS (SELECT DISTINCT lo FROM ({cuts}) WHERE lo IS NOT NULL),\nleafed AS (SELECT ep.*, (SELECT count(*) FROM bounds WHERE lo <= ep.start) AS leaf FROM ep)"


def sql_routes(m: int = 8) -> str:
    """DuckDB: (probe, episode, leaf) that the index looks into."""
    odp = m // 2 + 1
    return f"{sql_leaves()},\nroute AS (SELECT probe_id, q_idx, q_car, unnest(range(a, b + 1)) AS leaf FROM (SELECT sid AS probe_id, idx AS q_idx, car AS q_car, (SELECT count(*) FROM bounds WHERE lo <= start - {m} + {odp}) AS a, (SELECT count(*) FROM bounds WHERE lo <= start + {m} - {odp}) AS b FROM ep WHERE sid IN (SELECT sid FROM probe)))"


_ROUTES = sql_routes()


def sql_features(m: int = 8) -> str:
    """DuckDB: histograms, codebook, codes, and trail points by feature distance (``fp``)."""
    sv, window = PIECES[m]
    size = m // sv
    n = size - window + 1
    return f"""grid AS (SELECT sid, frame, k AS pos FROM ep, range({m}) x(k)),
whole AS (SELECT sid, frame, pos, coalesce(last_value(v IGNORE NULLS) OVER (PARTITION BY sid, frame ORDER BY pos ROWS UNBOUNDED PRECEDING), first_value(v IGNORE NULLS) OVER (PARTITION BY sid, frame ORDER BY pos ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)) AS v FROM grid LEFT JOIN pt USING (sid, frame, pos)),
cut0 AS (SELECT sid, frame, pos // {size} AS piece, CAST(sum(v) AS BIGINT) AS total, CAST(sum(v) // {size} AS BIGINT) AS level, list(v ORDER BY pos) AS vs FROM whole GROUP BY sid, frame, pos // {size}),
cut1 AS (SELECT *, CAST(list_sum(list_transform(vs, lambda x: (x - level) * (x - level))) // {size} AS BIGINT) AS spread, list_transform(range(1, {n + 1}), lambda i: 2 * CAST(vs[i] * {size} >= total AS INTEGER) + CAST(vs[i + 1] * {size} >= total AS INTEGER)) AS ws FROM cut0),
feat AS (SELECT sid, frame, piece, level, spread, list_transform(range(0, 4), lambda w: CAST(len(list_filter(ws, lambda x: x = w)) AS BIGINT)) AS hist FROM cut1),
book AS (SELECT hist, row_number() OVER (ORDER BY n DESC, hist) - 1 AS code FROM (SELECT hist, count(*) AS n FROM feat WHERE {_DRAWN} GROUP BY hist) ORDER BY n DESC, hist LIMIT {DEFAULT.codebook}),
apart AS (SELECT h.hist AS hist, b.hist AS word, code, CAST(list_sum(list_transform(range(1, 5), lambda i: (h.hist[i] - b.hist[i]) * (h.hist[i] - b.hist[i]))) AS BIGINT) AS d FROM (SELECT DISTINCT hist FROM feat) h, book b),
coded AS (SELECT sid, frame, piece, level, spread, code FROM feat JOIN (SELECT hist, arg_min(code, d * 1000 + code) AS code FROM apart GROUP BY hist) USING (hist)),
fd AS (SELECT p.sid AS probe_id, t.sid AS sid, p.frame AS frame, CAST((1000 * sum((p.level - t.level) * (p.level - t.level) + (a.d * (p.spread + t.spread)) // {2 * n * n})) // {sv} AS BIGINT) AS dkey
  FROM feat p JOIN coded t ON p.frame = t.frame AND p.piece = t.piece AND p.sid <> t.sid JOIN apart a ON a.hist = p.hist AND a.code = t.code WHERE p.sid IN (SELECT sid FROM probe) GROUP BY ALL),
fp AS (SELECT d.*, q.idx AS q_idx, q.car AS q_car, t.car AS t_car, q.start AS q_start FROM fd d JOIN ep q ON q.sid = d.probe_id AND q.frame = d.frame JOIN ep t ON t.sid = d.sid AND t.frame = d.frame)"""


def stored_index(spark: SparkSession, sf: str, name: str = "k2", m: int | None = None, occupied: int | None = None, copies: int = 1) -> ix.Index:
    """The index of a corpus, built at its first use and shared by all queries of the session."""

    def build():
        flat = replicated(spark, sf, name, m, occupied, copies)
        length = m or CORPORA[name][6]
        return ix.build(flat, fresh_path(spark, f"index-{name}"), length, *PIECES[length], share=SHARE)

    return store.once(spark, ("index", sf, name, m, occupied, copies), build, lambda x: x.path)


def replicated(spark: SparkSession, sf: str, name: str = "k2", m: int | None = None, occupied: int | None = None, copies: int = 1) -> DataFrame:
    """A stored corpus with every series repeated under new ids."""
    if copies == 1:
        return corpus(spark, sf, name, m, occupied)
    make = lambda: corpus(spark, sf, name, m, occupied).withColumn("sid", F.explode(F.transform(F.sequence(F.lit(0), F.lit(copies - 1)), lambda r: F.col("sid") + r.cast("bigint") * COPY)))
    return store.corpus(spark, (sf, name, m, occupied, copies), make, f"{name}_{copies}")


def by_index(spark: SparkSession, sf: str, batch: int = BATCH, name: str = "k2", gap_variance: str = "as_ties", m: int | None = None, occupied: int | None = None, copies: int = 1, **how) -> DataFrame:
    """Trend statistics of a batch by the stored index."""
    rows = batch_of(spark, sf, name, m, occupied, copies)
    few = set(sorted({r["probe_id"] for r in rows})[:batch])
    return ix.converging(spark, stored_index(spark, sf, name, m, occupied, copies), [r for r in rows if r["probe_id"] in few], gap_variance, **how)


_BATCHES: dict[tuple, list] = {}


def batch_of(spark: SparkSession, sf: str, name: str = "k2", m: int | None = None, occupied: int | None = None, copies: int = 1) -> list:
    """Episodes of the batch of probes of a stored corpus; what a user hands in, kept by the driver."""
    key = (spark.sparkContext.applicationId, sf, name, m, occupied, copies)
    if key not in _BATCHES:
        _BATCHES[key] = routing.collected(st.probes_of(replicated(spark, sf, name, m, occupied, copies), BATCH))
    return _BATCHES[key]


def _index(spark, sf, batch=BATCH):
    flat = corpus(spark, sf, "k2")
    bounds = sorted(set(sg.leaf_bounds(flat, share=SHARE)))
    return sg.with_leaves(flat, bounds), st.probes_of(flat, batch), bounds


@query("leaf_bounds", f"WITH {sql_corpus('k2')}, {sql_leaves()} SELECT CAST(leaf AS INTEGER) AS leaf, count(*) AS n FROM leafed GROUP BY leaf")
def leaf_bounds(spark, sf):
    return _index(spark, sf)[0].groupBy("leaf").agg(F.count(F.lit(1)).alias("n"))


@query("leaf_routing", f"WITH {sql_corpus('k2')}, {_ROUTES} SELECT probe_id, CAST(q_idx AS INTEGER) AS q_idx, CAST(leaf AS INTEGER) AS leaf FROM route")
def leaf_routing(spark, sf):
    _, probes, bounds = _index(spark, sf)
    return sg.routes(probes, bounds, 0.5, 8).select("probe_id", "q_idx", "leaf")


def sql_scores(skip: float = DEFAULT.skip_share) -> str:
    """DuckDB: worth of every routed leaf, and whether it is kept."""
    return f"""score0 AS (SELECT leaf, count(DISTINCT probe_id) / (SELECT count(*) FROM probe) AS access, sum(1.0 / q_car) AS q, avg(CASE WHEN q_idx * 3 <= q_car THEN 1.0 WHEN q_idx * 3 <= 2 * q_car THEN 0.5 ELSE 1.0 END) AS position FROM route GROUP BY leaf),
score1 AS (SELECT leaf, access, q / (SELECT max(q) FROM score0) AS quantity, position FROM score0),
score2 AS (SELECT *, round(access / 3 + quantity / 3 + position / 3, 6) AS score FROM score1),
score AS (SELECT *, row_number() OVER (ORDER BY score, leaf) > floor((SELECT count(*) FROM score1) * {skip}) AS kept FROM score2)"""


_SCORES = sql_scores()


@query("leaf_scores", f"WITH {sql_corpus('k2')}, {_ROUTES}, {_SCORES} SELECT CAST(leaf AS INTEGER) AS leaf, round(access, 6) AS access, round(quantity, 6) AS quantity, round(position, 6) AS position, round(score, 5) AS score, kept FROM score")
def leaf_scores(spark, sf):
    _, probes, bounds = _index(spark, sf)
    rows = [(x.leaf, round(x.access, 6), round(x.quantity, 6), round(x.position, 6), round(x.score, 5), x.kept) for x in sg.ranked_leaves(probes, bounds, 8)]
    return spark.createDataFrame(rows, "leaf int, access double, quantity double, position double, score double, kept boolean")


_FULL = f"WITH {sql_corpus('k2')}{sql_tests()}"
_INDEXED = f"WITH {sql_corpus('k2')}, {sql_features()}{sql_tests(source='fp')}"
_TAKEN = "least(1.0, 1.0 * n / q_car)"


def sql_ranked(points: str, out: str, skip: float = DEFAULT.skip_share) -> str:
    """DuckDB: the points of the kept leaves, with the number of a probe's loaded episodes in place of all."""
    return f"""{sql_scores(skip)}, loaded AS (SELECT DISTINCT probe_id, q_idx FROM route WHERE leaf IN (SELECT leaf FROM score WHERE kept)), taken AS (SELECT probe_id, count(*) AS k FROM loaded GROUP BY ALL),
{out} AS (SELECT p.* EXCLUDE (q_car), k AS q_car FROM {points} p JOIN loaded USING (probe_id, q_idx) JOIN taken USING (probe_id) JOIN leafed l ON l.sid = p.sid AND l.frame = p.frame WHERE l.leaf IN (SELECT leaf FROM score WHERE kept))"""


def sql_side(points: str, out: str, side: str, keep: float) -> str:
    """DuckDB: the points of the kept share of a probe's episodes."""
    edge = {"tail": "q_idx > q_car - k0", "head": "q_idx <= k0"}[side]
    return f"{out} AS (SELECT * EXCLUDE (q_car, k0), k0 AS q_car FROM (SELECT *, ceil(round({keep} * q_car, 6)) AS k0 FROM {points}) WHERE {edge})"


@query("full_scan_batch", _FULL + sql_down(0.05))
def full_scan_batch(spark, sf):
    return result(down(scan(spark, sf), 0.05))


@query("shared_batch", _INDEXED + sql_down(0.25))
def shared_batch(spark, sf):
    return result(down(by_index(spark, sf), 0.25))


@query("shared_batch_raw", _FULL + sql_down(0.25))
def shared_batch_raw(spark, sf):
    leafed, probes, bounds = _index(spark, sf)
    return result(down(sg.indexed(leafed, probes, bounds, 8), 0.25))


@query("indexed_single", _INDEXED + sql_down(0.25, "AND probe_id = (SELECT min(sid) FROM probe)"))
def indexed_single(spark, sf):
    return result(down(by_index(spark, sf, 1), 0.25))


@query("repeat_single", _INDEXED + sql_down(0.25))
def repeat_single(spark, sf):
    """Every probe of the batch by a query of its own; what the shared batch is compared with."""
    index, path = stored_index(spark, sf), fresh_path(spark, "singles")
    rows = batch_of(spark, sf)
    for probe in sorted({r["probe_id"] for r in rows}):
        result(down(ix.converging(spark, index, [r for r in rows if r["probe_id"] == probe]), 0.25)).write.mode("append").parquet(path)
    return spark.read.parquet(path)


@query("ranked_batch", f"WITH {sql_corpus('k2')}, {_ROUTES}, {sql_features()}, {sql_ranked('fp', 'cut')}{sql_tests('as_ties', _TAKEN, 'cut')}" + sql_down(0.25))
def ranked_batch(spark, sf):
    return result(down(by_index(spark, sf, skip=DEFAULT.skip_share), 0.25))


@query("ranked_batch_raw", f"WITH {sql_corpus('k2')}, {_ROUTES}, {sql_ranked('tp', 'cut')}{sql_tests('as_ties', _TAKEN, 'cut')}" + sql_down(0.25))
def ranked_batch_raw(spark, sf):
    leafed, probes, bounds = _index(spark, sf)
    return result(down(sg.ranked_batch(leafed, probes, bounds, 8), 0.25))


CASES = (("tail", "min", "<", 0.1), ("head", "max", ">", 0.9))
for _side, _fn, _op, _theta in CASES:
    for _keep in (60, 50, 40, 30, 20):
        query(f"side_pruning_{_side}_{_keep}", f"WITH {sql_corpus('k2')}, {sql_features()}, {sql_side('fp', 'cut', _side, _keep / 100)}{sql_tests('as_ties', _TAKEN, 'cut')}, val AS (SELECT probe_id, sid, {_fn}(sqrt(dkey / 1000.0)) AS x FROM cut GROUP BY ALL) SELECT {RESULT} FROM test JOIN val USING (probe_id, sid) WHERE {_UNIT} {_op} {_theta}")(
            lambda spark, sf, side=_side, fn=_fn, op=_op, theta=_theta, keep=_keep / 100: result(sg.predicates(by_index(spark, sf, side=side, keep=keep), fn, op, theta))
        )


@query("side_pruning_raw_tail_40", f"WITH {sql_corpus('k2')}, {sql_side('tp', 'cut', 'tail', 0.4)}{sql_tests('as_ties', _TAKEN, 'cut')}, val AS (SELECT probe_id, sid, min(sqrt(dkey / 1000.0)) AS x FROM cut GROUP BY ALL) SELECT {RESULT} FROM test JOIN val USING (probe_id, sid) WHERE {_UNIT} < 0.1")
def side_pruning_raw(spark, sf):
    return result(sg.predicates(sg.side_pruned(*_index(spark, sf), 8, "tail", 0.4), "min", "<", 0.1))


@query("ranked_side_tail_60", f"""WITH {sql_corpus('k2')}, {_ROUTES.replace('route AS', 'route0 AS')}, route AS (SELECT * FROM route0 WHERE q_idx > q_car - ceil(round(0.6 * q_car, 6))), {sql_features()}, {sql_ranked('fp', 'cut')}{sql_tests('as_ties', _TAKEN, 'cut')}""" + sql_down(0.25))
def ranked_side_tail_60(spark, sf):
    """Leaf skipping and predicate-side pruning in one plan."""
    return result(down(by_index(spark, sf, side="tail", keep=0.6, skip=DEFAULT.skip_share), 0.25))


@query("leaves_loaded", f"WITH {sql_corpus('k2')}, {_ROUTES} SELECT side, CAST(keep AS INTEGER) AS keep, probe_id, count(DISTINCT leaf) FILTER (CASE WHEN side = 'tail' THEN q_idx > q_car - ceil(round(keep / 100.0 * q_car, 6)) ELSE q_idx <= ceil(round(keep / 100.0 * q_car, 6)) END) AS leaves FROM route, (VALUES (20), (30), (40), (50), (60), (100)) k(keep), (VALUES ('tail'), ('head')) s(side) GROUP BY ALL")
def leaves_loaded(spark, sf):
    _, probes, bounds = _index(spark, sf)
    routed = sg.routes(probes, bounds, 0.5, 8).select("*", F.explode(F.expr("array(20, 30, 40, 50, 60, 100)")).alias("keep")).select("*", F.explode(F.expr("array('tail', 'head')")).alias("side"))
    n = F.ceil(F.round(F.col("keep") / 100 * F.col("q_car"), 6))
    inside = F.when(F.col("side") == "tail", F.col("q_idx") > F.col("q_car") - n).otherwise(F.col("q_idx") <= n)
    return routed.groupBy("side", "keep", "probe_id").agg(F.count_distinct(F.when(inside, F.col("leaf"))).alias("leaves"))


# ---- baselines ----------------------------------------------------------------------------

_MEAN = "mean AS (SELECT tr.probe_id, tr.sid, CAST(sum(dkey) // count(*) AS BIGINT) AS dist FROM tr JOIN tp USING (probe_id, sid) GROUP BY ALL)"


@query("knn", f"WITH {sql_corpus('k2')}{sql_tests()}, {_MEAN} SELECT probe_id, sid, dist, CAST(r AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY probe_id ORDER BY dist, sid) AS r FROM mean) WHERE r <= 10")
def knn(spark, sf):
    return sg.knn(scan(spark, sf), 10).select("probe_id", "sid", "dist", "rank")


@query("eps_range", f"WITH {sql_corpus('k2')}{sql_tests()}, {_MEAN} SELECT probe_id, sid, dist FROM mean WHERE dist <= 20000000")
def eps_range(spark, sf):
    return sg.within(scan(spark, sf), 20_000_000).select("probe_id", "sid", "dist")


@query("knn_then_trend", f"WITH {sql_corpus('k2')}{sql_tests()}, {_MEAN}, near AS (SELECT probe_id, sid FROM (SELECT *, row_number() OVER (PARTITION BY probe_id ORDER BY dist, sid) AS r FROM mean) WHERE r <= 20) SELECT {RESULT} FROM test JOIN near USING (probe_id, sid) WHERE z <= {-z_critical(0.25)}")
def knn_then_trend(spark, sf):
    return result(down(sg.knn(scan(spark, sf), 20), 0.25))


@query("decompose_vote", f"WITH {sql_corpus('k2')} SELECT probe_id, sid, count(*) AS votes FROM (SELECT *, row_number() OVER (PARTITION BY probe_id, q_idx ORDER BY dkey, sid) AS r FROM tp) WHERE r <= 5 GROUP BY ALL")
def decompose_vote(spark, sf):
    return sg.decompose_vote(_points(spark, sf), 5)


@query("concat_knn", f"""WITH {sql_corpus('k2w')}, seq AS (SELECT sid, v, row_number() OVER (PARTITION BY sid ORDER BY frame, pos) AS k FROM pt),
d AS (SELECT p.sid AS probe_id, t.sid AS sid, CAST((1000 * sum((p.v - t.v) * (p.v - t.v))) // count(*) AS BIGINT) AS dist FROM seq p JOIN seq t ON p.k = t.k AND p.sid <> t.sid WHERE p.sid IN (SELECT sid FROM probe) GROUP BY ALL)
SELECT probe_id, sid, dist, CAST(r AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY probe_id ORDER BY dist, sid) AS r FROM d) WHERE r <= 5""")
def concat_knn(spark, sf):
    joined = ex.to_series(corpus(spark, sf, "k2w")).select("sid", F.filter(F.flatten(F.transform("episodes", lambda e: e["vals"])), lambda x: x.isNotNull()).alias("v"))
    few = joined.select("sid").distinct().orderBy("sid").limit(BATCH)
    probes = joined.join(F.broadcast(few), "sid").select(F.col("sid").alias("probe_id"), F.col("v").alias("q"))
    n = F.least(F.size("q"), F.size("v"))
    total = F.aggregate(F.zip_with(F.slice("q", 1, n), F.slice("v", 1, n), lambda a, b: (a - b) * (a - b)), F.lit(0).cast("bigint"), lambda s, x: s + x)
    pairs = joined.crossJoin(F.broadcast(probes)).where("sid <> probe_id").withColumn("total", 1000 * total)  # the batch against all series
    pairs = pairs.withColumn("dist", ((F.col("total") - F.col("total") % n) / n).cast("bigint"))
    return pairs.withColumn("rank", F.row_number().over(Window.partitionBy("probe_id").orderBy("dist", "sid"))).where("rank <= 5").select("probe_id", "sid", "dist", "rank")


@query("impute_knn", f"""WITH {sql_corpus('k2')}, span AS (SELECT sid, unnest(range(a, b + 1)) AS slot FROM (SELECT sid, min(start) AS a, max(start) + 7 AS b FROM ep GROUP BY sid)),
val AS (SELECT sid, frame * 8 + pos AS slot, v FROM pt),
fill AS (SELECT span.sid, span.slot, last_value(v IGNORE NULLS) OVER (PARTITION BY span.sid ORDER BY span.slot ROWS UNBOUNDED PRECEDING) AS v FROM span LEFT JOIN val ON val.sid = span.sid AND val.slot = span.slot),
d AS (SELECT p.sid AS probe_id, t.sid AS sid, CAST((1000 * sum((p.v - t.v) * (p.v - t.v))) // count(*) AS BIGINT) AS dist FROM fill p JOIN fill t ON p.slot = t.slot AND p.sid <> t.sid WHERE p.sid IN (SELECT sid FROM probe) AND p.v IS NOT NULL AND t.v IS NOT NULL GROUP BY ALL)
SELECT probe_id, sid, dist, CAST(r AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY probe_id ORDER BY dist, sid) AS r FROM d) WHERE r <= 5""")
def impute_knn(spark, sf):
    flat = corpus(spark, sf, "k2")
    cells = flat.select("sid", "start", F.posexplode("vals").alias("pos", "v")).select("sid", (F.col("start") + F.col("pos")).alias("slot"), "v").where("v is not null")
    span = flat.groupBy("sid").agg(F.explode(F.sequence(F.min("start"), F.max(F.col("start") + 7))).alias("slot"))
    line = Window.partitionBy("sid").orderBy("slot").rowsBetween(Window.unboundedPreceding, 0)
    full = span.join(cells, ["sid", "slot"], "left").select("sid", "slot", F.last("v", True).over(line).alias("v")).where("v is not null")
    few = flat.select("sid").distinct().orderBy("sid").limit(BATCH)
    probes = full.join(F.broadcast(few), "sid").select(F.col("sid").alias("probe_id"), "slot", F.col("v").alias("q"))
    # the batch is broadcast by slot: no exchange of a slot that all series share
    pairs = full.join(F.broadcast(probes), "slot").where("sid <> probe_id").groupBy("probe_id", "sid").agg(F.sum((F.col("q") - F.col("v")) * (F.col("q") - F.col("v"))).alias("t"), F.count(F.lit(1)).alias("n"))
    pairs = pairs.withColumn("dist", F.expr("(1000 * t) div n"))
    return pairs.withColumn("rank", F.row_number().over(Window.partitionBy("probe_id").orderBy("dist", "sid"))).where("rank <= 5").select("probe_id", "sid", "dist", "rank")


# ---- measures and workloads ---------------------------------------------------------------


def sql_recall(exact: str, found: str) -> str:
    """DuckDB: per probe the sizes, hits, recall, precision and F1 of an approximate test against an exact one."""
    hit = "count(CASE WHEN e.sid IS NOT NULL AND a.sid IS NOT NULL THEN 1 END)"
    return f"""ex AS (SELECT probe_id, sid FROM {exact} WHERE z <= {-z_critical(0.05)}), ap AS (SELECT probe_id, sid FROM {found} WHERE z <= {-z_critical(0.25)})
SELECT probe_id, count(e.sid) AS n_exact, count(a.sid) AS n_found, {hit} AS n_hit, round({hit} / count(e.sid), 6) AS recall, CASE WHEN count(a.sid) > 0 THEN round({hit} / count(a.sid), 6) END AS "precision", round(2 * {hit} / (count(e.sid) + count(a.sid)), 6) AS f1
FROM ex e FULL JOIN ap a USING (probe_id, sid) GROUP BY probe_id HAVING count(e.sid) > 0"""


@query("recall_report", f"{_INDEXED}{sql_tests(tag='x')}, {sql_recall('testx', 'test')}")
def recall_report(spark, sf):
    """Shared batch by the index against the full scan."""
    return sg.recall(down(scan(spark, sf), 0.05), down(by_index(spark, sf), 0.25))


_SHIFTS = (0, 1, 2, 3, 4)
_SHIFTED = "\n".join(
    f""", sd{k} AS (SELECT p.sid AS probe_id, t.sid AS sid, p.frame AS frame, CAST((1000 * sum((p.v - t.v) * (p.v - t.v))) // count(*) AS BIGINT) AS dkey FROM pt p JOIN pt t ON p.frame = t.frame AND p.pos = t.pos + {k} AND p.sid <> t.sid WHERE p.sid IN (SELECT sid FROM probe) AND {k} < 4 GROUP BY ALL),
sp{k} AS (SELECT d.*, q.idx AS q_idx, q.car AS q_car, t.car AS t_car FROM sd{k} d JOIN ep q ON q.sid = d.probe_id AND q.frame = d.frame JOIN ep t ON t.sid = d.sid AND t.frame = d.frame){sql_tests(source=f"sp{k}", tag=str(k))}"""
    for k in _SHIFTS
)


@query("misalignment_sweep", f"WITH {sql_corpus('k2')}{_SHIFTED}, truth AS (SELECT probe_id, sid FROM test0 WHERE z <= {-z_critical(0.05)}) " + " UNION ALL ".join(f"SELECT {k} AS shifted, count(*) AS found, count(t.sid) AS hit, round(count(t.sid) / (SELECT count(*) FROM truth), 6) AS recall FROM (SELECT probe_id, sid FROM test{k} WHERE z <= {-z_critical(0.25)}) f LEFT JOIN truth t USING (probe_id, sid)" for k in _SHIFTS))
def misalignment_sweep(spark, sf):
    """Targets moved by some slots against the exact answer without a shift; the half-frame shift leaves no match."""
    flat = corpus(spark, sf, "k2")
    probes = st.probes_of(flat, BATCH)
    keys = ["probe_id", "sid"]
    exact = written(down(sg.full_scan(flat, probes, 8), 0.05).select(*keys, F.lit(1).alias("e")), "truth")
    total, out = exact.count(), None
    for k in _SHIFTS:
        one = down(sg.full_scan(ex.shift(flat, k), probes, 8), 0.25).join(exact, keys, "left")
        one = one.groupBy().agg(F.count(F.lit(1)).alias("found"), F.count("e").alias("hit")).select(F.lit(k).alias("shifted"), "found", "hit", F.round(F.col("hit") / total, 6).alias("recall"))
        out = one if out is None else out.unionByName(one)
    return out


#: Trails of the customers: the totals of their episodes in time.
_TOTALS = f"""WITH {sql_corpus('k4')}, total AS (SELECT ep.sid AS sid, ep.frame AS frame, max(car) AS car, CAST(sum(v) AS BIGINT) AS d FROM ep JOIN pt ON pt.sid = ep.sid AND pt.frame = ep.frame GROUP BY ALL)"""
_OWN = "own AS (SELECT sid AS probe_id, sid, frame, d AS dkey, car AS q_car, car AS t_car FROM total)"


def totals(spark: SparkSession, sf: str) -> DataFrame:
    """(sid, d, t, lens): the trail of each customer's episode totals, with starts and lengths."""
    total = F.aggregate("vals", F.lit(0).cast("bigint"), lambda s, x: s + F.coalesce(x, F.lit(0)))
    rows = corpus(spark, sf, "k4").select("sid", F.struct("idx", total.alias("d"), "start", F.col("len").cast("bigint").alias("len")).alias("c")).groupBy("sid").agg(F.sort_array(F.collect_list("c")).alias("c"))
    return rows.selectExpr("sid", "c.d AS d", "c.start AS t", "c.len AS lens")


@query("worked_examples", f"{_TOTALS}, {_OWN}{sql_tests(source='own', tag='g', min_points=2)}{sql_tests('drop', source='own', tag='d', min_points=2)} " + " UNION ALL ".join(f"SELECT '{name}' AS example, sid, CAST(s AS BIGINT) AS s, CAST(n AS BIGINT) AS n, CAST(g AS BIGINT) AS g, round(var, 6) AS var, round(z, 6) AS z, strict FROM test{tag}" for name, tag in (("gapped", "g"), ("dropped", "d"))))
def worked_examples(spark, sf):
    """Both variances of the trend test, and the strict test, on every customer's trail of two totals at least."""
    rows = totals(spark, sf).where("size(d) >= 2")
    gaps = trend.gap_points(F.col("t"), F.col("lens"), 4)
    rows = rows.withColumns({"s": trend.mk_s(F.col("d")), "n": F.size("d").cast("bigint"), "g": F.aggregate(gaps, F.lit(0).cast("bigint"), lambda a, x: a + x), "strict": trend.is_strict(F.col("d")), "ties": trend.tie_term(F.col("d"))})
    out = None
    for name, how in (("gapped", "as_ties"), ("dropped", "drop")):
        var = trend.mk_var(F.col("n"), F.col("g"), F.col("ties"), how)
        one = rows.select(F.lit(name).alias("example"), "sid", "s", "n", "g", F.round(var, 6).alias("var"), F.round(trend.mk_z(F.col("s"), var), 6).alias("z"), "strict")
        out = one if out is None else out.unionByName(one)
    return out


@query("gridded_trail", f"{_TOTALS}, span AS (SELECT sid, min(frame) AS f0, max(frame) AS f1 FROM total GROUP BY sid), place AS (SELECT sid, f0, unnest(range(0, f1 - f0 + 1)) AS p FROM span) SELECT place.sid AS sid, CAST(p AS INTEGER) AS place, CAST(d AS DOUBLE) AS d FROM place LEFT JOIN total ON total.sid = place.sid AND total.frame = f0 + p")
def gridded_trail(spark, sf):
    """Every customer's trail of totals on the grid of its episodes, null at gap points."""
    return totals(spark, sf).select("sid", F.posexplode(trend.gridded(F.col("d"), trend.gap_points(F.col("t"), F.col("lens"), 4))).alias("place", "d"))


# ---- relational demonstrations ------------------------------------------------------------


@query("rel_rollup_nation", f"{_FULL} SELECT r_name, n_name, count(*) AS n FROM test JOIN supplier ON s_suppkey = sid JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey WHERE z <= {-z_critical(0.05)} GROUP BY ROLLUP (r_name, n_name)")
def rel_rollup_nation(spark, sf):
    t = lambda n: spark.read.parquet(f"{sf}/{n}.parquet")
    rows = down(scan(spark, sf), 0.05).join(t("supplier"), F.col("sid") == F.col("s_suppkey")).join(F.broadcast(t("nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@query("rel_asof_last_episode", f"WITH {sql_corpus('k2')} SELECT o.l_orderkey, o.l_linenumber, o.l_suppkey AS sid, o.l_partkey, o.slot, max(e.start) AS last_start FROM (SELECT *, CAST(epoch_us(l_shipdate) // {WEEK * 1_000_000} AS BIGINT) AS slot FROM lineitem) o LEFT JOIN ep e ON e.sid = o.l_suppkey AND e.start <= o.slot GROUP BY ALL")
def rel_asof_last_episode(spark, sf):
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey", "l_linenumber", F.col("l_suppkey").alias("sid"), "l_partkey", F.expr(f"unix_micros(cast(l_shipdate as timestamp)) div {WEEK * 1_000_000}").alias("slot")).distinct()
    both = lines.withColumns({"last_start": F.lit(None).cast("bigint"), "kind": F.lit(1)}).unionByName(corpus(spark, sf, "k2").select("sid", F.col("start").alias("slot"), F.col("start").alias("last_start"), F.lit(0).alias("kind")), allowMissingColumns=True)
    line = Window.partitionBy("sid").orderBy("slot", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("last_start", F.last("last_start", True).over(line)).where("kind = 1").drop("kind")


@query("rel_json_measure", "SELECT user_id AS sid, count(*) AS n, sum(CAST(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS total FROM events GROUP BY ALL")
def rel_json_measure(spark, sf):
    return spark.read.parquet(f"{sf}/events.parquet").groupBy(F.col("user_id").alias("sid")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.get_json_object("props", "$.k").cast("bigint")).alias("total"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    """Query name -> function of (spark, sf_dir)."""
    from . import experiments, maintenance, reports  # noqa: F401  they register their queries

    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    """Query name -> DuckDB SQL."""
    from . import experiments, maintenance, reports  # noqa: F401  they register their queries

    return dict(SQL)
