"""Index features, text dialect, generated corpora, data source, streams."""

import pytest
from pyspark.sql import functions as F

from gapseries import workloads as w
from gapseries.operators import extract as ex
from gapseries.operators import features as ft
from gapseries.operators import structure as st
from gapseries.plans import dialect
from gapseries.plans import strategies as sg
from gapseries.sources import walk
from gapseries.streaming import live


def test_histograms_sum_to_one_and_codes_give_the_table_distance(spark):
    flat = walk.random_walk(spark, 6, 5, 16)
    hist = ft.histograms(flat, 16, 2, 4).cache()
    assert all(abs(sum(r["hist"]) - 1) < 1e-9 and len(r["hist"]) == 4 for r in hist.collect())
    book = ft.frequent_codebook(hist, 4)
    codes = {(r["sid"], r["idx"]): r["codes"] for r in ft.encode(hist, book).collect()}
    assert all(0 <= c < len(book) for x in codes.values() for c in x)
    luts = ft.lookup_tables(hist.where("sid = 0"), book)
    by = {(r["sid"], r["idx"], r["piece"]): r["hist"] for r in hist.collect()}
    both = ft.encode(hist.where("sid = 1"), book).crossJoin(luts).select("idx", "q_idx", ft.lut_distance(F.col("lut"), F.col("codes")).alias("d"))
    for r in both.collect():
        d = sum((x - y) ** 2 for p in range(2) for x, y in zip(by[(0, r["q_idx"], p)], book[codes[(1, r["idx"])][p]])) ** 0.5
        assert r["d"] == pytest.approx(d)
    assert len(ft.kmeans_codebook(hist, 3)) == 3


def test_dialect():
    q = dialect.parse("CONVERGE c TO EACH OF b BY STATISTICAL(0.25) WITHIN 3..9 IF STRUCTURE >= 0.5 IF MIN(TRAIL[2..4]) < 0.1 TOP 7")
    assert (q.batch, q.alpha, q.within, q.structure, q.top, q.side) == (True, 0.25, (3, 9), (">=", 0.5), 7, "tail")
    assert (q.measures[0].first, q.measures[0].last) == (2, 4)
    assert dialect.parse("converge c to 5 by strict").mode == "strict"
    for bad in ("CONVERGE c BY STRICT", "CONVERGE c TO 5 BY LUCK", "CONVERGE c TO 5 BY STRICT IF", "CONVERGE c TO 5 BY STRICT ; DROP"):
        with pytest.raises(ValueError):
            dialect.parse(bad)


def test_generated_walks_are_stable_and_valid(spark):
    a, b = (walk.random_walk(spark, 5, 4, 8).orderBy("sid", "idx").collect() for _ in range(2))
    assert a == b and len(a) == 20
    assert ex.validate(walk.random_walk(spark, 5, 4, 8)).count() == 0
    walk.register(spark)
    rows = spark.read.format("gapseries_walk").option("n_series", 6).option("car", 3).option("m", 4).load()
    assert rows.count() == 18 and rows.where("size(vals) <> len").count() == 0


def test_planted_series_move_as_planted(spark):
    flat = walk.random_walk(spark, 11, 12, 8, rest=2)
    starts = flat.where("sid = 0").select("idx", "start")
    flat = ex.numbered(flat.drop("start").join(starts, "idx").select("sid", "start", "len", "vals"))
    moved = walk.planted(flat, 0)
    rows = {r["sid"]: r["s"] for r in sg.full_scan(moved, st.probes_of(moved, ids=[0]), 8, "drop").collect()}
    assert rows[5] < 0 and rows[10] < 0
    assert rows[5] < rows[2] and rows[1] > rows[5]


def test_stream_of_distances_equals_batch(spark, sf, tmp_path):
    flat = w.corpus(spark, sf, "k2")
    points = sg.trail_points(st.probes_of(flat, 1), flat, 8).select("sid", "q_idx", "dkey")
    rows = points.orderBy("q_idx").collect()
    schema = points.schema
    for k in range(3):
        part = [r for r in rows if (r["q_idx"] - 1) * 3 // 60 == k]
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    run = live.live_trails(stream).writeStream.format("memory").queryName("live").option("checkpointLocation", f"{tmp_path}/cp").trigger(availableNow=True).start()
    run.awaitTermination()
    last = spark.sql("SELECT sid, max_by(s, n) AS s, max(n) AS n FROM live GROUP BY sid").collect()
    batch = {r["sid"]: (r["s"], r["n"]) for r in sg.tested(sg.trails(sg.trail_points(st.probes_of(flat, 1), flat, 8), 8), "drop").collect()}
    assert {r["sid"]: (r["s"], r["n"]) for r in last} == batch


def test_stream_grid_equals_batch(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    events.repartition(1).sortWithinPartitions("ts").write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(events.schema).parquet(f"{tmp_path}/in")
    out = live.stream_grid(live.once(stream, "event_id", "ts", "1 day"), "user_id", "ts", F.expr("cast(round(value * 100) as bigint)"), "6 hours", None)
    run = out.writeStream.format("memory").queryName("cells").outputMode("append").option("checkpointLocation", f"{tmp_path}/cp").trigger(availableNow=True).start()
    run.awaitTermination()
    closed = {(r["sid"], r["w"]): r["v"] for r in spark.sql("SELECT sid, unix_micros(window.start) AS w, v FROM cells").collect()}
    batch = {(r["sid"], r["slot"] * 21600 * 10**6): r["v"] for r in ex.grid(events, "user_id", "ts", F.expr("cast(round(value * 100) as bigint)"), 21600).collect()}
    assert closed and all(batch[k] == v for k, v in closed.items())


def test_queries_without_sql_search_with_the_whole_batch(spark, sf):
    from gapseries import workloads as w
    from gapseries.operators import structure as st

    probes = {r[0] for r in st.probes_of(w.corpus(spark, sf, "k2"), w.BATCH).select("probe_id").distinct().collect()}
    found = {r[0] for r in w.queries()["trend_variants"](spark, sf).select("probe_id").distinct().collect()}
    assert len(probes) > 5 and len(found) > 5 and found <= probes


def test_trend_variants_in_batches_equal_the_column_expressions(spark):
    import random

    from pyspark.sql import functions as F

    from gapseries.functions import trend, trendbatch

    r = random.Random(3)
    rows = [(1, i, 0.5, r.randrange(-20, 20), 10.0 + i, [r.randrange(9) * (k + 1) for k in range(r.choice((2, 3, 4, 7, 12)))]) for i in range(40)] + [(1, 99, 0.0, 0, 5.0, [4, 4, 4, 4])]
    df = spark.createDataFrame(rows, "probe_id bigint, sid bigint, z double, s bigint, var double, d array<bigint>")
    white = df.withColumn("white", trend.trend_free_prewhitened(F.col("d")))
    z = trend.mk_z(trend.mk_s(F.col("white")), trend.mk_var(F.size("white"), F.lit(0), trend.tie_term(F.col("white")), "drop"))
    plain = {x[0]: (x[1], x[2]) for x in white.select("sid", F.round(trend.mk_z(F.col("s"), F.col("var") * trend.variance_factor(F.col("d"))), 6), F.round(z, 6)).collect()}
    batch = {x[0]: (x[1], x[2]) for x in trendbatch.variants(df).select("sid", F.round("z_autocorr", 6), F.round("z_prewhitened", 6)).collect()}
    assert batch == plain


def test_times_report_runs_plans_of_one_kind_on_all_series_once(spark, sf, monkeypatch):
    from gapseries import reports

    files = []
    monkeypatch.setattr(reports, "seconds", lambda df: (files.append(df.inputFiles()), df.write.format("noop").mode("overwrite").save())[0] or 1.0)
    out = reports.times_report(spark, sf).collect()
    assert len(out) == 15
    whole = [f for f in files if f and not any("corpus-warm" in x or "index-warm" in x for x in f)]
    assert len(whole) == 15
