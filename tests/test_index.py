"""Stored index, trend variants and SQL functions against plain Python or the exact plan."""

from statistics import NormalDist, median

import pytest
from pyspark.sql import functions as F

from gapseries.functions import sqlapi, trend
from gapseries.operators import structure as st
from gapseries.plans import index as ix
from gapseries.sources import walk


@pytest.fixture(scope="module")
def flat(spark):
    return walk.random_walk(spark, 20, 6, 16).cache()


def keys(rows):
    return sorted((r["sid"], r["start"]) for r in rows.select("sid", "start").collect())


def test_append_and_split_keep_every_row_once(spark, flat, tmp_path):
    index = ix.build(flat.where("sid < 10"), f"file://{tmp_path}/a", 16, 2, 4, leaves=4, share=1.0)
    assert ix.opened(spark, index.path) == index
    late = flat.where("sid >= 10 OR idx > 100")
    grown = ix.append(spark, index, late)
    assert keys(ix.rows(spark, grown)) == keys(flat) and len(keys(ix.rows(spark, index))) == 60
    cut = ix.balanced(spark, ix.split(spark, grown, 0), 1.1)
    assert cut.version > grown.version and keys(ix.rows(spark, cut)) == keys(flat)
    for leaf, low, high in zip(cut.ids, [None, *cut.lows], [*cut.lows, None]):
        starts = [r["start"] for r in ix.rows(spark, cut, [leaf]).select("start").collect()]
        assert all((low is None or x >= low) and (high is None or x < high) for x in starts)
    assert {r["sid"]: r["car"] for r in ix.cardinalities(spark, cut).collect()} == {i: 6 for i in range(20)}
    assert ix.stats(spark, cut).agg(F.sum("n")).first()[0] == 120
    with pytest.raises(RuntimeError):
        ix.append(spark, index, late)


def test_lookup_does_not_depend_on_leaves_or_batches(spark, flat, tmp_path):
    probes = st.probes_of(flat, 2)
    one = ix.build(flat, f"file://{tmp_path}/one", 16, 2, 4, leaves=1, share=1.0)
    many = ix.split(spark, ix.build(flat, f"file://{tmp_path}/many", 16, 2, 4, leaves=6, share=1.0), 2)
    get = lambda i, **k: {tuple(r) for r in ix.lookup(spark, i, probes, **k).drop("leaf").collect()}
    assert get(one) == get(many) and get(one)
    near = get(one, policy="local_topk", k=2)
    assert near <= get(one) and near
    again = ix.append(spark, one, flat.withColumn("sid", F.col("sid") + 100).where("sid = 103"))
    twin = {(q, d) for _, s, q, *_, d in [(r["probe_id"], r["sid"], r["q_idx"], r["dkey"]) for r in ix.lookup(spark, again, probes).where("probe_id = 0 AND sid = 103").collect()]}
    same = {(r["q_idx"], r["dkey"]) for r in ix.lookup(spark, again, probes).where("probe_id = 0 AND sid = 3").collect()}
    assert twin == same
    with pytest.raises(ValueError):
        ix.lookup(spark, one, probes, "some")


def test_empty_index(spark, flat, tmp_path):
    index = ix.build(flat.where("false"), f"file://{tmp_path}/none", 16, 2, 4, share=1.0)
    assert index.ids == [0]
    grown = ix.append(spark, index, flat)
    assert len(keys(ix.rows(spark, grown))) == 120


def brute_factor(d):
    n = len(d)
    slopes = [(d[j] - d[i]) / (j - i) for i in range(n) for j in range(i + 1, n)]
    slope = median(slopes) if slopes else 0.0
    x = [v - slope * i for i, v in enumerate(d)]
    rank = [sum(y < v for y in x) + (sum(y == v for y in x) + 1) / 2 for v in x]
    dev = [r - (n + 1) / 2 for r in rank]
    total = sum(v * v for v in dev)
    if n < 3 or total == 0:
        return 1.0
    out = 0.0
    for k in range(1, n):
        rho = sum(dev[i] * dev[i + k] for i in range(n - k)) / total
        if abs(rho) > NormalDist().inv_cdf(0.975) / n**0.5:
            out += (n - k) * (n - k - 1) * (n - k - 2) * rho
    factor = 1 + 2 * out / (n * (n - 1) * (n - 2))
    return factor if factor > 0 else 1.0


def test_variance_factor_and_prewhitening(spark):
    trails = [[9.0, 8.5, 8.7, 8.0, 5.0, 4.5, 4.6, 4.4, 1.0], [1.0, 5.0, 1.0, 5.0, 1.0, 5.0, 1.0, 5.0], [3.0], [3.0, 1.0], [2.0, 2.0, 2.0], [5.0, 4.0, 3.0, 2.0]]
    rows = spark.createDataFrame([(i, t) for i, t in enumerate(trails)], "k INT, d ARRAY<DOUBLE>")
    rows = rows.withColumn("f", trend.variance_factor(F.col("d"))).withColumn("w", trend.trend_free_prewhitened(F.col("d")))
    for r in rows.collect():
        assert r["f"] == pytest.approx(brute_factor(r["d"])), r["d"]
        assert len(r["w"]) == len(r["d"]) - 1
        if r["d"] == trails[-1]:
            assert [b - a for a, b in zip(r["w"], r["w"][1:])] == pytest.approx([-1.0, -1.0])


def test_sql_functions(spark):
    sqlapi.register(spark)
    d = "array(3.2D, 1.9D, 0D)"
    r = spark.sql(f"SELECT trail_s({d}) s, trail_var({d}, 6) v, trail_z({d}, 6) z, trail_strict({d}) st, trail_tau({d}) t, trail_z(array(1D), 0) one").first()
    assert (r["s"], round(r["v"], 6), round(r["z"], 6), r["st"], r["t"], r["one"]) == (-3, 63.666667, -0.250654, True, -1.0, 0.0)
    points = spark.createDataFrame([(1, s, i, (10 - i) if s == 5 else i) for s in (5, 6) for i in range(8)], "probe_id BIGINT, sid BIGINT, q_idx INT, dkey BIGINT")
    out = spark.sql("SELECT * FROM converging(TABLE({p}) PARTITION BY (probe_id, sid) ORDER BY (q_idx), 0.05)", p=points).collect()
    assert [(x["sid"], x["n"], x["s"]) for x in out] == [(5, 8, -28)]


def test_exact_scan_of_a_stored_corpus_has_no_exchange_of_pairs(spark, sf):
    from gapseries import workloads as w
    from gapseries.plans import strategies as sg

    flat = w.corpus(spark, sf, "k2")
    probes = st.local_probes(spark, w.batch_of(spark, sf), st.uniform_length(flat))
    plan = sg.full_scan(flat, probes, 8)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange hashpartitioning" not in plan and "BroadcastExchange" in plan
    loose = flat.select("*").repartition(3)  # not bucketed: one exchange, of numbers only
    pairs = [line for line in sg.full_scan(loose, probes, 8)._jdf.queryExecution().executedPlan().toString().split("\n") if "Exchange hashpartitioning" in line]
    assert len(pairs) == 1 and "probe_id" in pairs[0]


def test_only_the_wanted_leaves_are_read(spark, sf):
    from gapseries import workloads as w

    index = w.stored_index(spark, sf)
    rows = w.batch_of(spark, sf)
    chosen = ix.selection(index, rows, side="tail", keep=0.2)
    assert 0 < len(chosen.leaves) < len(index.ids)
    some = ix.rows(spark, index, [index.ids[i] for i in chosen.leaves])
    folders = {r[0].split("leaf=")[1].split("/")[0] for r in some.select("_metadata.file_path").distinct().collect()}
    assert folders <= {str(index.ids[i]) for i in chosen.leaves}
    plan = some._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "leaf" in plan.split("PartitionFilters: [")[1].split("]")[0]


def test_trails_depend_on_the_direction(spark, flat):
    from gapseries.plans import strategies as sg

    probes = st.probes_of(flat, 2)
    found = {(r["probe_id"], r["sid"]): r["t"] for r in sg.trails(sg.trail_points(probes, flat, 16), 16).collect()}
    assert found[(0, 1)] != found[(1, 0)]


def test_binary_search_finds_the_leaf(spark):
    from bisect import bisect_right

    from gapseries.plans import strategies as sg

    for lows in ([], [5], [1, 4, 4, 9], list(range(0, 200, 3))):
        got = spark.range(-5, 210).select("id", sg.leaf_of(F.col("id"), lows).alias("leaf")).collect()
        assert all(r["leaf"] == bisect_right(lows, r["id"]) for r in got)
