"""Worked examples, invariants of the strategies, and every SQL-backed query at the smallest size."""

import glob
import os

import pytest
from pyspark.sql import functions as F

from gapseries import workloads as w
from gapseries.functions import trend
from gapseries.operators import extract as ex
from gapseries.operators import structure as st
from gapseries.plans import strategies as sg


@pytest.fixture(scope="module")
def duck(sf):
    import duckdb

    con = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return con


def plain(rows):
    return sorted((tuple(round(v, 6) if isinstance(v, float) else v if isinstance(v, (int, str, bool, type(None))) else float(v) for v in r) for r in rows), key=repr)


FAST = ["episodes_k2w", "structural_score", "mk_converging_as_ties", "strict_converging", "theil_sen", "shared_batch", "ranked_batch", "side_pruning_tail_40", "side_pruning_head_40", "knn", "recall_report", "leaf_scores", "match_kinds", "worked_examples", "gridded_trail"]


@pytest.mark.parametrize("name", FAST)
def test_query_equals_sql(spark, sf, duck, name):
    df = w.queries()[name](spark, sf)
    cur = duck.execute(w.oracle_sql()[name])
    columns = [d[0] for d in cur.description]
    assert sorted(columns) == sorted(df.columns)
    assert plain(df.select(*columns).collect()) == plain(cur.fetchall())


MOVED = ["allen_relations", "broken_series", "explain_plan", "gridded_trail", "worked_examples"]


@pytest.mark.parametrize("name", MOVED)
def test_query_reads_a_table_and_equals_sql(spark, sf, duck, name):
    assert w.queries()[name](spark, sf).inputFiles()
    test_query_equals_sql(spark, sf, duck, name)


def one(spark, expression, **columns):
    return spark.range(1).select(expression.alias("x")).first()["x"]


def array(*values):
    return F.array(*(F.lit(float(v)) for v in values))


def test_gap_variance_of_the_worked_example_follows_the_formula(spark):
    # nine grid points with six gaps give 63.67; a tied group of seven would give 47.67
    f = lambda t: t * (t - 1) * (2 * t + 5)
    assert (f(9) - f(6)) / 18 == pytest.approx(63.6667, abs=1e-4)
    assert (f(9) - f(7)) / 18 == pytest.approx(47.6667, abs=1e-4)
    assert one(spark, trend.mk_var(F.lit(3), F.lit(6), F.lit(0))) == pytest.approx(63.6667, abs=1e-4)


@pytest.mark.parametrize("values, strict, s", [((), False, 0), ((1,), False, 0), ((2, 1), True, -1), ((1, 2), False, 1), ((1, 1, 1), False, 0), ((3, 2, 2), False, -2), ((5, 4, 3, 2), True, -6)])
def test_short_trails(spark, values, strict, s):
    d = array(*values) if values else F.array().cast("array<double>")
    assert one(spark, trend.is_strict(d)) is strict
    assert one(spark, trend.mk_s(d)) == s


@pytest.mark.parametrize("n, g, z", [(15, 0, 5.147), (15, 15, 1.989), (15, 16, 1.909), (15, 1000, 0.046)])
def test_power_bound(n, g, z):
    assert trend.max_abs_z(n, g) == pytest.approx(z, abs=1e-3)


def test_theil_sen_of_the_worked_example(spark):
    t = F.array(*(F.lit(x) for x in (20, 3092, 8212)))
    assert one(spark, trend.theil_sen(array(3.2, 1.9, 0), t)) == pytest.approx(-0.000390625)


def test_overlap_needs_more_than_the_least_share(spark):
    f = lambda a, b, c, d: one(spark, st.overlap_fraction(*map(F.lit, (a, b, c, d))))
    assert f(0, 4, 2, 6) == 0.5
    assert f(0, 4, 4, 8) == 0


def flat(spark, rows):
    return ex.numbered(spark.createDataFrame(rows, "sid bigint, start bigint, len int, vals array<bigint>"))


def test_structural_score_of_two_of_three_episodes(spark):
    rows = [(s, k * 10, 4, [1, 2, 3, 4]) for s, ks in ((1, (0, 1, 2)), (2, (0, 1, 5))) for k in ks]
    f = flat(spark, rows)
    points = sg.trail_points(st.probes_of(f, ids=[1]), f, 4)
    assert sg.trails(points, 4).first()["structure"] == pytest.approx(4 / 6)


def test_probe_against_itself_is_excluded_and_copies_are_never_strict(spark):
    rows = [(s, k * 10, 4, [k, 2, 3, 4]) for s in (1, 2) for k in range(4)]
    f = flat(spark, rows)
    out = sg.full_scan(f, st.probes_of(f, ids=[1]), 4).collect()
    assert [(r["sid"], r["strict"], r["s"]) for r in out] == [(2, False, 0)]


def test_nearest_neighbour_and_convergence_pick_different_series(spark):
    probe = [(1, k * 10, 2, [100, 100]) for k in range(5)]
    near = [(2, k * 10, 2, [100 + k + 1] * 2) for k in range(5)]
    converging = [(3, k * 10, 2, [200 - 20 * k] * 2) for k in range(5)]
    f = flat(spark, probe + near + converging)
    rows = sg.full_scan(f, st.probes_of(f, ids=[1]), 2)
    assert sg.knn(rows, 1).first()["sid"] == 2
    assert [r["sid"] for r in rows.where("strict").collect()] == [3]


def test_strategy_invariants(spark, sf):
    f = w.corpus(spark, sf, "k2")
    probes = st.probes_of(f, 3)
    bounds = sg.leaf_bounds(f, 8)
    leafed = sg.with_leaves(f, bounds)
    key = lambda rows: sorted((r["probe_id"], r["sid"], r["s"]) for r in rows.collect())
    exact = key(sg.full_scan(f, probes, 8))
    assert key(sg.indexed(leafed, probes, bounds, 8)) == exact
    leaves = [len(sg.needed_leaves(sg.routes(sg.kept_episodes(probes, "tail", k), bounds, 0.5, 8))) for k in (0.2, 0.4, 0.6, 1.0)]
    assert leaves == sorted(leaves)
    everything = sg.ranked_batch(leafed, probes, bounds, 8, skip=0.0, structure_min=0.0)
    assert {x[:2] for x in exact} <= {x[:2] for x in key(everything)}


@pytest.mark.parametrize("measures, side", [(["min"], "tail"), (["max"], "head"), (["median"], "none"), (["min", "max"], "both"), ([], "none")])
def test_side_rule(measures, side):
    assert sg.side_of(measures) == side


def test_fills(spark):
    gaps = F.array(F.lit(None).cast("bigint"), F.lit(2), F.lit(None).cast("bigint"), F.lit(4))
    assert one(spark, ex.filled(gaps, "zero")) == [0, 2, 0, 4]
    assert one(spark, ex.filled(gaps, "locf")) == [None, 2, 2, 4]
    assert one(spark, ex.filled(gaps, "linear")) == [2.0, 2.0, 3.0, 4.0]
    assert one(spark, ex.filled(gaps, "mean")) == [3.0, 2.0, 3.0, 4.0]


def test_validation_names_broken_rules(spark):
    rows = [(1, 0, 2, 1, 0, 4, [1, 2, 3, 4]), (1, 0, 2, 2, 2, 4, [1, 2, 3, 4]), (2, 9, 1, 1, 0, 2, [1])]
    f = spark.createDataFrame(rows, "sid bigint, t0 bigint, car int, idx int, start bigint, len int, vals array<bigint>")
    assert sorted(r["violation"] for r in ex.validate(f).collect()) == ["overlaps_previous", "starts_before_series"]
