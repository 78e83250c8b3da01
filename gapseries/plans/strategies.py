"""Execution strategies for convergence queries and the baselines that they are compared with.

Every strategy is one declarative plan: scan (possibly of some leaves), overlap join with the
broadcast probes, distance, trail per (probe, series), trend, filters. They differ in the leaves
and probe episodes that enter. A single probe is a batch of one.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import trend
from ..operators import structure as st
from ..settings import DEFAULT, z_critical
from . import routing


def matches(probes: DataFrame, flat: DataFrame, m: int, overlap_min: float = DEFAULT.overlap_min, on: tuple[str, ...] = (), structure_min: float = 0.0) -> DataFrame:
    """Every overlapping pair with its distance and without values: what leaves the scan is a few numbers a pair."""
    pairs = st.overlap_pairs(probes, flat, overlap_min, m, on, structure_min).withColumn("dkey", st.distance_key(st.uniform_length(flat)))
    return pairs.select("probe_id", "sid", "q_idx", "idx", "q_start", "q_len", "q_car", "car", "start", "ov", "dkey")


def trail_points(probes: DataFrame, flat: DataFrame, m: int, overlap_min: float = DEFAULT.overlap_min, matching: str = "per_probe", on: tuple[str, ...] = (), structure_min: float = 0.0) -> DataFrame:
    """(probe_id, sid, q_idx, q_start, q_len, q_car, car, dkey) of every matched probe episode."""
    pairs = matches(probes, flat, m, overlap_min, on, structure_min)
    # of episodes of one length a probe episode shares more than half with one at most
    single = matching == "per_probe" and overlap_min >= 0.5 and st.uniform_length(flat) is not None and st.uniform_length(flat) == st.uniform_length(probes, "q_len")
    matched = pairs if single else st.resolve(pairs, matching)
    return matched.where("dkey is not null").select("probe_id", "sid", "q_idx", "q_start", "q_len", "q_car", "car", "dkey")


def trails(points: DataFrame, m: int, expected: str = "q_car") -> DataFrame:
    """One row per (probe, series): ordered distances, their times, counts of values and gap points, structural score.

    One grouping serves trail and trend; over a corpus bucketed by series it needs no exchange.
    """
    span = f"(max(q_start) - min(q_start)) div {m} + 1 - count(1)"
    on_grid = f"min(q_len) = {m} AND max(q_len) = {m} AND min(pmod(q_start, {m})) = max(pmod(q_start, {m}))"
    rows = points.groupBy("probe_id", "sid").agg(
        F.expr("sort_array(collect_list(struct(q_idx, q_start, q_len, dkey)))").alias("cells"), F.expr("int(count(1))").alias("n"), F.max(expected).alias("q_car"), F.max("car").alias("t_car"), F.expr(on_grid).alias("on_grid"), F.expr(span).alias("span")
    )
    rows = rows.selectExpr(
        "probe_id", "sid", "q_car", "t_car", "transform(cells, c -> c.dkey) AS d", "transform(cells, c -> c.q_start) AS t", "transform(cells, c -> c.q_len) AS lens", "transform(cells, c -> c.q_idx) AS q_idx",
        "n", "least(1.0D, 2 * n / (q_car + t_car)) AS structure", "on_grid", "span",
    )
    # on a grid of episode lengths the gap points are what the trail's span leaves
    gaps = f"aggregate(zip_with(zip_with(slice(t, 1, size(t) - 1), slice(t, 2, size(t)), (a, b) -> b - a), slice(lens, 1, size(t) - 1), (x, k) -> greatest(0L, bigint(floor((x - k) / {m})))), 0L, (a, x) -> a + x)"
    return rows.withColumn("g", F.expr(f"CASE WHEN on_grid THEN span ELSE {gaps} END")).drop("on_grid", "span")


def tested(rows: DataFrame, gap_variance: str = "as_ties") -> DataFrame:
    """Trails with S, variance, Z and the strict verdict."""
    # the generator keeps later filters from computing the quadratic part once more
    rows = rows.select("*", F.expr(f"inline(array(struct({trend.S_SQL} AS s, {trend.TIES_SQL} AS ties, {trend.STRICT_SQL} AS strict)))"))
    return rows.withColumn("var", F.expr(f"({trend.SPREAD_SQL[gap_variance]} - ties) / 18.0D")).withColumn("z", F.expr(trend.Z_SQL))


def filtered(rows: DataFrame, structure_min: float = DEFAULT.structure_min, min_points: int = DEFAULT.min_points) -> DataFrame:
    """Trails with enough structure and points; before the quadratic trend test."""
    return rows.where((F.col("structure") >= structure_min) & (F.col("n") >= min_points))


def full_scan(flat: DataFrame, probes: DataFrame, m: int, gap_variance: str = "as_ties", structure_min: float = DEFAULT.structure_min, min_points: int = DEFAULT.min_points) -> DataFrame:
    """Exact answer: every episode of the corpus meets every probe. Strict questions need two points only, the trend test three."""
    return tested(filtered(trails(trail_points(probes, flat, m, structure_min=structure_min), m), structure_min, min_points), gap_variance)


def able(rows: DataFrame, alpha: float, gap_variance: str = "as_ties") -> DataFrame:
    """Trails that could be significant with their numbers of values and gap points, whatever the distances: before the test."""
    n, g = F.col("n").cast("bigint"), F.col("g")
    var = (trend.spread(n) if gap_variance == "drop" else trend.spread(n + g) - trend.spread(g)) / 18.0
    most = F.when(var > 0, (n * (n - 1) / 2 - 1) / F.sqrt(var)).otherwise(0.0)
    return rows.where(most >= z_critical(alpha) - 1e-9)


def topk(rows: DataFrame, k: int, by: str = "z") -> DataFrame:
    """The ``k`` best of each probe, ranked by z, by the slope, by the last distance or by the structural score; then by series."""
    order = {"z": F.round("z", 6), "slope": F.round(trend.theil_sen(F.transform("d", lambda x: F.sqrt(x / F.lit(1000.0))), F.col("t")), 6), "d_last": F.element_at("d", -1), "structure": -F.round("structure", 6)}[by]
    ranked = rows.withColumn("_by", order).withColumn("rank", F.row_number().over(Window.partitionBy("probe_id").orderBy("_by", "sid")))
    return ranked.where(F.col("rank") <= k).drop("_by")


#: Accuracy of the quantile sketch that places leaf bounds: exact up to as many sampled starts.
BOUND_ACCURACY = 100_000


def sampled(flat: DataFrame, share: float) -> DataFrame:
    """Whole series, chosen by the digest of their id."""
    draw = F.conv(F.substring(F.md5(F.col("sid").cast("string").cast("binary")), 1, 4), 16, 10).cast("int")
    return flat if share >= 1 else flat.where(draw < int(share * 65536))


def leaf_bounds(flat: DataFrame, leaves: int = DEFAULT.leaves, share: float = 1.0) -> list[int]:
    """Start slots that cut the corpus into leaves of equal size, from a sample of whole series."""
    shares = [i / leaves for i in range(1, leaves)]
    cuts = sampled(flat, share).agg(F.percentile_approx("start", shares, BOUND_ACCURACY)).first()[0] if shares else None
    return [int(x) for x in cuts or []]


def leaf_of(start, bounds: list[int]):
    """Leaf number of a start slot: the bounds that are not above it, by binary search in one constant array."""
    if not bounds:
        return F.lit(0)
    lows = F.split(F.lit(",".join(map(str, bounds))), ",").cast("array<bigint>")
    steps = F.array(*(F.lit(1 << k) for k in reversed(range(len(bounds).bit_length()))))
    inside = lambda at: (at <= len(bounds)) & (F.get(lows, at - 1) <= start)
    return F.aggregate(steps, F.lit(0), lambda at, s: F.when(inside(at + s), at + s).otherwise(at))


def with_leaves(flat: DataFrame, bounds: list[int]) -> DataFrame:
    """The corpus with its leaf column; written partitioned by it, a scan of some leaves prunes the rest."""
    return flat.withColumn("leaf", leaf_of(F.col("start"), bounds))


def routes(probes: DataFrame, bounds: list[int], overlap_min: float, t_len: int) -> DataFrame:
    """(probe_id, q_idx, leaf): leaves that can hold an episode overlapping the probe episode enough."""
    odp = math.floor(overlap_min * t_len) + 1
    low, high = F.col("q_start") - t_len + odp, F.col("q_start") + F.col("q_len") - odp
    leaves = F.sequence(leaf_of(low, bounds), leaf_of(high, bounds))
    return probes.select("probe_id", "q_idx", "q_car", F.explode(leaves).alias("leaf"))


def needed_leaves(routed: DataFrame) -> list[int]:
    """Distinct leaves of a routing; a handful of numbers on the driver."""
    return sorted(r["leaf"] for r in routed.select("leaf").distinct().collect())


def indexed(leafed: DataFrame, probes: DataFrame, bounds: list[int], m: int, gap_variance: str = "as_ties", structure_min: float = DEFAULT.structure_min) -> DataFrame:
    """Single probe or shared batch: only the leaves that some probe needs are scanned, once."""
    wanted = needed_leaves(routes(probes, bounds, DEFAULT.overlap_min, m))
    return full_scan(leafed.where(F.col("leaf").isin(wanted)), probes, m, gap_variance, structure_min)


def ranked_leaves(probes: DataFrame, bounds: list[int], m: int, weights: tuple[float, float, float] = DEFAULT.rank_weights, skip: float = DEFAULT.skip_share) -> list[routing.LeafScore]:
    """What each leaf is worth to a batch; numbers of leaves only."""
    rows = routing.collected(probes.drop("q_vals"))
    return routing.leaf_scores(rows, routing.routes(rows, bounds, DEFAULT.overlap_min, m), weights, skip)


def ranked_batch(leafed: DataFrame, probes: DataFrame, bounds: list[int], m: int, skip: float = DEFAULT.skip_share, gap_variance: str = "as_ties", structure_min: float = DEFAULT.structure_min) -> DataFrame:
    """Shared batch without the leaves of least score; the structural score counts loaded episodes only."""
    kept = [x.leaf for x in ranked_leaves(probes, bounds, m, skip=skip) if x.kept]
    routed = routes(probes, bounds, DEFAULT.overlap_min, m).where(F.col("leaf").isin(kept)).select("probe_id", "q_idx").distinct()
    loaded = probes.join(F.broadcast(routed), ["probe_id", "q_idx"])
    return partial(leafed.where(F.col("leaf").isin(kept)), loaded, m, gap_variance, structure_min)


def partial(flat: DataFrame, probes: DataFrame, m: int, gap_variance: str, structure_min: float) -> DataFrame:
    """Answer from some of the probes' episodes: structure is the matched share of the episodes that took part."""
    taken = probes.withColumn("q_taken", F.count(F.lit(1)).over(Window.partitionBy("probe_id")))
    points = trail_points(taken.drop("q_taken"), flat, m)
    counts = taken.select("probe_id", "q_taken").distinct()
    rows = trails(points, m).join(F.broadcast(counts), "probe_id").withColumn("structure", F.col("n") / F.col("q_taken")).drop("q_taken")
    return tested(filtered(rows, structure_min), gap_variance)


def kept_episodes(probes: DataFrame, side: str, keep: float) -> DataFrame:
    """The share ``keep`` of each probe's episodes at one side; ``both`` takes it at either end."""
    n = F.ceil(F.round(keep * F.col("q_car"), 6))
    tail, head = F.col("q_idx") > F.col("q_car") - n, F.col("q_idx") <= n
    return probes.where({"tail": tail, "head": head, "both": tail | head}[side]) if side != "none" else probes


def side_of(measures: list[str]) -> str:
    """Side to keep for value predicates: a minimum is reached late, a maximum early, a median anywhere."""
    low, high = "min" in measures, "max" in measures
    return "none" if "median" in measures or not (low or high) else "both" if low and high else "tail" if low else "head"


def side_pruned(leafed: DataFrame, probes: DataFrame, bounds: list[int], m: int, side: str, keep: float = DEFAULT.keep, gap_variance: str = "as_ties", structure_min: float = DEFAULT.structure_min) -> DataFrame:
    """Only the leaves of the kept probe episodes are scanned."""
    some = kept_episodes(probes, side, keep)
    wanted = needed_leaves(routes(some, bounds, DEFAULT.overlap_min, m))
    return partial(leafed.where(F.col("leaf").isin(wanted)), some, m, gap_variance, structure_min)


def refined(leafed: DataFrame, probes: DataFrame, survivors: DataFrame, bounds: list[int], m: int, gap_variance: str = "as_ties") -> DataFrame:
    """Exact trails for the survivors of a pruned pass."""
    some = leafed.join(survivors.select("sid").distinct(), "sid", "left_semi")
    return indexed(some, probes, bounds, m, gap_variance).join(survivors.select("probe_id", "sid").distinct(), ["probe_id", "sid"], "left_semi")


def knn(rows: DataFrame, k: int) -> DataFrame:
    """k nearest series of each probe by the mean distance of their trails: (probe_id, sid, dist, rank)."""
    total = F.aggregate("d", F.lit(0).cast("bigint"), lambda s, x: s + x)
    dist = ((total - total % F.col("n")) / F.col("n")).cast("bigint")
    order = Window.partitionBy("probe_id").orderBy("dist", "sid")
    return rows.withColumn("dist", dist).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def within(rows: DataFrame, eps: int) -> DataFrame:
    """Series whose mean distance is at most ``eps``."""
    total = F.aggregate("d", F.lit(0).cast("bigint"), lambda s, x: s + x)
    return rows.withColumn("dist", ((total - total % F.col("n")) / F.col("n")).cast("bigint")).where(F.col("dist") <= eps)


def decompose_vote(points: DataFrame, k: int) -> DataFrame:
    """Per-episode kNN, then votes per series: (probe_id, sid, votes)."""
    order = Window.partitionBy("probe_id", "q_idx").orderBy("dkey", "sid")
    return points.withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= k).groupBy("probe_id", "sid").agg(F.count(F.lit(1)).alias("votes"))


def predicates(rows: DataFrame, fn: str, op: str, theta: float, first: int | None = None, last: int | None = None, scale: float = 100.0) -> DataFrame:
    """Trails whose min, max or median on the unit scale fulfils a comparison, over entries first to last (from 1) or all."""
    d = F.transform("d", lambda x: F.sqrt(x / 1000) / scale)
    if first is not None:
        d = F.slice(d, first, last - first + 1)
    order = F.array_sort(d)
    n = F.size(order)
    mid = (F.get(order, F.floor((n - 1) / 2).cast("int")) + F.get(order, F.floor(n / 2).cast("int"))) / 2
    value = st.unit({"min": F.array_min(d), "max": F.array_max(d), "median": mid}[fn])
    rows = rows.withColumn("measure", F.round(value, 9))
    test = {"<": F.col("measure") < theta, "<=": F.col("measure") <= theta, ">": F.col("measure") > theta, ">=": F.col("measure") >= theta, "=": F.col("measure") == theta}[op]
    return rows.where(test)


def recall(exact: DataFrame, found: DataFrame) -> DataFrame:
    """Per probe with an exact answer: sizes, hits, recall, precision and F1."""
    keys = ["probe_id", "sid"]
    e = exact.select(*keys).distinct().withColumn("e", F.lit(1))
    f = found.select(*keys).distinct().withColumn("f", F.lit(1))
    both = e.join(f, keys, "full").groupBy("probe_id").agg(F.count("e").alias("n_exact"), F.count("f").alias("n_found"), F.sum(F.when(F.col("e").isNotNull() & F.col("f").isNotNull(), 1).otherwise(0)).cast("bigint").alias("n_hit"))
    return both.where("n_exact > 0").withColumns({"recall": F.round(F.col("n_hit") / F.col("n_exact"), 6), "precision": F.when(F.col("n_found") > 0, F.round(F.col("n_hit") / F.col("n_found"), 6)), "f1": F.round(2 * F.col("n_hit") / (F.col("n_exact") + F.col("n_found")), 6)})
