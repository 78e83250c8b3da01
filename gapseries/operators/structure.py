"""Structural comparison: interval relations, overlap pairs, matching, structural score, distances."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def allen(qs: Column, qe: Column, ts: Column, te: Column) -> Column:
    """Allen's relation of two half-open intervals, as its usual short name."""
    return (
        F.when(qe < ts, "b").when(te < qs, "bi").when(qe == ts, "m").when(te == qs, "mi")
        .when((qs == ts) & (qe == te), "eq").when((qs == ts) & (qe < te), "s").when(qs == ts, "si")
        .when((qe == te) & (qs > ts), "f").when(qe == te, "fi")
        .when((qs > ts) & (qe < te), "d").when((qs < ts) & (qe > te), "di")
        .when(qs < ts, "o").otherwise("oi")
    )


def overlap_points(qs: Column, qe: Column, ts: Column, te: Column) -> Column:
    """Slots that two half-open intervals share."""
    return F.greatest(F.lit(0), F.least(qe, te) - F.greatest(qs, ts))


def overlap_fraction(qs: Column, qe: Column, ts: Column, te: Column) -> Column:
    """Twice the shared slots over the sum of lengths."""
    return 2 * overlap_points(qs, qe, ts, te) / (qe - qs + te - ts)


def probes_of(flat: DataFrame, batch: int | None = 33, ids: list | None = None) -> DataFrame:
    """Episodes of the probe series: the ``batch`` lowest ids, or those given. At most ``batch`` series, so it is broadcast."""
    if ids is None:
        few = flat.select("sid").distinct().orderBy("sid").limit(batch)
        rows = flat.join(F.broadcast(few), "sid")
    else:
        rows = flat.where(F.col("sid").isin(ids))
    return rows.select(F.col("sid").alias("probe_id"), F.col("car").alias("q_car"), F.col("idx").alias("q_idx"), F.col("start").alias("q_start"), F.col("len").alias("q_len"), F.col("vals").alias("q_vals"))


def local_probes(spark, rows: list, uniform: int | None = None) -> DataFrame:
    """A batch of probe episodes that the driver holds, as a table to broadcast."""
    kinds = {"probe_id": pa.int64(), "q_car": pa.int32(), "q_idx": pa.int32(), "q_start": pa.int64(), "q_len": pa.int32(), "q_vals": pa.list_(pa.int64())}
    out = spark.createDataFrame(pa.table({c: pa.array([r[c] for r in rows], t) for c, t in kinds.items()}))
    return out if uniform is None else out.withColumn("q_len", F.col("q_len").alias("q_len", metadata={"uniform": uniform}))


def uniform_length(flat: DataFrame, column: str = "len") -> int | None:
    """Length that all episodes are known to have, from the column's metadata; None if nothing is known."""
    return flat.schema[column].metadata.get("uniform")


def overlap_pairs(probes: DataFrame, flat: DataFrame, overlap_min: float, bucket: int, on: tuple[str, ...] = (), structure_min: float = 0.0) -> DataFrame:
    """Pairs of a probe episode and an episode of another series that overlap by more than ``overlap_min``.

    A range join as an equi-join: both sides are listed under each time bucket of ``bucket``
    slots that they touch, and a pair counts in the later of their first buckets only. Each probe
    episode has one match at most, so the structural score is at most twice the probe's episodes
    over those of both: series that cannot reach ``structure_min`` leave before any distance.
    """
    buckets = lambda s, n: f"explode(sequence({s} div {bucket}, ({s} + {n} - 1) div {bucket})) AS bucket"
    q = probes.selectExpr("*", f"q_start div {bucket} AS q_first", buckets("q_start", "q_len"))
    t = flat.selectExpr("*", f"start div {bucket} AS t_first", buckets("start", "len"))
    shared = "greatest(0L, least(q_start + q_len, start + len) - greatest(q_start, start))"
    early = f" AND 2 * q_car >= {structure_min} * (q_car + car)" if structure_min > 0 else ""
    pairs = t.join(F.broadcast(q), ["bucket", *on]).where(f"bucket = greatest(q_first, t_first) AND sid <> probe_id{early}")
    return pairs.selectExpr("*", f"{shared} AS ov", f"2 * {shared} / (q_len + len) AS frac").where(F.col("frac") > overlap_min).drop("bucket", "q_first", "t_first")


def resolve(pairs: DataFrame, matching: str = "per_probe") -> DataFrame:
    """One match per probe episode: the largest overlap, then the earliest start.

    ``one_to_one`` keeps a match only if it is also the best one of its target episode.
    """
    best = Window.partitionBy("probe_id", "sid", "q_idx").orderBy(F.desc("ov"), "start")
    out = pairs.withColumn("_r", F.row_number().over(best)).where("_r = 1").drop("_r")
    if matching == "one_to_one":
        back = Window.partitionBy("probe_id", "sid", "idx").orderBy(F.desc("ov"), "q_start")
        out = out.withColumn("_r", F.row_number().over(back)).where("_r = 1").drop("_r")
    return out


def structural_score(matched: Column, q_car: Column, t_car: Column) -> Column:
    """Share of overlapping episodes, at most 1."""
    return F.least(F.lit(1.0), 2 * matched / (q_car + t_car))


def common(q: Column, t: Column, q_start: Column, t_start: Column, q_len: Column, t_len: Column) -> tuple[Column, Column]:
    """The parts of two value arrays that lie on common slots."""
    at = F.greatest(q_start, t_start)
    n = F.greatest(F.lit(0), F.least(q_start + q_len, t_start + t_len) - at).cast("int")
    return F.slice(q, (at - q_start + 1).cast("int"), n), F.slice(t, (at - t_start + 1).cast("int"), n)


#: Longest episode whose slots are written out one by one in generated code.
UNROLLED = 64


def distance_key(m: int | None = None) -> Column:
    """Order-preserving integer of the root mean square distance: 1000 times the mean squared difference, null without common readings.

    With ``m``, the length of all episodes, pairs on the same slots are compared in generated code.
    """
    a, b = common(*(F.col(c) for c in ("q_vals", "vals", "q_start", "start", "q_len", "len")))
    zero = F.struct(F.lit(0).cast("bigint").alias("total"), F.lit(0).cast("bigint").alias("n"))

    def add(acc: Column, d: Column) -> Column:
        return F.when(d.isNull(), acc).otherwise(F.struct((acc["total"] + d * d).alias("total"), (acc["n"] + 1).alias("n")))

    def mean(acc: Column) -> Column:
        return F.when(acc["n"] > 0, F.call_function("div", 1000 * acc["total"], acc["n"]))

    shifted = F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("bigint") - y.cast("bigint")), zero, add, mean)
    if m is None or m > UNROLLED:
        return shifted
    step = [f"(bigint(get(q_vals, {k})) - bigint(get(vals, {k})))" for k in range(m)]
    total = " + ".join(f"coalesce({d} * {d}, 0L)" for d in step)
    n = " + ".join(f"if(isnull({d}), 0L, 1L)" for d in step)
    return F.when(F.col("q_start") == F.col("start"), F.expr(f"(1000 * ({total})) div nullif({n}, 0L)")).otherwise(shifted)


def episode_distance(q: Column, t: Column, kind: str = "euclid", w_value: float = 1.0, w_imputed: float = 1.0, w_masked: float = 0.0, normalised: bool = False) -> Column:
    """Weighted distance of aligned arrays.

    Pairs of readings weigh ``w_value``. Where only the target lacks a reading its neighbours are
    interpolated at weight ``w_imputed``; where only the probe lacks one, ``w_masked`` is charged.
    """
    from .extract import filled

    whole = filled(t, "linear")
    part = F.zip_with(F.zip_with(q, t, lambda x, y: F.struct(x.cast("double").alias("x"), y.isNull().alias("gap"))), whole, lambda a, y: F.struct(a["x"].alias("x"), a["gap"].alias("gap"), y.alias("y")))
    weight = lambda p: F.when(p["x"].isNull(), w_masked * (~p["gap"]).cast("double")).when(p["gap"], F.lit(w_imputed)).otherwise(F.lit(w_value))
    diff = lambda p: F.coalesce(F.abs(p["x"] - p["y"]), F.lit(1.0))
    one = (lambda p: weight(p) * diff(p)) if kind == "manhattan" else (lambda p: weight(p) * diff(p) * diff(p))
    total = F.aggregate(part, F.lit(0.0), lambda s, p: s + one(p))
    mass = F.aggregate(part, F.lit(0.0), lambda s, p: s + weight(p))
    if normalised:
        total = F.when(mass > 0, total / mass)
    return total if kind == "manhattan" else F.sqrt(total)


def match_kinds(q: Column, t: Column) -> Column:
    """Counts of the four kinds of slot pairs of aligned arrays."""
    pair = F.zip_with(q, t, lambda x, y: F.struct(x.isNull().alias("x"), y.isNull().alias("y")))
    n = lambda a, b: F.size(F.filter(pair, lambda p: (p["x"] == F.lit(a)) & (p["y"] == F.lit(b))))
    return F.struct(n(False, False).alias("value_value"), n(False, True).alias("value_gap"), n(True, False).alias("gap_value"), n(True, True).alias("gap_gap"))


def unit(d: Column) -> Column:
    """A distance on the scale from 0 to 1."""
    return d / (1 + d)
