"""From raw readings to episodic series: gridding, episode extraction, reshaping, validation.

Flat layout, one row per episode: sid, t0, car, idx, start, len, vals. ``start`` is a slot number;
``vals`` has ``len`` entries, null where no reading was taken.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def grid(df: DataFrame, sid: str, ts: str, value: Column, seconds: int, agg: str = "sum") -> DataFrame:
    """Readings on a regular grid: (sid, slot, v, c); ``agg`` is sum, avg, max, min, last or count."""
    slot = F.expr(f"unix_micros(cast(`{ts}` as timestamp)) div {seconds * 1_000_000}")
    rows = df.select(F.col(sid).alias("sid"), slot.alias("slot"), value.alias("v"), F.col(ts).alias("ts"))
    how = {"last": F.max_by("v", "ts"), "count": F.count("v")}.get(agg)
    return rows.groupBy("sid", "slot").agg((how if how is not None else getattr(F, agg)("v")).alias("v"), F.count("v").alias("c"))


def running_mean(readings: DataFrame) -> DataFrame:
    """Each reading replaced by the integer mean of all readings of its series so far."""
    so_far = Window.partitionBy("sid").orderBy("slot").rowsBetween(Window.unboundedPreceding, 0)
    return readings.select("sid", "slot", F.sum("v").over(so_far).alias("sv"), F.sum("c").over(so_far).alias("sc")).select("sid", "slot", F.expr("sv div sc").alias("v"))


def numbered(episodes: DataFrame) -> DataFrame:
    """Adds idx, t0 and car to (sid, start, len, vals)."""
    by = Window.partitionBy("sid").orderBy("start")
    whole = Window.partitionBy("sid")
    return episodes.select("sid", F.min("start").over(whole).alias("t0"), F.count(F.lit(1)).over(whole).cast("int").alias("car"), F.row_number().over(by).alias("idx"), "start", "len", "vals")


def episodes_by_frames(readings: DataFrame, m: int, min_occupied: int, fill: str | None = None) -> DataFrame:
    """Episodes of fixed length m: frames of the grid with at least ``min_occupied`` readings."""
    at = F.expr(f"slot - (slot div {m}) * {m}").cast("int")
    frames = readings.groupBy("sid", F.expr(f"slot div {m}").alias("frame")).agg(F.map_from_entries(F.collect_list(F.struct(at.alias("k"), F.col("v").alias("v")))).alias("cells"), F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_occupied)
    vals = F.transform(F.sequence(F.lit(0), F.lit(m - 1)), lambda p: F.try_element_at("cells", p))
    return numbered(frames.select("sid", (F.col("frame") * m).alias("start"), F.lit(m).alias("len", metadata={"uniform": m}), filled(vals, fill).alias("vals")))


def episodes_by_runs(readings: DataFrame, min_len: int = 1) -> DataFrame:
    """Episodes as maximal runs of occupied slots."""
    by = Window.partitionBy("sid").orderBy("slot")
    runs = readings.withColumn("run", F.col("slot") - F.row_number().over(by)).groupBy("sid", "run")
    out = runs.agg(F.min("slot").alias("start"), F.count(F.lit(1)).cast("int").alias("len"), F.array_sort(F.collect_list(F.struct("slot", "v"))).alias("cells"))
    return numbered(out.where(F.col("len") >= min_len).select("sid", "start", "len", F.transform("cells", lambda c: c["v"]).alias("vals")))


def episodes_by_silence(events: DataFrame, sid: str, ts: str, gap: str) -> DataFrame:
    """(sid, opened, closed, n): activity that ends after a silence of ``gap``."""
    stamped = events.select(F.col(sid).alias("sid"), F.col(ts).cast("timestamp").alias("ts"))
    return stamped.groupBy("sid", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("sid", F.col("w.start").alias("opened"), F.col("w.end").alias("closed"), "n")


def mask(df: DataFrame, unwanted: Column) -> DataFrame:
    """Drop the readings of a class, whose time becomes rest."""
    return df.where(~F.coalesce(unwanted, F.lit(False)))


def filled(vals: Column, how: str | None) -> Column:
    """Missing entries by zero, the mean of the others, the last one before, or linear between neighbours."""
    if how is None:
        return vals
    if how == "zero":
        return F.transform(vals, lambda x: F.coalesce(x, F.lit(0)))
    if how == "mean":
        known = F.filter(vals, lambda x: x.isNotNull())
        total = F.aggregate(known, F.lit(0.0), lambda s, x: s + x)
        return F.transform(vals, lambda x: F.coalesce(x.cast("double"), total / F.size(known)))
    before = lambda i: F.element_at(F.filter(F.slice(vals, 1, i + 1), lambda y: y.isNotNull()), -1)
    if how == "locf":
        return F.transform(vals, lambda x, i: F.when(x.isNotNull(), x).when(F.exists(F.slice(vals, 1, i + 1), lambda y: y.isNotNull()), before(i)))
    if how != "linear":
        raise ValueError(f"unknown fill {how!r}")
    places = F.transform(vals, lambda x, i: F.when(x.isNotNull(), i))
    prior = lambda i: F.array_max(F.slice(places, 1, i + 1))
    later = lambda i: F.array_min(F.slice(places, i + 1, F.size(vals)))

    def between(x: Column, i: Column) -> Column:
        a, b = prior(i), later(i)
        va, vb = F.get(vals, a).cast("double"), F.get(vals, b).cast("double")
        return F.when(x.isNotNull(), x.cast("double")).when(a.isNull(), vb).when(b.isNull(), va).otherwise(va + (vb - va) * (i - a) / (b - a))

    return F.transform(vals, between)


def to_series(flat: DataFrame) -> DataFrame:
    """One row per series with its ordered episodes."""
    episodes = F.array_sort(F.collect_list(F.struct("idx", "start", "len", "vals")))
    return flat.groupBy("sid").agg(F.min("t0").alias("t0"), F.max("car").alias("car"), episodes.alias("episodes"))


def to_flat(series: DataFrame) -> DataFrame:
    """One row per episode."""
    return series.select("sid", "t0", "car", F.inline("episodes"))


def validate(flat: DataFrame) -> DataFrame:
    """Episodes that break the model, with the rule they break."""
    by = Window.partitionBy("sid").orderBy("idx")
    prior_end = F.lag(F.col("start") + F.col("len")).over(by)
    rule = F.when(F.col("t0") > F.col("start"), "starts_before_series").when(F.col("start") <= F.lag("start").over(by), "starts_not_increasing").when(F.col("start") < prior_end, "overlaps_previous").when(F.size("vals") != F.col("len"), "length_mismatch").when(F.exists("vals", lambda x: F.isnan(x.cast("double"))), "nan_value")
    return flat.withColumn("violation", rule).where("violation is not null").select("sid", "idx", "violation")


def rests(flat: DataFrame) -> DataFrame:
    """Silent slots after each episode but the last."""
    after = F.lead("start").over(Window.partitionBy("sid").orderBy("idx"))
    return flat.select("sid", "idx", (after - F.col("start") - F.col("len")).alias("rest")).where("rest is not null")


def select_series(flat: DataFrame, condition: Column) -> DataFrame:
    """Series that fulfil a condition on their id, start or cardinality."""
    return flat.where(condition)


def scaled(flat: DataFrame, factor) -> DataFrame:
    """All readings times a number."""
    return flat.withColumn("vals", F.transform("vals", lambda x: x * factor))


def slice_time(flat: DataFrame, first: int, last: int) -> DataFrame:
    """Episodes that start within [first, last]."""
    return flat.where(F.col("start").between(first, last))


def slice_idx(flat: DataFrame, first: int, last: int) -> DataFrame:
    """Episodes number first to last of each series."""
    return flat.where(F.col("idx").between(first, last))


def shift(flat: DataFrame, slots: int) -> DataFrame:
    """All episodes moved by a number of slots."""
    return flat.withColumns({"start": F.col("start") + slots, "t0": F.col("t0") + slots})


def znorm(flat: DataFrame) -> DataFrame:
    """Each episode scaled to mean 0 and deviation 1; constant episodes become 0."""
    known = F.filter("vals", lambda x: x.isNotNull())
    mean = F.aggregate(known, F.lit(0.0), lambda s, x: s + x) / F.size(known)
    sd = F.sqrt(F.aggregate(known, F.lit(0.0), lambda s, x: s + (x - mean) * (x - mean)) / F.size(known))
    return flat.withColumn("vals", F.transform("vals", lambda x: F.when(x.isNotNull(), F.when(sd > 0, (x - mean) / sd).otherwise(0.0))))


def left_aligned(flat: DataFrame) -> DataFrame:
    """Starts counted from each series' own start."""
    return flat.withColumns({"start": F.col("start") - F.col("t0"), "t0": F.lit(0).cast("bigint")})
