"""Streams: gridded readings with a watermark, and trails that grow as episodes close.

``live_trails`` keeps, per series, the distances so far and updates S by the signs of the new
distance against the old ones, so each closed episode costs one pass over the trail.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..runtime import ship_code
from ..settings import z_critical

OUTPUT = "sid bigint, q_idx int, n int, s bigint, z double, verdict string"
STATE = "last int, s bigint, d array<bigint>"


def stream_grid(events: DataFrame, sid: str, ts: str, value: Column, slot: str, late: str | None) -> DataFrame:
    """(sid, window, v, c): sums per series and slot, final once the watermark has passed; ``late`` None keeps the watermark that the events have."""
    time = F.col(ts).cast("timestamp") if late else F.col(ts)
    stamped = events.select(F.col(sid).alias("sid"), time.alias("ts"), value.alias("v"))
    stamped = stamped.withWatermark("ts", late) if late else stamped
    return stamped.groupBy("sid", F.window("ts", slot).alias("window")).agg(F.sum("v").alias("v"), F.count("v").alias("c"))


def once(events: DataFrame, key: str, ts: str, late: str) -> DataFrame:
    """Events without repeats of a key inside the watermark."""
    return events.withColumn("ts", F.col(ts).cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def score(s: int, d: list[int]) -> float:
    """Normal score of S over the values so far."""
    f = lambda t: t * (t - 1) * (2 * t + 5)
    var = (f(len(d)) - sum(f(d.count(x)) for x in set(d))) / 18
    return 0.0 if s == 0 or var <= 0 else (s - 1) / math.sqrt(var) if s > 0 else (s + 1) / math.sqrt(var)


def grow(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """Add the new distances of one series in episode order; one verdict for each."""
    last, s, d = state.get if state.exists else (0, 0, [])
    d = list(d)
    rows = pd.concat(list(batches)).sort_values("q_idx")
    out = []
    for q_idx, dkey in zip(rows["q_idx"], rows["dkey"]):
        if q_idx <= last:
            continue  # a replay of an episode that is in the state
        s += sum((dkey > x) - (dkey < x) for x in d)
        d.append(int(dkey))
        last = int(q_idx)
        z = score(s, d)
        c = z_critical(0.05)
        out.append((key[0], last, len(d), s, round(z, 6), "down" if z <= -c else "up" if z >= c else "none"))
    state.update((last, int(s), d))
    yield pd.DataFrame(out, columns=["sid", "q_idx", "n", "s", "z", "verdict"])


def live_trails(distances: DataFrame) -> DataFrame:
    """Verdict after every closed episode of a stream of (sid, q_idx, dkey)."""
    ship_code(distances.sparkSession)
    return distances.groupBy("sid").applyInPandasWithState(grow, OUTPUT, STATE, "append", GroupStateTimeout.NoTimeout)
