"""Trend tests inside SQL: temporary functions over arrays of distances and a table function over trail points."""

from __future__ import annotations

from pyspark.sql import SparkSession

from ..runtime import ship_code
from ..settings import z_critical
from . import trend

_N = "(CAST(size(d) AS BIGINT) + g)"

FUNCTIONS = {
    "trail_s": ("d ARRAY<DOUBLE>", "BIGINT", trend.S_SQL),
    "trail_var": ("d ARRAY<DOUBLE>, g BIGINT", "DOUBLE", f"({_N} * ({_N} - 1) * (2 * {_N} + 5) - g * (g - 1) * (2 * g + 5) - ({trend.TIES_SQL})) / 18.0D"),
    "trail_z": ("d ARRAY<DOUBLE>, g BIGINT", "DOUBLE", "CASE WHEN trail_s(d) = 0 OR trail_var(d, g) <= 0 THEN 0D ELSE (trail_s(d) - sign(trail_s(d))) / sqrt(trail_var(d, g)) END"),
    "trail_strict": ("d ARRAY<DOUBLE>", "BOOLEAN", trend.STRICT_SQL),
    "trail_tau": ("d ARRAY<DOUBLE>", "DOUBLE", "CASE WHEN size(d) > 1 THEN trail_s(d) / (size(d) * (size(d) - 1) / 2) END"),
}


class Converging:
    """Handler of the table function ``converging(TABLE(points) PARTITION BY (probe_id, sid) ORDER BY (q_idx), alpha)``.

    The points carry probe_id, sid and dkey, and may carry ``gap``, the gap points in front of the
    entry; gap points count as one more tied group. One row leaves for each group whose trail falls
    significantly; the state of a group is its trail.
    """

    def __init__(self):
        self.key, self.trail, self.gaps, self.alpha = None, [], 0, 0.05

    def eval(self, row, alpha: float):
        self.key, self.alpha = (row["probe_id"], row["sid"]), alpha
        self.trail.append(row["dkey"])
        if "gap" in row:
            self.gaps += row["gap"] or 0

    def terminate(self):
        from collections import Counter

        d, g = self.trail, self.gaps
        n = len(d)
        if n < 2:
            return
        s = sum((y > x) - (y < x) for i, x in enumerate(d) for y in d[i + 1 :])
        spread = lambda t: t * (t - 1) * (2 * t + 5)
        var = (spread(n + g) - spread(g) - sum(map(spread, Counter(d).values()))) / 18
        z = 0.0 if s == 0 or var <= 0 else (s - (1 if s > 0 else -1)) / var**0.5
        if z <= -z_critical(self.alpha):
            yield (*self.key, n, s, z)


class ExplainQuery:
    """Handler of the table function ``explain_convergence(text, m)``: the plan of a text, one step a row."""

    def eval(self, text: str, m: int):
        from ..plans.planner import explain

        for line in explain(text, m).split("\n"):
            step, _, what = line.partition(". ")
            yield int(step), what


def register(spark: SparkSession) -> None:
    """Define the functions in a session."""
    from pyspark.sql.functions import udtf

    ship_code(spark)

    for name, (args, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    spark.udtf.register("converging", udtf(Converging, returnType="probe_id BIGINT, sid BIGINT, n INT, s BIGINT, z DOUBLE"))
    spark.udtf.register("explain_convergence", udtf(ExplainQuery, returnType="step INT, what STRING"))
