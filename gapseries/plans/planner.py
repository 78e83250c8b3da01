"""From a parsed query to one plan: which source, leaves, probe episodes, filters and tests, in which order.

The same plan serves the text form and the API. Rules, in the order of the plan: a window of time
cuts the probes before anything is read; probes whose trails cannot be significant are left out;
the structural bound by cardinality comes before distances; on the index, the side that value
predicates point to and the leaves of least worth are pruned if the query allows it, alone or
together; the structural filter and the bound on |Z| come before the quadratic test; refinement
repeats the answer exactly for the survivors only.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import trend
from ..settings import DEFAULT, z_critical
from . import dialect, routing
from . import index as ix
from . import strategies as sg

#: Longest trail for which the bound on |Z| over runs of episodes has been checked.
CHECKED = 150


@dataclass(frozen=True)
class Plan:
    """What will be done; ``steps`` says it in words."""

    query: dialect.ConvergenceQuery
    m: int
    gap_variance: str
    min_points: int
    side: str
    steps: list = field(default_factory=list)


def plan(q: dialect.ConvergenceQuery, m: int, gap_variance: str = "as_ties") -> Plan:
    """Choose the strategy of a query."""
    side = q.side if q.source == "index" and q.keep < 1 else "none"
    points = DEFAULT.min_points_strict if q.mode == "strict" else DEFAULT.min_points
    steps = [f"probes: {'batch' if q.batch else 'one'}" + (f", episodes within {q.within[0]}..{q.within[1]}" if q.within else "")]
    if q.mode == "statistical":
        steps.append(f"leave out probes that cannot reach |Z| = {z_critical(q.alpha):.4f}")
    if q.source == "index":
        steps.append("leaves: those of the probes' episodes" + (f", {side} {q.keep:.0%} only" if side != "none" else "") + (f", without the {q.skip:.0%} of least worth" if q.skip else ""))
    steps.append(f"{'feature' if q.source == 'index' else 'exact'} distances of overlapping episodes, one grouping by probe and series")
    steps.append(f"at least {points} points" + (f", structure {q.structure[0]} {q.structure[1]}" if q.structure else ""))
    steps.append("strict test" if q.mode == "strict" else f"trend test at {q.alpha}")
    steps += [f"{x.fn}(trail{f'[{x.first}..{x.last}]' if x.first else ''}) {x.op} {x.theta}" for x in q.measures]
    steps += (["refine survivors exactly"] if q.refine and q.source == "index" else []) + ([f"top {q.top} of each probe"] if q.top else [])
    return Plan(q, m, gap_variance, points, side, steps)


def explain(text: str, m: int) -> str:
    """The plan of a text, one step a line."""
    return "\n".join(f"{i}. {s}" for i, s in enumerate(plan(dialect.parse(text), m).steps, 1))


def able_probes(rows: list, m: int, alpha: float, gap_variance: str) -> list:
    """Episodes of the probes that could be significant if every episode of some run were matched; exact for the lengths checked."""
    c = z_critical(alpha) - 1e-9
    out = []
    for probe in sorted({r["probe_id"] for r in rows}):
        mine = [r for r in rows if r["probe_id"] == probe]
        n = len(mine)
        gaps = [max(0, (b["q_start"] - a["q_start"] - a["q_len"]) // m) for a, b in zip(mine, mine[1:])]
        best = 0.0
        for i in range(n if n <= CHECKED else 0):
            g = 0
            for j in range(i + 1, n):
                g += gaps[j - 1]
                best = max(best, trend.max_abs_z(j - i + 1, g, gap_variance))
        if n > CHECKED or best >= c:
            out += mine
    return out


def compare(c: Column, op: str, value: float) -> Column:
    """A comparison by its sign."""
    return {"<": c < value, "<=": c <= value, ">": c > value, ">=": c >= value, "=": c == value}[op]


def execute(p: Plan, flat: DataFrame, probes: DataFrame, index: ix.Index | None = None) -> DataFrame:
    """Run a plan on a corpus and, if it asks for one, the corpus's index."""
    q, spark = p.query, flat.sparkSession
    if q.source == "index" and index is None:
        raise ValueError(f"corpus {q.corpus!r} has no index")
    if q.within:
        probes = probes.where(F.col("q_start").between(*q.within))
    if q.source == "index":
        rows = routing.collected(probes)
        if q.mode == "statistical":
            rows = able_probes(rows, p.m, q.alpha, p.gap_variance)
        chosen = ix.selection(index, rows, DEFAULT.overlap_min, p.side, q.keep, q.skip)
        found = ix.with_structure(spark, sg.trails(ix.candidates(spark, index, chosen).drop("leaf"), p.m), chosen)
    else:
        early = q.structure[1] if q.structure and q.structure[0] in (">", ">=") and not q.within else 0.0
        found = sg.trails(sg.trail_points(probes, flat, p.m, structure_min=early), p.m)
    found = found.where(F.col("n") >= p.min_points)
    if q.structure:
        found = found.where(compare(F.col("structure"), *q.structure))
    if q.mode == "statistical":
        found = sg.able(found, q.alpha, p.gap_variance)
    found = sg.tested(found, p.gap_variance)
    found = found.where("strict") if q.mode == "strict" else found.where(trend.verdict(F.col("z"), q.alpha) == "down")
    for x in q.measures:
        found = sg.predicates(found, x.fn, x.op, x.theta, x.first, x.last).drop("measure")
    if q.refine and q.source == "index":
        some = flat.join(F.broadcast(found.select("sid").distinct()) if q.top else found.select("sid").distinct(), "sid", "left_semi")
        exact = execute(plan(dialect.ConvergenceQuery(**{**q.__dict__, "source": "scan", "refine": False, "top": None}), p.m, p.gap_variance), some, probes)
        found = exact.join(found.select("probe_id", "sid"), ["probe_id", "sid"], "left_semi")
    return sg.topk(found, q.top) if q.top else found
