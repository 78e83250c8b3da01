"""Top layer of the index on the driver: which leaves a batch of probes needs, and what each is worth.

All of it is as large as the batch of probes and the number of leaves; a leaf is found by binary
search in the sorted bounds.
"""

from __future__ import annotations

import math
from bisect import bisect_right
from collections import defaultdict
from dataclasses import dataclass

from pyspark.sql import DataFrame, Row

from ..settings import DEFAULT


@dataclass(frozen=True)
class LeafScore:
    """Worth of a leaf to a batch: share of probes, relative number of episodes, their place, and the weighted sum."""

    leaf: int
    access: float
    quantity: float
    position: float
    score: float
    kept: bool


def collected(probes: DataFrame) -> list[Row]:
    """Episodes of a batch of probes, by probe and number; a batch is what the driver holds."""
    return sorted(probes.collect(), key=lambda r: (r["probe_id"], r["q_idx"]))


def routes(rows: list[Row], lows: list[int], overlap_min: float, t_len: int) -> list[range]:
    """For each probe episode the leaves that can hold an episode overlapping it enough."""
    odp = math.floor(overlap_min * t_len) + 1
    return [range(bisect_right(lows, r["q_start"] - t_len + odp), bisect_right(lows, r["q_start"] + r["q_len"] - odp) + 1) for r in rows]


def kept_episodes(rows: list[Row], side: str, keep: float) -> list[Row]:
    """The share ``keep`` of each probe's episodes at one side; ``both`` takes it at either end."""
    if side == "none" or keep >= 1:
        return rows
    n = lambda r: math.ceil(round(keep * r["q_car"], 6))
    tail, head = side in ("tail", "both"), side in ("head", "both")
    return [r for r in rows if (tail and r["q_idx"] > r["q_car"] - n(r)) or (head and r["q_idx"] <= n(r))]


def leaf_scores(rows: list[Row], routed: list[range], weights: tuple[float, float, float] = DEFAULT.rank_weights, skip: float = DEFAULT.skip_share, places: tuple[float, float, float] = (1.0, 0.5, 1.0)) -> list[LeafScore]:
    """Scores of the routed leaves; the share ``skip`` of least score is not kept, ties by leaf number."""
    users, quantity, place = defaultdict(set), defaultdict(float), defaultdict(list)
    for r, leaves in zip(rows, routed):
        third = places[0] if 3 * r["q_idx"] <= r["q_car"] else places[1] if 3 * r["q_idx"] <= 2 * r["q_car"] else places[2]
        for leaf in leaves:
            users[leaf].add(r["probe_id"])
            quantity[leaf] += 1 / r["q_car"]
            place[leaf].append(third)
    batch, top = len({r["probe_id"] for r in rows}), max(quantity.values(), default=1.0)
    parts = {leaf: (len(users[leaf]) / batch, quantity[leaf] / top, sum(place[leaf]) / len(place[leaf])) for leaf in users}
    score = {leaf: round(sum(w * x for w, x in zip(weights, p)), 6) for leaf, p in parts.items()}
    order = sorted(score, key=lambda leaf: (score[leaf], leaf))
    dropped = set(order[: math.floor(len(order) * skip)])
    return [LeafScore(leaf, *parts[leaf], score[leaf], leaf not in dropped) for leaf in sorted(parts)]


@dataclass(frozen=True)
class Selection:
    """What of a batch takes part: probe episodes, leaves, and how many episodes of each probe."""

    rows: list[Row]
    leaves: list[int]
    taken: dict
    whole: bool


def select(rows: list[Row], lows: list[int], overlap_min: float, t_len: int, side: str = "none", keep: float = 1.0, skip: float = 0.0) -> Selection:
    """Predicate-side pruning and leaf skipping, alone or together."""
    some = kept_episodes(rows, side, keep)
    routed = routes(some, lows, overlap_min, t_len)
    leaves = {leaf for r in routed for leaf in r}
    if skip > 0:
        leaves = {x.leaf for x in leaf_scores(some, routed, skip=skip) if x.kept}
        some = [r for r, mine in zip(some, routed) if any(leaf in leaves for leaf in mine)]
    taken: dict = defaultdict(int)
    for r in some:
        taken[r["probe_id"]] += 1
    return Selection(some, sorted(leaves), dict(taken), len(some) == len(rows) and skip == 0)
