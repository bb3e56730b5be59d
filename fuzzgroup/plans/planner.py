"""Which way to run a query, from rough costs."""

from __future__ import annotations

from dataclasses import dataclass

from ..functions.binning import default_ranges
from .spec import FuzzyGroupQuery

#: Rounds of k-means that are reckoned with; share of rows that buckets may make up before the grid stops paying;
#: ranking attributes from which a ranking grid costs about as much as a sort.
ROUNDS, SHARE, WIDE = 10, 0.25, 5


@dataclass(frozen=True)
class Choice:
    method: str
    ranges: int
    theta: int
    ranking: str
    summary_cost: float
    baseline_cost: float


def choose(rows: int, q: FuzzyGroupQuery) -> Choice:
    """The summary method unless its grid would be about as large as the table; thin buckets are pruned if the full
    grid is larger than the rows can fill; a ranking grid of many attributes is built in lock step."""
    import math

    m, r = len(q.cluster_on), len(q.rank_by.names)
    p = q.ranges or default_ranges(m)
    full = float(p) ** m
    buckets = rows * (1 - math.exp(-full / max(1, rows))) if full < 50 * rows else float(rows)
    summary = rows * (m + r) + ROUNDS * buckets * q.into * m + q.into * min(float(q.rank_ranges) ** r, rows)
    baseline = rows * (m + r) * (1 + ROUNDS) + ROUNDS * rows * q.into * m + rows * math.log2(max(2, rows))
    worth = min(buckets, full) <= SHARE * rows and r < WIDE
    return Choice("summary" if worth else "baseline", p, 2 if full > rows else 0, "lockstep" if r > 2 else "pruned", summary, baseline)
