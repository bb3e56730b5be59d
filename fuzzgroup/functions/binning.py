"""Ranges of an attribute, range numbers, bucket ids and bucket boxes.

Attributes are whole numbers (cents, hundredths, days) wherever answers must be exact: a value on a range's left
edge then belongs to that range for certain. Other edges are compared with as stored, never recomputed.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Largest bucket id.
MOST = 2**63 - 1


@dataclass(frozen=True)
class Bins:
    """p ranges of a whole-number attribute between its least and greatest value, or explicit inner edges."""

    name: str
    lo: float
    hi: float
    p: int
    edges: tuple[float, ...] | None = None

    def code(self) -> Column:
        """The number of the range that the value lies in; the last range is closed; outliers go to the end ranges."""
        x = F.col(self.name)
        if self.edges is not None:
            return F.when(x.isNotNull(), reduce(lambda a, b: a + b, [(x >= F.lit(e)).cast("int") for e in self.edges[1:-1]], F.lit(0)))
        if self.hi <= self.lo:
            return F.when(x.isNotNull(), F.lit(0))
        inside = F.greatest(F.lit(0), F.least(F.expr(f"(({self.name} - {int(self.lo)}) * {self.p}) div {int(self.hi - self.lo)}").cast("int"), F.lit(self.p - 1)))
        return F.when(x.isNotNull(), inside)  # least and greatest pass over nulls

    def edge(self, k: int) -> float:
        """Left edge of range k, or for k = p the right edge of the last one."""
        return self.edges[k] if self.edges is not None else self.lo + (self.hi - self.lo) * k / self.p

    def edge_times_p(self, code: Column, right: bool = False) -> Column:
        """p times an edge of a range: a whole number for whole-number attributes."""
        return F.lit(int(self.lo * self.p)).cast("long") + (code.cast("long") + int(right)) * F.lit(int(self.hi - self.lo)).cast("long")


def domains(df: DataFrame, names: list[str]) -> dict[str, tuple[int, int]]:
    """Least and greatest value of each attribute, in one pass; (0, 0) for an attribute without values."""
    row = df.agg(*[f(c).alias(f"{k}_{c}") for c in names for k, f in (("lo", F.min), ("hi", F.max))]).first()
    return {c: (row[f"lo_{c}"] or 0, row[f"hi_{c}"] or 0) for c in names}


def equal_width(df: DataFrame, names: list[str], p: int | dict[str, int]) -> list[Bins]:
    found = domains(df, names)
    return [Bins(c, *found[c], p if isinstance(p, int) else p[c]) for c in names]


def edges_quantile(df: DataFrame, name: str, p: int, accuracy: int = 10_000) -> Bins:
    """Ranges of about equal depth. Equal quantiles merge, so that there may be fewer than p."""
    cuts = df.agg(F.percentile_approx(name, [k / p for k in range(p + 1)], accuracy).alias("q")).first()["q"] or [0, 0]
    edges = sorted(set(cuts))
    edges = edges if len(edges) > 1 else [edges[0], edges[0]]
    return Bins(name, edges[0], edges[-1], len(edges) - 1, tuple(edges))


#: Bits of a whole number that one pass of exact quantiles tells apart.
DIGIT = 12


def edges_exact(df: DataFrame, name: str, p: int) -> Bins:
    """Ranges of equal depth of a whole-number attribute: cuts are the values at ranks ceil(k n / p), the least for k = 0. Equal ones merge.

    Each pass counts the values by their next DIGIT bits, inside what still holds a cut: a few thousand counts for each
    cut and no more, however many rows and values there are.
    """
    n, lo, hi = df.agg(F.count(name), F.min(name), F.max(name)).first()
    if not n:
        return Bins(name, 0, 0, 1, (0, 0))
    x, level = F.col(name).cast("long"), 0
    while (hi >> DIGIT * level) - (lo >> DIGIT * level) >= 1 << DIGIT:
        level += 1
    cuts = {None: sorted({max(1, -(-k * n // p)) for k in range(p + 1)})}  # ranks looked for inside each prefix
    for at in range(level, -1, -1):
        rows = df.where(F.col(name).isNotNull())
        if None not in cuts:
            rows = rows.where(F.shiftright(x, DIGIT * (at + 1)).isin(list(cuts)))
        counts: dict = {}
        for v, c in rows.groupBy(F.shiftright(x, DIGIT * at)).count().collect():
            counts.setdefault(None if None in cuts else v >> DIGIT, []).append((v, c))
        found: dict = {}
        for prefix, ranks in cuts.items():
            upto, left = 0, list(ranks)
            for v, c in sorted(counts[prefix]):
                while left and left[0] <= upto + c:
                    found.setdefault(v, []).append(left.pop(0) - upto)
                upto += c
        cuts = found
    edges = sorted(cuts)
    edges = edges if len(edges) > 1 else [edges[0], edges[0]]
    return Bins(name, edges[0], edges[-1], len(edges) - 1, tuple(edges))


def edges_explicit(name: str, points: list[float]) -> Bins:
    if len(points) < 2 or any(a >= b for a, b in zip(points, points[1:])):
        raise ValueError("edges must rise and be two at least")
    return Bins(name, points[0], points[-1], len(points) - 1, tuple(points))


def default_ranges(m: int) -> int:
    """Ranges per attribute that suffice for m attributes: 10 up to three, 5 up to six, 4 for seven, 3 from eight on."""
    return 10 if m <= 3 else 5 if m <= 6 else 4 if m == 7 else 3


def bucket_id(codes: list[Column], sizes: list[int]) -> Column:
    """Mixed-radix number of a bucket, the first attribute most significant."""
    total = 1
    for p in sizes:
        total *= p
    if total > MOST:
        raise OverflowError("the grid has more buckets than a long can number; use the codes as the key")
    return reduce(lambda a, b: a * F.lit(b[1]).cast("long") + b[0].cast("long"), zip(codes[1:], sizes[1:]), codes[0].cast("long"))


def bucket_codes(bucket: Column, sizes: list[int]) -> list[Column]:
    """The range numbers of a bucket."""
    out = []
    for p in reversed(sizes):
        out.append(F.pmod(bucket, F.lit(p).cast("long")).cast("int"))
        bucket = ((bucket - F.pmod(bucket, F.lit(p).cast("long"))) / F.lit(p)).cast("long")
    return out[::-1]


def bucket_box(bins: list[Bins], codes: list[Column]) -> list[tuple[Column, Column, Column]]:
    """(low, high, centre) of a bucket in each attribute."""
    out = []
    for b, c in zip(bins, codes):
        edges = F.array(*[F.lit(float(b.edge(k))) for k in range(b.p + 1)])
        lo, hi = F.element_at(edges, c + 1), F.element_at(edges, c + 2)
        out.append((lo, hi, (lo + hi) / 2))
    return out


def with_codes(df: DataFrame, bins: list[Bins], prefix: str = "g") -> DataFrame:
    """df with g0, g1, ...: rows with a null attribute have no place in the grid and go."""
    rows = df.where(reduce(lambda a, b: a & b, [F.col(b.name).isNotNull() for b in bins]))
    return rows.withColumns({f"{prefix}{k}": b.code() for k, b in enumerate(bins)})
