"""What a query asks for."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..operators.rank import WeightedSum


@dataclass(frozen=True)
class Range:
    """A two-sided, one-sided or (lo = hi) equality predicate, ends open or closed."""

    name: str
    lo: object = None
    hi: object = None
    lo_closed: bool = True
    hi_closed: bool = True

    def column(self) -> Column:
        x, tests = F.col(self.name), []
        if self.lo is not None:
            tests.append(x >= self.lo if self.lo_closed else x > self.lo)
        if self.hi is not None:
            tests.append(x <= self.hi if self.hi_closed else x < self.hi)
        out = tests[0] if tests else x.isNotNull()
        for t in tests[1:]:
            out = out & t
        return out


@dataclass(frozen=True)
class In:
    """One of a list of values."""

    name: str
    values: tuple

    def column(self) -> Column:
        return F.col(self.name).isin(*self.values)


@dataclass(frozen=True)
class Missing:
    """A null, or with `missing` false anything else."""

    name: str
    missing: bool = True

    def column(self) -> Column:
        return F.col(self.name).isNull() if self.missing else F.col(self.name).isNotNull()


@dataclass(frozen=True)
class Prefix:
    """A text that begins so."""

    name: str
    text: str

    def column(self) -> Column:
        return F.col(self.name).startswith(self.text)


@dataclass(frozen=True)
class And:
    parts: tuple

    def column(self) -> Column:
        out = self.parts[0].column()
        for p in self.parts[1:]:
            out = out & p.column()
        return out


@dataclass(frozen=True)
class Or:
    parts: tuple

    def column(self) -> Column:
        out = self.parts[0].column()
        for p in self.parts[1:]:
            out = out | p.column()
        return out


@dataclass(frozen=True)
class Not:
    part: object

    def column(self) -> Column:
        return ~self.part.column()


SEMANTICS = ("cluster_then_rank", "rank_then_cluster", "cluster_and_global_rank")


@dataclass(frozen=True)
class FuzzyGroupQuery:
    """Split the qualifying rows into `into` clusters over `cluster_on`; return the `limit` best of each by `rank_by`.

    ranges: per clustering attribute, by default what suffices for their number; rank_ranges: per ranking attribute.
    where: a predicate object or a column. key: a unique key, to break ties.
    """

    cluster_on: tuple[str, ...]
    into: int
    rank_by: WeightedSum
    limit: int
    key: tuple[str, ...]
    where: object = None
    semantics: str = "cluster_then_rank"
    ties: str = "row_number"
    ranges: int | None = None
    rank_ranges: int = 20
    max_iter: int = 20
    tol: float = 0.0
    init: str = "first"
    seed: int = 0
    distance: str = "l2"

    def __post_init__(self) -> None:
        if self.into < 1 or self.limit < 1 or not self.cluster_on:
            raise ValueError("a query needs clustering attributes, a cluster and a row at least")
        if self.semantics not in SEMANTICS or self.ties not in ("row_number", "rank"):
            raise ValueError("unknown semantics or rule of ties")

    def with_(self, **changes) -> FuzzyGroupQuery:
        return replace(self, **changes)

    def filter(self) -> Column | None:
        return self.where.column() if hasattr(self.where, "column") else self.where
