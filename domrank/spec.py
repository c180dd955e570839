"""What a query prefers: dimensions with a sense, an identity, a weight."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column


@dataclass(frozen=True)
class Pref:
    """One dimension. sense: min or max is good; nulls: drop, error or worst; encode: raw values or dense ranks."""

    expr: str | Column
    sense: str = "min"
    nulls: str = "drop"
    encode: str = "raw"

    def __post_init__(self):
        if self.sense not in ("min", "max") or self.nulls not in ("drop", "error", "worst") or self.encode not in ("raw", "rank"):
            raise ValueError(f"bad preference {self}")


@dataclass(frozen=True)
class DominanceSpec:
    """prefs, the columns that name a row (None: a hash of the whole row), an optional weight and how it is summed up."""

    prefs: list[Pref]
    id_col: str | None = None
    weight: str | None = None
    agg: str = "count"
    domain: tuple[int, int] | None = None
    keep: list[str] = field(default_factory=list)

    def __post_init__(self):
        if not self.prefs:
            raise ValueError("a query needs a dimension")
        if self.agg not in ("count", "sum", "max", "min") or (self.agg != "count" and self.weight is None):
            raise ValueError("sum, max and min need a weight")

    @property
    def d(self) -> int:
        return len(self.prefs)

    def project(self, dims: list[int]) -> DominanceSpec:
        """The subspace of some dimensions."""
        return replace(self, prefs=[self.prefs[i] for i in dims])
