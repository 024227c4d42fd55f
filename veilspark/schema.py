"""Roles of columns in a release, and the rational costs that follow from them."""

from __future__ import annotations

from dataclasses import dataclass, field
from math import lcm

from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .functions.hierarchy import Hierarchy


@dataclass(frozen=True)
class QuasiSpec:
    """Quasi-identifying attributes with their hierarchies, in order; identifiers are dropped, sensitive columns pass through.

    Costs are kept as integers: `scale` is the least common multiple of the hierarchies' heights, and an entry at level r of
    l costs r * scale / l * weight. Divide by `scale` for the cost itself.
    """

    quasi: tuple[Hierarchy, ...]
    sensitive: tuple[str, ...] = ()
    identifiers: tuple[str, ...] = ()
    weights: tuple[int, ...] | None = None
    id_column: str | None = None
    unit: int = field(init=False, default=0)

    def __post_init__(self) -> None:
        if not self.quasi:
            raise ValueError("a release needs at least one quasi-identifier")
        if self.weights is not None and (len(self.weights) != len(self.quasi) or min(self.weights) < 1):
            raise ValueError("one positive integer weight for each quasi-identifier")
        names = [h.name for h in self.quasi]
        if len(set(names)) < len(names):
            raise ValueError("quasi-identifiers repeat")
        object.__setattr__(self, "unit", lcm(*(h.height for h in self.quasi)))

    @property
    def scale(self) -> int:
        return self.unit

    @property
    def steps(self) -> list[int]:
        """The scaled cost of one level, for each attribute."""
        weights = self.weights or (1,) * len(self.quasi)
        return [self.unit // h.height * w for h, w in zip(self.quasi, weights, strict=True)]

    @property
    def names(self) -> list[str]:
        return [h.name for h in self.quasi]

    def suppress_only(self) -> QuasiSpec:
        """The same attributes where hiding an entry is all that can be done."""
        return QuasiSpec(tuple(h.suppress_only() for h in self.quasi), self.sensitive, self.identifiers, self.weights, self.id_column)

    def check(self, df: DataFrame) -> None:
        """Raise where a column is missing or of a kind that can't be grouped by."""
        kinds = {f.name: f.dataType for f in df.schema}
        for h in self.quasi:
            for c in h.columns:
                if c not in kinds:
                    raise ValueError(f"no column {c}")
                if isinstance(kinds[c], T.MapType):
                    raise ValueError(f"{c} is a map: project its keys first")
        for c in (*self.sensitive, *self.identifiers, *([self.id_column] if self.id_column else [])):
            if c not in kinds:
                raise ValueError(f"no column {c}")
