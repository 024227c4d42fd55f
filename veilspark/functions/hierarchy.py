"""Generalization hierarchies: for each level an expression that names the group a value falls in."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

HIDDEN = "*"
#: Stands for NULL inside labels, so that NULL is a value like others and never the hidden mark.
NULL_LABEL = "\x00"


@dataclass(frozen=True)
class Hierarchy:
    """`levels`: expressions from level 0 (exact, or the finest reported) up to the last before `*`, which is added."""

    name: str
    levels: tuple[Column, ...]
    columns: tuple[str, ...]

    @property
    def height(self) -> int:
        return len(self.levels)

    def chain(self) -> Column:
        """array<string>: the labels of a value from level 0 to the top."""
        return F.array(*[F.coalesce(e.cast("string"), F.lit(NULL_LABEL)) for e in self.levels], F.lit(HIDDEN))

    def suppress_only(self) -> Hierarchy:
        return Hierarchy(self.name, self.levels[:1], self.columns)

    @staticmethod
    def suppress(column: str, name: str | None = None) -> Hierarchy:
        return Hierarchy(name or column, (F.col(column),), (column,))

    @staticmethod
    def of(name: str, columns: Sequence[str], *levels: Column) -> Hierarchy:
        return Hierarchy(name, tuple(levels), tuple(columns))

    @staticmethod
    def dates(column: str, levels: Sequence[str] = ("day", "month", "quarter", "year"), name: str | None = None) -> Hierarchy:
        c = F.col(column)
        forms = {
            "day": F.date_format(c, "yyyy-MM-dd"),
            "month": F.date_format(c, "yyyy-MM"),
            "quarter": F.concat(F.year(c).cast("string"), F.lit("-Q"), F.quarter(c).cast("string")),
            "year": F.year(c).cast("string"),
        }
        return Hierarchy(name or column, tuple(forms[x] for x in levels), (column,))

    @staticmethod
    def bands(column: str, widths: Sequence[int], exact: bool = False, name: str | None = None) -> Hierarchy:
        """Bands of nested widths, named by their lower ends; with `exact`, the value itself below them."""
        for a, b in zip(widths, widths[1:], strict=False):
            if b % a:
                raise ValueError(f"bands of {b} don't hold whole bands of {a}")
        c = F.col(column)
        levels = [(F.floor(c / w) * w).cast("long") for w in widths]
        return Hierarchy(name or column, ((c,) if exact else ()) + tuple(levels), (column,))

    @staticmethod
    def prefix(column: str, lengths: Sequence[int], name: str | None = None) -> Hierarchy:
        """Ever shorter prefixes, from the whole value on; `lengths` fall."""
        if list(lengths) != sorted(lengths, reverse=True):
            raise ValueError("prefix lengths must fall")
        return Hierarchy(name or column, (F.col(column), *[F.substring(F.col(column), 1, n) for n in lengths]), (column,))

    @staticmethod
    def from_pairs(column: str, *maps: dict[str, str], name: str | None = None) -> Hierarchy:
        """Levels given as small maps from each value to its group (a bounded domain)."""
        c = F.col(column).cast("string")
        levels = [F.col(column)]
        for m in maps:
            table = F.create_map(*[F.lit(x) for kv in sorted(m.items()) for x in kv])
            levels.append(F.element_at(table, c))
        return Hierarchy(name or column, tuple(levels), (column,))


def attach_levels(df: DataFrame, column: str, table: DataFrame, value: str, levels: Sequence[str]) -> DataFrame:
    """`df` with the level columns of a closure table joined on `column`; Spark broadcasts the table where its size allows."""
    dim = table.select(F.col(value).alias("veil_value"), *levels).dropDuplicates(["veil_value"])
    return df.join(dim, F.col(column).eqNullSafe(F.col("veil_value")), "left").drop("veil_value")


def generalize(h: Hierarchy, level: Column | int) -> Column:
    """The label of an attribute's value at a level; NULL stays NULL."""
    at = F.get(h.chain(), F.lit(level) if isinstance(level, int) else level)
    return F.when(at == NULL_LABEL, F.lit(None)).otherwise(at)


def violations(df: DataFrame, h: Hierarchy) -> DataFrame:
    """Values whose label at some level has more than one parent, or none: level, label, parents."""
    found = None
    chain = h.chain()
    rows = df.select(chain.alias("c")).distinct()
    for level in range(h.height):
        part = rows.groupBy(F.get("c", F.lit(level)).alias("label")).agg(F.count_distinct(F.get("c", F.lit(level + 1))).alias("parents"))
        part = part.where("parents <> 1 or (label = '\\0' and false)").select(F.lit(level).alias("level"), "label", "parents")
        found = part if found is None else found.unionByName(part)
    return found
