"""Value generalisation hierarchies as column expressions by level: bands, prefixes, taxonomies, dates."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Hierarchy:
    """Levels 0 (exact) .. height (`*`) of one attribute; each level is a function of the one below."""

    attr: str
    kind: str
    steps: tuple = ()

    @property
    def height(self) -> int:
        return {"bands": len(self.steps) + 1, "prefix": len(self.steps) + 1 if self.steps else 5, "flat": 1, "date": 4, "taxonomy": len(self.steps)}[self.kind]

    def renamed(self, attr: str) -> Hierarchy:
        """The same levels over another column."""
        return replace(self, attr=attr)

    def column(self, level: int) -> Column:
        c = F.col(self.attr)
        if level == 0:
            return c.cast("string")
        if level >= self.height:
            return F.lit("*")
        if self.kind == "bands":
            width = self.steps[level - 1]
            lo = F.floor(c / width) * width
            return F.concat(lo.cast("string"), F.lit("-"), (lo + width - 1).cast("string"))
        if self.kind == "prefix":
            return F.concat(F.substring(c, 1, 5 - level), F.lit("*" * level))
        if self.kind == "date":
            year = F.year(c)
            return [F.date_format(c, "yyyy-MM"), year.cast("string"), F.concat((F.floor(year / 10) * 10).cast("string"), F.lit("s"))][level - 1]
        if self.kind == "taxonomy":
            return F.col(self.steps[level - 1]).cast("string")
        raise ValueError(self.kind)

    def sql(self, level: int) -> str:
        """The same level for DuckDB (bands, prefix, flat)."""
        if level == 0:
            return f"CAST({self.attr} AS VARCHAR)"
        if level >= self.height:
            return "'*'"
        if self.kind == "bands":
            w = self.steps[level - 1]
            return f"CAST(CAST(floor({self.attr} / {w}.0) * {w} AS BIGINT) AS VARCHAR) || '-' || CAST(CAST(floor({self.attr} / {w}.0) * {w} + {w - 1} AS BIGINT) AS VARCHAR)"
        return f"substr({self.attr}, 1, {5 - level}) || '{'*' * level}'"

    @classmethod
    def bands(cls, attr: str, widths: tuple[int, ...]) -> Hierarchy:
        if any(b % a for a, b in zip(widths, widths[1:], strict=False)):
            raise ValueError("each band width must divide the next")
        return cls(attr, "bands", widths)

    @classmethod
    def zip_prefix(cls, attr: str) -> Hierarchy:
        return cls(attr, "prefix")

    @classmethod
    def flat(cls, attr: str) -> Hierarchy:
        return cls(attr, "flat")

    @classmethod
    def date(cls, attr: str) -> Hierarchy:
        return cls(attr, "date")

    @classmethod
    def taxonomy(cls, attr: str, columns: tuple[str, ...]) -> Hierarchy:
        """columns: the coarser columns from fine to coarse; the top level above them is `*`."""
        return cls(attr, "taxonomy", (*columns, "*"))

    def validate(self, df: DataFrame) -> None:
        """Each level must be a function of the level below it."""
        for level in range(1, self.height):
            bad = df.groupBy(self.column(level - 1).alias("fine")).agg(F.count_distinct(self.column(level)).alias("n")).where("n > 1")
            if not bad.isEmpty():
                raise ValueError(f"level {level} of {self.attr} splits values of level {level - 1}")


PERSON_HIERARCHIES = (Hierarchy.bands("age", (5, 10, 20, 40)), Hierarchy.flat("gender"), Hierarchy.zip_prefix("zipcode"))
