"""A DataFrame whose records have a box."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from planar.functions import geometry as g


def once(df: DataFrame, name: str, value: Column) -> DataFrame:
    """`df` with a column that is computed once. Projections collapse into those above them, so that every mention of a
    computed box would repeat its arithmetic; a generator of one element stays where it is."""
    return df.select(*[c for c in df.columns if c != name], F.explode(F.array(value)).alias(name))


@dataclass(frozen=True)
class SpatialFrame:
    """`df` has the columns of the user and `mbr`, the box of each record; `ids` tell records apart."""

    df: DataFrame
    kind: str = "box"
    ids: tuple[str, ...] = ("id",)

    @classmethod
    def of(cls, df: DataFrame, kind: str, geometry: Column | None = None, ids: tuple[str, ...] = ("id",)) -> SpatialFrame:
        """Add the box: from `geometry`, or from columns named x, y / xmin.. / x1.. / ring."""
        if geometry is None:
            names = {"point": ("x", "y"), "box": ("xmin", "ymin", "xmax", "ymax"), "segment": ("x1", "y1", "x2", "y2")}
            geometry = F.col("ring") if kind == "polygon" else F.struct(*[F.col(c).cast("double").alias(c) for c in names[kind]])
        return cls(once(df, "mbr", g.mbr_of(geometry, kind)), kind, ids)

    def where(self, condition) -> SpatialFrame:
        return replace(self, df=self.df.where(condition))

    def attach(self, other: DataFrame, on: str | list[str]) -> SpatialFrame:
        return replace(self, df=self.df.join(other, on))
