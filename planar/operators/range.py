"""Range queries: full scan, and through the two-level layout, with and without replication, alone and in batches."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from planar.frame import SpatialFrame
from planar.functions import geometry as g
from planar.plans.index import Block, SpatialIndex, with_cell
from planar.plans.prune import covered, meets, prune, scan_blocks
from planar.storage import small

Box = tuple[float, float, float, float]
#: Touched blocks whose cells are written into the filter; more than these are joined.
WRITTEN_OUT = 32


def literal(box: Box) -> Column:
    return F.struct(*[F.lit(float(v)).alias(n) for v, n in zip(box, ("xmin", "ymin", "xmax", "ymax"))])


def _hits(area: Column, bounds: str) -> Column:
    box = F.col("mbr")
    return g.strictly_inside(box, area) if bounds == "open" else g.overlaps(box, area)


def range_scan(
    frame: SpatialFrame | DataFrame,
    area: Box,
    bounds: str = "closed",
    refine: Callable[[Box], Column] | None = None,
) -> DataFrame:
    """All records against the area: the platform without an index. `open` bounds are for points."""
    df = frame.df if isinstance(frame, SpatialFrame) else frame
    rows = df.where(_hits(literal(area), bounds))
    return rows.where(refine(area)) if refine else rows


def range_query(
    index: SpatialIndex,
    area: Box,
    bounds: str = "closed",
    refine: Callable[[Box], Column] | None = None,
    copy_covered: bool = True,
    dedup: bool = True,
    use_local: bool = True,
) -> DataFrame:
    """Records that overlap an area. No shuffle and no aggregation.

    Without replication, blocks inside the area are given back unread by any filter and only the blocks on its rim
    are filtered. With replication every touched block is filtered and a record is reported by the block whose cell
    holds the upper left corner of its intersection with the area. Switches to measure each part: `copy_covered`, `dedup`
    (the owner rule), and `use_local` (the comparisons reach the reader, which skips by its min-max ranges; without it
    every record of a touched block is looked at).
    """
    blocks = prune(index, lambda b: meets(b.mbr, area))
    wanted = literal(area)
    hits = _hits(wanted, bounds) if use_local else F.coalesce(_hits(wanted, bounds), F.lit(False))
    if index.replicated:
        rows = scan_blocks(index, blocks).where(hits)
        if dedup:
            rows = _owned(index, rows, blocks, g.reference_point(F.col("mbr"), wanted))
        rows = rows.where(refine(area)) if refine else rows
        return rows.select(index.columns)
    inside = [b for b in blocks if copy_covered and covered(b.mbr, area, strictly=bounds == "open")]
    known = {b.pid for b in inside}
    rim = [b for b in blocks if b.pid not in known]
    rows = scan_blocks(index, rim).where(hits)
    rows = rows.where(refine(area)) if refine else rows
    rows = rows.select(index.columns)
    return rows.unionByName(scan_blocks(index, inside).select(index.columns)) if inside else rows


def _owned(index: SpatialIndex, rows: DataFrame, blocks: list[Block], at: Column) -> DataFrame:
    """Rows of some blocks whose reference point lies in the cell of their block. The cells of few blocks stand in the
    filter itself; those of many are joined."""
    if len(blocks) > WRITTEN_OUT:
        return with_cell(index, rows).where(g.owns(F.col("cell"), at))
    return rows.where(reduce(or_, [(F.col("pid") == b.pid) & g.owns(literal(b.cell), at) for b in blocks], F.lit(False)))


def range_batch(index: SpatialIndex, queries: DataFrame, bounds: str = "closed") -> DataFrame:
    """qid and records for a set of areas (qid, box). Every touched block is read once for all queries that touch it."""
    catalog = index.catalog().select("pid", "cell", F.col("mbr").alias("b_mbr"))
    touched = small(catalog, len(index.blocks)).join(
        small(queries.select("qid", "box")),
        g.overlaps(F.col("b_mbr"), F.col("box")),
    ).select("pid", "cell", "qid", "box")
    counts = {r["pid"]: r["count"] for r in touched.groupBy("pid").count().collect()}  # at most one number per block
    blocks = [b for b in index.blocks if b.pid in counts]
    rows = scan_blocks(index, blocks).join(small(touched, sum(counts.values())), "pid").where(_hits(F.col("box"), bounds))
    if index.replicated:
        rows = rows.where(g.owns(F.col("cell"), g.reference_point(F.col("mbr"), F.col("box"))))
    return rows.select("qid", *index.columns)


def range_batch_scan(frame: SpatialFrame, queries: DataFrame, bounds: str = "closed") -> DataFrame:
    """The same by one scan of everything."""
    return frame.df.join(small(queries.select("qid", "box")), _hits(F.col("box"), bounds)).select("qid", *frame.df.columns)
