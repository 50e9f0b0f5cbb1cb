"""Block pruning through the global index, for one input and for pairs of blocks, and the cost rule of joins."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planar.plans.index import _BOX, Block, SpatialIndex
from planar.plans.tree import PackedTree
from planar.storage import small

Box = tuple[float, float, float, float]
#: More blocks than this are not listed in the filter but met by a semi-join.
LISTED = 4096


def meets(a: Box, b: Box) -> bool:
    return a[0] <= b[2] and a[2] >= b[0] and a[1] <= b[3] and a[3] >= b[1]


def covered(inner: Box, outer: Box, strictly: bool = False) -> bool:
    if strictly:
        return inner[0] > outer[0] and inner[1] > outer[1] and inner[2] < outer[2] and inner[3] < outer[3]
    return inner[0] >= outer[0] and inner[1] >= outer[1] and inner[2] <= outer[2] and inner[3] <= outer[3]


def prune(index: SpatialIndex, block_filter: Callable[[Block], bool]) -> list[Block]:
    """Blocks that the caller's test on the catalog lets through."""
    return [b for b in index.blocks if block_filter(b)]


def scan_blocks(index: SpatialIndex, blocks: list[Block]) -> DataFrame:
    """Records of some blocks: the filter on pid becomes a partition filter, so no other file is opened."""
    pids = [b.pid for b in blocks]
    if len(pids) == len(index.blocks):
        return index.data.where("pid >= 0")
    if len(pids) <= LISTED:
        return index.data.where(F.col("pid").isin(pids) if pids else F.lit(False))
    wanted = index.data.sparkSession.createDataFrame([(p,) for p in pids], "pid int")
    return index.data.join(small(wanted, len(pids)), "pid", "left_semi")


def prune_pairs(
    r: SpatialIndex,
    s: SpatialIndex,
    grow: float = 0.0,
    theta: Callable[[Block, Block], bool] | None = None,
) -> list[tuple[Block, Block]]:
    """Pairs of blocks that can hold joining records.

    Two disjoint tilings pair where their half-open cells intersect; otherwise the closed boxes of the contents decide
    (those of s grown by `grow`). The two catalogs are joined by packed trees, descended together.
    """
    if not r.blocks or not s.blocks:
        return []
    both = r.replicated and s.replicated and not grow
    # finite stand-ins for the infinite sides of outer cells
    own, other = (np.clip(np.array([b.cell if both else b.mbr for b in i.blocks], float), -8e307, 8e307) for i in (r, s))
    if grow:
        other = other + np.array([-grow, -grow, grow, grow])
    i, j = PackedTree(own).join(PackedTree(other))
    if both:
        a, b = own[i], other[j]
        open_ = (a[:, 0] < b[:, 2]) & (a[:, 2] > b[:, 0]) & (a[:, 1] < b[:, 3]) & (a[:, 3] > b[:, 1])
        i, j = i[open_], j[open_]
    pairs = [(r.blocks[i[at]], s.blocks[j[at]]) for at in np.lexsort((j, i))]
    return [p for p in pairs if theta(*p)] if theta else pairs


def pair_frame(index: SpatialIndex, pairs: list[tuple[Block, Block]], grow: float = 0.0) -> DataFrame:
    """pair, pid_r, pid_s, cell_r, cell_s, window (common part of the boxes, that of s grown), n_r, n_s, wide and high (the
    greatest record of both): catalog-sized."""
    rows = []
    for i, (a, b) in enumerate(pairs):
        window = (
            max(a.mbr[0], b.mbr[0] - grow),
            max(a.mbr[1], b.mbr[1] - grow),
            min(a.mbr[2], b.mbr[2] + grow),
            min(a.mbr[3], b.mbr[3] + grow),
        )
        reach = (max(a.wide, b.wide + 2 * grow), max(a.high, b.high + 2 * grow))
        rows.append((i, a.pid, b.pid, a.cell, b.cell, window, a.n_rows, b.n_rows, *reach))
    return index.data.sparkSession.createDataFrame(
        rows,
        f"pair int, pid_r int, pid_s int, cell_r {_BOX}, cell_s {_BOX}, window {_BOX}, n_r long, n_s long, wide double, high double",
    )


def join_cost(r: SpatialIndex, s: SpatialIndex) -> tuple[int, int, bool]:
    """Block pairs of the direct join, blocks of both sides, and whether repartitioning first is the cheaper plan."""
    direct, prepared = len(prune_pairs(r, s)), len(r.blocks) + len(s.blocks)
    return direct, prepared, prepared < direct
