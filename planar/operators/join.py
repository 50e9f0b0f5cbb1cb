"""Spatial joins: brute force, by a uniform grid at query time, and block against block through two layouts."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce
from math import ceil, floor, sqrt

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from planar.frame import SpatialFrame
from planar.functions import geometry as g
from planar.operators.blocks import bit_join, pair_join
from planar.plans import partitioners as part
from planar.plans.index import _BOX, Block, SpatialIndex, heap_view
from planar.plans.prune import join_cost, pair_frame, prune_pairs, scan_blocks
from planar.storage import small

#: Rows of the smaller block in a micro-cell (about), and most micro-cells on a side of a pair.
MICRO_ROWS, MOST_MICRO = 16, 4096
#: Pairs of records that are looked at one by one, at most.
BRUTE_PAIRS = 1_000_000_000
#: Cells of a level are joined 2^SHIFT by 2^SHIFT to one of the next; LEVELS reach a single cell.
SHIFT, LEVELS = 3, 5


def _named(df: DataFrame, side: str) -> DataFrame:
    return df.select([F.col(c).alias(f"{c}_{side}") for c in df.columns])


def predicate(theta: str, grow: float = 0.0) -> Column:
    """overlaps, contains (r covers s), within (s covers r) or dist: boxes no farther apart than `grow`."""
    r, s = F.col("mbr_r"), F.col("mbr_s")
    if theta == "overlaps":
        return g.overlaps(r, s)
    if theta == "contains":
        return g.contains(r, s)
    if theta == "within":
        return g.contains(s, r)
    if theta == "dist":
        return g.box_gap2(r, s) <= grow * grow
    raise ValueError(f"unknown predicate {theta}")


def _rows(x: SpatialFrame | SpatialIndex) -> DataFrame:
    return heap_view(x) if isinstance(x, SpatialIndex) else x.df


def join_brute(r: SpatialFrame, s: SpatialFrame, theta: str = "overlaps", grow: float = 0.0, refine: Column | None = None) -> DataFrame:
    """Every pair is looked at: for answers to compare with, on small inputs. Where there are more than BRUTE_PAIRS, every
    pair of a grid's cell is looked at (join_sjmr), which gives the same rows."""
    if r.df.count() * s.df.count() > BRUTE_PAIRS:
        return join_sjmr(r, s, theta=theta, grow=grow, refine=refine)
    rows = _named(r.df, "r").join(_named(s.df, "s"), predicate(theta, grow))
    return rows.where(refine) if refine is not None else rows


def _extent(df: DataFrame) -> tuple:
    """Bounds, number of records with a box, and the greatest width and height."""
    box = F.col("mbr")
    row = df.agg(
        *[f(box[n]) for f, n in ((F.min, "xmin"), (F.min, "ymin"), (F.max, "xmax"), (F.max, "ymax"))],
        F.count(box),
        F.max(g.width(box)),
        F.max(g.height(box)),
    ).first()
    return tuple(row) if row[4] else (0.0, 0.0, 1.0, 1.0, 0, 0.0, 0.0)


def _on_levels(rows: DataFrame, x0: Column, y0: Column, x1: Column, y1: Column, top: Column | int) -> DataFrame:
    """`rows` with a row for every cell (_l, _x, _y) that the record meets on its own level (the first on which it spans
    at most two cells each way) and those above, up to `top`; _f says if the level is its own (1), and if it begins in
    the column (2) and ends in the row (4).

    x0 to y1 are cells of level 0. So a record has at most four rows a level, however large it is, and where all
    records of both sides are small, `top` is 0 and it has one level.
    """
    rows = rows.withColumn("_s", F.struct(x0.alias("x0"), y0.alias("y0"), x1.alias("x1"), y1.alias("y1")))
    fits = lambda j: ((F.shiftright("_s.x1", SHIFT * j) - F.shiftright("_s.x0", SHIFT * j)) <= 1) & ((F.shiftright("_s.y1", SHIFT * j) - F.shiftright("_s.y0", SHIFT * j)) <= 1)
    own = F.lit(LEVELS - 1)
    for j in range(LEVELS - 2, -1, -1):
        own = F.when(fits(j), F.lit(j)).otherwise(own)
    rows = rows.withColumn("own", own)
    rows = rows.withColumn("_l", F.explode(F.sequence("own", F.greatest(F.col("own"), F.lit(top) if isinstance(top, int) else top))))
    at = lambda c: F.expr(f"shiftright(_s.{c}, {SHIFT} * _l)")
    rows = rows.withColumn("_x", F.explode(F.sequence(at("x0"), at("x1"))))
    rows = rows.withColumn("_y", F.explode(F.sequence(at("y0"), at("y1"))))
    return rows.withColumn("_f", _bits(F.col("own") == F.col("_l"), at("x0") == F.col("_x"), at("y1") == F.col("_y"))).drop("_s", "own")


def _bits(*tests: Column) -> Column:
    """Tests of one record as a whole number, the first as its lowest bit."""
    return reduce(lambda a, b: a + b, [F.when(t, F.lit(1 << i)).otherwise(0) for i, t in enumerate(tests)])


def _met(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    """Two records meet on the higher of their levels, in the cell of their reference point, and only there. The level
    is that of one of them; one of them begins in the point's column and one ends in its row, as both meet the cell.
    So every candidate is settled by the bits of its two records, which are made before the join."""
    rows = left.withColumnRenamed("_f", "_f_r").join(right.withColumnRenamed("_f", "_f_s"), [*keys, "_l", "_x", "_y"])
    return rows.where(F.col("_f_r").bitwiseOR(F.col("_f_s")) == 7).drop("_f_r", "_f_s")


def _top_level(reach: float, cell: float, slack: float) -> int:
    """The level of whose cells a record of this width is smaller, with room for the rounding of its place."""
    return next((j for j in range(LEVELS - 1) if reach * (1 + 1e-9) + slack < cell * (1 << SHIFT * j)), LEVELS - 1)


def join_sjmr(
    r: SpatialFrame | SpatialIndex,
    s: SpatialFrame | SpatialIndex,
    nx: int | None = None,
    ny: int | None = None,
    theta: str = "overlaps",
    grow: float = 0.0,
    refine: Column | None = None,
    rows_per_cell: int = 200,
) -> DataFrame:
    """Both inputs are dealt to the cells of a uniform grid, joined in each cell, and a pair is kept in the cell that
    holds its reference point. Both inputs are shuffled, indexed or not.

    Records much larger than a cell are dealt to coarser cells, and the others to these as well, so no record has more
    than four copies a level. A hot cell is one key of a sort-merge join, which adaptive execution splits.
    """
    left, right = _rows(r), _rows(s)
    a, b = _extent(left), _extent(right)
    side = min(MOST_MICRO, max(1, ceil(sqrt((a[4] + b[4]) / rows_per_cell))))
    space = (min(a[0], b[0]) - grow, min(a[1], b[1]) - grow, max(a[2], b[2]) + grow, max(a[3], b[3]) + grow)
    slack = 1e-14 * max(map(abs, space))
    reach = max(a[5], b[5] + 2 * grow), max(a[6], b[6] + 2 * grow)
    tops = lambda nx, ny: max(_top_level(reach[0], (space[2] - space[0]) / nx, slack), _top_level(reach[1], (space[3] - space[1]) / ny, slack))
    nx, ny = nx or side, ny or side
    top = tops(nx, ny)
    if top == 1:  # cells a little wider than the largest record need no second level of cells eight times as wide
        fewer = [max(1, min(n, floor((hi - lo) / (1.01 * size)))) if size else n for n, lo, hi, size in ((nx, space[0], space[2], reach[0]), (ny, space[1], space[3], reach[1]))]
        if not tops(*fewer):
            (nx, ny), top = fewer, 0
    grid = part.Grid(space, nx, ny)
    spans = lambda box: (grid.column(box["xmin"]), grid.row(box["ymin"]), grid.column(box["xmax"]), grid.row(box["ymax"]))
    left = _named(left.where("mbr is not null"), "r")
    right = _named(right.where("mbr is not null"), "s")
    wide = g.grown(F.col("mbr_s"), grow) if grow else F.col("mbr_s")
    # a small file would else be broadcast, and the few tasks that read the other would make all pairs
    rows = _met(_on_levels(left, *spans(F.col("mbr_r")), top).hint("merge"), _on_levels(right, *spans(wide), top), [])
    rows = rows.where(predicate(theta, grow)).drop("_l", "_x", "_y")
    return rows.where(refine) if refine is not None else rows


def _owning(shape: DataFrame, r_copies: bool, s_copies: bool) -> DataFrame:
    """`shape` with own, the part of the plane whose reference points a pair of blocks reports: the cells of the sides
    with copies."""
    cells = [F.col(f"cell_{side}") for side, copies in (("r", r_copies), ("s", s_copies)) if copies]
    if not cells:
        return shape.withColumn("own", F.lit(None).cast(_BOX))
    picks = (("xmin", F.greatest), ("ymin", F.greatest), ("xmax", F.least), ("ymax", F.least))
    return shape.withColumn("own", F.struct(*[(f(*[c[n] for c in cells]) if cells[1:] else cells[0][n]).alias(n) for n, f in picks]))


def _can_own(rows: DataFrame, mbr: str, name: str) -> DataFrame:
    """Records that can have an owned reference point with some other, and as `name` whether they put it right of the
    left border of own (1) and below its upper one (2); of two records one must do either."""
    box, own = F.col(mbr), F.col("own")
    rows = rows.where(own.isNull() | ((box["xmin"] < own["xmax"]) & (box["ymax"] >= own["ymin"])))
    free = own.isNull()
    return rows.withColumn(name, _bits(free | (box["xmin"] >= own["xmin"]), free | (box["ymax"] < own["ymax"])))


def _micro(pairs: DataFrame) -> DataFrame:
    """m, the micro-cells on a side of each pair, and top, the highest level that a record of it needs."""
    n = F.least(F.greatest(F.ceil(F.sqrt(F.least("n_r", "n_s") / MICRO_ROWS)), F.lit(1)), F.lit(MOST_MICRO)).cast("int")
    pairs = pairs.withColumn("m", n)
    w = F.col("window")
    slack = 1e-14 * F.greatest(*[F.abs(w[c]) for c in ("xmin", "ymin", "xmax", "ymax")])  # for the rounding of places
    within = lambda reach, side, j: (F.col(reach) * (1 + 1e-9) + slack) * F.col("m") < side * (1 << SHIFT * j)
    small_in = lambda j: within("wide", g.width(w), j) & within("high", g.height(w), j)
    top = F.lit(LEVELS - 1)
    for j in range(LEVELS - 2, -1, -1):
        top = F.when(small_in(j) | (F.col("m") <= 1 << SHIFT * j), F.lit(j)).otherwise(top)
    return pairs.withColumn("top", top)


def _slot(value: Column, low: Column, high: Column) -> Column:
    w = (high - low) / F.col("m")
    return F.when(w > 0, F.least(F.greatest(F.floor((value - low) / w), F.lit(0)), F.col("m") - 1)).otherwise(0).cast("int")


def _in_window(rows: DataFrame, mbr: str, grow: float) -> DataFrame:
    w = F.col("window")
    box = g.grown(F.col(mbr), grow) if grow else F.col(mbr)
    rows = rows.where(g.overlaps(box, w))
    spans = [_slot(box[c], w[f"{c[0]}min"], w[f"{c[0]}max"]) for c in ("xmin", "ymin", "xmax", "ymax")]
    return _on_levels(rows, *spans, F.col("top"))


def _local_cells(left: DataFrame, right: DataFrame, grow: float) -> DataFrame:
    """Join on pair and micro-cell; of the micro-cells that two records share, the one with their reference point."""
    left = _in_window(left, "mbr_r", 0.0)
    right = _in_window(right, "mbr_s", grow)
    return _met(left.drop("window", "m", "top"), right.drop("window", "m", "top"), ["pair"])


def _join_pairs(
    left: DataFrame,
    right: DataFrame,
    pairs: DataFrame,
    n_pairs: int,
    theta: str,
    grow: float,
    local: str,
    copies: tuple[bool, bool],
    columns: tuple[str, ...] | None = None,
) -> DataFrame:
    """left and right have pid; each goes to the pairs of its block, as far as it meets the common part of the two
    boxes, and meets the other there."""
    keep = _kept(left, right, columns)
    shape = _owning(_micro(pairs), *copies).select("pair", "pid_r", "pid_s", "own", "window", "m", "top")
    left = _named(left, "r").join(small(shape.drop("pid_s"), n_pairs), "pid_r").drop("pid_r")
    right = _named(right, "s").join(small(shape.drop("pid_r"), n_pairs), "pid_s").drop("pid_s")
    wide = g.grown(F.col("mbr_s"), grow) if grow else F.col("mbr_s")
    left = left.where(g.overlaps(F.col("mbr_r"), F.col("window")))
    right = right.where(g.overlaps(wide, F.col("window")))
    if local in ("sweep", "tree"):
        return pair_join(left.drop("window", "m", "top"), right.drop("own", "window", "m", "top"), local, keep, theta, grow)
    left = _can_own(left, "mbr_r", "_o_r").drop("own")
    right = _can_own(right, "mbr_s", "_o_s").drop("own")
    if local == "bits":
        return bit_join(left, right, n_pairs, keep, theta, grow)
    if local == "cells":
        rows = _local_cells(left, right, grow)
    elif local == "nested":
        rows = left.drop("window", "m", "top").join(right.drop("window", "m", "top"), "pair")
    else:
        raise ValueError(f"unknown local join {local}")
    return rows.where(F.col("_o_r").bitwiseOR(F.col("_o_s")) == 3).where(predicate(theta, grow)).select(keep)


def _kept(left: DataFrame, right: DataFrame, columns: tuple[str, ...] | None) -> list[str]:
    sides = ((left, "r"), (right, "s"))
    return [f"{c}_{side}" for df, side in sides for c in df.columns if c != "pid" and (columns is None or c in columns)]


def join_distributed(
    r: SpatialIndex,
    s: SpatialIndex,
    theta: str = "overlaps",
    preprocess: str = "auto",
    local: str = "cells",
    refine: Column | None = None,
    grow: float = 0.0,
    columns: tuple[str, ...] | None = None,
) -> DataFrame:
    """Join block pairs of two layouts.

    never: all pairs of blocks that can match. always: the layout with fewer blocks is first dealt to the tiles of the
    other, so that one block meets one. auto: whichever makes fewer tasks. A distance predicate on a layout with copies
    would ask for reference points outside the stored cells, so it goes by the uniform grid instead.

    If the larger layout is a table in buckets (plans.index.bucketed) and is joined after preprocessing with local
    "sweep" or "tree", only the smaller one is shuffled: a task reads its buckets and meets what was dealt to them.

    local: how the records of two blocks meet. cells: in micro-cells, by an equi-join. sweep, tree: in a worker, as rows.
    bits: in a worker, which gives a bit for every two records that it tests, and no rows; for results much larger than
    the inputs. nested: every pair of records in the common part of the two blocks.

    columns: those of both layouts that the pairs have, all if none are named; `refine` sees no others. The local joins
    outside the JVM carry nothing else.
    """
    if theta == "dist" and (r.replicated or s.replicated):
        rows = join_sjmr(r, s, theta=theta, grow=grow, refine=refine)
        return rows.select(_kept(r.data, s.data, columns)) if columns else rows
    if preprocess == "auto":
        preprocess = "always" if join_cost(r, s)[2] and theta != "dist" else "never"
    if preprocess == "always":
        rows = _join_prepared(r, s, theta, local, grow, columns)
    else:
        pairs = prune_pairs(r, s, grow)
        used = pair_frame(r, pairs, grow)
        left = scan_blocks(r, _distinct(a for a, _ in pairs))
        right = scan_blocks(s, _distinct(b for _, b in pairs))
        rows = _join_pairs(left, right, used, len(pairs), theta, grow, local, (r.replicated, s.replicated), columns)
    return rows.where(refine) if refine is not None else rows


def _distinct(blocks) -> list[Block]:
    return list({b.pid: b for b in blocks}.values())


def repartition_to(small: SpatialIndex, large: SpatialIndex, grow: float = 0.0) -> DataFrame:
    """Records of one layout, each once, dealt to the tiles of another: by the tiling where tiles are disjoint, by the
    boxes of the blocks where they are not. The only shuffle of the small side comes after it, by pid."""
    rows = heap_view(small).where("mbr is not null")
    if large.replicated and "plan" in large.meta and not grow:
        return large.meta["plan"].assign(rows).withColumn("pid", F.col("pid").cast("int"))
    return match_boxes(rows, large, grow)


def match_boxes(rows: DataFrame, index: SpatialIndex, grow: float = 0.0) -> DataFrame:
    """Records with the pid of every block whose box they meet. Blocks are filed in bins of a coarse grid, records look
    into the bins they meet, and a match counts in the bin of its reference point."""
    space = (
        min(b.mbr[0] for b in index.blocks),
        min(b.mbr[1] for b in index.blocks),
        max(b.mbr[2] for b in index.blocks),
        max(b.mbr[3] for b in index.blocks),
    ) if index.blocks else (0.0, 0.0, 1.0, 1.0)
    bins = part.grid_cells(space, max(1, len(index.blocks)))
    blocks = index.catalog().select(F.col("pid").alias("block"), F.col("mbr").alias("b_mbr"), g.grown(F.col("mbr"), grow).alias("mbr"))
    filed = bins.assign(blocks).select(F.col("pid").alias("bin"), "block", F.col("mbr").alias("b_mbr"))
    asked = bins.assign(rows).withColumnRenamed("pid", "bin")
    at = g.reference_point(F.col("mbr"), F.col("b_mbr"))
    met = asked.join(small(filed), "bin").where(g.overlaps(F.col("mbr"), F.col("b_mbr")))
    return met.where(
        bins.row(at["y"]) * bins.nx + bins.column(at["x"]) == F.col("bin")
    ).withColumn("pid", F.col("block")).select(*rows.columns, "pid")


def _join_prepared(
    r: SpatialIndex,
    s: SpatialIndex,
    theta: str,
    local: str,
    grow: float,
    columns: tuple[str, ...] | None = None,
) -> DataFrame:
    r_small = len(r.blocks) <= len(s.blocks)
    little, large = (r, s) if r_small else (s, r)
    moved = repartition_to(little, large, grow)
    # copies of the small side exist only in the large side's cells, so one check of the cell serves both
    copies = (large.replicated and not r_small, large.replicated and r_small)
    if "buckets" in large.meta and local in ("sweep", "tree"):
        return _join_in_buckets(moved, large, r_small, theta, local, grow, copies, columns)
    per_block = max(1, sum(b.n_owned for b in little.blocks) // max(1, len(large.blocks)))
    reach = max((b.wide for b in little.blocks), default=0.0), max((b.high for b in little.blocks), default=0.0)
    dealt = [Block(b.pid, b.cell, b.mbr, per_block, 0, 0, *reach) for b in large.blocks]
    pairs = list(zip(dealt, large.blocks)) if r_small else list(zip(large.blocks, dealt))
    fixed = scan_blocks(large, large.blocks)
    left, right = (moved, fixed) if r_small else (fixed, moved)
    return _join_pairs(left, right, pair_frame(large, pairs, grow), len(pairs), theta, grow, local, copies, columns)


def _join_in_buckets(
    moved: DataFrame,
    large: SpatialIndex,
    r_small: bool,
    theta: str,
    local: str,
    grow: float,
    copies: tuple[bool, bool],
    columns: tuple[str, ...] | None = None,
) -> DataFrame:
    """One block meets one: grouped by pid, by which the table's buckets are made."""
    fixed = large.data.where("pid >= 0")
    left, right = (moved, fixed) if r_small else (fixed, moved)
    keep = _kept(left, right, columns)
    left, right = (_named(df, side).withColumnRenamed(f"pid_{side}", "pair") for df, side in ((left, "r"), (right, "s")))
    cells = large.catalog().select(F.col("pid").alias("pair"), F.col("cell").alias("cell_r"), F.col("cell").alias("cell_s"))
    own = _owning(cells, *copies).select("pair", "own")
    left = left.join(small(own, len(large.blocks)), "pair") if any(copies) else left.withColumn("own", F.lit(None).cast(_BOX))
    return pair_join(left, right, local, keep, theta, grow)


def self_join(index: SpatialIndex, theta: str = "overlaps", ordered: bool = True, **options) -> DataFrame:
    """A layout with itself; `ordered` keeps each unordered pair of different records once, smaller ids first."""
    rows = join_distributed(index, index, theta, **options)
    return rows.where(F.struct(*_keys(index, "r")) < F.struct(*_keys(index, "s"))) if ordered else rows


def _keys(index: SpatialIndex, side: str) -> list[str]:
    return [f"{c}_{side}" for c in index.ids]


def spatial_semi(r: SpatialIndex, s: SpatialIndex, join: Callable[..., DataFrame] = join_distributed, **options) -> DataFrame:
    """Records of r that join with some record of s."""
    found = join(r, s, **options).select([F.col(k).alias(c) for k, c in zip(_keys(r, "r"), r.ids)])
    return heap_view(r).join(found.distinct(), list(r.ids), "left_semi")


def spatial_anti(r: SpatialIndex, s: SpatialIndex, join: Callable[..., DataFrame] = join_distributed, **options) -> DataFrame:
    """Records of r that join with none of s; those without a box among them."""
    found = join(r, s, **options).select([F.col(k).alias(c) for k, c in zip(_keys(r, "r"), r.ids)])
    return heap_view(r).join(found.distinct(), list(r.ids), "left_anti")


def spatial_left(r: SpatialIndex, s: SpatialIndex, join: Callable[..., DataFrame] = join_distributed, **options) -> DataFrame:
    """All records of r with what they join with, or with nulls."""
    found = join(r, s, **options)
    right = found.select(*_keys(r, "r"), *[c for c in found.columns if c.endswith("_s")])
    return _named(heap_view(r), "r").join(right, _keys(r, "r"), "left")


def interval_join(left: DataFrame, right: DataFrame, width: float) -> DataFrame:
    """Intervals (lo, hi) that overlap on a line: filed in bins of a width, a pair counts in the bin where its common
    part begins. Columns get _r and _s."""
    def filed(df: DataFrame, side: str) -> DataFrame:
        rows = _named(df, side)
        return rows.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(f"lo_{side}") / width), F.floor(F.col(f"hi_{side}") / width))))

    rows = filed(left, "r").join(filed(right, "s"), "_bin").where("lo_r <= hi_s AND lo_s <= hi_r")
    return rows.where(F.floor(F.greatest("lo_r", "lo_s") / width) == F.col("_bin")).drop("_bin")
