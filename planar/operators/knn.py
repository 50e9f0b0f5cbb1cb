"""Nearest neighbours: full scan, and in two rounds or one through the two-level layout, alone and in batches.

Distances are to the box of a record. Ties go to the smaller id.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from planar.frame import SpatialFrame
from planar.functions import geometry as g
from planar.operators.range import range_query
from planar.plans.index import Block, SpatialIndex
from planar.plans.prune import prune, scan_blocks
from planar.storage import BROADCAST_ROWS, small


def near2(x: float, y: float, box) -> float:
    dx, dy = max(box[0] - x, x - box[2], 0.0), max(box[1] - y, y - box[3], 0.0)
    return dx * dx + dy * dy


def far2(x: float, y: float, box) -> float:
    dx, dy = max(abs(x - box[0]), abs(x - box[2])), max(abs(y - box[1]), abs(y - box[3]))
    return dx * dx + dy * dy


def _ranked(rows: DataFrame, x: float, y: float, k: int, ids: tuple[str, ...]) -> DataFrame:
    return rows.withColumn("dist2", g.min_dist2(g.point(x, y), F.col("mbr"))).orderBy("dist2", *ids).limit(k)


def knn_scan(frame: SpatialFrame, x: float, y: float, k: int) -> DataFrame:
    """All distances, then the k least: a partial top-k in every task."""
    return _ranked(frame.df.where("mbr is not null"), x, y, k, frame.ids)


def home_block(index: SpatialIndex, x: float, y: float) -> Block | None:
    """The block of a point: nearest, then smallest, then first."""
    return min(index.blocks, key=lambda b: (near2(x, y, b.mbr), (b.mbr[2] - b.mbr[0]) * (b.mbr[3] - b.mbr[1]), b.pid), default=None)


def radius_bound(index: SpatialIndex, x: float, y: float, k: int) -> float:
    """A squared radius that k records cannot lie beyond: blocks by their farthest corner until they own k records."""
    have = 0
    for far, owned in sorted((far2(x, y, b.mbr), b.n_owned) for b in index.blocks):
        have += owned
        if have >= k:
            return far
    return float("inf")


def knn_initial(index: SpatialIndex, x: float, y: float, k: int) -> DataFrame:
    """The k best of the home block."""
    home = home_block(index, x, y)
    return _ranked(scan_blocks(index, [home] if home else []), x, y, k, index.ids)


def knn_check(index: SpatialIndex, x: float, y: float, r2: float, home: Block | None) -> list[Block]:
    """Other blocks that the circle meets: if there are none, the initial answer is final."""
    return prune(index, lambda b: b is not home and near2(x, y, b.mbr) <= r2)


def knn_refine(index: SpatialIndex, x: float, y: float, r2: float, k: int) -> DataFrame:
    """The k best of all records in the box of the circle."""
    r = r2**0.5 * (1 + 1e-12)
    return _ranked(range_query(index, (x - r, y - r, x + r, y + r)), x, y, k, index.ids)


def knn(index: SpatialIndex, x: float, y: float, k: int, mode: str = "two_round") -> DataFrame:
    """The k nearest records with dist2.

    two_round: answer of the home block, check of its circle, and only where the circle meets other blocks a range
    query and a second ranking. If the home block holds fewer than k records, and in mode "bound", the radius comes
    from the catalog alone. Fewer than k records in all: all of them.
    """
    if mode == "two_round" and (home := home_block(index, x, y)) is not None and home.n_rows >= k:
        first = knn_initial(index, x, y, k)
        rows = first.select("dist2").collect()  # k numbers
        r2 = rows[-1]["dist2"]
        if not knn_check(index, x, y, r2, home):
            return first.select(*index.columns, "dist2")
    else:
        r2 = radius_bound(index, x, y, k)
    return knn_refine(index, x, y, r2, k).select(*index.columns, "dist2")


def refined(index: SpatialIndex, x: float, y: float, k: int) -> bool:
    """Whether a query needs its third step."""
    home = home_block(index, x, y)
    if home is None or home.n_rows < k:
        return True
    return bool(knn_check(index, x, y, knn_initial(index, x, y, k).agg(F.max("dist2")).first()[0], home))


def rows_read(index: SpatialIndex, x: float, y: float, k: int) -> int:
    """Stored records of the blocks that a query reads in both rounds."""
    home = home_block(index, x, y)
    if home is None:
        return 0
    if home.n_rows < k:
        r2, first = radius_bound(index, x, y, k), 0
    else:
        r2, first = knn_initial(index, x, y, k).agg(F.max("dist2")).first()[0], home.n_rows
        if not knn_check(index, x, y, r2, home):
            return first
    r = r2**0.5
    return first + sum(
        b.n_rows for b in index.blocks if b.mbr[0] <= x + r and b.mbr[2] >= x - r and b.mbr[1] <= y + r and b.mbr[3] >= y - r
    )


def _top(rows: DataFrame, k: int, ids: tuple[str, ...]) -> DataFrame:
    order = Window.partitionBy("qid").orderBy("dist2", *ids)
    return rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def knn_batch_scan(frame: SpatialFrame, queries: DataFrame, k: int) -> DataFrame:
    rows = frame.df.where("mbr is not null").join(small(queries.select("qid", F.struct("x", "y").alias("q"))))
    return _top(
        rows.withColumn("dist2", g.min_dist2(F.col("q"), F.col("mbr"))),
        k,
        frame.ids,
    ).select("qid", *frame.df.columns, "dist2", "rank")


def knn_batch(index: SpatialIndex, queries: DataFrame, k: int, mode: str = "two_round") -> DataFrame:
    """qid, records, dist2 and rank for a set of points (qid, x, y), in one plan.

    Each query meets its home block, its k-th distance there (or the catalog's bound) gives a circle, and the blocks
    that the circle meets are read once for all queries. Ranks are cut to k before their shuffle.
    """
    asked = queries.count()
    q = queries.select("qid", F.struct(F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y")).alias("q"))
    catalog = small(index.catalog().select("pid", "cell", F.col("mbr").alias("b_mbr"), "n_rows", "n_owned"), len(index.blocks))
    near, far = g.min_dist2(F.col("q"), F.col("b_mbr")), g.max_dist2(F.col("q"), F.col("b_mbr"))
    blocks = q.join(catalog).select("*", near.alias("near"), far.alias("far"))
    run = F.sum("n_owned").over(Window.partitionBy("qid").orderBy("far", "pid").rowsBetween(Window.unboundedPreceding, 0))
    bound = blocks.withColumn("run", run).groupBy("qid").agg(
        F.first("q").alias("q"),
        F.min(F.when(F.col("run") >= k, F.col("far"))).alias("bound"),
    )
    circles = bound.select("qid", "q", F.coalesce("bound", F.lit(g.INF)).alias("r2"))
    if mode == "two_round":
        size = g.area(F.col("b_mbr"))
        homes = blocks.groupBy("qid").agg(
            F.min_by(F.struct("pid", "q"), F.struct("near", size.alias("size"), "pid")).alias("h")
        ).select("qid", "h.pid", "h.q")
        first = index.data.select("pid", "mbr", *[c for c in index.ids]).join(small(homes, asked), "pid").withColumn("dist2", g.min_dist2(F.col("q"), F.col("mbr")))
        kth = _top(first, k, index.ids).groupBy("qid").agg(F.max("dist2").alias("kth"), F.count("*").alias("n")).where(F.col("n") >= k)
        circles = circles.join(kth.select("qid", "kth"), "qid", "left").select("qid", "q", F.least("r2", "kth").alias("r2"))
    circles = circles.withColumn(
        "box",
        F.when(F.col("r2") < g.INF, g.circle_box(F.col("q"), F.sqrt("r2"))).otherwise(
            F.struct(*[F.lit(v).alias(n) for v, n in ((-g.INF, "xmin"), (-g.INF, "ymin"), (g.INF, "xmax"), (g.INF, "ymax"))])
        ),
    )
    wanted = circles.join(
        catalog,
        g.circle_overlaps(F.col("q"), F.col("r2"), F.col("b_mbr")),
    ).select("qid", "q", "r2", "box", "pid", "cell")
    rows = index.data.join(
        small(wanted, asked * len(index.blocks)) if asked * len(index.blocks) <= BROADCAST_ROWS else small(wanted),
        "pid",
    ).withColumn("dist2", g.min_dist2(F.col("q"), F.col("mbr"))).where(F.col("dist2") <= F.col("r2"))
    if index.replicated:
        rows = reported_once(rows)
    return _top(rows, k, index.ids).select("qid", *index.columns, "dist2", "rank")


def reported_once(rows: DataFrame) -> DataFrame:
    """Of a record's copies the one whose cell holds its point nearest to the query: that block meets the circle."""
    box, q = F.col("mbr"), F.col("q")
    nearest = F.struct(
        F.least(F.greatest(q["x"], box["xmin"]), box["xmax"]).alias("x"),
        F.least(F.greatest(q["y"], box["ymin"]), box["ymax"]).alias("y"),
    )
    return rows.where(g.owns(F.col("cell"), nearest))
