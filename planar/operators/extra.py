"""Operations built on the same parts: nearest-neighbour join, reverse nearest neighbours, geometry of point sets.

Points are the lower left corners of boxes; the layouts should hold points.
"""

from __future__ import annotations

from collections.abc import Callable
from math import inf

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType

from planar.frame import SpatialFrame
from planar.functions import geometry as g
from planar.operators.blocks import boxes_of
from planar.operators.join import join_sjmr, match_boxes
from planar.operators.knn import far2, knn_batch, near2
from planar.plans.index import SpatialIndex, heap_view, with_cell
from planar.plans.prune import pair_frame, prune_pairs, scan_blocks
from planar.plans.tree import PackedTree
from planar.storage import small

#: Blocks whose local results one task merges.
MERGED = 32
_NO_PAIR = pd.DataFrame({c: pd.Series([], dtype=object) for c in ("a", "b", "dist2")})


def _corner(box) -> F.Column:
    return F.struct(box["xmin"].alias("x"), box["ymin"].alias("y"))


def _beside(asked: DataFrame, index: SpatialIndex, blocks, work: Callable, schema: str) -> DataFrame:
    """work(queries, tree, records) for every block that queries (rows with pid) were sent to; no tree, no records."""

    def of_block(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return work(a, PackedTree(boxes_of(b)) if len(a) and len(b) else None, b)

    stored = scan_blocks(index, blocks).select(F.col("pid").alias("_pid"), "mbr", *index.ids)
    return asked.groupBy("pid").cogroup(stored.groupBy("_pid")).applyInPandas(of_block, schema)


def knn_join(r: SpatialIndex, s: SpatialIndex, k: int, exclude_self: bool = False) -> DataFrame:
    """For each point of r its k nearest of s: columns of both with _r and _s, dist2 and rank. `exclude_self` leaves out
    the record of s with the same ids.

    Two rounds. A point is first sent to the block of s that its place belongs to; the tree of the block gives the
    distance of its k-th neighbour there, which bounds the answer; a block with too few records leaves the bound to the
    catalog. Then it is sent to every block that meets its circle, and the tree gives the k best within the circle.
    Each point costs a few descents, and a task holds one block of s and the points sent to it.
    """
    ids_r, ids_s = [f"{c}_r" for c in r.ids], [f"{c}_s" for c in s.ids]
    kinds = {f.name: f.dataType.simpleString() for f in s.data.schema}
    named = _sided(heap_view(r).where("mbr is not null"), "r")
    points = named.select(*ids_r, _corner(F.col("mbr_r")).alias("q"), g.box_of_point(_corner(F.col("mbr_r"))).alias("mbr"))
    own = ", ".join(f"{c}_r {f.dataType.simpleString()}" for c in r.ids for f in r.data.schema if f.name == c)
    need, plan, named_s = k + exclude_self, s.meta["plan"], list(s.ids)

    def bound(a: pd.DataFrame, tree: PackedTree | None, b: pd.DataFrame) -> pd.DataFrame:
        kth = np.full(len(a), np.inf)
        if tree is not None and len(b) >= need:
            q, _, d = tree.nearest_many(_places(a["q"]), need)
            starts = np.flatnonzero(np.r_[True, q[1:] != q[:-1]])
            kth[q[starts]] = d[np.lexsort((d, q))][starts + need - 1]
        return a[ids_r].assign(r2=kth)

    homes = plan.assign(points).withColumn("pid", F.col("pid").cast("int"))
    near = _beside(homes, s, s.blocks, bound, f"{own}, r2 double").groupBy(*ids_r).agg(F.min("r2").alias("r2"))
    circles = points.join(near, ids_r).select(*ids_r, "q", "mbr", "r2")
    # points in empty or underfull blocks: the distance of the farthest corner of the whole layout bounds theirs
    known = circles.where(F.col("r2") < inf)
    rest = _catalog_bound(circles.where(F.col("r2") == inf).drop("r2"), s, need)
    circles = known.unionByName(rest).withColumn("mbr", g.circle_box(F.col("q"), F.sqrt("r2")))
    sent = match_boxes(circles, s).select(*ids_r, "q", "r2", "pid")
    picked = ", ".join(f"{c}_s {kinds[c]}" for c in s.ids)

    def best(a: pd.DataFrame, tree: PackedTree | None, b: pd.DataFrame) -> pd.DataFrame:
        if tree is None:
            q, found, d = np.empty(0, int), np.empty(0, int), np.empty(0)
        else:
            q, found, d = tree.nearest_many(_places(a["q"]), need, a["r2"].to_numpy(float) * (1 + 1e-12))
        out = a[[*ids_r, "q", "pid"]].iloc[q].reset_index(drop=True)
        chosen = b[["mbr", *named_s]].iloc[found].reset_index(drop=True)
        return pd.concat([out, chosen.rename(columns={c: f"{c}_s" for c in named_s})], axis=1).assign(dist2=d)

    box = "struct<xmin:double,ymin:double,xmax:double,ymax:double>"
    rows = _beside(sent, s, s.blocks, best, f"{own}, q struct<x:double,y:double>, pid int, mbr {box}, {picked}, dist2 double")
    if s.replicated:  # of a record's copies the one whose cell holds its point nearest to the query
        q, m = F.col("q"), F.col("mbr")
        nearest = F.struct(
            F.least(F.greatest(q["x"], m["xmin"]), m["xmax"]).alias("x"),
            F.least(F.greatest(q["y"], m["ymin"]), m["ymax"]).alias("y"),
        )
        rows = with_cell(s, rows).where(g.owns(F.col("cell"), nearest))
    if exclude_self:
        rows = rows.where(
            F.struct(*[F.col(c).alias(str(i)) for i, c in enumerate(ids_r)]) != F.struct(*[F.col(c).alias(str(i)) for i, c in enumerate(ids_s)])
        )
    rows = rows.select(*ids_r, *ids_s, "dist2").withColumn(
        "rank",
        F.row_number().over(Window.partitionBy(*ids_r).orderBy("dist2", *ids_s)),
    ).where(F.col("rank") <= k)
    return named.join(rows, ids_r).join(_sided(heap_view(s), "s"), ids_s).select(
        *named.columns,
        *[f"{c}_s" for c in s.columns],
        "dist2",
        "rank",
    )


def _places(column: pd.Series) -> np.ndarray:
    return np.array([(p["x"], p["y"]) for p in column], float).reshape(-1, 2)


def _catalog_bound(points: DataFrame, s: SpatialIndex, need: int) -> DataFrame:
    """r2 from the catalog alone: blocks by their farthest corner until they own enough records. Blocks stand in one
    array, searched for each of the few points that the first round left without a bound."""
    if not s.blocks:
        return points.withColumn("r2", F.lit(0.0)).where("false")
    blocks = [(b.mbr, b.n_owned) for b in s.blocks]

    def work(frames):
        for frame in frames:
            r2 = []
            for x, y in _places(frame["q"]):
                have, found = 0, inf
                for far, n in sorted((far2(x, y, m), n) for m, n in blocks):
                    have += n
                    found = far
                    if have >= need:
                        break
                r2.append(found)
            yield frame.assign(r2=r2)

    return points.mapInPandas(work, points.withColumn("r2", F.lit(0.0)).schema)


def _sided(df: DataFrame, side: str) -> DataFrame:
    return df.select([F.col(c).alias(f"{c}_{side}") for c in df.columns])


def rnn(index: SpatialIndex, x: float, y: float) -> DataFrame:
    """Points that have no other point nearer than (x, y), with both squared distances.

    Of two points within 45 degrees of each other, seen from (x, y), the farther one has the nearer one closer to it. So
    the nearest points of the eight octants (all that are equally near) are the only candidates, and points at the place
    itself. The catalog bounds each octant's nearest point; then each candidate's own neighbour is looked up.
    """
    ids = list(index.ids)
    found = [_octant_bound(index, x, y, o) for o in range(8)]
    wanted = {b.pid: b for o, bound in enumerate(found) for b in index.blocks if near2(x, y, b.mbr) <= bound and _touches(_turned(b.mbr, x, y, o))}
    dx, dy = F.col("mbr.xmin") - x, F.col("mbr.ymin") - y
    octant = F.when((dx == 0) & (dy == 0), 8).otherwise(
        (dx < 0).cast("int") * 4 + (dy < 0).cast("int") * 2 + (F.abs(dy) > F.abs(dx)).cast("int")
    )
    rows = scan_blocks(index, list(wanted.values())).select(*index.columns, octant.alias("_o"), (dx * dx + dy * dy).alias("dist2"))
    if index.replicated:
        rows = rows.dropDuplicates(ids)  # copies of a point: its cell is one, so there are none; of boxes there may be
    least = rows.groupBy("_o").agg(F.min("dist2").alias("_m"))
    near = rows.join(F.broadcast(least), "_o").where("dist2 = _m").drop("_o", "_m")  # nine rows
    asked = near.select(F.struct(*ids).alias("qid"), F.col("mbr.xmin").alias("x"), F.col("mbr.ymin").alias("y"))
    others = knn_batch(index, asked, 2)
    others = others.where(F.struct(*ids) != F.col("qid")).groupBy("qid").agg(F.min("dist2").alias("nearest2"))
    joined = near.join(others, F.struct(*[near[c] for c in ids]) == F.col("qid"), "left").drop("qid")
    return joined.where(F.col("nearest2").isNull() | (F.col("dist2") <= F.col("nearest2")))


def _turned(box, x: float, y: float, octant: int) -> tuple[float, float, float, float]:
    """A box as seen from (x, y), turned so that the octant is the one between the first axis and the diagonal."""
    a, b, c, d = box[0] - x, box[1] - y, box[2] - x, box[3] - y
    if octant & 4:
        a, c = -c, -a
    if octant & 2:
        b, d = -d, -b
    return (b, a, d, c) if octant & 1 else (a, b, c, d)


def _touches(t) -> bool:
    """Some point of the box has 0 <= second <= first coordinate."""
    return t[2] >= 0 and t[3] >= 0 and t[2] >= max(t[1], 0.0)


def _octant_bound(index: SpatialIndex, x: float, y: float, octant: int) -> float:
    """A block inside the octant has a point no farther than its farthest corner."""
    inside = lambda t: t[0] > 0 and t[1] >= 0 and t[3] < t[0]
    return min((far2(x, y, b.mbr) for b in index.blocks if b.n_owned and inside(_turned(b.mbr, x, y, octant))), default=inf)


def _points(frame: pd.DataFrame) -> np.ndarray:
    return np.array([(m["xmin"], m["ymin"]) for m in frame["mbr"]], float).reshape(-1, 2)


def _upper_right(points: np.ndarray) -> np.ndarray:
    """Points that no other one exceeds in both coordinates (one of them strictly)."""
    order = np.lexsort((-points[:, 1], -points[:, 0]))
    y = points[order, 1]
    best = np.r_[-np.inf, np.maximum.accumulate(y)[:-1]]
    x = points[order, 0]
    first = np.flatnonzero(np.r_[True, x[1:] != x[:-1]])
    group = np.repeat(np.arange(len(first)), np.diff(np.r_[first, len(x)]))
    # within one x only the topmost count, and they must exceed all with a greater x
    keep = (y == y[first][group]) & (y > best[first][group])
    return order[keep]


def _hull(points: np.ndarray) -> np.ndarray:
    """Corners of the convex hull, counter-clockwise, without those on its edges; of equal points the first one."""
    order = np.lexsort((points[:, 1], points[:, 0]))
    order = order[np.r_[True, (np.diff(points[order], axis=0) != 0).any(axis=1)]] if len(order) else order
    if len(order) < 3:
        return order

    def chain(items):
        out: list[int] = []
        for i in items:
            while len(out) > 1 and _turn(points[out[-2]], points[out[-1]], points[i]) <= 0:
                out.pop()
            out.append(i)
        return out[:-1]

    return np.array(chain(order.tolist()) + chain(order[::-1].tolist()))


def _turn(a, b, c) -> float:
    return (b[0] - a[0]) * (c[1] - a[1]) - (b[1] - a[1]) * (c[0] - a[0])


def _merged(index: SpatialIndex, blocks, chooser) -> DataFrame:
    """The choice in every block, then in groups of neighbouring blocks, again and again until one group is left. What a
    task holds are the choices of MERGED tasks before it, never the points."""
    columns, names_of = index.columns, list(index.ids)
    schema = index.data.select(columns).schema.add("_g", IntegerType())

    def local(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(names_of, kind="stable")  # of equal points the smallest id is kept
        return frame.iloc[chooser(_points(frame))][[*columns, "_g"]]

    place = {b.pid: i for i, b in enumerate(sorted(blocks, key=lambda b: (b.mbr[0] + b.mbr[2], b.pid)))}
    if not place:
        return index.data.select(columns).where("false")
    names = index.data.sparkSession.createDataFrame(list(place.items()), "pid int, _g int")
    some = scan_blocks(index, blocks).join(small(names, len(place)), "pid").select(*columns, "_g")
    groups = len(place)
    some = some.groupBy("_g").applyInPandas(local, schema)
    while groups > 1:
        groups = -(-groups // MERGED)
        some = some.withColumn("_g", F.floor(F.col("_g") / MERGED).cast("int")).groupBy("_g").applyInPandas(local, schema)
    return some.select(columns)


def _beaten(index: SpatialIndex) -> np.ndarray:
    """Blocks whose upper corner some block's lower corner exceeds in both coordinates: a sweep by x with the greatest
    y so far."""
    boxes = np.array([b.mbr for b in index.blocks], float).reshape(-1, 4)
    order = np.argsort(-boxes[:, 0], kind="stable")
    best = np.r_[-inf, np.maximum.accumulate(boxes[order, 1])] if len(order) else np.array([-inf])
    ahead = np.searchsorted(-boxes[order, 0], -boxes[:, 2], "left")  # lower corners strictly to the right
    return best[ahead] > boxes[:, 3]


def skyline(index: SpatialIndex) -> DataFrame:
    """Points that none exceeds in both coordinates. Blocks that some block's lower corner exceeds are not read."""
    blocks = [b for b, beaten in zip(index.blocks, _beaten(index)) if not beaten]
    columns = index.columns
    if not blocks:
        return index.data.select(columns).where("false")
    # equal points stay together: all of them are on the skyline
    return _merged(index, blocks, _upper_right)


def convex_hull(index: SpatialIndex) -> DataFrame:
    """Corners of the convex hull; of records at one place the one with the smallest ids.

    A block inside the hull of the blocks' own corners cannot hold one. Each side of a block's box is touched by a
    record, but its corners need not be, so a block is left out only if four others lie wholly beyond it, one in each
    quarter.
    """
    boxes = np.array([b.mbr for b in index.blocks], float).reshape(-1, 4)
    inner = np.ones(len(boxes), bool)
    for sx, sy in ((1, 1), (1, -1), (-1, 1), (-1, -1)):
        low = np.column_stack([boxes[:, 0] if sx > 0 else -boxes[:, 2], boxes[:, 1] if sy > 0 else -boxes[:, 3]]).reshape(-1, 2)
        high = np.column_stack([boxes[:, 2] if sx > 0 else -boxes[:, 0], boxes[:, 3] if sy > 0 else -boxes[:, 1]]).reshape(-1, 2)
        order = np.argsort(-low[:, 0], kind="stable")
        best = np.r_[-inf, np.maximum.accumulate(low[order, 1])] if len(order) else np.array([-inf])
        inner &= best[np.searchsorted(-low[order, 0], -high[:, 0], "left")] > high[:, 1]
    return _merged(index, [b for b, i in zip(index.blocks, inner) if not i], _hull)


def _closest(points: np.ndarray, names: np.ndarray) -> tuple[float, int, int]:
    """The nearest two of a set: squared distance and their places, equal ones by the smallest names. `names`: ranks."""
    order = np.lexsort((names, points[:, 1], points[:, 0]))
    p = points[order]
    same = np.flatnonzero((p[1:] == p[:-1]).all(axis=1))
    if len(same):  # equal places: of each the two smallest names stand first
        new = same[np.r_[True, np.diff(same) > 1]]
        first, second = order[new], order[new + 1]
        at = np.lexsort((names[second], names[first]))[0]
        return 0.0, int(first[at]), int(second[at])
    q, found, d = PackedTree(np.hstack([points, points])).nearest_many(points, 2)
    other = q != found
    q, found, d = q[other], found[other], d[other]
    a, b = np.where(names[q] < names[found], q, found), np.where(names[q] < names[found], found, q)
    at = np.lexsort((names[b], names[a], d))[0]
    return float(d[at]), int(a[at]), int(b[at])


def closest_pair(index: SpatialIndex) -> DataFrame:
    """The two nearest different records: one row with a and b (their first ids, in order) and dist2.

    Every block gives its nearest two. Pairs of two blocks can only be nearer if both points lie within that distance
    of the other's block: these strips are joined by distance, and the best of all is taken.
    """
    name = index.ids[0]
    kind = index.data.schema[name].dataType.simpleString()
    points = heap_view(index).where("mbr is not null").select(name, "mbr")
    if index.replicated:
        stored = with_cell(index).where(g.owns(F.col("cell"), g.top_left(F.col("mbr")))).select("pid", name, "mbr")
    else:
        stored = scan_blocks(index, index.blocks).select("pid", name, "mbr")

    def local(frame: pd.DataFrame) -> pd.DataFrame:
        if len(frame) < 2:
            return _NO_PAIR
        ids = frame[name].to_numpy()
        d, a, b = _closest(_points(frame), np.argsort(np.argsort(ids, kind="stable"), kind="stable"))
        return pd.DataFrame({"a": [ids[a]], "b": [ids[b]], "dist2": [d]})

    inner = stored.groupBy("pid").applyInPandas(local, f"a {kind}, b {kind}, dist2 double")
    nearest = inner.agg(F.min(F.struct("dist2", "a", "b")).alias("m")).first()["m"]
    if nearest is None:  # no block has two records
        reach = max((max(abs(v) for v in b.mbr) for b in index.blocks), default=0.0) * 4
    else:
        reach = nearest["dist2"] ** 0.5 * (1 + 1e-9)
    pairs = [(a, b) for a, b in prune_pairs(index, index, grow=max(reach, 1e-300)) if a.pid != b.pid]
    if not pairs:
        best = [(nearest["a"], nearest["b"], nearest["dist2"])] if nearest is not None else []
        return index.data.sparkSession.createDataFrame(best, f"a {kind}, b {kind}, dist2 double")
    windows = pair_frame(index, pairs, grow=reach).select(F.col("pid_r").alias("pid"), "pid_s")
    boxes = index.catalog().select(F.col("pid").alias("pid_s"), F.col("mbr").alias("other"))
    strips = stored.join(small(windows.join(boxes, "pid_s"), len(pairs)), "pid").where(g.box_gap2(F.col("mbr"), F.col("other")) <= reach * reach)
    strips = strips.select(name, "mbr").dropDuplicates([name])
    frame = SpatialFrame(strips, "point", (name,))
    across = join_sjmr(frame, frame, theta="dist", grow=reach).where(F.col(f"{name}_r") < F.col(f"{name}_s"))
    found = across.select(
        F.col(f"{name}_r").alias("a"),
        F.col(f"{name}_s").alias("b"),
        g.box_gap2(F.col("mbr_r"), F.col("mbr_s")).alias("dist2"),
    )
    known = index.data.sparkSession.createDataFrame(
        [(nearest["a"], nearest["b"], nearest["dist2"])] if nearest is not None else [],
        f"a {kind}, b {kind}, dist2 double",
    )
    return found.unionByName(known).orderBy("dist2", "a", "b").limit(1)




def farthest_pair(index: SpatialIndex) -> DataFrame:
    """The two points farthest apart are corners of the hull: they are found by walking round it with its opposite
    corner. One row with a and b (their first ids, in order) and dist2."""
    name = index.ids[0]
    kind = index.data.schema[name].dataType.simpleString()

    def calipers(frame: pd.DataFrame) -> pd.DataFrame:
        points, ids = _points(frame), frame[name].to_numpy()
        ring = _hull(points)
        if len(ring) < 2:
            return _NO_PAIR
        met = _opposite(points[ring])
        i, j = ring[met[:, 0]], ring[met[:, 1]]
        d = ((points[i] - points[j]) ** 2).sum(axis=1)
        a, b = np.minimum(ids[i], ids[j]), np.maximum(ids[i], ids[j])
        at = np.lexsort((b, a, -d))[0]
        return pd.DataFrame({"a": [a[at]], "b": [b[at]], "dist2": [d[at]]})

    # the corners alone, a few of any number of points, come together here
    return convex_hull(index).select(name, "mbr", F.lit(0).alias("_g")).groupBy("_g").applyInPandas(calipers, f"a {kind}, b {kind}, dist2 double")


def _opposite(ring: np.ndarray) -> np.ndarray:
    """Pairs of corners of a convex ring, counter-clockwise, that can be farthest apart."""
    n = len(ring)
    if n < 3:
        return np.array([[0, n - 1]])
    out, j = [], 1
    for i in range(n):
        a, b = ring[i], ring[(i + 1) % n]
        while _turn(a, b, ring[(j + 1) % n]) > _turn(a, b, ring[j]):
            out.append((i, j))
            j = (j + 1) % n
        out += [(i, j), ((i + 1) % n, j)]
        if _turn(a, b, ring[(j + 1) % n]) == _turn(a, b, ring[j]):
            out += [(i, (j + 1) % n), ((i + 1) % n, (j + 1) % n)]
    return np.array(out)
