"""Whole blocks handed to functions: a packed tree per block, its searches, joins of two blocks, and the hook for
operations of one's own. A block has a bounded number of records, so it fits one call."""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import ArrayType, LongType, StructField, StructType

from planar.functions import geometry as g
from planar.plans.index import Block, SpatialIndex, with_cell
from planar.plans.prune import pair_frame, prune, prune_pairs, scan_blocks
from planar.plans.tree import PackedTree, sweep
from planar.storage import small

#: Trees that a worker keeps from one task or query to the next.
KEPT_TREES = 64
_TREES: OrderedDict[tuple, PackedTree] = OrderedDict()
#: Records of one side that are tested together against a run of the other, the longest run, and the records of runs and
#: words of bits in a batch, about.
TOGETHER, LONGEST, HANDED = 32, 1 << 14, 1 << 18


def _tree(key: tuple | None, boxes: np.ndarray) -> PackedTree:
    """The tree of a block: built when the block is read, kept by the layout's version, the pid and the number of
    records. Records of a block come in the order of its file, so a kept tree fits them."""
    if key is None:
        return PackedTree(boxes)
    key = (*key, len(boxes), hash(boxes.tobytes()))
    if key not in _TREES:
        _TREES[key] = PackedTree(boxes)
        if len(_TREES) > KEPT_TREES:
            _TREES.popitem(last=False)
    _TREES.move_to_end(key)
    return _TREES[key]


def boxes_of(frame: pd.DataFrame, column: str = "mbr", grow: float = 0.0) -> np.ndarray:
    out = np.array([(m["xmin"], m["ymin"], m["xmax"], m["ymax"]) for m in frame[column]], float).reshape(-1, 4)
    return out + np.array([-grow, -grow, grow, grow])


def _holds(theta: str, p: np.ndarray, q: np.ndarray, grow: float) -> np.ndarray:
    """operators.join.predicate on pairs of boxes."""
    if theta == "overlaps":
        return (p[:, 0] <= q[:, 2]) & (p[:, 2] >= q[:, 0]) & (p[:, 1] <= q[:, 3]) & (p[:, 3] >= q[:, 1])
    if theta == "dist":
        dx, dy = (np.maximum(np.maximum(p[:, k] - q[:, k + 2], q[:, k] - p[:, k + 2]), 0.0) for k in (0, 1))
        return dx * dx + dy * dy <= grow * grow
    if theta not in ("contains", "within"):
        raise ValueError(f"unknown predicate {theta}")
    a, b = (p, q) if theta == "contains" else (q, p)
    return (a[:, 0] <= b[:, 0]) & (a[:, 2] >= b[:, 2]) & (a[:, 1] <= b[:, 1]) & (a[:, 3] >= b[:, 3])


def _sides(box: str, prefix: str) -> list:
    """A box column as four plain numbers, which reach a worker without a dictionary for every record."""
    return [F.col(box)[n].alias(f"{prefix}{i}") for i, n in enumerate(("xmin", "ymin", "xmax", "ymax"))]


def pair_join(left: DataFrame, right: DataFrame, method: str, keep: list[str], theta: str = "overlaps", grow: float = 0.0) -> DataFrame:
    """Both sides have `pair`, left has own (the box whose reference points the pair reports, or null); the pairs of
    records of each pair of blocks by a sweep or by their two trees, with the columns `keep`.

    What goes to the workers are the sides of the boxes and kept columns; what comes back are kept columns only.
    """
    fields = {f.name: f for df in (left, right) for f in df.schema}
    schema = StructType([fields[c] for c in keep])
    ours, theirs = [c for c in keep if c in left.columns], [c for c in keep if c not in left.columns]
    left = left.select("pair", *_sides("mbr_r", "_a"), *_sides("own", "_o"), *ours)
    # both sides come from one pair table: a new name keeps their columns apart
    right = right.select(F.col("pair").alias("pair_s"), *_sides("mbr_s", "_b"), *theirs)

    def work(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(a) or not len(b):
            return pd.DataFrame({c: pd.Series([], dtype=object) for c in keep})
        p, q = (df[[f"{x}{i}" for i in range(4)]].to_numpy(float) for df, x in ((a, "_a"), (b, "_b")))
        wide = q + np.array([-grow, -grow, grow, grow])
        i, j = PackedTree(p).join(PackedTree(wide)) if method == "tree" else sweep(p, wide)
        if theta != "overlaps" or grow:
            ok = _holds(theta, p[i], q[j], grow)
            i, j = i[ok], j[ok]
        own = a[["_o0", "_o1", "_o2", "_o3"]].iloc[0].to_numpy(float)
        if not np.isnan(own[0]):
            x, y = np.maximum(p[i, 0], q[j, 0]), np.minimum(p[i, 3], q[j, 3])
            ok = (x >= own[0]) & (x < own[2]) & (y >= own[1]) & (y < own[3])
            i, j = i[ok], j[ok]
        return pd.concat([df[names].iloc[at].reset_index(drop=True) for df, names, at in ((a, ours, i), (b, theirs, j))], axis=1)[keep]

    return left.groupBy("pair").cogroup(right.groupBy("pair_s")).applyInPandas(work, schema)


def meeting(p: np.ndarray, q: np.ndarray, f: np.ndarray, e: np.ndarray, theta: str = "overlaps", grow: float = 0.0) -> Iterator[tuple]:
    """Pairs of boxes that meet and whose bits f and e make 3 together: positions in p, positions in q, and a table of
    which of them meet. Every row and every column of a table has a pair, and a pair is in one table.

    For each value of f only the boxes with the missing bits are looked at. Both lie along x, so that a few neighbours
    of p are tested, all at once, against the run of q between the first that reaches them and the last that begins
    before they end.
    """
    for bits in range(4):
        ours, theirs = np.flatnonzero(f == bits), np.flatnonzero(e | bits == 3)
        ours, theirs = ours[np.argsort(p[ours, 0])], theirs[np.argsort(q[theirs, 0])]
        a, b = p[ours], np.ascontiguousarray(q[theirs].T)
        begin, furthest = b[0] - grow, np.maximum.accumulate(b[2] + grow)
        for at in range(0, len(ours) if len(theirs) else 0, TOGETHER):
            some = a[at : at + TOGETHER]
            low, high = np.searchsorted(furthest, some[0, 0]), np.searchsorted(begin, some[:, 2].max(), "right")
            for cut in range(low, high, LONGEST):
                run = slice(cut, min(high, cut + LONGEST))
                met = _holds(theta, some[:, :, None], b[None, :, run], grow)
                i, j = met.any(axis=1), met.any(axis=0)
                if i.any():
                    met = met.take(np.flatnonzero(j), axis=1, mode="clip") if not j.all() else met
                    yield ours[at : at + TOGETHER][i], theirs[run][j], met[i] if not i.all() else met


def bit_join(left: DataFrame, right: DataFrame, n_pairs: int, keep: list[str], theta: str = "overlaps", grow: float = 0.0) -> DataFrame:
    """Both sides have `pair`, and left the bits _o_r and right _o_s, which make 3 together where a pair of blocks reports
    the pair of records; the pairs of records of each pair of blocks with the columns `keep`.

    The workers give a few records of left, a run of right and a bit for each two of them, in batches of a bounded size;
    generated code writes out the pairs. So a pair costs a worker a bit and no row. The number of tasks is given, as
    adaptive execution would go by the inputs, which are much smaller than the results.
    """
    left, right = left.withColumn("_any_r", F.lit(True)), right.withColumn("_any_s", F.lit(True))
    fields = {f.name: f for df in (left, right) for f in df.schema}
    ours, theirs = ([c for c in keep if c in df.columns] or [none] for df, none in ((left, "_any_r"), (right, "_any_s")))
    schema = StructType([*[StructField(c, ArrayType(fields[c].dataType)) for c in ours + theirs], StructField("_met", ArrayType(LongType()))])
    sides = lambda mbr, bits: ("pair", *_sides(mbr, "_b"), F.col(bits).cast("byte").alias("_o"))
    both = left.select(F.lit(True).alias("_left"), *sides("mbr_r", "_o_r"), *ours).unionByName(
        right.select(F.lit(False).alias("_left"), *sides("mbr_s", "_o_s"), *theirs), allowMissingColumns=True
    )

    # times come with the zone of the session and are taken back in UTC
    types = {c: to_arrow_type(fields[c].dataType) for c in ours + theirs}

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(batches)
        first = rows["_left"].to_numpy()
        sizes = np.stack([rows[f"_b{i}"].to_numpy() for i in range(4)], 1)
        kept = {c: rows[c].combine_chunks().cast(types[c]) for c in ours + theirs}
        held: list[tuple] = []

        def batch() -> pa.RecordBatch:
            i, j, met = zip(*held)
            lists = [_lists(kept[c], where) for names, where in ((ours, i), (theirs, j)) for c in names]
            return pa.RecordBatch.from_arrays([*lists, _lists(None, met)], schema.names)

        a, b = np.flatnonzero(first), np.flatnonzero(~first)
        bits, size = rows["_o"].to_numpy(), 0
        for i, j, met in meeting(sizes[a], sizes[b], bits[a], bits[b], theta, grow):
            held.append((a[i], b[j], _words(met)))
            size += len(j) + len(held[-1][2])
            if size >= HANDED:
                yield batch()
                held, size = [], 0
        if held:
            yield batch()

    tasks = min(n_pairs, int(both.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    tables = both.repartition(max(1, tasks), "pair").groupBy("pair").applyInArrow(work, schema)
    words = F.floor((F.size(theirs[0]) + 63) / 64).cast("int")
    tables = tables.select("*", F.posexplode(ours[0]).alias("_i", "_ours")).select(
        F.col("_ours").alias(ours[0]), *[F.get(c, F.col("_i")).alias(c) for c in ours[1:]], *theirs, "_met", (F.col("_i") * words).alias("_at")
    )
    tables = tables.select("*", F.posexplode(theirs[0]).alias("_j", "_theirs"))
    tables = tables.where("get(_met, _at + shiftright(_j, 6)) >>> (_j & 63) & 1 = 1")
    return tables.select(*ours, F.col("_theirs").alias(theirs[0]), *[F.get(c, F.col("_j")).alias(c) for c in theirs[1:]]).select(keep)


def _words(met: np.ndarray) -> np.ndarray:
    """A table of truth values as whole numbers of 64 bits, each row beginning with a new one."""
    out = np.zeros((len(met), -(-met.shape[1] // 64) * 8), np.uint8)
    out[:, : -(-met.shape[1] // 8)] = np.packbits(met, axis=1, bitorder="little")
    return out.view("<i8").ravel()


def _lists(column: pa.Array | None, parts: tuple[np.ndarray, ...]) -> pa.Array:
    """A list for each part: of what stands at these positions of the column, or of the numbers themselves."""
    items = pa.array(np.concatenate(parts))
    if column is not None:
        items = column.take(items)
    offsets = np.concatenate([[0], np.cumsum([len(x) for x in parts])])
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), items)


def spatial_map(index: SpatialIndex, block_filter: Callable[[Block], bool], fn: Callable, schema) -> DataFrame:
    """fn(box, tree, records) once per block that the filter keeps. fn gets pandas records and gives pandas records."""
    blocks = prune(index, block_filter)
    boxes = {b.pid: b.mbr for b in blocks}
    version = index.meta["version"]

    def work(frame: pd.DataFrame) -> pd.DataFrame:
        pid = int(frame["pid"].iloc[0])
        return fn(boxes[pid], _tree((version, pid), boxes_of(frame)), frame.drop(columns="pid"))

    return scan_blocks(index, blocks).groupBy("pid").applyInPandas(work, schema)


def spatial_map_pairs(
    r: SpatialIndex,
    s: SpatialIndex,
    fn: Callable,
    schema,
    pair_filter: Callable[[Block, Block], bool] | None = None,
) -> DataFrame:
    """fn((box, box), (tree, tree), (records, records)) once per pair of blocks that can match."""
    pairs = prune_pairs(r, s, theta=pair_filter)
    boxes = {i: (a.mbr, b.mbr) for i, (a, b) in enumerate(pairs)}
    known = small(pair_frame(r, pairs).select("pair", "pid_r", "pid_s"), len(pairs))
    left = scan_blocks(r, list({a.pid: a for a, _ in pairs}.values())).withColumnRenamed("pid", "pid_r").join(known.drop("pid_s"), "pid_r").drop("pid_r")
    right = scan_blocks(s, list({b.pid: b for _, b in pairs}.values())).withColumnRenamed("pid", "pid_s").join(known.drop("pid_r"), "pid_s").drop("pid_s")

    def work(key, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        trees = PackedTree(boxes_of(a)), PackedTree(boxes_of(b))
        return fn(boxes[int(key[0])], trees, (a.drop(columns="pair"), b.drop(columns="pair_s")))

    return left.groupBy("pair").cogroup(right.withColumnRenamed("pair", "pair_s").groupBy("pair_s")).applyInPandas(work, schema)


def range_by_tree(index: SpatialIndex, area) -> DataFrame:
    """The range query through the tree of every touched block. With copies, the block whose cell holds the upper left
    corner of a record's common part with the area reports it."""
    columns = index.columns

    def work(_, tree: PackedTree, rows: pd.DataFrame) -> pd.DataFrame:
        return rows.iloc[tree.search(area)][[*columns, "pid"]]

    found = _with_pid(index, lambda b: b.mbr[0] <= area[2] and b.mbr[2] >= area[0] and b.mbr[1] <= area[3] and b.mbr[3] >= area[1], work)
    if index.replicated:
        wanted = F.struct(*[F.lit(float(v)).alias(n) for v, n in zip(area, ("xmin", "ymin", "xmax", "ymax"))])
        found = with_cell(index, found).where(g.owns(F.col("cell"), g.reference_point(F.col("mbr"), wanted)))
    return found.select(columns)


def knn_by_tree(index: SpatialIndex, x: float, y: float, k: int) -> DataFrame:
    """The k nearest, by the trees of the blocks within the catalog's bound, then one ranking. Of a record's copies the
    one whose cell holds its point nearest to the query counts."""
    from planar.operators.knn import near2, radius_bound, reported_once

    r2 = radius_bound(index, x, y, k)
    columns = index.columns

    def work(_, tree: PackedTree, rows: pd.DataFrame) -> pd.DataFrame:
        return rows.iloc[tree.nearest(x, y, k)][[*columns, "pid"]]

    near = _with_pid(index, lambda b: near2(x, y, b.mbr) <= r2, work)
    if index.replicated:
        near = reported_once(with_cell(index, near).withColumn("q", g.point(x, y)))
    return near.select(*columns, g.min_dist2(g.point(x, y), F.col("mbr")).alias("dist2")).orderBy("dist2", *index.ids).limit(k)


def _with_pid(index: SpatialIndex, block_filter: Callable[[Block], bool], work: Callable) -> DataFrame:
    """spatial_map that keeps the pid of each record."""
    blocks = prune(index, block_filter)
    version = index.meta["version"]

    def of_block(frame: pd.DataFrame) -> pd.DataFrame:
        return work(None, _tree((version, int(frame["pid"].iloc[0])), boxes_of(frame)), frame)

    return scan_blocks(index, blocks).groupBy("pid").applyInPandas(of_block, index.data.select(*index.columns, "pid").schema)
