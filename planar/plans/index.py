"""The two-level layout: blocks of records in Parquet directories by pid, and a small catalog with a row per block."""

from __future__ import annotations

import json
import time
import uuid
from collections.abc import Iterator
from dataclasses import dataclass, field, fields, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StringType, StructField, StructType

from planar.frame import SpatialFrame
from planar.functions import geometry as g
from planar.plans import partitioners as part
from planar.storage import small, workspace

SCHEMES = ("grid", "rtree", "rplus")
LOCALS = ("none", "sorted", "tree")
_BOX = "struct<xmin:double,ymin:double,xmax:double,ymax:double>"
CATALOG = f"pid int, cell {_BOX}, mbr {_BOX}, n_rows long, n_owned long, n_bytes long, wide double, high double"
_ABOUT = "scheme string, kind string, ids array<string>, space array<double>, schema string, local string, plan string"
#: Rows of a writing task at least; a block is never cut.
TASK_ROWS = 100_000
#: The setting for the tasks that list directories, at most.
LISTING = "spark.sql.sources.parallelPartitionDiscovery.parallelism"


@dataclass
class Block:
    """A row of the catalog. The cell is for ownership, the box of the content for pruning; wide and high are the
    greatest width and height of a record."""

    pid: int
    cell: tuple[float, float, float, float] | None
    mbr: tuple[float, float, float, float]
    n_rows: int
    n_owned: int
    n_bytes: int = 0
    wide: float = 0.0
    high: float = 0.0


@dataclass
class SpatialIndex:
    data: DataFrame  # the user's columns, mbr and pid
    blocks: list[Block]
    scheme: str
    kind: str
    ids: tuple[str, ...]
    meta: dict = field(default_factory=dict)

    @property
    def replicated(self) -> bool:
        return self.scheme != "rtree"

    @property
    def columns(self) -> list[str]:
        return [c for c in self.data.columns if c != "pid"]

    def catalog(self) -> DataFrame:
        """The global index as a table: a row per block, a few hundred bytes each, so it may be broadcast."""
        return catalog_frame(self.data.sparkSession, self.blocks)


def catalog_frame(spark: SparkSession, blocks: list[Block]) -> DataFrame:
    return spark.createDataFrame([tuple(getattr(b, f.name) for f in fields(b)) for b in blocks], CATALOG)


def _spread(value, low: float, high: float):
    """A coordinate on a scale of 0 to 65535."""
    share = (value - low) / (high - low) if high > low else F.lit(0.0)
    return F.least(F.greatest(F.floor(share * 65535), F.lit(0)), F.lit(65535)).cast("long")


#: The bits of a byte with a zero between any two.
_APART = [sum((v >> i & 1) << 2 * i for i in range(8)) for v in range(256)]


def _widened(value):
    """16 bits spread apart, by a constant table of bytes."""
    table = F.expr(f"array({', '.join(f'{v}L' for v in _APART)})")
    byte = lambda shift: F.get(table, F.shiftright(value, shift).bitwiseAND(F.lit(255).cast("long")).cast("int"))
    return byte(0).bitwiseOR(F.shiftleft(byte(8), 16))


def z_order(box, space):
    """Bits of the centre's coordinates interleaved."""
    parts = []
    for value, shift in (
        (_spread((box["xmin"] + box["xmax"]) / 2, space[0], space[2]), 0),
        (_spread((box["ymin"] + box["ymax"]) / 2, space[1], space[3]), 1),
    ):
        parts.append(F.shiftleft(_widened(value), shift))
    return parts[0].bitwiseOR(parts[1])


def partitioner(
    frame: SpatialFrame,
    scheme: str,
    blocks: int,
    space,
    count: int,
    seed: int = 0,
    sample_share: float = part.SAMPLE_SHARE,
    sample_cap: int = part.SAMPLE_CAP,
    quantiles: bool = False,
):
    if scheme == "grid":
        return part.grid_cells(space, blocks)
    if scheme not in SCHEMES:
        raise ValueError(f"unknown scheme {scheme}")
    if quantiles:
        return part.str_cells_quantile(frame.df, blocks, scheme == "rplus")
    return part.str_cells(part.draw_sample(frame.df, count, seed, sample_share, sample_cap), blocks, scheme == "rplus")


def build_index(
    frame: SpatialFrame, scheme: str, block_target: int | None = None, blocks: int | None = None, local: str = "sorted", seed: int = 0, path: str | None = None, plan=None,
    sample_share: float = part.SAMPLE_SHARE, sample_cap: int = part.SAMPLE_CAP, quantiles: bool = False, block_bytes: int | None = None, split_over: float | None = None,
) -> SpatialIndex:
    """Partition, sort inside the blocks, write, and describe the blocks.

    Blocks have about `block_target` records, or `block_bytes` bytes by the optimizer's estimate of the input, or are
    `blocks` in number. One shuffle by block. Records without a box go to block -1 and are found by no operation but
    the heap view. `plan` gives ready tiles (those of another index, say). With `split_over`, tiles of more than so many
    times the target are cut further, at the price of a pass that counts.

    local: "none" leaves a block's records as they come, "sorted" puts them along a Z-order, so that the reader's
    min-max ranges are narrow, "tree" does the same and marks the blocks for searches by packed trees, which the
    readers build from a block's boxes and keep (operators.blocks).
    """
    if local not in LOCALS:
        raise ValueError(f"unknown local index {local}")
    spark = frame.df.sparkSession
    took, began = {}, time.time()

    def lap(name: str) -> None:
        nonlocal began
        took[name], began = time.time() - began, time.time()

    space, count = part.space_of(frame.df)
    lap("bounds")
    if block_bytes:
        size = int(str(frame.df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
        blocks = part.blocks_for(size, block_bytes)
    n = blocks or part.blocks_for(count, block_target or 1_000_000)
    plan = plan or partitioner(frame, scheme, n, space, count, seed, sample_share, sample_cap, quantiles)
    lap("sample_and_tiles")
    boxed = frame.df.where("mbr is not null")
    if split_over:
        target = max(1, block_target or -(-count // n))
        full = plan.assign(boxed.select("mbr")).groupBy("pid").count().where(F.col("count") > split_over * target)
        plan = part.split_full(plan, {r["pid"]: r["count"] for r in full.collect()}, target, space)
        lap("split")
    path = path or workspace(spark)
    schema = StructType([*frame.df.schema.fields, StructField("pid", IntegerType())])
    index = SpatialIndex(
        spark.createDataFrame([], schema),
        [],
        scheme,
        frame.kind,
        frame.ids,
        {
            "space": space,
            "path": path,
            "local": local,
            "took": took,
            "count": count,
            "tiles": len(plan.cells()),
            "plan": plan,
            "version": uuid.uuid4().hex,
            "schema": schema,
            "gens": {},
        },
    )
    if count or frame.df.head(1):
        index = _add(index, _placed(plan, frame), "base", count, lap)
    _save_about(index)
    return index


def _placed(plan, frame: SpatialFrame) -> DataFrame:
    """Records with the pids of their blocks, -1 without a box."""
    lost = frame.df.where("mbr is null").withColumn("pid", F.lit(-1))
    return plan.assign(frame.df.where("mbr is not null")).withColumn("pid", F.col("pid").cast("int")).unionByName(lost)


def _add(index: SpatialIndex, placed: DataFrame, gen: str, count: int, lap=lambda name: None) -> SpatialIndex:
    """Write records as one generation of the layout, describe it alone, and merge its blocks with those there are.

    A generation written again replaces itself. Its catalog is written last, so one that was cut short is not seen.
    """
    meta, spark = index.meta, placed.sparkSession
    path, cells = meta["path"], dict(meta["plan"].cells())
    slots = max(cells) + 2
    tasks = min(slots, max(2 * spark.sparkContext.defaultParallelism, -(-count // TASK_ROWS)))
    # neighbouring blocks share a task while they are small; a block is in one task
    task = F.floor((F.col("pid") + 1) * F.lit(tasks) / slots).cast("int")
    dealt = placed.select(*[f.name for f in meta["schema"].fields]).repartitionById(tasks, task)
    _in_order(dealt, meta).write.mode("overwrite").option("parquet.block.size", 16 << 20).partitionBy("pid").parquet(f"{path}/data/gen={gen}")
    lap("write")
    raw = _raw(spark, meta["schema"], path, [gen])
    found = _describe(raw, cells)
    catalog_frame(spark, found).coalesce(1).write.mode("overwrite").parquet(f"{path}/catalog/gen={gen}")
    lap("catalog")
    # a directory for every block takes long to list: what lists the only generation is kept
    return _with_gens(index, {**meta["gens"], gen: found}, None if set(meta["gens"]) - {gen} else raw)


def _in_order(dealt: DataFrame, meta: dict) -> DataFrame:
    """Block by block, along the Z-order. A sort by an expression would compute it anew for every comparison, so the place
    on the curve is a column."""
    if meta["local"] == "none":
        return dealt.sortWithinPartitions("pid")
    return dealt.withColumn("_z", z_order(F.col("mbr"), meta["space"])).sortWithinPartitions("pid", "_z").drop("_z")


def _raw(spark: SparkSession, schema: StructType, path: str, gens) -> DataFrame:
    """The stored records of some generations, with gen. Their directories, one a block, are listed by as many tasks as
    keep the cores busy and not by one for each."""
    most = spark.conf.get(LISTING)
    spark.conf.set(LISTING, str(min(int(most), 4 * spark.sparkContext.defaultParallelism)))
    try:
        return spark.read.schema(
            StructType([*schema.fields, StructField("gen", StringType())])
        ).option("basePath", f"{path}/data").parquet(*[f"{path}/data/gen={g}" for g in gens])
    finally:
        spark.conf.set(LISTING, most)


def _with_gens(index: SpatialIndex, gens: dict[str, list[Block]], raw: DataFrame | None = None) -> SpatialIndex:
    """`raw`: the stored records of these generations, where they have been listed already."""
    meta = {**index.meta, "gens": gens, "version": uuid.uuid4().hex}
    spark, names = index.data.sparkSession, [f.name for f in meta["schema"].fields]
    raw = _raw(spark, meta["schema"], meta["path"], gens) if gens and raw is None else raw
    data = raw.select(names) if gens else spark.createDataFrame([], meta["schema"])
    return replace(index, data=data, blocks=_merged([b for found in gens.values() for b in found]), meta=meta)


def _merged(blocks: list[Block]) -> list[Block]:
    """One row per pid."""
    out: dict[int, Block] = {}
    for b in blocks:
        if (a := out.get(b.pid)) is not None:
            box = (min(a.mbr[0], b.mbr[0]), min(a.mbr[1], b.mbr[1]), max(a.mbr[2], b.mbr[2]), max(a.mbr[3], b.mbr[3]))
            b = Block(
                b.pid,
                b.cell,
                box,
                a.n_rows + b.n_rows,
                a.n_owned + b.n_owned,
                a.n_bytes + b.n_bytes,
                max(a.wide, b.wide),
                max(a.high, b.high),
            )
        out[b.pid] = b
    return sorted(out.values(), key=lambda b: b.pid)


def _describe(data: DataFrame, cells: dict) -> list[Block]:
    """The blocks of some data: boxes within the cells, records, records owned, bytes of the files, greatest records."""
    spark = data.sparkSession
    local = small(spark.createDataFrame([(p, c) for p, c in cells.items()], f"pid int, cell {_BOX}"), len(cells))
    stored = data.where("pid >= 0").select(
        "pid",
        "mbr",
        F.col("_metadata.file_path").alias("file"),
        F.col("_metadata.file_size").alias("bytes"),
    )
    rows = stored.join(local, "pid")
    clip = lambda name, pick: F.when(F.col("cell").isNull(), F.col(f"mbr.{name}")).otherwise(pick(F.col(f"mbr.{name}"), F.col(f"cell.{name}")))
    owned = F.col("cell").isNull() | g.owns(F.col("cell"), g.top_left(F.col("mbr")))
    box = [F.min(clip("xmin", F.greatest)), F.min(clip("ymin", F.greatest)), F.max(clip("xmax", F.least)), F.max(clip("ymax", F.least))]
    found = rows.groupBy("pid", "file").agg(
        F.struct(
            *[b.alias(n) for b, n in zip(box, ("xmin", "ymin", "xmax", "ymax"))]
        ).alias("mbr"), F.count("*").alias("n"), F.sum(owned.cast("long")).alias("o"),
        F.max("bytes").alias("bytes"), F.max(g.width(F.col("mbr"))).alias("wide"), F.max(g.height(F.col("mbr"))).alias("high"),
    )
    return _merged(
        [Block(r["pid"], cells[r["pid"]], tuple(r["mbr"]), r["n"], r["o"], r["bytes"], r["wide"], r["high"]) for r in found.collect()]
    )


def _save_about(index: SpatialIndex) -> None:
    spark, meta = index.data.sparkSession, index.meta
    about = [
        (index.scheme, index.kind, list(index.ids), list(meta["space"]), meta["schema"].json(), meta["local"], part.to_text(meta["plan"]))
    ]
    spark.createDataFrame(about, _ABOUT).coalesce(1).write.mode("overwrite").json(f"{meta['path']}/about")


def save_index(index: SpatialIndex, path: str) -> SpatialIndex:
    """The layout at another place, all generations as one, with the local order; at its own place there is nothing to
    do, as data, catalog and description are written with every change."""
    if index.meta["path"] == path:
        return index
    stored = replace(index, blocks=[], meta={**index.meta, "path": path, "gens": {}})
    if index.meta["gens"]:
        stored = _add(stored, index.data, "base", sum(b.n_rows for b in index.blocks))
    _save_about(stored)
    return stored


def open_index(spark: SparkSession, path: str) -> SpatialIndex:
    """A stored layout as it was left: it can be asked, joined and appended to."""
    about = spark.read.schema(_ABOUT).json(f"{path}/about").first()
    schema = StructType.fromJson(json.loads(about["schema"]))
    meta = {
        "space": tuple(about["space"]),
        "path": path,
        "local": about["local"],
        "plan": part.from_text(about["plan"]),
        "schema": schema,
        "gens": {},
    }
    index = SpatialIndex(spark.createDataFrame([], schema), [], about["scheme"], about["kind"], tuple(about["ids"]), meta)
    gens: dict[str, list[Block]] = {}
    if _exists(spark, f"{path}/catalog"):
        for r in spark.read.schema(f"{CATALOG}, gen string").parquet(f"{path}/catalog").collect():
            gens.setdefault(r["gen"], []).append(Block(r["pid"], tuple(r["cell"]) if r["cell"] else None, tuple(r["mbr"]), *r[3:8]))
    return _with_gens(index, gens)


def _exists(spark: SparkSession, path: str) -> bool:
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    return place.getFileSystem(spark._jsc.hadoopConfiguration()).exists(place)


def with_cell(index: SpatialIndex, data: DataFrame | None = None) -> DataFrame:
    cells = index.data.sparkSession.createDataFrame([(b.pid, b.cell) for b in index.blocks], f"pid int, cell {_BOX}")
    return (index.data if data is None else data).join(small(cells, len(index.blocks)), "pid")


def heap_view(index: SpatialIndex) -> DataFrame:
    """Every record once, whatever the replication, those without a box included."""
    if not index.replicated:
        return index.data.select(index.columns)
    owned = with_cell(index).where(g.owns(F.col("cell"), g.top_left(F.col("mbr")))).select(index.columns)
    return owned.unionByName(index.data.where("pid = -1").select(index.columns))


def append(index: SpatialIndex, frame: SpatialFrame, gen: str | None = None) -> SpatialIndex:
    """New records go to the existing tiles as a generation of their own, sorted like the others; boxes of blocks grow.

    Only the new records are shuffled and described. The same `gen` again replaces what it wrote before, so a batch that
    is replayed is stored once. save_index to another place makes one generation of all.
    """
    count = frame.df.count()
    return _add(index, _placed(index.meta["plan"], frame), gen or uuid.uuid4().hex, count) if count else index


def bucketed(index: SpatialIndex, name: str, buckets: int) -> SpatialIndex:
    """The layout as a table in buckets of whole blocks: joins by block need not shuffle it (join_distributed with
    local="sweep" or "tree"). The table lies beside the layout."""
    index.data.write.mode("overwrite").format("parquet").bucketBy(buckets, "pid").sortBy("pid").option("path", f"{index.meta['path']}/buckets-{name}").saveAsTable(name)
    return replace(index, data=index.data.sparkSession.table(name), meta={**index.meta, "buckets": buckets})


def replication(index: SpatialIndex) -> float:
    """Stored copies per record."""
    return sum(b.n_rows for b in index.blocks) / max(1, sum(b.n_owned for b in index.blocks))


def balance(index: SpatialIndex) -> float:
    """Largest block over the mean one."""
    rows = [b.n_rows for b in index.blocks]
    return max(rows) * len(rows) / sum(rows) if rows else 1.0


def touched(index: SpatialIndex, test) -> Iterator[Block]:
    return (b for b in index.blocks if test(b))
