"""Registered queries of the spatial engine, each with the brute-force SQL that must give the same rows."""

from __future__ import annotations

import hashlib
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from planar.frame import SpatialFrame
from planar.functions import geometry as g
from planar.functions.sql import register_index
from planar.metrics import scanned
from planar.operators import blocks, extra, join, knn, range as rng
from planar.plans import partitioners as part
from planar.plans.index import SCHEMES, SpatialIndex, append, bucketed, build_index, heap_view, open_index, save_index
from planar.plans.prune import join_cost, meets, prune, prune_pairs
from planar.sources import fixtures as fx
from planar.sources.text import read_csv_points
from planar.storage import workspace
from planar.streaming import points as stream

Query = Callable[[SparkSession, str], DataFrame]

_BUILT: dict[tuple, SpatialIndex] = {}


#: Records of a block, which makes 256 blocks of the 600,000 at scale 0.1; smaller tables get 16 blocks or so.
BLOCK_ROWS = 2_344


def blocks_of(rows: int) -> int:
    return part.blocks_for(rows, min(BLOCK_ROWS, -(-rows // 16)))


def indexed(
    spark: SparkSession,
    sf_dir: str,
    fixture: str,
    scheme: str,
    where: str | None = None,
    local: str = "sorted",
    build: tuple = (),
    **options,
) -> SpatialIndex:
    """The layout of a fixture, built once for a session; `build`: pairs of further options of build_index."""
    key = (spark.sparkContext.applicationId, sf_dir, fixture, scheme, where, local, build, tuple(options.items()))
    if key not in _BUILT:
        frame = fx.stored(spark, sf_dir, fixture, where, **options)
        _BUILT[key] = build_index(frame, scheme, local=local, **({"blocks": blocks_of(frame.df.count())} | dict(build)))
    return _BUILT[key]


# the fixtures as SQL: id and box
_SEC = "CAST((epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01 00:00:00')) // 1000000 AS DOUBLE)"
_C = "CAST(CAST(round({0} * 100) AS BIGINT) AS DOUBLE)"


def _rects(d: int = 100) -> str:
    return (
        "SELECT *, xmin + w AS xmax, ymin + h AS ymax FROM (SELECT CAST(((((l_orderkey*20000+l_partkey)*1000+l_suppkey)*8+l_linenumber)*64+l_quantity) AS BIGINT) AS id, "
        f"CAST(CAST(round(l_extendedprice * 100) AS BIGINT) % 1000000 AS DOUBLE) AS xmin, CAST((l_orderkey*7919+l_partkey*104729+l_suppkey*1299709+l_linenumber*15485863) % 1000000 AS DOUBLE) AS ymin, "
        f"CAST(l_quantity*{d}/50 AS DOUBLE) AS w, CAST(round(l_discount*100)*{d}/10 AS DOUBLE) AS h, l_orderkey, l_linestatus FROM lineitem)"
    )


def _points(inner: str) -> str:
    return f"SELECT *, x AS xmin, y AS ymin, x AS xmax, y AS ymax FROM ({inner})"


SQL = {
    "pts_orders": _points(
        f"SELECT o_orderkey AS id, CAST(date_diff('day', TIMESTAMP '1995-01-01 00:00:00', o_orderdate) AS DOUBLE) AS x, {_C.format('o_totalprice')} AS y FROM orders"
    ),
    "pts_events": _points(f"SELECT event_id AS id, {_SEC} AS x, {_C.format('value')} AS y FROM events"),
    "pts_embed": _points("SELECT vec_id AS id, CAST(embedding[1] AS DOUBLE) AS x, CAST(embedding[2] AS DOUBLE) AS y FROM embeddings"),
    "rects_synth": _rects(),
    "pts_synth": _points(f"SELECT id, xmin AS x, ymin AS y, l_orderkey FROM ({_rects()})"),
    "segs_events": f"SELECT *, least(x1, x2) AS xmin, least(y1, y2) AS ymin, greatest(x1, x2) AS xmax, greatest(y1, y2) AS ymax FROM (SELECT event_id AS id, user_id, event_type, {_SEC} AS x1, {_C.format('value')} AS y1, lead({_SEC}) OVER u AS x2, lead({_C.format('value')}) OVER u AS y2 FROM events WINDOW u AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE x2 IS NOT NULL",
    "polys_part": "SELECT *, cx - r AS xmin, cy - r AS ymin, cx + r AS xmax, cy + r AS ymax FROM (SELECT p_partkey AS id, CAST((round(p_retailprice*10)-9000)*10 AS DOUBLE) AS cx, CAST((p_partkey*7919) % 10000 AS DOUBLE) AS cy, CAST(2*p_size AS DOUBLE) AS r FROM part)",
    "pts_customer": _points(
        f"SELECT c_custkey AS id, CAST((CAST(round(c_acctbal * 100) AS BIGINT)+100000) % 10000 AS DOUBLE) AS x, CAST((c_custkey*104729) % 10000 AS DOUBLE) AS y FROM customer"
    ),
}
AREAS = {
    "pts_orders": (400.0, 10_000_000.0, 800.0, 20_000_000.0),
    "pts_events": (648_000.0, 1_000.0, 1_296_000.0, 5_000.0),
    "rects_synth": (200_000.0, 300_000.0, 500_000.0, 450_000.0),
    "segs_events": (648_000.0, 1_000.0, 1_296_000.0, 5_000.0),
    "polys_part": (2_000.0, 2_000.0, 6_000.0, 7_000.0),
}
#: A point of the nearest queries on each fixture.
AT = {
    "pts_events": (1_296_000.0, 3_000.0),
    "pts_orders": (1_000.0, 15_000_000.0),
    "pts_embed": (0.0, 0.0),
    "pts_synth": (500_000.0, 500_000.0),
}


def _in(area, strict: bool = False) -> str:
    lt, gt = ("<", ">") if strict else ("<=", ">=")
    return f"xmin {lt} {area[2]} AND xmax {gt} {area[0]} AND ymin {lt} {area[3]} AND ymax {gt} {area[1]}"


def _batch_sql(fixture_sql: str, n: int = 20) -> str:
    return f"SELECT row_number() OVER (ORDER BY ((id % 1000003) * 7919) % 1000003, id) - 1 AS qid, (xmin + xmax) / 2 AS qx, (ymin + ymax) / 2 AS qy FROM ({fixture_sql}) QUALIFY qid < {n}"


_GAP = "(greatest(xmin - qx, qx - xmax, 0) * greatest(xmin - qx, qx - xmax, 0) + greatest(ymin - qy, qy - ymax, 0) * greatest(ymin - qy, qy - ymax, 0))"


def _knn_sql(fixture_sql: str, queries: str, k: int) -> str:
    return f"SELECT qid, id, CAST(d2 AS BIGINT) AS dist2, rank FROM (SELECT qid, id, {_GAP} AS d2, row_number() OVER (PARTITION BY qid ORDER BY {_GAP}, id) AS rank FROM ({fixture_sql}), ({queries})) WHERE rank <= {k}"


def _one(x: float, y: float) -> str:
    return f"SELECT 0 AS qid, {x} AS qx, {y} AS qy"


def _ids(df: DataFrame) -> DataFrame:
    return df.select(F.col("id").cast("long").alias("id"))


def _near(df: DataFrame) -> DataFrame:
    rank = F.row_number().over(Window.orderBy("dist2", "id"))  # over k rows
    return df.select(F.lit(0).alias("qid"), "id", F.col("dist2").cast("long").alias("dist2"), rank.alias("rank"))


def _nears(df: DataFrame) -> DataFrame:
    return df.select("qid", "id", F.col("dist2").cast("long").alias("dist2"), "rank")


def _pairs(df: DataFrame) -> DataFrame:
    return df.select(F.col("id_r").cast("long").alias("id_r"), F.col("id_s").cast("long").alias("id_s"))


def _meet(a: str, b: str) -> str:
    return f"{a}.xmin <= {b}.xmax AND {a}.xmax >= {b}.xmin AND {a}.ymin <= {b}.ymax AND {a}.ymax >= {b}.ymin"


def _join_sql(r: str, s: str, cond: str = "TRUE") -> str:
    return f"SELECT r.id AS id_r, s.id AS id_s FROM ({r}) r JOIN ({s}) s ON {_meet('r', 's')} AND {cond}"


def segment_meets(area) -> F.Column:
    """Exact test of a segment against a box: an end inside, or a diagonal of the box crossed."""
    x0, y0, x1, y1 = area
    s = F.struct("x1", "y1", "x2", "y2")
    inside = (F.col("x1") >= x0) & (F.col("x1") <= x1) & (F.col("y1") >= y0) & (F.col("y1") <= y1)
    return inside | g.segments_cross(s, g.segment(x0, y0, x1, y1)) | g.segments_cross(s, g.segment(x0, y1, x1, y0))


def _cross_sql(a: tuple[str, str, str, str], b: tuple[str, str, str, str]) -> str:
    side = lambda p, c: f"sign(({p[2]}-{p[0]})*({c[1]}-{p[1]}) - ({p[3]}-{p[1]})*({c[0]}-{p[0]}))"
    on = lambda p, c: f"({side(p, c)} = 0 AND least({p[0]},{p[2]}) <= {c[0]} AND {c[0]} <= greatest({p[0]},{p[2]}) AND least({p[1]},{p[3]}) <= {c[1]} AND {c[1]} <= greatest({p[1]},{p[3]}))"
    ends = [on(a, b[:2]), on(a, b[2:]), on(b, a[:2]), on(b, a[2:])]
    return f"(({side(a, b[:2])} <> {side(a, b[2:])} AND {side(b, a[:2])} <> {side(b, a[2:])}) OR {' OR '.join(ends)})"


# joins
_O, _F = "l_linestatus = 'O'", "l_linestatus = 'F'"


def _of(spark, d, scheme, where, edge: int = 1000) -> SpatialIndex:
    return indexed(spark, d, "rects_synth", scheme, where, d=edge)


def _rect_join(spark, d, left="rtree", right=None, **options) -> DataFrame:
    return _pairs(join.join_distributed(_of(spark, d, left, _O), _of(spark, d, right or left, _F), columns=("id",), **options))


def _seg_join(spark, d, scheme, **options) -> DataFrame:
    wheres = "event_type = 'view'", "event_type = 'purchase'"
    r, s = (indexed(spark, d, "segs_events", scheme, w) for w in wheres)
    return _pairs(join.join_distributed(r, s, **options))


_GRIDS = [(3, 4), (4, 4), (2, 4), (2, 8), (8, 8)]


def _square(spark, n: int) -> SpatialIndex:
    """A grid layout of n x n cells with a point in the middle of each."""
    rows = spark.range(n * n).selectExpr(
        "id",
        f"cast((id % {n}) * 2 + 1 as double) / {2 * n} as x",
        f"cast((id div {n}) * 2 + 1 as double) / {2 * n} as y",
    )
    key = (spark.sparkContext.applicationId, "square", n)
    if key not in _BUILT:
        _BUILT[key] = build_index(SpatialFrame.of(rows, "point"), "grid", plan=part.Grid((0.0, 0.0, 1.0, 1.0), n, n))
    return _BUILT[key]


def _block_pairs(spark, d, a: int, b: int) -> DataFrame:
    pairs = prune_pairs(_square(spark, a), _square(spark, b))
    return spark.createDataFrame([(x.pid, y.pid) for x, y in pairs], "pid_r long, pid_s long")


def _block_pairs_sql(a: int, b: int) -> str:
    meet = f"x.i * {b} < (y.i + 1) * {a} AND y.i * {a} < (x.i + 1) * {b} AND x.j * {b} < (y.j + 1) * {a} AND y.j * {a} < (x.j + 1) * {b}"
    cells = lambda n: f"(SELECT i, j FROM generate_series(0, {n - 1}) a(i), generate_series(0, {n - 1}) b(j))"
    return f"SELECT CAST(x.j * {a} + x.i AS BIGINT) AS pid_r, CAST(y.j * {b} + y.i AS BIGINT) AS pid_s FROM {cells(a)} x JOIN {cells(b)} y ON {meet}"


def _cost_choice(spark, d) -> DataFrame:
    rows = [(f"{a}x{b}", *join_cost(_square(spark, a), _square(spark, b))) for a, b in _GRIDS]
    return spark.createDataFrame(rows, "pair string, m_j long, m_p long, preprocess boolean")


_COST_SQL = " UNION ALL ".join(f"SELECT '{a}x{b}' AS pair, count(*) AS m_j, CAST({a * a + b * b} AS BIGINT) AS m_p, {a * a + b * b} < count(*) AS preprocess FROM ({_block_pairs_sql(a, b)})" for a, b in _GRIDS)

# an 8 x 8 grid over the square of the synthetic boxes, by its formula
_SQUARE8 = part.Grid((0.0, 0.0, 1_000_000.0, 1_000_000.0), 8, 8)
_SLOT = "CAST(least(greatest(floor({0} / 125000.0), 0), 7) AS BIGINT)"
_CELLS_SQL = f"SELECT id, xmin, ymin, xmax, ymax, r * 8 + c AS cell FROM (SELECT *, unnest(range({_SLOT.format('ymin')}, {_SLOT.format('ymax')} + 1)) AS r FROM (SELECT *, unnest(range({_SLOT.format('xmin')}, {_SLOT.format('xmax')} + 1)) AS c FROM ({_rects(1000)})))"


def _grid_rows(spark, d) -> DataFrame:
    return _SQUARE8.assign(fx.rects_synth(spark, d, 1000).df).select("id", "mbr", F.col("pid").cast("long").alias("cell"))


def _cell_counts(df: DataFrame, *keys) -> DataFrame:
    return df.groupBy(*keys).agg(F.count("*").alias("n"))


def _density(spark, d) -> DataFrame:
    p = fx.pts_synth(spark, d).df
    return p.select(
        (_SQUARE8.row(F.col("y")) * 8 + _SQUARE8.column(F.col("x"))).cast("long").alias("c8"),
        (F.floor(F.col("y") / 250_000) * 4 + F.floor(F.col("x") / 250_000)).cast("long").alias("c4"),
    )


_DENSITY_SQL = f"SELECT {_SLOT.format('y')} * 8 + {_SLOT.format('x')} AS c8, CAST(floor(y / 250000) * 4 + floor(x / 250000) AS BIGINT) AS c4 FROM ({SQL['pts_synth']})"


def _closeness(spark, d, c: float) -> DataFrame:
    """Nearest ten of points on the diagonals of three grid cells: from the centre (0) to the corner (1)."""
    index = indexed(spark, d, "pts_synth", "grid", build=(("plan", _SQUARE8),))
    rows = [(i, 125_000.0 * (cx + 0.5 + c / 2), 125_000.0 * (cy + 0.5 + c / 2)) for i, (cx, cy) in enumerate(((1, 1), (3, 5), (6, 2)))]
    return _nears(knn.knn_batch(index, spark.createDataFrame(rows, "qid long, x double, y double"), 10))


def _closeness_sql(c: float) -> str:
    rows = " UNION ALL ".join(f"SELECT {i} AS qid, {125_000.0 * (cx + 0.5 + c / 2)} AS qx, {125_000.0 * (cy + 0.5 + c / 2)} AS qy" for i, (cx, cy) in enumerate(((1, 1), (3, 5), (6, 2))))
    return f"SELECT CAST(qid AS BIGINT) AS qid, id, dist2, rank FROM ({_knn_sql(SQL['pts_synth'], rows, 10)})"


def _str_exact(spark, d) -> DataFrame:
    by_x = Window.orderBy("x", "id")
    rows = fx.pts_customer(spark, d).df.withColumn("slab", F.ntile(8).over(by_x))
    return rows.withColumn("run", F.ntile(8).over(Window.partitionBy("slab").orderBy("y", "id"))).select("id", "slab", "run")


def _table() -> dict[str, tuple[Query, str | None]]:
    out: dict[str, tuple[Query, str | None]] = {}

    # range
    for f in ("pts_orders", "rects_synth", "segs_events", "polys_part"):
        sql = f"SELECT id FROM ({SQL[f]}) WHERE {_in(AREAS[f])}"
        out[f"range_scan_{f}"] = (lambda s, d, f=f: _ids(rng.range_scan(fx.stored(s, d, f), AREAS[f])), sql)
        for scheme in SCHEMES:
            out[f"range_{scheme}_{f}"] = (lambda s, d, f=f, k=scheme: _ids(rng.range_query(indexed(s, d, f, k), AREAS[f])), sql)
    out["range_rtree_events_tree"] = (
        lambda s, d: _ids(blocks.range_by_tree(indexed(s, d, "pts_events", "rtree"), AREAS["pts_events"])),
        f"SELECT id FROM ({SQL['pts_events']}) WHERE {_in(AREAS['pts_events'])}",
    )
    out["range_refined_segs"] = (
        lambda s, d: _ids(rng.range_query(indexed(s, d, "segs_events", "rplus"), AREAS["segs_events"], refine=segment_meets)),
        "SELECT id FROM ({0}) WHERE {1} AND ((x1 BETWEEN {2} AND {4} AND y1 BETWEEN {3} AND {5}) OR {6} OR {7})".format(
            SQL["segs_events"], _in(AREAS["segs_events"]), *AREAS["segs_events"], *[
                _cross_sql(("x1", "y1", "x2", "y2"), tuple(str(v) for v in diagonal)) for a in [AREAS["segs_events"]] for diagonal in ((a[0], a[1], a[2], a[3]), (a[0], a[3], a[2], a[1]))
            ]
        ),
    )
    for name, fraction in (("1e6", 1e-6), ("1e4", 1e-4), ("1e2", 1e-2)):
        half = 1_000_000 * fraction**0.5 / 2
        sql = f"SELECT CAST(qid AS BIGINT) AS qid, id FROM ({_rects()}), ({_batch_sql(_rects())}) WHERE xmin <= qx + {half} AND xmax >= qx - {half} AND ymin <= qy + {half} AND ymax >= qy - {half}"
        for scheme in SCHEMES if name == "1e4" else ("rplus",):
            key = f"range_batch20_{scheme}" if name == "1e4" else f"range_batch20_area_{name}"
            out[key] = (
                lambda s, d, k=scheme, p=fraction: rng.range_batch(
                    indexed(s, d, "rects_synth", k),
                    fx.areas(fx.stored(s, d, "rects_synth"), p),
                ).select("qid", "id"),
                sql,
            )
        if name == "1e4":
            out["range_batch20_scan"] = (
                lambda s, d, p=fraction: rng.range_batch_scan(
                    fx.stored(s, d, "rects_synth"),
                    fx.areas(fx.stored(s, d, "rects_synth"), p),
                ).select("qid", "id"),
                sql,
            )
    for edge in (1, 100, 10_000):
        out[f"range_edge_{edge}"] = (
            lambda s, d, e=edge: _ids(rng.range_query(_of(s, d, "grid", None, e), AREAS["rects_synth"])),
            f"SELECT id FROM ({_rects(edge)}) WHERE {_in(AREAS['rects_synth'])}",
        )
    for kind in ("open", "closed"):
        sql = f"SELECT id FROM ({SQL['pts_orders']}) WHERE {_in(AREAS['pts_orders'], kind == 'open')}"
        out[f"range_{kind}_scan"] = (lambda s, d, b=kind: _ids(rng.range_scan(fx.stored(s, d, "pts_orders"), AREAS["pts_orders"], b)), sql)
        out[f"range_{kind}_rtree"] = (
            lambda s, d, b=kind: _ids(rng.range_query(indexed(s, d, "pts_orders", "rtree"), AREAS["pts_orders"], b)),
            sql,
        )
    out["range_and_attr"] = (
        lambda s, d: _ids(rng.range_query(indexed(s, d, "segs_events", "rplus"), AREAS["segs_events"]).where("event_type = 'click'")),
        f"SELECT id FROM ({SQL['segs_events']}) WHERE {_in(AREAS['segs_events'])} AND event_type = 'click'",
    )
    out["range_with_props"] = (
        lambda s, d: rng.range_query(indexed(s, d, "pts_events", "rtree"), AREAS["pts_events"]).join(
            fx.table(s, d, "events").select(F.col("event_id").alias("id"), F.get_json_object("props", "$.k").alias("k")),
            "id",
        ).select("id", "k"),
        f"SELECT id, props->>'$.k' AS k FROM ({SQL['pts_events']}) JOIN events ON id = event_id WHERE {_in(AREAS['pts_events'])}",
    )
    out["range_orders_by_nation"] = (
        lambda s, d: rng.range_query(indexed(s, d, "pts_orders", "rplus"), AREAS["pts_orders"]).join(fx.table(s, d, "orders"), F.col("id") == F.col("o_orderkey")).join(fx.table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(
            fx.table(s, d, "nation"),
            F.col("c_nationkey") == F.col("n_nationkey"),
        ).groupBy("n_name").agg(F.count("*").alias("n")),
        f"SELECT n_name, count(*) AS n FROM ({SQL['pts_orders']}) JOIN orders ON id = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE {_in(AREAS['pts_orders'])} GROUP BY n_name",
    )
    second = (500.0, 12_000_000.0, 900.0, 22_000_000.0)
    for name, op, word in (("intersect", "intersectAll", "INTERSECT ALL"), ("except", "exceptAll", "EXCEPT ALL")):
        out[f"range_{name}"] = (
            lambda s, d, op=op: getattr(
                _ids(rng.range_query(indexed(s, d, "pts_orders", "grid"), AREAS["pts_orders"])),
                op,
            )(_ids(rng.range_query(indexed(s, d, "pts_orders", "grid"), second))),
            f"SELECT id FROM ({SQL['pts_orders']}) WHERE {_in(AREAS['pts_orders'])} {word} SELECT id FROM ({SQL['pts_orders']}) WHERE {_in(second)}",
        )
    out["scan_points"] = (
        lambda s, d: fx.pts_customer(s, d).df.select("id", F.col("x").cast("long").alias("x"), F.col("y").cast("long").alias("y")),
        f"SELECT id, CAST(x AS BIGINT) AS x, CAST(y AS BIGINT) AS y FROM ({SQL['pts_customer']})",
    )

    # nearest
    for k in (1, 10, 100):
        sql = _knn_sql(SQL["pts_events"], _one(*AT["pts_events"]), k)
        out[f"knn_scan_k{k}"] = (lambda s, d, k=k: _near(knn.knn_scan(fx.stored(s, d, "pts_events"), *AT["pts_events"], k)), sql)
        for scheme in SCHEMES:
            out[f"knn_{scheme}_k{k}"] = (
                lambda s, d, k=k, x=scheme: _near(knn.knn(indexed(s, d, "pts_events", x), *AT["pts_events"], k)),
                sql,
            )
    out["knn_bound"] = (
        lambda s, d: _near(knn.knn(indexed(s, d, "pts_events", "rtree"), *AT["pts_events"], 10, mode="bound")),
        _knn_sql(SQL["pts_events"], _one(*AT["pts_events"]), 10),
    )
    out["knn_tree"] = (
        lambda s, d: _near(blocks.knn_by_tree(indexed(s, d, "pts_events", "rtree"), *AT["pts_events"], 10)),
        _knn_sql(SQL["pts_events"], _one(*AT["pts_events"]), 10),
    )
    for scheme in SCHEMES:
        out[f"knn_batch20_{scheme}"] = (
            lambda s, d, x=scheme: _nears(knn.knn_batch(indexed(s, d, "pts_events", x), fx.centres(fx.stored(s, d, "pts_events")), 10)),
            f"SELECT CAST(qid AS BIGINT) AS qid, id, dist2, rank FROM ({_knn_sql(SQL['pts_events'], _batch_sql(SQL['pts_events']), 10)})",
        )
    out["knn_batch20_scan"] = (
        lambda s, d: _nears(knn.knn_batch_scan(fx.stored(s, d, "pts_events"), fx.centres(fx.stored(s, d, "pts_events")), 10)),
        out["knn_batch20_grid"][1],
    )
    out["knn_batch_bound"] = (
        lambda s, d: _nears(
            knn.knn_batch(indexed(s, d, "pts_events", "rplus"), fx.centres(fx.stored(s, d, "pts_events")), 10, mode="bound")
        ),
        out["knn_batch20_grid"][1],
    )
    out["knn_boxes_rplus"] = (
        lambda s, d: _nears(knn.knn_batch(_of(s, d, "rplus", None, 10_000), fx.centres(fx.stored(s, d, "rects_synth", d=10_000)), 10)),
        f"SELECT CAST(qid AS BIGINT) AS qid, id, dist2, rank FROM ({_knn_sql(_rects(10_000), _batch_sql(_rects(10_000)), 10)})",
    )
    out["knn_ties_orders"] = (
        lambda s, d: _near(knn.knn(indexed(s, d, "pts_orders", "rtree"), *AT["pts_orders"], 25)),
        _knn_sql(SQL["pts_orders"], _one(*AT["pts_orders"]), 25),
    )
    out["knn_underfull_home"] = (
        lambda s, d: _near(knn.knn(indexed(s, d, "pts_events", "grid"), 1_000.0, 45_000.0, 300)),
        _knn_sql(SQL["pts_events"], _one(1_000.0, 45_000.0), 300),
    )
    out["knn_outside_space"] = (
        lambda s, d: _near(knn.knn(indexed(s, d, "pts_events", "rplus"), -50_000.0, -9_000.0, 10)),
        _knn_sql(SQL["pts_events"], _one(-50_000.0, -9_000.0), 10),
    )
    out["knn_embedding_2d"] = (
        lambda s, d: knn.knn(indexed(s, d, "pts_embed", "rtree"), 0.0, 0.0, 3).select("id"),
        f"SELECT id FROM ({_knn_sql(SQL['pts_embed'], _one(0.0, 0.0), 3)})",
    )
    for c in (0, 50, 100):
        out[f"knn_closeness_{c}"] = (lambda s, d, c=c: _closeness(s, d, c / 100), _closeness_sql(c / 100))

    # joins
    o, f_ = (f"SELECT * FROM ({_rects(1000)}) WHERE {w}" for w in (_O, _F))
    sql = _join_sql(o, f_)
    frame = lambda s, d, w, e=1000: fx.stored(s, d, "rects_synth", w, d=e)
    out["join_sjmr_heap_rects"] = (lambda s, d: _pairs(join.join_sjmr(frame(s, d, _O), frame(s, d, _F))), sql)
    out["join_sjmr_indexed_rects"] = (lambda s, d: _pairs(join.join_sjmr(_of(s, d, "rplus", _O), _of(s, d, "grid", _F))), sql)
    for scheme in SCHEMES:
        out[f"join_dj_{scheme}_rects"] = (partial(_rect_join, left=scheme, preprocess="never"), sql)
        out[f"join_dj_repart_{scheme}_rects"] = (partial(_rect_join, left=scheme, preprocess="always"), sql)
    out["join_dj_auto_rects"] = (partial(_rect_join, left="rplus", right="grid", preprocess="auto"), sql)
    out["join_dj_mixed_rects"] = (partial(_rect_join, left="grid", right="rtree", preprocess="never"), sql)
    out["join_dj_mixed_repart_rects"] = (partial(_rect_join, left="rtree", right="rplus", preprocess="always"), sql)
    for local in ("nested", "sweep", "tree"):
        out[f"join_dj_{local}_rects"] = (partial(_rect_join, left="rplus", preprocess="never", local=local), sql)
    segs = [f"SELECT * FROM ({SQL['segs_events']}) WHERE event_type = '{t}'" for t in ("view", "purchase")]
    for scheme in ("rtree", "rplus"):
        out[f"join_dj_{scheme}_segs"] = (lambda s, d, x=scheme: _seg_join(s, d, x, preprocess="never", local="bits", columns=("id",)), _join_sql(*segs))
    out["join_segs_refined"] = (
        lambda s, d: _seg_join(s, d, "rplus", refine=_crossing()),
        _join_sql(*segs, cond=_cross_sql(("r.x1", "r.y1", "r.x2", "r.y2"), ("s.x1", "s.y1", "s.x2", "s.y2"))),
    )
    inside = "abs(r.x - s.cx) + abs(r.y - s.cy) <= s.r"
    out["join_points_polys_refined"] = (
        lambda s, d: _pairs(_customers_in_parts(s, d)),
        _join_sql(SQL["pts_customer"], SQL["polys_part"], inside),
    )
    out["points_per_polygon"] = (
        lambda s, d: _customers_in_parts(s, d).groupBy(F.col("id_s").alias("id")).agg(F.count("*").alias("n")),
        f"SELECT id_s AS id, count(*) AS n FROM ({_join_sql(SQL['pts_customer'], SQL['polys_part'], inside)}) GROUP BY id_s",
    )
    out["self_join_rects"] = (
        lambda s, d: _pairs(join.self_join(_of(s, d, "rplus", None))),
        _join_sql(_rects(1000), _rects(1000), "r.id < s.id"),
    )
    for theta, cond in (
        ("contains", "r.xmin <= s.xmin AND r.xmax >= s.xmax AND r.ymin <= s.ymin AND r.ymax >= s.ymax"),
        ("within", "s.xmin <= r.xmin AND s.xmax >= r.xmax AND s.ymin <= r.ymin AND s.ymax >= r.ymax"),
    ):
        big, little = (f"SELECT * FROM ({_rects(10_000)}) WHERE {_O}", f"SELECT * FROM ({_rects(1)}) WHERE {_F}")
        pair = (
            lambda s, d: (_of(s, d, "rplus", _O, 10_000), _of(s, d, "rplus", _F, 1))
        ) if theta == "contains" else (lambda s, d: (_of(s, d, "rtree", _F, 1), _of(s, d, "rtree", _O, 10_000)))
        out[f"join_{theta}"] = (
            lambda s, d, p=pair, t=theta: _pairs(join.join_distributed(*p(s, d), theta=t)),
            _join_sql(big, little, cond) if theta == "contains" else _join_sql(little, big, cond),
        )
    gap = "power(greatest(r.xmin - s.xmax, s.xmin - r.xmax, 0), 2) + power(greatest(r.ymin - s.ymax, s.ymin - r.ymax, 0), 2) <= 40000"
    dist = f"SELECT r.id AS id_r, s.id AS id_s FROM ({_rects()}) r JOIN ({_rects()}) s ON r.xmin <= s.xmax + 200 AND r.xmax >= s.xmin - 200 AND r.ymin <= s.ymax + 200 AND r.ymax >= s.ymin - 200 AND {gap} WHERE r.l_linestatus = 'O' AND s.l_linestatus = 'F'"
    for scheme in ("rtree", "grid"):
        out[f"distance_join_{scheme}"] = (
            lambda s, d, x=scheme: _pairs(join.join_distributed(_of(s, d, x, _O, 100), _of(s, d, x, _F, 100), theta="dist", grow=200.0)),
            dist,
        )
    for kind, clause in (("semi", "EXISTS"), ("anti", "NOT EXISTS")):
        op = getattr(join, f"spatial_{kind}")
        out[f"spatial_{kind}"] = (
            lambda s, d, op=op: _ids(op(_of(s, d, "rplus", _O), _of(s, d, "rplus", _F))),
            f"SELECT id FROM ({o}) r WHERE {clause} (SELECT 1 FROM ({f_}) s WHERE {_meet('r', 's')})",
        )
    out["spatial_left"] = (
        lambda s, d: _pairs(join.spatial_left(_of(s, d, "rplus", _O), _of(s, d, "rplus", _F))),
        f"SELECT r.id AS id_r, s.id AS id_s FROM ({o}) r LEFT JOIN ({f_}) s ON {_meet('r', 's')}",
    )
    out["join_brute_small"] = (
        lambda s, d: _pairs(join.join_brute(fx.pts_customer(s, d), fx.polys_part(s, d))),
        _join_sql(SQL["pts_customer"], SQL["polys_part"]),
    )
    out["interval_join_1d"] = (
        lambda s, d: _pairs(
            join.interval_join(
                fx.polys_part(s, d).df.selectExpr("id", "cx - r as lo", "cx + r as hi"),
                fx.pts_customer(s, d).df.selectExpr("id", "x as lo", "x as hi"),
                200.0,
            )
        ),
        f"SELECT p.id AS id_r, c.id AS id_s FROM ({SQL['polys_part']}) p JOIN ({SQL['pts_customer']}) c ON c.x BETWEEN p.cx - p.r AND p.cx + p.r",
    )
    out["knn_join_k3"] = (
        lambda s, d: extra.knn_join(
            indexed(s, d, "pts_customer", "rtree"),
            indexed(s, d, "pts_customer", "rtree"),
            3,
            exclude_self=True,
        ).select("id_r", "id_s", F.col("dist2").cast("long").alias("dist2"), "rank"),
        f"SELECT id_r, id_s, CAST(d2 AS BIGINT) AS dist2, rank FROM (SELECT r.id AS id_r, s.id AS id_s, (r.x-s.x)*(r.x-s.x)+(r.y-s.y)*(r.y-s.y) AS d2, row_number() OVER (PARTITION BY r.id ORDER BY (r.x-s.x)*(r.x-s.x)+(r.y-s.y)*(r.y-s.y), s.id) AS rank FROM ({SQL['pts_customer']}) r JOIN ({SQL['pts_customer']}) s ON r.id <> s.id) WHERE rank <= 3",
    )
    nearest = f"SELECT r.id, min((r.x-s.x)*(r.x-s.x)+(r.y-s.y)*(r.y-s.y)) AS n2 FROM ({SQL['pts_customer']}) r JOIN ({SQL['pts_customer']}) s ON r.id <> s.id GROUP BY r.id"
    out["rnn"] = (
        lambda s, d: _ids(extra.rnn(indexed(s, d, "pts_customer", "grid"), 5_000.0, 5_000.0)),
        f"SELECT id FROM ({SQL['pts_customer']}) JOIN ({nearest}) USING (id) WHERE (x-5000)*(x-5000)+(y-5000)*(y-5000) <= n2",
    )
    out["skyline"] = (
        lambda s, d: _ids(extra.skyline(indexed(s, d, "pts_customer", "rtree"))),
        f"SELECT id FROM ({SQL['pts_customer']}) a WHERE NOT EXISTS (SELECT 1 FROM ({SQL['pts_customer']}) b WHERE b.x >= a.x AND b.y >= a.y AND (b.x > a.x OR b.y > a.y))",
    )
    pairs2 = f"SELECT a.id AS a, b.id AS b, CAST((a.x-b.x)*(a.x-b.x)+(a.y-b.y)*(a.y-b.y) AS BIGINT) AS dist2 FROM ({SQL['pts_customer']}) a JOIN ({SQL['pts_customer']}) b ON a.id < b.id"
    out["closest_pair"] = (
        lambda s, d: extra.closest_pair(indexed(s, d, "pts_customer", "rtree")).select("a", "b", F.col("dist2").cast("long").alias("dist2")),
        f"{pairs2} ORDER BY dist2, a, b LIMIT 1",
    )
    out["farthest_pair"] = (
        lambda s, d: extra.farthest_pair(indexed(s, d, "pts_customer", "rplus")).select("a", "b", F.col("dist2").cast("long").alias("dist2")),
        f"{pairs2} ORDER BY dist2 DESC, a, b LIMIT 1",
    )
    chain = "{n}(x, y) AS (SELECT x, y FROM (SELECT x, y FROM p ORDER BY x, {start} LIMIT 1) UNION ALL SELECT x, y FROM (SELECT p.x, p.y FROM {n} l JOIN p ON p.x > l.x ORDER BY (p.y - l.y) / (p.x - l.x) {slope}, p.x DESC LIMIT 1))"
    out["convex_hull"] = (
        lambda s, d: _ids(extra.convex_hull(indexed(s, d, "pts_customer", "grid"))),
        f"WITH RECURSIVE p AS (SELECT min(id) AS id, x, y FROM ({SQL['pts_customer']}) GROUP BY x, y), {chain.format(n='low', start='y', slope='')}, {chain.format(n='high', start='y DESC', slope='DESC')} SELECT id FROM p JOIN (SELECT * FROM low UNION SELECT * FROM high) USING (x, y)",
    )

    # catalog and layout
    for a, b in ((3, 4), (4, 4)):
        out[f"block_pairs_{a}x{b}"] = (partial(_block_pairs, a=a, b=b), _block_pairs_sql(a, b))
    out["join_cost_choice"] = (_cost_choice, _COST_SQL)
    out["grid_assign_rects"] = (lambda s, d: _grid_rows(s, d).select("id", "cell"), f"SELECT id, cell FROM ({_CELLS_SQL})")
    out["grid_catalog_rects"] = (
        lambda s, d: _grid_rows(s, d).groupBy("cell").agg(F.count("*").alias("n"), g.mbr_agg(F.col("mbr")).alias("m")).select(
            "cell",
            "n",
            *[F.col(f"m.{c}").cast("long").alias(c) for c in ("xmin", "ymin", "xmax", "ymax")],
        ),
        f"SELECT cell, count(*) AS n, CAST(min(xmin) AS BIGINT) AS xmin, CAST(min(ymin) AS BIGINT) AS ymin, CAST(max(xmax) AS BIGINT) AS xmax, CAST(max(ymax) AS BIGINT) AS ymax FROM ({_CELLS_SQL}) GROUP BY cell",
    )
    for scheme in SCHEMES:
        out[f"heap_view_{scheme}"] = (
            lambda s, d, x=scheme: _ids(heap_view(_of(s, d, x, None, 10_000))),
            f"SELECT id FROM ({_rects(10_000)})",
        )
    out["str_tiles_exact"] = (
        _str_exact,
        f"SELECT id, CAST(slab AS INTEGER) AS slab, CAST(ntile(8) OVER (PARTITION BY slab ORDER BY y, id) AS INTEGER) AS run FROM (SELECT *, ntile(8) OVER (ORDER BY x, id) AS slab FROM ({SQL['pts_customer']}))",
    )

    # aggregation around cells
    out["cell_histogram"] = (lambda s, d: _cell_counts(_density(s, d), "c8"), f"SELECT c8, count(*) AS n FROM ({_DENSITY_SQL}) GROUP BY c8")
    out["cell_rollup"] = (
        lambda s, d: _density(s, d).rollup("c4", "c8").agg(F.count("*").alias("n")),
        f"SELECT c4, c8, count(*) AS n FROM ({_DENSITY_SQL}) GROUP BY ROLLUP (c4, c8)",
    )
    out["mbr_by_type"] = (
        lambda s, d: fx.segs_events(s, d).df.groupBy("event_type").agg(g.mbr_agg(F.col("mbr")).alias("m")).select(
            "event_type",
            *[F.col(f"m.{c}").cast("long").alias(c) for c in ("xmin", "ymin", "xmax", "ymax")],
        ),
        f"SELECT event_type, CAST(min(xmin) AS BIGINT) AS xmin, CAST(min(ymin) AS BIGINT) AS ymin, CAST(max(xmax) AS BIGINT) AS xmax, CAST(max(ymax) AS BIGINT) AS ymax FROM ({SQL['segs_events']}) GROUP BY event_type",
    )
    out["distinct_users_per_cell"] = (
        lambda s, d: fx.segs_events(s, d).df.select(
            "user_id",
            F.floor(F.col("x1") / 324_000).cast("long").alias("cell"),
        ).groupBy("cell").agg(F.countDistinct("user_id").alias("n")),
        f"SELECT CAST(floor(x1 / 324000) AS BIGINT) AS cell, count(DISTINCT user_id) AS n FROM ({SQL['segs_events']}) GROUP BY 1",
    )
    out["segments_from_events"] = (
        lambda s, d: fx.segs_events(s, d).df.select("id", *[F.col(c).cast("long").alias(c) for c in ("x1", "y1", "x2", "y2")]),
        f"SELECT id, CAST(x1 AS BIGINT) AS x1, CAST(y1 AS BIGINT) AS y1, CAST(x2 AS BIGINT) AS x2, CAST(y2 AS BIGINT) AS y2 FROM ({SQL['segs_events']})",
    )
    out["wkt_roundtrip"] = (
        lambda s, d: fx.polys_part(s, d).df.select(
            "id",
            g.mbr_of(g.from_wkt(g.to_wkt(F.col("ring"), "polygon"), "polygon"), "polygon").alias("m"),
        ).select("id", *[F.col(f"m.{c}").cast("long").alias(c) for c in ("xmin", "ymin", "xmax", "ymax")]),
        f"SELECT id, CAST(xmin AS BIGINT) AS xmin, CAST(ymin AS BIGINT) AS ymin, CAST(xmax AS BIGINT) AS xmax, CAST(ymax AS BIGINT) AS ymax FROM ({SQL['polys_part']})",
    )
    out |= _parts_table()
    return out


def _reopened(spark, d) -> DataFrame:
    """A layout of the F boxes is stored, opened, and given the O boxes; then it is asked like one built at once."""
    key = (spark.sparkContext.applicationId, d, "reopened")
    if key not in _BUILT:
        first = indexed(spark, d, "rects_synth", "rplus", _F)
        copy = save_index(first, f"{workspace(spark)}/copy")
        _BUILT[key] = append(open_index(spark, copy.meta["path"]), fx.stored(spark, d, "rects_synth", _O), gen="second")
    return _ids(rng.range_query(_BUILT[key], AREAS["rects_synth"]))


def _by_table_function(spark, d) -> DataFrame:
    register_index(spark, "rects_layout", indexed(spark, d, "rects_synth", "rplus"))
    return _ids(spark.sql("SELECT id FROM rects_layout_range({}, {}, {}, {})".format(*(f"{v}D" for v in AREAS["rects_synth"]))))


def _in_buckets(spark, d) -> DataFrame:
    key = (spark.sparkContext.applicationId, d, "buckets")
    if key not in _BUILT:
        name = "planar_" + hashlib.md5(str(key).encode()).hexdigest()
        _BUILT[key] = bucketed(_of(spark, d, "rplus", _O), name, 8)
    small_side = indexed(spark, d, "rects_synth", "rtree", _F, build=(("blocks", 4),), d=1000)
    return _pairs(join.join_distributed(_BUILT[key], small_side, preprocess="always", local="sweep"))


def _large_in_blocks(spark, d) -> DataFrame:
    """An operation of one's own on whole blocks: records wider than high, by their block's array of boxes."""
    index = indexed(spark, d, "rects_synth", "rtree")

    def work(_, tree, rows):
        return rows[["id"]][[m["xmax"] - m["xmin"] > m["ymax"] - m["ymin"] for m in rows["mbr"]]]

    return _ids(blocks.spatial_map(index, lambda b: True, work, "id long"))


def _from_text(spark, d) -> DataFrame:
    path = f"{workspace(spark)}/csv"
    fx.pts_customer(spark, d).df.select("id", "x", "y").write.csv(path)
    return _ids(rng.range_scan(read_csv_points(spark, path), (2_000.0, 2_000.0, 6_000.0, 7_000.0)))


def _grid_measures(spark, d) -> DataFrame:
    """Blocks, stored copies, records owned, largest block, and what remains of the copies, from the catalog alone."""
    index = indexed(spark, d, "rects_synth", "grid", build=(("plan", _SQUARE8),), d=1000)
    rows = [
        (len(index.blocks), sum(b.n_rows for b in index.blocks), sum(b.n_owned for b in index.blocks), max(b.n_rows for b in index.blocks))
    ]
    return spark.createDataFrame(rows, "blocks long, stored long, owned long, largest long")


def _touched(spark, d) -> DataFrame:
    """Blocks and stored records that the range query reads, of the catalog and of the scan that ran."""
    index = indexed(spark, d, "pts_synth", "grid", build=(("plan", _SQUARE8),))
    found = prune(index, lambda b: meets(b.mbr, AREAS["rects_synth"]))
    read = scanned(rng.range_query(index, AREAS["rects_synth"], use_local=False))
    return spark.createDataFrame(
        [(len(found), sum(b.n_rows for b in found), read["partitions"], read["rows"])],
        "blocks long, rows long, partitions_read long, rows_read long",
    )


def _parts_table() -> dict[str, tuple[Query, str | None]]:
    """Variants and parts that the queries above do not run through."""
    out: dict[str, tuple[Query, str | None]] = {}
    area = AREAS["rects_synth"]
    rects, events, orders = (f"SELECT id FROM ({SQL[f]}) WHERE {_in(AREAS[f])}" for f in ("rects_synth", "pts_events", "pts_orders"))
    near = _knn_sql(SQL["pts_events"], _one(*AT["pts_events"]), 10)
    for name, build in (("quantiles", (("quantiles", True),)), ("split", (("split_over", 1.5),)), ("bytes", (("block_bytes", 64_000),))):
        for scheme in SCHEMES if name == "split" else ("rplus",):
            out[f"range_{name}_{scheme}"] = (
                lambda s, d, k=scheme, b=build: _ids(rng.range_query(indexed(s, d, "pts_events", k, build=b), AREAS["pts_events"])),
                events,
            )
    out["range_grid_no_local"] = (lambda s, d: _ids(rng.range_query(indexed(s, d, "rects_synth", "grid", local="none"), area)), rects)
    out["knn_grid_no_local"] = (lambda s, d: _near(knn.knn(indexed(s, d, "pts_events", "grid", local="none"), *AT["pts_events"], 10)), near)
    out["knn_tree_copies"] = (
        lambda s, d: _near(blocks.knn_by_tree(indexed(s, d, "pts_events", "rplus", local="tree"), *AT["pts_events"], 10)),
        near,
    )
    out["range_tree_copies"] = (lambda s, d: _ids(blocks.range_by_tree(indexed(s, d, "rects_synth", "rplus"), area)), rects)
    for switch in ("copy_covered", "use_local"):
        out[f"range_without_{switch}"] = (
            lambda s, d, x=switch: _ids(rng.range_query(indexed(s, d, "pts_orders", "rtree"), AREAS["pts_orders"], **{x: False})),
            orders,
        )
    out["range_without_owner_rule"] = (
        lambda s, d: rng.range_query(
            indexed(s, d, "rects_synth", "grid", build=(("plan", _SQUARE8),), d=1000),
            area,
            dedup=False,
        ).groupBy("id").agg(F.count("*").alias("copies")),
        f"SELECT id, count(*) AS copies FROM ({_CELLS_SQL}) WHERE {_in(area)} AND cell IN (SELECT r * 8 + c FROM range({int(area[1] // 125_000)}, {int(area[3] // 125_000) + 1}) a(r), range({int(area[0] // 125_000)}, {int(area[2] // 125_000) + 1}) b(c)) GROUP BY id",
    )
    out["range_reopened_appended"] = (_reopened, rects)
    out["range_table_function"] = (_by_table_function, rects)
    out["range_csv_scan"] = (_from_text, f"SELECT id FROM ({SQL['pts_customer']}) WHERE {_in((2_000.0, 2_000.0, 6_000.0, 7_000.0))}")
    out["block_operation"] = (_large_in_blocks, f"SELECT id FROM ({_rects()}) WHERE w > h")
    out["grid_layout_measures"] = (
        _grid_measures,
        f"SELECT count(*) AS blocks, CAST(sum(n) AS BIGINT) AS stored, (SELECT count(*) FROM ({_rects(1000)})) AS owned, max(n) AS largest FROM (SELECT cell, count(*) AS n FROM ({_CELLS_SQL}) GROUP BY cell)",
    )
    cells = f"(SELECT {_SLOT.format('y')} * 8 + {_SLOT.format('x')} AS c8, x, y FROM ({SQL['pts_synth']}))"
    met = f"(SELECT c8, count(*) AS n FROM {cells} GROUP BY c8 HAVING min(x) <= {area[2]} AND max(x) >= {area[0]} AND min(y) <= {area[3]} AND max(y) >= {area[1]})"
    out["range_blocks_touched"] = (
        _touched,
        f"SELECT count(*) AS blocks, CAST(sum(n) AS BIGINT) AS rows, count(*) AS partitions_read, CAST(sum(n) AS BIGINT) AS rows_read FROM {met}",
    )
    out["join_buckets_rects"] = (_in_buckets, _join_sql(*(f"SELECT * FROM ({_rects(1000)}) WHERE {w}" for w in (_O, _F))))
    long = lambda c, n: F.floor(c).cast("long").alias(n)
    out["box_measures"] = (
        lambda s, d: fx.rects_synth(s, d, 1000).df.select(
            "id",
            long(g.width(F.col("mbr")), "width"),
            long(g.height(F.col("mbr")), "height"),
            long(g.area(F.col("mbr")), "area"),
            long(g.distance(g.top_left(F.col("mbr")), g.point(0.0, 0.0)), "distance"),
        ),
        f"SELECT id, CAST(w AS BIGINT) AS width, CAST(h AS BIGINT) AS height, CAST(w * h AS BIGINT) AS area, CAST(floor(sqrt(xmin * xmin + ymax * ymax)) AS BIGINT) AS distance FROM ({_rects(1000)})",
    )
    sides = {"xmin": "greatest", "ymin": "greatest", "xmax": "least", "ymax": "least"}
    out["join_common_boxes"] = (
        lambda s, d: join.join_distributed(_of(s, d, "rplus", _O), _of(s, d, "rplus", _F)).select(
            "id_r",
            "id_s",
            g.intersection_box(F.col("mbr_r"), F.col("mbr_s")).alias("m"),
        ).select("id_r", "id_s", *[F.col(f"m.{c}").cast("long").alias(c) for c in sides]),
        "SELECT r.id AS id_r, s.id AS id_s, {} FROM ({}) r JOIN ({}) s ON {}".format(
            ", ".join(f"CAST({f}(r.{c}, s.{c}) AS BIGINT) AS {c}" for c, f in sides.items()),
            *(f"SELECT * FROM ({_rects(1000)}) WHERE {w}" for w in (_O, _F)),
            _meet("r", "s"),
        ),
    )
    out["window_counts"] = (
        lambda s, d: stream.window_counts(
            fx.table(s, d, "events").select("ts", F.col("user_id").cast("double").alias("x"), (F.round("value") % 100).alias("y")),
            part.Grid((0.0, 0.0, 100.0, 100.0), 4, 4),
        ).select(F.date_format("start", "yyyy-MM-dd").alias("day"), F.col("cell").cast("long").alias("cell"), "n"),
        "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, CAST(least(greatest(floor((round(value) % 100) / 25), 0), 3) * 4 + least(greatest(floor(user_id / 25), 0), 3) AS BIGINT) AS cell, count(*) AS n FROM events GROUP BY ALL",
    )
    return out


def _crossing() -> F.Column:
    """Exact test of a pair whose boxes meet."""
    side = lambda x: F.struct(*[F.col(f"{c}_{x}").alias(c) for c in ("x1", "y1", "x2", "y2")])
    return g.lines_cross(side("r"), side("s"))


def _customers_in_parts(spark, d) -> DataFrame:
    inside = g.point_in_polygon(F.struct(F.col("x_r").alias("x"), F.col("y_r").alias("y")), F.col("ring_s"))
    return join.join_distributed(indexed(spark, d, "pts_customer", "rtree"), indexed(spark, d, "polys_part", "rplus"), refine=inside)


def queries() -> dict[str, Query]:
    return {name: query for name, (query, _) in _table().items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _table().items() if sql}
