"""The geometry functions as SQL functions. Catalyst inlines their bodies, so predicates still reach the scan."""

from __future__ import annotations

from pyspark.sql import SparkSession

POINT = "STRUCT<x: DOUBLE, y: DOUBLE>"
BOX = "STRUCT<xmin: DOUBLE, ymin: DOUBLE, xmax: DOUBLE, ymax: DOUBLE>"
SEGMENT = "STRUCT<x1: DOUBLE, y1: DOUBLE, x2: DOUBLE, y2: DOUBLE>"

_CLOSED = "a.xmin <= b.xmax AND a.xmax >= b.xmin AND a.ymin <= b.ymax AND a.ymax >= b.ymin"
_DX = "greatest(b.xmin - p.x, p.x - b.xmax, 0D)"
_DY = "greatest(b.ymin - p.y, p.y - b.ymax, 0D)"
_FX = "greatest(abs(p.x - b.xmin), abs(p.x - b.xmax))"
_FY = "greatest(abs(p.y - b.ymin), abs(p.y - b.ymax))"
RING = f"ARRAY<{POINT}>"


def _box(x1: str, y1: str, x2: str, y2: str) -> str:
    """As geometry.rectangle: null where a coordinate is null or NaN."""
    total = f"({x1}) + ({y1}) + ({x2}) + ({y2})"
    box = f"named_struct('xmin', least({x1}, {x2}), 'ymin', least({y1}, {y2}), 'xmax', greatest({x1}, {x2}), 'ymax', greatest({y1}, {y2}))"
    return f"CASE WHEN {total} IS NOT NULL AND NOT isnan({total}) THEN {box} END"


def _turn(a: str, b: str, c: str) -> str:
    """Side of the line from a to b on which c lies; each of the three is 'x, y'."""
    (ax, ay), (bx, by), (cx, cy) = (p.split(", ") for p in (a, b, c))
    return f"signum(({bx} - {ax}) * ({cy} - {ay}) - ({by} - {ay}) * ({cx} - {ax}))"


def _crossing() -> str:
    s, t = (("s.x1, s.y1", "s.x2, s.y2"), ("t.x1, t.y1", "t.x2, t.y2"))

    def on(line: tuple[str, str], p: str) -> str:
        (ax, ay), (bx, by), (px, py) = (q.split(", ") for q in (*line, p))
        return f"({_turn(*line, p)} = 0 AND {px} BETWEEN least({ax}, {bx}) AND greatest({ax}, {bx}) AND {py} BETWEEN least({ay}, {by}) AND greatest({ay}, {by}))"

    apart = f"{_turn(*s, t[0])} <> {_turn(*s, t[1])} AND {_turn(*t, s[0])} <> {_turn(*t, s[1])}"
    return f"({apart}) OR {' OR '.join([on(s, t[0]), on(s, t[1]), on(t, s[0]), on(t, s[1])])}"


_EDGES = "zip_with(ring, concat(slice(ring, 2, size(ring)), slice(ring, 1, 1)), (a, b) -> named_struct('a', a, 'b', b))"
_FLAT = "((e.b.x - e.a.x) * (p.y - e.a.y) - (e.b.y - e.a.y) * (p.x - e.a.x))"
_ON_EDGE = f"{_FLAT} = 0 AND p.x BETWEEN least(e.a.x, e.b.x) AND greatest(e.a.x, e.b.x) AND p.y BETWEEN least(e.a.y, e.b.y) AND greatest(e.a.y, e.b.y)"
_CROSSED = f"(e.a.y > p.y) <> (e.b.y > p.y) AND CASE WHEN e.b.y > e.a.y THEN {_FLAT} > 0 ELSE {_FLAT} < 0 END"
_NUMBERS = "transform(regexp_extract_all(wkt, '([-+]?[0-9.]+(?:[eE][-+]?[0-9]+)?)', 1), v -> cast(v AS DOUBLE))"
#: name, parameters, result type, body
FUNCTIONS = [
    ("point", "x DOUBLE, y DOUBLE", POINT, "named_struct('x', x, 'y', y)"),
    ("rectangle", "x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE", BOX, _box("x1", "y1", "x2", "y2")),
    ("segment", "x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE", SEGMENT, "named_struct('x1', x1, 'y1', y1, 'x2', x2, 'y2', y2)"),
    ("polygon", f"ring {RING}", RING, "ring"),
    ("box_of_point", f"p {POINT}", BOX, _box("p.x", "p.y", "p.x", "p.y")),
    ("box_of_segment", f"s {SEGMENT}", BOX, _box("s.x1", "s.y1", "s.x2", "s.y2")),
    ("box_of_polygon", f"ring {RING}", BOX, _box("array_min(ring.x)", "array_min(ring.y)", "array_max(ring.x)", "array_max(ring.y)")),
    ("mbr_of", f"b {BOX}", BOX, _box("b.xmin", "b.ymin", "b.xmax", "b.ymax")),
    ("box_overlaps", f"a {BOX}, b {BOX}", "BOOLEAN", _CLOSED),
    ("box_intersects", f"a {BOX}, b {BOX}", "BOOLEAN", _CLOSED),
    ("box_contains", f"a {BOX}, b {BOX}", "BOOLEAN", "a.xmin <= b.xmin AND a.xmax >= b.xmax AND a.ymin <= b.ymin AND a.ymax >= b.ymax"),
    ("intersection_box", f"a {BOX}, b {BOX}", BOX, f"CASE WHEN {_CLOSED} THEN named_struct('xmin', greatest(a.xmin, b.xmin), 'ymin', greatest(a.ymin, b.ymin), 'xmax', least(a.xmax, b.xmax), 'ymax', least(a.ymax, b.ymax)) END"),
    ("top_left", f"b {BOX}", POINT, "named_struct('x', b.xmin, 'y', b.ymax)"),
    ("cell_owns", f"c {BOX}, p {POINT}", "BOOLEAN", "p.x >= c.xmin AND p.x < c.xmax AND p.y >= c.ymin AND p.y < c.ymax"),
    ("dist2", f"p {POINT}, q {POINT}", "DOUBLE", "(p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y)"),
    ("point_distance", f"p {POINT}, q {POINT}", "DOUBLE", "sqrt((p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y))"),
    ("min_dist2", f"p {POINT}, b {BOX}", "DOUBLE", f"{_DX} * {_DX} + {_DY} * {_DY}"),
    ("max_dist2", f"p {POINT}, b {BOX}", "DOUBLE", f"{_FX} * {_FX} + {_FY} * {_FY}"),
    ("circle_overlaps", f"p {POINT}, r2 DOUBLE, b {BOX}", "BOOLEAN", f"{_DX} * {_DX} + {_DY} * {_DY} <= r2"),
    ("circle_box", f"p {POINT}, r DOUBLE", BOX, "named_struct('xmin', p.x - r * (1 + 1e-12), 'ymin', p.y - r * (1 + 1e-12), 'xmax', p.x + r * (1 + 1e-12), 'ymax', p.y + r * (1 + 1e-12))"),
    ("segments_cross", f"s {SEGMENT}, t {SEGMENT}", "BOOLEAN", _crossing()),
    ("point_in_polygon", f"p {POINT}, ring {RING}", "BOOLEAN", f"exists({_EDGES}, e -> {_ON_EDGE}) OR size(filter({_EDGES}, e -> {_CROSSED})) % 2 = 1"),
    ("box_width", f"b {BOX}", "DOUBLE", "b.xmax - b.xmin"),
    ("box_height", f"b {BOX}", "DOUBLE", "b.ymax - b.ymin"),
    ("box_area", f"b {BOX}", "DOUBLE", "(b.xmax - b.xmin) * (b.ymax - b.ymin)"),
    ("wkt_of_point", f"p {POINT}", "STRING", "concat('POINT (', p.x, ' ', p.y, ')')"),
    ("wkt_of_segment", f"s {SEGMENT}", "STRING", "concat('LINESTRING (', s.x1, ' ', s.y1, ', ', s.x2, ' ', s.y2, ')')"),
    ("wkt_of_polygon", f"ring {RING}", "STRING", "concat('POLYGON ((', array_join(transform(concat(ring, slice(ring, 1, 1)), c -> concat(c.x, ' ', c.y)), ', '), '))')"),
    ("wkt_of_box", f"b {BOX}", "STRING", "concat('POLYGON ((', b.xmin, ' ', b.ymin, ', ', b.xmax, ' ', b.ymin, ', ', b.xmax, ' ', b.ymax, ', ', b.xmin, ' ', b.ymax, ', ', b.xmin, ' ', b.ymin, '))')"),
    ("point_of_wkt", "wkt STRING", POINT, f"CASE WHEN size({_NUMBERS}) >= 2 THEN named_struct('x', {_NUMBERS}[0], 'y', {_NUMBERS}[1]) END"),
    ("segment_of_wkt", "wkt STRING", SEGMENT, f"CASE WHEN size({_NUMBERS}) >= 4 THEN named_struct('x1', {_NUMBERS}[0], 'y1', {_NUMBERS}[1], 'x2', {_NUMBERS}[2], 'y2', {_NUMBERS}[3]) END"),
    (
        "polygon_of_wkt", "wkt STRING", RING,
        f"CASE WHEN size({_NUMBERS}) >= 8 THEN transform(sequence(0, cast(size({_NUMBERS}) / 2 - 2 AS INT)), i -> named_struct('x', {_NUMBERS}[2 * i], 'y', {_NUMBERS}[2 * i + 1])) END",
    ),
]


def register(spark: SparkSession) -> list[str]:
    """Create all functions for this session; their names."""
    for name, parameters, result, body in FUNCTIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS {result} RETURN {body}")
    return [f[0] for f in FUNCTIONS]


def register_index(spark: SparkSession, name: str, index) -> None:
    """A view `name` of the records of an index, each once, a view `name`_blocks of its catalog, and a table function
    `name`_range(x1, y1, x2, y2): the range query through the catalog.

    The function asks the stored catalog for the blocks that the area meets; their pids prune the partitions of the data
    when the query runs. Records with copies are reported by the block that owns the upper left corner of their common
    part with the area.
    """
    from planar.plans.index import heap_view

    columns = index.columns
    heap_view(index).createOrReplaceTempView(name)
    index.data.createOrReplaceTempView(f"{name}_data")
    spark.read.schema(index.catalog().schema).parquet(*[f"{index.meta['path']}/catalog/gen={g}" for g in index.meta["gens"]]).createOrReplaceTempView(f"{name}_blocks")
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in index.data.select(columns).schema)
    listed = ", ".join(f"t.`{c}`" for c in columns)
    low_x, high_x, low_y, high_y = "least(x1, x2)", "greatest(x1, x2)", "least(y1, y2)", "greatest(y1, y2)"
    meets = lambda b: f"{b}.xmin <= {high_x} AND {b}.xmax >= {low_x} AND {b}.ymin <= {high_y} AND {b}.ymax >= {low_y}"
    owned = (
        f" AND greatest(t.mbr.xmin, {low_x}) >= b.cell.xmin AND greatest(t.mbr.xmin, {low_x}) < b.cell.xmax"
        f" AND least(t.mbr.ymax, {high_y}) >= b.cell.ymin AND least(t.mbr.ymax, {high_y}) < b.cell.ymax"
        if index.replicated
        else ""
    )
    blocks = f"(SELECT DISTINCT pid, cell FROM {name}_blocks c WHERE {meets('c.mbr')})"
    spark.sql(
        f"CREATE OR REPLACE TEMPORARY FUNCTION {name}_range(x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE) RETURNS TABLE ({kinds}) "
        f"RETURN SELECT {listed} FROM {name}_data t JOIN {blocks} b ON t.pid = b.pid WHERE {meets('t.mbr')}{owned}"
    )
