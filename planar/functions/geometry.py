"""Geometry as Column expressions: everything stays inside whole-stage code and can be pushed into the scan.

A point is struct<x,y>, a box struct<xmin,ymin,xmax,ymax>, a segment struct<x1,y1,x2,y2>, a polygon an array of points.
Boxes are closed: touching counts as overlap. Null in, null out; NaN coordinates never match.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

INF = float("inf")


def _d(value) -> Column:
    return value.cast("double") if isinstance(value, Column) else F.lit(float(value))


def point(x, y) -> Column:
    return F.struct(_d(x).alias("x"), _d(y).alias("y"))


def rectangle(x1, y1, x2, y2) -> Column:
    """Box of any two opposite corners; null if a coordinate is null or NaN, or if infinities of both signs meet."""
    a, b, c, d = _d(x1), _d(y1), _d(x2), _d(y2)
    box = F.struct(F.least(a, c).alias("xmin"), F.least(b, d).alias("ymin"), F.greatest(a, c).alias("xmax"), F.greatest(b, d).alias("ymax"))
    # one sum stands for four tests: the fewer times a coordinate is named, the shorter the generated code
    total = a + b + c + d
    return F.when(total.isNotNull() & ~F.isnan(total), box)


def segment(x1, y1, x2, y2) -> Column:
    return F.struct(_d(x1).alias("x1"), _d(y1).alias("y1"), _d(x2).alias("x2"), _d(y2).alias("y2"))


def polygon(*corners: Column) -> Column:
    return F.array(*corners)


def box_of_point(p: Column) -> Column:
    x, y = p["x"], p["y"]
    total = x + y
    return F.when(total.isNotNull() & ~F.isnan(total), F.struct(x.alias("xmin"), y.alias("ymin"), x.alias("xmax"), y.alias("ymax")))


def mbr_of(geometry: Column, kind: str) -> Column:
    """Least box of a geometry of the given kind: point, box, segment or polygon."""
    if kind == "point":
        return box_of_point(geometry)
    if kind == "box":
        return rectangle(geometry["xmin"], geometry["ymin"], geometry["xmax"], geometry["ymax"])
    if kind == "segment":
        return rectangle(geometry["x1"], geometry["y1"], geometry["x2"], geometry["y2"])
    if kind == "polygon":
        xs, ys = F.transform(geometry, lambda p: p["x"]), F.transform(geometry, lambda p: p["y"])
        return rectangle(F.array_min(xs), F.array_min(ys), F.array_max(xs), F.array_max(ys))
    raise ValueError(f"unknown kind {kind}")


def overlaps(a: Column, b: Column) -> Column:
    return (a["xmin"] <= b["xmax"]) & (a["xmax"] >= b["xmin"]) & (a["ymin"] <= b["ymax"]) & (a["ymax"] >= b["ymin"])


intersects = overlaps


def strictly_inside(a: Column, b: Column) -> Column:
    """Box a lies in the open box b."""
    return (a["xmin"] > b["xmin"]) & (a["xmax"] < b["xmax"]) & (a["ymin"] > b["ymin"]) & (a["ymax"] < b["ymax"])


def contains(a: Column, b: Column) -> Column:
    """Box a covers box b."""
    return (a["xmin"] <= b["xmin"]) & (a["xmax"] >= b["xmax"]) & (a["ymin"] <= b["ymin"]) & (a["ymax"] >= b["ymax"])


def intersection_box(a: Column, b: Column) -> Column:
    box = F.struct(*[f(a[n], b[n]).alias(n) for n, f in (("xmin", F.greatest), ("ymin", F.greatest), ("xmax", F.least), ("ymax", F.least))])
    return F.when(overlaps(a, b), box)


def top_left(box: Column) -> Column:
    """Upper left corner, y growing upwards: the reference point of duplicate avoidance."""
    return F.struct(box["xmin"].alias("x"), box["ymax"].alias("y"))


def owns(cell: Column, p: Column) -> Column:
    """Half-open: a point on a border belongs to the cell that begins there."""
    return (p["x"] >= cell["xmin"]) & (p["x"] < cell["xmax"]) & (p["y"] >= cell["ymin"]) & (p["y"] < cell["ymax"])


def reference_point(a: Column, b: Column) -> Column:
    """Upper left corner of the intersection of two boxes that overlap."""
    return F.struct(F.greatest(a["xmin"], b["xmin"]).alias("x"), F.least(a["ymax"], b["ymax"]).alias("y"))


def dist2(p: Column, q: Column) -> Column:
    dx, dy = p["x"] - q["x"], p["y"] - q["y"]
    return dx * dx + dy * dy


def distance(p: Column, q: Column) -> Column:
    return F.sqrt(dist2(p, q))


def min_dist2(p: Column, box: Column) -> Column:
    dx = F.greatest(box["xmin"] - p["x"], p["x"] - box["xmax"], F.lit(0.0))
    dy = F.greatest(box["ymin"] - p["y"], p["y"] - box["ymax"], F.lit(0.0))
    return dx * dx + dy * dy


def max_dist2(p: Column, box: Column) -> Column:
    dx = F.greatest(F.abs(p["x"] - box["xmin"]), F.abs(p["x"] - box["xmax"]))
    dy = F.greatest(F.abs(p["y"] - box["ymin"]), F.abs(p["y"] - box["ymax"]))
    return dx * dx + dy * dy


def circle_overlaps(p: Column, r2: Column, box: Column) -> Column:
    return min_dist2(p, box) <= r2


def circle_box(p: Column, r: Column) -> Column:
    """Box of a circle, a little wider so that no rounding loses its rim."""
    wide = r * (1 + 1e-12)
    return F.struct(
        (p["x"] - wide).alias("xmin"),
        (p["y"] - wide).alias("ymin"),
        (p["x"] + wide).alias("xmax"),
        (p["y"] + wide).alias("ymax"),
    )


def grown(box: Column, by) -> Column:
    d = _d(by)
    return F.struct(
        (box["xmin"] - d).alias("xmin"),
        (box["ymin"] - d).alias("ymin"),
        (box["xmax"] + d).alias("xmax"),
        (box["ymax"] + d).alias("ymax"),
    )


def width(box: Column) -> Column:
    return box["xmax"] - box["xmin"]


def height(box: Column) -> Column:
    return box["ymax"] - box["ymin"]


def area(box: Column) -> Column:
    return width(box) * height(box)


def box_gap2(a: Column, b: Column) -> Column:
    """Squared distance of two boxes, 0 if they overlap."""
    dx = F.greatest(a["xmin"] - b["xmax"], b["xmin"] - a["xmax"], F.lit(0.0))
    dy = F.greatest(a["ymin"] - b["ymax"], b["ymin"] - a["ymax"], F.lit(0.0))
    return dx * dx + dy * dy


def _side(ax, ay, bx, by, cx, cy) -> Column:
    return F.signum((bx - ax) * (cy - ay) - (by - ay) * (cx - ax))


def lines_cross(s: Column, t: Column) -> Column:
    """Neither of two segments has both ends of the other strictly on one side. Where their boxes meet, that is to say
    that they have a point in common; of segments on one line, or of a point, the boxes alone decide."""
    o1, o2 = (_side(s["x1"], s["y1"], s["x2"], s["y2"], t[x], t[y]) for x, y in (("x1", "y1"), ("x2", "y2")))
    o3, o4 = (_side(t["x1"], t["y1"], t["x2"], t["y2"], s[x], s[y]) for x, y in (("x1", "y1"), ("x2", "y2")))
    return (o1 * o2 <= 0) & (o3 * o4 <= 0)


def segments_cross(s: Column, t: Column) -> Column:
    """Two closed segments have a point in common."""
    def apart(c, d):
        return (F.greatest(s[c], s[d]) < F.least(t[c], t[d])) | (F.greatest(t[c], t[d]) < F.least(s[c], s[d]))

    return ~apart("x1", "x2") & ~apart("y1", "y2") & lines_cross(s, t)


def point_in_polygon(p: Column, ring: Column) -> Column:
    """By the parity of crossed edges; points on the border count as inside. The ring need not repeat its first corner."""
    shifted = F.concat(F.slice(ring, 2, F.size(ring)), F.slice(ring, 1, 1))
    edges = F.arrays_zip(ring.alias("a"), shifted.alias("b"))

    def on_edge(e):
        a, b = e["a"], e["b"]
        flat = (b["x"] - a["x"]) * (p["y"] - a["y"]) - (b["y"] - a["y"]) * (p["x"] - a["x"])
        return (flat == 0) & (F.least(a["x"], b["x"]) <= p["x"]) & (p["x"] <= F.greatest(a["x"], b["x"])) & (F.least(a["y"], b["y"]) <= p["y"]) & (p["y"] <= F.greatest(a["y"], b["y"]))

    def crossed(e):
        a, b = e["a"], e["b"]
        spans = (a["y"] > p["y"]) != (b["y"] > p["y"])
        side = (b["x"] - a["x"]) * (p["y"] - a["y"]) - (b["y"] - a["y"]) * (p["x"] - a["x"])
        return spans & F.when(b["y"] > a["y"], side > 0).otherwise(side < 0)

    return F.exists(edges, on_edge) | (F.size(F.filter(edges, crossed)) % 2 == 1)


def mbr_agg(box: Column) -> Column:
    """Covering box of a group."""
    return F.struct(
        F.min(box["xmin"]).alias("xmin"),
        F.min(box["ymin"]).alias("ymin"),
        F.max(box["xmax"]).alias("xmax"),
        F.max(box["ymax"]).alias("ymax"),
    )


def to_wkt(geometry: Column, kind: str) -> Column:
    text = lambda *xs: F.concat_ws(" ", *[x.cast("string") for x in xs])
    if kind == "point":
        return F.concat(F.lit("POINT ("), text(geometry["x"], geometry["y"]), F.lit(")"))
    if kind == "segment":
        return F.concat(
            F.lit("LINESTRING ("),
            text(geometry["x1"], geometry["y1"]),
            F.lit(", "),
            text(geometry["x2"], geometry["y2"]),
            F.lit(")"),
        )
    if kind == "box":
        b = geometry
        corners = [("xmin", "ymin"), ("xmax", "ymin"), ("xmax", "ymax"), ("xmin", "ymax"), ("xmin", "ymin")]
        return F.concat(F.lit("POLYGON (("), F.concat_ws(", ", *[text(b[x], b[y]) for x, y in corners]), F.lit("))"))
    if kind == "polygon":
        closed = F.concat(geometry, F.slice(geometry, 1, 1))
        return F.concat(F.lit("POLYGON (("), F.array_join(F.transform(closed, lambda p: text(p["x"], p["y"])), ", "), F.lit("))"))
    raise ValueError(f"unknown kind {kind}")


def from_wkt(wkt: Column, kind: str) -> Column:
    """Geometry of a text of the given kind; null if it has too few numbers."""
    numbers = F.transform(F.regexp_extract_all(wkt, F.lit(r"([-+]?[0-9.]+(?:[eE][-+]?[0-9]+)?)"), 1), lambda x: x.cast("double"))
    at = lambda i: F.get(numbers, i)
    if kind == "point":
        return F.when(F.size(numbers) >= 2, point(at(0), at(1)))
    if kind == "segment":
        return F.when(F.size(numbers) >= 4, segment(at(0), at(1), at(2), at(3)))
    ring = F.transform(
        F.sequence(F.lit(0), (F.size(numbers) / 2 - 2).cast("int")),
        lambda i: F.struct(F.get(numbers, 2 * i).alias("x"), F.get(numbers, 2 * i + 1).alias("y")),
    )
    if kind == "polygon":
        return F.when(F.size(numbers) >= 8, ring)
    if kind == "box":
        return F.when(F.size(numbers) >= 8, mbr_of(ring, "polygon"))
    raise ValueError(f"unknown kind {kind}")
