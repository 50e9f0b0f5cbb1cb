"""Registered joins on whole tables, against brute force on small ones."""

from __future__ import annotations

import datetime
import random

import pytest

from planar import workloads


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    """A folder with small tables; what the queries read of them, by name."""
    draw, path, rows = random.Random(5), tmp_path_factory.mktemp("small"), {}
    start = datetime.datetime(2024, 1, 1)
    rows["events"] = [(i, draw.randint(0, 11), draw.choice(("view", "purchase", "click")), start + datetime.timedelta(seconds=draw.randint(0, 400)), draw.randint(0, 90) / 100) for i in range(200)]
    rows["customer"] = [(i, draw.randint(-99_999, 999_999) / 100) for i in range(1, 81)]
    rows["part"] = [(i, 900 + draw.randint(0, 10_000) / 10, draw.randint(1, 500)) for i in range(1, 61)]
    rows["lineitem"] = [(i // 12, 3, 2, 1, 1 + 4 * (i % 12), draw.randint(0, 3_000) / 100, draw.randint(0, 10) / 100, draw.choice("OF")) for i in range(120)]
    schemas = {
        "events": "event_id long, user_id long, event_type string, ts timestamp_ntz, value double",
        "customer": "c_custkey long, c_acctbal double",
        "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber long, l_quantity long, l_extendedprice double, l_discount double, l_linestatus string",
        "part": "p_partkey long, p_retailprice double, p_size int",
    }
    for name, schema in schemas.items():
        spark.createDataFrame(rows[name], schema).write.parquet(str(path / f"{name}.parquet"))
    return str(path), rows


def segments(events) -> dict[str, list[tuple]]:
    """Segments of each type: id, user, ends."""
    out: dict[str, list[tuple]] = {}
    ordered = sorted(events, key=lambda e: (e[1], e[3], e[0]))
    at = lambda e: (int((e[3] - datetime.datetime(2024, 1, 1)).total_seconds()), round(e[4] * 100))
    for a, b in zip(ordered, ordered[1:]):
        if a[1] == b[1]:
            out.setdefault(a[2], []).append((a[0], a[1], at(a), at(b)))
    return out


def side(p, q, c) -> int:
    v = (q[0] - p[0]) * (c[1] - p[1]) - (q[1] - p[1]) * (c[0] - p[0])
    return (v > 0) - (v < 0)


def boxes_meet(a, b) -> bool:
    return all(max(a[2][k], a[3][k]) >= min(b[2][k], b[3][k]) and max(b[2][k], b[3][k]) >= min(a[2][k], a[3][k]) for k in (0, 1))


def cross(a, b) -> bool:
    on = lambda p, q, c: side(p, q, c) == 0 and all(min(p[k], q[k]) <= c[k] <= max(p[k], q[k]) for k in (0, 1))
    (p, q), (c, d) = a[2:], b[2:]
    return side(p, q, c) != side(p, q, d) and side(c, d, p) != side(c, d, q) or on(p, q, c) or on(p, q, d) or on(c, d, p) or on(c, d, q)


def pairs_of(spark, path, name) -> list[tuple]:
    return sorted(tuple(r) for r in workloads.queries()[name](spark, path).collect())


@pytest.mark.parametrize("name, exact", [("join_dj_rtree_segs", False), ("join_dj_rplus_segs", False), ("join_segs_refined", True)])
def test_segments_of_all_users(spark, tables, name, exact):
    path, rows = tables
    segs = segments(rows["events"])
    found = [(r, s) for r in segs["view"] for s in segs["purchase"] if boxes_meet(r, s) and (not exact or cross(r, s))]
    assert {r[1] % 3 for r, _ in found} == {s[1] % 3 for _, s in found} == {0, 1, 2}
    assert pairs_of(spark, path, name) == sorted((r[0], s[0]) for r, s in found)


def test_all_customers_and_parts(spark, tables):
    path, rows = tables
    points = [(i, (round(v * 100) + 100_000) % 10_000, i * 104_729 % 10_000) for i, v in rows["customer"]]
    squares = [(i, (round(v * 10) - 9_000) * 10, i * 7_919 % 10_000, 2 * r) for i, v, r in rows["part"]]
    found = sorted((c, p) for c, x, y in points for p, cx, cy, r in squares if abs(x - cx) <= r and abs(y - cy) <= r)
    assert found and pairs_of(spark, path, "join_brute_small") == found


def test_self_join_of_all_boxes(spark, tables):
    path, rows = tables
    boxes = []
    for o, p, s, n, q, price, discount, status in rows["lineitem"]:
        x, y = round(price * 100) % 1_000_000, (o * 7_919 + p * 104_729 + s * 1_299_709 + n * 15_485_863) % 1_000_000
        boxes.append((((((o * 20_000 + p) * 1_000 + s) * 8 + n) * 64 + q), x, y, x + q * 20, y + round(discount * 100) * 100, status))
    found = [(a, b) for a in boxes for b in boxes if a[0] < b[0] and a[1] <= b[3] and b[1] <= a[3] and a[2] <= b[4] and b[2] <= a[4]]
    assert {a[5] + b[5] for a, b in found} == {"OO", "OF", "FO", "FF"}
    assert pairs_of(spark, path, "self_join_rects") == sorted((a[0], b[0]) for a, b in found)
