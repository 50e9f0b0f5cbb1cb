"""What the local joins look at and send to workers, and their rows against brute force."""

from __future__ import annotations

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import DataFrameReader
from pyspark.sql import functions as F

from planar import workloads
from planar.frame import SpatialFrame
from planar.functions import geometry as g
from planar.operators import blocks, join
from planar.plans import index as layouts_
from planar.plans.index import build_index


def boxes(seed: int, n: int) -> list[tuple]:
    draw = random.Random(seed)
    rows = [(i, float(draw.randint(0, 60)), float(draw.randint(0, 60)), draw.choice((0, 2, 9)), draw.choice((0, 1, 30))) for i in range(n)]
    return [(i, x, y, x + w, y + h) for i, x, y, w, h in rows]


def frame(spark, rows) -> SpatialFrame:
    return SpatialFrame.of(spark.createDataFrame(rows, "id long, xmin double, ymin double, xmax double, ymax double"), "box")


def holds(theta: str, a, b) -> bool:
    if theta == "overlaps":
        return a[1] <= b[3] and a[3] >= b[1] and a[2] <= b[4] and a[4] >= b[2]
    if theta == "dist":
        return max(a[1] - b[3], b[1] - a[3], 0) ** 2 + max(a[2] - b[4], b[2] - a[4], 0) ** 2 <= 4
    a, b = (a, b) if theta == "contains" else (b, a)
    return a[1] <= b[1] and a[2] <= b[2] and a[3] >= b[3] and a[4] >= b[4]


def pairs(df) -> list[tuple]:
    return sorted(tuple(r) for r in df.select("id_r", "id_s").collect())


@pytest.fixture(scope="module")
def made(spark):
    r, s = boxes(3, 150), boxes(4, 120)
    return r, s, {(k, i): build_index(frame(spark, rows), k, blocks=9) for i, rows in enumerate((r, s)) for k in ("rplus", "rtree")}


def check(made, local: str, schemes, theta: str = "overlaps", **options) -> None:
    r, s, layouts = made
    got = join.join_distributed(layouts[schemes[0], 0], layouts[schemes[1], 1], theta, "never", local, columns=("id",), **options)
    assert got.columns == ["id_r", "id_s"]
    assert pairs(got) == sorted((a[0], b[0]) for a in r for b in s if holds(theta, a, b))


def test_trees_get_plain_numbers_and_kept_columns(made):
    check(made, "tree", ("rplus", "rplus"))
    check(made, "tree", ("rplus", "rtree"), "contains")
    check(made, "tree", ("rtree", "rtree"), "dist", grow=2.0)


def test_sweeps_get_plain_numbers_and_kept_columns(made):
    check(made, "sweep", ("rplus", "rplus"))
    check(made, "sweep", ("rtree", "rplus"), "within")
    check(made, "sweep", ("rtree", "rtree"), "dist", grow=2.0)


def test_nested_loop_over_records_in_both_blocks(made):
    check(made, "nested", ("rplus", "rplus"))
    check(made, "nested", ("rtree", "rplus"))
    _, _, layouts = made
    joined = join.join_distributed(layouts["rplus", 0], layouts["rplus", 1], preprocess="never", local="nested")
    assert "window" in joined._jdf.queryExecution().optimizedPlan().toString()


def test_micro_cells_settle_candidates_by_bits(made):
    check(made, "cells", ("rplus", "rplus"))
    check(made, "cells", ("rplus", "rtree"))
    _, _, layouts = made
    joined = join.join_distributed(layouts["rplus", 0], layouts["rplus", 1], preprocess="never")
    conditions = [line for line in joined._jdf.queryExecution().optimizedPlan().toString().splitlines() if "Join Inner" in line]
    assert conditions and not any("FLOOR" in line for line in conditions)


def test_segments_on_a_lattice(spark):
    """All pairs of segments between nine points, single points among them, against their definition."""
    ends = [(float(x), float(y)) for x in range(3) for y in range(3)]
    segs = list(itertools.product(ends, ends))

    def side(p, q, c):
        v = (q[0] - p[0]) * (c[1] - p[1]) - (q[1] - p[1]) * (c[0] - p[0])
        return (v > 0) - (v < 0)

    def on(p, q, c):
        return side(p, q, c) == 0 and all(min(p[k], q[k]) <= c[k] <= max(p[k], q[k]) for k in (0, 1))

    def cross(a, b):
        (p, q), (c, d) = a, b
        return side(p, q, c) != side(p, q, d) and side(c, d, p) != side(c, d, q) or on(p, q, c) or on(p, q, d) or on(c, d, p) or on(c, d, q)

    rows = [(*a[0], *a[1], *b[0], *b[1], cross(a, b)) for a in segs for b in segs]
    df = spark.createDataFrame(rows, ", ".join(f"c{i} double" for i in range(8)) + ", want boolean")
    test = g.segments_cross(g.segment(*[F.col(f"c{i}") for i in range(4)]), g.segment(*[F.col(f"c{i}") for i in range(4, 8)]))
    assert not df.where(test != F.col("want")).count()
    assert str(test).lower().count("signum") <= 4


def test_many_pairs_are_not_looked_at_one_by_one(spark):
    points = spark.range(40_000).selectExpr("id", "cast(id % 200 as double) as x", "cast(id div 200 as double) as y")
    squares = spark.range(40_000).selectExpr("id", "cast(id % 200 as double) + 0.25 as x", "cast(id div 200 as double) + 0.25 as y")
    squares = squares.selectExpr("id", "x as xmin", "y as ymin", "x + 1 as xmax", "y + 1 as ymax")
    joined = join.join_brute(SpatialFrame.of(points, "point"), SpatialFrame.of(squares, "box"))
    plan = joined._jdf.queryExecution().executedPlan().toString()
    assert not any(word in plan for word in ("NestedLoop", "CartesianProduct", "BroadcastHashJoin")) and "SortMergeJoin" in plan
    assert joined.where("id_r = id_s + 201").count() == joined.count() == 199 * 199


def test_layouts_are_sorted_by_columns_and_listed_once(spark, monkeypatch):
    listed, sorted_, raw, in_order = [], [], layouts_._raw, layouts_._in_order
    monkeypatch.setattr(layouts_, "_raw", lambda *a: listed.append(a) or raw(*a))
    monkeypatch.setattr(layouts_, "_in_order", lambda *a: sorted_.append(in_order(*a)) or sorted_[-1])
    index = build_index(frame(spark, boxes(5, 300)), "rplus", blocks=4)
    plan = sorted_[0]._jdf.queryExecution().optimizedPlan().toString()
    orders = [line.split("Sort [")[1].split("],")[0] for line in plan.splitlines() if "Sort [" in line]
    assert len(orders) == 1 and "(" not in orders[0] and "_z" in orders[0]
    assert len(listed) == 1
    space, stored = index.meta["space"], index.data.where("pid >= 0").withColumn("z", layouts_.z_order(F.col("mbr"), index.meta["space"]))
    rows = [(r["pid"], r["z"]) for r in stored.select("pid", "z", F.monotonically_increasing_id().alias("at")).orderBy("at").collect()]
    for pid in {p for p, _ in rows}:
        places = [z for p, z in rows if p == pid]
        assert places == sorted(places) == sorted(_interleaved(b, space) for b in _met_boxes(index, pid))


def _met_boxes(index, pid: int) -> list[tuple]:
    return [tuple(r["mbr"]) for r in index.data.where(F.col("pid") == pid).select("mbr").collect()]


def _interleaved(box, space) -> int:
    places = [int(((box[k] + box[k + 2]) / 2 - space[k]) / (space[k + 2] - space[k]) * 65535) for k in (0, 1)]
    return sum((places[k] >> i & 1) << 2 * i + k for i in range(16) for k in (0, 1))


def test_directories_of_blocks_are_listed_by_few_tasks(spark, made, monkeypatch):
    before, seen, read = spark.conf.get(layouts_.LISTING), [], DataFrameReader.parquet
    monkeypatch.setattr(DataFrameReader, "parquet", lambda *a: seen.append(int(spark.conf.get(layouts_.LISTING))) or read(*a))
    reopened = layouts_.open_index(spark, made[2]["rplus", 0].meta["path"])
    assert seen and min(seen) <= 4 * spark.sparkContext.defaultParallelism < int(before) == int(spark.conf.get(layouts_.LISTING))
    got = join.join_distributed(reopened, made[2]["rplus", 1], preprocess="never", local="nested", columns=("id",))
    assert pairs(got) == sorted((a[0], b[0]) for a in made[0] for b in made[1] if holds("overlaps", a, b))


@pytest.mark.parametrize("theta, grow", [("overlaps", 0.0), ("contains", 0.0), ("within", 0.0), ("dist", 2.0)])
def test_tables_of_bits_have_every_pair_once(monkeypatch, theta, grow):
    monkeypatch.setattr(blocks, "TOGETHER", 7)
    monkeypatch.setattr(blocks, "LONGEST", 20)
    r, s = boxes(8, 140), boxes(9, 130)
    p, q = (np.array([b[1:] for b in rows], float) for rows in (r, s))
    f, e = (np.array([b[0] % 4 for b in rows], np.int8) for rows in (r, s))
    found = []
    for i, j, met in blocks.meeting(p, q, f, e, theta, grow):
        assert met.shape == (len(i), len(j)) and met.any(axis=0).all() and met.any(axis=1).all()
        words = blocks._words(met).astype(np.uint64).reshape(len(i), -1)
        at = [(a, b) for a in range(len(i)) for b in range(len(j)) if int(words[a, b // 64]) >> b % 64 & 1]
        assert at == list(zip(*map(list, np.nonzero(met))))
        found += [(i[a], j[b]) for a, b in at]
    want = [(a[0], b[0]) for a in r for b in s if (a[0] | b[0]) % 4 == 3 and holds(theta, a, b)]
    assert want and sorted(found) == want
    assert not list(blocks.meeting(p[:0], q, f[:0], e)) and not list(blocks.meeting(p, q[:0], f, e[:0]))


def test_pairs_are_written_out_from_bits(made, monkeypatch):
    check(made, "bits", ("rplus", "rplus"))
    check(made, "bits", ("rtree", "rplus"), "contains")
    check(made, "bits", ("rplus", "rtree"), "within")
    check(made, "bits", ("rtree", "rtree"), "dist", grow=2.0)
    r, s, layouts = made
    joined = join.join_distributed(layouts["rplus", 0], layouts["rplus", 1], preprocess="always", local="bits")
    want = sorted((*a, *b) for a in r for b in s if holds("overlaps", a, b))
    sides = ("id", "xmin", "ymin", "xmax", "ymax")
    assert sorted(tuple(x) for x in joined.select(*[f"{c}_r" for c in sides], *[f"mbr_s.{c}" if c != "id" else "id_s" for c in sides]).collect()) == want
    assert join.join_distributed(layouts["rplus", 0], layouts["rplus", 1], preprocess="never", local="bits", columns=()).count() == len(want)


def test_times_pass_through_bits_in_any_zone(spark):
    rows = spark.sql("select 1 as pair, named_struct('xmin', 0d, 'ymin', 0d, 'xmax', 1d, 'ymax', 1d) as box, timestamp'2024-01-01 00:00:00Z' as t, 3 as bits")
    sides = [rows.selectExpr("pair", f"box as mbr_{x}", f"t as t_{x}", f"bits as _o_{x}") for x in "rs"]
    zone = spark.conf.get("spark.sql.session.timeZone")
    spark.conf.set("spark.sql.session.timeZone", "America/New_York")
    try:
        assert [tuple(r) for r in blocks.bit_join(*sides, 1, ["t_r", "t_s"]).selectExpr("unix_seconds(t_r)", "unix_seconds(t_s)").collect()] == [(1704067200, 1704067200)]
    finally:
        spark.conf.set("spark.sql.session.timeZone", zone)


def test_segments_leave_the_workers_as_bits(spark, tmp_path):
    """Long segments meet far more often than there are records: no equi-join of records, which makes each pair a row
    before it is tested, and as many tasks as there are pairs of blocks, not as the inputs need."""
    events = spark.range(900).selectExpr("id as event_id", "id % 30 as user_id", "if(id % 2 = 0, 'view', 'purchase') as event_type")
    events.selectExpr("*", "timestamp_ntz'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, 0, 0, event_id * 60) as ts", "cast(pmod(hash(event_id), 101) as double) as value").write.parquet(f"{tmp_path}/events.parquet")
    joined = workloads.queries()["join_dj_rplus_segs"](spark, str(tmp_path))
    plan = joined._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapGroupsInArrow" in plan and "Generate posexplode" in plan and "_x#" not in plan
    assert joined.rdd.getNumPartitions() == int(spark.conf.get("spark.sql.shuffle.partitions"))
    want = pairs(workloads._seg_join(spark, str(tmp_path), "rplus", preprocess="never", local="cells"))
    assert pairs(joined) == want and len(want) > 5 * 870
