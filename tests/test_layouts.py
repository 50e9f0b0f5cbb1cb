"""The life of a layout, joins of records of all sizes, operations on points against brute force, and plans."""

from __future__ import annotations

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from planar import metrics, workloads
from planar.frame import SpatialFrame
from planar.functions import geometry as g
from planar.functions.sql import register, register_index
from planar.operators import blocks, extra, join, knn
from planar.operators import range as rng
from planar.plans import partitioners as part
from planar.plans.index import SCHEMES, append, bucketed, build_index, heap_view, open_index, save_index
from planar.plans.prune import join_cost, prune_pairs
from planar.plans.tree import PackedTree

AREA = (20.0, 20.0, 60.0, 45.0)


def boxes(n: int, seed: int, sizes=(0, 1, 5), first: int = 0) -> list[tuple]:
    draw = random.Random(seed)
    out = []
    for i in range(n):
        x, y, w, h = draw.randint(0, 100), draw.randint(0, 100), draw.choice(sizes), draw.choice(sizes)
        out.append((first + i, float(x), float(y), float(x + w), float(y + h)))
    return out


def frame(spark, rows) -> SpatialFrame:
    return SpatialFrame.of(spark.createDataFrame(rows, "id long, xmin double, ymin double, xmax double, ymax double"), "box")


def points(spark, rows) -> SpatialFrame:
    return SpatialFrame.of(spark.createDataFrame(rows, "id long, x double, y double"), "point")


def meet(a, b) -> bool:
    return a[1] <= b[3] and a[3] >= b[1] and a[2] <= b[4] and a[4] >= b[2]


def ids(df, *columns) -> list[tuple]:
    return sorted(tuple(r) for r in df.select(*(columns or ("id",))).collect())


def in_area(rows) -> list[tuple]:
    return sorted((r[0],) for r in rows if meet(r, (0, *AREA)))


@pytest.mark.parametrize("scheme", SCHEMES)
def test_stored_opened_appended(spark, tmp_path, scheme):
    rows, more = boxes(150, 1), boxes(60, 2, first=1000)
    index = build_index(frame(spark, rows), scheme, blocks=9, path=str(tmp_path / "own"))
    assert all(b.n_bytes > 0 for b in index.blocks)
    again = open_index(spark, str(tmp_path / "own"))
    assert again.blocks == index.blocks and ids(rng.range_query(again, AREA)) == in_area(rows)
    for _ in range(2):  # the same generation twice is stored once
        grown = append(again, frame(spark, [*more, (5000, None, 1.0, 2.0, 3.0)]), gen="more")
        assert ids(rng.range_query(grown, AREA)) == in_area(rows + more)
    # only the new records are described, and the sum is that of all
    both = build_index(frame(spark, rows + more), scheme, plan=index.meta["plan"])
    strip = lambda i: [(b.pid, b.cell, b.mbr, b.n_rows, b.n_owned, b.wide, b.high) for b in i.blocks]
    assert strip(grown) == strip(both)
    copy = save_index(grown, str(tmp_path / "copy"))
    assert list(copy.meta["gens"]) == ["base"] and strip(open_index(spark, str(tmp_path / "copy"))) == strip(both)
    assert ids(heap_view(open_index(spark, str(tmp_path / "copy")))) == sorted((r[0],) for r in [*rows, *more, (5000,)])
    assert save_index(copy, str(tmp_path / "copy")) is copy


@pytest.mark.parametrize("scheme", SCHEMES)
def test_overfull_tiles_are_cut(spark, scheme):
    draw = random.Random(3)
    rows = [(i, float(draw.randint(0, 1000)), float(draw.randint(0, 1000) ** 3 // 10**6), 0.0, 0.0) for i in range(400)]
    rows = [(i, x, y, x + draw.randint(0, 60), y + draw.randint(0, 60)) for i, x, y, _, _ in rows]
    index = build_index(frame(spark, rows), scheme, blocks=9, split_over=1.2)
    assert index.meta["tiles"] > len(build_index(frame(spark, rows), scheme, blocks=9).meta["plan"].cells()) or scheme != "grid"
    assert part.from_text(part.to_text(index.meta["plan"])) == index.meta["plan"]
    for area in ((0.0, 0.0, 300.0, 10.0), (100.0, 5.0, 900.0, 700.0)):
        assert ids(rng.range_query(index, area)) == sorted((r[0],) for r in rows if meet(r, (0, *area)))
    assert ids(heap_view(index)) == sorted((r[0],) for r in rows)
    want = sorted((a[0], b[0]) for a in rows for b in rows if meet(a, b))
    assert ids(join.join_distributed(index, index, preprocess="never"), "id_r", "id_s") == want


def test_ranks_by_halving(spark):
    borders = sorted(random.Random(4).sample(range(1000), 37))
    values = spark.range(1000).select(F.col("id").cast("double").alias("v"))
    got = values.select("v", part._rank(part._literal([float(b) for b in borders], "array<double>"), len(borders), F.col("v")).alias("r")).collect()
    assert all(r["r"] == sum(b <= r["v"] for b in borders) for r in got)


def test_records_of_all_sizes(spark):
    """Points beside boxes as wide as the space: every pair once, and few copies of a record."""
    r, s = boxes(120, 5, sizes=(0, 0, 1, 90)), boxes(150, 6, sizes=(0, 1, 40))
    want = sorted((a[0], b[0]) for a in r for b in s if meet(a, b))
    assert ids(join.join_sjmr(frame(spark, r), frame(spark, s), rows_per_cell=1), "id_r", "id_s") == want
    for schemes in (("rtree", "rplus"), ("grid", "grid")):
        a, b = (build_index(frame(spark, rows), scheme, blocks=4) for rows, scheme in zip((r, s), schemes))
        for way in ("never", "always"):
            assert ids(join.join_distributed(a, b, preprocess=way), "id_r", "id_s") == want
    cells = part.Grid((0.0, 0.0, 190.0, 190.0), 512, 512)
    box = F.col("mbr")
    dealt = join._on_levels(frame(spark, r).df, cells.column(box["xmin"]), cells.row(box["ymin"]), cells.column(box["xmax"]), cells.row(box["ymax"]), 0)
    assert dealt.groupBy("id").count().agg(F.max("count")).first()[0] <= 4


def test_pairs_of_blocks_by_trees(spark):
    made = {k: build_index(frame(spark, boxes(300, 7 + i)), k, blocks=36) for i, k in enumerate(SCHEMES)}
    touch = lambda a, b: a[0] <= b[2] and a[2] >= b[0] and a[1] <= b[3] and a[3] >= b[1]
    cross = lambda a, b: a[0] < b[2] and a[2] > b[0] and a[1] < b[3] and a[3] > b[1]
    for a in made.values():
        for b in made.values():
            both = a.replicated and b.replicated
            want = [(x.pid, y.pid) for x in a.blocks for y in b.blocks if (cross(x.cell, y.cell) if both else touch(x.mbr, y.mbr))]
            assert [(x.pid, y.pid) for x, y in prune_pairs(a, b)] == want
            assert join_cost(a, b)[0] == len(want)


def test_larger_side_is_not_shuffled(spark, tmp_path):
    r, s = boxes(300, 8), boxes(60, 9)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        large = bucketed(build_index(frame(spark, r), "rplus", blocks=16, path=str(tmp_path / "large")), "layout_in_buckets", 4)
        little = build_index(frame(spark, s), "grid", blocks=4)
        joined = join.join_distributed(large, little, preprocess="always", local="sweep")
        assert ids(joined, "id_r", "id_s") == sorted((a[0], b[0]) for a in r for b in s if meet(a, b))
        plan = joined._jdf.queryExecution().executedPlan().toString()
        # the first child of the cogroup is the table: no exchange between its scan and the cogroup
        before, after = plan.split("FlatMapCoGroupsInPandas", 1)[1].split("FileScan parquet", 1)
        assert "Exchange" not in before and "Bucketed: true" in after.split("\n", 1)[0]
        assert "Exchange hashpartitioning" in after
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("DROP TABLE IF EXISTS layout_in_buckets")


def test_tree_nearest_of_many():
    draw = np.random.default_rng(2)
    low = draw.integers(0, 60, (500, 2)).astype(float)
    tree = PackedTree(np.hstack([low, low + draw.integers(0, 4, (500, 2))]))
    asked = draw.integers(-5, 70, (40, 2)).astype(float)
    order = np.argsort(tree.order)
    stored = tree.levels[0][order]
    for k in (1, 3, 40):
        q, r, d = tree.nearest_many(asked, k)
        for i, (x, y) in enumerate(asked):
            far = np.maximum(np.maximum(stored[:, 0] - x, x - stored[:, 2]), 0) ** 2 + np.maximum(np.maximum(stored[:, 1] - y, y - stored[:, 3]), 0) ** 2
            assert sorted(r[q == i].tolist()) == np.flatnonzero(far <= np.sort(far)[k - 1]).tolist() and (d[q == i] == far[r[q == i]]).all()


@pytest.mark.parametrize("seed, span", [(1, 12), (2, 60), (3, 3)])
def test_points_against_brute_force(spark, seed, span):
    """Many equal places and distances; layouts with more tiles than some of them have records."""
    draw = random.Random(seed)
    rows = [(i, float(draw.randint(0, span)), float(draw.randint(0, span))) for i in range(70)]
    scheme = SCHEMES[seed % 3]
    index = build_index(points(spark, rows), scheme, blocks=25)
    d2 = lambda a, b: (a[1] - b[1]) ** 2 + (a[2] - b[2]) ** 2
    asked = [(100 + i, float(draw.randint(-9, span + 9)), float(draw.randint(-9, span + 9))) for i in range(15)]
    want = sorted((a[0], n + 1, b[0], d2(a, b)) for a in asked for n, b in enumerate(sorted(rows, key=lambda b: (d2(a, b), b[0]))[:4]))
    assert ids(extra.knn_join(build_index(points(spark, asked), "grid", blocks=4), index, 4), "id_r", "rank", "id_s", "dist2") == want
    nearest = {a[0]: min(d2(a, b) for b in rows if a is not b) for a in rows}
    for at in ((0, span / 2, span / 2), (0, *rows[5][1:]), (0, -20.0, 3.0)):
        assert ids(extra.rnn(index, at[1], at[2])) == sorted((a[0],) for a in rows if d2(a, at) <= nearest[a[0]])
    best = min((d2(a, b), a[0], b[0]) for a in rows for b in rows if a[0] < b[0])
    assert tuple(extra.closest_pair(index).select("dist2", "a", "b").first()) == best
    far = min((-d2(a, b), a[0], b[0]) for a in rows for b in rows if a[0] < b[0])
    assert tuple(extra.farthest_pair(index).select((-F.col("dist2")).alias("d"), "a", "b").first()) == far
    sky = sorted((a[0],) for a in rows if not any(b[1] >= a[1] and b[2] >= a[2] and b[1:] != a[1:] for b in rows))
    assert ids(extra.skyline(index)) == sky
    place = {}
    for i, x, y in rows:
        place[x, y] = min(i, place.get((x, y), i))

    def corner(p) -> bool:
        """Strictly on one side of some line through p: no other points all round, and not between two."""
        around = [(q[0] - p[0], q[1] - p[1]) for q in place if q != p]
        angles = sorted(np.arctan2(y, x) for x, y in around)
        gaps = [b - a for a, b in zip(angles, [*angles[1:], angles[0] + 2 * np.pi])]
        return max(gaps) > np.pi + 1e-9

    assert ids(extra.convex_hull(index)) == sorted((i,) for p, i in place.items() if corner(p))


def test_points_of_few(spark):
    for rows in ([], [(1, 2.0, 3.0)], [(1, 2.0, 3.0), (2, 2.0, 3.0)]):
        for scheme in ("rtree", "grid"):
            index = build_index(points(spark, rows), scheme, blocks=4)
            assert ids(extra.skyline(index)) == [(r[0],) for r in rows]
            assert ids(extra.convex_hull(index)) == [(r[0],) for r in rows[:1]]
            assert extra.closest_pair(index).count() == (len(rows) > 1) and extra.farthest_pair(index).count() == 0
            assert ids(extra.rnn(index, 0.0, 0.0)) == ([(1,)] if len(rows) == 1 else [])
            assert extra.knn_join(index, index, 2).count() == len(rows) ** 2


def test_copies_of_genuine_duplicates(spark):
    """Records that repeat are all reported, copies of the layout are not."""
    rows = [(7, 10.0, 10.0, 30.0, 30.0)] * 3 + boxes(40, 11)
    index = build_index(frame(spark, rows), "grid", blocks=16, local="tree")
    assert sorted(r["id"] for r in blocks.knn_by_tree(index, 11.0, 11.0, 3).collect()) == sorted(r["id"] for r in knn.knn(index, 11.0, 11.0, 3).collect())
    assert ids(blocks.range_by_tree(index, AREA)) == in_area(rows)
    with pytest.raises(ValueError):
        build_index(frame(spark, rows), "grid", blocks=4, local="other")


def test_switches(spark):
    rows = boxes(200, 12)
    index = build_index(frame(spark, rows), "rtree", blocks=16)
    for switch in ("copy_covered", "use_local"):
        assert ids(rng.range_query(index, AREA, **{switch: False})) == in_area(rows)
    assert "PushedFilters: [IsNotNull" in rng.range_query(index, AREA, copy_covered=False)._jdf.queryExecution().toString()
    assert "LessThanOrEqual(mbr" not in rng.range_query(index, AREA, use_local=False, copy_covered=False)._jdf.queryExecution().toString()


def test_sql_functions(spark):
    register(spark)
    assert spark.sql("SELECT rectangle(1, 2, NULL, 3), rectangle(1, 2, double('NaN'), 3)").first() == (None, None)
    assert tuple(spark.sql("SELECT rectangle(5, 1, 2, 3)").first()[0]) == (2.0, 1.0, 5.0, 3.0)
    draw = random.Random(13)
    rows = [tuple(float(draw.randint(0, 4)) for _ in range(10)) for _ in range(300)]
    df = spark.createDataFrame(rows, ", ".join(f"c{i} double" for i in range(10)))
    c = [F.col(f"c{i}") for i in range(10)]
    ring = g.polygon(*[g.point(c[i], c[i + 1]) for i in (0, 2, 4)])
    both = df.select(
        g.segments_cross(g.segment(*c[:4]), g.segment(*c[4:8])).alias("a"), F.expr("segments_cross(segment(c0, c1, c2, c3), segment(c4, c5, c6, c7))").alias("b"),
        g.point_in_polygon(g.point(c[6], c[7]), ring).alias("p"), F.expr("point_in_polygon(point(c6, c7), array(point(c0, c1), point(c2, c3), point(c4, c5)))").alias("q"),
        F.expr("box_of_polygon(polygon_of_wkt(wkt_of_polygon(array(point(c0, c1), point(c2, c3), point(c4, c5)))))").alias("m"), g.mbr_of(ring, "polygon").alias("n"),
    ).collect()
    assert all(r["a"] == r["b"] and r["p"] == r["q"] and r["m"] == r["n"] for r in both) and {r["a"] for r in both} == {r["p"] for r in both} == {True, False}


@pytest.mark.parametrize("scheme", SCHEMES)
def test_table_function_prunes(spark, scheme):
    rows = boxes(300, 14)
    index = append(build_index(frame(spark, rows[:200]), scheme, blocks=25), frame(spark, rows[200:]))
    register_index(spark, f"layout_{scheme}", index)
    found = spark.sql(f"SELECT id FROM layout_{scheme}_range(60, 20, 20, 45)")
    assert ids(found) == in_area(rows)
    plan = spark.sql(f"SELECT id FROM layout_{scheme}_range(60, 20, 20, 45)")._jdf.queryExecution().executedPlan().toString()
    assert "dynamicpruning" in plan.split("PartitionFilters: ", 1)[1] and "PushedFilters: [IsNotNull(mbr.xm" in plan


def test_measures(spark):
    rows = boxes(200, 15)
    index = build_index(frame(spark, rows), "rplus", blocks=16)
    touched = metrics.touched(index, AREA)
    read = metrics.scanned(rng.range_query(index, AREA, use_local=False))
    assert read["partitions"] == touched["blocks"] and read["rows"] == touched["rows"] < touched["of_rows"]
    assert metrics.throughput([lambda: rng.range_query(index, AREA)] * 4, width=3) > 0
    with pytest.raises(Exception, match="nothing"):
        metrics.throughput([lambda: 1 / 0 if False else (_ for _ in ()).throw(RuntimeError("nothing"))])
    assert metrics.speed_up(10, 2) == 5 and metrics.preprocessing_share(4, 1) == 0.25


def test_plans_name_a_coordinate_once(spark):
    """The arithmetic of a fixture stands in a plan once a side, whatever is built on the boxes."""
    d = "/root/testdata/sf0.001"
    from planar.sources import fixtures as fx

    made = fx.rects_synth(spark, d, 1000)
    joined = join.join_sjmr(made.where("l_linestatus = 'O'"), made.where("l_linestatus = 'F'"))
    plan = joined._jdf.queryExecution().optimizedPlan().toString()
    assert len(plan) < 30_000 and plan.count("l_extendedprice") <= 8
    assert all(callable(q) for q in workloads.queries().values())


def test_stream_sessions_late_rows_and_catalog(spark, tmp_path):
    import time

    from planar.streaming import points as stream

    grid = part.Grid((0.0, 0.0, 10.0, 10.0), 2, 2)
    schema = "id long, who string, ts timestamp_ntz, x double, y double"
    first = [(1, "a", "2024-01-01 00:00:00", 1.0, 1.0), (2, "a", "2024-01-01 00:30:00", 1.0, 1.0), (3, "b", "2024-01-01 00:10:00", 9.0, 9.0), (4, "a", "2024-01-01 09:00:00", 1.0, 9.0)]
    middle = [(7, "c", "2024-01-01 10:00:00", 9.0, 1.0)]
    late = [(5, "b", "2024-01-01 00:20:00", 9.0, 9.0), (6, "b", "2024-01-02 12:00:00", 9.0, 1.0)]
    rows = lambda some: spark.createDataFrame(some, "id long, who string, ts string, x double, y double").withColumn("ts", F.to_timestamp_ntz("ts"))
    for some in (first, middle, late):
        rows(some).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        time.sleep(1.1)  # files are taken in the order of their times
    read = lambda: stream.timed_points(spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in")))
    stream.window_counts(read(), grid, "1 hour").writeStream.format("memory").queryName("late").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    found = {(r["cell"], r["start"].hour): r["n"] for r in spark.table("late").collect()}
    assert found[(3, 0)] == 1 and found[(0, 0)] == 2  # row 5 came after the watermark had passed its window
    sessions = stream.session_counts(stream.timed_points(rows(first)), grid, "who").collect()
    assert sorted((r["who"], r["cell"], r["n"]) for r in sessions) == [("a", 0, 2), ("a", 2, 1), ("b", 3, 1)]
    index = build_index(SpatialFrame.of(rows(first).select("id", "x", "y"), "point"), "grid", plan=grid)
    index = append(index, SpatialFrame.of(rows(middle).select("id", "x", "y"), "point"))
    stream.with_block(read(), index).writeStream.format("memory").queryName("placed").trigger(availableNow=True).start().awaitTermination()
    assert {r["id"]: r["pid"] for r in spark.table("placed").collect()} == {1: 0, 2: 0, 3: 3, 4: 2, 5: 3, 7: 1, 6: 1}
