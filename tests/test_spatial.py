"""Layouts, range, nearest and join operators against brute force on small inputs with many ties and border cases."""

from __future__ import annotations

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from planar.frame import SpatialFrame
from planar.functions import geometry as g
from planar.functions.sql import register, register_index
from planar.operators import blocks, extra, join, knn
from planar.operators import range as rng
from planar.plans import partitioners as part
from planar.plans.index import SCHEMES, append, balance, build_index, heap_view, open_index, replication, save_index
from planar.plans.prune import join_cost, meets, prune_pairs


def boxes(seed: int, n: int, edge: int = 3) -> list[tuple]:
    draw = random.Random(seed)
    rows = []
    for i in range(n):
        x, y = draw.randint(0, 16), draw.randint(0, 16)
        rows.append((i, float(x), float(y), float(x + draw.randint(0, edge)), float(y + draw.randint(0, edge))))
    # the whole space, a point on a corner of cells, one record twice
    return [*rows, (n, 0.0, 0.0, 16.0, 16.0), (n + 1, 8.0, 8.0, 8.0, 8.0), rows[0]]


def frame(spark, rows, kind="box") -> SpatialFrame:
    df = spark.createDataFrame(rows, "id long, xmin double, ymin double, xmax double, ymax double")
    return SpatialFrame.of(df, kind)


def overlap(a, b) -> bool:
    return a[1] <= b[3] and a[3] >= b[1] and a[2] <= b[4] and a[4] >= b[2]


@pytest.fixture(scope="module")
def made(spark):
    r, s = boxes(1, 60), boxes(2, 25)
    out = {"r": r, "s": s}
    for scheme in SCHEMES:
        out["r", scheme] = build_index(frame(spark, [*r, (99, None, 0.0, 1.0, 1.0), (98, float("nan"), 0.0, 1.0, 1.0)]), scheme, blocks=9)
        out["s", scheme] = build_index(frame(spark, s), scheme, blocks=4)
    return out


def ids(df, *names) -> list:
    return sorted(tuple(r) for r in df.select(*(names or ("id",))).collect())


@pytest.mark.parametrize("scheme", SCHEMES)
def test_layout(made, scheme):
    index = made["r", scheme]
    assert ids(heap_view(index)) == sorted([(x[0],) for x in made["r"]] + [(98,), (99,)])
    owned, stored = sum(b.n_owned for b in index.blocks), sum(b.n_rows for b in index.blocks)
    assert owned == len(made["r"]) and (stored == owned if scheme == "rtree" else stored >= owned)
    for b in index.blocks:
        assert b.mbr[0] <= b.mbr[2] and b.mbr[1] <= b.mbr[3]
        assert (b.cell is None) == (scheme == "rtree")
    assert replication(index) >= 1 and balance(index) >= 1


@pytest.mark.parametrize("scheme", SCHEMES)
@pytest.mark.parametrize("area", [(4.0, 4.0, 8.0, 8.0), (-5.0, -5.0, 30.0, 30.0), (8.0, 8.0, 8.0, 8.0), (20.0, 20.0, 21.0, 21.0)])
def test_range(made, scheme, area):
    want = sorted((x[0],) for x in made["r"] if overlap(x, (0, *area)))
    index = made["r", scheme]
    assert ids(rng.range_query(index, area)) == want
    assert ids(rng.range_query(index, area, copy_covered=False)) == want
    if scheme != "rtree":
        assert len(ids(rng.range_query(index, area, dedup=False))) >= len(want)


def test_range_batch_and_tree(spark, made):
    areas = [(0, (1.0, 1.0, 5.0, 5.0)), (1, (6.0, 0.0, 9.0, 16.0)), (2, (50.0, 50.0, 60.0, 60.0))]
    q = spark.createDataFrame(areas, "qid long, box struct<xmin:double,ymin:double,xmax:double,ymax:double>")
    want = sorted((i, x[0]) for i, a in areas for x in made["r"] if overlap(x, (0, *a)))
    for scheme in SCHEMES:
        assert ids(rng.range_batch(made["r", scheme], q), "qid", "id") == want
    assert ids(rng.range_batch_scan(frame(spark, made["r"]), q), "qid", "id") == want
    assert ids(blocks.range_by_tree(made["r", "rtree"], areas[0][1])) == sorted((x[0],) for x in made["r"] if overlap(x, (0, *areas[0][1])))


def test_range_plans_have_no_shuffle(made):
    for scheme in SCHEMES:
        plan = rng.range_query(made["r", scheme], (4.0, 4.0, 8.0, 8.0))._jdf.queryExecution().executedPlan().toString()
        assert "Exchange hashpartitioning" not in plan and "Python" not in plan
        assert "PartitionFilters: [isnotnull(pid" in plan or "PartitionFilters: [pid" in plan


@pytest.mark.parametrize("scheme", SCHEMES)
@pytest.mark.parametrize("at", [(3.0, 3.0), (8.0, 8.0), (-4.0, 20.0)])
def test_knn(spark, made, scheme, at):
    draw = random.Random(5)
    points = [(i, float(draw.randint(0, 12)), float(draw.randint(0, 12))) for i in range(40)]
    f = SpatialFrame.of(spark.createDataFrame(points, "id long, x double, y double"), "point")
    index = build_index(f, scheme, blocks=9)
    for k in (1, 7, 100):
        want = sorted(((p[1] - at[0]) ** 2 + (p[2] - at[1]) ** 2, p[0]) for p in points)[:k]
        for got in (knn.knn_scan(f, *at, k), knn.knn(index, *at, k), knn.knn(index, *at, k, mode="bound"), blocks.knn_by_tree(index, *at, k)):
            assert ids(got, "dist2", "id") == want
    q = spark.createDataFrame([(0, *at), (1, 5.0, 5.0)], "qid long, x double, y double")
    for mode in ("two_round", "bound"):
        got = ids(knn.knn_batch(index, q, 5, mode), "qid", "rank", "id")
        assert got == ids(knn.knn_batch_scan(f, q, 5), "qid", "rank", "id") and len(got) == 10


def test_knn_rounds(spark):
    """On a 2 x 2 grid: an answer that stands after the first round, and one that the neighbour block changes."""
    plan = part.Grid((0.0, 0.0, 8.0, 8.0), 2, 2)
    for at, points, want, second in [((2.0, 2.0), [(2, 3), (1, 2), (3, 1), (6, 6), (5, 1)], {0, 1, 2}, False), ((3.0, 2.0), [(3, 3), (2, 2), (1, 2), (4, 3), (6, 6)], {0, 1, 3}, True)]:
        rows = [(i, float(x), float(y)) for i, (x, y) in enumerate(points)]
        index = build_index(SpatialFrame.of(spark.createDataFrame(rows, "id long, x double, y double"), "point"), "grid", plan=plan)
        assert {r["id"] for r in knn.knn(index, *at, 3).collect()} == want
        assert knn.refined(index, *at, 3) is second


@pytest.mark.parametrize("left", SCHEMES)
@pytest.mark.parametrize("right", SCHEMES)
def test_join_direct_and_prepared(made, left, right):
    want = sorted((a[0], b[0]) for a in made["r"] for b in made["s"] if overlap(a, b))
    for preprocess in ("never", "always"):
        got = join.join_distributed(made["r", left], made["s", right], preprocess=preprocess)
        assert ids(got, "id_r", "id_s") == want, preprocess
    got = join.join_distributed(made["s", right], made["r", left], preprocess="always")
    assert ids(got, "id_s", "id_r") == want


def test_join_variants(spark, made):
    r, s = made["r"], made["s"]
    want = sorted((a[0], b[0]) for a in r for b in s if overlap(a, b))
    assert ids(join.join_brute(frame(spark, r), frame(spark, s)), "id_r", "id_s") == want
    assert ids(join.join_sjmr(frame(spark, r), frame(spark, s), 3, 4), "id_r", "id_s") == want
    assert ids(join.join_sjmr(made["r", "rplus"], made["s", "grid"]), "id_r", "id_s") == want
    for local in ("nested", "sweep", "tree"):
        assert ids(join.join_distributed(made["r", "rplus"], made["s", "grid"], preprocess="never", local=local), "id_r", "id_s") == want
    gap = lambda a, b: max(a[1] - b[3], b[1] - a[3], 0) ** 2 + max(a[2] - b[4], b[2] - a[4], 0) ** 2
    near = sorted((a[0], b[0]) for a in r for b in s if gap(a, b) <= 4)
    for scheme in ("rtree", "grid"):
        assert ids(join.join_distributed(made["r", scheme], made["s", scheme], theta="dist", grow=2.0), "id_r", "id_s") == near
    covers = sorted((a[0], b[0]) for a in r for b in s if a[1] <= b[1] and a[2] <= b[2] and a[3] >= b[3] and a[4] >= b[4])
    assert ids(join.join_distributed(made["r", "grid"], made["s", "rplus"], theta="contains"), "id_r", "id_s") == covers
    matched = {a for a, _ in want}
    assert ids(join.spatial_semi(made["r", "grid"], made["s", "grid"])) == sorted((x[0],) for x in r if x[0] in matched)
    assert ids(join.spatial_anti(made["r", "grid"], made["s", "grid"])) == sorted([(x[0],) for x in r if x[0] not in matched] + [(98,), (99,)])


def test_block_pairs_and_cost(spark):
    def square(n):
        rows = spark.range(n * n).selectExpr("id", f"(id % {n} + 0.5D) / {n} as x", f"(id div {n} + 0.5D) / {n} as y")
        return build_index(SpatialFrame.of(rows, "point"), "grid", plan=part.Grid((0.0, 0.0, 1.0, 1.0), n, n))

    three, four = square(3), square(4)
    assert len(prune_pairs(three, four)) == 36 and len(prune_pairs(four, four)) == 16
    assert join_cost(three, four) == (36, 25, True)
    assert join_cost(four, four) == (16, 32, False)


def test_extra(spark):
    draw = random.Random(8)
    points = [(i, float(draw.randint(0, 30)), float(draw.randint(0, 30))) for i in range(50)]
    index = build_index(SpatialFrame.of(spark.createDataFrame(points, "id long, x double, y double"), "point"), "rplus", blocks=9)
    d2 = lambda a, b: (a[1] - b[1]) ** 2 + (a[2] - b[2]) ** 2
    want = sorted((a[0], i + 1, b[0]) for a in points for i, b in enumerate(sorted((b for b in points if b[0] != a[0]), key=lambda b: (d2(a, b), b[0]))[:2]))
    assert ids(extra.knn_join(index, index, 2, exclude_self=True), "id_r", "rank", "id_s") == want
    at = (0, 15.0, 15.0)
    near = {a[0]: min(d2(a, b) for b in points if b[0] != a[0]) for a in points}
    assert ids(extra.rnn(index, 15.0, 15.0)) == sorted((a[0],) for a in points if d2(a, at) <= near[a[0]])
    sky = sorted((a[0],) for a in points if not any(b[1] >= a[1] and b[2] >= a[2] and (b[1], b[2]) != (a[1], a[2]) for b in points))
    assert ids(extra.skyline(index)) == sky
    best = min((d2(a, b), a[0], b[0]) for a in points for b in points if a[0] < b[0])
    assert tuple(extra.closest_pair(index).select("dist2", "a", "b").first()) == best
    assert extra.farthest_pair(index).first()["dist2"] == max(d2(a, b) for a in points for b in points)


def test_hull_and_sweep():
    draw = np.random.default_rng(1)
    a, b = (np.sort(draw.integers(0, 12, (40, 2, 2)), axis=1).reshape(-1, 4)[:, [0, 1, 2, 3]].astype(float) for _ in range(2))
    i, j = blocks.sweep(a, b)
    want = sorted((p, q) for p in range(40) for q in range(40) if meets(tuple(a[p]), tuple(b[q])))
    assert sorted(zip(i.tolist(), j.tolist())) == want
    i, j = blocks.PackedTree(a).join(blocks.PackedTree(b))
    assert sorted(zip(i.tolist(), j.tolist())) == want


def test_save_open_append(spark, made, tmp_path):
    index = build_index(frame(spark, made["r"]), "rplus", blocks=4, path=str(tmp_path / "own"))
    save_index(index, str(tmp_path / "own"))
    again = open_index(spark, str(tmp_path / "own"))
    area = (4.0, 4.0, 8.0, 8.0)
    assert again.blocks == index.blocks and ids(rng.range_query(again, area)) == ids(rng.range_query(index, area))
    grown = append(index, frame(spark, [(500, 5.0, 5.0, 40.0, 6.0)]))
    assert ids(rng.range_query(grown, area)) == sorted(ids(rng.range_query(index, area)) + [(500,)])


def test_empty(spark):
    for scheme in SCHEMES:
        index = build_index(frame(spark, []), scheme, blocks=4)
        assert ids(rng.range_query(index, (0.0, 0.0, 1.0, 1.0))) == [] and ids(heap_view(index)) == []
        assert knn.knn(index, 0.0, 0.0, 3).count() == 0


def test_quantile_tiles(spark, made):
    index = build_index(frame(spark, made["r"]), "rplus", blocks=9, quantiles=True)
    assert ids(rng.range_query(index, (4.0, 4.0, 8.0, 8.0))) == ids(rng.range_query(made["r", "rtree"], (4.0, 4.0, 8.0, 8.0)))


def test_sql_names(spark, made):
    register(spark)
    assert spark.sql("SELECT box_overlaps(rectangle(3, 3, 1, 1), rectangle(2, 2, 5, 5)) AS a, min_dist2(point(0, 0), rectangle(3, 4, 9, 9)) AS d").first() == (True, 25.0)
    register_index(spark, "things", made["r", "grid"])
    want = ids(rng.range_query(made["r", "grid"], (4.0, 4.0, 8.0, 8.0)))
    assert ids(spark.sql("SELECT id FROM things_range(4, 4, 8, 8)")) == want


def test_refine_predicates(spark):
    row = spark.range(1).select(
        g.segments_cross(g.segment(0, 0, 4, 4), g.segment(0, 4, 4, 0)).alias("cross"), g.segments_cross(g.segment(0, 0, 1, 1), g.segment(2, 2, 3, 3)).alias("apart"), g.segments_cross(g.segment(0, 0, 2, 2), g.segment(2, 2, 3, 0)).alias("touch"),
        g.point_in_polygon(g.point(1, 1), g.polygon(g.point(0, 0), g.point(4, 0), g.point(0, 4))).alias("inside"), g.point_in_polygon(g.point(2, 2), g.polygon(g.point(0, 0), g.point(4, 0), g.point(0, 4))).alias("edge"), g.point_in_polygon(g.point(3, 3), g.polygon(g.point(0, 0), g.point(4, 0), g.point(0, 4))).alias("outside"),
    ).first()
    assert tuple(row) == (True, False, True, True, True, False)


def test_user_operation(spark, made):
    index = made["r", "rtree"]
    sizes = blocks.spatial_map(index, lambda b: True, lambda box, tree, rows: rows.head(1)[["id"]].assign(id=len(rows)), "id long")
    assert sum(r["id"] for r in sizes.collect()) == len(made["r"])
    pairs = blocks.spatial_map_pairs(index, made["s", "rtree"], lambda boxes, trees, rows: rows[0].head(1)[["id"]].assign(id=len(trees[0].join(trees[1])[0])), "id long")
    assert sum(r["id"] for r in pairs.collect()) == sum(overlap(a, b) for a in made["r"] for b in made["s"])


def test_stream(spark, tmp_path):
    from planar.streaming import points as stream

    rows = [(1, "2024-01-01 00:10:00", 1.0, 1.0), (2, "2024-01-01 10:00:00", 9.0, 1.0), (3, "2024-01-02 01:00:00", 1.0, 9.0)]
    df = spark.createDataFrame(rows, "id long, ts string, x double, y double").withColumn("ts", F.to_timestamp_ntz("ts"))
    df.write.parquet(str(tmp_path / "in"))
    grid = part.Grid((0.0, 0.0, 10.0, 10.0), 2, 2)
    source = stream.timed_points(spark.readStream.schema(df.schema).parquet(str(tmp_path / "in")))
    query = stream.window_counts(source, grid, "1 day").writeStream.format("memory").queryName("counts").outputMode("complete").trigger(availableNow=True).start()
    query.awaitTermination()
    batch = stream.window_counts(stream.timed_points(df), grid, "1 day")
    assert ids(spark.table("counts"), "start", "cell", "n") == ids(batch, "start", "cell", "n") and batch.count() == 3
    hits = stream.standing_range(spark.readStream.schema(df.schema).parquet(str(tmp_path / "in")), (0.0, 0.0, 5.0, 5.0))
    query = hits.writeStream.format("memory").queryName("hits").trigger(availableNow=True).start()
    query.awaitTermination()
    assert ids(spark.table("hits")) == [(1,)]
    index = build_index(SpatialFrame.of(df.limit(0).union(df), "point"), "grid", plan=grid, path=str(tmp_path / "grown"))
    query, holder = stream.append_stream(spark.readStream.schema(df.schema).parquet(str(tmp_path / "in")), index, "point", str(tmp_path / "marks"))
    query.awaitTermination()
    assert heap_view(holder["index"]).count() == 6


def test_text_sources(spark, tmp_path):
    from planar.sources.text import read_csv_points, read_wkt, write_wkt

    (tmp_path / "p.csv").write_text("1,2.5,3\n2,x,4\n")
    assert [r["mbr"] is None for r in read_csv_points(spark, str(tmp_path / "p.csv")).df.orderBy("id").collect()] == [False, True]
    write_wkt(frame(spark, [(1, 0.0, 1.0, 2.0, 3.0)]), str(tmp_path / "w"))
    assert tuple(read_wkt(spark, str(tmp_path / "w"), "box").df.first()["mbr"]) == (0.0, 1.0, 2.0, 3.0)
