"""The experiments: python -m planar.experiments SF_DIR [NAME...]. Each prints rows of measures, one JSON object a line.

Inputs are stored as plain files first, so scans and layouts read files alike. Seconds at this size say little by
themselves: a block is a few thousand records, so opening files costs more than reading them. Blocks and rows touched,
pairs of blocks and the share of copies are what carries over.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time
from collections.abc import Iterator

from pyspark.sql import SparkSession

from planar.frame import SpatialFrame
from planar.metrics import balance, preprocessing_share, replication, speed_up, throughput, timed
from planar.operators import join, knn
from planar.operators import range as rng
from planar.plans import partitioners as part
from planar.plans.index import SCHEMES, SpatialIndex, build_index
from planar.plans.prune import join_cost, meets, prune, prune_pairs
from planar.sources import fixtures as fx

BATCH = 20
#: Numbers of cores that stand for numbers of machines.
CORES = (1, 2, 4)


def rate(jobs: list) -> float:
    """Jobs per minute of a batch whose code is compiled."""
    timed(jobs[0])
    return throughput(jobs)


def _areas(frame: SpatialFrame, fraction: float, space) -> list[tuple]:
    w, h = (space[2] - space[0]) * fraction**0.5 / 2, (space[3] - space[1]) * fraction**0.5 / 2
    return [(r["x"] - w, r["y"] - h, r["x"] + w, r["y"] + h) for r in fx.centres(frame, BATCH).collect()]


def _range_rows(frame: SpatialFrame, indexes: dict[str, SpatialIndex], fraction: float, scan: bool = True, **tags) -> Iterator[dict]:
    space = next(iter(indexes.values())).meta["space"]
    areas = _areas(frame, fraction, space)
    base = None
    if scan:
        base = rate([lambda a=a: rng.range_scan(frame, a) for a in areas])
        yield {**tags, "area": fraction, "method": "scan", "jobs_per_min": base}
    for name, index in indexes.items():
        blocks = [prune(index, lambda b, a=a: meets(b.mbr, a)) for a in areas]
        per_min = rate([lambda a=a, i=index: rng.range_query(i, a) for a in areas])
        yield {
            **tags,
            "area": fraction,
            "method": name,
            "jobs_per_min": per_min,
            "speed_up": speed_up(per_min, base) if base else None,
            "blocks": len(index.blocks),
            "blocks_touched": sum(map(len, blocks)) / BATCH,
            "rows_touched": sum(b.n_rows for x in blocks for b in x) / BATCH,
            "replication": replication(index),
            "balance": balance(index),
        }


def _knn_rows(frame: SpatialFrame, indexes: dict[str, SpatialIndex], k: int, points=None, scan: bool = True, **tags) -> Iterator[dict]:
    points = points or [(r["x"], r["y"]) for r in fx.centres(frame, BATCH).collect()]
    base = None
    if scan:
        base = rate([lambda p=p: knn.knn_scan(frame, *p, k) for p in points])
        yield {**tags, "k": k, "method": "scan", "jobs_per_min": base}
    for name, index in indexes.items():
        per_min = rate([lambda p=p, i=index: knn.knn(i, *p, k) for p in points])
        rows = sum(knn.rows_read(index, *p, k) for p in points) / len(points)
        yield {
            **tags,
            "k": k,
            "method": name,
            "jobs_per_min": per_min,
            "speed_up": speed_up(per_min, base) if base else None,
            "third_step": sum(knn.refined(index, *p, k) for p in points) / len(points),
            "rows_touched": rows,
            "of_rows": sum(b.n_owned for b in index.blocks),
        }


def _build(frame: SpatialFrame, blocks: int, schemes=SCHEMES) -> dict[str, SpatialIndex]:
    return {s: build_index(frame, s, blocks=blocks, local="none" if s == "grid" else "sorted") for s in schemes}


def _join_rows(
    r: SpatialFrame,
    s: SpatialFrame,
    blocks: tuple[int, int],
    schemes=SCHEMES,
    plans=("never", "always", "auto"),
    **tags,
) -> Iterator[dict]:
    timed(lambda: join.join_sjmr(r, s))  # code is compiled
    heap = timed(lambda: join.join_sjmr(r, s))
    yield {**tags, "method": "sjmr_heap", "seconds": heap}
    for scheme in schemes:
        a, b = build_index(r, scheme, blocks=blocks[0]), build_index(s, scheme, blocks=blocks[1])
        m_j, m_p, rule = join_cost(a, b)
        yield {**tags, "method": f"sjmr_{scheme}", "seconds": timed(lambda: join.join_sjmr(a, b))}
        for plan in plans:
            rewrites = plan == "always" or plan == "auto" and rule
            share = timed(lambda: join.repartition_to(*((a, b) if len(a.blocks) <= len(b.blocks) else (b, a)))) if rewrites else 0.0
            whole = timed(lambda: join.join_distributed(a, b, preprocess=plan))
            yield {
                **tags,
                "method": f"dj_{scheme}_{plan}",
                "seconds": whole,
                "speed_up": speed_up(heap, whole),
                "rewriting_share": preprocessing_share(whole, share),
                "m_j": m_j,
                "m_p": m_p,
                "rule": rule,
            }


def experiment(name: str, spark: SparkSession, d: str, blocks: int = 256, k: int = 1000) -> Iterator[dict]:
    stored = lambda fixture, **o: fx.stored(spark, d, fixture, **o)
    rects, points = stored("rects_synth"), stored("pts_synth")
    if name == "W10a":
        for part in (1, 2, 4, 8):
            some = rects.where(f"l_orderkey % 8 < {part}")
            yield from _range_rows(some, _build(some, blocks * part // 8), 1e-4, eighths=part)
    elif name == "W10b":
        indexes = _build(rects, blocks)
        for fraction in (1e-6, 1e-5, 1e-4, 1e-3, 1e-2):
            yield from _range_rows(rects, indexes, fraction)
    elif name in ("W10c", "W11c"):
        frame = rects if name == "W10c" else stored("segs_events")
        for times in (1, 2, 4, 8):
            indexes = _build(frame, blocks // times, ("grid",) if name == "W10c" else SCHEMES)
            for fraction in (1e-4, 1e-2):
                yield from _range_rows(frame, indexes, fraction, block_size=times)
    elif name == "W10d":
        for edge in (1, 10, 100, 1000, 10_000):
            frame = stored("rects_synth", d=edge)
            indexes = _build(frame, blocks, ("grid", "rplus"))
            areas = _areas(frame, 1e-4, indexes["grid"].meta["space"])
            for scheme, index in indexes.items():
                for dedup in (True, False):
                    yield {
                        "edge": edge,
                        "method": scheme,
                        "owner_rule": dedup,
                        "jobs_per_min": rate([lambda a=a, i=index, x=dedup: rng.range_query(i, a, dedup=x) for a in areas]),
                        "rows": sum(rng.range_query(index, a, dedup=dedup).count() for a in areas),
                        "replication": replication(index),
                    }
    elif name == "W11a":
        frame = stored("segs_events")
        indexes = _build(frame, blocks)
        for fraction in (1e-6, 1e-5, 1e-4, 1e-3, 1e-2):
            yield from _range_rows(frame, indexes, fraction)
    elif name == "W11d":
        for share in (26, 43, 100):
            some = points.where(f"l_orderkey % 100 < {share}")
            index = build_index(some, "rtree", blocks=max(1, blocks * share // 100))
            for fraction in (1e-6, 1e-5, 1e-4, 1e-3, 1e-2):
                yield {
                    "share": share,
                    "area": fraction,
                    "method": "rtree",
                    "seconds": sum(
                        timed(lambda a=a: rng.range_query(index, a)) for a in _areas(some, fraction, index.meta["space"])
                    ) / BATCH,
                }
    elif name in ("W11b", "W15c"):  # the same work on other numbers of cores, each in a session of its own
        for cores in CORES:
            asked = {**os.environ, "CORES": str(cores)}
            run = subprocess.run(
                [sys.executable, "-m", "planar.experiments", d, f"{name}-one"],
                env=asked,
                capture_output=True,
                text=True,
                check=True,
            )
            for line in run.stdout.splitlines():
                if line.startswith("{"):
                    yield {**json.loads(line), "cores": cores}
    elif name == "W11b-one":
        frame = stored("segs_events")
        yield from _range_rows(frame, _build(frame, blocks), 1e-2)
    elif name == "W15c-one":
        for scheme in SCHEMES:
            yield {"method": scheme, "seconds": timed_build(rects, scheme, blocks)}
    elif name == "W12a":
        for part in (1, 2, 4, 8):
            some = points.where(f"l_orderkey % 8 < {part}")
            yield from _knn_rows(some, _build(some, blocks * part // 8, ("grid", "rtree")), k, eighths=part)
    elif name in ("W12b", "W13a"):
        frame = points if name == "W12b" else stored("pts_events")
        indexes = _build(frame, blocks, ("grid", "rtree"))
        for n in (1, 10, 100, 1000):
            yield from _knn_rows(frame, indexes, n)
    elif name in ("W12c", "W13b"):
        frame = points if name == "W12c" else stored("pts_events")
        for times in (1, 2, 4) if name == "W12c" else (1, 2, 4, 8):
            yield from _knn_rows(frame, _build(frame, blocks // times, ("grid", "rtree")), k, block_size=times)
    elif name == "W12d":
        indexes = _build(points, blocks, ("grid", "rtree"))
        for c in (0.0, 0.25, 0.5, 0.75, 1.0):
            for scheme, index in indexes.items():
                boxes = [b.mbr for b in index.blocks[:: max(1, len(index.blocks) // BATCH)]][:BATCH]
                at = [((b[0] + b[2]) / 2 + c * (b[2] - b[0]) / 2, (b[1] + b[3]) / 2 + c * (b[3] - b[1]) / 2) for b in boxes]
                yield from _knn_rows(points, {scheme: index}, k, at, scan=False, closeness=c)
    elif name == "W14a":
        segs = stored("segs_events")
        yield from _join_rows(segs.where("event_type <> 'purchase'"), segs.where("event_type = 'purchase'"), (48, 16), plans=("auto",))
    elif name == "W14b":
        wide = stored("rects_synth", d=1000)
        for part in (1, 2, 4, 8):
            r, s = (wide.where(f"l_linestatus = '{x}' AND l_orderkey % 8 < {part}") for x in "OF")
            yield from _join_rows(r, s, (16 * part, 16 * part), ("rtree",), ("auto",), eighths=part)
    elif name in ("W14c", "W14d"):
        wide = stored("rects_synth", d=1000)
        for m in (2, 4, 8):
            r, s = wide.where(f"l_orderkey % {m + 1} = 0"), wide.where(f"l_orderkey % {m + 1} <> 0")
            yield from _join_rows(
                r,
                s,
                (16, 16 * m),
                ("rtree", "grid"),
                ("auto",) if name == "W14c" else ("never", "always", "auto"),
                ratio=m,
            )
    elif name in ("W15a", "W15b", "W15d"):
        frames = [
            (part, rects.where(f"l_orderkey % 8 < {part}")) for part in (1, 2, 4, 8)
        ] if name == "W15a" else [(8, stored("polys_part") if name == "W15b" else points)]
        for part, frame in frames:
            for scheme in SCHEMES if name != "W15d" else ("rtree",):
                began = time.time()
                index = build_index(frame, scheme, blocks=max(1, blocks * part // 8), local="none" if scheme == "grid" else "sorted")
                yield {
                    "eighths": part,
                    "method": scheme,
                    "seconds": time.time() - began,
                    **{f"seconds_{k}": v for k, v in index.meta["took"].items()},
                    "replication": replication(index),
                    "balance": balance(index),
                }
    elif name == "Wpairs":
        for a, b in ((3, 4), (4, 4), (2, 4), (2, 8), (8, 8)):
            one, other = (_centres(spark, n) for n in (a, b))
            yield {"pair": f"{a}x{b}", "m_j": len(prune_pairs(one, other)), "m_p": a * a + b * b}
    else:
        raise ValueError(f"unknown experiment {name}")


def _centres(spark: SparkSession, n: int) -> SpatialIndex:
    """A grid of n x n cells with a point in the middle of each."""
    rows = spark.range(n * n).selectExpr("id", f"(id % {n} + 0.5D) / {n} as x", f"(id div {n} + 0.5D) / {n} as y")
    return build_index(SpatialFrame.of(rows, "point"), "grid", plan=part.Grid((0.0, 0.0, 1.0, 1.0), n, n))


def timed_build(frame: SpatialFrame, scheme: str, blocks: int) -> float:
    began = time.time()
    build_index(frame, scheme, blocks=blocks, local="none" if scheme == "grid" else "sorted")
    return time.time() - began


NAMES = [
    "W10a",
    "W10b",
    "W10c",
    "W10d",
    "W11a",
    "W11b",
    "W11c",
    "W11d",
    "W12a",
    "W12b",
    "W12c",
    "W12d",
    "W13a",
    "W13b",
    "W14a",
    "W14b",
    "W14c",
    "W14d",
    "W15a",
    "W15b",
    "W15c",
    "W15d",
    "Wpairs",
]


def main(args: list[str]) -> None:
    spark = (
        SparkSession.builder.master(f"local[{os.environ.get('CORES', '8')}]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.scheduler.mode", "FAIR").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    names = args[1:] or NAMES
    for name in names:
        began = time.time()
        for row in experiment(name, spark, args[0], blocks=int(os.environ.get("BLOCKS", "256")), k=int(os.environ.get("NEAREST", "1000"))):
            row = {k: (float(f"{v:.4g}") if isinstance(v, float) else v) for k, v in row.items() if v is not None}
            print(json.dumps({"experiment": name.removesuffix("-one")} | row), flush=True)
        print(json.dumps({"experiment": name, "took": round(time.time() - began, 1)}), file=sys.stderr, flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
