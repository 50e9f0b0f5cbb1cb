"""Tilings of the plane and the blocks that a record goes to.

Tiles are half-open and the outer ones reach to infinity, so every point has one tile. A replicating scheme puts a
record into every tile that its closed box meets; the other one puts it into the tile of its centre.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field
from math import ceil, sqrt

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from planar.functions.geometry import INF
from planar.storage import small

Box = tuple[float, float, float, float]
#: Sample rows on the driver at most, and the share of records that is looked for.
SAMPLE_CAP, SAMPLE_SHARE = 1_000_000, 0.01


def blocks_for(size: int, target: int) -> int:
    """Number of blocks of about `target` (rows or bytes) for `size`."""
    return max(1, ceil(size / max(1, target)))


def space_of(df: DataFrame) -> tuple[Box, int]:
    """Bounds of all boxes and the number of records with a box: one pass over four columns."""
    row = df.agg(F.min("mbr.xmin"), F.min("mbr.ymin"), F.max("mbr.xmax"), F.max("mbr.ymax"), F.count("mbr")).first()
    if not row[4]:
        return (0.0, 0.0, 1.0, 1.0), 0
    return (row[0], row[1], row[2], row[3]), row[4]


def draw_sample(
    df: DataFrame,
    count: int,
    seed: int = 0,
    share: float = SAMPLE_SHARE,
    cap: int = SAMPLE_CAP,
    least: int = 10_000,
) -> np.ndarray:
    """Centres of a random share of the records, at most about `cap`; chosen by a hash of the box and the ids."""
    part = min(1.0, max(share, least / max(1, count)), cap / max(1, count))
    centre = [((F.col("mbr.xmin") + F.col("mbr.xmax")) / 2).alias("x"), ((F.col("mbr.ymin") + F.col("mbr.ymax")) / 2).alias("y")]
    keyed = df.where("mbr is not null").select(
        *centre,
        F.xxhash64(F.lit(seed), "mbr", *([F.col("id")] if "id" in df.columns else [])).alias("h"),
    )
    rows = keyed.where(F.pmod("h", F.lit(1_000_000)) < int(part * 1_000_000)).select("x", "y").toPandas()
    return rows.sort_values(["x", "y"]).to_numpy(float)


def _clamped(index: Column, n: int) -> Column:
    return F.least(F.greatest(index, F.lit(0.0)), F.lit(float(n - 1))).cast("int")


@dataclass(frozen=True)
class Grid:
    """A uniform grid over a space: nx columns, ny rows; block = row * nx + column."""

    space: Box
    nx: int
    ny: int
    name: str = "grid"
    replicated: bool = True

    def column(self, x: Column) -> Column:
        w = (self.space[2] - self.space[0]) / self.nx
        return _clamped(F.floor((x - self.space[0]) / w) if w > 0 else F.lit(0.0), self.nx)

    def row(self, y: Column) -> Column:
        h = (self.space[3] - self.space[1]) / self.ny
        return _clamped(F.floor((y - self.space[1]) / h) if h > 0 else F.lit(0.0), self.ny)

    def assign(self, df: DataFrame) -> DataFrame:
        box = F.col("mbr")
        rows = df.withColumn("_c", F.explode(F.sequence(self.column(box["xmin"]), self.column(box["xmax"]))))
        rows = rows.withColumn("_r", F.explode(F.sequence(self.row(box["ymin"]), self.row(box["ymax"]))))
        return rows.withColumn("pid", F.col("_r") * self.nx + F.col("_c")).drop("_c", "_r")

    def cells(self) -> list[tuple[int, Box | None]]:
        # borders as the assignment computes them: least value whose quotient reaches the index
        xs = _borders(self.space[0], self.space[2], self.nx)
        ys = _borders(self.space[1], self.space[3], self.ny)
        return [(r * self.nx + c, (xs[c], ys[r], xs[c + 1], ys[r + 1])) for r in range(self.ny) for c in range(self.nx)]


def _borders(low: float, high: float, n: int) -> list[float]:
    step = (high - low) / n
    if step <= 0:  # one value: the first cell has it all
        return [-INF, *[INF] * n]
    out = [-INF]
    for i in range(1, n):
        b = low + i * step
        while np.floor((b - low) / step) < i:
            b = np.nextafter(b, INF)
        while np.floor((np.nextafter(b, -INF) - low) / step) >= i:
            b = np.nextafter(b, -INF)
        out.append(float(b))
    return [*out, INF]


@dataclass
class Slabs:
    """Sort-tile-recursive tiles: slabs by x of equal count, each cut into runs by y of equal count.

    Replicating, the tiles are disjoint cells; otherwise a record goes to the tile of its centre and a block's box is
    what it holds.
    """

    xs: list[float]
    ys: list[list[float]]
    replicated: bool
    name: str = field(default="")

    def __post_init__(self):
        self.name = self.name or ("rplus" if self.replicated else "rtree")
        self.first = list(np.cumsum([0, *[len(y) + 1 for y in self.ys]]))

    def _slab(self, x: Column) -> Column:
        return _rank(_literal(self.xs, "array<double>"), len(self.xs), x)

    def _run(self, slab: Column, y: Column) -> Column:
        return _rank(F.get(_literal(self.ys, "array<array<double>>"), slab), max(map(len, self.ys)), y)

    def assign(self, df: DataFrame) -> DataFrame:
        box = F.col("mbr")
        first = _literal([int(v) for v in self.first], "array<int>")
        if not self.replicated:
            rows = df.withColumn("_s", self._slab((box["xmin"] + box["xmax"]) / 2))
            return rows.withColumn("pid", F.get(first, F.col("_s")) + self._run(F.col("_s"), (box["ymin"] + box["ymax"]) / 2)).drop("_s")
        rows = df.withColumn("_s", F.explode(F.sequence(self._slab(box["xmin"]), self._slab(box["xmax"]))))
        rows = rows.withColumn("_r", F.explode(F.sequence(self._run(F.col("_s"), box["ymin"]), self._run(F.col("_s"), box["ymax"]))))
        return rows.withColumn("pid", F.get(first, F.col("_s")) + F.col("_r")).drop("_s", "_r")

    def cells(self) -> list[tuple[int, Box | None]]:
        xs = [-INF, *self.xs, INF]
        out: list[tuple[int, Box | None]] = []
        for s, cuts in enumerate(self.ys):
            ys = [-INF, *cuts, INF]
            out += [
                (int(self.first[s]) + r, (xs[s], ys[r], xs[s + 1], ys[r + 1]) if self.replicated else None) for r in range(len(cuts) + 1)
            ]
        return out


@dataclass
class Split:
    """A tiling whose overfull tiles are cut further, each into n x n equal parts. `parts`: pid of a tile, pid of its
    first part, n, and the finite box that is cut; the outer parts reach as far as the tile."""

    base: Grid | Slabs
    parts: list[tuple[int, int, int, Box]]

    @property
    def name(self) -> str:
        return self.base.name

    @property
    def replicated(self) -> bool:
        return self.base.replicated

    def assign(self, df: DataFrame) -> DataFrame:
        rows = [(pid, first, n, box[0], box[1], (box[2] - box[0]) / n, (box[3] - box[1]) / n) for pid, first, n, box in self.parts]
        table = df.sparkSession.createDataFrame(rows, "pid int, _f int, _n int, _x double, _y double, _w double, _h double")
        met = self.base.assign(df).withColumn("pid", F.col("pid").cast("int")).join(small(table, len(rows)), "pid", "left")
        box = F.col("mbr")

        def at(value: Column, low: str, step: str) -> Column:
            slot = F.when(F.col(step) > 0, F.floor((value - F.col(low)) / F.col(step)).cast("double")).otherwise(0.0)
            return F.coalesce(F.least(F.greatest(slot, F.lit(0.0)), F.col("_n") - F.lit(1.0)).cast("int"), F.lit(0))

        if self.replicated:
            met = met.withColumn("_c", F.explode(F.sequence(at(box["xmin"], "_x", "_w"), at(box["xmax"], "_x", "_w"))))
            met = met.withColumn("_r", F.explode(F.sequence(at(box["ymin"], "_y", "_h"), at(box["ymax"], "_y", "_h"))))
        else:
            met = met.withColumn("_c", at((box["xmin"] + box["xmax"]) / 2, "_x", "_w")).withColumn("_r", at((box["ymin"] + box["ymax"]) / 2, "_y", "_h"))
        part = F.col("_f") + F.col("_r") * F.col("_n") + F.col("_c")
        return met.withColumn("pid", F.coalesce(part, F.col("pid"))).drop("_f", "_n", "_x", "_y", "_w", "_h", "_c", "_r")

    def cells(self) -> list[tuple[int, Box | None]]:
        whole = dict(self.base.cells())
        for pid, first, n, box in self.parts:
            outer = whole.pop(pid)
            xs, ys = _borders(box[0], box[2], n), _borders(box[1], box[3], n)
            for r in range(n):
                for c in range(n):
                    cut = (
                        max(xs[c], outer[0]),
                        max(ys[r], outer[1]),
                        min(xs[c + 1], outer[2]),
                        min(ys[r + 1], outer[3]),
                    ) if outer else None
                    whole[first + r * n + c] = cut
        return sorted(whole.items())


def split_full(plan: Grid | Slabs, counts: dict[int, int], target: int, space: Box) -> Grid | Slabs | Split:
    """`plan` with the tiles of more than `target` records cut into parts of about that many. A tile whose tiles are not
    disjoint is cut within the space; equal places cannot be told apart and stay together."""
    following, parts, cells = max(pid for pid, _ in plan.cells()) + 1, [], dict(plan.cells())
    bounds = {}
    if isinstance(plan, Slabs) and not plan.replicated:
        bounds = dict(Slabs(plan.xs, plan.ys, True).cells())
    for pid, count in sorted(counts.items()):
        n = ceil(sqrt(count / target))
        if n > 1:
            cell = cells[pid] or bounds[pid]
            box = (max(cell[0], space[0]), max(cell[1], space[1]), min(cell[2], space[2]), min(cell[3], space[3]))
            parts.append((pid, following, n, box))
            following += n * n
    return Split(plan, parts) if parts else plan


def to_text(plan: Grid | Slabs | Split) -> str:
    """A tiling as JSON, for the description beside the data."""
    return json.dumps(_described(plan))


def _described(plan) -> dict:
    if isinstance(plan, Split):
        return {"kind": "split", "base": _described(plan.base), "parts": plan.parts}
    if isinstance(plan, Grid):
        return {"kind": "grid", "space": plan.space, "nx": plan.nx, "ny": plan.ny}
    return {"kind": "slabs", "xs": plan.xs, "ys": plan.ys, "replicated": plan.replicated}


def from_text(text: str | dict) -> Grid | Slabs | Split:
    about = json.loads(text) if isinstance(text, str) else text
    if about["kind"] == "split":
        return Split(from_text(about["base"]), [(p, f, n, tuple(box)) for p, f, n, box in about["parts"]])
    if about["kind"] == "grid":
        return Grid(tuple(about["space"]), about["nx"], about["ny"])
    return Slabs(about["xs"], about["ys"], about["replicated"])


def _literal(values: list, kind: str) -> Column:
    """A constant array: parsed once by the optimizer, however many entries it has."""
    return F.from_json(F.lit(json.dumps(values)), kind)


def _rank(borders: Column, most: int, value: Column) -> Column:
    """Number of borders at or below a value, by halving; `most` is their greatest number."""
    steps = _literal([1 << i for i in range(most.bit_length() - 1, -1, -1)], "array<int>")
    further = lambda at, step: F.when(F.coalesce(F.get(borders, at + step - 1) <= value, F.lit(False)), at + step).otherwise(at)
    return F.aggregate(steps, F.lit(0), further) if most else F.lit(0)


def grid_cells(space: Box, blocks: int) -> Grid:
    n = max(1, ceil(sqrt(blocks)))
    return Grid(space, n, n)


def str_cells(sample: np.ndarray, blocks: int, replicated: bool = False) -> Slabs:
    """Tiles from a sample: about `blocks` of them."""
    n = max(1, ceil(sqrt(blocks)))
    xs = _cuts(np.sort(sample[:, 0]), n)
    slab = np.searchsorted(xs, sample[:, 0], side="right")
    return Slabs(xs, [_cuts(np.sort(sample[slab == s, 1]), n) for s in range(len(xs) + 1)], replicated)


def _cuts(ordered: np.ndarray, n: int) -> list[float]:
    if not len(ordered):
        return []
    return sorted({float(ordered[min(len(ordered) - 1, len(ordered) * i // n)]) for i in range(1, n)} - {float(ordered[0])})


def str_cells_quantile(df: DataFrame, blocks: int, replicated: bool = False, accuracy: int = 10_000) -> Slabs:
    """The same tiles without a sample on the driver: approximate quantiles of x, then of y in every slab."""
    n = max(1, ceil(sqrt(blocks)))
    shares = [i / n for i in range(1, n)]
    centred = df.where("mbr is not null").select(
        ((F.col("mbr.xmin") + F.col("mbr.xmax")) / 2).alias("x"),
        ((F.col("mbr.ymin") + F.col("mbr.ymax")) / 2).alias("y"),
    )
    if not shares:
        return Slabs([], [[]], replicated)
    xs = sorted(set(centred.agg(F.percentile_approx("x", shares, accuracy)).first()[0] or []))
    plan = Slabs(xs, [[] for _ in range(len(xs) + 1)], replicated)
    rows = centred.withColumn("s", plan._slab(F.col("x"))).groupBy("s").agg(F.percentile_approx("y", shares, accuracy).alias("q")).collect()
    ys = {r["s"]: sorted(set(r["q"])) for r in rows}
    return Slabs(xs, [ys.get(s, []) for s in range(len(xs) + 1)], replicated)
