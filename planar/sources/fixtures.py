"""Geometric inputs made of the columns of the given tables, by arithmetic that any engine evaluates alike."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from planar.frame import SpatialFrame
from planar.storage import workspace

_CENTS = "cast(round({0} * 100) as bigint)"
_SECONDS = "timestampdiff(MICROSECOND, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts) div 1000000"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pts_orders(spark, sf_dir) -> SpatialFrame:
    days = "timestampdiff(DAY, TIMESTAMP_NTZ'1995-01-01 00:00:00', o_orderdate)"
    return SpatialFrame.of(
        table(spark, sf_dir, "orders").selectExpr(
            "o_orderkey as id",
            f"cast({days} as double) as x",
            f"cast({_CENTS.format('o_totalprice')} as double) as y",
        ),
        "point",
    )


def pts_events(spark, sf_dir) -> SpatialFrame:
    return SpatialFrame.of(
        table(spark, sf_dir, "events").selectExpr(
            "event_id as id",
            f"cast({_SECONDS} as double) as x",
            f"cast({_CENTS.format('value')} as double) as y",
        ),
        "point",
    )


def pts_embed(spark, sf_dir) -> SpatialFrame:
    return SpatialFrame.of(
        table(spark, sf_dir, "embeddings").selectExpr(
            "vec_id as id",
            "cast(embedding[0] as double) as x",
            "cast(embedding[1] as double) as y",
        ),
        "point",
    )


def rects_synth(spark, sf_dir, d: int = 100) -> SpatialFrame:
    rows = table(spark, sf_dir, "lineitem").selectExpr(
        "cast(((((l_orderkey*20000L+l_partkey)*1000+l_suppkey)*8+l_linenumber)*64+l_quantity) as bigint) as id",
        f"cast({_CENTS.format('l_extendedprice')} % 1000000 as double) as xmin",
        "cast((l_orderkey*7919L+l_partkey*104729L+l_suppkey*1299709L+l_linenumber*15485863L) % 1000000 as double) as ymin",
        f"cast(l_quantity*{d}/50 as double) as w",
        f"cast(round(l_discount*100)*{d}/10 as double) as h",
        "l_orderkey",
        "l_linestatus",
    )
    return SpatialFrame.of(
        rows.selectExpr("id", "xmin", "ymin", "xmin + w as xmax", "ymin + h as ymax", "l_orderkey", "l_linestatus"),
        "box",
    )


def pts_synth(spark, sf_dir) -> SpatialFrame:
    return SpatialFrame.of(rects_synth(spark, sf_dir).df.selectExpr("id", "xmin as x", "ymin as y", "l_orderkey"), "point")


def segs_events(spark, sf_dir) -> SpatialFrame:
    by_user = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = table(spark, sf_dir, "events").selectExpr(
        "event_id",
        "user_id",
        "event_type",
        "ts",
        f"cast({_SECONDS} as double) as x1",
        f"cast({_CENTS.format('value')} as double) as y1",
    )
    rows = rows.withColumn("x2", F.lead("x1").over(by_user)).withColumn("y2", F.lead("y1").over(by_user)).where("x2 is not null")
    return SpatialFrame.of(rows.selectExpr("event_id as id", "user_id", "event_type", "x1", "y1", "x2", "y2"), "segment")


def polys_part(spark, sf_dir) -> SpatialFrame:
    rows = table(spark, sf_dir, "part").selectExpr(
        "p_partkey as id",
        "cast((round(p_retailprice*10)-9000)*10 as double) as cx",
        "cast((p_partkey*7919L) % 10000 as double) as cy",
        "cast(2*p_size as double) as r",
    )
    corner = lambda dx, dy: F.struct((F.col("cx") + dx * F.col("r")).alias("x"), (F.col("cy") + dy * F.col("r")).alias("y"))
    return SpatialFrame.of(rows.withColumn("ring", F.array(corner(-1, 0), corner(0, 1), corner(1, 0), corner(0, -1))), "polygon")


def pts_customer(spark, sf_dir) -> SpatialFrame:
    return SpatialFrame.of(
        table(spark, sf_dir, "customer").selectExpr(
            "c_custkey as id",
            f"cast(({_CENTS.format('c_acctbal')}+100000) % 10000 as double) as x",
            "cast((c_custkey*104729L) % 10000 as double) as y",
        ),
        "point",
    )


_STORED: dict[tuple, str] = {}


def stored(spark: SparkSession, sf_dir: str, name: str, where: str | None = None, **options) -> SpatialFrame:
    """A fixture as a plain file: records and boxes in Parquet, in as many parts as there are cores, written once for a
    session. So a full scan reads a file, as it would without a layout, and does not make the records anew."""
    key = (spark.sparkContext.applicationId, sf_dir, name, tuple(options.items()))
    made = FIXTURES[name](spark, sf_dir, **options)
    if key not in _STORED:
        path = f"{workspace(spark)}/{name}"
        made.df.repartition(spark.sparkContext.defaultParallelism, "id").write.parquet(path)
        _STORED[key] = path
    frame = replace(made, df=spark.read.schema(made.df.schema).parquet(_STORED[key]))
    return frame.where(where) if where else frame


FIXTURES = {f.__name__: f for f in (pts_orders, pts_events, pts_embed, rects_synth, pts_synth, segs_events, polys_part, pts_customer)}


def centres(frame: SpatialFrame, n: int = 20) -> DataFrame:
    """qid, x, y: the centres of the first n records in a fixed order that mixes ids. n rows, by a top-n."""
    order = F.expr("((id % 1000003) * 7919) % 1000003")
    first = frame.df.select(
        "id",
        order.alias("o"),
        ((F.col("mbr.xmin") + F.col("mbr.xmax")) / 2).alias("x"),
        ((F.col("mbr.ymin") + F.col("mbr.ymax")) / 2).alias("y"),
    ).orderBy("o", "id").limit(n)
    return first.select((F.row_number().over(Window.orderBy("o", "id")) - 1).cast("long").alias("qid"), "x", "y")


def areas(frame: SpatialFrame, fraction: float, n: int = 20, side: float = 1_000_000) -> DataFrame:
    """qid, box: squares of a fraction of the space around the centres."""
    half = side * fraction**0.5 / 2
    box = F.struct(
        (F.col("x") - half).alias("xmin"),
        (F.col("y") - half).alias("ymin"),
        (F.col("x") + half).alias("xmax"),
        (F.col("y") + half).alias("ymax"),
    )
    return centres(frame, n).select("qid", box.alias("box"))
