"""Pieces shared by the corpus operators: durable intermediate tables and joins that survive one hot key."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from planar.storage import shared_folder

#: ASCII white space of the contracts: space and 0x09 to 0x0D.
SPACES = r"[\x20\x09-\x0D]+"


def load(spark, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def durable(df: DataFrame) -> DataFrame:
    """Cut the lineage in the folder that the session names in spark.checkpoint.dir (see planar.storage)."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint()


def present(column) -> F.Column:
    """A text or an empty one."""
    return F.coalesce(column, F.lit(""))


def never_null(column) -> F.Column:
    """A key that keeps null apart from every value."""
    return F.when(column.isNull(), F.lit("-")).otherwise(F.concat(F.lit("+"), column.cast("string")))


def running(df: DataFrame, order: list[Column], sums: dict[str, Column]) -> tuple[DataFrame, dict[str, int]]:
    """`df` with running sums of whole numbers in a global order, the row itself included, and their totals.

    Rows are dealt to tasks by ranges of the order; the driver adds up one total per task, and each task sums its own.
    """
    dealt = durable(df.select("*", *[c.alias(n) for n, c in sums.items()]).repartitionByRange(*order).withColumn("_part", F.spark_partition_id()))
    parts = {r["_part"]: [int(r[n]) for n in sums] for r in dealt.groupBy("_part").agg(*[F.sum(n).alias(n) for n in sums]).collect()}
    before, so_far = {}, [0] * len(sums)
    for part in sorted(parts):
        before[part] = so_far
        so_far = [a + b for a, b in zip(so_far, parts[part])]
    within = Window.partitionBy("_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    columns = []
    for i, name in enumerate(sums):
        offsets = F.create_map(*[x for part, values in before.items() for x in (F.lit(part), F.lit(values[i]))]) if before else None
        columns.append((F.sum(name).over(within) + (offsets[F.col("_part")] if before else F.lit(0))).alias(name))
    return dealt.select(*df.columns, *columns), dict(zip(sums, so_far))


def join_groups(rows: DataFrame, groups: DataFrame, key: str, members: str, total: int, share: int = 1000) -> DataFrame:
    """Inner join of rows with the group table of their key, when one key may hold a third of all rows.

    A group above total/share rows is one of fewer than `share` such groups, so those are broadcast whatever the
    size of the data; all other groups are small and meet their rows by a shuffle.
    """
    limit = F.lit(max(1, total // share))
    other = [c for c in groups.columns if c != key]
    hot = F.broadcast(groups.where(F.col(members) > limit))
    cold = groups.where(F.col(members) <= limit)
    near = rows.join(hot, key, "inner")
    far = rows.join(F.broadcast(hot.select(key)), key, "left_anti").join(cold, key, "inner")
    columns = [*rows.columns, *other]
    return near.select(columns).unionByName(far.select(columns))


def keep_rows(docs: DataFrame, dropped: DataFrame) -> DataFrame:
    """documents without the rows whose doc_id is in `dropped`; rows without a doc_id stay."""
    return docs.join(dropped.select("doc_id").distinct(), "doc_id", "left_anti").select(docs.columns)


def one_of_each(docs: DataFrame, dropped: DataFrame, repeated: DataFrame, kept: DataFrame, mark: Column) -> DataFrame:
    """documents less `dropped` (doc_id); of rows that share a doc_id or have none, one for each row of `kept`.

    Such rows cannot get their decision back by the id alone. `repeated` (doc_id) names them, null among them if there
    is one, and they are told apart by `mark`, a column of `docs`, as `kept` (doc_id, mark) has it. Only they are
    shuffled for it; where there are none, the plan is that of keep_rows.
    """
    repeated = durable(repeated.select("doc_id"))
    if repeated.isEmpty():
        return keep_rows(docs, dropped)
    named = docs.where("doc_id IS NOT NULL")
    once = keep_rows(named.join(repeated, "doc_id", "left_anti"), dropped)
    again = named.join(repeated, "doc_id", "left_semi").select(docs.columns).unionByName(docs.where("doc_id IS NULL"))
    kept = kept.select(F.col("doc_id").alias("_id"), F.col("mark").alias("_kept"))
    again = again.withColumn("_mark", mark).join(kept, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_mark") == F.col("_kept")), "left_semi")
    return once.unionByName(again.dropDuplicates(["doc_id", "_mark"]).select(docs.columns))
