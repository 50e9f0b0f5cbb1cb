"""Exact dedup: group by a 128-bit content hash, keep the smallest id, compare bytes inside the groups."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from planar.llm.common import SPACES, durable, join_groups, one_of_each, present


def normalised(text: Column) -> Column:
    return F.regexp_replace(present(text), SPACES, " ")


def content_hash(text: Column) -> Column:
    return F.unhex(F.md5(text))


def exact_groups(docs: DataFrame, hash_of: Callable[[Column], Column] = content_hash) -> DataFrame:
    """One row per row of `docs`: doc_id, keep_id, group_size, kept, text_sha256.

    A null text counts as empty. Rows that repeat both id and text share one decision and each count in group_size.
    A null id stands behind every other id; if a group has no id at all, its rows all stay. Other columns of
    `docs` are not looked at.

    Only ids and digests are shuffled for the grouping. Texts move once, by id and therefore evenly, and only the
    members of groups of two or more are then grouped by their bytes. Where a hash stands for several texts, its
    rows are grouped again by the text itself.
    """
    text = normalised(F.col("text"))
    hashed = durable(docs.select("doc_id", text.alias("t")).select("doc_id", hash_of(F.col("t")).alias("h"), F.sha2("t", 256).alias("text_sha256")))
    total = hashed.count()
    groups = hashed.groupBy("h").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
    placed = durable(join_groups(hashed, groups, "h", "group_size", total))

    members = placed.where("group_size > 1").select("doc_id", "h")
    named = docs.select("doc_id", "text").join(members.select("doc_id").where("doc_id is not null").distinct(), "doc_id", "left_semi")
    nameless = docs.where("doc_id is null").select("doc_id", "text")
    texts = named.unionByName(nameless).select("doc_id", text.alias("t")).select("doc_id", hash_of(F.col("t")).alias("h"), "t")
    exact = texts.groupBy("h", "t").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
    clashing = durable(exact.groupBy("h").agg(F.count("*").alias("n_texts")).where("n_texts > 1").select("h"))
    if not clashing.isEmpty():
        placed = _resolved(docs, placed, clashing, text, hash_of)
    kept = F.col("keep_id").isNull() | F.coalesce(F.col("doc_id") == F.col("keep_id"), F.lit(False))
    return placed.select("doc_id", "keep_id", "group_size", kept.alias("kept"), "text_sha256")


def _resolved(docs, placed, clashing, text, hash_of) -> DataFrame:
    """The rows of hashes that stand for several texts, grouped by hash and text."""
    again = docs.select("doc_id", text.alias("t")).select("doc_id", hash_of(F.col("t")).alias("h"), "t").join(clashing, "h", "left_semi")
    groups = again.groupBy("h", "t").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
    exact = again.join(groups, ["h", "t"]).select("doc_id", "h", F.sha2("t", 256).alias("text_sha256"), "keep_id", "group_size")
    return placed.join(clashing, "h", "left_anti").select(exact.columns).unionByName(exact)


def drop_copies(docs: DataFrame) -> DataFrame:
    """`docs` with one row of each group of equal texts; rows that share an id, or have none, are told apart by their text.
    So two different texts under one id are two documents, and each is judged by its own group."""
    groups = durable(exact_groups(docs))
    repeated = groups.groupBy("doc_id").count().where("count > 1 OR doc_id IS NULL")
    kept = groups.where("kept").select("doc_id", F.col("text_sha256").alias("mark"))
    return one_of_each(docs, groups.where("not kept"), repeated, kept, F.sha2(normalised(F.col("text")), 256))


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS t FROM documents)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = min(doc_id) OVER w AS kept, sha256(t) AS text_sha256
FROM d WINDOW w AS (PARTITION BY t)
"""
