"""Mixing sources to target weights by Pareto order sampling.

Every document of a source is due `rate = target / source size` copies. Whole copies are certain. What a source then
still lacks is drawn with unequal probabilities, in proportion to the documents' sizes: those whose share would reach
one are certain of another copy, the others enter in the order of their random odds divided by their inclusion odds
until the missing words are reached.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from planar.llm.common import SPACES, durable, join_groups, never_null, present, running

#: Weights of the sources in their order, repeated, and the most copies of a document.
WEIGHTS, MOST = (5, 2, 1), 3
#: Ranks are cut into so many bins; the bin on the border is cut again, so no task ever orders a whole source.
BINS = 4096


def word_count(text: Column) -> Column:
    """Number of runs without white space."""
    return F.size(F.filter(F.split(present(text), SPACES), lambda w: w != "")).cast("long")


def source_targets(sized: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """key, source_docs, source_size, target, from rows with key, source, size. One row per source.

    The level at which `least(most * size, level * weight)` sums to all words: sources in the order of
    size / weight, each prefix taken as the capped ones.
    """
    sources = sized.groupBy("key", "source").agg(F.count("*").alias("source_docs"), F.sum("size").alias("source_size"))
    sources, _ = running(sources, [F.col("source").asc_nulls_last()], {"place": F.lit(1)})
    sources = sources.withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in weights]), ((F.col("place") - 1) % len(weights) + 1).cast("int")))
    ranked, all_of = running(sources, [F.col("source_size") / F.col("weight"), F.col("key")], {"words_to": F.col("source_size"), "weight_to": F.col("weight")})
    open_weight = F.lit(all_of["weight_to"]) - F.col("weight_to") + F.col("weight")
    capped = most * (F.col("words_to") - F.col("source_size"))
    level = (F.lit(all_of["words_to"]) - capped) / open_weight
    fits = level * F.col("weight") <= most * F.col("source_size")
    first = ranked.where(fits).agg(F.min(F.struct(capped.alias("capped"), level.alias("level"))).alias("m")).first()["m"]
    due = F.least(most * F.col("source_size").cast("double"), F.lit(first["level"] if first else 0.0) * F.col("weight"))
    return ranked.select("key", "source_docs", "source_size", due.alias("target"))


def inclusion(sized: DataFrame, targets: DataFrame) -> DataFrame:
    """key, share, top, rest for each source that lacks words beyond its whole copies.

    A document of `size` words is included with probability share * size; those above `top` words with certainty; `rest`
    is what the others must give. share solves sum(least(1, share * size) * size) = missing words: sizes from the largest
    down, each prefix taken as the certain ones. A row per source and different size, so nothing here grows with the
    documents of a source but by the length of its longest text.
    """
    whole = F.floor(F.col("target") / F.col("source_size"))
    lacking = targets.where("source_size > 0").select("key", (F.col("target") - whole * F.col("source_size")).alias("missing")).where("missing > 0")
    sizes = sized.where("size > 0").groupBy("key", "size").agg(F.count("*").alias("n")).join(lacking, "key")
    exact = lambda c: c.cast("decimal(38,0)")
    down, up = (Window.partitionBy("key").orderBy(o).rowsBetween(Window.unboundedPreceding, stop) for o, stop in ((F.desc("size"), -1), (F.asc("size"), 0)))
    above = F.coalesce(F.sum(exact(F.col("size") * F.col("n"))).over(down), F.lit(0)).cast("double")
    squares = F.sum(exact(F.col("size") * F.col("size")) * F.col("n")).over(up).cast("double")
    found = sizes.select("key", "size", (F.col("missing") - above).alias("rest"), squares.alias("squares")).withColumn("share", F.col("rest") / F.col("squares"))
    chosen = found.where("share * size <= 1").groupBy("key").agg(F.max(F.struct("size", "share", "rest")).alias("m"))
    return chosen.select("key", "m.share", F.col("m.size").alias("top"), "m.rest")


def _pareto(chance: Column, seed: int) -> Column:
    """Random odds over inclusion odds; the random number comes from the id alone."""
    digits = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")))), 1, 13), 16, 10).cast("double")
    u = (digits + 0.5) / F.lit(float(2**52))
    return (u / (1 - u)) * ((1 - chance) / chance)


def _bin(rank: Column, depth: int) -> Column:
    """Bin of a rank at a depth: leading digits of rank / (1 + rank) in base BINS.

    A document's rank is below one with just its inclusion probability, so the border of a source lies near one, in the
    middle of the bins, however small or large its share is. The outer bins may be full; only counts leave them.
    """
    unit = rank / (1 + rank)
    return F.least(F.floor(unit * float(BINS**depth)).cast("long"), F.lit(BINS**depth - 1))


def _border(bins: DataFrame, name: str) -> DataFrame:
    """key, bin and rest (what the bin itself must still give) of the bin in which a source's words reach `rest`."""
    before = F.coalesce(F.sum("w").over(Window.partitionBy("key").orderBy(name).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    found = bins.select("key", name, "w", "rest", before.alias("before")).where("before < rest AND rest <= before + w")
    return found.select("key", name, (F.col("rest") - F.col("before")).alias("rest"))


def _mixed(docs: DataFrame, seed: int) -> DataFrame:
    sized = durable(docs.select("doc_id", "source", never_null(F.col("source")).alias("key"), word_count(F.col("text")).alias("size")))
    targets = durable(source_targets(sized))
    targets = durable(targets.join(inclusion(sized, targets), "key", "left"))
    joined = join_groups(sized, targets, "key", "source_docs", sized.count())
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    certain = F.coalesce(F.col("size") > F.col("top"), F.lit(False)).cast("long")
    chance = F.col("share") * F.col("size")
    ranked = joined.select(
        "doc_id", "key", "size", "source_size", "target", "rest", (whole + certain).alias("whole"),
        F.when((F.col("size") > 0) & (F.col("size") <= F.col("top")), _pareto(chance, seed)).alias("rank"),
    )
    ranked = durable(ranked)

    # words of each bin, then of each bin inside the border bin, then of the rows inside that one
    bins = ranked.where("rank is not null").select("key", "doc_id", "size", "rank", "rest", _bin(F.col("rank"), 1).alias("b1"), _bin(F.col("rank"), 2).alias("b2"))
    border1 = _border(bins.groupBy("key", "b1").agg(F.sum("size").alias("w"), F.first("rest").alias("rest")), "b1")
    inside = bins.drop("rest").join(border1, ["key", "b1"])
    border2 = _border(inside.groupBy("key", "b2").agg(F.sum("size").alias("w"), F.first("rest").alias("rest")), "b2")
    last = inside.drop("rest", "b1").join(border2, ["key", "b2"])
    before = F.coalesce(F.sum("size").over(Window.partitionBy("key").orderBy("rank", "doc_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    at = F.struct("rank", "doc_id")
    cut = last.select("key", at.alias("at"), (before + F.col("size") / 2 <= F.col("rest")).alias("in")).groupBy("key").agg(F.max(F.when(F.col("in"), F.col("at"))).alias("cut"), F.min(F.when(~F.col("in"), F.col("at"))).alias("out"))
    counted = ranked.groupBy("key").agg(F.count("*").alias("source_docs"))
    cuts = durable(counted.join(cut, "key", "left"))
    decided = join_groups(ranked, cuts, "key", "source_docs", ranked.count())
    enters = F.col("rank").isNotNull() & F.when(F.col("out").isNotNull(), at < F.col("out")).otherwise(F.coalesce(at <= F.col("cut"), F.lit(False)))
    copies = F.col("whole") + enters.cast("long")
    return decided.select("doc_id", "key", "size", "source_size", "target", (copies * F.col("size")).alias("taken"), copies.alias("copies"))


def mix(docs: DataFrame, seed: int = 7) -> DataFrame:
    """doc_id, size, source_size, target, taken, copies: one row per row of `docs`.

    Null texts have no words and take up nothing of the mix; a null source stands last. Equal ids draw equal random
    numbers, null ids among them. Other columns are not looked at; an empty table gives an empty result.
    """
    return _mixed(docs, seed).select("doc_id", "size", "source_size", "target", "taken", "copies")


def apply_mix(docs: DataFrame, seed: int = 7) -> DataFrame:
    """`docs` with every document as often as the mix takes it.

    Rows of one id get equal numbers of copies, the greatest that one of them is due. Rows without an id are known by
    source and size, on which their copies depend alone.
    """
    copies = _mixed(docs, seed).where("copies > 0").select("doc_id", F.col("key").alias("_key"), F.col("size").alias("_size"), F.col("copies").cast("int").alias("mix_copies"))
    by_id = copies.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.max("mix_copies").alias("mix_copies"))
    by_size = copies.where("doc_id IS NULL").groupBy("_key", "_size").agg(F.max("mix_copies").alias("mix_copies"))
    nameless = docs.where("doc_id IS NULL").withColumn("_key", never_null(F.col("source"))).withColumn("_size", word_count(F.col("text"))).join(by_size, ["_key", "_size"])
    taken = docs.join(by_id, "doc_id").select(*docs.columns, "mix_copies").unionByName(nameless.select(*docs.columns, "mix_copies"))
    return taken.withColumn("mix_copies", F.explode(F.array_repeat(F.lit(1), F.col("mix_copies")))).select(docs.columns)


ORACLE = r"""
WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents),
s AS (SELECT source, sum(size) AS ss FROM d GROUP BY source),
w AS (SELECT *, [5, 2, 1][CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS BIGINT)] AS weight FROM s),
o AS (SELECT *, sum(ss) OVER () AS words,
             sum(weight) OVER () - sum(weight) OVER r + weight AS open_weight, 3 * (sum(ss) OVER r - ss) AS capped
      FROM w WINDOW r AS (ORDER BY ss / weight, source NULLS LAST ROWS UNBOUNDED PRECEDING)),
l AS (SELECT *, (words - capped) / open_weight AS lv FROM o),
t AS (SELECT source, CAST(ss AS BIGINT) AS ss, least(CAST(3 * ss AS DOUBLE),
             (SELECT lv FROM l WHERE lv * weight <= 3 * ss ORDER BY capped, lv LIMIT 1) * weight) AS target FROM l),
y AS (SELECT *, CAST(floor(target / ss) AS BIGINT) AS whole, target - floor(target / ss) * ss AS missing FROM t WHERE ss > 0),
z AS (SELECT source, size, missing - CAST(coalesce(sum(size * n) OVER (PARTITION BY source ORDER BY size DESC
             ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS DOUBLE) AS rest,
             CAST(sum(size * size * n) OVER (PARTITION BY source ORDER BY size ROWS UNBOUNDED PRECEDING) AS DOUBLE) AS squares
      FROM (SELECT d.source, d.size, missing, count(*) AS n FROM d JOIN y ON d.source IS NOT DISTINCT FROM y.source
            WHERE d.size > 0 AND missing > 0 GROUP BY ALL)),
v AS (SELECT source, max(size) AS top, arg_max(rest / squares, size) AS share, arg_max(rest, size) AS rest
      FROM z WHERE rest / squares * size <= 1 GROUP BY source),
j AS (SELECT d.doc_id, d.source, d.size, t.ss, t.target, coalesce(whole, 0) + CAST(coalesce(d.size > top, false) AS BIGINT) AS whole,
             top, share * d.size AS chance, rest
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source LEFT JOIN y ON d.source IS NOT DISTINCT FROM y.source
      LEFT JOIN v ON d.source IS NOT DISTINCT FROM v.source),
u AS (SELECT *, (CAST(CAST('0x' || substr(md5('7:' || doc_id), 1, 13) AS BIGINT) AS DOUBLE) + 0.5) / 4503599627370496.0 AS u FROM j),
k AS (SELECT *, (u / (1 - u)) * ((1 - chance) / chance) AS rank FROM u WHERE size > 0 AND size <= top),
c AS (SELECT doc_id, coalesce(sum(size) OVER (PARTITION BY source ORDER BY rank, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)
             + size / 2 <= rest AS enters FROM k)
SELECT u.doc_id, size, ss AS source_size, target, (whole + CAST(coalesce(enters, false) AS BIGINT)) * size AS taken,
       whole + CAST(coalesce(enters, false) AS BIGINT) AS copies
FROM u LEFT JOIN c USING (doc_id)
"""
