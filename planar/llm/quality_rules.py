"""Quality rules of documents and of their hosts, in DataFrame functions only.

A document fails by its own words; a host is judged by the share of its documents that fail some rule, shrunk
towards the corpus by a beta prior fitted to all hosts. On a host found bad, documents that break a mild rule go too.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from planar.llm.common import SPACES, durable, join_groups, keep_rows, never_null, present

SYMBOLS = "#*$%&|<>"
BLANKS = " \t\n\x0b\x0c\r"
WINDOW = 5
#: A host is bad if its shrunk failure rate is above this.
HOST_LIMIT = 0.5


def _let(value: Column, body) -> Column:
    """body(value) with value computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _covered(words: Column) -> Column:
    """Words in windows of five that occur twice or more: sort the windows, mark equal neighbours, join their spans."""
    windows = F.transform(F.sequence(F.lit(0), F.size(words) - WINDOW), lambda i: F.struct(F.concat_ws(" ", F.slice(words, i + 1, WINDOW)).alias("w"), i.alias("i")))

    def starts(s: Column) -> Column:
        same = lambda j, x: F.coalesce(F.get(s, j)["w"] == x["w"], F.lit(False))
        return F.filter(s, lambda x, j: same(j - 1, x) | same(j + 1, x))

    at = F.array_sort(F.transform(_let(F.array_sort(windows), starts), lambda x: x["i"]))
    step = lambda acc, x: F.struct(x.alias("last"), (acc["n"] + F.least(F.lit(WINDOW), x - acc["last"])).alias("n"))
    return F.aggregate(at, F.struct(F.lit(-WINDOW).alias("last"), F.lit(0).alias("n")), step)["n"]


def _repeated(words: Column) -> Column:
    """Hashes of the windows tell at once if none repeats; only the other texts are examined word by word."""
    hashes = F.transform(words, lambda w: F.xxhash64(w))
    windows = _let(hashes, lambda h: F.transform(F.sequence(F.lit(0), F.size(h) - WINDOW), lambda i: F.xxhash64(*[F.get(h, i + k) for k in range(WINDOW)])))
    some = _let(windows, lambda w: F.size(w) > F.size(F.array_distinct(w)))
    return F.when(F.size(words) <= WINDOW, 0).when(some, _covered(words)).otherwise(0)


def document_rules(docs: DataFrame) -> DataFrame:
    """doc_id, host and the measures of each whole text; null counts as empty."""
    text = present(F.col("text"))
    words = F.filter(F.split("t", SPACES), lambda w: w != "")
    lines = F.filter(F.split("t", "\n"), lambda x: F.length(F.translate(x, BLANKS, "")) > 0)
    bare = F.translate("t", BLANKS, "")
    rows = docs.select("doc_id", never_null(F.col("source")).alias("host"), text.alias("t"))
    # one lambda binds the words, another the lines: neither is split again for the next measure
    of_words = _let(words, lambda w: F.struct(F.size(w).cast("long").alias("n_words"), _repeated(w).cast("long").alias("n_repeat_words")))
    of_lines = _let(lines, lambda x: F.struct(F.size(x).alias("n_lines"), (F.size(x) - F.size(F.array_distinct(x))).alias("n_dup_lines")))
    of_chars = _let(bare, lambda b: F.struct(F.length(b).cast("long").alias("word_chars"), (F.length(b) - F.length(F.translate(b, SYMBOLS, ""))).cast("long").alias("n_symbols")))
    measured = rows.select("doc_id", "host", of_words.alias("a"), of_lines.alias("b"), of_chars.alias("c"))
    return measured.select(
        "doc_id", "host", "a.n_words", "c.word_chars", "c.n_symbols", F.col("b.n_dup_lines").cast("long").alias("n_dup_lines"), "a.n_repeat_words", F.col("b.n_lines").cast("long").alias("n_lines")
    ).select("*", ((F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))).alias("base_failed"), ((F.col("n_symbols") > F.col("n_words")) | (2 * F.col("n_dup_lines") > F.col("n_lines"))).alias("mild_failed"))


def host_verdicts(rules: DataFrame, limit: float = HOST_LIMIT) -> DataFrame:
    """host, host_docs, host_rate (shrunk), host_bad. The beta prior has the mean and variance of the hosts' rates."""
    failed = (F.col("base_failed") | F.col("mild_failed")).cast("long")
    hosts = rules.groupBy("host").agg(F.count("*").alias("host_docs"), F.sum(failed).alias("host_failed"))
    rate = F.col("host_failed") / F.col("host_docs")
    prior = hosts.agg((F.sum("host_failed") / F.sum("host_docs")).alias("mean"), F.avg(rate * rate).alias("square"), F.avg(rate).alias("plain"))
    variance = F.greatest(F.col("square") - F.col("plain") * F.col("plain"), F.lit(1e-6))
    weight = F.greatest(F.lit(1.0), F.least(F.lit(1e4), F.col("mean") * (1 - F.col("mean")) / variance - 1))
    fitted = F.broadcast(prior.select("mean", weight.alias("weight")))  # one row
    shrunk = (F.col("host_failed") + F.col("mean") * F.col("weight")) / (F.col("host_docs") + F.col("weight"))
    return hosts.join(fitted).select("host", "host_docs", shrunk.alias("host_rate")).select("*", (F.col("host_rate") > limit).alias("host_bad"))


def quality(docs: DataFrame) -> DataFrame:
    """One row per row of `docs` with its measures, host rate and verdict.

    No words: every count is 0 and the rules fail it. A null source is a host of its own. Repeated rows are
    judged alike, each counting for its host. Other columns are not looked at.
    """
    rules = durable(document_rules(docs))
    hosts = host_verdicts(rules)
    joined = join_groups(rules, hosts, "host", "host_docs", rules.count())
    kept = ~F.col("base_failed") & ~(F.col("host_bad") & F.col("mild_failed"))
    return joined.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), F.round("host_rate", 6).alias("host_rate"))


def drop_poor(docs: DataFrame) -> DataFrame:
    return keep_rows(docs, quality(docs).where("not kept"))


ORACLE = r"""
WITH d AS (SELECT doc_id, source, coalesce(text, '') AS t FROM documents),
w AS (SELECT doc_id, source, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws FROM d),
win AS (SELECT doc_id, i, array_to_string(ws[i:i + 4], ' ') AS k
        FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 3, 1))) AS i FROM w)),
rep AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, k) AS n FROM win) WHERE n > 1),
cov AS (SELECT doc_id, count(DISTINCT i + o) AS n_repeat_words FROM rep, range(0, 5) r(o) GROUP BY doc_id),
ln AS (SELECT doc_id, count(*) AS n_lines, count(*) - count(DISTINCT l) AS n_dup_lines
       FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS l FROM w) WHERE regexp_matches(l, '[^\x20\x09-\x0D]') GROUP BY doc_id),
m AS (SELECT w.doc_id, w.source, CAST(len(ws) AS BIGINT) AS n_words,
             CAST(length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g')) AS BIGINT) AS word_chars,
             CAST(length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
             CAST(coalesce(n_dup_lines, 0) AS BIGINT) AS n_dup_lines, CAST(coalesce(n_repeat_words, 0) AS BIGINT) AS n_repeat_words,
             coalesce(n_lines, 0) AS n_lines
      FROM w LEFT JOIN ln USING (doc_id) LEFT JOIN cov USING (doc_id)),
f AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed,
             n_symbols > n_words OR 2 * n_dup_lines > n_lines AS mild_failed FROM m),
h AS (SELECT source, count(*) AS hd, sum(CAST(base_failed OR mild_failed AS BIGINT)) AS hf FROM f GROUP BY source),
p AS (SELECT sum(hf) / sum(hd) AS mean, avg((hf / hd) * (hf / hd)) AS square, avg(hf / hd) AS plain FROM h),
q AS (SELECT mean, greatest(1.0, least(1e4, mean * (1 - mean) / greatest(square - plain * plain, 1e-6) - 1)) AS weight FROM p),
r AS (SELECT source, (hf + mean * weight) / (hd + weight) AS host_rate FROM h, q)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND NOT (host_rate > 0.5 AND mild_failed) AS kept, round(host_rate, 6) AS host_rate
FROM f JOIN r ON f.source IS NOT DISTINCT FROM r.source
"""
