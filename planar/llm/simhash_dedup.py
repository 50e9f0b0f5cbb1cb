"""Near-duplicates by SimHash and meet-in-the-middle ball hashing.

Two fingerprints that differ in at most four bits have a variant in common that differs from each in at most two.
Every distinct fingerprint therefore emits its ball of radius two and fingerprints meet on equal variants. The
shuffle is on the leading bits of the variants: a fingerprint is sent once to each leading part that its ball
reaches (1 + p + p(p-1)/2 of 2081 rows for p leading bits), and the receiving task writes out that part of the ball.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from planar.llm.common import durable, join_groups, one_of_each
from planar.llm.components import components

SHINGLE, SEED, RADIUS = 4, 42, 4
#: Variants written out at once by one task.
ROOM = 2_000_000


def fingerprint(text: bytes) -> int:
    """SimHash of the lower-cased word shingles of a text."""
    import xxhash

    hash_of = xxhash.xxh64_intdigest
    words = text.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    n = len(words) - SHINGLE + 1
    if n <= 1:
        return hash_of(joined, SEED)
    lengths = np.fromiter(map(len, words), np.int64, len(words)) + 1
    ends = np.cumsum(lengths) - 1
    starts = ends + 1 - lengths
    hashes = np.array([hash_of(joined[s:e], SEED) for s, e in zip(starts[:n].tolist(), ends[SHINGLE - 1 :].tolist())], np.uint64)
    return _majority(hashes)


def _majority(hashes: np.ndarray) -> int:
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 14):
        part = hashes[at : at + (1 << 14)]
        counts += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int32)
    return int(np.packbits(counts * 2 > len(hashes), bitorder="little").view(np.uint64)[0])


def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = batch.column("text").cast(pa.large_binary()).to_pylist() if batch.num_rows else []
        found = np.array([fingerprint(t or b"") for t in texts], np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(found)], names=["doc_id", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, fp (the 64 bits as a signed number). A text without words, or null, has fingerprint zero."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(_fingerprints, f"doc_id {kind}, fp long")


@lru_cache(maxsize=256)
def _flips(bits: int, radius: int) -> np.ndarray:
    """All masks of up to `radius` of the low `bits` bits."""
    return np.array([sum(1 << b for b in chosen) for r in range(radius + 1) for chosen in combinations(range(bits), r)], np.uint64)


def _balls(own: np.ndarray, left: np.ndarray, bits: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Variants of the low `bits` bits, at most left[i] flips of own[i], with the index of their origin, in parts
    that fit ROOM: a part that is too large is halved by the value of its highest bit."""
    stack = [(own & np.uint64((1 << bits) - 1), left, np.arange(len(own)), bits)]
    while stack:
        low, flips, who, width = stack.pop()
        sizes = np.array([1, 1 + width, 1 + width + width * (width - 1) // 2])
        if sizes[flips].sum() > ROOM and width > 8:
            top = (low >> np.uint64(width - 1)) & np.uint64(1)
            rest = low & np.uint64((1 << (width - 1)) - 1)
            for value in (0, 1):
                after = flips - (top != value)
                ok = after >= 0
                if ok.any():
                    stack.append((rest[ok], after[ok], who[ok], width - 1))
            continue
        variants, origins = [], []
        for r in range(3):
            masks = _flips(width, r)
            mine = np.flatnonzero(flips == r)
            variants.append((low[mine][:, None] ^ masks[None, :]).ravel())
            origins.append(np.repeat(who[mine], len(masks)))
        yield np.concatenate(variants), np.concatenate(origins)


def _repeats(variants: np.ndarray, origins: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The variants that occur twice or more, sorted, with their origins."""
    ordered = np.sort(variants)
    twice = np.unique(ordered[1:][ordered[1:] == ordered[:-1]])
    if not len(twice):
        return variants[:0], origins[:0]
    table = np.zeros(1 << 16, bool)
    mix = lambda v: ((v * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(48)).astype(np.int64)
    table[mix(twice)] = True
    maybe = np.flatnonzero(table[mix(variants)])
    at = np.searchsorted(twice, variants[maybe])
    same = twice[np.minimum(at, len(twice) - 1)] == variants[maybe]
    maybe = maybe[same]
    order = np.argsort(variants[maybe], kind="stable")
    return variants[maybe][order], origins[maybe][order]


def _forest(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest index reachable from each of n nodes over the edges a-b."""
    label = np.arange(n)
    while True:
        before = label
        label = label.copy()
        least = np.minimum(label[a], label[b])
        np.minimum.at(label, a, least)
        np.minimum.at(label, b, least)
        while True:
            up = label[label]
            if np.array_equal(up, label):
                break
            label = up
        if np.array_equal(before, label):
            return label


def _links_of(part_bits: int):
    bits = 64 - part_bits

    def links(frame: pd.DataFrame) -> pd.DataFrame:
        own = np.unique(frame["fp"].to_numpy(np.int64)).view(np.uint64)
        part = np.uint64(frame["part"].iloc[0])
        used = np.bitwise_count((own >> np.uint64(bits)) ^ part).astype(np.int64)
        a, b = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        for variants, origins in _balls(own, RADIUS // 2 - used, bits):
            v, who = _repeats(variants, origins)
            if len(v):
                first = np.r_[True, v[1:] != v[:-1]]
                head = who[np.flatnonzero(first)[np.cumsum(first) - 1]]
                # verified: of one variant, all are within the radius of one another
                ok = (head != who) & (np.bitwise_count(own[head] ^ own[who]) <= RADIUS)
                pair = np.unique(np.minimum(head, who)[ok] * len(own) + np.maximum(head, who)[ok])
                a.append(pair // len(own))
                b.append(pair % len(own))
        label = _forest(len(own), np.concatenate(a), np.concatenate(b))
        hang = np.flatnonzero(label != np.arange(len(own)))
        signed = own.view(np.int64)
        return pd.DataFrame({"a": signed[hang], "b": signed[label[hang]]})

    return links


def ball_links(distinct: DataFrame, count: int) -> DataFrame:
    """a, b: edges between fingerprints with the same components as all pairs within the radius.

    The number of leading bits follows the number of fingerprints, so that a task's part of the balls stays small.
    """
    bits = max(10, int(np.ceil(np.log2(max(count, 1)))) - 10)
    masks = F.array(*[F.lit(int(m)) for m in _flips(bits, RADIUS // 2)])
    lead = F.shiftrightunsigned("fp", 64 - bits)
    sent = distinct.select("fp", F.explode(F.transform(masks, lambda m: lead.bitwiseXOR(m.cast("long")))).alias("part"))
    return sent.groupBy("part").applyInPandas(_links_of(bits), "a long, b long").distinct()


def _grouped(docs: DataFrame) -> DataFrame:
    """doc_id, fp, component (one of its fingerprints), component_id, one row per row of `docs`."""
    marked = durable(fingerprints(docs))
    nodes = marked.groupBy("fp").agg(F.min("doc_id").alias("first_id"), F.count("*").alias("members"))
    nodes = durable(nodes)
    linked = durable(components(ball_links(nodes.select("fp"), nodes.count())))
    named = nodes.join(linked.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "first_id", "members", F.coalesce("component", "fp").alias("component"))
    heads = linked.join(nodes.select(F.col("fp").alias("node"), "first_id"), "node").groupBy("component").agg(F.min("first_id").alias("least_id"))
    # only linked fingerprints can have another head than their own first id
    joined = named.join(heads, "component", "left").select("fp", "members", "component", F.coalesce("least_id", "first_id").alias("component_id"))
    return join_groups(marked, durable(joined), "fp", "members", marked.count())


def near_groups(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (smallest doc_id reachable), one row per row of `docs`.

    Equal fingerprints are one node; a null doc_id is never the smallest where another exists. Repeated rows give
    repeated rows. Other columns are not looked at.
    """
    return _grouped(docs).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


@F.pandas_udf(LongType())
def _fp(texts: pd.Series) -> pd.Series:
    return pd.Series(np.array([fingerprint((t or "").encode()) for t in texts], np.uint64).view(np.int64))


def drop_near_copies(docs: DataFrame) -> DataFrame:
    """`docs` with one row, of the smallest id, of each component; rows that share an id, or have none, are told apart
    by their fingerprint."""
    groups = durable(_grouped(docs))
    repeated = groups.groupBy("doc_id").count().where("count > 1 OR doc_id IS NULL")
    heads = groups.groupBy("component").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "fp")).alias("head"))
    kept = heads.select("head.doc_id", F.col("head.fp").alias("mark"))
    return one_of_each(docs, groups.where("doc_id <> component_id"), repeated, kept, _fp("text"))
