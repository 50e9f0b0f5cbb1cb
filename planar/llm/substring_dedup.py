"""Removal of byte strings that repeat across documents, by suffix arrays of shards.

Every window of SPAN bytes is filed under its anchor, the least hash of the GRAM-byte strings in it: equal windows
have equal anchors at equal offsets. Anchors that occur in one document only are dropped; the stretches of windows
around the others go to the shard of their anchor. A shard sorts its suffixes by induced sorting, and where the
permuted common prefixes reach SPAN, the windows are equal: all but those of the smallest document are removed.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute  # noqa: F401
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ByteType, IntegerType, LongType, ShortType

from planar.llm.suffix_array import permuted_prefixes, suffix_array

SPAN, GRAM = 50, 24
#: Bytes of text whose anchors are found at once, and documents of a shard (about).
BATCH_BYTES, SHARD_DOCS = 2_000_000, 1000
#: Bytes whose hashes are made at once.
CACHED = 32_768
_BASE = 0xD6E8FEB86659FD93


def _gram_hashes(data: np.ndarray) -> np.ndarray:
    """Mixed hashes of all strings of GRAM bytes, from their words of eight bytes."""
    n = len(data) - GRAM + 1
    words = np.empty(n + GRAM - 8, "<u8")
    for k in range(8):
        part = words[k::8]
        part[:] = np.frombuffer(data, "<u8", len(part), k)
    with np.errstate(over="ignore"):
        words *= np.uint64(0x9E3779B97F4A7C15)
        words ^= words >> np.uint64(32)
        out = words[:n] * np.uint64(_BASE)
        for at in range(8, GRAM, 8):
            out += words[at : at + n]
            out *= np.uint64(_BASE)
        out ^= out >> np.uint64(31)
        out *= np.uint64(0xBF58476D1CE4E5B9)
        out ^= out >> np.uint64(29)
    return out


def _mixed(hashes: np.ndarray) -> np.ndarray:
    """Least values crowd at zero; mixed again they spread evenly over the shards."""
    with np.errstate(over="ignore"):
        out = (hashes ^ (hashes >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
        out = (out ^ (out >> np.uint64(29))) * np.uint64(0xC4CEB9FE1A85EC53)
        return out ^ (out >> np.uint64(32))


def _least(values: np.ndarray, width: int) -> np.ndarray:
    """The least value in every window of `width` values."""
    n, now, step = len(values) - width + 1, values, 1
    while step * 2 <= width:
        now = np.minimum(now[:-step], now[step:])
        step *= 2
    return np.minimum(now[:n], now[width - step : width - step + n])


def stretches(texts: list[bytes]) -> tuple[np.ndarray, ...]:
    """text index, anchor hash, first window and number of windows (relative to its text) of every run of windows
    with one anchor, over all texts of SPAN bytes or more.

    Runs are cut after as many windows as have one string of GRAM bytes in common: of a text that repeats itself,
    windows of different strings of one hash follow each other.
    """
    lengths = np.array([len(t) for t in texts], np.int64)
    data = np.frombuffer(b"".join(texts), np.uint8)
    if len(data) < SPAN:
        return tuple(np.empty(0, t) for t in (np.int64, np.uint64, np.int64, np.int64))
    starts = np.cumsum(lengths) - lengths
    # arrays of a block stay in the processor's cache
    blocks = [_least(_gram_hashes(data[at : at + CACHED + SPAN - 1]), SPAN - GRAM + 1) for at in range(0, len(data) - SPAN + 1, CACHED)]
    least = np.concatenate(blocks)
    new = np.empty(len(least), bool)
    new[0] = True
    np.not_equal(least[1:], least[:-1], out=new[1:])
    long = lengths >= SPAN
    begins, ends = starts[long], (starts + lengths)[long] - SPAN + 1  # of the windows inside one text
    new[begins] = True
    new[ends[ends < len(new)]] = True
    first = np.flatnonzero(new)
    runs = np.diff(np.r_[first, len(new)])
    owner = np.searchsorted(ends, first, "right")
    inside = (owner < len(ends)) & (first >= np.r_[begins, len(data)][owner])
    first, runs, owner = first[inside], runs[inside], owner[inside]
    width = SPAN - GRAM + 1
    parts = -(-runs // width)
    if len(parts) and parts.max() > 1:
        nth = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
        first, owner, runs = np.repeat(first, parts) + width * nth, np.repeat(owner, parts), np.minimum(np.repeat(runs, parts) - width * nth, width)
    return np.flatnonzero(long)[owner], _mixed(least[first]), first - begins[owner], runs


def _batches(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, list[bytes], np.ndarray]]:
    """Row numbers, texts and their first bytes, BATCH_BYTES at a time. A longer text comes in parts; neighbours share
    SPAN - 1 bytes, so that every window lies in one part."""
    rows: list[int] = []
    texts: list[bytes] = []
    begins: list[int] = []
    size = 0
    for i, text in enumerate(batch.column("text").cast(pa.large_binary()).to_pylist()):
        text = text or b""
        for at in range(0, max(1, len(text) - SPAN + 1), BATCH_BYTES):
            part = text[at : at + BATCH_BYTES + SPAN - 1] if len(text) > BATCH_BYTES else text
            if size and size + len(part) > BATCH_BYTES:
                yield np.array(rows), texts, np.array(begins, np.int64)
                rows, texts, begins, size = [], [], [], 0
            rows.append(i)
            texts.append(part)
            begins.append(at)
            size += len(part)
    if rows:
        yield np.array(rows), texts, np.array(begins, np.int64)


def _narrow(values: np.ndarray) -> tuple[bytes, str]:
    """Differences of whole numbers in the narrowest type that holds them."""
    steps = np.diff(values, prepend=np.int64(0))
    kind = next(k for k in ("i1", "i2", "i4", "i8") if not len(steps) or (np.iinfo(k).min <= steps.min() and steps.max() <= np.iinfo(k).max))
    return steps.astype(kind).tobytes(), kind


def _cut(shard: np.ndarray) -> Iterator[tuple[int, int]]:
    """Ranges of equal neighbours."""
    cuts = np.flatnonzero(np.diff(shard)) + 1
    return ((a, b) for a, b in zip(np.r_[0, cuts].tolist(), np.r_[cuts, len(shard)].tolist()) if a < b)


def _key(anchor: np.ndarray, bits: int) -> np.ndarray:
    """Shard and, below it, the next 40 bits of an anchor; fewer beyond 2^23 shards. Two anchors of one key make a
    stretch travel for nothing and change no answer."""
    return (anchor >> np.uint64(1 + max(0, 23 - bits))).astype(np.int64)


def _shard(key: np.ndarray, bits: int) -> np.ndarray:
    return key >> np.int64(min(40, 63 - bits))


def _anchors(bits: int):
    """Per shard and batch: the anchors' keys and the ids of their documents.

    Of the documents of a batch that have an anchor in common, the smallest and the greatest stand for all in the
    shard: they tell it that there are two. Those between are known to share it, and go to a lot of their own (a
    negative shard) without passing through the shard, which a frequent anchor would flood.
    """

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for number, batch in enumerate(batches):
            ids = batch.column("doc_id").to_numpy()
            docs, keys = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
            for rows, texts, _ in _batches(batch):
                owner, anchor, _, _ = stretches(texts)
                docs.append(ids[rows[owner]])
                keys.append(_key(anchor, bits))
            doc, key = np.concatenate(docs), np.concatenate(keys)
            order = np.argsort(key)
            doc, key = doc[order], key[order]
            first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]][: len(key)])
            several = np.repeat(np.diff(np.r_[first, len(key)]) > 1, np.diff(np.r_[first, len(key)]))
            if several.any():  # most anchors of a batch are alone: only the others have documents to put in order
                part = np.flatnonzero(several)
                doc[part] = doc[part[np.lexsort((doc[part], key[part]))]]
            other = np.zeros(len(key), bool)
            other[first] = True
            once = other | np.r_[True, doc[1:] != doc[:-1]][: len(doc)]
            doc, key, other = doc[once], key[once], other[once]
            between = ~other & ~np.r_[other[1:], True][: len(other)]
            out = []
            sent, lot = np.flatnonzero(~between), np.flatnonzero(between)
            sent = sent[np.argsort(doc[sent])]
            shard = _shard(key[sent], bits)
            order = np.argsort(shard << np.int64(32) | np.arange(len(sent)))
            sent, shard = sent[order], shard[order]
            low = np.int64((1 << 40) - 1)
            for a, b in _cut(shard):
                packed, kind = _narrow(doc[sent[a:b]])
                out.append((int(shard[a]), np.ascontiguousarray(key[sent[a:b]] & low).view(np.uint8).reshape(-1, 8)[:, :5].tobytes(), packed, kind))
            if len(lot):
                packed, kind = _narrow(doc[lot])
                out.append((-1 - _salt(ids, number), key[lot].tobytes(), packed, kind))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], t) for i, t in enumerate((pa.int32(), pa.binary(), pa.binary(), pa.string()))], names=["shard", "keys", "docs", "kind"])

    return work


def _salt(ids: np.ndarray, number: int) -> int:
    """A lot that this batch's finished rows travel in."""
    return int(hashlib.md5(np.array([ids[0] if len(ids) else 0, number], np.int64).tobytes()).hexdigest()[:7], 16)


def _shared(bits: int):
    def work(frame: pd.DataFrame) -> pd.DataFrame:
        """doc_id and anchor key of the anchors of one shard that two documents have."""
        shard = int(frame["shard"].iloc[0])
        docs = np.concatenate([np.cumsum(np.frombuffer(d, k).astype(np.int64)) for d, k in zip(frame["docs"], frame["kind"])])
        if shard < 0:
            return pd.DataFrame({"doc_id": docs, "key": np.frombuffer(b"".join(frame["keys"]), np.int64)})
        keys = np.frombuffer(b"".join(frame["keys"]), np.uint8).reshape(-1, 5)
        wide = np.zeros((len(keys), 8), np.uint8)
        wide[:, :5] = keys
        key = wide.view(np.int64).ravel()
        order = np.argsort(key)
        key, docs = key[order], docs[order]
        first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        many = np.minimum.reduceat(docs, first) != np.maximum.reduceat(docs, first)
        keep = np.repeat(many, np.diff(np.r_[first, len(key)]))
        # beyond 2^23 shards the stored 40 bits reach into those of the shard, which are the same
        return pd.DataFrame({"doc_id": docs[keep], "key": key[keep] | np.int64(shard << min(40, 63 - bits))})

    return work


def _pieces(bits: int):
    """Per shard and batch: the bytes around the shared anchors, with document, first byte and length of each, packed
    more tightly than the shuffle's own compression does.

    Of equal pieces of a batch only those of the smallest document travel. The others are whole in a smaller document
    and so lose all their bytes; they go to a lot (a negative shard) without the bytes.
    """

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=3).compress
        for number, batch in enumerate(batches):
            lists, ids = batch.column("shared"), batch.column("doc_id").to_numpy()
            salt = -1 - _salt(ids, number)
            for rows, texts, begins in _batches(batch):
                owner, anchor, first, runs = stretches(texts)
                full = _key(anchor, bits)
                here = lists.take(pa.array(rows))
                sizes = np.array(pa.compute.list_value_length(here).to_numpy(zero_copy_only=False), np.int64)
                known = _pairs(np.repeat(np.arange(len(rows)), sizes), here.flatten().to_numpy(zero_copy_only=False))
                chosen = np.flatnonzero(np.isin(_pairs(owner, full), known))
                if not len(chosen):
                    continue
                chosen = chosen[np.argsort(_shard(full[chosen], bits), kind="stable")]
                docs, size = ids[rows[owner[chosen]]], runs[chosen] + SPAN - 1
                begin = begins[owner[chosen]] + first[chosen]
                offsets = np.cumsum([0, *map(len, texts)])[owner[chosen]] + first[chosen]
                blob = b"".join(texts)
                kind, least = _kinds(blob, offsets, size, docs)
                settled = docs > least[kind]
                out = []
                if settled.any():
                    out.append((salt, pack(docs[settled].tobytes()), pack(begin[settled].astype(np.int32).tobytes()), pack(size[settled].astype(np.uint8).tobytes()), b""))
                docs, begin, size, offsets, shard = docs[~settled], begin[~settled], size[~settled], offsets[~settled], _shard(full[chosen[~settled]], bits)
                joined = np.frombuffer(blob, np.uint8)
                for a, b in _cut(shard):
                    data = joined[_ranges(offsets[a:b], size[a:b])].tobytes()
                    parts = docs[a:b].tobytes(), begin[a:b].astype(np.int32).tobytes(), size[a:b].astype(np.uint8).tobytes(), data
                    out.append((int(shard[a]), *map(pack, parts)))
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], t) for i, t in enumerate((pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.binary()))], names=["shard", "docs", "begin", "size", "data"])

    return work


def _kinds(blob: bytes, starts: np.ndarray, size: np.ndarray, docs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Number of each piece among the different ones, and the smallest document of each of these."""
    pieces = [blob[a:b] for a, b in zip(starts.tolist(), (starts + size).tolist())]
    number = dict(zip(dict.fromkeys(pieces), range(len(pieces))))
    kind = np.fromiter(map(number.__getitem__, pieces), np.int64, len(pieces))
    least = np.full(len(number), np.iinfo(np.int64).max)
    np.minimum.at(least, kind, docs)
    return kind, least


def _pairs(owner: np.ndarray, key: np.ndarray) -> np.ndarray:
    """One number for a place in the batch and a key. Two pairs may get the same number; a stretch is then sent for
    nothing."""
    with np.errstate(over="ignore"):
        return key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + owner.astype(np.uint64) * np.uint64(_BASE)


def _ranges(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """All positions of the ranges, one range after the other."""
    total = np.cumsum(sizes)
    return np.arange(total[-1] if len(total) else 0) + np.repeat(starts - (total - sizes), sizes)


def repeats(docs: np.ndarray, begin: np.ndarray, size: np.ndarray, data: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """doc, first byte and end of what is to go from the pieces of a shard.

    Equal pieces enter the suffix array once, with their smallest document; that document loses the windows that a
    smaller one has in another piece, all others lose the whole piece.
    """
    starts = np.cumsum(size) - size
    kind, first_doc = _kinds(data.tobytes(), starts, size, docs)
    firsts = np.flatnonzero(np.diff(np.maximum.accumulate(kind), prepend=-1))
    length = size[firsts]
    distinct = data[_ranges(starts[firsts], length)]
    flagged = _earlier_windows(first_doc, length, distinct)

    # no window begins in the last SPAN - 1 bytes of a piece, so a run ends with its piece
    edges = np.diff(flagged.view(np.int8), prepend=np.int8(0))
    starts, stops = np.flatnonzero(edges > 0), np.flatnonzero(edges < 0) - 1
    ends = np.cumsum(length)
    owner = np.searchsorted(ends, starts, "right")
    starts, stops = starts - (ends - length)[owner], stops - (ends - length)[owner]
    runs = np.bincount(owner, minlength=len(firsts))
    ahead = np.cumsum(runs) - runs
    later = docs > first_doc[kind]
    own = np.flatnonzero(~later & (runs[kind] > 0))
    at = _ranges(ahead[kind[own]], runs[kind[own]])
    of = np.repeat(own, runs[kind[own]])
    return (
        np.r_[docs[later], docs[of]],
        np.r_[begin[later], begin[of] + starts[at]],
        np.r_[begin[later] + size[later], begin[of] + stops[at] + SPAN],
    )


def _earlier_windows(docs: np.ndarray, size: np.ndarray, data: np.ndarray) -> np.ndarray:
    """Where a window of a piece begins that a smaller document has too."""
    order = suffix_array(data)
    alike = (permuted_prefixes(data, order) >= SPAN)[order]
    ends = np.cumsum(size)
    whole = (np.repeat(ends, size) - np.arange(len(data)) >= SPAN)[order]
    group = np.cumsum(~alike)[whole]
    ranked = order[whole]
    flagged = np.zeros(len(data), bool)
    next_same = np.r_[group[1:] == group[:-1], False][: len(group)]
    several = next_same | np.r_[False, next_same[:-1]][: len(group)]
    ranked, group = ranked[several], group[several]
    if len(group):
        first = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
        doc = docs[np.searchsorted(ends, ranked, "right")]
        least = np.repeat(np.minimum.reduceat(doc, first), np.diff(np.r_[first, len(doc)]))
        flagged[ranked[doc > least]] = True
    return flagged


def _shard_repeats(frame: pd.DataFrame) -> pd.DataFrame:
    unpack = zstandard.ZstdDecompressor().decompress
    read = lambda name, kind: np.concatenate([np.frombuffer(unpack(x), kind) for x in frame[name]])
    doc, start, size = read("docs", np.int64), read("begin", np.int32).astype(np.int64), read("size", np.uint8).astype(np.int64)
    if frame["shard"].iloc[0] < 0:  # a lot of pieces that go as a whole
        end = start + size
    else:
        doc, start, end = repeats(doc, start, size, read("data", np.uint8))
    return pd.DataFrame({"doc_id": doc, "start": start.astype(np.int32), "end": end.astype(np.int32)})


def removed_spans(texts: DataFrame, bits: int) -> DataFrame:
    """doc_id, spans: the byte ranges to remove from each document that has any, possibly overlapping."""
    packed = texts.mapInArrow(_anchors(bits), "shard int, keys binary, docs binary, kind string")
    shared = packed.groupBy("shard").applyInPandas(_shared(bits), "doc_id long, key long").groupBy("doc_id").agg(F.collect_list("key").alias("shared"))
    pieces = texts.join(shared.hint("merge"), "doc_id").mapInArrow(_pieces(bits), "shard int, docs binary, begin binary, size binary, data binary")
    found = pieces.groupBy("shard").applyInPandas(_shard_repeats, "doc_id long, start int, end int")
    return found.groupBy("doc_id").agg(F.collect_list(F.struct("start", "end")).alias("spans"))


def merged(row: np.ndarray, start: np.ndarray, end: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """row, start and end of the united ranges of each row, in order and inside its text."""
    end = np.minimum(end, size[row])
    inside = start < size[row]
    above = row[inside] << np.int64(32)
    start, end = above | start[inside], above | end[inside]
    order = np.argsort(start)
    start, reach = start[order], np.maximum.accumulate(end[order])
    opens = np.flatnonzero(np.r_[True, start[1:] > reach[:-1]][: len(start)])
    closes = np.r_[opens[1:], len(start)][: len(opens)] - 1
    low = np.int64((1 << 32) - 1)
    return start[opens] >> np.int64(32), start[opens] & low, reach[closes] & low


def _digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = [text or b"" for text in batch.column("text").cast(pa.large_binary()).to_pylist()]
        size = np.array([len(t) for t in texts], np.int64)
        spans = batch.column("spans")
        row = np.repeat(np.arange(len(texts)), pa.compute.fill_null(pa.compute.list_value_length(spans), 0).to_numpy(zero_copy_only=False))
        flat = spans.flatten()
        row, start, end = merged(row, *(flat.field(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in (0, 1)), size)
        runs = np.bincount(row, minlength=len(texts))
        removed = np.bincount(row, end - start, len(texts)).astype(np.int64)
        gone, digests = iter(zip(start.tolist(), end.tolist())), []
        for text, n in zip(texts, runs.tolist()):
            digest, at = hashlib.sha256(), 0
            for _ in range(n):
                first, stop = next(gone)
                digest.update(text[at:first])
                at = stop
            digest.update(text[at:] if at else text)
            digests.append(digest.hexdigest())
        columns = [pa.array(size), pa.array(removed), pa.array(runs, pa.int64()), pa.array(digests, pa.string())]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *columns], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def remove_repeats(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256: one row per row of `docs`.

    Null texts count as empty; texts under SPAN bytes lose nothing. A row without an id is in no order with others
    and loses nothing. Rows of one id are one document: neither makes the other go. Ids are whole numbers, as their
    order and not their text decides; other types are refused. Other columns are not looked at.
    """
    kind = docs.schema["doc_id"].dataType
    if not isinstance(kind, (ByteType, ShortType, IntegerType, LongType)):
        raise TypeError(f"doc_id must be a whole number, not {kind.simpleString()}")
    if not isinstance(kind, LongType):  # a cast of a long would stand in the way of reading one exchange twice
        docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    # shards hold about SHARD_DOCS documents' shared stretches at every size of the corpus
    bits = min(31, max(4, int(np.ceil(np.log2(max(1, docs.count() / SHARD_DOCS))))))
    # the texts by id are one exchange, which both joins read
    texts = docs.select("doc_id", "text").where("doc_id IS NOT NULL")
    spans = removed_spans(texts, bits)
    rows = texts.join(spans.hint("merge"), "doc_id", "left")
    nameless = docs.where("doc_id IS NULL").select("doc_id", "text", F.lit(None).cast("array<struct<start:int,end:int>>").alias("spans"))
    return rows.select("doc_id", "text", "spans").unionByName(nameless).mapInArrow(_digests, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


ORACLE = r"""
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
p AS (SELECT doc_id, o, substr(h, 2 * o + 1, 698) AS h
      FROM (SELECT doc_id, h, unnest(range(0, greatest(CAST(length(h) // 2 AS BIGINT) - 49, 0), 300)) AS o FROM d)),
w AS (SELECT doc_id, o + j AS i, substr(h, 2 * j + 1, 100) AS k
      FROM (SELECT doc_id, o, h, unnest(range(0, CAST(length(h) // 2 AS BIGINT) - 49)) AS j FROM p)),
f AS (SELECT k, min(doc_id) AS least FROM w GROUP BY k HAVING min(doc_id) < max(doc_id)),
g AS (SELECT doc_id, i FROM w JOIN f USING (k) WHERE doc_id > least),
b AS (SELECT doc_id, i, CAST(i > lag(i) OVER (PARTITION BY doc_id ORDER BY i) + 50 AS BIGINT) AS opens FROM g),
r AS (SELECT doc_id, i, sum(coalesce(opens, 0)) OVER (PARTITION BY doc_id ORDER BY i) AS run FROM b),
runs AS (SELECT doc_id, min(i) AS a, max(i) + 50 AS z FROM r GROUP BY doc_id, run),
ends AS (SELECT doc_id, a, z, lag(z, 1, 0) OVER (PARTITION BY doc_id ORDER BY a) AS before FROM runs),
gone AS (SELECT doc_id, count(*) AS n_spans, sum(z - a) AS n_removed, max(z) AS last,
                string_agg(substr(h, 2 * before + 1, 2 * (a - before)), '' ORDER BY a) AS head
         FROM ends JOIN d USING (doc_id) GROUP BY doc_id)
SELECT doc_id, CAST(length(h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed,
       CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans,
       sha256(unhex(coalesce(head, '') || substr(h, 2 * coalesce(last, 0) + 1))) AS kept_sha256
FROM d LEFT JOIN gone USING (doc_id)
"""
