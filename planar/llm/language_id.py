"""Language identification by prediction by partial matching.

For each language a variable-order tree of byte contexts is counted on a bounded sample and frozen. A text's code
length in a language is exact: a byte seen in the longest known context costs -log2 of its share there, otherwise an
escape is paid and the next shorter context is asked, down to a uniform byte. The shortest code wins.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Longest context in bytes.
ORDER = 4
#: The sample: about so many rows of each language and of all languages together, each with its whole text.
SAMPLE_ROWS, SAMPLE_ALL = 400, 40_000
#: Bytes of text scored at once.
BATCH_BYTES = 4_000_000
#: What stands before a text.
_BEFORE = b" " * ORDER


def remainder(modulus: int) -> F.Column:
    """crc32 of the id as text, modulo."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % modulus


Piece = tuple[int, bytes, bytes]


def _pieces(texts: list[bytes], room: int) -> Iterator[list[Piece]]:
    """(text, the ORDER bytes before, bytes) in lots of about `room` bytes. A longer text comes in several pieces."""
    lot: list[Piece] = []
    size = 0
    for i, text in enumerate(texts):
        for at in range(0, max(1, len(text)), room):
            piece = text[at : at + room] if len(text) > room else text
            if size and size + len(piece) > room:
                yield lot
                lot, size = [], 0
            lot.append((i, text[at - ORDER : at] if at else _BEFORE, piece))
            size += len(piece)
    if lot:
        yield lot


def _grams(lot: list[Piece]) -> tuple[np.ndarray, np.ndarray]:
    """Each byte of the pieces with the ORDER bytes before it, as one number; and where each piece begins."""
    joined = np.frombuffer(b"".join([part for _, before, piece in lot for part in (before, piece)]), np.uint8).astype(np.uint64)
    lengths = np.array([len(piece) for _, _, piece in lot], np.int64)
    starts = np.cumsum(lengths + ORDER) - lengths - ORDER
    value = np.zeros(max(0, len(joined) - ORDER), np.uint64)
    for k in range(ORDER + 1):
        value |= joined[k : len(joined) - ORDER + k] << np.uint64(8 * (ORDER - k))
    own = np.ones(len(value), bool)
    for k in range(ORDER):  # bytes that stand before the next piece
        gaps = starts[1:] - ORDER + k
        own[gaps[(gaps >= 0) & (gaps < len(own))]] = False
    return value[own], np.cumsum(lengths) - lengths


def gram_counts(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The different grams of some texts and how often each occurs."""
    parts = [np.unique(_grams(lot)[0], return_counts=True) for lot in _pieces(texts, BATCH_BYTES)]
    grams = np.concatenate([g for g, _ in parts]) if parts else np.empty(0, np.uint64)
    keys, at = np.unique(grams, return_inverse=True)
    return keys, np.bincount(at, np.concatenate([n for _, n in parts]) if parts else None, len(keys)).astype(np.int64)


class Ppm:
    """Frozen context trees of the languages, as sorted arrays for each order."""

    def __init__(self, counts: dict[str, tuple[np.ndarray, np.ndarray]]):
        self.languages = sorted(counts)
        self.trees = [self._tree(*counts[name]) for name in self.languages]

    @staticmethod
    def _tree(grams: np.ndarray, counts: np.ndarray) -> list[tuple[np.ndarray, ...]]:
        tree = []
        for order in range(ORDER, -1, -1):
            keys, at = np.unique(grams & np.uint64((1 << 8 * (order + 1)) - 1), return_inverse=True)
            n = np.bincount(at, counts, len(keys))
            contexts, at = np.unique(keys >> np.uint64(8), return_inverse=True)
            total, kinds = np.bincount(at, n, len(contexts)), np.bincount(at, minlength=len(contexts))
            tree.append((keys, (-np.log2(n / (total + kinds)[at])).astype(np.float32), contexts, (-np.log2(kinds / (total + kinds))).astype(np.float32)))
        return tree

    def costs(self, grams: np.ndarray) -> np.ndarray:
        """Bits of the last byte of each gram in each language."""
        out = np.zeros((len(self.languages), len(grams)), np.float32)
        for row, tree in zip(out, self.trees):
            todo = np.arange(len(grams))
            for order, (keys, bits, contexts, escape) in zip(range(ORDER, -1, -1), tree):
                own = grams[todo] & np.uint64((1 << 8 * (order + 1)) - 1)
                at, known = _find(keys, own)
                row[todo[known]] += bits[at[known]]
                todo, own = todo[~known], own[~known] >> np.uint64(8)
                at, known = _find(contexts, own)
                row[todo[known]] += escape[at[known]]
            row[todo] += 8.0
        return out

    def code_lengths(self, texts: list[bytes]) -> np.ndarray:
        """Bits of every text in every language: [text, language]."""
        out = np.zeros((len(texts), len(self.languages)))
        for lot in _pieces(texts, BATCH_BYTES):
            grams, starts = _grams(lot)
            distinct, at = np.unique(grams, return_inverse=True)
            bounds, owners = np.r_[starts, len(grams)], [i for i, _, _ in lot]
            for i, row in enumerate(self.costs(distinct)):
                sums = np.r_[0.0, np.cumsum(row[at], dtype=np.float64)]
                np.add.at(out[:, i], owners, sums[bounds[1:]] - sums[bounds[:-1]])
        return out


def _find(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(keys):
        return np.zeros(len(wanted), np.int64), np.zeros(len(wanted), bool)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return at, keys[at] == wanted


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts: dict[str, list[bytes]] = {}
        for lang, text in zip(batch.column("lang").to_pylist(), batch.column("text").to_pylist()):
            texts.setdefault(lang, []).append(text.encode())
        for lang, some in texts.items():
            grams, n = gram_counts(some)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(grams), pa.string()), pa.array(grams.view(np.int64)), pa.array(n)], names=["lang", "gram", "n"])


def sample(docs: DataFrame, rows: int = SAMPLE_ROWS, most: int = SAMPLE_ALL) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """Grams and their counts in the bounded labelled sample: of each language the rows whose hash is under a limit set
    by the language's count. Whole texts are counted where they lie; only the different grams come to the driver."""
    labelled = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (remainder(4) != 2))
    counts = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return {}
    rows = max(1, min(rows, most // len(counts)))
    limits = F.create_map(*[x for lang, n in counts.items() for x in (F.lit(lang), F.lit(min(1.0, rows / n)))])
    draw = F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) / 1e6
    chosen = labelled.where(draw < limits[F.col("lang")]).select("lang", "text")
    found = chosen.mapInArrow(_counted, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n")).toPandas()
    return {lang: (f["gram"].to_numpy(np.int64).view(np.uint64), f["n"].to_numpy(np.int64)) for lang, f in found.groupby("lang")}


def identify(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score: one row per row of `docs`.

    `und` with score 0 if the text is null or has no letter (str.isalpha), or nothing could be learned. The score is the share of
    the winner if the languages are weighed by 2 to the minus code length per root of the length. Long texts are read
    whole, in pieces. Repeated rows get equal answers; other columns are not looked at.
    """
    model = docs.sparkSession.sparkContext.broadcast(Ppm(sample(docs)))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ppm = model.value
        for batch in batches:
            texts = batch.column("text").to_pylist()
            pred, score = ["und"] * len(texts), [0.0] * len(texts)
            asked = [i for i, t in enumerate(texts) if t and ppm.languages and any(map(str.isalpha, t))]
            for part in _parts([len(texts[i]) for i in asked], BATCH_BYTES):
                chosen = asked[part]
                raw = [texts[i].encode() for i in chosen]
                bits = ppm.code_lengths(raw)
                weigh = np.exp2((bits.min(axis=1, keepdims=True) - bits) / np.sqrt(np.array([[max(1, len(t))] for t in raw])))
                for i, best, share in zip(chosen, bits.argmin(axis=1).tolist(), (weigh.max(axis=1) / weigh.sum(axis=1)).tolist()):
                    pred[i], score[i] = ppm.languages[best], share
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(pred, pa.string()), pa.array(score, pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", (remainder(4) == 2).alias("held_out"), "text").mapInArrow(work, f"doc_id {kind}, held_out boolean, lang_pred string, score double")


def _parts(lengths: list[int], room: int) -> Iterator[slice]:
    first, total = 0, 0
    for i, n in enumerate(lengths):
        if total and total + n > room:
            yield slice(first, i)
            first, total = i, 0
        total += n
    if first < len(lengths):
        yield slice(first, len(lengths))
