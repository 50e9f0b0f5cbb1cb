"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic texts are the positives; a sample of all texts, whatever their label, is the unlabelled set. The risk
of a linear classifier over words is estimated with the class prior, and where the corrected negative part falls below
zero its gradient is turned round, so that the model does not fit the noise of the correction.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from math import exp

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planar.llm.language_id import remainder

#: Bounds of the two samples: rows (about), each with its whole text.
POSITIVES, UNLABELLED = 1500, 4500
#: A word is a feature if its rates in the two samples differ by so many standard errors.
LEAST_Z, MOST_WORDS = 3.5, 20_000
_WORD = re.compile(r"[^\W\d_]+")


def _spaceless(c: str) -> bool:
    """Letters of scripts that put no space between words: Thai to Khmer, kana, Han, and their extensions."""
    return "\u0e00" <= c <= "\u0eff" or "\u1000" <= c <= "\u109f" or "\u1780" <= c <= "\u17ff" or "\u3040" <= c <= "\u30ff" or "\u3400" <= c <= "\u9fff" or c >= "\U00020000"


def words(text: str) -> set[str]:
    """Lower-cased words; of a run in a script without spaces also every two neighbours."""
    found = set(_WORD.findall(text.lower()))
    for run in [w for w in found if not w.isascii() and len(w) > 2 and any(map(_spaceless, w))]:
        found.update(map("".join, zip(run, run[1:])))
    return found


class Rows:
    """Sparse rows of ones: which features each text has."""

    def __init__(self, texts: list[set[str]], index: dict[str, int]):
        own = [sorted(index[w] for w in t if w in index) for t in texts]
        self.counts = np.array([len(x) for x in own])
        self.columns = np.array([j for x in own for j in x], np.int64)
        self.rows = np.repeat(np.arange(len(own)), self.counts)
        self.n, self.size = len(own), len(index)

    def times(self, weights: np.ndarray) -> np.ndarray:
        return np.bincount(self.rows, weights[self.columns], self.n)

    def gather(self, values: np.ndarray) -> np.ndarray:
        return np.bincount(self.columns, values[self.rows], self.size)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def risk(theta: np.ndarray, positives: Rows, others: Rows, prior: float) -> tuple[float, float, np.ndarray, np.ndarray]:
    """The positive part of the risk, its negative part corrected by the class prior, and the gradients of both.

    Losses are logistic: -log s as a positive, -log(1 - s) as a negative. The negative part is that of all unlabelled
    texts less that of the positives among them, and so may fall below zero.
    """
    s, t = _sigmoid(positives.times(theta[:-1]) + theta[-1]), _sigmoid(others.times(theta[:-1]) + theta[-1])
    slope = lambda rows, by: np.r_[rows.gather(by), by.sum()] / rows.n
    of = lambda x: float(np.mean(-np.log(np.maximum(x, 1e-12))))
    return prior * of(s), of(1 - t) - prior * of(1 - s), prior * slope(positives, s - 1), slope(others, t) - prior * slope(positives, s)


def fit(p_words: list[set[str]], u_words: list[set[str]], prior: float, steps: int = 300, rate: float = 0.1, decay: float = 2e-5) -> tuple[dict[str, float], float]:
    """Weights of words and the intercept, from the words of the positive and of the unlabelled texts. With no
    positives nothing is toxic."""
    if not p_words or not u_words:
        return {}, -40.0
    p, u = Counter(w for t in p_words for w in t), Counter(w for t in u_words for w in t)
    index: list[tuple[float, str]] = []
    for w in {w for w, n in p.items() if n > 2} | {w for w, n in u.items() if n > 8}:
        a, b = p[w] / len(p_words), u[w] / len(u_words)
        both = (p[w] + u[w] + 1) / (len(p_words) + len(u_words) + 2)
        z = abs(a - b) / (both * (1 - both) * (1 / len(p_words) + 1 / len(u_words))) ** 0.5
        if z >= LEAST_Z:
            index.append((-z, w))
    chosen = {w: i for i, (_, w) in enumerate(sorted(index)[:MOST_WORDS])}
    positives, others = Rows(p_words, chosen), Rows(u_words, chosen)
    theta = np.zeros(len(chosen) + 1)
    theta[-1] = np.log(prior / (1 - prior))
    first, second = np.zeros_like(theta), np.zeros_like(theta)

    for step in range(1, steps + 1):
        _, negative, of_positive, of_negative = risk(theta, positives, others, prior)
        grad = of_positive + of_negative if negative >= 0 else -of_negative
        grad[:-1] += decay * theta[:-1]
        first, second = 0.9 * first + 0.1 * grad, 0.999 * second + 0.001 * grad * grad
        theta -= rate * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-8)
    return {w: float(theta[i]) for w, i in chosen.items()}, float(theta[-1])


def _listed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        found = [sorted(words(t)) for t in batch.column("text").to_pylist()]
        yield pa.RecordBatch.from_arrays([pa.array(found, pa.list_(pa.string()))], names=["words"])


def samples(docs: DataFrame, labels: DataFrame) -> tuple[list[set[str]], list[set[str]], float]:
    """Words of positive and of unlabelled texts and the class prior, of rows whose remainder by 5 is not 0.

    Whole texts are read where they lie; the different words of the sampled ones come to the driver.
    """
    draw = F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(1_000_000)) / 1e6
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & (remainder(5) != 0))
    n, toxic = known.agg(F.count("*"), F.sum(F.expr("cast(toxic = 1 as long)"))).first()
    if not n or not toxic:
        return [], [], 0.0
    ids = [r[0] for r in known.where((F.col("toxic") == 1) & (draw < min(1.0, POSITIVES / toxic))).select("doc_id").distinct().collect()]
    able = docs.where(F.col("text").isNotNull() & (remainder(5) != 0))
    of = lambda rows: sorted((set(r[0]) for r in rows.select("text").mapInArrow(_listed, "words array<string>").collect()), key=sorted)
    positive = of(able.where(F.col("doc_id").isin(ids)))
    return positive, of(able.where(draw < min(1.0, UNLABELLED / max(1, docs.count())))), min(0.9, max(1e-3, toxic / n))


def score(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted: one row per row of `docs`.

    A null or empty text has no word and gets the score of the intercept. Null labels teach nothing; repeated labels
    of a document count once. Repeated rows get equal answers; other columns are not looked at.
    """
    weights, intercept = fit(*samples(docs, labels))
    model = docs.sparkSession.sparkContext.broadcast((weights, intercept))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, start = model.value
        own = known.keys()
        for batch in batches:
            scores = []
            for text in batch.column("text").to_pylist():
                total = start + sum(known[w] for w in own & words(text)) if text else start
                scores.append(1 / (1 + exp(-max(-40.0, min(40.0, total)))))
            found = np.array(scores, np.float64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(found), pa.array((found >= 0.5).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", (remainder(5) == 0).alias("held_out"), "text").mapInArrow(work, f"doc_id {kind}, held_out boolean, score double, predicted int")
