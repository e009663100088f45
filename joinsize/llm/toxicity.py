"""Toxicity by multiple-instance learning.

A document is a bag of sentences. Every sentence has a probability from a linear model of its words, and a document is
toxic unless none of its sentences is: 1 - prod(1 - p), the noisy-or. Only documents are labelled; the likelihood of
their labels trains the sentence model, which then also tells where the offence is.

The model is fitted on a bounded sample of labelled rows (TrainingBounds); scoring reads every text whole, in one narrow
pass. Null and empty texts have no sentence and score 0. Without labels of both kinds every document gets the share of
toxic ones among the labels (0 if there are none). Repeated label rows of a document count as toxic if one of them is.
"""

from __future__ import annotations

import math
import re
from array import array
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bounded_ids, held_out

SENTENCE_END = re.compile(r"[.!?\n]+")
WORD = re.compile(r"[^\W_]+")
#: Lengths of the word beginnings that are features beside the words.
BEGINNINGS = (4, 5, 6)
#: Entries of a worker's memory of word weights, after which it starts anew.
KNOWN_WORDS = 150_000


def traits(word: str) -> list[str]:
    """The features of a word; a beginning is marked so that it is no word."""
    return [word, *(f"^{word[:n]}" for n in BEGINNINGS if len(word) > n)]


@dataclass(frozen=True)
class TrainingBounds:
    """What may be gathered for the fit: documents of each label, and characters of one document."""

    positives: int = 2000
    negatives: int = 4000
    longest_text: int = 20_000
    least_documents: int = 8
    steps: int = 200
    rate: float = 0.15
    shrink: float = 1e-6
    sparse: float = 1e-4


@dataclass
class SentenceModel:
    bias: float = -30.0
    weights: dict[str, float] = field(default_factory=dict)
    constant: float | None = None

    known: dict[str, float] = field(default_factory=dict, repr=False)

    def word(self, word: str) -> float:
        """What a word adds to the log-odds of its sentence: its own weight and those of its beginnings."""
        z = self.known.get(word)
        if z is None:
            if len(self.known) > KNOWN_WORDS:
                self.known.clear()
            z = self.known[word] = sum(self.weights.get(x, 0.0) for x in traits(word))
        return z

    def sentence(self, text: str) -> float:
        """log-odds of one sentence."""
        return self.bias + sum(map(self.word, set(WORD.findall(text.lower()))))

    def score(self, text: str | None) -> tuple[float, int]:
        """Noisy-or of the sentences, and how many there are."""
        if not text:
            return (self.constant or 0.0), 0
        known, words, none, n, plain = self.known, WORD.findall, 0.0, 0, 0
        text = text.lower()
        if len(known) > KNOWN_WORDS:
            known.clear()
        for w in set(words(text)).difference(known):
            known[w] = sum(self.weights.get(x, 0.0) for x in traits(w))
        get = known.__getitem__
        for part in SENTENCE_END.split(text):
            found = words(part)
            if found:
                n += 1
                z = sum(map(get, set(found)))
                if z:
                    none += softplus(self.bias + z)
                else:
                    plain += 1
        if self.constant is not None:
            return self.constant, n
        return -math.expm1(-none - plain * softplus(self.bias)), n

    def locate(self, text: str | None, least: float = 0.5) -> list[tuple[int, int, float]]:
        """(start, end, probability) of the sentences that reach `least`, in code points of the text as it is."""
        spans, at = [], 0
        for end in [*SENTENCE_END.finditer(text or ""), None]:
            stop = end.start() if end else len(text or "")
            if WORD.search(text or "", at, stop):
                p = 1 / (1 + math.exp(-max(-700.0, self.sentence(text[at:stop]))))
                if p >= least:
                    spans.append((at, stop, p))
            at = end.end() if end else stop
        return spans


def softplus(z: float) -> float:
    return z + math.log1p(math.exp(-z)) if z > 0 else math.log1p(math.exp(z))


def fit(texts: list[str], labels: list[int], weights: list[float], bounds: TrainingBounds = TrainingBounds()) -> SentenceModel:
    """Likelihood of the document labels under the noisy-or, by Adam over the whole sample at each step."""
    y, c = np.asarray(labels, dtype=float), np.asarray(weights, dtype=float)
    share = float((y * c).sum() / c.sum()) if len(y) else 0.0
    if not 0 < share < 1:
        return SentenceModel(constant=share)
    # Two passes over the texts, so that no more than one of them is held in words.
    spread: Counter[str] = Counter()
    for t in texts:
        spread.update({f for w in set(WORD.findall((t or "").lower())) for f in traits(w)})
    vocabulary = {w: i for i, w in enumerate(sorted(w for w, n in spread.items() if n >= bounds.least_documents))}
    del spread
    columns: dict[str, tuple[int, ...]] = {}
    doc_of, at, col, n_sent = array("i"), array("i"), array("i"), 0
    for d, t in enumerate(texts):
        for part in SENTENCE_END.split((t or "").lower()):
            if words := set(WORD.findall(part)):
                for w in words:
                    if (own := columns.get(w)) is None:
                        own = columns[w] = tuple(vocabulary[f] for f in traits(w) if f in vocabulary)
                    col.extend(own)
                    at.extend([n_sent] * len(own))
                doc_of.append(d)
                n_sent += 1
    del columns
    doc_of, at, col = (np.frombuffer(x, dtype=np.int32) if len(x) else np.zeros(0, dtype=np.int32) for x in (doc_of, at, col))
    n_docs, n_words = len(texts), len(vocabulary)
    w, b = np.zeros(n_words), math.log(share / max(1.0, n_sent / n_docs))
    m1, m2, mb1, mb2 = np.zeros(n_words), np.zeros(n_words), 0.0, 0.0
    c = c / c.sum()
    for step in range(1, bounds.steps + 1):
        z = b + np.bincount(at, weights=w[col], minlength=n_sent)
        none = np.bincount(doc_of, weights=np.logaddexp(0, z), minlength=n_docs)
        p = 1 / (1 + np.exp(-z))
        # The likelihood's slope by a sentence's log-odds: p for clean documents, -p (1 - P) / P for toxic ones.
        slope = np.where(y == 1, -np.exp(-none) / np.maximum(-np.expm1(-none), 1e-12), 1.0) * c
        g = p * slope[doc_of]
        gw = np.bincount(col, weights=g[at], minlength=n_words) + bounds.shrink * w + bounds.sparse * np.tanh(10 * w)  # a smooth stand-in for the absolute value, so that few words carry the model
        gb = g.sum()
        m1, m2 = 0.9 * m1 + 0.1 * gw, 0.99 * m2 + 0.01 * gw * gw
        mb1, mb2 = 0.9 * mb1 + 0.1 * gb, 0.99 * mb2 + 0.01 * gb * gb
        k1, k2 = 1 - 0.9**step, 1 - 0.99**step
        w -= bounds.rate * (m1 / k1) / (np.sqrt(m2 / k2) + 1e-7)
        b -= bounds.rate * (mb1 / k1) / (math.sqrt(mb2 / k2) + 1e-7)
    return SentenceModel(float(b), {x: float(w[i]) for x, i in vocabulary.items() if abs(w[i]) > 1e-3})


def train(docs: DataFrame, labels: DataFrame, bounds: TrainingBounds = TrainingBounds(), id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> SentenceModel:
    """Fit on at most bounds.positives + bounds.negatives labelled documents that aren't held out.

    The label rows are chosen first; their ids, whose number is bounded, go to the scan of the texts."""
    marked = labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("toxic")).where(F.col("id").isNotNull() & F.col("toxic").isNotNull() & ~held_out(F.col("id")))
    marked = marked.groupBy("id").agg(F.max("toxic").alias("toxic")).withColumn("toxic", (F.col("toxic") > 0).cast("int"))
    shares = {r["toxic"]: r["count"] for r in marked.groupBy("toxic").count().collect()}
    most = {0: bounds.negatives, 1: bounds.positives}
    chosen = reduce(DataFrame.unionAll, [bounded_ids(marked.where(F.col("toxic") == t), "id", n, "toxic") for t, n in most.items()])
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where(F.length("text") <= bounds.longest_text)
    got = texts.join(F.broadcast(chosen), "id").groupBy("id").agg(F.first("toxic").alias("toxic"), F.max("text").alias("text")).toPandas().sort_values("id")
    seen = got["toxic"].value_counts()
    weight = {t: shares.get(t, 0) / n for t, n in seen.items()}
    return fit(got["text"].tolist(), got["toxic"].tolist(), [weight[t] for t in got["toxic"]], bounds)


def score(docs: DataFrame, model: SentenceModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, score, n_sentences and the offending sentences as spans of start, end and score."""
    kind = docs.schema[id_col].dataType.simpleString()
    held = docs.sparkSession.sparkContext.broadcast(model)

    def part(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m = held.value
        for batch in batches:
            found = [m.score(t) for t in batch["text"]]
            spans = [[{"start": a, "end": b, "score": p} for a, b, p in m.locate(t)] if s >= 0.25 and m.constant is None else [] for t, (s, _) in zip(batch["text"], found)]
            yield pd.DataFrame({"doc_id": batch["doc_id"], "score": [x[0] for x in found], "n_sentences": [x[1] for x in found], "offending": spans})

    # Ids travel as text: pandas would turn whole numbers beside nulls into floats.
    source = docs.select(F.col(id_col).cast("string").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    out = source.mapInPandas(part, "doc_id string, score double, n_sentences long, offending array<struct<start: long, end: long, score: double>>")
    return out.withColumn("doc_id", F.col("doc_id").cast(kind))


def spans_text(offending: Column) -> Column:
    """The places of offending sentences as start:end, in code points, comma-joined."""
    return F.array_join(F.transform(offending, lambda x: F.concat_ws(":", x["start"].cast("string"), x["end"].cast("string"))), ",")


def keep_clean(docs: DataFrame, model: SentenceModel, least: float = 0.5, text_col: str = "text") -> DataFrame:
    """The rows of docs that the model doesn't call toxic, all columns as they are."""
    held = docs.sparkSession.sparkContext.broadcast(model)

    def clean(texts: pd.Series) -> pd.Series:
        return pd.Series([held.value.score(t)[0] < least for t in texts])

    return docs.where(F.pandas_udf(clean, "boolean")(F.col(text_col)))
