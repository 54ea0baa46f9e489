"""Toxicity by a classifier chain.

Categories are predicted one after another. Each category's linear model sees the word features and the
probabilities of all earlier categories; in training these are out-of-fold predictions, so that a later model
learns from probabilities as good as those it meets in use. Folds are dealt by the text's hash: copies of a text share a fold.

Edge cases: a null or empty text has no words and is scored by the constant and the dense features; with no
labelled document, or with one label value only, every probability is that value's; rows with the same id are
scored one by one; a null id is kept.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import linear
from . import textnum as tn

#: The categories in chain order, and the one that decides.
CHAIN = ("low_quality", "toxic", "toxic_low_quality")
DECISION = "toxic"
THRESHOLD = 0.5
FOLDS = 4


def label_columns():
    """The chain's labels from the columns quality and toxic of the label table."""
    low, toxic = F.col("quality") == 0, F.col("toxic") == 1
    return [low, toxic, low & toxic]


@dataclass
class Chain:
    """weights[j]: the features, the two dense ones, the constant; links[j]: of the earlier probabilities."""

    features: linear.FeatureSet
    weights: np.ndarray
    links: list[np.ndarray]

    def predict(self, words: tn.Words) -> np.ndarray:
        raw = linear.raw_scores(self.features, self.weights, words)
        return self.follow(raw)

    def follow(self, raw: np.ndarray) -> np.ndarray:
        p = np.zeros_like(raw)
        for j, v in enumerate(self.links):
            p[:, j] = linear.sigmoid(raw[:, j] + p[:, :j] @ v)
        return p


def fold_of(prints: np.ndarray, folds: int = FOLDS) -> np.ndarray:
    return (tn.mix(prints.astype(np.int64).view(np.uint64)) % np.uint64(folds)).astype(np.int64)


def fit_chain(x: linear.Design, y: np.ndarray, prints: np.ndarray, features: linear.FeatureSet, folds: int = FOLDS) -> Chain:
    """A chain in the order of y's columns, earlier probabilities out of fold; rows of equal prints share a fold."""
    n, k = y.shape
    m = x.width - 1
    fold = fold_of(prints, folds)
    held = np.zeros((n, k))
    weights, links = np.zeros((m + 1, k)), []
    for j in range(k):
        given = x.beside(held[:, :j])
        out = fold[:, None] == np.arange(folds if j < k - 1 else 0)
        w = linear.fit_logistic(given, y[:, j], np.concatenate([out, np.zeros((n, 1), bool)], 1))  # a model without each fold, and one of all rows
        for f in range(out.shape[1]):
            held[out[:, f], j] = linear.sigmoid(given.take(out[:, f]).dot(w[:, f : f + 1])[:, 0])
        w = w[:, -1]
        weights[:m, j], weights[m, j] = w[:m], w[-1]
        links.append(w[m:-1])
    return Chain(features, weights, links)


def train(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", sample_docs: int = linear.SAMPLE_DOCS, max_features: int = linear.FEATURES) -> Chain:
    """A chain fitted on a bounded sample of the labelled documents."""
    sample = linear.labelled_sample(docs, labels, id_col, text_col, label_columns(), sample_docs)
    features = linear.select_features(sample, len(CHAIN), max_features)
    x, y, prints = linear.design(sample, features, len(CHAIN))
    return fit_chain(x, y, prints, features)


def score(docs: DataFrame, chain: Chain, *, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, p_<category> of the chain, and the decision `toxic`, for every document."""
    src = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    model = docs.sparkSession.sparkContext.broadcast(chain)
    names = ["doc_id", *[f"p_{c}" for c in CHAIN], "toxic"]
    schema = f"doc_id {src.schema['doc_id'].dataType.simpleString()}, " + ", ".join(f"p_{c} double" for c in CHAIN) + ", toxic boolean"

    def run(batches):
        known = model.value
        for batch in batches:
            for lo, hi, words in tn.words_of(batch.column(1)):
                p = known.predict(words)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), *[pa.array(p[:, j]) for j in range(p.shape[1])], pa.array(p[:, CHAIN.index(DECISION)] >= threshold)], names=names)

    return src.mapInArrow(run, schema)


def drop_toxic(docs: DataFrame, chain: Chain, *, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """docs without those that the chain rejects; all columns stay as they are, and only the text goes to Python."""
    model = docs.sparkSession.sparkContext.broadcast(chain)

    @F.arrow_udf("boolean")
    def toxic(text: pa.Array) -> pa.Array:
        known, out = model.value, [np.zeros(0, bool)]
        for _, _, words in tn.words_of(text):
            out.append(known.predict(words)[:, CHAIN.index(DECISION)] >= threshold)
        return pa.array(np.concatenate(out))

    return docs.where(~toxic(F.col(text_col)))
