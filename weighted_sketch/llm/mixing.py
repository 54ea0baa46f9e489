"""Mixing sources to target weights with soft domain membership.

A softmax classifier fitted on the label table gives every document a posterior over domains. Nonnegative rates
(expected copies of each document) are then fitted so that the expected tokens of each domain match the targets:

    minimise  sum_d (sum_i r_i n_i p_id - T_d)^2 / (2 T_d)  +  (ridge / 2) sum_i n_i (r_i - 1)^2   over  r >= 0

with n_i tokens, posterior p_i and T the target totals; gaps count by the size of their target, so a small domain is met as
closely as a large one. The steps are accelerated projected gradient steps, scaled by the token counts. A document's rate is a
function of its posterior and of the few residual vectors so far, so each step is one pass over a narrow table that returns one
number for each domain; no rate is stored until the last pass. Texts go to Python once and don't come back.

Edge cases: a null or empty text has no tokens and the rate its posterior gives; without labelled documents every
posterior is uniform; with no tokens at all every rate is 1; rows with the same id and other texts have tosses of their own;
a domain that no document can belong to keeps its gap, and the fit says that it has not been met.
"""

from __future__ import annotations

import logging
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import linear
from . import textnum as tn
from .tables import free_name, saved

DOMAINS = ("good", "plain", "toxic")
TARGETS = {"good": 0.75, "plain": 0.23, "toxic": 0.02}
RIDGE = 1e-5
#: Steps at most, and the share of its target by which a domain may still move when the steps end before.
STEPS = 100
TOLERANCE = 5e-4


def label_columns():
    """One of the domains for each labelled row, from the columns quality and toxic."""
    toxic = F.col("toxic") == 1
    return [~toxic & (F.col("quality") == 1), ~toxic & (F.col("quality") != 1), toxic]


def fit_posteriors(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", classes=None, n_classes: int = len(DOMAINS), sample_docs: int = linear.SAMPLE_DOCS) -> tuple[linear.FeatureSet, np.ndarray]:
    """Features and weights of the domain classifier, fitted on a bounded labelled sample."""
    sample = linear.labelled_sample(docs, labels, id_col, text_col, classes or label_columns(), sample_docs)
    features = linear.select_features(sample, n_classes)
    x, y, _ = linear.design(sample, features, n_classes)
    y = y / np.maximum(1e-9, y.sum(1, keepdims=True))
    if not len(x):
        return features, np.zeros((x.width, n_classes))
    return features, linear.fit_softmax(x, y)


def posteriors(docs: DataFrame, model: tuple[linear.FeatureSet, np.ndarray], *, text_col: str, tokens: str, probability: str) -> DataFrame:
    """docs with two more columns: tokens of the text and the posterior over domains."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.arrow_udf("struct<tokens: long, p: array<double>>")
    def scored(text: pa.Array) -> pa.Array:
        features, weights = shared.value
        n, p = [np.zeros(0, np.int64)], [np.zeros((0, weights.shape[1]))]
        for _, _, words in tn.words_of(text):
            n.append(words.n_words)
            p.append(linear.softmax(linear.raw_scores(features, weights, words)))
        p = np.concatenate(p)
        return pa.StructArray.from_arrays([pa.array(np.concatenate(n), pa.int64()), tn.lists(p.ravel(), np.full(len(p), p.shape[1]), pa.float64())], ["tokens", "p"])

    both = free_name(docs, "_scored")
    out = docs.withColumn(both, scored(F.col(text_col)))
    return out.select(*docs.columns, F.col(both)["tokens"].alias(tokens), F.col(both)["p"].alias(probability))


@dataclass
class Fit:
    """Residual vectors, from which any document's rate follows; the totals reached and aimed at.

    A residual comes with the word whether momentum starts anew at its step.
    """

    residuals: list[tuple[np.ndarray, bool]]
    step: float
    ridge: float
    reached: np.ndarray
    goal: np.ndarray
    settled: bool

    @property
    def gaps(self) -> np.ndarray:
        """By how much of its target each domain is missed."""
        return np.abs(self.reached - self.goal) / np.maximum(1e-12, self.goal)

    def rates(self, p: np.ndarray) -> np.ndarray:
        return walk(p, self.residuals, self.step, self.ridge)[0]


def walk(p: np.ndarray, residuals: list[tuple[np.ndarray, bool]], step: float, ridge: float) -> tuple[np.ndarray, np.ndarray]:
    """(rates after all steps so far, the point ahead where the next residual is taken) for posteriors p."""
    r = ahead = np.ones(len(p))
    t = 1.0
    for res, anew in residuals:
        if anew:
            ahead, t = r, 1.0
        new = np.maximum(0.0, ahead - step * (p @ res + ridge * (ahead - 1)))
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        ahead, r, t = new + (t - 1) / t2 * (new - r), new, t2
    return r, ahead


def _matrix(column: pa.Array, k: int) -> np.ndarray:
    return np.asarray(column.flatten()).reshape(-1, k)


def _summed(table: DataFrame, tokens: str, probability: str, size: int, of_rows) -> np.ndarray:
    """The sum over all rows of of_rows(tokens, posteriors), `size` numbers; added up on the executors."""

    def run(batches):
        total = np.zeros(size)
        for batch in batches:
            p = batch.column(1)
            if len(p):
                total += of_rows(np.asarray(batch.column(0), np.float64), _matrix(p, len(p[0])))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(size), pa.int32()), pa.array(total)], names=["at", "total"])

    rows = table.select(F.col(tokens), F.col(probability)).mapInArrow(run, "at int, total double").groupBy("at").agg(F.sum("total").alias("total")).collect()
    out = np.zeros(size)
    for row in rows:
        out[row["at"]] = row["total"]
    return out


def fit_rates(table: DataFrame, tokens: str, probability: str, targets: np.ndarray, *, ridge: float = RIDGE, steps: int = STEPS, tolerance: float = TOLERANCE) -> Fit:
    """Accelerated projected gradient over the rates of all rows of table; a fit that has not settled says so and is logged."""
    k = len(targets)
    moments = _summed(table, tokens, probability, k * k, lambda n, p: (p.T @ (p * n[:, None])).ravel()).reshape(k, k)
    every = float(moments.sum())  # posteriors sum to 1, so this is the number of tokens
    share = np.maximum(1e-9, np.asarray(targets, float) / np.sum(targets))
    scale = 1 / np.sqrt(share)
    if every <= 0:
        return Fit([], 1.0, ridge, np.zeros(k), np.zeros(k), True)
    goal = share * every
    # the largest eigenvalue of the scaled second moments bounds the curvature
    step = 1 / (float(np.linalg.eigvalsh(moments / every * scale[:, None] * scale[None, :])[-1]) + ridge)
    residuals: list[tuple[np.ndarray, bool]] = []

    def totals() -> tuple[np.ndarray, np.ndarray]:
        both = _summed(table, tokens, probability, 2 * k, lambda n, p: np.concatenate([(r * n) @ p for r in walk(p, residuals, step, ridge)]))
        return both[:k], both[k:]

    now, ahead = totals()
    settled, anew = False, False
    loss = lambda x: float(((x - goal) ** 2 / goal).sum())
    for _ in range(steps):
        residuals.append((((now if anew else ahead) - goal) / goal, anew))
        before = now
        now, ahead = totals()
        anew = loss(now) > loss(before)  # momentum has carried the step too far
        settled = bool((np.abs(now - before) <= tolerance * goal).all() and (np.abs(ahead - now) <= tolerance * goal).all())
        if settled:
            break
    fit = Fit(residuals, step, ridge, now, goal, settled)
    if not settled:
        logging.getLogger(__name__).warning("rates have not settled after %d steps; gaps by domain %s", steps, fit.gaps)
    logging.getLogger(__name__).info("%d steps", len(residuals))
    return fit


def mix_sources(docs: DataFrame, labels: DataFrame, targets: dict[str, float] | None = None, *, training: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text", columns: list[str] | None = None, seed: int = 0, ridge: float = RIDGE, steps: int = STEPS) -> DataFrame:
    """The columns asked for (all of docs if None), with n_tokens, p_<domain>, rate, copies and unmet.

    training holds the labelled documents where docs has lost some of them. copies rounds the rate up or down by a hash of the id
    and the text, so that its expectation is the rate. unmet is the largest share of its target by which a domain is missed.
    Names that the columns asked for have already get `mix_` before them.
    """
    goal = targets or TARGETS
    names = list(goal)
    model = fit_posteriors(docs if training is None else training, labels, id_col=id_col, text_col=text_col)
    tokens, probability, toss = (free_name(docs, x) for x in ("_tokens", "_posterior", "_toss"))
    drawn = (F.pmod(F.xxhash64(F.lit(seed), F.col(id_col), F.col(text_col)), F.lit(1 << 30)) + 0.5) / (1 << 30)
    scored = posteriors(docs, model, text_col=text_col, tokens=tokens, probability=probability)
    keep = docs.columns if columns is None else columns
    table = saved(scored.select(*[F.col(c) for c in keep], tokens, probability, drawn.alias(toss)), "posteriors")
    fit = fit_rates(table, tokens, probability, np.array([goal[d] for d in names], float), ridge=ridge, steps=steps)
    k = len(names)

    @F.arrow_udf("double")
    def rate_of(p: pa.Array) -> pa.Array:
        return pa.array(fit.rates(_matrix(p, k)))

    rate = free_name(table, "_rate")
    out = table.withColumn(rate, rate_of(F.col(probability)))
    taken = {c.lower() for c in keep}

    def name(stem: str) -> str:
        while stem.lower() in taken:
            stem = f"mix_{stem}"
        taken.add(stem.lower())
        return stem

    copies = F.floor(F.col(rate)) + (F.col(toss) < F.col(rate) - F.floor(F.col(rate))).cast("long")
    unmet = F.lit(float(fit.gaps.max(initial=0.0)) if fit.goal.any() else 0.0)
    return out.select(
        *[F.col(c) for c in keep], F.col(tokens).alias(name("n_tokens")), *[F.col(probability)[i].alias(name(f"p_{d}")) for i, d in enumerate(names)],
        F.col(rate).alias(name("rate")), copies.alias(name("copies")), unmet.alias(name("unmet")),
    )
