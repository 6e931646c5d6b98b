"""Toxicity by cumulative-link ordinal regression.

Severity has ordered grades 0..G. P(grade > k) is the logistic function of w.x - t_k: one weight vector w for all
thresholds t_1 < ... < t_G, over the presence of words and of word beginnings. The expected severity is the sum of these probabilities.

Where the labels have a `grade` column (0 to 3), it is learned as it is. The given tables carry a binary label only; then
grades 1 to 3 of toxic rows are a proxy for severity: the rows are parted in two halves by id, the words far more frequent
among the toxic rows of one half grade the toxic rows of the other, by up to three, four to eight, or more of them. A row
thus never helps to choose the words that grade it.

Weights are held at zero or above, so evidence only adds: no number of harmless words makes up for an insult. Training
takes a bounded sample of labelled rows outside the held-out fold. Whole texts are scored. A document is rejected when
grade 1 or more is likelier than not.

Nulls: a null or empty text has no words and the severity of the intercepts; null labels are not learned from; a label
repeated for one id counts once, the larger one; of the texts that repeat an id the least is learned from. Repeated rows
are scored each. Of equally likely grades the lower one is given. Without labels of both kinds nothing is rejected.
Other columns are not read.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read, worker_memo, written
from .sampling import draw, held_out, stratified

SAMPLE_PER_LABEL = 5000
LEAST_FREQUENCY = 4
#: Twice the log-likelihood that a feature's split by label must gain; chance alone gives so much once in 10,000 features.
LEAST_GAIN = 15.1
GRADES = 3
RIDGE = 0.02
ROUNDS = 1500

#: Inflected and compound forms share a beginning.
PREFIXES = (4, 5, 6, 7)

_WORD = re.compile(r"[^\W\d_]+")


def words_of(text: str | None) -> set[str]:
    """A text's features: its words in lower case, and their beginnings of PREFIXES letters, marked with a hyphen."""
    found = set(_WORD.findall(text.lower())) if text else set()
    return found.union(*[[w[:k] + "-" for w in found if len(w) >= k] for k in PREFIXES])


class CumulativeLink:
    """Shared weights by word, and ordered thresholds."""

    def __init__(self, weights: dict[str, float], thresholds: list[float]):
        self.weights, self.thresholds = weights, thresholds

    def linear(self, text: str | None) -> float:
        weights = self.weights
        return math.fsum(weights[w] for w in words_of(text).intersection(weights))

    def above(self, z: float) -> list[float]:
        """P(grade > k) for each k."""
        return [1 / (1 + math.exp(-max(-700.0, min(700.0, z - t)))) for t in self.thresholds]


def fit_cumulative(rows: list[np.ndarray], grades: np.ndarray, n_words: int, top: int = GRADES, ridge: float = RIDGE, rounds: int = ROUNDS, signed: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Weights at zero or above and thresholds of greatest penalised likelihood, by accelerated projected gradient steps with
    restarts; with `signed` weights may be negative.

    Thresholds are the first one and positive gaps (kept as logarithms), so they stay ordered. Grades that no row has
    leave their threshold where it started.
    """
    sizes = np.array([len(r) for r in rows])
    columns, of = np.concatenate(rows) if len(rows) else np.empty(0, np.int64), np.repeat(np.arange(len(rows)), sizes)
    counts = np.array([(grades > k).sum() for k in range(top)]) + 0.5
    start = -np.log(counts / (len(grades) + 1 - counts))
    x = np.concatenate([np.zeros(n_words), [start[0]], np.log(np.maximum(np.diff(start), 0.1))])
    pos = (grades[:, None] > np.arange(top)[None, :]).astype(float)

    def loss(x):
        w, t = x[:n_words], x[n_words] + np.concatenate([[0], np.cumsum(np.exp(x[n_words + 1 :]))])
        z = np.bincount(of, w[columns], len(rows))
        f = 1 / (1 + np.exp(-np.clip(z[:, None] - t[None, :], -500, 500)))  # P(grade > k)
        edge = np.column_stack([np.ones(len(z)), f, np.zeros(len(z))])
        p = np.maximum(edge[np.arange(len(z)), grades] - edge[np.arange(len(z)), grades + 1], 1e-12)
        slope = edge * (1 - edge)
        high, low = slope[np.arange(len(z)), grades], slope[np.arange(len(z)), grades + 1]
        by_z = -(high - low) / p
        by_t = np.zeros(top)
        for k in range(top):  # threshold k bounds grade k from above and grade k+1 from below
            by_t[k] = (slope[grades == k + 1, k + 1] / p[grades == k + 1]).sum() - (slope[grades == k, k + 1] / p[grades == k]).sum()
        g = np.concatenate([np.bincount(columns, by_z[of], n_words) + ridge * w, [by_t.sum()], [np.exp(x[n_words + 1 + j]) * by_t[j + 1 :].sum() for j in range(top - 1)]])
        return -np.log(p).sum() + ridge / 2 * w @ w, g

    step, y, last, momentum = 1e-3, x.copy(), x.copy(), 1.0
    value, g = loss(y)
    for _ in range(rounds):
        while True:
            new = y - step * g
            if not signed:
                new[:n_words] = np.maximum(new[:n_words], 0)
            new_value, _ = loss(new)
            moved = new - y
            if new_value <= value + g @ moved + (moved @ moved) / (2 * step) or step < 1e-9:
                break
            step /= 2
        following = (1 + math.sqrt(1 + 4 * momentum**2)) / 2
        if (y - new) @ (new - last) > 0:
            following = 1.0
            momentum = 1.0
        y = new + (momentum - 1) / following * (new - last)
        if np.abs(new - last).max() < 1e-5:
            last = new
            break
        last, momentum, step = new, following, step * 1.5
        value, g = loss(y)
    t = last[n_words] + np.concatenate([[0], np.cumsum(np.exp(last[n_words + 1 :]))])
    return last[:n_words], t


def evidence_of(bad: np.ndarray, good: np.ndarray, n_bad: int, n_good: int) -> np.ndarray:
    """Logarithm of how much more frequent features are among toxic rows than among clean ones."""
    return np.log((bad + 0.5) / (n_bad + 1)) - np.log((good + 0.5) / (n_good + 1))


def proxy_grades(rows: list[np.ndarray], toxic: np.ndarray, half: np.ndarray, n_words: int) -> np.ndarray:
    """0 for clean rows, 1 to 3 for toxic ones by how many features of strong evidence in the other half they hold."""
    grades = np.zeros(len(rows), np.int64)
    for h in (0, 1):
        other = half != h
        n_bad, n_good = int((toxic[other] == 1).sum()), int((toxic[other] == 0).sum())
        count = [np.bincount(np.concatenate([r for r, t, o in zip(rows, toxic, other) if o and t == kind] or [np.empty(0, np.int64)]), minlength=n_words) for kind in (1, 0)]
        strong = (evidence_of(*count, n_bad, n_good) > 3) & (count[0] >= 0.005 * n_bad)
        for k in np.flatnonzero(~other & (toxic == 1)):
            found = int(strong[rows[k]].sum())
            grades[k] = 1 if found <= 3 else 2 if found <= 8 else 3
    return grades


def fit_toxicity(docs: DataFrame, labels: DataFrame, per_label: int = SAMPLE_PER_LABEL, least: int = LEAST_FREQUENCY) -> CumulativeLink | None:
    """A model of labelled rows outside the held-out fold; None unless both labels occur. labels: (doc_id, toxic), and grade
    where severities are known; a toxic row without a grade, or of grade 0, counts as grade 1, a clean one as 0."""
    graded = "grade" in labels.columns
    grade = F.col("grade").cast("int") if graded else F.lit(None).cast("int")
    labels = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic"), grade.alias("grade")).where("doc_id is not null and toxic in (0, 1)").where(~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"), F.max("grade").alias("grade"))
    chosen = stratified(labels, "toxic", ["doc_id"], per_label)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    # Bounded by per_label, as is what is left of rows that repeat an id.
    texts = texts.join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "toxic", "grade").agg(F.min("text").alias("text")).select("toxic", "grade", F.pmod(draw(F.col("doc_id")), F.lit(2)).cast("int").alias("half"), "text")

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_memo("toxicity")
        for batch in batches:
            out = [sorted(words_of(t)) for t in batch.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(out, pa.list_(pa.string()))], ["toxic", "grade", "half", "words"])

    sample = written(texts.mapInArrow(words, "toxic int, grade int, half int, words array<string>"), "toxic-sample")
    totals = {r["toxic"]: r["count"] for r in sample.groupBy("toxic").count().collect()}
    if len(totals) < 2:
        return None
    # Features whose frequencies differ by chance only would let the model learn the sample by heart.
    n_bad, n_good = totals[1], totals[0]
    share = n_bad / (n_bad + n_good)
    bad, good = F.col("bad"), F.col("n") - F.col("bad")

    def term(x: Column, p: float) -> Column:
        return F.when(x > 0, x * F.log(x / F.col("n") / p)).otherwise(0.0)

    ratio = F.log((bad + 0.5) / (n_bad + 1)) - F.log((good + 0.5) / (n_good + 1))
    counted = sample.select("toxic", F.explode("words").alias("word")).groupBy("word").agg(F.count("*").alias("n"), F.sum("toxic").alias("bad"))
    sure = counted.where((F.col("n") >= least) & (ratio > 0) & (2 * (term(bad, share) + term(good, 1 - share)) > LEAST_GAIN)).orderBy("word").collect()
    place = {r["word"]: k for k, r in enumerate(sure)}
    shared = docs.sparkSession.sparkContext.broadcast(place)

    def places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shared.value
        for batch in batches:
            out = [sorted(known[w] for w in ws if w in known) for ws in batch.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(out, pa.list_(pa.int32()))], ["toxic", "grade", "half", "places"])

    found = sorted(sample.mapInArrow(places, "toxic int, grade int, half int, places array<int>").collect(), key=lambda r: (r["toxic"], r["half"], r["grade"] or 0, r["places"]))
    rows = [np.array(r["places"], np.int64) for r in found]
    toxic = np.array([r["toxic"] for r in found])
    if graded:
        grades = np.array([min(GRADES, max(1, r["grade"] or 1)) if r["toxic"] else 0 for r in found])
    else:
        grades = proxy_grades(rows, toxic, np.array([r["half"] for r in found]), len(place))
    weights, thresholds = fit_cumulative(rows, grades, len(place))
    return CumulativeLink({w: float(weights[k]) for w, k in place.items() if weights[k] > 1e-6}, thresholds.tolist())


def severities(model: CumulativeLink | None, texts: list[str | None]) -> list[tuple[float, float, int]]:
    """Expected severity, probability of grade 1 or more, likeliest grade."""
    out = []
    for text in texts:
        above = model.above(model.linear(text)) if model else [0.0]
        edges = [1.0, *above, 0.0]
        each = [a - b for a, b in zip(edges, edges[1:])]
        out.append((math.fsum(above), above[0], each.index(max(each))))
    return out


def score_toxicity(docs: DataFrame, model: CumulativeLink | None) -> DataFrame:
    """(doc_id, expected_severity, p_toxic, grade, toxic, kept)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_memo("toxicity")
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                found = severities(shared.value, part.column(1).to_pylist())
                columns = list(zip(*found))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(columns[0], pa.float64()), pa.array(columns[1], pa.float64()), pa.array(columns[2], pa.int32())], ["doc_id", "expected_severity", "p_toxic", "grade"])

    scored = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(score, "doc_id long, expected_severity double, p_toxic double, grade int")
    return scored.withColumn("toxic", F.col("p_toxic") > 0.5).withColumn("kept", ~F.col("toxic"))


def op10_ordinal_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    return score_toxicity(docs, fit_toxicity(docs, read(spark, sf_dir, "labels")))
