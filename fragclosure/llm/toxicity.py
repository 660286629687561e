"""Toxicity by cumulative-link ordinal regression.

Grades run from 0 (clean) to ``GRADES - 1``. P(grade >= j) is a logistic of one weighted sum of sparse word
features less an ordered threshold, so all thresholds share the weights. The expected severity is the sum of
those probabilities over j. A text is rejected where P(grade >= 1) is at least ``Model.reject``: ``REJECT``, or less
where clean documents of the sample stay well below it.

Fitting takes at most ``LABELLED`` labelled documents, chosen by a hash of their id (a documented bound, as only
the classifier is fitted on them). Its features are words and starts of words that tell toxic from clean documents best. Labels only say
toxic or not; the grades among toxic documents are terciles of how many telling words they hold. Scoring reads
every text whole.

Null texts count as empty (severity near 0, kept). Null labels are left out. With no labelled document of either
class nothing is rejected. Repeated rows are scored each on its own; extra columns stay as they are.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import unused

GRADES, LABELLED, FEATURES, LEAST_DOCS, LEAST_Z, REJECT, FALSE_RATE = 4, 8192, 512, 3, 4.0, 0.5, 0.001
STARTS = (4, 5, 6, 7)
_WORD = re.compile(r"[^\W\d_]+")


def feature_counts(text: str | None) -> Counter:
    """Words of letters, lower case, and the starts of longer ones (``^`` in front), with their counts."""
    words = Counter(_WORD.findall((text or "").lower()))
    out = Counter(words)
    for w, c in words.items():
        for n in STARTS:
            if len(w) > n:
                out["^" + w[:n]] += c
    return out


def _sample(docs: DataFrame, labels: DataFrame, bound: int) -> DataFrame:
    """(label, words array, counts array) of at most ``bound`` labelled documents."""
    chosen = labels.where("toxic is not null and doc_id is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(bound)
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")

    def run(frames):
        for f in frames:
            counted = [feature_counts(t) for t in f["text"]]
            yield pd.DataFrame({"doc_id": f["doc_id"], "toxic": f["toxic"].astype("int32"), "words": [list(c) for c in counted], "counts": [list(c.values()) for c in counted]})

    return rows.mapInPandas(run, "doc_id long, toxic int, words array<string>, counts array<int>")


def _telling_words(sample: DataFrame, n_toxic: int, n_clean: int) -> list[tuple[str, float]]:
    """Words with the largest difference between classes, at least ``LEAST_Z`` standard errors; ``FEATURES`` at most."""
    seen = sample.select("toxic", F.explode("words").alias("word")).groupBy("word").agg(F.sum("toxic").alias("t"), F.count("*").alias("n")).where(F.col("n") >= LEAST_DOCS)
    p, q, all_ = F.col("t") / n_toxic, (F.col("n") - F.col("t")) / n_clean, F.col("n") / (n_toxic + n_clean)
    z = (p - q) / F.sqrt(all_ * (1 - all_) * (1 / n_toxic + 1 / n_clean) + 1e-9)
    return [(r.word, r.z) for r in seen.withColumn("z", z).where(F.abs("z") >= LEAST_Z).orderBy(F.abs("z").desc(), "word").limit(FEATURES).collect()]


def fit_ordinal(x: np.ndarray, y: np.ndarray, grades: int = GRADES, l2: float = 1e-4, rounds: int = 400, rate: float = 0.1) -> tuple[np.ndarray, np.ndarray]:
    """(weights, thresholds) of the cumulative-link model, by Adam on the whole sample.

    Thresholds are a first one and positive steps, so they stay in order.
    """
    n, d = x.shape
    w, t = np.zeros(d), np.concatenate(([1.0], np.zeros(grades - 2)))
    m, v = np.zeros(d + grades - 1), np.zeros(d + grades - 1)
    first = np.arange(grades - 1)
    for step in range(1, rounds + 1):
        theta = t[0] + np.concatenate(([0.0], np.cumsum(np.exp(t[1:]))))
        s = x @ w
        c = 1 / (1 + np.exp(-np.clip(s[:, None] - theta[None, :], -40, 40)))  # P(grade >= j)
        # P(grade = y) is the difference of neighbours; derivative of its log by each cumulative logit
        full = np.concatenate((np.ones((n, 1)), c, np.zeros((n, 1))), 1)
        p = np.maximum(full[np.arange(n), y] - full[np.arange(n), y + 1], 1e-12)
        slope = c * (1 - c)
        g = (slope * ((y[:, None] == first + 1).astype(float) - (y[:, None] == first).astype(float))) / p[:, None]
        g = np.clip(g, -1.0, 1.0)
        gw = -(x.T @ g.sum(1)) / n + l2 * w
        gt = g.mean(0)
        steps = np.exp(t[1:])
        grad = np.concatenate((gw, [gt.sum()], [steps[k] * gt[k + 1 :].sum() for k in range(grades - 2)]))
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        move = rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        w, t = w - move[:d], t - move[d:]
    return w, t[0] + np.concatenate(([0.0], np.cumsum(np.exp(t[1:]))))


def _cover(has: np.ndarray, toxic: np.ndarray) -> list[int]:
    """Features in the order in which they best tell the toxic documents that no earlier one tells.

    Taken greedily, so that words which only come along in copies of a toxic document are left out.
    """
    left, picked = toxic.copy(), []
    clean = has[~toxic].mean(0)
    while left.any():
        p, n = has[left].mean(0), int(left.sum())
        both = (p * n + clean * (~toxic).sum()) / (n + (~toxic).sum())
        z = (p - clean) / np.sqrt(both * (1 - both) * (1 / n + 1 / (~toxic).sum()) + 1e-9)
        z[(p * n < LEAST_DOCS) | (p <= 2 * clean)] = 0
        best = int(z.argmax()) if len(z) else 0
        if not len(z) or z[best] < LEAST_Z:
            break
        picked.append(best)
        left &= ~has[:, best]
    # then those that tell toxic documents as surely, if in documents told already
    sure = np.flatnonzero((has[~toxic].sum(0) == 0) & (has[toxic].sum(0) >= max(LEAST_DOCS, 0.05 * toxic.sum())))
    return picked + [i for i in sure.tolist() if i not in picked]


class Model:
    """Words with their weights, and the ordered thresholds."""

    def __init__(self, words: list[str], weights: np.ndarray, thresholds: np.ndarray, reject: float = REJECT):
        self.reject = reject
        self.starts = sorted({len(w) - 1 for w in words if w[0] == "^"})
        self.weight = {w: float(x) for w, x in zip(words, weights, strict=True) if x}
        self.thresholds = np.asarray(thresholds, float)

    def probabilities(self, texts) -> np.ndarray:
        """P(grade >= j) for j from 1; a row for each text."""
        sums = np.zeros(len(texts))
        known = self.weight
        for i, text in enumerate(texts):
            hits: Counter = Counter()
            for w, c in Counter(_WORD.findall((text or "").lower())).items():
                if w in known:
                    hits[w] += c
                for n in self.starts:
                    if len(w) > n and (f := "^" + w[:n]) in known:
                        hits[f] += c
            sums[i] = sum(known[f] * np.log1p(c) for f, c in hits.items())
        return 1 / (1 + np.exp(-np.clip(sums[:, None] - self.thresholds[None, :], -40, 40)))


def fit(docs: DataFrame, labels: DataFrame, bound: int = LABELLED) -> Model:
    """Fit on at most ``bound`` labelled documents of ``docs``."""
    sample = _sample(docs, labels.select("doc_id", "toxic"), bound).cache()
    by = {r.toxic: r["count"] for r in sample.groupBy("toxic").count().collect()}
    n_toxic, n_clean = sum(n for k, n in by.items() if k > 0), by.get(0, 0)
    if not n_toxic or not n_clean:
        sample.unpersist()
        return Model([], np.empty(0), np.array([40.0 + j for j in range(GRADES - 1)]))
    telling = _telling_words(sample.withColumn("toxic", F.least("toxic", F.lit(1))), n_toxic, n_clean)
    place = {w: i for i, (w, _) in enumerate(telling)}
    # the sample is bounded and each row now has at most FEATURES entries
    known = F.lit(list(place)) if place else F.array().cast("array<string>")
    pairs = F.filter(F.arrays_zip("words", "counts"), lambda p: F.array_contains(known, p["words"]))
    rows = sample.select("toxic", pairs.alias("pairs")).collect()
    sample.unpersist()
    x, y = np.zeros((len(rows), len(place))), np.array([min(1, r.toxic) for r in rows])
    for i, r in enumerate(rows):
        for p in r.pairs:
            x[i, place[p.words]] = np.log1p(p.counts)
    picked = _cover(x > 0, y > 0)
    if not picked:
        return Model([], np.empty(0), np.array([40.0 + j for j in range(GRADES - 1)]))
    x = x[:, picked]
    # how much of what tells toxic documents a document holds
    amount = np.expm1(x).sum(1)
    cuts = np.quantile(amount[y > 0], [k / (GRADES - 1) for k in range(1, GRADES - 1)])
    grade = np.where(y > 0, 1 + np.searchsorted(cuts, amount, side="right"), 0)
    weights, thresholds = fit_ordinal(x, grade)
    names = list(place)
    p = 1 / (1 + np.exp(-np.clip(x @ weights - thresholds[0], -40, 40)))
    # above what clean documents reach, but for one in ``1 / FALSE_RATE``
    reject = min(REJECT, 1.5 * float(np.quantile(p[y == 0], 1 - FALSE_RATE, method="lower")))
    return Model([names[i] for i in picked], weights, thresholds, reject)


def scored(docs: DataFrame, model: Model) -> DataFrame:
    """``docs`` with ``toxic_p`` (of grade 1 or more), ``severity`` (expected grade) and ``grade`` (likeliest).

    Columns of ``docs`` that are called so give way to the new ones.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("toxic_p double, severity double, grade int")
    def run(text: pd.Series) -> pd.DataFrame:
        c = shared.value.probabilities(text)
        full = np.concatenate((np.ones((len(c), 1)), c, np.zeros((len(c), 1))), 1)
        return pd.DataFrame({"toxic_p": c[:, 0], "severity": c.sum(1), "grade": (full[:, :-1] - full[:, 1:]).argmax(1).astype("int32")})

    name = unused(docs, "_toxicity")
    out = docs.withColumn(name, run(F.col("text")))
    own = ("toxic_p", "severity", "grade")
    return out.select(*[F.col(f"`{c}`") for c in docs.columns if c.lower() not in own], *[F.col(f"`{name}`.{c}") for c in own])


def judge(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, severity, grade, toxic) of every document."""
    rows = docs.select(F.col("doc_id"), F.col("text"))
    model = fit(rows, labels)
    return scored(rows, model).select("doc_id", "severity", "grade", (F.col("toxic_p") >= model.reject).alias("toxic"))


def clean(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that are not rejected, with the columns they had."""
    model = fit(docs, labels)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def p(text: pd.Series) -> pd.Series:
        return pd.Series(shared.value.probabilities(text)[:, 0])

    return docs.where(p(F.col("text")) < model.reject)
