"""Toxicity by a classifier chain.

Linear (logistic) models predict categories one after the other; each gets the
words of a text and the probabilities of the categories before it. In training
those probabilities are out of fold: the model that gives them has not seen the
row, so later models learn how far earlier ones can be trusted.

The model is fitted on a bounded sample of labelled rows: at most `most_rows` of
either label, chosen by hash of the key. Its words are those that part
the labels best. `labels` has one label, toxic; the chain's other categories come
from it and the text: `abusive` (toxic, and uses a word that toxic rows use far
more than others) and `dense` (uses several). The chain runs abusive, dense, toxic.

Null and empty texts have no words. Labels that are null, or whose key is null
or has no document, are ignored. Without rows of both labels nothing is toxic.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from plantrace.llm.common import bounded_sample, hidden, map_texts, stored, table
from plantrace.llm.decontaminate import words

CATEGORIES = ["abusive", "dense", "toxic"]
MOST_ROWS, MOST_WORDS, LEAST_Z, CLEAN_WEIGHT, FOLDS = 3_000, 600, 4.5, 10, 3


def fit_logistic(x: np.ndarray, y: np.ndarray, decay: float = 3e-4, steps: int = 300) -> np.ndarray:
    """Weights, the last one for the constant, by accelerated gradient steps; rows of either label weigh the same in all."""
    x = np.hstack([x, np.ones((len(x), 1), x.dtype)])
    weight = np.where(y > 0, 0.5 / max(y.sum(), 1), 0.5 / max((1 - y).sum(), 1)).astype(x.dtype)
    v = np.ones(x.shape[1], x.dtype)
    for _ in range(30):  # the curvature is at most a quarter of the largest eigenvalue
        v = x.T @ (weight * (x @ v))
        largest = float(np.linalg.norm(v))
        v /= max(largest, 1e-12)
    rate = 1 / (0.26 * largest + decay)
    w = np.zeros(x.shape[1], x.dtype)
    ahead = w.copy()
    for i in range(steps):
        slope = x.T @ (weight * (sigmoid(x @ ahead) - y)) + decay * np.append(ahead[:-1], 0).astype(x.dtype)
        after = ahead - rate * slope
        ahead = after + i / (i + 3) * (after - w)
        w = after
    return w


def sigmoid(z):
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


class Chain:
    """Linear models over word features (0 or 1) and the probabilities before them."""

    def __init__(self, x: np.ndarray, y: np.ndarray, folds: int = FOLDS):
        n, k = y.shape
        fold = np.arange(n) % folds
        before = np.zeros((n, 0), x.dtype)
        self.models, self.out_of_fold = [], None
        for c in range(k):
            both = np.hstack([x, before])
            held = np.zeros(n, x.dtype)
            for f in range(folds):
                w = fit_logistic(both[fold != f], y[fold != f, c])
                held[fold == f] = sigmoid(both[fold == f] @ w[:-1] + w[-1])
            self.models.append(fit_logistic(both, y[:, c]))
            before = np.hstack([before, held[:, None]])
        self.out_of_fold = before
        self.words = np.array([m[: x.shape[1]] for m in self.models]).T

    def probabilities(self, at: np.ndarray) -> list[float]:
        """Of a text with the features `at`, for each category."""
        found: list[float] = []
        sums = self.words[at].sum(axis=0) if len(at) else np.zeros(len(self.models))
        n = len(self.words)
        for c, m in enumerate(self.models):
            found.append(float(sigmoid(sums[c] + m[-1] + sum(p * q for p, q in zip(found, m[n:-1], strict=True)))))
        return found


class Model:
    """Vocabulary, chain and decision threshold. vocabulary: (word, rows of toxic
    texts, rows of others that have it); rows: (numbers of its words, toxic)."""

    def __init__(self, vocabulary: list[tuple[bytes, int, int]], rows: list[tuple[list[int], int]]):
        self.number = {w: i for i, (w, _, _) in enumerate(vocabulary)}
        y = np.array([t for _, t in rows], np.float32)
        n1, n0 = max(float(y.sum()), 1), max(float((1 - y).sum()), 1)
        telling = {i for i, (_, bad, good) in enumerate(vocabulary) if bad / n1 > 0.01 and bad / n1 > 10 * (good + 0.5) / n0}
        x = np.zeros((len(rows), len(vocabulary)), np.float32)
        for i, (found, _) in enumerate(rows):
            x[i, found] = 1
        uses = np.array([len(telling.intersection(found)) for found, _ in rows])
        typical = np.median(uses[(y > 0) & (uses > 0)]) if ((y > 0) & (uses > 0)).any() else 1
        labels = np.stack([y * (uses > 0), y * (uses >= max(2, typical)), y], axis=1).astype(np.float32)
        self.chain = Chain(x, labels)
        # the least error on rows that the models had not seen, a clean row lost weighing more; the middle of the best gap
        p = self.chain.out_of_fold[:, -1]
        cuts = np.unique(np.append(p, [0.0, 1.0]))
        cuts = (cuts[1:] + cuts[:-1]) / 2
        errors = np.array([CLEAN_WEIGHT * ((p >= c) & (y == 0)).sum() / n0 + ((p < c) & (y > 0)).sum() / n1 for c in cuts])
        best = cuts[errors == errors.min()]
        self.cut = float(best.min() + best.max()) / 2

    def score(self, text: str | None) -> list[float]:
        get = self.number.get
        at = [i for i in map(get, set(words(text))) if i is not None]
        return self.chain.probabilities(np.array(at, np.int64))


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", most_rows: int = MOST_ROWS) -> Model | None:
    known = labels.where(F.col("toxic").isin(0, 1) & F.col(key).isNotNull()).select(F.col(key).alias("_key"), F.col("toxic").alias("_toxic")).distinct()
    sample = None
    for t in (0, 1):  # 2 x most_rows rows bound what is broadcast and what the driver gets
        part = bounded_sample(known.where(F.col("_toxic") == t), F.col("_key"), most_rows)
        sample = part if sample is None else sample.union(part)
    found = docs.join(F.broadcast(sample), docs[key] == sample["_key"]).select(F.col(text).alias("t"), "_key", "_toxic")
    distinct = stored(map_texts(found, "t", lambda texts: [[sorted(set(words(t))) for t in texts]], "w array<binary>", ["_key", "_toxic"]))
    sizes = {r["_toxic"]: r["count"] for r in distinct.groupBy("_toxic").count().collect()}
    n1, n0 = sizes.get(1, 0), sizes.get(0, 0)
    if not n1 or not n0:
        return None
    # standard deviations between the shares of either label's rows
    counts = distinct.select("_toxic", F.explode("w").alias("w")).groupBy("w").agg(F.sum("_toxic").alias("bad"), F.sum(1 - F.col("_toxic")).alias("good"))
    share = (F.col("bad") + F.col("good") + 1) / (n1 + n0 + 2)
    z = F.abs(F.col("bad") / n1 - F.col("good") / n0) / F.sqrt(share * (1 - share) * (1 / n1 + 1 / n0))
    chosen = counts.where(F.col("bad") + F.col("good") >= max(4, 0.002 * (n1 + n0))).withColumn("z", z).where(F.col("z") > LEAST_Z)
    vocabulary = [(bytes(r.w), r.bad, r.good) for r in chosen.orderBy(F.desc("z"), "w").limit(MOST_WORDS).collect()]
    number = {w: i for i, (w, _, _) in enumerate(vocabulary)}
    numbered = map_texts(distinct, "w", lambda rows: [[[number[bytes(w)] for w in r if bytes(w) in number] for r in rows]], "found array<int>", ["_key", "_toxic"])
    rows = sorted((r["_key"], r["_toxic"], r.found) for r in numbered.collect())
    return Model(vocabulary, [(f, t) for _, t, f in rows])


def score(docs: DataFrame, model: Model | None, keep: list[str], text: str = "text") -> DataFrame:
    """The columns `keep`, p_<category> of every whole text, and is_toxic."""
    if model is None:
        return docs.select(*keep).withColumns({f"p_{c}": F.lit(0.0) for c in CATEGORIES} | {"is_toxic": F.lit(False)})
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def compute(model, texts):
        rows = [model.score(t) for t in texts]
        return [[r[i] for r in rows] for i in range(len(CATEGORIES))]

    out = map_texts(docs, text, compute, ", ".join(f"p_{c} double" for c in CATEGORIES), keep, lambda: sent.value)
    return out.withColumn("is_toxic", F.col("p_toxic") >= model.cut)


def keep_civil(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents that the chain doesn't find toxic, with their columns."""
    model = fit(docs, labels, key, text)
    rows, plain = hidden(docs)
    scored = score(rows, model, list(plain.values()), plain[text])
    return scored.where("not is_toxic").select(*[F.col(v).alias(c) for c, v in plain.items()])


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    return score(docs, fit(docs, labels), ["doc_id"])
