"""Quality rules: an isolation forest on rule statistics.

Every whole text gets rule statistics. Trees split a statistic at random between
its least and largest value; documents that random splits isolate soon have short
paths and a score near 1. A statistic enters as its excess beyond the range of
nearly all good labelled rows, so that ordinary variation isolates nobody. The trees are fitted on a bounded sample of labelled
rows (`most_rows`, chosen by hash of the key); the threshold comes from
the scores of all labelled rows. A document is kept unless it fails the base
rules or its score exceeds the threshold. Without labelled rows of both kinds
only the base rules hold.

Null and empty texts have zero words, so they fail the base rules. Labels that
are null, or whose key is null or has no document, are ignored; a key that is
labelled twice counts twice.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from plantrace.llm.common import bounded_sample, map_texts, stored, table

SYMBOLS, SPACES = "#*$%&|<>", " \t\n\r\x0b\x0c"
FEATURES = ["log_words", "word_length", "symbol_rate", "dup_line_rate", "repeat_rate", "distinct_rate", "words_per_line", "letter_rate"]
MOST_ROWS = 20_000
NO_LETTERS = bytes(b for b in range(128) if not chr(b).isalpha())  # bytes beyond ASCII count as letters
BINS = 2_000  # of the score, for the threshold


def repeated_words(words: list[bytes], size: int = 5) -> int:
    """Words in windows of `size` words that occur twice or more."""
    n = len(words) - size + 1
    number: dict[bytes, int] = {}
    ids = np.array([number.setdefault(w, len(number)) for w in words], np.int64)
    if n < 2 or len(number) > len(words) - 2:  # a repeated window repeats all its words
        return 0
    code, k = ids, 1
    while k < size:  # exact: windows of k words, numbered densely, and the next words
        step = min(k, size - k)
        _, code = np.unique(code, return_inverse=True)
        m = len(words) - k - step + 1
        code = code[:m] * (len(words) + 1) + (code[k - step + step : k - step + step + m] if step == k else ids[k : k + m])
        k += step
    _, inverse, counts = np.unique(code, return_inverse=True, return_counts=True)
    edge = np.zeros(len(words) + 1, np.int64)
    again = np.flatnonzero(counts[inverse] > 1)
    np.add.at(edge, again, 1)
    np.add.at(edge, again + size, -1)
    return int((np.cumsum(edge) > 0).sum())


def statistics(text: str | None) -> tuple:
    text = text or ""
    raw = text.encode()
    words = raw.split()
    seen: set[bytes] = set()
    dup = lines = 0
    for line in raw.split(b"\n"):
        if line.strip(b" \t\r\x0b\x0c"):
            lines += 1
            dup += line in seen
            seen.add(line)
    chars = len(text) - sum(map(text.count, SPACES))
    symbols = sum(map(text.count, SYMBOLS))
    repeat = repeated_words(words)
    n = len(words)
    distinct = len(set(words))
    letters = len(raw.translate(None, NO_LETTERS)) / max(len(raw), 1)
    features = [np.log1p(n), chars / max(n, 1), symbols / max(n, 1), dup / max(lines, 1), repeat / max(n, 1), distinct / max(n, 1), n / max(lines, 1), letters]
    return n, chars, symbols, dup, repeat, features


class Forest:
    """Isolation trees over rows of features, as arrays of nodes. usual: rows
    whose range (without a share `tail` at either end) counts as no excess."""

    def __init__(self, rows: np.ndarray, usual: np.ndarray | None = None, trees: int = 100, sample: int = 256, seed: int = 7, tail: float = 0.005):
        self.low = self.high = None
        if usual is not None and len(usual):
            self.low, self.high = np.quantile(usual, [tail, 1 - tail], axis=0)
        rows = self.excess(rows)
        rng = np.random.default_rng(seed)
        self.sample = min(sample, len(rows))
        self.depth = max(1, int(np.ceil(np.log2(max(self.sample, 2)))))
        self.trees = [self._grow(rng, rows[rng.choice(len(rows), self.sample, replace=False)]) for _ in range(trees)]

    @staticmethod
    def expected(n) -> np.ndarray:
        """Mean path length of an unsuccessful search among n rows."""
        n = np.asarray(n, float)
        return np.where(n > 2, 2 * (np.log(np.maximum(n - 1, 1)) + 0.5772156649) - 2 * (n - 1) / np.maximum(n, 1), np.where(n == 2, 1.0, 0.0))

    def _grow(self, rng, rows):
        nodes: list[list[float]] = []  # feature, threshold, left, right, path length at a leaf

        def add(rows, depth):
            me = len(nodes)
            nodes.append([0, 0.0, me, me, depth + float(self.expected(len(rows)))])
            low, high = rows.min(axis=0), rows.max(axis=0)
            open_ = np.flatnonzero(high > low)
            if depth < self.depth and len(rows) > 1 and len(open_):
                f = int(rng.choice(open_))
                cut = rng.uniform(low[f], high[f])
                left = rows[:, f] < cut
                if left.any() and not left.all():
                    nodes[me][:4] = [f, cut, add(rows[left], depth + 1), add(rows[~left], depth + 1)]
            return me

        add(rows, 0)
        a = np.array(nodes)
        return a[:, 0].astype(np.int64), a[:, 1], a[:, 2].astype(np.int64), a[:, 3].astype(np.int64), a[:, 4]

    def excess(self, rows: np.ndarray) -> np.ndarray:
        return rows if self.low is None else np.minimum(rows - self.low, 0) + np.maximum(rows - self.high, 0)

    def score(self, rows: np.ndarray) -> np.ndarray:
        rows = self.excess(rows)
        if not len(rows):
            return np.zeros(0)
        total, every = np.zeros(len(rows)), np.arange(len(rows))
        for feature, cut, left, right, length in self.trees:
            at = np.zeros(len(rows), np.int64)
            for _ in range(self.depth):
                at = np.where(rows[every, feature[at]] < cut[at], left[at], right[at])
            total += length[at]
        return 2.0 ** (-total / len(self.trees) / max(float(self.expected(self.sample)), 1e-9))


def measure(docs: DataFrame, keep: list[str], text: str = "text") -> DataFrame:
    """The columns `keep`, the rule statistics and the features of every whole text."""

    def compute(texts):
        rows = [statistics(t) for t in texts]
        return [[r[i] for r in rows] for i in range(6)]

    out = map_texts(docs, text, compute, "n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, features array<double>", keep)
    return out.withColumn("base_failed", (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words")))


def with_score(measured: DataFrame, forest: Forest) -> DataFrame:
    sent = measured.sparkSession.sparkContext.broadcast(forest)

    @F.pandas_udf("double")
    def score(features):
        import pandas as pd

        rows = np.stack(features.to_list()) if len(features) else np.zeros((0, len(FEATURES)))
        return pd.Series(sent.value.score(rows))

    return measured.withColumn("score", score("features"))


def threshold(scored: DataFrame, least_kept: float = 0.99) -> float:
    """The score that parts all labelled rows (quality 1 or 0) best: the least sum
    of the shares lost, among those that keep at least `least_kept` of the good
    rows. The counts by bin of the score are summed in Spark; BINS rows at most
    come to the driver."""
    rows = scored.groupBy(F.floor(F.col("score") * BINS).cast("int").alias("bin")).agg(F.sum(F.when(F.col("quality") == 1, 1).otherwise(0)).alias("good"), F.sum(F.when(F.col("quality") == 0, 1).otherwise(0)).alias("bad")).orderBy("bin").collect()
    good, bad = sum(r.good for r in rows), sum(r.bad for r in rows)
    if not good or not bad:
        return float("inf")
    best, cut, g, b = 0.0, float("inf"), 0, 0
    for r in reversed(rows):  # documents of this bin and above would go
        g, b = g + r.good, b + r.bad
        if g <= (1 - least_kept) * good and b / bad - g / good > best:
            best, cut = b / bad - g / good, r.bin / BINS
    return cut


def judge(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", most_rows: int = MOST_ROWS, trees: int = 100) -> DataFrame:
    """(key, statistics, features, base_failed, score, kept) of every row."""
    measured = stored(measure(docs, [key], text))
    known = labels.where(F.col("quality").isin(0, 1) & F.col(key).isNotNull()).select(F.col(key).alias("_key"), "quality")
    labelled = measured.join(known, measured[key] == known._key)
    # what passes the base rules is left to the forest
    sample = bounded_sample(labelled.where("not base_failed").select(key, "features", "quality"), F.col(key), most_rows).collect()
    sample.sort(key=lambda r: (r[0], r.features))
    if not sample:
        return measured.withColumns({"score": F.lit(0.0), "kept": ~F.col("base_failed")})
    forest = Forest(np.array([r.features for r in sample]), np.array([r.features for r in sample if r.quality == 1]), trees)
    cut = threshold(with_score(labelled.where("not base_failed"), forest))
    return with_score(measured, forest).withColumn("kept", ~F.col("base_failed") & (F.col("score") < F.lit(cut)))


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "score")
