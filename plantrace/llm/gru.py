"""Language-model scores by a gated recurrent network with class-factored output.

Words, and an end of text, get classes by frequency: the most frequent have one
each, bins of about equal mass of roots hold the others, rare words share the last
class. P(word | history) = P(class | history) * P(word | class, history), both by a
softmax on the recurrent state, the second over the words of the target's class
only. The network reads words by their vectors, which are also the words' rows in
the softmax of their class. It knows the LEARNED most frequent words so; the next,
up to `head`, are TAIL bins, each one symbol and class to the network, whose words
share its probability by their counts, and so do the rare ones by add-one counts. What
is learned of a word costs time for every token, hence the limit.

Counts come from all training documents. Training reads every training document
once, in two rounds over disjoint parts: each task runs truncated backpropagation
(windows of `window` tokens, state carried on) over its documents, packed in
lanes, and the tasks' parameters are averaged by tokens, block by block; the first
round gives the tasks of the second a common start. Scoring carries the state through
whole documents.

Only the most frequent words go to the workers, at most `head` (a fixed bound). Counts of
other words meet the documents in a join by word.

Null and empty texts consist of the end alone. A null key belongs to the training
rows. Repeated rows count and are scored each.
"""

from __future__ import annotations

import heapq
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from plantrace.llm.common import drop_stored, stored, table

HEAD, LEARNED, CLASSES, SINGLE, TAIL, HIDDEN, WINDOW, LANES = 150_000, 4096, 48, 16, 8, 16, 16, 512
END = 0  # the end of a text, as class and as symbol
BLOCK = 4096  # parameters that travel together
CHUNK = 4_000_000  # tokens that a task packs at once


def split(text: str | None) -> list[bytes]:
    return (text or "").encode().lower().split()


class Words:
    """The class of every symbol (ascending), and where the symbols of each class begin."""

    def __init__(self, of: np.ndarray, share: np.ndarray):
        self.of, self.share = of, share.astype(np.float32)  # share: log of a symbol's part of its class's occurrences
        self.first = np.searchsorted(of, np.arange(CLASSES + 1))
        self.several = np.diff(self.first) > 1

    def groups(self, y: np.ndarray):
        """Places of the targets whose class has several symbols, by symbol, and where each class begins there."""
        at = np.flatnonzero(self.several.take(self.of).take(y))
        at = at.take(np.argsort(y.take(at).astype(np.uint16), kind="stable"))
        return at, np.searchsorted(y.take(at), self.first)


class Vocabulary:
    """Head words with their count. Symbols: the end; words that the network learns, by count; bins of the
    other head words; rare words. A symbol of several words has the log10 of their part of its occurrences."""

    def __init__(self, head: list[tuple[bytes, int]], total: int, distinct: int, ends: int):
        self.total, self.distinct, self.ends = total, distinct, ends  # with the end
        self.number = {w: i for i, (w, _) in enumerate(head, 1)}
        counts = np.array([c for _, c in head], np.float64)
        learned, tail = counts[:LEARNED], counts[LEARNED:]

        def bins(counts, n):
            """Bins of about equal mass of roots."""
            share = np.cumsum(np.sqrt(counts))
            return np.minimum((share / max(share[-1], 1e-300) * n).astype(np.int64), n - 1) if len(counts) else np.zeros(0, np.int64)

        several = CLASSES - SINGLE - TAIL - 2
        of = np.r_[1 + np.arange(min(SINGLE, len(learned))), 1 + SINGLE + bins(learned[SINGLE:], several)].astype(np.int64)
        in_tail = bins(tail, TAIL)
        mass = np.r_[ends, learned, np.bincount(in_tail, weights=tail, minlength=TAIL) if len(tail) else np.zeros(TAIL if len(counts) > LEARNED else 0), 0.0]
        self.rare_total, self.rare_distinct = total - ends - counts.sum(), distinct - 1 - len(counts)
        mass[-1] = self.rare_total
        n_tail = len(mass) - 2 - len(learned)
        classes = np.r_[END, of, 1 + SINGLE + several + np.arange(n_tail), CLASSES - 1].astype(np.int64)
        by_class = np.bincount(classes, weights=mass, minlength=CLASSES)
        self.prior = np.log((by_class + 1) / (by_class + 1).sum()).astype(np.float32)
        self.words = Words(classes, np.log((mass + 1e-9) / (by_class[classes] + 1e-9)))
        # by number of the word: 0 the end, n + 1 rare
        self.symbol = np.r_[0, 1 + np.arange(len(learned)), 1 + len(learned) + in_tail, len(mass) - 1].astype(np.uint16)
        smooth = total + distinct + 1
        self.base = np.r_[np.log10((ends + 1) / smooth), np.log10((counts + 1) / smooth), 0.0]
        self.within = np.r_[np.zeros(1 + len(learned)), np.log10(tail / mass[1 + len(learned) + in_tail]), 0.0]

    def read(self, words: list[bytes]) -> np.ndarray:
        """Numbers of words; n + 1 for rare words, and the end, with which they close."""
        n, get = len(self.number), self.number.get
        return np.array([*[get(w, n + 1) for w in words], END], np.int64)


def start(prior: np.ndarray, seed: int = 11, words: Words | None = None) -> list[np.ndarray]:
    """Input map (H, 3H) to update, reset and new gate; recurrent (H, 3H); output (H, C) and its constants;
    constants of the gates; vectors of the symbols (N, H) and the symbols' constants within their class."""
    rng = np.random.default_rng(seed)
    f = lambda *s, by: (rng.normal(size=s) * by).astype(np.float32)
    n = CLASSES if words is None else len(words.of)
    return [f(HIDDEN, 3 * HIDDEN, by=0.5), f(HIDDEN, 3 * HIDDEN, by=0.25), f(HIDDEN, CLASSES, by=0.1), prior.astype(np.float32).copy(), f(3 * HIDDEN, by=0.1), f(n, HIDDEN, by=0.5), np.zeros(n, np.float32) if words is None else words.share.copy()]


def lanes(lengths: list[int], most: int) -> list[list[int]]:
    """Documents dealt over lanes of about equal length, the longest lane first."""
    n = max(1, min(most, len(lengths)))
    heap = [(0, i) for i in range(n)]
    out: list[list[int]] = [[] for _ in range(n)]
    for d in sorted(range(len(lengths)), key=lambda d: -lengths[d]):
        used, i = heap[0]
        heapq.heapreplace(heap, (used + lengths[d], i))
        out[i].append(d)
    return sorted((x for x in out if x), key=lambda x: -sum(lengths[d] for d in x))


class Packed:
    """Documents as lanes: next (steps, lanes) holds the symbols to predict; a lane's documents follow each other."""

    def __init__(self, docs: list[np.ndarray], most: int = LANES):
        self.lanes = lanes([len(d) for d in docs], most)
        self.long = np.array([sum(len(docs[d]) for d in x) for x in self.lanes], np.int64)
        self.next = np.zeros((int(self.long.max()) if len(self.long) else 0, len(self.lanes)), np.int64)
        for i, x in enumerate(self.lanes):
            self.next[: self.long[i], i] = np.concatenate([docs[d] for d in x])
        self.docs = docs

    def windows(self, size: int):
        """(first step, inputs, targets, mask) of each window, of the lanes that reach it."""
        steps = len(self.next)
        for t in range(0, steps, size):
            live = int((self.long > t).sum())
            y = self.next[t : t + size, :live]
            before = self.next[t - 1, :live] if t else np.full(live, END)
            yield t, np.vstack([before[None], y[:-1]]), y, np.arange(t, t + len(y))[:, None] < self.long[None, :live]

    def sums(self, by_token: np.ndarray) -> np.ndarray:
        out = np.zeros(len(self.docs))
        for i, x in enumerate(self.lanes):
            ends = np.cumsum([len(self.docs[d]) for d in x])
            out[x] = np.add.reduceat(by_token[: self.long[i], i].astype(np.float64), np.r_[0, ends[:-1]])
        return out


def forward(p, x, h, keep=None):
    """States (T, B, H) after the inputs x (T, B) from state h (B, H); an input END starts a new text.
    Gates and states are bounded by x / (1 + |x|), which costs a fraction of tanh. Within, a text
    is a column, so that each gate's numbers lie together."""
    w, u, _, _, constants, vectors, _ = p
    n = HIDDEN
    states = np.empty((len(x), n, x.shape[1]), vectors.dtype)
    few = len(vectors) < 2 * x.size
    table = vectors @ w + constants if few else None
    ut = np.ascontiguousarray(u.T)
    h = np.ascontiguousarray(h.T)
    fresh = x == END
    anew = fresh.any(axis=1)
    for t in range(len(x)):
        if anew[t]:
            h = h * ~fresh[t]
        a = ut @ h
        g = np.ascontiguousarray((table.take(x[t], axis=0) if few else vectors.take(x[t], axis=0) @ w + constants).T)
        zr = g[: 2 * n]
        zr += a[: 2 * n]
        size = np.abs(zr)
        size += 1
        zr /= size
        zr *= 0.5
        zr += 0.5
        new = g[2 * n :]
        new += zr[n:] * a[2 * n :]
        size = np.abs(new)
        size += 1
        new /= size
        after = states[t]
        np.subtract(h, new, out=after)
        after *= zr[:n]
        after += new
        if keep is not None:
            keep.append((h, zr, new, a[2 * n :]))
        h = after
    return np.ascontiguousarray(states.transpose(0, 2, 1))


def predict(p, states):
    """Log-probabilities of classes (T, B, C), natural."""
    logits = states @ p[2] + p[3]
    logits -= logits.max(axis=-1, keepdims=True)
    return logits - np.log(np.exp(logits).sum(axis=-1, keepdims=True))


def softmax(s, w, constants, y):
    """(log-probability of y (n) from states s (n, H); unscaled odds (n, choices); their factors by choice; their totals)."""
    odds = s @ w
    at = np.arange(len(y))
    logp = odds[at, y] + constants[y]
    if len(w) * np.abs(w).max() + np.abs(constants).max() < 60:  # states are within -1 and 1: nothing overflows
        by = np.exp(constants)
    else:
        odds += constants
        most = odds.max(axis=1, keepdims=True)
        odds -= most
        logp -= most[:, 0]
        by = np.ones_like(constants)
    np.exp(odds, out=odds)
    total = odds @ by
    return logp - np.log(total), odds, by, total


def slopes(s, w, odds, by, total, weight):
    """What all choices, chosen or not, add to the gradients of s, w and the constants: weight times probability."""
    share = weight / total
    mine = np.concatenate([s * share[:, None], share[:, None]], axis=1)
    d_w = (odds.T @ mine) * by[:, None]
    return (odds @ (w * by).T) * share[:, None], d_w[:, :-1], d_w[:, -1]


def by_row(rows: np.ndarray, values: np.ndarray):
    """Distinct rows (below 65536), ascending, and the sums of their values."""
    order = np.argsort(rows.astype(np.uint16), kind="stable")
    rows = rows.take(order)
    begin = np.flatnonzero(np.r_[True, rows[1:] != rows[:-1]])
    return rows[begin], np.add.reduceat(values.take(order, axis=0), begin)


def gradients(p, x, y, mask, h, words: Words | None = None, inner: list | None = None):
    """(loss per token, gradients, last state) of one window; what came before the window gets no gradient.
    Those of the symbols go to `inner` as (rows, of vectors, of constants or None), as few rows have any."""
    keep: list = []
    states = forward(p, x, h, keep)
    inner = [] if inner is None else inner
    n = HIDDEN
    steps, width = x.shape
    count = max(mask.sum(), 1)
    s, y, weight = states.reshape(-1, n), y.ravel(), (mask.ravel() / count).astype(states.dtype)
    classes = y if words is None else words.of.take(y)
    loss = 0.0
    d_states, d_out, d_bias = np.empty_like(s), np.zeros_like(p[2]), np.zeros_like(p[3])
    for i in range(0, len(s), 1024):  # what the cache holds
        part = slice(i, i + 1024)
        logp, *found = softmax(s[part], p[2], p[3], classes[part])
        loss -= float(logp @ weight[part])
        d_states[part], d_w, d_c = slopes(s[part], p[2], *found, weight[part])
        d_out += d_w.T
        d_bias += d_c
    own = np.concatenate([s * weight[:, None], weight[:, None]], axis=1)
    chosen, d_chosen = by_row(classes, own)
    d_out[:, chosen] -= d_chosen[:, :-1].T
    d_bias[chosen] -= d_chosen[:, -1]
    d_chosen = np.ascontiguousarray(p[2].T).take(classes, axis=0)
    d_chosen *= weight[:, None]
    d_states -= d_chosen
    if words is not None:
        at, cut = words.groups(y)
        sorted_s, sorted_y, sorted_weight, back_s = s.take(at, axis=0), y.take(at), weight.take(at), np.empty((len(at), n), s.dtype)
        chosen, d_chosen = by_row(sorted_y, own.take(at, axis=0)) if len(at) else (at, own[:0])
        ends = np.searchsorted(chosen, words.first)
        for c in np.flatnonzero(np.diff(cut)).tolist():
            a, b, i, j = words.first[c], words.first[c + 1], cut[c], cut[c + 1]
            w = p[5][a:b].T
            logp, *found = softmax(sorted_s[i:j], w, p[6][a:b], sorted_y[i:j] - a)
            loss -= float(logp @ sorted_weight[i:j])
            back_s[i:j], d_w, d_c = slopes(sorted_s[i:j], w, *found, sorted_weight[i:j])
            rows = chosen[ends[c] : ends[c + 1]] - a
            d_w[rows] -= d_chosen[ends[c] : ends[c + 1], :-1]
            d_c[rows] -= d_chosen[ends[c] : ends[c + 1], -1]
            inner.append((slice(a, b), d_w, d_c))
        d_chosen = p[5].take(sorted_y, axis=0)
        d_chosen *= sorted_weight[:, None]
        back_s -= d_chosen
        d_states[at] += back_s
    d_states = np.ascontiguousarray(d_states.reshape(steps, width, n).transpose(0, 2, 1))
    d_read = np.empty_like(states)
    d_w, d_u, d_constants = np.zeros_like(p[0]), np.zeros_like(p[1]), np.zeros_like(p[4])
    back = np.zeros((n, width), s.dtype)
    fresh = x == END
    anew = fresh.any(axis=1)
    for t in range(steps - 1, -1, -1):
        before, zr, new, an = keep[t]
        z, r = zr[:n], zr[n:]
        dh = d_states[t]
        dh += back
        slope = zr - 0.5  # of both gates: 2 (1/2 - |g - 1/2|) squared
        np.abs(slope, out=slope)
        np.subtract(0.5, slope, out=slope)
        slope *= slope
        slope *= 2
        d = np.empty((3 * n, width), s.dtype)
        dn = d[2 * n :]
        np.abs(new, out=dn)
        np.subtract(1, dn, out=dn)
        dn *= dn
        dn *= dh
        dn *= 1 - z
        back = dh * z
        dh *= before - new
        np.multiply(dh, slope[:n], out=d[:n])
        np.multiply(dn, an, out=d[n : 2 * n])
        d[n : 2 * n] *= slope[n:]
        d_w += p[5].take(x[t], axis=0).T @ d.T
        d_read[t] = d.T @ p[0].T
        d_constants += d.sum(axis=1)
        dn *= r
        d_u += before @ d.T
        back += p[1] @ d
        if anew[t]:
            back *= ~fresh[t]
    inner.append((*by_row(x.ravel(), d_read.reshape(-1, n)), None))
    return loss, [d_w, d_u, d_out, d_bias, d_constants], states[-1]


def train(p, docs: list[np.ndarray], rate: float, most: int = LANES, words: Words | None = None) -> list[float]:
    """Changes p by Adam steps over the documents' windows, some hundreds or more; returns the losses.
    Symbols, of which a window touches some, take steps by the root of their rows' summed squares."""
    packed = Packed(docs, max(8, min(most, sum(map(len, docs)) // (WINDOW * 400))))
    dense = p[:5]
    m, v = [np.zeros_like(x) for x in dense], [np.zeros_like(x) for x in dense]
    squares, constant_squares = np.ones(len(p[5]), np.float32), np.ones(len(p[5]), np.float32)
    h, losses = None, []
    for k, (_, x, y, mask) in enumerate(packed.windows(WINDOW), 1):
        h = np.zeros((x.shape[1], HIDDEN), np.float32) if h is None else h[: x.shape[1]]
        inner: list = []
        loss, grads, h = gradients(p, x, y, mask, h, words, inner)
        losses.append(loss)
        size = np.sqrt(sum(float((g * g).sum()) for g in grads))
        scale = np.float32(min(1, 1 / max(size, 1e-9)))
        for i, g in enumerate(grads):
            g = g * scale
            m[i] += np.float32(0.1) * (g - m[i])
            v[i] += np.float32(0.01) * (g * g - v[i])
            p[i] -= np.float32(rate) * (m[i] / (1 - np.float32(0.9) ** k)) / (np.sqrt(v[i] / (1 - np.float32(0.99) ** k)) + np.float32(1e-6))
        tokens, by = np.float32(mask.sum()), np.float32(5 * rate)
        for rows, g, constants in inner:
            g *= tokens
            squares[rows] += np.einsum("ij,ij->i", g, g) / np.float32(HIDDEN)
            p[5][rows] -= g * (by / np.sqrt(squares[rows]))[:, None]
            if constants is not None:
                constants *= tokens
                constant_squares[rows] += constants * constants
                p[6][rows] -= by * constants / np.sqrt(constant_squares[rows])
    return losses


def log_probability(p, docs: list[np.ndarray], most: int = LANES, words: Words | None = None) -> np.ndarray:
    """log10 of each document's probability as a sequence of symbols."""
    packed = Packed(docs, most)
    found = np.zeros(packed.next.shape, np.float32)
    h = None
    for t, x, y, _ in packed.windows(WINDOW):
        h = np.zeros((x.shape[1], HIDDEN), np.float32) if h is None else h[: x.shape[1]]
        states = forward(p, x, h)
        h = states[-1]
        s, flat = states.reshape(-1, HIDDEN), y.ravel()
        classes = flat if words is None else words.of[flat]
        logp = np.concatenate([softmax(s[i : i + 1024], p[2], p[3], classes[i : i + 1024])[0] for i in range(0, len(s), 1024)])
        if words is not None:
            at, cut = words.groups(flat)
            sorted_s, sorted_y, more = s[at], flat[at], np.empty(len(at), np.float32)
            for c in np.flatnonzero(np.diff(cut)).tolist():
                a, b, i, j = words.first[c], words.first[c + 1], cut[c], cut[c + 1]
                more[i:j] = softmax(sorted_s[i:j], p[5][a:b].T, p[6][a:b], sorted_y[i:j] - a)[0]
            logp[at] += more
        found[t : t + len(y), : x.shape[1]] = logp.reshape(y.shape)
    return packed.sums(found) / np.log(10)


def chunks(batches, most: int):
    """Lists of (values of the row before the last column, symbols) with about `most` symbols each."""
    held, total = [], 0
    for batch in batches:
        n = batch.num_columns - 1
        keys = zip(*(batch.column(i).to_pylist() for i in range(n)), strict=True) if n else [()] * batch.num_rows
        for key, symbols in zip(keys, batch.column(n).to_pylist(), strict=True):
            held.append((key, np.frombuffer(symbols, np.uint16)))
            total += len(held[-1][1])
            if total >= most:
                yield held
                held, total = [], 0
    if held:
        yield held


def count_words(docs: DataFrame, text: str = "text") -> DataFrame:
    """(word, c): occurrences of every word in all rows of docs; each task sums before the exchange."""

    def run(batches):
        import pyarrow as pa

        def rows(counts):
            pairs = list(counts.items())
            for i in range(0, len(pairs), 50_000):
                part = pairs[i : i + 50_000]
                yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in part], pa.binary()), pa.array([c for _, c in part], pa.int64())], ["word", "c"])

        counts: Counter = Counter()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                for t in batch.column(0).slice(at, 256).to_pylist():
                    counts.update(split(t))
                if len(counts) > 600_000:
                    yield from rows(counts)
                    counts = Counter()
        yield from rows(counts)

    return docs.select(text).mapInArrow(run, "word binary, c bigint").groupBy("word").agg(F.sum("c").alias("c"))


def code(docs: DataFrame, vocabulary: Vocabulary, keep: list[str], text: str = "text") -> DataFrame:
    """Every row's text as symbols, written to the shared folder: the columns `keep` as _k0, _k1, ..., a digest of
    the text, its tokens and known head words, their log10 shares, rare words with their counts, and the symbols.
    Texts are split twice, to count and here; training and scoring read symbols."""
    spark = docs.sparkSession
    sent = spark.sparkContext.broadcast(vocabulary)
    keys = [f"_k{i}" for i in range(len(keep))]
    named = docs.select(*[F.col(c).alias(k) for c, k in zip(keep, keys, strict=True)], F.xxhash64(text).alias("digest"), F.col(text).alias("_text"))
    new = "n_tokens bigint, known bigint, base double, within double, rare array<binary>, times array<int>, symbols binary"
    schema = StructType([*named.schema.fields[:-1], *StructType.fromDDL(new).fields])

    def run(batches):
        import pyarrow as pa

        v = sent.value
        n = len(v.number)
        to = to_arrow_schema(schema)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                rows = []
                for t in part.column(part.num_columns - 1).to_pylist():
                    words = split(t)
                    ids = v.read(words)
                    rare = Counter([words[i] for i in np.flatnonzero(ids == n + 1).tolist()])
                    known = int(((ids > END) & (ids <= n)).sum()) + (v.ends > 0)
                    rows.append((len(ids), known, float(v.base.take(ids).sum()), float(v.within.take(ids).sum()), list(rare), list(rare.values()), v.symbol.take(ids).tobytes()))
                columns = [part.column(i).cast(to.field(i).type) for i in range(part.num_columns - 1)]
                columns += [pa.array(c, to.field(len(columns) + i).type) for i, c in enumerate(zip(*rows, strict=True))]
                yield pa.RecordBatch.from_arrays(columns, schema=to)

    return stored(named.mapInArrow(run, schema))


def fit_round(coded: DataFrame, words: Words, p: list[np.ndarray], rate: float) -> list[np.ndarray]:
    """The parameters after training from p on all rows of coded texts: the tasks' mean, by tokens.
    Blocks of parameters are added up as they come, so what a task or the driver holds doesn't grow."""
    spark = coded.sparkSession
    sent = spark.sparkContext.broadcast((words, p))

    def run(batches):
        import pyarrow as pa

        words, p = sent.value
        for held in chunks(batches, CHUNK):
            own = [x.copy() for x in p]
            train(own, [d for _, d in held], rate, words=words)
            n = float(sum(len(d) for _, d in held))
            flat = np.concatenate([x.ravel() for x in own]).astype(np.float32)
            blocks = [flat[i : i + BLOCK].tobytes() for i in range(0, len(flat), BLOCK)]
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(blocks))), pa.array(blocks, pa.binary()), pa.array(np.full(len(blocks), n))], ["block", "v", "n"])

    def add(batches):
        import pyarrow as pa

        sums: dict[int, list] = {}
        for batch in batches:
            for block, v, n in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                held = sums.setdefault(block, [0.0, 0.0])
                held[0] = held[0] + np.frombuffer(v, np.float32).astype(np.float64) * n
                held[1] += n
        means = [(v / n).astype(np.float32).tobytes() for v, n in sums.values()]
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int64()), pa.array(means, pa.binary())], ["block", "v"])

    blocks = coded.select("symbols").mapInArrow(run, "block bigint, v binary, n double")
    rows = blocks.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "block").mapInArrow(add, "block bigint, v binary").orderBy("block").collect()
    if not rows:
        return p
    flat = np.concatenate([np.frombuffer(r.v, np.float32) for r in rows])
    sizes = np.cumsum([x.size for x in p])[:-1]
    return [a.reshape(x.shape) for a, x in zip(np.split(flat, sizes), p, strict=True)]


class Model:
    def __init__(self, vocabulary: Vocabulary, p: list[np.ndarray], counts: DataFrame):
        self.vocabulary, self.p, self.counts = vocabulary, p, counts


def vocabulary_of(train_docs: DataFrame, text: str = "text", head: int = HEAD) -> tuple[Vocabulary, DataFrame]:
    """The vocabulary of all rows, and the table of all words' counts."""
    counts = stored(count_words(train_docs, text))
    total, distinct = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    ends = train_docs.count()
    # the largest counts, down to a step of their size at which at most `head` words remain
    step = F.floor(F.log2("c") * 16)
    sizes, least, held = counts.groupBy(step.alias("s")).count().orderBy(F.desc("s")).collect(), None, 0
    for r in sizes:
        held += r["count"]
        if held > head or r.s < 1:  # words seen once stand for those not seen at all
            break
        least = r.s
    top = counts.where(step >= least).collect() if least is not None else []
    return Vocabulary(sorted(((bytes(r.word), r.c) for r in top), key=lambda x: (-x[1], x[0])), total + ends, distinct + (ends > 0), ends), counts


def trained(coded: DataFrame, part: str, vocabulary: Vocabulary) -> list[np.ndarray]:
    """part: a column of coded with numbers, of which 0 and the others make the two rounds."""
    p = start(vocabulary.prior, words=vocabulary.words)
    p = fit_round(coded.where(F.col(part) == 0), vocabulary.words, p, 0.02)
    return fit_round(coded.where(F.col(part) != 0), vocabulary.words, p, 0.005)


def fit(train_docs: DataFrame, part: str, text: str = "text", head: int = HEAD) -> Model:
    vocabulary, counts = vocabulary_of(train_docs, text, head)
    coded = code(train_docs, vocabulary, [part], text)
    p = trained(coded, "_k0", vocabulary)
    drop_stored(coded)
    return Model(vocabulary, p, counts)


def score(docs: DataFrame, model: Model, keep: list[str], text: str = "text") -> DataFrame:
    """The columns `keep` (orderable) with n_tokens, n_known, base_score and score of every row."""
    return score_coded(code(docs, model.vocabulary, keep, text), model, keep)


def score_coded(coded: DataFrame, model: Model, keep: list[str]) -> DataFrame:
    spark = coded.sparkSession
    sent = spark.sparkContext.broadcast((model.vocabulary.words, model.p))
    keys = [f"_k{i}" for i in range(len(keep))]
    named = coded.select(*keys, "digest", "n_tokens", "known", "base", "within", "symbols")
    schema = StructType([*named.schema.fields[:-2], *StructType.fromDDL("score double").fields])

    def run(batches):
        import pyarrow as pa

        words, p = sent.value
        to = to_arrow_schema(schema)
        for held in chunks(batches, CHUNK):
            logp = log_probability(p, [ids for _, ids in held], words=words)
            rows = [(*key[:-1], key[-1] + x) for (key, _), x in zip(held, logp.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(c, to.field(i).type) for i, c in enumerate(zip(*rows, strict=True))], schema=to)

    v = model.vocabulary
    whole = named.mapInArrow(run, schema).withColumns({"m": F.lit(0).cast("bigint"), "c": F.lit(0).cast("bigint")})
    rare = coded.select(*keys, "digest", F.explode(F.arrays_zip("rare", "times")).alias("r"))
    met = rare.select(*keys, "digest", F.col("r.rare").alias("word"), F.col("r.times").cast("bigint").alias("m")).join(model.counts, "word", "left")
    met = met.select(*keys, "digest", "m", F.coalesce("c", F.lit(0)).alias("c"))
    c, m = F.col("c"), F.col("m")
    # equal rows fall together here: their rare words are summed over all of them
    sums = whole.unionByName(met, allowMissingColumns=True).groupBy(*keys, "digest").agg(
        F.count("n_tokens").alias("rows"),
        F.max("n_tokens").alias("n_tokens"),
        F.max("known").alias("known"),
        F.sum(F.when(c > 0, m).otherwise(0)).alias("rare_known"),
        F.min("base").alias("base"),
        F.min("score").alias("head"),
        F.sum(m * F.log10((c + 1) / F.lit(float(v.total + v.distinct + 1)))).alias("rare_base"),
        F.sum(m * F.log10((c + 1) / F.lit(float(v.rare_total + v.rare_distinct + 1)))).alias("rare_score"),
    )
    n = F.col("rows")
    out = sums.withColumn("_copy", F.explode(F.sequence(F.lit(1), n)))
    return out.select(*[F.col(k).alias(k2) for k, k2 in zip(keys, keep, strict=True)], "n_tokens", (F.col("known") + F.col("rare_known") / n).cast("long").alias("n_known"), (F.col("base") + F.col("rare_base") / n).alias("base_score"), (F.col("head") + F.col("rare_score") / n).alias("score"))


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    docs = docs.withColumn("part", F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 7, F.lit(0)))
    docs = docs.withColumn("held_out", F.col("part") == 2)
    vocabulary, counts = vocabulary_of(docs.where("not held_out"))
    keep = ["doc_id", "held_out", "part"]
    coded = code(docs, vocabulary, keep)
    model = Model(vocabulary, trained(coded.where("not _k1"), "_k2", vocabulary), counts)
    scored = score_coded(coded, model, keep)
    return scored.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(vocabulary.total).cast("long").alias("train_tokens"), "base_score", "score")
