import math
import re
import zlib
from collections import Counter

import numpy as np

from plantrace.llm import gru
from plantrace.llm.common import table


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def test_gradients_are_slopes():
    rng = np.random.default_rng(0)
    p = [x.astype(np.float64) for x in gru.start(np.zeros(gru.CLASSES))]
    x, y = rng.integers(0, 4, (5, 3)), rng.integers(0, 4, (5, 3))
    mask = rng.random((5, 3)) < 0.8
    h = np.zeros((3, gru.HIDDEN))
    loss, grads, _ = gru.gradients(p, x, y, mask, h)
    for i, g in enumerate(grads):
        for _ in range(12):
            at = tuple(rng.integers(0, s) for s in g.shape) if i else (int(rng.integers(0, 4)), int(rng.integers(0, g.shape[1])))
            moved = [q.copy() for q in p]
            moved[i][at] += 1e-2
            up = gru.gradients(moved, x, y, mask, h)[0]
            moved[i][at] -= 2e-2
            down = gru.gradients(moved, x, y, mask, h)[0]
            assert abs((up - down) / 2e-2 - g[at]) < 2e-4


def test_lanes_and_windows_do_not_change_a_score():
    rng = np.random.default_rng(1)
    docs = [np.r_[rng.integers(1, gru.CLASSES, int(n)), gru.END] for n in rng.integers(0, 70, 40)]
    p = gru.start(np.zeros(gru.CLASSES))
    together = gru.log_probability(p, docs, 7)
    for d, s in zip(docs, together, strict=True):
        x = np.r_[gru.END, d[:-1]][:, None]
        logp = gru.predict(p, gru.forward(p, x, np.zeros((1, gru.HIDDEN), np.float32)))[:, 0]
        assert abs(logp[np.arange(len(d)), d].sum() / math.log(10) - s) < 1e-3


def test_training_learns_a_pattern():
    docs = [np.array([1, 2, 3] * 20 + [gru.END]) for _ in range(200)]
    p = gru.start(np.log(np.full(gru.CLASSES, 1 / gru.CLASSES)))
    losses = gru.train(p, docs * 8, 0.02, 16)
    assert np.median(losses[-20:]) < 0.4 < 3 < losses[0]


def vocabulary(n=200):
    return gru.Vocabulary([(b"w%d" % i, 2 * n - i) for i in range(n)], 2 * n * n, n + 5, 10)


def test_gradients_of_words_are_slopes():
    v, rng = vocabulary(600), np.random.default_rng(3)
    p = [x.astype(np.float64) for x in gru.start(v.prior, words=v.words)]
    symbols = np.r_[0, 590:600, 601]
    x, y = rng.choice(symbols, (6, 5)), rng.choice(symbols, (6, 5))
    mask, h = np.ones((6, 5), bool), np.zeros((5, gru.HIDDEN))
    inner = []
    _, grads, _ = gru.gradients(p, x, y, mask, h, v.words, inner)
    vectors, constants = np.zeros_like(p[5]), np.zeros_like(p[6])
    for rows, g, c in inner:
        vectors[rows] += g
        if c is not None:
            constants[rows] += c
    loss = lambda: gru.gradients(p, x, y, mask, h, v.words, [])[0]
    for i, g in enumerate([*grads, vectors, constants]):
        for _ in range(12):
            at = tuple(rng.integers(0, s) for s in g.shape) if i < 5 else (int(rng.choice(symbols)), *[int(rng.integers(0, s)) for s in g.shape[1:]])
            p[i][at] += 1e-2
            up = loss()
            p[i][at] -= 2e-2
            down = loss()
            p[i][at] += 1e-2
            assert abs((up - down) / 2e-2 - g[at]) < 2e-4


def test_words_of_a_class_are_told_apart():
    """Order within a class counts, what follows a word is learned, and probabilities sum to one."""
    v, c = vocabulary(), 30
    v.words = gru.Words(np.minimum(np.arange(202), c), np.zeros(202))  # from symbol 30 on one class
    a, b, d = range(int(v.words.first[c]), int(v.words.first[c]) + 3)
    docs = [np.array([a, b, d] * 20 + [gru.END]) for _ in range(3200)]
    p = gru.start(v.prior, words=v.words)
    losses = gru.train(p, docs, 0.02, 16, v.words)
    assert np.median(losses[-20:]) < 0.5 < losses[0]
    s = gru.log_probability(p, [np.array([a, b, d, gru.END]), np.array([a, d, b, gru.END]), np.array([b, a, d, gru.END])], words=v.words)
    assert s[0] > s[1] + 1 and len({round(float(x), 3) for x in s}) == 3
    n = len(v.words.of)
    nexts = gru.log_probability(p, [np.array([a, i]) for i in range(n)], words=v.words) - gru.log_probability(p, [np.array([a])], words=v.words)
    assert abs((10**nexts).sum() - 1) < 1e-3


def test_words_beyond_the_learned_share_a_symbol(monkeypatch):
    """Every head word has one symbol; those of a bin share all of its probability by their counts."""
    monkeypatch.setattr(gru, "LEARNED", 50)
    n = 200
    v = vocabulary(n)
    symbols = v.symbol[v.read([b"w%d" % i for i in range(n)] + [b"?"])]
    assert symbols[:50].tolist() == list(range(1, 51)) and symbols[-1] == 0 and symbols[-2] == len(v.words.of) - 1
    assert sorted(set(symbols[50:n].tolist())) == list(range(51, 51 + gru.TAIL)) and (np.diff(v.words.of) >= 0).all()
    for s in set(symbols[50:n].tolist()):
        of = np.flatnonzero(symbols[:n] == s)
        share = 10 ** v.within[1 + of]
        assert abs(share.sum() - 1) < 1e-9 and math.isclose(share[0] / share[-1], (2 * n - of[0]) / (2 * n - of[-1]))
    p = gru.start(v.prior, words=v.words)
    one = gru.log_probability(p, [np.array([i]) for i in range(len(v.words.of))], words=v.words)
    assert abs((10**one).sum() - 1) < 1e-4


def test_a_learned_softmax_beats_counts_within_classes(monkeypatch):
    """Held-out texts whose words within a class depend on the word before: learned shares against fixed ones."""
    rng, found = np.random.default_rng(5), {}
    head = [(b"w%d" % i, 3000 - i) for i in range(400)]
    docs = [np.r_[np.stack([a := rng.integers(20, 400, 30), (a + 1 - 20) % 380 + 20], axis=1).ravel() + 1, gru.END] for _ in range(6000)]
    for learned in (400, 20):
        monkeypatch.setattr(gru, "LEARNED", learned)
        v = gru.Vocabulary(head, sum(c for _, c in head) + 10, 401, 10)
        coded = [v.symbol[d].astype(np.int64) for d in docs]
        p = gru.start(v.prior, words=v.words)
        gru.train(p, coded[:5500], 0.02, 64, v.words)
        held = gru.log_probability(p, coded[5500:], words=v.words).sum() + sum(v.within[d].sum() for d in docs[5500:])
        found[learned] = held / sum(map(len, docs[5500:]))
    assert found[400] > found[20] + 0.03


def test_query(spark):
    sf = "/root/testdata/sf0.01"
    docs = [(r.doc_id, words(r.text)) for r in table(spark, sf, "documents").collect()]
    held = {d: zlib.crc32(str(d).encode()) % 7 == 2 for d, _ in docs}
    counts = Counter(w for d, ws in docs if not held[d] for w in [*ws, None])
    n, v = sum(counts.values()), len(counts)
    got = {r.doc_id: r for r in gru.op4(spark, sf).collect()}
    assert len(got) == len(docs)
    for d, ws in docs:
        r, tokens = got[d], [*ws, None]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[d], len(tokens), sum(counts[t] > 0 for t in tokens), n)
        base = sum(math.log10((counts[t] + 1) / (n + v + 1)) for t in tokens)
        assert math.isclose(r.base_score, base, rel_tol=1e-9)
    better = [(r.score, r.base_score) for r in got.values() if r.held_out]
    assert sum(s for s, _ in better) > sum(b for _, b in better)


def test_edges(spark, monkeypatch):
    df = spark.createDataFrame([(None, None, 1), (1, "", 0), (2, "A b b", 1), (2, "a b b", 1), (2, "a b b", 1), (3, "zz q", 1)], "doc_id long, text string, part int")
    model = gru.fit(df.where("doc_id <> 3 or doc_id is null"), "part", head=1)
    rows = gru.score(df, model, ["doc_id"]).collect()
    assert sorted((r.doc_id or 0, r.n_tokens, r.n_known) for r in rows) == [(0, 1, 1), (1, 1, 1), (2, 4, 4), (2, 4, 4), (2, 4, 4), (3, 3, 1)]
    base = {r.doc_id: r.base_score for r in rows}
    assert math.isclose(base[2], math.log10(4 / 18) + 2 * math.log10(7 / 18) + math.log10(6 / 18)) and math.isclose(base[3], 2 * math.log10(1 / 18) + math.log10(6 / 18))
    empty = gru.fit(df.limit(0), "part")
    assert gru.score(df.limit(0), empty, ["doc_id"]).count() == 0
