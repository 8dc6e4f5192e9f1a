import re
from collections import Counter

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from plantrace.llm import quality
from plantrace.llm.common import table


def slow(text):
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines = text.split("\n")
    dup = sum(bool(re.search(r"[^\x20\x09-\x0D]", x)) and x in lines[:i] for i, x in enumerate(lines))
    grams = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
    count, hit = Counter(grams), set()
    for i, g in enumerate(grams):
        if count[g] > 1:
            hit.update(range(i, i + 5))
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(hit)


@settings(max_examples=300, deadline=None)
@given(st.one_of(st.none(), st.lists(st.sampled_from(["a", "b", "É", "\n", "\x0b", "\x1c", "|", "c#", "a b a b a b", "\n\n", " "]), max_size=60).map(" ".join), st.text(max_size=40)))
def test_statistics(text):
    assert quality.statistics(text)[:5] == slow(text)


def test_query(spark):
    sf = "/root/testdata/sf0.01"
    got = {r.doc_id: r for r in quality.op3(spark, sf).collect()}
    docs = table(spark, sf, "documents").collect()
    assert len(got) == len(docs)
    for d in docs:
        r = got[d.doc_id]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == slow(d.text)
        assert r.base_failed == (r.n_words < 10 or 100 * r.n_repeat_words > 20 * r.n_words) and not (r.base_failed and r.kept)
    labels = table(spark, sf, "labels").collect()
    good = [got[x.doc_id].kept for x in labels if x.quality == 1]
    bad = [got[x.doc_id].kept for x in labels if x.quality == 0]
    assert np.mean(good) >= 0.97 and np.mean(bad) <= 0.4, (np.mean(good), np.mean(bad))


def test_paths_are_shorter_for_outliers():
    rng = np.random.default_rng(0)
    rows = np.concatenate([rng.normal(size=(2000, 3)), [[9, 9, 9]]])
    score = quality.Forest(rows).score(rows)
    assert score[-1] == score.max() and 0.3 < score[:-1].mean() < 0.55


def test_edges(spark):
    d = spark.createDataFrame([(None, None, 1.0), (1, "", 2.0), (2, "a b c d e f g h i j k", 3.0), (2, "a b c d e f g h i j k", 3.0)], "doc_id long, text string, score double")
    labels = spark.createDataFrame([(1, None), (None, 1), (2, 1), (99, 0)], "doc_id long, quality int")
    assert sorted(r.kept for r in quality.judge(d, labels).collect()) == [False, False, True, True]
    assert quality.judge(d.limit(0), labels).count() == 0
    assert quality.judge(d, labels.limit(0)).count() == 4
