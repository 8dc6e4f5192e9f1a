import hashlib
import re

import pytest

from plantrace.llm import decontaminate
from plantrace.llm.common import table


def slow(docs, items):
    def words(t):
        return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))

    windows = {}
    for i, t in items:
        w = words(t)
        if i is not None and w:
            n = min(10, len(w))
            for k in range(len(w) - n + 1):
                windows.setdefault(tuple(w[k : k + n]), set()).add(i)
    sizes = {len(w) for w in windows}
    out = []
    for d, t in docs:
        w = words(t)
        hit, found = set(), set()
        for n in sizes:
            for k in range(len(w) - n + 1):
                if (x := tuple(w[k : k + n])) in windows:
                    hit.update(range(k, k + n))
                    found |= windows[x]
        ids = ",".join(sorted(map(str, found)))
        out.append((d, len(w), len(hit), len(found), hashlib.sha256(ids.encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


def test_query(spark):
    sf = "/root/testdata/sf0.01"
    docs = [(r.doc_id, r.text) for r in table(spark, sf, "documents").collect()]
    items = [(r.item_id, r.text) for r in table(spark, sf, "benchmark").collect()]
    got = sorted((tuple(r) for r in decontaminate.op1(spark, sf).collect()), key=str)
    assert got == slow(docs, items) and any(g[5] for g in got) and not all(g[5] for g in got)


@pytest.mark.parametrize("block_words", [1, 12, 1000])
def test_edges(spark, block_words):
    long = " ".join(f"w{i}" for i in range(14))
    items = [(1, "A b, c"), (2, None), (3, ""), (None, "x y"), (10, long), (10, long), (9, "é"), (11, "a a a a a a a a a a a"), (12, "b c d")]
    docs = [(1, "z a-b c d"), (2, None), (3, ""), (4, f"q {long.upper()} q {long}"), (4, "a " * 23), (5, "É é"), (5, "É é"), (None, "a b"), (6, "x y")]
    d = spark.createDataFrame([(*x, 1, "h") for x in docs], "doc_id long, text string, n_words int, hits string").drop("n_words", "hits")
    i = spark.createDataFrame(items, "item_id long, text string")
    found = decontaminate.find(d, i, block_words=block_words, keep=["doc_id"]).collect()
    got = sorted(((r.doc_id, r.n_words, r.n_hit, len(r["items"]), hashlib.sha256(",".join(map(str, r["items"])).encode()).hexdigest(), r.n_hit > 0) for r in found), key=str)
    assert got == slow(docs, items)


def test_empty_and_clashing(spark):
    d = spark.createDataFrame([(1, "a b c", 7, "x"), (2, "c", 8, "y")], "doc_id long, text string, n_words int, hits string")
    i = spark.createDataFrame([(1, "a b")], "item_id long, text string")
    kept = decontaminate.clean(d, i)
    assert kept.columns == d.columns and [r.n_words for r in kept.collect()] == [8]
    assert decontaminate.clean(d, i.limit(0)).count() == 2
    assert decontaminate.clean(d.limit(0), i).count() == 0
