import random
import re

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from plantrace.llm import simhash
from plantrace.llm.common import table


def slow_fingerprint(text):
    words = [w for w in re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))]
    if not words:
        return 0
    s = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [" ".join(words)]
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def slow_groups(fps):
    """Of (id, fingerprint) rows: the least id of each row's component."""
    todo, label = set(range(len(fps))), {}
    while todo:
        stack, seen = [todo.pop()], []
        while stack:
            i = stack.pop()
            seen.append(i)
            near = {j for j in todo if (fps[i][1] ^ fps[j][1]).bit_count() <= 3}
            todo -= near
            stack += near
        least = min(fps[i][0] for i in seen)
        label |= {i: least for i in seen}
    return sorted((fps[i][0], least) for i, least in label.items())


def test_fingerprint():
    for t in [None, "", " \n", "One", "a B", "a b c", "Ää É\x0bx y\x1cz  w " * 5, "the same " * 400]:
        assert simhash.fingerprint(t) % 2**64 == slow_fingerprint(t)
    assert simhash.fingerprint("x y z q") == np.array([slow_fingerprint("x y z q")], np.uint64).view(np.int64)[0]


def test_every_close_pair_meets():
    rng = random.Random(5)
    for _ in range(300):
        x = rng.getrandbits(32)
        for b in [None, *range(32)]:
            y = x if b is None else x ^ 1 << b
            (hx, hy), at, other = simhash.anchors(np.array([x, y], np.uint64))
            met = {hx} | {int(o) for i, o in zip(at, other) if i == 0}
            back = {hy} | {int(o) for i, o in zip(at, other) if i == 1}
            assert hx == hy or (hy in met if hy < hx else hx in back)


@pytest.mark.parametrize("most_homes", [2000, 3])
def test_components_of_random_points(spark, most_homes):
    rng = random.Random(1)
    points = [rng.getrandbits(64) for _ in range(150)]
    for _ in range(250):
        p = rng.choice(points)
        for _ in range(rng.randint(0, 4)):
            p ^= 1 << rng.randrange(64)
        points.append(p)
    rows = list(enumerate(points))
    signed = np.array(points, np.uint64).view(np.int64).tolist()
    df = spark.createDataFrame([(i, s) for i, (_, s) in enumerate(zip(points, signed))], "doc_id long, fp long")
    found = simhash.components(simhash.links(df.select("fp").distinct(), most_homes=most_homes))
    out = df.join(found, df.fp == found.node, "left").withColumn("r", F.coalesce("root", "fp"))
    least = out.groupBy("r").agg(F.min("doc_id").alias("c"))
    assert sorted((r.doc_id, r.c) for r in out.join(least, "r").collect()) == slow_groups(rows)


def test_query(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents").collect()
    got = simhash.op5(spark, "/root/testdata/sf0.01").collect()
    fps = {d.doc_id: slow_fingerprint(d.text) for d in docs}
    assert {r.doc_id: int(r.fingerprint, 16) for r in got} == fps and all(len(r.fingerprint) == 16 for r in got)
    assert sorted((r.doc_id, r.component_id) for r in got) == slow_groups(list(fps.items()))


def test_edges_of_input(spark):
    df = spark.createDataFrame([(None, "a b c d", 1), (5, "a b c d", 1), (5, "a b c d", 1), (2, "A b  C d", 2), (7, None, 3), (8, "", 4), (9, "quite another text it is", 5)], "doc_id long, text string, fp int")
    got = sorted((r.doc_id or 0, r.component_id) for r in simhash.near_duplicates(df).collect())
    assert got == [(0, 2), (2, 2), (5, 2), (5, 2), (7, 7), (8, 7), (9, 9)]
    kept = simhash.keep_one(df)
    assert kept.columns == df.columns
    assert sorted((r.doc_id, r.text, r.fp) for r in kept.collect()) == [(2, "A b  C d", 2), (7, None, 3), (9, "quite another text it is", 5)]
    assert simhash.near_duplicates(df.limit(0)).count() == 0
