import hashlib
import random

import duckdb
import pytest

from plantrace.llm import substrings


def slow(docs, size=13):
    words = [(d, (t or "").split()) for d, t in docs]
    first = {}
    for d, w in words:
        if d is not None:
            for i in range(len(w) - size + 1):
                k = tuple(w[i : i + size])
                first[k] = min(first.get(k, d), d)
    out = []
    for d, w in words:
        gone = set()
        if d is not None:
            for i in range(len(w) - size + 1):
                if first[tuple(w[i : i + size])] < d:
                    gone.update(range(i, i + size))
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        out.append((d, len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("chunk", [100, 1_000_000])
def test_random(spark, chunk, monkeypatch):
    monkeypatch.setattr(substrings, "CHUNK", chunk)
    rng = random.Random(2)
    passages = [" ".join(rng.choices("abcdefghij", k=rng.randint(10, 40))) for _ in range(12)]
    docs = [(rng.randint(1, 60), " \n".join(rng.choice([rng.choice(passages), " ".join(rng.choices("abcdefghijkl", k=9))]) for _ in range(rng.randint(0, 6)))) for _ in range(90)]
    docs += [(None, docs[0][1]), (7, None), (8, ""), docs[3], docs[3], (1000, "same same " * 30), (1001, "same same " * 30)]
    df = spark.createDataFrame([(*d, 1) for d in docs], "doc_id long, text string, n_words int").repartition(5)
    got = sorted(((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in substrings.without(df.drop("n_words"), keep=["doc_id"]).collect()), key=str)
    assert got == slow(docs)
    checked = substrings.spans(df, verify=True)
    assert sorted(map(str, checked.collect())) == sorted(map(str, substrings.spans(df).collect())) and checked.count() > 10


def test_false_sources_are_found_out(spark, monkeypatch):
    """Minimisers and windows compare by so few bits that some have a false source; the result is the same."""
    monkeypatch.setattr(substrings, "EDGE_BITS", (1 << 6) - 1)
    rng = random.Random(4)
    passages = [" ".join(rng.choices("abcdefghij", k=rng.randint(13, 20))) for _ in range(2)]
    docs = [(i, " ".join([" ".join(rng.choices("klmnopqrst", k=9)), rng.choice(passages), " ".join(rng.choices("klmnop", k=5))])) for i in range(7)] + [(3, "another text of a known document " * 3)]
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(3)
    calls = []
    exact = substrings.exact
    monkeypatch.setattr(substrings, "exact", lambda *a: calls.append(1) or exact(*a))
    got = sorted((tuple(r) for r in substrings.without(df, keep=["doc_id"], texts=False).collect()), key=str)
    assert got == slow(docs) and calls and sum(g[2] for g in got) > 25


def test_keys_of_other_types_and_clashing_names(spark):
    text = " ".join("abcdefghijklmnopqrst")
    rows = [("b10", text, 1, "x", 5), ("a9", "zz " + text, 2, "y", 6), (None, text, 3, "z", 7), ("c", text + " zz", 4, "w", 8)]
    df = spark.createDataFrame(rows, "id string, body string, _doc int, kept string, n_words int").repartition(2)
    out = substrings.without(df, key="id", text="body")
    assert out.columns == ["id", "body", "_doc", "n_words", "n_removed", "kept", "kept_sha256"]
    got = {r.id: (r._doc, r.n_words, r.n_removed, r.kept) for r in out.collect()}
    assert got == {"a9": (2, 21, 0, "zz " + text), "b10": (1, 20, 20, ""), "c": (4, 21, 20, "zz"), None: (3, 20, 0, text)}


def test_query(spark):
    sf = "/root/testdata/sf0.01"
    got = sorted(tuple(r) for r in substrings.op6(spark, sf).collect())
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{sf}/documents.parquet'")
    assert got == sorted(con.execute(substrings.OP6_SQL).fetchall()) and sum(g[2] for g in got) > 1000


def test_empty(spark):
    assert substrings.without(spark.createDataFrame([], "doc_id long, text string")).count() == 0
