import numpy as np
import pytest

from plantrace.llm import toxicity
from plantrace.llm.common import table


def test_held_out_accuracy(spark):
    """Fitted on some labelled rows, right on the others."""
    sf = "/root/testdata/sf0.1"
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    model = toxicity.fit(docs, labels.where("doc_id % 3 > 0"))
    got = {r.doc_id: r for r in toxicity.score(docs, model, ["doc_id"]).collect()}
    assert len(got) == docs.count()
    held = [(got[x.doc_id].is_toxic, x.toxic) for x in labels.where("doc_id % 3 = 0").collect()]
    bad = np.mean([g for g, t in held if t == 1])
    good = np.mean([g for g, t in held if t == 0])
    assert bad >= 0.85 and good <= 0.005, (bad, good)  # words of the lesser languages are in few rows here


def test_later_models_use_out_of_fold_probabilities():
    rng = np.random.default_rng(0)
    x = (rng.random((600, 5)) < 0.4).astype(np.float32)
    a = x[:, 0] * x[:, 1]
    y = np.stack([a, a], axis=1).astype(np.float32)
    chain = toxicity.Chain(x, y)
    assert len(chain.models[1]) == len(chain.models[0]) + 1 and chain.models[1][-2] > 0
    inside = [chain.probabilities(np.flatnonzero(r)) for r in x]
    assert np.mean((np.array(inside)[:, 1] > 0.5) == (a > 0)) > 0.9
    assert not np.allclose(np.array(inside)[:, 0], chain.out_of_fold[:, 0])


def test_edges(spark):
    d = spark.createDataFrame([(i, f"you idiot number {i}" if i % 2 else f"kind words number {i}", "x") for i in range(40)] + [(None, None, "y"), (50, "", "y"), (50, "", "y")], "doc_id long, text string, p_toxic string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(30)] + [(31, None), (None, 1), (99, 1)], "doc_id long, toxic int")
    kept = toxicity.keep_civil(d, labels)
    assert kept.columns == d.columns
    rows = kept.collect()
    assert sorted(r.doc_id for r in rows if r.doc_id is not None) == [*range(0, 40, 2), 50, 50] and len(rows) == 23
    assert toxicity.keep_civil(d.limit(0), labels).count() == 0
    assert toxicity.keep_civil(d, labels.limit(0)).count() == 43
