import re

import corpus_pipeline
from plantrace.llm import bpe, surrogates
from plantrace.llm.common import table
from tests.llm.test_decontaminate import slow as slow_hits
from tests.llm.test_simhash import slow_fingerprint, slow_groups

SF = "/root/testdata/sf0.01"


def test_stages_and_run(spark):
    docs = table(spark, SF, "documents")
    toxic = {r.doc_id for r in table(spark, SF, "labels").where("toxic = 1").collect()}
    items = [(r.item_id, r.text) for r in table(spark, SF, "benchmark").collect()]
    kept = docs
    frames = []
    for name, stage in corpus_pipeline.STAGES:
        kept = stage(spark, kept, SF)
        frames.append(kept := kept.cache())
        if name != "encoding":
            assert kept.columns == docs.columns
    civil, one, clean, private, encoded = [f.collect() for f in frames]
    labelled = {r.doc_id for r in table(spark, SF, "labels").where("toxic = 0").collect()}
    ids = {r.doc_id for r in civil}
    assert len(ids & labelled) >= 0.99 * len(labelled) and len(ids & toxic) <= 0.6 * len(toxic)
    groups = slow_groups([(r.doc_id, slow_fingerprint(r.text)) for r in civil])
    assert sorted(r.doc_id for r in one) == sorted({c for _, c in groups})
    hit = {d for d, *_, bad in slow_hits([(r.doc_id, r.text) for r in one], items) if bad}
    assert hit and sorted(r.doc_id for r in clean) == sorted(r.doc_id for r in one if r.doc_id not in hit)
    texts = {r.doc_id: r.text for r in clean}
    assert {r.doc_id for r in private} == set(texts)
    for r in private:
        for old in re.findall(r"[\w.]+@[\w.]+\.com|\+1 \(\d{3}\) 555-\d{4}", texts[r.doc_id]):
            assert old not in r.text
        assert r.n_chars == len(r.text)
    assert any(r.text != texts[r.doc_id] for r in private)
    t = bpe.tokenizer(open(bpe.default_path(), encoding="utf-8").read())
    by = {r.doc_id: r.text for r in private}
    assert all(r.ids == t.encode(by[r.doc_id])[1] for r in encoded) and len(encoded) == len(private)
    again = {(r.doc_id, r.ids_sha256) for r in corpus_pipeline.run(spark, SF).collect()}
    assert again == {(r.doc_id, r.ids_sha256) for r in encoded}
    assert surrogates.KEY


def test_empty(spark):
    kept = table(spark, SF, "documents").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        kept = stage(spark, kept, SF)
    assert kept.count() == 0
