import hashlib

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from plantrace.llm import bpe
from plantrace.llm.common import table

PATH = bpe.default_path()


@pytest.fixture(scope="module")
def both():
    from tokenizers import Tokenizer

    with open(PATH, encoding="utf-8") as f:
        return bpe.Tokenizer(f.read()), Tokenizer.from_file(PATH)


WORDS = st.lists(st.one_of(st.text(max_size=12), st.text("abcdethinrs'", max_size=30), st.sampled_from(["<|endoftext|>", "<|startoftext|>", "ΑΣΣ", "İ", "é", "'re", "\x85", "\x1c"])), max_size=8)


@settings(max_examples=400, deadline=None)
@given(WORDS, st.sampled_from(["", " ", "\n"]))
def test_equals_library(both, words, sep):
    own, lib = both
    text = sep.join(words)
    e = lib.encode(text, add_special_tokens=False)
    n, ids, decoded = own.encode(text)
    assert ids == " ".join(map(str, e.ids)) and n == len(e.ids)
    assert decoded == lib.decode(e.ids, skip_special_tokens=False) == own.decode(e.ids)


def test_every_code_point_splits_like_the_library(both):
    own, lib = both
    for c in range(0, 0x30000, 7):
        if not 0xD800 <= c < 0xE000:
            text = f"a{chr(c)}b1"
            assert own.encode(text)[1] == " ".join(map(str, lib.encode(text, add_special_tokens=False).ids)), hex(c)


def test_query(spark, both):
    rows = {r.doc_id: r for r in bpe.op9(spark, "/root/testdata/sf0.001").collect()}
    for d in table(spark, "/root/testdata/sf0.001", "documents").collect():
        e = both[1].encode(d.text, add_special_tokens=False)
        r = rows[d.doc_id]
        assert r.n_tokens == len(e.ids)
        assert r.ids_sha256 == hashlib.sha256(" ".join(map(str, e.ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(both[1].decode(e.ids, skip_special_tokens=False).encode()).hexdigest()


def test_nulls_empty_and_clashing_columns(spark):
    df = spark.createDataFrame([(None, "a b", 1), (2, None, 2), (3, "", 3), (3, "", 3)], "doc_id long, text string, extra int")
    rows = bpe.digests(df, PATH).collect()
    assert sorted(r.n_tokens for r in rows) == [0, 0, 0, 2]
    assert bpe.digests(df.limit(0), PATH).count() == 0
