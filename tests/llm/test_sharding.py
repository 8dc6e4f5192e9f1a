import zlib

import pytest
import xxhash

from plantrace.llm import sharding
from plantrace.llm.common import table


def xxhash_of(key):
    """Spark's XXH64 of a long: seed 42, little endian; a null leaves the seed."""
    return 42 if key is None else xxhash.xxh64_intdigest((key & (1 << 64) - 1).to_bytes(8, "little"), 42)


def plain_shard(key, shards):
    """One key at a time: the last of the jumps that stays below the number of shards."""
    state, at, to = xxhash_of(key), -1, 0
    while to < shards:
        at = to
        state = (state * 2862933555777941757 + 1) % (1 << 64)
        to = int((at + 1) * ((1 << 31) / ((state >> 33) + 1)))
    return at


def test_jumps_one_by_one(spark):
    keys = [*range(-50, 400), 1 << 62, -(1 << 63), None, None, 7]
    df = spark.createDataFrame([(k,) for k in keys], "k long")
    for shards in (1, 2, 16, 17, 1000):
        got = {r.k: r.s for r in df.select("k", sharding.jump_column(df.k, shards).alias("s")).collect()}
        assert got == {k: plain_shard(k, shards) for k in keys}


def test_one_more_shard_takes_only_into_itself(spark):
    df = spark.range(6000).selectExpr("id as k")
    before, after = ([r[0] for r in df.orderBy("k").select(sharding.jump_column(df.k, n)).collect()] for n in (16, 17))
    moved = [b for a, b in zip(before, after, strict=True) if a != b]
    assert set(moved) == {16} and 6000 / 17 * 0.8 < len(moved) < 6000 / 17 * 1.2
    sizes = [before.count(s) for s in range(16)]
    assert max(sizes) < 1.3 * min(sizes)


def test_slots_are_gapless_and_columns_survive(spark):
    """Null and repeated keys, equal rows and input columns named as the operator's own."""
    rows = [(i % 40 if i % 9 else None, f"t{i % 7}", i, "old", i % 2, 1.5) for i in range(300)]
    df = spark.createDataFrame(rows, "k long, _row string, _start int, shard string, _bucket int, _in0 double").repartition(7)
    out = sharding.assign(df, "k", 5, buckets=3)
    assert out.columns == ["k", "_row", "_start", "_bucket", "_in0", "shard", "slot", "grown_shard"]
    got = out.collect()
    assert sorted(tuple(r)[1:5] for r in got) == sorted((r[1], r[2], r[4], r[5]) for r in rows)
    for s in range(5):
        slots = sorted(r.slot for r in got if r.shard == s)
        assert slots == list(range(len(slots)))
    assert all((r.shard, r.grown_shard) == (plain_shard(r.k, 5), plain_shard(r.k, 6)) for r in got)
    again = {(r.k, r._start): (r.shard, r.slot) for r in sharding.assign(df.repartition(2), "k", 5, buckets=3).collect()}
    assert again == {(r.k, r._start): (r.shard, r.slot) for r in got}


def test_empty_and_refused(spark):
    assert sharding.assign(spark.createDataFrame([], "k long"), "k", 4).count() == 0
    with pytest.raises(ValueError):
        sharding.jump(sharding.np.zeros(1, sharding.np.int64), 0)


def test_query(spark):
    sf = "/root/testdata/sf0.01"
    docs = {r.doc_id: r.text for r in table(spark, sf, "documents").collect()}
    got = sharding.op7(spark, sf).collect()
    assert len(got) == len(docs)
    for r in got:
        data = (docs[r.doc_id] or "").encode()
        assert (r.size, r.text_crc32, r.law, r.shard, r.grown_shard) == (len(data) + 1, zlib.crc32(data), "key", plain_shard(r.doc_id, 16), plain_shard(r.doc_id, 17))
    for s in range(16):
        slots = sorted(r.slot for r in got if r.shard == s)
        assert slots == list(range(len(slots)))
