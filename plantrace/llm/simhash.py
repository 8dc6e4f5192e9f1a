"""SimHash near-duplicates by a covering code of anchor points.

Two fingerprints with at most 3 differing bits have a half of 32 bits in which
at most one bit differs. For the halves the anchors are the words of a perfect
code: a Hamming code of 31 bits (every point is within 1 of exactly one anchor)
times the free 32nd bit. A fingerprint is at home at the anchor that covers it
and visits every anchor within covering radius plus threshold, 1 + 1; of the two
anchors where a pair could meet, the smaller is enough. Each anchor compares its
homes with all that came, and tells one edge per member and connected set, so a
group of k near copies makes about k edges, not k squared.

Equal fingerprints are one point. Anchors with very many homes deal them over
blocks, which all visitors see; a block has at most a fixed number of homes in
memory and streams the rest. Components come from alternating star contractions
over the edges. Null, empty and blank texts have fingerprint zero and are linked
like any other. A group's component_id is its smallest non-null doc_id.
"""

from __future__ import annotations

from itertools import accumulate

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from plantrace.llm.common import drop_stored, map_texts, stored, table

SEED = 42
BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1).astype(np.int64)
MOST_HOMES = 2000  # of an anchor's block


def fingerprint(text: str | None, size: int = 3) -> int:
    """The 64-bit SimHash of the text's word shingles, as a signed integer."""
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    size = min(size, len(words))
    joined, digest = b" ".join(words), xxhash.xxh64_digest
    ends = list(accumulate(map((1).__add__, map(len, words))))
    hashes = b"".join([digest(joined[s : e - 1], SEED) for s, e in zip([0, *ends], ends[size - 1 :], strict=False)])
    rows = np.frombuffer(hashes, np.uint8).reshape(-1, 8)
    ones = np.concatenate([np.bincount(rows[:, i], minlength=256) @ BITS for i in range(8)])
    return int(np.packbits(2 * ones > len(rows)).view(">i8")[0])


def fingerprints(docs: DataFrame, keep: list[str], text: str = "text") -> DataFrame:
    """The columns `keep` and fp, the fingerprint as a signed long."""
    return map_texts(docs, text, lambda texts: [[fingerprint(t) for t in texts]], "fp bigint", keep)


# The two positions, 1 to 31, whose numbers' XOR is s: by s, 15 pairs as masks.
PAIRS = np.array([[0] * 15] + [[1 << (i - 1) | 1 << ((i ^ s) - 1) for i in range(1, 32) if i < i ^ s] for s in range(1, 32)], np.uint64)
FREE = np.uint64(1 << 31)


def anchors(half: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of 32-bit points: their home anchors; the other anchors within covering
    radius plus one, as (index of the point, anchor)."""
    syndrome = np.zeros(len(half), np.int64)
    for i in range(31):
        syndrome ^= np.where(half >> np.uint64(i) & np.uint64(1), i + 1, 0)
    off = syndrome > 0
    home = half ^ np.where(off, np.uint64(1) << np.maximum(syndrome - 1, 0).astype(np.uint64), np.uint64(0))
    far = np.flatnonzero(off)
    at = np.concatenate([np.repeat(far, 15), np.arange(len(half))])
    return home, at, np.concatenate([(half[far][:, None] ^ PAIRS[syndrome[far]]).ravel(), home ^ FREE])


def replicate(points: DataFrame) -> DataFrame:
    """(anchor, visits, fp): a row for the home and each smaller anchor visited, in either half."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for start in range(0, batch.num_rows, 20_000):
                fp = batch.column(0).slice(start, 20_000).to_numpy().view(np.uint64)
                for k in (0, 1):
                    home, at, other = anchors(fp >> np.uint64(32 * k) & np.uint64(0xFFFFFFFF))
                    less = other < home[at]
                    key = np.concatenate([home, other[less]]) | np.uint64(k << 32)
                    visits = np.concatenate([np.zeros(len(fp), bool), np.ones(less.sum(), bool)])
                    who = np.concatenate([fp, fp[at[less]]])
                    yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(visits), pa.array(who.view(np.int64))], ["anchor", "visits", "fp"])

    return points.select("fp").mapInArrow(run, "anchor bigint, visits boolean, fp bigint")


class Block:
    """The homes of one anchor (or of one block of them), and who links to them."""

    def __init__(self, most: int):
        self.most, self.homes, self.labels = most, np.zeros(0, np.uint64), None

    def near(self, who: np.ndarray) -> np.ndarray:
        return np.bitwise_count(who[:, None] ^ self.homes[None, :]) <= self.most

    def close(self):
        """Edges from the homes to the least fingerprint of their connected set."""
        n = len(self.homes)
        near, labels = self.near(self.homes), np.arange(n)
        while True:
            least = np.where(near, labels[None, :], n).min(axis=1, initial=n)
            least = np.minimum(least, least[least])
            if (least == labels).all():
                break
            labels = least
        self.labels = labels
        more = labels != np.arange(n)
        return self.homes[more], self.homes[labels[more]]

    def visit(self, who: np.ndarray):
        """Edges from visitors, one for each connected set of homes that they touch."""
        v, h = np.nonzero(self.near(who))
        both = np.unique(v * len(self.homes) + self.labels[h])
        return who[both // len(self.homes)], self.homes[both % len(self.homes)]


def compare(dealt: DataFrame, most: int) -> DataFrame:
    """Edges (a, b) from rows (anchor, block, visits, fp) that are sorted so within each partition."""

    def run(batches):
        import pyarrow as pa

        now, block, out = None, None, []

        def edges(a, b):
            return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(x).view(np.int64)) for x in (a, b)], ["a", "b"])

        for batch in batches:
            anchor, part = (batch.column(i).to_numpy() for i in (0, 1))
            visits, fp = batch.column(2).to_numpy(zero_copy_only=False), batch.column(3).to_numpy().view(np.uint64)
            if not len(fp):
                continue
            new = np.flatnonzero((anchor[1:] != anchor[:-1]) | (part[1:] != part[:-1])) + 1
            starts, ends = np.r_[0, new], np.r_[new, len(fp)]
            # groups that end within the batch matter only with a home and one more
            idle = (visits[starts] | (ends - starts < 2)) & (starts > 0) & (ends < len(fp))
            for s, e in zip(starts[~idle].tolist(), ends[~idle].tolist(), strict=True):
                if now != (anchor[s], part[s]):
                    if block is not None and block.labels is None and len(block.homes) > 1:
                        out.append(block.close())
                    now, block = (anchor[s], part[s]), Block(most)
                home, other = fp[s:e][~visits[s:e]], fp[s:e][visits[s:e]]
                if len(home):
                    block.homes = np.concatenate([block.homes, home])
                if len(other) and len(block.homes):
                    if block.labels is None:
                        out.append(block.close())
                    out += [block.visit(other[i : i + 1024]) for i in range(0, len(other), 1024)]
            for a, b in out:
                yield edges(a, b)
            out = []
        if block is not None and block.labels is None and len(block.homes) > 1:
            yield edges(*block.close())

    return dealt.mapInArrow(run, "a bigint, b bigint")


def links(points: DataFrame, most: int = 3, most_homes: int = MOST_HOMES) -> DataFrame:
    """Edges (a, b) between distinct fingerprints of `points` (column fp) that
    connect exactly those with at most `most` (3 or fewer) differing bits, directly or over others."""
    if not 0 <= most <= 3:
        raise ValueError("the anchors cover up to 3 differing bits")
    rows = replicate(points)
    counts = rows.where("not visits").groupBy("anchor").agg(F.count("*").alias("n")).where(F.col("n") > most_homes)
    crowded = stored(counts.select("anchor", F.ceil(F.col("n") / most_homes).cast("int").alias("blocks")))
    calm = rows.join(crowded, "anchor", "left_anti").select("anchor", F.lit(0).alias("block"), "visits", "fp")
    dealt = rows.join(crowded, "anchor")
    own = F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int")
    # a home also visits the other blocks of its anchor
    dealt = dealt.select("anchor", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), (F.col("visits") | (F.col("block") != own)).alias("visits"), "fp")
    together = calm.unionByName(dealt).repartition("anchor", "block").sortWithinPartitions("anchor", "block", "visits")
    return compare(together, most)


def components(edges: DataFrame) -> DataFrame:
    """(node, root): each node that has an edge, but for the least of its component, with that least one.

    Alternating large-star and small-star contraction: every step links a node's
    neighbours to the least of them; stars are the fixed point. Steps are written
    to the shared folder.
    """
    now = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    digest = lambda e: e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    seen = digest(now)
    while seen[0]:
        both = now.union(now.select("v", "u"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        smallest = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(smallest, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(smallest.select("u", "m")).distinct()
        after = stored(small)
        was, seen = seen, digest(after)
        drop_stored(now)
        now = after
        if was == seen:
            break
    return now.select(F.col("u").alias("node"), F.col("v").alias("root"))


def group(rows: DataFrame, most: int = 3) -> DataFrame:
    """(fp, root) of every distinct fp of `rows`: root is the same for all of a group."""
    points = rows.select("fp").distinct()
    found = components(links(points, most))
    return points.join(found, points.fp == found.node, "left").select("fp", F.coalesce("root", "fp").alias("root"))


def near_duplicates(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, fingerprint as 16 hex digits, component_id) of every row."""
    rows = stored(fingerprints(docs, [key], text))
    roots = stored(group(rows))
    first = rows.groupBy("fp").agg(F.min(key).alias("first")).join(roots, "fp")
    least = first.groupBy("root").agg(F.min("first").alias("component_id"))
    of = roots.join(least, "root").select("fp", "component_id")
    return rows.join(of, "fp").select(key, F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """One row of each group of near duplicates: that of the smallest key. Rows
    that are equal in key and text count once."""
    digest = F.xxhash64(text)
    rows = stored(fingerprints(docs.withColumn("_digest", digest), [key, "_digest"], text))
    roots = group(rows)
    order = F.struct(F.col(key).isNull().alias("none"), F.col(key).alias("k"), F.col("_digest").alias("d"))
    best = rows.groupBy("fp").agg(F.min(order).alias("o")).join(roots, "fp").groupBy("root").agg(F.min("o").alias("o"))
    best = stored(best.select(F.col("o.k").alias("_k"), F.col("o.d").alias("_d")))
    marked = docs.withColumn("_digest", digest)
    return marked.join(best, marked[key].eqNullSafe(best._k) & (marked._digest == best._d), "left_semi").dropDuplicates([key, "_digest"]).drop("_digest")


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))
