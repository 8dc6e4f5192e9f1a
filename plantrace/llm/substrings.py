"""Repeated substrings of documents by a partitioned de Bruijn graph of words.

Every window of `size` (13) words is an edge of the graph. Edges go to partitions
by their minimiser, the least hash of the runs of 4 words in the window: equal
windows have equal minimisers, and neighbours mostly share one, so a row carries
a path of several edges. Each partition finds the first document (least doc_id)
of every edge; an edge of an earlier document is repeated. Within a task's chunk
of documents the same is done beforehand: what has an earlier source in the chunk
is known to be repeated and stays home, so a passage that a third of all
documents share leaves a chunk once.

A repeated path doesn't branch as long as the next edge of the document follows
the next edge of the same source: such neighbours, which lie on one diagonal of
(document, source) coordinates, are compacted to one span in Spark, by documents.

Edges compare by 48 bits of minimiser and 48 bits of window hash, and source coordinates
verify what they find: a span and its source are covered by two runs of words each, whose
128-bit digests must agree. If any pair does not, the edges are hashed anew, and each
row of a text loses the spans that agree with their source there or in an earlier
hashing, until no window is left that only ever had false sources.

Null texts have no words. Rows with null doc_id are no source and lose nothing; rows
that share a doc_id are one document. Keys of any type that can be ordered will do.
Added columns replace columns of the same name.
"""

from __future__ import annotations

import hashlib
import itertools
from collections import defaultdict

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from plantrace.llm.common import drop_stored, hidden, map_texts, stored, table

SIZE, SEED_WORDS = 13, 4
CHUNK = 1_000_000  # words that a task compares beforehand
TAG = 1 << 32  # a position holds 16 bits of the text's hash above the word's number
EDGE_BITS = (1 << 48) - 1  # of a minimiser and of a window's hash that travel


def mix(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    h = (a * np.uint64(0x9E3779B97F4A7C15)) ^ b
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(29)
    return h


def runs(h: np.ndarray, size: int) -> np.ndarray:
    """A hash of each run of `size` values, from those of runs of powers of two."""
    have, out, done = h, None, 0
    step, rest = 1, size
    while rest:
        if rest & 1:
            out = have.copy() if out is None else mix(out[: len(have) - done], have[done:]) if len(have) > done else out[:0]
            done += step
        rest >>= 1
        if rest:
            have = mix(have[:-step], have[step:]) if len(have) > step else have[:0]
            step *= 2
    return out


def least(h: np.ndarray, size: int) -> np.ndarray:
    """The least of each run of `size` values."""
    out, have = h, 1
    while have < size:
        by = min(have, size - have)
        out = np.minimum(out[:-by], out[by:]) if len(out) > by else out[:0]
        have += by
    return out


def chunk_rows(docs: list[tuple[int, int, list[bytes]]], size: int, salt: int = 0, bits: int = EDGE_BITS) -> dict:
    """Rows of one chunk: paths to send (with hashes of their windows) and spans known to be repeated."""
    docs.sort(key=lambda d: d[:2])
    number: defaultdict = defaultdict()
    number.default_factory = number.__len__
    ids: list[int] = []
    for *_, words in docs:
        ids += [number[w] for w in words]
    digest = xxhash.xxh64_digest
    word = np.frombuffer(b"".join([digest(w, 3 + salt) for w in number]), ">u8").astype(np.uint64)[np.array(ids, np.int64)]
    lengths = np.array([len(w) for *_, w in docs])
    starts = np.r_[0, np.cumsum(lengths)[:-1]]
    of = np.repeat(np.arange(len(docs)), lengths)
    windows = runs(word, size)
    n = len(windows)
    at = np.flatnonzero((starts + lengths)[of[:n]] - np.arange(n) >= size)  # first words of whole windows
    w = windows[at] & np.uint64(bits)
    seed = least(runs(word, SEED_WORDS), size - SEED_WORDS + 1)[at] >> np.uint64(16) & np.uint64(bits) if n else w
    of = of[at]
    doc, base = np.array([d for d, *_ in docs], np.int64)[of], np.array([t * TAG for _, t, _ in docs], np.int64)[of]
    pos = base + at - starts[of]
    order = np.argsort(w, kind="stable")
    new = np.r_[True, w[order][1:] != w[order][:-1]] if len(w) else np.zeros(0, bool)
    source = np.empty(len(w), np.int64)
    source[order] = order[new][np.cumsum(new) - 1] if len(w) else order
    known = doc[source] < doc
    follows = np.r_[False, (at[1:] == at[:-1] + 1) & (known[1:] == known[:-1])] if len(w) else np.zeros(0, bool)
    same_seed = np.r_[False, seed[1:] == seed[:-1]] if len(w) else follows
    on_line = np.r_[False, (pos[source][1:] == pos[source][:-1] + 1) & (doc[source][1:] == doc[source][:-1])] if len(w) else follows
    sent, kept = np.flatnonzero(~known & ~(follows & same_seed)), np.flatnonzero(known & ~(follows & on_line))
    out = {"doc": doc, "pos": pos, "seed": seed.view(np.int64), "w": w, "source": source, "sent": sent, "kept": kept}
    edge = np.flatnonzero(~(follows & np.where(known, on_line, same_seed)))
    ends = dict(zip(edge.tolist(), np.r_[edge[1:], len(w)].tolist(), strict=True)) if len(edge) else {}
    out["n_sent"] = np.array([ends[i] - i for i in sent.tolist()], np.int64)
    out["n_kept"] = np.array([ends[i] - i for i in kept.tolist()], np.int64)
    return out


SPANS = "doc bigint, pos bigint, n int, source_doc bigint, source_pos bigint"
HEADER = np.dtype([("doc", ">u8"), ("word", ">u4"), ("tag", ">u2")])  # sorts by document and place; the windows' hashes follow
SPAN = np.dtype([("doc", "<i8"), ("pos", "<i8"), ("n", "<i4"), ("source_doc", "<i8"), ("source_pos", "<i8")])
SIGN = np.uint64(1 << 63)


def binaries(parts: np.ndarray, bounds: np.ndarray):
    import pyarrow as pa

    return pa.Array.from_buffers(pa.binary(), len(bounds) - 1, [None, pa.py_buffer(bounds.astype(np.int32).tobytes()), pa.py_buffer(parts.tobytes())])


def packed_paths(c: dict, s: slice):
    """Minimisers and payloads (HEADER and 6 bytes for each window) of some of the paths to send."""
    sent, n = c["sent"][s], c["n_sent"][s]
    sizes = HEADER.itemsize + 6 * n
    bounds = np.r_[0, np.cumsum(sizes)]
    out = np.empty(bounds[-1], np.uint8)
    head = np.empty(len(sent), HEADER)
    pos = c["pos"][sent]
    head["doc"], head["word"], head["tag"] = c["doc"][sent].view(np.uint64) ^ SIGN, pos % TAG, pos // TAG
    is_head = np.zeros(len(out), bool)
    at = (bounds[:-1, None] + np.arange(HEADER.itemsize)).ravel()
    is_head[at] = True
    out[at] = head.view(np.uint8)
    which = np.repeat(sent, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    out[~is_head] = np.ascontiguousarray(c["w"][which].view(np.uint8).reshape(-1, 8)[:, :6]).ravel()
    return c["seed"][sent], binaries(out, bounds)


def packed_spans(c: dict, s: slice):
    """Negative keys and payloads (SPAN) of some of the spans with a source in the chunk."""
    kept = c["kept"][s]
    rows = np.empty(len(kept), SPAN)
    from_ = c["source"][kept]
    rows["doc"], rows["pos"], rows["n"], rows["source_doc"], rows["source_pos"] = c["doc"][kept], c["pos"][kept], c["n_kept"][s], c["doc"][from_], c["pos"][from_]
    key = mix(c["doc"][kept].view(np.uint64), c["pos"][kept].view(np.uint64)) >> np.uint64(16)
    return -1 - key.view(np.int64), binaries(rows.view(np.uint8), np.arange(len(rows) + 1) * SPAN.itemsize)


def paths(docs: DataFrame, size: int, salt: int = 0) -> DataFrame:
    """(seed, path): paths of one minimiser with their windows' hashes, and (seed negative) spans with a source in the same chunk."""
    most, bits = CHUNK, EDGE_BITS

    def run(batches):
        import pyarrow as pa

        def rows(docs):
            c = chunk_rows(docs, size, salt, bits)
            for pack, total in ((packed_paths, len(c["sent"])), (packed_spans, len(c["kept"]))):
                for i in range(0, total, 20_000):
                    seed, path = pack(c, slice(i, i + 20_000))
                    yield pa.RecordBatch.from_arrays([pa.array(seed), path], ["seed", "path"])

        held, total = [], 0
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                for doc, tag, text in zip(*(part.column(i).to_pylist() for i in range(3)), strict=True):
                    words = (text or "").encode().split()
                    if doc is None or len(words) < size:
                        continue
                    held.append((doc, tag, words))
                    total += len(words)
                    if total >= most:
                        yield from rows(held)
                        held, total = [], 0
        if held:
            yield from rows(held)

    return docs.mapInArrow(run, "seed bigint, path binary")


def unpacked(column) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a binary array, and where each value starts (and the last ends)."""
    _, bounds, data = column.buffers()
    bounds = np.frombuffer(bounds, np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8)[bounds[0] : bounds[-1]] if data is not None else np.zeros(0, np.uint8)
    return data, bounds - bounds[0]


class Partition:
    """Finds repeated edges in rows that come sorted by (seed, doc, pos)."""

    def __init__(self):
        self.seed = None  # of the group that the last batch left open
        self.w = self.doc = self.pos = None  # its edges so far, with first source, sorted by w

    def take(self, seed, doc, pos, n, w):
        """Spans of the repeated edges of one batch of paths; w: the windows' hashes of all paths, one after another."""
        row = np.repeat(np.arange(len(seed)), n)
        place = pos[row] + np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
        group = np.r_[0, np.cumsum(seed[1:] != seed[:-1])]
        g, d = group[row], doc[row]
        if self.seed is not None and self.seed == seed[0]:
            # known edges of the open group stand before all of the batch
            m = len(self.w)
            g, d, place, w = np.r_[np.zeros(m, np.int64), g], np.r_[self.doc, d], np.r_[self.pos, place], np.r_[self.w, w]
        else:
            m = 0
        order = np.lexsort((w, g))  # stable: by document within equal edges
        gs, ws = g[order], w[order]
        new = np.r_[True, (gs[1:] != gs[:-1]) | (ws[1:] != ws[:-1])]
        source = np.empty(len(w), np.int64)
        source[order] = order[new][np.cumsum(new) - 1]
        last = order[new]
        last = last[g[last] == g[-1]]
        self.seed = seed[-1]
        self.w, self.doc, self.pos = w[last], d[last], place[last]
        again = d[source] < d
        again[:m] = False
        i = np.flatnonzero(again)
        if not len(i):
            return None
        s = source[i]
        line = np.r_[False, (i[1:] == i[:-1] + 1) & (d[i][1:] == d[i][:-1]) & (place[i][1:] == place[i][:-1] + 1) & (d[s][1:] == d[s][:-1]) & (place[s][1:] == place[s][:-1] + 1)]
        first = np.flatnonzero(~line)
        return d[i][first], place[i][first], np.diff(np.r_[first, len(i)]).astype(np.int32), d[s][first], place[s][first]


def numbered(docs: DataFrame, key: str, text: str) -> DataFrame:
    """docs with _doc, numbers in the order of the keys, and _tag of the text. Whole numbers are themselves;
    others get their rank, by way of a sort of the distinct keys."""
    tag = F.pmod(F.xxhash64(text), F.lit(1 << 16))
    if docs.schema[key].dataType.simpleString() in ("tinyint", "smallint", "int", "bigint"):
        return docs.withColumns({"_doc": F.col(key).cast("long"), "_tag": tag})
    ranks = stored(docs.select(F.col(key).alias("_key")).where("_key is not null").distinct().orderBy("_key").withColumn("_doc", F.monotonically_increasing_id()))
    return docs.join(ranks, docs[key] == ranks["_key"], "left").drop("_key").withColumn("_tag", tag)


def repeated(docs: DataFrame, size: int = SIZE, text: str = "text", salt: int = 0) -> DataFrame:
    """(doc, pos, n, source_doc, source_pos): n windows from pos on stand in the earlier source_doc from source_pos on.
    docs as from numbered()."""
    sent = docs.select(F.col("_doc").alias("doc"), F.col("_tag").alias("tag"), F.col(text).alias("text"))
    dealt = paths(sent, size, salt).repartition("seed").sortWithinPartitions("seed", "path")

    def run(batches):
        import pyarrow as pa

        names = ["doc", "pos", "n", "source_doc", "source_pos"]
        state = Partition()
        for batch in batches:
            split = int((batch.column(0).to_numpy() < 0).sum())
            if split:
                rows = unpacked(batch.column(1).slice(0, split))[0].view(SPAN)
                yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(rows[x])) for x in names], names)
            batch = batch.slice(split)
            if not batch.num_rows:
                continue
            data, bounds = unpacked(batch.column(1))
            is_head = np.zeros(len(data), bool)
            is_head[(bounds[:-1, None] + np.arange(HEADER.itemsize)).ravel()] = True
            head = data[is_head].view(HEADER)
            doc = (head["doc"].astype(np.uint64) ^ SIGN).view(np.int64)
            pos = head["tag"].astype(np.int64) * TAG + head["word"].astype(np.int64)
            edges = data[~is_head].reshape(-1, 6)
            w = np.zeros((len(edges), 8), np.uint8)
            w[:, :6] = edges
            found = state.take(batch.column(0).to_numpy(), doc, pos, (np.diff(bounds) - HEADER.itemsize) // 6, w.view(np.uint64).ravel())
            if found is not None:
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], names)

    return dealt.mapInArrow(run, SPANS)


def compacted(found: DataFrame) -> DataFrame:
    """Neighbouring paths on one diagonal as one span, by documents: (doc, tag, start, n, source_doc, source_pos)."""
    rows = found.select("doc", F.floor(F.col("pos") / TAG).alias("tag"), F.pmod("pos", F.lit(TAG)).alias("start"), "n", "source_doc", "source_pos")
    order = Window.partitionBy("doc", "tag").orderBy("start")
    joins = (F.lag("source_doc").over(order) == F.col("source_doc")) & (F.lag(F.col("start") + F.col("n")).over(order) == F.col("start")) & (F.lag(F.col("source_pos") + F.col("n")).over(order) == F.col("source_pos"))
    spans = rows.withColumn("_new", F.when(joins, 0).otherwise(1)).withColumn("_span", F.sum("_new").over(order))
    return spans.groupBy("doc", "tag", "_span").agg(F.min("start").alias("start"), F.sum("n").alias("n"), F.first("source_doc").alias("source_doc"), F.min("source_pos").alias("source_pos")).drop("_span")


def covered(marks: DataFrame, size: int) -> DataFrame:
    """marks with n_words and k: two runs of 2^k words cover a span, at its start and at its end; ids of those of its source."""
    rows = marks.withColumn("n_words", F.col("n") + size - 1).withColumn("k", F.floor(F.log2("n_words")).cast("int"))
    rows = rows.withColumns({"later": (F.col("n_words") - F.expr("shiftleft(1, k)")).cast("long"), "source_tag": F.floor(F.col("source_pos") / TAG), "source_start": F.pmod("source_pos", F.lit(TAG))})
    run = lambda at: F.xxhash64("source_doc", "source_tag", at, "k")
    return rows.withColumns({"first_id": run(F.col("source_start")), "last_id": run(F.col("source_start") + F.col("later"))})


def asked(rows: DataFrame) -> DataFrame:
    """(doc, tag, id, s, k): the distinct runs of words that some span's source has."""
    first = rows.select(F.col("source_doc").alias("doc"), F.col("source_tag").alias("tag"), F.col("first_id").alias("id"), F.col("source_start").cast("int").alias("s"), "k")
    last = rows.select(F.col("source_doc").alias("doc"), F.col("source_tag").alias("tag"), F.col("last_id").alias("id"), (F.col("source_start") + F.col("later")).cast("int").alias("s"), "k")
    return first.union(last).distinct()


def seen(words: list[bytes], id_: int, s: int, k: int) -> bytes:
    """A run's id and the digest of its words (too few words give another digest than any run has)."""
    run = words[s : s + (1 << k)]
    return id_.to_bytes(8, "little", signed=True) + (hashlib.blake2b(b" ".join(run), digest_size=16).digest() if len(run) == 1 << k else bytes(16))


def removed(n: int, spans_) -> np.ndarray:
    """Which of n words are in a span."""
    edge = np.zeros(n + 1, np.int64)
    if len(spans_):
        at = np.minimum(np.array(spans_, np.int64), n)
        np.add.at(edge, at[:, 0], 1)
        np.add.at(edge, at[:, 1], -1)
    return np.cumsum(edge[:-1]) > 0


def result(words: list[bytes], gone: np.ndarray, texts: bool) -> tuple:
    kept = b" ".join([words[i] for i in np.flatnonzero(~gone).tolist()] if gone.any() else words)
    return len(words), int(gone.sum()), kept.decode() if texts else "", hashlib.sha256(kept).hexdigest()


def new_columns(texts: bool) -> str:
    return "n_words bigint, n_removed bigint, " + "kept string, " * texts + "kept_sha256 string"


def may_have(docs: DataFrame, roles: DataFrame) -> DataFrame:
    """docs with _may: false for rows whose _doc is surely not in roles, told by a bitmap of fixed size
    (2^27 bits, 16 MB at most), so that their texts need not travel."""
    place = lambda c: F.pmod(F.xxhash64(F.col(c)), F.lit(1 << 27))
    bits = roles.select(place("doc").alias("h")).groupBy(F.shiftright("h", 15).alias("_bucket")).agg(F.bitmap_construct_agg(F.pmod("h", F.lit(1 << 15))).alias("_bits"))
    at = docs.withColumn("_h", place("_doc")).withColumn("_bucket", F.shiftright("_h", 15)).join(F.broadcast(bits), "_bucket", "left")
    byte = F.conv(F.hex(F.substr("_bits", (F.floor(F.pmod("_h", F.lit(1 << 15)) / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    bit = F.floor(byte / F.pow(F.lit(2), F.pmod("_h", F.lit(8)))) % 2
    return at.withColumn("_may", F.coalesce(bit == 1, F.lit(False))).drop("_h", "_bucket", "_bits")


def optimistic(rows: DataFrame, marks: DataFrame, size: int, text: str, keep: list[str], texts: bool) -> DataFrame:
    """The result if all spans are as they seem, with the digests of the runs that show it (_own, _source)."""
    spans_ = covered(marks, size)
    own = spans_.select("doc", "tag", F.struct(F.col("start").cast("int").alias("s"), (F.col("start") + F.col("n_words")).cast("int").alias("e"), "k", "first_id", "last_id").alias("own"))
    source = asked(spans_).select("doc", "tag", F.struct("id", "s", "k").alias("source"))
    roles = own.unionByName(source, allowMissingColumns=True).groupBy("doc", "tag").agg(F.collect_list("own").alias("own"), F.collect_list("source").alias("source"))
    told = may_have(rows, spans_.select("doc").union(spans_.select("source_doc")))
    far = told.where("_may").join(roles, (F.col("_doc") == F.col("doc")) & (F.col("_tag") == F.col("tag")), "left")
    fields = lambda c, names: [F.col(f"{c}.{f}").alias(f"{c}_{f}") for f in names]
    both = [F.col(text).alias("t"), *fields("own", ["s", "e", "k", "first_id", "last_id"]), *fields("source", ["id", "s", "k"])]
    none = [F.col(text).alias("t"), *[F.lit(None).cast(t).alias(n) for n, t in zip(["own_s", "own_e", "own_k", "own_first_id", "own_last_id", "source_id", "source_s", "source_k"], ["array<int>"] * 3 + ["array<bigint>"] * 3 + ["array<int>"] * 2, strict=True)]]
    marked = far.select(*keep, F.struct(*both).alias("_marked")).unionByName(told.where("not _may").select(*keep, F.struct(*none).alias("_marked")))

    def compute(batch):
        out = []
        for r in batch:
            words = (r["t"] or "").encode().split()
            own = list(zip(*(r[f"own_{f}"] or () for f in ("s", "e", "k", "first_id", "last_id")), strict=True))
            shown = list({seen(words, *x) for s, e, k, a, b in own for x in ((a, s, k), (b, e - (1 << k), k))})
            out.append((*result(words, removed(len(words), [o[:2] for o in own]), texts), shown, [seen(words, *x) for x in zip(r["source_id"] or (), r["source_s"] or (), r["source_k"] or (), strict=True)]))
        return [[o[i] for o in out] for i in range(6) if texts or i != 2]

    return map_texts(marked, "_marked", compute, new_columns(texts) + ", _own array<binary>, _source array<binary>", keep)


def exact(rows: DataFrame, marks: DataFrame, size: int, text: str, keep: list[str], texts: bool) -> DataFrame:
    """The result when some spans are not what they seem: each row keeps what differs from its source, and
    edges are hashed anew until every window that had a false source has shown a true one, or none."""
    every, left = None, []
    for salt in itertools.count():
        spans_ = covered(marks if salt == 0 else compacted(repeated(rows, size, text, salt)), size).withColumn("salt", F.lit(salt))
        every = stored(spans_ if every is None else every.unionByName(spans_))
        runs_ = asked(every).groupBy("doc").agg(F.collect_list(F.struct("id", "s", "k")).alias("r"))
        pairs = rows.select("_doc", text).join(runs_, F.col("_doc") == F.col("doc")).select(F.struct(F.col(text).alias("t"), *[F.col(f"r.{f}").alias(f) for f in ("id", "s", "k")]).alias("_asked"))
        shown = map_texts(pairs, "_asked", lambda batch: [[[seen((r["t"] or "").encode().split(), *x) for x in zip(r["id"], r["s"], r["k"], strict=True)] for r in batch]], "digests array<binary>", [])
        known = stored(shown.select(F.explode("digests").alias("x")).distinct().select(F.substr("x", F.lit(1), F.lit(8)).alias("of"), "x"))
        by_id = known.groupBy("of").agg(F.collect_list("x").alias("x"))
        little = lambda c: F.unhex(F.array_join(F.reverse(F.transform(F.sequence(F.lit(0), F.lit(7)), lambda i: F.substr(F.lpad(F.hex(F.col(c)), 16, "0"), i * 2 + 1, F.lit(2)))), ""))
        own = every.withColumns({"of": little("first_id"), "of_last": little("last_id")}).join(by_id.select("of", F.col("x").alias("first")), "of", "left").join(by_id.select(F.col("of").alias("of_last"), F.col("x").alias("last")), "of_last", "left")
        fields = {"s": F.col("start").cast("int"), "e": (F.col("start") + F.col("n_words")).cast("int"), "k": F.col("k"), "a": F.col("first_id"), "b": F.col("last_id"), "first": F.col("first"), "last": F.col("last"), "salt": F.col("salt")}
        own = own.select("doc", "tag", F.struct(*[c.alias(f) for f, c in fields.items()]).alias("own")).groupBy("doc", "tag").agg(F.collect_list("own").alias("own"))
        both = rows.join(own, (F.col("_doc") == F.col("doc")) & (F.col("_tag") == F.col("tag")), "left").select(*keep, F.struct(F.col(text).alias("t"), *[F.col(f"own.{f}").alias(f) for f in fields]).alias("_marked"))

        def compute(batch, names=tuple(fields), salts=salt + 1):
            out = []
            for r in batch:
                words = (r["t"] or "").encode().split()
                true, false = [], [np.zeros(len(words) + 1, bool) for _ in range(salts)]
                for s, e, k, a, b, first, last, n in zip(*(r[f] or () for f in names), strict=True):
                    if seen(words, a, s, k) in (first or ()) and seen(words, b, e - (1 << k), k) in (last or ()):
                        true.append((s, e))
                    else:
                        false[n][s : e - size + 1] = True  # its windows
                open_ = np.logical_and.reduce(false)[: len(words)]
                for s, e in true:
                    open_[s : e - size + 1] = False
                out.append((*result(words, removed(len(words), true), texts), int(open_.sum())))
            return [[o[i] for o in out] for i in range(5) if texts or i != 2]

        done = stored(map_texts(both, "_marked", compute, new_columns(texts) + ", _open bigint", keep))
        left.append(done.agg(F.sum("_open")).first()[0] or 0)
        # rows of one document with one tag by chance show each other's spans, which no hashing mends
        if not left[-1] or left[-9:] == [left[-1]] * 9:
            return done.drop("_open")
        drop_stored(done)


def without(docs: DataFrame, size: int = SIZE, key: str = "doc_id", text: str = "text", keep: list[str] | None = None, texts: bool = True) -> DataFrame:
    """docs (or its columns `keep`) with n_words, n_removed, kept (the kept words, joined by a space) and kept_sha256."""
    names = [c for c in (keep if keep is not None else docs.columns) if c not in ("n_words", "n_removed", "kept_sha256", *["kept"] * texts)]
    hid, plain = hidden(docs)
    text, columns = plain[text], [plain[c] for c in names]
    rows = numbered(hid, plain[key], text)
    marks = stored(compacted(repeated(rows, size, text)))
    found = stored(optimistic(rows, marks, size, text, columns, texts))
    false = found.select(F.explode("_own").alias("x")).distinct().join(found.select(F.explode("_source").alias("x")).distinct(), "x", "left_anti")
    if not false.isEmpty():
        drop_stored(found)
        found = exact(rows, marks, size, text, columns, texts)
    drop_stored(marks)
    return found.select(*[F.col(plain[c]).alias(c) for c in names], *[c for c in found.columns if c not in columns and c not in ("_own", "_source")])


def spans(docs: DataFrame, size: int = SIZE, key: str = "doc_id", text: str = "text", verify: bool = False) -> DataFrame:
    """(doc, tag, start, n_words, source_doc, source_start): word spans that stand in an earlier document too.
    With verify, only those whose words the texts of both coordinates have; doc is the key's number (see numbered())."""
    rows = numbered(docs, key, text)
    found = compacted(repeated(rows, size, text)).select("doc", "tag", "start", (F.col("n") + size - 1).alias("n_words"), "source_doc", F.pmod("source_pos", F.lit(TAG)).alias("source_start"), F.floor(F.col("source_pos") / TAG).alias("_source_tag"))
    if verify:
        word = F.filter(F.split(F.col(text), "[ \t-\r]+"), lambda w: w != "")
        texts = rows.select("_doc", "_tag", word.alias("_words")).dropDuplicates(["_doc", "_tag"])
        here = found.join(texts, (F.col("doc") == F.col("_doc")) & (F.col("tag") == F.col("_tag"))).withColumn("_here", F.slice("_words", (F.col("start") + 1).cast("int"), F.col("n_words").cast("int"))).drop("_doc", "_tag", "_words")
        there = here.join(texts, (F.col("source_doc") == F.col("_doc")) & (F.col("_source_tag") == F.col("_tag")))
        found = there.where(F.slice("_words", (F.col("source_start") + 1).cast("int"), F.col("n_words").cast("int")) == F.col("_here")).select(*found.columns)
    return found.drop("_source_tag")


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    return without(table(spark, sf_dir, "documents").select("doc_id", "text"), keep=["doc_id"], texts=False)


OP6_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, i, array_to_string(w[i:i + 12], ' ') AS k FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 11, 1))) AS i FROM d)),
first_seen AS (SELECT k, min(doc_id) AS m FROM win GROUP BY k),
hit AS (SELECT DISTINCT doc_id, j FROM (SELECT doc_id, unnest(range(i, i + 13)) AS j FROM win JOIN first_seen USING (k) WHERE m < doc_id)),
word AS (SELECT doc_id, w[j] AS x, j FROM (SELECT doc_id, w, unnest(range(1, len(w) + 1)) AS j FROM d)),
kept AS (SELECT doc_id, string_agg(x, ' ' ORDER BY j) AS t, count(*) AS n FROM word ANTI JOIN hit USING (doc_id, j) GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, (len(d.w) - coalesce(kept.n, 0))::BIGINT AS n_removed, sha256(coalesce(kept.t, '')) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id)
"""
