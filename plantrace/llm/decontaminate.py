"""Benchmark decontamination: a prefix-filtered set join of item windows and documents.

An item's windows are its runs of 10 words (a shorter item is one window). The
elements of a window are its shingles of up to 4 words with their offsets. A
window is contained in a stretch of a document only if all its shingles are, so
a necessary prefix of one shingle suffices: the rarest by its count over the
whole corpus. Documents are scanned for the prefix shingles of all windows; the
offset of the shingle fixes where the window would start (positional bound),
which must leave room for the window within the document (length bound), and the
words there are compared one by one.

The index holds items only, in blocks of at most `block_words` words; each block
is sent to the workers and sees every document. Null item texts or ids and items
without words have no windows; null or empty documents have no words.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from plantrace.llm.common import hidden, map_texts, table

#: Lower-cases A-Z, keeps a-z, 0-9 and bytes of non-ASCII characters; all else is a space.
WORD_BYTES = bytes(b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or 48 <= b <= 57 or b >= 128 else 32 for b in range(256))
SHINGLE, MIX = 4, np.uint64(0x9E3779B97F4A7C15)


def words(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(WORD_BYTES).split()


def rolled(ids: np.ndarray, size: int) -> np.ndarray:
    """A 64-bit number for each run of `size` ids."""
    n = len(ids) - size + 1
    h = np.zeros(max(n, 0), np.uint64)
    for i in range(size if n > 0 else 0):
        h = (h ^ ids[i : i + n]) * MIX
        h ^= h >> np.uint64(29)
    return h


class Index:
    """The windows of some items: vocabulary, windows as id tuples, and their shingles."""

    def __init__(self, items: list[tuple], size: int):
        self.ids: dict[bytes, int] = {}
        self.windows: dict[tuple, set] = {}
        for item, text in items:
            found = [self.ids.setdefault(w, len(self.ids) + 1) for w in words(text)]
            n = min(size, len(found))
            for i in range(len(found) - n + 1 if n else 0):
                self.windows.setdefault(tuple(found[i : i + n]), set()).add(item)
        self.shingles: dict[int, np.ndarray] = {}  # by size, sorted
        self.of: dict[tuple, tuple[int, np.ndarray]] = {}
        by: dict[int, set] = {}
        for w in self.windows:
            k = min(SHINGLE, len(w))
            h = rolled(np.array(w, np.uint64), k)
            self.of[w] = k, h
            by.setdefault(k, set()).update(h.tolist())
        self.shingles = {k: np.array(sorted(v), np.uint64) for k, v in by.items()}
        self.prefix: dict[int, dict[int, list]] = {}

    def tokens(self, text: str | None) -> np.ndarray:
        get = self.ids.get
        return np.array([get(w, 0) for w in words(text)], np.uint64)

    def seen(self, ids: np.ndarray, of: dict[int, np.ndarray]):
        """(size, start, number in of[size]) of the document's shingles that occur in `of`."""
        for k, known in of.items():
            if len(ids) < k or not len(known):
                continue
            inside = ids != 0
            whole = inside[: len(ids) - k + 1].copy()
            for i in range(1, k):
                whole &= inside[i : len(ids) - k + 1 + i]
            at = np.flatnonzero(whole)
            if len(at):
                h = rolled(ids, k)[at]
                n = np.searchsorted(known, h)
                hit = known[np.minimum(n, len(known) - 1)] == h
                yield k, at[hit], n[hit]

    def choose(self, counts: dict[tuple[int, int], int]) -> None:
        """Fixes each window's prefix: its rarest shingle (ties: the first)."""
        for w, (k, h) in self.of.items():
            offset = min(range(len(h)), key=lambda i: (counts.get((k, int(h[i])), 0), i))
            if counts.get((k, int(h[offset])), 0):  # no count: the window is nowhere
                self.prefix.setdefault(k, {}).setdefault(int(h[offset]), []).append((offset, w))
        self.keys = {k: np.array(sorted(v), np.uint64) for k, v in self.prefix.items()}

    def search(self, text: str | None) -> tuple[int, list[int], list]:
        """The number of words; the starts and ends of covered stretches; items with a window here."""
        ids = self.tokens(text)
        spans, items = [], set()
        as_list = None
        for k, starts, numbers in self.seen(ids, self.keys):
            keys = self.keys[k]
            for at, n in zip(starts.tolist(), numbers.tolist(), strict=True):
                for offset, w in self.prefix[k][int(keys[n])]:
                    first = at - offset
                    if first < 0 or first + len(w) > len(ids):
                        continue
                    as_list = as_list if as_list is not None else ids.tolist()
                    if tuple(as_list[first : first + len(w)]) == w:
                        spans += [first, first + len(w)]
                        items |= self.windows[w]
        return len(ids), spans, sorted(items, key=str)


def blocks(items: DataFrame, key: str, text: str, block_words: int):
    """Lists of (item id, text) with at most so many words each (or one item), one at a time on the driver."""
    block, held = [], 0
    rows = items.where(F.col(key).isNotNull() & F.col(text).isNotNull()).select(key, text).orderBy(key, text)
    for r in rows.toLocalIterator():
        n = len(words(r[1]))
        if block and held + n > block_words:
            yield block
            block, held = [], 0
        block.append((r[0], r[1]))
        held += n
    if block:
        yield block


def shingle_counts(docs: DataFrame, index: Index, text: str) -> dict[tuple[int, int], int]:
    """How often each item shingle occurs in all documents; as many rows as the block has shingles at most."""
    sent = docs.sparkSession.sparkContext.broadcast(index)

    def run(batches):
        import pyarrow as pa

        index = sent.value
        totals = {k: np.zeros(len(v), np.int64) for k, v in index.shingles.items()}
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                for t in batch.column(0).slice(i, 256).to_pylist():
                    for k, _, n in index.seen(index.tokens(t), index.shingles):
                        np.add.at(totals[k], n, 1)
        for k, v in totals.items():
            at = np.flatnonzero(v)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), k)), pa.array(index.shingles[k][at].view(np.int64)), pa.array(v[at])], ["k", "h", "n"])

    found = docs.select(text).mapInArrow(run, "k bigint, h bigint, n bigint").groupBy("k", "h").agg(F.sum("n").alias("n"))
    return {(r.k, r.h % 2**64): r.n for r in found.toLocalIterator()}


def find(docs: DataFrame, items: DataFrame, text: str = "text", item_key: str = "item_id", item_text: str = "text", size: int = 10, block_words: int = 2_000_000, keep: list[str] | None = None) -> DataFrame:
    """docs (or its columns `keep`) with n_words, n_hit (words within any
    occurrence of an item's window), hits (starts and ends of the stretches,
    merged) and items (ids with a window in the document, sorted as strings)."""
    key_type = items.schema[item_key].dataType.simpleString()
    names = list(keep if keep is not None else docs.columns)
    docs, plain = hidden(docs)
    text, keep = plain[text], [plain[c] for c in names]
    out = docs.withColumns({"n_words": F.lit(None).cast("bigint"), "hits": F.lit(None).cast("array<bigint>"), "items": F.lit(None).cast(f"array<{key_type}>")})

    def merged(spans: list[int]) -> list[int]:
        joined: list[int] = []
        for a, b in sorted(zip(spans[::2], spans[1::2], strict=True)):
            if joined and a <= joined[-1]:
                joined[-1] = max(joined[-1], b)
            else:
                joined += [a, b]
        return joined

    k = -1
    for k, block in enumerate(blocks(items, item_key, item_text, block_words)):
        index = Index(block, size)
        index.choose(shingle_counts(docs, index, text))
        sent = docs.sparkSession.sparkContext.broadcast(index)

        def compute(index, texts):
            found = [index.search(t) for t in texts]
            return [f[0] for f in found], [merged(f[1]) for f in found], [f[2] for f in found]

        new = f"_n{k} bigint, _h{k} array<bigint>, _i{k} array<{key_type}>"
        carry = [c for c in out.columns if c in keep or c in ("n_words", "hits", "items") or c == text]
        out = map_texts(out, text, compute, new, carry, lambda sent=sent: sent.value)
        out = out.withColumns({
            "n_words": F.col(f"_n{k}"),
            "hits": F.concat(F.coalesce("hits", F.array().cast("array<bigint>")), f"_h{k}"),
            "items": F.array_distinct(F.concat(F.coalesce("items", F.array().cast(f"array<{key_type}>")), f"_i{k}")),
        }).drop(f"_n{k}", f"_h{k}", f"_i{k}")
    if k < 0:  # no item has a word
        out = map_texts(out, text, lambda texts: [[len(words(t)) for t in texts]], "_n bigint", keep)
        out = out.withColumns({"n_words": F.col("_n"), "hits": F.array().cast("array<bigint>"), "items": F.array().cast(f"array<{key_type}>")}).drop("_n")
    if k > 0:  # stretches of several blocks may overlap
        join = F.udf(merged, "array<bigint>")
        out = out.withColumn("hits", F.when(F.size("hits") > 2, join("hits")).otherwise(F.col("hits")))
        out = out.withColumn("items", F.array_sort("items", lambda a, b: F.when(a.cast("string") < b.cast("string"), -1).when(a.cast("string") > b.cast("string"), 1).otherwise(0)))
    n_hit = F.aggregate(F.sequence(F.lit(0), F.size("hits") - 1), F.lit(0).cast("bigint"), lambda s, i: s + F.when(i % 2 == 1, F.element_at("hits", i + 1)).otherwise(-F.element_at("hits", i + 1)))
    added = ["n_words", "n_hit", "hits", "items"]  # instead of columns of docs with these names
    out = out.withColumn("n_hit", F.when(F.size("hits") > 0, n_hit).otherwise(F.lit(0).cast("bigint")))
    return out.select(*[F.col(plain[c]).alias(c) for c in names if c not in added], *added)


def clean(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """The documents in which no item has a window."""
    marked, plain = hidden(docs)  # input columns may be named like those added
    text = options.pop("text", "text")
    found = find(marked, items, text=plain[text], **options)
    return found.where("n_hit = 0").select(*[F.col(v).alias(c) for c, v in plain.items()])


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), keep=["doc_id"])
    ids = F.array_join(F.transform("items", lambda i: i.cast("string")), ",")
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(ids, 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


OP1_SQL = r"""
WITH dw AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
iw AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark WHERE item_id IS NOT NULL),
win AS (SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[i:i + least(len(w), 10) - 1], ' ') AS k FROM (SELECT *, unnest(range(1, len(w) - least(len(w), 10) + 2)) AS i FROM iw WHERE len(w) > 0)),
docwin AS (SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS k FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM dw, (SELECT DISTINCT n FROM win) WHERE len(w) >= n)),
hit AS (SELECT DISTINCT doc_id, item_id, i, n FROM docwin JOIN win USING (n, k)),
pos AS (SELECT doc_id, count(DISTINCT j) AS c FROM (SELECT doc_id, unnest(range(i, i + n)) AS j FROM hit) GROUP BY doc_id),
it AS (SELECT doc_id, count(*) AS c, string_agg(item, ',' ORDER BY item) AS s FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item FROM hit) GROUP BY doc_id)
SELECT dw.doc_id, len(w)::BIGINT AS n_words, coalesce(pos.c, 0)::BIGINT AS n_hit, coalesce(it.c, 0)::BIGINT AS n_items, sha256(coalesce(s, '')) AS items_sha256, coalesce(pos.c, 0) > 0 AS contaminated
FROM dw LEFT JOIN pos USING (doc_id) LEFT JOIN it USING (doc_id)
"""
