"""BPE encoding and decoding by an automaton over tokens.

The automaton reads tokens. It starts with one state that loops on every base
symbol; each merge (x, y) -> z, in order of rank, adds a gadget: the state after
x is split and its copy loses the arc y; z gets an arc wherever x (after the
split) still has one, and leads to the state that y led to. After all merges the
automaton accepts exactly the sequences that BPE produces, so the encoding of a
word is its one accepted path whose labels spell the word.

All arcs would be a table of squared vocabulary size. An arc depends only on the
gadgets in which its two tokens and their parts took part, so the rows of the
table are filled in as words need them, in time linear in the depth of the two
merge trees, and kept.

Null and empty texts have no tokens. Special tokens' strings in a text become
their ids, as the tokenizers library does by default.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata

from pyspark.sql import DataFrame, SparkSession

from plantrace.llm.common import map_texts, table

# Code points that the regex module takes for letters or numbers and the tokenizers library does not.
NEWER = """
558 58B-58C 88F C5C CDC 1C89 208F 209D-209F A7CB-A7CC A7CE-A7CF A7D2 A7D4 A7DA A7DC-A7DD A7E2 A7F1 AB6C-AB6D 107BB-107BF
10940-10959 10D50-10D65 10EC5-10EC7 10ED9-10EEE 11B0A 11DB0-11DDB 11DF1 16EA0-16EB8 16EBB-16ED3 16FF2-16FF3 187F8-187FF
18CD6-18CDA 18D09-18D20 18D80-18DF2 18E00-19191 191A0-191D2 1B123-1B128 1B168 1D6A6 1DF1F-1DF24 1DF2B-1DF81 1DF90-1DF96
1DFCD-1DFFF 1E6C0-1E6DE 1E6E0-1E6E2 1E6E4-1E6E5 1E6E7-1E6ED 1E6F0-1E6F4 1E6FE-1E6FF 2B73A-2B73F 2B81E 2CEA2-2CEAD 323B0-33479
3D000-3FC3F
"""

# Lower case of letters that Python does not know yet; each range moves by the same distance.
LOWER = "3A3>3C3 1C89>1C8A A7CB>264 A7CC>A7CD A7CE>A7CF A7D2>A7D3 A7D4>A7D5 A7DA>A7DB A7DC>19B 10D50-10D65>10D70 16EA0-16EB8>16EBB"

INNER, FINAL = -1, -2
BEYOND = 0x180  # the first character after the Latin blocks
_BUILT: dict[str, Tokenizer] = {}


def lower_table() -> dict[int, int]:
    table = {}
    for entry in LOWER.split():
        source, target = entry.split(">")
        first, last = (int(x, 16) for x in (source.split("-") * 2)[:2])
        table |= {c: c - first + int(target, 16) for c in range(first, last + 1)}
    return table


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = iter(range(256, 512))
    return [chr(b) if b in printable else chr(next(others)) for b in range(256)]


class Automaton:
    """Arcs between tokens. merges: (left, right, result) ids in order of rank."""

    def __init__(self, merges: list[tuple[int, int, int]], n: int):
        self.left, self.right, self.rank = [-1] * n, [-1] * n, [-1] * n
        self.merged: dict[int, int] = {}
        for rank, (x, y, z) in enumerate(merges):
            self.merged[x << 32 | y] = rank
            if self.rank[z] < 0:
                self.left[z], self.right[z], self.rank[z] = x, y, rank
        self.arcs: dict[int, bool] = {}
        self.most_arcs = 1_000_000

    def arc(self, u: int, t: int) -> bool:
        """Whether the state after token u has an arc for t."""
        key = u << 32 | t
        known = self.arcs.get(key)
        if known is None:
            if len(self.arcs) >= self.most_arcs:
                self.arcs.clear()
            known = self.arcs[key] = self._derive(u, t)
        return known

    def _derive(self, u: int, t: int) -> bool:
        before = len(self.merged) + 1  # only gadgets of a lower rank count
        while True:
            while self.rank[u] >= before:
                u = self.right[u]
            while self.rank[t] >= before:
                t = self.left[t]
            gone = self.merged.get(u << 32 | t)
            if gone is not None and gone < before:
                return False
            if self.rank[u] < 0 and self.rank[t] < 0:
                return True
            if self.rank[u] > self.rank[t]:
                before = self.rank[u]
                u = self.right[u]
            else:  # ties: u and t are the same token
                before = self.rank[t] + 1
                t = self.left[t]


class Tokenizer:
    """The normaliser, splitter, automaton and decoder of a word-level BPE file (tokenizers' JSON)."""

    def __init__(self, content: str, most_words: int = 300_000):
        import regex

        spec = json.loads(content)
        model = spec["model"]
        vocab, end = model["vocab"], model["end_of_word_suffix"]
        symbols = byte_symbols()
        of = {c: b for b, c in enumerate(symbols)}
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        self.labels = {i: t for t, i in (vocab | self.special).items()}
        self.spelled: dict = {}  # a trie over bytes; INNER and FINAL lead to the token
        for t, i in vocab.items():
            if t in self.special:
                continue
            body = t.removesuffix(end)
            node = self.spelled
            for c in body:
                node = node.setdefault(of[c], {})
            node[FINAL if t.endswith(end) and body else INNER] = i
        pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        self.automaton = Automaton([(vocab[a], vocab[b], vocab[a + b]) for a, b in pairs], max(self.labels) + 1)
        split = next(x for x in spec["pre_tokenizer"]["pretokenizers"] if x["type"] == "Split")["pattern"]["Regex"]
        source = split
        newer = "".join("-".join(rf"\U{int(c, 16):08x}" for c in x.split("-")) for x in NEWER.split())
        for kind in ("L", "N"):
            split = split.replace(rf"[\p{{{kind}}}]", rf"[\p{{{kind}}}--[{newer}]]")
        split = split.replace(r"[^\s\p{L}\p{N}]", rf"(?:[^\s\p{{L}}\p{{N}}]|[{newer}])")
        self.lower = lower_table()
        self.unlike = re.compile("[" + "".join(map(chr, self.lower)) + "]").search
        self.words = regex.compile(split, regex.V1).findall
        # the same pattern as plain sets for texts without characters beyond the Latin ones
        plain = {kind: "".join(f"\\u{c:04x}" for c in range(BEYOND) if regex.match(kind, chr(c))) for kind in (r"\p{L}", r"\p{N}", r"\s")}
        latin = source
        for kind, chars in plain.items():
            latin = latin.replace(kind, chars)
        self.latin_words = re.compile(latin).findall
        self.beyond = re.compile(f"[{chr(BEYOND)}-\U0010ffff]").search
        self.parts = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")").split if self.special else lambda s: [s]
        self.known: dict[str, tuple[int, str, str]] = {}
        self.most_words = most_words

    def matches(self, word: bytes, start: int) -> list[tuple[int, int]]:
        """(token, end) of all tokens that spell the word from `start` on, shortest first."""
        node, found, n = self.spelled, [], len(word)
        for end in range(start, n):
            node = node.get(word[end])
            if node is None:
                break
            t = node.get(FINAL if end + 1 == n else INNER)
            if t is not None:
                found.append((t, end + 1))
        return found

    def encode_word(self, word: bytes) -> list[int]:
        """The labels of the one accepted path that spells the word.

        The path to a place in the word is unique, so a place from which no arcs
        lead to the end is left for good."""
        arcs, arc, n = self.automaton.arcs, self.automaton.arc, len(word)
        path: list[int] = []
        open_, places, dead = [self.matches(word, 0)], [0], set()
        while True:
            tries = open_[-1]
            while tries:
                t, end = tries.pop()
                if end in dead:
                    continue
                if path:
                    ok = arcs.get(path[-1] << 32 | t)
                    if not (arc(path[-1], t) if ok is None else ok):
                        continue
                path.append(t)
                if end == n:
                    return path
                open_.append(self.matches(word, end))
                places.append(end)
                break
            else:
                open_.pop()
                dead.add(places.pop())
                path.pop()

    def split(self, text: str) -> list[str]:
        text = text if unicodedata.is_normalized("NFC", text) else unicodedata.normalize("NFC", text)
        if not text.isascii() and self.beyond(text):
            return self.words((text.translate(self.lower) if self.unlike(text) else text).lower())
        return self.latin_words(text.lower())

    def _learn(self, word: str) -> tuple[int, str, str]:
        ids = self.encode_word(word.encode())
        if len(self.known) >= self.most_words:
            self.known.clear()
        got = self.known[word] = len(ids), " ".join(map(str, ids)), " ".join(self.labels[i] for i in ids)
        return got

    def encode(self, text: str) -> tuple[int, str, str]:
        """The number of tokens, the ids and the labels, each joined by a space."""
        get, learn = self.known.get, self._learn
        found = []
        for k, part in enumerate(self.parts(text)):
            if k % 2:
                found.append((1, str(self.special[part]), part))
            elif part:
                found += [get(w) or learn(w) for w in self.split(part)]
        n, ids, labels = zip(*found, strict=True) if found else ((), (), ())
        return sum(n), " ".join(ids), " ".join(labels)

    def decode(self, ids) -> str:
        """Arc labels joined by a space: the file has no decoder, so the library does so too."""
        return " ".join(self.labels[i] for i in ids if i in self.labels)


def tokenizer(content: str) -> Tokenizer:
    """The tokenizer of a file's content, built once in a process."""
    key = hashlib.sha256(content.encode()).hexdigest()
    if key not in _BUILT:
        _BUILT[key] = Tokenizer(content)
    return _BUILT[key]


def encode(df: DataFrame, path: str, text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """df (or its columns `keep`) with n_tokens, ids (joined by a space), decoded,
    ids_sha256 and decoded_sha256 of every whole text. The driver reads the file;
    its content, of fixed size, goes to the workers."""
    with open(path, encoding="utf-8") as f:
        content = df.sparkSession.sparkContext.broadcast(f.read())

    def compute(t: Tokenizer, texts):
        rows = [t.encode(x or "") for x in texts]
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        return [r[0] for r in rows], [r[1] for r in rows], [r[2] for r in rows], [sha(r[1]) for r in rows], [sha(r[2]) for r in rows]

    new = "n_tokens bigint, ids string, decoded string, ids_sha256 string, decoded_sha256 string"
    return map_texts(df, text, compute, new, keep, lambda: tokenizer(content.value))


def digests(df: DataFrame, path: str, text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """Like encode(), without the columns ids and decoded, which never leave the worker."""
    with open(path, encoding="utf-8") as f:
        content = df.sparkSession.sparkContext.broadcast(f.read())

    def compute(t: Tokenizer, texts):
        rows = [t.encode(x or "") for x in texts]
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        return [r[0] for r in rows], [sha(r[1]) for r in rows], [sha(r[2]) for r in rows]

    return map_texts(df, text, compute, "n_tokens bigint, ids_sha256 string, decoded_sha256 string", keep, lambda: tokenizer(content.value))


def default_path() -> str:
    from plantrace import _tokenizer_assets

    return str(_tokenizer_assets.path("word_bpe_49k.json"))


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"), default_path(), keep=["doc_id"])
