"""Operator 9: BPE encoding and decoding with a tokenization automaton.

The merges are compiled, one gadget each and in their order, into a deterministic automaton whose arcs carry tokens. Before any
merge it has one state that every base symbol enters and leaves. The gadget for a merge (u, v):

* takes away the arc v from the state that u enters (a copy of it, so that other tokens keep theirs), and
* adds an arc uv wherever an arc u leaves, into the state that v entered before the split.

So a state is known by the arcs taken away from it, each with the number of its merge: they are kept as a table from
(left token, right token) to that number plus, per token, the spines along which arcs are inherited. A word has exactly one
path; it is walked by the longest arc first and steps back where the path ends early (every position is tried once at most).

Defined cases: null or empty texts have no tokens (digests of the empty string); texts may hold the added special tokens, which
become their own ids; repeated rows are encoded each; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import json
import re
import sys
import unicodedata
from collections.abc import Iterator
from contextlib import contextmanager
from functools import cached_property
from itertools import groupby

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, functions as F

from ringjoin.llm.vocab import find
from ringjoin.llm.worker import give_back, kept

MODEL = "word_bpe_49k.json"
REMEMBERED = 150_000  # words a worker remembers
ARCS_REMEMBERED = 300_000
LONGEST = 48
TOGETHER = 1 << 20  # bytes of text whose tokens a worker holds at once
PLAIN_BELOW = 0x250  # Latin letters: composed as they are, the same class in every Unicode version
NEVER = sys.maxsize


def byte_symbols() -> list[str]:
    """Printable stand-ins of the 256 bytes: printable Latin-1 bytes stand for themselves, the others follow from U+0100 on."""
    own = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in own]
    table = {b: chr(b) for b in own} | {b: chr(256 + i) for i, b in enumerate(rest)}
    return [table[b] for b in range(256)]


class TokenAutomaton:
    def __init__(self, vocabulary: dict[str, int], merges: list[tuple[str, str]], end: str):
        self.end, self.label = end, {i: t for t, i in vocabulary.items()}
        self.removed: dict[int, int] = {}  # arc v taken away from what u enters: number of the merge
        self.left: dict[int, list[tuple[int, int]]] = {}  # token -> its left spine, each with the number of the merge that went on from there
        self.right: dict[int, list[tuple[int, int]]] = {}
        self.arcs: dict[int, bool] = {}
        symbols = byte_symbols()
        live = {vocabulary[s + e] for s in symbols for e in ("", end) if s + e in vocabulary}
        for t in live:
            self.left[t] = self.right[t] = [(t, NEVER)]
        for number, (a, b) in enumerate(merges):
            u, v, uv = vocabulary[a], vocabulary[b], vocabulary[a + b]
            if u in live and v in live and uv not in live and self.arc(u, v):
                live.add(uv)
                self.left[uv] = [(uv, NEVER), (u, number), *self.left[u][1:]]
                self.right[uv] = [(uv, NEVER), (v, number), *self.right[v][1:]]
            self.removed.setdefault(u << 20 | v, number)
        self.inner = {self.label[t]: t for t in live if not self.label[t].endswith(end)}
        self.final = {self.label[t].removesuffix(end): t for t in live if self.label[t].endswith(end)}
        self.tree = self._tree(sorted(self.inner.items())) or {}

    @staticmethod
    def _tree(tokens: list[tuple[str, int]], depth: int = 0) -> dict | None:
        """Sorted tokens -> {symbol: (token that ends here or -1, what may follow)}."""
        out = {}
        for symbol, group in groupby(tokens, key=lambda x: x[0][depth]):
            some = list(group)
            own = some[0][1] if len(some[0][0]) == depth + 1 else -1
            out[symbol] = (own, TokenAutomaton._tree(some[own >= 0 :], depth + 1))
        return out or None

    def arc(self, x: int, w: int) -> bool:
        """Whether arc ``w`` leaves the state that ``x`` enters, after the merges compiled so far."""
        for u, until in self.right[x]:
            for v, since in self.left[w]:
                n = self.removed.get(u << 20 | v)
                if n is not None and n < until and n <= since:
                    return False
        return True

    def _leaves(self, x: int, w: int) -> bool:
        known = self.arcs.get(x << 20 | w)
        if known is None:
            if len(self.arcs) >= ARCS_REMEMBERED:
                self.arcs.clear()
            known = self.arcs[x << 20 | w] = self.arc(x, w)
        return known

    def walk(self, word: str) -> list[int]:
        """Token ids along the path of a word of byte symbols."""
        if (t := self.final.get(word)) is not None:
            return [t]
        n, at, prev, path, turns, dead = len(word), 0, -1, [], [], set()
        known, far = self.arcs, self._far
        while True:
            left = far(word, at, n)  # tokens that may come next, the longest last
            while True:
                while left:
                    to, t = left.pop()
                    if to in dead:
                        continue
                    if prev < 0:
                        break
                    leaves = known.get(prev << 20 | t)
                    if leaves if leaves is not None else self._leaves(prev, t):
                        break
                else:
                    dead.add(at)
                    if not turns:
                        raise ValueError(f"no path for {word[:50]!r}")
                    at, prev, left = turns.pop()
                    path.pop()
                    continue
                break
            path.append(t)
            if to == n:
                return path
            turns.append((at, prev, left))
            at, prev = to, t

    def _far(self, word: str, at: int, n: int) -> list[tuple[int, int]]:
        """End and token of every arc that reads on from ``at``, by length; inside the word as far as the tree of tokens goes."""
        out, node = [], self.tree
        for i in range(at, n - 1):
            hit = node.get(word[i])
            if hit is None:
                break
            t, node = hit
            if t >= 0:
                out.append((i + 1, t))
            if node is None:
                break
        if (t := self.final.get(word[at:] if at else word)) is not None:
            out.append((n, t))
        return out


class WordCoder(dict):
    """Word -> (ids as text, arc labels as text), remembered up to a bounded number of words."""

    def __init__(self, model: str):
        super().__init__()
        self.older: dict[str, tuple[str, str]] = {}
        self.path = find(model)
        with open(self.path, encoding="utf-8") as f:
            spec = json.load(f)
        bpe = spec["model"]
        self.automaton = TokenAutomaton(bpe["vocab"], [tuple(m) if not isinstance(m, str) else tuple(m.split(" ")) for m in bpe["merges"]], bpe["end_of_word_suffix"])
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.apart = re.compile("(" + "|".join(re.escape(t) for t in sorted(self.added, key=len, reverse=True)) + ")") if self.added else None
        self.symbols = byte_symbols()
        plain = sorted({c for i in range(PLAIN_BELOW) for c in chr(i) + chr(i).lower()})
        kind = {k: "".join(re.escape(c) for c in plain if unicodedata.category(c)[0] == k) for k in "LN"}
        space = "\t-\r \x85\xa0"
        self.plain_text = re.compile(f"[\0-{chr(PLAIN_BELOW - 1)}]*").fullmatch
        # fixed values: the contractions of the vocabulary file's pattern
        self.split = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d|[{kind['L']}]+|[{kind['N']}]|[^{space}{kind['L']}{kind['N']}]+").findall

    @cached_property
    def library(self):
        """Only to normalise and pre-split texts beyond Latin letters; loaded when the first one comes."""
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self.path)

    def __missing__(self, word: str) -> tuple[str, str]:
        out = self.older.get(word) or self.of_symbols(word if word.isascii() and word.isprintable() else "".join(map(self.symbols.__getitem__, word.encode())))
        if len(word) <= LONGEST:
            if len(self) >= REMEMBERED // 2:  # words not met again for that long are forgotten
                self.older = dict(self)
                self.clear()
            self[word] = out
        return out

    def forget(self) -> None:
        self.clear()
        self.older = {}

    def of_symbols(self, word: str) -> tuple[str, str]:
        ids = self.automaton.walk(word)
        return " ".join(map(str, ids)), " ".join(map(self.automaton.label.__getitem__, ids))

    def parts(self, text: str) -> list[tuple[str, str]]:
        if self.apart and "<|" in text and len(cut := self.apart.split(text)) > 1:
            return [x for i, p in enumerate(cut) for x in ([(str(self.added[p]), p)] if i % 2 else self.parts(p) if p else [])]
        if self.plain_text(text):
            return list(map(self.__getitem__, self.split(text.lower())))
        pre = self.library.pre_tokenizer.pre_tokenize_str(self.library.normalizer.normalize_str(text))
        return [self.of_symbols(w) for w, _ in pre]

    def encode(self, text: str | None) -> tuple[str, str]:
        """Ids and arc labels of a text, each joined by one space."""
        if not text:
            return "", ""
        parts = self.parts(text)
        return " ".join([p[0] for p in parts]), " ".join([p[1] for p in parts])

    def decode(self, ids: list[int]) -> str:
        """The arcs' labels as the file's decoder (none) joins them."""
        special = {i: t for t, i in self.added.items()}
        return " ".join(special.get(i) or self.automaton.label[i] for i in ids)


@contextmanager
def coder(model: str) -> Iterator[WordCoder]:
    """The worker's compiled automaton, kept until another operator's task comes; the words of a task are forgotten when it ends."""
    known = kept("bpe")
    if model not in known:
        known.clear()
        known[model] = WordCoder(model)
    own = known[model]
    try:
        yield own
    finally:
        own.forget()
        own.automaton.arcs.clear()
        give_back()


def _texts(docs: DataFrame, key: str, text: str) -> DataFrame:
    return docs.select(F.col(key).alias("k"), F.col(text).alias("t"))


def some(b: pa.RecordBatch, size: int = TOGETHER) -> Iterator[pa.RecordBatch]:
    """``(key, text)`` in order, so many bytes of text at a time (a longer text alone)."""
    ends = np.cumsum(pa.compute.fill_null(pa.compute.binary_length(b.column(1)), 0).to_numpy(zero_copy_only=False))
    at, done = 0, 0
    while at < b.num_rows:
        to = max(at + 1, int(np.searchsorted(ends, done + size, "right")))
        yield b.slice(at, to - at)
        at, done = to, int(ends[to - 1])


def id_lists(rows: list[str]) -> tuple[pa.Array, pa.Array]:
    """Ids as text -> ``(ids, n_tokens)``."""
    ids = [np.array(i.split(), np.int32) for i in rows]
    lengths = np.array([len(x) for x in ids], np.int64)
    ends = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, np.int32), *ids]))), pa.array(lengths)


def encode(docs: DataFrame, model: str = MODEL, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``(key, ids array<int>, n_tokens long)`` of every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with coder(model) as c:
            for b in (x for whole in batches for x in some(whole)):
                yield pa.RecordBatch.from_arrays([b.column(0), *id_lists([c.encode(t.as_py())[0] for t in b.column(1)])], ["k", "ids", "n_tokens"])

    kind = docs.schema[key].dataType.simpleString()
    return _texts(docs, key, text).mapInArrow(run, f"k {kind}, ids array<int>, n_tokens long").withColumnRenamed("k", key)


def decode(tokens: DataFrame, model: str = MODEL, key: str = "doc_id", ids: str = "ids") -> DataFrame:
    """``(key, text)`` from arrays of ids; a null array decodes to the empty text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with coder(model) as c:
            for b in batches:
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array([c.decode(x or []) for x in b.column(1).to_pylist()], pa.string())], ["k", "text"])

    kind = tokens.schema[key].dataType.simpleString()
    return tokens.select(F.col(key).alias("k"), F.col(ids).alias("i")).mapInArrow(run, f"k {kind}, text string").withColumnRenamed("k", key)


def round_trip(docs: DataFrame, model: str = MODEL, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``(key, ids array<int>, n_tokens long, decoded string)`` of every whole text: encoded, and decoded again from the arcs passed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with coder(model) as c:
            for b in (x for whole in batches for x in some(whole)):
                both = [c.encode(t.as_py()) for t in b.column(1)]
                yield pa.RecordBatch.from_arrays([b.column(0), *id_lists([i for i, _ in both]), pa.array([x for _, x in both], pa.string())], ["k", "ids", "n_tokens", "decoded"])

    kind = docs.schema[key].dataType.simpleString()
    return _texts(docs, key, text).mapInArrow(run, f"k {kind}, ids array<int>, n_tokens long, decoded string").withColumnRenamed("k", key)


def digests(docs: DataFrame, model: str = MODEL, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``(key, n_tokens, ids_sha256, decoded_sha256)``; one pass, no shuffle, no id leaves the worker."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        with coder(model) as c:
            for b in batches:
                n, i, d = [], [], []
                for t in b.column(1):
                    ids, labels = c.encode(t.as_py())
                    n.append(ids.count(" ") + 1 if ids else 0)
                    i.append(sha(ids))
                    d.append(sha(labels))
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(i), pa.array(d)], ["k", "n_tokens", "ids_sha256", "decoded_sha256"])

    kind = docs.schema[key].dataType.simpleString()
    return _texts(docs, key, text).mapInArrow(run, f"k {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string").withColumnRenamed("k", key)


def op9_bpe_codec(spark, sf_dir: str) -> DataFrame:
    return digests(spark.read.parquet(f"{sf_dir}/documents.parquet"))
