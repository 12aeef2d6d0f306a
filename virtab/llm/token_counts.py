"""Greedy word-piece token counts in linear time, without building the pieces.

The vocabulary is a trie. Each node knows where matching goes on when it has no next edge: its failure
link, the node of what is left after the longest pieces are taken off its string, and how many
tokens that takes off. Both are precomputed, so a word costs one step a character whatever its
pieces are. A character that is no piece counts as its UTF-8 bytes (``unknown="bytes"``, for
vocabularies with byte pieces), or makes its whole word one token (``unknown="word"``).

Defined results: null and empty texts have 0 words and 0 tokens; words are what white space
separates; a word of any length is counted whole; rows that repeat an id are counted each.
"""

from __future__ import annotations

import hashlib
from collections import deque
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .sentencepieces import MARK, NORMAL, USER, model_blob, read_model
from .store import ship

_EDGE = 1 << 21  # over all code points


class Counter:
    """``lead`` goes before each word. With ``continuation`` (as "##") pieces that begin with it are those inside a word: they
    make a second trie, and what is left of a word after a piece goes on in that one."""

    def __init__(self, pieces: Iterable[str], lead: str = "", unknown: str = "bytes", continuation: str | None = None):
        if unknown not in ("bytes", "word"):
            raise ValueError("unknown is 'bytes' or 'word'")
        self.lead, self.unknown = lead, unknown
        vocab = {p for p in pieces if p}
        inside = {p[len(continuation) :] for p in vocab if p.startswith(continuation) and p != continuation} if continuation else vocab
        starts = {p for p in vocab if not p.startswith(continuation)} if continuation else vocab
        letters = {c for p in starts | inside for c in p}
        self.edges: dict[int, int] = {}
        self.inner = 1 if continuation else 0
        ends, self.nodes = {}, self.inner + 1
        for root, own in {0: starts, self.inner: inside}.items():
            # characters that only longer pieces hold stand for unknown ones
            weight = dict.fromkeys(own, 1) | {c: len(c.encode("utf-8", "surrogatepass")) if unknown == "bytes" else -1 for c in letters - own}
            for p, w in weight.items():
                at = root
                for c in p:
                    key = at * _EDGE + ord(c)
                    if key not in self.edges:
                        self.edges[key] = self.nodes
                        self.nodes += 1
                    at = self.edges[key]
                ends[at] = w
        self._link(ends)
        self.words: dict[str, int] = {}
        self.start = self._walk(lead)

    def _link(self, ends: dict[int, int]) -> None:
        """Failure links and popped counts, breadth first. A popped count below 0 stands for an unknown character."""
        children: dict[int, list[tuple[int, int]]] = {}
        for key, child in self.edges.items():
            children.setdefault(key // _EDGE, []).append((key % _EDGE, child))
        self.fail, self.pops = [self.inner] * self.nodes, [0] * self.nodes
        self.bad = [False] * self.nodes
        queue = deque((root, root, 0) for root in sorted({0, self.inner}))
        while queue:
            node, parent, c = queue.popleft()
            if node > self.inner:
                if node in ends:
                    self.pops[node], self.bad[node] = abs(ends[node]), ends[node] < 0
                else:
                    z, n, bad = self.fail[parent], self.pops[parent], self.bad[parent]
                    while (nxt := self.edges.get(z * _EDGE + c)) is None:
                        n, bad, z = n + self.pops[z], bad or self.bad[z], self.fail[z]
                    self.fail[node], self.pops[node], self.bad[node] = nxt, n, bad
            queue.extend((child, node, c) for c, child in children.get(node, ()))

    def _walk(self, s: str, node: int = 0, n: int = 0, bad: bool = False) -> tuple[int, int, bool]:
        edges, fail, pops, inner = self.edges, self.fail, self.pops, self.inner
        for ch in s:
            c = ord(ch)
            while (nxt := edges.get(node * _EDGE + c)) is None:
                if node <= inner:
                    n += len(ch.encode("utf-8", "surrogatepass"))
                    bad, nxt = True, inner
                    break
                n += pops[node]
                bad = bad or self.bad[node]
                node = fail[node]
            node = nxt
        return node, n, bad

    def count(self, word: str) -> int:
        """Tokens of one word."""
        node, n, bad = self._walk(word, *self.start)
        while node > self.inner:
            n += self.pops[node]
            bad = bad or self.bad[node]
            node = self.fail[node]
        return 1 if bad and self.unknown == "word" else n

    def __getitem__(self, word: str) -> int:
        if (n := self.words.get(word)) is None:
            n = self.count(word)
            if len(word) <= 64:
                if len(self.words) >= 400_000:
                    self.words.clear()
                self.words[word] = n
        return n


def model_counter(blob: bytes) -> Counter:
    m = read_model(blob)
    return Counter((p for p, t in zip(m.pieces, m.types) if t in (NORMAL, USER)), MARK, "bytes" if m.byte_fallback else "word")


def list_counter(blob: bytes) -> Counter:
    """Of a vocabulary file with a piece a line, those inside a word marked by ##; a word with an unknown character is one token."""
    return Counter(blob.decode().splitlines(), "", "word", "##")


_counters: dict[str, Counter] = {}


def token_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model_path: str | None = None) -> DataFrame:
    """Per document: n_words, n_tokens of the whole text. The vocabulary (a .model, or a .txt of pieces; under 16 MB) travels with the task; a worker builds its automaton once."""
    ship(docs.sparkSession)
    blob, listed = model_blob(model_path), (model_path or "").endswith(".txt")
    if len(blob) > 16 << 20:
        raise ValueError("vocabularies over 16 MB are not sent with tasks")
    key = hashlib.sha256(blob).hexdigest()

    @F.pandas_udf("n_words long, n_tokens long")
    def counted(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        if key not in _counters:
            _counters[key] = (list_counter if listed else model_counter)(blob)
        counter = _counters[key]
        try:
            for texts in batches:
                words = [t.split() if t else [] for t in texts]
                yield pd.DataFrame({"n_words": np.fromiter(map(len, words), np.int64, len(words)), "n_tokens": np.array([sum(map(counter.__getitem__, w)) for w in words], np.int64)})
        finally:  # the worker lives on: the words it remembers must not
            counter.words.clear()

    return docs.select(F.col(id_col), counted(F.col(text_col)).alias("c")).select(id_col, "c.n_words", "c.n_tokens")


def op1_token_counts(spark, sf_dir: str) -> DataFrame:
    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
