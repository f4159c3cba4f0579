"""Greedy longest-match word-piece counts in time linear in the text, without building the pieces.

A trie holds the vocabulary: pieces that begin a word (with the space before it) and pieces that go on. Each node
has a failure link and the number of pieces that following it pops. Reading a word walks the trie byte by byte; where no
child fits, popped pieces are counted and the walk goes on from the link, so no byte is read twice.

The vocabulary comes from a tokenizer file whose path is a parameter. Words are [^\\x20\\x09-\\x0D]+.

Defined results: a null, empty or blank text has no words and no tokens; a word that no pieces cover counts as one
unknown token; repeated rows get equal counts; null ids are kept; an empty table gives no rows; only doc_id and text
are read.
"""

from __future__ import annotations

import json
from collections import deque
from collections.abc import Iterable, Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from snapbracket.llm.common import MEMO, map_rows, table
from snapbracket.llm.packing import default_tokenizer


class PieceCounter:
    """Counts pieces of words; `first` are the pieces that may begin a word, `rest` those that may follow."""

    def __init__(self, first: Iterable[bytes], rest: Iterable[bytes]) -> None:
        self.next: list[dict[int, int]] = [{}, {}]
        self.whole, self.link, self.popped = [False, False], [-1, -1], [0, 0]
        for root, pieces in ((0, first), (1, rest)):
            for p in pieces:
                v = root
                for c in p:
                    if c not in self.next[v]:
                        self.next[v][c] = len(self.next)
                        self.next.append({})
                        self.whole.append(False)
                        self.link.append(-1)
                        self.popped.append(0)
                    v = self.next[v][c]
                self.whole[v] = v > 1
        todo = deque((0, 1))
        while todo:
            u = todo.popleft()
            for c, v in self.next[u].items():
                if self.whole[v]:
                    self.link[v], self.popped[v] = 1, 1
                else:
                    z, n = self.link[u], self.popped[u]
                    while z >= 0 and c not in self.next[z]:
                        n, z = n + self.popped[z], self.link[z]
                    if z >= 0:
                        self.link[v], self.popped[v] = self.next[z][c], n
                todo.append(v)
        self.memo: dict[bytes, int] = {}

    def count(self, word: bytes) -> int:
        v, n = 0, 0
        for c in word:
            while c not in self.next[v]:
                n, v = n + self.popped[v], self.link[v]
                if v < 0:
                    return 1
            v = self.next[v][c]
        while v != 1:
            n, v = n + self.popped[v], self.link[v]
            if v < 0:
                return 1
        return n

    def total(self, words: list[bytes]) -> int:
        memo, n = self.memo, 0
        for w in words:
            k = memo.get(w)
            if k is None:
                if len(memo) >= MEMO:
                    memo.clear()
                k = memo[w] = self.count(b" " + w)
            n += k
        return n


def byte_pieces(path: str) -> tuple[list[bytes], list[bytes]]:
    """The pieces of a byte-level vocabulary as bytes: those with a leading space, and those without any blank."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    byte_of = {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(b for b in range(256) if b not in shown)}
    first, rest = [], []
    for token in json.loads(Path(path).read_text())["model"]["vocab"]:
        if all(c in byte_of for c in token):
            b = bytes(byte_of[c] for c in token)
            if b[:1] == b" " and b" " not in b[1:]:
                first.append(b)
            elif not any(c in b" \t\n\x0b\x0c\r" for c in b):
                rest.append(b)
    return first, rest


_LOADED: dict[str, PieceCounter] = {}


def token_counts(docs: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, n_words, n_tokens) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where = path or default_tokenizer()
        if where not in _LOADED:
            _LOADED[where] = PieceCounter(*byte_pieces(where))
        counter = _LOADED[where]
        for b in batches:
            words, tokens = [], []
            for t in b["text"]:
                w = (t.as_py() or "").encode("utf-8", "surrogatepass").split()
                words.append(len(w))
                tokens.append(counter.total(w))
            yield pa.RecordBatch.from_arrays([b["doc_id"].cast(pa.int64()), pa.array(words, pa.int64()), pa.array(tokens, pa.int64())], ["doc_id", "n_words", "n_tokens"])

    return map_rows(docs, run, "doc_id long, n_words long, n_tokens long", "doc_id", "text")


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"))
