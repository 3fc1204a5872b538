"""Greedy word-piece token counts by a linear longest-match automaton.

The vocabulary is a trie. Where a word's next symbol cannot be matched, the
automaton does not back up: the node's failure link leads to the node of what is
left after the longest pieces are taken off, and the number of pieces taken is
precomputed with the link. Counting a word's pieces is thus one pass over its
symbols and builds no piece.
"""

from __future__ import annotations

import json
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType


class Automaton:
    """Longest-match counter over byte strings.

    heads: pieces that begin a word; tails: pieces that go on in one. An empty head
    is the mark of a word's beginning as a piece of its own: a word that no other
    head matches is the mark and tails. A word that cannot be covered from left to
    right counts as one unknown token.
    """

    def __init__(self, heads: Iterable[bytes], tails: Iterable[bytes]):
        heads = list(heads)
        self.next: list[dict[int, int]] = [{}, {}]  # 0: at a word's start, 1: within a word
        self.ends = [False, False]
        for start, pieces in ((0, heads), (1, tails)):
            for p in pieces:
                if p:
                    at = start
                    for c in p:
                        to = self.next[at].get(c)
                        if to is None:
                            to = len(self.next)
                            self.next.append({})
                            self.ends.append(False)
                            self.next[at][c] = to
                        at = to
                    self.ends[at] = True
        self.fail = [-1] * len(self.next)
        self.popped = [0] * len(self.next)
        if b"" in heads:
            self.fail[0], self.popped[0] = 1, 1
        level = [0, 1]
        while level:
            deeper = []
            for u in level:
                for c, v in self.next[u].items():
                    deeper.append(v)
                    if self.ends[v]:
                        self.fail[v], self.popped[v] = 1, 1
                        continue
                    z, n = self.fail[u], self.popped[u]
                    while z >= 0 and c not in self.next[z]:
                        n += self.popped[z]
                        z = self.fail[z]
                    if z >= 0:
                        self.fail[v], self.popped[v] = self.next[z][c], n
            level = deeper

    def count(self, word: bytes) -> int:
        """Pieces of a word: 0 if empty, 1 if it cannot be covered."""
        at, n = 0, 0
        for c in word:
            while (to := self.next[at].get(c)) is None:
                n += self.popped[at]
                at = self.fail[at]
                if at < 0:
                    return 1
            at = to
        while at > 1:  # what is matched but not taken off yet
            n += self.popped[at]
            at = self.fail[at]
        return n if at == 1 or not word else 1


def vocabulary(file: str) -> tuple[list[bytes], list[bytes]]:
    """Heads and tails of a byte-level vocabulary file: pieces that begin with the space mark begin words; the mark is not part of them."""
    tokens = json.load(open(file, encoding="utf-8"))["model"]["vocab"]
    # fixed rule of byte-level vocabularies: printable bytes stand for themselves, the others follow from U+0100 on
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    back = {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(sorted(set(range(256)) - set(own)))}
    heads, tails = [], []
    for t in tokens:
        if all(c in back for c in t):
            raw = bytes(back[c] for c in t)
            (heads if raw[:1] == b" " else tails).append(raw[1:] if raw[:1] == b" " else raw)
    return heads, tails


class _Counts(dict):
    """Distinct words' counts, filled as they come, emptied when too many."""

    def __init__(self, automaton: Automaton, most: int = 500_000):
        self.automaton, self.most = automaton, most

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.most:
            self.clear()
        n = self[word] = self.automaton.count(word)
        return n


_ready: dict[str, _Counts] = {}


def count_tokens(docs: DataFrame, vocabulary_file: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: (id, n_words, n_tokens, longest_word_tokens).

    Words are split at ASCII white space. Null and empty texts have no words and no
    tokens. Rows pass one by one: repeats, ties, null ids and other columns have
    no effect. The vocabulary file must be on every executor. No shuffle.
    """
    schema = StructType([StructField(id_col, docs.schema[id_col].dataType), *(StructField(c, LongType()) for c in ("n_words", "n_tokens", "longest_word_tokens"))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if vocabulary_file not in _ready:
            _ready[vocabulary_file] = _Counts(Automaton(*vocabulary(vocabulary_file)))
        of = _ready[vocabulary_file].__getitem__
        for b in batches:
            words, tokens, longest = [], [], []
            for t in b.column(1).to_pylist():
                each = [of(w) for w in (t or "").encode().split()]
                words.append(len(each))
                tokens.append(sum(each))
                longest.append(max(each, default=0))
            yield pa.record_batch([b.column(0), *(pa.array(x, pa.int64()) for x in (words, tokens, longest))], names=schema.names)

    return docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text")).mapInArrow(run, schema)
