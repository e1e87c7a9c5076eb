"""Token counts by a linear longest-match automaton.

The vocabulary is a trie of word-initial pieces and of continuation pieces. Each node has a
failure link and the number of tokens popped when it is followed, both computed once, so a
word is counted in one pass over its characters and no piece is ever built.

Words are the runs without ASCII white space. A word that greedy longest match can't cover is
one unknown token. Defined results: null or empty text has no words and no tokens; repeated
rows give repeated results; an empty table gives an empty result. Words of any length count.
"""

from __future__ import annotations

import re
from collections import deque
from collections.abc import Iterable
from functools import lru_cache

from pyspark.sql import DataFrame

from .common import map_rows

CACHE = 400_000
WORDS = re.compile(r"[^\x20\x09-\x0D]+")


class LongestMatch:
    """initial: pieces that start a word; inner: pieces that continue one."""

    def __init__(self, initial: Iterable[str], inner: Iterable[str]):
        self.next: dict[tuple[int, str], int] = {}
        self.start, self.inner = 0, 1
        edges: list[list[tuple[str, int]]] = [[], []]
        final = [False, False]
        for root, pieces in ((self.start, initial), (self.inner, inner)):
            for piece in pieces:
                v = root
                for c in piece:
                    if (w := self.next.get((v, c))) is None:
                        w = self.next[v, c] = len(final)
                        edges[v].append((c, w))
                        edges.append([])
                        final.append(False)
                    v = w
                final[v] = final[v] or v > 1
        self.fail: list[int] = [-1] * len(final)
        self.popped = [0] * len(final)
        todo = deque([self.start, self.inner])
        while todo:
            u = todo.popleft()
            for c, v in edges[u]:
                todo.append(v)
                if final[v]:
                    self.fail[v], self.popped[v] = self.inner, 1
                    continue
                z, n = self.fail[u], self.popped[u]
                while z >= 0 and (z, c) not in self.next:
                    z, n = self.fail[z], n + self.popped[z]
                if z >= 0:
                    self.fail[v], self.popped[v] = self.next[z, c], n

    def count(self, word: str) -> int:
        """Tokens of a word, or 0 if it can't be covered."""
        nxt, fail, popped, v, n = self.next, self.fail, self.popped, self.start, 0
        for c in word:
            while (w := nxt.get((v, c))) is None:
                if fail[v] < 0:
                    return 0
                n += popped[v]
                v = fail[v]
            v = w
        while v != self.inner:
            if fail[v] < 0:
                return 0
            n += popped[v]
            v = fail[v]
        return n


class Counter(dict):
    """A bounded cache from word to its count."""

    def __init__(self, automaton: LongestMatch):
        super().__init__()
        self.automaton = automaton

    def __missing__(self, word: str) -> int:
        n = self.automaton.count(word)
        if len(word) <= 64:
            if len(self) >= CACHE:
                self.clear()
            self[word] = n
        return n


def vocabulary(path: str) -> tuple[list[str], list[str]]:
    """Word-initial and continuation pieces of a sentencepiece model file."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    initial, inner = [], []
    for i in range(model.get_piece_size()):
        if model.is_control(i) or model.is_unknown(i) or model.is_byte(i):
            continue
        piece = model.id_to_piece(i)
        (initial if piece.startswith("▁") else inner).append(piece.removeprefix("▁"))
    return [p for p in initial if p], [p for p in inner if p]


@lru_cache(maxsize=4)
def counter(path: str) -> Counter:
    """One automaton per Python worker and vocabulary."""
    return Counter(LongestMatch(*vocabulary(path)))


def wordpiece_counts(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_tokens (an unknown word counts as one), n_unknown."""

    def run(ids, texts):
        get, out = counter(path).__getitem__, {"doc_id": ids, "n_words": [], "n_tokens": [], "n_unknown": []}
        for text in texts:
            counts = [get(w) for w in WORDS.findall(text)]
            unknown = counts.count(0)
            out["n_words"].append(len(counts))
            out["n_tokens"].append(sum(counts) + unknown)
            out["n_unknown"].append(unknown)
        return out

    return map_rows(df, run, "doc_id long, n_words long, n_tokens long, n_unknown long", id_col, text_col)
