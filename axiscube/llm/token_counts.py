"""Token counts by a linear longest-match automaton.

The vocabulary is a trie. Where a node has no child for the next character, its failure link tells where
matching goes on once its longest pieces are popped, and a number precomputed with the link says how many pieces that were, so
greedy longest-match lengths come out in one pass over a word without building a piece.
"""

from __future__ import annotations

import json
from collections import deque

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import map_columns, texts_of


class Automaton:
    """Greedy longest-match piece counts of words over two vocabularies: pieces at a word's start and pieces after it."""

    def __init__(self, first: set[str], later: set[str]) -> None:
        # Node 0 roots the pieces at a word's start, node 1 the later ones.
        self.child: list[dict[str, int]] = [{}, {}]
        self.ends = [False, False]
        for root, pieces in ((0, first), (1, later)):
            for piece in sorted(p for p in pieces if p):
                at = root
                for ch in piece:
                    nxt = self.child[at].get(ch)
                    if nxt is None:
                        nxt = self.child[at][ch] = len(self.child)
                        self.child.append({})
                        self.ends.append(False)
                    at = nxt
                self.ends[at] = True
        self.fail = [-1] * len(self.child)
        self.pops = [0] * len(self.child)
        queue = deque([(0, True), (1, True)])
        while queue:
            at, _ = queue.popleft()
            for ch, nxt in self.child[at].items():
                if self.ends[nxt]:
                    self.fail[nxt], self.pops[nxt] = 1, 1
                else:
                    z, n = self.fail[at], self.pops[at]
                    while z >= 0 and ch not in self.child[z]:
                        n += self.pops[z]
                        z = self.fail[z]
                    if z >= 0:
                        self.fail[nxt], self.pops[nxt] = self.child[z][ch], n
                queue.append((nxt, False))

    def count(self, word: str) -> int:
        """Pieces of the word, or -1 if greedy matching meets a place that no piece fits."""
        at, n, child, fail, pops = 0, 0, self.child, self.fail, self.pops
        for ch in word:
            nxt = child[at].get(ch)
            while nxt is None:
                if fail[at] < 0:
                    return -1
                n += pops[at]
                at = fail[at]
                nxt = child[at].get(ch)
            at = nxt
        while at != 1:  # pop what is left at the word's end
            if fail[at] < 0:
                return -1 if word else 0
            n += pops[at]
            at = fail[at]
        return n


def greedy_count(word: str, first: set[str], later: set[str]) -> int:
    """The same by trying every length: for tests."""
    at = n = 0
    while at < len(word):
        pieces = first if at == 0 else later
        end = next((e for e in range(len(word), at, -1) if word[at:e] in pieces), 0)
        if not end:
            return -1
        at, n = end, n + 1
    return n


def vocabulary(path: str) -> tuple[set[str], set[str]]:
    """(first, later) pieces of a public vocabulary file: a SentencePiece model's, where U+2581 marks a word's start, or a JSON vocabulary's, where "##" marks later pieces or "</w>" a word's end."""
    if path.endswith(".model"):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces = [sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i))]
        return {p for p in pieces if p.startswith("▁")}, {p for p in pieces if not p.startswith("▁")}
    with open(path, encoding="utf-8") as f:
        got = json.load(f)
    pieces = got["model"]["vocab"] if "model" in got else got
    if any(p.startswith("##") for p in pieces):
        return {p for p in pieces if not p.startswith("##")}, {p[2:] for p in pieces if p.startswith("##")}
    plain = {p.removesuffix("</w>") for p in pieces}
    return plain, plain


def count_tokens(docs: DataFrame, first: set[str], later: set[str], start: str = "▁", text_col: str = "text", most_kept: int = 1 << 18) -> DataFrame:
    """docs with n_words, n_tokens and n_unknown (long) over whole texts.

    Words are what white space ([\\x09-\\x0D\\x20]) parts, with `start` before each. A word that some character of it breaks counts
    as one unknown token. Null and empty texts have none. Columns of the added names are replaced.
    The vocabulary is broadcast: its size is that of its file. At most `most_kept` words' counts are remembered a worker.
    """
    held = docs.sparkSession.sparkContext.broadcast((sorted(first), sorted(later)))
    machine: list = []

    class Known(dict):
        def __missing__(self, word: bytes) -> int:
            if len(self) >= most_kept:
                self.clear()
            n = self[word] = machine[0].count(start + word.decode())
            return n

    known = Known()

    def work(batch: pa.RecordBatch):
        if not machine:
            machine.append(Automaton(*map(set, held.value)))
        words, tokens, unknown = [], [], []
        for text in texts_of(batch, text_col):
            counts = list(map(known.__getitem__, (text or b"").split()))
            missed = counts.count(-1)
            words.append(len(counts))
            tokens.append(sum(counts) + 2 * missed)
            unknown.append(missed)
        return {"n_words": pa.array(words, pa.int64()), "n_tokens": pa.array(tokens, pa.int64()), "n_unknown": pa.array(unknown, pa.int64())}

    return map_columns(docs, work, {n: T.LongType() for n in ("n_words", "n_tokens", "n_unknown")})
