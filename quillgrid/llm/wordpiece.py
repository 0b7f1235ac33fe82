"""Token counts by a linear longest-match automaton over a word-piece vocabulary.

A trie holds the vocabulary: pieces that start a word below one root, pieces inside a word below
another. Each node has a failure link and the number of pieces that greedy longest match has
settled once reading fails there, so a word's number of pieces needs one pass over its characters
and no piece is ever built. A bare word mark in the vocabulary is a piece without characters: where
no longer piece starts the word, it counts one and leads to the inner pieces. With byte pieces, a
character that no piece covers counts its UTF-8 bytes. Without them, a word that the vocabulary
can't cover counts as one unknown piece.

Words are runs of characters other than space and U+0009..U+000D. Null text is the empty text.
No row depends on another, so there is no shuffle.
"""

from __future__ import annotations

import re
from collections import deque

import pyarrow as pa
from pyspark.sql import DataFrame

from quillgrid.llm.textcore import WORD, held, slices
from quillgrid.session import ship


class LongestMatch:
    """first: pieces at a word's start (the empty one is the bare mark); inner: pieces after that; by_bytes: characters that no piece covers count their bytes."""

    def __init__(self, first: set[str], inner: set[str], memory: int = 400_000, by_bytes: bool = False):
        self.child: list[dict[str, int]] = [{}, {}]
        ends: set[int] = set()
        for root, pieces in ((0, first), (1, inner)):
            for p in pieces:
                node = root
                for ch in p:
                    nxt = self.child[node].get(ch)
                    if nxt is None:
                        nxt = self.child[node][ch] = len(self.child)
                        self.child.append({})
                    node = nxt
                if p:
                    ends.add(node)
        self.fail, self.pops = [-1] * len(self.child), [0] * len(self.child)
        if "" in first:
            self.fail[0], self.pops[0] = 1, 1
        todo = deque([0, 1])
        while todo:
            u = todo.popleft()
            for ch, v in self.child[u].items():
                todo.append(v)
                if v in ends:
                    self.fail[v], self.pops[v] = 1, 1
                    continue
                last, z, n = u, self.fail[u], self.pops[u]
                while z >= 0 and ch not in self.child[z]:
                    n += self.pops[z]
                    last, z = z, self.fail[z]
                if z >= 0:
                    self.fail[v], self.pops[v] = self.child[z][ch], n
                elif by_bytes and last == 1:  # all before ch is settled, and no inner piece starts with it
                    self.fail[v], self.pops[v] = 1, n + len(ch.encode())
        self.memory, self.known, self.by_bytes = memory, {}, by_bytes

    def count(self, word: str) -> int:
        """Number of pieces of a word; 0 if it is unknown."""
        child, fail, pops = self.child, self.fail, self.pops
        at, n = 0, 0
        for ch in word:
            while (nxt := child[at].get(ch)) is None:
                if at == 1 and self.by_bytes:
                    n, nxt = n + len(ch.encode()), 1
                    break
                n += pops[at]
                at = fail[at]
                if at < 0:
                    return 0
            at = nxt
        while at > 1:
            n += pops[at]
            at = fail[at]
            if at < 0:
                return 0
        return n

    def forget(self) -> None:
        self.known = {}

    def counted(self, word: str) -> int:
        found = self.known.get(word)
        if found is None:
            if len(self.known) >= self.memory:
                self.known.clear()
            found = self.known[word] = self.count(word)
        return found


def from_sentencepiece(path: str) -> LongestMatch:
    """Pieces with the word mark start a word (without it), the others are inner; byte pieces, if there is one for each byte, stand for other characters; control pieces are left out. One a worker process."""

    def load() -> LongestMatch:
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces = [model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i))]
        mark = "▁"
        return LongestMatch({p[1:] for p in pieces if p[0] == mark}, {p for p in pieces if p[0] != mark}, by_bytes=sum(map(model.is_byte, range(model.get_piece_size()))) == 256)
    return held(("pieces", path), load)


def token_counts(df: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of df: id, n_words, n_tokens (an unknown word is one), n_unknown (all long)."""
    ship(df.sparkSession)

    def run(batches):
        automaton, split = from_sentencepiece(vocabulary), re.compile(WORD)
        for part, texts in slices(batches, text_col):
            rows = []
            for t in texts:
                counts = list(map(automaton.counted, split.findall(t or "")))
                rows.append((len(counts), sum(counts) + (unknown := counts.count(0)), unknown))
            cols = list(zip(*rows, strict=True))
            yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(c, pa.int64()) for c in cols)], names=[id_col, "n_words", "n_tokens", "n_unknown"])

    return df.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {df.schema[id_col].dataType.simpleString()}, n_words long, n_tokens long, n_unknown long")
