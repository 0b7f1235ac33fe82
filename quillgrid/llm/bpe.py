"""BPE encoding and decoding by a tokenization automaton.

The automaton's states are the tokens (the state after a token) and its arcs carry tokens. It is
compiled once, by adding one gadget for each merge, in order of rank. The gadget of merge u, v to w:

* the state after w is a copy of the state that the path u, v leads to;
* the state after u loses its arc v;
* a state gets an arc w if it has an arc u (after the loss above) whose state has an arc v.

A path over the finished automaton spells a text's tokens exactly if BPE gives that text those
tokens, and each byte string has one path. Arcs are the complement of what states lost. Labels are
numbered so that a label and those that later gadgets grow from its right are neighbours, so a loss
is one range of numbers; states that lost nothing since they were copied share a row of the table.
For a vocabulary of 50,000 merges the table has about 15,000 rows and 320,000 ranges.

Encoding runs over the table from left to right; the vocabulary's trie names the tokens that begin at a
place, and the table which of them are arcs. Many words are run together, a byte of each at a time:
a prefix has one path, so its last token is known before any place after it is looked at, and nothing
is tried twice. Decoding emits the labels of the arcs.

Pre-splitting and special tokens follow the tokenizer's file. Null text is the empty text, with
no tokens. No row depends on another, so there is no shuffle.
"""

from __future__ import annotations

import hashlib
import json
import re
import struct
from array import array
from bisect import bisect_right
from functools import cached_property
from itertools import filterfalse

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from quillgrid.llm.textcore import held, slices
from quillgrid.session import ship

#: The usual pre-splitting pattern of byte-level BPE (a fixed value).
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def byte_letters() -> dict[str, int]:
    """The letters that stand for bytes in byte-level vocabularies: printable Latin-1 as such, the rest from U+0100 on."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


#: Words of up to so many bytes are run together, in runs of so many bytes; fewer words than the last are run one by one.
LONG, RUN, FEW = 64, 1 << 20, 32


def _packed(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


class MergeAutomaton:
    """Deterministic automaton over tokens; see the module's text.

    labels: the bytes of each token by id; merges: (left id, right id, new id) by rank. A merge
    whose pair no path holds any more makes no state. A token has one merge at most.
    """

    def __init__(self, labels: dict[int, bytes], merges: list[tuple[int, int, int]]):
        self.labels = labels
        made = {w for _, _, w in merges}
        if len(made) < len(merges):
            raise ValueError("two merges make one token")
        self.number, ends = self._numbers([i for i in labels if i not in made], merges)
        number, grown = self.number, ends
        lost: dict[int, tuple | None] = {i: None for i in labels if i not in made}
        for u, v, w in merges:
            if u in lost and v in lost and not self._is_lost(lost[u], number[v]):
                lost[w] = lost[v]
                lost[u] = (number[v], grown[v], lost[u])
                grown[u] = number[w]
        self.rows = self._table(lost)
        self.words = {labels[i]: i for i in lost}
        self.trie: dict = {}
        for i in lost:
            node = self.trie
            for b in labels[i]:
                node = node.setdefault(b, {})
            node[-1] = i

    @staticmethod
    def _numbers(base: list[int], merges: list[tuple[int, int, int]]) -> tuple[dict[int, int], dict[int, int]]:
        """Each label's number and the end of its range: a label, then all that begin with it, from the last merge to the first."""
        begun: dict[int, list[int]] = {}
        for u, _, w in merges:
            begun.setdefault(u, []).append(w)
        number, ends, stack = {}, {}, list(base)
        while stack:
            i = stack.pop()
            if i < 0:
                ends[~i] = len(number)
            else:
                number[i] = len(number)
                stack += [~i, *begun.get(i, ())]
        return number, ends

    @staticmethod
    def _is_lost(chain: tuple | None, number: int) -> bool:
        while chain:
            low, high, chain = chain
            if low <= number < high:
                return True
        return False

    @staticmethod
    def _table(lost: dict[int, tuple | None]) -> dict[int, array]:
        """Each state's row: the borders of its lost ranges, ascending and disjoint. States with one chain share one row."""
        rows: dict[int, array] = {}
        out = {}
        for state, chain in lost.items():
            if (row := rows.get(id(chain))) is None:
                ranges, at = [], chain
                while at:
                    ranges.append(at[:2])
                    at = at[2]
                row = rows[id(chain)] = array("i")
                for low, high in sorted(ranges):
                    if row and low <= row[-1]:
                        row[-1] = max(row[-1], high)
                    else:
                        row.extend((low, high))
            out[state] = row
        return out

    def arc(self, a: int, b: int) -> bool:
        """Has the state after a an arc b?"""
        return not bisect_right(self.rows[a], self.number[b]) & 1

    def encode(self, word: bytes) -> list[int]:
        """The tokens of one pre-split word: from each state the longest token that has an arc, and back from a state with none.

        A prefix has one path, so a place that led nowhere is not tried again, and work is linear in the word.
        """
        if (whole := self.words.get(word)) is not None:
            return [whole]
        trie, rows, number, n = self.trie, self.rows, self.number, len(word)
        out, ends, open_, dead = [], [0], [], set()
        row: array | tuple = ()
        while (at := ends[-1]) < n:
            if len(open_) < len(ends):  # a place met for the first time: the tokens that begin here
                node, found = trie, []
                for j in range(at, n):
                    node = node.get(word[j])
                    if node is None:
                        break
                    if -1 in node:
                        found.append((node[-1], j + 1))
                open_.append(found)
            found = open_[-1]
            while found:
                token, end = found.pop()
                if not bisect_right(row, number[token]) & 1 and end not in dead:
                    out.append(token)
                    ends.append(end)
                    row = rows[token]
                    break
            else:  # no arc leads on, and no other path leads here
                dead.add(at)
                open_.pop()
                ends.pop()
                out.pop()
                row = rows[out[-1]] if out else ()
        return out

    def encode_many(self, words: list[bytes]) -> list[bytes]:
        """The tokens of each word as 32-bit integers: long words one by one, others together."""
        out: list[bytes | None] = [None] * len(words)
        run: list[int] = []
        size = 0
        for i, word in enumerate(words):
            if len(words) < FEW or not 0 < len(word) <= LONG:
                out[i] = _packed(self.encode(word))
                continue
            run.append(i)
            size += len(word)
            if size >= RUN:
                self._together(words, run, out)
                run, size = [], 0
        if run:
            self._together(words, run, out)
        return out

    @cached_property
    def _arrays(self) -> _Arrays:
        return _Arrays(self)

    def _together(self, words: list[bytes], run: list[int], out: list[bytes | None]) -> None:
        found = self._arrays.run([words[i] for i in run])
        for i, ids in zip(run, found, strict=True):
            out[i] = _packed(self.encode(words[i])) if ids is None else ids


class _Arrays:
    """The automaton's trie and table as arrays, to run many words together."""

    def __init__(self, automaton: MergeAutomaton):
        keys, nodes, tokens = [], [], [-1]
        todo = [(0, automaton.trie)]
        while todo:
            at, node = todo.pop()
            for b, below in node.items():
                if b == -1:
                    tokens[at] = below
                else:
                    keys.append(at << 8 | b)
                    nodes.append(len(tokens))
                    todo.append((len(tokens), below))
                    tokens.append(-1)
        order = np.argsort(keys)
        self.keys, self.nodes, self.tokens = np.array(keys, np.int32 if len(tokens) < 1 << 23 else np.int64)[order], np.array(nodes, np.int32)[order], np.array(tokens, np.int32)
        first, second = np.full(256, -1), np.full(1 << 16, -1, np.int32)
        for key, node in zip(self.keys.tolist(), self.nodes.tolist(), strict=True):
            if key < 256:
                first[key] = node
        for b in np.flatnonzero(first >= 0).tolist():
            low, high = np.searchsorted(self.keys, [first[b] << 8, first[b] + 1 << 8])
            second[b << 8 | self.keys[low:high] & 255] = self.nodes[low:high]
        self.first, self.second = first, second

        top = max(automaton.labels) + 1
        self.width = max(automaton.number.values()) + 2  # borders and numbers stay below
        self.number, self.length, self.row = np.zeros(top, np.int64), np.zeros(top, np.int64), np.zeros(top, np.int64)
        rows: dict[int, int] = {}
        borders, starts = [], [0, 0]  # the first row, of the state before any token, has lost nothing
        for i, row in automaton.rows.items():
            if (r := rows.get(id(row))) is None:
                r = rows[id(row)] = len(starts) - 1
                borders.append(np.array(row, np.int64) + r * self.width)
                starts.append(starts[-1] + len(row))
            self.row[i], self.number[i], self.length[i] = r, automaton.number[i], len(automaton.labels[i])
        kind = np.int32 if len(starts) * self.width < 1 << 31 else np.int64  # short keys are found faster
        self.borders, self.starts = np.concatenate(borders).astype(kind), np.array(starts)
        self.number, self.base = self.number.astype(kind), np.arange(len(starts), dtype=kind) * kind(self.width)

    def _begun(self, buf: np.ndarray, left: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places and the tokens that begin there and end within their words; left: bytes from a place to its word's end."""
        where, node = [], []
        at = np.arange(len(buf))
        one = self.first[buf]
        where.append(at)
        node.append(one)
        at = np.flatnonzero(left > 1)
        two = self.second[buf[at].astype(np.int64) << 8 | buf[at + 1]]
        deep = 2
        while True:
            keep = two >= 0
            at, two = at[keep], two[keep]
            if not len(at):
                break
            where.append(at)
            node.append(two)
            keep = left[at] > deep
            at, key = at[keep], two[keep].astype(self.keys.dtype) << 8 | buf[at[keep] + deep]
            found = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            two = np.where(self.keys[found] == key, self.nodes[found], -1)
            deep += 1
        where, node = np.concatenate(where), np.concatenate(node)
        token = np.where(node >= 0, self.tokens[node], -1)
        keep = token >= 0
        return where[keep], token[keep]

    def run(self, words: list[bytes]) -> list[bytes | None]:
        """Ids of words that are not empty; None for one that no path spells."""
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        buf = np.frombuffer(b"".join(words), np.uint8)
        begin = np.cumsum(sizes) - sizes
        offset = np.arange(len(buf)) - np.repeat(begin, sizes)
        where, token = self._begun(buf, np.repeat(sizes, sizes) - offset)
        step = offset[where].astype(np.uint8)
        order = np.argsort(step, kind="stable")
        where, token = where[order], token[order]
        bounds = np.cumsum(np.bincount(step, minlength=1))
        place = where + np.repeat(np.arange(len(words)), sizes)[where]  # a word has a place more than bytes
        start = begin + np.arange(len(words))
        last, row = np.full(len(buf) + len(words), -1), np.full(len(buf) + len(words), -1)
        row[start] = 0
        low = 0
        for high in bounds.tolist():
            at, t = place[low:high], token[low:high]
            low = high
            state = row[at]
            keep = state >= 0
            at, t, state = at[keep], t[keep], state[keep]
            lost = np.searchsorted(self.borders, self.base[state] + self.number[t], "right") - self.starts[state] & 1
            at, t = at[lost == 0], t[lost == 0]
            to = at + self.length[t]
            last[to], row[to] = t, self.row[t]

        at, word = start + sizes, np.arange(len(words))
        spelt = last[at] >= 0
        at, word = at[spelt], word[spelt]
        taken, of = [], []
        while len(at):  # back from the ends
            t = last[at]
            taken.append(t)
            of.append(word)
            at = at - self.length[t]
            on = at > start[word]
            at, word = at[on], word[on]
        counts = np.zeros(len(words), np.int64)
        for w in of:
            counts[w] += 1
        ends = np.cumsum(counts)
        ids = np.zeros(ends[-1], "<u4")
        for k, (t, w) in enumerate(zip(taken, of, strict=True), 1):
            ids[ends[w] - k] = t
        flat, ends = ids.tobytes(), (ends * 4).tolist()
        return [flat[a:b] if ok else None for a, b, ok in zip([0, *ends], ends, spelt.tolist(), strict=False)]


class ByteBpe:
    """Encoder and decoder of a byte-level BPE tokenizer file, with a bounded memory of recent chunks."""

    def __init__(self, path: str, memory: int = 300_000):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        byte = byte_letters()
        vocab = spec["model"]["vocab"]
        special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        labels = {i: bytes(byte[c] for c in t) for t, i in vocab.items() if t not in special}
        pairs = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        self.automaton = MergeAutomaton(labels, [(vocab[a], vocab[b], vocab[a + b]) for a, b in pairs])
        self.special = special
        self.special_at = regex.compile("|".join(map(regex.escape, sorted(special, key=len, reverse=True)))) if special else None
        self.pattern = regex.compile(PATTERN)
        space = regex.compile(r"\s")
        self.odd = re.compile("[" + "".join(c for c in map(chr, range(0x3001)) if c not in " \n" and space.match(c)) + "]")
        self.memory, self.pieces, self.chunks = memory, {}, {}
        flat = labels | {i: t.encode() for t, i in special.items()}
        top = max(flat) + 1
        self.length = np.array([len(flat.get(i, b"")) for i in range(top)])
        self.begin = np.cumsum([0, *self.length[:-1]])
        self.emitted = np.frombuffer(b"".join(flat.get(i, b"") for i in range(top)), np.uint8)

    def forget(self) -> None:
        self.pieces, self.chunks = {}, {}

    def _plain(self, text: str) -> tuple[list[str], list[str]]:
        """Pieces at the front of a text without special tokens, and chunks after them, each with a blank before it.

        Where all white space is single blanks and line feeds between other characters, no piece
        crosses a blank other than at its front, so the text falls into chunks at blanks.
        """
        if not text:
            return [], []
        if "  " in text or "\n " in text or " \n" in text or text[0] in " \n" or text[-1] in " \n" or self.odd.search(text):
            return self.pattern.findall(text), []
        first, *chunks = text.split(" ")
        return self.pattern.findall(first), chunks

    def _parts(self, text: str | None) -> list[tuple[list[str], list[str]] | bytes]:
        """A text's pieces and chunks, and the ids of special tokens between them."""
        if not text or self.special_at is None or not any(s in text for s in self.special):
            return [self._plain(text or "")]
        out, at = [], 0
        for m in self.special_at.finditer(text):
            out += [self._plain(text[at : m.start()]), _packed([self.special[m[0]]])]
            at = m.end()
        return [*out, self._plain(text[at:])]

    def _split(self, chunk: str) -> tuple[str, ...] | list[str]:
        """The pieces of a chunk with a blank before it; letters, and letters with a mark after them, need no pattern."""
        if chunk.isalpha():
            return (" " + chunk,)
        if chunk[-1] in ".,;:!?" and chunk[:-1].isalpha():
            return " " + chunk[:-1], chunk[-1]
        return self.pattern.findall(" " + chunk)

    def encode_all(self, texts: list[str | None]) -> list[np.ndarray]:
        """Ids of each text as 32-bit integers: its pieces and chunks are looked up, those that are new to all texts are run together."""
        parts = [self._parts(t) for t in texts]
        plain = [p for ps in parts for p in ps if not isinstance(p, bytes)]
        for known in (self.pieces, self.chunks):
            if len(known) >= self.memory:
                known.clear()
        pieces, chunks = self.pieces, self.chunks
        fresh: dict[str, None] = {}
        for _, found in plain:
            fresh.update(dict.fromkeys(filterfalse(chunks.__contains__, found)))
        split = list(map(self._split, fresh))
        new = list(set().union(*(p for p, _ in plain), *split).difference(pieces))
        pieces.update(zip(new, self.automaton.encode_many(list(map(str.encode, new))), strict=True))
        for chunk, p in zip(fresh, split, strict=True):
            chunks[chunk] = pieces[p[0]] if len(p) == 1 else b"".join(map(pieces.__getitem__, p))
        ids = lambda p: p if isinstance(p, bytes) else b"".join([*map(pieces.__getitem__, p[0]), *map(chunks.__getitem__, p[1])])
        return [np.frombuffer(b"".join(map(ids, ps)), "<u4") for ps in parts]

    def encode(self, text: str | None) -> np.ndarray:
        return self.encode_all([text])[0]

    def decode_bytes(self, ids: np.ndarray) -> bytes:
        """The labels of the arcs, one after the other."""
        ids = np.asarray(ids, np.int64)
        lengths = self.length[ids]
        ends = np.cumsum(lengths)
        if not len(ends):
            return b""
        where = np.arange(ends[-1]) + np.repeat(self.begin[ids] - ends + lengths, lengths)
        return self.emitted[where].tobytes()

    def decode(self, ids: np.ndarray) -> str:
        return self.decode_bytes(ids).decode("utf-8", "replace")


def loaded(path: str) -> ByteBpe:
    """One coder a worker process."""
    return held(("bpe", path), lambda: ByteBpe(path))


def encode(df: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of df: id, ids (array of int). Other columns are not read."""
    ship(df.sparkSession)

    def run(batches):
        coder = loaded(tokenizer)
        for part, texts in slices(batches, text_col):
            ids = [i.astype(np.int32) for i in coder.encode_all(texts)]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids, pa.list_(pa.int32()))], names=[id_col, "ids"])

    return df.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {df.schema[id_col].dataType.simpleString()}, ids array<int>")


def decode(df: DataFrame, tokenizer: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """One row per row of df: id, text (of null ids: empty)."""
    ship(df.sparkSession)

    def run(batches):
        coder = loaded(tokenizer)
        for batch in batches:
            texts = [coder.decode(np.array(x or [], np.int64)) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=[id_col, "text"])

    return df.select(id_col, ids_col).mapInArrow(run, f"`{id_col}` {df.schema[id_col].dataType.simpleString()}, text string")


def round_trip(df: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode and decode each text; digests of both: n_tokens, ids_sha256, decoded_sha256."""
    ship(df.sparkSession)

    def run(batches):
        coder = loaded(tokenizer)
        digits = np.array([f"{i}".encode() for i in range(len(coder.length))], object)
        for part, texts in slices(batches, text_col):
            counts, left, right = [], [], []
            for ids in coder.encode_all(texts):
                counts.append(len(ids))
                left.append(hashlib.sha256(b",".join(digits[ids].tolist())).hexdigest())
                right.append(hashlib.sha256(coder.decode(ids).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(counts, pa.int64()), pa.array(left), pa.array(right)], names=[id_col, "n_tokens", "ids_sha256", "decoded_sha256"])

    return df.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {df.schema[id_col].dataType.simpleString()}, n_tokens long, ids_sha256 string, decoded_sha256 string")
