"""Packing of documents into training sequences by lexical retrieval.

1. Each document is tokenized once; what goes on are its length, the checksums of its blocks of
   16 ids, its distinct ids with their frequencies (its terms) and a route: the least hash of its
   pairs of neighbouring ids, so that copies and near copies have neighbouring routes.
2. A range partitioning by (route, id) deals documents out evenly, however many share a route.
   Each partition is cut into shards of a bounded number of tokens, each with its own BM25
   inverted index.
3. In a shard, the next unused document is the seed of a sequence. The index returns unused
   neighbours in order of their BM25 score for the seed's rarest terms, which fill the window
   until it is full; where too few share a term, the next unused documents follow. What doesn't
   fit stays in the index as a shorter document. Whole windows of a long document are sequences.

Pieces are cut at multiples of 16 ids, so a window that is not the last of its shard has at
most 15 ids of padding, and a piece's checksum follows from those of its blocks without its ids.

Each row of the input is a document of its own, also where ids or texts repeat. Null text is the
empty text: its only id is the end mark. A null id is kept. Other columns are not read.
"""

from __future__ import annotations

import itertools
import json
import re
import struct
import zlib
from collections import defaultdict
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quillgrid.llm.textcore import held, mix64, release, slices
from quillgrid.session import materialize, ship

BLOCK = 16


#: How the tokenizer's file splits normalised text into pieces (a fixed value).
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


#: Chunks of more characters are encoded one by one.
LONG = 64
#: No pair.
_NONE = np.int64(np.iinfo(np.int64).max)


class _Ids(dict):
    """Ids of pieces as bytes; a new piece is encoded by the library's model, in the characters that the model's text has for bytes."""

    def __init__(self, inner):
        super().__init__()
        self.model = inner.model
        self.signs = {c: "".join(s for s, _ in inner.pre_tokenizer.pre_tokenize_str(chr(c))) for c in (*range(0x21, 0x7F), *range(0xA1, 0x100))}
        self.same = all(s == chr(c) for c, s in self.signs.items() if c < 0x80)

    def __missing__(self, piece: str) -> bytes:
        found = self.model.tokenize(piece if self.same and piece.isascii() else piece.translate(self.signs))
        ids = self[piece] = struct.pack(f"<{len(found)}I", *[t.id for t in found])
        return ids


class _Merges:
    """Pair merges of many pieces at once, as the library's model makes them: in each piece the pair of the least rank, the first of equal ones, until none is left."""

    def __init__(self, first: np.ndarray, last: np.ndarray, merges: dict[tuple[int, int], int], size: int):
        """first, last: ids of bytes, and of bytes at a piece's end; merges: from pairs, by rank, to their ids, which are below size."""
        self.first, self.last, self.size, self.into = first, last, size, np.array([*merges.values()], np.int64)
        pairs = np.array([a * size + b for a, b in merges], np.int64)
        self.rank = np.argsort(pairs)
        self.pairs = pairs[self.rank]

    @staticmethod
    def of(inner, signs: dict[int, str]) -> _Merges | None:
        """None for a model that is not one of plain merges of bytes."""
        model = json.loads(inner.to_str())["model"]
        if model["type"] != "BPE" or model.get("dropout") or model.get("continuing_subword_prefix") or model.get("ignore_merges") or not model["merges"]:
            return None
        vocab, mark = model["vocab"], model.get("end_of_word_suffix") or ""
        first, last = np.zeros((2, 256), np.int64)
        for c, text in signs.items():
            raw = chr(c).encode()
            if len(raw) != len(text) or any(t not in vocab or t + mark not in vocab for t in text):
                return None
            for b, t in zip(raw, text, strict=True):
                first[b], last[b] = vocab[t], vocab[t + mark]
        pairs = [p.split(" ") if isinstance(p, str) else p for p in model["merges"]]
        merges = {(vocab[a], vocab[b]): vocab[a + b] for a, b in pairs}
        return _Merges(first, last, merges, max(vocab.values()) + 1) if len(merges) == len(pairs) else None

    def _keys(self, left: np.ndarray, right: np.ndarray, place: np.ndarray) -> np.ndarray:
        """The pairs' ranks before their places, or _NONE."""
        pair = left * self.size + right
        at = np.minimum(np.searchsorted(self.pairs, pair), len(self.pairs) - 1)
        return np.where(self.pairs[at] == pair, self.rank[at] << 32 | place, _NONE)

    def __call__(self, raw: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """For each byte the id of the token that begins there, or -1. Pieces are raw[begin:end]; only blanks may lie between them."""
        ids = np.where(raw == 32, -1, self.first[raw])
        ids[end - 1] = self.last[raw[end - 1]]
        opens, closes = np.zeros((2, len(raw)), bool)
        opens[begin], closes[end - 1] = True, True
        key = np.full(len(raw), _NONE)
        at = np.flatnonzero((ids >= 0) & ~closes)
        key[at] = self._keys(ids[at], ids[at + 1], at)
        before, after = np.arange(len(raw)) - 1, np.arange(len(raw)) + 1
        while len(begin):
            least = np.minimum.reduceat(key, begin)  # no pair is left in bytes between pieces that go on
            going = least < _NONE
            begin, least = begin[going], least[going]
            at = least & 0xFFFFFFFF
            gone = after[at]
            ids[at], ids[gone] = self.into[least >> 32], -1
            key[at], key[gone] = _NONE, _NONE
            closes[at], after[at] = closes[gone], after[gone]
            right = at[~closes[at]]
            before[after[right]] = right
            key[right] = self._keys(ids[right], ids[after[right]], right)
            right = at[~opens[at]]
            left = before[right]
            key[left] = self._keys(ids[left], ids[right], left)
        return ids


class ChunkedTokenizer:
    """Ids as the tokenizers library gives them, each chunk of text encoded once and kept.

    For a tokenizer that drops white space, writes small letters and merges within a piece. A text
    falls into chunks at white space, a chunk into pieces. Each chunk has a place, by which its ids
    are found in one array; ``memory`` bounds what is kept between calls (so many chunks, twice as
    many pieces). New chunks' pieces are merged together with the merges of the tokenizer's file.
    The library itself encodes the pieces of long chunks and of other models, texts with rare white
    space or control characters, and chunks with letters beyond Latin ones or with what may be a
    special token.
    """

    def __init__(self, path: str, memory: int = 400_000):
        from tokenizers import Tokenizer

        self.inner = Tokenizer.from_file(path)
        self.inner.no_truncation()
        self.inner.no_padding()
        self.memory = memory
        self.odd = re.compile("[\\x00-\\x08\\x0e-\\x1f\\x7f-\\xa0\\u1680\\u2000-\\u200f\\u2028-\\u202f\\u205f\\u2060\\u3000\\ufeff]")
        self.plain = re.compile("(?:(?!<\\|)[!-~\\xa1-\\xff])+")
        self.beyond = re.compile("[^\\x00-\\xff]|<\\|")
        self.split = regex.compile(PIECES)
        self.pieces = _Ids(self.inner)
        self.merges = _Merges.of(self.inner, self.pieces.signs)
        self.kinds = np.array([0 if chr(c).isspace() else 1 if regex.match(r"\p{L}", chr(c)) else 2 if regex.match(r"\p{N}", chr(c)) else 3 for c in range(256)])
        self.forget()

    def forget(self) -> None:
        """The empty chunk, at place 0, stands for the end mark."""
        self.pieces.clear()
        self.places: defaultdict[str, int] = defaultdict(itertools.count().__next__, {})
        self.places[""]
        self.ids, self.begin, self.count, self.used = np.zeros(1 << 16, "<u4"), np.array([0]), np.array([1]), 1

    def encode(self, texts: list[str | None], end: int) -> list[np.ndarray]:
        """Ids of each text, with the end mark."""
        if len(self.places) > self.memory or len(self.pieces) > 2 * self.memory:
            self.forget()
        split = [None if self.odd.search(t or "") else [*(t or "").split(), ""] for t in texts]
        before, words = len(self.places), [len(ws or ()) for ws in split]
        at = np.fromiter(map(self.places.__getitem__, itertools.chain.from_iterable(filter(None, split))), np.int64, sum(words))
        self._learn([*itertools.islice(reversed(self.places), len(self.places) - before)][::-1])
        self.ids[0] = end
        count = self.count[at]
        edge = np.concatenate([[0], np.cumsum(count)])
        found = self.ids[np.repeat(self.begin[at] - edge[:-1], count) + np.arange(edge[-1])]
        text = edge[np.cumsum([0, *words])].tolist()
        return [np.array([*self.inner.encode(t, add_special_tokens=False).ids, end], "<u4") if ws is None else found[a:b] for t, ws, a, b in zip(texts, split, text[:-1], text[1:], strict=True)]

    def _learn(self, chunks: list[str]) -> None:
        """Ids of new chunks, whose places follow the last ones."""
        slow = np.zeros(len(chunks), bool)
        if self.merges is None or self.beyond.search(" ".join(chunks)) or max(map(len, chunks), default=0) > LONG:
            slow[:] = [self.merges is None or len(c) > LONG or not self.plain.fullmatch(c) for c in chunks]
        raw = [self._cut(c.lower()) if self.plain.fullmatch(c) else self._whole(c) for c in itertools.compress(chunks, slow)]
        ids, fast = self._merged(" ".join(itertools.compress(chunks, ~slow)).lower()) if not slow.all() else (np.zeros(0, "<u4"), [])
        ids = np.concatenate([ids, np.frombuffer(b"".join(raw), "<u4")])
        count = np.concatenate([fast, [len(r) // 4 for r in raw]]).astype(np.int64)
        own = np.concatenate([np.flatnonzero(~slow), np.flatnonzero(slow)])
        while len(self.ids) < self.used + len(ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        self.ids[self.used : self.used + len(ids)] = ids
        begin = self.used + np.cumsum(count) - count
        back = np.argsort(own)
        self.begin, self.count = np.concatenate([self.begin, begin[back]]), np.concatenate([self.count, count[back]])
        self.used += len(ids)

    def _merged(self, joined: str) -> tuple[np.ndarray, np.ndarray]:
        """Ids of plain chunks in small letters with blanks between, one after the other; and how many each has."""
        sign = np.frombuffer(f" {joined}   ".encode("latin-1"), np.uint8)
        kind = self.kinds[sign]
        first = kind > 0
        first[1:] &= (kind[1:] != kind[:-1]) | (kind[1:] == 2)
        mark = np.flatnonzero((sign == 39) & first)  # endings after an apostrophe, as in PIECES
        b, c = sign[mark + 1], sign[mark + 2]
        size = np.where(np.isin(b, [*b"stmd"]), 2, np.where((b == 114) & (c == 101) | (b == 118) & (c == 101) | (b == 108) & (c == 108), 3, 0))
        mark, size = mark[size > 0], size[size > 0]
        first[mark + 1] = False
        first[mark + size] = kind[mark + size] > 0
        final = np.flatnonzero((kind[:-1] > 0) & (first[1:] | (kind[1:] == 0)))
        place = np.cumsum(np.concatenate([[0], 1 + (sign > 127)]))  # of each character among the bytes
        raw = np.frombuffer(f" {joined}   ".encode(), np.uint8)
        ids = self.merges(raw, place[:-1][first], place[final + 1])
        on = ids >= 0
        gaps = np.flatnonzero(raw == 32)[: joined.count(" ") + 2]
        return ids[on].astype("<u4"), np.diff(np.cumsum(on)[gaps])

    def _cut(self, chunk: str) -> bytes:
        return self.pieces[chunk] if chunk.isalpha() else b"".join([*map(self.pieces.__getitem__, self.split.findall(chunk))])

    def _whole(self, text: str) -> bytes:
        return np.array(self.inner.encode(text, add_special_tokens=False).ids, "<u4").tobytes()


def _tokenizer(path: str, memory: int = 400_000) -> ChunkedTokenizer:
    return held(("tokenizer", path, memory), lambda: ChunkedTokenizer(path, memory))


# --- checksums of concatenations -------------------------------------------------------------


def _shift_tables(n_bytes: int) -> np.ndarray:
    """Four tables of 256 entries: what n_bytes more bytes do to a checksum before them."""
    zeros = bytes(n_bytes)
    bits = [zlib.crc32(zeros, 1 << i) ^ zlib.crc32(zeros) for i in range(32)]
    out = np.zeros((4, 256), np.uint32)
    for k in range(4):
        for i in range(8):
            out[k, 1 << i : 2 << i] = out[k, : 1 << i] ^ np.uint32(bits[8 * k + i])
    return out


class Checksums:
    """CRC-32 of ranges of ids from the CRC-32 of their blocks."""

    def __init__(self) -> None:
        self.tables = [_shift_tables(4 * n) for n in range(1, BLOCK + 1)]

    def _after(self, crc: np.ndarray, n_ids: int) -> np.ndarray:
        t = self.tables[n_ids - 1]
        return t[0][crc & 255] ^ t[1][crc >> 8 & 255] ^ t[2][crc >> 16 & 255] ^ t[3][crc >> 24]

    def of(self, blocks: np.ndarray, first: np.ndarray, length: np.ndarray) -> np.ndarray:
        """blocks: all blocks' checksums; first: each range's first block; length: its ids."""
        whole, rest = length // BLOCK, length % BLOCK
        crc = np.zeros(len(first), np.uint32)
        for k in range(int(whole.max(initial=0))):
            on = np.flatnonzero(whole > k)
            crc[on] = self._after(crc[on], BLOCK) ^ blocks[first[on] + k]
        for n in range(1, BLOCK):
            on = np.flatnonzero(rest == n)
            crc[on] = self._after(crc[on], n) ^ blocks[first[on] + whole[on]]
        return crc


# --- one shard -------------------------------------------------------------------------------


@dataclass
class Shard:
    """Documents of one inverted index: lengths, and their terms one document after the other."""

    length: np.ndarray
    term: np.ndarray
    frequency: np.ndarray
    of_doc: np.ndarray


class Bm25:
    """Inverted index of a shard with the usual BM25 weights; a query is a document's rarest terms."""

    def __init__(self, shard: Shard, query_terms: int, k1: float = 1.2, b: float = 0.75):
        n = self.n = len(shard.length)
        order = np.argsort(shard.term, kind="stable")
        term, doc = shard.term[order], shard.of_doc[order]
        edge = np.flatnonzero(np.concatenate([[True], term[1:] != term[:-1]])) if len(term) else np.zeros(0, int)
        df = np.diff(np.append(edge, len(term)))
        norm = k1 * (1 - b + b * shard.length / max(1.0, shard.length.mean()))
        tf = shard.frequency[order].astype(float)
        idf = np.log1p((n - df + 0.5) / (df + 0.5))
        self.doc, self.weight = doc, (np.repeat(idf, df) * tf * (k1 + 1) / (tf + norm[doc])).astype(np.float32)
        self.begin, self.end = edge, edge + df
        back = np.empty(len(term), np.int64)
        back[order] = np.repeat(np.arange(len(edge)), df)
        worth = np.where(df > 1, df, n + 1)[back]
        best = np.lexsort((back, worth, shard.of_doc))
        per = np.bincount(shard.of_doc, minlength=n)
        first = np.cumsum(per) - per
        place = np.arange(len(best)) - first[shard.of_doc[best]]
        keep = (place < query_terms) & (worth[best] <= n)
        chosen = best[keep]
        self.query, self.query_at = back[chosen], np.searchsorted(shard.of_doc[chosen], np.arange(n + 1))

    def neighbours(self, seed: int, unused: np.ndarray):
        """Unused documents in order of their score for the seed; ties by place."""
        lists = [slice(self.begin[t], self.end[t]) for t in self.query[self.query_at[seed] : self.query_at[seed + 1]]]
        if not lists:
            return
        score = np.bincount(np.concatenate([self.doc[x] for x in lists]), np.concatenate([self.weight[x] for x in lists]), self.n)
        score[~unused] = 0
        found = np.flatnonzero(score)
        if len(found) > 32:
            top = found[np.argpartition(-score[found], 31)[:32]]
            yield from top[np.lexsort((top, -score[top]))].tolist()
            found = np.setdiff1d(found, top, assume_unique=True)
        yield from found[np.lexsort((found, -score[found]))].tolist()


def pack_shard(shard: Shard, window: int, query_terms: int) -> np.ndarray:
    """Rows (document, start, length, sequence, offset), sequences from 0."""
    n = len(shard.length)
    start = np.zeros(n, np.int64)
    rest = shard.length.astype(np.int64).copy()
    index = Bm25(shard, query_terms)
    out, sequence = [], 0
    for d in np.flatnonzero(rest >= window).tolist():
        for _ in range(int(rest[d]) // window):
            out.append((d, int(start[d]), window, sequence, 0))
            start[d] += window
            rest[d] -= window
            sequence += 1
    unused = rest > 0
    following = 0
    while True:
        while following < n and not unused[following]:
            following += 1
        if following == n:
            break
        seed, room = following, window
        out.append((seed, int(start[seed]), int(rest[seed]), sequence, 0))
        room -= int(rest[seed])
        unused[seed], rest[seed] = False, 0

        def others(seed=seed, after=following):
            yield from index.neighbours(seed, unused)
            for d in range(after + 1, n):
                if unused[d]:
                    yield d

        if room:
            for d in others():
                if not unused[d]:
                    continue
                take = int(rest[d]) if rest[d] <= room else room // BLOCK * BLOCK
                if take:
                    out.append((d, int(start[d]), take, sequence, window - room))
                    start[d] += take
                    rest[d] -= take
                    room -= take
                    unused[d] = rest[d] > 0
                if room < BLOCK:
                    break
        sequence += 1
    return np.array(out, np.int64).reshape(-1, 5)


# --- the operator ----------------------------------------------------------------------------


def profiles(docs: DataFrame, tokenizer: str, end_id: int, memory: int, id_col: str, text_col: str) -> DataFrame:
    """One row per document: id, tokens (count), route, blocks, terms and their frequencies."""
    ship(docs.sparkSession)

    def run(batches):
        coder = _tokenizer(tokenizer, memory)
        for part, texts in slices(batches, text_col):
            counts, routes, blocks, terms, freqs = [], [], [], [], []
            for ids in coder.encode(texts, end_id):
                raw = memoryview(ids.tobytes())
                counts.append(len(ids))
                blocks.append(np.array([zlib.crc32(raw[i : i + 4 * BLOCK]) for i in range(0, len(raw), 4 * BLOCK)], "<u4").tobytes())
                term, freq = np.unique(ids[:-1], return_counts=True)
                terms.append(term.astype("<u4").tobytes())
                freqs.append(freq.astype("<u4").tobytes())
                wide = ids.astype(np.uint64)
                routes.append(int(mix64(wide[:-1] << np.uint64(32) | wide[1:]).min().astype(np.int64)) if len(ids) > 1 else 0)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(counts, pa.int64()), pa.array(routes, pa.int64()), *(pa.array(x, pa.binary()) for x in (blocks, terms, freqs))], names=[id_col, "tokens", "route", "blocks", "terms", "freqs"])

    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {docs.schema[id_col].dataType.simpleString()}, tokens long, route long, blocks binary, terms binary, freqs binary")


def pack(docs: DataFrame, tokenizer: str, window: int = 2048, end_id: int = 1, shard_tokens: int = 2_000_000, query_terms: int = 16, memory: int = 400_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Pieces of all documents: id, start, length, ids_crc32, doc_tokens, sequence_id, offset. memory: chunks of text that a worker process remembers."""
    if window % BLOCK:
        raise ValueError(f"window must be a multiple of {BLOCK}")
    found = materialize(profiles(docs, tokenizer, end_id, memory, id_col, text_col))
    total = found.agg(F.sum("tokens")).first()[0] or 0
    parts = max(1, -(-total // shard_tokens))
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        release()  # of the tokenizer
        base = TaskContext.get().partitionId() << 36
        sums, held, size = Checksums(), [], 0
        for batch in batches:
            tokens = batch.column(1).to_numpy()
            begin = 0
            for i, n in enumerate(tokens.tolist()):
                size += n
                if size >= shard_tokens:
                    held.append(batch.slice(begin, i + 1 - begin))
                    out, used = solve(held, base, sums)
                    yield out
                    base, held, size, begin = base + used, [], 0, i + 1
            if begin < len(tokens):
                held.append(batch.slice(begin))
        if held:
            yield solve(held, base, sums)[0]

    def solve(held, base, sums):
        table = pa.Table.from_batches(held).combine_chunks()
        length = table.column("tokens").to_numpy()
        terms, freqs, blocks = (table.column(c).to_pylist() for c in ("terms", "freqs", "blocks"))
        shard = Shard(length, np.frombuffer(b"".join(terms), "<u4"), np.frombuffer(b"".join(freqs), "<u4"), np.repeat(np.arange(len(length)), [len(t) // 4 for t in terms]))
        doc, start, size, seq, offset = pack_shard(shard, window, query_terms).T
        counts = np.array([len(b) // 4 for b in blocks])
        first = (np.cumsum(counts) - counts)[doc] + start // BLOCK
        crc = sums.of(np.frombuffer(b"".join(blocks), "<u4"), first, size)
        ids = table.column(0).combine_chunks().take(pa.array(doc))
        ids = ids.combine_chunks() if isinstance(ids, pa.ChunkedArray) else ids
        cols = [ids, *(pa.array(x, pa.int64()) for x in (start, size, crc.astype(np.int64), length[doc], seq + base, offset))]
        return pa.RecordBatch.from_arrays(cols, names=names), int(seq.max()) + 1

    names = [id_col, "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
    dealt = found.repartitionByRange(parts, "route", id_col).sortWithinPartitions("route", id_col)
    return dealt.select(id_col, "tokens", "blocks", "terms", "freqs").mapInArrow(run, f"`{id_col}` {kind}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long")


def sequences(docs: DataFrame, pieces: DataFrame, tokenizer: str, window: int = 2048, end_id: int = 1, pad_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The packed sequences themselves: sequence_id, ids (array of int, padded to the window). Ids in docs must be unique."""
    ship(docs.sparkSession)
    cuts = pieces.groupBy(id_col).agg(F.sort_array(F.collect_list(F.struct("start", "length", "sequence_id", "offset"))).alias("cuts"))

    def cut(batches):
        coder = _tokenizer(tokenizer)
        for part, texts in slices(batches, text_col):
            seqs, offsets, ids = [], [], []
            for got, places in zip(coder.encode(texts, end_id), part.column(2).to_pylist(), strict=True):
                for c in places:
                    seqs.append(c["sequence_id"])
                    offsets.append(c["offset"])
                    ids.append(got[c["start"] : c["start"] + c["length"]].astype(np.int32))
            yield pa.RecordBatch.from_arrays([pa.array(seqs, pa.int64()), pa.array(offsets, pa.int64()), pa.array(ids, pa.list_(pa.int32()))], names=["sequence_id", "offset", "ids"])

    found = docs.select(id_col, text_col).join(cuts, id_col).select(id_col, text_col, "cuts").mapInArrow(cut, "sequence_id long, offset long, ids array<int>")
    gathered = found.groupBy("sequence_id").agg(F.flatten(F.sort_array(F.collect_list(F.struct("offset", "ids"))).getField("ids")).alias("ids"))
    return gathered.select("sequence_id", F.concat("ids", F.array_repeat(F.lit(pad_id), F.greatest(F.lit(0), window - F.size("ids")))).alias("ids"))
