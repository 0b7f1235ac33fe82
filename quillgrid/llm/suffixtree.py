"""Language-model scores by a probabilistic suffix tree, beside a smoothed unigram base.

Symbols are bytes: a text is its words (capital A-Z made small) with one blank between, and an end
mark; contexts of up to ``depth`` symbols reach back over words to the text's start. A context is a
state if it occurs ``least`` times, a number that does not grow with the corpus, and its next symbols
diverge from those of its longest suffix that is a state by at least ``divergence`` nats (relative
entropy). A state's distribution is its counts mixed with that suffix's distribution (weight: its
number of different next symbols), down to the uniform one, so each sums to 1. A text's score is the
log10 probability of all its symbols, each by its longest state.

1. Contexts shorter than TOP symbols (256**TOP arcs at most) are counted first, come to the driver and
   are broadcast.
2. Texts are written in chunks of some megabytes. A chunk's distinct grams and words, with their counts
   in the chunk's training texts, go to shards: grams by the latest TOP symbols of their context, so a
   shard has all arcs of its longer contexts; words by hash.
3. A shard sums what all chunks sent, decides its states, and answers each chunk's grams with their
   log10 probabilities (32-bit floats) and its words with their training counts.
4. A chunk's texts meet the answers and are scored.

So each chunk's distinct grams are shuffled once, and their answers once. A chunk's grams are made and
sorted in ranges by their latest symbol, so besides its bytes (thrice) and what is distinct a worker holds
one range: 2 million grams and those of one symbol. A shard holds its summed arcs and
the packed requests for its contexts in memory; its size is fixed by ``tree_bytes``, but the requests for
one latest TOP symbols all go to one shard.

Words are told apart by 64-bit hashes. Null and empty texts have one token, the end. A row with a null
id is trained on; each row is a text of its own, also where ids repeat. Other columns are not read; an
empty table has no rows.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from quillgrid.llm.components import runs
from quillgrid.llm.textcore import mix64, release, slices, span_hashes
from quillgrid.session import materialize, ship

DEPTH = 5
#: Longest contexts that a gram of 64 bits holds beside its next symbol; the scores' default.
REACH = 7
TOP = 3
_SYMBOLS = bytes([1, *(b + 32 if 65 <= b <= 90 else b for b in range(1, 256))])
_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
#: How many grams a range holds that is sorted at once, besides those of its last symbol; and of how many symbols working arrays are made.
_RANGE, _STEP = 1 << 21, 1 << 20
_END_WORD = np.uint64(0xE5D0E5D0E5D0E5D1)


def symbols(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """An end mark, then each text's symbols with its end mark; and each text's first symbol (the end of all as last entry)."""
    parts = [b" ".join((t or "").encode().translate(_SYMBOLS).split()) for t in texts]
    return np.frombuffer(b"\0".join([b"", *parts, b""]), np.uint8), np.cumsum([0, *[len(p) + 1 for p in parts]])


def grams(s: np.ndarray, depth: int = DEPTH, bits: int = 8) -> np.ndarray:
    """For each symbol but the first: it and the ``depth`` before it as an integer, the latest in the highest bits; before a text's start there are end marks only."""

    def wide(n):  # runs of n symbols, from every place
        if n == 1:
            return np.concatenate([np.zeros(depth, np.uint8), s[:1], s[1:]]).astype(np.uint64)
        half = 1 << (n - 1).bit_length() - 1
        long, short = wide(half), wide(n - half) if n < 2 * half else None
        short = long if short is None else short
        return long[n - half :] << np.uint64(bits * (n - half)) | short[: len(long) - n + half]

    key, marks = wide(depth + 1)[1:], np.flatnonzero(s == 0)
    for d in range(1, depth + 1):
        at = marks[marks < len(s) - d] + d - 1
        key[at] &= np.uint64((1 << 64) - (1 << bits * (depth + 1 - d)))
    return key


def _summed(keys: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(keys, kind="stable")
    keys, n = keys[order], n[order]
    edge = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)
    return keys[edge], np.add.reduceat(n, edge) if len(edge) else n[:0]


def _merged(pieces: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """_summed() of all pieces, which leave the list as soon as they are copied."""
    keys, n = np.concatenate([k for k, _ in pieces]), np.concatenate([n for _, n in pieces])
    pieces.clear()
    order = np.argsort(keys, kind="stable")
    n = n[order]
    del order
    keys.sort()
    edge = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)
    return keys[edge], np.add.reduceat(n, edge) if len(edge) else n[:0]


def _distinct(keys: np.ndarray) -> np.ndarray:
    return _firsts(np.sort(keys))


def _firsts(keys: np.ndarray) -> np.ndarray:
    """Distinct integers of an ascending array."""
    return keys[np.concatenate([[True], keys[1:] != keys[:-1]])] if len(keys) else keys


def _counted(keys: np.ndarray, others: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct integers of two ascending arrays, ascending, and how often each is among the first."""
    edge = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)
    n, keys = np.diff(np.append(edge, len(keys))), keys[edge]
    all_ = _distinct(np.concatenate([keys, _firsts(others)]))
    out = np.zeros(len(all_), np.int64)
    out[np.searchsorted(all_, keys)] = n
    return all_, out


def _lower(keys: np.ndarray, n: np.ndarray, steps: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Counts of arcs at the last ``steps`` + 1 depths, from those of the deepest."""
    out = [(keys, n)]
    for _ in range(steps):
        out.insert(0, _summed(out[0][0] >> np.uint64(8), out[0][1]))
    return out


def _dealt(keys: np.ndarray, depth: int, shards: int, symbol: np.ndarray | None = None) -> Iterator[tuple[int, np.ndarray]]:
    """Shards and the places of their keys, by the latest TOP symbols of the context, so a shard knows all next symbols of its longer contexts.

    Ascending keys of one next symbol and latest TOP symbols are neighbours, so runs of them are dealt. symbol: symbols by their numbers, if keys have these.
    """
    down, starts = np.uint64(8 * (depth - TOP)), [np.zeros(min(1, len(keys)), np.int64)]
    for a in range(1, len(keys), _STEP):
        some = keys[a - 1 : a + _STEP] >> down
        starts.append(np.flatnonzero(some[1:] != some[:-1]) + a)
    starts = np.concatenate(starts)
    latest = keys[starts] >> down & np.uint64((1 << 8 * TOP) - 1)
    if symbol is not None:
        latest = sum(symbol[latest >> np.uint64(8 * d) & np.uint64(255)] << np.uint64(8 * d) for d in range(TOP))
    sizes = np.diff(np.append(starts, len(keys)))
    for i, own in _grouped((mix64(latest) % np.uint64(shards)).astype(np.int64)):
        ends = np.cumsum(sizes[own])
        yield i, np.arange(ends[-1]) + np.repeat(starts[own] - ends + sizes[own], sizes[own])


def _grouped(shard: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    if shard.max(initial=0) < 1 << 16:
        shard = shard.astype(np.uint16)  # numpy sorts these by radix
    order = np.argsort(shard, kind="stable")
    edge = np.flatnonzero(np.diff(shard[order].astype(np.int64), prepend=-1))
    for a, b in zip(edge.tolist(), [*edge[1:].tolist(), len(order)], strict=True):
        yield int(shard[order[a]]), order[a:b]


def _pressed(x: np.ndarray) -> bytes:
    """Numbers as compressed planes of bytes, the first bytes of all before the second ones."""
    return pa.Codec("zstd", compression_level=3).compress(struct.pack("<q", len(x)) + np.ascontiguousarray(x.view(np.uint8).reshape(-1, x.itemsize).T).tobytes(), asbytes=True) if len(x) else b""


def _opened(raw: bytes | None, kind: str) -> np.ndarray:
    if not raw:
        return np.zeros(0, kind)
    plain = zstandard.ZstdDecompressor().decompress(raw)
    n = struct.unpack_from("<q", plain)[0]
    return np.ascontiguousarray(np.frombuffer(plain, np.uint8, offset=8).reshape(-1, n).T).reshape(-1).view(kind)


def _packed(keys: np.ndarray) -> bytes:
    """Ascending keys by their differences."""
    return _pressed(np.diff(keys, prepend=np.uint64(0)).astype("<u8"))


def _unpacked(raw: bytes) -> np.ndarray:
    return np.cumsum(_opened(raw, "<u8"), dtype=np.uint64)


@dataclass
class SuffixTree:
    """By depth: states (contexts) with the weight of their suffix, and arcs (context and next symbol) with their probability. depth: of the grams it is asked for."""

    states: list[np.ndarray]
    back: list[np.ndarray]
    arcs: list[np.ndarray]
    chance: list[np.ndarray]
    depth: int = DEPTH

    def log10(self, keys: np.ndarray) -> np.ndarray:
        """Log10 probability of each gram's latest symbol after the others."""
        p = np.full(len(keys), 1 / 256)
        for d in range(len(self.states)):
            if not len(self.states[d]):
                continue
            short = keys >> np.uint64(8 * (self.depth - d))
            context = short & np.uint64((1 << 8 * d) - 1)
            at = np.minimum(np.searchsorted(self.states[d], context), len(self.states[d]) - 1)
            on = np.flatnonzero(self.states[d][at] == context)
            where = np.minimum(np.searchsorted(self.arcs[d], short[on]), len(self.arcs[d]) - 1)
            p[on] = np.where(self.arcs[d][where] == short[on], self.chance[d][where], self.back[d][at[on]] * p[on])
        return np.log10(p)

    @staticmethod
    def grown(counts: list[tuple[np.ndarray, np.ndarray]], least: int, divergence: float, depth: int = DEPTH, top: SuffixTree | None = None) -> SuffixTree:
        """counts: by depth, from the first that top hasn't, arcs (context and next symbol, ascending) and how often they occur."""
        tree = SuffixTree(*([*x] for x in ((top.states, top.back, top.arcs, top.chance) if top else [()] * 4)), depth)
        for d, (keys, n) in enumerate(counts, len(tree.states)):
            context = keys & np.uint64((1 << 8 * d) - 1)
            order = np.argsort(context, kind="stable")
            context, keys, n = context[order], keys[order], n[order]
            edge = np.flatnonzero(np.concatenate([[True], context[1:] != context[:-1]])) if len(keys) else np.zeros(0, np.int64)
            sizes = np.diff(np.append(edge, len(keys)))
            all_ = np.add.reduceat(n, edge) if len(edge) else n[:0]
            often = (all_ >= least) | (d == 0)
            on = np.repeat(often, sizes)
            context, keys, n, sizes, all_ = context[edge[often]], keys[on], n[on], sizes[often], all_[often]
            of = np.repeat(np.arange(len(all_)), sizes)
            before = 10 ** tree.log10(keys << np.uint64(8 * (depth - d)))
            share = n / all_[of]
            keep = (np.bincount(of, share * np.log(share / before), len(all_)) >= divergence) | (d == 0)
            chance = (n + sizes[of] * before) / (all_ + sizes)[of]
            on = np.flatnonzero(keep[of])
            on = on[np.argsort(keys[on], kind="stable")]
            tree.states.append(context[keep])
            tree.back.append((sizes / (all_ + sizes))[keep])
            tree.arcs.append(keys[on])
            tree.chance.append(chance[on])
        return tree


def gram_blocks(s: np.ndarray, depth: int, step: int = 1 << 20, bits: int = 8, cuts: list[int] | None = None) -> Iterator[tuple[int, np.ndarray]]:
    """grams(s, depth, bits) in blocks of ``step``, or from cut to cut: the place of the first, and the block."""
    cuts = [*range(0, len(s) - 1, step), len(s) - 1] if cuts is None else cuts
    for a, b in zip(cuts[:-1], cuts[1:], strict=True):
        back = min(a, depth)
        yield a, grams(s[a - back : b + 1], depth, bits)[back:]


def _tally(x: np.ndarray) -> np.ndarray:
    """How often each byte occurs, without an array of wider numbers for all."""
    return sum((np.bincount(x[a : a + _STEP], minlength=256) for a in range(0, len(x), _STEP)), np.zeros(256, np.int64))


def _mapped(table: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Bytes by a table of bytes."""
    out = np.empty(len(x), np.uint8)
    for a in range(0, len(x), _STEP):
        out[a : a + _STEP] = table[x[a : a + _STEP]]
    return out


def _windows(s: np.ndarray, a: int, places: np.ndarray, depth: int) -> np.ndarray:
    """grams(s, depth)[a + places], where places are fewer than _STEP, read from the text as integers of eight symbols."""
    block = np.concatenate([np.zeros(max(0, REACH - 1 - a), np.uint8), s[max(0, a - REACH + 1) : a + _STEP + 1]])
    keys = np.ndarray(len(block) - REACH, "<u8", block, strides=(1,))[places]
    odd = np.flatnonzero(keys - np.uint64(0x0101010101010101) & ~keys & np.uint64(0x8080808080808080))  # those that hold an end mark
    some = keys[odd]
    for j in range(1, REACH + 1):
        ended = some >> np.uint64(8 * (REACH - j)) & np.uint64(255) == 0
        some[ended] &= np.uint64((1 << 64) - (1 << 8 * (REACH + 1 - j)))
    keys[odd] = some
    keys >>= np.uint64(8 * (REACH - depth))
    return keys


def gram_ranges(s: np.ndarray, depth: int, kind: np.ndarray | None = None) -> Iterator[list[np.ndarray]]:
    """grams(s, depth) in ranges by their latest symbol, each sorted; apart for both kinds (booleans), if these are given. Only one range is held at a time."""
    kinds, counts = 1 + (kind is not None), _tally(s[1:])
    of = (np.cumsum(counts) - counts) // max(_RANGE, len(s) >> 6) * kinds  # 66 ranges at most
    own = _mapped(of.astype(np.uint8), s[1:])
    if kind is not None:
        own += kind.view(np.uint8)
    sizes = _tally(own)
    for r in np.unique(of[counts > 0]).tolist():
        out = []
        for k in range(r, r + kinds):
            keys, n = np.empty(sizes[k], np.uint64), 0
            for a in range(0, len(own) if sizes[k] else 0, _STEP):
                places = np.flatnonzero(own[a : a + _STEP] == k)
                keys[n : n + len(places)] = _windows(s, a, places, depth)
                n += len(places)
            keys.sort()
            out.append(keys)
        yield out


class Chunk:
    """Some texts: their bytes, where the end marks are, and which texts are held out."""

    def __init__(self, body: bytes, ends: np.ndarray, held: np.ndarray):
        self.body, self.raw, self.ends, self.held = body, np.frombuffer(body, np.uint8), ends, held

    @property
    def symbols(self) -> np.ndarray:
        """A new array of them."""
        out = np.maximum(self.raw, 1)
        out[self.ends] = 0
        return out

    @staticmethod
    def of(texts: list[str | None]) -> tuple[bytes, np.ndarray]:
        """A leading end mark and each text's symbols with one; and the places of all end marks."""
        parts = [b" ".join((t or "").encode().translate(_LOWER).split()) for t in texts]
        return b"\0".join([b"", *parts, b""]), np.cumsum([0, *[len(p) + 1 for p in parts]])

    def text(self, a: int, n: int) -> np.ndarray:
        """The texts of the n symbols after the one at a."""
        first, last = np.searchsorted(self.ends, [a, a + n])
        steps = np.zeros(n, np.int64)
        steps[self.ends[first:last] - a] = 1
        steps[:1] += first - 1
        return np.cumsum(steps)

    def grams(self, depth: int) -> tuple[np.ndarray, np.ndarray]:
        """Distinct grams, ascending, and how often they occur in training texts."""
        keys, n = zip(*self.gram_counts(depth), strict=True)
        return np.concatenate(keys), np.concatenate(n)

    def gram_counts(self, depth: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """grams() in ranges."""
        for learned, others in gram_ranges(self.symbols, depth, np.repeat(self.held, np.diff(self.ends))):
            keys, n = _counted(learned, others)
            yield keys, n.astype(np.uint32)

    def coded(self) -> tuple[np.ndarray, np.ndarray, int]:
        """Symbols numbered in order, the symbols by number (256 places), and the bits of a number."""
        codes = self.symbols
        there = _tally(codes) > 0
        there[0] = True
        symbol = np.zeros(256, np.uint64)
        symbol[: there.sum()] = np.flatnonzero(there)
        return _mapped((np.cumsum(there) - 1).astype(np.uint8), codes), symbol, max(1, int(there.sum() - 1).bit_length())

    def sums(self, depth: int, shards: int, answers) -> np.ndarray:
        """By text, the sum of its symbols' values; answers(shard): those of its distinct grams, ascending.

        A block's grams and the numbers of their texts, in the bits that grams leave free, are sorted
        together. Where symbols are too many for that, grams are sorted by their places.
        """
        codes, symbol, bits = self.coded()
        keys = np.concatenate([_firsts(some) for (some,) in gram_ranges(codes, depth)])
        value = np.empty(len(keys), np.float32)
        for i, at in _dealt(keys, depth, shards, symbol):
            value[at] = answers(i)
        if bits < 8:
            for a in range(0, len(keys), _STEP):
                wide, some = keys[a : a + _STEP], np.zeros(len(keys[a : a + _STEP]), np.uint64)
                for d in range(depth + 1):
                    some |= (wide >> np.uint64(8 * d) & np.uint64(255)) << np.uint64(bits * d)
                wide[:] = some
        n, free = len(self.held), 64 - bits * (depth + 1)
        out = np.zeros(n)
        if free < 6:
            for a, some in gram_blocks(codes, depth, bits=bits):
                unique, place = np.unique(some, return_inverse=True)
                out += np.bincount(self.text(a, len(some)), value[np.searchsorted(keys, unique)][place].astype(np.float64), n)
            return out
        cuts = np.unique([*range(0, len(codes) - 1, _STEP), *self.ends[:-1][:: 1 << min(free, 20)].tolist(), len(codes) - 1]).tolist()
        for a, some in gram_blocks(codes, depth, bits=bits, cuts=cuts):
            text = self.text(a, len(some))
            some = some << np.uint64(free) | (text - text[0]).astype(np.uint64)
            some.sort()
            key = some >> np.uint64(free)
            edge = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            each = np.repeat(value[np.searchsorted(keys, key[edge])].astype(np.float64), np.diff(np.append(edge, len(key))))
            sums = np.bincount((some & np.uint64((1 << free) - 1)).astype(np.int64), each)
            out[text[0] : text[0] + len(sums)] += sums
        return out

    def words(self, step: int = 1 << 19) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Hashes of all tokens, ends first, and the text of each, in blocks of about ``step`` bytes; texts ascend in a block."""
        n, a = len(self.held), 0
        yield np.full(n, _END_WORD), np.arange(n, dtype=np.int32)
        while a < len(self.raw) - 1:
            first = np.searchsorted(self.ends, a)
            last = np.searchsorted(self.ends, min(a + step, len(self.raw) - 1))
            b = int(self.ends[last])
            if (blank := self.body.find(b" ", a + step, b)) >= 0:
                b = blank
            gaps = self.raw[a : b + 1] == 32
            gaps[self.ends[first : last + 1][self.ends[first : last + 1] <= b] - a] = True
            gaps = np.flatnonzero(gaps)
            starts, ends = gaps[:-1] + 1, gaps[1:]
            full = starts < ends
            starts, ends = starts[full], ends[full]
            yield span_hashes(self.raw[a : b + 1], starts, ends), (np.searchsorted(self.ends, starts + a, "left") - 1).astype(np.int32)
            a = b


def chunks_of(docs: DataFrame, held_out: Column, chunk_bytes: int, id_col: str | None, text_col: str) -> DataFrame:
    """chunk, ids, held, ends, body: neighbouring texts of about chunk_bytes in a row."""
    texts = docs.select((F.col(f"`{id_col}`") if id_col else F.lit(0)).alias("_id"), F.coalesce(held_out, F.lit(False)).alias("_held"), F.col(f"`{text_col}`").alias("_text"))
    kind = texts.schema["_id"].dataType
    id_kind = to_arrow_type(kind)

    def run(batches):
        release()
        base, ids, held, texts, size = TaskContext.get().partitionId() << 32, [], [], [], 0
        for part, some in slices(batches, "_text"):
            ids.append(part.column(0))
            held.append(part.column(1).to_numpy(zero_copy_only=False))
            texts += some
            size += sum(len(t) for t in some if t)
            if size >= chunk_bytes:
                yield row(base, ids, held, texts)
                base, ids, held, texts, size = base + 1, [], [], [], 0
        if texts:
            yield row(base, ids, held, texts)

    def row(chunk, ids, held, texts):
        body, ends = Chunk.of(texts)
        all_ids = pa.concat_arrays(ids)
        lists = pa.ListArray.from_arrays(pa.array([0, len(all_ids)], pa.int32()), all_ids)
        cols = [np.concatenate(held).astype(np.uint8).tobytes(), _pressed(ends.astype("<i8")), pa.Codec("zstd", compression_level=3).compress(body, asbytes=True)]
        return pa.RecordBatch.from_arrays([pa.array([chunk], pa.int64()), lists.cast(pa.list_(id_kind)), *(pa.array([c], pa.binary()) for c in cols)], names=["chunk", "ids", "held", "ends", "body"])

    return materialize(texts.mapInArrow(run, f"chunk long, ids array<{kind.simpleString()}>, held binary, ends binary, body binary"))


def _rows(batches, *columns: str) -> Iterator[tuple]:
    """Rows of batches, one at a time."""
    for batch in batches:
        for i in range(batch.num_rows):
            yield tuple(batch.column(c)[i].as_py() for c in columns)


def _chunk(held: bytes, ends: bytes, body: bytes) -> Chunk:
    return Chunk(zstandard.ZstdDecompressor().decompress(body), _opened(ends, "<i8"), np.frombuffer(held, np.uint8) > 0)


def top_tree(cut: DataFrame, least: int, divergence: float, depth: int) -> SuffixTree:
    """The contexts below TOP symbols."""

    def count(batches):
        found: list = []
        for held, ends, body in _rows(batches, "held", "ends", "body"):
            chunk = _chunk(held, ends, body)
            learns = ~chunk.held
            for a, keys in gram_blocks(chunk.symbols, TOP - 1):
                found.append(np.unique(keys[learns[chunk.text(a, len(keys))]].astype(np.uint32), return_counts=True))
            found = [_merged(found)]
        if found:
            keys, n = found[0]
            for part, at in _grouped((keys >> np.uint32(8 * (TOP - 2)) & np.uint32(255)).astype(np.int64)):
                yield out(part, keys[at], n[at])

    def add(batches):
        for table in runs(batches, 1):
            yield out(table.column("part")[0].as_py(), *_counts(table))

    def out(part, keys, n):
        return pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([_packed(keys.astype(np.uint64))], pa.binary()), pa.array([_pressed(n.astype("<i8"))], pa.binary())], names=["part", "keys", "n"])

    kinds = "part int, keys binary, n binary"
    short = cut.select("held", "ends", "body").mapInArrow(count, kinds).repartition("part").sortWithinPartitions("part").mapInArrow(add, kinds)
    return SuffixTree.grown(_lower(*_counts(short.toArrow()), TOP - 1), least, divergence, depth)  # 256 rows and 256 ** TOP arcs at most


def _counts(table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """The sums of rows of keys and counts, without keys that are never counted."""
    held, size = [(np.zeros(0, np.uint64), np.zeros(0, np.int64))], 0
    for keys, n in zip(table.column("keys"), table.column("n"), strict=True):
        keys, n = _unpacked(keys.as_py()), _opened(n.as_py(), "<i8" if table.schema.names[0] == "part" else "<u4").astype(np.int64)
        held.append((keys[n > 0], n[n > 0]))
        size += len(held[-1][0])
        if size > 4_000_000:
            held = [_merged(held)]
            size = len(held[0][0]) // 2
    return _merged(held)


def _longer(keys: np.ndarray, n: np.ndarray, depth: int, least: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Counts of arcs by depth, from TOP, of contexts that occur ``least`` times."""
    out = []
    for d in range(depth, TOP - 1, -1):
        _, place = np.unique(keys & np.uint64((1 << 8 * d) - 1), return_inverse=True)
        on = np.bincount(place, n, place.max(initial=-1) + 1)[place] >= least
        out.insert(0, (keys[on], n[on]))
        if d > TOP:
            keys, n = _summed(keys >> np.uint64(8), n)
    return out


def _word_counts(texts: Chunk) -> tuple[np.ndarray, np.ndarray]:
    """Distinct words, ascending, and how often they occur in training texts."""
    found, size = [(np.zeros(0, np.uint64), np.zeros(0, np.int64))], 0
    for words, owner in texts.words():
        held = texts.held[owner]
        found.append(_counted(np.sort(words[~held]), np.sort(words[held])))
        size += len(found[-1][0])
        if size > _RANGE:
            found = [_merged(found)]
            size = len(found[0][0]) // 2
    return _merged(found)


def requests(cut: DataFrame, depth: int, shards: int) -> DataFrame:
    """shard, chunk, keys, n, words, word_n: each chunk's distinct grams and words with their counts in its training texts, dealt to shards and sorted."""

    def ask(batches):
        release()
        for chunk, held, ends, body in _rows(batches, "chunk", "held", "ends", "body"):
            texts = _chunk(held, ends, body)
            dealt: dict[int, list] = {}
            for keys, n in texts.gram_counts(depth):  # ranges ascend, so what a shard gets of them in turn does, too
                for i, at in _dealt(keys, depth, shards):
                    dealt.setdefault(i, []).append((keys[at], n[at]))
            rows = {}
            for i in list(dealt):
                keys, n = map(np.concatenate, zip(*dealt.pop(i), strict=True))
                rows[i] = [_packed(keys), _pressed(n.astype("<u4")), b"", b""]
            release()
            words, word_n = _word_counts(texts)
            del texts
            for i, at in _grouped((words % np.uint64(shards)).astype(np.int64)):
                rows.setdefault(i, [b"", b"", b"", b""])[2:] = [_packed(words[at]), _pressed(word_n[at].astype("<u4"))]
            cols = list(zip(*rows.values(), strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(list(rows), pa.int32()), pa.array([chunk] * len(rows), pa.int64()), *(pa.array(c, pa.binary()) for c in cols)], names=["shard", "chunk", "keys", "n", "words", "word_n"])

    asked = cut.select("chunk", "held", "ends", "body").mapInArrow(ask, "shard int, chunk long, keys binary, n binary, words binary, word_n binary")
    return asked.repartition(shards, "shard").sortWithinPartitions("shard")


def _shards(docs: DataFrame, text_col: str, tree_bytes: int) -> int:
    return max(1, (docs.agg(F.sum(F.octet_length(F.col(f"`{text_col}`")))).first()[0] or 0) // tree_bytes)


def learn(docs: DataFrame, trains: Column, least: int = 10, divergence: float = 0.01, text_col: str = "text", depth: int = DEPTH, tree_bytes: int = 1 << 24, chunk_bytes: int = 1 << 24) -> SuffixTree:
    """The whole tree in one piece, for corpora whose tree fits the driver; score() leaves it in shards."""
    ship(docs.sparkSession)
    cut = chunks_of(docs, ~F.coalesce(trains, F.lit(False)), chunk_bytes, None, text_col)

    def count(batches):
        for table in runs(batches, 1):
            for d, (keys, n) in enumerate(_longer(*_counts(table), depth, least), TOP):
                yield pa.RecordBatch.from_arrays([pa.array([d], pa.int32()), pa.array([_packed(keys)], pa.binary()), pa.array([_pressed(n.astype("<i8"))], pa.binary())], names=["part", "keys", "n"])

    rows = requests(cut, depth, _shards(docs, text_col, tree_bytes)).mapInArrow(count, "part int, keys binary, n binary").toArrow()
    longer = [_counts(rows.filter(pa.compute.equal(rows.column("part"), d))) for d in range(TOP, depth + 1)]
    return SuffixTree.grown(longer, least, divergence, depth, top_tree(cut, least, divergence, depth))


def score(docs: DataFrame, held_out: Column, id_col: str = "doc_id", text_col: str = "text", least: int = 10, divergence: float = 0.01, depth: int = REACH, tree_bytes: int = 1 << 24, chunk_bytes: int = 1 << 24) -> DataFrame:
    """One row per row of docs: id, held_out, n_tokens, n_known, train_tokens (long), base_score, score (double)."""
    spark = docs.sparkSession
    ship(spark)
    shards = _shards(docs, text_col, tree_bytes)
    cut = chunks_of(docs, held_out, chunk_bytes, id_col, text_col)
    shared = spark.sparkContext.broadcast(top_tree(cut, least, divergence, depth))
    kind = docs.schema[id_col].dataType.simpleString()

    def answer(batches):
        release()
        for table in runs(batches, 1):
            tree = SuffixTree.grown(_longer(*_counts(table), depth, least), least, divergence, depth, shared.value)
            shard, cols = table.column("shard")[0].as_py(), {c: table.column(c) for c in ("chunk", "keys", "words", "word_n")}
            words, n = [_unpacked(x.as_py()) for x in cols["words"]], [_opened(x.as_py(), "<u4").astype(np.int64) for x in cols["word_n"]]
            unique, count = _summed(np.concatenate([np.zeros(0, np.uint64), *words]), np.concatenate([np.zeros(0, np.int64), *n]))
            yield found(-1, shard, b"", b"", int(count.sum()), int((count > 0).sum()))
            for row in range(table.num_rows):
                p = tree.log10(_unpacked(cols["keys"][row].as_py())).astype("<f4")
                yield found(cols["chunk"][row].as_py(), shard, _pressed(p), _pressed(count[np.searchsorted(unique, words[row])].astype("<i8")), None, None)

    def found(chunk, shard, p, counts, total, distinct):
        cols = [pa.array([chunk], pa.int64()), pa.array([shard], pa.int32()), *(pa.array([x], pa.binary()) for x in (p, counts)), *(pa.array([x], pa.int64()) for x in (total, distinct))]
        return pa.RecordBatch.from_arrays(cols, names=["chunk", "shard", "p", "counts", "total", "distinct"])

    def voice(batches):
        release()
        for table in runs(batches, 1):
            if table.column("chunk")[0].as_py() < 0:
                total, distinct = (np.sum(table.column(c).to_numpy()) for c in ("total", "distinct"))
                yield scored(pa.nulls(1, id_kind), [None], [None], [None], [None], [None], [int(total)], [int(distinct)])
                continue
            own = int(np.flatnonzero(table.column("body").is_valid().to_numpy())[0])
            texts = _chunk(*(table.column(c)[own].as_py() for c in ("held", "ends", "body")))
            answers = {i: row for row, i in enumerate(table.column("shard").to_pylist()) if i is not None}
            blocks = list(texts.words())
            unique = _distinct(np.concatenate([_distinct(words) for words, _ in blocks]))
            count = np.zeros(len(unique), np.int64)
            for i, at in _grouped((unique % np.uint64(shards)).astype(np.int64)):
                count[at] = _opened(table.column("counts")[answers[i]].as_py(), "<i8")
            sums, known, tokens = np.zeros(n := len(texts.held)), np.zeros(n, np.int64), np.zeros(n, np.int64)
            for words, owner in blocks:
                if len(words):
                    some, place = np.unique(words, return_inverse=True)
                    c = count[np.searchsorted(unique, some)]
                    first, owner = owner[0], owner - owner[0]
                    span = slice(first, first + owner[-1] + 1)
                    sums[span] += np.bincount(owner, np.log10(c + 0.1)[place])
                    known[span] += np.bincount(owner[(c > 0)[place]], minlength=owner[-1] + 1)
                    tokens[span] += np.bincount(owner)
            del blocks, unique, count
            release()
            scores = texts.sums(depth, shards, lambda i: _opened(table.column("p")[answers[i]].as_py(), "<f4"))
            ids = table.column("ids").combine_chunks().slice(own, 1).flatten()
            yield scored(ids, texts.held, tokens, known, sums, scores, [None] * n, [None] * n)

    def scored(ids, held, tokens, known, sums, scores, total, distinct):
        longs = [pa.array(x, pa.int64()) for x in (tokens, known)]
        return pa.RecordBatch.from_arrays([ids, pa.array(held, pa.bool_()), *longs, pa.array(sums, pa.float64()), pa.array(scores, pa.float64()), pa.array(total, pa.int64()), pa.array(distinct, pa.int64())], names=["id", "held", "tokens", "known", "sums", "scores", "total", "distinct"])

    id_kind = to_arrow_type(docs.schema[id_col].dataType)
    answers = requests(cut, depth, shards).mapInArrow(answer, "chunk long, shard int, p binary, counts binary, total long, distinct long")
    met = cut.unionByName(answers, allowMissingColumns=True).repartition("chunk").sortWithinPartitions("chunk")
    voiced = materialize(met.mapInArrow(voice, f"id {kind}, held boolean, tokens long, known long, sums double, scores double, total long, distinct long"))
    total, distinct = voiced.where("total IS NOT NULL").agg(F.coalesce(F.sum("total"), F.lit(0)), F.coalesce(F.sum("distinct"), F.lit(0))).first()
    rest = float(np.log10(total + 0.1 * (distinct + 1)))
    return voiced.where("total IS NULL").select(
        F.col("id").alias(id_col), F.col("held").alias("held_out"), F.col("tokens").alias("n_tokens"), F.col("known").alias("n_known"),
        F.lit(total).cast("long").alias("train_tokens"), (F.col("sums") - F.col("tokens") * F.lit(rest)).alias("base_score"), F.col("scores").alias("score"),
    )
