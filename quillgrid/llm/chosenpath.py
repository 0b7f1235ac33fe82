"""Jaccard join of documents on word shingles by chosen paths.

1. A document's set holds its hashed runs of five words. Equal sets are one class from the start.
2. A run of the join splits sets recursively: a set of n tokens follows a token with probability
   1 / (share n), decided by a hash of the token and the path so far, so similar sets follow the
   same tokens. share is 7/8 of the similarity, so a pair that is similar shares 8/7 tokens a step
   on average. Sets that share a path of two tokens meet in a bucket.
3. A bucket is searched by sketches (one bit of each of 128 least hashes): from one set to all near
   it, from those on, until nothing is near, so sets that are connected already are not compared
   again. Sets of buckets too large for that meet again on paths of four tokens, then of six.
4. Runs are repeated until the target recall: a level's number of runs follows from the chance that
   a pair shares a path of its length (a branching process), so that all levels together miss a
   pair of the asked similarity with at most 1 - recall; sketches miss one with under 1 in 10**5.
   The first run's groups are known to the others, which return only what connects more.
5. The candidate groups' sets are compared exactly, in blocks of a bounded number of tokens that
   meet pairwise; inside, sketches first tell parts that are near, then token counts decide. Each
   pair of blocks returns counts and a forest, never pairs, so a group of any size is dealt out.

Near copies that one task reads are covered: one stands for those within a few bits of it, and its
bucket allows for these bits, so a large group's rows don't meet one by one. Paths that very many
sets share are counted before, and their rows are dealt out to many tasks.

A set's path depends only on itself, so it is worked out where the document is read. Texts are read
again for deeper levels and for the exact comparison; a filter of bounded size keeps others out
of the shuffle. Null text is empty; texts without words are one class without links; a text of
fewer than five words has one shingle. Words are case-sensitive. Repeated rows are copies; null ids
are values. Other columns are not read, whatever their names.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quillgrid.llm.components import Forest, components, runs, sieve, whole_runs
from quillgrid.llm.textcore import hashed_words, mix64, release, shingles, slices, unused
from quillgrid.session import materialize, ship

#: A set of n tokens follows each with probability 1 / (SHARE * similarity * n).
SHARE = 7 / 8
DEPTHS = (2, 4, 6)
SKETCH_BITS = 128
#: Differing bits of sketches up to which one set stands for another of its task.
CLOSE = 6
#: Comparisons of sketches that a bucket may take, and rows of a path from which they are dealt out to many tasks.
WORK, HOT = 1 << 26, 100_000
#: Rows of a bucket up to which buckets are searched many at once.
SMALL = 6
_SEEDS = (mix64(np.arange(1, SKETCH_BITS + 1, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(32)).astype(np.uint32) | np.uint32(1)


def shared_chance(depth: int) -> float:
    """The chance that a pair of the asked similarity shares a path of ``depth`` tokens in one run, at least: its common tokens that both follow are a branching process of 1 / SHARE children."""
    p = 1.0
    for _ in range(depth):
        p = 1 - math.exp(-p / SHARE)
    return p


def runs_for(recall: float, depth: int) -> int:
    """Runs at a depth, so that it misses its part of 1 - recall at most."""
    return math.ceil(math.log((1 - recall) / len(DEPTHS)) / math.log(1 - shared_chance(depth)))


def chosen_paths(tokens: np.ndarray, similarity: float, depth: int, n_runs: int) -> tuple[np.ndarray, np.ndarray]:
    """A set's paths of ``depth`` tokens as 64-bit hashes: those of the first run, and those of the others. Depths have runs of their own."""
    paths = mix64(np.arange(1, n_runs + 1, dtype=np.uint64) * np.uint64(0xA24BAED4963EE407) + np.uint64(depth))
    run = np.arange(n_runs)
    if not len(tokens):
        return paths[:0], paths[:0]
    below = np.uint64(min(2**64 - 1, int(2**64 / (SHARE * similarity * len(tokens)))))
    for _ in range(depth):
        at, token = [], []
        step = max(1, (1 << 19) // max(1, len(paths)))
        for begin in range(0, len(tokens), step):
            chance = (tokens[None, begin : begin + step] ^ paths[:, None]) * (paths[:, None] | np.uint64(1))
            x, y = np.nonzero(chance <= below)
            at.append(x)
            token.append(y + begin)
        at, token = np.concatenate(at), np.concatenate(token)
        paths, first = np.unique(mix64(paths[at] * np.uint64(0x9FB21C651E98DF25) + tokens[token]), return_index=True)
        run = run[at][first]
        if not len(paths):
            break
    return paths[run == 0], paths[run > 0]


def sketch(tokens: np.ndarray) -> bytes:
    """One bit of the least hash, for each of the sketch's functions."""
    if not len(tokens):
        return bytes(SKETCH_BITS // 8)
    short = (tokens >> np.uint64(32)).astype(np.uint32)
    least = np.full(SKETCH_BITS, 2**32 - 1, np.uint32)
    for at in range(0, len(short), 8192):
        least = np.minimum(least, (short[None, at : at + 8192] * _SEEDS[:, None]).min(1))
    return np.packbits((mix64(least) & np.uint64(1)).astype(np.uint8)).tobytes()


def digest(tokens: np.ndarray) -> bytes:
    return hashlib.blake2b(tokens.tobytes(), digest_size=16).digest()


def sets_of(texts: list[str | None], width: int) -> Iterator[np.ndarray]:
    words, first = hashed_words(texts)
    for i in range(len(texts)):
        yield shingles(words[first[i] : first[i + 1]], width)


def _lists(values: list[np.ndarray]) -> pa.ListArray:
    ends = np.cumsum([0, *map(len, values)])
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate([np.zeros(0, np.uint64), *values]).view("<i8"), pa.int64()))


def profiles(docs: DataFrame, similarity: float, width: int, n_runs: int, id_col: str, text_col: str) -> DataFrame:
    """id, digest, n, sketch, and the paths of the first depth (first: of the first run)."""
    ship(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()
    names = ["id", "digest", "n", "sketch", "first", "rest"]

    def run(batches):
        release()
        for part, texts in slices(batches, "_text"):
            cols: list[list] = [[] for _ in names[1:]]
            for s in sets_of(texts, width):
                for c, v in zip(cols, (digest(s), len(s), sketch(s), *chosen_paths(s, similarity, DEPTHS[0], n_runs)), strict=True):
                    c.append(v)
            made = [pa.array(cols[0], pa.binary()), pa.array(cols[1], pa.int32()), pa.array(cols[2], pa.binary()), _lists(cols[3]), _lists(cols[4])]
            yield pa.RecordBatch.from_arrays([part.column(0), *made], names=names)

    return _texts(docs, id_col, text_col).mapInArrow(run, f"id {kind}, digest binary, n int, sketch binary, first array<long>, rest array<long>")


def _texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(f"`{id_col}`").alias("_id"), F.col(f"`{text_col}`").alias("_text"))


def most_bits(similarity: float) -> float:
    """Bits that sketches of a similar pair may differ by: 4.5 deviations more than expected."""
    differ = SKETCH_BITS * (1 - similarity) / 2
    return differ + 4.5 * math.sqrt(differ * (1 + similarity) / 2)


def _words(sketches: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """Sketches as rows of two integers."""
    return np.frombuffer(b"".join(sketches.to_pylist()), "<u8").reshape(-1, SKETCH_BITS // 64)


def _bits(one: np.ndarray, many: np.ndarray) -> np.ndarray:
    return np.bitwise_count(many ^ one).sum(1, dtype=np.int32)


def near_parts(sketches: np.ndarray, n: np.ndarray, similarity: float, wide: np.ndarray | None = None, work: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Each row's part (the place of its first member), parts being connected by rows whose sizes and sketches may be similar; and whether the row has met all others.

    A search from row to row: each compares itself with those that no part has yet. ``wide`` rows
    stand for others within CLOSE bits. After ``work`` comparisons the rows not searched from are
    left.
    """
    rows = len(n)
    part, met, most = np.full(rows, -1), np.zeros(rows, bool), most_bits(similarity)
    left = np.arange(rows)
    while len(left):
        seed, queue = left[0], [left[:1]]
        part[seed] = seed
        left = left[1:]
        while queue and len(left):
            todo = queue.pop()
            for k, at in enumerate(todo.tolist()):
                if work is not None and work <= 0:
                    queue = []
                    break
                allowed = most if wide is None else most + CLOSE * (wide[left].astype(np.int32) + int(wide[at]))
                fits = np.minimum(n[left], n[at]) >= (similarity - 1e-9) * np.maximum(n[left], n[at])
                if wide is not None:
                    fits |= wide[left] | wide[at]
                near = fits & (_bits(sketches[at], sketches[left]) <= allowed)
                met[at] = True
                if work is not None:
                    work -= len(left)
                if near.any():
                    part[left[near]] = seed
                    queue.append(left[near])
                    left = left[~near]
                    if not len(left):
                        break
        if work is not None and work <= 0:
            part[left] = left
            return part, met
    return part, np.ones(rows, bool)


def cover(path: np.ndarray, sketches: np.ndarray) -> np.ndarray:
    """For rows ordered by path, the place of the row that stands for each: an earlier one of its path within CLOSE bits (up to 16 of them are tried), or itself."""
    by = np.arange(len(path))
    edge = np.flatnonzero(np.diff(path, prepend=path[:1] - 1))
    for a, b in zip(edge.tolist(), [*edge[1:].tolist(), len(path)], strict=True):
        left = np.arange(a, b) if b - a >= 8 else by[:0]
        for _ in range(16):
            if len(left) < 2:
                break
            close = _bits(sketches[left[0]], sketches[left[1:]]) <= CLOSE
            by[left[1:][close]] = left[0]
            left = left[1:][~close]
    return by


def small_links(edge: np.ndarray, size: np.ndarray, sketches: np.ndarray, n: np.ndarray, wide: np.ndarray, similarity: float) -> list[tuple[int, int]]:
    """Places of the pairs that may be similar in runs of 2 to SMALL rows, all runs at once."""
    out, few = [], (size > 1) & (size <= SMALL)
    for k in range(1, SMALL):
        for first in range(SMALL - k):
            x = edge[few & (size > first + k)] + first
            y = x + k
            if len(x):
                both = wide[x].astype(np.int32) + wide[y]
                fits = (both > 0) | (np.minimum(n[x], n[y]) >= (similarity - 1e-9) * np.maximum(n[x], n[y]))
                on = fits & (np.bitwise_count(sketches[x] ^ sketches[y]).sum(1, dtype=np.int32) <= most_bits(similarity) + CLOSE * both)
                out += zip(x[on].tolist(), y[on].tolist(), strict=True)
    return out


_MEMBER = "path long, salt int, digest binary, n int, sketch binary, wide boolean, label binary"


def spread(sets: DataFrame, paths: str) -> DataFrame:
    """One row for each path of each set (digest, n, sketch, label: its group as far as it is known), less the covered ones; for these a row without sketch says which label theirs joins."""

    def run(batches):
        release()
        for batch in batches:
            lists = batch.column(4)
            where = np.repeat(np.arange(batch.num_rows), pa.compute.list_value_length(lists).fill_null(0).to_numpy())
            path = lists.flatten().to_numpy()
            order = np.argsort(path, kind="stable")
            path, where = path[order], where[order]
            if not len(path):
                continue
            bits = _words(batch.column(2))
            by = cover(path, bits[where])
            own = by == np.arange(len(by))
            wide = np.zeros(len(by), bool)
            wide[by[~own]] = True
            part = batch.take(pa.array(where[own]))
            m = part.num_rows
            yield pa.RecordBatch.from_arrays([pa.array(path[own]), pa.array(np.zeros(m, np.int32)), *part.columns[:3], pa.array(wide[own]), part.column(3)], names=_NAMES)
            names = [x or d for x, d in zip(batch.column(3).to_pylist(), batch.column(0).to_pylist(), strict=True)]
            joins = sorted({(names[x], names[y]) for x, y in zip(where[~own].tolist(), where[by[~own]].tolist(), strict=True) if names[x] != names[y]})
            if joins:
                a, b = zip(*joins, strict=True)
                m = len(joins)
                key = [int.from_bytes(x[:8], "little", signed=True) for x in a]
                yield pa.RecordBatch.from_arrays([pa.array(key, pa.int64()), pa.array(np.zeros(m, np.int32)), pa.array(a, pa.binary()), pa.nulls(m, pa.int32()), pa.nulls(m, pa.binary()), pa.nulls(m, pa.bool_()), pa.array(b, pa.binary())], names=_NAMES)

    return sets.select("digest", "n", "sketch", "label", paths).mapInArrow(run, _MEMBER)


_NAMES = ["path", "salt", "digest", "n", "sketch", "wide", "label"]


def meet(sets: DataFrame, paths: str, similarity: float, last: bool, work: int, hot: int) -> DataFrame:
    """Edges (a, b) that join labels within buckets; and sets (a) that a bucket too large has not compared with all others (b null, or empty for one that stands for others). At the last depth such a bucket is joined to one group instead."""
    members = spread(sets, paths)
    frequent = materialize(sets.select(F.explode(paths).alias("_path")).groupBy("_path").count().where(F.col("count") > hot))
    dealt = F.when(F.col("count").isNotNull(), F.pmod(F.xxhash64("digest"), F.ceil(F.col("count") / hot))).otherwise(0).cast("int")
    members = members.join(frequent, F.col("path") == F.col("_path"), "left").withColumn("salt", dealt).withColumn("hot", F.col("count").isNotNull() & F.col("sketch").isNotNull())

    def run(batches):
        forest, deeper, before = Forest(), {}, None
        for table in whole_runs(batches, 2, hot):
            sketched = table.column("sketch").is_valid().to_numpy()
            names = table.column("digest").to_pylist()
            labels = [x or k for x, k in zip(table.column("label").to_pylist(), names, strict=True)]
            for x in np.flatnonzero(~sketched).tolist():
                forest.join(names[x], labels[x])
            on = np.flatnonzero(sketched)
            path, salt, n, of_hot = (table.column(c).to_numpy()[on] for c in ("path", "salt", "n", "hot"))
            bits, wide = _words(table.column("sketch").filter(pa.array(sketched))), table.column("wide").to_numpy()[on].astype(bool)
            edge = np.flatnonzero((np.diff(path, prepend=path[:1] - 1) != 0) | (np.diff(salt, prepend=-1) != 0))
            size = np.diff(np.append(edge, len(path)))
            for x, y in small_links(edge, size, bits, n, wide, similarity):
                a, b = labels[on[x]], labels[on[y]]
                if a != b:
                    forest.join(a, b)
            for a, m in zip(edge[size > SMALL].tolist(), size[size > SMALL].tolist(), strict=True):
                key, at = (int(path[a]), int(salt[a])), slice(a, a + m)
                part, met = near_parts(bits[at], n[at], similarity, wide[at], work)
                whole = key != before and not of_hot[a] and m < hot
                if last and not (whole and met.all()):
                    part[:] = 0
                    forest.join(labels[on[a]], b"path" + key[0].to_bytes(8, "little", signed=True))
                for x, y in enumerate(part.tolist()):
                    if labels[on[a + x]] != labels[on[a + y]]:
                        forest.join(labels[on[a + x]], labels[on[a + y]])
                if not last:
                    for x in np.flatnonzero(~met if whole else np.ones(m, bool)).tolist():
                        deeper[names[on[a + x]]] = deeper.get(names[on[a + x]], False) or bool(wide[a + x])
            for a in np.flatnonzero((size <= SMALL) & (of_hot[edge] | (path[edge] == (before[0] if before else 0)) & (salt[edge] == (before[1] if before else -1)))).tolist():
                for x in range(edge[a], edge[a] + size[a]):  # few rows, but of a path that has more elsewhere
                    if last:
                        forest.join(labels[on[x]], b"path" + int(path[x]).to_bytes(8, "little", signed=True))
                    else:
                        deeper[names[on[x]]] = deeper.get(names[on[x]], False) or bool(wide[x])
            if len(path):
                before = (int(path[-1]), int(salt[-1]))
            if len(forest.up) > 200_000 or len(deeper) > 200_000:
                yield from rows(forest, deeper)
                forest, deeper = Forest(), {}
        yield from rows(forest, deeper)

    def rows(forest, deeper):
        found = [*forest.edges(), *((k, b"" if w else None) for k, w in sorted(deeper.items()))]
        for at in range(0, len(found), 10_000):
            a, b = zip(*found[at : at + 10_000], strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], names=["a", "b"])

    dealt = members.repartition("path", "salt").sortWithinPartitions("path", "salt")
    return dealt.select("path", "salt", "digest", "n", "sketch", "wide", "label", "hot").mapInArrow(run, "a binary, b binary")


def candidates(reps: DataFrame, texts, similarity: float, recall: float, width: int, work: int, hot: int) -> DataFrame:
    """digest, root: the candidate groups of two sets or more. reps: digest, n, sketch, first, rest; texts(sets): digest, _text of these sets."""
    found = [materialize(meet(reps.withColumn("label", F.lit(None).cast("binary")), "first", similarity, False, work, hot))]
    groups = components(_edges(found))
    for depth in DEPTHS:
        if depth == DEPTHS[0]:
            todo = _labelled(reps.select("digest", "n", "sketch", "rest"), groups)
        else:
            todo = _labelled(deepened(texts(todo.join(_left(found, groups), "digest", "left_semi")), similarity, depth, runs_for(recall, depth), width), groups)
            found = []
        found.append(materialize(meet(todo, "rest", similarity, depth == DEPTHS[-1], work, hot)))
        edges = _edges(found[-1:]).union(groups.select(F.col("node").alias("a"), F.col("root").alias("b")).where("a != b"))
        groups = components(edges)
        if not _union(found).where("b IS NULL OR b = X''").limit(1).count():
            break
    return groups.withColumnRenamed("node", "digest")


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.union(f)
    return out


def _edges(found: list[DataFrame]) -> DataFrame:
    return _union(found).where("b IS NOT NULL AND b != X''")


def _labelled(sets: DataFrame, groups: DataFrame) -> DataFrame:
    return sets.join(groups.select(F.col("node").alias("digest"), F.col("root").alias("label")), "digest", "left")


def _left(found: list[DataFrame], groups: DataFrame) -> DataFrame:
    """Sets for the next depth: those left by a bucket, and what is grouped with one that stands for others."""
    left = _union(found).where("b IS NULL OR b = X''").select(F.col("a").alias("digest"), (F.length("b") == 0).alias("wide"))
    roots = groups.join(left.where("wide").select(F.col("digest").alias("node")), "node", "left_semi").select("root").distinct()
    return left.select("digest").union(groups.join(roots, "root", "left_semi").select(F.col("node").alias("digest"))).distinct()


def deepened(sets: DataFrame, similarity: float, depth: int, n_runs: int, width: int) -> DataFrame:
    """digest, n, sketch, rest: the paths of a later depth of sets (digest, _text)."""

    def run(batches):
        release()
        for part, texts in slices(batches, "_text"):
            cols: list[list] = [[], [], []]
            for s in sets_of(texts, width):
                for c, v in zip(cols, (len(s), sketch(s), np.concatenate(chosen_paths(s, similarity, depth, n_runs))), strict=True):
                    c.append(v)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(cols[0], pa.int32()), pa.array(cols[1], pa.binary()), _lists(cols[2])], names=["digest", "n", "sketch", "rest"])

    return materialize(sets.select("digest", "_text").mapInArrow(run, "digest binary, n int, sketch binary, rest array<long>").dropDuplicates(["digest"]))


def overlaps(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of all sets of left with all of right."""
    out = np.zeros((len(left), len(right)), np.int64)
    both = [*left, *right]
    tokens, code = np.unique(np.concatenate([np.zeros(0, np.uint64), *both]), return_inverse=True)
    rows = np.repeat(np.arange(len(both)), [len(s) for s in both])
    seen = np.bincount(code, minlength=len(tokens))
    shared = np.cumsum(seen > 1) - 1
    keep = seen[code] > 1
    rows, code, width = rows[keep], shared[code[keep]], int((seen > 1).sum())
    order = np.argsort(code, kind="stable")
    rows, code = rows[order], code[order]
    step = max(64, min(4096, (1 << 22) // len(both)))
    for at in range(0, width, step):
        span = slice(*np.searchsorted(code, [at, at + step]))
        dense = np.zeros((len(both), min(step, width - at)), np.float32)
        dense[rows[span], code[span] - at] = 1
        out += np.rint(dense[: len(left)] @ dense[len(left) :].T).astype(np.int64)
    return out


def near_sets(sets: list[np.ndarray], side: np.ndarray, pairs: tuple[int, int], similarity: float) -> tuple[np.ndarray, np.ndarray]:
    """For sets of two sides: how many sets of the other side of ``pairs`` (or of the same, if they are one) each is similar to; and the place of the first set that similar ones lead to."""
    sketches = np.frombuffer(b"".join(map(sketch, sets)), "<u8").reshape(-1, SKETCH_BITS // 64)
    n = np.array([len(s) for s in sets])
    part, _ = near_parts(sketches, n, similarity)
    count, forest = np.zeros(len(sets), np.int64), Forest()
    order = np.argsort(part, kind="stable")
    edge = np.flatnonzero(np.diff(part[order], prepend=-1))
    for group in np.split(order, edge[1:]):
        left, right = group[side[group] == pairs[0]], group[side[group] == pairs[1]]
        if len(group) < 2 or not len(left) or not len(right):
            continue
        for at in range(0, len(left), 512):
            rows = left[at : at + 512]
            inter = overlaps([sets[i] for i in rows], [sets[i] for i in right])
            near = inter >= similarity * (n[rows][:, None] + n[right][None, :] - inter) - 1e-9
            near &= rows[:, None] != right[None, :]
            count[rows] += near.sum(1)
            if pairs[0] != pairs[1]:
                count[right] += near.sum(0)
            for k, i in enumerate(rows.tolist()):
                fresh = right[near[k]]
                if len(fresh):
                    root = forest.find(i)
                    for j in fresh[[forest.find(x) != root for x in fresh.tolist()]].tolist():
                        forest.join(i, j)
    return count, np.array([forest.find(i) for i in range(len(sets))])


def compare(sets: DataFrame, similarity: float, width: int) -> DataFrame:
    """digest, links, root: exact comparison within candidate groups (root, blocks, digest, _text). Each set goes to the pairs of its block with all blocks of its group."""
    own = F.pmod(F.xxhash64("digest"), F.col("blocks"))
    dealt = sets.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    dealt = dealt.select("root", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "digest", "_text")

    def run(batches):
        release()
        for table in runs(batches, 3):
            pairs = table.column("i")[0].as_py(), table.column("j")[0].as_py()
            first = {d: k for k, d in enumerate(table.column("digest").to_pylist())}
            if len(first) < 2:
                continue
            table = table.take(pa.array(list(first.values())))
            tokens = [s for batch in table.combine_chunks().to_batches() for _, texts in slices(iter([batch]), "_text") for s in sets_of(texts, width)]
            count, root = near_sets(tokens, table.column("own").to_numpy(), pairs, similarity)
            on = np.flatnonzero(count)
            if len(on):
                names = table.column("digest").combine_chunks()
                yield pa.RecordBatch.from_arrays([names.take(pa.array(on)), pa.array(count[on]), names.take(pa.array(root[on]))], names=["digest", "links", "root"])

    return dealt.repartition("root", "i", "j").sortWithinPartitions("root", "i", "j").mapInArrow(run, "digest binary, links long, root binary")


def digested(docs: DataFrame, width: int, text_col: str, out_col: str) -> DataFrame:
    """docs with the digest of each row's own set."""
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)

    def run(batches):
        release()
        for part, texts in slices(batches, text_col):
            yield pa.RecordBatch.from_arrays([*part.columns, pa.array([digest(s) for s in sets_of(texts, width)], pa.binary())], names=[*part.schema.names, out_col])

    return docs.mapInArrow(run, f"{kinds}, `{out_col}` binary")


def join(docs: DataFrame, similarity: float = 0.8, width: int = 5, recall: float = 0.999, block: int = 2_000_000, work: int = WORK, hot: int = HOT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: id, class_id (least id with an equal set), n_copies (rows of the class), n_links (other classes of the similarity or more), group_id (least id that links lead to).

    recall: the least chance of each link to be found, whatever the similarity asked. block: tokens
    of a block in the exact comparison. work, hot: comparisons in a bucket, and rows of a path, over
    which sets go on to longer paths; they change how links are found, not which.
    """
    found, known = _joined(docs, similarity, width, recall, block, work, hot, id_col, text_col)
    out = found.select("id", "digest").join(known, "digest")
    return out.select(F.col("id").alias(id_col), "class_id", "n_copies", "n_links", "group_id")


def _joined(docs: DataFrame, similarity: float, width: int, recall: float, block: int, work: int, hot: int, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame]:
    """The rows' ids and digests; and digest, class_id, n_copies, n_links, root, group_id of each class."""
    if not 0 < similarity <= 1 or not 0 < recall < 1:
        raise ValueError("similarity is over 0 and up to 1, recall between 0 and 1")
    found = materialize(profiles(docs, similarity, width, runs_for(recall, DEPTHS[0]), id_col, text_col))
    alike = [F.first(c).alias(c) for c in ("n", "sketch", "first", "rest")]
    classes = materialize(found.groupBy("digest").agg(F.min("id").alias("class_id"), F.count(F.lit(1)).alias("n_copies"), *alike))

    def texts(sets: DataFrame) -> DataFrame:
        """digest, _text of a row of each of these sets, and what else sets have."""
        wanted = sets.join(classes.select("digest", "class_id"), "digest")
        rows = sieve(_texts(docs, id_col, text_col), "_id", wanted, "class_id").where("_hit").select("_id", "_text")
        wanted = wanted.withColumnRenamed("digest", "_wanted")
        rows = digested(rows, width, "_text", "_digest")
        met = rows.join(wanted, (F.col("_digest") == F.col("_wanted")) & F.col("_id").eqNullSafe(F.col("class_id")))
        return met.drop("_id", "_wanted", "class_id").withColumnRenamed("_digest", "digest")

    reps = classes.where("n > 0").select("digest", "n", "sketch", "first", "rest")
    groups = candidates(reps, texts, similarity, recall, width, work, hot)
    grouped = groups.join(classes.select("digest", F.col("n").alias("_n")), "digest")
    blocks = grouped.groupBy("root").agg(F.ceil(F.sum(F.col("_n") + 500) / block).alias("blocks"))
    sized = materialize(grouped.select("digest", "root").join(blocks, "root"))
    exact = materialize(compare(texts(sized), similarity, width))
    links = exact.groupBy("digest").agg(F.sum("links").alias("n_links"))
    roots = components(exact, "digest", "root").withColumnRenamed("node", "digest")
    known = classes.select("digest", "class_id", "n_copies").join(links, "digest", "left").join(roots, "digest", "left").withColumn("root", F.coalesce("root", "digest"))
    known = materialize(known)
    least = known.groupBy("root").agg(F.min("class_id").alias("group_id"))
    known = known.join(least, "root").select("digest", "class_id", "n_copies", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), "root", "group_id")
    return found.select("id", "digest"), known


def deduplicated(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = 0.8, width: int = 5, recall: float = 0.999, block: int = 2_000_000, work: int = WORK, hot: int = HOT) -> DataFrame:
    """docs with one row of each group: of the class with the least id (a null one last; then by digest), a row of that id whose own text is of the class.

    Rows whose text is alone go on as they are; the others' texts are read once more and meet the decisions.
    """
    found, known = _joined(docs, similarity, width, recall, block, work, hot, id_col, text_col)
    known = materialize(known)
    chosen = known.groupBy("root").agg(F.min(F.struct(F.col("class_id").isNull().alias("none"), "class_id", "digest")).alias("c")).select(F.col("c.digest").alias("_kept"), F.col("c.class_id").alias("_least"))
    groups = known.groupBy("root").agg(F.sum("n_copies").alias("_n")).where("_n > 1").select("root")
    contested = known.join(groups, "root", "left_semi").select("digest")
    ids = found.join(contested, "digest", "left_semi").select("id").distinct()
    rows = sieve(docs, id_col, ids, "id")
    alone = rows.where("NOT _hit").drop("_hit")
    own, kept, least = (unused(n, docs) for n in ("_digest", "_kept", "_least"))
    rest = digested(rows.where("_hit").drop("_hit"), width, text_col, own)
    chosen = chosen.toDF(kept, least)
    met = rest.join(chosen, (F.col(own) == F.col(kept)) & F.col(f"`{id_col}`").eqNullSafe(F.col(least)))
    one = found.join(chosen, (F.col("digest") == F.col(kept)) & F.col("id").eqNullSafe(F.col(least))).groupBy("digest").count().where("count > 1").select(F.col("digest").alias(kept))
    one = materialize(one)
    out = met.drop(kept, least)
    if one.limit(1).count():
        often = out[own] == one[kept]
        out = out.join(one, often, "left_anti").unionByName(out.join(one, often, "left_semi").dropDuplicates([own]))
    names = [F.col(f"`{c}`") for c in docs.columns]
    return alone.select(*names).unionByName(out.select(*names))
