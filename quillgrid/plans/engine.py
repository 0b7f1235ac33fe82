"""The layout engine: initialise, query, append, split, fade, recover.

Points live in leaf files (``store``); statistics and the tiling live on the driver (``adapt``).
A query reads the files of the leaves its region touches, in one job; then it is logged, and
splits that its log justifies are applied to those leaves alone.
"""

from __future__ import annotations

import threading
import time

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quillgrid.functions.space import Rect, Space, distance2, in_rect, with_cell
from quillgrid.operators import knn as near
from quillgrid.operators.adapt import Adaptive, Config
from quillgrid.operators.grid import PrefixGrid, cell_counts
from quillgrid.operators.split import Split
from quillgrid.operators.tree import OVERFLOW, Tiling, build_kd
from quillgrid.plans.store import Conflict, Store
from quillgrid.session import materialize

#: Points to a task when leaves are written.
TASK_POINTS = 2_000_000
#: Times that a commit is tried again after other writers' ones.
RETRIES = 20
#: Rows up to which the routing table is broadcast.
BROADCAST_ROWS = 2_000_000


#: Columns of cells in a band; batches of queries meet points by row and band.
BAND = 32


class LeafLocks:
    """All or nothing: a split whose leaf is taken is cancelled, not queued."""

    def __init__(self) -> None:
        self.taken: set[int] = set()
        self.lock = threading.Lock()

    def try_acquire(self, leaves: list[int]) -> bool:
        with self.lock:
            if self.taken & set(leaves):
                return False
            self.taken |= set(leaves)
            return True

    def release(self, leaves: list[int]) -> None:
        with self.lock:
            self.taken -= set(leaves)


def route(points: DataFrame, space: Space, tiling: Tiling, prefix: PrefixGrid | None = None, only: list[int] | None = None, task_points: int = TASK_POINTS) -> DataFrame:
    """points with row, col, leaf_id and salt (for leaves of more than task_points).

    A leaf is one run of columns in each of its rows; points join these runs on the row, so the
    table has rows times leaves in a row entries, not one for each cell. It is broadcast up to
    BROADCAST_ROWS, and shuffled beyond.
    """
    spark = points.sparkSession
    leaves = {i: tiling.leaves[i] for i in only or tiling.leaves}
    celled = with_cell(points, space)
    pieces = {i: max(1, -(-prefix.count(r) // task_points)) if prefix else 1 for i, r in leaves.items()}
    table = spark.createDataFrame([(i, r.r0, r.r1, r.c0, r.c1, int(pieces[i])) for i, r in leaves.items()], "leaf_id int, r0 int, r1 int, c0 int, c1 int, pieces int")
    spread = table.select("leaf_id", "c0", "c1", "pieces", F.explode(F.sequence("r0", "r1")).alias("_row"))
    rows = sum(r.r1 - r.r0 + 1 for r in leaves.values())
    met = (F.col("row") == F.col("_row")) & F.col("col").between(F.col("c0"), F.col("c1"))
    joined = celled.join(F.broadcast(spread) if rows <= BROADCAST_ROWS else spread, met, "left")
    outside = max(1, -(-prefix.overflow // task_points)) if prefix else 1
    salt = F.pmod(F.xxhash64("pid"), F.coalesce("pieces", F.lit(outside))).cast("int")
    return joined.withColumn("salt", F.coalesce(salt, F.lit(0))).withColumn("leaf_id", F.coalesce("leaf_id", F.lit(OVERFLOW))).drop("_row", "c0", "c1", "pieces")


class AdaptiveLayout:
    """A stored layout with its statistics. Use ``init`` or ``open``."""

    def __init__(self, spark: SparkSession, store: Store, manifest: dict, model: Adaptive):
        self.spark, self.store, self.model = spark, store, model
        self._adopt(manifest)
        self.locks, self.guard = LeafLocks(), threading.RLock()
        self.split_seconds = 0.0
        self.rows_rewritten = self.cancelled = self.rounds = 0
        self.since_flush = 0

    # --- life -----------------------------------------------------------------------------

    @classmethod
    def init(cls, points: DataFrame, space: Space, path: str, config: Config | None = None, tiling: Tiling | None = None) -> AdaptiveLayout:
        """Build from points (pid, x, y, payload): one counting pass, a balanced tree unless a tiling is given, one shuffle."""
        spark, config = points.sparkSession, config or Config()
        counts = cell_counts(points, space)
        store = Store(spark, path)
        counted = store.write_counts("init", counts)
        prefix = PrefixGrid.from_counts(spark.read.parquet(f"{store.root}/{counted}"), space)
        tiling = tiling or build_kd(prefix, space, config.min_count, config.inclusive)
        total = prefix.total + prefix.overflow
        written = store.write_leaves(route(points, space, tiling, prefix), min(len(tiling.leaves) + 1, max(8, -(-total // TASK_POINTS))))
        schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in points.schema.fields)
        manifest = store.commit({"version": 0, "space": space.to_dict(), "schema": schema, "tiling": tiling.to_dict(), "files": {str(i): fs for i, fs in written.items()}, "counts": [counted], "batches": [], "log": None})
        return cls(spark, store, manifest, Adaptive(space, prefix, tiling, config))

    @classmethod
    def open(cls, spark: SparkSession, path: str, config: Config | None = None) -> AdaptiveLayout:
        """Recover from disk: files and point counts as committed, query counters as last flushed (none: zeros, which only delays splits)."""
        store = Store(spark, path)
        manifest = store.load()
        space = Space(**manifest["space"])
        prefix = _counted(spark, store, manifest["counts"], space)
        model = Adaptive(space, prefix, Tiling.from_dict(manifest["tiling"]), config or Config())
        out = cls(spark, store, manifest, model)
        if manifest["log"]:
            for r in spark.read.parquet(f"{store.root}/{manifest['log']}").collect():  # one row for each different logged rectangle
                (model.overlap.new if r["new"] else model.overlap.old).add(Rect(r["r0"], r["r1"], r["c0"], r["c1"]), r["w"])
            model.rescore(list(model.tiling.leaves))
        return out

    def _adopt(self, manifest: dict) -> None:
        """A committed manifest; queries go by its tiling, while the model's may hold splits that are being written."""
        self.manifest, self.live = manifest, Tiling.from_dict(manifest["tiling"])

    def _refresh(self) -> None:
        """Take over what another writer has committed: its files and tiling, its point counts, and a fresh queue."""
        known = self.manifest["counts"]
        self._adopt(self.store.load())
        if self.manifest["counts"] != known:
            self.model.prefix = _counted(self.spark, self.store, self.manifest["counts"], self.space)
        self._plan_anew()

    def _plan_anew(self) -> None:
        self.model.tiling, self.model.queue = self.live.copy(), type(self.model.queue)()
        self.model.rescore(list(self.live.leaves))

    @property
    def space(self) -> Space:
        return self.model.space

    def _paths(self, leaves: list[int]) -> list[str]:
        return [f for i in leaves for f, _ in self.manifest["files"].get(str(i), [])]

    def _read(self, leaves: list[int], outside: bool = True) -> DataFrame:
        """Points of some leaves, and of those outside the space if a query may need them."""
        return self.store.read_leaves(self.manifest["schema"], self._paths([*leaves, OVERFLOW] if outside else leaves))

    def _leaves_space(self, xlo: float, xhi: float, ylo: float, yhi: float) -> bool:
        s = self.space
        return xlo < s.x0 or xhi > s.x1 or ylo < s.y0 or yhi > s.y1

    def points(self) -> DataFrame:
        """All points."""
        return self._read(list(self.live.leaves))

    # --- queries --------------------------------------------------------------------------

    def range(self, xlo: float, xhi: float, ylo: float, yhi: float, where: Column | None = None, log: bool = True) -> DataFrame:
        """Points in a closed rectangle, and where a further predicate holds."""
        rect = self.space.cells_of(xlo, xhi, ylo, yhi)
        outside = [OVERFLOW] if self._leaves_space(xlo, xhi, ylo, yhi) else []
        with self.guard:  # only as long as files are named: they stay until a vacuum
            schema, paths = self.manifest["schema"], self._paths([*self.live.overlapping(rect), *outside])
            if log and rect:
                self._log(rect)
        found = self.store.read_leaves(schema, paths).where(in_rect(xlo, xhi, ylo, yhi))
        return found if where is None else found.where(where)

    def range_batch(self, queries: DataFrame, log: bool = True) -> DataFrame:
        """qid with each answer of a batch of rectangles (qid, xlo, xhi, ylo, yhi) of bounded number: one scan of all leaves hit; the batch joins on rows of cells."""
        asked = [(r, self.space.cells_of(r["xlo"], r["xhi"], r["ylo"], r["yhi"])) for r in queries.select("qid", "xlo", "xhi", "ylo", "yhi").collect()]
        with self.guard:
            leaves = sorted({i for _, c in asked for i in self.live.overlapping(c)})
            points = with_cell(self._read(leaves, any(self._leaves_space(r["xlo"], r["xhi"], r["ylo"], r["yhi"]) for r, _ in asked)), self.space)
            if log:
                for _, c in asked:
                    if c:
                        self._log(c)
        rows = [(r["qid"], r["xlo"], r["xhi"], r["ylo"], r["yhi"], c.r0 if c else 0, c.r1 if c else -1, c.c0 if c else 0, c.c1 if c else -1) for r, c in asked]
        table = self.spark.createDataFrame(rows, "qid long, xlo double, xhi double, ylo double, yhi double, r0 int, r1 int, c0 int, c1 int")
        inner = table.where("r0 <= r1").select("qid", "xlo", "xhi", "ylo", "yhi", F.explode(F.sequence("r0", "r1")).alias("row"), "c0", "c1")
        inner = inner.select("qid", "xlo", "xhi", "ylo", "yhi", "row", F.explode(F.sequence(*(F.floor(F.col(c) / BAND).cast("int") for c in ("c0", "c1")))).alias("band"))
        outer = table.select("qid", "xlo", "xhi", "ylo", "yhi", F.lit(-1).alias("row"), F.lit(-1).alias("band"))
        size = sum((c.r1 - c.r0 + 1) * (c.c1 // BAND - c.c0 // BAND + 1) for _, c in asked if c) + len(asked)
        return points.withColumn("band", F.floor(F.col("col") / BAND).cast("int")).join(_small(inner.union(outer), size), ["row", "band"]).drop("band").where(in_rect(F.col("xlo"), F.col("xhi"), F.col("ylo"), F.col("yhi"))).drop("row", "col", "xlo", "xhi", "ylo", "yhi")

    def _nearest_leaves(self, qx: float, qy: float, k: int) -> tuple[Rect | None, list[int]]:
        rect, _ = near.region(self.model.prefix, self.space, qx, qy, k, self.model.config.count_empty_cells)
        return rect, self.live.overlapping(rect)

    def knn(self, qx: float, qy: float, k: int, log: bool = True) -> DataFrame:
        """The k nearest points with d2 (squared distance in units of the bounds' sides), ties by pid: one job. Points with a null coordinate have no distance."""
        with self.guard:
            rect, leaves = self._nearest_leaves(qx, qy, k)
            schema, paths = self.manifest["schema"], self._paths([*leaves, OVERFLOW])
            if log and rect:
                self._log(rect)
        return self.store.read_leaves(schema, paths).withColumn("d2", distance2(qx, qy, self.space)).where("d2 IS NOT NULL").orderBy("d2", "pid").limit(max(0, k))

    def knn_batch(self, queries: DataFrame, log: bool = True) -> DataFrame:
        """qid, rk (from 1), pid, d2 for queries (qid, qx, qy, k) of bounded number: one scan, one shuffle by qid after a limit in each task."""
        rows, leaves = [], set()
        with self.guard:
            for r in queries.select("qid", "qx", "qy", "k").collect():
                rect, hit = self._nearest_leaves(r["qx"], r["qy"], r["k"])
                leaves |= set(hit)
                if rect:
                    rows.append((r["qid"], r["qx"], r["qy"], r["k"], rect.r0, rect.r1, rect.c0, rect.c1))
                    if log:
                        self._log(rect)
            points = with_cell(self._read(sorted(leaves)), self.space)
        table = self.spark.createDataFrame(rows, "qid long, qx double, qy double, k long, r0 int, r1 int, c0 int, c1 int")
        wide = max(1, min(BAND, sum(r[7] - r[6] + 1 for r in rows) // max(1, len(rows))))  # bands much wider than regions meet points in vain
        banded = lambda c: F.floor(F.col(c) / wide).cast("int")
        inner = table.select("qid", "qx", "qy", "k", "c0", "c1", F.explode(F.sequence("r0", "r1")).alias("row"))
        inner = inner.withColumn("band", F.explode(F.sequence(banded("c0"), banded("c1"))))
        outer = table.select("qid", "qx", "qy", "k", *(F.lit(-1).alias(c) for c in ("c0", "c1", "row", "band")))
        size = sum((r[5] - r[4] + 1) * (r[7] // wide - r[6] // wide + 1) for r in rows) + len(rows)
        met = points.withColumn("band", F.when(F.col("col") < 0, -1).otherwise(banded("col"))).join(_small(inner.union(outer), size), ["row", "band"]).where("col BETWEEN c0 AND c1").withColumn("d2", distance2(F.col("qx"), F.col("qy"), self.space)).where("d2 IS NOT NULL")
        w = Window.partitionBy("qid").orderBy("d2", "pid")
        most = max([r[3] for r in rows], default=0)
        return met.select("qid", "k", "pid", "d2").withColumn("rk", F.row_number().over(w)).where(F.col("rk") <= most).where("rk <= k").select("qid", "rk", "pid", "d2")

    # --- adapting -------------------------------------------------------------------------

    def _log(self, rect: Rect) -> None:
        """Count the query; splits come when the caller runs ``adapt``, so that the answer's plan stays valid."""
        self.model.log(rect)
        self.since_flush += 1
        if self.model.config.unit == "queries":
            self.model.advance()

    def adapt(self) -> int:
        """Apply the splits that the log justifies; their number. With coalescing, a leaf split again is written once.

        Splits are planned and committed under the guard, but written outside it, so queries and
        appends go on meanwhile; the leaves being written are locked.
        """
        with self.guard:
            if self.since_flush >= self.model.config.flush_every:
                self.flush()
            planned = self.model.plan() if self.model.config.adapt else []
        if not planned:
            return 0
        begun = time.time()
        try:
            return sum(self._apply(step) for step in ([planned] if self.model.config.coalesce else [[p] for p in planned]))
        finally:
            self.split_seconds += time.time() - begun

    def follow(self, every: float = 1.0) -> threading.Event:
        """Adapt in the background, again and again, until the returned event is set."""
        stop = threading.Event()

        def run() -> None:
            while not stop.wait(every):
                self.adapt()

        threading.Thread(target=run, daemon=True).start()
        return stop

    def _apply(self, step: list[tuple[int, Split, int, int]]) -> int:
        """Rewrite the leaves of some splits: read each once, write its final pieces, commit. Cancelled if a leaf is taken or gone."""
        made = {h for _, _, a, b in step for h in (a, b)}
        sources = [leaf for leaf, *_ in step if leaf not in made]
        finals = sorted(made - {leaf for leaf, *_ in step})
        with self.guard:
            if not all(i in self.live.leaves for i in sources) or not self.locks.try_acquire(sources):
                return self._cancel(step)
            known = dict(self.live.leaves)
            read = self._paths(sources)
        try:
            for leaf, s, a, b in step:
                known[a], known[b] = known[leaf].cut(s.axis, s.line)
            pieces = Tiling({i: known[i] for i in finals})
            written = self._dealt(read, pieces)
            for _ in range(RETRIES):
                with self.guard:
                    if not all(i in self.live.leaves for i in sources) or made & {*self.live.leaves, *self.live.splits}:
                        return self._cancel(step)
                    late = [f for f in self._paths(sources) if f not in read]
                    if late:  # appended meanwhile
                        _join(written, self._dealt(late, pieces))
                        read += late
                    after = self.live.copy()
                    for leaf, s, a, b in step:
                        after.next_id = a
                        after.split(leaf, s)
                    after.next_id = max(after.next_id, self.live.next_id, *made)
                    files = {i: fs for i, fs in self.manifest["files"].items() if int(i) not in sources} | {str(i): fs for i, fs in written.items()}
                    try:
                        self._adopt(self.store.commit(self.manifest | {"files": files, "tiling": after.to_dict()}))
                    except Conflict:
                        self._refresh()
                        continue
                    if not all(i in self.model.tiling.splits for i, *_ in step):
                        self._plan_anew()
                    self.rows_rewritten += sum(self.model.prefix.count(known[i]) for i in finals)
                    return len(step)
            with self.guard:
                return self._cancel(step)
        finally:
            self.locks.release(sources)

    def _dealt(self, paths: list[str], tiling: Tiling) -> dict[int, list[tuple[str, int]]]:
        """Files of leaves, from points that lie in them."""
        if not paths:
            return {}
        points = self.store.read_leaves(self.manifest["schema"], paths)
        return self.store.write_leaves(route(points, self.space, tiling, self.model.prefix), min(len(tiling.leaves), 64))

    def _cancel(self, step: list[tuple[int, Split, int, int]]) -> int:
        """Give planned splits up: the model goes back to their leaves, or, if more was planned on them, to what is committed."""
        self.cancelled += 1
        self.model.cancelled += 1
        t = self.model.tiling
        for leaf, _, a, b in reversed(step):
            if leaf not in t.splits or not {a, b} <= set(t.leaves):
                self._plan_anew()
                return 0
            self.model.queue.remove(a)
            self.model.queue.remove(b)
            t.merge(leaf)
        self.model.rescore([leaf for leaf, *_ in step if leaf in t.leaves])
        return 0

    def _commit(self, change: dict) -> None:
        """Commit what was derived from the current manifest; after another writer's commit, take that over and raise."""
        try:
            self._adopt(self.store.commit(self.manifest | change))
        except Conflict:
            self._refresh()
            raise

    def merge_coldest(self) -> int | None:
        """The optional counterpart: undo the split whose two leaves the log touches least; the parent's id."""
        with self.guard:
            t = self.live
            pairs = [(self.model.overlap.count(t.leaves[a]) + self.model.overlap.count(t.leaves[b]), p, a, b) for p, (_, _, a, b) in t.splits.items() if a in t.leaves and b in t.leaves]
            if not pairs:
                return None
            _, parent, a, b = min(pairs)
            if not self.locks.try_acquire([a, b]):
                return None
            try:
                merged = t.copy()
                merged.merge(parent)
                files = self.manifest["files"]
                both = [f for i in (a, b) for f in files.get(str(i), [])]
                self._commit({"tiling": merged.to_dict(), "files": {i: fs for i, fs in files.items() if int(i) not in (a, b)} | ({str(parent): both} if both else {})})
            finally:
                self.locks.release([a, b])
            self._plan_anew()
            return parent

    def tick(self, ticks: int = 1) -> None:
        """Let logical time pass (with the clock's unit set to seconds)."""
        self.model.advance(ticks)

    # --- data -----------------------------------------------------------------------------

    def append(self, batch: DataFrame, batch_id: str | None = None, repeatable: bool = True) -> int:
        """Add a batch to the leaves of the current tiling; old files stay as they are. A batch id that was committed before is ignored. Returns the number of new points.

        The batch is read twice, to count and to write; one whose source doesn't give the same rows
        again (repeatable=False) is written to the shared folder first. Its files are written
        outside the guard; those of leaves that were split meanwhile are dealt anew.
        """
        if batch_id is not None and batch_id in self.manifest["batches"]:
            return 0
        batch = batch.select([f.split(" ")[0].strip("`") for f in _fields(self.manifest["schema"])])
        batch = batch if repeatable else materialize(batch)
        counted = self.store.write_counts("batch", cell_counts(batch, self.space))
        added = PrefixGrid.from_counts(self.spark.read.parquet(f"{self.store.root}/{counted}"), self.space)
        total, tiling = added.total + added.overflow, self.live
        written = self.store.write_leaves(route(batch, self.space, tiling, added), min(len(tiling.leaves) + 1, max(8, -(-total // TASK_POINTS)))) if total else {}
        for _ in range(RETRIES):
            with self.guard:
                if batch_id is not None and batch_id in self.manifest["batches"]:
                    return 0
                stale = [i for i in written if i != OVERFLOW and self.live.leaves.get(i) != tiling.leaves.get(i)]
                if stale:
                    paths = [f for i in stale for f, _ in written.pop(i)]
                    tiling = self.live
                    _join(written, self._dealt(paths, tiling))
                files = dict(self.manifest["files"])
                for i, fs in written.items():
                    files[str(i)] = [*files.get(str(i), []), *fs]
                try:
                    self._adopt(self.store.commit(self.manifest | {"files": files, "counts": [*self.manifest["counts"], counted], "batches": [*self.manifest["batches"], *([batch_id] if batch_id is not None else [])]}))
                except Conflict:  # another writer came first
                    self._refresh()
                    continue
                self.model.append(added)
                return total
        raise Conflict(f"{RETRIES} commits of others came first")

    def compact(self) -> int:
        """Rewrite leaves of more files than the limit to one set of files each; their number. Leaves being split are left."""
        with self.guard:
            many = [i for i in self.live.leaves if len(self.manifest["files"].get(str(i), [])) > self.model.config.leaf_files]
            many = [i for i in many if self.locks.try_acquire([i])]
            try:
                if many:
                    points = self.store.read_leaves(self.manifest["schema"], self._paths(many))
                    written = self.store.write_leaves(route(points, self.space, self.live, self.model.prefix, many), min(len(many), 64))
                    self._commit({"files": self.manifest["files"] | {str(i): fs for i, fs in written.items()}})
            finally:
                self.locks.release(many)
            return len(many)

    def rebuild(self) -> None:
        """The baseline that splitting avoids: derive the tiling anew and rewrite everything."""
        with self.guard:
            all_ = list(self.live.leaves)
            if not self.locks.try_acquire(all_):
                raise Conflict("a leaf is being split")
            try:
                tiling = build_kd(self.model.prefix, self.space, self.model.config.min_count, self.model.config.inclusive)
                total = self.model.prefix.total
                written = self.store.write_leaves(route(self.points(), self.space, tiling, self.model.prefix), min(len(tiling.leaves) + 1, max(8, -(-total // TASK_POINTS))))
                self._commit({"tiling": tiling.to_dict(), "files": {str(i): fs for i, fs in written.items()}})
            finally:
                self.locks.release(all_)
            self.rows_rewritten += total
            self._plan_anew()

    def flush(self) -> None:
        """Write the query counters, as weighted differences turned back to rectangles of one cell's counters."""
        with self.guard:
            rows = []
            for new, grid in ((True, self.model.overlap.new), (False, self.model.overlap.old)):
                grid.settle()
                rows += [(new, r.r0, r.r1, r.c0, r.c1, w) for r, w in _rectangles(grid)]
            path = f"log/{self.manifest['version']}-{time.time_ns()}"
            self.spark.createDataFrame(rows, "new boolean, r0 int, r1 int, c0 int, c1 int, w double").coalesce(1).write.parquet(f"{self.store.root}/{path}")
            for _ in range(RETRIES):
                try:
                    self._adopt(self.store.commit(self.manifest | {"log": path}))
                    break
                except Conflict:
                    self._refresh()
            self.since_flush = 0


def _small(df: DataFrame, rows: int) -> DataFrame:
    """df of so many rows, to be broadcast if these are within the bound, else left to a shuffled join."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def _counted(spark: SparkSession, store: Store, counts: list[str], space: Space) -> PrefixGrid:
    """The sums of all batches' counts."""
    found = spark.read.schema("row int, col int, n long").parquet(*(f"{store.root}/{c}" for c in counts))
    return PrefixGrid.from_counts(found.groupBy("row", "col").agg(F.sum("n").alias("n")), space)


def _join(files: dict[int, list], more: dict[int, list]) -> None:
    for i, fs in more.items():
        files[i] = [*files.get(i, []), *fs]


def _fields(schema: str) -> list[str]:
    """Top-level fields of a DDL text."""
    out, depth, begin = [], 0, 0
    for i, ch in enumerate(schema):
        depth += (ch in "<(") - (ch in ">)")
        if ch == "," and not depth:
            out.append(schema[begin:i].strip())
            begin = i + 1
    return [*out, schema[begin:].strip()]


def _rectangles(grid) -> list[tuple[Rect, float]]:
    """Weighted rectangles with the same four counters: the recorded ones, equal ones joined."""
    return [(Rect(*k), w) for k, w in grid.weights().items() if w]
