"""The stored layout: answers don't depend on its life, commits are atomic, streams are applied once."""

from __future__ import annotations

import threading

import numpy as np
import pytest
from pyspark.sql import functions as F

from quillgrid.functions.space import Rect, Space, in_rect
from quillgrid.operators import joins
from quillgrid.operators.adapt import Config
from quillgrid.operators.baselines import full_scan_knn, iterative_knn
from quillgrid.plans.engine import AdaptiveLayout, LeafLocks
from quillgrid.plans.store import Conflict
from quillgrid.streaming import ingest

SPACE = Space(0.0, 1000.0, 0.0, 1000.0, 200, 200)
BOX = (100.0, 260.0, 180.0, 420.0)


@pytest.fixture(scope="module")
def points(spark):
    """A dense corner, a spread, ties, points on borders, outside and null."""
    base = spark.range(4000).select(F.col("id").alias("pid"), (F.pmod(F.col("id") * 7919, F.lit(1000))).cast("double").alias("x"), (F.pmod(F.col("id") * 104729, F.lit(997))).cast("double").alias("y"))
    dense = spark.range(2000).select((F.col("id") + 10_000).alias("pid"), (150 + F.col("id") % 40).cast("double").alias("x"), (200 + (F.col("id") / 40) % 40).cast("double").alias("y"))
    odd = spark.createDataFrame([(90_001, 1000.0, 1000.0), (90_002, -5.0, 10.0), (90_003, 2000.0, 2000.0), (90_004, None, 3.0)], "pid long, x double, y double")
    return base.union(dense).union(odd).withColumn("payload", F.struct(F.col("pid").cast("string").alias("a"), F.array("x").alias("b"))).cache()


@pytest.fixture()
def layout(points, tmp_path):
    return AdaptiveLayout.init(points, SPACE, str(tmp_path / "layout"), Config(min_count=60))


def copies(points, n, shift):
    """The dense corner again, n times."""
    return points.where("pid BETWEEN 10000 AND 11999").withColumn("pid", F.explode(F.sequence(F.col("pid") + shift, F.col("pid") + shift + (n - 1) * 2000, F.lit(2000))))


def ids(df):
    return sorted(r[0] for r in df.select("pid").collect())


def test_answers_survive_queries_splits_appends_and_recovery(spark, points, layout):
    expected = ids(points.where(in_rect(*BOX)))
    assert ids(layout.range(*BOX)) == expected
    extra = points.where("pid < 3000").withColumn("pid", F.col("pid") + 50_000).union(copies(points, 4, 60_000))
    assert layout.append(extra, "b") == 11_000
    assert layout.append(extra, "b") == 0
    for _ in range(15):
        layout.range(150.0, 165.0, 200.0, 215.0)
    assert layout.adapt() > 0
    both = points.union(extra)
    assert ids(layout.range(*BOX)) == ids(both.where(in_rect(*BOX)))
    assert layout.points().count() == both.count()
    assert sum(layout.model.prefix.count(r) for r in layout.model.tiling.leaves.values()) + layout.model.prefix.overflow == both.count()
    layout.flush()
    again = AdaptiveLayout.open(spark, layout.store.root, Config(min_count=60))
    assert again.model.tiling.leaves == layout.model.tiling.leaves
    assert again.model.overlap.count(SPACE.whole) == layout.model.overlap.count(SPACE.whole)
    assert ids(again.range(*BOX)) == ids(both.where(in_rect(*BOX)))
    again.compact()
    again.rebuild()
    again.merge_coldest()
    again.store.vacuum()
    assert ids(again.range(*BOX)) == ids(both.where(in_rect(*BOX)))


def test_lost_counters_only_delay_splits(spark, points, layout):
    for _ in range(9):
        layout.range(*BOX)
    again = AdaptiveLayout.open(spark, layout.store.root)
    assert again.model.overlap.count(SPACE.whole) == 0
    assert ids(again.range(*BOX)) == ids(points.where(in_rect(*BOX)))


@pytest.mark.parametrize("q", [(160.0, 210.0), (-100.0, 2000.0), (500.0, 500.0)])
@pytest.mark.parametrize("k", [0, 1, 17, 10_000])
def test_knn_equals_a_full_scan(points, layout, q, k):
    known = points.where("x IS NOT NULL")
    expected = [tuple(r) for r in full_scan_knn(known, SPACE, *q, k).select("pid", "d2").collect()]
    assert [tuple(r) for r in layout.knn(*q, k).select("pid", "d2").collect()] == expected
    if 0 < k < 1000:
        answer, rounds = iterative_knn(layout, *q, k)
        assert rounds >= 1 and [tuple(r) for r in answer.select("pid", "d2").collect()] == expected


def test_batches_equal_single_queries(spark, points, layout):
    boxes = [(1, *BOX), (2, 0.0, 0.0, 0.0, 1000.0), (3, 5000.0, 6000.0, 0.0, 1.0), (4, -10.0, 30.0, 0.0, 50.0)]
    got = layout.range_batch(spark.createDataFrame(boxes, "qid long, xlo double, xhi double, ylo double, yhi double"))
    found = {}
    for r in got.select("qid", "pid").collect():
        found.setdefault(r[0], []).append(r[1])
    for i, *b in boxes:
        assert sorted(found.get(i, [])) == ids(points.where(in_rect(*b)))
    asked = [(1, 160.0, 210.0, 5), (2, 900.0, 900.0, 3)]
    near = layout.knn_batch(spark.createDataFrame(asked, "qid long, qx double, qy double, k long"))
    for i, x, y, k in asked:
        assert [r["pid"] for r in near.where(F.col("qid") == i).orderBy("rk").collect()] == [r["pid"] for r in full_scan_knn(points.where("x IS NOT NULL"), SPACE, x, y, k).collect()]


def test_only_leaves_hit_are_read(layout):
    files = layout.range(*BOX).inputFiles()
    everything = layout.points().inputFiles()
    assert 0 < len(files) < len(everything)
    plan = layout.range(*BOX)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(x" in plan and "CartesianProduct" not in plan


def test_locks_are_all_or_nothing():
    locks = LeafLocks()
    assert locks.try_acquire([1, 2]) and not locks.try_acquire([2, 3]) and locks.try_acquire([3])
    locks.release([1, 2])
    assert locks.try_acquire([1])


def test_a_split_of_a_taken_leaf_is_cancelled(points, layout):
    layout.append(copies(points, 4, 70_000))
    model = layout.model
    for leaf in sorted((r for r in model.tiling.leaves.values() if r.cells > 1), key=model.prefix.count)[-20:]:
        for _ in range(40):
            model.log(Rect(leaf.r0, leaf.r0, leaf.c0, leaf.c0))
    before = dict(layout.model.tiling.leaves)
    assert layout.locks.try_acquire(list(before))
    assert layout.adapt() == 0 and layout.cancelled and layout.model.tiling.leaves == before
    layout.locks.release(list(before))


def test_of_two_commits_one_fails_and_an_append_is_dealt_anew(spark, points, layout):
    other = AdaptiveLayout.open(spark, layout.store.root, Config(min_count=60))
    stale = dict(layout.manifest)
    other.append(points.where("pid < 10").withColumn("pid", F.col("pid") + 300_000))
    with pytest.raises(Conflict):
        layout.store.commit(stale)
    assert layout.append(points.where("pid < 5").withColumn("pid", F.col("pid") + 400_000)) == 5
    assert layout.points().count() == points.count() + 15


def busy(layout):
    """Log queries that make splits worth while."""
    model = layout.model
    for leaf in sorted((r for r in model.tiling.leaves.values() if r.cells > 1), key=model.prefix.count)[-20:]:
        for _ in range(40):
            model.log(Rect(leaf.r0, leaf.r0, leaf.c0, leaf.c0))


def test_a_writer_that_dies_before_its_commit_hinders_nobody(points, layout, monkeypatch):
    n = points.count()

    def dies(self, manifest):
        part = self.files.path(f"{self.root}/manifests/manifest-{manifest['version'] + 1}.json.dead.part")
        self.files.fs.create(part, True).close()
        raise RuntimeError("killed between its files and the commit")

    with monkeypatch.context() as m:
        m.setattr(type(layout.store), "commit", dies)
        with pytest.raises(RuntimeError):
            layout.append(points.where("pid < 5").withColumn("pid", F.col("pid") + 800_000), "dead")
    assert layout.points().count() == n
    again = AdaptiveLayout.open(layout.spark, layout.store.root, Config(min_count=60))
    assert again.append(points.where("pid < 5").withColumn("pid", F.col("pid") + 800_000), "dead") == 5
    assert again.append(points.where("pid < 5").withColumn("pid", F.col("pid") + 810_000), "more") == 5
    assert again.points().count() == n + 10


def test_appends_and_queries_go_on_while_a_leaf_is_split(points, layout, monkeypatch):
    layout.append(copies(points, 4, 70_000))
    busy(layout)
    n, dealt, seen = layout.points().count(), AdaptiveLayout._dealt, []

    def slow(self, paths, tiling):
        if not seen:
            seen.append(True)
            assert ids(self.range(*BOX)) == expected
            t = threading.Thread(target=self.append, args=(points.withColumn("pid", F.col("pid") + 900_000), "meanwhile"))
            t.start()
            t.join(120)
            assert not t.is_alive()
        return dealt(self, paths, tiling)

    expected = ids(layout.range(*BOX))
    monkeypatch.setattr(AdaptiveLayout, "_dealt", slow)
    assert layout.adapt() > 0 and seen
    assert layout.points().count() == n + points.count()
    assert ids(layout.range(*BOX)) == sorted([*expected, *ids(points.where(in_rect(*BOX)).withColumn("pid", F.col("pid") + 900_000))])


def test_of_two_writers_that_split_one_leaf_one_is_cancelled(spark, points, layout):
    layout.append(copies(points, 4, 70_000))
    other = AdaptiveLayout.open(spark, layout.store.root, Config(min_count=60))
    n = layout.points().count()
    for x in (layout, other):
        busy(x)
    threads = [threading.Thread(target=x.adapt) for x in (layout, other)]
    for t in threads:
        t.start()
    for t in threads:
        t.join(300)
    last = AdaptiveLayout.open(spark, layout.store.root, Config(min_count=60))
    assert layout.cancelled + other.cancelled >= 1 and len(last.live.leaves) > 1
    assert last.points().count() == n == layout.points().count() == other.points().count()
    assert last.range(*BOX).count() == layout.range(*BOX).count() == points.where(in_rect(*BOX)).count() + copies(points, 4, 70_000).where(in_rect(*BOX)).count()


def test_a_far_cluster_is_found_at_once():
    import time

    from quillgrid.operators.grid import PrefixGrid
    from quillgrid.operators.knn import region

    counts = np.zeros((1000, 1000), np.int64)
    counts[990:, 990:] = 3
    space, prefix = Space(0.0, 1000.0, 0.0, 1000.0, 1000, 1000), PrefixGrid(counts)
    begun = time.time()
    rect, visited = region(prefix, space, 0.5, 0.5, 10)
    assert time.time() - begun < 0.5 and prefix.count(rect) >= 10 and visited < 10


def test_concurrent_appends_lose_nothing(points, layout):
    parts = [points.where(F.col("pid") < 50).withColumn("pid", F.col("pid") + 500_000 + 1000 * i) for i in range(3)]
    threads = [threading.Thread(target=layout.append, args=(p, f"t{i}")) for i, p in enumerate(parts)]
    for t in threads:
        t.start()
    for t in threads:
        t.join()
    assert layout.points().count() == points.count() + 150


def test_a_stream_is_appended_once(spark, points, layout, tmp_path):
    later = points.where("pid < 100").withColumn("pid", F.col("pid") + 600_000)
    later.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(later.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    for check in ("c1", "c2"):  # the second replays all batch ids
        ingest.stream(stream, layout, str(tmp_path / check), "later").awaitTermination()
    assert layout.points().count() == points.count() + 100


def test_late_points_are_routed_or_dropped(spark, points, layout, tmp_path):
    for i, (pid, ts) in enumerate(((700_001, "2024-01-02 00:00:00"), (700_002, "2024-01-02 01:00:00"), (700_003, "2024-01-01 00:00:00"), (700_004, "2024-01-02 00:50:00"))):
        row = points.orderBy("pid").limit(1).withColumn("pid", F.lit(pid).cast(points.schema["pid"].dataType)).withColumn("at", F.lit(ts).cast("timestamp"))
        row.coalesce(1).write.mode("append").parquet(str(tmp_path / "in" / f"part={i}"))
        stream = spark.readStream.schema(row.schema).parquet(str(tmp_path / "in" / "part=*"))
        ingest.stream(stream, layout, str(tmp_path / "drop"), "drop", "drop", "at", "30 minutes").awaitTermination()
        if i == 2:
            assert layout.points().where("pid > 700000").count() == 2
    assert sorted(r["pid"] for r in layout.points().where("pid > 700000").select("pid").collect()) == [700_001, 700_002, 700_004]
    with pytest.raises(ValueError, match="late_policy"):
        ingest.stream(stream, layout, str(tmp_path / "x"), "x", "keep")


def faded(spark, tmp_path, name, **options):
    stream = spark.readStream.schema("block long, cycle long").parquet(str(tmp_path / "log"))
    q = ingest.faded_cells(stream, **options).writeStream.format("memory").queryName(name).outputMode("update").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination()
    return sorted(tuple(r) for r in spark.table(name).collect())


def test_faded_cells_as_a_stream(spark, tmp_path):
    spark.createDataFrame([(1, 0), (1, 0), (1, 2), (2, 1)], "block long, cycle long").coalesce(1).write.parquet(str(tmp_path / "log"))
    assert faded(spark, tmp_path, "faded", order="add_then_decay") == [(1, 2, 1.5), (2, 1, 1.0)]
    assert faded(spark, tmp_path, "faded_later") == [(1, 2, 2.0), (2, 1, 1.0)]


def test_heat_windows_as_a_stream(spark, tmp_path):
    rows = [(1, "2024-01-01 00:10:00"), (1, "2024-01-01 00:20:00"), (2, "2024-01-01 01:10:00"), (2, "2024-01-01 05:00:00")]
    log = spark.createDataFrame(rows, "user_id long, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    log.coalesce(1).write.parquet(str(tmp_path / "log"))
    stream = spark.readStream.schema(log.schema).parquet(str(tmp_path / "log"))
    ingest.heat(stream, watermark="30 minutes").writeStream.format("memory").queryName("heat").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start().awaitTermination()
    assert sorted((str(r["begin"]), r["n"]) for r in spark.table("heat").collect()) == [("2024-01-01 00:00:00", 2), ("2024-01-01 01:00:00", 1)]


def test_layout_as_a_data_source(spark, points, layout):
    from quillgrid.sources.layout_source import LayoutSource

    spark.dataSource.register(LayoutSource)
    df = spark.read.format("quillgrid").load(layout.store.root)
    pruned = spark.read.format("quillgrid").options(xlo=BOX[0], xhi=BOX[1], ylo=BOX[2], yhi=BOX[3]).load(layout.store.root)
    assert ids(pruned.where(in_rect(*BOX))) == ids(points.where(in_rect(*BOX))) and pruned.count() < points.count()
    assert df.count() == points.count()


def test_within_join_equals_brute_force(points):
    a, b = points.where("pid < 300"), points.where("pid BETWEEN 300 AND 900")
    got = {tuple(r) for r in joins.within(a, b, 0.03, SPACE, salts=3).select("aid", "bid").collect()}
    pa, pb = a.collect(), b.collect()
    assert got == {(p.pid, q.pid) for p in pa for q in pb if ((q.x - p.x) / 1000) ** 2 + ((q.y - p.y) / 1000) ** 2 <= 0.03 * 0.03}


def test_an_empty_table(spark, points, tmp_path):
    empty = AdaptiveLayout.init(points.limit(0), SPACE, str(tmp_path / "e"), Config(min_count=5))
    assert empty.range(*BOX).count() == 0 and empty.knn(1.0, 1.0, 3).count() == 0
    assert empty.append(points.limit(0)) == 0


def test_scan_metrics_show_pruning(layout):
    from quillgrid.plans.measure import balance, scan_metrics

    some, every = scan_metrics(layout.range(*BOX)), scan_metrics(layout.points())
    assert 0 < some["numFiles"] < every["numFiles"] and some["numOutputRows"] < every["numOutputRows"]
    stats = balance(layout.model.tiling.to_df(layout.spark, layout.model.prefix)).first()
    assert stats["smallest"] > 60 and stats["largest"] >= stats["mean"]


def test_knn_cells_as_a_table_function(spark, layout):
    from quillgrid.functions.udtf import register_knn_cells

    register_knn_cells(spark, layout.model.prefix, layout.space)
    got = spark.sql("SELECT sum(n) AS n FROM knn_cells(160.0D, 210.0D, 10)").first()
    assert got["n"] >= 10
