"""What the driver and single tasks hold must not grow with the points, beyond grids."""

from __future__ import annotations

import duckdb
import numpy as np
import pytest
from pyspark.sql.classic.dataframe import DataFrame

from quillgrid.plans import experiments, registry

SF = "/root/testdata/sf0.001"


@pytest.fixture
def taken(monkeypatch):
    """Rows that the driver takes at once."""
    out = []
    for name in ("toPandas", "toArrow", "collect"):

        def take(self, *a, f=getattr(DataFrame, name), **b):
            found = f(self, *a, **b)
            out.append(len(found))
            return found

        monkeypatch.setattr(DataFrame, name, take)
    return out


@pytest.mark.parametrize(("view", "slices"), [("hot", 5), ("events", 3)])
def test_a_slice_at_a_time_goes_to_the_driver(spark, taken, view, slices):
    """cells of all slices went there at once."""
    space, grids = experiments.slice_grids(spark, SF, view, slices, 20)
    assert max(taken) <= 20 * 20
    sql = registry.celled(view, 20)
    part = "pid % 5" if view == "hot" else f"least(2, floor((x - {space.x0!r}) * 3 / ({space.x1!r} - {space.x0!r})))"
    con = duckdb.connect()
    con.execute(f"CREATE VIEW {'lineitem' if view == 'hot' else view} AS SELECT * FROM '{SF}/{'lineitem' if view == 'hot' else view}.parquet'")
    found = con.execute(f'SELECT {part}::INTEGER, "row", col, count(*) FROM {sql} WHERE "row" >= 0 GROUP BY ALL').fetchall()
    dense = np.zeros((slices, 20, 20), np.int64)
    for i, r, c, n in found:
        dense[i, r, c] = n
    assert len(grids) == slices and all((g.counts == d).all() for g, d in zip(grids, dense, strict=True))


def test_a_fading_tick_sums_once_and_grids_keep_no_spare_arrays(monkeypatch):
    """each tick summed four times, and each grid kept three arrays besides."""
    from quillgrid.functions.space import Rect
    from quillgrid.operators.overlap import FadingOverlap, OverlapGrid

    faded = FadingOverlap(30, 30)
    sums, own = [], OverlapGrid._sum
    monkeypatch.setattr(OverlapGrid, "_sum", lambda self: (sums.append(1), own(self))[1])
    for i in range(4):
        faded.add(Rect(i, i + 5, 2 * i, 2 * i + 3))
        faded.tick()
    assert len(sums) == 4
    assert faded.count(Rect(0, 29, 0, 29)) == 1 + 1 / 2 + 1 / 4 + 1 / 8
    assert faded.new.count(Rect(0, 29, 0, 29)) == 0 and not faded.new.weights()
    held = [a for v in vars(faded.old).values() for a in (v if isinstance(v, list) else [v]) if isinstance(a, np.ndarray)]
    assert len(held) == 8


@pytest.mark.parametrize(("run", "n"), [(experiments.w7_gradual, 5), (experiments.w3_region_size, 4), (experiments.w8_interleaved, 4), (experiments.w5_serial, 6), (experiments.w2_appends, 3)])
def test_experiments_take_less_than_all_slices_at_once(spark, taken, run, n):
    """F2, F7, F10, F11, F5: sf0.001 has about 6,000 points, a slice of five about 1,200."""
    assert run(spark, SF, n).count() and max(taken) < 2500


@pytest.mark.parametrize("name", ["knn_customer_batch", "knn_supplier_batch"])
def test_batches_of_neighbours_compare_few_points(spark, monkeypatch, name):
    """F4, F8: a region of a hotspot's coarse cells held thousands of points for each neighbour, and counters were summed every 256 queries that nobody counted."""
    from quillgrid.operators import knn as near
    from quillgrid.operators.overlap import OverlapGrid

    sf, pairs, sums, region, own = "/root/testdata/sf0.01", [], [], near.region, OverlapGrid._sum

    def seen(prefix, *a, **b):
        rect, n = region(prefix, *a, **b)
        pairs.append(prefix.count(rect))
        return rect, n

    monkeypatch.setattr(registry, "_LAYOUTS", {})
    monkeypatch.setattr(near, "region", seen)
    registry.QUERIES[name](spark, sf)  # makes the layout
    monkeypatch.setattr(OverlapGrid, "_sum", lambda self: (sums.append(1), own(self))[1])
    made = registry.QUERIES[name](spark, sf)
    answers = sorted(tuple(r) for r in made.collect())
    con = duckdb.connect()
    for t in ("customer", "supplier", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    assert answers == sorted(con.execute(registry.SQL[name]).fetchall())
    assert max(pairs) < 100 and not sums


def test_the_overlap_join_sends_leaves_around_not_queries(spark):
    """the log of queries, which grows with orders, was broadcast."""
    made = registry.overlap_join(spark, SF)
    plan = made._jdf.queryExecution().executedPlan().toString()
    assert plan.count("BroadcastExchange") == 1 and "BuildLeft" in plan
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM '{SF}/orders.parquet'")
    assert sorted(tuple(r) for r in made.collect()) == sorted(con.execute(registry.SQL["overlap_join"]).fetchall())


def test_measured_layouts_and_their_shuffles_leave_the_disk(spark, monkeypatch, tmp_path):
    """each measured layout and its shuffle files stayed until the end."""
    import glob

    folders, made = [], experiments.shared_folder
    monkeypatch.setattr(experiments, "shared_folder", lambda s: (folders.append(made(s)), folders[-1])[1])
    shuffled = lambda: {f for d in (spark.conf.get("spark.local.dir", None), "/tmp", tmp_path.parent) if d for f in glob.glob(f"{d}/blockmgr-*/*/shuffle_*")}
    before = shuffled()
    rows = {(r["layout"], r["measure"]): r["value"] for r in experiments.w1_init(spark, SF, (("hot", 4, False),)).collect()}
    assert rows["kd", "points"] == rows["grid", "points"] == 4 * spark.read.parquet(f"{SF}/lineitem.parquet").count()
    left = [f for d in folders for f in glob.glob(f"{d.removeprefix('file:')}/**/*.parquet", recursive=True)]
    assert len(folders) == 2 and not left and len(shuffled() - before) <= 4  # of the count


def test_batches_of_neighbours_store_what_they_answer_with(spark, monkeypatch):
    """F8: the layout also held order lines' columns that no answer has, and its shuffle files stayed: with both the disk was over four times the input."""
    import glob

    monkeypatch.setattr(registry, "_LAYOUTS", {})
    shuffled = lambda: {f for d in (spark.conf.get("spark.local.dir", None), "/tmp") if d for f in glob.glob(f"{d}/blockmgr-*/*/shuffle_*")}
    before = shuffled()
    registry.QUERIES["knn_supplier_batch"](spark, SF)
    assert len(shuffled() - before) <= 4  # of the count
    (layout,) = registry._LAYOUTS.values()
    assert layout.points().columns == ["pid", "x", "y"] and layout.points().count() == spark.read.parquet(f"{SF}/lineitem.parquet").count()


def test_grids_of_one_view_go_before_those_of_the_next(spark, monkeypatch):
    """the grids of a view's slices stayed while those of the next view were made."""
    import gc
    import weakref

    made, alive, own = [], [], experiments.slice_grids

    def seen(*a):
        gc.collect()
        alive.append(sum(r() is not None for r in made))
        space, grids = own(*a)
        made.extend(map(weakref.ref, grids))
        return space, grids

    monkeypatch.setattr(experiments, "slice_grids", seen)
    assert experiments.w2_appends(spark, SF, 3).count() and alive == [0, 0, 0]


def test_overlap_grids_without_queries_are_not_summed(monkeypatch):
    """sums of no queries were written, four arrays a grid; most grids of old queries never get one."""
    from quillgrid.functions.space import Rect
    from quillgrid.operators.overlap import FadingOverlap, OverlapGrid

    sums, own = [], OverlapGrid._sum
    monkeypatch.setattr(OverlapGrid, "_sum", lambda self: (sums.append(1), own(self))[1])
    grids = FadingOverlap(30, 40)
    assert grids.count(Rect(0, 29, 0, 39)) == 0 and [c.sum() for c in grids.new.counters()] == [0] * 4 and not sums
    grids.add(Rect(3, 5, 7, 9))
    assert grids.count(Rect(0, 3, 0, 7)) == 1 and grids.count(Rect(0, 2, 0, 7)) == 0 and [c.shape for c in grids.new.counters()] == [(30, 40)] * 4
    assert grids.count(Rect(0, 3, 0, 7)) == 1 and len(sums) == 1


def test_rounds_are_counted_on_points_alone(spark, monkeypatch):
    """the layout on which rounds are counted also held order lines' columns, which no round reads."""
    columns, own = [], experiments.AdaptiveLayout.init.__func__
    monkeypatch.setattr(experiments.AdaptiveLayout, "init", classmethod(lambda cls, data, *a: (columns.append(data.columns), own(cls, data, *a))[1]))
    rows = [r for r in experiments.w4_knn(spark, SF, 2).collect() if r["layout"] == "iterative"]
    assert columns == [["pid", "x", "y"]] and len(rows) == 4 and all(r["value"] >= 1 for r in rows)
