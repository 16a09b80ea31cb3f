"""Batches and streams of boxes: planned down to cells, read by one join, and right for trees of any height."""

import pytest
from conftest import SF
from pyspark.sql import functions as F

from hybridscan import boxindex, collide, frontiers, geometry, packing, surface
from hybridscan.boxindex import index_for
from hybridscan.catalogue import QUERIES
from hybridscan.layouts import LAYOUTS


def pairs(frame):
    return sorted(map(tuple, frame.collect()))


def brute(boxes, index):
    leaf = index.leaves.select("obj_id", F.col("box").alias("b"))
    return pairs(boxes.join(leaf, geometry.intersects(F.col("box"), F.col("b"), index.dims)).select("query_id", "obj_id"))


def test_batch_is_planned_down_to_cells_only(spark, monkeypatch):
    """batch_hits: no row for each page that a query walks, and no join on a span, which would be one task's whole table."""
    kept, write = [], frontiers.written
    monkeypatch.setattr(frontiers, "written", lambda *a: kept.append(write(*a)) or kept[-1])
    found = QUERIES["batch_hits"](spark, SF)
    assert min(f.agg(F.min("page_lev")).first()[0] for f in kept if not f.isEmpty()) == frontiers.cell_level(index_for(spark, SF, "line3d")) == 2
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert plan.count("ShuffledHashJoin") == 1 and "SortMergeJoin" not in plan


@pytest.mark.parametrize("fan, n, cell", [(4, 3, 4096), (4, 200, 16), (2, 40, 2), (900, 700, 64)])
def test_trees_of_any_height(spark, monkeypatch, fan, n, cell):
    monkeypatch.setattr(frontiers, "CELL", cell)
    objects = index_for(spark, SF, "line3d").leaves.filter(F.col("obj_id") < n).select("obj_id", "box")
    index = boxindex.build_ranked(packing.pack_tiles(objects, "xyz", fan, n), ("x", "y", "z"), fan)
    whole = spark.range(1).select(F.lit(-1).cast("long").alias("query_id"), geometry.make("xyz", [(F.lit(-1e9), F.lit(1e9))] * 3).alias("box"))
    none = whole.select(F.lit(-2).cast("long").alias("query_id"), geometry.make("xyz", [(F.lit(-9.0), F.lit(-8.0))] * 3).alias("box"))
    boxes = objects.select(F.col("obj_id").alias("query_id"), "box").filter("query_id % 7 = 0").unionAll(whole).unionAll(none)
    assert pairs(collide.hybrid_batch(index, boxes)) == brute(boxes, index)


def test_empty_index_and_empty_batch(spark):
    full = index_for(spark, SF, "line3d")
    boxes = full.leaves.limit(3).select(F.col("obj_id").alias("query_id"), "box")
    assert pairs(collide.hybrid_batch(full, boxes.filter(F.lit(False)))) == []
    index = boxindex.build_ranked(packing.pack_arrival(full.leaves.filter(F.lit(False)).select("obj_id", "box")), ("x", "y", "z"), 4)
    assert pairs(collide.hybrid_batch(index, boxes)) == []


def test_stream_keeps_cells_not_pairs(spark, monkeypatch):
    """stream_hits: what the micro-batches write is a small part of the pairs, and the pairs are all there."""
    paths, make = [], surface.new_path
    monkeypatch.setattr(surface, "new_path", lambda *a: paths.append(make(*a)) or paths[-1])
    got = pairs(QUERIES["stream_hits"](spark, SF))
    stored = [p for p in paths if "stream-hits" in p]
    boxes = LAYOUTS["ordervox3d"].objects(spark, SF).filter("obj_id % 50 = 0").select(F.col("obj_id").alias("query_id"), "box")
    assert got == brute(boxes, index_for(spark, SF, "line3d"))
    assert spark.read.parquet(*stored).count() * 20 < len(got)


def cells_in_turn(frame, index):
    """The cells of the pairs in the order in which each task gives them."""
    cell = {r.obj_id: r.at for r in index.leaves.select("obj_id", packing._div(F.col("pos"), index.fan ** frontiers.cell_level(index)).alias("at")).collect()}
    tasks = {}
    for r in frame.withColumn("task", F.spark_partition_id()).collect():
        tasks.setdefault(r.task, []).append(cell[r.obj_id])
    return list(tasks.values())


def test_batch_pairs_come_cell_by_cell(spark, monkeypatch):
    """batch_hits: neighbouring pairs repeat each other's rows, which keeps files of them small."""
    monkeypatch.setattr(frontiers, "CELL", 256)
    tasks = cells_in_turn(QUERIES["batch_hits"](spark, SF), index_for(spark, SF, "line3d"))
    assert max(len(set(t)) for t in tasks) > 1
    assert all(t == sorted(t) for t in tasks)


def test_stream_stores_its_cells_once(spark, monkeypatch):
    """stream_hits: a micro-batch writes its cells, and no lowest frontier beside them; its pairs come cell by cell too."""
    monkeypatch.setattr(frontiers, "CELL", 256)
    kept, write = [], frontiers.written
    monkeypatch.setattr(frontiers, "written", lambda *a: kept.append(write(*a)) or kept[-1])
    index = index_for(spark, SF, "line3d")
    found = QUERIES["stream_hits"](spark, SF)
    assert min(f.agg(F.min("page_lev")).first()[0] for f in kept if not f.isEmpty()) == frontiers.cell_level(index) + 1
    tasks = cells_in_turn(found, index)
    assert max(len(set(t)) for t in tasks) > 1 and all(t == sorted(t) for t in tasks)
    assert pairs(found) == pairs(QUERIES["batch_hits"](spark, SF))


def test_ranks_store_no_key_twice(spark, monkeypatch):
    """The tables that an index is made of: a key that is a column is there once, one that is made once beside them."""
    kept, write = [], packing.written
    monkeypatch.setattr(packing, "written", lambda *a: kept.append(write(*a)) or kept[-1])
    rows = spark.range(50).selectExpr("id % 7 as a", "id as b")
    got = packing.global_order(rows, ["a", -F.col("b"), "b"])
    assert kept[0].columns == ["a", "b", "__k1", "__pid"] and got.columns == ["a", "b", "rank"]
    assert [tuple(r)[:2] for r in got.orderBy("rank").collect()] == sorted(((k % 7, k) for k in range(50)), key=lambda x: (x[0], -x[1]))
