"""Delta pages and imported index tables against objects kept as a list."""

from pyspark.sql import functions as F

from hybridscan import collide
from hybridscan.boxindex import BoxIndex, build_ranked, from_entries, imported
from hybridscan.geometry import Box
from hybridscan.packing import pack_tiles

DIMS = ("x", "y")


def objects(spark, first, n):
    """Boxes scattered by a fixed rule."""
    k = F.col("id")
    x, y = (k * 37 % 101).cast("double"), (k * 53 % 97).cast("double")
    box = F.struct(x.alias("x_lo"), (x + k % 5).alias("x_hi"), y.alias("y_lo"), (y + k % 3).alias("y_hi"))
    return spark.range(first, first + n).select(k.alias("obj_id"), box.alias("box"))


def built(spark, n, fan):
    return build_ranked(pack_tiles(objects(spark, 0, n), DIMS, fan, n), DIMS, fan)


def found(index, q):
    return sorted(r.obj_id for r in collide.hybrid(index, q).select("obj_id").collect())


def wanted(spark, n, q):
    (a, b), (c, d) = q.sides
    return sorted(r.obj_id for r in objects(spark, 0, n).filter(f"box.x_lo <= {b} AND box.x_hi >= {a} AND box.y_lo <= {d} AND box.y_hi >= {c}").collect())


def test_appended_pages_are_a_sound_tree(spark):
    q = Box(((10.0, 60.0), (20.0, 50.0)))
    # A full tree that gains two levels, and a partly filled last page before a delta that adds none.
    for fan, steps in ((4, (16, 3, 60)), (4, (30, 2))):
        index, n = built(spark, steps[0], fan), steps[0]
        for more in steps[1:]:
            before = index
            index = index.append(objects(spark, n, more), rebuild=100.0)
            n += more
            if before.levels == index.levels:  # old files are part of the new index, not written again
                assert set(before.leaves.inputFiles()) < set(index.leaves.inputFiles())
            assert index.n == n and found(index, q) == wanted(spark, n, q)
        assert index.validate().isEmpty()
        counted = index.nodes.filter(F.col("page_lev") == index.levels - 1).first()
        assert (counted.n_obj, counted.n_leaf) == (n, index.pages[0])
        assert sorted(tuple(r) for r in index.nodes.groupBy("page_lev").count().collect()) == list(enumerate(index.pages))


def test_append_packs_anew_beyond_the_ratio(spark):
    index = built(spark, 40, 4)
    small, large = index.append(objects(spark, 40, 8)), index.append(objects(spark, 40, 80))
    assert small.packed == index.pages[0] < small.pages[0]
    assert large.packed == large.pages[0] == 30
    assert index.append(objects(spark, 0, 0)) is index
    none = built(spark, 0, 4).append(objects(spark, 0, 9))
    assert none.n == 9 and none.pages == [3, 1]


def test_saved_deltas_are_read_back(spark, tmp_path):
    index = built(spark, 40, 4).append(objects(spark, 40, 8))
    index.save(str(tmp_path / "saved"))
    again = BoxIndex.load(spark, str(tmp_path / "saved"))
    q = Box(((0.0, 50.0), (0.0, 90.0)))
    assert again.packed == 10 and found(again, q) == found(index, q)


def test_an_exported_index_comes_back(spark):
    index = built(spark, 75, 4)
    again = imported(index.entries(), DIMS)
    told = lambda i: sorted(str(r) for r in i.nodes.drop("extent").collect())
    assert (again.n, again.fan, again.pages) == (index.n, index.fan, index.pages) and told(again) == told(index)
    q = Box(((10.0, 60.0), (20.0, 50.0)))
    assert found(again, q) == found(index, q)


def test_an_irregular_table_can_be_queried(spark):
    """Leaf pages of one to three objects under uneven parents."""
    page = F.when(F.col("obj_id") < 1, 2).when(F.col("obj_id") < 4, 3).when(F.col("obj_id") < 6, 5).otherwise(6)
    low = objects(spark, 0, 8).select(F.lit(0).alias("page_lev"), page.cast("long").alias("page_id"), F.col("obj_id").alias("son_id"), "box")
    of = from_entries(low, DIMS).select("page_id", "box")
    parent = F.when(F.col("page_id") < 4, 1).otherwise(4).cast("long")
    middle = of.select(F.lit(1).alias("page_lev"), parent.alias("page_id"), F.col("page_id").alias("son_id"), "box")
    index = imported(low.unionByName(middle), DIMS)
    assert index.pages[0] == 4 and index.validate().isEmpty()
    assert [r.n for r in index.leaves.groupBy("page_id").agg(F.count("*").alias("n")).orderBy("page_id").collect()] == [1, 3, 2, 2]
    q = Box(((0.0, 60.0), (0.0, 60.0)))
    assert found(index, q) == wanted(spark, 8, q)
