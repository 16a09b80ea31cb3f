"""The hand-made index table of the fixtures, cost identities, tree invariants and answer equality."""

import numpy as np
import pytest
from conftest import SF
from hypothesis import given, settings
from hypothesis import strategies as st

from hybridscan import collide, costs, oracles, packing
from hybridscan.boxindex import BoxIndex, build_ranked, from_entries, index_for
from hybridscan.costs import CostParams
from hybridscan.geometry import Box, concentric
from hybridscan.layouts import LAYOUTS

P3 = CostParams(3, 3, 2)
#: The worked example's query boxes: share of page 1 covered, whether the exact and the simplified rule scan it.
EXAMPLE = [((0, 0, 80, 60), 0.2, False, False), ((0, 0, 100, 120), 0.5, True, True), ((0, 0, 60, 100), 0.25, True, False), ((60, 20, 60, 20), 0, False, False), ((100, 0, 140, 20), 800 / 24000, False, False), ((-10, -10, 210, 130), 1, True, True)]


@pytest.mark.parametrize("corners,sigma,exact,simple", EXAMPLE)
def test_worked_example(spark, corners, sigma, exact, simple):
    from pyspark.sql import functions as F

    from hybridscan import geometry

    x1, y1, x2, y2 = corners
    node = Box(((0, 200), (0, 120)))
    got = spark.range(1).select(geometry.sigma_volume(Box(((x1, x2), (y1, y2))).column("xy"), node.column("xy"), "xy")).first()[0]
    assert got == pytest.approx(sigma)
    at = {"lvl": 2}
    assert bool(costs.rule_io(P3)(at, got)) == exact
    assert bool(costs.rule_threshold(1 / 3, strict=True)(at, got)) == simple
    assert F is not None


def test_costs_of_the_example():
    assert costs.span_cost(2, P3) == 5
    assert costs.walk_cost(0.5, 2, P3) == pytest.approx(7.5)
    assert costs.breakeven(P3, "exact") == pytest.approx(2 / 9)
    assert costs.breakeven(CostParams(16, 16, 2)) == pytest.approx(1 / 3)


@settings(max_examples=60, deadline=None)
@given(st.integers(2, 64), st.integers(1, 64), st.integers(1, 4), st.integers(2, 5), st.floats(0, 0.2))
def test_breakeven_matches_the_inequality(fan, epp, hb, lvl, kcpu):
    p = CostParams(fan, epp, hb, 1, kcpu)
    edge = costs.breakeven(p, "cpu")
    assert costs.span_cost(lvl, p) == pytest.approx(costs.walk_cost(edge, lvl, p))
    assert costs.span_cost(1, p) == pytest.approx(costs.walk_cost(0.7, 1, p))


def test_preorder_numbering_equals_recursion():
    for fan in (2, 3, 4):
        for leaves in (1, 2, 3, 7, 10, 28):
            sizes = [leaves]
            while sizes[-1] > 1:
                sizes.append(-(-sizes[-1] // fan))
            seen, ids = 0, {}

            def visit(level, pos):
                nonlocal seen
                ids[level, pos] = seen
                seen += 1
                if level:
                    for child in range(pos * fan, min((pos + 1) * fan, sizes[level - 1])):
                        visit(level - 1, child)

            visit(len(sizes) - 1, 0)
            assert ids == {k: packing.preorder_id(*k, fan, len(sizes)) for k in ids}


def test_slabs():
    assert packing.slab_rows(6000, 16, 3) == [752, 112]
    assert packing.slab_rows(60000, 16, 3) == [3760, 240]
    assert packing.slab_rows(600000, 16, 3) == [17648, 528]


def test_golden_counters_and_bounds(spark):
    index, p = index_for(spark, SF, "line3d"), CostParams(16, 16, 2)
    for share, walk, mixed in ((0.1, 60, 60), (0.4, 255, 255), (0.6, 612, 461), (1, 1206, 377)):
        q = concentric(LAYOUTS["line3d"].domain, share)
        assert collide.plan(index, q, costs.rule_never).modelled(p) == walk
        assert collide.plan(index, q).modelled(p) == mixed
        assert collide.plan(index, q, costs.rule_threshold(0)).modelled(p) == 377
        assert collide.best_cut(index, q, p) <= walk
    assert index.validate().isEmpty()
    nothing = collide.plan(index, Box(((-9, -8),) * 3), costs.rule_threshold(0))
    assert not len(nothing.pages) and not len(nothing.spans)


@pytest.mark.parametrize("layout", ["line3d", "order2d", "orderspan1d", "cust2d", "vec3d"])
def test_methods_agree_with_brute_force(spark, duck, layout):
    index = index_for(spark, SF, layout)
    for share in (0.1, 0.6):
        q = concentric(LAYOUTS[layout].domain, share)
        want = sorted(r[0] for r in duck.execute(oracles.hits(layout, q)).fetchall())
        for found in (collide.walk(index, q), collide.span_scan(index, q), collide.hybrid(index, q), collide.hybrid(index, q, skip_refine=True), collide.hybrid(index, q, costs.rule_threshold(0))):
            assert sorted(r[0] for r in found.collect()) == want


def _index(spark, boxes, fan=2, dims=("x",)):
    from hybridscan import geometry
    from pyspark.sql import functions as F

    rows = spark.createDataFrame([(k, *[float(v) for v in b]) for k, b in enumerate(boxes)], "obj_id long, " + ", ".join(f"{d}_{e} double" for d in dims for e in ("lo", "hi")))
    objects = rows.select("obj_id", geometry.make(dims, [(F.col(f"{d}_lo"), F.col(f"{d}_hi")) for d in dims]).alias("box"))
    return build_ranked(packing.pack_tiles(objects, dims, fan, len(boxes)), dims, fan)


@pytest.mark.parametrize("boxes", [[], [(1, 1)], [(0, 5)] * 5, [(k, k) for k in range(9)], [(-k, 3 * k) for k in range(7)]])
def test_edge_inputs(spark, boxes):
    index = _index(spark, boxes)
    for lo, hi in ((-100, 100), (1, 1), (50, 60), (5, 5)):
        want = sorted(k for k, (a, b) in enumerate(boxes) if a <= hi and b >= lo)
        assert sorted(r[0] for r in collide.hybrid(index, Box(((lo, hi),))).collect()) == want
        assert collide.count_hits(index, Box(((lo, hi),))).first()[0] == len(want)
    assert index.validate().isEmpty()


def test_rejections():
    with pytest.raises(ValueError):
        Box(((2, 1),))
    with pytest.raises(ValueError):
        CostParams(1)
    with pytest.raises(ValueError):
        costs.rule_threshold(1.5)


def test_save_load_and_import(spark, tmp_path):
    index = index_for(spark, SF, "cust2d")
    index.save(str(tmp_path / "ix"))
    back = BoxIndex.load(spark, str(tmp_path / "ix"))
    q = concentric(LAYOUTS["cust2d"].domain, 0.5)
    assert sorted(collide.hybrid(back, q).collect()) == sorted(collide.hybrid(index, q).collect())
    nodes = from_entries(index.entries(), index.dims)
    assert nodes.select("page_id", "n_obj", "n_dir", "first_leaf", "last_leaf").exceptAll(index.nodes.select("page_id", "n_obj", "n_dir", "first_leaf", "last_leaf")).isEmpty()


def test_same_ids_under_any_partitioning(spark):
    objects = LAYOUTS["order2d"].objects(spark, SF)
    made = []
    for n in ("1", "5"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        made.append(sorted((r.obj_id, r.rank) for r in packing.pack_tiles(objects, "xy", 16, objects.count()).collect()))
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert made[0] == made[1]


def test_leaf_scan_is_pushed_down_and_free_of_shuffles(spark):
    index, q = index_for(spark, SF, "line3d"), concentric(LAYOUTS["line3d"].domain, 0.4)
    spark.conf.set("spark.sql.maxMetadataStringLength", "20000")
    text = collide.hybrid(index, q)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [" in text and "page_id" in text.split("PushedFilters: [")[1] and "Exchange" not in text and "Python" not in text


def test_entry_and_catalogue(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 472
    assert set(e.oracle_sql()) <= set(e.queries())


def test_oracles_of_a_few(spark, duck):
    from hybridscan.catalogue import ORACLES, QUERIES

    for name in ("hybrid_plan_spans", "hybrid_plan_pages", "index_preorder_ranges_cust2d", "w1_sweep", "measure_false_hits", "knn_vectors_10", "ball_range_hits_q1", "knn_boxes_10", "w3_points", "w3_point_reads", "geom_union_intersection_center_enlarge", "batch_hits", "stream_standing", "agg_cube"):
        frame = QUERIES[name](spark, SF)
        columns = sorted(frame.columns)
        rows = duck.execute(ORACLES[name])
        order = [[d[0] for d in rows.description].index(c) for c in columns]
        clean = lambda r: tuple(round(v, 6) if isinstance(v, float) else v for v in r)
        assert sorted(map(str, (clean(tuple(x[c] for c in columns)) for x in frame.collect()))) == sorted(map(str, (clean(tuple(x[i] for i in order)) for x in rows.fetchall())))
    assert np is not None


def test_saved_index_as_source_and_table_function(spark):
    """The data source reads what the hybrid reads; the table function plans what the planner plans; disjoint and touching queries too."""
    import json

    from hybridscan import source, surface

    path, index = surface.saved(spark, SF), index_for(spark, SF, "line3d")
    spark.dataSource.register(source.BoxIndexSource)
    spark.udtf.register("plan_spans", source.PlanSpans)
    for q in (concentric(LAYOUTS["line3d"].domain, 0.4), concentric(LAYOUTS["line3d"].domain, 1.0), Box(((-9, -8),) * 3)):
        bounds = json.dumps(q.sides)
        got = spark.read.format("boxindex").option("path", path).option("bounds", bounds).load()
        assert sorted(r[0] for r in got.collect()) == sorted(r[0] for r in collide.hybrid(index, q).collect())
        spans = [(r[0], r[1]) for r in spark.sql(f"SELECT * FROM plan_spans('{path}', '{bounds}')").collect()]
        assert spans == collide.plan(index, q).span_ranges()


def test_calibration_and_partitioned_sink(spark):
    from hybridscan import surface
    from hybridscan.calibration import calibrate

    index = index_for(spark, SF, "cust2d")
    p = calibrate(index, 1)
    assert p.fan == p.epp == pytest.approx(index.n / index.pages[0]) and p.hb >= 0 and p.kcpu >= 0
    sunk = {r.page_lev: (r.n, r.pages) for r in surface.QUERIES["sink_partitioned"](spark, SF).collect()}
    assert sunk == {k: (index.pages[k - 1] if k else index.n, index.pages[k]) for k in range(index.levels)}


def test_files_read(spark):
    from hybridscan import surface

    rows = {r.rows_of: r for r in surface.QUERIES["measure_files"](spark, SF).collect()}
    assert 0 < rows["plan"].files <= rows["index"].files and rows["plan"].bytes <= rows["index"].bytes
