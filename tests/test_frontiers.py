"""Plans as tables take the decisions of plans on arrays, for every rule and estimator; reads with few ranges lose nothing."""

import numpy as np
import pytest
from conftest import SF
from hypothesis import given, settings
from hypothesis import strategies as st

from hybridscan import boxindex, collide, costs, estimators, geometry, metric
from hybridscan.boxindex import index_for
from hybridscan.costs import CostParams
from hybridscan.geometry import Box, concentric
from hybridscan.layouts import LAYOUTS

P = CostParams(16, 16, 2)
ids = lambda frame: sorted(map(tuple, frame.collect()))


@pytest.fixture
def no_driver(monkeypatch):
    monkeypatch.setattr(boxindex, "DRIVER_NODES", 10)


@pytest.mark.parametrize("rule", [collide.THIRD, costs.rule_threshold(0), costs.rule_io(P), costs.rule_stats(P), costs.rule_never])
def test_rules_agree(spark, monkeypatch, rule):
    index, q = index_for(spark, SF, "line3d"), concentric(LAYOUTS["line3d"].domain, 0.6)
    small = collide.plan(index, q, rule)
    want = [ids(small.node_ids(k)) for k in ("pages", "spans")], ids(small.merged()), small.counts(P), ids(collide.hits_of(small)), ids(collide.hits_of(small, skip_refine=True)), collide.count_hits(index, q, rule).first()[0]
    monkeypatch.setattr(boxindex, "DRIVER_NODES", 10)
    large = collide.plan(index, q, rule)
    assert isinstance(large, collide.FrontierPlan)
    assert want == ([ids(large.node_ids(k)) for k in ("pages", "spans")], ids(large.merged()), large.counts(P), ids(collide.hits_of(large)), ids(collide.hits_of(large, skip_refine=True)), collide.count_hits(index, q, rule).first()[0])


@pytest.mark.parametrize("make", [lambda i: estimators.ExtentShare(), lambda i: estimators.MeasuredShare(), estimators.GridHistogram, estimators.MarginalHistogram, estimators.SampleShare])
def test_estimators_agree(spark, monkeypatch, make):
    index, q = index_for(spark, SF, "eventval2d"), concentric(LAYOUTS["eventval2d"].domain, 0.6)
    estimator = make(index)
    small = collide.plan(index, q, collide.THIRD, estimator)
    want, root = [ids(small.node_ids(k)) for k in ("pages", "spans")], collide.root_sigma(index, q, estimator)
    monkeypatch.setattr(boxindex, "DRIVER_NODES", 10)
    large = collide.plan(index, q, collide.THIRD, estimator)
    assert [ids(large.node_ids(k)) for k in ("pages", "spans")] == want
    assert collide.root_sigma(index, q, estimator) == pytest.approx(root)


def test_other_questions_agree(spark, monkeypatch):
    index, q, p = index_for(spark, SF, "line3d"), concentric(LAYOUTS["line3d"].domain, 0.4), (20000.0, 1000.0, 20.0)
    ask = lambda: (ids(collide.within(index, q)), ids(collide.encloses(index, Box(((1000, 1001), (900, 900), (10, 10))))), ids(collide.stab(index, p)), ids(collide.nearest(index, p, 7)), round(collide.best_cut(index, q, P), 6), collide.exists(index, q), ids(collide.one_shot(index, q)))
    want = ask()
    monkeypatch.setattr(boxindex, "DRIVER_NODES", 10)
    assert ask() == want


def test_nothing_met(spark, no_driver):
    index = index_for(spark, SF, "line3d")
    made = collide.plan(index, Box(((-9, -8),) * 3), costs.rule_threshold(0))
    assert made.counts(P)[:4] == (0, 0, 0, 0) and collide.hits_of(made).isEmpty() and not collide.exists(index, Box(((-9, -8),) * 3))


def test_batch_with_a_rule_and_an_estimator(spark):
    from pyspark.sql import functions as F

    index = index_for(spark, SF, "line3d")
    boxes = LAYOUTS["ordervox3d"].objects(spark, SF).filter("obj_id % 50 = 0").select(F.col("obj_id").alias("query_id"), "box")
    leaf = index.leaves.select("obj_id", F.col("box").alias("b"))
    want = ids(boxes.join(leaf, geometry.intersects(F.col("box"), F.col("b"), "xyz")).select("query_id", "obj_id"))
    for rule, estimator in ((collide.THIRD, None), (costs.rule_stats(P), estimators.ExtentShare()), (costs.rule_threshold(0), estimators.GridHistogram(index, 6))):
        found = collide.hybrid_batch(index, boxes, rule, estimator)
        assert ids(found) == want
        assert "Generate" not in found._jdf.queryExecution().executedPlan().toString()  # no row for each page of a span


@pytest.mark.parametrize("k", [1, 10, 5000])
def test_nearest_against_brute_force(spark, k):
    from pyspark.sql import functions as F

    index = index_for(spark, SF, "order2d")
    for point in ((1200.0, 250000.0), (-500.0, 0.0)):
        spot = Box(tuple((p, p) for p in point)).column("xy")
        want = index.leaves.select("obj_id", geometry.mindist(spot, F.col("box"), "xy").alias("d")).orderBy("d", "obj_id").limit(k)
        assert ids(collide.nearest(index, point, k)) == ids(want)


@settings(max_examples=100, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 300), st.integers(0, 9)), min_size=1, max_size=40), st.integers(1, 12))
def test_closed_ranges_cover_and_are_few(spans, most):
    ranges = collide.coalesce_spans([(a, a + n) for a, n in spans])
    got = collide.closed(ranges, most)
    assert len(got) <= most and all(any(a <= x and y <= b for a, b in got) for x, y in ranges)
    assert got == sorted(got) and all(a[1] < b[0] for a, b in zip(got, got[1:]))


def test_many_ranges_read_the_same_rows(spark, monkeypatch):
    index = index_for(spark, SF, "line3d")
    ranges = [(k, k) for k in range(0, 370, 3)]
    want = ids(index.leaves.filter("pos % 3 = 0 and pos < 370").select("obj_id"))
    for most, scans in ((16, 8), (4, 2), (200, 1)):
        monkeypatch.setattr(collide, "MOST_RANGES", most)
        monkeypatch.setattr(collide, "MOST_SCANS", scans)
        assert ids(collide.read_pages(index, ranges).select("obj_id")) == want
        assert set(want) <= set(ids(collide.read_pages(index, ranges, exact=False).select("obj_id")))
    assert metric is not None and np is not None
