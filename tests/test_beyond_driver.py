"""Queries that plan on arrays give the same results where the directory is too large for the driver."""

import pytest
from conftest import SF

from hybridscan import boxindex
from hybridscan.boxindex import index_for
from hybridscan.catalogue import QUERIES

TIMES = {"seconds", "planning"}


def _rows(frame, without=frozenset()):
    columns = sorted(set(frame.columns) - without)
    return sorted((tuple(round(v, 5) if isinstance(v, float) else v for v in (r[c] for c in columns)) for r in frame.collect()), key=str)


SAME = ["est_extent_share", "est_measured_share", "est_volume_share", "measure_decisions", "measure_files", "measure_false_hits", "est_grid_share", "est_error", "est_sample_share", "est_marginal_share", "measure_sigma_error"]


@pytest.mark.parametrize("name", SAME)
def test_same_result_without_the_driver(spark, monkeypatch, name):
    want = _rows(QUERIES[name](spark, SF))
    for layout in ("line3d", "eventval2d", "orderspan1d"):
        monkeypatch.setattr(index_for(spark, SF, layout), "_held", None)
    monkeypatch.setattr(boxindex, "DRIVER_NODES", 10)
    assert _rows(QUERIES[name](spark, SF)) == want


def test_times_without_the_driver(spark, monkeypatch):
    """``measure_response_times`` and ``measure_overhead`` are rows of this."""
    from hybridscan import experiment
    from hybridscan.geometry import concentric
    from hybridscan.layouts import LAYOUTS

    index, q = index_for(spark, SF, "cust2d"), {"q": concentric(LAYOUTS["cust2d"].domain, 0.4)}
    ask = lambda: _rows(spark.createDataFrame(experiment.response_times(index, q, 1), experiment.SCHEMA), TIMES)
    monkeypatch.setattr(experiment, "METHODS", {k: experiment.METHODS[k] for k in ("scan", "hybrid_third")})
    want = ask()
    monkeypatch.setattr(boxindex, "DRIVER_NODES", 10)
    assert ask() == want


def test_modelled_reads_of_a_batch(spark, monkeypatch):
    """``w7_skewed`` plans its boxes in one batch beyond the driver."""
    from hybridscan import catalogue, costs, estimators
    from hybridscan.costs import CostParams

    index, p = index_for(spark, SF, "eventval2d"), CostParams(16, 16)
    boxes = {x: catalogue.query_box("eventval2d", x) for x in (0.4, 0.8)}
    want = [catalogue._modelled(index, boxes, r, p, e) for r, e in ((costs.rule_stats(p), estimators.MeasuredShare()), (costs.rule_threshold(0), None))]
    monkeypatch.setattr(index, "_held", None)
    monkeypatch.setattr(boxindex, "DRIVER_NODES", 10)
    estimators.GridHistogram(index)  # asks for the root only
    assert [catalogue._modelled(index, boxes, r, p, e) for r, e in ((costs.rule_stats(p), estimators.MeasuredShare()), (costs.rule_threshold(0), None))] == want


def test_saved_index_is_planned_in_batches(spark, monkeypatch):
    """Neither the data source nor the table function asks for the whole directory; many runs go to few partitions."""
    from hybridscan import collide, source, surface

    index, path = index_for(spark, SF, "line3d"), surface.saved(spark, SF)
    small = collide.plan(index, surface.BOX)
    want, spans = small.read_ranges(), small.span_ranges()
    monkeypatch.setattr(boxindex, "DRIVER_NODES", 10)
    assert [(a, b) for a, b, _ in source.planned(path, surface.BOUNDS, True)[1]] == want
    said = source.planned(path, surface.BOUNDS, False)[1]
    assert [(a, b) for a, b, _ in said] == spans and sum(n for _, _, n in said) == small.span_rows()
    parts = source.BoxIndexReader({"path": path, "bounds": surface.BOUNDS}).partitions()
    assert sum(len(p.value) for p in parts) == len(want) and len(parts) == -(-len(want) // collide.MOST_RANGES)
    assert source.BoxIndexReader({"path": path, "bounds": "[[-9, -8], [-9, -8], [-9, -8]]"}).partitions()[0].value == ()
