"""Estimators and the best cut against plain loops over objects and pages."""

import math

import numpy as np
import pytest
from conftest import SF

from hybridscan import collide
from hybridscan.boxindex import index_for
from hybridscan.costs import CostParams
from hybridscan.estimators import ExtentShare, GridHistogram, MarginalHistogram, MeasuredShare, SampleShare, meets
from hybridscan.geometry import Box


@pytest.fixture(scope="module", params=["event2d", "eventval2d"])
def case(request, spark):
    """An index, a box that cuts its domain, the directory nodes that meet it, and its objects by leaf page."""
    index = index_for(spark, SF, request.param)
    held = index.held()
    root = len(held["pos"]) - 1
    q = Box(tuple((lo + 0.15 * (hi - lo), lo + 0.6 * (hi - lo)) for lo, hi in ((held[f"{d}_lo"][root], held[f"{d}_hi"][root]) for d in "xy")))
    every = np.flatnonzero(held["page_lev"] > 0)
    rows = every[meets(index, q, every)]
    objects = [(r.pos, *((r.box[f"{d}_lo"], r.box[f"{d}_hi"]) for d in "xy")) for r in index.leaves.collect()]
    return index, q, rows, objects


def below(index, row, objects):
    width = index.fan ** int(index.held()["page_lev"][row])
    first = int(index.held()["pos"][row]) * width
    return [o for o in objects if first <= o[0] < first + width]


def touching(q, box):
    return all(lo <= b and hi >= a for (lo, hi), (a, b) in zip(q.sides, box))


def test_sample_of_all_and_measured_pages(case):
    index, q, rows, objects = case
    sampled, measured = SampleShare(index)(index, q, rows), MeasuredShare()(index, q, rows)
    for k, row in enumerate(rows):
        mine = below(index, row, objects)
        assert len(mine) == index.held()["n_obj"][row]
        assert sampled[k] == pytest.approx(sum(touching(q, o[1:]) for o in mine) / len(mine))
        pages = {}
        for o in mine:
            pages.setdefault(o[0], []).append(o[1:])
        boxes = [tuple((min(o[d][0] for o in p), max(o[d][1] for o in p)) for d in (0, 1)) for p in pages.values()]
        assert measured[k] == pytest.approx(sum(touching(q, b) for b in boxes) / len(boxes))


def test_extent_widens_by_the_mean_object(case):
    index, q, rows, objects = case
    held, got = index.held(), ExtentShare()(index, q, rows)
    for k, row in enumerate(rows):
        mine, want = below(index, row, objects), 1.0
        for d, name in enumerate("xy"):
            (lo, hi), a, b = q.sides[d], held[f"{name}_lo"][row], held[f"{name}_hi"][row]
            reach = sum(o[1 + d][1] - o[1 + d][0] for o in mine) / len(mine)
            want *= min(1.0, (max(0.0, min(hi, b) - max(lo, a)) + reach) / (b - a)) if b > a else float(lo <= b and hi >= a)
        assert got[k] == pytest.approx(want, rel=1e-6, abs=1e-9)


def test_grid_mass_cell_by_cell(case):
    index, q, rows, objects = case
    grid = GridHistogram(index)
    held, n = index.held(), grid.cells
    counts = {}
    for _, *box in objects:
        at = tuple(min(n - 1, math.floor(((a + b) / 2 - e[0]) / ((e[-1] - e[0]) or 1.0) * n)) for (a, b), e in zip(box, grid.edges))
        counts[at] = counts.get(at, 0) + 1
    assert counts == {tuple(map(int, c)): int(grid.counts[tuple(c)]) for c in np.argwhere(grid.counts)}

    def mass(box):
        part = lambda d, c: min(1.0, max(0.0, (min(box[d][1], grid.edges[d][c + 1]) - max(box[d][0], grid.edges[d][c])) / max(grid.edges[d][c + 1] - grid.edges[d][c], 1e-300)))
        return sum(v * part(0, at[0]) * part(1, at[1]) for at, v in counts.items())

    got = grid(index, q, rows)
    for k, row in enumerate(rows):
        own = [(held[f"{d}_lo"][row], held[f"{d}_hi"][row]) for d in "xy"]
        if mass(own) > 0:
            both = [(max(lo, a), max(max(lo, a), min(hi, b))) for (lo, hi), (a, b) in zip(q.sides, own)]
            assert got[k] == pytest.approx(mass(both) / mass(own), rel=1e-6, abs=1e-9)


def test_marginals_are_exact_quantiles(case):
    index, q, rows, objects = case
    marginal = MarginalHistogram(index)
    centres = np.array([[(a + b) / 2 for a, b in box] for _, *box in objects])
    share = np.linspace(0, 1, marginal.bins + 1)
    for d in (0, 1):
        assert np.allclose(marginal.quantiles[d], np.quantile(centres[:, d], share))
    assert ((got := marginal(index, q, rows)) >= 0).all() and (got <= 1 + 1e-12).all()


def test_best_cut_against_recursion(case):
    index, q, rows, objects = case
    held, p = index.held(), CostParams(index.fan, index.fan, 2)
    node = {(int(v), int(s)): k for k, (v, s) in enumerate(zip(held["page_lev"], held["pos"]))}

    def least(lev, pos):
        row = node[lev, pos]
        if not touching(q, [(held[f"{d}_lo"][row], held[f"{d}_hi"][row]) for d in "xy"]):
            return 0.0
        opened = p.hb + p.fan / p.epp
        if lev == 0:
            return opened
        kids = [least(lev - 1, c) for c in range(pos * index.fan, (pos + 1) * index.fan) if (lev - 1, c) in node]
        return min(p.hb + held["n_obj"][row] / p.epp, opened + sum(kids))

    best = least(index.levels - 1, 0)
    assert collide.best_cut(index, q, p) == pytest.approx(best)
    made = collide.plan(index, q)
    assert len(made.pages) * (p.hb + p.fan / p.epp) + sum(p.hb + held["n_obj"][s] / p.epp for s in made.spans) >= best - 1e-9
