"""Overlap estimators: how much of a node's subtree a query would touch.  Each is called with the index, the query and row numbers of held nodes."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import functions as F

from . import geometry
from .boxindex import BoxIndex
from .geometry import Box
from .packing import center


def node_sides(index: BoxIndex, rows: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
    held = index.held()
    return [(held[f"{d}_lo"][rows], held[f"{d}_hi"][rows]) for d in index.dims]


def meets(index: BoxIndex, q: Box, rows: np.ndarray) -> np.ndarray:
    good = np.ones(len(rows), bool)
    for (lo, hi), (n_lo, n_hi) in zip(q.sides, node_sides(index, rows)):
        good &= (lo <= n_hi) & (hi >= n_lo)
    return good


def covered(index: BoxIndex, q: Box, rows: np.ndarray) -> np.ndarray:
    good = np.ones(len(rows), bool)
    for (lo, hi), (n_lo, n_hi) in zip(q.sides, node_sides(index, rows)):
        good &= (lo <= n_lo) & (hi >= n_hi)
    return good


class VolumeShare:
    """Share of the node's volume."""

    def __call__(self, index: BoxIndex, q: Box, rows: np.ndarray) -> np.ndarray:
        share = np.ones(len(rows))
        for (lo, hi), (n_lo, n_hi) in zip(q.sides, node_sides(index, rows)):
            extent = n_hi - n_lo
            overlap = np.maximum(0.0, np.minimum(hi, n_hi) - np.maximum(lo, n_lo))
            flat = np.where((lo <= n_hi) & (hi >= n_lo), 1.0, 0.0)
            share = share * np.where(extent == 0, flat, overlap / np.where(extent == 0, 1.0, extent))
        return share

    def column(self, q, node, extent, dims):
        return geometry.sigma_volume(q, node, dims)


class ExtentShare:
    """Volume share with both query and node widened by the subtree's mean object extent: long objects reach in from outside."""

    def __call__(self, index: BoxIndex, q: Box, rows: np.ndarray) -> np.ndarray:
        share = np.ones(len(rows))
        for d, (lo, hi), (n_lo, n_hi) in zip(index.dims, q.sides, node_sides(index, rows)):
            reach, extent = index.held()[f"extent_{d}"][rows], n_hi - n_lo
            overlap = np.maximum(0.0, np.minimum(hi, n_hi) - np.maximum(lo, n_lo))
            flat = np.where((lo <= n_hi) & (hi >= n_lo), 1.0, 0.0)
            share = share * np.where(extent == 0, flat, np.minimum(1.0, (overlap + reach) / np.where(extent == 0, 1.0, extent)))
        return share

    def column(self, q, node, extent, dims):
        share = F.lit(1.0)
        for k, ((ql, qh), (lo, hi)) in enumerate(zip(geometry.sides(q, dims), geometry.sides(node, dims))):
            overlap = F.greatest(F.lit(0.0), F.least(qh, hi) - F.greatest(ql, lo))
            flat = F.when((ql <= hi) & (qh >= lo), 1.0).otherwise(0.0)
            share = share * F.when(hi == lo, flat).otherwise(F.least(F.lit(1.0), (overlap + extent[k]) / F.when(hi == lo, 1.0).otherwise(hi - lo)))
        return share


class MeasuredShare:
    """The true share of the subtree's leaf pages that a walk opens (a yardstick: it looks at every leaf page's box)."""

    def __call__(self, index: BoxIndex, q: Box, rows: np.ndarray) -> np.ndarray:
        held = index.held()
        leaf = np.flatnonzero(held["page_lev"] == 0)
        hits = np.concatenate(([0], np.cumsum(meets(index, q, leaf))))
        width = index.fan ** held["page_lev"][rows].astype(np.int64)
        first = held["pos"][rows] * width
        last = np.minimum(first + width, index.pages[0])
        return (hits[last] - hits[first]) / (last - first)


@dataclass
class GridHistogram:
    """Object centres counted on a grid over the root box (cells to the power of the dimensions: a fixed size)."""

    index: BoxIndex
    cells: int = 20
    counts: np.ndarray = field(init=False, repr=False)
    edges: list[np.ndarray] = field(init=False, repr=False)

    def __post_init__(self):
        self.edges = [np.linspace(lo, hi, self.cells + 1) for lo, hi in self.index.root()]
        cell = [F.least(F.lit(self.cells - 1), F.floor((center(d) - float(e[0])) / (float(e[-1] - e[0]) or 1.0) * self.cells)).cast("int").alias(d) for d, e in zip(self.index.dims, self.edges)]
        self.counts = np.zeros((self.cells,) * len(self.index.dims))
        for r in self.index.leaves.select(*cell).groupBy(*self.index.dims).count().collect():
            self.counts[tuple(r[:-1])] = r[-1]

    def _inside(self, lo, hi, edges):
        width = np.maximum(edges[1:] - edges[:-1], 1e-300)
        return np.clip((np.minimum(hi[:, None], edges[1:]) - np.maximum(lo[:, None], edges[:-1])) / width, 0, 1)

    def _mass(self, sides):
        out = np.broadcast_to(self.counts, (len(sides[0][0]), *self.counts.shape))
        for (lo, hi), edges in zip(sides, self.edges):
            out = np.einsum("nc,nc...->n...", self._inside(lo, hi, edges), out)
        return out

    def __call__(self, index: BoxIndex, q: Box, rows: np.ndarray) -> np.ndarray:
        share = np.empty(len(rows))
        for at in range(0, len(rows), 256):
            part = rows[at : at + 256]
            own = node_sides(index, part)
            both = [(np.maximum(lo, n_lo), np.maximum(np.maximum(lo, n_lo), np.minimum(hi, n_hi))) for (lo, hi), (n_lo, n_hi) in zip(q.sides, own)]
            whole = self._mass(own)
            share[at : at + 256] = np.where(whole > 0, self._mass(both) / np.where(whole > 0, whole, 1), VolumeShare()(index, q, part))
        return share


@dataclass
class MarginalHistogram:
    """Equi-depth quantiles of each dimension's centres, dimensions taken as independent."""

    index: BoxIndex
    bins: int = 50
    quantiles: list[np.ndarray] = field(init=False, repr=False)

    def __post_init__(self):
        at = [k / self.bins for k in range(self.bins + 1)]
        found = self.index.leaves.agg(*[F.percentile(center(d), F.lit(at).cast("array<double>")).alias(d) for d in self.index.dims]).first()
        self.quantiles = [np.array(found[d]) for d in self.index.dims]

    def __call__(self, index: BoxIndex, q: Box, rows: np.ndarray) -> np.ndarray:
        share, flat = np.ones(len(rows)), VolumeShare()(index, q, rows)
        for (lo, hi), (n_lo, n_hi), quantile in zip(q.sides, node_sides(index, rows), self.quantiles):
            below = lambda v, x=quantile: np.interp(v, x, np.linspace(0, 1, len(x)))
            whole = below(n_hi) - below(n_lo)
            part = np.maximum(0, below(np.minimum(hi, n_hi)) - below(np.maximum(lo, n_lo)))
            share = share * np.where(whole > 0, part / np.where(whole > 0, whole, 1), np.where(flat > 0, 1.0, 0.0))
        return share


@dataclass
class SampleShare:
    """Share of sampled objects of the subtree that meet the query; every k-th id, k such that ``most`` are taken at most."""

    index: BoxIndex
    most: int = 10_000

    def __post_init__(self):
        step = max(1, -(-self.index.n // self.most))
        flat = [F.col(f"box.{d}_{e}").alias(f"{d}_{e}") for d in self.index.dims for e in ("lo", "hi")]
        rows = self.index.leaves.filter(F.col("rank") % step == 0).select("pos", *flat).collect()
        self.sample = {n: np.array([r[n] for r in rows]) for n in ["pos", *[f"{d}_{e}" for d in self.index.dims for e in ("lo", "hi")]]}

    def __call__(self, index: BoxIndex, q: Box, rows: np.ndarray) -> np.ndarray:
        good = np.ones(len(self.sample["pos"]), bool)
        for d, (lo, hi) in zip(index.dims, q.sides):
            good &= (lo <= self.sample[f"{d}_hi"]) & (hi >= self.sample[f"{d}_lo"])
        order = np.argsort(self.sample["pos"], kind="stable")
        pos, hits = self.sample["pos"][order], np.concatenate(([0], np.cumsum(good[order])))
        width = index.fan ** index.held()["page_lev"][rows].astype(np.int64)
        first = index.held()["pos"][rows] * width
        a, b = np.searchsorted(pos, first), np.searchsorted(pos, first + width)
        return np.where(b > a, (hits[b] - hits[a]) / np.maximum(1, b - a), VolumeShare()(index, q, rows))
