"""Box queries: the unchanged walk, the span scan, and the hybrid that chooses between them at every node.

Planning touches the directory only.  Up to ``DRIVER_NODES`` nodes it runs on arrays on the driver
and starts no job; beyond, and for batches of queries, the same decisions are taken in DataFrame
frontiers (``frontiers``), one join for each level.  The leaf rows of spans and of walked pages are
then read by filtered scans of a table sorted by page id, without a shuffle.

A scan's filter has at most ``MOST_RANGES`` ranges: with more, its compiled form falls out of the
compiler's reach and costs more than the rows it saves.  Where rows are tested against the query
anyway, the smallest gaps between ranges are read through, as long as that at most doubles the rows.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce
from operator import or_

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import frontiers, geometry
from .boxindex import BoxIndex
from .costs import CostParams, Rule, rule_never, rule_threshold
from .estimators import VolumeShare, covered, meets
from .frontiers import FrontierPlan, one_query, plan_frontiers
from .geometry import Box
from .packing import _div, preorder_id

MOST_RANGES = 16
MOST_SCANS = 8
THIRD = rule_threshold(1 / 3, strict=True)


@dataclass
class Plan:
    """Row numbers of held nodes: pages the walk opens, and nodes whose spans are scanned."""

    index: BoxIndex
    query: Box
    pages: np.ndarray
    spans: np.ndarray
    evaluated: int
    whole: np.ndarray = field(repr=False, default=None)

    def _ranges(self, rows: np.ndarray) -> list[tuple[int, int]]:
        held, fan = self.index.held(), self.index.fan
        width = fan ** held["page_lev"][rows].astype(np.int64)
        first = held["pos"][rows] * width
        return sorted(zip(first.tolist(), (np.minimum(first + width, self.index.pages[0]) - 1).tolist()))

    def span_ranges(self) -> list[tuple[int, int]]:
        """Leaf positions of the spans, neighbours merged."""
        return coalesce_spans(self._ranges(self.spans))

    def read_ranges(self) -> list[tuple[int, int]]:
        """Leaf positions of everything to be read: spans and walked leaf pages."""
        leaf = self.pages[self.index.held()["page_lev"][self.pages] == 0]
        return coalesce_spans(self._ranges(np.concatenate((self.spans, leaf)).astype(np.int64)))

    def read(self, walked: bool = True) -> DataFrame:
        """Leaf rows of the spans, and of the walked leaf pages."""
        return read_pages(self.index, self.read_ranges() if walked else self.span_ranges())

    def rows_read(self) -> int:
        held = self.index.held()
        leaf = self.pages[held["page_lev"][self.pages] == 0]
        return int(held["n_obj"][np.concatenate((self.spans, leaf)).astype(np.int64)].sum())

    def node_ids(self, kind: str) -> DataFrame:
        """(page_lev, page_id) of the pages or spans."""
        held, rows = self.index.held(), getattr(self, kind)
        return self.index.nodes.sparkSession.createDataFrame(list(zip(held["page_lev"][rows].tolist(), held["page_id"][rows].tolist())), "page_lev int, page_id long")

    def merged(self) -> DataFrame:
        return self.index.nodes.sparkSession.createDataFrame(self.span_ranges(), "first long, last long")

    def counts(self, p: CostParams) -> tuple[int, int, int, int, float]:
        """Pages opened, spans, merged spans, rows in spans, modelled page reads."""
        return len(self.pages), len(self.spans), len(self.span_ranges()), self.span_rows(), float(self.modelled(p))

    def span_rows(self) -> int:
        return int(self.index.held()["n_obj"][self.spans].sum()) if len(self.spans) else 0

    def modelled(self, p: CostParams) -> float:
        """Page reads: opened pages, and each merged span's start and rows."""
        fan, n = self.index.fan, self.index.n
        rows = [min(n, (b + 1) * fan) - a * fan for a, b in self.span_ranges()]
        return len(self.pages) * (p.hb + p.fan / p.epp) + sum(p.hb + r / p.epp for r in rows)


def coalesce_spans(ranges: list[tuple[int, int]], max_gap: int = 0) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(ranges):
        if out and a <= out[-1][1] + 1 + max_gap:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out


def closed(ranges: list[tuple[int, int]], most: int) -> list[tuple[int, int]]:
    """At most ``most`` ranges, by closing the smallest gaps."""
    ranges = coalesce_spans(ranges)
    if len(ranges) <= most:
        return ranges
    gaps = sorted(b[0] - a[1] for a, b in zip(ranges, ranges[1:]))
    largest = gaps[len(gaps) - most + 1] if most > 1 else gaps[-1] + 1
    out: list[tuple[int, int]] = []
    left = most - 1
    for a, b in ranges:
        if out and (a - out[-1][1] < largest or not left):
            out[-1] = (out[-1][0], b)
        else:
            left -= bool(out)
            out.append((a, b))
    return out


def plan(index: BoxIndex, q: Box, rule: Rule = THIRD, estimator=None) -> Plan | FrontierPlan:
    """Decides top down, level by level; a decision looks at one node and the query alone, so the order does not matter."""
    if not index.fits:
        return plan_frontiers(index, one_query(index.nodes.sparkSession, q, index.dims), rule, estimator)
    held, estimator = index.held(), estimator or VolumeShare()
    sizes = index.pages
    starts = np.concatenate(([0], np.cumsum(sizes)))
    empty = np.empty(0, np.int64)
    pages, spans, evaluated = [], [], 0
    frontier = np.array([starts[-1] - 1]) if index.n else empty
    frontier = frontier[meets(index, q, frontier)] if len(frontier) else frontier
    for level in range(index.levels - 1, -1, -1):
        if not len(frontier):
            break
        if level == 0:
            pages.append(frontier)
            break
        node = {k: held[k][frontier] for k in ("lvl", "n_dir", "n_obj")}
        scan = np.broadcast_to(rule(node, estimator(index, q, frontier)), frontier.shape)
        evaluated += len(frontier)
        spans.append(frontier[scan])
        opened = frontier[~scan]
        pages.append(opened)
        child = (held["pos"][opened][:, None] * index.fan + np.arange(index.fan)).ravel()
        child = child[child < sizes[level - 1]] + starts[level - 1]
        frontier = child[meets(index, q, child)]
    join = lambda parts: np.concatenate(parts) if parts else empty
    made = Plan(index, q, join(pages), join(spans), evaluated)
    made.whole = covered(index, q, made.spans) if len(made.spans) else np.empty(0, bool)
    return made


def _between(index: BoxIndex, ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Leaf positions to page ids."""
    return [(preorder_id(0, a, index.fan, index.levels), preorder_id(0, b, index.fan, index.levels)) for a, b in ranges]


def read_pages(index: BoxIndex, ranges: list[tuple[int, int]], exact: bool = True) -> DataFrame:
    """Leaf rows of ranges of leaf positions, as pushed-down ranges in at most ``MOST_SCANS`` scans; beyond, a bucketed range join.

    Not exact: rows between the ranges may come too, at most as many as are asked for (the caller tests all rows).
    """
    if not ranges:
        return index.leaves.filter(F.lit(False))
    if not exact:
        wanted = sum(b - a + 1 for a, b in ranges)
        for most in [MOST_RANGES << k for k in range(MOST_SCANS.bit_length())]:
            wider = closed(ranges, most)
            if sum(b - a + 1 for a, b in wider) <= 2 * wanted:
                ranges = wider
                break
    ids = _between(index, ranges)
    if len(ids) <= MOST_RANGES * MOST_SCANS:
        scans = [ids[k : k + MOST_RANGES] for k in range(0, len(ids), MOST_RANGES)]
        return reduce(DataFrame.unionAll, [index.leaves.filter(reduce(or_, [F.col("page_id").between(a, b) for a, b in part])) for part in scans])
    bucket = max(1, preorder_id(0, index.pages[0] - 1, index.fan, index.levels) // 4096)
    spark = index.leaves.sparkSession
    spans = spark.createDataFrame(ids, "first long, last long").withColumn("bucket", F.explode(F.sequence(_div(F.col("first"), bucket), _div(F.col("last"), bucket))))
    rows = index.leaves.filter(F.col("page_id").between(ids[0][0], ids[-1][1])).withColumn("bucket", _div(F.col("page_id"), bucket))
    # At most DRIVER_NODES ranges (they come from held nodes) of 4096 buckets in all.
    return rows.join(F.broadcast(spans), (rows.bucket == spans.bucket) & rows.page_id.between(spans["first"], spans["last"]), "left_semi").drop("bucket")


def hits_of(made: Plan | FrontierPlan, test=None, skip_refine: bool = False) -> DataFrame:
    """Reads a plan's leaf pages and filters surplus rows; test(q, box) (meeting, if not given).  skip_refine: rows of spans that the query covers aren't tested."""
    index, dims = made.index, made.index.dims
    test = test or (lambda q, b: geometry.intersects(q, b, dims))
    if isinstance(made, FrontierPlan):
        return made.hits(test, skip_refine).select("obj_id")
    box = made.query.column(dims)
    if not skip_refine:
        return read_pages(index, made.read_ranges(), exact=False).filter(test(box, F.col("box"))).select("obj_id")
    sure = read_pages(index, coalesce_spans(made._ranges(made.spans[made.whole]))).select("obj_id")
    leaf = made.pages[index.held()["page_lev"][made.pages] == 0]
    rest = coalesce_spans(made._ranges(np.concatenate((made.spans[~made.whole], leaf)).astype(np.int64)))
    # Here a gap may hold rows of the sure part, so nothing is read through.
    return sure.unionAll(read_pages(index, rest).filter(test(box, F.col("box"))).select("obj_id"))


def walk(index: BoxIndex, q: Box) -> DataFrame:
    return hits_of(plan(index, q, rule_never))


def span_scan(index: BoxIndex, q: Box) -> DataFrame:
    """One span over all leaves, refined."""
    return read_pages(index, [(0, index.pages[0] - 1)] if index.n else []).filter(geometry.intersects(q.column(index.dims), F.col("box"), index.dims)).select("obj_id")


def hybrid(index: BoxIndex, q: Box, rule: Rule = THIRD, estimator=None, skip_refine: bool = False) -> DataFrame:
    return hits_of(plan(index, q, rule, estimator), skip_refine=skip_refine)


def refine(hits: DataFrame, parts: DataFrame, q: Box, dims) -> DataFrame:
    """Hits with at least one part that meets the query: parts (obj_id, box)."""
    return hits.join(parts.filter(geometry.intersects(q.column(dims), F.col("box"), dims)).select("obj_id"), "obj_id", "left_semi")


def count_hits(index: BoxIndex, q: Box, rule: Rule = THIRD) -> DataFrame:
    """The number of hits; spans that the query covers are counted from the nodes without reading."""
    made = plan(index, q, rule)
    if isinstance(made, FrontierPlan):
        sure = made.spans.filter("covered").agg(F.coalesce(F.sum("n_obj"), F.lit(0))).first()[0]
        rest = made.hits(lambda a, b: geometry.intersects(a, b, index.dims), sure=False)
    else:
        sure = int(index.held()["n_obj"][made.spans[made.whole]].sum()) if len(made.spans) else 0
        leaf = made.pages[index.held()["page_lev"][made.pages] == 0]
        ranges = coalesce_spans(made._ranges(np.concatenate((made.spans[~made.whole], leaf)).astype(np.int64)))
        rest = read_pages(index, ranges).filter(geometry.intersects(q.column(index.dims), F.col("box"), index.dims))
    return rest.agg((F.count("*") + F.lit(sure)).alias("n"))


def exists(index: BoxIndex, q: Box, rule: Rule = THIRD) -> bool:
    """Whether any object meets the query; stops at the first row."""
    return not hybrid(index, q, rule).isEmpty()


def first_hits(index: BoxIndex, q: Box, k: int, rule: Rule = THIRD) -> DataFrame:
    """The k hits of least id."""
    return hybrid(index, q, rule).orderBy("obj_id").limit(k)


def aggregate_hits(index: BoxIndex, q: Box, attributes: DataFrame, by: list, *measures, rule: Rule = THIRD) -> DataFrame:
    """Aggregates of the hits' attributes (obj_id, ...)."""
    return attributes.join(hybrid(index, q, rule), "obj_id").groupBy(*by).agg(*measures)


def stab(index: BoxIndex, point) -> DataFrame:
    return hybrid(index, Box(tuple((p, p) for p in point)))


def within(index: BoxIndex, q: Box) -> DataFrame:
    """Objects that lie inside the query."""
    return hits_of(plan(index, q), lambda a, b: geometry.contains(a, b, index.dims))


def encloses(index: BoxIndex, q: Box) -> DataFrame:
    """Objects that hold the whole query."""
    return hits_of(plan(index, q), lambda a, b: geometry.contains(b, a, index.dims))


def nearest(index: BoxIndex, point, k: int) -> DataFrame:
    """(obj_id, distance) of the k objects nearest to a point, ties by id.

    Level by level the k-th least of the nodes' farthest corners, each counted with its objects, bounds the distance, and
    nodes beyond it are dropped; beyond ``DRIVER_NODES`` the same is done on the level's rows, of which only nodes within the bound stay.
    """
    dims, at = index.dims, [float(p) for p in point]
    spot = Box(tuple((p, p) for p in at)).column(dims)
    bound = float("inf")
    if index.fits and index.n:
        held, starts = index.held(), np.concatenate(([0], np.cumsum(index.pages)))
        rows = np.array([starts[-1] - 1])
        for level in range(index.levels - 1, -1, -1):
            sides = [(held[f"{d}_lo"][rows], held[f"{d}_hi"][rows]) for d in dims]
            near = np.sqrt(sum(np.maximum(0, np.maximum(lo - p, p - hi)) ** 2 for p, (lo, hi) in zip(at, sides)))
            far = np.sqrt(sum(np.maximum(np.abs(lo - p), np.abs(hi - p)) ** 2 for p, (lo, hi) in zip(at, sides)))
            order = np.argsort(far)
            enough = np.searchsorted(np.cumsum(held["n_obj"][rows][order]), k)
            bound = min(bound, float(far[order][enough]) if enough < len(order) else float("inf"))
            rows = rows[near <= bound]
            if level:
                child = (held["pos"][rows][:, None] * index.fan + np.arange(index.fan)).ravel()
                rows = child[child < index.pages[level - 1]] + starts[level - 1]
    elif index.n:
        corner = F.sqrt(sum(((F.greatest(F.abs(lo - p), F.abs(hi - p))) ** 2 for p, (lo, hi) in zip(at, geometry.sides(F.col("box"), dims))), F.lit(0.0)))
        for level in range(index.levels - 1, -1, -1):
            seen = index.nodes.filter((F.col("page_lev") == level) & (geometry.mindist(spot, F.col("box"), dims) <= bound)).select("n_obj", corner.alias("far")).orderBy("far").limit(k).collect()  # each node holds an object
            total = np.cumsum([r["n_obj"] for r in seen])
            if len(seen) and total[-1] >= k:
                bound = min(bound, float(seen[int(np.searchsorted(total, k))]["far"]))
    bound *= 1 + 1e-12  # rounding
    reach = Box(tuple((p - bound, p + bound) for p in at)) if bound < float("inf") else None
    boxes = index.leaves if reach is None else _rows_near(index, reach)
    return boxes.select("obj_id", geometry.mindist(spot, F.col("box"), dims).alias("distance")).orderBy("distance", "obj_id").limit(k)


def _rows_near(index: BoxIndex, q: Box) -> DataFrame:
    made = plan(index, q)
    if isinstance(made, FrontierPlan):
        return index.leaves.filter(geometry.intersects(q.column(index.dims), F.col("box"), index.dims))
    return read_pages(index, made.read_ranges(), exact=False)


def plan_batch(index: BoxIndex, queries: DataFrame, rule: Rule = THIRD, estimator=None) -> tuple[DataFrame, DataFrame]:
    """queries (query_id, box) -> (spans, pages) of all."""
    made = plan_frontiers(index, queries, rule, estimator)
    return made.spans, made.pages


def hybrid_batch(index: BoxIndex, queries: DataFrame, rule: Rule = THIRD, estimator=None) -> DataFrame:
    """(query_id, obj_id) for all queries, with any rule and estimator down to the nodes whose rows are tested at once; a span is one row, joined on its subtree's number."""
    return frontiers.pairs_in(index, frontiers.cells_of(index, queries, rule, estimator))


def collide_join(index: BoxIndex, boxes: DataFrame, rule: Rule = THIRD, estimator=None) -> DataFrame:
    """boxes (obj_id, box) against the index: (left_id, obj_id) of colliding pairs."""
    return hybrid_batch(index, boxes.select(F.col("obj_id").alias("query_id"), "box"), rule, estimator).withColumnRenamed("query_id", "left_id")


def walk_sql(index: BoxIndex, q: Box) -> DataFrame:
    """The walk as one recursive SQL statement over the entries table (a baseline: no decisions, one step for each level)."""
    spark = index.leaves.sparkSession
    index.entries().createOrReplaceTempView("__entries")
    box = {f"{d}_{e}": v for d, side in zip(index.dims, q.sides) for e, v in zip(("lo", "hi"), side)}
    meet = " AND ".join(f"e.box.{d}_lo <= {box[f'{d}_hi']!r}D AND e.box.{d}_hi >= {box[f'{d}_lo']!r}D" for d in index.dims)
    return spark.sql(f"""
        WITH RECURSIVE open_pages(lev, page) AS (
          SELECT {index.levels - 1}, CAST(0 AS BIGINT)
          UNION ALL
          SELECT o.lev - 1, e.son_id FROM open_pages o JOIN __entries e ON e.page_lev = o.lev AND e.page_id = o.page WHERE o.lev > 0 AND {meet})
        SELECT e.son_id AS obj_id FROM open_pages o JOIN __entries e ON e.page_lev = 0 AND e.page_id = o.page WHERE o.lev = 0 AND {meet}""")


# Baselines.


def full_scan(objects: DataFrame, q: Box, dims) -> DataFrame:
    return objects.filter(geometry.intersects(q.column(dims), F.col("box"), dims)).select("obj_id")


def root_sigma(index: BoxIndex, q: Box, estimator=None) -> float:
    if not index.fits:
        return frontiers.root_share(index, q, estimator or VolumeShare())
    root = np.array([sum(index.pages) - 1])
    return float((estimator or VolumeShare())(index, q, root)[0]) if index.n else 0.0


def one_shot(index: BoxIndex, q: Box, tau: float = 1 / 3) -> DataFrame:
    """The choice once for all: scan or walk by the share at the root."""
    return span_scan(index, q) if root_sigma(index, q) > tau else walk(index, q)


def packed_scan(index: BoxIndex, q: Box) -> DataFrame:
    """No directory at all: the packed files' own column statistics prune row groups."""
    return full_scan(index.leaves, q, index.dims)


def scan_cost(index: BoxIndex, p: CostParams) -> float:
    return index.n / p.epp


def best_cut(index: BoxIndex, q: Box, p: CostParams) -> float:
    """The least cost of any choice of walk or span at each node, without merging spans: bottom up over the nodes that meet the query."""
    if not index.fits:
        return frontiers.best_cut(index, q, p)
    held = index.held()
    starts = np.concatenate(([0], np.cumsum(index.pages)))
    open_page = p.hb + p.fan / p.epp
    best = None
    for level in range(index.levels):
        rows = np.arange(starts[level], starts[level + 1])
        alive = meets(index, q, rows)
        if level == 0:
            best = np.where(alive, open_page, 0.0)
            continue
        groups = np.arange(index.pages[level - 1]) // index.fan
        below = np.bincount(groups, best, index.pages[level])
        best = np.where(alive, np.minimum(p.hb + held["n_obj"][rows] / p.epp, open_page + below), 0.0)
    return float(best[0]) if best is not None and len(best) else 0.0


