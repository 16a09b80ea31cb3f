"""Plans as tables: the decisions of ``collide.plan`` for batches of queries and for directories too large for the driver.

A frontier holds a row for each query and node reached; every level is one equality join with the nodes below.
The chosen spans are subtrees, so a leaf belongs to a span of level L exactly if its position divided by fan^L is
the span's: spans are read by one equality join for each level that has any, never page by page.

A batch is planned down to nodes of at most ``CELL`` rows only (``cells_of``): to test some thousand rows in a compiled join costs less
than to plan and to join the pages among them.  Its pairs are then made by one join on these nodes (``pairs_in``).
"""

from __future__ import annotations

import copy
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import geometry
from .costs import CostParams
from .estimators import MeasuredShare, VolumeShare
from .geometry import Box
from .packing import _div, global_order
from .session import ship
from .storage import written

#: Most rows of a cell, a node all of whose rows a batch tests with a query that reaches it, and about how many rows a task hashes.
CELL = 4096
CELL_ROWS = 250_000
_SAID = ["query_id", "q", "page_lev", "pos", "page_id", "n_obj", "covered"]


class _Held:
    """What an estimator asks of an index, over one batch of rows."""

    def __init__(self, dims, fan, pages, arrays):
        self.dims, self.fan, self.pages, self._arrays = dims, fan, pages, arrays

    def held(self):
        return self._arrays


def _by_arrays(frontier: DataFrame, index, estimator) -> DataFrame:
    """sigma by an estimator that works on arrays; what it has gathered travels with it and is of a fixed size."""
    ship(frontier.sparkSession)
    alone = copy.copy(estimator)
    if hasattr(alone, "index"):
        alone.index = None
    dims, fan, pages, names = index.dims, index.fan, index.pages, frontier.columns

    def judge(batches):
        for batch in batches:
            box = lambda of: {f"{d}_{e}": batch.column(names.index(of)).field(f"{d}_{e}").to_numpy(zero_copy_only=False) for d in dims for e in ("lo", "hi")}
            node, q = box("node"), box("q")
            extent = batch.column(names.index("extent")).to_pylist()
            arrays = node | {k: batch.column(names.index(k)).to_numpy() for k in ("page_lev", "pos", "n_obj", "n_dir")} | {f"extent_{d}": np.array([x[k] for x in extent], float) for k, d in enumerate(dims)}
            view, sigma = _Held(dims, fan, pages, arrays), np.empty(batch.num_rows)
            sides = np.column_stack([q[f"{d}_{e}"] for d in dims for e in ("lo", "hi")]) if batch.num_rows else np.empty((0, 2 * len(dims)))
            boxes, of = np.unique(sides, axis=0, return_inverse=True)
            for k, s in enumerate(boxes):
                rows = np.flatnonzero(of.ravel() == k)
                sigma[rows] = alone(view, Box(tuple((float(s[2 * i]), float(s[2 * i + 1])) for i in range(len(dims)))), rows)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(sigma)], names=[*names, "sigma"])

    return frontier.mapInArrow(judge, frontier.schema.simpleString()[len("struct<") : -1] + ",sigma:double")


def _measured(frontier: DataFrame, index, level: int) -> DataFrame:
    """sigma as the true share of leaf pages that meet the query."""
    leaf = index.nodes.filter("page_lev = 0").select(_div(F.col("pos"), index.fan**level).alias("pos"), F.col("box").alias("leaf"))
    met = frontier.select("query_id", "q", "pos").join(leaf, "pos").filter(geometry.intersects(F.col("q"), F.col("leaf"), index.dims)).groupBy("query_id", "pos").agg(F.count("*").alias("met"))
    return frontier.join(met, ["query_id", "pos"], "left").withColumn("sigma", F.coalesce("met", F.lit(0)) / F.col("n_leaf")).drop("met")


def _shared(frontier: DataFrame, index, estimator, level: int) -> DataFrame:
    if hasattr(estimator, "column"):
        return frontier.withColumn("sigma", estimator.column(F.col("q"), F.col("node"), F.col("extent"), index.dims))
    return _measured(frontier, index, level) if isinstance(estimator, MeasuredShare) else _by_arrays(frontier, index, estimator)


def measured_shares(index, q: Box) -> DataFrame:
    """(page_lev, pos, sigma) of all inner nodes: ``MeasuredShare`` of one query, one grouping of the leaf pages for each level."""
    met = F.when(geometry.intersects(q.column(index.dims), F.col("box"), index.dims), 1.0).otherwise(0.0)
    leaf = index.nodes.filter("page_lev = 0").select("pos", met.alias("met"))
    found = leaf.filter(F.lit(False)).select(F.lit(0).alias("page_lev"), "pos", F.col("met").alias("sigma"))
    for level in range(1, index.levels):
        found = found.unionAll(leaf.groupBy(_div(F.col("pos"), index.fan**level).alias("pos")).agg(F.avg("met").alias("sigma")).select(F.lit(level).alias("page_lev"), "pos", "sigma"))
    return found


def shares(index, q: Box, estimators: dict) -> DataFrame:
    """(page_id, a column for each estimator) of the inner nodes that meet the query."""
    rows = _nodes(index).filter((F.col("page_lev") > 0) & geometry.intersects(q.column(index.dims), F.col("node"), index.dims)).withColumn("q", q.column(index.dims))
    names = rows.columns
    for name, estimator in estimators.items():
        if isinstance(estimator, MeasuredShare):
            rows = rows.join(measured_shares(index, q), ["page_lev", "pos"])
        else:
            rows = _shared(rows.select(*names, *[c for c in rows.columns if c not in names]), index, estimator, 0)
        rows = rows.withColumnRenamed("sigma", name)
    return rows.select("page_id", *estimators)


def decisions(made: FrontierPlan, q: Box, rule) -> DataFrame:
    """(scanned, better) of every node that one query's plan decided on: the choice taken, and the rule's with the measured share."""
    index = made.index
    taken = made.pages.filter("page_lev > 0").select("page_lev", "pos", F.lit(False).alias("scanned")).unionAll(made.spans.select("page_lev", "pos", F.lit(True)))
    rows = taken.join(index.nodes.select("page_lev", "pos", "lvl", "n_dir", "n_obj"), ["page_lev", "pos"]).join(measured_shares(index, q), ["page_lev", "pos"])
    return rows.select("scanned", rule({k: F.col(k) for k in ("lvl", "n_dir", "n_obj")}, F.col("sigma")).alias("better"))


@dataclass
class FrontierPlan:
    """spans and pages as rows (query_id, q, page_lev, pos, page_id, n_obj, covered); ``covered``: the query holds the node's box."""

    index: object
    spans: DataFrame
    pages: DataFrame
    evaluated: int = -1

    def node_ids(self, kind: str) -> DataFrame:
        return getattr(self, kind).select(F.col("page_lev").cast("int").alias("page_lev"), F.col("page_id").cast("long").alias("page_id"))

    def _ranges(self, rows: DataFrame, *keep: str) -> DataFrame:
        width = F.element_at(F.lit([self.index.fan**k for k in range(self.index.levels)]).cast("array<long>"), F.col("page_lev") + 1)
        return rows.select(*keep, (F.col("pos") * width).alias("first"), F.least((F.col("pos") + 1) * width - 1, F.lit(self.index.pages[0] - 1)).alias("last"))

    def merged(self) -> DataFrame:
        """Leaf positions (first, last) of one query's spans, neighbours merged: the k-th start belongs to the k-th end."""
        at = self._ranges(self.spans)
        firsts = at.join(at.select((F.col("last") + 1).alias("first")), "first", "left_anti").select("first")
        lasts = at.join(at.select((F.col("first") - 1).alias("last")), "last", "left_anti").select("last")
        return global_order(firsts, ["first"]).join(global_order(lasts, ["last"]), "rank").select("first", "last")

    def modelled(self, p: CostParams) -> dict[int, float]:
        """Page reads of each query: opened pages, and each merged span's start and rows."""
        at = self._ranges(self.spans, "query_id")
        fresh = at.join(at.select("query_id", (F.col("last") + 1).alias("first")), ["query_id", "first"], "left_anti")
        told = self.pages.select("query_id", F.lit(1).alias("page"), F.lit(0).alias("run"), F.lit(0).cast("long").alias("n"))
        told = told.unionAll(fresh.select("query_id", F.lit(0), F.lit(1), F.lit(0).cast("long"))).unionAll(self.spans.select("query_id", F.lit(0), F.lit(0), F.col("n_obj").cast("long")))
        rows = told.groupBy("query_id").agg(F.sum("page"), F.sum("run"), F.sum("n")).collect()  # one for each query
        return {r[0]: float(r[1] * (p.hb + p.fan / p.epp) + r[2] * p.hb + r[3] / p.epp) for r in rows}

    def read(self, walked: bool = True) -> DataFrame:
        """Leaf rows of the spans, and of the walked leaf pages; of one query, so that a leaf is in one of them."""
        index, found = self.index, None
        for level in range(index.levels) if walked else range(1, index.levels):
            part = (self.spans if level else self.pages).filter(F.col("page_lev") == level).select(F.col("pos").alias("at"))
            if part.isEmpty():
                continue
            of = _div(F.col("pos"), index.fan**level)
            rows = index.leaves.join(part, of == part["at"], "left_semi")
            found = rows if found is None else found.unionAll(rows)
        return index.leaves.filter(F.lit(False)) if found is None else found

    def rows_read(self) -> int:
        return int(self.spans.select("n_obj").unionAll(self.pages.filter("page_lev = 0").select("n_obj")).agg(F.coalesce(F.sum("n_obj"), F.lit(0))).first()[0])

    def counts(self, p: CostParams) -> tuple[int, int, int, int, float]:
        """Pages opened, spans, merged spans, rows in spans, modelled page reads."""
        n_pages = self.pages.count()
        n_spans, rows = self.spans.agg(F.count("*"), F.coalesce(F.sum("n_obj"), F.lit(0))).first()
        merged = self.merged().count()
        return n_pages, n_spans, merged, int(rows), float(n_pages * (p.hb + p.fan / p.epp) + merged * p.hb + rows / p.epp)

    def hits(self, test, skip_refine: bool = False, sure: bool = True) -> DataFrame:
        """(query_id, obj_id) of rows that pass test(q, box); sure False: spans that the query covers are left out."""
        index = self.index
        at = self._ranges(self.spans).union(self._ranges(self.pages.filter("page_lev = 0"))).agg(F.min("first"), F.max("last")).first()
        found = None
        for level in range(index.levels) if at[0] is not None else []:
            part = (self.spans if level else self.pages).filter(F.col("page_lev") == level).select("query_id", "q", F.col("pos").alias("at"), "covered")
            part = part if sure or not level else part.filter("not covered")
            if part.isEmpty():
                continue
            rows = index.leaves.filter(F.col("pos").between(*at)).select("obj_id", "box", _div(F.col("pos"), index.fan**level).alias("at"))
            good = test(F.col("q"), F.col("box"))
            both = rows.join(part, "at").filter((F.col("covered") | good) if skip_refine and level else good).select("query_id", "obj_id")
            found = both if found is None else found.unionAll(both)
        if found is None:
            found = self.spans.filter(F.lit(False)).select("query_id", F.lit(0).cast("long").alias("obj_id"))
        return found


def _nodes(index) -> DataFrame:
    return index.nodes.select("page_lev", "pos", "page_id", F.col("box").alias("node"), "n_obj", "lvl", "n_dir", "n_leaf", "extent")


def _roots(index, queries: DataFrame, nodes: DataFrame) -> DataFrame:
    top = nodes.filter(F.col("page_lev") == index.levels - 1)  # one row
    return queries.select("query_id", F.col("box").alias("q")).join(top, geometry.intersects(F.col("q"), F.col("node"), index.dims))


def root_share(index, q: Box, estimator) -> float:
    top = _shared(_roots(index, one_query(index.nodes.sparkSession, q, index.dims), _nodes(index)), index, estimator, index.levels - 1).select("sigma").first()
    return float(top[0]) if top else 0.0


def plan_frontiers(index, queries: DataFrame, rule, estimator=None, lowest: int = 0, keep: bool = True) -> FrontierPlan:
    """queries (query_id, box), any rule and any estimator: level by level from the root, each frontier written once.

    lowest: the nodes reached at this level are its pages, and nothing is decided on them.  keep False: these
    are not written, for a caller that reads them once.
    """
    dims, fan, estimator = index.dims, index.fan, estimator or VolumeShare()
    nodes = _nodes(index)
    frontier = _roots(index, queries, nodes)
    spans = pages = None
    for level in range(index.levels - 1, lowest - 1, -1):
        if level > lowest:
            node = {k: F.col(k) for k in ("lvl", "n_dir", "n_obj")}
            decided = written(_shared(frontier, index, estimator, level).withColumn("scan", rule(node, F.col("sigma"))), "frontier")
        else:
            decided = frontier.drop("lvl", "n_dir", "n_leaf", "extent").withColumn("scan", F.lit(False))
            decided = written(decided, "frontier") if keep else decided
        said = decided.withColumn("covered", geometry.contains(F.col("q"), F.col("node"), dims))
        found, opened = said.filter("scan").select(_SAID), said.filter("not scan").select(_SAID)
        spans = found if spans is None else spans.unionByName(found)
        pages = opened if pages is None else pages.unionByName(opened)
        if level > lowest:
            child = nodes.filter(F.col("page_lev") == level - 1).withColumn("parent", _div(F.col("pos"), fan))
            up = decided.filter("not scan").select("query_id", "q", F.col("pos").alias("parent"))
            frontier = up.join(child, "parent").filter(geometry.intersects(F.col("q"), F.col("node"), dims)).drop("parent")
    return FrontierPlan(index, spans, pages)


def cell_level(index) -> int:
    """The highest level whose nodes are cells; the leaf pages', if those are larger."""
    level = 0
    while level + 1 < index.levels and index.fan ** (level + 2) <= CELL:
        level += 1
    return level


def cells_of(index, queries: DataFrame, rule, estimator=None, keep: bool = True) -> DataFrame:
    """(query_id, q, at, covered): the cells whose rows each query is to be tested with; ``covered``: it holds the node's box.

    keep False: for a caller that writes them itself.
    """
    dims, lowest = index.dims, cell_level(index)
    if not index.n:
        return queries.filter(F.lit(False)).select("query_id", F.col("box").alias("q"), F.lit(0).cast("long").alias("at"), F.lit(False).alias("covered"))
    made = plan_frontiers(index, queries, rule, estimator, lowest, keep)
    found = made.pages.filter(F.col("page_lev") == lowest).select("query_id", "q", F.col("pos").alias("at"), "covered")
    for level in range(lowest + 1, index.levels):
        below = index.nodes.filter(F.col("page_lev") == lowest).select(_div(F.col("pos"), index.fan ** (level - lowest)).alias("up"), F.col("pos").alias("at"), F.col("box").alias("node"))
        span = made.spans.filter(F.col("page_lev") == level).select("query_id", "q", F.col("pos").alias("up"))
        met = span.join(below, "up").filter(geometry.intersects(F.col("q"), F.col("node"), dims))
        found = found.unionAll(met.select("query_id", "q", "at", geometry.contains(F.col("q"), F.col("node"), dims)))
    return found


def pairs_in(index, cells: DataFrame) -> DataFrame:
    """(query_id, obj_id) of all colliding pairs of queries and the rows of their cells.

    Rows and queries meet by one compiled hash join on the cell.  The rows are hashed, so many to a task as ``CELL_ROWS`` says, and the
    queries run past them: what a task holds doesn't grow with the queries, and no span or very large node is one task's.
    The queries come cell by cell, so that neighbouring pairs repeat each other's rows: files of pairs stay small, and a cell's rows near.
    """
    dims, lowest = index.dims, cell_level(index)
    parts = max(16 * index.leaves.sparkSession.sparkContext.defaultParallelism, index.n // CELL_ROWS)
    parts = max(1, min(parts, index.pages[lowest] if index.pages else 1))
    flat = lambda box, to: [F.col(f"{box}.{d}_{e}").alias(f"{to}_{d}_{e}") for d in dims for e in ("lo", "hi")]
    again = lambda of: geometry.make(dims, [(F.col(f"{of}_{d}_lo"), F.col(f"{of}_{d}_hi")) for d in dims])
    asked = cells.select("query_id", "at", "covered", *flat("q", "q")).repartition(parts, "at")
    # A sort below a join is dropped, but for one under a column that isn't deterministic.
    asked = asked.sortWithinPartitions("at").withColumn("task", F.spark_partition_id())
    rows = index.leaves.select("obj_id", _div(F.col("pos"), index.fan**lowest).alias("at"), *flat("box", "b")).repartition(parts, "at")
    met = F.col("covered") | geometry.intersects(again("q"), again("b"), dims)
    return asked.join(rows.hint("shuffle_hash"), "at").filter(met & (F.col("task") >= 0)).select("query_id", "obj_id")


def one_query(spark, q: Box, dims) -> DataFrame:
    return spark.range(1).select(F.lit(0).cast("long").alias("query_id"), q.column(dims).alias("box"))


def best_cut(index, q: Box, p: CostParams) -> float:
    """``collide.best_cut`` without the driver: one grouping for each level, from the leaves up."""
    open_page, costs = p.hb + p.fan / p.epp, None
    for level in range(index.levels):
        rows = index.nodes.filter(F.col("page_lev") == level).select("pos", "n_obj", geometry.intersects(q.column(index.dims), F.col("box"), index.dims).alias("alive"))
        if costs is None:
            best = F.lit(float(open_page))
        else:
            below = costs.groupBy(_div(F.col("pos"), index.fan).alias("pos")).agg(F.sum("best").alias("below"))
            rows, best = rows.join(below, "pos"), F.least(p.hb + F.col("n_obj") / p.epp, open_page + F.col("below"))
        costs = written(rows.select("pos", F.when(F.col("alive"), best).otherwise(F.lit(0.0)).alias("best")), "cut")
    top = costs.first() if costs is not None else None
    return float(top["best"]) if top else 0.0
